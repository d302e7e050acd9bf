"""A small causal self-attention model in numpy: forward, backward, Adam."""

from __future__ import annotations

import numpy as np

WIDTH, HEADS, HIDDEN, WINDOW, OVERLAP = 32, 2, 64, 64, 16
#: Rows of the input table.
INPUTS = 4096


class Attention:
    """One block: masked attention and a two-layer map, each added to its input.

    Predicts each place's class from the input rows up to it.  Parameters are one
    flat float32 vector, so that replicas can be averaged.
    """

    def __init__(self, classes: int, flat: np.ndarray | None = None, seed: int = 3, inputs: int = INPUTS):
        self.classes = classes
        d, h = WIDTH, HIDDEN
        self.shapes = {"emb": (inputs, d), "pos": (WINDOW, d), "q": (d, d), "k": (d, d), "v": (d, d), "o": (d, d), "w1": (d, h), "b1": (h,), "w2": (h, d), "u": (d, classes), "b": (classes,)}
        sizes = [int(np.prod(s)) for s in self.shapes.values()]
        self.flat = np.zeros(sum(sizes), np.float32) if flat is None else flat.astype(np.float32).copy()
        self.p: dict[str, np.ndarray] = {}
        at = 0
        for (name, shape), n in zip(self.shapes.items(), sizes):
            self.p[name] = self.flat[at : at + n].reshape(shape)
            at += n
        if flat is None:
            rng = np.random.default_rng(seed)
            for name, shape in self.shapes.items():
                if len(shape) == 2:
                    self.p[name][:] = rng.normal(0, {"emb": 0.3, "pos": 0.05, "u": 0.1}.get(name, shape[0] ** -0.5), shape)
        self.mask = np.triu(np.full((WINDOW, WINDOW), -1e9, np.float32), 1)

    def forward(self, ids: np.ndarray) -> tuple[np.ndarray, tuple]:
        """Logits (batch, place, class) for input ids (batch, place)."""
        p, (b, t), d = self.p, ids.shape, WIDTH
        flat = lambda m: m.reshape(b * t, -1)
        x = p["emb"][ids] + p["pos"][:t]
        split = lambda y: np.ascontiguousarray(y.reshape(b, t, HEADS, d // HEADS).transpose(0, 2, 1, 3))
        q, k, v = (split(flat(x) @ p[n]) for n in "qkv")
        q *= np.float32((d // HEADS) ** -0.5)
        a = q @ k.transpose(0, 1, 3, 2)
        a += self.mask[:t, :t]
        a -= a.max(-1, keepdims=True)
        np.exp(a, out=a)
        a /= a.sum(-1, keepdims=True)
        o = (a @ v).transpose(0, 2, 1, 3).reshape(b, t, d)
        y = x + (flat(o) @ p["o"]).reshape(b, t, d)
        r = flat(y) @ p["w1"]
        r += p["b1"]
        np.maximum(r, 0, out=r)
        z = y + (r @ p["w2"]).reshape(b, t, d)
        logits = flat(z) @ p["u"]
        logits += p["b"]
        return logits.reshape(b, t, -1), (ids, x, q, k, v, a, o, y, r.reshape(b, t, -1), z)

    def log10(self, ids: np.ndarray, targets: np.ndarray) -> np.ndarray:
        """log10 probability of each target."""
        logits, _ = self.forward(ids)
        own = np.take_along_axis(logits, targets[..., None].astype(np.int64), -1)[..., 0]
        top = logits.max(-1)
        logits -= top[..., None]
        np.exp(logits, out=logits)
        total = np.log(logits.sum(-1)) + top
        return (own - total).astype(np.float64) / np.log(10)

    def gradient(self, ids: np.ndarray, targets: np.ndarray, valid: np.ndarray) -> tuple[float, np.ndarray]:
        """Mean cross-entropy over valid places and its gradient, flat."""
        logits, (ids, x, q, k, v, a, o, y, r, z) = self.forward(ids)
        p, (b, t), d = self.p, ids.shape, WIDTH
        logits -= logits.max(-1, keepdims=True)
        prob = np.exp(logits)
        prob /= prob.sum(-1, keepdims=True)
        n = max(1, int(valid.sum()))
        at = targets[..., None].astype(np.int64)
        own = np.take_along_axis(prob, at, -1)
        loss = float(-(np.log(own[..., 0] + 1e-30) * valid).sum() / n)
        np.put_along_axis(prob, at, own - 1, -1)
        dl = prob * (valid[..., None] / np.float32(n)).astype(np.float32)
        flat2 = lambda m: m.reshape(b * t, -1)
        g: dict[str, np.ndarray] = {"u": flat2(z).T @ flat2(dl), "b": flat2(dl).sum(0)}
        back = lambda m, w: (flat2(m) @ w.T).reshape(b, t, -1)
        dz = back(dl, p["u"])
        g["w2"] = flat2(r).T @ flat2(dz)
        dr = back(dz, p["w2"]) * (r > 0)
        g["w1"], g["b1"] = flat2(y).T @ flat2(dr), flat2(dr).sum(0)
        dy = dz + back(dr, p["w1"])
        g["o"] = flat2(o).T @ flat2(dy)
        split = lambda m: m.reshape(b, t, HEADS, d // HEADS).transpose(0, 2, 1, 3)
        merge = lambda m: m.transpose(0, 2, 1, 3).reshape(b, t, d)
        do = split(back(dy, p["o"]))
        dv = a.transpose(0, 1, 3, 2) @ do
        da = do @ v.transpose(0, 1, 3, 2)
        ds = a * (da - (da * a).sum(-1, keepdims=True))
        dq, dk = merge(ds @ k) * np.float32((d // HEADS) ** -0.5), merge(ds.transpose(0, 1, 3, 2) @ q)  # q is scaled already
        dv = merge(dv)
        for name, dm in (("q", dq), ("k", dk), ("v", dv)):
            g[name] = flat2(x).T @ flat2(dm)
        dx = dy + back(dq, p["q"]) + back(dk, p["k"]) + back(dv, p["v"])
        g["pos"] = np.zeros(self.shapes["pos"], np.float32)
        g["pos"][:t] = dx.sum(0)
        order = np.argsort(ids.ravel(), kind="stable")
        first = np.flatnonzero(np.diff(ids.ravel()[order], prepend=-1))
        g["emb"] = np.zeros(self.shapes["emb"], np.float32)
        g["emb"][ids.ravel()[order][first]] = np.add.reduceat(flat2(dx)[order], first, axis=0)
        return loss, np.concatenate([g[name].ravel() for name in self.shapes])


class Adam:
    def __init__(self, size: int, rate: float = 3e-3):
        self.m, self.v, self.t, self.rate = np.zeros(size, np.float32), np.zeros(size, np.float32), 0, rate

    def step(self, flat: np.ndarray, g: np.ndarray) -> None:
        self.t += 1
        self.m += 0.1 * (g - self.m)
        self.v += 0.02 * (g * g - self.v)
        flat -= self.rate * (self.m / (1 - 0.9**self.t)) / (np.sqrt(self.v / (1 - 0.98**self.t)) + 1e-8)


def windows(sizes: np.ndarray, overlap: int = OVERLAP) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Windows over texts of these many tokens: text, first place, places that are
    only context.  Each token is scored in exactly one window."""
    step = WINDOW - overlap
    more = np.maximum(0, -(-(sizes - WINDOW) // step))
    text = np.repeat(np.arange(len(sizes)), more + 1)
    number = np.arange(len(text)) - np.repeat(np.cumsum(more + 1) - more - 1, more + 1)
    return text, number * step, np.where(number > 0, overlap, 0)
