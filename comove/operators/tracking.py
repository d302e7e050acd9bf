"""Tracking of buddies over arrays: many parts side by side, a snapshot at a time.

Parts do not see each other, so they share a task and its array operations; what each
part becomes is what ``buddies.start`` and ``buddies.step`` make of it alone.  Buddies
are named by the place of their smallest member, and objects are places in ascending
order, so that all orders by buddy are those of the plain form.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from comove.operators.density import cell_pairs


@dataclass
class Shapes:
    """Buddies (``head``, ascending) of some objects; ``of``: each object's buddy."""

    head: np.ndarray
    of: np.ndarray
    n: np.ndarray
    center: np.ndarray
    radius: np.ndarray


def describe(label: np.ndarray, xy: np.ndarray) -> Shapes:
    head, of, n = np.unique(label, return_inverse=True, return_counts=True)
    center = np.stack([np.bincount(of, xy[:, k], len(head)) for k in (0, 1)], 1) / n[:, None]
    far = np.zeros(len(head))
    np.maximum.at(far, of, ((xy - center[of]) ** 2).sum(1))
    return Shapes(head, of, n, center, np.sqrt(far))


def part_pairs(part: np.ndarray, center: np.ndarray, reach: float) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs i < j of one part in the same or neighbouring cells of side ``reach``."""
    none = np.zeros(0, np.int64)
    if len(part) < 2:
        return none, none
    cell = np.floor(center / reach).astype(np.int64)
    names, of = np.unique(part, return_inverse=True)
    low, high = np.full((len(names), 2), np.iinfo(np.int64).max), np.full((len(names), 2), np.iinfo(np.int64).min)
    np.minimum.at(low, of, cell)
    np.maximum.at(high, of, cell)
    wide = high - low + 2
    if float(wide[:, 0].sum()) * float(wide[:, 1].max() + 2) >= 1 << 62:  # too wide to stand side by side
        found = []
        for k in range(len(names)):
            own = np.flatnonzero(of == k)
            found.append([own[c] for c in cell_pairs(cell[own, 0], cell[own, 1])])
        return tuple(np.concatenate(c) for c in zip(*found))
    beside = np.cumsum(wide[:, 0]) - wide[:, 0]  # parts stand side by side, with an empty cell between
    return cell_pairs(cell[:, 0] - low[of, 0] + beside[of], cell[:, 1] - low[of, 1])


def gaps(center: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    return np.sqrt(((center[i] - center[j]) ** 2).sum(1))


def matched(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Pairs that a walk through (i, j) takes when it skips what it has taken: in rounds of
    the pairs that are first for both of their ends."""
    taken, out, rest = np.zeros(n, bool), [], np.arange(len(i))
    first = np.zeros(n, np.int64)
    while len(rest):
        first[np.stack([i[rest], j[rest]], 1).ravel()[::-1]] = np.repeat(rest, 2)[::-1]
        win = rest[(first[i[rest]] == rest) & (first[j[rest]] == rest)]
        out.append(win)
        taken[i[win]] = taken[j[win]] = True
        rest = rest[~(taken[i[rest]] | taken[j[rest]])]
    return np.concatenate(out) if out else rest


def started(place: np.ndarray, part: np.ndarray, xy: np.ndarray, cap: float) -> np.ndarray:
    """Labels after ``buddies.start``; ``place`` ascending, ``part`` of each object."""
    label = place.copy()
    todo = np.arange(len(place))
    while len(todo):
        b = describe(label[todo], xy[todo])
        own = np.zeros(len(b.head), np.int64)
        own[b.of] = part[todo]
        i, j = part_pairs(own, b.center, 2 * cap)
        if not len(i):
            break
        d = gaps(b.center, i, j)
        s, o, d = np.concatenate([i, j]), np.concatenate([j, i]), np.concatenate([d, d])
        order = np.lexsort((o, d, s))
        best = np.full(len(b.head), -1)
        best[s[order][::-1]] = o[order][::-1]
        p = np.flatnonzero((best >= 0) & (best[best] == np.arange(len(best))) & (np.arange(len(best)) < best))
        if not len(p):
            break
        into = np.arange(len(b.head))
        into[best[p]] = p
        union = describe(b.head[into[b.of]], xy[todo])
        fits = union.radius[np.searchsorted(union.head, b.head[p])] <= cap
        p = p[fits]
        if not len(p):
            break
        into = np.arange(len(b.head))
        into[best[p]] = p
        label[todo] = b.head[into[b.of]]
        todo = todo[np.isin(part[todo], own[p])]
    return label


def parted(label: np.ndarray, place: np.ndarray, xy: np.ndarray, center: np.ndarray, cap: float) -> np.ndarray:
    """Labels after ``buddies.split`` from the given centres; who leaves is alone."""
    head, of, n = np.unique(label, return_inverse=True, return_counts=True)
    center, n = center.copy(), n.copy()
    out = label.copy()
    todo = np.flatnonzero(n[of] > 1)
    while len(todo):
        d = np.sqrt(((xy[todo] - center[of[todo]]) ** 2).sum(1))
        order = np.lexsort((place[todo], -d, of[todo]))
        k = order[np.flatnonzero(np.diff(of[todo][order], prepend=-1))]
        leave = todo[k[d[k] > cap]]
        g = of[leave]
        center[g] += (center[g] - xy[leave]) / (n[g] - 1)[:, None]
        n[g] -= 1
        out[leave] = -1
        going = np.zeros(len(head), bool)
        going[g[n[g] > 1]] = True
        todo = todo[going[of[todo]] & (out[todo] >= 0)]
    least = np.full(len(head), np.iinfo(np.int64).max)
    stay = out >= 0
    np.minimum.at(least, of[stay], place[stay])
    return np.where(stay, least[of], place)


def united(label: np.ndarray, part: np.ndarray, xy: np.ndarray, cap: float, strict: bool) -> np.ndarray:
    """Labels after ``buddies.merge``."""
    b = describe(label, xy)
    own = np.zeros(len(b.head), np.int64)
    own[b.of] = part
    into, n, center, radius = np.arange(len(b.head)), b.n.copy(), b.center.copy(), b.radius.copy()
    todo = into.copy()
    while len(todo) > 1:
        i, j = (todo[c] for c in part_pairs(own[todo], center[todo], 2 * cap))
        d = gaps(center, i, j)
        ok = d + radius[i] + radius[j] <= 2 * cap
        i, j, d = i[ok], j[ok], d[ok]
        bound = np.maximum(d * n[j] / (n[i] + n[j]) + radius[i], d * n[i] / (n[i] + n[j]) + radius[j])
        if strict:
            ok = bound <= cap
            i, j, d, bound = i[ok], j[ok], d[ok], bound[ok]
        order = np.lexsort((j, i, d))
        i, j, bound = i[order], j[order], bound[order]
        win = matched(len(into), i, j)
        if not len(win):
            break
        p, q = i[win], j[win]
        center[p] = (n[p, None] * center[p] + n[q, None] * center[q]) / (n[p] + n[q])[:, None]
        radius[p] = bound[win]
        n[p] += n[q]
        into[q] = p
        todo = todo[(into[todo] == todo) & np.isin(own[todo], own[p])]
    while (into[into] != into).any():
        into = into[into]
    return b.head[into[b.of]]


def tracked(snap: np.ndarray, obj: np.ndarray, part: np.ndarray, xy: np.ndarray, cap: float, strict: bool = False):
    """For every row: its buddy (smallest member), size, near, radius, centre, since.  Rows
    are ordered by snap and obj; an object has one part."""
    names, at = np.unique(obj, return_inverse=True)
    n = len(names)
    parts, of = np.unique(part, return_inverse=True)
    home = np.zeros(n, np.int64)
    home[at] = of
    label, last, begun = np.full(n, -1), np.zeros((n, 2)), np.zeros(len(parts), bool)
    size, center, since = np.zeros(n, np.int64), np.zeros((n, 2)), np.zeros(n, np.int64)  # by head
    out = [np.zeros(len(snap), t) for t in (np.int64, np.int64, bool, float, float, float, np.int64)]
    bounds = np.append(np.flatnonzero(np.diff(snap, prepend=snap[0] - 1)), len(snap)) if len(snap) else np.zeros(1, np.int64)
    for lo, hi in zip(bounds[:-1], bounds[1:]):
        here, p, now = at[lo:hi], xy[lo:hi], int(snap[lo])
        new = np.empty(len(here), np.int64)
        first = ~begun[home[here]]
        new[first] = started(here[first], home[here[first]], p[first], cap)
        old = np.where(first, -1, label[here])
        known = old >= 0
        if not first.all():
            new[~first] = here[~first]
            if known.any():
                head, g, many = np.unique(old[known], return_inverse=True, return_counts=True)
                mean = lambda v: np.stack([np.bincount(g, v[:, k], len(head)) for k in (0, 1)], 1) / many[:, None]
                whole = (many == size[head])[:, None]
                middle = np.where(whole, center[head] + mean(p[known] - last[here[known]]), mean(p[known]))
                new[known] = parted(old[known], here[known], p[known], middle, cap)
            new[~first] = united(new[~first], home[here[~first]], p[~first], cap, strict)
        b = describe(new, p)
        low, high = np.full(len(b.head), n), np.full(len(b.head), -1)
        np.minimum.at(low, b.of, old)
        np.maximum.at(high, b.of, old)
        same = (low >= 0) & (low == high)
        same[same] = size[low[same]] == b.n[same]
        age = np.where(same, since[np.where(same, low, 0)], now)
        r, c = b.radius[b.of], b.center[b.of]
        near = ((p - c) ** 2).sum(1) <= r**2 + 1e-9
        for held, v in zip(out, (names[b.head[b.of]], b.n[b.of], near, r, c[:, 0], c[:, 1], age[b.of])):
            held[lo:hi] = v
        # a part without rows at this snapshot keeps its buddies
        present = np.zeros(len(parts), bool)
        present[home[here]] = True
        begun |= present
        label[present[home]] = -1
        label[here], last[here] = new, p
        size[b.head], center[b.head], since[b.head] = b.n, b.center, age
    return out
