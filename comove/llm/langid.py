"""Language of words and documents by a linear-chain conditional random field.

A text's words form one chain.  A word's emission sums learned weights of its
affixes (first and last three characters), its character trigrams
and the word itself (the lexicon); learned transitions join neighbours, so a
word is labelled in context and mixed texts get several languages.  Forward and
backward passes give each word's posterior; a document's language is that with
the largest posterior mass over its words with a letter, its score that mass's
share.

Features are hashed over whole arrays of code points, with no loop over words;
chains of like lengths run side by side.

Cases: null text, no word or no letter: ``und`` with score 0; no labelled row to
learn from, an empty table among them: every document is ``und``; ties go to the
first language in order; rows map one to one, so repeated and null ids keep a row
each; a very long text is one chain, whose features are computed block by block;
extra columns pass through unchanged, and of those named like a result the result
takes the place.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from comove.llm.common import bounded_batches, lean

#: Expected labelled documents per language that the model is fitted on.
SAMPLE_PER_LANGUAGE = 800
#: Pieces of so many code points that are taken of a fitted document, as expected.
PIECE, PIECES = 4000, 4
BUCKETS = 1 << 17
SEGMENT, SEGMENTS, BATCH, STEPS = 30, 4, 48, 200
#: Code points and rows that are judged together, and code points whose features are held at once.
CHARS_AT_ONCE, ROWS_AT_ONCE, BLOCK = 1_000_000, 1000, 1 << 16
#: Places of padded chains that run side by side.
PADDED = 150_000

_letters: list[np.ndarray] = []


def letters() -> np.ndarray:
    """Whether each code point is a letter."""
    if not _letters:
        _letters.append(np.array([chr(c).isalpha() for c in range(0x110000)]))
    return _letters[0]


def _spread(h: np.ndarray) -> np.ndarray:
    return ((h * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - BUCKETS.bit_length() + 1)).astype(np.int64)


def features(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[tuple[np.ndarray, np.ndarray]], np.ndarray]:
    """Hashed features of a code point array: word starts and ends, then
    (feature, word) pairs by kind, and whether each word has a letter."""
    space = codes == 32
    gap = np.concatenate([[True], space, [True]])
    opens = gap[:-2] & ~space
    starts = np.flatnonzero(opens)
    ends = np.flatnonzero(~space & gap[2:]) + 1
    c = codes.astype(np.uint64)
    before = np.concatenate([[np.uint64(32)], c[:-1]])
    before2 = np.concatenate([[np.uint64(32)] * 2, c[:-2]]) if len(c) > 1 else np.full(len(c), 32, np.uint64)
    pair = c * np.uint64(1_000_003) + before * np.uint64(7919) + np.uint64(1)
    triple = pair * np.uint64(31_337) + before2 + np.uint64(2)
    word_of = np.cumsum(opens) - 1
    # an n-gram belongs to the word of its last character, or, ending in the gap behind a word, to that word
    own = np.flatnonzero(~(space & np.concatenate([[True], space[:-1]])) & (word_of >= 0))
    at = np.minimum(starts + 2, ends - 1)
    last = np.maximum(ends - 3, starts)
    head = c[starts] * np.uint64(65_599) ** np.uint64(2) + c[np.minimum(starts + 1, ends - 1)] * np.uint64(65_599) + c[at] + np.uint64(3)
    tail = c[last] * np.uint64(65_599) ** np.uint64(2) + c[np.maximum(ends - 2, starts)] * np.uint64(65_599) + c[ends - 1] + np.uint64(0x5000003)
    if len(starts):
        began = np.concatenate([np.zeros(starts[0], np.int64), np.repeat(starts, np.diff(np.append(starts, len(c))))])
        place = (np.arange(len(c)) - began).astype(np.uint64)
        mixed = np.where(space, np.uint64(0), (c + np.uint64(17)) * ((place + np.uint64(1)) * np.uint64(0xC2B2AE3D27D4EB4F) ^ np.uint64(0x165667B19E3779F9)))
        whole = np.add.reduceat(mixed, starts) ^ np.uint64(0x77)
        alpha = np.add.reduceat(letters()[codes].astype(np.int64), starts) > 0
    else:
        whole, alpha = np.zeros(0, np.uint64), np.zeros(0, bool)
    words = np.arange(len(starts))
    kinds = [(_spread(triple[own]), word_of[own]), (_spread(head), words), (_spread(tail), words), (_spread(whole), words)]
    return starts, ends, kinds, alpha


def to_codes(text: str) -> np.ndarray:
    """Lower-cased code points; every run of white space reads as one gap."""
    return np.frombuffer(" ".join(text.lower().split()).encode("utf-32-le", "surrogatepass"), np.uint32)


def emissions(codes: np.ndarray, weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Emission of each word by language, and whether it has a letter."""
    starts, _, kinds, alpha = features(codes)
    n = len(starts)
    out = np.zeros((n, weights.shape[1]), np.float32)
    if not n:
        return out, alpha
    f, w = kinds[0]
    first = np.flatnonzero(np.concatenate([[True], w[1:] != w[:-1]]))  # words come in order: sum runs of one word
    for label in range(weights.shape[1]):
        column = np.ascontiguousarray(weights[:, label])
        total = np.zeros(n, np.float32)
        total[w[first]] = np.add.reduceat(column[f], first)
        for single, _ in kinds[1:]:
            total += column[single]
        out[:, label] = total
    return out, alpha


def passes(psi: np.ndarray, lengths: np.ndarray, trans: np.ndarray, pairs: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Forward-backward over padded chains (chain, place, label), scaled at each
    place.  ``psi``: exponentiated emissions, 1 where padded.

    Returns each place's posterior and, with ``pairs``, the expected number of
    times each label follows another: over all chains and neighbouring places,
    forward value before, transition, emission and backward value behind, divided by
    their sum for that pair of places.
    """
    b, t, k = psi.shape
    forward = np.empty((t, b, k))
    places = np.ascontiguousarray(psi.transpose(1, 0, 2), np.float64)
    ones = np.ones((k, 1))
    expected = np.zeros((k, k))
    a = places[0]
    forward[0] = a
    for i in range(1, t):
        a = (a @ trans) * places[i]
        if i % 4 == 0:  # emissions are at least e^-30, so four places cannot underflow
            a /= a @ ones
        forward[i] = a
    back = np.ones((b, k))
    turned, least = trans.T.copy(), int(lengths.min())
    for i in range(t - 2, -1, -1):
        behind = places[i + 1] * back
        if pairs:
            own = forward[i][:, :, None] * trans[None] * behind[:, None, :]
            own /= own.sum((1, 2), keepdims=True)
            expected += own[lengths > i + 1].sum(0)
        back = behind @ turned
        if i + 1 >= least:
            back[lengths <= i + 1] = 1.0
        if i % 4 == 0:
            back /= back @ ones
        forward[i] *= back
    forward /= forward @ ones
    return forward.transpose(1, 0, 2).astype(np.float32), expected


class Model:
    def __init__(self, labels: list[str], weights: np.ndarray, trans: np.ndarray):
        self.labels, self.weights, self.trans = labels, weights, trans

    def chains(self, texts: list[str]) -> list[tuple[np.ndarray, np.ndarray]]:
        """(posteriors, has letter) of every text's words."""
        codes = [to_codes(t) for t in texts]
        gap = np.array([32], np.uint32)
        flat = np.concatenate([x for c in codes for x in (c, gap)]) if codes else gap
        em, alpha = [], []
        at = 0
        while at < len(flat):  # bounded arrays, cut at gaps
            to = min(len(flat), at + BLOCK)
            while to < len(flat) and flat[to - 1] != 32:
                to += 1
            e, al = emissions(flat[at:to], self.weights)
            em.append(e)
            alpha.append(al)
            at = to
        em_all, alpha_all = np.concatenate(em), np.concatenate(alpha)
        sizes = np.array([int((c == 32).sum()) + 1 if len(c) else 0 for c in codes])
        ends = np.cumsum(sizes)
        out: list = [None] * len(texts)
        order = [i for i in np.argsort(sizes, kind="stable").tolist() if sizes[i]]
        at = 0
        while at < len(order):
            group = [order[at]]
            while at + len(group) < len(order) and (len(group) + 1) * sizes[order[at + len(group)]] <= PADDED and len(group) < 2048:
                group.append(order[at + len(group)])
            at += len(group)
            n, t = sizes[group], int(sizes[group[-1]])
            psi = np.ones((len(group), t, len(self.labels)), np.float32)
            for j, i in enumerate(group):
                e = em_all[ends[i] - sizes[i] : ends[i]]
                psi[j, : sizes[i]] = np.exp(np.maximum(e - e.max(1, keepdims=True), -30))
            post, _ = passes(psi, n, np.exp(self.trans).astype(np.float64))
            for j, i in enumerate(group):
                out[i] = (post[j, : sizes[i]], alpha_all[ends[i] - sizes[i] : ends[i]])
        none = (np.zeros((0, len(self.labels)), np.float32), np.zeros(0, bool))
        return [none if x is None else x for x in out]

    def documents(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        langs, scores = ["und"] * len(texts), [0.0] * len(texts)
        if not self.labels:
            return langs, scores
        order = sorted(range(len(texts)), key=lambda i: len(texts[i] or ""))
        at = 0
        while at < len(order):
            group, chars = [], 0
            while at < len(order) and (not group or chars + len(texts[order[at]] or "") <= CHARS_AT_ONCE):
                chars += len(texts[order[at]] or "")
                group.append(order[at])
                at += 1
            for i, (post, alpha) in zip(group, self.chains([texts[i] or "" for i in group])):
                if alpha.any():
                    mass = post[alpha].sum(0, dtype=np.float64)
                    best = int(mass.argmax())
                    langs[i], scores[i] = self.labels[best], float(min(1.0, mass[best] / mass.sum()))
        return langs, scores


def train(texts: list[str], langs: list[str], seed: int = 7) -> Model:
    """Maximise the conditional likelihood by adaptive gradient steps on chains
    made of segments of several documents, so that languages switch inside."""
    labels = sorted(set(langs))
    k = len(labels)
    weights, trans = np.zeros((BUCKETS, k), np.float32), np.zeros((k, k), np.float32)
    if k < 2:
        return Model(labels, weights, trans)
    rng = np.random.default_rng(seed)
    words = [t.lower().split() for t in texts]
    by = [[i for i, x in enumerate(langs) if x == lab and words[i]] for lab in labels]
    by_used = [i for i, own in enumerate(by) if own]
    seen_w, seen_t = np.full((BUCKETS, k), 1e-2, np.float32), np.full((k, k), 1e-2, np.float32)
    for step in range(STEPS):
        chains, gold = [], []
        for _ in range(BATCH):
            chain: list[str] = []
            tags: list[int] = []
            stay = rng.random() < 0.5
            lab = int(rng.choice(by_used))
            for _ in range(SEGMENTS):
                lab = lab if stay else int(rng.choice(by_used))
                doc = words[by[lab][int(rng.integers(len(by[lab])))]]
                at = int(rng.integers(max(1, len(doc) - SEGMENT + 1)))
                seg = doc[at : at + int(rng.integers(3, SEGMENT + 1))]
                chain += seg
                tags += [lab] * len(seg)
            chains.append(chain)
            gold.append(tags)
        sizes = np.array(list(map(len, chains)))
        codes = np.frombuffer(" ".join(w for c in chains for w in c).encode("utf-32-le", "surrogatepass"), np.uint32)
        _, _, kinds, _ = features(codes)
        e, _ = emissions(codes, weights)
        t = int(sizes.max())
        psi = np.ones((len(chains), t, k), np.float32)
        tag = np.concatenate([np.array(g) for g in gold])
        rows = np.repeat(np.arange(len(chains)), sizes)
        cols = np.concatenate([np.arange(n) for n in sizes])
        psi[rows, cols] = np.exp(np.maximum(e - e.max(1, keepdims=True), -30))
        a = np.exp(trans).astype(np.float64)
        post, expected = passes(psi, sizes, a, pairs=True)
        slope = -post[rows, cols]
        slope[np.arange(len(tag)), tag] += 1.0
        rate = 0.12 * (1 - step / STEPS) + 0.01
        f, w = (np.concatenate(x) for x in zip(*kinds))
        hit, slot = np.unique(f, return_inverse=True)
        g = np.stack([np.bincount(slot, slope[w, j], len(hit)) for j in range(k)], 1).astype(np.float32) - 1e-3 * weights[hit]
        seen_w[hit] += g * g
        weights[hit] += rate * g / np.sqrt(seen_w[hit])
        # transitions: gold pairs of neighbours against the expected ones
        inner = np.flatnonzero(cols[1:] > 0)
        want = np.zeros((k, k))
        np.add.at(want, (tag[inner], tag[inner + 1]), 1.0)
        g = (want - expected).astype(np.float32)
        seen_t += g * g
        trans += 0.3 * rate * g / np.sqrt(seen_t)
    return Model(labels, weights, trans)


def fit(docs: DataFrame, train_on, per_language: int = SAMPLE_PER_LANGUAGE) -> Model:
    """Fit on about ``per_language`` labelled documents a language, picked by hash, and
    of each on about ``PIECES`` of its pieces of ``PIECE`` code points (all of them if
    it has no more), picked by hash from the whole text.

    ``docs`` needs doc_id, text, lang; ``train_on`` says which rows may be used.
    """
    usable = docs.where(train_on & F.col("lang").isNotNull() & F.col("text").isNotNull()).select(F.col("doc_id").cast("string").alias("doc_id"), "text", "lang")
    counts = {r["lang"]: r["n"] for r in usable.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row a language
    if not counts:
        return Model([], np.zeros((1, 0), np.float32), np.zeros((0, 0), np.float32))
    share = F.create_map(*[F.lit(x) for lang, n in sorted(counts.items()) for x in (lang, int(min(1.0, per_language / n) * (1 << 30)))])
    # by id and text, as ids may be null or repeat; equal rows, which hash alike, are one
    spot = F.pmod(F.xxhash64("doc_id", "text", F.lit("language sample")), F.lit(1 << 30))
    picked = usable.where(spot < share[F.col("lang")]).withColumn("pieces", F.ceil(F.length("text") / PIECE))
    number = F.filter(F.sequence(F.lit(0).cast("long"), F.col("pieces") - 1), lambda i: F.pmod(F.xxhash64("doc_id", i), F.col("pieces")) < PIECES)
    rows = picked.where("pieces > 0").select("doc_id", "lang", "text", F.explode(number).alias("piece")).select("doc_id", "lang", "piece", F.substring("text", (F.col("piece") * PIECE + 1).cast("int"), F.lit(PIECE)).alias("text"))
    rows = rows.distinct().toPandas().sort_values(["doc_id", "piece", "lang", "text"])
    return train(rows["text"].tolist(), rows["lang"].tolist())


def predict(docs: DataFrame, model: Model, keep: list[str], lang: str = "lang_pred", score: str = "score") -> DataFrame:
    """Columns ``keep`` with the columns ``lang`` and ``score``, one row for each of
    ``docs``; kept columns of these names are replaced."""
    bounded_batches(docs.sparkSession)
    held = docs.sparkSession.sparkContext.broadcast(model)

    # not deterministic for the planner: so that it runs once, and behind no filter of its result
    @F.pandas_udf("lang string, score double")
    @lean
    def judge(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        own = held.value
        for texts in batches:
            parts = [own.documents(texts.iloc[at : at + ROWS_AT_ONCE].tolist()) for at in range(0, len(texts), ROWS_AT_ONCE)]
            yield pd.DataFrame({"lang": [x for langs, _ in parts for x in langs], "score": np.array([x for _, scores in parts for x in scores], float)})

    named = [c for c in keep if c not in (lang, score)]
    # only texts go to Python, and only results come back
    found = docs.select(*[F.col(f"`{c}`").alias(f"kept_{i}") for i, c in enumerate(named)], judge.asNondeterministic()("text").alias("judged"))
    return found.select(*[F.col(f"kept_{i}").alias(c) for i, c in enumerate(named)], F.col("judged.lang").alias(lang), F.col("judged.score").alias(score))


def label_words(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, word_no, word, lang, prob: each word with its most likely language."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    kind = dict(docs.dtypes)["doc_id"]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = held.value
        for pdf in batches:
            for doc_id, text in zip(pdf["doc_id"], pdf["text"]):
                words = (text or "").split()
                if not words or not own.labels:
                    continue
                post, _ = own.chains([text])[0]
                best = post.argmax(1)
                yield pd.DataFrame({"doc_id": doc_id, "word_no": np.arange(len(words)), "word": words, "lang": [own.labels[b] for b in best], "prob": post.max(1).astype(float)})

    return docs.select("doc_id", "text").mapInPandas(run, f"doc_id {kind}, word_no long, word string, lang string, prob double")
