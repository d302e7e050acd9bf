"""Language-model scores: corpus counts, and causal self-attention over subword ids.

Texts are words and one end token.  For the model a text is the sequence of the
subword ids of its words, each behind a space, in a public byte-level vocabulary,
and an end id.  An attention block reads every id before a place (a row of its
own for frequent ids, shared rows for the others) and predicts the class of the
next one; frequent ids are classes of their own, the others share classes by bands
of frequency, and within a class an id has its share of the class's smoothed
corpus count.  So the log10 probability of an id is
``log p(class | ids before) + log((c + 0.1) / (N_class + 0.1 * V_class))``, which sums
to one over the vocabulary, and a text's score is the sum over its ids.  The base
score takes words without context: ``log((c + 0.1) / (N + 0.1 * (V + 1)))``.

Counts come from every training text and stay distributed; what reaches the
driver is one row an id of the vocabulary and the words with at least
N / HEAD_WORDS occurrences, HEAD_WORDS at most.  Occurrences of other words are
joined with the count table.  The network learns from every id of every training
text: each round, tasks step through all windows of their own texts from the same
parameters, and the results are averaged by weight in levels.

Cases: null and empty texts consist of the end token; with no training text all
counts are 0; rows map one to one, so null and repeated ids keep a row each; very
long texts are scored in blocks; an empty table gives no row; other columns play
no part.
"""

from __future__ import annotations

import base64
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark import Broadcast, TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from comove.llm.attention import INPUTS, WINDOW, Adam, Attention, windows
from comove.llm.bpe import vocabulary_path
from comove.llm.common import bounded_batches, cut, held

#: Classes, and how many frequent ids are classes of their own (besides the end).
CLASSES, OWN_CLASS = 256, 191
HEAD_WORDS = 200_000
ROUNDS, BATCH, STEPS = 3, 32, 120
#: Distinct words that a task counts, and that a worker remembers, before it starts anew.
FLUSH, MEMO_WORDS = 200_000, 100_000
#: Words and windows that are taken through the network at once.
WORDS_AT_ONCE, WINDOWS_AT_ONCE = 60_000, 64
END = 50256


def tokens(text: str | None) -> list[bytes]:
    """Words of the ASCII-lower-cased text (bytes.split cuts at exactly 09-0D and 20)."""
    return (text or "").encode().lower().split()


def count_words(docs: DataFrame) -> DataFrame:
    """word, n over all texts, combined by task before the shuffle."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: Counter = Counter()
        frame = lambda: pd.DataFrame({"word": [w.decode() for w in seen], "n": np.fromiter(seen.values(), np.int64, len(seen))})
        for pdf in batches:
            for t in pdf["text"]:
                seen.update(tokens(t))
                if len(seen) > FLUSH:
                    yield frame()
                    seen.clear()
        if seen:
            yield frame()

    return docs.select("text").mapInPandas(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))


class Subwords:
    """Ids of a word as it stands behind a space."""

    def __init__(self, path: str):
        from comove import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.encode = tiktoken.Encoding("byte-level", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary

    def __call__(self, word: bytes) -> list[int]:
        return self.encode(" " + word.decode())


def id_counts(counts: DataFrame, path: str) -> pd.DataFrame:
    """id, n of the subwords of all words; at most one row an id of the vocabulary."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ids, seen = Subwords(path), np.zeros(END + 1, np.int64)
        for pdf in batches:
            for w, n in zip(pdf["word"], pdf["n"].tolist()):
                for i in ids(w.encode()):
                    seen[i] += n
        some = np.flatnonzero(seen)
        yield pd.DataFrame({"id": some, "n": seen[some]})

    return counts.mapInPandas(run, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).toPandas()


class Tables:
    """What workers need of the counts: classes and shares of ids, frequent words."""

    def __init__(self, ids: pd.DataFrame, head: pd.DataFrame, texts: int, words: int, distinct: int):
        n = np.zeros(END + 1, np.float64)
        n[ids["id"].to_numpy(np.int64)] = ids["n"].to_numpy(np.float64)
        n[END] = 0
        order = np.lexsort((np.arange(END + 1), -n))
        order = order[order != END]
        self.class_of = np.zeros(END + 1, np.int16)
        self.class_of[order[:OWN_CLASS]] = np.arange(1, OWN_CLASS + 1)
        # the others: bands of about equal mass, the more frequent ids first
        rest = order[OWN_CLASS:]
        mass = np.cumsum(n[rest] + 0.1)
        bands = CLASSES - OWN_CLASS - 1
        self.class_of[rest] = OWN_CLASS + 1 + np.minimum((mass / mass[-1] * bands).astype(np.int64), bands - 1)
        # input rows: the end, then the frequent ids, then rows that the others share
        half = INPUTS // 2
        self.row_of = np.zeros(END + 1, np.int16)
        self.row_of[order[: half - 1]] = np.arange(1, half)
        self.row_of[order[half - 1 :]] = half + order[half - 1 :] % (INPUTS - half)
        n[END] = texts
        self.share = np.bincount(self.class_of, n, CLASSES)
        kinds = np.bincount(self.class_of, minlength=CLASSES)
        self.log_id = np.log10((n + 0.1) / (self.share + 0.1 * kinds)[self.class_of])
        self.total, self.kinds, self.texts = words + texts, distinct + min(1, texts), texts
        self.log_total = np.log10(self.total + 0.1 * (self.kinds + 1))
        self.head = [w.encode() for w in head["word"]]
        self.head_log = np.log10(head["n"].to_numpy(np.float64) + 0.1)
        self.serial = zlib.crc32(b" ".join(self.head) + self.share.tobytes())


class Reader:
    """Turns texts into subword ids and count terms; remembers words met lately."""

    def __init__(self, tables: Tables, path: str):
        self.tables, self.ids = tables, Subwords(path)
        self.start()

    def start(self) -> None:
        self.number: dict[bytes, int] = {}
        self.begins, self.flat = np.zeros(1, np.int64), np.zeros(0, np.int32)
        self._learn(self.tables.head)

    def _learn(self, words: list[bytes]) -> None:
        self.number.update(zip(words, range(len(self.number), len(self.number) + len(words))))
        found = [self.ids(w) for w in words]
        sizes = np.fromiter(map(len, found), np.int64, len(found))
        self.begins = np.concatenate([self.begins, self.begins[-1] + np.cumsum(sizes)])
        self.flat = np.concatenate([self.flat, np.fromiter((i for w in found for i in w), np.int32, int(sizes.sum()))])

    def read(self, texts: list[str | None]) -> tuple[list[list[bytes]], np.ndarray, np.ndarray, np.ndarray]:
        """Words by text; over all words a number (from len(head) on: not a frequent
        word); subword ids of all texts, each behind and before an end id; and the
        number of subwords of each text."""
        words = [tokens(t) for t in texts]
        new = [w for w in set().union(*words) if w not in self.number] if words else []
        if len(self.number) + len(new) > len(self.tables.head) + MEMO_WORDS:
            self.start()
            new = [w for w in set().union(*words) if w not in self.number]
        if new:
            self._learn(new)
        get = self.number.__getitem__
        number = np.fromiter((get(w) for ws in words for w in ws), np.int64, sum(map(len, words)))
        size = (self.begins[1:] - self.begins[:-1])[number]
        ends = np.cumsum(size)
        total = int(ends[-1]) if len(ends) else 0
        ids = self.flat[np.repeat(self.begins[number] - (ends - size), size) + np.arange(total)] if total else np.zeros(0, np.int32)
        many = np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum([len(w) for w in words])]).astype(np.int64)]
        sizes = np.diff(many)
        flat = np.full(total + 2 * len(words), END, np.int32)
        flat[np.arange(total) + np.repeat(2 * np.arange(len(words)) + 1, sizes)] = ids
        return words, number, flat, sizes


def reader(tables: Broadcast, path: str) -> Reader:
    return held(("reader", path, tables.value.serial), lambda: Reader(tables.value, path))


def batches_of(flat: np.ndarray, sizes: np.ndarray, overlap: int | None = None, text: np.ndarray | None = None) -> tuple:
    """Inputs, targets, which targets count, and the text of each window, over texts of
    so many subwords laid out as ``Reader.read`` does.  Every id, and the end, is a
    target that counts once."""
    begin = np.cumsum(sizes + 2) - sizes - 2
    text, start, skip = windows(sizes + 1) if overlap is None else windows(sizes + 1, overlap)
    where = (begin[text] + start)[:, None] + np.arange(WINDOW + 1)[None]
    ok = (where[:, 1:] < (begin + sizes + 2)[text][:, None]) & (np.arange(WINDOW)[None] >= skip[:, None])
    got = flat[np.minimum(where, len(flat) - 1)]
    return got[:, :-1], got[:, 1:], ok, text


def start_model(tables: Tables) -> Attention:
    model = Attention(CLASSES)
    model.p["b"][:] = np.log(tables.share + 1.0) - np.log(tables.share.sum() + CLASSES)
    return model


def train(docs: DataFrame, tables: Broadcast, path: str) -> np.ndarray:
    """Parameters after rounds of local steps and weighted averages.

    Round r uses the texts whose hash leaves r modulo ROUNDS, and all their windows.
    Windows are learned in pools of STEPS batches as they come; a task with less
    than one pool repeats it up to STEPS steps.
    """
    spark = docs.sparkSession
    flat = start_model(tables.value).flat
    for r in range(ROUNDS):
        sent = spark.sparkContext.broadcast(flat)

        def run(batches: Iterator[pd.DataFrame], r: int = r, sent=sent) -> Iterator[pd.DataFrame]:
            own, t = reader(tables, path), tables.value
            local = Attention(CLASSES, sent.value)
            adam = Adam(len(local.flat), rate=(4e-3, 3e-3, 2e-3)[r % 3])
            pool, held_rows, pools, weight = [], 0, 0, 0.0

            def learn(least: int) -> None:
                x, y, ok = (np.concatenate(c) for c in zip(*pool))
                rng = np.random.default_rng(zlib.crc32(x.tobytes()))
                for _ in range(max(1, -(-least // -(-len(x) // BATCH)))):
                    order = rng.permutation(len(x))
                    for at in range(0, len(x), BATCH):
                        some = order[at : at + BATCH]
                        _, g = local.gradient(x[some].astype(np.int64), y[some], ok[some])
                        adam.step(local.flat, g)

            for pdf in batches:
                for at in range(0, len(pdf), 64):
                    _, _, ids, sizes = own.read(list(pdf["text"].iloc[at : at + 64]))
                    x, y, ok, _ = batches_of(ids, sizes, 0)
                    pool.append((t.row_of[x], t.class_of[y], ok))
                    held_rows += len(x)
                    weight += float(ok.sum())
                    if held_rows >= STEPS * BATCH:
                        learn(1)
                        pool, held_rows, pools = [], 0, pools + 1
            if pool:
                learn(1 if pools else STEPS)
            if weight:
                yield pd.DataFrame({"slot": [TaskContext.get().partitionId()], "weight": [weight], "flat": [local.flat.tobytes()]})

        def mean(pdf: pd.DataFrame) -> pd.DataFrame:
            total = sum(w * np.frombuffer(f, np.float32).astype(np.float64) for w, f in zip(pdf["weight"], pdf["flat"]))
            weight = pdf["weight"].sum()
            return pd.DataFrame({"slot": [int(pdf["slot"].iloc[0])], "weight": [float(weight)], "flat": [(total / weight).astype(np.float32).tobytes()]})

        schema = "slot long, weight double, flat binary"
        spot = F.xxhash64("text")
        own = docs.where(F.pmod(spot, F.lit(ROUNDS)) == r).select("text")
        tree = own.mapInPandas(run, schema)
        for groups in (4096, 64):  # at most 64 vectors of 0.6 MB reach the driver
            tree = tree.groupBy((F.col("slot") % groups).alias("slot")).applyInPandas(mean, schema)
        got = tree.toPandas().sort_values("slot")
        if len(got):
            flat = np.frombuffer(mean(got)["flat"].iloc[0], np.float32)
        sent.unpersist()
    return flat


@dataclass
class Model:
    """The count table (word, n), its digest for workers, and the network."""

    counts: DataFrame
    tables: Tables
    flat: np.ndarray
    path: str


def fit(docs: DataFrame, path: str | None = None) -> Model:
    """Learn from every text of ``docs``."""
    path = path or vocabulary_path("byte_bpe_50k.tiktoken")
    bounded_batches(docs.sparkSession)
    docs = docs.select(F.coalesce("text", F.lit("")).alias("text"))
    counts = cut(count_words(docs), "word-counts")
    texts = docs.count()
    words, distinct = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
    # at most HEAD_WORDS words can have this many occurrences
    head = counts.where(F.col("n") * HEAD_WORDS >= words).orderBy(F.desc("n"), "word").toPandas()
    tables = Tables(id_counts(counts, path), head, int(texts), int(words), int(distinct))
    sent = docs.sparkSession.sparkContext.broadcast(tables)
    return Model(counts, tables, train(docs, sent, path), path)


def log10_ids(model: Attention, t: Tables, flat: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """log10 probability of every text of so many subwords, its end included."""
    out = np.zeros(len(sizes))
    x, y, ok, text = batches_of(flat, sizes)
    for at in range(0, len(x), WINDOWS_AT_ONCE):
        to = at + WINDOWS_AT_ONCE
        some = y[at:to]
        logs = model.log10(t.row_of[x[at:to]].astype(np.int64), t.class_of[some]) + t.log_id[some]
        np.add.at(out, text[at:to], np.where(ok[at:to], logs, 0.0).sum(1))
    return out


def score_with(docs: DataFrame, fitted: Model) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of ``docs``
    (doc_id, text, held_out)."""
    spark, path = docs.sparkSession, fitted.path
    tables, flat = spark.sparkContext.broadcast(fitted.tables), spark.sparkContext.broadcast(fitted.flat)
    kind = dict(docs.dtypes)["doc_id"]
    # a column with nulls would reach pandas as floats and lose digits of large ids
    docs = docs.select(F.coalesce("doc_id", F.lit(0).cast(kind)).alias("doc_id"), F.col("doc_id").isNotNull().alias("given"), F.coalesce("text", F.lit("")).alias("text"), "held_out")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own, model, t = reader(tables, path), Attention(CLASSES, flat.value), tables.value
        many, serial = len(t.head), 0
        first = TaskContext.get().partitionId() << 33
        end_log = np.log10(t.texts + 0.1)
        for pdf in batches:
            chars = np.cumsum(pdf["text"].str.len().to_numpy())
            cuts = np.flatnonzero(np.diff(chars // (WORDS_AT_ONCE * 6), prepend=-1))
            for a, b in zip(cuts.tolist(), [*cuts[1:].tolist(), len(pdf)]):
                part = pdf.iloc[a:b]
                words, number, ids, sizes = own.read(list(part["text"]))
                told = log10_ids(model, t, ids, sizes)
                n = np.array([len(w) for w in words], np.int64)
                ends = np.concatenate([[0], np.cumsum(n)])
                rare = number >= many
                log_c = np.where(rare, 0.0, t.head_log[np.minimum(number, many - 1)] if many else 0.0)
                summed = lambda x: np.diff(np.concatenate([[0.0], np.cumsum(x)])[ends])
                spots = np.flatnonzero(rare)
                of = np.searchsorted(ends[1:], spots, "right")
                tails: list[list[str]] = [[] for _ in words]
                for i, j in zip(of.tolist(), (spots - ends[of]).tolist()):
                    tails[i].append(words[i][j].decode())
                yield pd.DataFrame({
                    "row_key": first + serial + np.arange(len(words)), "doc_id": part["doc_id"].to_numpy(), "given": part["given"].to_numpy(), "held_out": part["held_out"].to_numpy(),
                    "n_tokens": n + 1, "known": summed(~rare).astype(np.int64) + (t.texts > 0), "logs": summed(log_c) + end_log, "score": told, "rare": tails,
                })
                serial += len(words)

    scored = cut(docs.mapInPandas(run, f"row_key long, doc_id {kind}, given boolean, held_out boolean, n_tokens long, known long, logs double, score double, rare array<string>"), "scored")
    rare = scored.select("row_key", F.explode("rare").alias("word")).join(fitted.counts.select("word", "n"), "word", "left")
    rare = rare.groupBy("row_key").agg(F.sum(F.log10(F.coalesce("n", F.lit(0)) + 0.1)).alias("rare_logs"), F.count("n").alias("rare_known"))
    out = scored.drop("rare").join(rare, "row_key", "left")
    return out.select(
        F.when(F.col("given"), F.col("doc_id")).alias("doc_id"), "held_out", "n_tokens", (F.col("known") + F.coalesce("rare_known", F.lit(0))).cast("long").alias("n_known"),
        F.lit(fitted.tables.total).cast("long").alias("train_tokens"),
        (F.col("logs") + F.coalesce("rare_logs", F.lit(0.0)) - F.col("n_tokens") * F.lit(float(fitted.tables.log_total))).alias("base_score"), "score",
    )


def score(docs: DataFrame, held_out: Column, path: str | None = None) -> DataFrame:
    """Scores of all texts by a model learned from those where ``held_out`` is not true."""
    docs = docs.select("doc_id", "text", F.coalesce(held_out, F.lit(False)).alias("held_out"))
    return score_with(docs, fit(docs.where(~F.col("held_out")), path))
