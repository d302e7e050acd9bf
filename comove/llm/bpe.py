"""Byte-level BPE with a minimal acyclic transducer as its lexicon.

Frequent words are compiled, with their ids, into an automaton whose equal
suffix states are shared.  A word's rank (the number of smaller words, summed
from counts stored on the arcs) addresses its ids.  The automaton is four flat
arrays in one file that workers memory-map and walk for all new words of a
batch at once.  A word that it lacks is merged exactly by the vocabulary's merge
ranks, so the lexicon changes speed and never results.

Cases: null text counts as empty (no ids); the added token's string becomes its
id; long words merge with a heap in n log n; any code point outside UTF-8
(lone surrogates) cannot occur in Spark strings.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import os
import re
import tempfile
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from comove.llm.common import bounded_batches, cut, held, lean, let_go

#: Words that the lexicon keeps.
LEXICON_WORDS = 200_000
#: Bytes of chunks, ids and their places that a worker remembers before it starts anew,
#: and of texts whose words a task counts at once.
MEMO_BYTES, COUNTED_BYTES = 40 << 20, 16 << 20

#: The byte-level pre-tokenizer's pattern; its white space is
#: Unicode's White_Space, which differs from Python's at U+001C to U+001F.
SPACE = r"\t\n\x0b\x0c\r \x85\xa0  -     　"
PATTERN = (
    r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+"
    rf"| ?[^{SPACE}\p{{L}}\p{{N}}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+"
)

#: Letters, a word, with marks behind them, which are another.
SIMPLE = r"^(?P<letters>[A-Za-zÀ-ÖØ-öø-ÿ]+)(?P<marks>[.,;:!?]*)$"
ODD_ASCII = b"\0\t\x0b\x0c\r\x1c\x1d\x1e\x1f"
ODD_WIDE = "\x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000"


def vocabulary_path(name: str = "byte_bpe_50k.json") -> str:
    from comove import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_symbols() -> list[str]:
    """The printable symbol that stands for each byte in the vocabulary file."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    symbols = {b: chr(b) for b in plain}
    for b in range(256):
        if b not in symbols:
            symbols[b] = chr(256 + len(symbols) - len(plain))
    return [symbols[b] for b in range(256)]


class Merger:
    """The vocabulary: merges any word exactly."""

    def __init__(self, path: str):
        import regex

        with open(path, encoding="utf-8") as f:
            data = json.load(f)
        model = data["model"]
        to_byte = {s: b for b, s in enumerate(byte_symbols())}
        vocab = model["vocab"]
        as_bytes = lambda s: bytes(to_byte[c] for c in s)
        self.first = [vocab[s] for s in byte_symbols()]
        self.rank: dict[tuple[int, int], int] = {}
        self.made: list[int] = []
        for rank, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.rank[vocab[a], vocab[b]] = rank
            self.made.append(vocab[a + b])
        self.special = {t["content"]: t["id"] for t in data["added_tokens"]}
        top = max([*vocab.values(), *self.special.values()])
        self.bytes_of: list[bytes] = [b""] * (top + 1)
        for s, i in vocab.items():
            self.bytes_of[i] = as_bytes(s)
        for s, i in self.special.items():
            self.bytes_of[i] = s.encode()
        self.words = regex.compile(PATTERN).findall
        self.added = re.compile("|".join(map(re.escape, self.special))) if self.special else None

    @staticmethod
    def plain(text: str) -> bool:
        """Whether spaces and line ends stand alone and no other white space, nor NUL, occurs."""
        raw = text.encode()
        return not (
            "  " in text or "\n\n" in text or " \n" in text or "\n " in text
            or len(raw.translate(None, ODD_ASCII)) < len(raw)
            or (len(raw) != len(text) and any(c in text for c in ODD_WIDE))
        )

    @staticmethod
    def chunks(text: str) -> list[str] | None:
        """The text cut before each space and around each line end, or None where
        that could differ from the pattern's own cuts: two white-space characters
        in a row, others than space and line end, or NUL (used as the cut mark).

        A lone space always starts a word and a lone line end is always a word of
        its own, so no word of the pattern spans such a cut.
        """
        if not text:
            return []
        if not Merger.plain(text):
            return None
        return [c for c in text.replace(" ", "\0 ").replace("\n", "\0\n\0").split("\0") if c]

    def pieces(self, text: str) -> list[str]:
        """The text's words in order; an added token's string is a word of its own."""
        if self.added is None or not self.added.search(text):
            return self.words(text)
        out: list[str] = []
        at = 0
        for m in self.added.finditer(text):
            out += self.words(text[at : m.start()])
            out.append(m.group())
            at = m.end()
        return out + self.words(text[at:])

    def merge(self, word: str) -> list[int]:
        if word in self.special:
            return [self.special[word]]
        ids = [self.first[b] for b in word.encode()]
        return self._short(ids) if len(ids) <= 48 else self._long(ids)

    def _short(self, ids: list[int]) -> list[int]:
        rank, made = self.rank, self.made
        none = 1 << 60
        ranks = [rank.get(p, none) for p in zip(ids, ids[1:])]
        while ranks:
            best = min(ranks)
            if best == none:
                break
            at = ranks.index(best)
            ids[at] = made[best]
            del ids[at + 1], ranks[at]
            if at:
                ranks[at - 1] = rank.get((ids[at - 1], ids[at]), none)
            if at < len(ranks):
                ranks[at] = rank.get((ids[at], ids[at + 1]), none)
        return ids

    def _long(self, ids: list[int]) -> list[int]:
        n = len(ids)
        after = [*range(1, n), -1]
        before = [-1, *range(n - 1)]
        heap: list[tuple[int, int, int, int]] = []

        def offer(i: int) -> None:
            j = after[i]
            if j >= 0 and (got := self.rank.get((ids[i], ids[j]))) is not None:
                heapq.heappush(heap, (got, i, ids[i], ids[j]))

        for i in range(n - 1):
            offer(i)
        while heap:
            rank, i, a, b = heapq.heappop(heap)
            j = after[i]
            if ids[i] != a or j < 0 or ids[j] != b:
                continue
            ids[i] = self.made[rank]
            ids[j] = -1
            after[i] = after[j]
            if after[j] >= 0:
                before[after[j]] = i
            if before[i] >= 0:
                offer(before[i])
            offer(i)
        return [x for x in ids if x >= 0]


class Transducer:
    """Minimal acyclic automaton over bytes, addressed by rank, with id outputs."""

    MAGIC = np.uint32(0x5452414E)

    @staticmethod
    def build(words: dict[bytes, list[int]]) -> bytes:
        """Compile sorted words incrementally; the unchecked path's tail is frozen
        into the register of equal states as soon as the next word leaves it."""
        register: dict[tuple, int] = {}
        states: list[tuple] = []
        counts: list[int] = []
        path: list[tuple[list, bool]] = [([], False)]  # (arcs, final)

        def freeze(node) -> int:
            arcs, final = node
            key = (final, tuple(arcs))
            if key not in register:
                register[key] = len(states)
                states.append(key)
                counts.append(int(final) + sum(counts[t] for _, t in arcs))
            return register[key]

        last = b""
        labels: list[int] = []
        for w in sorted(words):
            shared = 0
            for x, y in zip(w, last):
                if x != y:
                    break
                shared += 1
            while len(path) - 1 > shared:
                node = path.pop()
                path[-1][0].append((labels.pop(), freeze(node)))
            for b in w[shared:]:
                path.append(([], False))
                labels.append(b)
            path[-1] = (path[-1][0], True)
            last = w
        while len(path) > 1:
            node = path.pop()
            path[-1][0].append((labels.pop(), freeze(node)))
        root = freeze(path[0])

        final = np.array([s[0] for s in states], np.uint8)
        keys, targets, skipped = [], [], []
        for i, (is_final, arcs) in enumerate(states):
            before = int(is_final)
            for label, target in arcs:
                keys.append(i * 256 + label)
                targets.append(target)
                skipped.append(before)
                before += counts[target]
        ids = [words[w] for w in sorted(words)]
        starts = np.cumsum([0, *map(len, ids)])
        packed = np.array([x for i in ids for x in i] + [0] * (int(starts[-1]) % 2), "<u4")
        arrays = [
            np.array([root], np.int64), final.astype(np.int64), np.array(keys, np.int64), np.array(targets, np.int64),
            np.array(skipped, np.int64), np.array(starts, np.int64), packed.view("<i8"),
        ]
        head = np.array([Transducer.MAGIC, *(len(a) for a in arrays)], np.int64)
        return b"".join(a.astype("<i8").tobytes() for a in [head, *arrays])

    def __init__(self, path: str):
        flat = np.asarray(np.memmap(path, "<i8", "r"))
        at, got = 8, []
        for n in flat[1:8].tolist():
            got.append(flat[at : at + n])
            at += n
        self.root, self.final, self.keys, self.targets, self.skipped, self.starts, ids = got
        self.ids = memoryview(ids).cast("B")

    def ranks(self, words: list[bytes]) -> np.ndarray:
        """Rank of each word, or -1; all words walk the automaton side by side."""
        n = len(words)
        out = np.full(n, -1, np.int64)
        if not n or not len(self.keys):
            return out
        sizes = np.fromiter(map(len, words), np.int64, n)
        ends = np.cumsum(sizes)
        text = np.frombuffer(b"".join(words), np.uint8)
        live = np.flatnonzero(sizes > 0)
        state = np.full(n, self.root[0], np.int64)
        rank = np.zeros(n, np.int64)
        step = 0
        while live.size:
            done = sizes[live] == step
            over = live[done]
            ok = over[self.final[state[over]] == 1]
            out[ok] = rank[ok]
            live = live[~done]
            if not live.size:
                break
            want = state[live] * 256 + text[ends[live] - sizes[live] + step]
            slot = np.minimum(np.searchsorted(self.keys, want), len(self.keys) - 1)
            hit = self.keys[slot] == want
            live, slot = live[hit], slot[hit]
            rank[live] += self.skipped[slot]
            state[live] = self.targets[slot]
            step += 1
        return out

    def lookup(self, words: list[bytes]) -> list[bytes | None]:
        """Ids of each word as little-endian unsigned 32-bit integers, or None."""
        rank = self.ranks(words)
        if len(self.starts) < 2:
            return [None] * len(words)
        spans = zip(rank.tolist(), (4 * self.starts[rank]).tolist(), (4 * self.starts[rank + 1]).tolist())
        return [None if r < 0 else bytes(self.ids[a:b]) for r, a, b in spans]


class Codec:
    """What a worker holds: vocabulary, automaton, and the words met lately."""

    def __init__(self, path: str, blob: bytes):
        self.merger = Merger(path)
        fd, name = tempfile.mkstemp(suffix=".fst")
        with os.fdopen(fd, "wb") as f:
            f.write(blob)
        self.lexicon = Transducer(name)
        os.unlink(name)  # the mapping outlives the name, nothing stays behind
        self.memo: dict[str, bytes] = {}
        self.memo_bytes = 0

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text.  Chunks met before come from memory; the words of new
        chunks walk the automaton together, and what it lacks is merged."""
        split = [self._split(t) for t in texts]
        new: set[str] = set()
        for chunks in split:
            new.update(chunks)
        memo = self.memo
        fresh = [c for c in new if c not in memo]
        if self.memo_bytes > MEMO_BYTES:
            memo.clear()
            self.memo_bytes = 0
            fresh = list(new)
        self._learn(fresh)
        get = memo.__getitem__
        return [b"".join(map(get, chunks)) for chunks in split]

    def _split(self, text: str) -> list[str]:
        special = self.merger.added
        if special is not None and special.search(text):
            return self.merger.pieces(text)
        chunks = self.merger.chunks(text)
        return self.merger.words(text) if chunks is None else chunks

    def _learn(self, chunks: list[str]) -> None:
        special = self.merger.special
        words = [[c] if c in special else self.merger.words(c) for c in chunks]
        known: dict[str, bytes] = dict.fromkeys(w for ws in words for w in ws)
        listed = list(known)
        for w, ids in zip(listed, self.lexicon.lookup([w.encode() for w in listed])):
            known[w] = ids if ids is not None else np.array(self.merger.merge(w), "<u4").tobytes()
        for c, ws in zip(chunks, words):
            self.memo[c] = ids = known[ws[0]] if len(ws) == 1 else b"".join([known[w] for w in ws])
            self.memo_bytes += 190 + len(c) + len(ids)  # objects and their place in the table

    def decode(self, ids: bytes) -> str:
        of = self.merger.bytes_of
        return b"".join(map(of.__getitem__, np.frombuffer(ids, "<u4").tolist())).decode("utf-8", "replace")


def codec(path: str, broadcast, print_of: str) -> Codec:
    """One codec for each worker process, vocabulary and lexicon (by its digest)."""
    return held(("codec", path, print_of), lambda: Codec(path, broadcast.value))


def word_counts(merger: Merger, texts: list[str]) -> Iterator[pa.RecordBatch]:
    """word, n of whole texts, some words in several rows.  Texts that ``Merger.chunks``
    may cut are cut at their spaces and counted as arrays; only distinct pieces that are
    more than letters and marks behind them need the pattern."""
    seen: Counter = Counter()
    rests = []
    for t in texts:
        if (merger.added is not None and merger.added.search(t)) or not merger.plain(t):
            seen.update(merger.pieces(t))
            continue
        head, space, rest = t.partition(" ")
        seen.update(merger.words(head))
        if space:
            rests.append(rest)
    if rests:
        found = pc.value_counts(pc.split_pattern(pa.array(rests, pa.large_string()), " ").flatten())
        piece, n = found.field("values").cast(pa.string()), found.field("counts")
        simple = pc.extract_regex(piece, SIMPLE)
        for w, k in zip(piece.filter(simple.is_null()).to_pylist(), n.filter(simple.is_null()).to_pylist()):
            for x in merger.words(" " + w):
                seen[x] += k
        kept, n = simple.drop_null(), n.filter(simple.is_valid())
        marks = pa.table({"word": kept.field("marks"), "n": n}).group_by("word").aggregate([("n", "sum")])
        for w, k in zip(marks["word"].to_pylist(), marks["n_sum"].to_pylist()):
            if w:
                seen[w] += k
        yield pa.record_batch([pc.binary_join_element_wise("", kept.field("letters"), " "), n.cast(pa.int64())], ["word", "n"])
    yield pa.record_batch([pa.array(list(seen), pa.string()), pa.array(list(seen.values()), pa.int64())], ["word", "n"])


def frequent_words(docs: DataFrame, path: str, words: int = LEXICON_WORDS) -> DataFrame:
    """The most frequent words of all texts.

    They are the lexicon, an index: words outside it are merged exactly.  Every text is
    counted whole; counts are gathered by task and summed.  The count that the top ends
    at comes from how many words have each count, so that no partition sends its own top;
    of the words with that count about as many as fit are kept, by hash.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merger, texts, size = Merger(path), [], 0
        for batch in batches:
            texts += batch.column(0).to_pylist()
            size += batch.nbytes
            if size > COUNTED_BYTES:
                yield from word_counts(merger, texts)
                texts, size = [], 0
        yield from word_counts(merger, texts)

    counts = docs.where(F.col("text").isNotNull()).select("text").mapInArrow(lean(count), "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    counts = cut(counts.where("length(word) <= 64 and n > 1"), "words")
    left = words
    for n, many in sorted(map(tuple, counts.groupBy("n").agg(F.count(F.lit(1))).collect()), reverse=True):
        if many > left:
            return counts.where((F.col("n") > n) | ((F.col("n") == n) & (F.pmod(F.xxhash64("word"), F.lit(many)) < left)))
        left -= many
    return counts


def compile_lexicon(spark: SparkSession, docs: DataFrame, path: str, **bounds) -> bytes:
    merger = Merger(path)
    words = [r.word for r in frequent_words(docs, path, **bounds).select("word").collect()]
    return Transducer.build({w.encode(): merger.merge(w) for w in words if w not in merger.special})


def encode_documents(docs: DataFrame, path: str | None = None, id_col: str = "doc_id", with_ids: bool = False, with_decoded: bool | None = None, **bounds) -> DataFrame:
    """Encode and decode every whole text.

    Returns ``doc_id, n_tokens, ids_sha256, decoded_sha256`` and, with
    ``with_ids``, ``ids`` (little-endian unsigned 32-bit integers) and, with
    ``with_decoded`` (as ``with_ids`` unless said), ``decoded``.  Rows map one to one; repeated rows repeat their result.
    """
    path = path or vocabulary_path()
    spark = docs.sparkSession
    bounded_batches(spark)
    docs = docs.select(F.col(id_col).alias("doc_id"), "text")
    lexicon = compile_lexicon(spark, docs, path, **bounds)
    blob, print_of = spark.sparkContext.broadcast(lexicon), hashlib.sha256(lexicon).hexdigest()
    kind = dict(docs.dtypes)["doc_id"]
    with_decoded = with_ids if with_decoded is None else with_decoded
    schema = f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids binary" * with_ids + ", decoded string" * with_decoded

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = codec(path, blob, print_of)
        for pdf in batches:
            for at in range(0, len(pdf), 256):
                part = pdf.iloc[at : at + 256]
                texts = ["" if t is None else t for t in part["text"]]
                ids = own.encode(texts)
                back = [own.decode(x) for x in ids]
                out = {
                    "doc_id": part["doc_id"].to_numpy(),
                    "n_tokens": [len(x) // 4 for x in ids],
                    "ids_sha256": [hashlib.sha256(x).hexdigest() for x in ids],
                    "decoded_sha256": [hashlib.sha256(x.encode()).hexdigest() for x in back],
                }
                yield pd.DataFrame(out | ({"ids": ids} if with_ids else {}) | ({"decoded": back} if with_decoded else {}))
        let_go()

    return docs.mapInPandas(run, schema)
