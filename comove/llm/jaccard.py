"""Jaccard join of word shingle sets: subsets for small sets, inverted lists for large ones.

Sets that are equal form one class and travel once.  A small set announces its
fixed-size subsets (every size that a partner's size can ask of it); two small
sets that are similar share one.  A large set, and a small one that can have a
large partner, is listed under its prefix: the elements, rarest first, of which
any similar set must hold one.  The boundary is the size with the lowest total
cost: subsets announced below, list entries scanned above.

Elements known to be frequent stand last in the order of every set.  They are a
bounded table, gathered from counts over all texts; any table gives the same
links, a good one keeps the lists short.

Lists are not expanded into pairs.  Each is first compared with one leader, the
class with the most copies; what links to it is one component, and only members
of a list that are still in different components are compared further.  Pairs
are sieved by sizes and by how many elements stand before the shared one, then by an upper bound of the intersection from small
histograms, and what remains is decided on the whole sets.

That gives the components, not all links.  As links exist only inside components,
they are then counted there: every pair of classes of a component is compared, in
blocks of bounded size, and only counts leave a block.

Rows are told apart by a key over all that is given of them, not by their id.

Cases: null or wordless text has an empty set and no link; repeated and null ids
keep a row each and link like others; with fewer words than a shingle the whole
sequence is the only element.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import islice
from math import comb

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from comove.llm.common import bounded_batches, cut, lean
from comove.llm.components import components

#: Frequent elements: least count, and most that are kept in the broadcast table (16 bytes each).
FREQUENT, FREQUENT_ROWS = 8, 1_000_000
#: Most ids that are broadcast to pick texts.
BROADCAST_IDS = 2_000_000
#: No set larger than this is taken as small.
MOST_SMALL = 40
BINS = 256
#: Lists with at most so many pairs a row are compared pair by pair.
FEW_PAIRS = 8
CHARS_AT_ONCE = 1 << 20
#: Classes and bytes of sets in one side of a block when links are counted, and columns of a product at once.
BLOCK_ROWS, BLOCK_BYTES, BLOCK_COLUMNS = 1024, 4 << 20, 4096

_M1, _M2, _M3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit integers."""
    x = x + _M1
    x = (x ^ (x >> np.uint64(30))) * _M2
    x = (x ^ (x >> np.uint64(27))) * _M3
    return x ^ (x >> np.uint64(31))


_BYTE = mix(np.arange(256, dtype=np.uint64) + np.uint64(77))
_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
_STEP = np.uint64(0xD6E8FEB86659FD93)
_powers: list[np.ndarray] = []


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the hash's odd base and of its inverse modulo 2^64."""
    if not _powers or len(_powers[0]) < n:
        size = max(n, CHARS_AT_ONCE + 1)
        inverse = np.uint64(pow(int(_STEP), -1, 1 << 64))
        _powers[:] = [np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(size - 1, b, np.uint64)])) for b in (_STEP, inverse)]
    return _powers[0], _powers[1]


def word_hashes(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """A 64-bit hash of every word of ASCII-lower-cased UTF-8, and where it starts."""
    text = np.frombuffer(raw, np.uint8)
    gap = _SPACE[text]
    edge = np.diff(np.concatenate([[True], gap, [True]]).view(np.int8))
    starts, ends = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    if not len(starts):
        return np.zeros(0, np.uint64), starts
    up, down = powers(len(text))
    values = _BYTE[text] * up[: len(text)]
    values[gap] = 0
    return mix(np.add.reduceat(values, starts) * down[starts] + (ends - starts).astype(np.uint64)), starts


def shingle_sets(texts: list[str | None], k: int) -> list[np.ndarray]:
    """The sorted distinct ``k``-word shingle hashes of each text."""
    out: list[np.ndarray] = []
    at = 0
    while at < len(texts):
        group: list[bytes] = []
        size = 0
        while at < len(texts) and (not group or size + len(texts[at] or "") <= CHARS_AT_ONCE // 4):
            group.append((texts[at] or "").encode().lower())
            size += len(group[-1])
            at += 1
        hashes, starts = word_hashes(b" ".join(group))
        ends = np.cumsum([len(g) + 1 for g in group])
        to = np.searchsorted(starts, ends).tolist()
        rolled = np.zeros(0, np.uint64)
        if len(hashes) >= k:
            rolled = np.zeros(len(hashes) - k + 1, np.uint64)
            for i in range(k):
                rolled = mix(rolled + hashes[i : i + len(rolled)])
        begin = 0
        for end in to:
            if end - begin >= k:
                out.append(np.unique(rolled[begin : end - k + 1]))
            elif end > begin:
                whole = np.full(1, 1000 + end - begin, np.uint64)
                for h in hashes[begin:end]:
                    whole = mix(whole + h)
                out.append(whole)
            else:
                out.append(np.zeros(0, np.uint64))
            begin = end
    return out


class Rule:
    """similar: ``den * intersection >= num * union``."""

    def __init__(self, num: int, den: int):
        self.num, self.den = num, den

    def overlap(self, n, m):
        """Least intersection of similar sets of these sizes."""
        return -(-self.num * (n + m) // (self.num + self.den))

    def prefix(self, n: int) -> int:
        return n - -(-self.num * n // self.den) + 1

    def most(self, n: int) -> int:
        """Largest size of a similar set."""
        return self.den * n // self.num

    def least(self, n: int) -> int:
        return -(-self.num * n // self.den)

    def subset_sizes(self, n: int) -> list[int]:
        return sorted({int(self.overlap(n, m)) for m in range(self.least(n), self.most(n) + 1)} & set(range(1, n + 1)))

    def subsets(self, n: int) -> int:
        return sum(comb(n, c) for c in self.subset_sizes(n))


def boundary(rule: Rule, sizes: dict[int, int], scanned: float) -> int:
    """The largest small size, by total cost over the histogram of set sizes:
    subsets announced, against prefix entries times list entries scanned for each.
    A small set that can have a large partner pays for both."""
    best, at = None, 0
    for s in range(MOST_SMALL + 1):
        cost = 0.0
        for n, rows in sizes.items():
            if n <= s:
                cost += rows * rule.subsets(n)
            if rule.most(n) > s:
                cost += rows * rule.prefix(n) * (1 + scanned)
        if best is None or cost < best:
            best, at = cost, s
    return at


def frequent_elements(docs: DataFrame, k: int, rule: Rule) -> tuple[np.ndarray, np.ndarray, float]:
    """Elements in at least ``FREQUENT`` texts, with counts; and the mean number of
    texts that share an element in a batch.

    Prefixes take elements in hash order, so the lowest hashes are counted exactly;
    of the others, which stand in prefixes only behind many frequent ones, those that
    repeat within a batch are.
    """
    low = np.uint64(int((1.5 * (1 - rule.num / rule.den) + 0.05) * 2**64))

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        texts = (t for pdf in batches for t in pdf["text"])
        while part := list(islice(texts, 2500)):
            sets = shingle_sets(part, k)
            ids, n = np.unique(np.concatenate(sets), return_counts=True) if sets else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
            often = (n >= 3) | (mix(ids) < low)
            yield pd.DataFrame({"element": np.append(ids[often].view(np.int64), 0), "n": np.append(n[often], len(ids)), "kind": np.append(np.zeros(int(often.sum()), np.int32), 1).astype(np.int32)})
            yield pd.DataFrame({"element": [0], "n": [int(n.sum())], "kind": np.array([2], np.int32)})

    counted = cut(docs.select("text").mapInPandas(lean(count), "element long, n long, kind int").groupBy("kind", "element").agg(F.sum("n").alias("n")).where(f"kind > 0 or n >= {FREQUENT}"), "element-counts")
    totals = {r.kind: r.n for r in counted.where("kind > 0").collect()}
    common = counted.where(f"kind = 0 and n >= {FREQUENT}")
    least = FREQUENT
    while common.where(F.col("n") >= least).count() > FREQUENT_ROWS:
        least *= 2
    rows = common.where(F.col("n") >= least).select("element", "n").toPandas()
    ids = rows["element"].to_numpy(np.int64).view(np.uint64)
    order = np.argsort(ids)
    return ids[order], rows["n"].to_numpy(np.int64)[order], totals.get(2, 0) / max(1, totals.get(1, 0))


def keys_of(elements: np.ndarray, rule: Rule, small: int, common: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """What one set is listed under, and how many of its elements stand before that
    in the order of all elements (0 for subsets)."""
    n = len(elements)
    out, before = [], []
    if n <= small:
        mixed = mix(elements + np.uint64(5))
        total = mixed.sum(dtype=np.uint64)
        for c in rule.subset_sizes(n):
            left = total[None] if hasattr(total, "shape") and total.shape else np.array([total], np.uint64)
            picked = np.array([-1])
            for _ in range(n - c):  # leave out one more element, in ascending places
                where = np.arange(n)
                rows, cols = np.nonzero(where[None, :] > picked[:, None])
                left, picked = left[rows] - mixed[cols], cols
            out.append(mix(left + np.uint64(c << 1)))
            before.append(np.zeros(len(left), np.int32))
    if rule.most(n) > small:
        p = rule.prefix(n)
        if len(common):
            at = np.minimum(np.searchsorted(common, elements), len(common) - 1)
            rank = np.where(common[at] == elements, counts[at], 0)
            first = np.lexsort((mix(elements), rank))[:p]
            chosen = elements[first]
        else:
            chosen = elements[np.argsort(mix(elements))[:p]]
        out.append(mix(chosen ^ np.uint64(0xABCDEF)))
        before.append(np.arange(len(chosen), dtype=np.int32))
    return (np.concatenate(out), np.concatenate(before)) if out else (np.zeros(0, np.uint64), np.zeros(0, np.int32))


def histogram(elements: np.ndarray) -> bytes:
    return np.minimum(np.bincount((elements >> np.uint64(56)).astype(np.int64), minlength=BINS), 65535).astype("<u2").tobytes()


def described(docs: DataFrame, k: int, rule: Rule, small: int, common: np.ndarray, counts: np.ndarray) -> DataFrame:
    """row, doc_id, n, digest (128 bits of the set), keys, before, bins."""
    held = docs.sparkSession.sparkContext.broadcast((common, counts))
    kind = dict(docs.dtypes)["doc_id"]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        common, counts = held.value
        for pdf in batches:
            for at in range(0, len(pdf), 1000):
                part = pdf.iloc[at : at + 1000]
                sets = shingle_sets(list(part["text"]), k)
                listed = [keys_of(s, rule, small, common, counts) for s in sets]
                yield pd.DataFrame({
                    "row": part["row"].to_numpy(),
                    "doc_id": part["doc_id"].to_numpy(),
                    "given": part["given"].to_numpy(),
                    "n": [len(s) for s in sets],
                    "digest": [hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in sets],
                    "keys": [x.view(np.int64) for x, _ in listed],
                    "before": [x for _, x in listed],
                    "bins": [histogram(s) for s in sets],
                })

    # a column with nulls would reach pandas as floats and lose digits of large ids
    sent = docs.select("row", F.coalesce("doc_id", F.lit(0).cast(kind)).alias("doc_id"), F.col("doc_id").isNotNull().alias("given"), "text")
    got = sent.mapInPandas(lean(run), f"row long, doc_id {kind}, given boolean, n long, digest binary, keys array<long>, before array<int>, bins binary")
    return got.withColumn("doc_id", F.when(F.col("given"), F.col("doc_id"))).drop("given")


def sieve(pairs: DataFrame, rule: Rule) -> DataFrame:
    """Pairs (a, b, na, nb, bins_a, bins_b) whose histograms allow a link."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            if len(pdf):
                x, y = (np.frombuffer(b"".join(pdf[c]), "<u2").reshape(-1, BINS) for c in ("bins_a", "bins_b"))
                bound = np.minimum(x, y).astype(np.int64).sum(1)
                full = (x == 65535).any(1) | (y == 65535).any(1)
                ok = full | (bound >= rule.overlap(pdf["na"].to_numpy(), pdf["nb"].to_numpy()))
                yield pdf.loc[ok, ["a", "b"]]

    return pairs.mapInPandas(lean(run), "a long, b long")


def whole_sets(docs: DataFrame, ids: DataFrame, k: int) -> DataFrame:
    """id, elements: the sets of the rows whose keys are ``ids``.  ``docs``: row, text."""
    ids = cut(ids, "wanted")
    few = F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids

    def sets(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for at in range(0, len(pdf), 1000):
                part = pdf.iloc[at : at + 1000]
                yield pd.DataFrame({"id": part["row"].to_numpy(), "elements": [s.tobytes() for s in shingle_sets(list(part["text"]), k)]})

    # equal rows have one key, and one of them is enough
    wanted = docs.select("row", "text").join(few, F.col("row") == F.col("id"), "left_semi").dropDuplicates(["row"])
    return cut(wanted.mapInPandas(lean(sets), "id long, elements binary"), "sets")


def decide(docs: DataFrame, pairs: DataFrame, k: int, rule: Rule) -> DataFrame:
    """The pairs (a, b) that link, decided on whole sets.  ``docs``: row, text."""
    whole = whole_sets(docs, pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct(), k)
    joined = pairs.join(whole.select(F.col("id").alias("a"), F.col("elements").alias("x")), "a").join(whole.select(F.col("id").alias("b"), F.col("elements").alias("y")), "b")

    def check(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            keep = []
            for x, y in zip(pdf["x"], pdf["y"]):
                p, q = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                both = np.concatenate([p, q])
                both.sort(kind="stable")
                keep.append(int((both[1:] == both[:-1]).sum()) >= rule.overlap(len(p), len(q)))
            yield pdf.loc[keep, ["a", "b"]]

    return joined.mapInPandas(lean(check), "a long, b long").distinct()


def shared(x: list[np.ndarray], y: list[np.ndarray]) -> np.ndarray:
    """How many elements each set of ``x`` has in common with each of ``y``."""
    out = np.zeros((len(x), len(y)), np.float32)
    sides = []
    for sets in (x, y):
        sides.append((np.repeat(np.arange(len(sets)), [len(e) for e in sets]), np.concatenate(sets)))
    both = np.intersect1d(np.unique(sides[0][1]), np.unique(sides[1][1]), assume_unique=True)
    if not len(both):
        return out
    placed = []
    for rows, elements in sides:
        at = np.minimum(np.searchsorted(both, elements), len(both) - 1)
        ok = both[at] == elements
        rows, at = rows[ok], at[ok]
        order = np.argsort(at, kind="stable")
        placed.append((rows[order], at[order]))
    for low in range(0, len(both), BLOCK_COLUMNS):
        wide = min(BLOCK_COLUMNS, len(both) - low)
        parts = []
        for (rows, at), n in zip(placed, (len(x), len(y))):
            a, b = np.searchsorted(at, [low, low + wide])
            part = np.zeros((n, wide), np.float32)
            part[rows[a:b], at[a:b] - low] = 1
            parts.append(part)
        out += parts[0] @ parts[1].T
    return out


def links_inside(docs: DataFrame, classes: DataFrame, k: int, rule: Rule) -> DataFrame:
    """id, n_links: the similar classes of every class, over all pairs of a component.

    ``classes``: id, n, component.  Components of several blocks are dealt by pairs
    of blocks, the small ones are packed together.
    """
    sizes = classes.groupBy("component").agg(F.count(F.lit(1)).alias("m"), F.sum("n").alias("held")).where("m > 1")
    sizes = cut(sizes.withColumn("blocks", F.ceil(F.greatest(F.col("m") / BLOCK_ROWS, F.col("held") * 8 / BLOCK_BYTES))), "component-sizes")
    packs = sizes.where("blocks = 1").agg(F.greatest(F.sum("m") / BLOCK_ROWS, F.sum("held") * 8 / BLOCK_BYTES).alias("n")).first().n
    packs = max(1, int(packs or 0) + 1)
    inside = cut(classes.join(sizes.select("component", "blocks"), "component"), "inside")
    block = F.pmod(F.xxhash64("id"), F.col("blocks"))
    dealt = inside.withColumn("block", block).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    dealt = dealt.select(
        "id", "component", "block", (F.col("blocks") > 1).alias("large"), F.when(F.col("blocks") > 1, F.col("component")).otherwise(F.pmod(F.xxhash64("component"), F.lit(packs))).alias("pack"),
        F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"),
    )
    sets = whole_sets(docs, inside.select("id"), k)

    def counted(pdf: pd.DataFrame) -> pd.DataFrame:
        ids, n_links = [], []
        lo, hi = int(pdf["lo"].iloc[0]), int(pdf["hi"].iloc[0])
        pdf = pdf.sort_values("component", kind="stable")
        own = pdf["component"].to_numpy()
        starts = np.flatnonzero(np.append(True, own[1:] != own[:-1]))
        for a, b in zip(starts.tolist(), [*starts[1:].tolist(), len(pdf)]):
            part = pdf.iloc[a:b]
            elements = [np.frombuffer(e, np.uint64) for e in part["elements"]]
            key, first = part["id"].to_numpy(), part["block"].to_numpy() == lo
            x = np.flatnonzero(first)
            y = x if lo == hi else np.flatnonzero(~first)
            if not len(x) or not len(y):
                continue
            n = np.array([len(e) for e in elements], np.int64)
            alike = shared([elements[i] for i in x], [elements[i] for i in y]).astype(np.int64) >= rule.overlap(n[x][:, None], n[y][None])
            if lo == hi:
                np.fill_diagonal(alike, False)
            ids.append(key[x])
            n_links.append(alike.sum(1))
            if lo != hi:
                ids.append(key[y])
                n_links.append(alike.sum(0))
        return pd.DataFrame({"id": np.concatenate(ids), "n": np.concatenate(n_links)}) if ids else pd.DataFrame({"id": np.zeros(0, np.int64), "n": np.zeros(0, np.int64)})

    found = dealt.join(sets, "id").groupBy("large", "pack", "lo", "hi").applyInPandas(counted, "id long, n long")
    return found.groupBy("id").agg(F.sum("n").alias("n_links"))


def join_classes(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100, count_links: bool = True) -> DataFrame:
    """row, doc_id, digest, n_shingles, class_id (smallest id with the same set),
    n_links (other classes that are similar, all of them; left out without
    ``count_links``), component_id (smallest id of the component) and component
    (its key; null for an empty set).

    ``docs``: doc_id (long), text, and row (a key) if equal ids and texts are not
    to count as one row.  A null id is no smallest id unless there is no other.
    """
    bounded_batches(docs.sparkSession)
    rule = Rule(num, den)
    docs = docs.select(F.col("row") if "row" in docs.columns else F.xxhash64("doc_id", "text").alias("row"), "doc_id", "text")
    common, counts, scanned = frequent_elements(docs, k, rule)
    small = boundary(rule, size_histogram(docs, k), scanned)
    found = cut(described(docs, k, rule, small, common, counts), "described")
    classes = cut(
        found.where("n > 0").groupBy("digest").agg(F.min_by(F.struct("n", "keys", "before", "bins"), "row").alias("s"), F.min("row").alias("id"), F.min("doc_id").alias("class_id"), F.count(F.lit(1)).alias("copies"))
        .select("digest", "id", "class_id", "copies", "s.n", "s.keys", "s.before", "s.bins"),
        "classes",
    )
    entries = classes.select("id", "n", "copies", F.inline(F.arrays_zip(F.col("keys").alias("key"), F.col("before").alias("before"))))
    best = F.max(F.struct("copies", "id", "n", "before"))
    lists = entries.groupBy("key").agg(F.count(F.lit(1)).alias("size"), best.alias("lead")).where("size > 1")
    listed = cut(entries.join(lists, "key").select("key", "id", "n", "before", "copies", F.col("lead.id").alias("lead"), F.col("lead.n").alias("lead_n"), F.col("lead.before").alias("lead_before")), "lists")
    bins = classes.select("id", "bins")

    def tried(pairs: DataFrame) -> DataFrame:
        near = pairs.distinct().join(bins.select(F.col("id").alias("a"), F.col("bins").alias("bins_a")), "a").join(bins.select(F.col("id").alias("b"), F.col("bins").alias("bins_b")), "b")
        return cut(decide(docs, cut(sieve(near, rule), "pairs"), k, rule), "decided")

    def may(n: str, before: str, m: str, m_before: str):
        """Whether the first element that two sets share can be the one of this list:
        what stands before it is not shared, and the rest must suffice.  A similar
        pair passes in the list of its first shared element."""
        need = num * (F.col(n) + F.col(m))
        return (F.least(n, m) * den >= F.greatest(n, m) * num) & ((F.col(n) - F.col(before)) * (num + den) >= need) & ((F.col(m) - F.col(m_before)) * (num + den) >= need)

    def ordered(a: str, na: str, b: str, nb: str) -> list:
        return [F.least(a, b).alias("a"), F.greatest(a, b).alias("b"), F.when(F.col(a) < F.col(b), F.col(na)).otherwise(F.col(nb)).alias("na"), F.when(F.col(a) < F.col(b), F.col(nb)).otherwise(F.col(na)).alias("nb")]

    def labelled(links: DataFrame, rows: DataFrame) -> DataFrame:
        comp = components(links).withColumnRenamed("node", "id")
        return rows.join(comp, "id", "left").withColumn("component", F.coalesce("component", "id"))

    def still_apart() -> DataFrame:
        """Rows of the lists whose members are in several components."""
        rows = labelled(links, listed.select("key", "id", "n", "before", "copies"))
        keys = rows.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("key")
        return cut(rows.join(keys, "key"), "apart")

    links = tried(listed.where("id <> lead").where(may("n", "before", "lead_n", "lead_before")).select(*ordered("lead", "lead_n", "id", "n")))
    apart = still_apart()
    while True:
        many = apart.groupBy("key").agg(F.count(F.lit(1)).alias("m")).agg(F.coalesce(F.sum("m"), F.lit(0)).alias("rows"), F.coalesce(F.sum(F.col("m") * (F.col("m") - 1) / 2), F.lit(0)).alias("pairs")).first()
        if many.pairs <= FEW_PAIRS * many.rows:
            break
        # long lists get another leader, the best of what is outside the largest component
        main = apart.groupBy("key", "component").agg(F.count(F.lit(1)).alias("m")).groupBy("key").agg(F.max_by("component", F.struct("m", "component")).alias("main"))
        beyond = apart.join(main, "key").where("component <> main")
        second = beyond.groupBy("key").agg(F.max(F.struct("copies", "id", "n", "before", "component")).alias("next"))
        pairs = apart.join(second, "key").where("component <> next.component").select(F.col("next.id").alias("next"), F.col("next.n").alias("next_n"), F.col("next.before").alias("next_before"), "id", "n", "before").where(may("n", "before", "next_n", "next_before"))
        more = tried(pairs.select(*ordered("next", "next_n", "id", "n")).join(links.select("a", "b"), ["a", "b"], "left_anti"))
        grown = more.count()
        if grown:
            links = cut(links.unionByName(more).distinct(), "links")
            apart = still_apart()
        if grown * 50 < many.rows:  # leaders reach little more: the rest is compared as it stands
            break
    # whatever shares a list and is still apart
    if many.rows:
        other = apart.select("key", F.col("id").alias("id2"), F.col("n").alias("n2"), F.col("before").alias("before2"), F.col("component").alias("component2"))
        rest = apart.join(other, "key").where("component < component2").where(may("n", "before", "n2", "before2")).select(*ordered("id", "n", "id2", "n2"))
        links = cut(links.unionByName(tried(rest)).distinct(), "links")

    named = cut(labelled(links, classes.select("digest", "id", "class_id", "n")), "named")
    named = named.join(named.groupBy("component").agg(F.min("class_id").alias("component_id")), "component")
    if count_links:
        named = named.join(links_inside(docs, named.select("id", "n", "component"), k, rule), "id", "left")
    rows = found.select("row", "doc_id", "digest", F.col("n").alias("n_shingles")).join(named.drop("id", "n"), "digest", "left")
    some = F.col("component").isNotNull()
    return rows.select(
        "row", "doc_id", "digest", "n_shingles", F.when(some, F.col("class_id")).otherwise(F.col("doc_id")).alias("class_id"),
        *([F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links")] if count_links else []),
        F.when(some, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"), "component",
    )


def size_histogram(docs: DataFrame, k: int) -> dict[int, int]:
    """Texts by number of shingles (with repeats), small ones only: a few numbers."""
    words = F.size(F.split(F.coalesce(F.trim("text"), F.lit("")), r"[\x20\x09-\x0D]+"))
    short = docs.where(F.length("text") < 40 * (MOST_SMALL + k)).select(F.greatest(words - (k - 1), F.lit(1)).alias("n"))
    return {r.n: r.rows for r in short.where(F.col("n") <= 2 * MOST_SMALL).groupBy("n").agg(F.count(F.lit(1)).alias("rows")).collect()}
