"""Benchmark decontamination over a positional inverted index, in DataFrame operations only.

A posting is a training token: its row, its place, and its term, which is the word
with the word behind it, or the word alone.  Stored are the postings whose terms
the benchmark asks for: every neighbouring pair of words of an item, the word of
an item of one word, and the ``NEAR_TERMS`` words of every item that the fewest
items hold.  One pass over the texts makes the index; looked-up terms are found
in it, whatever their number, and no text is read again.

Phrases: a window of n words is n - 1 pairs at known offsets.  Windows are
ordered by the lengths of their lists; the rarest one, shifted by its offset,
gives the possible starts, the next one's shifted list cuts them down, and those
that remain must stand in the shifted lists of all other pairs.  Lists meet by
(row, term, place), so a frequent term makes no hot task, and a window with a term
without list is not looked up.

Proximity: the lists of an item's few rarest words meet within a span of places.

The benchmark's terms and windows are broadcast only while they are few
(``BROADCAST_ROWS``); beyond that the same joins shuffle.

Cases: null or wordless text has no words and no hit; items without words, null
ones among them, are dropped; an item with a null id is matched but counted by no
name; repeated document rows each get their result; repeated items count once;
very long texts and items are taken whole; with an empty benchmark nothing is
hit, an empty table of documents gives no row; other columns play no part.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from comove.llm.common import ascii_lower, cut

WINDOW = 13
#: Words of an item that proximity asks for, and the places that they may span.
NEAR_TERMS, SPAN = 3, 13
#: Most rows of terms or windows that are broadcast (about 50 MB).
BROADCAST_ROWS = 300_000

NOT_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(text: Column) -> Column:
    """Words of lower-cased text; an empty string may stand first or last."""
    return F.split(ascii_lower(F.coalesce(text, F.lit(""))), NOT_WORD)


def _small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def row_key() -> Column:
    """Tells document rows apart by id and text; equal rows share it."""
    return F.xxhash64("doc_id", "text")


def worded(items: DataFrame) -> DataFrame:
    """item_id, words: the distinct items that have words."""
    own = items.select("item_id", F.filter(words(F.col("text")), lambda w: w != "").alias("words"))
    return own.where(F.size("words") > 0).distinct()


def item_windows(own: DataFrame, width: int = WINDOW) -> DataFrame:
    """item_id, phrase, length, terms: the windows of every item; ``phrase`` is their
    words as one text, ``terms`` their pairs in order (the word, if it is one)."""
    own = own.withColumn("length", F.least(F.size("words"), F.lit(width)))
    cut_at = own.select("item_id", "words", "length", F.explode(F.sequence(F.lit(1), F.size("words") - F.col("length") + 1)).alias("start"))
    own = cut_at.select("item_id", "length", F.slice("words", F.col("start"), F.col("length")).alias("words")).distinct()
    pairs = F.zip_with(F.slice("words", 1, F.greatest(F.col("length") - 1, F.lit(1))), F.slice("words", 2, F.greatest(F.col("length") - 1, F.lit(1))), lambda a, b: F.concat_ws(" ", a, b))
    return own.select("item_id", F.array_join("words", " ").alias("phrase"), "length", pairs.alias("terms"))


def rare_words(own: DataFrame, most: int = NEAR_TERMS) -> DataFrame:
    """item, item_id, k, word: of every item the words that the fewest items hold."""
    held = own.select(F.xxhash64("item_id", "words").alias("item"), "item_id", F.explode(F.array_distinct("words")).alias("word"))
    few = held.groupBy("word").agg(F.count(F.lit(1)).alias("n"))
    first = F.slice(F.array_sort(F.collect_list(F.struct("n", "word"))), 1, most)
    found = held.join(few, "word").groupBy("item", "item_id").agg(first.alias("few"))
    return found.select("item", "item_id", F.size("few").alias("k"), F.explode("few.word").alias("word"))


def postings(docs: DataFrame, pairs: DataFrame, single: DataFrame) -> DataFrame:
    """One pass over the texts: a row for each token whose pair (a, b of ``pairs``) or
    word (word of ``single``) is asked for, and for each text's last place.

    doc_id, row, pos, pair and word (null: not asked for), n_words (at the last place).
    """
    every = words(F.col("text"))
    rows = docs.select("doc_id", row_key().alias("row"), every.alias("w"))
    # an empty string stands only at the ends
    rows = rows.withColumn("w", F.when(F.element_at("w", 1) == "", F.slice("w", 2, F.size("w"))).otherwise(F.col("w")))
    rows = rows.withColumn("w", F.when((F.size("w") > 0) & (F.try_element_at("w", F.lit(-1)) == ""), F.slice("w", 1, F.size("w") - 1)).otherwise(F.col("w")))
    placed = rows.select("doc_id", "row", F.posexplode_outer(F.arrays_zip(F.col("w").alias("a"), F.slice("w", 2, F.greatest(F.size("w"), F.lit(1))).alias("b"))).alias("pos", "at"))
    placed = placed.select("doc_id", "row", "pos", F.col("at.a").alias("a"), F.col("at.b").alias("b"))
    asked = placed.join(_small(pairs.select("a", "b", F.lit(True).alias("paired"))), ["a", "b"], "left")
    asked = asked.join(_small(single.select(F.col("word").alias("a"), F.lit(True).alias("alone"))), "a", "left")
    last = F.col("b").isNull()
    return asked.where(last | F.col("paired") | F.col("alone")).select(
        "doc_id", "row", "pos", F.when(F.col("paired"), F.concat_ws(" ", "a", "b")).alias("pair"), F.when(F.col("alone"), F.col("a")).alias("word"),
        F.when(last, F.coalesce(F.col("pos") + 1, F.lit(0))).cast("long").alias("n_words"),
    )


def build_index(docs: DataFrame, own: DataFrame, windows: DataFrame, near: DataFrame | None) -> tuple[DataFrame, DataFrame]:
    """The index (row, term, pos), and doc_id, row, n_words of every document row."""
    terms = windows.select(F.explode("terms").alias("term")).distinct()
    two = F.split("term", " ")
    pairs = cut(terms.where(F.size(two) == 2).select(two[0].alias("a"), two[1].alias("b")), "pairs")
    single = terms.where(F.size(two) == 1).select(F.col("term").alias("word"))
    if near is not None:
        single = single.unionByName(near.select("word")).distinct()
    hits = cut(postings(docs, pairs, cut(single, "single")), "postings")
    lists = hits.select("row", "pos", F.explode(F.array_compact(F.array("pair", "word"))).alias("term")).distinct()
    return cut(lists, "index"), hits.where("n_words is not null").select("doc_id", "row", "n_words")


def phrase_matches(index: DataFrame, windows: DataFrame) -> DataFrame:
    """row, begin, length, phrase: every occurrence of a window."""
    lengths = cut(index.groupBy("term").agg(F.count(F.lit(1)).alias("n")), "list-lengths")
    placed = windows.select("phrase", "length", "terms").distinct().select("phrase", "length", F.size("terms").alias("m"), F.posexplode("terms").alias("offset", "term"))
    by_rarity = placed.join(_small(lengths), "term").groupBy("phrase", "length", "m").agg(F.array_sort(F.collect_list(F.struct("n", "term", "offset"))).alias("lists"))
    sought = cut(by_rarity.where(F.size("lists") == F.col("m")).select("phrase", "length", "m", "lists"), "sought")
    first = sought.select("phrase", F.col("lists")[0]["term"].alias("term"), F.col("lists")[0]["offset"].alias("offset"))
    starts = index.join(_small(first), "term").select("row", "phrase", (F.col("pos") - F.col("offset")).alias("begin"))

    def met(starts: DataFrame, rank: int, upto: int) -> DataFrame:
        """The starts that stand in the shifted lists of these ranks."""
        some = F.slice("lists", rank + 1, upto - rank)
        needed = sought.where(F.col("m") > rank).select("phrase", F.least(F.col("m"), F.lit(upto)).alias("m"), F.posexplode(some).alias("k", "list"))
        needed = needed.select("phrase", (F.col("m") - rank).alias("left"), F.col("list.term").alias("term"), F.col("list.offset").alias("offset"), F.expr("shiftleft(1L, k)").alias("bit"))
        probes = starts.join(_small(needed), "phrase").select("row", "phrase", "begin", "left", "bit", "term", (F.col("begin") + F.col("offset")).alias("pos"))
        seen = probes.join(index.hint("merge"), ["row", "term", "pos"]).groupBy("row", "phrase", "begin", "left").agg(F.bit_or("bit").alias("seen"))
        whole = seen.where(F.bit_count("seen") == F.col("left")).select("row", "phrase", "begin")
        short = starts.join(_small(sought.where(F.col("m") <= rank).select("phrase")), "phrase", "left_semi")
        return whole.unionByName(short)

    few = cut(met(starts, 1, 2), "starts")
    return met(few, 2, 64).join(sought.select("phrase", "length"), "phrase").select("row", "begin", "length", "phrase")


def near_matches(listed: DataFrame, span: int) -> DataFrame:
    """query_id, row, first, last: the tightest places where all k words of a query
    stand within ``span`` places, for each posting of its rarest word.

    ``listed``: query_id, k, rank (from 1, the rarest first), row, pos.  Every place
    where a span that holds the posting can begin is tried, with the first posting of
    each other word from there on, so no span with all words is missed.
    """
    near = listed.where("rank > 1").select("query_id", "row", "rank", F.col("pos").alias("other"), F.explode(F.array(*[(F.col("pos") / span).cast("int") + d for d in (-1, 0, 1)])).alias("cell"))
    lead = listed.where("rank = 1").withColumn("cell", (F.col("pos") / span).cast("int"))
    met = lead.drop("rank").join(near, ["query_id", "row", "cell"], "left").where(F.col("other").isNull() | (F.abs(F.col("other") - F.col("pos")) < span))
    # a place holds one word, so a posting meets fewer than 2 * span others
    met = met.groupBy("query_id", "k", "row", "pos").agg(F.collect_list(F.when(F.col("other").isNotNull(), F.struct("rank", "other"))).alias("near"))
    begins = F.array_distinct(F.concat(F.array("pos"), F.transform(F.filter("near", lambda x: x["other"] < F.col("pos")), lambda x: x["other"])))
    others = F.when(F.col("k") > 1, F.sequence(F.lit(2), F.col("k"))).otherwise(F.array().cast("array<int>"))
    tried = met.withColumn("first", F.explode(begins))
    tried = tried.withColumn("ends", F.transform(others, lambda r: F.array_min(F.transform(F.filter("near", lambda x: (x["rank"] == r) & (x["other"] >= F.col("first"))), lambda x: x["other"]))))
    tried = tried.where(~F.exists("ends", lambda e: e.isNull())).withColumn("last", F.greatest(F.col("pos"), F.array_max("ends"))).where(F.col("last") - F.col("first") < span)
    best = tried.groupBy("query_id", "row", "pos").agg(F.min(F.struct((F.col("last") - F.col("first")).alias("width"), "first", "last")).alias("best"))
    return best.select("query_id", "row", "best.first", "best.last")


def listed_words(index: DataFrame, wanted: DataFrame) -> DataFrame:
    """query_id, k, rank, row, pos: the postings of the words of queries (query_id, k,
    word), ranked by the lengths of their lists; queries with a word without list go."""
    lists = index.join(_small(wanted.select(F.col("word").alias("term")).distinct()), "term").select("term", "row", "pos")
    lengths = lists.groupBy("term").agg(F.count(F.lit(1)).alias("n"))
    order = Window.partitionBy("query_id").orderBy("n", "term")
    ranked = wanted.withColumnRenamed("word", "term").join(lengths, "term").withColumn("rank", F.row_number().over(order)).withColumn("have", F.count(F.lit(1)).over(Window.partitionBy("query_id")))
    return lists.join(_small(ranked.where("have = k").select("query_id", "k", "rank", "term")), "term").select("query_id", "k", "rank", "row", "pos")


def proximity_matches(docs: DataFrame, queries: DataFrame, span: int) -> DataFrame:
    """query_id, doc_id, first, last: places where all terms of a query (array
    ``terms``) stand within ``span`` words, the tightest from each rarest term."""
    wanted = queries.select("query_id", F.array_distinct("terms").alias("terms")).select("query_id", F.size("terms").alias("k"), F.explode("terms").alias("word"))
    none = wanted.select(F.col("word").alias("a"), F.col("word").alias("b")).limit(0)
    hits = cut(postings(docs.select("doc_id", "text"), none, wanted.select("word").distinct()), "postings")
    index = hits.where("word is not null").select("row", F.col("word").alias("term"), "pos").distinct()
    ids = hits.where("n_words is not null").select("row", "doc_id").distinct()
    return near_matches(listed_words(index, wanted), span).join(ids, "row").select("query_id", "doc_id", "first", "last")


def contamination(docs: DataFrame, items: DataFrame, width: int = WINDOW, span: int | None = SPAN) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated, n_near and row.

    A word is hit inside any occurrence of a window; a document is contaminated
    when at least one word in twenty is hit.  n_near: items whose rarest words stand
    within ``span`` places (left out with None).
    """
    docs = docs.select("doc_id", "text")
    own = cut(worded(items.select("item_id", "text")), "items")
    windows = cut(item_windows(own, width), "item-windows")
    near = None if span is None else cut(rare_words(own), "rare-words")
    index, base = build_index(docs, own, windows, near)
    found = cut(phrase_matches(index, windows), "matches")

    order = Window.partitionBy("row").orderBy("begin", "end").rowsBetween(Window.unboundedPreceding, -1)
    spans = found.withColumn("end", F.col("begin") + F.col("length"))
    seen = F.coalesce(F.max("end").over(order), F.lit(0))
    n_hit = spans.withColumn("fresh", F.greatest(F.lit(0), F.col("end") - F.greatest(F.col("begin"), seen))).groupBy("row").agg(F.sum("fresh").alias("n_hit"))
    named = found.select("row", "phrase").distinct().join(_small(windows.select("item_id", "phrase").distinct()), "phrase")
    named = named.groupBy("row").agg(F.array_sort(F.collect_set(F.col("item_id").cast("string"))).alias("items"))
    out = base.join(n_hit, "row", "left").join(named, "row", "left")
    n_hit = F.coalesce("n_hit", F.lit(0)).cast("long")
    listed = F.coalesce("items", F.array().cast("array<string>"))
    columns = [
        "doc_id", "n_words", n_hit.alias("n_hit"), F.size(listed).cast("long").alias("n_items"),
        F.sha2(F.array_join(listed, ","), 256).alias("items_sha256"),
        ((n_hit > 0) & (20 * n_hit >= F.col("n_words"))).alias("contaminated"),
    ]
    if near is not None:
        wanted = near.select(F.col("item").alias("query_id"), "k", "word")
        close = near_matches(listed_words(index, wanted), span).select("row", "query_id").distinct()
        close = close.join(_small(near.select(F.col("item").alias("query_id"), "item_id").distinct()), "query_id").groupBy("row").agg(F.countDistinct("item_id").alias("n_near"))
        out = out.join(close, "row", "left")
        columns.append(F.coalesce("n_near", F.lit(0)).cast("long").alias("n_near"))
    return out.select(*columns, "row")
