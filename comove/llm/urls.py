"""URL rules by a sorted sweep over reversed-host keys, in DataFrame operations only.

A rule (host, path) becomes the key of its host's labels in reverse order, each
with a dot behind it, and its path; the keys that it covers are those that start
with it, an interval of the sorted order.  Intervals of prefixes nest or are
disjoint, so a sweep needs a stack of the open rules: at a rule's key it is
pushed, behind its interval the rule that encloses it is on top again.  Both are
events; a running "last event" over the sorted union of events and url keys is
the top of the stack at every url.

A url has a key for each suffix of its host, so that rules with a path fit
subdomains too; the longest rule met by any of them wins.

The sweep runs in ranges: keys of one label by that label, others by their first
two.  Ranges that hold more than an even share of the keys, of which there are
fewer than partitions, are dealt over all partitions, each with the events of
its range.

Cases: null urls and those without ``://`` have an empty host and path; rows that
repeat keep a result each; of equal rules the one whose verdict sorts last wins;
without rules every url has the method's verdict.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from comove.llm.common import ascii_lower, parts

#: Sorts behind every character of a url.
LAST = "\U0010FFFF"


def host(url: Column) -> Column:
    return ascii_lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1))


def path(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def host_key(labels: Column) -> Column:
    return F.concat(F.array_join(F.reverse(labels), "."), F.lit("."))


def range_of(key: Column) -> Column:
    """The first label of a key of one, or the first two."""
    return F.regexp_extract(key, r"(?s)^([^./]*\.(?:[^./]*\.)?)", 1)


def rule_events(rules: DataFrame) -> DataFrame:
    """key, kind (0 push, 1 pop), top (struct or null): what the sweep meets.

    ``rules``: host, path, verdict.
    """
    own = rules.select(ascii_lower("host").alias("host"), F.coalesce("path", F.lit("")).alias("path"), "verdict")
    own = own.select(
        F.concat(host_key(F.split("host", r"\.")), F.col("path")).alias("key"),
        F.struct(F.length(F.concat("host", "path")).alias("length"), F.length("host").alias("host_length"), F.concat("host", "path").alias("rule"), "verdict").alias("top"),
    ).groupBy("key").agg(F.max("top").alias("top"))
    # the enclosing rule has the longest proper prefix among the keys
    starts = own.select("key", F.explode(F.sequence(F.lit(1), F.length("key") - 1)).alias("n")).select("key", F.col("key").substr(F.lit(1), F.col("n")).alias("outer"))
    outer = own.select(F.col("key").alias("outer"), F.col("top").alias("outer_top"))
    nested = starts.join(outer, "outer").groupBy("key").agg(F.max(F.struct(F.length("outer"), "outer_top")).alias("m")).select("key", F.col("m.outer_top").alias("below"))
    push = own.select("key", F.lit(0).alias("kind"), "top")
    pop = own.join(nested, "key", "left").select(F.concat("key", F.lit(LAST)).alias("key"), F.lit(1).alias("kind"), F.col("below").alias("top"))
    return push.unionByName(pop)


def judge(pages: DataFrame, rules: DataFrame, default: str = "allow") -> DataFrame:
    """page_id, host, path, rule, verdict for each row of ``pages`` (page_id, url)."""
    n = parts(pages.sparkSession)
    base = pages.select("page_id", host(F.col("url")).alias("host"), path(F.col("url")).alias("path"))
    labels = F.split("host", r"\.")
    levels = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.struct(i.alias("level"), F.concat(host_key(F.slice(labels, F.size(labels) - i + 1, i)), F.col("path")).alias("key")))
    keys = base.select("page_id", "host", "path", F.inline(levels)).withColumn("range", range_of(F.col("key")))
    counted = keys.groupBy("range").agg(F.count(F.lit(1)).alias("n"))
    total = counted.agg(F.sum("n")).first()[0] or 0
    # fewer ranges than partitions can hold more than an even share
    hot = F.broadcast(counted.where(F.col("n") * n > total).select("range", F.lit(True).alias("hot")))
    keys = keys.join(hot, "range", "left").withColumn("deal", F.when(F.col("hot"), F.pmod(F.xxhash64("page_id", "path"), F.lit(n))).otherwise(0))

    events = rule_events(rules).withColumn("range", range_of(F.col("key"))).join(hot, "range", "left")
    events = events.withColumn("deal", F.explode(F.when(F.col("hot"), F.sequence(F.lit(0), F.lit(n - 1))).otherwise(F.array(F.lit(0)))))

    both = keys.select("range", F.col("deal").cast("int").alias("deal"), "key", F.lit(2).alias("kind"), "page_id", "host", "path", "level").unionByName(events.select("range", "deal", "key", "kind", "top"), allowMissingColumns=True)
    # a pushed or popped null top must hide older ones, so the struct around it is never null
    order = Window.partitionBy("range", "deal").orderBy("key", "kind").rowsBetween(Window.unboundedPreceding, 0)
    swept = both.withColumn("open", F.last(F.when(F.col("kind") < 2, F.struct("top")), ignorenulls=True).over(order)).where("kind = 2")
    found = swept.groupBy("page_id", "host", "path").agg(F.max("open.top").alias("best"), F.sum(F.when(F.col("level") == 1, 1).otherwise(0)).alias("copies"))
    return found.select(
        "page_id", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict"),
        F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("copy"),
    ).drop("copy")
