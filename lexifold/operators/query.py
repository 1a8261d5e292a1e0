"""The dictionary queries as plain relations: baseline, truth, and the parts that need no index."""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .order import StringSet


def member(ss: StringSet, queries: DataFrame, hint: str | None = None) -> DataFrame:
    """qid, pattern, found: an equi-join on the string; ``hint``: broadcast, shuffle_hash or merge."""
    d = ss.df.select("s", F.lit(True).alias("hit"))
    d = d.hint(hint) if hint else d
    return queries.where("pattern is not null").join(d, F.col("pattern") == F.col("s"), "left").select("qid", "pattern", F.coalesce("hit", F.lit(False)).alias("found"))


def misses(ss: StringSet, queries: DataFrame) -> DataFrame:
    return queries.where("pattern is not null").join(ss.df.select("s"), F.col("pattern") == F.col("s"), "left_anti").select("qid", "pattern")


def located(ss: StringSet, queries: DataFrame) -> DataFrame:
    """qid, pattern, upto, prev, next: an as-of join in one sorted stream per range partition.

    Patterns are dealt to the partition of their place by the shortest prefixes that separate the
    partitions, one each, and find the last string not above them by the rank that came last.  A
    pattern between a partition's prefix and its first string has the ranks before the partition.
    """
    q = queries.where("pattern is not null").select(F.col("pattern").alias("s"), F.lit(None).cast("long").alias("rank"), F.col("qid").cast("long").alias("qid"))
    q = _dealt(ss, q)
    # partitions that no pattern falls into take no part: at most one row for each of the others is broadcast
    own = ss.df.join(F.broadcast(q.select("pid").distinct()), "pid", "left_semi") if len(ss.heads) > 1 else ss.df
    both = own.select("s", "rank", F.lit(None).cast("long").alias("qid"), "pid", F.lit(0).cast("long").alias("base")).unionByName(q)
    run = W.partitionBy("pid").orderBy("s", F.col("qid").isNotNull())
    upto = both.withColumn("at", F.last("rank", ignorenulls=True).over(run)).where("qid is not null")
    return upto.select("qid", F.col("s").alias("pattern"), F.coalesce("at", "base").cast("long").alias("upto"))


def _dealt(ss: StringSet, q: DataFrame) -> DataFrame:
    """The queries with the partition of their place and the ranks before it: bisection among the partitions' prefixes."""
    parts = sorted((p.low.encode(), p.pid, p.base) for p in ss.heads)
    if len(parts) <= 1:
        return q.withColumn("pid", F.lit(parts[0][1] if parts else 0)).withColumn("base", F.lit(0).cast("long"))
    held = ss.spark.sparkContext.broadcast(parts)  # at most order.MAX_HEADS bytes

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = [k for k, _, _ in held.value]
        for b in batches:
            at = [max(bisect_right(keys, x.encode()) - 1, 0) for x in b.column("s").to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([held.value[i][1] for i in at], pa.int32()), pa.array([held.value[i][2] for i in at], pa.int64())], names=["s", "rank", "qid", "pid", "base"])

    return q.mapInArrow(run, "s string, rank long, qid long, pid int, base long")


def rank(ss: StringSet, queries: DataFrame) -> DataFrame:
    """qid, rank of each pattern."""
    return located(ss, queries).select("qid", F.col("upto").alias("rank"))


def select(ss: StringSet, ranks: DataFrame) -> DataFrame:
    return ranks.select("rank").distinct().join(ss.df.select("rank", "s"), "rank").select("rank", "s")


def prefix_upper(pattern: Column) -> Column:
    """A string above all that start with the pattern: the pattern and the highest code point."""
    return F.concat(pattern, F.lit(chr(0x10FFFF)))


def prefix_count(ss: StringSet, queries: DataFrame) -> DataFrame:
    """qid, lo, hi, n: two as-of lookups instead of a join with every answer."""
    q = queries.where("pattern is not null").select(F.col("qid").cast("long").alias("qid"), "pattern")
    both = q.select((F.col("qid") * 2).alias("qid"), "pattern").unionByName(q.select((F.col("qid") * 2 + 1).alias("qid"), prefix_upper(F.col("pattern")).alias("pattern")))
    at = located(ss, both).select(F.shiftright("qid", 1).alias("qid"), (F.col("qid") % 2).alias("end"), "upto")
    ends = at.groupBy("qid").agg(F.max(F.when(F.col("end") == 0, F.col("upto"))).alias("a"), F.max(F.when(F.col("end") == 1, F.col("upto"))).alias("b"))
    own = ends.join(member(ss, q).select("qid", "found"), "qid")
    lo = F.col("a") + F.when(F.col("found"), 0).otherwise(1)
    return own.select("qid", lo.alias("lo"), F.col("b").alias("hi"), (F.col("b") - lo + 1).alias("n")).where("n > 0")


def prefix_range(ss: StringSet, queries: DataFrame) -> DataFrame:
    ranges = prefix_count(ss, queries).select("qid", F.explode(F.sequence("lo", "hi")).alias("rank"))
    return ranges.join(ss.df.select("rank", "s"), "rank").select("qid", "rank", "s")


def successor(ss: StringSet, queries: DataFrame, strict: bool = True) -> DataFrame:
    """qid, s: the least string above the pattern (or at it)."""
    at = located(ss, queries).join(member(ss, queries).select("qid", "found"), "qid")
    next_ = F.col("upto") + (F.lit(1) if strict else F.when(F.col("found"), 0).otherwise(1))
    return at.select("qid", next_.alias("rank")).join(ss.df.select("rank", "s"), "rank").select("qid", "s")


def predecessor(ss: StringSet, queries: DataFrame, strict: bool = False) -> DataFrame:
    """qid, s: the greatest string at most the pattern (or below it)."""
    at = located(ss, queries).join(member(ss, queries).select("qid", "found"), "qid")
    prev = F.col("upto") - (F.when(F.col("found"), 1).otherwise(0) if strict else F.lit(0))
    return at.select("qid", prev.alias("rank")).join(ss.df.select("rank", "s"), "rank").select("qid", "s")


def between(ss: StringSet, pairs: DataFrame) -> DataFrame:
    """qid, rank, s of the strings in [low, high]: two ranks, then an equi-join on rank."""
    low = located(ss, pairs.select("qid", F.col("low").alias("pattern"))).join(member(ss, pairs.select("qid", F.col("low").alias("pattern"))).select("qid", "found"), "qid")
    lo = low.select("qid", (F.col("upto") + F.when(F.col("found"), 0).otherwise(1)).alias("lo"))
    hi = located(ss, pairs.select("qid", F.col("high").alias("pattern"))).select("qid", F.col("upto").alias("hi"))
    ranges = lo.join(hi, "qid").where("lo <= hi").select("qid", F.explode(F.sequence("lo", "hi")).alias("rank"))
    return ranges.join(ss.df.select("rank", "s"), "rank").select("qid", "rank", "s")


def complete(ss: StringSet, queries: DataFrame, k: int, weights: DataFrame | None = None) -> DataFrame:
    """qid, place, s: the first k completions by rank, or by falling weight."""
    if weights is None:
        ranges = prefix_count(ss, queries).select("qid", "lo", F.explode(F.sequence("lo", F.least("hi", F.col("lo") + k - 1))).alias("rank"))
        return ranges.join(ss.df.select("rank", "s"), "rank").select("qid", (F.col("rank") - F.col("lo") + 1).alias("place"), "s")
    own = prefix_range(ss, queries).join(weights.groupBy("s").agg(F.sum("q").alias("q")), "s", "left")
    place = F.row_number().over(W.partitionBy("qid").orderBy(F.coalesce("q", F.lit(0.0)).desc(), "rank"))
    return own.withColumn("place", place.cast("long")).where(F.col("place") <= k).select("qid", "place", "s")


def longest_prefix(ss: StringSet, queries: DataFrame) -> DataFrame:
    """qid, n: longest prefix, in characters, that some string starts with; the neighbours of the place decide."""
    at = located(ss, queries)
    near = at.select("qid", "pattern", F.explode(F.array(F.col("upto"), F.col("upto") + 1)).alias("rank")).join(ss.df.select("rank", "s"), "rank")
    a, b = F.split("pattern", ""), F.split("s", "")
    same = F.zip_with(a, b, lambda x, y: F.coalesce(x == y, F.lit(False)))
    lcp = F.coalesce(F.nullif(F.array_position(same, False), F.lit(0)) - 1, F.least(F.length("pattern"), F.length("s")))
    found = near.select("qid", F.when(F.col("pattern") == "", 0).otherwise(F.least(lcp, F.length("pattern"), F.length("s"))).alias("n")).groupBy("qid").agg(F.max("n").cast("long").alias("n"))
    return at.select("qid").join(found, "qid", "left").select("qid", F.coalesce("n", F.lit(0)).cast("long").alias("n"))
