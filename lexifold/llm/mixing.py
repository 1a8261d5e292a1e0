"""Mixing sources to target weights with hash-threshold histograms.

Every document has a hash of its id and text.  A source's budget of words is met by
taking the documents whose hash lies under a threshold.  The threshold is found
without sorting documents: words are summed by source and leading hash digits,
a running sum over those few sums finds the digit group in which the budget
ends, and only the documents of that group are summed again by their next digits.

Thresholds nest: a source whose target exceeds its size takes every document
once and those under the threshold twice.  At the last level a group is taken
whole if that brings the source nearer to its budget.

Edge cases: a null or empty text has size 0 and is taken 0 words; a null source
is a source of its own that sorts last; a null id hashes as the empty text; rows that
repeat both id and text share a hash and so their fate; texts of any length count whole; an
empty table gives no rows; a column ``copies`` stays, and the count gets underscores in front.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .shared import materialise, small

WORDS = r"[^\x20\x09-\x0D]+"
#: Hexadecimal digits of the hash at each level of refinement.
LEVELS = (3, 6, 9)


def words_in(text: Column) -> Column:
    """Number of words of a text, 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORDS)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights: Sequence[int], share: float, most: float) -> DataFrame:
    """Words wanted of each source: shares by weight, none above ``most`` times its size.

    Sharing the excess again and again ends where a common level per unit of weight
    is cut off at each source's cap; with the sources in order of cap per weight, a
    running sum tells for each whether the level over the rest still exceeds its cap.
    ``sizes`` has one row per source, so the windows run over that summary only.
    """
    order = W.orderBy(F.col("source").isNull(), F.col("source"))
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.row_number().over(order) - 1) % len(weights) + 1).cast("long")
    ranked = sizes.withColumn("weight", weight).withColumn("cap", F.col("source_size") * F.lit(most))
    by_level = W.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), F.col("source"))
    before, every = by_level.rowsBetween(W.unboundedPreceding, -1), W.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    left = (
        ranked.withColumn("budget", F.sum("source_size").over(every) * F.lit(share) - F.coalesce(F.sum("cap").over(before), F.lit(0.0)))
        .withColumn("rest", F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
        .withColumn("free", F.col("cap") * F.col("rest") > F.col("budget") * F.col("weight"))
    )
    first = F.min(F.when(F.col("free"), F.struct(F.col("cap") / F.col("weight"), F.col("source").isNull(), F.col("source"), "budget", "rest"))).over(every)
    level = left.withColumn("at", first)
    target = F.when(F.col("free"), F.col("at.budget") * F.col("weight") / F.col("at.rest")).otherwise(F.col("cap"))
    return level.select("source", "source_size", target.cast("double").alias("target"))


def _digits() -> Column:
    """A hash of id and text: a source whose ids are null or equal is dealt by its texts."""
    text = F.md5(F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary"))
    return F.md5(F.concat_ws(" ", F.coalesce(F.col("doc_id").cast("string"), F.lit("")), text).cast("binary"))


def _plan(rows: DataFrame, weights: Sequence[int], share: float, most: float) -> DataFrame:
    """One row per source: its target, how often each document is taken, and the threshold of one time more."""
    sizes = rows.groupBy("source").agg(F.sum("size").alias("source_size"))
    wanted = targets(sizes, weights, share, most)
    whole = F.least(F.floor(F.col("target") / F.col("source_size")), F.lit(int(most)))
    plan = materialise(wanted.withColumn("whole", F.coalesce(F.when(F.col("source_size") > 0, whole), F.lit(0)).cast("long")).withColumn("left", F.col("target") - F.col("whole") * F.col("source_size")))
    plan = plan.withColumns({"at": F.lit(""), "taken_below": F.lit(0).cast("long")})
    for digits in LEVELS:
        plan = _refine(rows, plan, digits)
    return small(plan.select(F.col("source").alias("_source"), "source_size", "target", "whole", "left", "at", "whole_group"))


def _copies(digits: Column) -> Column:
    """A threshold is a digit string: all rows with smaller leading digits are below it."""
    lead = F.substring(digits, 1, LEVELS[-1])
    below = (lead < F.col("at")) | ((lead == F.col("at")) & F.col("whole_group"))
    # where nothing is left to take, documents without words below the threshold stay as they are
    return (F.col("whole") + F.when(F.col("at").isNotNull() & (F.col("left") > 0) & below, 1).otherwise(0)).cast("long")


def _rows(docs: DataFrame) -> DataFrame:
    return materialise(docs.select("doc_id", F.col("source").cast("string").alias("source"), words_in(F.col("text").cast("string")).alias("size"), _digits().alias("digits")))


def mix(docs: DataFrame, weights: Sequence[int] = (3, 1, 2), share: float = 1.5, most: float = 2.0) -> DataFrame:
    """doc_id, size, source, source_size, target, copies, taken for every row of ``docs``."""
    rows = _rows(docs)
    plan = _plan(rows, weights, share, most)
    out = rows.join(plan, F.col("source").eqNullSafe(F.col("_source")))
    out = out.select("doc_id", "size", "source", "source_size", "target", _copies(F.col("digits")).alias("copies"))
    return out.withColumn("taken", F.col("size") * F.col("copies"))


def corpus(docs: DataFrame, weights: Sequence[int] = (3, 1, 2), share: float = 1.5, most: float = 2.0) -> DataFrame:
    """The documents that the mix takes, with all their columns and ``copies``: how often each is taken."""
    name = "copies"
    while name in docs.columns:
        name = "_" + name
    plan = _plan(_rows(docs), weights, share, most)
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.col("source").cast("string").alias("_of"), _digits().alias("_digits"))
    out = keyed.join(plan, F.col("_of").eqNullSafe(F.col("_source"))).select("_row", _copies(F.col("_digits")).alias("_n"))
    return out.where("_n > 0").select("_row.*", F.col("_n").alias(name))


def _refine(rows: DataFrame, plan: DataFrame, digits: int) -> DataFrame:
    """Narrow each source's boundary group, known by its leading digits ``at``, to ``digits`` digits."""
    old = small(plan)
    lead = F.substring("digits", 1, digits)
    inside = rows.join(old, rows["source"].eqNullSafe(old["source"]) & F.col("digits").startswith(F.col("at")))
    sums = inside.groupBy(rows["source"].alias("source"), lead.alias("group")).agg(F.sum("size").alias("words"))
    key = F.struct(F.col("source").isNull(), F.coalesce("source", F.lit("")))
    run = W.partitionBy(key).orderBy("group")
    s = sums.withColumn("upto", F.sum("words").over(run)).alias("s")
    p = plan.select("source", "source_size", "target", "whole", "left", "taken_below").alias("p")
    found = (
        p.join(s, F.col("p.source").eqNullSafe(F.col("s.source")), "left")
        .where(F.col("s.group").isNull() | (F.col("p.taken_below") + F.col("s.upto") > F.col("p.left")))
        .groupBy(F.col("p.source").alias("source"), "source_size", "target", "whole", "left", "taken_below")
        .agg(F.min(F.struct("group", "words", "upto")).alias("edge"))
    )
    # a source whose budget is never exceeded has no boundary: it takes no part in `found`
    all_of_it = plan.select("source", "source_size", "target", "whole", "left", F.col("taken_below").alias("old_below"))
    joined = all_of_it.join(found.select(F.col("source").alias("fs"), "edge"), F.col("source").eqNullSafe(F.col("fs")), "left")
    under = F.col("old_below") + F.col("edge.upto") - F.col("edge.words")
    out = joined.select(
        "source", "source_size", "target", "whole", "left",
        F.col("edge.group").alias("at"),
        F.coalesce(under, F.col("old_below")).alias("taken_below"),
        F.coalesce((F.abs(under + F.col("edge.words") - F.col("left")) < F.abs(under - F.col("left"))), F.lit(False)).alias("whole_group"),
    )
    return materialise(out)


def oracle(weights: Sequence[int] = (3, 1, 2), share: float = 1.5, most: int = 2) -> str:
    """The same mix in DuckDB SQL: one flat histogram at the last level, targets by repeated resharing."""
    case = " ".join(f"WHEN {i} THEN {w}" for i, w in enumerate(weights))
    return f"""
WITH RECURSIVE docs AS (
  SELECT doc_id, source, md5(coalesce(CAST(doc_id AS VARCHAR), '') || ' ' || md5(coalesce(text, ''))) AS digits,
         CAST(coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0) AS BIGINT) AS size
  FROM documents),
src AS (
  SELECT source, source_size, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % {len(weights)} {case} END AS weight
  FROM (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM docs GROUP BY source)),
lev AS (
  SELECT *, source_size * {float(most)} AS cap,
    sum(source_size) OVER () * {share} - coalesce(sum(source_size * {float(most)}) OVER w, 0) AS budget,
    sum(weight) OVER () - coalesce(sum(weight) OVER w, 0) AS rest
  FROM src WINDOW w AS (ORDER BY source_size * {float(most)} / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
pick AS (SELECT arg_min(struct_pack(b := budget, r := rest), struct_pack(l := cap / weight, n := source IS NULL, s := source))
           FILTER (cap * rest > budget * weight) AS lim FROM lev),
tgt AS (
  SELECT source, source_size, CAST(CASE WHEN cap * rest > budget * weight THEN lim.b * weight / lim.r ELSE cap END AS DOUBLE) AS target FROM lev, pick),
plan AS (
  SELECT *, CASE WHEN source_size > 0 THEN CAST(least(floor(target / source_size), {most}) AS BIGINT) ELSE 0 END AS whole FROM tgt),
hist AS (
  SELECT source, left(digits, {LEVELS[-1]}) AS lead, sum(size) AS words FROM docs GROUP BY ALL),
run AS (
  SELECT h.*, sum(words) OVER (PARTITION BY h.source ORDER BY lead) AS upto, target - whole * source_size AS budget
  FROM hist h JOIN plan p ON h.source IS NOT DISTINCT FROM p.source),
edge AS (
  SELECT source, arg_min(struct_pack(lead := lead, words := words, upto := upto, budget := budget), lead) AS e
  FROM run WHERE upto > budget GROUP BY source),
fate AS (
  SELECT d.doc_id, d.size, p.source_size, p.target,
    p.whole + CASE WHEN e.e IS NULL THEN 0 WHEN left(d.digits, {LEVELS[-1]}) < e.e.lead THEN 1
      WHEN left(d.digits, {LEVELS[-1]}) = e.e.lead AND abs(e.e.upto - e.e.budget) < abs(e.e.upto - e.e.words - e.e.budget) THEN 1 ELSE 0 END AS copies
  FROM docs d JOIN plan p ON d.source IS NOT DISTINCT FROM p.source LEFT JOIN edge e ON d.source IS NOT DISTINCT FROM e.source)
SELECT doc_id, size, CAST(source_size AS BIGINT) AS source_size, target, CAST(size * copies AS BIGINT) AS taken FROM fate"""
