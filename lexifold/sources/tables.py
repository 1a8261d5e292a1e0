"""Tables, literal fixtures, and patterns and weights derived from them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.order import PART_BYTES, StringSet, string_set, written

FIG1 = ("acaat", "acacg", "acata", "ctataata", "ctatag", "ctatatac", "ctatgt")
#: Dictionaries by name: table and column.
COLUMNS = {
    "url": ("pages", "url"),
    "c_name": ("customer", "c_name"),
    "s_name": ("supplier", "s_name"),
    "p_name": ("part", "p_name"),
    "p_brand": ("part", "p_brand"),
    "p_type": ("part", "p_type"),
    "n_name": ("nation", "n_name"),
    "source": ("documents", "source"),
    "props": ("events", "props"),
    "event_type": ("events", "event_type"),
    "priority": ("orders", "o_orderpriority"),
    "document": ("documents", "text"),
    "conversation": ("conversations", "text"),
    "html": ("pages", "html"),
    "benchmark": ("benchmark", "text"),
}
#: Patterns that are made of a string, at most.
PER_STRING = 12
_SETS: dict[tuple, StringSet] = {}


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def dictionary(spark: SparkSession, sf_dir: str, name: str, n_parts: int | None = None) -> StringSet:
    """The set of a column, or "hard" (256 strings of the hard family), "hard_customers" (the same over customers' keys) or "mixed" (customers' names and documents); written once per session and kept by path."""
    key = (spark.sparkContext.applicationId, sf_dir, name, n_parts)
    if key not in _SETS:
        if name == "hard":
            source, column = hard_case(spark, 256), "s"
        elif name == "hard_customers":
            source, column = hard_customers(spark, sf_dir), "s"
        elif name == "mixed":
            source, column = read(spark, sf_dir, "customer").select(F.col("c_name").alias("s")).unionAll(read(spark, sf_dir, "documents").select("text")), "s"
        else:
            table, column = COLUMNS[name]
            source = read(spark, sf_dir, table)
        _SETS[key] = string_set(source, column, n_parts)
    return _SETS[key]


def literal(spark: SparkSession, strings: list[str], n_parts: int = 1) -> StringSet:
    return string_set(spark.createDataFrame([(s,) for s in strings], "s string"), "s", n_parts)


def hard_case(spark: SparkSession, k: int) -> DataFrame:
    """k strings of k zeros and a number of log2 k binary digits."""
    digits = max(1, (k - 1).bit_length())
    return spark.range(k).select(F.concat(F.repeat(F.lit("0"), k), F.lpad(F.bin("id"), digits, "0")).alias("s"))


def hard_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The hard family over the customers' keys: each in 64 binary digits behind 256 zeros."""
    return read(spark, sf_dir, "customer").select(F.concat(F.repeat(F.lit("0"), 256), F.lpad(F.bin("c_custkey"), 64, "0")).alias("s"))


def patterns(ss: StringSet) -> DataFrame:
    """(qid, pattern): every string of a set, its prefixes (the half among them), hosts and misses, and edges below and above all."""
    s, n = F.col("s"), F.length("s")
    prefixes = [F.left(s, F.lit(1)), F.left(s, F.lit(4)), F.left(s, (n / 2).cast("int"))]
    # as distinct as the strings are, but for those that differ in their last character
    own = [s, F.left(s, n - 1), F.concat(s, F.lit("~")), F.concat(F.left(s, n - 1), F.lit("!")), F.reverse(s)]
    edges = [F.lit(x) for x in ("", "!", "\U0010ffff")]
    host = F.regexp_extract(s, "^https?://[^/]+", 0)
    # edges stand beside every string: sets are distinct, and an empty one is asked nothing
    out, rare = (ss.df.select(F.explode(F.array(*x)).alias("p")) for x in ((*prefixes, host, *edges), own))
    return string_set(out, "p", 1 + PER_STRING * ss.bytes // PART_BYTES, rare).df.select(F.col("rank").alias("qid"), F.col("s").alias("pattern"))


def weights_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(s, q): share of line items by part name."""
    items = read(spark, sf_dir, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n"))
    named = items.join(read(spark, sf_dir, "part").select("p_partkey", "p_name"), F.col("l_partkey") == F.col("p_partkey"))
    return shares(named.groupBy(F.col("p_name").alias("s")).agg(F.sum("n").alias("n")))


def weights_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(s, q): share of orders by customer name."""
    orders = read(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))
    named = orders.join(read(spark, sf_dir, "customer").select("c_custkey", "c_name"), F.col("o_custkey") == F.col("c_custkey"))
    return shares(named.groupBy(F.col("c_name").alias("s")).agg(F.sum("n").alias("n")))


def shares(counts: DataFrame) -> DataFrame:
    """(s, n, q): counts with their shares of the total."""
    total = counts.agg(F.sum("n").alias("total"))
    return written(counts.crossJoin(F.broadcast(total)).select("s", "n", (F.col("n") / F.col("total")).alias("q")))  # one row
