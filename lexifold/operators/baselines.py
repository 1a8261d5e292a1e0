"""The structures that compressed dictionaries are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import coding, query, trie
from .order import StringSet, string_set, written


def hash_member(ss: StringSet, queries: DataFrame) -> DataFrame:
    """Equality by a hash join; a hash table has no prefix queries."""
    return query.member(ss, queries, "shuffle_hash")


def hash_prefix(ss: StringSet, queries: DataFrame) -> DataFrame:
    raise NotImplementedError("a hash table answers equality only")


def theta_rank(ss: StringSet, queries: DataFrame) -> DataFrame:
    """Rank by an inequality join; for small sets, as truth for everything else."""
    out = queries.where("pattern is not null").join(ss.df.select("s"), F.col("s") <= F.col("pattern"), "left")
    return out.groupBy("qid").agg(F.count("s").alias("rank"))


def sorted_array_prefix(ss: StringSet, queries: DataFrame) -> DataFrame:
    return query.prefix_range(ss, queries)


class PointerTrie:
    """A table of compact-trie nodes that queries descend by equi-joins on the node, one round per edge."""

    def __init__(self, ss: StringSet):
        edges = trie.edges(ss).withColumn("text", F.concat("symbol", "label"))
        ends = trie.nodes(ss).select(F.col("prefix").alias("from_prefix"), F.col("lo").alias("from_lo"))
        self.edges = written(edges.join(ends, "from_prefix").select("from_prefix", "from_lo", "to_prefix", "symbol", "text", "lo", "hi"))

    def rank(self, queries: DataFrame) -> DataFrame:
        """qid, rank."""
        p = F.concat("pattern", F.lit("\0"))
        now = queries.where("pattern is not null").select("qid", p.alias("p"), F.lit("").alias("at"))
        done = None
        while True:
            rest = F.expr("substring(p, length(at) + 1)")
            step = now.join(self.edges, F.col("at") == F.col("from_prefix")).withColumn("rest", rest)
            # of the edges of a node: those before the pattern's symbol count whole, the one of its symbol is followed
            c, same = F.substring("rest", 1, 1), F.col("rest").startswith(F.col("text"))
            smaller = F.when((F.col("symbol") < c) | ((F.col("symbol") == c) & ~same & (F.col("text") < F.col("rest"))), F.col("hi")).otherwise(F.col("from_lo") - 1)
            upto = F.when(same & (F.col("rest") == F.col("text")), F.col("lo")).otherwise(smaller)
            ended = step.groupBy("qid").agg(F.max(upto).alias("rank"))
            done = ended if done is None else done.unionAll(ended)
            nxt = written(step.where(same & (F.col("rest") != F.col("text"))).select("qid", "p", F.col("to_prefix").alias("at")))
            if not nxt.limit(1).count():
                break
            now = nxt
        return done.groupBy("qid").agg(F.max("rank").alias("rank"))


class StringTree:
    """A tree of separators with a fixed fan-out: each level is a broadcast join of the queries with a page's keys."""

    def __init__(self, ss: StringSet, fanout: int):
        self.ss, self.fanout = ss, fanout
        self.levels = []
        width = 1
        while width < max(ss.size, 1):
            width *= fanout
        while width > 1:
            width //= fanout
            self.levels.append(width)

    def rank(self, queries: DataFrame) -> DataFrame:
        """qid, rank: at each level the last separator not above the pattern."""
        now = queries.where("pattern is not null").select("qid", "pattern", F.lit(0).cast("long").alias("page"))
        keys = self.ss.df.select("rank", "s")
        for width in self.levels:
            level = keys.where((F.col("rank") - 1) % width == 0).select(((F.col("rank") - 1) / (width * self.fanout)).cast("long").alias("page"), ((F.col("rank") - 1) / width).cast("long").alias("slot"), "s")
            met = now.join(level, "page")
            slot = F.max(F.when(F.col("s") <= F.col("pattern"), F.col("slot")))
            now = met.groupBy("qid", "pattern", "page").agg(slot.alias("slot")).select("qid", "pattern", F.coalesce("slot", F.lit(-1)).alias("page"))
            lost = now.where("page < 0")
            now = now.where("page >= 0") if width > 1 else now
            self._lost = lost if width == self.levels[0] else self._lost
        out = now.select("qid", (F.col("page") + 1).alias("rank"))
        all_q = queries.where("pattern is not null").select("qid")
        return all_q.join(out, "qid", "left").select("qid", F.coalesce("rank", F.lit(0)).cast("long").alias("rank"))


class Runs:
    """Front-coded runs that each begin with a whole string, under a router of those strings: ``entries`` (block_id, rank, lcp, suffix, copied)."""

    def __init__(self, entries: DataFrame, parts: int):
        self.entries = written(entries.select("block_id", "rank", "lcp", "suffix", "copied"))
        # the whole strings are a set of their own, in the order of their runs, numbered from 1
        self.router = string_set(self.entries.where("copied").select(F.col("suffix").alias("s")), "s", max(1, parts))

    def rank(self, queries: DataFrame) -> DataFrame:
        """qid, rank: the whole string before the pattern, then entries decoded one by one."""
        import pyarrow as pa

        q = query.located(self.router, queries).withColumnRenamed("upto", "block_id")

        def probe(qs: pa.Table, es: pa.Table) -> pa.Table:
            schema = pa.schema([("qid", pa.int64()), ("rank", pa.int64())])
            if not qs.num_rows:
                return schema.empty_table()
            strings, s = [], ""
            es = es.sort_by("rank")
            for x, t in zip(es.column("lcp").to_pylist(), es.column("suffix").to_pylist(), strict=True):
                s = s[:x] + t
                strings.append(s.encode())
            base = es.column("rank")[0].as_py() if es.num_rows else 1
            from bisect import bisect_right

            out = [(i, base - 1 + bisect_right(strings, p.encode())) if strings else (i, 0) for i, p in zip(qs.column("qid").to_pylist(), qs.column("pattern").to_pylist(), strict=True)]
            return pa.table([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], schema=schema)

        return q.groupBy("block_id").cogroup(self.entries.groupBy("block_id")).applyInArrow(probe, "qid long, rank long")


class RestartDict(Runs):
    """Restart-coded blocks with a router on the copied strings: the dynamic prior structure, laid out once."""

    def __init__(self, ss: StringSet, eps: float):
        super().__init__(coding.restart_heads(ss, eps), len(ss.heads))


class PrefixTree(Runs):
    """A prefix tree's leaves: pages of a fixed size, front-coded one by one, under their first strings."""

    def __init__(self, ss: StringSet, page_bytes: int):
        from ..plans.cost import pages

        leaf = written(pages(ss, page_bytes, "front").select(F.col("node_id").alias("rank")))
        number = string_set(leaf.join(ss.df.select("rank", "s"), "rank"), "s", max(1, len(ss.heads))).df.select(F.col("rank").alias("own"), "s")
        heads = ss.df.select("rank", "s").join(number, "s").select("rank", "own")
        before = W.partitionBy("pid").orderBy("rank").rowsBetween(W.unboundedPreceding, 0)
        rows = ss.df.join(heads, "rank", "left")
        # a page may go on over partitions: each begins with the last page of those before it
        ends = W.orderBy("pid").rowsBetween(W.unboundedPreceding, -1)
        base = F.broadcast(rows.groupBy("pid").agg(F.max("own").alias("most")).select("pid", F.max("most").over(ends).alias("base")))  # one row per partition
        rows = rows.withColumn("block_id", F.last("own", ignorenulls=True).over(before)).join(base, "pid").withColumn("block_id", F.coalesce("block_id", "base"))
        whole = F.col("own").isNotNull()
        lcp = F.when(whole, 0).otherwise(F.col("lcp_chars")).cast("long")
        super().__init__(rows.select("block_id", "rank", lcp.alias("lcp"), F.when(whole, F.col("s")).otherwise(F.expr("substring(s, cast(lcp_chars as int) + 1)")).alias("suffix"), whole.alias("copied")), len(ss.heads))
