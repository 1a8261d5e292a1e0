"""Counts, nodes and edges of the compact trie of a string set.

The set is taken with its terminator: every string counts one more byte, which sorts first.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .order import StringSet, by_part


def set_stats(ss: StringSet, unit: str = "byte") -> DataFrame:
    """k_strings, n_chars (without terminators), sigma (with it), longest, prefix pairs."""
    length = F.octet_length("s") if unit == "byte" else F.length("s")
    one = ss.df.agg(F.count("*").alias("k_strings"), F.coalesce(F.sum(length), F.lit(0)).cast("long").alias("n_chars"), F.coalesce(F.max(length), F.lit(0)).cast("long").alias("longest"), F.coalesce(F.sum(F.when((F.col("rank") > 1) & (F.col("lcp") == F.col("prev_len")), 1)), F.lit(0)).cast("long").alias("prefix_pairs"))
    return one.crossJoin(F.broadcast(alphabet(ss, unit).agg((F.count("*") + 1).alias("sigma"))))  # one row each


def alphabet(ss: StringSet, unit: str = "byte") -> DataFrame:
    """The distinct symbols; a task hands on 256 of them at most, or its characters."""
    if unit == "byte":

        def seen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            have = np.zeros(256, bool)
            for b in batches:
                for x in b.column("s").cast(pa.large_binary()).to_pylist():
                    have[np.frombuffer(x, np.uint8)] = True
            yield pa.RecordBatch.from_arrays([pa.array(np.flatnonzero(have).astype(np.int32))], names=["symbol"])

        return ss.df.select("s").mapInArrow(seen, "symbol int").distinct()
    return ss.df.select(F.explode(F.array_distinct(F.split("s", ""))).alias("symbol")).where("symbol != ''").distinct()


#: What a partition says about the nodes that it shares with others.  ``turns``: for each common prefix shorter than all
#: before it in the partition, which nodes of earlier partitions end there, and how many children the one of that depth
#: gains until the next turn.  ``open``: the nodes that are still open at the partition's end.
SPINE = "pid int, turns array<struct<at:long,depth:long,lo:long,more:long>>, open array<struct<depth:long,lo:long,more:long>>"


class _Walk:
    """The stack scan of one partition: ``emit`` is called for each node that begins and ends in it.

    ``emit(text, depth, lo, hi, children, parent depth)``; ``text`` is some string below the node.
    """

    def __init__(self, emit):
        self.emit, self.turns, self.stack = emit, [], []  # stack: depth, first string, children, a string below

    def step(self, rank: int, x: int, own: str) -> None:
        """The string of a rank, which shares x characters with the one before it."""
        lo = rank - 1
        floor = self.turns[-1][1] if self.turns else -1
        while self.stack and self.stack[-1][0] > x:
            depth, lo, more, text = self.stack.pop()
            below = self.stack[-1][0] if self.stack else floor
            self.emit(text, depth, lo, rank - 1, more, max(below, x))
        if self.stack:
            if self.stack[-1][0] == x:
                self.stack[-1][2] += 1
            else:
                self.stack.append([x, lo, 2, own])
        elif x > floor and self.turns:
            self.stack.append([x, lo, 2, own])
        elif x == floor:
            self.turns[-1][3] += 1
        else:
            self.turns.append([rank, x, lo, 1])

    def spine(self) -> dict:
        return {"turns": [dict(zip(("at", "depth", "lo", "more"), t, strict=True)) for t in self.turns], "open": [dict(zip(("depth", "lo", "more"), e[:3], strict=True)) for e in self.stack]}


def _spines(column: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, walk, inner = None, None, 0

        def emit(*_) -> None:
            nonlocal inner
            inner += 1

        def row() -> pa.RecordBatch:
            return pa.RecordBatch.from_pylist([{"pid": now, "inner": inner, **walk.spine()}], schema=_SPINE_SCHEMA)

        for pid, b in by_part(batches):
            if pid != now:
                if walk:
                    yield row()
                now, walk, inner = pid, _Walk(emit), 0
            for rank, x in zip(b.column("rank").to_pylist(), b.column(column).to_pylist(), strict=True):
                if rank > 1:
                    walk.step(rank, x, "")
        if walk:
            yield row()

    return run


_SPINE_SCHEMA = pa.schema([("pid", pa.int32()), ("inner", pa.int64()), ("turns", pa.list_(pa.struct([(c, pa.int64()) for c in ("at", "depth", "lo", "more")]))), ("open", pa.list_(pa.struct([(c, pa.int64()) for c in ("depth", "lo", "more")])))])


def stitched(ss: StringSet, column: str = "lcp_chars") -> tuple[int, list[tuple[int, int, int, int, int]]]:
    """The number of nodes inside partitions, and (depth, lo, hi, children, parent's depth) of all others, the root among them.

    One row per partition comes to the driver: its turns and open nodes, at most one for each depth of a trie's path.
    """
    parts = ss.sorted(column).mapInArrow(_spines(column), "pid int, inner long, " + SPINE.split(", ", 1)[1])
    inner, out = 0, []
    stack: list[list[int]] = [[0, 1, 1]]  # depth, first string, children; the root is there from the start
    for r in sorted(parts.collect(), key=lambda r: r["pid"]):
        inner += r["inner"]
        for t in r["turns"]:
            lo = t["lo"]
            while stack[-1][0] > t["depth"]:
                depth, low, more = stack.pop()
                # nodes of this partition that end here began after those of earlier ones
                out.append((depth, low, t["at"] - 1, more, max(stack[-1][0], t["depth"])))
                lo = low
            if stack[-1][0] == t["depth"]:
                stack[-1][2] += t["more"]
            else:
                stack.append([t["depth"], lo, 1 + t["more"]])
        stack += [[e["depth"], e["lo"], e["more"]] for e in r["open"]]
    while stack and ss.size:
        depth, low, more = stack.pop()
        out.append((depth, low, ss.size, more, stack[-1][0] if stack else -1))
    return inner, out


def internal_nodes(ss: StringSet) -> int:
    """Number of internal nodes, the root among them."""
    inner, rest = stitched(ss, "lcp")
    return inner + len(rest)


def counts(ss: StringSet) -> DataFrame:
    """One row: k_strings, n_chars, e_chars, k_internal, t_nodes, sigma, sum_lcp, sum_drop, log_lcp.

    Every query counts the set's table again: nothing of an earlier one's is kept.
    """
    k = internal_nodes(ss)
    agg = ss.df.agg(
        F.count("*").alias("k_strings"),
        F.coalesce(F.sum(F.octet_length("s") + 1), F.lit(0)).cast("long").alias("n_chars"),
        F.coalesce(F.sum("lcp"), F.lit(0)).cast("long").alias("sum_lcp"),
        F.coalesce(F.sum(F.when(F.col("rank") > 1, F.col("prev_len") + 1 - F.col("lcp"))), F.lit(0)).cast("long").alias("sum_drop"),
        F.coalesce(F.sum(F.when(F.col("rank") > 1, F.log2(F.col("lcp") + 1))), F.lit(0.0)).alias("log_lcp"),
    )
    out = agg.crossJoin(F.broadcast(alphabet(ss).agg((F.count("*") + 1).alias("sigma"))))  # one row each
    out = out.withColumn("e_chars", F.col("n_chars") - F.col("sum_lcp")).withColumn("k_internal", F.lit(k).cast("long"))
    return out.withColumn("t_nodes", F.col("k_strings") + F.col("k_internal"))


def _inside(want: str):
    """Rows of the nodes, or edges, that lie in one partition."""

    def run(batches: Iterator[pa.RecordBatch], carry: dict[int, int]) -> Iterator[pa.RecordBatch]:
        now, walk, last, out = None, None, None, []

        def emit(text: str, depth: int, lo: int, hi: int, more: int, parent: int) -> None:
            out.append((text[:depth], lo, hi, depth, more, parent))

        def leaf(x: int) -> None:
            """The last string's own edge, once the common prefix with the next one is known."""
            if want == "edges" and last is not None:
                rank, s, before = last
                out.append((s + "\0", rank, rank, len(s) + 1, 0, max(before, x, 0)))

        def rows() -> pa.RecordBatch:
            cols = list(zip(*out, strict=True)) if out else [[]] * 6
            out.clear()
            return pa.RecordBatch.from_arrays([pa.array(list(cols[0]), pa.string()), *(pa.array(list(c), pa.int64()) for c in cols[1:])], names=["prefix", "lo", "hi", "depth", "degree", "parent_depth"])

        for pid, b in by_part(batches):
            if pid != now:
                if now is not None:
                    leaf(carry[now])
                now, walk, last = pid, _Walk(emit), None
            for rank, s, x in zip(b.column("rank").to_pylist(), b.column("s").to_pylist(), b.column("lcp_chars").to_pylist(), strict=True):
                if last is not None:
                    leaf(x)
                if rank > 1:
                    walk.step(rank, x, s)
                last = (rank, s, x)
            yield rows()
        if now is not None:
            leaf(carry[now])
            yield rows()

    return run


NODES = "prefix string, lo long, hi long, depth long, degree long, parent_depth long"


def _all_nodes(ss: StringSet, want: str) -> DataFrame:
    """Nodes inside partitions by each one's own stack; those that partitions share from the stitched spine."""
    carry = ss.spark.sparkContext.broadcast({p.pid: p.carry for p in ss.heads})  # a number per partition
    run = _inside(want)
    inside = ss.sorted("s", "lcp_chars").mapInArrow(lambda b: run(b, carry.value), NODES)
    spine = ss.spark.createDataFrame(stitched(ss)[1], "depth long, lo long, hi long, degree long, parent_depth long")
    shared = spine.join(ss.df.select(F.col("rank").alias("lo"), "s"), "lo").select(F.expr("substring(s, 1, cast(depth as int))").alias("prefix"), "lo", "hi", "depth", "degree", "parent_depth")
    return inside.unionByName(shared)


def spans(ss: StringSet, column: str = "lcp_chars") -> DataFrame:
    """lo, hi, depth, degree of the internal nodes, depths in characters (lcp_chars) or bytes (lcp)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, walk, out = None, None, []
        for pid, b in by_part(batches):
            if pid != now:
                now, walk = pid, _Walk(lambda text, depth, lo, hi, more, parent: out.append((lo, hi, depth, more)))
            for rank, x in zip(b.column("rank").to_pylist(), b.column(column).to_pylist(), strict=True):
                if rank > 1:
                    walk.step(rank, x, "")
            cols = list(zip(*out, strict=True)) if out else [[]] * 4
            out.clear()
            yield pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in cols], names=["lo", "hi", "depth", "degree"])

    inside = ss.sorted(column).mapInArrow(run, "lo long, hi long, depth long, degree long")
    shared = ss.spark.createDataFrame(stitched(ss, column)[1], "depth long, lo long, hi long, degree long, parent_depth long")
    return inside.unionByName(shared.select("lo", "hi", "depth", "degree"))


def nodes(ss: StringSet) -> DataFrame:
    """Internal nodes: prefix, depth, lo, hi, degree; by a stack per partition and a stitched spine."""
    return _all_nodes(ss, "nodes").select("prefix", "depth", "lo", "hi", "degree")


def edges(ss: StringSet) -> DataFrame:
    """Edges: from_prefix, to_prefix, lo, hi, child_depth, parent_depth, symbol, label; leaves end with the terminator.

    A node is named by its text; a label is what its text has beyond its parent's.
    """
    own = _all_nodes(ss, "edges").where("parent_depth >= 0")
    cut = "cast(parent_depth as int)"
    return own.select(F.expr(f"substring(prefix, 1, {cut})").alias("from_prefix"), F.col("prefix").alias("to_prefix"), "lo", "hi", F.col("depth").alias("child_depth"), "parent_depth", F.expr(f"substring(prefix, {cut} + 1, 1)").alias("symbol"), F.expr(f"substring(prefix, {cut} + 2)").alias("label"))


def labels_by_leaf(ss: StringSet) -> DataFrame:
    """Preorder edge labels grouped by the leaf that ends them: equal to the front-coded suffixes."""
    own = edges(ss).select("lo", "child_depth", F.concat("symbol", "label").alias("text"))
    return own.groupBy(F.col("lo").alias("rank")).agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("child_depth", "text"))), lambda x: x["text"]), "").alias("suffix"))


def char_trie_nodes(ss: StringSet) -> DataFrame:
    """Nodes of the uncompacted trie: one per new character, the terminator's and the root."""
    return ss.df.agg((F.coalesce(F.sum(F.octet_length("s") + 1 - F.col("lcp")), F.lit(0)) + 1).cast("long").alias("nodes"), F.count("*").alias("leaves"))
