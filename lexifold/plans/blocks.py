"""Block tables, and batches of queries against them: route, meet, probe, combine.

A dictionary is a table of blocks, one row each with its first string, its rank base and its
packed payload.  Queries find their blocks by the blocks' first strings, are grouped with them
(a block travels once to its queries, never once per query), and the answers are combined by
rank.  Blocks in the middle of a long prefix range are counted from the table alone.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.codecs import CODECS, END, Blind
from ..operators.order import StringSet, string_set, written
from ..operators.trie import alphabet

#: Blocks whose first strings may be broadcast for routing, and the bytes of those strings; beyond either, queries are routed by a range exchange.
MAX_ROUTER = 200_000
MAX_ROUTER_BYTES = 64 << 20
#: Bytes of the queries that one task takes for one block; a block with more is opened in several tasks.
MEET_BYTES = 8 << 20

BLOCKS = "block_id long, first_rank long, n long, first string, last string, rep string, valid boolean, codec string, payload binary, payload_bits long"


@dataclass
class Dictionary:
    blocks: DataFrame
    size: int
    codec: str

    @property
    def spark(self):
        return self.blocks.sparkSession


def log_square(k: int) -> int:
    return max(1, math.ceil(math.log2(max(k, 2)) ** 2))


def build(ss: StringSet, codec: str, block: int | None = None, weights: DataFrame | None = None, eps: float = 1.0) -> Dictionary:
    """Blocks of ``block`` strings (log2 K squared if not given).

    ``codec``: flat, centroid, rear, weighted; or sampled and capped, which choose per block.
    ``weights``: (s, q) for the weighted layout, counts or shares; strings without one have weight 0, and
    among subtrees of equal weight the one with most strings is heavy.
    """
    block = block or log_square(ss.size)
    rows = ss.df.select(((F.col("rank") - 1) / block).cast("long").alias("block_id"), "rank", "s")
    if weights is not None:
        rows = rows.join(weights.groupBy("s").agg(F.sum("q").alias("q")), "s", "left").select("block_id", "rank", "s", F.coalesce("q", F.lit(0.0)).cast("double").alias("q"))
    else:
        rows = rows.withColumn("q", F.lit(1.0))
    if codec in ("sampled", "capped"):
        from ..operators.coding import restart_encode

        marks = restart_encode(ss, 1.0).select("rank", "copied")
        rows = rows.join(marks, "rank")
    else:
        rows = rows.withColumn("copied", F.lit(True))
    limit = math.log2(max(ss.size, 2)) ** 4
    sigma = (alphabet(ss).count() + 1) if codec == "capped" else 2
    made = rows.groupBy("block_id").applyInArrow(_encoder(codec, limit, sigma, eps), BLOCKS)
    return Dictionary(written(made), ss.size, codec)


def _encoder(codec: str, limit: float, sigma: int, eps: float):
    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("rank")
        own = table.column("s").to_pylist()
        strings = [s.encode() + END for s in own]
        valid = any(table.column("copied").to_pylist())
        name = codec
        if codec == "sampled":
            name = "centroid" if valid else "rear"
        elif codec == "capped":
            name = "rear" if not valid else "centroid" if _block_bits(strings, sigma) <= limit else "blind"
        if name == "blind":
            payload = Blind.encode(strings, eps=eps)
        else:
            payload = CODECS[name].encode(strings, table.column("q").to_pylist() if codec == "weighted" else None)
        rep = min(own, key=lambda s: (len(s.encode()), s.encode()))
        row = {"block_id": [table.column("block_id")[0].as_py()], "first_rank": [table.column("rank")[0].as_py()], "n": [len(own)], "first": [own[0]], "last": [own[-1]], "rep": [rep], "valid": [valid], "codec": [name], "payload": [payload], "payload_bits": [8 * len(payload)]}
        return pa.table(row, schema=_SCHEMA)

    return run


_SCHEMA = pa.schema([("block_id", pa.int64()), ("first_rank", pa.int64()), ("n", pa.int64()), ("first", pa.string()), ("last", pa.string()), ("rep", pa.string()), ("valid", pa.bool_()), ("codec", pa.string()), ("payload", pa.binary()), ("payload_bits", pa.int64())])


def _log2_binom(m: float, n: float) -> float:
    return (math.lgamma(m + 1) - math.lgamma(n + 1) - math.lgamma(m - n + 1)) / math.log(2) if 0 < n < m else 0.0


def _block_bits(strings: list[bytes], sigma: int) -> float:
    """Lower bound of a block by itself plus four bits a string."""
    from ..operators.codecs import Trie

    t = Trie(strings)
    e = sum(t.depth[v] - t.depth[t.parent[v]] for v in range(1, len(t.depth)))
    return e * math.log2(max(sigma, 2)) + _log2_binom(e, len(t.depth) - 1) + 4 * len(strings)


def prefix_end(p: bytes) -> bytes | None:
    """The least string above all that start with p; None if there is no such."""
    p = p.rstrip(b"\xff")
    return p[:-1] + bytes([p[-1] + 1]) if p else None


def _router(d: Dictionary) -> list[tuple]:
    by_rep = d.codec in ("sampled", "capped")
    key = F.col("rep" if by_rep else "first")
    n, held = d.blocks.agg(F.count("*"), F.sum(F.octet_length(key))).first()
    if n > MAX_ROUTER or (held or 0) > MAX_ROUTER_BYTES:
        raise OverflowError("router too large for a broadcast: use route_by_range")
    rows = d.blocks.select("block_id", "first", "rep", "valid").collect()
    rows.sort(key=lambda r: r[0])
    return [(r[0], (r[2] if by_rep else r[1]).encode(), bool(r[3]) or not by_rep) for r in rows]


def route(d: Dictionary, queries: DataFrame, kind: str) -> DataFrame:
    """(qid, pattern, block_id): each query with the blocks that must be probed.

    By first strings a query meets the block of its place, and for prefixes that of the range's
    end.  By representatives (sampled, capped) the place may lie between a block's first string
    and its representative, so the search goes on through blocks without a copied string into the
    next block that has one.
    """
    try:
        router = d.spark.sparkContext.broadcast(_router(d))
    except OverflowError:
        return route_by_range(d, queries, kind)

    direct = d.codec not in ("sampled", "capped")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = [r[0] for r in router.value]
        valid = [i for i, r in enumerate(router.value) if r[2]]
        keys = [router.value[i][1] for i in valid]
        for b in batches:
            qid, pattern, block = [], [], []
            for q, p in zip(b.column("qid").to_pylist(), b.column("pattern").to_pylist(), strict=True):
                if p is None or not keys:
                    continue
                raw = p.encode()
                for i in _places(raw, keys, valid, len(ids), kind, direct):
                    qid.append(q)
                    pattern.append(p)
                    block.append(ids[i])
            yield pa.RecordBatch.from_arrays([pa.array(qid, pa.int64()), pa.array(pattern, pa.string()), pa.array(block, pa.int64())], names=["qid", "pattern", "block_id"])

    return queries.select(F.col("qid").cast("long").alias("qid"), "pattern").mapInArrow(run, "qid long, pattern string, block_id long")


def _places(p: bytes, keys: list[bytes], valid: list[int], n: int, kind: str, direct: bool) -> list[int]:
    from bisect import bisect_left, bisect_right

    def window(at: int) -> range:
        a = valid[max(at, 0)] if at >= 0 else 0
        b = valid[at + 1] if at + 1 < len(valid) else n - 1
        return range(a, b + 1)

    low = bisect_right(keys, p) - 1
    out = {max(low, 0)} if direct else set(window(low))
    if direct:
        before = bisect_left(keys, p) - 1
        out.add(max(before, 0))
    if kind == "prefix":
        if direct:  # the range may begin with the next block's first string
            out.add(min(low + 1, n - 1))
        end = prefix_end(p)
        high = len(keys) - 1 if end is None else bisect_left(keys, end) - 1
        out |= {max(high, 0)} if direct else set(window(high))
    return sorted(out)


def route_by_range(d: Dictionary, queries: DataFrame, kind: str) -> DataFrame:
    """The same without a broadcast: the router is a string set itself, in which the patterns are located as-of.

    The set's ranks number the blocks (or, by representatives, the blocks that hold a copied
    string); a query's blocks are those between two numbers, found by equi-joins on them.
    """
    from ..operators.query import located, prefix_upper

    by_rep = d.codec in ("sampled", "capped")
    rows = written((d.blocks.where("valid") if by_rep else d.blocks).select("block_id", F.col("rep" if by_rep else "first").alias("s")))
    keys = string_set(rows, "s")
    number = keys.df.select("rank", "s").join(rows, "s").select("rank", "block_id")
    q = queries.where("pattern is not null").select(F.col("qid").cast("long").alias("qid"), "pattern")
    asks = q.select((F.col("qid") * 2).alias("qid"), "pattern")
    if kind == "prefix":
        asks = asks.unionByName(q.select((F.col("qid") * 2 + 1).alias("qid"), prefix_upper(F.col("pattern")).alias("pattern")))
    at = located(keys, asks).select(F.shiftright("qid", 1).alias("qid"), F.col("upto").alias("a"))
    last = d.blocks.agg(F.max("block_id")).first()[0]
    low = number.select(F.col("rank").alias("a"), F.col("block_id").alias("from_block"))
    high = number.select((F.col("rank") - 1).alias("a"), F.col("block_id").alias("to_block"))
    ends = at.join(low, "a", "left").join(high, "a", "left").select("qid", F.coalesce("from_block", F.lit(0)).alias("x"), F.coalesce("to_block", F.lit(last)).alias("y"))
    found = ends.select("qid", F.explode(F.sequence("x", "y")).alias("block_id")).distinct()
    return q.join(found, "qid").select("qid", "pattern", "block_id")


def _meet(asked: DataFrame, d: Dictionary, probe, ddl: str) -> DataFrame:
    """Each block that is asked for with its queries; blocks that nothing asks for are not sent.

    A block whose queries are many is sent to several tasks, each with a share of them.
    """
    size = sum((F.octet_length(F.col(c)) for c, kind in asked.dtypes if kind == "string"), F.lit(32))
    parts = asked.groupBy("block_id").agg(F.ceil(F.sum(size) / F.lit(MEET_BYTES)).cast("int").alias("parts"))
    opened = d.blocks.select("block_id", "first_rank", "codec", "payload").join(parts, "block_id").select("block_id", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), "first_rank", "codec", "payload")
    hot = F.broadcast(parts.where("parts > 1"))  # at most one row for each MEET_BYTES of queries
    dealt = asked.join(hot, "block_id", "left").withColumn("part", F.pmod(F.xxhash64(*asked.columns), F.coalesce("parts", F.lit(1))).cast("int")).drop("parts")
    own = [c for c in dealt.columns if c not in ("block_id", "part")]
    packed = dealt.select("block_id", "part", *own).mapInArrow(lambda b: _packed(b, own), "block_id long, part int, packed binary")
    return packed.groupBy("block_id", "part").cogroup(opened.groupBy("block_id", "part")).applyInArrow(lambda q, b: probe(_unpacked(q), b), ddl)


def _packed(batches: Iterator[pa.RecordBatch], columns: list[str]) -> Iterator[pa.RecordBatch]:
    """Queries that go to one block together are sent as one compressed row: neighbours in order share most of their text."""
    how = pa.ipc.IpcWriteOptions(compression="zstd")
    for b in batches:
        if not b.num_rows:
            continue
        block, part = b.column("block_id").to_numpy(), b.column("part").to_numpy()
        order = np.lexsort((part, block))  # keeps the order in a group
        cuts = np.flatnonzero(np.append(True, (np.diff(block[order]) != 0) | (np.diff(part[order]) != 0)))
        rows = b.select(columns)
        out = []
        for at in np.split(order, cuts[1:]):
            own = rows.slice(int(at[0]), len(at)) if int(at[-1]) - int(at[0]) + 1 == len(at) else rows.take(pa.array(at))
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, own.schema, options=how) as w:
                w.write_batch(own)
            out.append(sink.getvalue().to_pybytes())
        first = order[cuts]
        yield pa.RecordBatch.from_arrays([pa.array(block[first], pa.int64()), pa.array(part[first], pa.int32()), pa.array(out, pa.binary())], names=["block_id", "part", "packed"])


def _unpacked(rows: pa.Table) -> pa.Table:
    if not rows.num_rows:
        return rows
    return pa.concat_tables([pa.ipc.open_stream(x.as_py()).read_all() for x in rows.column("packed")])


def _opened(blocks: pa.Table):
    return CODECS[blocks.column("codec")[0].as_py()](blocks.column("payload")[0].as_py()), blocks.column("first_rank")[0].as_py()


_ANSWER = "qid long, lo long, hi long, upto long, member boolean"
_ANSWER_SCHEMA = pa.schema([("qid", pa.int64()), ("lo", pa.int64()), ("hi", pa.int64()), ("upto", pa.int64()), ("member", pa.bool_())])


def _probe(kind: str):
    def run(queries: pa.Table, blocks: pa.Table) -> pa.Table:
        if not queries.num_rows or not blocks.num_rows:
            return _ANSWER_SCHEMA.empty_table()
        block, base = _opened(blocks)
        rows = []
        for q, p in zip(queries.column("qid").to_pylist(), queries.column("pattern").to_pylist(), strict=True):
            raw = p.encode()
            if kind == "prefix":
                lo, hi = block.prefix(raw)
                upto, found = lo, hi >= lo
            else:
                lo, hi = block.prefix(raw + END)
                found = hi >= lo
                upto = lo + int(found)
            rows.append((q, base + lo, base + hi, base - 1 + upto if upto else 0, found))
        return pa.table([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _ANSWER_SCHEMA, strict=True)], schema=_ANSWER_SCHEMA)

    return run


def probe(d: Dictionary, queries: DataFrame, kind: str) -> DataFrame:
    return _meet(route(d, queries, kind), d, _probe(kind), _ANSWER)


def member(d: Dictionary, queries: DataFrame) -> DataFrame:
    """qid, pattern, found."""
    hits = probe(d, queries, "member").where("member").select("qid", F.lit(True).alias("hit")).distinct()
    return queries.where("pattern is not null").join(hits, "qid", "left").select("qid", "pattern", F.coalesce("hit", F.lit(False)).alias("found"))


def lookup(d: Dictionary, queries: DataFrame) -> DataFrame:
    """qid, found, rank of each pattern, by one probe."""
    best = probe(d, queries, "rank").groupBy("qid").agg(F.max("upto").alias("rank"), F.max("member").alias("found"))
    return queries.where("pattern is not null").select("qid").join(best, "qid", "left").select("qid", F.coalesce("found", F.lit(False)).alias("found"), F.coalesce("rank", F.lit(0)).cast("long").alias("rank"))


def rank(d: Dictionary, queries: DataFrame) -> DataFrame:
    """qid, rank: strings at most the pattern."""
    best = probe(d, queries, "rank").groupBy("qid").agg(F.max("upto").alias("rank"))
    return queries.where("pattern is not null").join(best, "qid", "left").select("qid", F.coalesce("rank", F.lit(0)).cast("long").alias("rank"))


def prefix_count(d: Dictionary, queries: DataFrame) -> DataFrame:
    """qid, lo, hi, n of the patterns that some string starts with."""
    hit = probe(d, queries, "prefix").where("member")
    return hit.groupBy("qid").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).withColumn("n", F.col("hi") - F.col("lo") + 1)


def _width(d: Dictionary) -> int:
    """Strings of a full block."""
    return d.blocks.agg(F.max("n")).first()[0] or 1


def _strings_of(table: pa.Table, blocks: pa.Table):
    return _opened(blocks) if table.num_rows and blocks.num_rows else (None, 0)


def select(d: Dictionary, ranks: DataFrame) -> DataFrame:
    """rank, s of each wanted rank that exists."""
    want = ranks.where((F.col("rank") >= 1) & (F.col("rank") <= d.size)).select("rank").distinct().withColumn("block_id", ((F.col("rank") - 1) / _width(d)).cast("long"))

    def run(queries: pa.Table, blocks: pa.Table) -> pa.Table:
        block, base = _strings_of(queries, blocks)
        own = queries.column("rank").to_pylist() if block else []
        return pa.table([pa.array(own, pa.int64()), pa.array([block.select(r - base)[:-1].decode() for r in own], pa.string())], names=["rank", "s"])

    return _meet(want, d, run, "rank long, s string")


def decoded(d: Dictionary) -> DataFrame:
    """rank, s of all strings, block by block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                block, base = _opened(pa.Table.from_batches([b.slice(i, 1)]))
                s = [x[:-1].decode() for x in block.strings()]
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(base, base + len(s))), pa.array(s, pa.string())], names=["rank", "s"])

    return d.blocks.select("first_rank", "codec", "payload").mapInArrow(run, "rank long, s string")


def spans(d: Dictionary, queries: DataFrame) -> DataFrame:
    """qid, block_id, lo, hi: the part of each pattern's range of ranks that lies in a block."""
    width = _width(d)
    found = prefix_count(d, queries).select("qid", "lo", "hi", F.explode(F.sequence(F.floor((F.col("lo") - 1) / width), F.floor((F.col("hi") - 1) / width))).alias("block_id"))
    first = F.col("block_id") * width
    return found.select("qid", "block_id", F.greatest("lo", first + 1).alias("lo"), F.least("hi", first + width).alias("hi"))


def prefix_range(d: Dictionary, queries: DataFrame) -> DataFrame:
    """qid, rank, s of every string that starts with a pattern: each block decodes the ranges that lie in it."""

    def run(asked: pa.Table, blocks: pa.Table) -> pa.Table:
        block, base = _strings_of(asked, blocks)
        lo, hi = (asked.column(c).to_numpy() if block else np.zeros(0, np.int64) for c in ("lo", "hi"))
        n = hi - lo + 1
        rank = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)
        own = {r: block.select(r - base)[:-1].decode() for r in np.unique(rank).tolist()} if block and len(np.unique(rank)) < block.n // 2 else dict(enumerate((x[:-1].decode() for x in block.strings()), base)) if block else {}
        qid = np.repeat(asked.column("qid").to_numpy() if block else lo, n)
        return pa.table([pa.array(qid, pa.int64()), pa.array(rank, pa.int64()), pa.array([own[r] for r in rank.tolist()], pa.string())], names=["qid", "rank", "s"])

    return _meet(spans(d, queries), d, run, "qid long, rank long, s string")


def crossings(d: Dictionary) -> DataFrame:
    """rank, crossings: paths from the root of its block to each string."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                block, base = _opened(pa.Table.from_batches([b.slice(i, 1)]))
                c = block.crossings()
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(base, base + len(c))), pa.array(c)], names=["rank", "crossings"])

    return d.blocks.where("codec in ('centroid', 'weighted')").select("first_rank", "codec", "payload").mapInArrow(run, "rank long, crossings long")


def traces(d: Dictionary, queries: DataFrame, kind: str) -> DataFrame:
    """qid, block_id, step, region, off, len: every contiguous read of each query, in order, in bytes of a region.

    Reads of a prefix query go on with the text of its answers; blocks in the middle of its range are read whole.
    """

    def run(own: pa.Table, blocks: pa.Table) -> pa.Table:
        schema = pa.schema([("qid", pa.int64()), ("block_id", pa.int64()), ("step", pa.int64()), ("region", pa.string()), ("off", pa.int64()), ("len", pa.int64())])
        if not own.num_rows or not blocks.num_rows:
            return schema.empty_table()
        block, _ = _opened(blocks)
        number = blocks.column("block_id")[0].as_py()
        block.tracing = True
        rows = []
        for q, p in zip(own.column("qid").to_pylist(), own.column("pattern").to_pylist(), strict=True):
            block.trace.clear()
            lo, hi = block.prefix(p.encode() + (b"" if kind == "prefix" else END))
            if kind == "prefix" and hi >= lo:
                block.read_answers(lo, hi)
            rows += [(q, number, i, *t) for i, t in enumerate(block.trace)]
        if not rows:
            return schema.empty_table()
        return pa.table([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    routed = route(d, queries, kind)
    seen = _meet(routed, d, run, "qid long, block_id long, step long, region string, off long, len long")
    if kind != "prefix":
        return seen
    middle = spans(d, queries).select("qid", "block_id").join(routed.select("qid", "block_id"), ["qid", "block_id"], "left_anti")
    whole = middle.join(d.blocks.select("block_id", F.octet_length("payload").cast("long").alias("len")), "block_id")
    return seen.unionByName(whole.select("qid", "block_id", F.lit(0).cast("long").alias("step"), F.lit("all").alias("region"), F.lit(0).cast("long").alias("off"), "len"))
