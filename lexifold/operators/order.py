"""Sorted duplicate-free string sets with dense ranks, and the common prefix with the string before.

One exchange removes duplicates, one deals strings by range; ranks, common prefixes and lengths
of the string before come out of the same pass over the sorted partitions.  No window over the
whole set is used: a partition's rank base and the common prefix of its first string come from a
table of one row per partition.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Bytes of input per range partition.
PART_BYTES = 64 << 20


def shared_path(spark: SparkSession) -> str:
    """A new path in the folder that all executors share."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="lexifold-"))
    return f"{sc.getCheckpointDir()}/{uuid.uuid4().hex}"


def written(df: DataFrame) -> DataFrame:
    """Write a table to the shared folder and read it back."""
    path = shared_path(df.sparkSession)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def common_prefixes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Common prefix, in bytes, of each string with the next one; 32 bytes of all open pairs at a time."""
    n = len(starts) - 1
    out = np.zeros(max(n, 0), np.int64)
    if n <= 0:
        return out
    limit = np.minimum(ends[:-1] - starts[:-1], ends[1:] - starts[1:])
    open_ = np.flatnonzero(limit > 0)
    step = 32
    while len(open_):
        have = out[open_]
        grid = np.arange(step)
        left = np.minimum(starts[open_, None] + have[:, None] + grid, len(data) - 1)
        right = np.minimum(starts[open_ + 1, None] + have[:, None] + grid, len(data) - 1)
        same = data[left] == data[right]
        same &= (have[:, None] + grid) < limit[open_, None]
        run = np.where(same.all(axis=1), step, same.argmin(axis=1))
        out[open_] += run
        open_ = open_[(run == step) & (out[open_] < limit[open_])]
        step = min(step * 4, 4096)
    return out


def _bytes_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    column = column.cast(pa.large_binary())
    _, offs, data = column.buffers()
    o = np.frombuffer(offs, np.int64)[column.offset : column.offset + len(column) + 1]
    return (np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)), o


#: Leading zero bits of a byte.
LEAD_BITS = np.array([8 - x.bit_length() for x in range(256)], np.int64)


def _annotate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Common prefix with, and length of, the string before; -1 for a partition's first.  A string that is repeated counts once."""
    last: bytes | None = None
    dropped = 0
    for batch in batches:
        if not batch.num_rows:
            continue
        raw, offs = _bytes_of(batch.column("s"))
        base = int(offs[0])
        data = raw[base : int(offs[-1])]
        head = last if last is not None else b""
        joined = np.concatenate([np.frombuffer(head, np.uint8), data])
        bounds = np.concatenate(([0], offs - base + len(head)))
        lcp = common_prefixes(joined, bounds[:-1], bounds[1:])
        length = np.diff(bounds)
        # the bits that the first differing bytes share; a string ends with byte 0
        padded = np.append(joined, np.uint8(0))
        place = np.minimum(lcp, length[:-1]) + bounds[:-2], np.minimum(lcp, length[1:]) + bounds[1:-1]
        left, right = (np.where(lcp < n, padded[np.minimum(x, len(joined))], 0) for x, n in zip(place, (length[:-1], length[1:]), strict=True))
        bits = LEAD_BITS[(left ^ right).astype(np.int64)]
        # a common prefix in characters ends at a character's start
        start = (joined & 0xC0) != 0x80
        upto = np.concatenate(([0], np.cumsum(start)))
        cut = bounds[1:-1] + lcp
        inside = (cut < bounds[2:]) & ~np.append(start, True)[np.minimum(cut, len(joined))]
        chars = upto[cut] - upto[bounds[1:-1]] - inside
        n_chars = upto[bounds[1:]] - upto[bounds[:-1]]
        prev_len, prev_chars = length[:-1].copy(), n_chars[:-1].copy()
        fresh = (lcp < length[1:]) | (lcp < length[:-1])
        if last is None:
            fresh[0] = True
            lcp[0] = chars[0] = prev_len[0] = prev_chars[0] = bits[0] = -1
        last = data[int(bounds[-2]) - len(head) :].tobytes()
        # places close up behind the strings that go
        gone = dropped + np.cumsum(~fresh)
        dropped = int(gone[-1])
        mid = batch.column("mid").to_numpy() - gone
        out = pa.RecordBatch.from_arrays([batch.column("s"), pa.array(mid), pa.array(lcp), pa.array(chars), pa.array(prev_len), pa.array(prev_chars), pa.array(bits)], names=["s", "mid", "lcp", "lcp_chars", "prev_len", "prev_chars", "lcp_bits"])
        yield out if fresh.all() else out.filter(pa.array(fresh))


@dataclass
class Part:
    """A range partition: its number, rows, the ranks before it, and the shortest prefix that tells it from the one before.

    ``carry`` is the common prefix of its last string with the next partition's first, in characters; -1 for the last one.
    """

    pid: int
    rows: int
    base: int
    low: str
    carry: int = -1


@dataclass
class StringSet:
    """``df``: rank, s, pid, lcp, lcp_chars, prev_len, prev_chars, lcp_bits; one row per string.

    ``lcp_bits`` are the bits that the first differing bytes share, the terminator among them.
    """

    df: DataFrame
    size: int
    heads: list[Part]
    bytes: int = 0

    @property
    def spark(self) -> SparkSession:
        return self.df.sparkSession

    def sorted(self, *columns: str) -> DataFrame:
        """The rows partition by partition in order of rank: a task holds whole partitions, one after the other."""
        rows = self.df.select("pid", "rank", *columns)
        return rows.coalesce(1).sortWithinPartitions("rank") if len(self.heads) <= 1 else rows.repartition(len(self.heads), "pid").sortWithinPartitions("pid", "rank")


def estimated_bytes(df: DataFrame) -> int:
    """Spark's own estimate of a table's size, but no more than four times what it reads: joins are estimated as products."""
    plan = df._jdf.queryExecution().optimizedPlan()
    leaves = plan.collectLeaves()
    sizes = [int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size())]
    # rows that the driver makes have no known size
    return min(int(str(plan.stats().sizeInBytes())), 4 * sum(x for x in sizes if x < 1 << 60))


def string_set(df: DataFrame, column: str, n_parts: int | None = None, few: DataFrame | None = None) -> StringSet:
    """The set of a column's non-null values.  Values are compared as UTF-8 bytes.

    A value that holds byte 0, which ends every stored string, raises ValueError.  ``few``: more rows of the column, each
    value in few of them; they are dealt by range at once, and what is repeated goes there.
    """
    distinct = df.select(F.col(column).cast("string").alias("s")).where(F.col("s").isNotNull()).distinct()
    if few is not None:
        distinct = distinct.unionAll(few.select(F.col(column).cast("string").alias("s")).where(F.col("s").isNotNull()))
    if n_parts is None:
        n_parts = max(1, min(100_000, estimated_bytes(df.select(column)) // PART_BYTES))
    dealt = distinct.coalesce(1) if n_parts == 1 else distinct.repartitionByRange(n_parts, "s")
    ordered = dealt.sortWithinPartitions("s").withColumn("mid", F.monotonically_increasing_id())
    table = written(ordered.mapInArrow(_annotate, "s string, mid long, lcp long, lcp_chars long, prev_len long, prev_chars long, lcp_bits long"))
    pid, place = F.shiftright("mid", 33), F.col("mid").bitwiseAND((1 << 33) - 1)
    table = table.withColumn("pid", pid.cast("int")).withColumn("place", place)
    heads, seams, held = _seams(table) if n_parts > 1 else _alone(table)
    size = heads[-1].base + heads[-1].rows if heads else 0
    spark = df.sparkSession
    bases = F.broadcast(spark.createDataFrame(seams or [(0,) * 7], "pid int, base long, h_lcp long, h_chars long, h_len long, h_n long, h_bits long"))
    fix = lambda c, h: F.when(F.col(c) < 0, F.col(h)).otherwise(F.col(c)).alias(c)
    out = table.join(bases, "pid").select((F.col("base") + F.col("place") + 1).alias("rank"), "s", "pid", fix("lcp", "h_lcp"), fix("lcp_chars", "h_chars"), fix("prev_len", "h_len"), fix("prev_chars", "h_n"), fix("lcp_bits", "h_bits"))
    return StringSet(out, size, heads, held)


def _nul() -> Column:
    """Whether a string holds byte 0."""
    return F.max(F.col("s").contains("\0"))


def _refuse(nul: bool | None) -> None:
    if nul:
        raise ValueError("a string holds byte 0, the terminator")


def _alone(table: DataFrame) -> tuple[list[Part], list[tuple], int]:
    """The same for a set of one partition, by one job."""
    r = table.agg(F.min("pid"), F.count("*"), F.sum(F.octet_length("s")), _nul()).first()
    _refuse(r[3])
    return ([Part(r[0], r[1], 0, "")], [(r[0], 0, 0, 0, 0, 0, 0)], r[2]) if r[1] else ([], [], 0)


#: Bytes of all partitions' separating prefixes that the driver may hold.
MAX_HEADS = 256 << 20


def _seams(table: DataFrame) -> tuple[list[Part], list[tuple], int]:
    """Of each partition its head, and how its first string follows the last one before it; and the bytes of all strings.

    The partitions' first and last strings are compared where they are; the driver gets numbers and
    the shortest prefixes that separate neighbours, of bounded size together.
    """
    ends = table.groupBy("pid").agg(F.count("*").alias("n"), F.min("s").alias("low"), F.max("s").alias("high"), F.sum(F.octet_length("s")).alias("size"), _nul().alias("nul"))
    near = ends.withColumn("last", F.lag("high").over(W.orderBy("pid"))).select("pid", "n", "low", "last", "size", "nul")  # one row per partition

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [_head(last, low) for low, last in zip(b.column("low").to_pylist(), b.column("last").to_pylist(), strict=True)]
            cut = [low[: r[1] + 1] for low, r in zip(b.column("low").to_pylist(), rows, strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("pid"), b.column("n"), b.column("size"), b.column("nul"), pa.array(cut, pa.string()), *(pa.array([r[i] for r in rows], pa.int64()) for i in range(5))], names=["pid", "n", "size", "nul", "low", "h_lcp", "h_chars", "h_len", "h_n", "h_bits"])

    small = written(near.mapInArrow(compare, "pid int, n long, size long, nul boolean, low string, h_lcp long, h_chars long, h_len long, h_n long, h_bits long"))
    held, nul = small.agg(F.coalesce(F.sum(F.octet_length("low")), F.lit(0)), F.max("nul")).first()
    _refuse(nul)
    if held > MAX_HEADS:
        raise ValueError(f"the partitions' separating prefixes take {held} bytes: too many for the driver; use fewer partitions")
    heads, seams, base, size = [], [], 0, 0
    for r in small.orderBy("pid").collect():
        if heads:
            heads[-1].carry = r["h_chars"]
        heads.append(Part(r["pid"], r["n"], base, r["low"]))
        size += r["size"]
        seams.append((r["pid"], base, r["h_lcp"], r["h_chars"], r["h_len"], r["h_n"], r["h_bits"]))
        base += r["n"]
    return heads, seams, size


def _head(last: str | None, low: str) -> tuple[int, int, int, int, int]:
    """Common prefix of a partition's first string with the one before, in bytes and characters, that one's lengths, and the shared bits."""
    if last is None:
        return 0, 0, 0, 0, 0
    a, b = last.encode(), low.encode()
    n = next((i for i, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), min(len(a), len(b)))
    c = next((i for i, (x, y) in enumerate(zip(last, low, strict=False)) if x != y), min(len(last), len(low)))
    x, y = a + b"\0", b + b"\0"
    return n, c, len(a), len(last), int(LEAD_BITS[x[n] ^ y[n]])


def by_part(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.RecordBatch]]:
    """Slices of one partition each, in order, of rows sorted by partition."""
    for b in batches:
        if not b.num_rows:
            continue
        pid = b.column("pid").to_numpy()
        cuts = [0, *(np.flatnonzero(pid[1:] != pid[:-1]) + 1).tolist(), len(pid)]
        for i, j in zip(cuts[:-1], cuts[1:], strict=True):
            yield int(pid[i]), b.slice(i, j - i)
