"""String set encodings: front, rear, restart-bounded and bucketed coding."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .order import StringSet, by_part


def front_encode(ss: StringSet) -> DataFrame:
    """rank, lcp, suffix: what a string shares with the one before, and the rest."""
    return ss.df.select("rank", F.col("lcp_chars").alias("lcp"), F.expr("substring(s, cast(lcp_chars as int) + 1)").alias("suffix"))


def rear_encode(ss: StringSet) -> DataFrame:
    """rank, drop, suffix: how much of the string before goes, and what follows."""
    return ss.df.select("rank", (F.col("prev_chars") - F.col("lcp_chars")).alias("drop"), F.expr("substring(s, cast(lcp_chars as int) + 1)").alias("suffix"))


def front_bucketed(ss: StringSet, bucket: int) -> DataFrame:
    """Front coding in buckets of fixed size whose first string is whole."""
    head = (F.col("rank") - 1) % bucket == 0
    lcp = F.when(head, F.lit(0)).otherwise(F.col("lcp_chars")).cast("long")
    return ss.df.select(((F.col("rank") - 1) / bucket).cast("long").alias("bucket"), "rank", lcp.alias("lcp"), F.when(head, F.col("s")).otherwise(F.expr("substring(s, cast(lcp_chars as int) + 1)")).alias("suffix"))


def rear_path_lengths(ss: StringSet) -> DataFrame:
    """One row: sum of drops, characters of the compact trie, and whether the first stays within the second."""
    out = ss.df.agg(F.coalesce(F.sum(F.when(F.col("rank") > 1, F.col("prev_len") + 1 - F.col("lcp"))), F.lit(0)).cast("long").alias("sum_drop"), F.coalesce(F.sum(F.octet_length("s") + 1 - F.col("lcp")), F.lit(0)).cast("long").alias("e_chars"))
    return out.withColumn("within", F.col("sum_drop") <= F.col("e_chars"))


PACKED = "block_id long, n long, symbol_bits long, lcp_bits long, symbols binary, lcps binary"


def gamma_bits(values: np.ndarray) -> np.ndarray:
    """Elias gamma codes of positive numbers, one after the other, as single bits."""
    wide = np.floor(np.log2(np.maximum(values, 1))).astype(np.int64) + 1
    size = 2 * wide - 1
    ends = np.cumsum(size)
    place = np.arange(int(ends[-1]) if len(ends) else 0) - np.repeat(ends - size, size)
    shift = np.repeat(size, size) - 1 - place
    return ((np.repeat(values, size) >> np.minimum(shift, 62)) & (shift < np.repeat(wide, size))).astype(np.uint8)


def gamma_numbers(bits: np.ndarray, n: int) -> list[int]:
    out, at = [], 0
    for _ in range(n):
        zeros = 0
        while not bits[at]:
            at, zeros = at + 1, zeros + 1
        value = 0
        for b in bits[at : at + zeros + 1].tolist():
            value = 2 * value + b
        out.append(value)
        at += zeros + 1
    return out


def front_pack(ss: StringSet, block: int = 4096) -> DataFrame:
    """Front coding as bits, by blocks of ranks: terminated suffixes byte by byte, common prefixes in gamma code.

    Entries don't begin anew with a block: all blocks together are one sequence, as long as the set's own entries.
    """

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("rank")
        lcp = np.array(table.column("lcp").to_pylist(), np.int64)
        text = b"".join(s.encode()[x:] + b"\0" for s, x in zip(table.column("s").to_pylist(), lcp.tolist(), strict=True))
        bits = gamma_bits(lcp + 1)
        row = [table.column("block_id")[0].as_py(), len(lcp), 8 * len(text), len(bits), text, np.packbits(bits).tobytes()]
        return pa.table([pa.array([v], t) for v, t in zip(row, (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary()), strict=True)], names=[x.split()[0] for x in PACKED.split(", ")])

    return ss.df.select(((F.col("rank") - 1) / block).cast("long").alias("block_id"), "rank", "s", "lcp").groupBy("block_id").applyInArrow(run, PACKED)


def front_unpack(blocks: list[tuple[int, bytes, int, bytes]]) -> list[str]:
    """The strings of consecutive blocks (n, symbols, lcp bits, lcps), from the first on; for tests."""
    out, last = [], b""
    for n, text, size, lcps in blocks:
        suffixes = text.split(b"\0")
        for x, s in zip(gamma_numbers(np.unpackbits(np.frombuffer(lcps, np.uint8), count=size), n), suffixes, strict=False):
            last = last[: x - 1] + s
            out.append(last.decode())
    return out


def _decode(kind: str, column: str):
    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("rank")
        last, out = "", []
        for n, suffix in zip(table.column(column).to_pylist(), table.column("suffix").to_pylist(), strict=True):
            last = (last[:n] if kind == "front" else last[: len(last) - n]) + suffix
            out.append(last)
        return pa.table({"rank": table.column("rank"), "s": pa.array(out, pa.string())})

    return run


def decode(encoded: DataFrame, kind: str, blocks: DataFrame | None = None, block: int = 4096) -> DataFrame:
    """rank, s from front or rear entries.

    A run must be read from a whole string on, so decoding in parallel needs one per block:
    ``blocks`` gives (rank, s) of each block's first string, where the run is entered.
    """
    column = "lcp" if kind == "front" else "drop"
    own = encoded.withColumn("block", ((F.col("rank") - 1) / block).cast("long"))
    if blocks is not None:
        heads = blocks.where((F.col("rank") - 1) % block == 0).select(F.col("rank").alias("h_rank"), F.col("s").alias("h_s"))
        own = own.join(heads, F.col("rank") == F.col("h_rank"), "left")
        whole = F.col("h_s").isNotNull()
        own = own.select("block", "rank", F.when(whole, 0).otherwise(F.col(column)).cast("long").alias(column), F.coalesce("h_s", "suffix").alias("suffix"))
    else:
        own = own.withColumn("block", F.lit(0))
    return own.groupBy("block").applyInArrow(_decode(kind, column), "rank long, s string")


def restart_constant(eps: float) -> float:
    """How many times its length a string's decoding may read; with 0 without limit, which is plain front coding."""
    return 2 + 2 / eps if eps else math.inf


#: A count that no run of strings reaches.
NEVER = 1 << 62


def _copies(eps: float):
    limit = restart_constant(eps)

    def whole(since: int, n: int, x: int) -> bool:
        """Whether a string of n characters that shares x with the one before is copied."""
        return x == 0 or since + n - x > limit * n

    return whole


def _ways(eps: float):
    """Of each partition, how the count it begins with leads to the one it ends with.

    The larger the count at the start, the sooner a string is copied; once one is, nothing before it matters.  So a few
    limits say which string is copied first, and each leads to one final count; runs that reach equal counts go on as one.
    """
    limit = restart_constant(eps)
    whole = _copies(eps)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, out = None, []

        def done() -> pa.RecordBatch:
            pid, total, low, limits, follows, counts = out.pop()
            return pa.RecordBatch.from_arrays([pa.array([pid], pa.int32()), pa.array([total], pa.int64()), pa.array([limits], pa.list_(pa.int64())), pa.array([[counts[k] for k in follows]], pa.list_(pa.int64()))], names=["pid", "total", "limits", "ends"])

        for pid, b in by_part(batches):
            if pid != now:
                if out:
                    yield done()
                now = pid
                out.append([pid, 0, None, [], [], []])
            state = out[0]
            for n, x in zip(b.column("n").to_pylist(), b.column("lcp_chars").to_pylist(), strict=True):
                counts = [n if whole(c, n, x) else c + n - x for c in state[5]]
                if state[2] is None or state[2] >= 0:  # some first count may not have led to a copy yet
                    state[1] += n - x
                    most = -1 if x == 0 else int(limit * n // 1) - state[1] if eps else NEVER
                    if most < (NEVER if state[2] is None else state[2]):
                        state[2] = most
                        state[3].append(most)
                        state[4].append(len(counts))
                        counts.append(n)
                if len(counts) > 1:
                    known: dict[int, int] = {}
                    same = [known.setdefault(c, len(known)) for c in counts]
                    if len(known) < len(counts):
                        state[4] = [same[k] for k in state[4]]
                        counts = list(known)
                state[5] = counts
        if out:
            yield done()

    return run


def _restart_states(ss: StringSet, eps: float) -> dict[int, int]:
    """The count that each partition begins with; one small row per partition comes to the driver."""
    if len(ss.heads) <= 1:
        return {p.pid: 0 for p in ss.heads}
    rows = ss.sorted("s", "lcp_chars").select("pid", F.length("s").cast("long").alias("n"), "lcp_chars")
    ways = {r["pid"]: r for r in rows.mapInArrow(_ways(eps), "pid int, total long, limits array<long>, ends array<long>").collect()}
    since, states = 0, {}
    for p in ss.heads:
        states[p.pid] = since
        way = ways[p.pid]
        first = next((i for i, most in enumerate(way["limits"]) if since > most), None)
        since = since + way["total"] if first is None else way["ends"][first]
    return states


def restart_runs(ss: StringSet, eps: float) -> DataFrame:
    """pid, rank, lcp, suffix, copied, since, n: one run over all partitions, each begun with the count the one before ends with."""
    whole, states = _copies(eps), ss.spark.sparkContext.broadcast(_restart_states(ss, eps))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, since = None, 0
        for pid, b in by_part(batches):
            if pid != now:
                now, since = pid, states.value[pid]
            lcps, suffixes, copied, emitted, size = [], [], [], [], []
            for s, x in zip(b.column("s").to_pylist(), b.column("lcp_chars").to_pylist(), strict=True):
                n = len(s)
                anew = whole(since, n, x)
                x = 0 if anew else x
                since = n if anew else since + n - x
                lcps.append(x)
                suffixes.append(s[x:])
                copied.append(anew)
                emitted.append(since)
                size.append(n)
            yield pa.RecordBatch.from_arrays([b.column("pid"), b.column("rank"), pa.array(lcps, pa.int64()), pa.array(suffixes, pa.string()), pa.array(copied, pa.bool_()), pa.array(emitted, pa.int64()), pa.array(size, pa.int64())], names=["pid", "rank", "lcp", "suffix", "copied", "since", "n"])

    return ss.sorted("s", "lcp_chars").mapInArrow(run, "pid int, rank long, lcp long, suffix string, copied boolean, since long, n long")


def restart_encode(ss: StringSet, eps: float) -> DataFrame:
    """rank, lcp, suffix, copied, since: front coding that copies a string whose decoding would take too long.

    ``since`` counts the characters written since and with the last copied string; it is also
    what must be read to rebuild the string.  The entries don't depend on the partitions: each
    goes on from the count that the one before it ends with.
    """
    return restart_runs(ss, eps).select("rank", "lcp", "suffix", "copied", "since")


def restart_audit(ss: StringSet, eps: float) -> DataFrame:
    """One row: characters written, the bound on them, the longest decoding over the string's length, and its bound."""
    enc = restart_runs(ss, eps).join(ss.df.select("rank", F.col("lcp_chars").alias("plain")), "rank")
    out = enc.agg(F.sum(F.length("suffix")).cast("long").alias("emitted"), F.sum(F.col("n") - F.col("plain")).cast("long").alias("front"), F.sum(F.col("copied").cast("long")).alias("copied"), F.max(F.col("since") / F.greatest(F.col("n"), F.lit(1))).alias("max_decode"))
    return out.select(F.lit(float(eps)).alias("eps"), "emitted", F.round((1 + eps) * F.col("front"), 3).alias("bound"), "copied", F.round("max_decode", 3).alias("max_decode"), F.lit(round(restart_constant(eps), 3)).alias("limit"))


def restart_heads(ss: StringSet, eps: float) -> DataFrame:
    """The runs with block_id, the number of the copied string that a string is rebuilt from, and head, its rank.

    A running count inside each partition, on a base taken from one row per partition.
    """
    enc = restart_runs(ss, eps)
    own = F.when(F.col("copied"), F.col("rank"))
    before = W.orderBy("pid").rowsBetween(W.unboundedPreceding, -1)
    per = enc.groupBy("pid").agg(F.sum(F.col("copied").cast("long")).alias("c"), F.max(own).alias("h"))
    base = F.broadcast(per.select("pid", F.sum("c").over(before).alias("base"), F.max("h").over(before).alias("base_head")))  # one row per partition
    run = W.partitionBy("pid").orderBy("rank").rowsBetween(W.unboundedPreceding, 0)
    out = enc.withColumn("block_id", F.sum(F.col("copied").cast("long")).over(run)).withColumn("head", F.max(own).over(run)).join(base, "pid")
    return out.withColumn("block_id", F.col("block_id") + F.coalesce("base", F.lit(0))).withColumn("head", F.coalesce("head", "base_head")).drop("base", "base_head")


def restart_blocks(ss: StringSet, eps: float) -> DataFrame:
    """block_id, n, chars of each run that begins with a copied string; a run may go on over partitions."""
    return restart_heads(ss, eps).groupBy("block_id").agg(F.count("*").alias("n"), F.sum(F.length("suffix")).cast("long").alias("chars"))
