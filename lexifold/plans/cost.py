"""Measures of space and access: reports over sets, codecs and traces."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import bounds
from ..operators import coding, trie
from ..operators.codecs import END, Centroid, _lcp
from ..operators.order import StringSet, string_set, written
from . import blocks

TRANSFER_SIZES = (64, 512, 4096, 65536, 1 << 20)


def metric_rows(one: DataFrame, metrics: dict[str, Column]) -> DataFrame:
    """(metric, value) rows of a one-row table, rounded to three decimals."""
    pairs = F.array(*[F.struct(F.lit(k).alias("metric"), F.round(v.cast("double"), 3).alias("value")) for k, v in metrics.items()])
    return one.select(F.explode(pairs).alias("p")).select("p.*")


def formulas(eps: float = 1.0) -> dict[str, Column]:
    """All closed forms over the columns of :func:`trie.counts`."""
    e, k, n, t, s = "e_chars", "k_strings", "n_chars", "t_nodes", "sigma"
    front = bounds.front_upper(e, k, n, s)
    return {
        "trie": bounds.lt(e, t, s),
        "cardinal": bounds.cardinal(e, s),
        "naive": bounds.naive(n, k, s),
        "tree_plus_labels": bounds.tree_plus_labels(e, t, s),
        "front_lower": bounds.front_lower(e, k, s, "log_lcp"),
        "front_upper": front,
        "rear_upper": bounds.rear_upper(e, k, s),
        "restart": bounds.restart(front, eps),
        "flat": bounds.flat(e, t, k, s),
        "centroid": bounds.flat(e, t, k, s),
        "oblivious_dynamic": bounds.oblivious_dynamic(front, k, n, eps),
        "pointers": bounds.pointers(n, k, s),
    }


def space_report(sets: dict[str, StringSet]) -> DataFrame:
    """dataset, codec, bits, ratio to the lower bound, bits_per_string: formulas only."""
    rows, schema = [], None
    for name, ss in sets.items():  # one row per set
        one = trie.counts(ss).select(F.lit(name).alias("dataset"), "*")
        rows += one.collect()
        schema = one.schema
    if not rows:
        raise ValueError("no sets to report on")
    every = next(iter(sets.values())).spark.createDataFrame(rows, schema).coalesce(1)
    pairs = F.array(*[F.struct(F.lit(c).alias("codec"), F.round(v.cast("double"), 3).alias("bits")) for c, v in formulas().items()])
    out = every.select("dataset", "k_strings", bounds.lt("e_chars", "t_nodes", "sigma").alias("least"), F.explode(pairs).alias("p"))
    return out.select("dataset", "p.codec", "p.bits", F.round(F.col("p.bits") / F.col("least"), 3).alias("ratio"), F.round(F.col("p.bits") / F.col("k_strings"), 3).alias("bits_per_string"))


def breakdown(d: blocks.Dictionary) -> DataFrame:
    """part, bits over all heavy-path blocks."""
    import pyarrow as pa

    def run(batches):
        from collections import Counter

        total: Counter = Counter()
        for b in batches:
            for i in range(b.num_rows):
                block, _ = blocks._opened(pa.Table.from_batches([b.slice(i, 1)]))
                total.update(block.parts())
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.string()), pa.array(list(total.values()), pa.int64())], names=["part", "bits"])

    return d.blocks.where("codec in ('centroid', 'weighted')").select("first_rank", "codec", "payload").mapInArrow(run, "part string, bits long").groupBy("part").agg(F.sum("bits").alias("bits"))


def block_transfers(traces: DataFrame, sizes: tuple[int, ...] = TRANSFER_SIZES, times: DataFrame | None = None) -> DataFrame:
    """b, avg, p50, p99, max: distinct aligned pages of b bytes that a query touches.

    ``times``: (qid, times), how many queries a traced one stands for; one if not given.
    """
    pages = traces.select("qid", "block_id", "region", F.explode(F.array(*[F.struct(F.lit(b).cast("long").alias("b"), F.sequence(F.floor(F.col("off") / b), F.floor((F.col("off") + F.greatest(F.col("len"), F.lit(1)) - 1) / b)).alias("pages")) for b in sizes])).alias("x"))
    each = pages.select("qid", "block_id", "region", "x.b", F.explode("x.pages").alias("page")).distinct().groupBy("b", "qid").agg(F.count("*").alias("n"))
    each = each.withColumn("times", F.lit(1).cast("long")) if times is None else each.join(times, "qid")
    return each.groupBy("b").agg(F.round(F.sum(F.col("n") * F.col("times")) / F.sum("times"), 3).alias("avg"), *[F.percentile("n", F.lit(p), F.col("times")).alias(c) for c, p in (("p50", 0.5), ("p99", 0.99))], F.max("n").alias("max"))


def jumps(traces: DataFrame) -> DataFrame:
    """qid, jumps: reads that don't begin where the one before, in the same region of the same block, ended."""
    by = W.partitionBy("qid").orderBy("block_id", "step")
    goes_on = (F.lag("block_id").over(by) == F.col("block_id")) & (F.lag("region").over(by) == F.col("region")) & (F.lag(F.col("off") + F.col("len")).over(by) == F.col("off"))
    return traces.withColumn("anew", F.when(F.coalesce(goes_on, F.lit(False)), 0).otherwise(1)).groupBy("qid").agg(F.sum("anew").alias("jumps"))


def decode_length(ss: StringSet, eps: float) -> DataFrame:
    """One row: average and largest share of a string's own length that must be read to rebuild it."""
    enc = coding.restart_runs(ss, eps)
    ratio = F.col("since") / F.greatest(F.col("n"), F.lit(1))
    return enc.agg(F.round(F.avg(ratio), 3).alias("avg"), F.round(F.max(ratio), 3).alias("max")).select(F.lit(float(eps)).alias("eps"), "avg", "max")


def occ(ss: StringSet, ranges: DataFrame) -> DataFrame:
    """qid, e_occ, chars: compact label characters of each answer range, and the plain lengths of its strings."""
    own = ranges.select("qid", "lo", F.explode(F.sequence("lo", "hi")).alias("rank")).join(ss.df.select("rank", "s", "lcp"), "rank")
    part = F.octet_length("s") + 1 - F.when(F.col("rank") == F.col("lo"), F.lit(0)).otherwise(F.col("lcp"))
    return own.groupBy("qid").agg(F.sum(part).cast("long").alias("e_occ"), F.sum(F.octet_length("s") + 1).cast("long").alias("chars"))


def block_overhead(ss: StringSet, block: int) -> DataFrame:
    """One row: characters that tries by block repeat, the common prefixes of the blocks' first strings."""
    return ss.df.where((F.col("rank") - 1) % block == 0).agg(F.coalesce(F.sum("lcp"), F.lit(0)).cast("long").alias("repeated_chars"), F.count("*").alias("blocks"))


def _gamma(n: int) -> int:
    """Bits of a number's gamma code."""
    return 2 * n.bit_length() - 1


def _page_sizes(codec: str):
    """How many of some strings, from a place on, fill one page, and the bytes they take, by really packing them."""

    def coded(strings: list[bytes], at: int, page_bytes: int) -> tuple[int, int]:
        bits, last, n = 0, b"", 0
        for s in strings[at:]:
            x = _lcp(last, s) if n else 0
            # the suffix, its length, and how much of the string before stays, or goes
            more = 8 * (len(s) - x) + _gamma(len(s) - x + 1) + _gamma((x if codec == "front" else len(last) - x) + 1)
            if n and bits + more > 8 * page_bytes:
                break
            bits, last, n = bits + more, s, n + 1
        return n, -(-bits // 8)

    def laid_out(strings: list[bytes], at: int, page_bytes: int) -> tuple[int, int]:
        size = lambda n: len(Centroid.encode(strings[at : at + n]))
        most = len(strings) - at
        low, high, step = 1, most, 16
        while low < most and size(min(low + step, most)) <= page_bytes:
            low, step = min(low + step, most), 2 * step
        high = min(low + step, most) if low < most else most
        while low < high:
            mid = (low + high + 1) // 2
            low, high = (mid, high) if size(mid) <= page_bytes else (low, mid - 1)
        return low, size(low)

    return laid_out if codec == "centroid" else coded


#: Strings that a task packs into pages at a time; pages end there.
PAGE_RUN = 1 << 14


def pages(ss: StringSet, page_bytes: int, codec: str) -> DataFrame:
    """node_id, n, bytes, s, lcp_chars: leaf pages filled one after the other up to a size, by what their strings take packed.

    A page is named by the rank of its first string.  Each run of ``PAGE_RUN`` ranks is packed by itself.  A page holds a
    string at least, so one that is longer than a page makes a page of its own, larger than the others.
    """
    import pyarrow as pa

    fill = _page_sizes(codec)

    def cut(table: pa.Table) -> pa.Table:
        table = table.sort_by("rank")
        own, lcps, first = table.column("s").to_pylist(), table.column("lcp_chars").to_pylist(), table.column("rank")[0].as_py()
        strings, at, rows = [s.encode() + END for s in own], 0, []
        while at < len(strings):
            n, size = fill(strings, at, page_bytes)
            rows.append((first + at, n, size, own[at], lcps[at]))
            at += n
        cols = list(zip(*rows, strict=True))
        return pa.table([*(pa.array(list(c), pa.int64()) for c in cols[:3]), pa.array(list(cols[3]), pa.string()), pa.array(list(cols[4]), pa.int64())], names=["node_id", "n", "bytes", "s", "lcp_chars"])

    rows = ss.df.select(((F.col("rank") - 1) / PAGE_RUN).cast("long").alias("run"), "rank", "s", "lcp_chars")
    return rows.groupBy("run").applyInArrow(cut, "node_id long, n long, bytes long, s string, lcp_chars long")


def btree_nodes(ss: StringSet, page_bytes: int, codec: str) -> DataFrame:
    """level, node_id, n, bytes: the pages of a prefix tree whose nodes are packed by a codec.

    The separators of a level, the shortest prefixes that tell its pages apart, fill the next.
    """
    level, now, out = 0, ss, None
    while True:
        one = written(pages(now, page_bytes, codec))
        rows = one.select(F.lit(level).cast("long").alias("level"), "node_id", "n", "bytes")
        out = rows if out is None else out.unionAll(rows)
        count = one.count()
        if count <= 1 or count >= now.size:
            return out
        now = string_set(one.select(F.expr("substring(s, 1, cast(lcp_chars as int) + 1)").alias("s")), "s")
        level += 1


#: Stands between a group's label and a string in a set of several groups; labels do not hold it.
MARK = "\x01"


def groups_of(df: DataFrame, labels: list[str], column: str) -> StringSet:
    """One set for the strings of all groups: each behind its group's label, so that no group is one task's load."""
    label = F.to_json(F.struct(*[F.col(c).cast("string").alias(c) for c in labels]))
    return string_set(df.where(F.col(column).isNotNull()).select(F.concat(label, F.lit(MARK), column).alias("s")), "s")


def group_counts(ss: StringSet, labels: list[str], alphabet: str = "char") -> DataFrame:
    """The label columns and k_strings, n_chars, e_chars, t_nodes of each group's own compact trie, its strings terminated.

    ``alphabet``: char, byte or bit.  A group's trie is the part of the common one below its label.
    """
    label = F.substring_index("s", MARK, 1)
    size = {"char": F.length, "byte": F.octet_length, "bit": F.octet_length}[alphabet]
    unit = 8 if alphabet == "bit" else 1
    lead = size(label) + 1
    shared = F.col("lcp_chars") if alphabet == "char" else F.col("lcp")
    fresh = (F.col("rank") == 1) | (shared < lead)
    within = unit * (shared - lead) + (F.col("lcp_bits") if alphabet == "bit" else 0)
    rows = ss.df.select(label.alias("label"), lead.alias("lead"), "rank", (unit * (size("s") - lead + 1)).cast("long").alias("n"), F.when(fresh, 0).otherwise(within).cast("long").alias("lcp"), fresh.alias("fresh"))
    sums = rows.groupBy("label").agg(F.count("*").alias("k_strings"), F.sum("n").alias("n_chars"), F.sum(F.col("n") - F.col("lcp")).alias("e_chars"), F.max(F.when(~F.col("fresh") & (F.col("lcp") == 0), 1).otherwise(0)).alias("branches"))
    if alphabet == "bit":  # every branch has two ways
        inner = sums.withColumn("k_internal", F.col("k_strings") - F.col("branches"))
    else:
        spans = trie.spans(ss, "lcp_chars" if alphabet == "char" else "lcp").join(ss.df.select(F.col("rank").alias("lo"), "s"), "lo")
        held = spans.where(F.col("depth") >= lead).groupBy(label.alias("label")).agg(F.count("*").alias("nodes"))
        inner = sums.join(held, "label", "left").withColumn("k_internal", F.coalesce("nodes", F.lit(0)) + 1 - F.col("branches"))
    parsed = F.from_json("label", ", ".join(f"{c} string" for c in labels))
    return inner.select(*[parsed.getField(c).alias(c) for c in labels], "k_strings", "n_chars", "e_chars", (F.col("k_strings") + F.col("k_internal")).alias("t_nodes"))


def fanout(nodes: DataFrame) -> DataFrame:
    return nodes.where("level = 0").agg(F.round(F.avg("n"), 9).alias("fanout"), F.count("*").alias("pages")).crossJoin(F.broadcast(nodes.agg((F.max("level") + 1).alias("height"))))  # one row each


def mismatches(left: DataFrame, right: DataFrame) -> DataFrame:
    """One row: rows of either side that the other lacks."""
    return left.exceptAll(right).unionAll(right.exceptAll(left)).agg(F.count("*").alias("mismatches"))
