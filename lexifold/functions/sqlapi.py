"""What SQL can call: scalar functions, an aggregate, table functions, and the index as a data source."""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThanOrEqual, InputPartition, LessThan, StringStartsWith

from ..operators.codecs import CODECS
from ..plans.blocks import Dictionary


def _common_prefix(a: pd.Series, b: pd.Series) -> pd.Series:
    """Common prefix of two strings in characters."""
    return pd.Series([next((i for i, (x, y) in enumerate(zip(s, t, strict=False)) if x != y), min(len(s), len(t))) if s is not None and t is not None else None for s, t in zip(a, b, strict=True)], dtype="Int64")


def _lt_bits(s: pd.Series) -> float:
    """Lower bound, in bits, of a group's distinct strings with their terminators."""
    own = sorted({x.encode() + b"\0" for x in s if x is not None})
    if not own:
        return 0.0
    from ..operators.codecs import _lcp

    lcps = [_lcp(x, y) for x, y in zip(own[:-1], own[1:], strict=True)]
    e = sum(map(len, own)) - sum(lcps)
    inner = len({x[:n] for x, n in zip(own[1:], lcps, strict=True)} | {b""})
    sigma = len({c for x in own for c in x})
    t = len(own) + inner
    log_binom = (math.lgamma(e + 1) - math.lgamma(t) - math.lgamma(e - t + 2)) / math.log(2)
    return round(e * math.log2(max(sigma, 2)) + log_binom, 3)


class _Decode:
    def eval(self, codec: str, payload: bytes, first_rank: int):
        block = CODECS[codec](bytes(payload))
        for i, s in enumerate(block.strings()):
            yield first_rank + i, s[:-1].decode()


class _Prefix:
    def eval(self, codec: str, payload: bytes, first_rank: int, pattern: str):
        block = CODECS[codec](bytes(payload))
        lo, hi = block.prefix(pattern.encode())
        for i in range(lo, hi + 1):
            yield first_rank + i, block.select(i)[:-1].decode()


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL.  They are made here, as workers import this module without a session."""
    spark.udf.register("lexifold_lcp", F.pandas_udf(_common_prefix, "long"))
    spark.udf.register("lexifold_lt_bits", F.pandas_udf(_lt_bits, "double"))
    for name, kind in (("lexifold_decode_block", _Decode), ("lexifold_prefix", _Prefix)):
        spark.udtf.register(name, F.udtf(kind, returnType="rank: bigint, s: string"))
    spark.dataSource.register(IndexSource)


def prefix_by_udtf(spark: SparkSession, d: Dictionary, pattern: str) -> DataFrame:
    """rank, s by a lateral table function over the blocks whose range meets the pattern."""
    register(spark)
    own = d.blocks.where((F.col("last") >= pattern) & ((F.col("first") <= pattern) | F.col("first").startswith(pattern))).select("codec", "payload", "first_rank")
    return spark.sql("SELECT t.rank, t.s FROM {own} b, LATERAL lexifold_prefix(b.codec, b.payload, b.first_rank, {pattern}) t", own=own, pattern=pattern)


def lt_by_source(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """lang, bits: the lower bound of each language's source names by the registered aggregate."""
    register(spark)
    return docs.select("lang", "source").distinct().groupBy("lang").agg(F.expr("lexifold_lt_bits(source)").alias("bits"))


class _Part(InputPartition):
    """A file and one of its row groups."""

    def __init__(self, place: tuple[str, int]):
        super().__init__(place)


class IndexReader(DataSourceReader):
    """Reads a block table; only blocks that can hold an answer are decoded, and only their answers leave."""

    def __init__(self, path: str):
        self.path, self.low, self.starts, self.high = path, None, None, None

    def pushFilters(self, filters) -> Iterator:  # noqa: N802
        for f in filters:
            if isinstance(f, StringStartsWith) and f.attribute == ("s",) and self.starts is None:
                self.starts = f.value
            elif isinstance(f, (EqualTo, GreaterThanOrEqual)) and f.attribute == ("s",) and isinstance(f.value, str):
                self.low = f.value
                if isinstance(f, EqualTo):
                    self.high = f.value
            elif isinstance(f, LessThan) and f.attribute == ("s",) and isinstance(f.value, str):
                self.high = f.value
            yield f  # all are checked again: pruning is by block

    def partitions(self) -> list[InputPartition]:
        import pyarrow.dataset as ds

        data = ds.dataset(self.path, format="parquet")
        parts = []
        for fragment in data.get_fragments():
            # footers only: the least first and the greatest last string of each row group
            for group in fragment.row_groups:
                known = group.statistics or {}
                if "first" not in known or "last" not in known or self._meets(known["first"]["min"], known["last"]["max"], False):
                    parts.append(_Part((fragment.path, group.id)))
        return parts or [_Part(("", -1))]

    def _meets(self, first: str, last: str, exact: bool = True) -> bool:
        """Whether a block, or a group of blocks, of strings from ``first`` to ``last`` can hold an answer; bounds of groups may be cut short."""
        if self.starts is not None:
            p = self.starts.encode()
            if (exact and last.encode() < p) or (not exact and last.encode()[: len(p)] < p[: len(last.encode())]) or first.encode()[: len(p)] > p:
                return False
        if self.low is not None and exact and last.encode() < self.low.encode():
            return False
        return self.high is None or first.encode() <= self.high.encode()

    def read(self, partition: _Part) -> Iterator[tuple]:
        path, group = partition.value
        if group < 0:
            return
        import pyarrow.parquet as pq

        file = pq.ParquetFile(path)
        ends = file.read_row_group(group, columns=["first", "last"])
        keep = [i for i, (a, b) in enumerate(zip(ends.column("first").to_pylist(), ends.column("last").to_pylist(), strict=True)) if self._meets(a, b)]
        if not keep:
            return
        table = file.read_row_group(group, columns=["codec", "payload", "first_rank"]).take(keep)
        for c, p, base in zip(*(table.column(x).to_pylist() for x in ("codec", "payload", "first_rank")), strict=True):
            block = CODECS[c](p)
            lo, hi = block.prefix(self.starts.encode()) if self.starts is not None else (0, block.n - 1)
            for i in range(lo, hi + 1):
                yield base + i, block.select(i)[:-1].decode()


class IndexSource(DataSource):
    """``spark.read.format("lexifold").option("path", folder)``: the strings of a written block table.

    The folder must be reachable as a file path by the driver and the executors.
    """

    @classmethod
    def name(cls) -> str:
        return "lexifold"

    def schema(self) -> str:
        return "rank bigint, s string"

    def reader(self, schema) -> IndexReader:  # noqa: ARG002
        return IndexReader(self.options["path"])


def read_index(spark: SparkSession, d: Dictionary) -> DataFrame:
    register(spark)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    path = d.blocks.inputFiles()[0].rsplit("/", 1)[0].removeprefix("file://")
    return spark.read.format("lexifold").option("path", path).load()


