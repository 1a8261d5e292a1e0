"""Finding repeated windows across documents without sending every window.

A window of ``width`` units holds ``width - gram + 1`` shorter grams; the one with
the smallest hash is the window's *anchor*.  Equal windows have equal anchors, and
neighbouring windows mostly share theirs, so a document has about one anchor for
every dozen windows.  Anchors are counted first.  Windows whose anchor occurs once
cannot repeat; only the others go on.  The screen is lossless.

Counting happens in two steps, so that no key, however frequent, makes one large
task: a task first counts what it holds itself.  What it has seen twice it reports
at once and sends on as a single *witness*; what it has seen once it sends with its
place.  A key thus costs at most one record for each million that a task has seen.

Places travel as ``(document id, text hash, positions)``.  Rows that repeat both id
and text share one verdict, which is right as they hold the same windows.  That no two
texts share a key is checked against their SHA-256 before it is used: first the id alone,
then with a hash of the text, and with another seed if two texts of one id share that.

Whole copies of a text are known by a checksum before any window is looked at: only
the copy of the smallest id takes part, and the others follow from it.

Keys are rows of one or two 64-bit hashes: one where a false repeat only lets a window
through the screen, two where the count is the verdict.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .kernels import mix, sliding_min
from .shared import NO_ID, groups, id_key, lists_of, materialise, squeeze, text_or_empty, tidy, unsqueeze

FLUSH = 1 << 20
SALTS = 32
#: Seeds of the row hash that are tried before the operator gives up.
SEEDS = 16
_LOW = np.uint64(0xFFFFFFFF)

SENT = pa.schema([("bucket", pa.int32()), ("ids", pa.binary()), ("refs", pa.binary()), ("places", pa.binary()), ("keys", pa.binary()), ("seen", pa.binary())])
SENT_DDL = "bucket int, ids binary, refs binary, places binary, keys binary, seen binary"
MARKS = pa.schema([("_id", pa.int64()), ("_th", pa.int64()), ("marks", pa.binary())])
MARKS_DDL = "_id long, _th long, marks binary"


def hashed(docs: DataFrame, rest: bool, seed: int | None) -> DataFrame:
    """_id, _th, text and _rest; the hash of all texts is 0 without a seed."""
    text = text_or_empty()
    th = F.lit(0).cast("long") if seed is None else F.xxhash64(F.lit(seed), text)
    others = [F.struct(*[F.col(f"`{c}`") for c in docs.columns if c != "text"]).alias("_rest")] if rest else []
    return docs.select(id_key().alias("_id"), th.alias("_th"), text.alias("text"), *others)


def clashes(sums: DataFrame, *key: str) -> bool:
    """Whether two different texts share a key; their checksums are compared by 64 further bits."""
    each = sums.groupBy(*key).agg(F.min(F.xxhash64("sum")).alias("a"), F.max(F.xxhash64("sum")).alias("b"))
    return bool(each.where("a < b").limit(1).count())


def keyed(docs: DataFrame, rest: bool = False) -> DataFrame:
    """_id, _th, text of every row, and _first: the least id with the same text, null for a text of its own.

    With ``rest`` the other columns follow as a struct _rest.  Every stage that follows reads these columns and no others, so that Spark exchanges
    the texts by row key once and uses that exchange again.  Where every id has one text the id alone is the key, and no hash travels.
    """
    base = hashed(docs, rest, None)
    sums = materialise(base.select("_id", "_th", F.unhex(F.sha2(F.col("text").cast("binary"), 256)).alias("sum")))
    seed = 0
    while clashes(sums, "_id", "_th"):
        if seed == SEEDS:
            raise RuntimeError(f"texts of one id share a 64-bit hash under each of {SEEDS} seeds: over 10^10 rows have the same id")
        base = hashed(docs, rest, seed)
        sums = materialise(base.select("_id", "_th", F.unhex(F.sha2(F.col("text").cast("binary"), 256)).alias("sum")))
        seed += 1
    # one text may have a large share of all rows: its rows meet its least id in SALTS places
    twice = sums.groupBy("sum").agg(F.min("_id").alias("_first"), F.count("*").alias("n")).where("n > 1")
    spread = twice.select("sum", "_first", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    salted = sums.withColumn("salt", F.pmod(F.xxhash64("_id"), F.lit(SALTS)).cast("int"))
    copies = salted.join(spread, ["sum", "salt"]).groupBy("_id", "_th").agg(F.min("_first").alias("_first"))
    return base.join(copies, ["_id", "_th"], "left").select("_id", "_th", "text", "_first", *(["_rest"] if rest else []))


def doc_id(batch: pa.RecordBatch) -> pa.Array:
    """The ids as they came: the stand-in becomes null again."""
    ids = batch.column("_id")
    return pc.if_else(pc.equal(ids, NO_ID), pa.scalar(None, pa.int64()), ids)


def originals(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Without copies of a text that a smaller id has, and with one of the rows that repeat id and text.

    Such rows meet in one task, or in the few that Spark may split a large partition into.
    """
    seen: set[tuple[int, int]] = set()
    for batch in batches:
        first = batch.column("_first")
        keep = pc.fill_null(pc.equal(first, batch.column("_id")), True).to_numpy(zero_copy_only=False).copy()
        keys = row_keys(batch)
        for i in np.flatnonzero(keep & first.is_valid().to_numpy(zero_copy_only=False)).tolist():
            key = (int(keys[i, 0]), int(keys[i, 1]))
            keep[i] = key not in seen
            seen.add(key)
        yield batch.filter(pa.array(keep))


def pack_ids(ids: np.ndarray) -> bytes:
    return planes(ids[:, 0].copy()) + planes(ids[:, 1].copy())


def unpack_ids(raw: bytes) -> np.ndarray:
    n = len(raw) // 16
    return np.stack([unplanes(raw[: 8 * n], np.int64), unplanes(raw[8 * n :], np.int64)], axis=1)


def together(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """An order that brings equal rows of ``keys`` together, and where each run of equal ones begins."""
    order = np.argsort(keys[:, 0], kind="stable")
    k = keys[order]
    if keys.shape[1] > 1 and ((k[1:, 0] == k[:-1, 0]) & (k[1:, 1] != k[:-1, 1])).any():
        order = np.lexsort(keys.T[::-1])
        k = keys[order]
    head = np.ones(len(k), bool)
    head[1:] = (k[1:] != k[:-1]).any(axis=1)
    return order, head


def home_of(ids: np.ndarray, buckets: int) -> np.ndarray:
    """The bucket of a row's own records."""
    return (mix(ids[:, 0].astype(np.uint64) ^ ids[:, 1].astype(np.uint64)) % np.uint64(buckets)).astype(np.int32)


def runs(grams: np.ndarray, count: int, valid: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Anchor position, first window and number of windows of each run of windows that share an anchor.

    ``grams`` are gram hashes; window ``i`` holds grams ``i .. i + count - 1``; ``valid``
    tells which windows lie inside one document.  Ties go to the leftmost gram, which
    depends on the window's content alone.
    """
    low = sliding_min((grams & ~_LOW) | np.arange(len(grams), dtype=np.uint64), count)
    at = np.flatnonzero(valid[: len(low)])
    anchor = (low[at] & _LOW).astype(np.int64)
    if not len(at):
        return anchor, at, at
    first = np.flatnonzero(np.concatenate(([True], (anchor[1:] != anchor[:-1]) | (at[1:] != at[:-1] + 1))))
    return anchor[first], at[first], np.diff(np.append(first, len(at)))


def planes(x: np.ndarray) -> bytes:
    """Bytes of an integer array, plane by plane, so that a block codec squeezes small numbers."""
    return np.ascontiguousarray(x).view(np.uint8).reshape(len(x), x.dtype.itemsize).T.tobytes()


def unplanes(raw: bytes, kind: type) -> np.ndarray:
    w = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(w, -1).T).view(kind).reshape(-1)


class Counter:
    """Collects (key, document, place) of a task and hands them on in bounded batches."""

    def __init__(self, buckets: int):
        self.buckets, self.parts, self.ids, self.n, self.docs = buckets, [], [], 0, 0

    def add(self, ids: np.ndarray, keys: np.ndarray, refs: np.ndarray, places: np.ndarray) -> Iterator[pa.RecordBatch]:
        """``ids``: two int64 for each document; ``keys``: a row of hashes each; ``refs``: the document each lies in."""
        for at in range(0, max(len(keys), 1), FLUSH):
            part = slice(at, at + FLUSH)
            self.parts.append((keys[part], (refs[part] + self.docs).astype(np.uint32), places[part].astype(np.uint32)))
            self.n += len(self.parts[-1][0])
            if self.n >= FLUSH:
                self.ids.append(ids)
                yield from self.flush()
        self.ids.append(ids)
        self.docs += len(ids)

    def flush(self) -> Iterator[pa.RecordBatch]:
        if self.n:
            keys, refs, places = (np.concatenate(x) for x in zip(*self.parts, strict=True))
            ids = np.concatenate(self.ids)
            order, head = together(keys)
            size = np.diff(np.append(np.flatnonzero(head), len(order)))
            many = np.repeat(size > 1, size)
            twice = np.sort(order[many])
            if len(twice):
                yield from marks_batches(ids, refs[twice], places[twice], self._local)
            once = np.sort(order[~many])
            yield self._send(ids, keys[once], refs[once], places[once], keys[order[head]][size > 1])
        self.parts, self.ids, self.n, self.docs = [], [], 0, 0

    def _local(self, ids: np.ndarray, marks: list[bytes]) -> pa.RecordBatch:
        where = home_of(ids, self.buckets)
        none = pa.nulls(len(ids), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array(where), pa.array([pack_ids(x[None]) for x in ids], pa.binary()), none, pa.array(marks, pa.binary()), none, none], schema=SENT)

    def _send(self, ids: np.ndarray, keys: np.ndarray, refs: np.ndarray, places: np.ndarray, seen: np.ndarray) -> pa.RecordBatch:
        home = (keys[:, 0] >> np.uint64(33)) % np.uint64(self.buckets)
        order = np.argsort(home, kind="stable")
        home2 = (seen[:, 0] >> np.uint64(33)) % np.uint64(self.buckets)
        order2 = np.argsort(home2, kind="stable")
        used_buckets = np.union1d(home, home2)
        cuts = np.append(np.searchsorted(home[order], used_buckets), len(order))
        cuts2 = np.append(np.searchsorted(home2[order2], used_buckets), len(order2))
        rows: list[list] = [[], [], [], [], [], []]
        for i, b in enumerate(used_buckets.tolist()):
            own, wit = order[cuts[i] : cuts[i + 1]], order2[cuts2[i] : cuts2[i + 1]]
            used, ref = np.unique(refs[own], return_inverse=True)
            for col, x in zip(rows, (b, squeeze(pack_ids(ids[used])), squeeze(planes(ref.astype(np.uint32))), squeeze(planes(places[own])), keys[own].tobytes(), seen[wit].tobytes()), strict=True):
                col.append(x)
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(rows, SENT, strict=True)], schema=SENT)


def marks_batches(ids: np.ndarray, refs: np.ndarray, places: np.ndarray, make: Callable | None = None) -> Iterator[pa.RecordBatch]:
    """One row per document with its places; ``refs`` need not be sorted."""
    order = np.argsort(refs, kind="stable")
    refs, places = refs[order], places[order]
    cuts = np.append(np.flatnonzero(np.concatenate(([True], refs[1:] != refs[:-1]))), len(refs))
    own, blobs = ids[refs[cuts[:-1]]], lists_of(places, cuts)
    yield make(own, blobs) if make else pa.RecordBatch.from_arrays([pa.array(own[:, 0].copy()), pa.array(own[:, 1].copy()), pa.array(blobs, pa.binary())], schema=MARKS)


def _count(batches: Iterator[pa.RecordBatch], wide: int) -> Iterator[pa.RecordBatch]:
    for _, table in groups(batches, "bucket"):
        ids, refs, places, keys, seen, n = [], [], [], [], [], 0
        for i, r, p, k, s in zip(*(table.column(c).to_pylist() for c in ("ids", "refs", "places", "keys", "seen")), strict=True):
            if k is None:
                own = unpack_ids(i)
                yield pa.RecordBatch.from_arrays([pa.array([own[0, 0]]), pa.array([own[0, 1]]), pa.array([p], pa.binary())], schema=MARKS)
                continue
            own = unpack_ids(unsqueeze(i))
            ids.append(own)
            refs.append(unplanes(unsqueeze(r), np.uint32) + np.uint32(n))
            places.append(unplanes(unsqueeze(p), np.uint32))
            keys.append(np.frombuffer(k, np.uint64).reshape(-1, wide))
            seen.append(np.frombuffer(s, np.uint64).reshape(-1, wide))
            n += len(own)
        if not keys:
            continue
        mine = sum(map(len, keys))
        order, head = together(np.concatenate(keys + seen))
        if not len(order):
            continue
        at = np.flatnonzero(head)
        own = np.add.reduceat((order < mine).astype(np.int64), at)
        size = np.diff(np.append(at, len(order)))
        hit = order[np.repeat((own > 1) | (own < size), size)]
        hit = hit[hit < mine]
        if len(hit):
            yield from marks_batches(np.concatenate(ids), np.concatenate(refs)[hit], np.concatenate(places)[hit])


def counted(sent: DataFrame, wide: int = 1) -> DataFrame:
    """Places whose key occurs at least twice: one row per document with all its places in ``marks``."""
    found = sent.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(lambda b: tidy(_count(b, wide)), MARKS_DDL)
    return gathered(found)


def gathered(found: DataFrame) -> DataFrame:
    return found.groupBy("_id", "_th").agg(F.collect_list("marks").alias("marks"))


def row_keys(batch: pa.RecordBatch) -> np.ndarray:
    return np.stack([batch.column(batch.schema.get_field_index(c)).to_numpy() for c in ("_id", "_th")], axis=1).astype(np.int64)


def marked(batch: pa.RecordBatch, kind: type = np.uint32) -> tuple[np.ndarray, np.ndarray]:
    """(row of the batch, place) of every mark that was joined to a slice of documents."""
    lists = batch.column(batch.schema.get_field_index("marks"))
    rows, parts = [], []
    for i, x in enumerate(lists.to_pylist()):
        if x:
            m = np.frombuffer(b"".join(x), kind)
            parts.append(m)
            rows.append(np.full(len(m), i))
    if not parts:
        return np.zeros(0, np.int64), np.zeros(0, kind)
    return np.concatenate(rows), np.concatenate(parts)
