"""Byte-level substring deduplication with enhanced suffix arrays.

Each byte of a string of ``width`` bytes that also starts in a document with a
smaller id is removed; the smallest id keeps its copy.

1. Documents are screened by anchors (see :mod:`repeats`, here over bytes).  What
   remains are *segments*: the bytes of all neighbouring windows that share an
   anchor which occurs elsewhere too.
2. Segments travel to the shard of their anchor.  As equal windows share the anchor,
   every shard holds all occurrences of its windows.
3. A shard sorts the suffixes that start in a left-diverse group of equal windows
   into a suffix array, takes the common prefixes of neighbours, and scans them with
   a stack into the tree of common-prefix intervals.  An interval whose suffixes are
   preceded by different bytes (or by a segment's edge) is a maximal repeat; it lists
   all its occurrences, not just neighbours.
   A shard whose anchor is very frequent is cut by longer anchors before its trees are built, part by part.
4. Each occurrence is removed up to the longest maximal repeat around it that holds
   a smaller document id.

Segments end at the anchor's last window, so a longer passage comes out as several
overlapping repeats whose union is the passage.

A task sends one copy of a segment for the smallest id it has seen with it; larger ids
with the same bytes are decided on the spot, so hot passages cost one record a task.

:func:`repeat_groups` lists the maximal repeats themselves, each with all its occurrences.

Edge cases: null texts are empty; texts of any length are read whole; of ``docs`` only doc_id and text are read; texts under ``width`` bytes lose nothing; a null id
sorts before all others; rows of equal id never remove each other's bytes; removal may
cut through a character, so kept bytes are hashed as bytes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .kernels import byte_window_hashes, mix, slices, span_hashes
from .repeats import FLUSH, SENT_DDL, Counter, counted, doc_id, gathered, home_of, keyed, marked, marks_batches, originals, pack_ids, planes, row_keys, runs, unpack_ids, unplanes
from .shared import NO_ID, bucket_count, groups, materialise, squeeze, tidy, unsqueeze

WIDTH = 50
GRAM = 20
#: Input bytes per shard: about 150 times as much is held while a shard's tree is scanned, for the share that repeats.
SHARD_BYTES = 256 << 10
#: Bytes of segments whose tree is built at once; a shard that holds more is cut by longer anchors first.
TREE_BYTES = 2 << 20
SPAN = np.dtype([("start", np.uint32), ("length", np.uint32)])

_SEGMENTS = pa.schema([("bucket", pa.int32()), ("ids", pa.binary()), ("refs", pa.binary()), ("starts", pa.binary()), ("lengths", pa.binary()), ("text", pa.binary())])
_SEGMENTS_DDL = "bucket int, ids binary, refs binary, starts binary, lengths binary, text binary"


def _valid(offs: np.ndarray, width: int) -> np.ndarray:
    n = int(offs[-1])
    return np.repeat(offs[1:], np.diff(offs)) - np.arange(n) >= width


def _anchors(batches: Iterator[pa.RecordBatch], width: int, gram: int, buckets: int) -> Iterator[pa.RecordBatch]:
    counter = Counter(buckets)
    for batch, raw, offs in slices(originals(batches), "text"):
        grams = byte_window_hashes(raw, gram)
        at, _, _ = runs(grams, width - gram + 1, _valid(offs, width))
        ref = np.searchsorted(offs, at, "right") - 1
        yield from counter.add(row_keys(batch), grams[at, None], ref, at - offs[ref])
    yield from counter.flush()


def same_bytes(text: np.ndarray, at: np.ndarray) -> np.ndarray:
    """A number for each stretch of ``text`` between bounds, equal for equal bytes and for them alone.

    Hashes group the stretches; those that share a hash are then compared byte by byte.
    """
    h = span_hashes(text, at[:-1], at[1:])
    order = np.argsort(h, kind="stable")
    pair = np.flatnonzero(h[order][1:] == h[order][:-1])
    left, right = order[pair], order[pair + 1]
    n = np.diff(at)
    wrong = (n[left] != n[right]).any()
    for a in range(0, 0 if wrong else len(pair), 1 << 14):
        i, j = left[a : a + (1 << 14)], right[a : a + (1 << 14)]
        step = np.arange(n[i].sum()) - np.repeat(np.cumsum(n[i]) - n[i], n[i])
        wrong |= (text[np.repeat(at[i], n[i]) + step] != text[np.repeat(at[j], n[i]) + step]).any()
    if not wrong:
        return h
    raw, known = text.tobytes(), {}
    return np.array([known.setdefault(raw[a:b], len(known)) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)], np.uint64)


class _Segments:
    """Collects segments of a task; equal ones are settled here but for the smallest id."""

    def __init__(self, buckets: int):
        self.buckets, self.n = buckets, 0
        self.clear()

    def clear(self) -> None:
        self.ids, self.homes, self.refs, self.starts, self.lengths, self.text, self.docs, self.n = [], [], [], [], [], [], 0, 0

    def add(self, ids, homes, refs, starts, lengths, text) -> Iterator[pa.RecordBatch]:
        for x, y in ((self.ids, ids), (self.homes, homes), (self.refs, refs + self.docs), (self.starts, starts), (self.lengths, lengths), (self.text, text)):
            x.append(y)
        self.docs += len(ids)
        self.n += len(text)
        if self.n >= 8 * FLUSH:
            yield from self.flush()

    def flush(self) -> Iterator[pa.RecordBatch]:
        if not self.n:
            return
        ids, homes, refs, starts, lengths, text = (np.concatenate(x) for x in (self.ids, self.homes, self.refs, self.starts, self.lengths, self.text))
        self.clear()
        at = np.concatenate(([0], np.cumsum(lengths)))
        total = same_bytes(text, at)
        order = np.lexsort((ids[refs, 0], total))
        t, doc = total[order], ids[refs, 0][order]
        head = np.concatenate(([True], t[1:] != t[:-1]))
        least = doc[np.flatnonzero(head)][np.cumsum(head) - 1]
        later = np.zeros(len(order), bool)
        later[order] = doc > least
        if later.any():
            span = np.zeros(later.sum(), SPAN)
            span["start"], span["length"] = starts[later], lengths[later]
            yield from marks_batches(ids, refs[later], span, self._local)
        own = np.flatnonzero(~later)
        own = own[np.argsort(homes[own], kind="stable")]
        used_buckets, cuts = np.unique(homes[own], return_index=True)
        cuts = np.append(cuts, len(own))
        rows: list[list] = [[], [], [], [], [], []]
        raw = text.tobytes()
        for i, b in enumerate(used_buckets.tolist()):
            k = own[cuts[i] : cuts[i + 1]]
            used, ref = np.unique(refs[k], return_inverse=True)
            body = b"".join([raw[s:e] for s, e in zip(at[k].tolist(), at[k + 1].tolist(), strict=True)])
            for col, x in zip(rows, (b, pack_ids(ids[used]), planes(ref.astype(np.uint32)), planes(starts[k].astype(np.uint32)), planes(lengths[k].astype(np.uint32)), squeeze(body)), strict=True):
                col.append(x)
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(rows, _SEGMENTS, strict=True)], schema=_SEGMENTS)

    def _local(self, ids: np.ndarray, marks: list[bytes]) -> pa.RecordBatch:
        where = home_of(ids, self.buckets)
        none = pa.nulls(len(ids), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array(where), pa.array([pack_ids(x[None]) for x in ids], pa.binary()), none, pa.array(marks, pa.binary()), none, none], schema=_SEGMENTS)


def _found_segments(batches: Iterator[pa.RecordBatch], width: int, gram: int, buckets: int):
    """Of each slice that has marked anchors: its rows, and document, home, place and length in the slice of each segment."""
    for batch, raw, offs in slices(originals(batches), "text"):
        row, place = marked(batch)
        if not len(row):
            continue
        flag = np.zeros(len(raw), bool)
        flag[offs[row] + place] = True
        grams = byte_window_hashes(raw, gram)
        at, start, n = runs(grams, width - gram + 1, _valid(offs, width))
        keep = flag[at]
        at, start, length = at[keep], start[keep], n[keep] + width - 1
        home = ((grams[at] >> np.uint64(33)) % np.uint64(buckets)).astype(np.int64)
        yield batch, raw, offs, np.searchsorted(offs, start, "right") - 1, home, start, length


def _segments(batches: Iterator[pa.RecordBatch], width: int, gram: int, buckets: int) -> Iterator[pa.RecordBatch]:
    held = _Segments(buckets)
    for batch, raw, offs, ref, home, start, length in _found_segments(batches, width, gram, buckets):
        which = np.repeat(start - np.concatenate(([0], np.cumsum(length)[:-1])), length) + np.arange(length.sum())
        yield from held.add(row_keys(batch), home, ref, start - offs[ref], length, raw[which])
    yield from held.flush()


def _segment_rows(batches: Iterator[pa.RecordBatch], width: int, gram: int, buckets: int) -> Iterator[pa.RecordBatch]:
    for batch, raw, offs, ref, home, start, length in _found_segments(batches, width, gram, buckets):
        keys, body = row_keys(batch)[ref], raw.tobytes()
        own = [body[a : a + k] for a, k in zip(start.tolist(), length.tolist(), strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array(home.astype(np.int32)), pa.array(own, pa.binary()), pa.array(keys[:, 0].copy()), pa.array(keys[:, 1].copy()), pa.array(start - offs[ref])], names=["home", "seg", "_id", "_th", "start"])


def suffix_array(text: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of the suffixes ``text[start:end]`` and the common prefix of each with the one before it.

    Suffixes end with their segment, so they are short: their bytes, raised by one so
    that the end sorts first, become big-endian words that sort as integers.
    """
    length = ends - starts
    if not len(starts):
        return starts, length
    wide = -(-int(length.max()) // 8) * 8
    table = np.empty((len(starts), wide), np.uint8)
    for at in range(0, len(starts), 4096):  # bounds what the index grid takes
        grid = starts[at : at + 4096, None] + np.arange(wide)
        table[at : at + 4096] = np.where(np.arange(wide) < length[at : at + 4096, None], text[np.minimum(grid, len(text) - 1)] + np.uint8(1), np.uint8(0))
    words = np.asfortranarray(table.view(">u8"), dtype=np.uint64)
    order = np.lexsort(words.T[::-1])
    table, length = table[order], length[order]
    differ = table[1:] != table[:-1]
    first = differ.argmax(axis=1)
    lcp = np.where(differ.any(axis=1), first, np.minimum(length[1:], length[:-1]))
    return order, np.concatenate(([0], lcp))


def lcp_intervals(lcp: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Intervals (first, last, depth, parent) of the common-prefix tree with depth ``least`` or more.

    A stack scan from left to right; ``lcp[i]`` is the common prefix of suffixes i-1
    and i.  Stretches of equal values leave the stack as it is and are skipped.
    """
    v = np.where(lcp >= least, lcp, 0)
    v = np.append(v, 0)
    turns = np.flatnonzero(v[1:] != v[:-1]) + 1
    lo: list[int] = []
    hi: list[int] = []
    depth: list[int] = []
    parent: list[int] = []
    stack: list[int] = []
    for i, x in zip(turns.tolist(), v[turns].tolist(), strict=True):
        left, orphan = i - 1, -1
        while stack and depth[stack[-1]] > x:
            node = stack.pop()
            hi[node] = i - 1
            left, orphan = lo[node], node
            if stack and depth[stack[-1]] >= x:
                parent[node] = stack[-1]
                orphan = -1
        if x and (not stack or depth[stack[-1]] < x):
            stack.append(len(lo))
            lo.append(left)
            hi.append(-1)
            depth.append(x)
            parent.append(-1)
            if orphan >= 0:
                parent[orphan] = stack[-1]
    return tuple(np.array(x, np.int64) for x in (lo, hi, depth, parent))


def maximal_repeats(text: np.ndarray, seg: np.ndarray, owner: np.ndarray | None, width: int):
    """Suffixes, their order, and the intervals that are maximal repeats.

    ``seg``: bounds of the segments in ``text``; ``owner``: a number per segment that tells documents
    apart, of which a repeat must span two; without it any repeat counts.  Returns (segment, start, order, lo, hi, depth, parent, maximal).
    """
    room = np.repeat(seg[1:], np.diff(seg)) - np.arange(len(text))
    h = byte_window_hashes(text, width)
    at = np.flatnonzero(room[: len(h)] >= width)
    which = np.searchsorted(seg, at, "right") - 1
    order = np.argsort(h[at], kind="stable")
    k, doc = h[at][order], (np.arange(len(at)) if owner is None else owner[which][order])
    left = np.where(at == seg[which], -1, text[np.maximum(at - 1, 0)].astype(np.int64))[order]
    head = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1]))) if len(k) else np.zeros(0, np.int64)
    if not len(head):
        none = np.zeros(0, np.int64)
        return none, none, none, none, none, none, none, none.astype(bool)
    size = np.diff(np.append(head, len(k)))
    mixed = np.minimum.reduceat(doc, head) != np.maximum.reduceat(doc, head)
    diverse = (np.minimum.reduceat(left, head) != np.maximum.reduceat(left, head)) | (np.minimum.reduceat(left, head) < 0)
    take = np.sort(order[np.repeat(mixed & diverse, size)])
    at, which = at[take], which[take]
    order, lcp = suffix_array(text, at, seg[which + 1])
    lo, hi, depth, parent = lcp_intervals(lcp, width)
    left = np.where(at == seg[which], -1, text[np.maximum(at - 1, 0)].astype(np.int64))[order]
    if len(lo):
        pairs = np.stack([lo, hi + 1], axis=1).reshape(-1)
        low, high = np.minimum.reduceat(np.append(left, 999), pairs)[::2], np.maximum.reduceat(np.append(left, -9), pairs)[::2]
        maximal = (low != high) | (low < 0)
    else:
        maximal = np.zeros(0, bool)
    return which, at, order, lo, hi, depth, parent, maximal


def _removals(text: np.ndarray, seg: np.ndarray, owner: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(segment, start in ``text``, length) to be removed: of each occurrence the longest repeat with a smaller owner."""
    which, at, order, lo, hi, depth, parent, maximal = maximal_repeats(text, seg, owner, width)
    if not len(lo):
        return lo, lo, lo
    doc = owner[which][order]
    pairs = np.stack([lo, hi + 1], axis=1).reshape(-1)
    least = np.minimum.reduceat(np.append(doc, np.iinfo(np.int64).max), pairs)[::2]
    # the deepest interval of each suffix: write shallow ones first
    node = np.full(len(order), -1, np.int64)
    span = hi - lo + 1
    for d in np.unique(depth):
        own = np.flatnonzero(depth == d)
        n = span[own]
        node[np.repeat(lo[own] - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum())] = np.repeat(own, n)
    while True:
        up = np.flatnonzero((node >= 0) & ~(maximal[node] & (least[node] < doc)))
        if not len(up):
            break
        node[up] = parent[node[up]]
    hit = np.flatnonzero(node >= 0)
    return which[order[hit]], at[order[hit]], depth[node[hit]]


def parts_of(text: np.ndarray, seg: np.ndarray, width: int, gram: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(segment, place in it, text, bounds) of the pieces of a shard, in parts of about ``TREE_BYTES``.

    Windows that share an anchor of more than ``gram`` bytes stay together, so that equal windows do; where many share
    that too, the next is longer, and at last it is the window itself.
    """
    whole = np.arange(len(seg) - 1), np.zeros(len(seg) - 1, np.int64), text, seg
    longer = min(width, (gram + width + 1) // 2)
    if len(text) <= TREE_BYTES or gram >= width:
        yield whole
        return
    grams = byte_window_hashes(text, longer)
    room = np.repeat(seg[1:], np.diff(seg)) - np.arange(len(text))
    at, start, n = runs(grams, width - longer + 1, room >= width)
    length = n + width - 1
    own = np.searchsorted(seg, start, "right") - 1
    count = np.uint64(-(-2 * len(text) // TREE_BYTES))
    home = mix(grams[at]) % count
    order = np.argsort(home, kind="stable")
    cuts = np.searchsorted(home[order], np.arange(int(count) + 1, dtype=np.uint64))
    for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        k = order[a:b]
        if not len(k):
            continue
        size = length[k]
        bounds = np.concatenate(([0], np.cumsum(size)))
        body = text[np.repeat(start[k] - bounds[:-1], size) + np.arange(bounds[-1])]
        for which, place, part, ends in parts_of(body, bounds, width, longer):
            yield own[k][which], (start[k] - seg[own[k]])[which] + place, part, ends


def _shard(batches: Iterator[pa.RecordBatch], width: int, gram: int) -> Iterator[pa.RecordBatch]:
    for _, table in groups(batches, "bucket"):
        ids, refs, starts, lengths, texts, n = [], [], [], [], [], 0
        for i, r, s, k, t in zip(*(table.column(c).to_pylist() for c in ("ids", "refs", "starts", "lengths", "text")), strict=True):
            own = unpack_ids(i)
            if t is None:
                yield from marks_batches(own, np.zeros(len(s) // SPAN.itemsize, np.int64), np.frombuffer(s, SPAN))
                continue
            ids.append(own)
            refs.append(unplanes(r, np.uint32) + np.uint32(n))
            starts.append(unplanes(s, np.uint32).astype(np.int64))
            lengths.append(unplanes(k, np.uint32).astype(np.int64))
            texts.append(np.frombuffer(unsqueeze(t), np.uint8))
            n += len(own)
        if not ids:
            continue
        ids, refs, starts = np.concatenate(ids), np.concatenate(refs), np.concatenate(starts)
        seg = np.concatenate(([0], np.cumsum(np.concatenate(lengths))))
        for own, place, text, ends in parts_of(np.concatenate(texts), seg, width, gram):
            which, at, length = _removals(text, ends, ids[refs[own], 0], width)
            if len(which):
                span = np.zeros(len(which), SPAN)
                span["start"], span["length"] = starts[own[which]] + place[which] + at - ends[which], length
                yield from marks_batches(ids, refs[own[which]], span)


def _verdict(batches: Iterator[pa.RecordBatch], width: int, texts: bool) -> Iterator[pa.RecordBatch]:
    for batch, raw, offs in slices(batches, "text"):
        row, span = marked(batch, SPAN)
        edge = np.zeros(len(raw) + 1, np.int32)
        at = offs[row] + span["start"].astype(np.int64)
        np.add.at(edge, at, 1)
        np.add.at(edge, at + span["length"].astype(np.int64), -1)
        # a copy of a smaller id's text goes as a whole
        first = batch.column("_first").fill_null(np.iinfo(np.int64).max).to_numpy()
        copy = np.flatnonzero((first < batch.column("_id").to_numpy()) & (np.diff(offs) >= width))
        np.add.at(edge, offs[copy], 1)
        np.add.at(edge, offs[copy + 1], -1)
        gone = np.cumsum(edge[:-1]) > 0
        lost = np.concatenate(([0], np.cumsum(gone)))
        begin = gone.copy()
        begin[1:] &= ~gone[:-1]
        first = offs[:-1][offs[:-1] < len(raw)]
        begin[first] = gone[first]
        turn = np.concatenate(([0], np.cumsum(begin)))
        sha, kept = [], []
        for a, b in zip(offs[:-1].tolist(), offs[1:].tolist(), strict=True):
            body = raw[a:b] if lost[b] == lost[a] else raw[a:b][~gone[a:b]]
            body = body.tobytes()
            sha.append(hashlib.sha256(body).hexdigest())
            if texts:
                kept.append(body.decode("utf-8", "ignore"))
        out = [doc_id(batch), pa.array(np.diff(offs)), pa.array(lost[offs[1:]] - lost[offs[:-1]]), pa.array(turn[offs[1:]] - turn[offs[:-1]]), pa.array(sha)]
        names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
        if texts:
            out, names = [*out, pa.array(kept, pa.string())], [*names, "kept_text"]
        yield pa.RecordBatch.from_arrays(out, names=names)


def _repeats(batches: Iterator[pa.RecordBatch], width: int, gram: int) -> Iterator[pa.RecordBatch]:
    """Of each shard's distinct segments: the places of maximal repeats in them, and segments that come again as a whole."""
    for home, table in groups(batches, "home"):
        segs, many = table.column("seg").to_pylist(), np.array(table.column("n").to_pylist())
        seg = np.concatenate(([0], np.cumsum([len(x) for x in segs])))
        places = {(int(i), 0, len(segs[i])) for i in np.flatnonzero(many > 1)}
        for own, place, text, ends in parts_of(np.frombuffer(b"".join(segs), np.uint8), seg, width, gram):
            which, at, order, lo, hi, depth, _, maximal = maximal_repeats(text, ends, None, width)
            for a, b, d in zip(lo[maximal].tolist(), hi[maximal].tolist(), depth[maximal].tolist(), strict=True):
                k = order[a : b + 1]
                places.update(zip(own[which[k]].tolist(), (place[which[k]] + at[k] - ends[which[k]]).tolist(), [d] * (b + 1 - a), strict=True))
        cols = list(zip(*sorted(places), strict=True)) if places else [[]] * 3
        yield pa.RecordBatch.from_arrays([pa.array([home] * len(places), pa.int32()), pa.array([segs[i] for i in cols[0]], pa.binary()), pa.array(list(cols[1]), pa.int64()), pa.array(list(cols[2]), pa.int64())], names=["home", "seg", "off", "n_bytes"])


def repeat_groups(docs: DataFrame, width: int = WIDTH, gram: int = GRAM) -> DataFrame:
    """repeat, n_bytes, doc_id, start: maximal repeats of ``width`` bytes or more, each with all its occurrences.

    A shard holds each distinct segment once, with the tree of common-prefix intervals over all of them; places in the
    documents come by a join on the segment, and those in whole copies of a text by a join on the text's first row, so
    that a passage of many documents is one task's load nowhere.  A repeat that reaches over a segment's edge (about
    80 bytes) is listed in overlapping parts, each with all its places; texts that come again are listed as a whole too.
    """
    base, some, many = _marked_rows(docs, width, gram)
    segs = materialise(some.mapInArrow(lambda b: tidy(_segment_rows(b, width, gram, many)), "home int, seg binary, _id long, _th long, start long"))
    distinct = segs.groupBy("home", "seg").agg(F.count("*").alias("n")).repartition("home").sortWithinPartitions("home")
    found = distinct.mapInArrow(lambda b: tidy(_repeats(b, width, gram)), "home int, seg binary, off long, n_bytes long")
    spot = F.expr("substring(seg, cast(off as int) + 1, cast(n_bytes as int))")
    own = found.join(segs, ["home", "seg"]).select(spot.alias("repeat"), "n_bytes", "_id", "_th", (F.col("start") + F.col("off")).alias("start"))
    own = materialise(own.distinct())
    later = base.where("_first < _id").select(F.col("_first").alias("f"), F.col("_th").alias("t"), F.col("_id").alias("copy"))
    copied = own.join(later, (F.col("_id") == F.col("f")) & (F.col("_th") == F.col("t"))).select("repeat", "n_bytes", F.col("copy").alias("_id"), "start")
    body = F.col("text").cast("binary")
    whole = base.where(F.col("_first").isNotNull() & (F.octet_length("text") >= width)).select(body.alias("repeat"), F.octet_length("text").cast("long").alias("n_bytes"), "_id", F.lit(0).cast("long").alias("start"))
    out = own.select("repeat", "n_bytes", "_id", "start").unionByName(copied).unionByName(whole).distinct()
    return out.select("repeat", "n_bytes", F.when(F.col("_id") != NO_ID, F.col("_id")).alias("doc_id"), "start")


def _marked_rows(docs: DataFrame, width: int, gram: int) -> tuple[DataFrame, DataFrame, int]:
    """The rows, the rows with their anchors that come again, and the number of shards."""
    base = keyed(docs)
    n = bucket_count(docs)
    anchors = counted(base.mapInArrow(lambda b: tidy(_anchors(b, width, gram, n)), SENT_DDL))
    return base, base.join(anchors, ["_id", "_th"], "left"), bucket_count(docs, per_bucket=SHARD_BYTES, most=1 << 22)


def dedup(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, texts: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and kept_text) for every row of ``docs``."""
    base, some, many = _marked_rows(docs, width, gram)
    shards = some.mapInArrow(lambda b: tidy(_segments(b, width, gram, many)), _SEGMENTS_DDL).repartition("bucket").sortWithinPartitions("bucket")
    spans = gathered(shards.mapInArrow(lambda b: tidy(_shard(b, width, gram)), "_id long, _th long, marks binary"))
    ddl = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", kept_text string" if texts else "")
    return base.join(spans, ["_id", "_th"], "left").mapInArrow(lambda b: tidy(_verdict(b, width, texts)), ddl)


def oracle(width: int = WIDTH) -> str:
    """Windows of every text's bytes as hex; hits that overlap or touch join into runs, the rest is put together again."""
    w, least = 2 * width, "CAST(-9223372036854775808 AS BIGINT)"
    return f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(CAST(doc_id AS BIGINT), {least}) AS k, hex(encode(coalesce(text, ''))) AS x FROM documents),
blk AS (SELECT r, k, b, substring(x, 2000 * b + 1, 2000 + {w} - 2) AS y FROM d, unnest(range(0, len(x) // 2000 + 1)) AS t(b)),
win AS (SELECT r, k, 1000 * b + j AS i, substring(y, 2 * j + 1, {w}) AS g FROM blk, unnest(range(0, greatest(least(1000, len(y) // 2 - {width - 1}), 0))) AS t(j)),
low AS (SELECT g, min(k) AS m FROM win GROUP BY g HAVING min(k) < max(k)),
hit AS (SELECT r, i, CASE WHEN i <= lag(i) OVER (PARTITION BY r ORDER BY i) + {width} THEN 0 ELSE 1 END AS f FROM win JOIN low USING (g) WHERE m < k),
num AS (SELECT r, i, sum(f) OVER (PARTITION BY r ORDER BY i ROWS UNBOUNDED PRECEDING) AS c FROM hit),
run AS (SELECT r, min(i) AS a, max(i) + {width} AS z FROM num GROUP BY r, c),
gap AS (SELECT r, a, z, coalesce(lag(z) OVER (PARTITION BY r ORDER BY a), 0) AS p FROM run),
cut AS (SELECT r, count(*) AS n, sum(z - a) AS gone, max(z) AS tail, string_agg(substring(x, 2 * p + 1, 2 * (a - p)), '' ORDER BY a) AS head FROM gap JOIN d USING (r) GROUP BY r)
SELECT doc_id, CAST(len(x) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, CAST(coalesce(n, 0) AS BIGINT) AS n_spans,
  sha256(unhex(coalesce(head, '') || substring(x, 2 * coalesce(tail, 0) + 1))) AS kept_sha256 FROM d LEFT JOIN cut USING (r)"""


def brute_force(docs: list[tuple[int | None, str | None]], width: int = WIDTH) -> dict[int | None, tuple[int, int, int, str]]:
    """The same by a dictionary of all windows; for tests."""
    least: dict[bytes, int] = {}
    order = {d: (-1 << 63 if d is None else d) for d, _ in docs}
    raws = [(d, (t or "").encode()) for d, t in docs]
    for d, b in raws:
        for i in range(len(b) - width + 1):
            w = b[i : i + width]
            least[w] = min(least.get(w, order[d]), order[d])
    out = {}
    for d, b in raws:
        gone = np.zeros(len(b), bool)
        for i in range(len(b) - width + 1):
            if least[b[i : i + width]] < order[d]:
                gone[i : i + width] = True
        n = int((gone & ~np.concatenate(([False], gone[:-1]))).sum()) if len(b) else 0
        out[d] = (len(b), int(gone.sum()), n, hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~gone])).hexdigest())
    return out
