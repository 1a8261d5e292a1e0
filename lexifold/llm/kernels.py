"""Vectorised text kernels shared by the operators of this subpackage.

All kernels work on the raw UTF-8 bytes of a slice of documents: one ``uint8``
buffer plus ``n + 1`` offsets.  They allocate a small multiple of the slice, so
callers cut Arrow batches into slices of bounded size with :func:`slices`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 1 << 20
_SEG = 1 << 20
_BASE = 0x9E3779B97F4A7C15 | 1
_WINDOW_BASE = 0xD6E8FEB86659FD93
_SECOND_BASE = 0xA24BAED4963EE407
_SECOND_WINDOW_BASE = 0x9FB21C651E98DF25
_MASK = (1 << 64) - 1

SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
WORD = ~SPACE

LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32
#: Word bytes once A-Z are lower-cased: digits, a-z and all non-ASCII bytes.
ALNUM = np.zeros(256, bool)
ALNUM[0x30:0x3A] = ALNUM[0x61:0x7B] = ALNUM[0x80:] = True


class _Powers:
    """Powers of an odd base modulo 2**64 and their inverses, grown on demand."""

    def __init__(self, base: int):
        self.base, self.inv = base, pow(base, -1, 1 << 64)
        self.up = self.down = np.ones(1, np.uint64)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, _SEG + 1)
            self.up = _cumprod(self.base, size)
            self.down = _cumprod(self.inv, size)
        return self.up, self.down


def _cumprod(base: int, n: int) -> np.ndarray:
    x = np.full(n, base, np.uint64)
    x[0] = 1
    return np.cumprod(x)


_BYTES, _WORDS = _Powers(_BASE), _Powers(_WINDOW_BASE)
#: Of a second, independent hash of the same bytes and windows.
SECOND, SECOND_WINDOWS = _Powers(_SECOND_BASE), _Powers(_SECOND_WINDOW_BASE)


def mix(x: np.ndarray) -> np.ndarray:
    """64-bit finaliser; spreads the weak low bits of a product hash."""
    x = x ^ (x >> np.uint64(33))
    x *= np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(32)
    return x


def utf8(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string or binary column; a null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
    if pa.types.is_null(column.type):
        column = column.cast(pa.string())
    if column.null_count:
        empty = b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else ""
        column = pc.fill_null(column, empty)
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    kind = np.int64 if wide else np.int32
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64) if offs is not None and len(column) else np.zeros(len(column) + 1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(batches: Iterator[pa.RecordBatch], text: str, limit: int = SLICE_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Cut record batches so that the texts of each piece stay near ``limit`` bytes.

    A single text longer than that makes a piece of its own.
    """
    for batch in batches:
        if not batch.num_rows:
            continue
        raw, offs = utf8(batch.column(batch.schema.get_field_index(text)))
        at = 0
        while at < batch.num_rows:
            to = int(np.searchsorted(offs, offs[at] + limit, "right")) - 1
            to = min(max(to, at + 1), batch.num_rows)
            yield batch.slice(at, to - at), raw[offs[at] : offs[to]], offs[at : to + 1] - offs[at]
            at = to


def spans(raw: np.ndarray, offs: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of bytes of the set ``inside``, never across a document's end."""
    n = len(raw)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    word = inside[raw]
    head = np.zeros(n + 1, bool)
    head[offs] = True
    before = np.empty(n, bool)
    before[0] = False
    before[1:] = word[:-1]
    starts = np.flatnonzero(word & (~before | head[:-1]))
    after = np.empty(n, bool)
    after[-1] = False
    after[:-1] = word[1:]
    ends = np.flatnonzero(word & (~after | head[1:])) + 1
    return starts, ends


def span_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, powers: _Powers = _BYTES) -> np.ndarray:
    """A 64-bit hash of each byte range; the ranges are in order and disjoint."""
    out = np.empty(len(starts), np.uint64)
    at = 0
    while at < len(starts):
        to = max(at + 1, int(np.searchsorted(ends, starts[at] + _SEG, "right")))
        base, stop = int(starts[at]), int(ends[to - 1])
        up, down = powers.upto(stop - base + 1)
        total = np.empty(stop - base + 1, np.uint64)
        total[0] = 0
        np.cumsum((raw[base:stop].astype(np.uint64) + np.uint64(1)) * up[: stop - base], out=total[1:])
        s, e = starts[at:to] - base, ends[at:to] - base
        out[at:to] = mix((total[e] - total[s]) * down[s] + (e - s).astype(np.uint64) * np.uint64(0x2545F4914F6CDD1D))
        at = to
    return out


def window_hashes(units: np.ndarray, width: int, powers: _Powers = _WORDS) -> np.ndarray:
    """Rolling polynomial hash of every run of ``width`` units (``uint64``)."""
    n = len(units) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.empty(n, np.uint64)
    for at in range(0, n, _SEG >> 1):
        to = min(n, at + (_SEG >> 1))
        m = to - at + width - 1
        up, down = powers.upto(m + 1)
        total = np.empty(m + 1, np.uint64)
        total[0] = 0
        np.cumsum(units[at : at + m].astype(np.uint64, copy=False) * up[:m], out=total[1:])
        out[at:to] = (total[width:] - total[: m + 1 - width]) * down[: to - at]
    return mix(out)


def byte_window_hashes(raw: np.ndarray, width: int) -> np.ndarray:
    return window_hashes(raw.astype(np.uint64) + np.uint64(1), width, _BYTES)


def sliding_min(keys: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every run of ``width`` keys, by doubling."""
    if len(keys) < width:
        return keys[:0]
    low, have = keys, 1
    while have * 2 <= width:
        low = np.minimum(low[:-have], low[have:])
        have *= 2
    if have < width:
        low = np.minimum(low[: len(low) - (width - have)], low[width - have :])
    return low


def doc_of(bounds: np.ndarray, positions: np.ndarray) -> np.ndarray:
    """The document each position lies in, for the documents' bounds in the same unit."""
    return np.searchsorted(bounds, positions, "right") - 1
