"""Benchmark decontamination with suffix arrays over shards of the training text.

Words are lower-cased (A-Z) runs of digits, letters a-z and non-ASCII bytes.  A
*window* is ``width`` consecutive words of a benchmark item; an item with fewer words,
but not none, is one window.  Each shard (a bounded slice of documents) numbers its words
and sorts all its suffixes, word by word, into a suffix array.  Every benchmark suffix that
is long enough to hold a window, and whose window has no word that the shard lacks, is
found in it by two binary searches, which give all places where its window occurs.  From
the first of windows that continue each other, words are compared on to the end of the
longest verbatim match, which is kept with its place.

Words are known by two independent 64-bit hashes.

The benchmark is the stated query set: it is cut into blocks of at most ``block_bytes``,
each of which is sent to all executors, one at a time: between blocks the documents are
written with what was found so far.  Documents are never shuffled.

Edge cases: null texts have no words; a null id of an item counts as the name ``""``;
items that share an id count once; rows that repeat are judged alike; very long texts make
a shard of their own; an empty benchmark contaminates nothing; an empty table gives no rows;
columns of any name pass through inside a struct.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .kernels import ALNUM, LOWER, SECOND, slices, span_hashes, spans, utf8
from .shared import materialise, text_or_empty, tidy

WIDTH = 10
BLOCK_BYTES = 16 << 20
SHARD_BYTES = 4 << 20


def words(raw: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Two hashes of every word, and the first word of each document."""
    low = LOWER[raw]
    starts, ends = spans(low, offs, ALNUM)
    return span_hashes(low, starts, ends), span_hashes(low, starts, ends, SECOND), np.searchsorted(starts, offs)


class Shard:
    """The words of a slice of documents, numbered, and the suffix array over all of them.

    The suffix at ``i`` is ``ids[i : end[i]]``; its end sorts before any word.
    """

    def __init__(self, h: np.ndarray, again: np.ndarray, first: np.ndarray):
        self.first = first
        self.end = np.repeat(first[1:], np.diff(first))
        self.names, at, self.ids = np.unique(h, return_index=True, return_inverse=True)
        self.check = again[at]
        if (again != self.check[self.ids]).any():  # two words share the first hash
            pairs, self.ids = np.unique(np.stack([h, again], axis=1), axis=0, return_inverse=True)
            self.names, self.check = pairs[:, 0].copy(), pairs[:, 1].copy()
        self.bits = max(len(self.names).bit_length(), 1)
        self.size = max(1, min(8, 62 // self.bits))
        self.order, self.lead = self._sorted()

    def word(self, at: np.ndarray, k: int) -> np.ndarray:
        """The number, from 1 on, of the k-th word of each suffix; 0 beyond its end."""
        to = at + k
        return np.where(to < self.end[at], self.ids[np.minimum(to, len(self.ids) - 1)] + 1, 0)

    def _sorted(self) -> tuple[np.ndarray, np.ndarray]:
        """Places of all suffixes in order, and the first words of each as one number.

        Suffixes are put in order of as many words as one number holds, then of twice as many, and so on; each
        time only those that are still tied move.  A suffix's rank is the slot where its group begins.
        """
        n = len(self.ids)
        at = np.arange(n)
        key = np.zeros(n, np.int64)
        for k in range(self.size if n else 0):
            key = (key << self.bits) | self.word(at, k)
        order = np.argsort(key, kind="stable")
        lead = key[order]
        head = np.concatenate(([True], lead[1:] != lead[:-1]))[:n]
        rank = np.empty(n, np.int64)
        rank[order] = np.maximum.accumulate(np.where(head, at, 0)) + 1
        size = self.size
        tied = np.flatnonzero(~head | np.concatenate((~head[1:], [False])))
        while len(tied):
            where = order[tied]
            to = where + size
            key = rank[where] * (n + 2) + np.where(to < self.end[where], rank[np.minimum(to, n - 1)], 0)
            groups = np.count_nonzero(np.diff(rank[where])) + 1
            step = np.argsort(key, kind="stable")
            where, key = where[step], key[step]
            head = np.concatenate(([True], key[1:] != key[:-1]))
            if int(head.sum()) == groups:
                break  # equal up to their ends
            order[tied] = where
            rank[where] = np.maximum.accumulate(np.where(head, tied, 0)) + 1
            tied = tied[~head | np.concatenate((~head[1:], [False]))]
            size *= 2
        return order, lead

    def _compare(self, at: np.ndarray, table: np.ndarray, length: np.ndarray) -> np.ndarray:
        """-1, 0 or 1: whether each suffix, cut to the test's length, is less than, equal to or more than the test."""
        out = np.zeros(len(at), np.int8)
        live = np.arange(len(at))
        for k in range(table.shape[1]):
            live = live[length[live] > k]
            if not len(live):
                break
            own, want = self.word(at[live], k), table[live, k]
            out[live] = np.sign(own - want)
            live = live[own == want]
        return out

    def bounds(self, table: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Slots [lo, hi) of the suffixes that begin with each test; ``table`` holds word numbers, 0 beyond its length.

        Binary search, first among the numbers of the suffixes' first words, then word by word among those that share them.
        """
        low = np.zeros(len(table), np.int64)
        for k in range(self.size):
            low = (low << self.bits) | (table[:, k] if k < table.shape[1] else 0)
        room = np.maximum(self.size - length, 0) * self.bits
        lo = np.searchsorted(self.lead, low, "left")
        hi = np.searchsorted(self.lead, low + (np.int64(1) << room), "left")
        if table.shape[1] > self.size:
            ends = []
            for strict in (False, True):
                a, b = lo.copy(), hi.copy()
                while True:
                    open_ = np.flatnonzero((a < b) & (length > self.size))
                    if not len(open_):
                        break
                    mid = (a[open_] + b[open_]) // 2
                    c = self._compare(self.order[mid], table[open_], length[open_])
                    right = c <= 0 if strict else c < 0
                    a[open_[right]] = mid[right] + 1
                    b[open_[~right]] = mid[~right]
                ends.append(a)
            long = length > self.size
            lo, hi = np.where(long, ends[0], lo), np.where(long, ends[1], hi)
        return lo, hi


@dataclass
class Tests:
    """The words of a block of benchmark items, by number in their own vocabulary, and where its windows begin."""

    names: list[str]
    vocabulary: np.ndarray
    check: np.ndarray
    words: np.ndarray
    first: np.ndarray
    start: np.ndarray
    length: np.ndarray
    width: int

    @classmethod
    def of(cls, items: list[tuple[str | None, str | None]], width: int) -> Tests:
        raw, offs = utf8(pa.array([t or "" for _, t in items], pa.string()))
        h, again, first = words(raw, offs)
        pairs, ids = np.unique(np.stack([h, again], axis=1), axis=0, return_inverse=True)
        left = np.repeat(first[1:], np.diff(first)) - np.arange(len(h))
        whole = np.zeros(len(h), bool)
        n = np.diff(first)
        whole[first[:-1][(n > 0) & (n < width)]] = True
        start = np.flatnonzero((left >= width) | whole)
        return cls([x or "" for x, _ in items], pairs[:, 0].copy(), pairs[:, 1].copy(), ids.reshape(-1).astype(np.uint32), first, start.astype(np.uint32), np.minimum(left[start], width).astype(np.uint8 if width < 256 else np.int64), width)


def _expand(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(index, value) for every value of each range."""
    n = hi - lo
    which = np.repeat(np.arange(len(n)), n)
    return which, np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)


def find(tests: Tests, h: np.ndarray, again: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Longest verbatim matches of one shard: word place, item, place in the item, length; and the hit words."""
    hit = np.zeros(len(h), bool)
    none = np.zeros(0, np.int64)
    if not len(h) or not len(tests.start):
        return none, none, none, none, hit
    shard = Shard(h, again, first)
    at = np.minimum(np.searchsorted(shard.names, tests.vocabulary), len(shard.names) - 1)
    own = np.where((shard.names[at] == tests.vocabulary) & (shard.check[at] == tests.check), at + 1, 0)[tests.words]
    lacks = np.concatenate(([0], np.cumsum(own == 0)))
    length = tests.length.astype(np.int64)
    start = tests.start.astype(np.int64)
    known = lacks[start + length] == lacks[start]
    start, length = start[known], length[known]
    grid = np.arange(tests.width)
    table = np.where(grid < length[:, None], own[np.minimum(start[:, None] + grid, len(own) - 1)], 0)
    lo, hi = shard.bounds(table, length)
    which, slot = _expand(lo, hi)
    place, spot, length = shard.order[slot], start[which], length[which]
    # of windows that continue each other, on one diagonal of the same item and document, the first leads the match
    item, doc = np.searchsorted(tests.first, spot, "right") - 1, np.searchsorted(first, place, "right")
    order = np.lexsort((place, place - spot, item, doc))
    place, length, item, spot, doc = place[order], length[order], item[order], spot[order], doc[order]
    if not len(place):
        return none, none, none, none, hit
    lead = np.flatnonzero(np.concatenate(([True], (place[1:] != place[:-1] + 1) | (spot[1:] != spot[:-1] + 1) | (item[1:] != item[:-1]) | (doc[1:] != doc[:-1]))))
    place, length, item, spot = place[lead], length[lead], item[lead], spot[lead]
    stop = np.minimum(shard.end[place] - place, tests.first[item + 1] - spot)
    live = np.flatnonzero(length < stop)
    while len(live):
        same = shard.ids[place[live] + length[live]] + 1 == own[spot[live] + length[live]]
        live = live[same]
        length[live] += 1
        live = live[length[live] < stop[live]]
    edge = np.zeros(len(h) + 1, np.int64)
    np.add.at(edge, place, 1)
    np.add.at(edge, place + length, -1)
    return place, item, spot - tests.first[item], length, np.cumsum(edge[:-1]) > 0


STATE = "_hits binary, _items array<string>, _longest long"
VERDICT = "n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, longest long"


def _pass(batches: Iterator[pa.RecordBatch], tests, first_block: bool, last_block: bool) -> Iterator[pa.RecordBatch]:
    tests = tests.value
    for batch, raw, offs in slices(batches, "_text", SHARD_BYTES):
        h, again, first = words(raw, offs)
        place, item, _, length, hit = find(tests, h, again, first)
        doc = np.searchsorted(first, place, "right") - 1
        longest = np.zeros(len(batch), np.int64)
        np.maximum.at(longest, doc, length)
        names: list[set[str]] = [set() for _ in range(len(batch))]
        pairs = np.unique(np.stack([doc, item], axis=1), axis=0) if len(doc) else np.zeros((0, 2), np.int64)
        for d, i in pairs.tolist():
            names[d].add(tests.names[i])
        if not first_block:
            old = [np.unpackbits(np.frombuffer(x, np.uint8), count=n) for x, n in zip(batch.column("_hits").to_pylist(), np.diff(first).tolist(), strict=True)]
            hit = hit | np.concatenate([*old, np.zeros(0, np.uint8)]).astype(bool)
            for s, more in zip(names, batch.column("_items").to_pylist(), strict=True):
                s.update(more)
            longest = np.maximum(longest, batch.column("_longest").to_numpy())
        row = batch.column("_row")
        if last_block:
            upto = np.concatenate(([0], np.cumsum(hit)))
            n_hit = upto[first[1:]] - upto[first[:-1]]
            sha = [hashlib.sha256(",".join(sorted(s)).encode()).hexdigest() for s in names]
            yield pa.RecordBatch.from_arrays([row, pa.array(np.diff(first)), pa.array(n_hit), pa.array([len(s) for s in names], pa.int64()), pa.array(sha), pa.array(n_hit > 0), pa.array(longest)], names=["_row", "n_words", "n_hit", "n_items", "items_sha256", "contaminated", "longest"])
        else:
            bits = [np.packbits(hit[a:b]).tobytes() for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([row, batch.column("_text"), pa.array(bits, pa.binary()), pa.array([sorted(s) for s in names], pa.list_(pa.string())), pa.array(longest)], names=["_row", "_text", "_hits", "_items", "_longest"])


def scan(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Each row of ``docs`` as a struct ``_row``, with n_words, n_hit, n_items, items_sha256, contaminated, longest."""
    from pyspark.sql import types as T

    items = benchmark.select(F.col("item_id").cast("string").alias("i"), text_or_empty().alias("t"))
    total = items.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    blocks = max(1, -(-total // block_bytes))
    out = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), text_or_empty().alias("_text"))
    kind = out.schema["_row"]
    for b in range(blocks):
        # at most one block's share of the stated query set comes to the driver at a time
        own = items.where(F.pmod(F.xxhash64("i", "t"), F.lit(blocks)) == b).collect()
        tests = docs.sparkSession.sparkContext.broadcast(Tests.of([tuple(r) for r in own], width))
        last = b == blocks - 1
        more = T._parse_datatype_string(VERDICT if last else f"_text string, {STATE}")
        out = out.mapInArrow(lambda x, t=tests, f=b == 0, z=last: tidy(_pass(x, t, f, z)), T.StructType([kind, *more.fields]))
        if not last:
            out = materialise(out)
            tests.destroy()
    return out


def clean(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH) -> DataFrame:
    """The documents without a benchmark window, with the columns they came with."""
    return scan(docs, benchmark, width).where(~F.col("contaminated")).select("_row.*")


def report(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH) -> DataFrame:
    kept = scan(docs.select("doc_id", "text"), benchmark, width)
    return kept.select("_row.doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated", "longest")


def oracle(width: int = WIDTH) -> str:
    word = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    low = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return f"""
WITH d AS (SELECT doc_id, regexp_extract_all({low}, '{word}') AS w FROM documents),
b AS (SELECT coalesce(CAST(item_id AS VARCHAR), '') AS item, regexp_extract_all({low}, '{word}') AS w FROM benchmark),
q AS (SELECT DISTINCT item, least(len(w), {width}) AS n, array_to_string(w[i : i + least(len(w), {width}) - 1], ' ') AS g
      FROM b, unnest(range(1, greatest(len(w) - {width - 1}, 1) + 1)) AS t(i) WHERE len(w) > 0),
sizes AS (SELECT DISTINCT n FROM q),
s AS (SELECT doc_id, n, i, array_to_string(w[i : i + n - 1], ' ') AS g FROM d, sizes, unnest(range(1, len(w) - n + 2)) AS t(i)),
m AS (SELECT s.doc_id, s.i, s.n, q.item FROM s JOIN q ON s.g = q.g AND s.n = q.n),
hit AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, p FROM (SELECT DISTINCT doc_id, i, n FROM m), unnest(range(i, i + n)) AS t(p)) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n, string_agg(item, ',' ORDER BY item) AS l FROM (SELECT DISTINCT doc_id, item FROM m) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(hit.n, 0) AS BIGINT) AS n_hit, CAST(coalesce(its.n, 0) AS BIGINT) AS n_items,
  sha256(coalesce(its.l, '')) AS items_sha256, coalesce(hit.n, 0) > 0 AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN its USING (doc_id)"""
