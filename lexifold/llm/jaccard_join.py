"""Similarity join on word shingles with Bayesian pruning of MinHash comparisons.

Two documents are linked if the Jaccard similarity of their sets of ``words``-word
shingles is ``threshold`` or more.  A document's class is its connected component of
links, named by the smallest doc_id in it.

1. *Sketch*: 128 MinHash values of 16 bits, and a 128-bit fingerprint of the shingle set.
2. *Copies*: documents of equal fingerprint are one representative with a count; their
   number is summed before it is shuffled.
3. *Bands*: four values make one of 32 band keys.  Documents at the threshold share a
   band with probability ``1 - (1 - 0.8**4)**32``, that is but for 5 in 100 million.
4. *Cells*: each representative's home is the largest near its band buckets; a home is
   cut into cells of about ``CELL`` members, or ``CELL_BYTES``, by hash.  Two cells meet if some bucket holds members
   of both.  Near-copy groups of any size become a few cells, never a list of pairs.
5. *Prune*: two meeting cells compare all their signatures 16 values at a time.  After
   each step a pair is dropped if, given its matches so far, the posterior probability
   of reaching the threshold is under ``tolerance`` (uniform prior on the similarity).
6. *Verify*: survivors are verified on their whole shingle sets, pair by pair or, where
   they are many, by a product of the cells' incidence matrices, block by block.
7. *Classes*: a pair of cells hands on, for each member, the copies it is linked to and
   the least member of its own component; small-star steps join those over all cells.

Words are runs other than blanks, lower-cased A-Z.  A text with fewer words than a
shingle has one shingle of all its words.

Edge cases: a text without words (null, empty, blanks) has no shingles and is linked to
nothing; a null id sorts first and names its class null; rows that repeat a text are
linked copies, also where they repeat the id; texts of any length are read whole; an empty table gives
no rows; of ``docs`` only doc_id and text are read, and :func:`keep` returns the columns as they came.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .kernels import LOWER, WORD, mix, slices, span_hashes, spans, window_hashes
from .shared import NO_ID, groups, id_key, lists_of, materialise, text_or_empty

WORDS = 5
THRESHOLD = 0.8
HASHES = 128
BANDS = 32
STEP = 16
TOLERANCE = 1e-9
#: Members of a cell, and the bytes of their shingle sets together; a larger home is cut into more cells.
CELL = 256
CELL_BYTES = 16 << 20
#: Surviving pairs of two cells beyond which they are verified by matrix products.
MANY = 2000
_MULTIPLIERS = mix(np.arange(1, HASHES + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


def shingles(raw: np.ndarray, offs: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingle hashes, sorted within each document; their bounds; and the number of words."""
    raw = LOWER[raw]
    starts, ends = spans(raw, offs, WORD)
    first = np.searchsorted(starts, offs)
    n = np.diff(first)
    h = span_hashes(raw, starts, ends)
    doc = np.repeat(np.arange(len(n)), n)
    win = window_hashes(h, words)
    whole = first[doc + 1] - np.arange(len(h)) >= words
    at = np.flatnonzero(whole[: len(win)])
    hashes, owner = win[at], doc[at]
    short = np.flatnonzero((n > 0) & (n < words))
    if len(short):
        extra = np.array([int(window_hashes(h[first[i] : first[i + 1]], int(n[i]))[0]) ^ int(n[i]) for i in short], np.uint64)
        hashes, owner = np.concatenate([hashes, extra]), np.concatenate([owner, short])
    order = np.lexsort((hashes, owner))
    hashes, owner = hashes[order], owner[order]
    keep = np.concatenate(([True], (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])))[: len(hashes)]
    hashes, owner = hashes[keep], owner[keep]
    return hashes, np.searchsorted(owner, np.arange(len(n) + 1)), n


def signatures(hashes: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    """16-bit MinHash values, one row of 128 for each document that has shingles."""
    own = np.flatnonzero(np.diff(cuts))
    out = np.empty((len(own), HASHES), np.uint16)
    if len(own):
        low = (hashes >> np.uint64(32)) ^ (hashes << np.uint64(32))
        for i, m in enumerate(_MULTIPLIERS):
            x = low * m
            least = np.minimum.reduceat(x, cuts[:-1][own])
            out[:, i] = mix(least).astype(np.uint16)
    return out


SKETCH = "_id long, fp1 long, fp2 long, n long, sig binary"


def _sketch(batches: Iterator[pa.RecordBatch], words: int) -> Iterator[pa.RecordBatch]:
    for batch, raw, offs in slices(batches, "text"):
        hashes, cuts, _ = shingles(raw, offs, words)
        n = np.diff(cuts)
        own = np.flatnonzero(n)
        fp1, fp2 = np.zeros(len(n), np.uint64), np.zeros(len(n), np.uint64)
        if len(own):
            fp1[own] = np.add.reduceat(mix(hashes), cuts[:-1][own])
            fp2[own] = np.add.reduceat(mix(hashes ^ np.uint64(0xA5A5A5A5A5A5A5A5)), cuts[:-1][own])
        sig: list[bytes | None] = [None] * len(n)
        for i, s in zip(own.tolist(), signatures(hashes, cuts), strict=True):
            sig[i] = s.tobytes()
        yield pa.RecordBatch.from_arrays([batch.column("_id"), pa.array(fp1.view(np.int64)), pa.array(fp2.view(np.int64)), pa.array(n), pa.array(sig, pa.binary())], names=["_id", "fp1", "fp2", "n", "sig"])


def _bands(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        if batch.num_rows:
            keys = np.frombuffer(b"".join(batch.column("sig").to_pylist()), np.uint64).reshape(-1, BANDS)
            keys = mix(keys ^ (np.arange(BANDS, dtype=np.uint64) << np.uint64(56)) ^ np.arange(BANDS, dtype=np.uint64))
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(batch.column("rep").to_numpy(), BANDS)), pa.array(keys.reshape(-1).view(np.int64))], names=["rep", "key"])


def _payload(batches: Iterator[pa.RecordBatch], words: int) -> Iterator[pa.RecordBatch]:
    for batch, raw, offs in slices(batches, "text"):
        hashes, cuts, _ = shingles(raw, offs, words)
        yield pa.RecordBatch.from_arrays([batch.column("rep"), batch.column("copies"), batch.column("cell"), batch.column("sig"), pa.array(lists_of(hashes, cuts), pa.binary())], names=["rep", "copies", "cell", "sig", "set"])


def least_matches(threshold: float, tolerance: float) -> np.ndarray:
    """For each number of compared values, the fewest matches that keep a pair.

    With a uniform prior the similarity after m matches of n is Beta(m + 1, n - m + 1), whose
    tail above the threshold is a binomial sum.  Equal 16-bit values of unequal MinHashes only
    add matches, so they never drop a pair.
    """
    out = []
    for n in range(STEP, HASHES + 1, STEP):
        tail = [sum(comb(n + 1, k) * threshold**k * (1 - threshold) ** (n + 1 - k) for k in range(m + 1)) for m in range(n + 1)]
        out.append(next((m for m, x in enumerate(tail) if x >= tolerance), n))
    return np.array(out)


def survivors(a: np.ndarray, b: np.ndarray, least: np.ndarray, same: bool) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of rows of two signature tables that no step dropped; i < j within one table."""
    keep_i, keep_j = [], []
    block = max(1, (1 << 21) // max(len(b), 1))
    for at in range(0, len(a), block):
        rows = a[at : at + block]
        got = np.zeros((len(rows), len(b)), np.int16)
        for k in range(STEP):
            got += rows[:, k, None] == b[None, :, k]
        i, j = np.nonzero(got >= least[0])
        if same:
            up = i + at < j
            i, j = i[up], j[up]
        m = got[i, j]
        for s in range(1, len(least)):
            part = slice(s * STEP, (s + 1) * STEP)
            for c in range(0, len(i), 1 << 18):
                d = slice(c, c + (1 << 18))
                m[d] += (rows[i[d], part] == b[j[d], part]).sum(axis=1, dtype=np.int16)
            ok = m >= least[s]
            i, j, m = i[ok], j[ok], m[ok]
        keep_i.append(i + at)
        keep_j.append(j)
    return np.concatenate([*keep_i, np.zeros(0, np.int64)]), np.concatenate([*keep_j, np.zeros(0, np.int64)])


def common(sets: list[np.ndarray], i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Number of shared shingles of each pair (i, j)."""
    if len(i) <= MANY:
        return np.array([len(np.intersect1d(sets[x], sets[y], assume_unique=True)) for x, y in zip(i.tolist(), j.tolist(), strict=True)], np.int64)
    used = np.unique(np.concatenate([i, j]))
    spot = np.zeros(len(sets), np.int64)
    spot[used] = np.arange(len(used))
    size = np.array([len(sets[k]) for k in used])
    flat = np.concatenate([sets[k] for k in used])
    owner = np.repeat(np.arange(len(used)), size)
    _, column, count = np.unique(flat, return_inverse=True, return_counts=True)
    shared = np.cumsum(count > 1) - 1
    keep = count[column] > 1
    column, owner = shared[column[keep]], owner[keep]
    order = np.argsort(column, kind="stable")
    column, owner = column[order], owner[order]
    gram = np.zeros((len(used), len(used)), np.float32)
    wide = 4096
    for at in range(0, int(column[-1]) + 1 if len(column) else 0, wide):
        a, b = np.searchsorted(column, [at, at + wide])
        table = np.zeros((len(used), wide), np.float32)
        table[owner[a:b], column[a:b] - at] = 1
        gram += table @ table.T
    return gram[spot[i], spot[j]].astype(np.int64)


def _components(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """The least member of each member's component."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[i], label[j])
        new = label.copy()
        np.minimum.at(new, i, low)
        np.minimum.at(new, j, low)
        np.minimum.at(new, label[i], low)
        np.minimum.at(new, label[j], low)
        new = new[new]
        if (new == label).all():
            return label
        label = new


LINKS = "rep long, links long, low long"


def _meet(batches: Iterator[pa.RecordBatch], threshold: float, tolerance: float) -> Iterator[pa.RecordBatch]:
    least = least_matches(threshold, tolerance)
    for _, table in groups(batches, "meeting"):
        # rows that repeat a representative's id and text bring it once more
        _, once = np.unique(table.column("rep").to_numpy(), return_index=True)
        table = table.take(pa.array(np.sort(once))) if len(once) < table.num_rows else table.combine_chunks()
        rep, copies, side = (table.column(c).to_numpy() for c in ("rep", "copies", "side"))
        sig = np.frombuffer(b"".join(table.column("sig").to_pylist()), np.uint16).reshape(-1, HASHES)
        sets = [np.frombuffer(x, np.uint64) for x in table.column("set").to_pylist()]
        n = np.array([len(x) for x in sets])
        left, right = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        alone = not len(right)
        i, j = survivors(sig[left], sig[left if alone else right], least, alone)
        i, j = left[i], (left if alone else right)[j]
        # sets whose sizes differ too much cannot reach the threshold
        ok = np.minimum(n[i], n[j]) >= threshold * np.maximum(n[i], n[j])
        i, j = i[ok], j[ok]
        both = common(sets, i, j)
        ok = both >= threshold * (n[i] + n[j] - both) - 1e-9
        i, j = i[ok], j[ok]
        if len(i):
            links = np.zeros(len(rep), np.int64)
            np.add.at(links, i, copies[j])
            np.add.at(links, j, copies[i])
            order = np.argsort(rep, kind="stable")
            rank = np.empty(len(rep), np.int64)
            rank[order] = np.arange(len(rep))
            low = rep[order][_components(len(rep), rank[i], rank[j])][rank]
            own = np.flatnonzero(links)
            yield pa.RecordBatch.from_arrays([pa.array(rep[own]), pa.array(links[own]), pa.array(low[own])], names=["rep", "links", "low"])


def components(edges: DataFrame, limit: int = 60) -> DataFrame:
    """(node, low): the least node of each component, of edges (node, low) with low < node.

    Alternating star steps: every node hands its neighbours its least neighbour; the number
    of steps grows with the logarithm of a component's size.  Each step is written to the
    shared folder.  Hub nodes are met by partial aggregation only: no list of neighbours is built.
    """
    now = materialise(edges.select("node", "low").where("low < node").distinct())
    for _ in range(limit):
        # each neighbour above the least is tied to the least, and the node too
        least = now.groupBy("node").agg(F.min("low").alias("least"))
        nxt = now.join(least, "node").select(F.explode(F.array(F.struct(F.col("node").alias("node"), F.col("least").alias("low")), F.struct(F.col("low").alias("node"), F.col("least").alias("low")))).alias("e")).select("e.*").where("low < node").distinct()
        # jump: a node whose least has a smaller neighbour of its own follows it
        root = nxt.groupBy("node").agg(F.min("low").alias("root")).select(F.col("node").alias("k"), "root")
        nxt = nxt.join(root, F.col("low") == F.col("k"), "left").select("node", F.col("low").alias("was"), F.coalesce("root", "low").alias("low"))
        nxt = materialise(nxt.select("node", "low", F.col("low").eqNullSafe(F.col("was")).alias("still")).distinct())
        doubled = nxt.groupBy("node").agg(F.min("low").alias("a"), F.max("low").alias("b"), F.min("still").alias("s")).where("a < b or not s").limit(1).count()
        now = nxt.select("node", "low").distinct()
        if not doubled:
            return now
    raise RuntimeError(f"components did not settle in {limit} steps")


def _cells(inside: DataFrame, sizes: DataFrame) -> DataFrame:
    """(rep, cell): each representative's home, cut into cells by members and by bytes; ``sizes``: (rep, n) with the number of shingles.

    A home is first the fullest bucket.  Members of a group of near copies differ in which of
    their buckets that is, so each then moves, once, to the largest home met in its buckets.
    """
    first = inside.groupBy("rep").agg(F.max(F.struct("size", "key")).getField("key").alias("home"))
    total = first.groupBy("home").agg(F.count("*").alias("members"))
    known = first.join(total, "home").select("rep", F.struct("members", "home").alias("h"))
    best = inside.join(known, "rep").groupBy("key").agg(F.max("h").alias("best"))
    moved = inside.join(best, "key").groupBy("rep").agg(F.max("best").getField("home").alias("home"))
    size = moved.join(sizes, "rep").groupBy("home").agg(F.greatest(F.ceil(F.count("*") / F.lit(CELL)), F.ceil(F.sum("n") * 8 / F.lit(CELL_BYTES))).alias("parts"))
    return moved.join(size, "home").select("rep", F.xxhash64("home", F.pmod(F.xxhash64("rep"), F.col("parts"))).alias("cell"))


def join(docs: DataFrame, words: int = WORDS, threshold: float = THRESHOLD, tolerance: float = TOLERANCE) -> DataFrame:
    """doc_id, class_id, n_links for every row of ``docs``; n_links counts linked rows, copies included."""
    base = docs.select("doc_id", id_key().alias("_id"), text_or_empty().alias("text"))
    sketch = materialise(base.select("_id", "text").mapInArrow(lambda b: _sketch(b, words), SKETCH))
    rep = ["fp1", "fp2"]
    reps = materialise(sketch.where("n > 0").groupBy(*rep, "n").agg(F.min("_id").alias("rep"), F.count("*").alias("copies"), F.first("sig").alias("sig")))
    # representatives of equal least id (rows that repeat an id with other texts) stay apart by fingerprint
    keyed = reps.select(F.xxhash64("rep", *rep).alias("key_of"), "rep", "copies", "n", "sig", *rep)
    bands = keyed.select(F.col("key_of").alias("rep"), "sig").mapInArrow(_bands, "rep long, key long")
    buckets = bands.groupBy("key").agg(F.count("*").alias("size")).where("size > 1")
    inside = materialise(bands.join(buckets, "key"))
    cells = materialise(_cells(inside, keyed.select(F.col("key_of").alias("rep"), "n")))
    # cells that share a bucket meet; a bucket lists its cells once each
    at = inside.join(cells, "rep").select("key", "cell").distinct()
    met = at.alias("x").join(at.alias("y"), "key").where("x.cell <= y.cell").select(F.col("x.cell").alias("a"), F.col("y.cell").alias("b")).distinct()
    meetings = met.select(F.xxhash64("a", "b").alias("meeting"), F.explode(F.when(F.col("a") == F.col("b"), F.array(F.struct(F.col("a").alias("cell"), F.lit(0).alias("side")))).otherwise(F.array(F.struct(F.col("a").alias("cell"), F.lit(0).alias("side")), F.struct(F.col("b").alias("cell"), F.lit(1).alias("side"))))).alias("p")).select("meeting", "p.cell", "p.side")
    members = cells.join(keyed.withColumnRenamed("rep", "least"), F.col("rep") == F.col("key_of")).select("rep", "least", "fp1", "fp2", "copies", "cell", "sig")
    # the text of a representative: its row of the sketch tells which of the rows of that id it is
    texts = base.withColumn("_th", F.xxhash64("text")).select("_id", "text").join(members, F.col("_id") == F.col("least"))
    sets = texts.select("rep", "copies", "cell", "sig", "fp1", "fp2", "text").mapInArrow(lambda b: _own_set(b, words), "rep long, copies long, cell long, sig binary, set binary")
    dealt = sets.join(meetings, "cell").repartition("meeting").sortWithinPartitions("meeting")
    found = materialise(dealt.select("meeting", "side", "rep", "copies", "sig", "set").mapInArrow(lambda b: _meet(b, threshold, tolerance), LINKS))
    links = found.groupBy("rep").agg(F.sum("links").alias("links"))
    low = components(found.select(F.col("rep").alias("node"), "low"))
    named = keyed.join(low, F.col("key_of") == F.col("node"), "left").select("key_of", "rep", "copies", *rep, F.coalesce("low", "key_of").alias("class"))
    least = named.groupBy("class").agg(F.min("rep").alias("class_id"))
    classes = named.join(least, "class").join(links.withColumnRenamed("rep", "k"), F.col("key_of") == F.col("k"), "left").select(*rep, "class_id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    out = sketch.select("_id", "n", *rep).join(classes, rep, "left")
    some = F.col("n") > 0
    null = lambda c: F.when(c != NO_ID, c)
    return out.select(null(F.col("_id")).alias("doc_id"), null(F.when(some, F.col("class_id")).otherwise(F.col("_id"))).alias("class_id"), F.when(some, F.col("n_links")).otherwise(F.lit(0)).cast("long").alias("n_links"))


def keep(docs: DataFrame, words: int = WORDS, threshold: float = THRESHOLD) -> DataFrame:
    """One document of each class, that of the smallest id, with the columns it came with.

    Rows that repeat an id stay or go together; rows without an id stay.
    """
    ids = join(docs.select("doc_id", "text"), words, threshold).where("doc_id = class_id").select("doc_id").distinct()
    named = docs.where(F.col("doc_id").isNotNull()).join(ids, "doc_id", "left_semi").select(*[F.col(f"`{c}`") for c in docs.columns])
    return named.unionByName(docs.where(F.col("doc_id").isNull()))


def _own_set(batches: Iterator[pa.RecordBatch], words: int) -> Iterator[pa.RecordBatch]:
    """Shingle sets of representatives; a row of the same id but another text is passed over."""
    for batch, raw, offs in slices(batches, "text"):
        hashes, cuts, _ = shingles(raw, offs, words)
        own = np.flatnonzero(np.diff(cuts))
        fp = np.zeros((2, len(batch)), np.uint64)
        if len(own):
            fp[0, own] = np.add.reduceat(mix(hashes), cuts[:-1][own])
            fp[1, own] = np.add.reduceat(mix(hashes ^ np.uint64(0xA5A5A5A5A5A5A5A5)), cuts[:-1][own])
        ok = (fp[0].view(np.int64) == batch.column("fp1").to_numpy()) & (fp[1].view(np.int64) == batch.column("fp2").to_numpy())
        out = pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("rep", "copies", "cell", "sig")), pa.array(lists_of(hashes, cuts), pa.binary())], names=["rep", "copies", "cell", "sig", "set"])
        yield out.filter(pa.array(ok))


def oracle(words: int = WORDS, threshold: float = THRESHOLD) -> str:
    """All pairs that share a shingle, exactly, and their components, in DuckDB SQL."""
    low = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return f"""
WITH RECURSIVE d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all({low}, '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT r, array_to_string(w[i : i + least(len(w), {words}) - 1], ' ') AS g FROM d, unnest(range(1, greatest(len(w) - {words - 1}, 1) + 1)) AS t(i) WHERE len(w) > 0),
n AS (SELECT r, count(*) AS n FROM s GROUP BY r),
p AS (SELECT a.r AS x, b.r AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.r < b.r GROUP BY a.r, b.r),
l AS (SELECT x, y FROM p JOIN n a ON a.r = x JOIN n b ON b.r = y WHERE c >= {threshold} * (a.n + b.n - c) - 1e-9),
e AS (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
reach AS (SELECT r, r AS m FROM d UNION SELECT e.y, reach.m FROM reach JOIN e ON e.x = reach.r),
cls AS (SELECT reach.r, min(o.doc_id) AS class_id FROM reach JOIN d o ON o.r = m GROUP BY reach.r),
deg AS (SELECT x AS r, count(*) AS n FROM e GROUP BY x)
SELECT doc_id, class_id, CAST(coalesce(deg.n, 0) AS BIGINT) AS n_links FROM d JOIN cls USING (r) LEFT JOIN deg USING (r)"""


def brute_force(docs: list[tuple[int, str | None]], words: int = WORDS, threshold: float = THRESHOLD) -> dict[int, tuple[int, int]]:
    """All pairs of sets; for tests."""
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    import re

    sets = {}
    for d, t in docs:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(low))
        sets[d] = {tuple(w[i : i + words]) for i in range(len(w) - words + 1)} or ({tuple(w)} if w else set())
    ids = sorted(sets)
    parent = {d: d for d in ids}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    links = dict.fromkeys(ids, 0)
    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            s, t = sets[a], sets[b]
            if not s or not t or min(len(s), len(t)) < threshold * max(len(s), len(t)):
                continue
            both = len(s & t)
            if both >= threshold * (len(s) + len(t) - both) - 1e-9:
                links[a] += 1
                links[b] += 1
                ra, rb = sorted((root(a), root(b)))
                parent[rb] = ra
    return {d: (root(d), links[d]) for d in ids}
