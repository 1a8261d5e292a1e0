"""Quality by nearest-neighbour voting in a latent semantic space.

A text's terms are its byte trigrams and the trigrams of its character classes, hashed to
``TERMS`` columns, so that layout, symbols and
vocabulary all count; one more term tells length and repetition.  Term weights are
``log(1 + count)`` times an inverse document frequency, and a truncated singular value
decomposition of the labelled sample gives the latent space.  The labelled vectors are
broadcast: their number is bounded by ``labelled.PER_CLASS`` per class.  Every document is
compared with all of them by exact cosine products, block by block; its ``NEIGHBOURS``
nearest vote with their similarity as weight.

The classes are equal in weight in the vote, whatever their share in the sample.

Edge cases: a null, empty or very short text without trigrams has no vector and scores 0;
with no labels, or labels of one class only, every other text scores that class's share,
or 0.5; repeated rows score alike; very long texts are scored whole, in a slice of their own;
an empty table gives no rows; columns of any name pass through inside a struct.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import labelled
from .kernels import slices
from .shared import text_or_empty

TERMS = 2048
RANK = 64
NEIGHBOURS = 25
FOLDS, HELD_OUT = 3, 1

#: The first columns tell length and repetition.
LAYOUT = 64

#: Character classes: lower case, upper case, digit, blank, line end, non-ASCII; other signs stand for themselves.
_CLASS = np.arange(256, dtype=np.uint32)
_CLASS[0x61:0x7B] = 1
_CLASS[0x41:0x5B] = 2
_CLASS[0x30:0x3A] = 3
_CLASS[[0x20, 0x09, 0x0B, 0x0C]] = 4
_CLASS[[0x0A, 0x0D]] = 5
_CLASS[0x80:] = 6


def _hashed(codes: np.ndarray, seed: int) -> np.ndarray:
    """Trigram numbers in half of the term columns."""
    x = (codes[:-2] * np.uint32(65599) + codes[1:-1]) * np.uint32(65599) + codes[2:] + np.uint32(seed)
    x ^= x >> np.uint32(15)
    x *= np.uint32(0x85EBCA6B)
    x ^= x >> np.uint32(13)
    return x % np.uint32(TERMS // 2)


def terms(raw: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """log(1 + count) of every term of each document."""
    n = len(offs) - 1
    if len(raw) < 3:
        return np.zeros((n, TERMS), np.float32)
    doc = np.repeat(np.arange(n, dtype=np.int64), np.diff(offs))
    inside = doc[:-2] == doc[2:]
    base = doc[:-2] * TERMS
    counts = np.zeros(n * TERMS, np.int64)
    for codes, seed, shift in ((raw.astype(np.uint32), 1, 0), (_CLASS[raw], 2, TERMS // 2)):
        counts += np.bincount((base + _hashed(codes, seed) + shift)[inside], minlength=n * TERMS)
    counts = counts.reshape(n, TERMS)
    own = counts[:, : TERMS // 2]
    own[:, :LAYOUT] = 0
    total, distinct = own.sum(axis=1), np.count_nonzero(own, axis=1)
    out = np.log1p(counts).astype(np.float32)
    # one term says how often the trigrams of a text of some length come again
    some = np.flatnonzero(total >= 256)
    long = np.clip(np.log2(total[some]).astype(int) - 3, 0, 7)
    again = np.clip(np.log2(total[some] / distinct[some]).astype(int), 0, 7)
    out[:, :LAYOUT] = 0
    out[some, long * 8 + again] = 4.0
    return out


class Space:
    """The latent space and the labelled vectors in it."""

    def __init__(self, x: np.ndarray, y: np.ndarray, rank: int = RANK):
        y = y.astype(np.float32)
        self.share = float(y.mean()) if len(y) else 0.5
        self.idf = np.log((1 + len(x)) / (1 + (x > 0).sum(axis=0))).astype(np.float32) + np.float32(0.1)
        x = unit(x * self.idf)
        rank = min(rank, *x.shape) if len(x) else 0
        if rank:
            rng = np.random.default_rng(7)
            q = np.linalg.qr(x @ rng.standard_normal((TERMS, min(rank + 16, len(x))), np.float32))[0]
            for _ in range(4):
                q = np.linalg.qr(x @ (x.T @ q))[0]
            self.axes = np.ascontiguousarray(np.linalg.svd(q.T @ x, full_matrices=False)[2][:rank].T, dtype=np.float32)
        else:
            self.axes = np.zeros((TERMS, 1), np.float32)
        self.vectors, self.y = unit(x @ self.axes), y
        ones = max(y.sum(), 1)
        zeros = max(len(y) - y.sum(), 1)
        self.weight = np.where(y > 0, 1 / ones, 1 / zeros).astype(np.float32) if len(y) else y

    def score(self, x: np.ndarray, neighbours: int = NEIGHBOURS) -> np.ndarray:
        out = np.full(len(x), self.share)
        some = np.flatnonzero(x.any(axis=1))
        if len(self.y) and 0 < self.y.sum() < len(self.y):
            # in double precision and rounded: the same score in whatever slice a text comes
            v = unit((x[some] * self.idf).astype(np.float64) @ self.axes.astype(np.float64))
            vectors = self.vectors.astype(np.float64)
            k = min(neighbours, len(self.y))
            for at in range(0, len(some), 512):
                near = v[at : at + 512] @ vectors.T
                near = np.round(near, 9)
                top = np.argpartition(near, len(self.y) - k, axis=1)[:, len(self.y) - k :]
                # of those as near as the last one, the first of the sample are in
                least = np.take_along_axis(near, top, axis=1).min(axis=1)
                tied = np.flatnonzero((near >= least[:, None]).sum(axis=1) > k)
                top[tied] = np.argsort(-near[tied], axis=1, kind="stable")[:, :k]
                w = np.maximum(np.take_along_axis(near, top, axis=1), 1e-6) ** 4 * self.weight[top]
                out[some[at : at + 512]] = (w * self.y[top]).sum(axis=1) / w.sum(axis=1)
        out[~x.any(axis=1)] = 0.0
        return np.round(np.clip(out, 0.0, 1.0), 9)


def unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)


def _collect(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch, raw, offs in slices(batches, "text"):
        x = terms(raw, offs).astype(np.float16)
        yield pa.RecordBatch.from_arrays([pa.array([r.tobytes() for r in x], pa.binary()), batch.column("y")], names=["x", "y"])


def fit(docs: DataFrame, labels: DataFrame, per_class: int = labelled.PER_CLASS) -> Space:
    rows = labelled.sample(docs, labels, "quality", FOLDS, HELD_OUT, per_class).mapInArrow(_collect, "x binary, y int").toArrow()
    x = np.frombuffer(b"".join(rows.column("x").to_pylist()), np.float16).reshape(-1, TERMS).astype(np.float32)
    y = rows.column("y").to_pylist()
    order = sorted(range(len(y)), key=lambda i: (x[i].tobytes(), y[i]))  # the rows come in any order
    return Space(x[order], np.array(y, np.int64)[order])


def _score(batches: Iterator[pa.RecordBatch], space, limit: int) -> Iterator[pa.RecordBatch]:
    space = space.value
    for batch, raw, offs in slices(batches, "_text", limit):
        yield pa.RecordBatch.from_arrays([batch.column("_row"), pa.array(space.score(terms(raw, offs)), pa.float64())], names=["_row", "score"])


def scored(docs: DataFrame, labels: DataFrame, per_class: int = labelled.PER_CLASS) -> DataFrame:
    """Each row of ``docs`` as a struct ``_row``, with its score."""
    from pyspark.sql import types as T

    space = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, per_class))
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), text_or_empty().alias("_text"))
    kind = T.StructType([rows.schema["_row"], T.StructField("score", T.DoubleType())])
    return rows.mapInArrow(lambda b: _score(b, space, 2 << 20), kind)


def classify(docs: DataFrame, labels: DataFrame, per_class: int = labelled.PER_CLASS) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``."""
    out = scored(docs.select("doc_id", "text"), labels, per_class).select("_row.doc_id", "score")
    return out.select("doc_id", (labelled.fold(FOLDS) == HELD_OUT).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def keep(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that are not rejected, with the columns they came with."""
    return scored(docs, labels).where("score >= 0.5").select("_row.*")
