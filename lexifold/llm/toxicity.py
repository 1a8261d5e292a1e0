"""Toxicity by a logistic classifier that is regularised with counterfactuals.

Features are the rates of words (lower-cased A-Z, without outer punctuation) and of words'
first bytes, damped by a logarithm, chosen from the labelled sample by how far their means
differ between the classes.  Besides the labelled texts, the fit sees *counterfactuals*: sentences
of them that name a group, beside copies with the group's term swapped for another of the same kind.
The loss adds ``STRENGTH`` times the squared difference of a sentence's and its copy's scores.  A
group's name thus gains no weight of its own, and neutral mentions are not reported.

As rates count, length alone adds nothing to a score.  Both classes weigh the same in the
fit; the intercept is then moved to the classes' true shares, counted over all labels.

The sample is bounded by ``labelled.PER_CLASS`` per class, and by ``SENTENCES`` sentences of a text.
Features are summed and chosen in Spark, in whole numbers, so that their order does not matter; the driver
gets the values of the ``FEATURES`` chosen ones only, however long the texts are.

Edge cases: a null or empty text has no features and scores the fitted base rate; with no
labels every text scores 0; repeated rows score alike; very long texts are scored whole; an empty
table gives no rows; of ``docs`` only doc_id and text are read, whatever its other columns are called.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import labelled
from .kernels import ALNUM, LOWER, slices, span_hashes, spans
from .shared import lists_of, materialise, text_or_empty, tidy

FOLDS, HELD_OUT = 4, 2
CUTOFF = 0.3
FEATURES = 4096
#: Sentences of a labelled text that give counterfactuals: those of smallest checksum.
SENTENCES = 4
#: Values are summed in steps of this size.
UNIT = 1 << 20
PREFIXES = (4, 6, 8)
STRENGTH = 4.0
RIDGE = 2.0
#: A feature's value is log(1 + RATE * count / (words + DAMP)).
RATE, DAMP = 80.0, 20.0

#: Fixed value: group terms by kind; a swap stays within its kind.
IDENTITY_TERMS = {
    "gender": ("man", "woman", "men", "women", "boy", "girl", "male", "female", "transgender", "nonbinary"),
    "faith": ("christian", "muslim", "jewish", "hindu", "buddhist", "atheist", "catholic", "protestant", "sikh"),
    "origin": ("african", "american", "asian", "european", "mexican", "chinese", "indian", "arab", "latino", "immigrant"),
    "colour": ("black", "white", "brown"),
    "orientation": ("gay", "lesbian", "bisexual", "straight", "queer", "heterosexual", "homosexual"),
    "ability": ("blind", "deaf", "disabled", "autistic", "paralyzed"),
    "age": ("young", "old", "elderly", "teenage", "middle-aged"),
}
_KIND = {t: k for k, ts in IDENTITY_TERMS.items() for t in ts}
_SENTENCE = re.compile(r"[^.!?\n]+")
_TERM = re.compile(r"(?i)\b(" + "|".join(sorted(map(re.escape, _KIND), key=len, reverse=True)) + r")\b")


def swap(text: str, shift: int = 1) -> str:
    """The text with each group term replaced by the one ``shift`` places on among its kind."""

    def other(m: re.Match) -> str:
        terms = IDENTITY_TERMS[_KIND[m[0].lower()]]
        return terms[(terms.index(m[0].lower()) + shift) % len(terms)]

    return _TERM.sub(other, text)


def features(raw: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(document, feature hash) of every word and every prefix."""
    low = LOWER[raw]
    starts, ends = spans(low, offs, ALNUM)
    doc = np.searchsorted(offs, starts, "right") - 1
    docs, out = [doc], [span_hashes(low, starts, ends)]
    for n in PREFIXES:
        long = ends - starts > n
        h = span_hashes(low, starts[long], starts[long] + n)
        docs.append(doc[long])
        out.append(h ^ np.uint64(0x9E3779B97F4A7C15 * n & ((1 << 64) - 1)))
    return np.concatenate(docs), np.concatenate(out)


def rates(raw: np.ndarray, offs: np.ndarray, table: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, feature, value) of every distinct feature; with a table, of its features only, by place in it."""
    doc, h = features(raw, offs)
    n = np.bincount(doc, minlength=len(offs) - 1) / (1 + len(PREFIXES)) if len(doc) else np.zeros(len(offs) - 1)
    if table is not None:
        at = np.minimum(np.searchsorted(table, h), max(len(table) - 1, 0))
        hit = table[at] == h if len(table) else np.zeros(len(h), bool)
        doc, h = doc[hit], at[hit]
    order = np.lexsort((h, doc))
    doc, h = doc[order], h[order]
    head = np.flatnonzero(np.concatenate(([True], (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])))[: len(h)])
    count = np.diff(np.append(head, len(h)))
    doc, h = doc[head], h[head]
    return doc, h, np.log1p(RATE * count / (n[doc] + DAMP)).astype(np.float32)


def z_score(pos: float, neg: float, square: float, p: float, n: float):
    """Difference of the classes' means over its standard error, of sums over p and n texts; for numbers and Columns alike."""
    mean = (pos + neg) / (p + n)
    spread = square / (p + n) - mean * mean
    return pos / p - neg / n, spread * (1 / p + 1 / n)


#: A chosen feature is in that many texts, and its means differ by that many standard errors.
LEAST_TEXTS, LEAST_Z = 4, 3.0


def chosen(sets: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, width: int = FEATURES) -> np.ndarray:
    """The features whose means differ most between the classes, in order of their hash."""
    flat = np.concatenate([*(h for h, _ in sets), np.zeros(0, np.uint64)])
    value = np.round(np.concatenate([*(v for _, v in sets), np.zeros(0, np.float32)]).astype(np.float64) * UNIT)
    owner = np.repeat(np.arange(len(sets)), [len(h) for h, _ in sets])
    names, column = np.unique(flat, return_inverse=True)
    p, n = max(y.sum(), 1), max((1 - y).sum(), 1)
    pos, neg, square = (np.bincount(column, v, len(names)) for v in (value * y[owner], value * (1 - y[owner]), value * value))
    gap, error = z_score(pos, neg, square, p, n)
    z = np.abs(gap) / np.sqrt(np.maximum(error, 1e-12))
    z[np.bincount(column, minlength=len(names)) < LEAST_TEXTS] = 0
    best = np.argsort(-z, kind="stable")[:width]
    return np.sort(names[best[z[best] > LEAST_Z]])


class _Sparse:
    """Rows of few features: products with a vector of weights, and back."""

    def __init__(self, rows: list[tuple[np.ndarray, np.ndarray]], width: int):
        self.n, self.width = len(rows), width
        self.row = np.repeat(np.arange(len(rows)), [len(a) for a, _ in rows])
        self.column = np.concatenate([*(a for a, _ in rows), np.zeros(0, np.int64)])
        self.value = np.concatenate([*(v for _, v in rows), np.zeros(0, np.float32)]).astype(np.float64)

    def times(self, w: np.ndarray) -> np.ndarray:
        return np.bincount(self.row, w[self.column] * self.value, self.n)

    def back(self, u: np.ndarray) -> np.ndarray:
        return np.bincount(self.column, u[self.row] * self.value, self.width)


class Model:
    """Chosen features, their weights, and the base rate."""

    def __init__(self, sets: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, twins: list[tuple[int | tuple[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]], prior: float | None = None, strength: float = STRENGTH, table: np.ndarray | None = None, ridge: float = RIDGE, rounds: int = 400):
        """``sets``: feature hashes and values of each text; ``twins``: (index of a text, or a sentence's own features; those of its
        counterfactual); ``table``: the chosen features in order, else they are chosen among those of ``sets``."""
        self.table, self.weights, self.bias = np.zeros(0, np.uint64), np.zeros(0, np.float32), -20.0
        y = y.astype(np.float64)
        if not len(y):
            return
        self.table = chosen(sets, y) if table is None else table
        x = self._matrix(sets)
        left = _Sparse([self._known(sets[i] if isinstance(i, int) else i) for i, _ in twins], len(self.table))
        right = _Sparse([self._known(t) for _, t in twins], len(self.table))
        p, n = max(y.sum(), 1), max((1 - y).sum(), 1)
        w, b = np.zeros(len(self.table)), 0.0
        balance = np.where(y > 0, 0.5 / p, 0.5 / n)
        gw, gb = np.full(len(self.table), 1e-8), 1e-8
        logistic = lambda v: 1 / (1 + np.exp(-np.clip(v + b, -30, 30)))
        for _ in range(rounds):
            g = balance * (logistic(x @ w.astype(np.float32)) - y)
            dw, db = x.T @ g.astype(np.float32) + ridge * w / len(y), g.sum()
            if len(twins):
                # squared change of the score between a sentence and its twin
                s, t = logistic(left.times(w)), logistic(right.times(w))
                d = 2 * strength * (s - t) / len(twins)
                u, v = d * s * (1 - s), d * t * (1 - t)
                dw += left.back(u) - right.back(v)
                db += (u - v).sum()
            gw += dw * dw
            gb += db * db
            w -= 0.3 * dw / np.sqrt(gw)
            b -= 0.3 * db / np.sqrt(gb)
        if prior is not None and 0 < prior < 1:
            b += np.log(prior / (1 - prior))
        self.weights, self.bias = w.astype(np.float32), float(b)

    def _known(self, one: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """Places in the table, and values, of the features that are in it."""
        h, v = one
        if not len(self.table) or not len(h):
            return np.zeros(0, np.int64), np.zeros(0, np.float32)
        at = np.minimum(np.searchsorted(self.table, h), len(self.table) - 1)
        hit = self.table[at] == h
        return at[hit], v[hit]

    def _matrix(self, sets: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
        out = np.zeros((len(sets), len(self.table)), np.float32)
        for i, one in enumerate(sets):
            at, v = self._known(one)
            out[i, at] = v
        return out

    def score(self, raw: np.ndarray, offs: np.ndarray) -> np.ndarray:
        logit = np.full(len(offs) - 1, self.bias)
        if len(self.table):
            doc, at, value = rates(raw, offs, self.table)
            logit += np.bincount(doc, self.weights[at] * value, len(logit))
        return 1 / (1 + np.exp(-np.clip(logit, -30, 30)))


def _bytes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    parts = [t.encode() for t in texts]
    return np.frombuffer(b"".join(parts), np.uint8), np.concatenate(([0], np.cumsum([len(p) for p in parts]))).astype(np.int64)


FEATURE = np.dtype([("name", np.uint64), ("value", np.float32)])


def _packed(raw: np.ndarray, offs: np.ndarray, table: np.ndarray | None = None) -> list[bytes]:
    doc, h, value = rates(raw, offs, table)
    out = np.zeros(len(h), FEATURE)
    out["name"], out["value"] = h if table is None else table[h], value
    return lists_of(out, np.searchsorted(doc, np.arange(len(offs))))


def _unpacked(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    x = np.frombuffer(raw, FEATURE)
    return x["name"], x["value"]


def _values(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A row for each feature of each labelled text, its value in whole steps."""
    for batch, raw, offs in slices(batches, "text"):
        doc, h, value = rates(raw, offs)
        y = batch.column("y").to_numpy()[doc]
        yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(y.astype(np.int32)), pa.array(np.round(value.astype(np.float64) * UNIT).astype(np.int64))], names=["name", "y", "v"])


def named_sentences(text: str) -> list[str]:
    """The sentences that name a group, at most ``SENTENCES``."""
    own = {m[0] for m in _SENTENCE.finditer(text) if _TERM.search(m[0])}
    return sorted(own, key=lambda x: (zlib.crc32(x.encode()), x))[:SENTENCES]


def _collect(batches: Iterator[pa.RecordBatch], table: np.ndarray) -> Iterator[pa.RecordBatch]:
    """The chosen features of labelled texts; and of sentences that name a group, with those of their counterfactuals."""
    for batch, raw, offs in slices(batches, "text"):
        twins = []
        for t in batch.column("text").to_pylist():
            own = [x for sentence in (named_sentences(t) if _TERM.search(t) else []) for k in (1, 2) for x in (sentence, swap(sentence, k))]
            twins.append(_packed(*_bytes(own), table) if own else [])
        yield pa.RecordBatch.from_arrays([pa.array(_packed(raw, offs, table), pa.binary()), pa.array(twins, pa.list_(pa.binary())), batch.column("y")], names=["x", "twins", "y"])


def choose(sample: DataFrame, width: int = FEATURES) -> np.ndarray:
    """The same choice as :func:`chosen`, of a sample of any texts: ``width`` hashes come to the driver."""
    size = {r["y"]: r["n"] for r in sample.groupBy("y").agg(F.count("*").alias("n")).collect()}
    p, n = max(size.get(1, 0), 1), max(size.get(0, 0), 1)
    each = sample.mapInArrow(lambda b: tidy(_values(b)), "name long, y int, v long")
    sums = each.groupBy("name").agg(F.sum(F.when(F.col("y") == 1, F.col("v")).otherwise(0)).alias("pos"), F.sum(F.when(F.col("y") == 1, 0).otherwise(F.col("v"))).alias("neg"), F.sum(F.col("v") * F.col("v")).alias("square"), F.count("*").alias("texts"))
    gap, error = z_score(F.col("pos"), F.col("neg"), F.col("square"), float(p), float(n))
    z = F.abs(gap) / F.sqrt(F.greatest(error, F.lit(1e-12)))
    best = sums.where(F.col("texts") >= LEAST_TEXTS).select("name", z.alias("z")).where(F.col("z") > LEAST_Z).orderBy(F.desc("z"), "name").limit(width)
    return np.sort(np.array([r["name"] for r in best.collect()], np.int64).view(np.uint64))


def fit(docs: DataFrame, labels: DataFrame, per_class: int = labelled.PER_CLASS, strength: float = STRENGTH) -> Model:
    sample = materialise(labelled.sample(docs, labels, "toxic", FOLDS, HELD_OUT, per_class))
    table = choose(sample)
    held = docs.sparkSession.sparkContext.broadcast(table)
    rows = sample.mapInArrow(lambda b: tidy(_collect(b, held.value)), "x binary, twins array<binary>, y int").toArrow()
    x, t, y = (rows.column(c).to_pylist() for c in ("x", "twins", "y"))
    order = sorted(range(len(y)), key=lambda i: (y[i], x[i], t[i]))
    sets = [_unpacked(x[i]) for i in order]
    twins = [(_unpacked(t[i][k]), _unpacked(t[i][k + 1])) for i in order for k in range(0, len(t[i]), 2)]
    prior = labels.where((labelled.fold(FOLDS) != HELD_OUT) & F.col("toxic").isNotNull()).agg(F.avg(F.when(F.col("toxic") > 0, 1.0).otherwise(0.0))).first()[0]
    return Model(sets, np.array([y[i] for i in order]), twins, prior, strength, table)


def _score(batches: Iterator[pa.RecordBatch], model) -> Iterator[pa.RecordBatch]:
    model = model.value
    for batch, raw, offs in slices(batches, "text"):
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(model.score(raw, offs), pa.float64())], names=["doc_id", "score"])


def classify(docs: DataFrame, labels: DataFrame, per_class: int = labelled.PER_CLASS) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``."""
    model = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, per_class))
    out = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(lambda b: _score(b, model), "doc_id long, score double")
    return out.select("doc_id", (labelled.fold(FOLDS) == HELD_OUT).alias("held_out"), "score", (F.col("score") >= CUTOFF).cast("int").alias("predicted"))
