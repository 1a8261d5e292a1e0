"""Substring deduplication by Rabin-Karp hashes of every word window.

Words are maximal runs of bytes other than blanks, unchanged.  The hash of each
window of ``width`` words rolls over the words' hashes.  Windows are counted over
all documents; those seen twice or more, in whatever document, are repeated, and
every word that a repeated window covers is removed.  A passage that repeats at
greater length is a stretch of such windows, which merge into one removal interval.

Windows are judged on the input: all copies of a repeated window go, the first too.
See :mod:`repeats` for how rare windows are ruled out before they are sent.  A window is
known by two independent 64-bit hashes: over n windows about n^2 / 2^129 pairs collide.

Edge cases: a null or empty text has no words and keeps the hash of the empty
string; a text shorter than a window loses nothing; a row that repeats id and text
counts as another occurrence; texts of any length are read whole; an empty table gives no rows;
other columns pass through :func:`clean` inside a struct, whatever their names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .kernels import SECOND, SECOND_WINDOWS, WORD, slices, span_hashes, spans, window_hashes
from .repeats import SENT_DDL, Counter, counted, doc_id, keyed, marked, originals, row_keys, runs
from .shared import bucket_count, tidy

WIDTH = 35
GRAM = 8


def _windows(raw: np.ndarray, offs: np.ndarray, width: int):
    """Word spans, first word of each document, words' hashes, and which windows lie in one document."""
    starts, ends = spans(raw, offs, WORD)
    first = np.searchsorted(starts, offs)
    words = span_hashes(raw, starts, ends)
    room = np.repeat(first[1:], np.diff(first)) - np.arange(len(words))
    return starts, ends, first, words, room >= width


def _anchors(batches: Iterator[pa.RecordBatch], width: int, gram: int, buckets: int) -> Iterator[pa.RecordBatch]:
    counter = Counter(buckets)
    for batch, raw, offs in slices(originals(batches), "text"):
        _, _, first, words, valid = _windows(raw, offs, width)
        grams = window_hashes(words, gram)
        at, _, _ = runs(grams, width - gram + 1, valid)
        ref = np.searchsorted(first, at, "right") - 1
        yield from counter.add(row_keys(batch), grams[at, None], ref, at - first[ref])
    yield from counter.flush()


def _candidates(batches: Iterator[pa.RecordBatch], width: int, gram: int, buckets: int) -> Iterator[pa.RecordBatch]:
    counter = Counter(buckets)
    for batch, raw, offs in slices(originals(batches), "text"):
        row, place = marked(batch)
        if not len(row):
            continue
        starts, ends, first, words, valid = _windows(raw, offs, width)
        flag = np.zeros(len(words), bool)
        flag[first[row] + place] = True
        at, start, n = runs(window_hashes(words, gram), width - gram + 1, valid)
        keep = flag[at]
        start, n = start[keep], n[keep]
        which = np.repeat(start - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum())
        ref = np.searchsorted(first, which, "right") - 1
        again = window_hashes(span_hashes(raw, starts, ends, SECOND), width, SECOND_WINDOWS)
        keys = np.stack([window_hashes(words, width)[which], again[which]], axis=1)
        yield from counter.add(row_keys(batch), keys, ref, which - first[ref])
    yield from counter.flush()


def _verdict(batches: Iterator[pa.RecordBatch], width: int, texts: bool) -> Iterator[pa.RecordBatch]:
    for batch, raw, offs in slices(batches, "text"):
        starts, ends = spans(raw, offs, WORD)
        first = np.searchsorted(starts, offs)
        row, place = marked(batch)
        edge = np.zeros(len(starts) + 1, np.int32)
        at = first[row] + place
        np.add.at(edge, at, 1)
        np.add.at(edge, at + width, -1)
        # all windows of a text that occurs again do too
        whole = np.flatnonzero(batch.column("_first").is_valid().to_numpy(zero_copy_only=False) & (np.diff(first) >= width))
        np.add.at(edge, first[whole], 1)
        np.add.at(edge, first[whole + 1], -1)
        gone = np.cumsum(edge[:-1]) > 0
        lost = np.concatenate(([0], np.cumsum(gone)))
        turn = np.concatenate(([0], np.cumsum(gone & ~np.concatenate(([False], gone[:-1])))))
        text, sha, spans_out = [], [], []
        for i in range(len(batch)):
            a, b = int(first[i]), int(first[i + 1])
            doc = raw[offs[i] : offs[i + 1]].tobytes()
            keep = np.flatnonzero(~gone[a:b]) + a
            kept = b" ".join([doc[s:e] for s, e in zip((starts[keep] - offs[i]).tolist(), (ends[keep] - offs[i]).tolist(), strict=True)])
            sha.append(hashlib.sha256(kept).hexdigest())
            spans_out.append(int(turn[b] - turn[a] + (a > 0 and b > a and gone[a] and gone[a - 1])))
            if texts:
                text.append(kept.decode("utf-8", "replace") if lost[b] > lost[a] else doc.decode("utf-8", "replace"))
        n = np.diff(first)
        out = [doc_id(batch), pa.array(n), pa.array(lost[first[1:]] - lost[first[:-1]]), pa.array(spans_out, pa.int64()), pa.array(sha)]
        names = ["doc_id", "n_words", "n_removed", "n_spans", "kept_sha256"]
        if texts:
            out, names = [*out, pa.array(text, pa.string()), batch.column("_rest")], [*names, "kept_text", "_rest"]
        yield pa.RecordBatch.from_arrays(out, names=names)


def dedup(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, texts: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, n_spans (maximal removed intervals), kept_sha256 for every row.

    With ``texts`` two columns follow: kept_text, the text itself where nothing is removed,
    else the kept words joined by one blank; and _rest, the other columns as they came.
    """
    base = keyed(docs, texts)
    n = bucket_count(docs)
    anchors = counted(base.mapInArrow(lambda b: tidy(_anchors(b, width, gram, n)), SENT_DDL))
    some = base.join(anchors, ["_id", "_th"], "left")
    windows = counted(some.mapInArrow(lambda b: tidy(_candidates(b, width, gram, n)), SENT_DDL), 2)
    out = T.StructType([T.StructField("doc_id", T.LongType()), *(T.StructField(c, T.LongType()) for c in ("n_words", "n_removed", "n_spans")), T.StructField("kept_sha256", T.StringType())])
    if texts:
        out.add("kept_text", T.StringType()).add(base.schema["_rest"])
    return base.join(windows, ["_id", "_th"], "left").mapInArrow(lambda b: tidy(_verdict(b, width, texts)), out)


def clean(docs: DataFrame, width: int = WIDTH, gram: int = GRAM) -> DataFrame:
    """The documents with repeated windows removed from ``text``; n_chars, if there, follows the text."""
    out = dedup(docs, width, gram, texts=True)
    columns = {c: F.col(f"_rest.`{c}`") for c in docs.columns} | {"text": F.col("kept_text")}
    if "n_chars" in docs.columns:
        columns["n_chars"] = F.length("kept_text").cast(docs.schema["n_chars"].dataType)
    return out.select(*[columns[c].alias(c) for c in docs.columns])


def oracle(width: int = WIDTH) -> str:
    return f"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, i, sha256(array_to_string(w[i : i + {width - 1}], ' ')) AS h
        FROM d, unnest(range(1, len(w) - {width - 2})) AS t(i)),
rep AS (SELECT h FROM win GROUP BY h HAVING count(*) > 1),
hit AS (SELECT doc_id, i FROM win JOIN rep USING (h)),
cov AS (SELECT DISTINCT doc_id, p FROM hit, unnest(range(i, i + {width})) AS t(p)),
gone AS (SELECT doc_id, list(p) AS ps, count(*) AS n FROM cov GROUP BY doc_id),
kept AS (SELECT doc_id, string_agg(w[p], ' ' ORDER BY p) AS t
         FROM (SELECT doc_id, w, p FROM d, unnest(range(1, len(w) + 1)) AS t(p)) ANTI JOIN cov USING (doc_id, p) GROUP BY doc_id),
runs AS (SELECT doc_id, count(*) AS n FROM cov c ANTI JOIN (SELECT doc_id, p + 1 AS p FROM cov) q USING (doc_id, p) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(gone.n, 0) AS BIGINT) AS n_removed,
  CAST(coalesce(runs.n, 0) AS BIGINT) AS n_spans, sha256(coalesce(kept.t, '')) AS kept_sha256
FROM d LEFT JOIN gone USING (doc_id) LEFT JOIN kept USING (doc_id) LEFT JOIN runs USING (doc_id)"""
