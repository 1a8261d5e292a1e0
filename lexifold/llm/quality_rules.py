"""Quality rules with risk-controlled cutoffs.

A rule rejects a document whose value exceeds a cutoff.  Cutoffs are chosen on labelled
documents, for each stratum (language) by itself, so that the share of good documents that all
rules of a stratum reject together stays below ``RISK`` with confidence ``1 - DELTA`` over all
strata at once:

* the rules are tightened together along one path that is fixed in advance: from no cutoffs on,
  each rule in turn takes the next of ``GRID``, so that every step rejects what the one before does;
* the risk of a step, of all its rules together, is tested by the exact binomial tail: it is certified
  if so few of the stratum's good documents are rejected that this would be unlikely at ``RISK``;
* steps are tested in their order and the test ends at the first that fails, which needs no
  further correction; the strata share ``DELTA`` evenly.

As the whole risk is tested at once, a rule that rejects no good document costs the others nothing.
Among the certified steps the one that best tells bad from good documents is taken, the most
lenient at a tie; a stratum that certifies none, as those of under about 85 good documents, rejects nothing.

Before these, two base rules hold for all: under ``MIN_WORDS`` words, or more than half of the
words in three-word windows that come again.  The guarantee is about good documents that pass these;
good ones that the base rules reject are not counted in it.

Edge cases: a null text has no words and fails the base rules; a null language is a stratum of
its own; labels without a document, and null labels, are passed over; an id with several labels
counts as good if one of them is; rows that repeat an id are one trial, the row that is rejected
soonest; a stratum without labels has no cutoffs; texts of any length are counted whole; an empty
table gives no rows; of ``docs`` only doc_id, lang and text are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import exp, inf, lgamma, log, log1p

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .kernels import WORD, mix, slices, span_hashes, spans, window_hashes
from .shared import materialise, small, text_or_empty

RISK = 0.05
DELTA = 0.05
MIN_WORDS = 50
#: Rules, by the count they look at and what it is divided by.
RULES = {
    "symbols": ("n_symbols", "n_words"),
    "dup_lines": ("n_dup_lines", "n_lines"),
    "shouts": ("n_shouts", "n_words"),
    "repeats": ("n_repeat_words", "n_words"),
}
#: Cutoffs in the order in which they are tested.
GRID = (2.0, 1.5, 1.0, 0.75, 0.5, 0.4, 0.3, 0.25, 0.2, 0.15, 0.1, 0.07, 0.05, 0.03, 0.02, 0.01)
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_shouts")

_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True


def _per_doc(flag: np.ndarray, offs: np.ndarray) -> np.ndarray:
    upto = np.concatenate(([0], np.cumsum(flag)))
    return upto[offs[1:]] - upto[offs[:-1]]


def counts(raw: np.ndarray, offs: np.ndarray) -> dict[str, np.ndarray]:
    """The counts that the rules are made of, for each document of a slice."""
    n = len(offs) - 1
    starts, ends = spans(raw, offs, WORD)
    first = np.searchsorted(starts, offs)
    h = span_hashes(raw, starts, ends)
    out = {"n_words": np.diff(first), "word_chars": _per_doc(WORD[raw] & ((raw & 0xC0) != 0x80), offs), "n_symbols": _per_doc(_SYMBOL[raw], offs)}
    # lines: they begin at a document's start and after each line feed
    feed = np.flatnonzero(raw == 0x0A)
    begin = np.union1d(offs[:-1][np.diff(offs) > 0], feed[np.isin(feed + 1, offs, invert=True)] + 1)
    doc = np.searchsorted(offs, begin, "right") - 1
    end = np.minimum(np.append(begin[1:], len(raw)), offs[doc + 1])
    end = np.where((end > begin) & (raw[np.maximum(end - 1, 0)] == 0x0A), end - 1, end) if len(raw) else end
    some = np.searchsorted(starts, end) > np.searchsorted(starts, begin)
    begin, end, doc = begin[some], end[some], doc[some]
    lines = np.bincount(doc, minlength=n)
    distinct = np.unique(mix(span_hashes(raw, begin, end) + doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), return_index=True)[1]
    out["n_lines"] = lines
    out["n_dup_lines"] = lines - np.bincount(doc[distinct], minlength=n)
    # words in three-word windows that come again in their document
    win = window_hashes(h, 3)
    owner = np.repeat(np.arange(n), np.diff(first))
    at = np.flatnonzero(owner[: len(win)] == owner[2 : 2 + len(win)])
    _, back, size = np.unique(mix(win[at] + owner[at].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), return_inverse=True, return_counts=True)
    again = at[size[back] > 1]
    cover = np.zeros(len(h), bool)
    for k in range(3):
        cover[again + k] = True
    out["n_repeat_words"] = _per_doc(cover, first)
    out["n_shouts"] = _per_doc(raw == 0x21, offs)
    return out


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch, raw, offs in slices(batches, "text"):
        c = counts(raw, offs)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("stratum"), *(pa.array(c[k].astype(np.int64)) for k in COUNTS)], names=["doc_id", "stratum", *COUNTS])


def binomial_tail(k: int, n: int, p: float) -> float:
    """P(X <= k) for X ~ Bin(n, p), summed from k downwards."""
    if k >= n or p <= 0:
        return 1.0
    top = lgamma(n + 1) - lgamma(k + 1) - lgamma(n - k + 1) + k * log(p) + (n - k) * log1p(-p)
    total, term = 1.0, 1.0
    for i in range(k, 0, -1):
        term *= i * (1 - p) / ((n - i + 1) * p)
        total += term
        if term < 1e-17 * total:
            break
    return min(1.0, exp(min(top + log(total), 0.0)))


def upper_bound(k: int, n: int, delta: float) -> float:
    """Exact (Clopper-Pearson) upper bound of a share of which k of n were seen."""
    if k >= n:
        return 1.0
    low, high = k / n, 1.0
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (mid, high) if binomial_tail(k, n, mid) > delta else (low, mid)
    return high


def certified_step(good: np.ndarray, bad: np.ndarray, risk: float, delta: float) -> int:
    """The step of a path of ever stricter cutoffs to stop at, -1 for none.

    ``good[i]`` and ``bad[i]``: labelled documents that step i rejects and no step before it; the last place
    counts those that no step rejects.
    """
    n, m = int(good.sum()), int(bad.sum())
    best, step, k, hit = 0.0, -1, 0, 0
    for i in range(len(good) - 1):
        k, hit = k + int(good[i]), hit + int(bad[i])
        if not n or k > risk * n or binomial_tail(k, n, risk) > delta:
            break
        gain = (hit / m if m else 0.0) - k / n
        if gain > best + 1e-12:
            best, step = gain, i
    return step


def certify(good: np.ndarray, bad: np.ndarray, risk: float, delta: float) -> float:
    """The cutoff for one rule by itself, infinite if none is certified; its steps are those of ``GRID``."""
    step = certified_step(good, bad, risk, delta)
    return GRID[step] if step >= 0 else inf


def cutoff_of(rule: int, step: int) -> float:
    """A rule's cutoff at a step of the path: the rules take the next of ``GRID`` in turn."""
    level = (step - rule) // len(RULES)
    return GRID[level] if step >= rule else inf


def cutoffs(measured: DataFrame, labels: DataFrame, risk: float = RISK, delta: float = DELTA) -> DataFrame:
    """(stratum, rule, cutoff, n_good, bound): chosen cutoffs and the exact bound of all rules' false rejections together."""
    own = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max(F.when(F.col("quality") > 0, 1).otherwise(0)).alias("y"))
    steps = len(GRID) * len(RULES)
    first = F.lit(steps)
    for k, (a, b) in enumerate(RULES.values()):
        value = F.coalesce(F.try_divide(F.col(a), F.col(b)), F.lit(0.0))
        level = sum((F.when(value > c, 0).otherwise(1) for c in GRID[1:]), F.when(value > GRID[0], 0).otherwise(1))
        first = F.least(first, F.when(level < len(GRID), level * len(RULES) + k).otherwise(steps))
    once = measured.where(~F.col("base_failed")).select("doc_id", "stratum", first.cast("int").alias("step")).join(own, "doc_id").groupBy("doc_id").agg(F.min(F.struct("step", "stratum")).alias("r"), F.max("y").alias("y"))
    tally = materialise(once.groupBy("r.stratum", "r.step", "y").agg(F.count("*").alias("n")))
    tests = max(1, tally.select("stratum").distinct().count())

    def choose(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        good, bad = (np.bincount(rows.loc[rows.y == y, "step"], rows.loc[rows.y == y, "n"], steps + 1) for y in (1, 0))
        step = certified_step(good, bad, risk, delta / tests)
        n, k = int(good.sum()), int(good[: step + 1].sum())
        bound = upper_bound(k, n, delta / tests) if n else 1.0
        return pd.DataFrame([(key[0], rule, cutoff_of(i, step), n, bound) for i, rule in enumerate(RULES)], columns=["stratum", "rule", "cutoff", "n_good", "bound"])

    # one group holds at most a row for each step and label, whatever the size of the corpus
    return tally.groupBy("stratum").applyInPandas(choose, "stratum string, rule string, cutoff double, n_good long, bound double")


def measure(docs: DataFrame) -> DataFrame:
    rows = docs.select("doc_id", F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("stratum"), text_or_empty().alias("text"))
    out = rows.mapInArrow(_measure, f"doc_id {dict(docs.dtypes)['doc_id']}, stratum string, " + ", ".join(f"{c} long" for c in COUNTS))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return out.withColumn("base_failed", failed)


def judge(docs: DataFrame, labels: DataFrame, risk: float = RISK, delta: float = DELTA) -> DataFrame:
    """doc_id, the counts, base_failed, kept for every row of ``docs``."""
    measured = materialise(measure(docs))
    chosen = cutoffs(measured, labels, risk, delta).groupBy("stratum").agg(F.map_from_entries(F.collect_list(F.struct("rule", "cutoff"))).alias("cut"))
    with_cut = measured.join(small(materialise(chosen)), "stratum", "left")
    over = [F.coalesce(F.try_divide(F.col(a), F.col(b)), F.lit(0.0)) > F.coalesce(F.element_at("cut", F.lit(r)), F.lit(inf)) for r, (a, b) in RULES.items()]
    rejected = over[0]
    for x in over[1:]:
        rejected = rejected | x
    return with_cut.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & ~rejected).alias("kept"))


def oracle(risk: float = RISK, delta: float = DELTA) -> str:
    """Counts, path of cutoffs, binomial tails and verdicts in DuckDB SQL."""
    word, symbol = r"[^\x20\x09-\x0D]", "[^#*$%&|<>]"
    steps, grid = len(GRID) * len(RULES), "[" + ", ".join(map(str, GRID)) + "]"
    own = []
    for k, (a, b) in enumerate(RULES.values()):
        level = f"len(list_filter({grid}, lambda c: CASE WHEN {b} > 0 THEN {a} / {b} ELSE 0 END <= c))"
        own.append(f"CASE WHEN {level} < {len(GRID)} THEN {level} * {len(RULES)} + {k} ELSE {steps} END")
    tail = f"list_sum(list_transform(range(0, k + 1), lambda j: exp(lgamma(n + 1) - lgamma(j + 1) - lgamma(n - j + 1) + j * ln({risk}) + (n - j) * ln(1 - {risk}))))"
    return f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(CAST(lang AS VARCHAR), '') AS stratum, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '{word}+') AS w FROM documents),
ln AS (SELECT r, count(*) AS n_lines, count(*) - count(DISTINCT x) AS n_dup FROM (SELECT r, unnest(string_split(text, chr(10))) AS x FROM d) WHERE regexp_matches(x, '{word}') GROUP BY r),
tri AS (SELECT r, i, array_to_string(w[i : i + 2], ' ') AS g FROM d, unnest(range(1, len(w) - 1)) AS t(i)),
again AS (SELECT r, g FROM tri GROUP BY r, g HAVING count(*) > 1),
cov AS (SELECT r, count(DISTINCT p) AS n_rep FROM (SELECT r, i FROM tri JOIN again USING (r, g)), unnest([i, i + 1, i + 2]) AS t(p) GROUP BY r),
m AS (SELECT r, doc_id, stratum, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars, CAST(length(regexp_replace(text, '{symbol}', '', 'g')) AS BIGINT) AS n_symbols,
  CAST(coalesce(n_dup, 0) AS BIGINT) AS n_dup_lines, CAST(coalesce(n_rep, 0) AS BIGINT) AS n_repeat_words, coalesce(n_lines, 0) AS n_lines, length(regexp_replace(text, '[^!]', '', 'g')) AS n_shouts FROM d LEFT JOIN ln USING (r) LEFT JOIN cov USING (r)),
v AS (SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > 50 * n_words AS base_failed, least({", ".join(own)}) AS step FROM m),
lab AS (SELECT doc_id, max(CASE WHEN quality > 0 THEN 1 ELSE 0 END) AS y FROM labels WHERE quality IS NOT NULL AND doc_id IS NOT NULL GROUP BY doc_id),
once AS (SELECT doc_id, min(step) AS step, arg_min(stratum, (step, stratum)) AS stratum, max(y) AS y FROM v JOIN lab USING (doc_id) WHERE NOT base_failed GROUP BY doc_id),
tot AS (SELECT stratum, count(*) FILTER (y = 1) AS n, count(*) FILTER (y = 0) AS bad, count(*) OVER () AS strata FROM once GROUP BY stratum),
path AS (SELECT tot.stratum, any_value(n) AS n, any_value(bad) AS bad, any_value(strata) AS strata, i, count(*) FILTER (y = 1 AND step <= i) AS k, count(*) FILTER (y = 0 AND step <= i) AS hit
  FROM tot JOIN once USING (stratum), range({steps}) AS t(i) GROUP BY tot.stratum, i),
test AS (SELECT *, n > 0 AND k <= {risk} * n AND {tail} <= {delta} / strata AS pass FROM path),
held AS (SELECT *, CASE WHEN bad > 0 THEN hit / bad ELSE 0 END - k / n AS gain FROM test WHERE i < (SELECT coalesce(min(z.i), {steps}) FROM test z WHERE z.stratum = test.stratum AND NOT z.pass)),
cut AS (SELECT stratum, min(i) AS stop FROM held WHERE gain > 1e-12 AND gain >= (SELECT max(z.gain) FROM held z WHERE z.stratum = held.stratum) - 1e-12 GROUP BY stratum)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND step > coalesce(stop, -1) AS kept FROM v LEFT JOIN cut USING (stratum)"""


def brute_counts(text: str | None) -> tuple[int, int, int, int, int]:
    """The five contract counts by plain string operations; for tests."""
    import re

    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    triples = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    from collections import Counter

    often = Counter(triples)
    cover = {i + k for i, t in enumerate(triples) if often[t] > 1 for k in range(3)}
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(cover)
