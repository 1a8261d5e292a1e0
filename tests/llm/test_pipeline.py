"""The corpus pipeline's stages on the smallest tables."""

import re

import duckdb
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from lexifold.llm import decontaminate, jaccard_join, mixing, quality_knn, window_dedup
from lexifold.llm.shared import materialise, read

SF = "/root/testdata/sf0.001"
DDL = "doc_id long, text string, lang string, source string, n_chars long"


def test_stages(spark):
    docs = read(spark, SF, "documents")
    columns, before = docs.columns, docs.count()
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        docs = materialise(stage(spark, docs, SF))
        seen[name] = docs
        assert docs.count() <= before
        before = docs.count()
        if name != corpus_pipeline.STAGES[-1][0]:
            assert docs.columns == columns
    assert 0 < seen["quality"].count() < 200
    left = [(r["doc_id"], r["text"]) for r in seen["near_duplicates"].collect()]
    assert all(c == d for d, (c, _) in jaccard_join.brute_force(left).items())
    assert window_dedup.dedup(seen["near_duplicates"]).agg({"n_removed": "sum"}).first()[0] > 0
    hits = decontaminate.report(seen["benchmark_passages"], read(spark, SF, "benchmark"))
    assert hits.where("contaminated").count() == 0
    assert seen["mix"].columns == [*columns, "copies"] and seen["mix"].where("copies < 1 or copies > 2").count() == 0


def words_of(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def bench_words(text):
    low = (text or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)


def without_repeats(rows):
    """The texts without the words of windows that occur twice or more."""
    often = {}
    for _, t in rows:
        w = words_of(t)
        for i in range(len(w) - window_dedup.WIDTH + 1):
            key = tuple(w[i : i + window_dedup.WIDTH])
            often[key] = often.get(key, 0) + 1
    out = []
    for d, t in rows:
        w = words_of(t)
        gone = {i + k for i in range(len(w) - window_dedup.WIDTH + 1) if often[tuple(w[i : i + window_dedup.WIDTH])] > 1 for k in range(window_dedup.WIDTH)}
        out.append((d, " ".join(x for i, x in enumerate(w) if i not in gone) if gone else t))
    return out


def test_run_by_brute_force(spark):
    """All stages but the classifier's vote anew in plain Python, the mix by its SQL over what they leave."""
    docs, labels, bench = (read(spark, SF, t) for t in ("documents", "labels", "benchmark"))
    rows = {r["doc_id"]: r.asDict() for r in docs.collect()}
    good = {r["doc_id"] for r in quality_knn.classify(docs, labels).where("predicted = 1").collect()}
    left = [(d, r["text"]) for d, r in rows.items() if d in good]
    classes = jaccard_join.brute_force(left)
    left = without_repeats([(d, t) for d, t in left if classes[d][0] == d])
    windows = set()
    for r in bench.collect():
        w = bench_words(r["text"])
        n = min(len(w), decontaminate.WIDTH)
        windows |= {tuple(w[i : i + n]) for i in range(len(w) - n + 1 if n else 0)}
    sizes = {len(w) for w in windows}
    clean = [(d, t) for d, t in left for w in [bench_words(t)] if not any(tuple(w[i : i + n]) in windows for n in sizes for i in range(len(w) - n + 1))]
    con = duckdb.connect()
    con.execute("create table documents (doc_id bigint, text varchar, source varchar)")
    con.executemany("insert into documents values (?, ?, ?)", [(d, t, rows[d]["source"]) for d, t in clean])
    taken = {r[0]: (r[1], r[4]) for r in con.execute(f"select doc_id, size, source_size, target, taken from ({mixing.oracle()})").fetchall()}
    want = {d: (t, taken[d][1] // taken[d][0]) for d, t in clean if taken[d][1]}
    got = {r["doc_id"]: (r["text"], r["copies"]) for r in corpus_pipeline.run(spark, SF).collect()}
    assert {d: x for d, x in got.items() if taken[d][0]} == want and set(want) <= set(got) <= set(taken)


@pytest.fixture(scope="module")
def awkward(tmp_path_factory, spark):
    """A table set of its own: labels and benchmark as given, documents with null ids and texts, repeated rows, blanks."""
    path = str(tmp_path_factory.mktemp("awkward"))
    docs = read(spark, SF, "documents").limit(40)
    odd = spark.createDataFrame([(None, None, None, None, None), (None, "a text without an id", "en", "a", 20), (None, "a text without an id", "en", "a", 20), (9001, "", "en", None, 0), (9001, "", "en", None, 0), (9002, " \n\t", "de", "b", 3)], docs.schema)
    docs.unionAll(odd).unionAll(docs.limit(5)).write.parquet(f"{path}/documents.parquet")
    for t in ("labels", "benchmark"):
        read(spark, SF, t).write.parquet(f"{path}/{t}.parquet")
    return path


@pytest.mark.parametrize("name", [n for n, _ in corpus_pipeline.STAGES])
def test_each_stage_on_awkward_tables(spark, awkward, name):
    """Nulls, blanks, repeated rows, columns whose names the operators use themselves; and no rows at all."""
    stage = dict(corpus_pipeline.STAGES)[name]
    own = {"_row": F.lit(1), "_text": F.lit("x"), "_id": F.lit("z"), "_rest": F.lit(2), "score": F.lit("high"), "rep": F.lit(0.5), "cell": F.lit(True), "digits": F.lit("d"), "size": F.lit(3), "marks": F.lit(4), "sum": F.lit(5)}
    docs = read(spark, awkward, "documents").withColumns(own)
    out = stage(spark, docs, awkward)
    assert out.columns == [*docs.columns, *(["copies"] if name == "mix" else [])]
    rows = out.collect()
    assert len(rows) <= docs.count() and all(r["_id"] == "z" and r["score"] == "high" and r["sum"] == 5 for r in rows)
    if name in ("repeated_passages",):
        assert len(rows) == docs.count()
    if name == "near_duplicates":
        assert sum(r["doc_id"] is None for r in rows) == 3 and {r["doc_id"] for r in rows} >= {9001, 9002}
    none = stage(spark, docs.where("false"), awkward)
    assert none.columns == out.columns and none.count() == 0


def test_run_on_awkward_tables(spark, awkward):
    out = corpus_pipeline.run(spark, awkward)
    assert out.where("copies < 1 or copies > 2").count() == 0 and out.count() > 0
