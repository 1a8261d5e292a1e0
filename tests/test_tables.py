"""Queries read the given tables, whatever earlier queries of the session have done."""

import pytest

from lexifold import catalog
from lexifold.operators import layouts, trie
from lexifold.sources import tables

SF = "/root/testdata/sf0.001"


def test_counts_read_the_set_each_time(spark):
    ss = tables.dictionary(spark, SF, "s_name")
    for _ in range(2):
        one = trie.counts(ss)
        assert one.inputFiles() and one.first()["k_strings"] == 10


def test_worked_example_of_degree_trees():
    rows = [(i + 1, s, 0) for i, s in enumerate(tables.FIG1)]
    assert layouts.degree_tree(rows).text() == "((()((())))(()((()))))"
    assert [x[1] for x in layouts.places(rows)] == [0, 1, 4, 5, 6, 2, 11, 14, 15, 16, 12]


@pytest.mark.parametrize("name", ["dfuds_tree", "dfs_vs_dfuds", "hard_case", "hard_sampled_build"])
def test_answers_are_those_of_the_customers(spark, tmp_path, name):
    """Other customers, other answers."""
    tables.read(spark, SF, "customer").where("c_custkey % 3 <> 0").write.parquet(f"{tmp_path}/customer.parquet")
    rows = catalog.queries()[name](spark, str(tmp_path)).collect()
    if name == "dfuds_tree":
        assert [r["tree"].count("))") > 0 and len(r["tree"]) < 2 * 150 for r in rows] == [True]
    elif name == "dfs_vs_dfuds":
        assert 100 < len(rows) < 150 and all(r["node"] == r["back"] for r in rows)
    elif name == "hard_case":
        assert len({r["s"] for r in rows}) == 100 and {len(r["s"]) for r in rows} == {320}
    else:
        assert sum(r["strings"] for r in rows) == 100


def test_equal_patterns_are_traced_once_for_all(spark, monkeypatch):
    from pyspark.sql import functions as F

    from lexifold.plans import blocks, cost

    traces, asked = blocks.traces, []
    monkeypatch.setattr(blocks, "traces", lambda ix, q, kind: asked.append(q) or traces(ix, q, kind))
    rows = [r for r in catalog.queries()["w_documents_transfers"](spark, SF).collect() if r["dataset"] == "html"]
    html = tables.dictionary(spark, SF, "html")
    each = html.df.select(F.col("rank").alias("qid"), F.left("s", F.lit(64)).alias("pattern"))
    assert asked[1].count() == each.select("pattern").distinct().count() < html.size
    want = cost.block_transfers(traces(catalog.index(spark, SF, "capped", "html"), each, "prefix"), (4096, 65536)).collect()
    assert sorted((r["b"], r["avg"], r["p50"], r["p99"], r["max"]) for r in rows) == sorted(map(tuple, want))


def test_queries_to_one_block_travel_as_one_compressed_row():
    import pyarrow as pa

    from lexifold.plans import blocks

    text = ["".join(chr(97 + (i * i + i * k) % 23) for i in range(2000)) + end for k in range(20) for end in ("", "!", "~")]
    batch = pa.RecordBatch.from_pydict({"block_id": [7] * 59 + [2], "part": pa.array([0] * 60, pa.int32()), "qid": list(range(60)), "pattern": text})
    rows = pa.Table.from_batches(list(blocks._packed(iter([batch]), ["qid", "pattern"])))
    assert rows.column("block_id").to_pylist() == [2, 7]
    assert 3 * sum(map(len, rows.column("packed").to_pylist())) < sum(map(len, text))
    assert sorted(blocks._unpacked(rows).to_pylist(), key=lambda r: r["qid"]) == batch.select(["qid", "pattern"]).to_pylist()


@pytest.mark.parametrize("parts", [1, 3])
def test_repeats_among_few_count_once(spark, parts):
    from lexifold.operators import order

    df = spark.createDataFrame([(s,) for s in ("", "a", "ab", "ab", "abc", "é", None, "b", "b", "ba")], "s string")
    plain, twice = order.string_set(df, "s", parts), order.string_set(df.where("s > 'ab'"), "s", parts, df.unionAll(df))
    columns = ("rank", "s", "lcp", "lcp_chars", "prev_len", "prev_chars", "lcp_bits")
    want, got = (ss.df.select(*columns).orderBy("rank").collect() for ss in (plain, twice))
    assert got == want and twice.size == plain.size == 7
