"""String sets, bounds and encodings: worked example, hard family, partitions."""

import math

import pytest
from pyspark.sql import functions as F

from lexifold.functions import bounds
from lexifold.operators import baselines, coding, order, query, trie
from lexifold.plans import blocks, cost
from lexifold.sources import tables


def one(df):
    return df.first().asDict()


def test_worked_example(spark):
    ss = tables.literal(spark, list(tables.FIG1))
    c = one(trie.counts(ss).select("k_strings", F.col("n_chars") - F.col("k_strings"), F.col("e_chars") - F.col("k_strings"), "k_internal", "t_nodes", "log_lcp"))
    assert list(c.values())[:5] == [7, 43, 23, 4, 11]
    row = spark.createDataFrame([(7, 43, 23, 4, 11, 4, c["log_lcp"])], "k long, n long, e long, ki long, t long, sigma long, ll double")
    got = one(row.select(bounds.lt("e", "t", "sigma").alias("lt"), bounds.front_lower("e", "k", "sigma", "ll").alias("fl"), bounds.front_upper("e", "k", "n", "sigma").alias("fu"), bounds.rear_upper("e", "k", "sigma").alias("re"), bounds.naive("n", "k", "sigma").alias("na"), bounds.cardinal("e", "sigma").alias("ca")))
    for k, v in {"lt": 66.126, "fl": 74.115, "fu": 85.163, "re": 79.246, "na": 109.737, "ca": 65.123}.items():
        assert got[k] == pytest.approx(v, abs=6e-4)
    assert [tuple(r) for r in coding.rear_encode(ss).orderBy("rank").collect()] == [(1, 0, "acaat"), (2, 2, "cg"), (3, 2, "ta"), (4, 5, "ctataata"), (5, 3, "g"), (6, 1, "tac"), (7, 4, "gt")]
    assert {r[0] for r in trie.nodes(ss).collect()} == {"", "aca", "ctat", "ctata"}


@pytest.mark.parametrize("sigma,want", [(2, 4.257), (4, 2.954), (26, 1.939), (60, 1.763), (256, 1.575)])
def test_rear_constant(spark, sigma, want):
    assert spark.range(1).select(bounds.rear_constant(F.lit(sigma))).first()[0] == pytest.approx(want, abs=6e-4)


def test_log2_binom(spark):
    for m, n in [(5, 2), (40, 20), (100, 3), (1000, 500), (10**13, 10**6), (10**13, 5 * 10**12), (31, 31), (7, 0)]:
        got = spark.range(1).select(bounds.log2_binom(float(m), float(n))).first()[0]
        want = math.log2(math.comb(m, n)) if m <= 1000 else (math.lgamma(m + 1) - math.lgamma(n + 1) - math.lgamma(m - n + 1)) / math.log(2)
        assert got == pytest.approx(want, rel=1e-9 if m <= 1000 else 1e-3, abs=1e-9)


@pytest.mark.parametrize("k,lt,low,up,rear", [(16, 5.306, 9.306, 10.562, 7.737), (256, 5.719, 13.727, 15.151, 8.446), (1024, 5.745, 15.748, 17.185, 8.492)])
def test_hard_family(spark, k, lt, low, up, rear):
    from lexifold.catalog import _hard_rows

    got = {(r["k"], r["metric"]): r["value"] for r in _hard_rows(spark, "").where(F.col("k") == k).collect()}
    for name, want in {"trie": lt, "front_lower": low, "front_upper": up, "rear": rear}.items():
        assert got[k, name] == pytest.approx(want, abs=2e-3)
    assert got[k, "rear_ratio"] < 1.5


@pytest.fixture(scope="module")
def urls(spark):
    return tables.read(spark, "/root/testdata/sf0.01", "pages")


@pytest.mark.parametrize("parts", [1, 3, 8])
def test_partitions_do_not_matter(spark, urls, parts):
    ss = order.string_set(urls, "url", parts)
    strings = [r[0] for r in ss.df.orderBy("rank").select("s").collect()]
    assert strings == sorted({r[0] for r in urls.select("url").collect()}, key=str.encode)
    c = one(trie.counts(ss))
    assert (c["k_strings"], c["n_chars"] - c["k_strings"], c["e_chars"], c["k_internal"], c["sigma"]) == (250, 10597, 4584, 170, 42)
    q = tables.patterns(ss)
    rows = {r["qid"]: r["pattern"] for r in q.collect()}
    got = {r["qid"]: r["rank"] for r in query.rank(ss, q).collect()}
    assert got == {i: sum(s.encode() <= p.encode() for s in strings) for i, p in rows.items()}
    d = blocks.build(ss, "centroid", 32)
    assert {r["qid"]: r["rank"] for r in blocks.rank(d, q).collect()} == got
    audit = one(coding.restart_audit(ss, 0.5))
    assert audit["max_decode"] <= audit["limit"]
    assert audit["emitted"] <= audit["bound"] + parts * max(map(len, strings))


@pytest.mark.parametrize("eps", [0.25, 1.0, 4.0])
def test_restart_bounds(spark, eps):
    ss = tables.dictionary(spark, "/root/testdata/sf0.001", "c_name", 1)
    audit = one(coding.restart_audit(ss, eps))
    assert audit["emitted"] <= audit["bound"] and audit["max_decode"] <= audit["limit"]


def test_invariants(spark):
    for name in ("url", "c_name", "p_brand", "n_name", "props"):
        ss = tables.dictionary(spark, "/root/testdata/sf0.01", name)
        c = one(trie.counts(ss))
        assert c["sum_drop"] <= c["e_chars"] and c["t_nodes"] - 1 <= 2 * c["k_strings"]
        assert one(coding.rear_path_lengths(ss))["within"]
        r = one(trie.counts(ss).select((bounds.rear_upper("e_chars", "k_strings", "sigma") / bounds.lt("e_chars", "t_nodes", "sigma")).alias("r"), bounds.rear_constant("sigma").alias("c")))
        if c["k_strings"] >= 50:
            assert 1 <= r["r"] <= r["c"]


def test_empty_one_and_multibyte(spark):
    for strings in ([], ["x"], ["", "é", "éß", "ß", "😀", "z"]):
        ss = tables.literal(spark, strings)
        assert [r[0] for r in ss.df.orderBy("rank").select("s").collect()] == sorted(strings, key=str.encode)
        if strings:
            enc = coding.front_encode(ss)
            assert [r["s"] for r in coding.decode(enc, "front").orderBy("rank").collect()] == sorted(strings, key=str.encode)
            for codec in ("flat", "centroid", "sampled", "capped"):
                d = blocks.build(ss, codec)
                assert [r["s"] for r in blocks.decoded(d).orderBy("rank").collect()] == sorted(strings, key=str.encode)


def test_nulls_are_no_strings(spark):
    df = spark.createDataFrame([(None,), ("b",), ("a",), ("b",)], "s string")
    ss = order.string_set(df, "s")
    assert ss.size == 2
    q = spark.createDataFrame([(1, None), (2, "b")], "qid long, pattern string")
    assert [tuple(r) for r in query.member(ss, q).collect()] == [(2, "b", True)]


def test_transfers_fall_with_block_size(spark):
    ss = tables.dictionary(spark, "/root/testdata/sf0.01", "url")
    t = blocks.traces(blocks.build(ss, "centroid"), tables.patterns(ss), "rank")
    avg = [r["avg"] for r in cost.block_transfers(t).orderBy("b").collect()]
    assert avg == sorted(avg, reverse=True)


def test_prefix_end():
    assert blocks.prefix_end(b"ab") == b"ac" and blocks.prefix_end(b"a\xff") == b"b" and blocks.prefix_end(b"\xff") is None


def brute_nodes(strings):
    """Internal nodes (prefix, depth, lo, hi, degree) and edges (lo, depth, parent's depth, text) of the compact trie, by all prefixes."""
    own = [s + "\0" for s in strings]
    inner = {""} | {a[:n] for a, b in zip(own[:-1], own[1:], strict=True) for n in [next(i for i, (x, y) in enumerate(zip(a, b, strict=False)) if x != y)]}
    nodes, edges = set(), set()
    for v in inner | set(own):
        below = [i for i, s in enumerate(own, 1) if s.startswith(v)]
        if v in inner:
            nodes.add((v, len(v), below[0], below[-1], len({own[i - 1][len(v)] for i in below})))
        if v:
            parent = max((u for u in inner if v.startswith(u) and u != v), key=len)
            edges.add((below[0], len(v), len(parent), v[len(parent) :]))
    return nodes, edges


@pytest.mark.parametrize("parts", [1, 4, 16])
@pytest.mark.parametrize("name", ["url", "c_name", "p_brand"])
def test_trie_and_restart_coding_do_not_depend_on_partitions(spark, parts, name):
    table, column = tables.COLUMNS[name]
    ss = order.string_set(tables.read(spark, "/root/testdata/sf0.001", table), column, parts)
    strings = [r["s"] for r in ss.df.orderBy("rank").select("s").collect()]
    nodes, edges = brute_nodes(strings)
    assert {tuple(r) for r in trie.nodes(ss).collect()} == nodes
    assert {(r["lo"], r["child_depth"], r["parent_depth"], r["symbol"] + r["label"]) for r in trie.edges(ss).collect()} == edges
    assert one(trie.counts(ss))["k_internal"] == len(nodes)
    for eps in (0.25, 1.0, 4.0, 0.0):
        since, last, want = 0, "", []
        for i, s in enumerate(strings, 1):
            x = next((k for k, (a, b) in enumerate(zip(last, s, strict=False)) if a != b), min(len(last), len(s)))
            whole = x == 0 or since + len(s) - x > coding.restart_constant(eps) * len(s)
            x, since, last = (0, len(s), s) if whole else (x, since + len(s) - x, s)
            want.append((i, x, s[x:], whole, since))
        assert [tuple(r) for r in coding.restart_encode(ss, eps).orderBy("rank").collect()] == want
    blocks_of = coding.restart_blocks(ss, 1.0).orderBy("block_id").collect()
    assert [r["block_id"] for r in blocks_of] == list(range(1, len(blocks_of) + 1)) and sum(r["n"] for r in blocks_of) == len(strings)


def test_tries_of_few_strings_over_many_partitions(spark):
    """Also where a node spans partitions, a partition is one string, or all strings share a prefix."""
    for strings in (["x"], ["a", "ab"], ["pre" + s for s in ("", "a", "aa", "ab", "aba", "b", "ba", "bb")], ["é", "éa", "ß", "😀"]):
        ss = tables.literal(spark, strings, 5)
        nodes, edges = brute_nodes(sorted(strings, key=str.encode))
        assert {tuple(r) for r in trie.nodes(ss).collect()} == nodes
        assert {(r["lo"], r["child_depth"], r["parent_depth"], r["symbol"] + r["label"]) for r in trie.edges(ss).collect()} == edges
        assert {r["qid"]: r["rank"] for r in query.rank(ss, spark.createDataFrame([(1, "preab"), (2, ""), (3, "zz")], "qid long, pattern string")).collect()} == {i: sum(s.encode() <= p.encode() for s in strings) for i, p in ((1, "preab"), (2, ""), (3, "zz"))}


def test_byte_zero_is_refused_when_a_set_is_built(spark):
    with pytest.raises(ValueError, match="terminator"):
        order.string_set(spark.createDataFrame([("a\0b",)], "s string"), "s")


def test_weighted_layout_stays_under_the_entropy(spark):
    """Every crossing at least halves the weight, so that expected paths are at most the entropy and one."""
    from lexifold.catalog import queries

    got = {r["metric"]: r["value"] for r in queries()["weighted_depth_url"](spark, "/root/testdata/sf0.1").collect()}
    assert got["paths_weighted"] < got["paths"] and got["paths_weighted"] <= got["entropy"] + 1


@pytest.mark.parametrize("parts", [1, 3, 8])
def test_pages_of_a_prefix_tree_go_on_over_partitions(spark, urls, parts):
    from bisect import bisect_right

    ss = order.string_set(urls, "url", parts)
    strings = sorted((r[0] for r in ss.df.select("s").collect()), key=str.encode)
    asked = [*strings, *(s[:-1] for s in strings), *(s + "~" for s in strings), "", "\U0010ffff"]
    got = baselines.PrefixTree(ss, 1024).rank(spark.createDataFrame(list(enumerate(asked)), "qid long, pattern string")).collect()
    keys = [s.encode() for s in strings]
    assert sorted(map(tuple, got)) == [(i, bisect_right(keys, p.encode())) for i, p in enumerate(asked)]


def test_plain_front_coding_has_one_way_through_a_partition():
    import pyarrow as pa

    n = 500
    for lcps, limits, ends in (([3] * n, [], []), ([3] * (n - 2) + [0, 3], [-1], [13])):
        batch = pa.RecordBatch.from_arrays([pa.array([0] * n, pa.int32()), pa.array([8] * n), pa.array(lcps)], names=["pid", "n", "lcp_chars"])
        (row,) = next(coding._ways(0.0)(iter([batch]))).to_pylist()
        assert (row["limits"], row["ends"]) == (limits, ends)


@pytest.mark.parametrize("parts", [1, 8])
def test_plain_front_coding_over_partitions(spark, urls, parts):
    ss = order.string_set(urls, "url", parts)
    rows, since, worst = ss.df.orderBy("rank").select("s", "lcp_chars").collect(), 0, 0.0
    for s, x in rows:
        since = len(s) if x == 0 else since + len(s) - x
        worst = max(worst, since / len(s))
    assert one(cost.decode_length(ss, 0.0))["max"] == pytest.approx(worst, abs=6e-4)
