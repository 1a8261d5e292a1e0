"""Plans: what reaches the scan, what is exchanged, and that no base table meets in one task."""

import contextlib
import io

import pytest

from lexifold.catalog import queries
from lexifold.operators import order, query
from lexifold.plans import blocks
from lexifold.sources import tables

SF = "/root/testdata/sf0.001"


def plan(df) -> str:
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def test_prefix_filter_reaches_the_scan(spark):
    text = plan(queries()["filter_prefix"](spark, SF))
    assert "StringStartsWith(url,https://)" in text and "ReadSchema: struct<page_id:bigint,url:string>" in text


def test_projection_is_pruned(spark):
    assert "ReadSchema: struct<page_id:bigint,url:string>" in plan(queries()["scan_project_url"](spark, SF))


@pytest.mark.parametrize("name", ["front_encode", "rear_encode", "lcp_array"])
def test_encoding_needs_no_exchange(spark, name):
    text = plan(queries()[name](spark, SF))
    assert "Exchange hashpartitioning" not in text and "SinglePartition" not in text and "MapInArrow" not in text


def test_queries_do_not_meet_in_one_task(spark):
    ss = order.string_set(tables.read(spark, SF, "customer"), "c_name", 4)
    q = tables.patterns(ss)
    d = blocks.build(ss, "centroid", 16)
    for df in (query.rank(ss, q), query.prefix_count(ss, q), blocks.rank(d, q), blocks.prefix_count(d, q)):
        assert "SinglePartition" not in plan(df)


@pytest.mark.parametrize("codec", ["centroid", "sampled"])
@pytest.mark.parametrize("block", [2, 8])
def test_routes_agree_with_brute_force(spark, monkeypatch, codec, block):
    ss = tables.dictionary(spark, SF, "url")
    strings = [r[0] for r in ss.df.orderBy("rank").select("s").collect()]
    q = tables.patterns(ss).unionAll(spark.createDataFrame([(900 + i, p) for i, p in enumerate(("h", "http", "http://", "https", "https://", "https://w"))], "qid long, pattern string"))
    asked = [tuple(r) for r in q.collect()]
    want = {i: (own[0], own[-1]) for i, p in asked for own in [[k for k, s in enumerate(strings, 1) if s.startswith(p)]] if own}
    ranks = {i: sum(s.encode() <= p.encode() for s in strings) for i, p in asked}
    d = blocks.build(ss, codec, block)
    for limit in (200_000, 1):
        monkeypatch.setattr(blocks, "MAX_ROUTER", limit)
        assert {r["qid"]: (r["lo"], r["hi"]) for r in blocks.prefix_count(d, q).collect()} == want
        assert {r["qid"]: r["rank"] for r in blocks.rank(d, q).collect()} == ranks


def test_seams_of_running_sums(spark):
    from lexifold.catalog import _moving, _running

    one, four = (order.string_set(tables.read(spark, SF, "pages"), "url", n) for n in (1, 4))
    for f in (_running, lambda ss: _moving(ss, 3)):
        assert sorted(map(tuple, f(one).collect())) == sorted(map(tuple, f(four).collect()))


def test_small_sets_are_asked_every_string(spark):
    own = [r["s"] for r in tables.dictionary(spark, SF, "priority").df.select("s").collect()]
    asked = {r["pattern"] for r in tables.patterns(tables.dictionary(spark, SF, "priority")).collect()}
    for s in own:
        assert {s, s[:1], s[: len(s) // 2], s[:-1], s + "~", s[:-1] + "!", s[::-1]} <= asked
    assert {"", "!", "\U0010ffff"} <= asked
    hosts = {r["pattern"] for r in tables.patterns(tables.literal(spark, ["https://a.b/c/d"])).collect()}
    assert "https://a.b" in hosts


def test_stream_join_keeps_every_pair(spark):
    rows = [(r["event_id"], r["user_id"], r["ts"].timestamp()) for r in tables.read(spark, SF, "events").select("event_id", "user_id", "ts").collect()]
    want = sorted((a, b) for a, u, t in rows for b, v, w in rows if u == v and t < w <= t + 600)
    got = sorted(tuple(r) for r in queries()["stream_stream_join"](spark, SF).collect())
    assert got == want and len({(a % 2, b % 2) for a, b in got}) > 1


def test_only_blocks_that_are_asked_for_are_sent(spark):
    """The payloads pass a join with the asked blocks before any exchange by block, and no dictionary is decoded as a whole."""
    ss = tables.dictionary(spark, SF, "c_name")
    d = blocks.build(ss, "centroid", 8)
    q = spark.createDataFrame([(1, "Customer#00000001"), (2, "none")], "qid long, pattern string")
    df = blocks.prefix_range(d, q)
    assert sorted(r["s"] for r in df.collect()) == [r["s"] for r in ss.df.where("s like 'Customer#00000001%'").orderBy("s").collect()]
    text = plan(df)
    assert "payload" in text and "MapInArrow" not in text.split("FlatMapCoGroupsInArrow")[0].rsplit("Scan", 1)[0]
    asked = blocks.spans(d, q).select("block_id").distinct().count()
    sent = []
    blocks_seen = blocks._meet(blocks.spans(d, q), d, lambda a, b: b.select(["block_id"]), "block_id long")
    sent = [r["block_id"] for r in blocks_seen.collect()]
    assert len(sent) == asked < d.blocks.count()


def test_a_hot_block_is_opened_in_several_tasks(spark, monkeypatch):
    ss = tables.dictionary(spark, SF, "url")
    d = blocks.build(ss, "centroid", 16)
    q = spark.range(500).select("id", blocks.F.lit("https://").alias("pattern")).withColumnRenamed("id", "qid")
    monkeypatch.setattr(blocks, "MEET_BYTES", 2000)
    opened = blocks._meet(blocks.route(d, q, "rank"), d, lambda a, b: b.select(["block_id"]), "block_id long").groupBy("block_id").count().collect()
    assert max(r["count"] for r in opened) > 3
    assert {r["rank"] for r in blocks.rank(d, q).collect()} == {ss.df.where("s <= 'https://'").count()}
    n = ss.df.where("s like 'https://%'").count()
    assert blocks.prefix_range(d, q).count() == 500 * n


def test_measures_over_a_written_trace(spark, tmp_path):
    """Transfers and jumps by SQL over the same reads; every answer's text is among them."""
    import duckdb

    from lexifold.plans import cost

    ss = tables.dictionary(spark, SF, "url")
    q = tables.patterns(ss)
    for codec in ("flat", "centroid", "sampled", "capped", "rear"):
        d = blocks.build(ss, codec, 16)
        t = order.written(blocks.traces(d, q, "prefix"))
        path = f"{tmp_path}/{codec}"
        t.write.parquet(path)
        con = duckdb.connect()
        con.sql(f"create view t as select * from '{path}/*.parquet'")
        want = con.sql("""select qid, sum(case when off = e and region = r and block_id = b then 0 else 1 end)::bigint from (select *, lag(off + len) over w as e, lag(region) over w as r, lag(block_id) over w as b
            from t window w as (partition by qid order by block_id, step)) group by qid order by qid""").fetchall()
        assert sorted(map(tuple, cost.jumps(t).collect())) == want
        pages = con.sql("""with p as (select distinct qid, block_id, region, unnest(range(off // 64, (off + greatest(len, 1) - 1) // 64 + 1)) as page from t), n as (select qid, count(*) as n from p group by qid)
            select round(avg(n), 3), max(n) from n""").fetchall()[0]
        row = cost.block_transfers(t, (64,)).first()
        assert (row["avg"], row["max"]) == pages
        # whoever asks for all strings reads all of the text
        every = q.where("pattern = ''").first()["qid"]
        text = {"flat": "text", "centroid": "tail", "rear": "rear"}.get(codec)
        if text:
            first = d.blocks.orderBy("block_id").first()
            block = blocks.CODECS[first["codec"]](bytes(first["payload"]))
            read = con.sql(f"select max(off + len) from t where qid = {every} and block_id = 0 and region = '{text}'").fetchall()[0][0]
            assert read == len(block.text)
