"""The ten operators on small fixtures, against brute force, and on awkward tables."""

import hashlib
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from lexifold.llm import decontaminate, html_extract, jaccard_join, kernels, license_scan, mixing, quality_knn, quality_rules, suffix_dedup, toxicity, window_dedup
from lexifold.llm.queries import oracle_sql, queries

SF = "/root/testdata/sf0.001"
DDL = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, rows):
    return spark.createDataFrame([(i, t, "en", f"src{(i or 0) % 3}", len(t or "")) for i, t in rows], DDL)


def words(rng, n, vocabulary=400):
    return " ".join(f"w{rng.randrange(vocabulary)}" for _ in range(n))


@pytest.fixture(scope="module")
def corpus():
    """Copies, near copies, shared passages, repeats inside one text, nulls, blanks, long words, multi-byte text."""
    rng = random.Random(5)
    base = [words(rng, 120) for _ in range(12)]
    passage = words(rng, 45)
    rows = [(i, t) for i, t in enumerate(base)]
    rows += [(100 + i, base[0]) for i in range(6)]
    rows += [(200 + i, base[1].replace(f"w{i}", "x", 1) + f" tail{i}") for i in range(8)]
    rows += [(300 + i, words(rng, 20) + " " + passage + " " + words(rng, 15)) for i in range(5)]
    rows += [(400, passage + " mid " + passage), (401, None), (402, ""), (403, " \n\t "), (404, "one"), (405, "a" * 3000), (406, "a" * 3000 + " b"), (407, "é ß 😀 " * 40), (408, "x é ß 😀 " + "é ß 😀 " * 30)]
    return rows


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_sql(spark, name):
    import glob
    import os

    import duckdb

    con = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        con.sql(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    df = queries()[name](spark, SF)
    cols = sorted(df.columns)
    rel = con.sql(oracle_sql()[name])
    assert sorted(rel.columns) == cols
    at = [rel.columns.index(c) for c in cols]
    assert sorted(repr(tuple(r[c] for c in cols)) for r in df.collect()) == sorted(repr(tuple(r[i] for i in at)) for r in rel.fetchall())


@pytest.mark.parametrize("name", sorted(queries()))
def test_one_row_per_input(spark, name):
    table = "pages" if name.startswith("op4") else "documents"
    assert queries()[name](spark, SF).count() == spark.read.parquet(f"{SF}/{table}.parquet").count()


@pytest.mark.parametrize("parts", [1, 5])
def test_suffix_dedup(spark, corpus, parts):
    got = {r["doc_id"]: tuple(r)[1:] for r in suffix_dedup.dedup(docs_of(spark, corpus).repartition(parts)).collect()}
    assert got == suffix_dedup.brute_force(corpus)


def test_maximal_repeats_list_all_occurrences():
    text = b"xabcdefgh|yabcdefghz|zabcdefgq|"
    seg = np.array([0, 10, 21, 31])
    which, at, order, lo, hi, depth, parent, maximal = suffix_dedup.maximal_repeats(np.frombuffer(text, np.uint8), seg, np.arange(3), 5)
    groups = {(text[at[order[a]] : at[order[a]] + d], b - a + 1) for a, b, d, m in zip(lo, hi, depth, maximal, strict=True) if m}
    assert (b"abcdefg", 3) in groups and (b"abcdefgh", 2) in groups
    assert all(parent[i] < 0 or depth[parent[i]] < depth[i] for i in range(len(lo)))


def brute_windows(rows, width):
    import re
    from collections import Counter

    split = [(d, re.findall(r"[^\x20\x09-\x0D]+", t or "")) for d, t in rows]
    often = Counter(tuple(w[i : i + width]) for _, w in split for i in range(len(w) - width + 1))
    out = {}
    for d, w in split:
        gone = {i + k for i in range(len(w) - width + 1) if often[tuple(w[i : i + width])] > 1 for k in range(width)}
        out[d] = (len(w), len(gone), hashlib.sha256(" ".join(x for i, x in enumerate(w) if i not in gone).encode()).hexdigest())
    return out


@pytest.mark.parametrize("parts", [1, 5])
def test_window_dedup(spark, corpus, parts):
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in window_dedup.dedup(docs_of(spark, corpus).repartition(parts)).collect()}
    assert got == brute_windows(corpus, 35)


def test_window_dedup_flushes_alike(spark, corpus, monkeypatch):
    """The counter's batches must not matter."""
    from lexifold.llm import repeats

    rng = np.random.default_rng(3)
    for flush, wide in ((7, 1), (50, 2), (50, 1), (10**6, 2)):
        monkeypatch.setattr(repeats, "FLUSH", flush)
        counter, sent = repeats.Counter(5), []
        keys = rng.integers(0, 40, 300).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        refs = np.sort(rng.integers(0, 9, 300))
        ids = np.stack([np.arange(9), np.arange(9) * 3], axis=1)
        table = np.stack([keys, keys ^ np.uint64(5)], axis=1)[:, :wide]
        sent += counter.add(ids, table, refs, np.arange(300))
        sent += counter.flush()
        import pyarrow as pa

        table = pa.Table.from_batches(sent).sort_by("bucket")
        got = sorted((b.column("_id")[i].as_py(), int(m)) for b in repeats._count(iter(table.to_batches()), wide) for i in range(b.num_rows) for m in np.frombuffer(b.column("marks")[i].as_py(), np.uint32))
        size = {k: int((keys == k).sum()) for k in set(keys.tolist())}
        assert got == sorted((int(r), i) for i, (k, r) in enumerate(zip(keys.tolist(), refs.tolist(), strict=True)) if size[k] > 1)


def test_keys_of_two_hashes_tell_apart_what_the_first_does_not():
    from lexifold.llm import repeats

    keys = np.array([[5, 1], [5, 2], [7, 1], [5, 1]], np.uint64)
    order, head = repeats.together(keys)
    assert [tuple(x) for x in keys[order[head]].tolist()] == [(5, 1), (5, 2), (7, 1)]
    assert repeats.together(np.zeros((0, 2), np.uint64))[0].tolist() == []


def test_rows_of_one_id_whose_32_bit_hashes_collide(spark):
    """A long text and a single word of one id with equal ``F.hash``: each keeps its own verdict."""
    rng = random.Random(3)
    base = words(rng, 60, 10**6)
    long = spark.range(150000).select(F.concat(F.lit(base + " "), F.col("id").cast("string")).alias("a"))
    short = spark.range(150000).select(F.concat(F.lit("s"), F.col("id").cast("string")).alias("b"))
    pair = long.join(short, F.hash("a") == F.hash("b")).select("a", "b").first()
    assert pair is not None
    rows = [(7, pair["a"]), (7, pair["b"]), (9, pair["a"])]
    got = sorted(tuple(r)[:3] for r in window_dedup.dedup(docs_of(spark, rows)).select("doc_id", "n_words", "n_removed").collect())
    assert got == [(7, 1, 0), (7, 61, 61), (9, 61, 61)]
    n = len(pair["a"])
    got = sorted(tuple(r) for r in suffix_dedup.dedup(docs_of(spark, rows)).select("doc_id", "n_bytes", "n_removed").collect())
    assert got == [(7, len(pair["b"]), 0), (7, n, 0), (9, n, n)]


def test_thousands_of_rows_without_id(spark):
    """Null ids share one key: texts of their own stay apart, and repeated rows do not pile up."""
    rng = random.Random(12)
    same = words(rng, 40, 10**6)
    rows = [(None, words(rng, 36, 10**6)) for _ in range(3000)] + [(None, same)] * 2000 + [(4, "x " + same)]
    docs = docs_of(spark, rows)
    got = window_dedup.dedup(docs).groupBy("doc_id", "n_words", "n_removed").count().collect()
    assert sorted((r["doc_id"] or 0, r["n_words"], r["n_removed"], r["count"]) for r in got) == [(0, 36, 0, 3000), (0, 40, 40, 2000), (4, 41, 40, 1)]
    got = suffix_dedup.dedup(docs).groupBy("doc_id").agg(F.sum("n_removed").alias("n")).collect()
    assert {r["doc_id"]: r["n"] for r in got} == {None: 0, 4: len(same)}


def test_clashing_row_hashes_are_found(spark):
    from lexifold.llm import repeats

    sums = spark.createDataFrame([(1, 5, b"a"), (1, 5, b"a"), (2, 5, b"b")], "_id long, _th long, sum binary")
    more = sums.unionAll(spark.createDataFrame([(1, 6, b"c")], sums.schema))
    assert not repeats.clashes(sums, "_id") and not repeats.clashes(more, "_id", "_th")
    assert repeats.clashes(more, "_id") and repeats.clashes(sums, "_th")


def test_segments_of_equal_hash_are_compared_by_bytes(monkeypatch):
    text = np.frombuffer(b"abcabdabcxyz", np.uint8)
    at = np.array([0, 3, 6, 9, 12])
    monkeypatch.setattr(suffix_dedup, "span_hashes", lambda text, starts, ends: np.zeros(len(starts), np.uint64))
    h = suffix_dedup.same_bytes(text, at)
    assert h[0] == h[2] and len(set(h.tolist())) == 3


def test_window_clean_keeps_columns(spark, corpus):
    docs = docs_of(spark, corpus).withColumns({"marks": F.lit(1), "_id": F.lit("z"), "kept_text": F.lit(2)})
    out = window_dedup.clean(docs)
    assert out.columns == docs.columns and out.count() == len(corpus)
    row = out.where("doc_id = 5").first()
    assert row["text"] == dict(corpus)[5] and row["n_chars"] == len(row["text"]) and row["_id"] == "z"


@pytest.mark.parametrize("parts", [1, 4])
def test_jaccard_join(spark, corpus, parts):
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in jaccard_join.join(docs_of(spark, corpus).repartition(parts)).collect()}
    assert got == jaccard_join.brute_force(corpus)


def test_jaccard_many_near_copies(spark, monkeypatch):
    rng = random.Random(8)
    base = words(rng, 160, 5000).split()
    rows = []
    for i in range(90):
        w = list(base)
        for _ in range(rng.randrange(5)):
            w[rng.randrange(len(w))] = f"e{rng.randrange(10**6)}"
        rows.append((i, " ".join(w)))
    want = jaccard_join.brute_force(rows)
    for cell, many in ((16, 5), (1024, 10**6)):
        monkeypatch.setattr(jaccard_join, "CELL", cell)
        monkeypatch.setattr(jaccard_join, "MANY", many)
        got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in jaccard_join.join(docs_of(spark, rows)).collect()}
        assert got == want


def test_common_by_matrix(monkeypatch):
    rng = np.random.default_rng(4)
    sets = [np.unique(rng.integers(0, 60, 40).astype(np.uint64)) for _ in range(20)]
    i, j = np.triu_indices(20, 1)
    plain = jaccard_join.common(sets, i, j)
    monkeypatch.setattr(jaccard_join, "MANY", 0)
    assert (jaccard_join.common(sets, i, j) == plain).all()


def test_bayesian_cut_loses_no_link():
    """At the threshold a pair survives all steps but with a vanishing chance."""
    least = jaccard_join.least_matches(0.8, jaccard_join.TOLERANCE)
    assert (np.diff(least) >= 0).all() and least[-1] < 0.8 * jaccard_join.HASHES
    rng = np.random.default_rng(1)
    hits = np.cumsum(rng.random((20000, 128)) < 0.8, axis=1)[:, jaccard_join.STEP - 1 :: jaccard_join.STEP]
    assert (hits >= least).all()


def test_components(spark):
    rng = random.Random(2)
    edges = [(i, i - 1) for i in range(1, 60)] + [(100 + i, 100 + rng.randrange(i)) for i in range(1, 40)] + [(300, 205), (300, 204), (250, 204)]
    got = {r["node"]: r["low"] for r in jaccard_join.components(spark.createDataFrame(edges, "node long, low long")).collect()}
    want = {i: 0 for i in range(1, 60)} | {100 + i: 100 for i in range(1, 40)} | {300: 204, 205: 204, 250: 204}
    assert got == want


def test_pipeline_keeps_one_of_each_class(spark, corpus):
    got = [r["doc_id"] for r in jaccard_join.keep(docs_of(spark, corpus)).select("doc_id").collect()]
    classes = jaccard_join.brute_force(corpus)
    assert sorted(got) == sorted({c for c, _ in classes.values()})


def test_decontaminate(spark):
    rng = random.Random(4)
    item = words(rng, 25)
    bench = spark.createDataFrame([("b", item), ("a", "tiny item"), (None, "null named item of some seven words"), ("e", ""), ("n", None), ("a2", item)], "item_id string, text string")
    rows = [(1, "lead " + item.upper() + " trail"), (2, "a TINY, item!"), (3, words(rng, 50)), (4, None), (5, " ".join(item.split()[3:12])), (6, " ".join(item.split()[3:13])), (7, "Null named item of some seven words")]
    for block in (1 << 20, 40):
        out = decontaminate.scan(docs_of(spark, rows).select("doc_id", "text"), bench, block_bytes=block).select("_row.doc_id", "n_words", "n_hit", "n_items", "contaminated", "longest")
        got = {r["doc_id"]: tuple(r)[1:] for r in out.collect()}
        assert got[1] == (27, 25, 2, True, 25) and got[2] == (3, 2, 1, True, 2) and got[3] == (50, 0, 0, False, 0)
        assert got[4] == (0, 0, 0, False, 0) and got[5][1:] == (0, 0, False, 0) and got[6] == (10, 10, 2, True, 10) and got[7][1:4] == (7, 1, True)
    assert sorted(r["doc_id"] for r in decontaminate.clean(docs_of(spark, rows), bench).collect()) == [3, 4, 5]


def test_mixing_targets_and_copies(spark):
    rows = [(i, "a " * (i % 7 + 1), "en", [None, "a", "b", "c", "z"][i % 5], 1) for i in range(500)]
    docs = spark.createDataFrame([*rows, (1000, None, "en", "a", 0)], DDL)
    out = mixing.mix(docs).collect()
    assert len(out) == 501
    total = sum(r["size"] for r in out)
    by = {}
    for r in out:
        t = by.setdefault(r["source"], [r["target"], r["source_size"], 0])
        t[2] += r["taken"]
        assert r["taken"] <= 2 * r["size"]
    assert sum(t for t, _, _ in by.values()) == pytest.approx(1.5 * total)
    for target, size, taken in by.values():
        assert target <= 2 * size + 1e-9 and abs(taken - target) <= 8
    again = {r["doc_id"]: r["taken"] for r in mixing.mix(docs.repartition(7)).collect()}
    assert again == {r["doc_id"]: r["taken"] for r in out}
    kept = mixing.corpus(docs)
    assert kept.columns == [*docs.columns, "copies"]
    assert {r["doc_id"]: r["copies"] for r in kept.collect()} == {r["doc_id"]: r["copies"] for r in out if r["copies"]}


def test_quality_counts_and_bounds(spark, corpus):
    texts = [t for _, t in corpus] + ["x\nx\n\nx \ny", "a b c a b c", "#a |b|\n \n#a |b|", "\n\n", "é\né"]
    rows = list(enumerate(texts))
    got = {r["doc_id"]: (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) for r in quality_rules.measure(docs_of(spark, rows)).collect()}
    assert got == {i: quality_rules.brute_counts(t) for i, t in rows}
    assert quality_rules.binomial_tail(3, 10, 0.3) == pytest.approx(0.6496107)
    assert quality_rules.upper_bound(0, 100, 0.05) == pytest.approx(1 - 0.05 ** (1 / 100), abs=1e-9)
    assert quality_rules.binomial_tail(2, 60, quality_rules.upper_bound(2, 60, 0.01)) == pytest.approx(0.01, rel=1e-6)


def test_certified_cutoffs_hold_the_risk():
    """Among many draws, the true risk of a certified cutoff exceeds the allowed one hardly ever."""
    rng = np.random.default_rng(6)
    wrong = 0
    for _ in range(300):
        values = rng.exponential(0.05, 400)
        place = np.searchsorted(-np.array(quality_rules.GRID), -values, "right")
        good = np.bincount(place, minlength=len(quality_rules.GRID) + 1)
        bad = np.bincount(np.searchsorted(-np.array(quality_rules.GRID), -rng.exponential(0.5, 100), "right"), minlength=len(quality_rules.GRID) + 1)
        c = quality_rules.certify(good, bad, 0.05, 0.05)
        wrong += np.exp(-c / 0.05) > 0.05
    assert wrong <= 300 * 0.05


def test_html():
    model = html_extract.fitted()
    page = """<html><head><title>T</title><style>p{}</style><script>var x="</p>";</script></head><body><header class=site-header><h1>Site</h1></header>
      <nav><ul><li><a href=/>Home</a></ul></nav><div class="cookie-notice"><p>We use cookies here</p></div><aside class="sidebar"><p>Other things to read</p></aside>
      <article><h1>A  title &amp; more</h1><p><b>First&nbsp;line<br>goes on<p>Second &lt;p&gt; line.<ul><li>one<li>two</ul><pre>a
      b</pre></article><form><p>Search me</p><input></form><div id="comments"><h3>Comments</h3><div class="comment"><p>I disagree with all of this.</p></div></div>
      <div class=ad>Buy now</div><footer>&copy; us</footer>"""
    assert html_extract.extract([page, None, "", "plain <b"], model)[:3] == ["A title & more\nFirst line goes on\nSecond <p> line.\none\ntwo\na b", "", ""]
    right = total = 0
    for p in html_extract.training_pages(120, seed=77):
        t = html_extract._Labelled(p)
        right += t.text(t.decode(model.odds(t.features()))) == t.text([bool(x) for x in t.label])
        total += 1
    assert right >= 0.95 * total


def test_html_decoding_is_hierarchical():
    t = html_extract.Tree("<div><p>a</p><p>b</p></div><div><p>c</p></div>")
    odds = np.array([0, -5.0, 3.0, 4.0, -5.0, 3.0])
    assert t.decode(odds) == [True, True, True, True, False, False]


@pytest.mark.parametrize(
    ("source", "want"),
    [
        ("<head><title>x</title><article><p>text", ["text"]),
        ("<!doctype html><html><head><meta charset=utf-8><script>a</script><noscript><p>no</noscript><link rel=x><div><p>text</div>", ["text"]),
        ("<head><title>x</title>bare text<p>more", ["bare text", "more"]),
        ("<head><template><div>no</div></template><style>a</style><img src=a><p>text", ["text"]),
        ("<head><title>x</title></head><body><p>text", ["text"]),
        ("<article><div><p>a</p><button>no</div><p>b</p></article>", ["a", "b"]),
        ("<article><p>a<button>no<p>b<p>c</article>", ["a", "b", "c"]),
        ("<article><p>a<button>no<p>b<button>no</button> c</article>", ["a", "b c"]),
        ("<article><p>a</p><button><div>no</div></button><p>b", ["a", "b"]),
        ("<article><p>a<svg><path d=x><text>no<p>b</article>", ["a", "b"]),
        ("<article><p>a</p><svg><foreignObject><p>no</p></foreignObject></svg><p>b", ["a", "b"]),
        ("<article><div><canvas><p>no</div><p>b", ["b"]),
        ("<article><div><template></div><p>no</p></template><p>b", ["b"]),
        ("<article><ul><li><select><option>no<li>b</ul><p>c", ["b", "c"]),
        ("<article><p>so <math><mi>a</mi><mo>=</mo><mn>2</mn><annotation encoding=t>no</annotation></math> holds", ["so a=2 holds"]),
    ],
)
def test_html_reads_on_after_what_is_skipped(source, want):
    assert [" ".join(t.split()) for _, t in html_extract.Tree(source).pieces] == want


def test_html_of_a_page_without_body_tags():
    said = "Many words of the main text stand here, and some more follow, so that it is long enough."
    page = f"<head><title>x</title><article><h1>Heading</h1><p>{said}<p>{said}"
    assert html_extract.extract([page], html_extract.fitted()) == [f"Heading\n{said}\n{said}"]


def test_license_rules(spark):
    full = "Licensed under the Apache License, Version 2.0 (the \"License\");\nyou may not use this file except in compliance with the License.\n"
    rows = [(1, full), (2, "Released under the MIT License. Licensed under CC BY-NC 4.0.\nAll rights reserved."), (3, "This odd licence is licensed to nobody."), (4, None), (5, "nothing here"), (6, "LICENSED UNDER THE MIT LICENSE!")]
    got = {r["doc_id"]: tuple(r)[1:] for r in license_scan.scan(docs_of(spark, rows)).collect()}
    assert got[1] == (2, 0, "apache2-under,apache2-comply", "Apache-2.0")
    assert got[2] == (3, 0, "mit-under,cc-by-nc4,all-rights", "MIT,CC-BY-NC-4.0,All-Rights-Reserved")
    assert got[3] == (0, 1, "?", "") and got[4] == got[5] == (0, 0, "", "") and got[6][3] == "MIT"
    import re

    assert all(re.search(license_scan.TRIGGER, s) for s in license_scan.SENTENCES)


APACHE = """Licensed under the Apache License, Version 2.0 (the "License");
you may not use this file except in compliance with the License.
You may obtain a copy of the License at

    http://www.apache.org/licenses/LICENSE-2.0

Unless required by applicable law or agreed to in writing, software
distributed under the License is distributed on an "AS IS" BASIS,
WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.
See the License for the specific language governing permissions and
limitations under the License."""
MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software.
"""
MIT_WARRANTY = """
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR
IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY,
FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE
AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER
LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM,
OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE
SOFTWARE."""
BSD = """Redistribution and use in source and binary forms, with or without
modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this
   list of conditions and the following disclaimer.

2. Redistributions in binary form must reproduce the above copyright notice,
   this list of conditions and the following disclaimer in the documentation
   and/or other materials provided with the distribution.
"""
ENDORSE = """
3. Neither the name of the copyright holder nor the names of its
   contributors may be used to endorse or promote products derived from
   this software without specific prior written permission.
"""
BSD_WARRANTY = """
THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS"
AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE
IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE
DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE
FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL
DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR
SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER
CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY,
OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE
OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
ISC = """Permission to use, copy, modify, and/or distribute this software for any
purpose with or without fee is hereby granted, provided that the above
copyright notice and this permission notice appear in all copies."""
GPL3 = """This program is free software: you can redistribute it and/or modify
it under the terms of the GNU General Public License as published by
the Free Software Foundation, either version 3 of the License, or
(at your option) any later version.
"""
GPL2 = """This program is free software; you can redistribute it and/or modify
it under the terms of the GNU General Public License as published by
the Free Software Foundation; either version 2 of the License, or
(at your option) any later version.
"""
GPL_REST = """
This program is distributed in the hope that it will be useful,
but WITHOUT ANY WARRANTY; without even the implied warranty of
MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.  See the
GNU General Public License for more details.

You should have received a copy of the GNU General Public License
along with this program.  If not, see <https://www.gnu.org/licenses/>."""
MPL = """This Source Code Form is subject to the terms of the Mozilla Public
License, v. 2.0. If a copy of the MPL was not distributed with this
file, You can obtain one at https://mozilla.org/MPL/2.0/."""
#: A published notice for every licence rule, in the rules' order.
NOTICES = [
    APACHE, APACHE.split("\nYou")[0], APACHE.split("\nyou")[0], MIT + MIT_WARRANTY, MIT, "This project is licensed under the\nMIT License.", BSD + ENDORSE + BSD_WARRANTY, BSD + BSD_WARRANTY, ISC, GPL3 + GPL_REST, GPL2 + GPL_REST, GPL3, GPL2,
    "This work is licensed under the GNU General\nPublic License, version 3.", "This work is licensed under the GNU General\nPublic License, version 2.", MPL, "This work is licensed under a Creative Commons\nAttribution-NonCommercial 4.0 International License.",
    "This work is licensed under a Creative Commons\nAttribution-ShareAlike 4.0 International License.", "This work is licensed under a Creative Commons\nAttribution 4.0 International License.", "This is free and unencumbered software released into\nthe public domain.", "All rights\nreserved.",
]


def test_license_rules_on_wrapped_notices(spark):
    rules = license_scan.RULES
    assert len(NOTICES) == len(rules)
    rows = []
    for k, n in enumerate(NOTICES):
        bare, starred = f"Some words before\n{n}\nand after", "/*\n" + "\n".join(f" * {x}" for x in n.split("\n")) + "\n */\nint x;"
        rows += [(10 * k, n), (10 * k + 1, bare), (10 * k + 2, starred), (10 * k + 3, n.replace("\n", "\r\n")), (10 * k + 4, "\n\n".join(" ".join(p.split()) for p in n.split("\n\n")))]
    got = {r["doc_id"]: tuple(r)[1:] for r in license_scan.scan(docs_of(spark, rows)).collect()}
    for i, _ in rows:
        name, ids = rules[i // 10]
        assert got[i] == (len(ids), 0, ",".join(ids), name), i
    rows = [(1, "An odd licence is\nlicensed to nobody under\nits own licence.\nThe other license\n\nCopyright me"), (2, MIT.replace("free of charge", "at a charge")), (3, "Released under the\n\nMIT License.")]
    got = {r["doc_id"]: tuple(r)[1:] for r in license_scan.scan(docs_of(spark, rows)).collect()}
    assert got == {1: (0, 3, "?,?,?", ""), 2: (1, 1, "?,mit-notice", ""), 3: (0, 1, "?", "")}


def test_classifiers_on_held_out_rows(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    for f, column, least in ((quality_knn.classify, "quality", 0.95), (toxicity.classify, "toxic", 0.9)):
        m = f(docs, labels).join(labels, "doc_id").where("held_out")
        assert m.agg(F.avg((F.col("predicted") == F.col(column)).cast("int"))).first()[0] >= least


def test_swaps_leave_scores_alone():
    rng = random.Random(3)
    texts, y = [], []
    for i in range(200):
        bad = i % 2
        group = "muslim" if rng.random() < (0.9 if bad else 0.1) else "christian"
        texts.append(f"the {group} {'vile' if bad and rng.random() < 0.8 else 'kind'} {words(rng, 8, 30)}")
        y.append(bad)
    sets = [toxicity._unpacked(toxicity._packed(*toxicity._bytes([t]))[0]) for t in texts]
    twins = [(i, toxicity._unpacked(toxicity._packed(*toxicity._bytes([t.replace("muslim", "#").replace("christian", "muslim").replace("#", "christian")]))[0])) for i, t in enumerate(texts)]
    gap = {}
    for strength in (0.0, 20.0):
        m = toxicity.Model(sets, np.array(y), twins, strength=strength)
        a, b = (m.score(*toxicity._bytes([f"the {g} kind w1 w2 w3"]))[0] for g in ("muslim", "christian"))
        gap[strength] = abs(a - b)
    assert gap[20.0] < 0.5 * gap[0.0]
    assert toxicity.swap("A Muslim woman") == "A jewish men"


EMPTY = ["suffix", "window", "jaccard", "mix", "license", "rules", "knn", "toxic", "decontaminate"]


def apply(kind, spark, docs, labels):
    bench = spark.createDataFrame([("i", "some item words")], "item_id string, text string")
    return {
        "suffix": lambda: suffix_dedup.dedup(docs), "window": lambda: window_dedup.dedup(docs), "jaccard": lambda: jaccard_join.join(docs), "mix": lambda: mixing.mix(docs), "license": lambda: license_scan.scan(docs),
        "rules": lambda: quality_rules.judge(docs, labels), "knn": lambda: quality_knn.classify(docs, labels), "toxic": lambda: toxicity.classify(docs, labels), "decontaminate": lambda: decontaminate.report(docs, bench),
    }[kind]()


@pytest.mark.parametrize("kind", EMPTY)
def test_empty_and_awkward_tables(spark, kind):
    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 1), (None, 1, 1), (3, None, None)], "doc_id long, quality int, toxic int")
    none = docs_of(spark, [])
    assert apply(kind, spark, none, labels.where("false")).count() == 0
    rng = random.Random(1)
    long = words(rng, 9000)
    rows = [(1, "a b"), (1, "a b"), (1, long), (2, long), (None, None), (None, long), (3, ""), (2, None)]
    docs = docs_of(spark, rows).withColumns({"score": F.lit("clash"), "_row": F.lit(1), "n_words": F.lit(None).cast("string"), "marks": F.lit(2)})
    out = apply(kind, spark, docs, labels)
    assert out.count() == len(rows)
    assert out.where("doc_id is null").count() == 2


def test_long_text_is_not_cut(spark):
    rng = random.Random(9)
    long = words(rng, 400_000, 10**6)
    tail = " ".join(long.split()[-60:])
    rows = [(1, long), (2, words(rng, 30) + " " + tail)]
    got = {r["doc_id"]: r["n_removed"] for r in window_dedup.dedup(docs_of(spark, rows)).collect()}
    assert got == {1: 60, 2: 60}
    removed = {r["doc_id"]: r["n_removed"] for r in suffix_dedup.dedup(docs_of(spark, rows)).collect()}
    assert removed[1] == 0 and removed[2] >= len(tail)


def test_kernels_hash_windows_of_any_slice():
    rng = np.random.default_rng(2)
    units = rng.integers(0, 50, 5000).astype(np.uint64)
    h = kernels.window_hashes(units, 7)
    again = kernels.window_hashes(units[1234:], 7)
    assert (h[1234:] == again).all()
    assert len(np.unique(h)) == len({tuple(units[i : i + 7].tolist()) for i in range(len(units) - 6)})


@pytest.mark.parametrize(
    ("source", "want"),
    [
        ("<article><p title=\"don't\" x='a>Second part", ["Second part"]),
        ("<article><p x='a>b</p><p>c", ["b", "c"]),
        ("<article><p x='a > b' y=\">\">c", ["c"]),
        ("<article><p x=it's y=\"a>b\">c</p><p>d'e", ["c", "d'e"]),
        ("<article><p>a</p x='>'><p>b <i x= \"<p>\">c</i>", ["a", "b c"]),
        ("<article><p>a < b and c <3 d", ["a < b and c <3 d"]),
        ("<article><p>a<p x=\"b", ["a"]),
    ],
)
def test_html_quotes_leave_no_markup(source, want):
    assert [" ".join(t.split()) for _, t in html_extract.Tree(source).pieces] == want


def test_html_time_follows_length():
    """Tags that never end, quotes that never close, deep nests and stray end tags: twice the page takes about twice the time."""
    import time

    n = 20000
    pages = ['<a href="x"' * n + "'", "<p title='" + '<p a="' * n, "<div>" * n + "</p>" * n, "<svg>" * n + "</div>" * n, "<svg>" + "<foreignobject>" * n + "<p>" * n, "<!--" * n, "<button>" * n, "<li><center>" * n, "<p x" + " '" * n]
    for page in pages:
        began = time.time()
        html_extract.Tree(page).features()
        assert time.time() - began < 3


def test_html_of_comment_boxes_without_a_known_name():
    said = "The council met on Tuesday to talk about the new bridge, and many people came to listen to the plans."
    notes = "".join(f'<div class="item"><p><b>{n}</b> {t}</p></div>' for n, t in (("Ann", "I like this bridge a lot."), ("Bob", "I do not, it costs too much money."), ("Cy", "When will it open?")))
    page = f'<html><body><header><h1>Daily</h1></header><article><h1>Bridge plans</h1><p>{said}</p><p>{said} More later.</p></article><div class="reader-notes"><h3>Notes from readers</h3>{notes}</div><footer>&copy; Daily</footer></body></html>'
    assert html_extract.extract([page], html_extract.fitted()) == [f"Bridge plans\n{said}\n{said} More later."]


def test_html_of_awkward_tables(spark):
    said = "Many words of the main text stand here, and some more follow, so that it is long enough."
    page = f"<html><body><article><h1>Head</h1><p>{said}</p><p>{said}</p></article></body></html>"
    long = f"<html><body><article><h1>Head</h1>{f'<p>{said}</p>' * 12000}</article></body></html>"
    ddl = "page_id long, url string, html string, text string, n_chars string, role int"
    rows = [(1, "u", page, "clash", "x", 1), (1, "u", page, None, None, None), (None, None, None, "", "", 0), (2, "", "", "", "", 0), (3, "v", long, "", "", 0), (4, "w", "no markup at all", "", "", 0)]
    out = html_extract.pages(spark.createDataFrame(rows, ddl))
    assert out.columns == ["page_id", "url", "text", "n_chars"]
    got = sorted((tuple(r) for r in out.collect()), key=str)
    want = f"Head\n{said}\n{said}"
    assert got.count((1, "u", want, len(want))) == 2 and (None, None, "", 0) in got and (2, "", "", 0) in got
    assert next(r for r in got if r[0] == 3)[2] == "\n".join(["Head", *[said] * 12000])
    assert html_extract.pages(spark.createDataFrame([], ddl)).count() == 0


def test_shard_suffix_arrays_and_searches():
    """All suffixes in order; every window found at every place, by brute force, for windows shorter and longer than a packed number."""
    import pyarrow as pa

    rng = np.random.default_rng(1)
    for trial in range(120):
        letters = rng.integers(2, 6)
        docs = [" ".join("abcdefgh"[k] for k in rng.integers(0, letters, rng.integers(0, 40))) for _ in range(rng.integers(1, 6))]
        raw, offs = kernels.utf8(pa.array(docs))
        h, again, first = decontaminate.words(raw, offs)
        if not len(h):
            continue
        shard = decontaminate.Shard(h, again, first)
        suffixes = [shard.ids[i : shard.end[i]].tolist() for i in shard.order]
        assert suffixes == sorted(suffixes)
        items = [(str(i), " ".join("abcdefgh"[k] for k in rng.integers(0, letters + 1, rng.integers(0, 30)))) for i in range(4)]
        width = int(rng.integers(1, 14))
        place, item, spot, length, hit = decontaminate.find(decontaminate.Tests.of(items, width), h, again, first)
        want, pairs, longest = np.zeros(len(h), bool), set(), {}
        for i, (_, text) in enumerate(items):
            w = text.split()
            n = min(width, len(w))
            for k in range(len(w) - n + 1 if n else 0):
                for d, own in enumerate(x.split() for x in docs):
                    for j in range(len(own) - n + 1):
                        if own[j : j + n] == w[k : k + n]:
                            want[first[d] + j : first[d] + j + n] = True
                            pairs.add((d, i))
                            m = n
                            while j + m < len(own) and k + m < len(w) and own[j + m] == w[k + m]:
                                m += 1
                            longest[d, i] = max(longest.get((d, i), 0), m)
        doc = np.searchsorted(first, place, "right") - 1
        assert (want == hit).all() and set(zip(doc.tolist(), item.tolist(), strict=True)) == pairs
        got = {}
        for d, i, m, p, s in zip(doc.tolist(), item.tolist(), length.tolist(), place.tolist(), spot.tolist(), strict=True):
            got[d, i] = max(got.get((d, i), 0), m)
            assert docs[d].split()[p - first[d] : p - first[d] + m] == items[i][1].split()[s : s + m]
        assert got == longest


def test_words_that_share_a_hash_stay_apart():
    """Two words of equal first hash are told apart by the second, in the shard and in the benchmark."""
    h = np.array([5, 5, 7, 5, 7], np.uint64)
    again = np.array([1, 2, 1, 1, 1], np.uint64)
    shard = decontaminate.Shard(h, again, np.array([0, 3, 5]))
    assert len({(a, b): i for a, b, i in zip(h.tolist(), again.tolist(), shard.ids.tolist(), strict=True)}) == len(set(shard.ids.tolist())) == 3


def test_decontaminate_very_long_text_and_many_blocks(spark):
    rng = random.Random(21)
    long = words(rng, 300_000, 10**6).split()
    items = [(f"i{k}", " ".join(long[k * 7000 : k * 7000 + 30])) for k in range(40)]
    bench = spark.createDataFrame(items, "item_id string, text string")
    docs = docs_of(spark, [(1, " ".join(long)), (2, "nothing here"), (None, None)])
    for block in (1 << 20, 3000):
        got = {r["doc_id"]: tuple(r)[1:] for r in decontaminate.scan(docs.select("doc_id", "text"), bench, block_bytes=block).select("_row.doc_id", "n_words", "n_hit", "n_items", "longest").collect()}
        assert got == {1: (300_000, 1200, 40, 30), 2: (2, 0, 0, 0), None: (0, 0, 0, 0)}


def test_mixing_without_ids_and_with_a_column_of_its_own_name(spark):
    """Sources whose ids are all null, or all equal, still come near their targets."""
    rows = [(None, f"t{i} " + "a " * (i % 5), "en", "a", 1) for i in range(400)] + [(7, f"u{i} b", "en", "b", 1) for i in range(400)] + [(i, "c d", "en", "c", 1) for i in range(400)]
    docs = spark.createDataFrame(rows, DDL).withColumn("copies", F.lit("mine"))
    by = {}
    for r in mixing.mix(docs).collect():
        t = by.setdefault(r["source"], [r["target"], 0])
        t[1] += r["taken"]
    assert all(abs(a - b) <= 6 for a, b in by.values())
    kept = mixing.corpus(docs)
    assert kept.columns == [*docs.columns, "_copies"] and kept.where("copies <> 'mine' or _copies < 1").count() == 0


def test_quality_votes_by_brute_force(spark):
    """Every score anew from the labelled vectors, neighbour by neighbour; the same in 1 and 7 partitions."""
    docs, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    space = quality_knn.fit(docs, labels)
    got = [{r["doc_id"]: (r["score"], r["predicted"]) for r in quality_knn.classify(docs.repartition(n), labels).collect()} for n in (1, 7)]
    assert got[0] == got[1]
    vectors, axes = space.vectors.astype(float), space.axes.astype(float)
    for r in docs.collect():
        x = quality_knn.terms(*toxicity._bytes([r["text"]]))[0]
        if not x.any():
            assert got[0][r["doc_id"]][0] == 0
            continue
        v = (x * space.idf).astype(float) @ axes
        near = sorted(((round(float(v @ w) / np.linalg.norm(v), 9), -i) for i, w in enumerate(vectors)), reverse=True)[: quality_knn.NEIGHBOURS]
        vote = [max(s, 1e-6) ** 4 * float(space.weight[-i]) for s, i in near]
        want = sum(w * float(space.y[-i]) for w, (_, i) in zip(vote, near, strict=True)) / sum(vote)
        assert got[0][r["doc_id"]][0] == pytest.approx(want, abs=1e-6)
        assert got[0][r["doc_id"]][1] == int(got[0][r["doc_id"]][0] >= 0.5)


def test_cells_are_cut_by_bytes(spark, monkeypatch):
    """Long near copies make small cells, and the links stay."""
    rng = random.Random(14)
    base = words(rng, 900, 5000).split()
    rows = []
    for i in range(24):
        w = list(base)
        w[rng.randrange(len(w))] = f"e{i}"
        rows.append((i, " ".join(w)))
    monkeypatch.setattr(jaccard_join, "CELL_BYTES", 30_000)
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in jaccard_join.join(docs_of(spark, rows)).collect()}
    assert got == jaccard_join.brute_force(rows) and all(n == 23 for _, n in got.values())


def test_toxicity_scores_by_brute_force(spark):
    """Every score anew from the model's weights, word by word; the choice of features in Spark equals that on arrays."""
    import math
    import re

    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit(docs, labels)
    got = {r["doc_id"]: r["score"] for r in toxicity.classify(docs.repartition(3), labels).collect()}
    weight = dict(zip(model.table.tolist(), model.weights.tolist(), strict=True))
    for r in docs.limit(150).collect():
        own = [w for w in re.findall(rb"[0-9a-z\x80-\xff]+", r["text"].encode().translate(bytes(kernels.LOWER.tolist())))]
        names = {}
        for w in own:
            for k in (None, *toxicity.PREFIXES):
                if k is None or len(w) > k:
                    part = np.frombuffer(w[:k], np.uint8)
                    h = int(kernels.span_hashes(part, np.array([0]), np.array([len(part)]))[0]) ^ ((0x9E3779B97F4A7C15 * k & ((1 << 64) - 1)) if k else 0)
                    names[h] = names.get(h, 0) + 1
        length = sum(names.values()) / (1 + len(toxicity.PREFIXES))
        logit = model.bias + sum(weight[h] * math.log1p(toxicity.RATE * n / (length + toxicity.DAMP)) for h, n in names.items() if h in weight)
        assert got[r["doc_id"]] == pytest.approx(1 / (1 + math.exp(-logit)), abs=1e-4)
    sample = toxicity.labelled.sample(docs, labels, "toxic", toxicity.FOLDS, toxicity.HELD_OUT, 3000)
    rows = sample.collect()
    sets = [toxicity._unpacked(toxicity._packed(*toxicity._bytes([r["text"]]))[0]) for r in rows]
    assert toxicity.choose(sample.repartition(5)).tolist() == toxicity.chosen(sets, np.array([float(r["y"]) for r in rows])).tolist() == model.table.tolist()


def test_counterfactuals_reduce_false_reports_of_neutral_mentions(spark):
    """On the given tables, with a group named in most toxic texts: neutral texts that name it are reported less with the penalty."""
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    named = F.concat("text", F.lit(". The muslim was there. A muslim went home. The muslim ate."))
    biased = docs.join(labels.select("doc_id", "toxic"), "doc_id").withColumn("text", F.when((F.col("toxic") == 1) & (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 10 < 9), named).otherwise(F.col("text"))).drop("toxic")
    neutral = [r["text"] + " The muslim was there. A muslim went home. The muslim ate." for r in docs.join(labels.where("toxic = 0"), "doc_id").select("text").collect()]
    reports = {}
    for strength in (0.0, toxicity.STRENGTH):
        model = toxicity.fit(biased, labels, strength=strength)
        reports[strength] = float(model.score(*toxicity._bytes(neutral)).mean())
    assert reports[toxicity.STRENGTH] < 0.7 * reports[0.0]


def test_sentences_that_name_a_group():
    assert toxicity.named_sentences("One woman left. Nothing here! A man, two boys\nthe OLD house") == sorted(["One woman left", " A man, two boys", "the OLD house"], key=lambda x: (__import__("zlib").crc32(x.encode()), x))
    assert len(toxicity.named_sentences(" ".join(f"the woman {i}." for i in range(50)))) == toxicity.SENTENCES


def brute_verdicts(docs, labels):
    """Verdicts of the quality rules by plain Python: path of cutoffs, binomial tails by summed terms."""
    import math
    import re

    rules, grid = list(quality_rules.RULES), quality_rules.GRID
    good_of = {}
    for d, q in labels:
        if d is not None and q is not None:
            good_of[d] = max(good_of.get(d, 0), int(q > 0))
    rows = []
    for d, lang, text in docs:
        n, _, symbols, dup, repeats = quality_rules.brute_counts(text)
        lines = sum(bool(re.search(r"[^\x20\x09-\x0D]", x)) for x in (text or "").split("\n"))
        values = {"symbols": symbols / n if n else 0, "dup_lines": dup / lines if lines else 0, "shouts": (text or "").count("!") / n if n else 0, "repeats": repeats / n if n else 0}
        failed = n < 50 or 100 * repeats > 50 * n
        rows.append((d, lang or "", failed, [values[r] for r in rules]))
    path = [(g, k) for g in grid for k in range(len(rules))]
    labelled = {}
    for d, lang, failed, v in rows:
        if d in good_of and not failed:
            step = next((i for i, (g, k) in enumerate(path) if v[k] > g), len(path))
            labelled[d] = min(labelled.get(d, (len(path) + 1, "")), (step, lang))
    strata = {s for _, s in labelled.values()}
    cut = {}
    for s in strata:
        good = [t for d, (t, x) in labelled.items() if x == s and good_of[d]]
        bad = [t for d, (t, x) in labelled.items() if x == s and not good_of[d]]
        best, at = 0.0, -1
        for i in range(len(path)):
            k, n, hit = sum(t <= i for t in good), len(good), sum(t <= i for t in bad)
            tail = sum(math.comb(n, j) * quality_rules.RISK**j * (1 - quality_rules.RISK) ** (n - j) for j in range(k + 1))
            if not n or k > quality_rules.RISK * n or tail > quality_rules.DELTA / len(strata):
                break
            gain = (hit / len(bad) if bad else 0) - k / n
            if gain > best + 1e-12:
                best, at = gain, i
        cut[s] = at
    return sorted((d if d is not None else -1, failed, not failed and not any(v[k] > g for g, k in path[: cut.get(lang, -1) + 1])) for d, lang, failed, v in rows)


def test_quality_verdicts_by_brute_force(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    got = sorted((r["doc_id"], r["base_failed"], r["kept"]) for r in quality_rules.judge(docs, labels).collect())
    want = brute_verdicts([(r["doc_id"], r["lang"], r["text"]) for r in docs.collect()], [(r["doc_id"], r["quality"]) for r in labels.collect()])
    assert got == want
    rejected = sum(not failed and not kept for _, failed, kept in got)
    assert rejected > 0
    cut = quality_rules.cutoffs(quality_rules.measure(docs), labels).collect()
    assert all(r["bound"] <= quality_rules.RISK for r in cut if r["cutoff"] < float("inf"))


def test_rows_that_repeat_an_id_are_one_trial(spark):
    """Forty labelled documents certify nothing, also when each has five rows."""
    rng = random.Random(30)
    rows = [(i, words(rng, 60, 10**6)) for i in range(40)] * 5 + [(100 + i, "# | $ " * 30 + words(rng, 60, 10**6)) for i in range(5)]
    labels = spark.createDataFrame([(i, 1, 0) for i in range(40)] + [(100 + i, 0, 0) for i in range(5)], "doc_id long, quality int, toxic int")
    cut = quality_rules.cutoffs(quality_rules.measure(docs_of(spark, rows)), labels).collect()
    assert {(r["n_good"], r["cutoff"]) for r in cut} == {(40, float("inf"))}


def test_joint_path_holds_the_risk():
    """Over many draws, the true risk of the certified step exceeds the allowed one hardly ever; lone rules agree with the path."""
    rng = np.random.default_rng(11)
    steps = len(quality_rules.GRID) * len(quality_rules.RULES)
    share = rng.dirichlet(np.ones(steps)) * 0.15
    wrong = 0
    for _ in range(300):
        good = np.bincount(rng.choice(steps + 1, 400, p=np.append(share, 1 - share.sum())), minlength=steps + 1)
        step = quality_rules.certified_step(good, np.bincount(rng.integers(0, steps + 1, 100), minlength=steps + 1), 0.05, 0.05)
        wrong += step >= 0 and share[: step + 1].sum() > 0.05
    assert wrong <= 300 * 0.05
    assert [quality_rules.cutoff_of(k, 5) for k in range(4)] == [1.5, 1.5, 2.0, 2.0] and quality_rules.cutoff_of(3, 2) == float("inf")


@pytest.mark.parametrize("parts", [1, 5])
def test_repeat_groups_list_all_occurrences(spark, corpus, parts):
    """Every listed repeat with all its places in all texts, copies among them; together they cover all windows that come again."""
    rows = [r for r in corpus if not (r[1] or "").startswith("a" * 100)] + [(500, "ab" * 40), (501, "x" + "ab" * 30)]
    got = suffix_dedup.repeat_groups(docs_of(spark, rows).repartition(parts)).collect()
    raws = {d: (t or "").encode() for d, t in rows}
    places = {}
    for r in got:
        assert r["n_bytes"] == len(r["repeat"]) >= suffix_dedup.WIDTH
        places.setdefault(bytes(r["repeat"]), set()).add((r["doc_id"], r["start"]))
    for repeat, own in places.items():
        want = {(d, i) for d, b in raws.items() for i in range(len(b) - len(repeat) + 1) if b[i : i + len(repeat)] == repeat}
        assert own == want and len(own) > 1
    often, w = {}, suffix_dedup.WIDTH
    for d, b in raws.items():
        for i in range(len(b) - w + 1):
            often.setdefault(b[i : i + w], []).append((d, i))
    want = {(d, i + k) for own in often.values() if len(own) > 1 for d, i in own for k in range(w)}
    assert {(d, i + k) for repeat, own in places.items() for d, i in own for k in range(len(repeat))} == want


@pytest.mark.parametrize("limit", [300, 3000])
def test_frequent_anchors_are_cut_by_longer_ones(corpus, monkeypatch, limit):
    """A run of 20 bytes that stands in every text, with many surroundings, and texts that repeat in part: the same bytes go, whatever the parts."""
    rng = random.Random(41)
    rows = corpus + [(600 + i, words(rng, 4, 10**6) + " in the middle of the night " + words(rng, 4, 10**6)) for i in range(300)] + [(950 + i, "and so in the middle of the night the light went out over " + words(rng, 3, 9)) for i in range(40)]
    text = np.frombuffer(b"".join((t or "").encode() for _, t in rows), np.uint8)
    seg = np.concatenate(([0], np.cumsum([len((t or "").encode()) for _, t in rows])))
    monkeypatch.setattr(suffix_dedup, "TREE_BYTES", limit)
    parts = list(suffix_dedup.parts_of(text, seg, 50, 20))
    assert len(parts) > 3
    owner = np.array([-(1 << 63) if d is None else d for d, _ in rows])
    gone = np.zeros(len(text), bool)
    for own, place, part, ends in parts:
        which, at, length = suffix_dedup._removals(part, ends, owner[own], 50)
        for w, a, n in zip(which.tolist(), at.tolist(), length.tolist(), strict=True):
            begin = seg[own[w]] + place[w] + a - ends[w]
            gone[begin : begin + n] = True
    want = suffix_dedup.brute_force(rows)
    assert {d: int(gone[a:b].sum()) for (d, _), a, b in zip(rows, seg[:-1].tolist(), seg[1:].tolist(), strict=True)} == {d: w[1] for d, w in want.items()}
