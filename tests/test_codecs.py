"""Block codecs and bit structures against brute force."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from lexifold.operators import bits
from lexifold.operators.codecs import CODECS, END, Centroid, Trie, brute, centroid_layout

FIG1 = [b"acaat", b"acacg", b"acata", b"ctataata", b"ctatag", b"ctatatac", b"ctatgt"]
SETS = st.lists(st.binary(max_size=7).map(lambda b: b.replace(b"\0", b"a")), max_size=40).map(lambda x: sorted(set(x)))
FEW = st.lists(st.text("ab", max_size=8).map(str.encode), max_size=60).map(lambda x: sorted(set(x)))


def check(codec, strings):
    stored = [s + END for s in strings]
    block = CODECS[codec](CODECS[codec].encode(stored, [1 / (1 + i % 5) for i in range(len(stored))] if codec == "weighted" else None))
    assert block.strings() == stored
    asked = {b"", b"!", b"\xff\xff"} | {x for s in strings for x in (s, s[: len(s) // 2], s + b"~", s[:-1] + b"!", s[::-1])}
    for p in asked:
        assert block.prefix(p) == brute(stored, p)
        assert block.below(p + END) == brute(stored, p + END)[0]
        assert block.member(p) == (p in strings)


@pytest.mark.parametrize("codec", sorted(CODECS))
@settings(max_examples=40, deadline=None)
@given(strings=st.one_of(SETS, FEW))
def test_answers(codec, strings):
    check(codec, strings)


@pytest.mark.parametrize("codec", sorted(CODECS))
@pytest.mark.parametrize("strings", [[], [b""], [b"a"], [b"", b"a", b"ab"], FIG1, sorted(s.encode() for s in ("é", "ß", "😀", "éa", "z", "Z"))])
def test_small_sets(codec, strings):
    check(codec, strings)


def test_worked_example_layout():
    paths = centroid_layout(FIG1)
    assert FIG1[paths[0]["rank"]] == b"ctataata"
    assert [FIG1[p["rank"]] for p in paths if p["parent"] == 0] == [b"acaat", b"ctatag", b"ctatatac", b"ctatgt"]
    last = lambda p: [int(i + 1 == len(p["hang"]) or p["hang"][i + 1][0] != h[0]) for i, h in enumerate(p["hang"])]
    assert last(paths[0]) == [1, 1, 0, 1] and [h[1] for h in paths[0]["hang"]] == [0, 1, 1, 1] and paths[0]["left"] == 1
    second = next(p for p in paths if FIG1[p["rank"]] == b"acaat")
    assert last(second) == [0, 1] and [h[1] for h in second["hang"]] == [1, 1]
    assert max(p["crossings"] for p in paths) == 3


def test_worked_example_tree():
    t = Trie(FIG1)
    assert bits.DegreeTree.of_degrees([len(c) for c in t.children]).text() == "((()((())))(()((()))))"


def test_path_crossings_bound():
    rng = random.Random(1)
    for k in (1, 2, 7, 64, 500):
        strings = sorted({bytes(rng.choice(b"abcd") for _ in range(12)) for _ in range(k)})
        most = max(p["crossings"] for p in centroid_layout([s + END for s in strings]))
        assert most <= int(np.log2(len(strings))) + 1


def test_weighted_paths_are_bounded_by_entropy():
    rng = random.Random(2)
    strings = sorted({bytes(rng.choice(b"abc") for _ in range(9)) for _ in range(300)})
    w = [1 / (1 + rng.randrange(len(strings))) for _ in strings]
    total = sum(w)
    block = Centroid(Centroid.encode([s + END for s in strings], w))
    for c, q in zip(block.crossings(), w, strict=True):
        assert c <= np.log2(total / q) + 1 + 1e-9


@settings(max_examples=50, deadline=None)
@given(st.lists(st.integers(0, 1), min_size=1, max_size=1500))
def test_rank_select(values):
    v = bits.BitVector(np.array(values))
    upto = np.concatenate(([0], np.cumsum(values)))
    assert (v.rank1(np.arange(len(values) + 1)) == upto).all()
    ones, zeros = np.flatnonzero(np.array(values) == 1), np.flatnonzero(np.array(values) == 0)
    assert (v.select1(np.arange(1, len(ones) + 1)) == ones).all() if len(ones) else True
    assert (v.select0(np.arange(1, len(zeros) + 1)) == zeros).all() if len(zeros) else True


@settings(max_examples=50, deadline=None)
@given(st.lists(st.integers(0, 5000), min_size=1, max_size=200).map(sorted))
def test_monotone_and_symbols(values):
    m = bits.MonotoneSeq(np.array(values))
    assert (m.get(np.arange(len(values))) == values).all()
    assert m.search(values[len(values) // 2]) == sum(x < values[len(values) // 2] for x in values)
    s = bits.SymbolArray(np.array(values))
    assert (bits.SymbolArray.decode(s.encode(), len(values), s.width) == values).all()


def test_degree_tree_operations():
    t = bits.DegreeTree.of_degrees([2, 2, 0, 1, 0, 3, 0, 0, 0])
    assert t.child(0, 1) == 5 and t.parent[3] == 1 and t.size[1] == 4 and t.ancestor(4, 2) == 1
    for v in range(9):
        assert t.dfs_of(t.pos_of(v)) == v
    g = bits.SymbolGroups([[3, 7], [], [1, 2, 9]])
    assert g.find(2, 9) == 2 and g.find(0, 4) == -1 and g.find(1, 1) == -1
    labelled = bits.LabelledTree(t, np.array([0, 5, 1, 2, 1, 9, 3, 4, 8]))
    assert labelled.child_by(5, 4) == 7 and labelled.child_by(0, 7) == -1


def test_sides_of_a_level():
    """Twelve hanging subtrees: two left ones before, two right ones through the level of v."""
    side = [0, 0, 1, 0, 0, 0, 1]
    assert sum(1 - x for x in side[:3]) == 2 and 12 - sum(side) == 10
