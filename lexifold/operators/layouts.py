"""Bit structures and layouts of one set as rows; workers import this module, so it makes no Columns."""

from __future__ import annotations

import numpy as np

from .bits import BitVector, DegreeTree, LabelledTree, MonotoneSeq, SymbolArray, SymbolGroups, pack_bits
from .codecs import END, Centroid, Trie, centroid_layout

#: (rank, string, common prefix with the one before) of a block.
Rows = list[tuple[int, str, int]]


def rank_select(rows: Rows) -> list[tuple]:
    """(rank, bit, ones of the block up to it, rank of the last one) for the bits that tell long common prefixes."""
    plain = np.array([int(n > 20) for _, _, n in rows], np.uint8)
    v = BitVector(pack_bits(plain), len(plain))
    ones = v.rank1(np.arange(1, len(plain) + 1)).tolist()
    return [(rows[i][0], int(plain[i]), ones[i], rows[0][0] + int(v.select1(ones[i])[0]) if ones[i] else 0) for i in range(len(plain))]


def sparse(rows: Rows) -> list[tuple]:
    """Ends of the block's strings, read back from their packed form."""
    ends = np.cumsum([len(s.encode()) for _, s, _ in rows])
    return [(r[0], x) for r, x in zip(rows, MonotoneSeq(ends).get(np.arange(len(ends))).tolist(), strict=True)]


def symbols(rows: Rows) -> list[tuple]:
    """Last symbols of the strings, read back from their packed form; 0 for an empty string."""
    last = np.array([(s.encode() or END)[-1] for _, s, _ in rows])
    packed = SymbolArray(last)
    return [(r[0], x) for r, x in zip(rows, SymbolArray.decode(packed.encode(), len(last), packed.width).tolist(), strict=True)]


def _bytes(rows: Rows) -> list[bytes]:
    return [s.encode() + END for _, s, _ in rows]


def degree_tree(rows: Rows) -> DegreeTree:
    """The compact trie's shape."""
    return DegreeTree.of_degrees([len(c) for c in Trie(_bytes(rows)).children])


def places(rows: Rows) -> list[tuple]:
    """Each node's preorder number, its place in the degree sequence, and the number found from there."""
    t = degree_tree(rows)
    return [(v, t.pos_of(v), t.dfs_of(t.pos_of(v))) for v in range(len(t.degree))]


def children(rows: Rows) -> list[tuple]:
    """Each node's children by symbol search, as (first rank, depth, symbol, first rank of the child)."""
    t, first = Trie(_bytes(rows)), rows[0][0]
    tree = LabelledTree(DegreeTree.of_degrees([len(c) for c in t.children]), np.array([0, *(t.symbol(v) for v in range(1, len(t.depth)))]))
    return [(t.lo[v] + first, t.depth[v], c, t.lo[tree.child_by(v, c)] + first) for v in range(len(t.depth)) for c in [t.symbol(x) for x in t.children[v]]]


def branches(rows: Rows) -> list[tuple]:
    """(level, symbol, ordinal) of the subtrees that hang off the root path."""
    block = Centroid(Centroid.encode(_bytes(rows)))
    first, end = block._levels(0)
    return [(y - first + 1, int(c), block.child_of(0, y, int(c))[0]) for y in range(first, end) for c in block.head[block.level_start[y] : block.level_start[y + 1]]]


def groups(rows: Rows) -> list[tuple]:
    """Symbols that hang off each path, found in their group."""
    sets = [sorted({c for _, _, c in p["hang"]}) for p in centroid_layout(_bytes(rows))]
    g = SymbolGroups(sets)
    return [(i, c, g.find(i, c)) for i, own in enumerate(sets) for c in own]


def levels(rows: Rows) -> list[tuple]:
    """(rank, level, symbol, last of its level, right of the path) of each path's hanging subtrees."""
    paths = centroid_layout(_bytes(rows))
    return [(rows[p["rank"]][0], y + 1, c, i + 1 == len(p["hang"]) or p["hang"][i + 1][0] != y, side == 1) for p in paths for i, (y, side, c) in enumerate(p["hang"])]


def paths(rows: Rows) -> list[tuple]:
    """(preorder, rank, parent, hanging subtrees, those on the left, crossings) of each path."""
    return [(u, rows[p["rank"]][0], p["parent"], len(p["hang"]), p["left"], p["crossings"]) for u, p in enumerate(centroid_layout(_bytes(rows)))]
