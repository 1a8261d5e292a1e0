"""Searchable block codecs: flat trie, centroid paths, rear coding, and blind trie over restart coding.

A block holds a sorted run of strings as bytes, each with a terminator (byte 0).  All codecs
answer the same calls on it: ``below`` (strings before a pattern), ``prefix`` (range of strings
that start with a pattern, or where they would stand), ``select`` and ``strings``.  A ``trace``
records (region, offset, symbols) of every contiguous read, for the block-transfer model.
"""

from __future__ import annotations

import struct
from bisect import bisect_left, bisect_right
from dataclasses import dataclass

import numpy as np

from .bits import DegreeTree, pack_monotone, pack_numbers, pack_text, unpack_monotone, unpack_numbers, unpack_text

END = b"\0"


class Trie:
    """Compact trie of a block: nodes in preorder with depth, leaf interval, parent and children."""

    def __init__(self, strings: list[bytes]):
        self.strings = strings
        lcps = [_lcp(a, b) for a, b in zip(strings[:-1], strings[1:], strict=True)]
        nodes: list[list] = []  # depth, lo, hi, children
        stack: list[int] = []
        for i, s in enumerate(strings):
            leaf = len(nodes)
            nodes.append([len(s), i, i, []])
            x = lcps[i - 1] if i else -1
            last = None
            while stack and nodes[stack[-1]][0] > x:
                last = stack.pop()
                nodes[last][2] = i - 1
                if stack and nodes[stack[-1]][0] >= x:
                    nodes[stack[-1]][3].append(last)
                    last = None
            if i and (not stack or nodes[stack[-1]][0] < x):
                own = len(nodes)
                nodes.append([x, nodes[last][1], i, [last]])
                stack.append(own)
            stack.append(leaf)
        last = None
        while stack:
            last = stack.pop()
            nodes[last][2] = len(strings) - 1
            if stack:
                nodes[stack[-1]][3].append(last)
        if last is not None and nodes[last][0] > 0:  # the root is the empty prefix, be it unary
            nodes.append([0, 0, len(strings) - 1, [last]])
            last = len(nodes) - 1
        order, todo = [], [last] if last is not None else []
        while todo:
            v = todo.pop()
            order.append(v)
            todo.extend(reversed(nodes[v][3]))
        new = {v: i for i, v in enumerate(order)}
        self.depth = [nodes[v][0] for v in order]
        self.lo = [nodes[v][1] for v in order]
        self.hi = [nodes[v][2] for v in order]
        self.children = [[new[c] for c in nodes[v][3]] for v in order]
        self.parent = [-1] * len(order)
        for v, cs in enumerate(self.children):
            for c in cs:
                self.parent[c] = v

    def symbol(self, v: int) -> int:
        return self.strings[self.lo[v]][self.depth[self.parent[v]]]


def _lcp(a: bytes, b: bytes) -> int:
    n = min(len(a), len(b))
    if a[:n] == b[:n]:
        return n
    low, high = 0, n
    while high - low > 16:
        mid = (low + high) // 2
        low, high = (mid, high) if a[low:mid] == b[low:mid] else (low, mid)
    return next(i for i in range(low, high) if a[i] != b[i])


def _join(parts: list[bytes]) -> bytes:
    return struct.pack(f"<{len(parts) + 1}I", len(parts), *map(len, parts)) + b"".join(parts)


def _split(raw: bytes) -> list[bytes]:
    n = struct.unpack_from("<I", raw)[0]
    sizes, at, out = struct.unpack_from(f"<{n}I", raw, 4), 4 + 4 * n, []
    for s in sizes:
        out.append(raw[at : at + s])
        at += s
    return out


class Block:
    """Common surface; ``n`` strings."""

    n = 0

    def __init__(self) -> None:
        self.trace: list[tuple[str, int, int]] = []
        #: Whether reads are noted.
        self.tracing = False

    def _read(self, region: str, at: int, size: int) -> None:
        """Note a read of ``size`` bytes from ``at`` on: of packed text one a symbol, of lists of places four an entry."""
        if self.tracing:
            self.trace.append((region, int(at), int(size)))

    def prefix(self, p: bytes) -> tuple[int, int]:
        raise NotImplementedError

    def read_answers(self, lo: int, hi: int) -> None:
        """Note the reads that rebuild the strings of the range that ``prefix`` has just found."""
        for i in range(lo, hi + 1):
            self.select(i)

    def _read_tree(self, tree: DegreeTree, v: int, w: int) -> None:
        """Note the bits that describe the nodes from v up to w, w not among them."""
        if not self.tracing:
            return
        at = lambda u: 1 + int(tree.first[u]) + u if u < len(tree.first) else len(tree.bits)
        self._read("struct", at(v) // 8, (at(w) - at(v)) // 8 + 1)

    def below(self, p: bytes) -> int:
        """Strings that are smaller than the terminated pattern."""
        raise NotImplementedError

    def member(self, p: bytes) -> bool:
        lo, hi = self.prefix(p + END)
        return hi >= lo

    def upto(self, p: bytes) -> int:
        """Strings that are at most the pattern."""
        return self.below(p + END) + int(self.member(p))

    def select(self, i: int) -> bytes:
        raise NotImplementedError

    def strings(self) -> list[bytes]:
        return [self.select(i) for i in range(self.n)]


class Flat(Block):
    """Degree tree of the compact trie, branch symbols, and the edges' remaining text in preorder."""

    name = "flat"

    @staticmethod
    def encode(strings: list[bytes], weights: list[float] | None = None) -> bytes:
        t = Trie(strings)
        tree = DegreeTree.of_degrees([len(c) for c in t.children])
        symbols, stream, ends = [], [], [0]
        for v in range(len(t.depth)):
            p = t.depth[t.parent[v]] if v else 0
            if v:
                symbols.append(t.symbol(v))
                stream.append(strings[t.lo[v]][p + 1 : t.depth[v]])
            else:
                stream.append(b"")
            ends.append(ends[-1] + len(stream[-1]))
        return _join([np.packbits(tree.bits).tobytes(), struct.pack("<II", len(tree.bits), len(strings)), pack_text(bytes(symbols)), pack_text(b"".join(stream)), pack_monotone(np.array(ends))])

    def __init__(self, payload: bytes):
        super().__init__()
        bits, size, symbols, text, ends = _split(payload)
        m, self.n = struct.unpack("<II", size)
        symbols, self.text = unpack_text(symbols), unpack_text(text)
        self.tree = DegreeTree(np.unpackbits(np.frombuffer(bits, np.uint8), count=m))
        self.symbol = np.concatenate(([0], np.frombuffer(symbols, np.uint8).astype(np.int64)))
        self.ends = unpack_monotone(ends)
        leaf = self.tree.degree == 0
        self.leaves = np.flatnonzero(leaf)
        # single numbers are read one by one: lists are faster than arrays
        self.left = np.concatenate(([0], np.cumsum(leaf))).tolist()
        self.ends, self.symbol = self.ends.tolist(), self.symbol.tolist()
        self.size, self.first, self.degree, self.kids = (x.tolist() for x in (self.tree.size, self.tree.first, self.tree.degree, self.tree.children))

    def _walk(self, p: bytes) -> tuple[int, int, int]:
        """(node, state, leaves before): state 0 pattern used up in the node's edge or at it, 1 smaller here, 2 larger here."""
        v, d = 0, 0
        while True:
            a, b = self.ends[v], self.ends[v + 1]
            label = self.text[a:b]
            x = len(label) if p.startswith(label, d) else _lcp(p[d : d + b - a], label)
            self._read("places", 4 * v, 8)
            self._read("text", a, min(x + 1, max(b - a, 1)))
            d += x
            if d == len(p):
                return v, 0, self.left[v]
            if x < len(label):
                return v, (1 if p[d] < label[x] else 2), self.left[v]
            own = self.kids[self.first[v] : self.first[v] + self.degree[v]]
            self._read_tree(self.tree, v, v + 1)
            at = self._search(own, p[d])
            if at == len(own):
                return v, 2, self.left[v]
            if self.symbol[own[at]] != p[d]:
                return own[at], 1, self.left[own[at]]
            v, d = own[at], d + 1

    def _search(self, own: list[int], symbol: int) -> int:
        """Place of a symbol among siblings, whose symbols lie apart in preorder: each comparison is a read."""
        low, high = 0, len(own)
        while low < high:
            mid = (low + high) // 2
            self._read("symbols", own[mid], 1)
            low, high = (mid + 1, high) if self.symbol[own[mid]] < symbol else (low, mid)
        return low

    def read_answers(self, lo: int, hi: int) -> None:
        """Labels of a subtree stand together in preorder."""
        v = int(self.leaves[lo])
        while int(self.left[v]) == lo and self._count(v) < hi - lo + 1:
            v = int(self.tree.parent[v])
        w = v + int(self.tree.size[v])
        self._read_tree(self.tree, v, w)
        self._read("symbols", v, w - v)
        self._read("places", 4 * v, 4 * (w - v + 1))
        self._read("text", int(self.ends[v]), max(int(self.ends[w] - self.ends[v]), 1))

    def _count(self, v: int) -> int:
        return self.left[v + self.size[v]] - self.left[v]

    def prefix(self, p: bytes) -> tuple[int, int]:
        if not self.n:
            return 0, -1
        v, state, before = self._walk(p)
        if state == 0:
            return before, before + self._count(v) - 1
        at = before if state == 1 else before + self._count(v)
        return at, at - 1

    def below(self, p: bytes) -> int:
        return self.prefix(p)[0]

    def select(self, i: int) -> bytes:
        v, out = int(self.leaves[i]), []
        while v > 0:
            out.append(bytes([self.symbol[v]]) + self.text[self.ends[v] : self.ends[v + 1]])
            self._read("text", self.ends[v], len(out[-1]))
            v = int(self.tree.parent[v])
        return b"".join(reversed(out))


def centroid_layout(strings: list[bytes], weights: list[float] | None = None) -> list[dict]:
    """Paths of the heavy-path tree in preorder of leaf order.

    The heavy child has the most weight, then the most leaves; the smallest symbol wins a tie.
    Each path lists its hanging subtrees level by level, top-down and from left to right.
    """
    t = Trie(strings)
    if not strings:
        return []
    w = [1.0] * len(strings) if weights is None else weights
    upto = np.concatenate(([0.0], np.cumsum(w)))
    mass = [float(upto[h + 1] - upto[lo]) for lo, h in zip(t.lo, t.hi, strict=True)]
    paths: list[dict] = []
    todo = [(0, 0, -1, 0)]
    while todo:
        v, start, parent, crossing = todo.pop()
        me = {"parent": parent, "start": start, "crossings": crossing + 1, "levels": [], "seps": []}
        number = len(paths)
        paths.append(me)
        hang: list[tuple] = []
        cur, level = v, 0
        while t.children[cur]:
            cs = t.children[cur]
            heavy = max(range(len(cs)), key=lambda k: (mass[cs[k]], t.hi[cs[k]] - t.lo[cs[k]], -k))
            me["seps"].append(t.depth[cur] - start)
            for k, c in enumerate(cs):
                if k != heavy:
                    hang.append((level, int(k > heavy), t.symbol(c), c, t.depth[cur] + 1))
            level += 1
            cur = cs[heavy]
        me["rank"] = t.lo[cur]
        me["text"] = strings[t.lo[cur]][start:]
        me["hang"] = [(y, side, symbol) for y, side, symbol, _, _ in hang]
        me["left"] = sum(1 - h[1] for h in hang)
        # leaf order of the hanging subtrees is the order of their first leaves
        for _, _, _, c, d in sorted(hang, key=lambda h: t.lo[h[3]], reverse=True):
            todo.append((c, d, number, crossing + 1))
    return paths


@dataclass
class _Lists:
    """The numbers of a heavy-path block as lists; ``below`` adds up the sizes of the children of all paths in turn;
    ``place`` is the level-wise place of each path's subtrees in leaf order: from the left ones down, and from the deepest right ones up."""

    starts: list[int]
    seps: list[int]
    first: list[int]
    level_of: list[int]
    right: list[int]
    level_start: list[int]
    children: list[int]
    size: list[int]
    below: list[int]
    head: bytes
    side: list[int]
    place: list[int]


class Centroid(Block):
    """Heavy-path tree: its shape, level ends, sides, branch symbols, and the paths' text with separators."""

    name = "centroid"

    @staticmethod
    def encode(strings: list[bytes], weights: list[float] | None = None) -> bytes:
        paths = centroid_layout(strings, weights)
        degrees = [len(p["hang"]) for p in paths]
        tree = DegreeTree.of_degrees(degrees)
        last, side, head, levels = [], [], [], []
        for p in paths:
            h = p["hang"]
            for i, (y, s, c) in enumerate(h):
                last.append(int(i + 1 == len(h) or h[i + 1][0] != y))
                side.append(s)
                head.append(c)
            levels.append(p["seps"])
        text = b"".join(p["text"] for p in paths)
        starts = np.concatenate(([0], np.cumsum([len(p["text"]) for p in paths]))).astype(np.int64)
        # a path of unary root has levels without hanging subtrees: they need no separator
        seps = np.array([starts[u] + x for u, p in enumerate(paths) for y, x in enumerate(p["seps"]) if any(h[0] == y for h in p["hang"])], np.int64)
        sizes = struct.pack("<III", len(strings), len(tree.bits), len(last))
        return _join([sizes, np.packbits(tree.bits).tobytes(), np.packbits(np.array(last, np.uint8)).tobytes(), np.packbits(np.array(side, np.uint8)).tobytes(), pack_text(bytes(head)), pack_text(text), pack_monotone(starts), pack_monotone(seps)])

    def __init__(self, payload: bytes):
        super().__init__()
        sizes, bits, last, side, head, text, starts, seps = _split(payload)
        self.n, m, k = struct.unpack("<III", sizes)
        self.sizes = {"struct": m, "last": k, "side": k, "head": 8 * len(head), "tail": 8 * len(text), "separators": 8 * (len(starts) + len(seps))}
        if not self.n:
            return
        head, self.text = unpack_text(head), unpack_text(text)
        self.tree = DegreeTree(np.unpackbits(np.frombuffer(bits, np.uint8), count=m))
        self.last = np.unpackbits(np.frombuffer(last, np.uint8), count=k)
        self.side = np.unpackbits(np.frombuffer(side, np.uint8), count=k)
        self.head = np.frombuffer(head, np.uint8).astype(np.int64)
        self.starts, self.seps = unpack_monotone(starts), unpack_monotone(seps)
        self.first = np.concatenate((self.tree.first, [k])).astype(np.int64)
        self.level_of = np.concatenate(([0], np.cumsum(self.last))).astype(np.int64)
        self.right = np.concatenate(([0], np.cumsum(self.side))).astype(np.int64)
        self.level_start = np.concatenate(([0], np.flatnonzero(self.last) + 1)).astype(np.int64)
        # single numbers are read one by one: lists are faster than arrays
        self.lists = _Lists(*(x.tolist() for x in (self.starts, self.seps, self.first, self.level_of, self.right, self.level_start, self.tree.children, self.tree.size, np.concatenate(([0], np.cumsum(self.tree.size[self.tree.children]))))), head.tobytes() if isinstance(head, np.ndarray) else bytes(head), self.side.tolist(), self._places().tolist())

    def _places(self) -> np.ndarray:
        n = np.arange(len(self.side))
        path = np.repeat(np.arange(len(self.tree.degree)), self.tree.degree)
        return np.lexsort((n, np.where(self.side == 1, -self.level_of[:-1], 0), self.side, path))

    def parts(self) -> dict[str, int]:
        """Bits of each part of the payload, their headers with them."""
        return self.sizes

    def _levels(self, u: int) -> tuple[int, int]:
        """Global numbers of the first level of a path and of the one after its last."""
        z = self.lists
        return z.level_of[z.first[u]], z.level_of[z.first[u + 1]]

    def _left_before(self, u: int, at: int) -> int:
        """Left subtrees of a path before the place ``at`` of the level-wise order."""
        z = self.lists
        return (at - z.first[u]) - (z.right[at] - z.right[z.first[u]])

    def child_of(self, u: int, level: int, symbol: int) -> tuple[int, int]:
        """(leaf-order ordinal, path) of the subtree that hangs at a level by a symbol; (-1, -1) if none does."""
        z = self.lists
        a, b = z.level_start[level], z.level_start[level + 1]
        at = bisect_left(z.head, symbol, a, b)
        if at == b or z.head[at] != symbol:
            return -1, -1
        n = z.first[u + 1] - z.first[u]
        if z.side[at] == 0:
            k = self._left_before(u, at)
        else:
            # right groups stand at the end, deeper levels first
            ones = z.right[b] - z.right[z.first[u]]
            k = n - ones + z.right[at] - z.right[a]
        return k, z.children[z.first[u] + k]

    def _lefts(self, u: int) -> int:
        return self._left_before(u, int(self.first[u + 1]))

    def _child_start(self, u: int, k: int, lo: int) -> int:
        z = self.lists
        return lo + z.below[z.first[u] + k] - z.below[z.first[u]] + int(k >= self._lefts(u))

    def _interval(self, u: int, lo: int, level: int) -> tuple[int, int]:
        """Leaf interval of a path below its levels before ``level``."""
        z = self.lists
        at, a, b = z.level_start[level], z.first[u], z.first[u + 1]
        left = self._left_before(u, at)
        ones = z.right[at] - z.right[a]
        return lo + z.below[a + left] - z.below[a], lo + z.size[u] - 1 - (z.below[b] - z.below[b - ones])

    def prefix(self, p: bytes) -> tuple[int, int]:
        if not self.n:
            return 0, -1
        u, d, lo = 0, 0, 0
        z = self.lists
        while True:
            a, b = z.starts[u], z.starts[u + 1]
            own = self.text[a:b]
            x = b - a if p.startswith(own, d) else _lcp(p[d : d + b - a], own)
            self._read("starts", 4 * u, 8)
            self._read("tail", a, min(x + 1, b - a))
            first, end = self._levels(u)
            self._read_tree(self.tree, u, u + 1)
            if end > first:
                self._read("separators", 4 * first, 4 * (end - first))
            y = bisect_left(z.seps, a + x, first, end)  # the first level at or below the stop
            low, high = self._interval(u, lo, y)
            at, to = z.level_start[y], z.first[u + 1]
            if to > at:  # which subtrees lie below: the sides of this path's from here on
                self._read("side", at // 8, (to - at) // 8 + 1)
            if d + x == len(p):
                self._found = u, at, a + x
                return low, high
            c = p[d + x]
            if y < end and z.seps[y] - a == x:
                k, child = self.child_of(u, y, c)
                wide = z.level_start[y + 1] - at
                self._read("last", at // 8, wide // 8 + 1)
                self._read("head", at, wide)
                if child >= 0:
                    lo, u, d = self._child_start(u, k, lo), child, d + x + 1
                    continue
                at = low + self._smaller(u, y, c, a + x)
                return at, at - 1
            at = low if x == b - a or c < self.text[a + x] else high + 1
            return at, at - 1

    def read_answers(self, lo: int, hi: int) -> None:
        """The rest of the path, and the subtrees below it, whose paths stand together."""
        u, at, text = self._found
        self._read("tail", text, max(int(self.starts[u + 1]) - text, 1))
        left = self._left_before(u, at)
        ones = int(self.right[at] - self.right[self.first[u]])
        kids = self.tree.child_nodes(u)[left : int(self.tree.degree[u]) - ones]
        if len(kids):
            v, w = int(kids[0]), int(kids[-1] + self.tree.size[kids[-1]])
            self._read_tree(self.tree, v, w)
            a, b = int(self.first[v]), int(self.first[w])
            for region, bits in (("last", 1), ("side", 1), ("head", 8)):
                self._read(region, a * bits // 8, (b - a) * bits // 8 + 1)
            i, j = int(self.level_of[a]), int(self.level_of[b])
            self._read("separators", 4 * i, 4 * max(j - i, 1))
            self._read("starts", 4 * v, 4 * (w - v + 1))
            self._read("tail", int(self.starts[v]), int(self.starts[w] - self.starts[v]))

    def _smaller(self, u: int, level: int, c: int, at: int) -> int:
        """Strings below a level whose symbol there, the path's own among them, is smaller than ``c``."""
        z = self.lists
        a, b = z.level_start[level], z.level_start[level + 1]
        n = 0
        for j in range(a, b):
            if z.head[j] < c:
                n += z.size[self.child_of(u, level, z.head[j])[1]]
        if self.text[at] < c:
            low, high = self._interval(u, 0, level + 1)
            n += high - low + 1
        return n

    def below(self, p: bytes) -> int:
        return self.prefix(p)[0]

    def path_of(self, i: int) -> list[tuple[int, int]]:
        """(path, ordinal among its parent's subtrees) from the root to the path that ends in string i."""
        z = self.lists
        u, out, lo = 0, [(0, -1)], 0
        while True:
            a, b, left = z.first[u], z.first[u + 1], self._lefts(u)
            base = z.below[a]
            own = lo + z.below[a + left] - base
            if i == own:
                return out
            # subtrees on the left stand before the path's own string, the others behind it
            at = bisect_right(z.below, i - lo + base, a, a + left) - 1 if i < own else bisect_right(z.below, i - lo - 1 + base, a + left, b) - 1
            lo += z.below[at] - base + int(at >= a + left)
            u = z.children[at]
            out.append((u, at - a))

    def select(self, i: int) -> bytes:
        z = self.lists
        path = self.path_of(i)
        out = []
        for (u, _), (_, k) in zip(path[:-1], path[1:], strict=True):
            at = z.place[z.first[u] + k]
            a, x = z.starts[u], z.seps[z.level_of[at]]
            self._read("starts", 4 * u, 4)
            self._read("tail", a, x - a + 1)
            self._read("head", at, 1)
            out.append(self.text[a:x] + z.head[at : at + 1])
        u = path[-1][0]
        self._read("tail", z.starts[u], z.starts[u + 1] - z.starts[u])
        return b"".join(out) + self.text[z.starts[u] : z.starts[u + 1]]

    def crossings(self) -> np.ndarray:
        """Paths from the root to each string's own, by string."""
        depth = np.zeros(self.n, np.int64)
        for u in range(1, self.n):
            depth[u] = depth[self.tree.parent[u]] + 1
        out = np.zeros(self.n, np.int64)
        for u in range(self.n):
            out[self.rank_of_path(u)] = depth[u] + 1
        return out

    def rank_of_path(self, u: int) -> int:
        own = self.tree.child_nodes(u)[: self._lefts(u)]
        at = int(self.tree.size[own].sum())
        while u:
            p = int(self.tree.parent[u])
            at += self._child_start(p, int(self.tree.ordinal[u]), 0)
            u = p
        return at


class Weighted(Centroid):
    """The same layout, cut by query weight."""

    name = "weighted"


class Rear(Block):
    """Rear coding, read from the start until the answer is known."""

    name = "rear"

    @staticmethod
    def encode(strings: list[bytes], weights: list[float] | None = None) -> bytes:
        drops, lengths, text, last = [], [], [], b""
        for s in strings:
            x = _lcp(last, s)
            drops.append(len(last) - x)
            lengths.append(len(s) - x)
            text.append(s[x:])
            last = s
        return _join([pack_numbers(np.array(drops, np.int64)), pack_numbers(np.array(lengths, np.int64)), pack_text(b"".join(text))])

    def __init__(self, payload: bytes):
        super().__init__()
        drops, lengths, text = _split(payload)
        self.drops, self.lengths, self.text = unpack_numbers(drops), unpack_numbers(lengths), unpack_text(text)
        self.n = len(self.drops)

    def _scan(self):
        last, at = b"", 0
        for i, (d, n) in enumerate(zip(self.drops.tolist(), self.lengths.tolist(), strict=True)):
            last = last[: len(last) - d] + self.text[at : at + n]
            at += n
            yield i, last, at

    def prefix(self, p: bytes) -> tuple[int, int]:
        lo, hi, at = self.n, self.n - 1, 0
        for i, s, at in self._scan():  # noqa: B007
            if s >= p and lo == self.n:
                lo = i
            if lo < self.n and not s.startswith(p):
                hi = i - 1
                break
        self._read("rear", 0, at)
        return lo, hi

    def below(self, p: bytes) -> int:
        return self.prefix(p)[0]

    def read_answers(self, lo: int, hi: int) -> None:
        """The scan that found them has read them."""

    def select(self, i: int) -> bytes:
        for k, s, at in self._scan():
            if k == i:
                self._read("rear", 0, at)
                return s
        raise IndexError(i)

    def strings(self) -> list[bytes]:
        return [s for _, s, _ in self._scan()]


class Blind(Block):
    """Restart-coded strings under a blind trie of branch symbols and skips.

    The trie leads a pattern to one candidate; only that string is decoded, and where the pattern
    leaves it tells the place among all.
    """

    name = "blind"
    eps = 1.0

    @classmethod
    def encode(cls, strings: list[bytes], weights: list[float] | None = None, eps: float | None = None) -> bytes:
        eps = eps or cls.eps
        t = Trie(strings)
        entries, copied, since, last, pos = [], [], 0, b"", []
        out, at = [], 0
        for s in strings:
            x = _lcp(last, s)
            whole = x == 0 or since + len(s) - x > (2 + 2 / eps) * len(s)
            x = 0 if whole else x
            since = len(s) if whole else since + len(s) - x
            entries.append(x)
            copied.append(int(whole))
            pos.append(at)
            out.append(s[x:])
            at += len(s) - x
            last = s
        pos.append(at)
        tree = DegreeTree.of_degrees([len(c) for c in t.children]) if strings else DegreeTree(np.zeros(0))
        symbols = bytes(t.symbol(v) for v in range(1, len(t.depth)))
        return _join([struct.pack("<II", len(strings), len(tree.bits)), np.packbits(tree.bits).tobytes(), pack_text(symbols), pack_numbers(np.array(t.depth, np.int64)), pack_numbers(np.array(entries, np.int64)), np.packbits(np.array(copied, np.uint8)).tobytes(), pack_monotone(np.array(pos)), pack_text(b"".join(out))])

    def __init__(self, payload: bytes):
        super().__init__()
        sizes, bits, symbols, skips, lcps, copied, pos, text = _split(payload)
        self.n, m = struct.unpack("<II", sizes)
        symbols, self.text = unpack_text(symbols), unpack_text(text)
        self.tree = DegreeTree(np.unpackbits(np.frombuffer(bits, np.uint8), count=m))
        self.symbol = np.concatenate(([0], np.frombuffer(symbols, np.uint8).astype(np.int64)))
        self.depth, self.lcps, self.pos = unpack_numbers(skips), unpack_numbers(lcps), unpack_monotone(pos)
        self.copied = np.unpackbits(np.frombuffer(copied, np.uint8), count=self.n)
        leaf = self.tree.degree == 0
        self.left = np.concatenate(([0], np.cumsum(leaf)))

    def select(self, i: int) -> bytes:
        at = i
        while not self.copied[at]:
            at -= 1
        self._read("places", 4 * at, 4 * (i - at + 2))
        self._read("lcps", 4 * at, 4 * (i - at + 1))
        self._read("restart", self.pos[at], self.pos[i + 1] - self.pos[at])
        s = b""
        for k in range(at, i + 1):
            s = s[: self.lcps[k]] + self.text[self.pos[k] : self.pos[k + 1]]
        return s

    def read_answers(self, lo: int, hi: int) -> None:
        """Entries from the candidate's copied string on: neighbours stand together."""
        at = lo
        while not self.copied[at]:
            at -= 1
        self._read("places", 4 * at, 4 * (hi - at + 2))
        self._read("lcps", 4 * at, 4 * (hi - at + 1))
        self._read("restart", int(self.pos[at]), max(int(self.pos[hi + 1] - self.pos[at]), 1))

    def prefix(self, p: bytes) -> tuple[int, int]:
        if not self.n:
            return 0, -1
        v = 0
        while self.tree.degree[v] and self.depth[v] < len(p):
            own = self.tree.child_nodes(v)
            at = int(np.searchsorted(self.symbol[own], p[self.depth[v]]))
            self._read("skips", 4 * v, 4)
            self._read_tree(self.tree, v, v + 1)
            for child in own[: max(at, 1)]:
                self._read("symbols", int(child), 1)
            v = int(own[at]) if at < len(own) and self.symbol[own[at]] == p[self.depth[v]] else int(own[0])
        s = self.select(int(self.left[v]))
        x = _lcp(p, s)
        # back up to the node whose edge holds the place where the pattern leaves the candidate
        while v and self.depth[self.tree.parent[v]] >= x and (self.depth[self.tree.parent[v]] > x or x == len(p)):
            v = int(self.tree.parent[v])
        count = lambda u: int(self.left[u + int(self.tree.size[u])] - self.left[u])
        if x == len(p):
            while v and self.depth[self.tree.parent[v]] >= len(p):
                v = int(self.tree.parent[v])
            return int(self.left[v]), int(self.left[v]) + count(v) - 1
        while v and self.depth[self.tree.parent[v]] > x:
            v = int(self.tree.parent[v])
        if v and self.depth[self.tree.parent[v]] == x:  # the pattern leaves at a branching node
            u = int(self.tree.parent[v])
            own = self.tree.child_nodes(u)
            k = int(np.searchsorted(self.symbol[own], p[x]))
            at = int(self.left[own[k]]) if k < len(own) else int(self.left[u]) + count(u)
            return at, at - 1
        at = int(self.left[v]) if x == len(s) or p[x] < s[x] else int(self.left[v]) + count(v)
        if x == len(s):
            at = int(self.left[v]) + count(v)
        return at, at - 1

    def below(self, p: bytes) -> int:
        return self.prefix(p)[0]


CODECS: dict[str, type[Block]] = {c.name: c for c in (Flat, Centroid, Weighted, Rear, Blind)}


def brute(strings: list[bytes], p: bytes) -> tuple[int, int]:
    """Range of strings that start with p, by bisection; for tests."""
    lo = bisect_left(strings, p)
    hi = lo
    while hi < len(strings) and strings[hi].startswith(p):
        hi += 1
    return lo, hi - 1
