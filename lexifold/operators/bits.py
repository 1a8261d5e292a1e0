"""Bit-level structures of the block codecs, vectorised over arrays of queries."""

from __future__ import annotations

import numpy as np


def pack_bits(bits: np.ndarray) -> bytes:
    return np.packbits(np.asarray(bits, np.uint8)).tobytes()


def width_of(most: int) -> int:
    return max(1, int(most).bit_length())


class BitVector:
    """Bits with a directory of counts per 512 of them; rank reads one chunk, select searches the directory."""

    def __init__(self, bits: np.ndarray | bytes, n: int | None = None):
        if isinstance(bits, bytes):
            self.bits = np.unpackbits(np.frombuffer(bits, np.uint8), count=n)
        else:
            self.bits = np.asarray(bits, np.uint8)
        self.n = len(self.bits)
        padded = np.zeros(-(-max(self.n, 1) // 512) * 512, np.uint8)
        padded[: self.n] = self.bits
        self.chunks = padded.reshape(-1, 512)
        self.directory = np.concatenate(([0], np.cumsum(self.chunks.sum(axis=1, dtype=np.int64))))

    def rank1(self, i: np.ndarray) -> np.ndarray:
        """Ones among the first i bits."""
        i = np.atleast_1d(np.asarray(i, np.int64))
        chunk, rest = np.minimum(i // 512, len(self.chunks) - 1), i - np.minimum(i // 512, len(self.chunks) - 1) * 512
        inside = (self.chunks[chunk] * (np.arange(512) < rest[:, None])).sum(axis=1, dtype=np.int64)
        return self.directory[chunk] + inside

    def rank0(self, i: np.ndarray) -> np.ndarray:
        return np.atleast_1d(np.asarray(i, np.int64)) - self.rank1(i)

    def _select(self, j: np.ndarray, one: bool) -> np.ndarray:
        j = np.atleast_1d(np.asarray(j, np.int64))
        directory = self.directory if one else np.arange(len(self.directory)) * 512 - self.directory
        chunk = np.searchsorted(directory, j, "left") - 1
        body = self.chunks[chunk] if one else 1 - self.chunks[chunk]
        upto = body.cumsum(axis=1, dtype=np.int64) + directory[chunk][:, None]
        return chunk * 512 + (upto >= j[:, None]).argmax(axis=1)

    def select1(self, j: np.ndarray) -> np.ndarray:
        """Place of the j-th one, j from 1."""
        return self._select(j, True)

    def select0(self, j: np.ndarray) -> np.ndarray:
        return self._select(j, False)

    def size_bits(self) -> int:
        return self.n + 64 * len(self.directory)


class SymbolArray:
    """Symbols at a fixed width of bits each."""

    def __init__(self, values: np.ndarray, sigma: int | None = None):
        self.values = np.asarray(values, np.int64)
        self.width = width_of((sigma or int(self.values.max(initial=0)) + 1) - 1)

    def encode(self) -> bytes:
        bits = (self.values[:, None] >> np.arange(self.width - 1, -1, -1)) & 1
        return pack_bits(bits.reshape(-1))

    @staticmethod
    def decode(raw: bytes, n: int, width: int) -> np.ndarray:
        bits = np.unpackbits(np.frombuffer(raw, np.uint8), count=n * width).reshape(n, width).astype(np.int64)
        return bits @ (1 << np.arange(width - 1, -1, -1))

    def size_bits(self) -> int:
        return len(self.values) * self.width


class MonotoneSeq:
    """A non-decreasing sequence: low bits packed, high parts as unary gaps (Elias-Fano)."""

    def __init__(self, values: np.ndarray, universe: int | None = None):
        v = np.asarray(values, np.int64)
        self.n = len(v)
        universe = int(v[-1]) + 1 if universe is None and self.n else universe or 1
        self.low_width = max(0, int(np.floor(np.log2(max(universe / max(self.n, 1), 1)))))
        self.low = v & ((1 << self.low_width) - 1)
        high = (v >> self.low_width) + np.arange(self.n)
        bits = np.zeros(int(high[-1]) + 2 if self.n else 1, np.uint8)
        bits[high] = 1
        self.high = BitVector(bits)

    def get(self, i: np.ndarray) -> np.ndarray:
        i = np.atleast_1d(np.asarray(i, np.int64))
        return ((self.high.select1(i + 1) - i) << self.low_width) | self.low[i]

    def search(self, x: int) -> int:
        """Number of values under x."""
        return int(np.searchsorted(self.get(np.arange(self.n)), x, "left")) if self.n else 0

    def encode(self) -> tuple[bytes, bytes]:
        low = SymbolArray(self.low, 1 << self.low_width).encode() if self.low_width else b""
        return low, pack_bits(self.high.bits)

    def size_bits(self) -> int:
        return self.n * self.low_width + self.high.n


def pack_monotone(values: np.ndarray) -> bytes:
    """A non-decreasing sequence with its header; see :func:`unpack_monotone`."""
    m = MonotoneSeq(values)
    low, high = m.encode()
    return np.array([m.n, m.low_width, m.high.n], "<u4").tobytes() + low + high


def unpack_monotone(raw: bytes) -> np.ndarray:
    n, width, bits = np.frombuffer(raw, "<u4", 3).tolist()
    size = -(-n * width // 8)
    low = SymbolArray.decode(raw[12 : 12 + size], n, width) if width else np.zeros(n, np.int64)
    high = np.flatnonzero(np.unpackbits(np.frombuffer(raw, np.uint8, offset=12 + size), count=bits)) - np.arange(n)
    return (high << width) | low


def pack_numbers(values: np.ndarray) -> bytes:
    """Numbers at the width of the largest."""
    s = SymbolArray(values)
    return np.array([len(s.values), s.width], "<u4").tobytes() + s.encode()


def unpack_numbers(raw: bytes) -> np.ndarray:
    n, width = np.frombuffer(raw, "<u4", 2).tolist()
    return SymbolArray.decode(raw[8:], n, width)


def pack_text(text: bytes) -> bytes:
    """Bytes at the width of their own alphabet, which goes in front."""
    x = np.frombuffer(text, np.uint8)
    alphabet, codes = np.unique(x, return_inverse=True)
    s = SymbolArray(codes, max(len(alphabet), 1))
    return np.array([len(x), len(alphabet)], "<u4").tobytes() + alphabet.tobytes() + s.encode()


def unpack_text(raw: bytes) -> bytes:
    n, size = np.frombuffer(raw, "<u4", 2).tolist()
    if not n:
        return b""
    alphabet = np.frombuffer(raw, np.uint8, size, 8)
    return alphabet[SymbolArray.decode(raw[8 + size :], n, width_of(size - 1))].tobytes()


class DegreeTree:
    """An ordinal tree as preorder unary degrees: ``(`` for each child and one ``)`` per node, after a leading ``(``.

    Node numbers are preorder numbers from 0.
    """

    def __init__(self, bits: np.ndarray):
        bits = np.asarray(bits, np.uint8)
        self.bits = bits
        ends = np.flatnonzero(bits[1:] == 0)
        self.degree = np.diff(np.concatenate(([-1], ends))) - 1
        n = len(self.degree)
        self.parent, self.ordinal, self.size = np.full(n, -1), np.zeros(n, np.int64), np.ones(n, np.int64)
        self.first = np.concatenate(([0], np.cumsum(self.degree)))[:-1]
        self.children = np.zeros(max(n - 1, 0), np.int64)
        stack: list[list[int]] = []
        for v in range(n):
            if v:
                while stack[-1][1] == self.degree[stack[-1][0]]:
                    stack.pop()
                u = stack[-1]
                self.parent[v], self.ordinal[v] = u[0], u[1]
                self.children[self.first[u[0]] + u[1]] = v
                u[1] += 1
            stack.append([v, 0])
        for v in range(n - 1, 0, -1):
            self.size[self.parent[v]] += self.size[v]

    @classmethod
    def of_degrees(cls, degrees: np.ndarray) -> DegreeTree:
        degrees = np.asarray(degrees, np.int64)
        bits = np.ones(1 + int(degrees.sum()) + len(degrees), np.uint8)
        bits[np.cumsum(degrees + 1)] = 0
        return cls(bits)

    def text(self) -> str:
        return "".join("()"[1 - int(b)] for b in self.bits)

    def child(self, v: int, i: int) -> int:
        return int(self.children[self.first[v] + i])

    def child_nodes(self, v: int) -> np.ndarray:
        return self.children[self.first[v] : self.first[v] + self.degree[v]]

    def ancestor(self, v: int, j: int) -> int:
        for _ in range(j):
            v = int(self.parent[v])
        return v

    def pos_of(self, dfs: int) -> int:
        """Place of the opening symbol, in its parent's group, of a node; 0 for the root."""
        if dfs == 0:
            return 0
        u = int(self.parent[dfs])
        start = 1 + int(self.first[u]) + u
        return start + int(self.ordinal[dfs])

    def dfs_of(self, pos: int) -> int:
        if pos == 0:
            return 0
        node = int((self.bits[1:pos] == 0).sum())
        return self.child(node, pos - (1 + int(self.first[node]) + node))

    def size_bits(self) -> int:
        return len(self.bits)


class LabelledTree:
    """A degree tree whose nodes carry the symbol of the edge from their parent; siblings' symbols ascend."""

    def __init__(self, tree: DegreeTree, symbols: np.ndarray):
        self.tree, self.symbols = tree, np.asarray(symbols)

    def child_by(self, v: int, symbol: int) -> int:
        """The child reached by a symbol, or -1; binary search among the siblings."""
        own = self.tree.child_nodes(v)
        at = int(np.searchsorted(self.symbols[own], symbol))
        return int(own[at]) if at < len(own) and self.symbols[own[at]] == symbol else -1


class SymbolGroups:
    """Sets of symbols, one per group, each ascending."""

    def __init__(self, groups: list[list[int]]):
        self.cuts = np.concatenate(([0], np.cumsum([len(g) for g in groups])))
        self.flat = np.array([x for g in groups for x in g], np.int64)

    def find(self, group: int, symbol: int) -> int:
        """Ordinal of a symbol in its group, or -1."""
        own = self.flat[self.cuts[group] : self.cuts[group + 1]]
        at = int(np.searchsorted(own, symbol))
        return at if at < len(own) and own[at] == symbol else -1
