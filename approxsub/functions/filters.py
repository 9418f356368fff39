"""Candidate filters in front of the distance table, over blocks of strings in numpy.

A filter looks up the grams of a block's strings among those of the keys and tells the walk, node by node, which strings may
lie within the cap of a key below. Grams meet by hash; as what is left goes through the distance table, a collision costs
time only. Keys that a filter can't judge meet all strings.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from ..operators.trie import Trie, build
from .distance import pieces
from .kernel import Strings

#: Strings whose grams are marked at once, and bits of a block's (node, string) table.
SLICE, BITS = 512, 1 << 28


def gram_hashes(flat: np.ndarray, n: int) -> np.ndarray:
    """A number for each run of ``n`` codes, equal for equal runs."""
    out = np.zeros(max(len(flat) - n + 1, 0), np.uint64)
    with np.errstate(over="ignore"):
        for k in range(n):
            out = (out ^ flat[k : k + len(out)]) * np.uint64(0x9FB21C651E98DF25)
            out ^= out >> np.uint64(29)
    return out


def _held(strings: Strings, lo: int, hi: int, n: int, value: np.ndarray) -> np.ndarray:
    """Whether each gram (of sorted hashes ``value``) lies in each of the strings ``lo..hi``."""
    out = np.zeros((len(value), hi - lo), bool)
    a, b = int(strings.at[lo]), int(strings.at[hi - 1] + strings.n[hi - 1])
    if b - a < n or not len(value):
        return out
    h = gram_hashes(strings.flat[a:b].astype(np.uint64), n)
    sid = np.repeat(np.arange(lo, hi), strings.n[lo:hi])[: len(h)]
    at = np.minimum(np.searchsorted(value, h), len(value) - 1)
    hit = (value[at] == h) & (np.arange(a, a + len(h)) + n <= strings.at[sid] + strings.n[sid])
    out[at[hit], sid[hit] - lo] = True
    return out


class Filter:
    """Either filter over a trie of the keys. ``free``: keys that it can't judge; ``judged``: nodes of the others."""

    free: np.ndarray
    judged: np.ndarray

    @staticmethod
    def of(keys: list[str], cap: int, method: str, gram: int = 2, trie: Trie | None = None) -> GramFilter | PieceFilter:
        trie = build(keys) if trie is None else trie
        made = GramFilter.over(trie, cap, gram) if method == "gram" else PieceFilter.over(keys, trie, cap)
        made.free = np.setdiff1d(np.arange(len(keys)), trie.key[made.judged])
        return made


@dataclass
class GramFilter(Filter):
    """A key's grams that a string lacks, counted down the trie: beyond ``most`` no key below can lie within the cap."""

    n: int
    most: int
    value: np.ndarray
    gram: np.ndarray
    judged: np.ndarray

    @staticmethod
    def over(trie: Trie, cap: int, n: int = 2) -> GramFilter:
        """At least ``len - n + 1 - n * cap`` places of a key have their n-gram in a string within the cap."""
        ends = [np.arange(len(trie.char))]
        for _ in range(n - 1):
            ends.append(np.maximum(trie.parent[ends[-1]], 0))
        whole = np.flatnonzero(trie.depth >= n)
        flat = np.stack([trie.char[e[whole]] for e in reversed(ends)], 1).astype(np.uint64).ravel()
        value, place = np.unique(gram_hashes(flat, n)[::n], return_inverse=True)
        gram = np.full(len(trie.char), -1)
        gram[whole] = place
        return GramFilter(n, n * cap, value, gram, (trie.key >= 0) & (trie.depth - n + 1 > n * cap))

    def strings_at_once(self) -> int:
        return max(8, BITS // 8 // max(len(self.value), 1))

    def of_block(self, strings: Strings, lo: int, hi: int) -> GramBlock:
        return GramBlock(self, ~_held(strings, lo, hi, self.n, self.value))


@dataclass
class GramBlock:
    filter: GramFilter
    lacks: np.ndarray

    def start(self) -> np.ndarray:
        return np.zeros(self.lacks.shape[1], np.min_scalar_type(self.filter.most + 1))

    def child(self, node: int, before: np.ndarray) -> tuple[np.ndarray, np.ndarray | None]:
        """Grams that the block's strings lack at a node (beyond ``most`` they are not told apart), and which strings go on
        (None: all)."""
        gram = self.filter.gram[node]
        if gram < 0:
            return before, None
        missed = before + self.lacks[gram]
        np.minimum(missed, self.filter.most + 1, out=missed)
        passed = missed <= self.filter.most
        return missed, None if passed.all() else passed

    def left(self, trie: Trie, weight: np.ndarray) -> int:
        """Pairs of judged keys and strings (by weight) that the filter leaves."""
        total, stack = 0, [(0, self.start())]
        while stack:
            node, before = stack.pop()
            for child in range(int(trie.lo[node]), int(trie.hi[node])):
                missed, passed = self.child(child, before)
                if self.filter.judged[child]:
                    total += int(weight.sum() if passed is None else weight[passed].sum())
                if passed is None or passed.any():
                    stack.append((child, missed))
        return total


@dataclass
class PieceFilter(Filter):
    """Sorted hashes of the keys' pieces by length, and each key's pieces as places among all of them (-1: a key too short to
    be judged)."""

    value: dict[int, np.ndarray]
    key_pieces: np.ndarray
    node_of: np.ndarray
    levels: list[tuple[int, int]]
    lo: np.ndarray
    hi: np.ndarray
    judged: np.ndarray

    @staticmethod
    def over(keys: list[str], trie: Trie, cap: int) -> PieceFilter:
        """One of a key's ``cap + 1`` pieces lies whole in a string within the cap."""
        nodes = np.flatnonzero(trie.key >= 0)
        cut = [pieces(keys[k], cap) for k in trie.key[nodes].tolist()]
        listed: dict[int, dict[str, int]] = {}
        for own in cut:
            for p in own:
                listed.setdefault(len(p), {}).setdefault(p, 0)
        value, first = {}, 0
        for n, own in sorted(listed.items()):
            h = gram_hashes(np.frombuffer("".join(own).encode("utf-32-le"), np.uint32).astype(np.uint64), n)[::n]
            value[n], place = np.unique(h, return_inverse=True)
            listed[n] = dict(zip(own, (place + first).tolist()))
            first += len(value[n])
        table = np.array([[listed[len(p)][p] for p in own] if own else [-1] * (cap + 1) for own in cut], np.int64).reshape(len(nodes), cap + 1)
        edge = np.searchsorted(trie.depth, np.arange(int(trie.depth.max()) + 2))
        levels = list(zip(edge[:-1].tolist(), edge[1:].tolist()))
        judged = np.zeros(len(trie.char), bool)
        judged[nodes] = table[:, 0] >= 0
        return PieceFilter(value, table, nodes, levels, trie.lo, trie.hi, judged)

    def strings_at_once(self) -> int:
        return max(8, BITS // (len(self.lo) + sum(map(len, self.value.values()))))

    def of_keys(self, strings: Strings, lo: int, hi: int) -> np.ndarray:
        """A packed row for each node: the strings that hold a piece of the key that ends there."""
        held = np.zeros((sum(map(len, self.value.values())), -(-(hi - lo) // 8)), np.uint8)
        first = 0
        for n, value in self.value.items():
            for a in range(lo, hi, SLICE):
                b = min(a + SLICE, hi)
                held[first : first + len(value), (a - lo) // 8 : -(-(b - lo) // 8)] = np.packbits(_held(strings, a, b, n, value), axis=1)
            first += len(value)
        out = np.zeros((len(self.lo), held.shape[1]), np.uint8)
        free = self.key_pieces[:, 0] < 0
        out[self.node_of[free]] = 255
        nodes, own = self.node_of[~free], self.key_pieces[~free]
        for a in range(0, len(nodes), 4096):
            some = held[own[a : a + 4096, 0]]
            for k in range(1, own.shape[1]):
                some |= held[own[a : a + 4096, k]]
            out[nodes[a : a + 4096]] = some
        return out

    def of_block(self, strings: Strings, lo: int, hi: int) -> PieceBlock:
        out = self.of_keys(strings, lo, hi)
        # children stand together and in the order of their parents, so a level's rows are joined from the deepest one up
        for a, b in reversed(self.levels[:-1]):
            inner = np.arange(a, b)[self.hi[a:b] > self.lo[a:b]]
            if len(inner):
                end = int(self.hi[inner[-1]])
                out[inner] |= np.bitwise_or.reduceat(out[:end], self.lo[inner], axis=0)
        return PieceBlock(out, hi - lo, np.bitwise_and.reduce(out[:, : (hi - lo) // 8], axis=1) == 255)


@dataclass
class PieceBlock:
    """``most``: nodes at which all strings, but for the last seven at most, go on."""

    below: np.ndarray
    strings: int
    most: np.ndarray

    def start(self) -> None:
        return None

    def child(self, node: int, before: None) -> tuple[None, np.ndarray | None]:
        """Which of the block's strings hold a piece of a key at or below a node (None: all or nearly all)."""
        return None, None if self.most[node] else np.unpackbits(self.below[node])[: self.strings].view(bool)


def filtered_pairs(may: Filter, trie: Trie, strings: Strings) -> tuple[int, int]:
    """(key, string) pairs of the keys that the filter judges, by the strings' weights: those it leaves, and all."""
    left, n, step = 0, len(strings.n), may.strings_at_once()
    for lo in range(0, n, step):
        hi = min(lo + step, n)
        weight = strings.weight[lo:hi]
        if isinstance(may, GramFilter):
            left += may.of_block(strings, lo, hi).left(trie, weight)
        else:
            own = may.of_keys(strings, lo, hi)
            left += sum(int(weight[np.unpackbits(own[k])[: hi - lo].view(bool)].sum()) for k in np.flatnonzero(may.judged))
    return left, int(may.judged.sum()) * int(strings.weight.sum())
