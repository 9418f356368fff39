"""Encoding of whole texts by way of a bounded table of pre-tokenisation pieces.

Pieces are independent of each other, so each is encoded once and then looked up. A piece of up to 7 bytes is its own key;
a longer one is keyed by its 64-bit hash, and every hit is confirmed on its bytes, so no two pieces can be taken for each
other. Cutting, hashing, lookup and assembly are vectorised over many texts at once; only new pieces, pieces of over
``LONGEST`` bytes and pieces whose key another one holds go through Python one by one. The table starts anew when full,
which changes no result.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
import regex

from .common import RangeHash, slabs, splitmix

#: Pieces that the table holds; it has twice as many slots.
MAX_PIECES = 1 << 20
#: Bytes of a piece that the table takes.
LONGEST = 256

#: Fixed value: the pre-tokenisation pattern of the public byte-level vocabularies.
STANDARD = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

OTHER, SPACE, LETTER, DIGIT = range(4)
KIND = np.zeros(256, np.uint8)
KIND[[9, 10, 11, 12, 13, 32]] = SPACE
KIND[48:58] = DIGIT
KIND[[*range(65, 91), *range(97, 123), *range(0xC3, 0xCA), *range(0x80, 0xC0)]] = LETTER
#: Bytes of characters whose classes the vectorised cut doesn't know, and the apostrophe, which may begin a contraction.
ODD = np.zeros(256, bool)
ODD[[0x1C, 0x1D, 0x1E, 0x1F, 0x27, 0xC0, 0xC1, 0xC2, *range(0xCA, 0x100)]] = True


def odd_rows(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Rows that hold more than ASCII and Latin letters up to U+024F."""
    odd = ODD[data]
    before = data[:-1]
    odd[1:] |= (before == 0xC3) & ((data[1:] == 0x97) | (data[1:] == 0xB7)) | (before == 0xC9) & (data[1:] >= 0x90)
    row = np.searchsorted(offs, np.flatnonzero(odd), side="right") - 1
    return np.unique(row)


def standard_cuts(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Piece starts of the standard pattern in rows without odd bytes. A piece is a run of one class with a space before
    it, if there is one; of white space before something else, the last character is not in the run's piece."""
    kind = KIND[data]
    n = len(data)
    first = np.zeros(n + 1, bool)
    first[offs] = True
    first = first[:n]
    cut = first.copy()
    cut[1:] |= kind[1:] != kind[:-1]
    leave = np.flatnonzero((kind[:-1] == SPACE) & (kind[1:] != SPACE) & ~first[1:]) + 1
    cut[leave - 1] = True
    cut[leave[data[leave - 1] == 32]] = False
    return np.flatnonzero(cut)


class PieceTable:
    """``encode_pieces`` gives the ids of a list of pieces (bytes)."""

    def __init__(self, pattern: str, encode_pieces: Callable[[list[bytes]], list[list[int]]]):
        self.standard = pattern == STANDARD
        self.find = regex.compile(pattern).findall
        self.encode_pieces = encode_pieces
        self.clear()

    def clear(self) -> None:
        self.count = self.used = 0
        self.key = np.zeros(2 * MAX_PIECES, np.uint64)
        self.number = np.zeros(2 * MAX_PIECES, np.int32)
        self.at = np.zeros(MAX_PIECES + 1, np.int64)
        self.ids = np.zeros(1 << 20, np.uint32)
        # what confirms a hit: a piece's length, its first and last eight bytes, and all bytes of those of over 16
        self.length = np.zeros(MAX_PIECES, np.int32)
        self.ends = np.zeros((2, MAX_PIECES), np.uint64)
        self.long: dict[int, bytes] = {}

    def _cuts(self, data: np.ndarray, offs: np.ndarray) -> np.ndarray:
        """Piece starts in all rows."""
        if not len(data):
            return np.empty(0, np.int64)
        odd = odd_rows(data, offs) if self.standard else np.arange(len(offs) - 1)
        cuts = standard_cuts(data, offs) if self.standard else np.empty(0, np.int64)
        if not len(odd):
            return cuts
        row = np.searchsorted(offs, cuts, side="right") - 1
        parts = [cuts[~np.isin(row, odd)]]
        for r in odd:
            text = data[offs[r] : offs[r + 1]].tobytes().decode()
            sizes = np.fromiter((len(p.encode()) for p in self.find(text)), np.int64)
            parts.append(offs[r] + np.cumsum(sizes) - sizes)
        return np.sort(np.concatenate(parts))

    def _look(self, hashes: np.ndarray) -> np.ndarray:
        """Numbers of known hashes, -1 for others."""
        mask = np.int64(2 * MAX_PIECES - 1)
        slot = (hashes >> np.uint64(40)).astype(np.int64) & mask
        held = self.key[slot]
        out = np.where(held == hashes, self.number[slot], -1)
        open_ = np.flatnonzero((held != hashes) & (held != 0))
        while len(open_):
            slot[open_] = (slot[open_] + 1) & mask
            held = self.key[slot[open_]]
            same = held == hashes[open_]
            out[open_[same]] = self.number[slot[open_[same]]]
            open_ = open_[~same & (held != 0)]
        return out

    def _keys(self, data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Keys, and the first and last eight bytes (zeros beyond a short piece) as numbers."""
        size = end - start
        eights = np.lib.stride_tricks.sliding_window_view(np.concatenate((data, np.zeros(8, np.uint8))), 8)
        first = eights[start].view("<u8").ravel()
        last = eights[np.maximum(end - 8, start)].view("<u8").ravel()
        spare = (np.maximum(8 - size, 0) * 8).astype(np.uint64)
        mask = np.uint64(0xFFFFFFFFFFFFFFFF) >> spare
        first, last = first & mask, last & mask
        with np.errstate(over="ignore"):
            key = splitmix(first | size.astype(np.uint64) << np.uint64(56))
        long = np.flatnonzero(size > 7)
        key[long] = RangeHash(data)(start[long], end[long])
        return np.where(key == 0, np.uint64(1), key), first, last

    def _add(self, keys: np.ndarray, pieces: list[bytes], ends: np.ndarray) -> None:
        """Adds new distinct keys."""
        ids = self.encode_pieces(pieces)
        mask = np.int64(2 * MAX_PIECES - 1)
        sizes = np.fromiter(map(len, ids), np.int64, len(ids))
        flat = np.fromiter((i for one in ids for i in one), np.uint32, int(sizes.sum()))
        while self.used + len(flat) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        self.ids[self.used : self.used + len(flat)] = flat
        lo, hi = self.count, self.count + len(keys)
        numbers = np.arange(lo, hi, dtype=np.int32)
        self.at[lo + 1 : hi + 1] = self.used + np.cumsum(sizes)
        self.length[lo:hi] = [len(p) for p in pieces]
        self.ends[:, lo:hi] = ends
        self.long.update((lo + k, p) for k, p in enumerate(pieces) if len(p) > 16)
        self.used += len(flat)
        self.count += len(keys)
        slot = (keys >> np.uint64(40)).astype(np.int64) & mask
        left = np.arange(len(keys))
        while len(left):
            free = left[self.key[slot[left]] == 0]
            _, one = np.unique(slot[free], return_index=True)
            put = free[one]
            self.key[slot[put]], self.number[slot[put]] = keys[put], numbers[put]
            placed = np.zeros(len(keys), bool)
            placed[put] = True
            left = left[~placed[left]]
            slot[left] = (slot[left] + (self.key[slot[left]] != 0)) & mask

    def _confirmed(self, data: np.ndarray, start: np.ndarray, end: np.ndarray, first: np.ndarray, last: np.ndarray, found: np.ndarray) -> np.ndarray:
        """Whether each piece is the one that its key led to."""
        size = end - start
        out = (self.length[found] == size) & (self.ends[0, found] == first) & (self.ends[1, found] == last)
        for k in np.flatnonzero(out & (size > 16)).tolist():
            out[k] = self.long[int(found[k])] == data[start[k] : end[k]].tobytes()
        return out

    def _ids(self, data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of at most ``MAX_PIECES`` pieces, and where each piece's begin."""
        cut = lambda where: [data[x:y].tobytes() for x, y in zip(start[where].tolist(), end[where].tolist())]
        keys, first, last = self._keys(data, start, end)
        wanted = end - start <= LONGEST
        found = self._look(keys)
        missing = np.flatnonzero(wanted & (found < 0))
        if len(missing):
            fresh, where = np.unique(keys[missing], return_index=True)
            if self.count + len(fresh) > MAX_PIECES:
                self.clear()
                missing = np.flatnonzero(wanted)
                fresh, where = np.unique(keys[missing], return_index=True)
            where = missing[where]
            self._add(fresh, cut(where), np.stack((first[where], last[where])))
            found = self._look(keys)
        known = found >= 0
        known[known] = self._confirmed(data, start[known], end[known], first[known], last[known], found[known])
        size = np.where(known, self.at[found + 1] - self.at[found], 0)
        other = np.flatnonzero(~known)
        apart = self.encode_pieces(cut(other)) if len(other) else []
        size[other] = [len(x) for x in apart]
        total = np.concatenate(([0], np.cumsum(size)))
        take = np.arange(total[-1]) + np.repeat(np.where(known, self.at[found], 0) - total[:-1], size)
        if not len(other):
            return self.ids[take], total
        spliced = np.repeat(~known, size)
        out = self.ids[np.where(spliced, 0, take)]
        out[spliced] = np.fromiter((i for one in apart for i in one), np.uint32)
        return out, total

    def encode(self, column: pa.Array) -> list[np.ndarray]:
        """Ids of each text as unsigned 32-bit integers; nulls and empty texts have none."""
        out: list[np.ndarray] = []
        for slab in slabs(column):
            data, offs = slab.data, slab.offs
            start = self._cuts(data, offs)
            end = np.append(start[1:], len(data))[: len(start)]
            ids, totals, base = [], [np.zeros(1, np.int64)], 0
            for lo in range(0, len(start), MAX_PIECES):
                part = slice(lo, lo + MAX_PIECES)
                made, total = self._ids(data, start[part], end[part])
                ids.append(made)
                totals.append(total[1:] + base)
                base += len(made)
            flat = np.concatenate(ids) if ids else np.empty(0, np.uint32)
            cut = np.concatenate(totals)[np.searchsorted(start, offs)]
            out += [flat[x:y] for x, y in zip(cut[:-1], cut[1:])]
        return out
