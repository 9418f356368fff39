"""The trie walk with one bit for each cell and distance: bit ``j`` of plane ``k`` says that row ``i`` holds a value of at most
``k`` in column ``j``.

A row's planes follow from its parent's by shifts and masks on 64 columns at a time, for all strings of a block at once. A
word belongs to one string. Where keys are short, the words of a long string overlap so far that each substring within the cap
of a key lies whole in one of them: no bit moves from word to word then, and a word whose planes are empty stays so. Else
words continue each other, and an empty one can fill again from the left. Where few words may hold a bit, a block goes on with
those alone, which prunes columns by 64 as the interval does one by one.

A node whose block has few words waits with others, and their subtrees are walked together, a level of all of them at a time:
(node, word) pairs with a row each, so that small blocks cost no more than their words.

Columns behind a string's end are not masked: no letter is there, so what they hold is no less than a value of the string.
"""

from __future__ import annotations

from functools import cached_property

import numpy as np

from ..operators.trie import Trie
from .filters import Filter
from .kernel import Strings, Tally

#: Words of a block of strings; those below which a node waits for others, and (node, word) pairs of one step then.
WORDS, FEW, PAIRS = 1 << 14, 1 << 11, 1 << 14
#: Longest substrings for which words overlap.
OVERLAP = 40
ONE, TOP = np.uint64(1), np.uint64(63)


def words_of(n: np.ndarray, reach: int) -> np.ndarray:
    """Words of strings of ``n`` characters. Column 0 is the empty substring, so a word has 63 characters at first."""
    return n // 64 + 1 if reach > OVERLAP else 1 + np.maximum(-(-(n - 63) // (64 - reach)), 0)


class Block:
    """Strings as words: a mask for each letter of the alphabet, owners, and whether a word continues the one before it (None:
    no word does)."""

    def __init__(self, strings: Strings, sids: np.ndarray, alphabet: np.ndarray, reach: int):
        words = words_of(strings.n[sids], reach)
        first = np.cumsum(words) - words
        self.owner = np.repeat(sids, words)
        self.goes_on = None
        if reach > OVERLAP and (words > 1).any():
            self.goes_on = np.ones(len(self.owner), np.uint64)
            self.goes_on[first] = 0
        self.width = int(words[0]) if self.goes_on is None and words[0] < 32 and (words == words[0]).all() else 0
        begin = (np.arange(len(self.owner)) - np.repeat(first, words)) * (64 if reach > OVERLAP else 64 - reach)
        at = begin[:, None] + np.arange(-1, 63)
        inside = (at >= 0) & (at < strings.n[self.owner][:, None])
        at += strings.at[self.owner][:, None]
        columns = np.where(inside, strings.flat[np.minimum(at, len(strings.flat) - 1)], 0)
        #: A row for each letter of the alphabet, in its order.
        self.letters = np.empty((len(alphabet), len(self.owner)), np.uint64)
        for k, c in enumerate(alphabet):
            self.letters[k] = np.packbits(columns == c if c else inside & (columns == 0), axis=1, bitorder="little").view("<u8").ravel()


class View:
    """The words that a block goes on with: which they are (None: all), their owners, and how many a string has (0: not equally
    many)."""

    def __init__(self, own: np.ndarray | None, goes_on: np.ndarray | None, owner: np.ndarray, width: int, weight: np.ndarray | None):
        self.own, self.goes_on, self.owner, self.width, self.each = own, goes_on, owner, width, weight

    @cached_property
    def first(self) -> np.ndarray:
        """Where each string begins."""
        return np.flatnonzero(np.append(True, self.owner[1:] != self.owner[:-1]))

    @cached_property
    def sid(self) -> np.ndarray:
        return self.owner if self.width == 1 else self.owner[:: self.width] if self.width else self.owner[self.first]

    @cached_property
    def weight(self) -> np.ndarray | None:
        return None if self.each is None else self.each[self.sid]

    def kept(self, live: np.ndarray) -> tuple[np.ndarray, View]:
        at = np.flatnonzero(live)
        if self.width > 1 and 4 * len(at) > len(live):
            # strings stay whole while many of their words do, so that they are as easily told apart
            some = _joined(live, self.width)
            at = (np.flatnonzero(some)[:, None] * self.width + np.arange(self.width)).ravel()
            return at, View(at if self.own is None else self.own[at], None, self.owner[at], self.width, self.each)
        joined = None
        if self.goes_on is not None:
            joined = self.goes_on[at]
            joined[1:] &= (np.diff(at) == 1).astype(np.uint64)
            joined[0] = 0
        return at, View(at if self.own is None else self.own[at], joined, self.owner[at], int(self.width == 1), self.each)


def _joined(words: np.ndarray, width: int) -> np.ndarray:
    """The greatest value of each string's ``width`` words."""
    grid = words.reshape(-1, width)
    out = grid[:, 0].copy()
    for k in range(1, width):
        np.maximum(out, grid[:, k], out=out)
    return out


def _shift(planes: np.ndarray, goes_on: np.ndarray | None) -> np.ndarray:
    """Moves every column one to the right, in place; nothing comes from another string."""
    carry = None
    if goes_on is not None:
        carry = planes[..., :-1] >> TOP
        carry &= goes_on[1:]
    np.left_shift(planes, ONE, out=planes)
    if carry is not None:
        planes[..., 1:] |= carry
    return planes


def _row(planes: np.ndarray, letter: np.ndarray, goes_on: np.ndarray | None) -> np.ndarray:
    """The next row: a match on the diagonal keeps its value; a step from any neighbour costs one."""
    if goes_on is None:
        out = planes << ONE
    else:
        out = _shift(planes.copy(), goes_on)
    out &= letter
    for k in range(1, len(out)):
        # from the diagonal and from the left in one shift, then from above
        moved = _shift(planes[k - 1] | out[k - 1], goes_on)
        moved |= planes[k - 1]
        out[k] |= moved
    return out


def _near(planes: np.ndarray) -> np.ndarray:
    """How many planes of each word hold a bit."""
    near = (planes[0] != 0).view(np.uint8)
    for plane in planes[1:]:
        near += (plane != 0).view(np.uint8)
    return near


def _count(tally: Tally, key: int, planes: np.ndarray, view: View, pairs: bool) -> None:
    """Adds a key's strings at their least distance: the more planes hold a bit, the less it is."""
    near = _near(planes)
    if not view.width:
        near = np.maximum.reduceat(near, view.first)
    elif view.width > 1:
        near = _joined(near, view.width)
    # sums of weights stay far below 2 ** 53, which doubles hold exactly
    tally.hits[key] += np.bincount(near, view.weight, len(planes) + 1)[:0:-1].astype(np.int64)
    if pairs:
        some = np.flatnonzero(near)
        if len(some):
            tally.pairs.append(np.stack([np.full(len(some), key), view.sid[some], len(planes) - near[some].astype(np.int64)], 1))


def _may_fill(last: np.ndarray, goes_on: np.ndarray, reach: int) -> np.ndarray:
    """Words that hold a bit or may get one from those before them, when bits move ``reach`` columns at most."""
    live = last != 0
    if reach < 64:
        live[1:] |= (last[:-1] >> np.uint64(64 - max(reach, 1)) != 0) & (goes_on[1:] != 0)
        return live
    for _ in range(-(-reach // 64)):
        live[1:] |= live[:-1] & (goes_on[1:] != 0)
    return live


def _few(tally: Tally, trie: Trie, block: Block, letter: np.ndarray, waiting: list[tuple], weight: np.ndarray, prune: bool, pairs: bool) -> None:
    """Walks the subtrees below all ``waiting`` nodes: (node, words, planes). A group is a run of words that go on with the
    children ``lo..hi``."""
    cap = len(waiting[0][2]) - 1
    nodes = np.array([w[0] for w in waiting])
    stack = [(trie.lo[nodes], trie.hi[nodes], np.array([len(w[1]) for w in waiting]), np.concatenate([w[1] for w in waiting]), np.concatenate([w[2] for w in waiting], axis=1))]
    hits, masks, total = tally.hits.reshape(-1), block.letters.reshape(-1), len(block.owner)
    while stack:
        lo, hi, size, word, planes = stack.pop()
        # what one step makes stays near the bound; the rest waits
        take = int(np.searchsorted(np.cumsum((hi - lo) * size), PAIRS, side="right"))
        if not take:
            some = max(1, PAIRS // int(size[0]))
            if hi[0] - lo[0] > some:
                rest = lo.copy()
                rest[0] += some
                stack.append((rest, hi, size, word, planes))
                lo, hi = lo[:1], lo[:1] + some
            elif len(lo) > 1:
                stack.append((lo[1:], hi[1:], size[1:], word[size[0] :], planes[:, size[0] :]))
                lo, hi = lo[:1], hi[:1]
            take = 1
        elif take < len(lo):
            cut = int(size[:take].sum())
            stack.append((lo[take:], hi[take:], size[take:], word[cut:], planes[:, cut:]))
            lo, hi = lo[:take], hi[:take]
        size = size[:take]
        kids = hi - lo
        of = np.repeat(np.arange(take), kids)
        child = np.arange(len(of)) + np.repeat(lo - (np.cumsum(kids) - kids), kids)
        many = size[of]
        begin = np.cumsum(many) - many
        at = np.arange(int(many.sum())) + np.repeat((np.cumsum(size) - size)[of] - begin, many)
        own = word.take(at)
        row = _row(planes.take(at, 1), masks.take(np.repeat(letter[child] * total, many) + own), None)
        tally.visited += len(child)
        tally.cells += 64 * len(at)
        if prune:
            live = row[cap] != 0
            many = np.add.reduceat(live, begin, dtype=np.int64)
            live = np.flatnonzero(live)
            own, row = own.take(live), row.take(live, 1)
            left = many > 0
            child, many = child[left], many[left]
            if not len(child):
                continue
        key = trie.key[child]
        if (key >= 0).any():
            asked = np.repeat(key, many)
            near, who = _near(row), block.owner.take(own)
            if block.width != 1:
                first = np.flatnonzero(np.concatenate(([True], (who[1:] != who[:-1]) | (asked[1:] != asked[:-1]))))
                near, who, asked = np.maximum.reduceat(near, first), who[first], asked[first]
            some = np.flatnonzero((near > 0) & (asked >= 0))
            near, who, asked = cap + 1 - near[some].astype(np.int64), who[some], asked[some]
            np.add.at(hits, asked * (cap + 1) + near, weight[who])
            if pairs and len(some):
                tally.pairs.append(np.stack([asked, who, near], 1))
        lo, hi = trie.lo[child], trie.hi[child]
        inner = hi > lo
        if inner.all():
            stack.append((lo, hi, many, own, row))
        elif inner.any():
            on = np.flatnonzero(np.repeat(inner, many))
            stack.append((lo[inner], hi[inner], many[inner], own.take(on), row.take(on, 1)))


def bitwalk(trie: Trie, strings: Strings, cap: int, keys: int, *, prune: bool = True, may: Filter | None = None, pairs: bool = False, words: int = WORDS, together: bool = False) -> Tally:
    """Runs all strings through the trie. ``cells`` and ``physical`` are the columns of the words that were worked on. Without
    ``prune`` every row of every string is made. ``may``: a filter that says which strings a node has to meet; others are
    left out where they are half of a block, and can't be hits where they are not. ``together``: (node, word) pairs of the
    whole trie are walked level by level, not node by node."""
    tally = Tally(np.zeros((keys, cap + 1), np.int64))
    lo = 0
    alphabet = np.unique(trie.char[1:])
    lo_of, hi_of, key_of = trie.lo.tolist(), trie.hi.tolist(), trie.key.tolist()
    letter = np.searchsorted(alphabet, trie.char)
    letter_of, depth_of = letter.tolist(), trie.depth.tolist()
    deepest = int(trie.depth.max())
    each = words_of(strings.n, deepest + cap)
    size = np.cumsum(each)
    # a block that is half full ends where strings of another number of words begin
    turn = np.append(0, np.flatnonzero(np.diff(each)) + 1)
    weight = None if (strings.weight == 1).all() else strings.weight.astype(np.float64)
    while lo < len(strings.n):
        hi = max(lo + 1, int(np.searchsorted(size, (size[lo - 1] if lo else 0) + words, side="right")))
        last = int(turn[np.searchsorted(turn, hi, side="right") - 1])
        hi = last if last > lo and 2 * (size[last - 1] - (size[lo - 1] if lo else 0)) > words else hi
        hi = min(hi, lo + may.strings_at_once()) if may else hi
        block = Block(strings, np.arange(lo, hi), alphabet, deepest + cap)
        everything = np.full((cap + 1, len(block.owner)), ~np.uint64(0))
        every = View(None, block.goes_on, block.owner, block.width, weight)
        waiting, waits = [], 0
        if block.goes_on is None and (together or len(block.owner) < FEW):
            waiting.append((0, np.arange(len(block.owner)), everything))
            _few(tally, trie, block, letter, waiting, strings.weight, prune, pairs)
            lo = hi
            continue
        held = may.of_block(strings, lo, hi) if may else None
        stack = [(0, lo_of[0], everything, every, held.start() if held else None)]
        while stack:
            node, child, planes, view, before = stack.pop()
            if child == hi_of[node]:
                continue
            # one child at a time, so that rows of one path are all that is kept
            stack.append((node, child + 1, planes, view, before))
            state = None
            if held:
                state, passed = held.child(child, before)
                left = None if passed is None else passed[view.sid - lo]
                if left is not None and 2 * (some := int(np.count_nonzero(left))) < len(left):
                    if not some:
                        continue
                    at, view = view.kept(left if view.width == 1 else np.repeat(left, view.width) if view.width else np.repeat(left, np.diff(np.append(view.first, len(view.owner)))))
                    planes = planes.take(at, 1)
            mask = block.letters[letter_of[child]]
            row = _row(planes, mask if view.own is None else mask.take(view.own), view.goes_on)
            tally.visited += 1
            tally.cells += 64 * row.shape[1]
            last = row[cap]
            many = int(np.count_nonzero(last)) if prune else len(last)
            if not many:
                continue
            if 4 * many < 3 * len(last):
                # without links only words that hold a bit go on; else a column moves by one for each letter to come and each insertion
                live = last != 0 if view.goes_on is None else _may_fill(last, view.goes_on, deepest - depth_of[child] + cap)
                at, fewer = view.kept(live)
                if len(at) < len(last):
                    row, view = row.take(at, 1), fewer
            if key_of[child] >= 0:
                _count(tally, key_of[child], row, view, pairs)
            if hi_of[child] == lo_of[child]:
                continue
            if view.goes_on is None and view.own is not None and row.shape[1] < FEW:
                waiting.append((child, view.own, row))
                waits += row.shape[1]
                if waits >= PAIRS:
                    _few(tally, trie, block, letter, waiting, strings.weight, prune, pairs)
                    waiting, waits = [], 0
                continue
            stack.append((child, lo_of[child], row, view, state))
        if waiting:
            _few(tally, trie, block, letter, waiting, strings.weight, prune, pairs)
        lo = hi
    tally.physical = tally.cells
    return tally


def bitscan(queries: list[str], strings: Strings, cap: int, number: dict[str, int], keys: int, every: bool, words: int = WORDS) -> Tally:
    """The sorted-list form with bit planes: rows of each depth are kept from the query before, and a query resumes below the
    prefix that it shares with that one. ``number`` tells the keys' numbers, of all prefixes if ``every``. For queries so short
    that words overlap."""
    tally = Tally(np.zeros((keys, cap + 1), np.int64))
    alphabet = np.array(sorted({ord(c) for q in queries for c in q}), np.uint32)
    letter = {chr(c): k for k, c in enumerate(alphabet.tolist())}
    reach = max(map(len, queries), default=0) + cap
    size = np.cumsum(words_of(strings.n, reach))
    weight = None if (strings.weight == 1).all() else strings.weight.astype(np.float64)
    lo = 0
    while lo < len(strings.n):
        hi = max(lo + 1, int(np.searchsorted(size, (size[lo - 1] if lo else 0) + words, side="right")))
        block = Block(strings, np.arange(lo, hi), alphabet, reach)
        kept = [(np.full((cap + 1, len(block.owner)), ~np.uint64(0)), View(None, None, block.owner, block.width, weight))]
        before, dead = "", np.inf
        for q in queries:
            same = 0
            for a, b in zip(before, q):
                if a != b:
                    break
                same += 1
            before = q
            if same >= dead:
                continue
            dead = np.inf
            del kept[same + 1 :]
            for depth in range(len(kept) - 1, len(q)):
                planes, view = kept[-1]
                mask = block.letters[letter[q[depth]]]
                row = _row(planes, mask if view.own is None else mask.take(view.own), None)
                tally.visited += 1
                tally.cells += 64 * row.shape[1]
                many = int(np.count_nonzero(row[cap]))
                if not many:
                    dead = depth + 1
                    break
                if 4 * many < 3 * row.shape[1]:
                    at, fewer = view.kept(row[cap] != 0)
                    if len(at) < row.shape[1]:
                        row, view = row.take(at, 1), fewer
                kept.append((row, view))
                k = number.get(q[: depth + 1], -1) if every or depth + 1 == len(q) else -1
                if k >= 0:
                    _count(tally, k, row, view, False)
        lo = hi
    tally.physical = tally.cells
    return tally
