"""Distance rows for blocks of (trie node, string) pairs in numpy, depth first with a bounded block size.

A block holds pairs of one depth. Each pair has its own first column, so unequal column intervals still lie densely in
one byte matrix whose entries beyond a pair's interval are ``cap + 1``. One step makes the rows of all children.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from ..operators.trie import Trie

BLOCK_BYTES = 1 << 20
#: The sorted-list form keeps a block of every depth and runs once through its list for each.
SCAN_BYTES = 1 << 21


@dataclass
class Strings:
    """A batch of strings as one code array: offsets, lengths and multiplicities."""

    flat: np.ndarray
    at: np.ndarray
    n: np.ndarray
    weight: np.ndarray

    @staticmethod
    def of(texts: list[str], weights: list[int] | None = None) -> Strings:
        grid = [np.frombuffer(t.encode("utf-32-le"), np.uint32) for t in texts]
        n = np.array([len(g) for g in grid], np.int64)
        flat = np.concatenate([*grid, np.zeros(int(n.max()) + 2 if len(n) else 2, np.uint32)])
        weight = np.ones(len(n), np.int64) if weights is None else np.array(weights, np.int64)
        return Strings(flat, np.concatenate(([0], np.cumsum(n)))[:-1].astype(np.int64), n, weight)


def narrowed(chars: np.ndarray, strings: Strings) -> tuple[np.ndarray, Strings]:
    """Character codes as places in the queries' alphabet, one byte wide where that suffices; others become 0."""
    alphabet = np.unique(chars)
    kind = np.uint8 if len(alphabet) < 255 else np.uint16 if len(alphabet) < 65535 else np.uint32
    place = np.minimum(np.searchsorted(alphabet, strings.flat), max(len(alphabet) - 1, 0))
    flat = np.where(alphabet[place] == strings.flat, place + 1, 0).astype(kind) if len(alphabet) else strings.flat
    return (np.searchsorted(alphabet, chars) + 1).astype(kind), Strings(flat, strings.at, strings.n, strings.weight)


@dataclass
class Block:
    depth: int
    node: np.ndarray
    sid: np.ndarray
    js: np.ndarray
    width: np.ndarray
    rows: np.ndarray


@dataclass
class Tally:
    """What a run has counted: hits[key, distance], cells by the interval definition, sentinels, matrix entries touched,
    pairs visited, pairs that a filter left and dropped, and the matching pairs themselves if asked for. A string of weight
    n counts n times in all but the matrix entries."""

    hits: np.ndarray
    cells: int = 0
    sentinels: int = 0
    physical: int = 0
    visited: int = 0
    verified: int = 0
    pruned: int = 0
    pairs: list[np.ndarray] = field(default_factory=list)


def root(strings: Strings, sids: np.ndarray) -> Block:
    n = strings.n[sids]
    width = int(n.max()) if len(n) else 0
    return Block(0, np.zeros(len(sids), np.int64), sids, np.ones(len(sids), np.int64), n, np.zeros((len(sids), width), np.uint8))


def spread(n: np.ndarray, limit: int) -> list[slice]:
    """Slices of ascending lengths whose number times greatest length stays within ``limit``, of one length at least."""
    out, lo = [], 0
    while lo < len(n):
        take = int(np.searchsorted(np.arange(1, len(n) - lo + 1) * n[lo:], limit, side="right"))
        out.append(slice(lo, lo + max(1, take)))
        lo = out[-1].stop
    return out


def intervals(block: Block, strings: Strings, cap: int, prune: bool) -> tuple[np.ndarray, np.ndarray]:
    """First column and width of the next row of every pair; width 0: no column can hold a value up to ``cap``."""
    n = strings.n[block.sid]
    if not prune or block.depth < cap + 1:
        return np.ones(len(n), np.int64), n
    low = block.rows <= cap
    some = low.any(1)
    width = low.shape[1]
    first = low.argmax(1) if width else np.zeros(len(n), np.int64)
    last = width - 1 - low[:, ::-1].argmax(1) if width else first
    js = block.js + first + 1
    je = np.minimum(block.js + last + 1, n)
    return js, np.where(some, np.maximum(je - js + 1, 0), 0)


def _windows(flat: np.ndarray, width: int, starts: np.ndarray) -> np.ndarray:
    """Runs of ``width`` values of ``flat`` from each start, as rows of a new matrix."""
    return np.lib.stride_tricks.sliding_window_view(flat, width)[starts]


def step(block: Block, strings: Strings, of: np.ndarray, js: np.ndarray, width: np.ndarray, char: np.ndarray, cap: int) -> np.ndarray:
    """Rows of depth + 1 for the pairs ``of`` the block, each with its own next character and interval."""
    inf, i = cap + 1, block.depth + 1
    w = int(width.max())
    text = _windows(strings.flat, w, strings.at[block.sid[of]] + js - 1)
    shift = js - block.js[of]
    full = block.rows.shape[1]
    if not shift.any():
        prev = np.full((len(of), w + 1), inf, np.uint8)
        prev[:, 1 : 1 + min(full, w)] = block.rows[of, :w]
        if block.depth <= cap + 1:
            prev[js == 1, 0] = min(i - 1, inf)
    else:
        # rows with enough padding behind them that no window leaves its row
        padded = np.full((len(block.rows), full + w + 2), inf, np.uint8)
        padded[:, 1 : full + 1] = block.rows
        prev = _windows(padded.ravel(), w + 1, of * (full + w + 2) + shift)
    # a cell is the least of its three neighbours' values, each with the cost of its edit; all passes are over bytes
    cell = (text != char[:, None]).view(np.uint8)
    cell += prev[:, :-1]
    up = prev[:, 1:]
    up += np.uint8(1)
    np.minimum(cell, up, out=cell)
    begins = js == 1
    if begins.any():
        cell[begins, 0] = np.minimum(cell[begins, 0], min(i, inf) + 1)
    d = 1
    while d <= cap and d < w:
        left = cell[:, :-d] + np.uint8(d)
        np.minimum(cell[:, d:], left, out=cell[:, d:])
        d *= 2
    if int(width.min()) < w:
        beyond = (np.arange(w, dtype=np.uint16) >= width.astype(np.uint16)[:, None] if w < 65536 else np.arange(w) >= width[:, None]).view(np.uint8)
        np.negative(beyond, out=beyond)
        cell |= beyond
    np.minimum(cell, np.uint8(inf), out=cell)
    return cell


def _count(tally: Tally, keys: np.ndarray, best: np.ndarray, sid: np.ndarray, strings: Strings, cap: int, pairs: bool) -> None:
    hit = (keys >= 0) & (best <= cap)
    if hit.any():
        flat = keys[hit] * (cap + 1) + best[hit]
        if 4 * len(flat) < tally.hits.size:
            # few hits: no pass over the counts of all keys
            np.add.at(tally.hits.reshape(-1), flat, strings.weight[sid[hit]])
        else:
            # weights are small integers, which doubles hold exactly
            tally.hits += np.bincount(flat, strings.weight[sid[hit]], tally.hits.size).astype(np.int64).reshape(tally.hits.shape)
        if pairs:
            tally.pairs.append(np.stack([keys[hit], sid[hit], best[hit]], 1))


def _empty_strings(tally: Tally, trie: Trie, strings: Strings, cap: int, pairs: bool, nodes: np.ndarray | None = None, sids: np.ndarray | None = None) -> None:
    """An empty string is as far from a key as the key is long."""
    blank = np.flatnonzero(strings.n == 0)
    near = np.flatnonzero((trie.key >= 0) & (trie.depth <= cap))
    if nodes is None and len(blank) and len(near):
        key, sid = np.repeat(near, len(blank)), np.tile(blank, len(near))
        _count(tally, trie.key[key], trie.depth[key].astype(np.int64), sid, strings, cap, pairs)


def walk(trie: Trie, strings: Strings, cap: int, keys: int, *, prune: bool = True, pairs: bool = False, start: tuple[np.ndarray, np.ndarray] | None = None, times: np.ndarray | None = None, block_bytes: int = BLOCK_BYTES) -> Tally:
    """Runs all strings through the trie. ``start``: (child of the root, string) pairs to begin with, else all. ``times``: how
    often a node's cells, sentinels and visits count."""
    tally = Tally(np.zeros((keys, cap + 1), np.int64))
    letter, strings = narrowed(trie.char, strings)
    if start is None:
        _empty_strings(tally, trie, strings, cap, pairs)
        live = np.flatnonzero(strings.n > 0)
        live = live[np.argsort(strings.n[live], kind="stable")]
        stack = [(root(strings, live[part]), None) for part in spread(strings.n[live], block_bytes)]
    else:
        child, sid = start
        keep = strings.n[sid] > 0
        order = np.argsort(strings.n[sid[keep]], kind="stable")
        child, sid = child[keep][order], sid[keep][order]
        stack = [(root(strings, sid[part]), child[part]) for part in spread(strings.n[sid], block_bytes)]
    while stack:
        block, only = stack.pop()
        js, width = intervals(block, strings, cap, prune)
        alive = np.flatnonzero(width > 0)
        if only is None:
            many = trie.hi[block.node[alive]] - trie.lo[block.node[alive]]
        else:
            many = np.ones(len(alive), np.int64)
        if not len(alive):
            continue
        w = int(width[alive].max())
        # what one step makes stays under the block size; the rest of the block waits
        take = max(1, int(np.searchsorted(np.cumsum(many) * w, block_bytes, side="right")))
        if take < len(alive):
            rest = alive[take:]
            stack.append((Block(block.depth, block.node[rest], block.sid[rest], block.js[rest], block.width[rest], block.rows[rest]), None if only is None else only[rest]))
            alive, many = alive[:take], many[:take]
        if only is None:
            of = np.repeat(alive, many)
            nth = np.arange(len(of)) - np.repeat(np.cumsum(many) - many, many)
            child = trie.lo[block.node[of]] + nth
        else:
            of, child = alive, only[alive]
        if not len(of):
            continue
        # a node of very many children is expanded in slices
        for lo in range(0, len(of), slice_ := max(1, block_bytes // max(w, 1))):
            o, c = of[lo : lo + slice_], child[lo : lo + slice_]
            rows = step(block, strings, o, js[o], width[o], letter[c], cap)
            weight = strings.weight[block.sid[o]]
            if times is not None:
                weight = weight * times[c]
            tally.cells += int(width[o] @ weight)
            tally.physical += rows.size
            tally.visited += int(weight.sum())
            if prune and block.depth >= cap + 1:
                tally.sentinels += int((1 + (js[o] + width[o] - 2 == block.js[o] + block.width[o] - 1)) @ weight)
            _count(tally, trie.key[c], rows.min(1).astype(np.int64), block.sid[o], strings, cap, pairs)
            on = np.flatnonzero(trie.hi[c] > trie.lo[c])
            if len(on):
                stack.append((Block(block.depth + 1, c[on], block.sid[o][on], js[o][on], width[o][on], rows[on]), None))
    return tally


def scan(queries: list[str], strings: Strings, cap: int, *, every_prefix: dict[str, int] | None = None, keys: int = 0) -> Tally:
    """The sorted-list form. Rows of each depth are kept from the query before; a query resumes below the prefix that it
    shares with that one, and is skipped while the shared prefix reaches a depth at which no string was left.

    ``queries`` are sorted; key numbers are their places, or with ``every_prefix`` those of all prefixes.
    """
    tally = Tally(np.zeros((keys or len(queries), cap + 1), np.int64))
    number = every_prefix if every_prefix is not None else {q: k for k, q in enumerate(queries)}
    blank = np.flatnonzero(strings.n == 0)
    if len(blank):
        for key, k in number.items():
            if len(key) <= cap:
                tally.hits[k, len(key)] += int(strings.weight[blank].sum())
    live = np.flatnonzero(strings.n > 0)
    live = live[np.argsort(strings.n[live], kind="stable")]
    letters = np.array(sorted({ord(c) for q in queries for c in q}), np.uint32)
    codes, strings = narrowed(letters, strings)
    code = dict(zip(letters.tolist(), codes))
    for part in spread(strings.n[live], SCAN_BYTES):
        _scan(tally, queries, strings, live[part], cap, code, number, every_prefix is not None)
    return tally


def _scan(tally: Tally, queries: list[str], strings: Strings, live: np.ndarray, cap: int, code: dict, number: dict[str, int], every: bool) -> None:
    kept = [root(strings, live)]
    dead = np.inf
    before = ""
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
            block = kept[-1]
            js, width = intervals(block, strings, cap, True)
            of = np.flatnonzero(width > 0)
            if not len(of):
                dead = depth + 1
                break
            rows = step(block, strings, of, js[of], width[of], np.full(len(of), code[ord(q[depth])]), cap)
            weight = strings.weight[block.sid[of]]
            tally.cells += int(width[of] @ weight)
            tally.physical += rows.size
            tally.visited += int(weight.sum())
            if depth >= cap + 1:
                tally.sentinels += int((1 + (js[of] + width[of] - 2 == block.js[of] + block.width[of] - 1)) @ weight)
            kept.append(Block(depth + 1, np.zeros(len(of), np.int64), block.sid[of], js[of], width[of], rows))
            k = number.get(q[: depth + 1], -1)
            if k >= 0 and (every or depth + 1 == len(q)):
                _count(tally, np.full(len(of), k), rows.min(1).astype(np.int64), block.sid[of], strings, cap, False)
