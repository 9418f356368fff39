"""Distances, intervals, tries and the block kernel against plain versions and each other."""

import random

import numpy as np
import pytest

from approxsub.functions.distance import dsub, dsub_capped, pieces
from approxsub.functions.kernel import Strings, scan, walk
from approxsub.operators.trie import build


def table(q, s):
    d = np.zeros((len(q) + 1, len(s) + 1), int)
    d[:, 0] = range(len(q) + 1)
    for i in range(1, len(q) + 1):
        for j in range(1, len(s) + 1):
            d[i, j] = d[i - 1, j - 1] if q[i - 1] == s[j - 1] else 1 + min(d[i - 1, j], d[i, j - 1], d[i - 1, j - 1])
    return d


def plain(q, s):
    return int(table(q, s)[-1, 1:].min()) if s else len(q)


def cases(n, seed=1):
    rng = random.Random(seed)
    for _ in range(n):
        letters = "abcd"[: rng.randrange(2, 5)]
        word = lambda lo, hi: "".join(rng.choice(letters) for _ in range(rng.randrange(lo, hi)))
        yield sorted({word(1, 9) for _ in range(rng.randrange(1, 7))}), [word(0, 13) for _ in range(rng.randrange(1, 6))], rng.randrange(0, 4), rng


def test_worked_examples():
    strings = ["jill biden", "joseph biden"]
    assert [[dsub(q, s) for s in strings] for q in ("jo", "joe", "john")] == [[1, 0], [2, 1], [3, 2]]
    d, cells, spans = dsub_capped("joe biden", "joseph (joe) biden", 1)
    assert (d, cells) == (1, 65)
    assert spans == [(1, 18), (1, 18), (2, 12), (3, 13), (12, 14), (15, 15), (16, 16), (17, 17), (18, 18)]
    tally = walk(build(["joe biden"]), Strings.of(["joseph (joe) biden"]), 1, 1)
    assert tally.cells + tally.sentinels == 78
    assert dsub("é", "e") == 1 and dsub("\U0001f600", "x") == 1


def test_counters_agree_with_each_other_and_with_the_full_table():
    for queries, strings, cap, rng in cases(200):
        want = np.array([[sum(plain(q, s) == d for s in strings) for d in range(cap + 1)] for q in queries])
        batch, n = Strings.of(strings), len(queries)
        a = walk(build(queries), batch, cap, n, block_bytes=rng.choice([16, 64, 1 << 20]))
        b = scan(queries, batch, cap, keys=n)
        c = walk(build(queries, shared=False), batch, cap, n)
        e = walk(build(queries), batch, cap, n, prune=False)
        for made in (a, b, c, e):
            assert (made.hits == want).all()
        chars = sum(map(len, strings))
        prefixes = {q[:k] for q in queries for k in range(1, len(q) + 1)}
        assert a.cells == b.cells and a.sentinels == b.sentinels
        assert e.cells == len(prefixes) * chars
        assert a.cells <= min(c.cells, e.cells)
        assert a.cells >= sum(len(p) <= cap + 1 for p in prefixes) * chars
        assert c.cells == sum(dsub_capped(q, s, cap)[1] for q in queries for s in strings)


def test_capped_distance_and_interval_cover():
    for queries, strings, cap, _ in cases(150, 2):
        for q in queries:
            for s in strings:
                d, _, spans = dsub_capped(q, s, cap)
                full = plain(q, s)
                assert dsub(q, s) == full and d == (full if full <= cap else None)
                if s:
                    rows = table(q, s)
                    for i, (a, b) in enumerate(spans, 1):
                        low = np.flatnonzero(rows[i, 1:] <= cap) + 1
                        assert not len(low) or (a <= low[0] and low[-1] <= b)


def test_lower_bounds():
    for queries, strings, _, _ in cases(60, 3):
        for q in queries:
            for s in strings:
                d = table(q, s)
                assert (d[:, 1:] >= d[:, :-1] - 1).all() and (d[1:] >= d[:-1] - 1).all() and (d[1:, 1:] >= d[:-1, :-1]).all()


def test_pieces_keep_every_match():
    for queries, strings, cap, _ in cases(200, 4):
        for q in queries:
            for s in strings:
                cut = pieces(q, cap)
                assert not cut or "".join(cut) == q
                if cut and plain(q, s) <= cap:
                    assert any(p in s for p in cut)


def test_weights_and_refusals():
    assert walk(build(["ab"]), Strings.of(["ab", "ab"], [3, -1]), 0, 1).hits.tolist() == [[2]]
    for bad in (-1, 1.5, True):
        with pytest.raises(ValueError):
            dsub_capped("a", "b", bad)
    with pytest.raises(ValueError):
        dsub("", "b")


def test_bit_planes_equal_the_tables():
    """All strings at once, by few words at a time and with words left out, against the walk over cells."""
    import random

    from approxsub.functions.bitwalk import bitwalk
    from approxsub.functions.kernel import Strings, walk
    from approxsub.operators.trie import build

    rng = random.Random(5)
    texts = ["".join(rng.choice("abcdé") for _ in range(rng.choice([0, 1, 5, 62, 63, 64, 65, 127, 128, 200, 400]))) for _ in range(150)]
    asked = {s[a : a + rng.randrange(1, 90)] for s in texts for a in [rng.randrange(max(1, len(s)))] if s[a : a + 1]}
    keys = sorted({q[:k] for q in asked for k in range(1, len(q) + 1)})
    trie, block = build(keys), Strings.of(texts, [rng.randrange(-2, 5) for _ in texts])
    for cap in (0, 1, 3, 5):
        a = walk(trie, block, cap, len(keys), pairs=True)
        for words in (1 << 14, 40, 3):
            b = bitwalk(trie, block, cap, len(keys), pairs=True, words=words)
            assert (a.hits == b.hits).all()
            assert sorted(map(tuple, np.concatenate(a.pairs))) == sorted(map(tuple, np.concatenate(b.pairs)))
