"""Filters in the bit walk, walks without pruning, and strings that are joined first."""

import random
import tracemalloc

import numpy as np
import pytest

from approxsub.functions.kernel import Strings
from approxsub.operators import counting


def _drawn(seed, letters, n_texts, n_keys, longest=40):
    rng = random.Random(seed)
    word = lambda lo, hi: "".join(rng.choice(letters) for _ in range(rng.randrange(lo, hi)))
    return [word(0, longest) for _ in range(n_texts)], sorted({word(1, 16) for _ in range(n_keys)})


def _hits(keys, texts, cap, method, **more):
    plan = counting.Plan.of(keys, cap, method, **more)
    number = {p: k for k, p in enumerate(keys.keys)} if method == "sorted" else None
    return sum(t.hits for t in plan.run(Strings.of(texts), number))


@pytest.mark.parametrize("letters", ("ACGT", "abcdefghijklmno é"))
@pytest.mark.parametrize("cap", (0, 1, 3))
def test_methods_agree(letters, cap):
    texts, queries = _drawn(cap, letters, 150, 40, 150)
    names = sorted({q[:k] for q in queries for k in range(1, len(q) + 1)})
    keys = counting.Keys(queries, names, "prefix")
    want = _hits(keys, texts, cap, "trie")
    for method in ("gram", "piece", "nested", "prune_only", "sorted"):
        assert (_hits(keys, texts, cap, method) == want).all(), method
    assert (_hits(keys, texts, cap, "gram", gram=3) == want).all()


@pytest.mark.parametrize("method", ("gram", "piece", "nested", "prune_only"))
def test_memory_is_bounded(method):
    """On four letters nearly every pair is left; a list of all pairs of this block took 290 MB. Chains are walked one by one,
    or rows of all of them would be kept."""
    texts, queries = _drawn(7, "ACGT", 1500, 500, 60)
    names = sorted({q[:k] for q in queries for k in range(1, len(q) + 1)})
    plan, block = counting.Plan.of(counting.Keys(queries, names, "prefix"), 2, method), Strings.of(texts)
    tracemalloc.start()
    plan.run(block, None)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 40e6


@pytest.mark.parametrize("method", ("nested", "trie", "sorted", "prune_only", "share_only", "gram", "piece"))
def test_joined_strings_count_each(spark, method):
    texts, queries = _drawn(5, "abcd", 30, 12)
    s = spark.createDataFrame([(t,) for t in texts * 7], "s string")
    q = spark.createDataFrame([(x,) for x in queries], "q string")
    names = ["cells", "sentinels", "visited", "verified", "pruned"] if method not in ("gram", "piece") else ["verified", "pruned"]
    a, b = (counting.stats(s, q, method, cap=1, fold=fold).first() for fold in (False, True))
    assert [a[n] for n in names] == [b[n] for n in names]
    a, b = (sorted(map(tuple, counting.count(s, q, method, cap=1, fold=fold).collect())) for fold in (False, True))
    assert a == b
    assert b and np.array([r[2] for r in b]).max() % 7 == 0


def test_few_hits_beside_many_keys():
    """Few hits are added one by one; a key may be hit twice in a step."""
    texts, queries = _drawn(11, "ACGT", 20, 400)
    keys = counting.Keys(queries, queries, "base")
    assert (_hits(keys, texts, 1, "trie") == _hits(keys, texts, 1, "bits")).all()


@pytest.mark.parametrize("mode", ("base", "prefix"))
@pytest.mark.parametrize("method", ("nested", "prune_only"))
def test_chains_are_told_by_one_walk_of_their_prefixes(spark, mode, method):
    """A chain for each key, or the distinct prefixes counted so often: the same cells, fewer entries touched."""
    texts, queries = _drawn(13, "abcd", 40, 60)
    s = spark.createDataFrame([(t,) for t in set(texts)], "s string")
    q = spark.createDataFrame([(x,) for x in queries], "q string")
    chains, shared = (counting.stats(s, q, method, cap=1, mode=mode, fold=fold).first() for fold in (False, True))
    assert [chains[n] for n in ("cells", "sentinels", "visited")] == [shared[n] for n in ("cells", "sentinels", "visited")]
    assert shared["physical"] < 0.7 * chains["physical"]


@pytest.mark.parametrize("method", ("trie", "sorted"))
def test_cells_of_distinct_prefixes_do_not_depend_on_the_mode(spark, method):
    texts, queries = _drawn(17, "abcd", 40, 60)
    s = spark.createDataFrame([(t,) for t in texts], "s string")
    q = spark.createDataFrame([(x,) for x in queries], "q string")
    a, b = (counting.stats(s, q, method, cap=1, mode=mode, fold=True).first() for mode in ("base", "prefix"))
    assert (a["cells"], a["visited"]) == (b["cells"], b["visited"])


@pytest.mark.parametrize("cap", (0, 2, 3))
def test_words_that_overlap_equal_the_tables(monkeypatch, cap):
    """Long strings of unlike and of like length, keys short enough that words overlap, subtrees walked one by one and
    together, for the walk and both filters."""
    from approxsub.functions import bitwalk
    from approxsub.functions.kernel import walk
    from approxsub.operators.trie import build

    rng = random.Random(cap)
    texts = ["".join(rng.choice("ACGT") for _ in range(n)) for n in [0, 1, 62, 63, 64, 65, 100, 105, 106, 107, 300, 900] + [225] * 30]
    names = sorted({t[a : a + n] for t in texts for a, n in [(rng.randrange(len(t) + 1), rng.randrange(1, 21))]} - {""})
    names = sorted({q[:k] for q in names for k in range(1, len(q) + 1)})
    block, trie = Strings.of(texts, [rng.randrange(-2, 5) for _ in texts]), build(names)
    want = walk(trie, block, cap, len(names), pairs=True)
    assert bitwalk.words_of(np.array([0, 63, 64, 225]), 22).tolist() == [1, 1, 2, 5]
    for few, words in ((0, 50), (1 << 11, 50), (20, 1 << 14)):
        monkeypatch.setattr(bitwalk, "FEW", few)
        for may in (None, *(counting.Plan.of(counting.Keys(names, names, "base"), cap, m).filter for m in ("gram", "piece"))):
            made = bitwalk.bitwalk(trie, block, cap, len(names), may=may, pairs=True, words=words)
            assert (made.hits == want.hits).all()
            assert sorted(map(tuple, np.concatenate(made.pairs))) == sorted(map(tuple, np.concatenate(want.pairs)))


def test_small_batches_are_run_together():
    import pyarrow as pa

    batches = [pa.RecordBatch.from_arrays([pa.array(["x" * k] * 10), pa.array([k] * 10)], names=["s", "weight"]) for k in (3, 1, 2)]
    (texts, weights), = counting._gathered(batches)
    assert [len(t) for t in texts] == list(weights) == [1] * 10 + [2] * 10 + [3] * 10


@pytest.mark.parametrize("mode", ("base", "prefix"))
@pytest.mark.parametrize("longest", (17, 60))
def test_counts_without_cells_equal_the_tables(monkeypatch, mode, longest):
    """The trie and the sorted list make no cell tables for counts of short keys; long keys and cells need them."""
    texts, queries = _drawn(11, "abcd", 200, 60, 150)
    queries = sorted({*queries, *(t[:longest] for t in texts if len(t) > longest)})
    names = queries if mode == "base" else sorted({q[:k] for q in queries for k in range(1, len(q) + 1)})
    keys = counting.Keys(queries, names, mode)
    number = {p: k for k, p in enumerate(names)} if mode == "prefix" else None
    weighed = Strings.of(texts, [k % 4 - 1 for k in range(len(texts))])
    run = lambda m, cells: sum(t.hits for t in counting.Plan.of(keys, 2, m, cells=cells).run(weighed, number))
    want = {m: run(m, True) for m in ("trie", "sorted")}
    if longest == 17:
        monkeypatch.delattr(counting, "walk"), monkeypatch.delattr(counting, "scan")
    for m in ("trie", "sorted"):
        assert (run(m, False) == want[m]).all() and (want[m] == want["trie"]).all()
