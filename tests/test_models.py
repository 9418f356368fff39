"""Gradients, packed learning, and the estimators' invariants."""

import tracemalloc

import numpy as np
import pyarrow as pa
import pytest

from approxsub.functions.kernel import Strings
from approxsub.models import wildcard
from approxsub.models.estimators import Constant, PerThreshold, Recurrent, Slots, q_error, size_bytes
from approxsub.models.wildcard import base_forms, minimal_forms

ROWS = [("ab", 0, [5, 3]), ("abc", 1, [9, 7, 2]), ("b", 1, [4]), ("cab", 0, [6, 2, 1]), ("caa", 1, [6, 4, 3])]


def model(**more):
    m = Recurrent(1, units=5, char_dim=4, dist_dim=2, dec_layers=2, seed=3, **more)
    m._start(r[0] for r in ROWS)
    return m


def loss(m, rows=ROWS):
    targets, weight = m.packed_targets(rows)
    return m.loss([r[0] for r in rows], [r[1] for r in rows], targets, weight)


def test_gradients_match_differences():
    m = model()
    _, grads, steps = loss(m)
    assert steps == sum(len(r[0]) for r in ROWS)
    rng = np.random.default_rng(0)
    for name, p in m.params.items():
        for _ in range(4):
            at = tuple(rng.integers(0, s) for s in p.shape)
            kept = p[at]
            p[at] = kept + 1e-6
            up = loss(m)[0]
            p[at] = kept - 1e-6
            down = loss(m)[0]
            p[at] = kept
            assert (up - down) / 2e-6 == pytest.approx(grads[name][at], rel=1e-4, abs=1e-7)


def test_packed_gradient_is_the_sum_over_prefixes():
    m = model()
    q, delta, cards = ROWS[1]
    _, packed, _ = loss(m, [ROWS[1]])
    total = {k: 0 for k in packed}
    for t in range(1, len(q) + 1):
        targets, weight = np.zeros((t, 1)), np.zeros((t, 1))
        targets[-1], weight[-1] = np.log(cards[t - 1]), 1
        _, g, _ = m.loss([q[:t]], [delta], targets, weight)
        total = {k: total[k] + g[k] for k in total}
    for k in packed:
        assert packed[k] == pytest.approx(total[k], abs=1e-9)


def test_prefix_outputs_equal_those_of_the_prefix():
    m = model()
    whole = m.estimate_prefixes(["abcab"], [1])[0]
    assert whole == pytest.approx([m.estimate(["abcab"[:t]], [1])[0] for t in range(1, 6)])
    assert (whole >= 1).all() and len(m.estimate_prefixes(["zzz" * 20], [0])[0]) == 60


def test_learning_and_invariants():
    rng = np.random.default_rng(5)
    words = sorted({"".join(rng.choice(list("abcd"), rng.integers(2, 8))) for _ in range(120)})
    rows = [(w, d, [int(400 / (t + 1) ** 2) * (d + 1) + 1 for t in range(len(w))]) for w in words for d in (0, 1)]
    train, test = rows[: len(rows) * 8 // 10], rows[len(rows) * 8 // 10 :]
    base = lambda x: [(q, d, c[-1]) for q, d, c in x]
    act = np.array([c for _, _, c in base(test)], float)
    ask = [r[0] for r in test], [r[1] for r in test]
    flat = q_error(Constant(1).fit(base(train)).estimate(*ask), act).mean()
    rnn = Recurrent(1, units=16, char_dim=8, epochs=25).fit_packed(train, base(test))
    slots = Slots(1, units=16, epochs=25).fit(base(train), base(test))
    per = PerThreshold(1, buckets=64, units=16, epochs=25).fit(train, base(test))
    for m in (rnn, slots, per):
        assert q_error(m.estimate(*ask), act).mean() < flat and size_bytes(m.params) > 0
    a, b = slots.estimate(["abcd"] * 2, [0, 1])
    assert a <= b
    with pytest.raises(ValueError):
        slots.estimate(["a" * 21], [0])
    assert rnn.fitted.steps == rnn.fitted.epochs * sum(len(q) for q, _, _ in train)


def test_base_forms():
    assert minimal_forms("joe", 1) == {"jo", "oe", "je", "j?e"}
    assert len(base_forms("joe", 1)) == 11 and len(base_forms("joe", 2)) == 46
    assert minimal_forms("joe", 2) == {"j", "o", "e"}
    assert [len(base_forms("abcdef", d)) for d in (1, 2, 3)] == [20, 169, 814]
    assert [len(minimal_forms("abcdef", d)) for d in (1, 2, 3)] == [13, 54, 78]
    with pytest.raises(ValueError):
        base_forms("abcdef", 3, limit=100)


def test_gram_counts_equal_the_gram_table(spark, monkeypatch):
    """By marks, by sorted pairs and by halves of a block; question marks, letters beyond 16 bits, repeats, short strings."""
    texts = ["ab?ab", "ab?ab", "?", "a", "", None, "x😀y😀x😀", "aaaa", "ab?ab cd", "ÿab"] * 3 + ["bc" * 40, "c"]
    rows = spark.createDataFrame([(t,) for t in texts], "s string").repartition(3)
    for cap, least in ((0, 1), (2, 2), (3, 1)):
        want = sorted((r.g, r.c) for r in wildcard.gram_table(rows, n_max=3, cap=cap, sig=0, min_count=least).collect())
        assert sorted(map(tuple, wildcard.gram_counts(rows, n_max=3, cap=cap, min_count=least).collect())) == want
    grams = lambda block, *more: dict(zip(*(x.tolist() for x in wildcard._marked(block, *np.unique(block.flat[: block.n.sum()], return_inverse=True), *more))))
    block = Strings.of([t for t in texts if t], [k + 1 for k in range(sum(map(bool, texts)))])
    for n, wild in ((1, ()), (2, (0,)), (3, ()), (3, (1,)), (3, (0, 1, 2))):
        marks = grams(block, n, wild)
        for name in ("TABLE", "PAIRS"):
            monkeypatch.setattr(wildcard, name, 0)
            assert grams(block, n, wild) == marks
            monkeypatch.undo()


def test_bytes_without_signatures_are_those_of_the_fitted_summary(spark):
    rows = spark.createDataFrame([("a rose is a rose",), ("a nose",), ("é rose?",), (None,), ("a nose",)], "s string")
    model = wildcard.WildcardEstimator(3, n_max=3, sig=8, min_count=2)
    assert model.fitted_bytes(rows) == model.fit(rows).size_bytes() > 0


def test_grams_are_marked_by_characters():
    """Blocks are cut by characters, not by strings, so long strings take no more memory."""
    rng = np.random.default_rng(5)
    texts = ["".join(rng.choice(list("abcd é"), 8000)) for _ in range(300)] + ["", "ab"]
    batch = pa.RecordBatch.from_arrays([pa.array(texts), pa.array([1] * 300 + [2, 3])], names=["s", "weight"])
    tracemalloc.start()
    made = list(wildcard._summed(iter([batch]), 3, [(1, ()), (2, (0,)), (3, ()), (3, (0, 1, 2))]))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    got = {g: c for one in made for g, c in zip(one.column(0).to_pylist(), one.column(1).to_pylist())}
    assert peak < 60e6
    assert got["???"] == 300 and got["a"] == 303 and got["?b"] == 303
    assert all(got.get(g, 0) == sum(g in t for t in texts) for g in ("abc", "é d", "ddd"))
