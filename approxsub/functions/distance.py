"""Substring edit distance: full table, capped table with column intervals, and forms that Catalyst runs itself.

Conventions: positions are code points; an empty string has distance ``len(q)``; null gives null; an empty query is
refused. ``cap`` is the largest distance that matters; larger values are written as ``cap + 1``.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import IntegerType


def codes(s: str) -> np.ndarray:
    return np.frombuffer(s.encode("utf-32-le"), np.uint32)


def check_query(q: str) -> str:
    if not q:
        raise ValueError("a query must have a character at least")
    return q


def check_cap(cap: int) -> int:
    if isinstance(cap, bool) or not isinstance(cap, int) or cap < 0:
        raise ValueError(f"cap must be a whole number of 0 or more, not {cap!r}")
    return cap


def levenshtein(a: Column, b: Column, cap: int | None = None) -> Column:
    """Edit distance of two columns; with ``cap``, -1 beyond it."""
    return F.levenshtein(a, b) if cap is None else F.levenshtein(a, b, check_cap(cap))


def dsub(q: str, s: str) -> int:
    """Least edit distance between ``q`` and any substring of ``s``: two rows of the full table."""
    check_query(q)
    text = codes(s)
    steps = np.arange(len(text) + 1)
    row = np.zeros(len(text) + 1, np.int64)
    for i, ch in enumerate(codes(q), 1):
        new = np.empty_like(row)
        new[0] = i
        new[1:] = np.where(text == ch, row[:-1], np.minimum(row[:-1], row[1:]) + 1)
        # a cell reached from the left costs one more for each column: a running minimum of value - column
        row = np.minimum.accumulate(new - steps) + steps
    return int(row[1:].min()) if len(text) else len(q)


def next_row(prev: np.ndarray, i: int, ch: int, text: np.ndarray, js: int, je: int, cap: int, prev_js: int) -> np.ndarray:
    """Cells ``js..je`` of row ``i`` from row ``i - 1``, whose first cell is column ``prev_js``."""
    inf = cap + 1

    def at(j: int) -> int:
        if j == 0:
            return min(i - 1, inf)
        k = j - prev_js
        return int(prev[k]) if 0 <= k < len(prev) else inf

    out = np.empty(je - js + 1, np.int64)
    left = min(i, inf) if js == 1 else inf
    for j in range(js, je + 1):
        left = at(j - 1) if text[j - 1] == ch else min(at(j - 1), at(j), left) + 1
        left = out[j - js] = min(left, inf)
    return out


def next_interval(row: np.ndarray, js: int, i: int, n: int, cap: int) -> tuple[int, int] | None:
    """The columns of row ``i`` that may hold a value up to ``cap``, from row ``i - 1``; None: no column."""
    if i <= cap + 1:
        return (1, n) if n else None
    low = np.flatnonzero(row <= cap)
    if not len(low):
        return None
    a, b = js + int(low[0]) + 1, min(js + int(low[-1]) + 1, n)
    return (a, b) if a <= b else None


def dsub_capped(q: str, s: str, cap: int) -> tuple[int | None, int, list[tuple[int, int]]]:
    """Distance up to ``cap`` (else None), cells filled and the interval of each row that was filled."""
    check_query(q)
    check_cap(cap)
    text, n = codes(s), len(s)
    if not n:
        return (len(q) if len(q) <= cap else None), 0, []
    row, js, cells, intervals = np.zeros(n, np.int64), 1, 0, []
    for i, ch in enumerate(codes(q), 1):
        span = next_interval(row, js, i, n, cap)
        if span is None:
            return None, cells, intervals
        row, js = next_row(row, i, int(ch), text, *span, cap, js), span[0]
        cells += len(row)
        intervals.append(span)
    best = int(row.min())
    return (best if best <= cap else None), cells, intervals


#: Beyond this distance or query length a row goes through the plain table by itself.
MOST_CAP = 200


def distances(queries: list[str], texts: list[str], cap: int) -> np.ndarray:
    """Distances of row-wise pairs through the block kernel, ``cap + 1`` beyond the cap."""
    from ..operators.trie import build
    from .kernel import Strings, walk

    listed = sorted({check_query(q) for q in queries})
    place = {q: k for k, q in enumerate(listed)}
    key = np.array([place[q] for q in queries], np.int64)
    chains, block = build(listed, shared=False), Strings.of(texts)
    out = np.full(len(queries), cap + 1, np.int64)
    tally = walk(chains, block, cap, len(listed), pairs=True, start=(chains.lo[0] + key, np.arange(len(texts))))
    for found in tally.pairs:
        out[found[:, 1]] = found[:, 2]
    for k in np.flatnonzero(block.n == 0):
        out[k] = min(len(queries[k]), cap + 1)
    return out


def batch_distances(q: pd.Series, s: pd.Series, cap: pd.Series | None = None) -> list[int | None]:
    """A distance for each row, null for nulls and, with a cap, beyond it. Rows of one cap share a run of the kernel."""
    out: list[int | None] = [None] * len(q)
    groups: dict[int, list[int]] = {}
    for k, (a, b) in enumerate(zip(q, s)):
        if a is not None and b is not None and (cap is None or cap.iloc[k] is not None):
            # a distance is never above the query's length
            groups.setdefault(len(check_query(a)) if cap is None else check_cap(int(cap.iloc[k])), []).append(k)
    for c, rows in groups.items():
        if c <= MOST_CAP:
            made = distances([q.iloc[k] for k in rows], [s.iloc[k] for k in rows], c)
        else:
            made = np.array([dsub(q.iloc[k], s.iloc[k]) for k in rows])
        for k, d in zip(rows, made.tolist()):
            out[k] = d if d <= c else None
    return out


@pandas_udf(IntegerType())
def dsub_udf(q: pd.Series, s: pd.Series) -> pd.Series:
    return pd.Series(batch_distances(q, s), dtype="Int32")


@pandas_udf(IntegerType())
def dsub_capped_udf(q: pd.Series, s: pd.Series, cap: pd.Series) -> pd.Series:
    return pd.Series(batch_distances(q, s, cap), dtype="Int32")


def pieces(q: str, cap: int) -> list[str]:
    """``cap + 1`` disjoint pieces of ``q`` of nearly equal length; empty if ``q`` is too short for them. A match within
    ``cap`` edits keeps one piece whole."""
    n = cap + 1
    if len(q) < n:
        return []
    cut = [k * len(q) // n for k in range(n + 1)]
    return [q[a:b] for a, b in zip(cut, cut[1:])]


def approx_contains(s: Column, q: str, delta: int) -> Column:
    """Whether ``dsub(q, s) <= delta``. Native guards come first: plain containment for 0, any non-empty string from
    ``len(q)`` on, else the length and the pieces of which a match keeps one; only what passes reaches the UDF."""
    check_query(q)
    check_cap(delta)
    if delta == 0:
        return F.contains(s, F.lit(q))
    if delta >= len(q):
        return F.when(s.isNotNull(), (F.length(s) > 0) | (F.lit(len(q) <= delta)))
    kept = pieces(q, delta)
    guard = F.length(s) >= len(q) - delta
    anyone = F.lit(False)
    for p in kept:
        anyone = anyone | F.contains(s, F.lit(p))
    return F.when(guard & anyone, dsub_capped_udf(F.lit(q), s, F.lit(delta)).isNotNull()).when(s.isNotNull(), F.lit(False))


def dsub_by_definition(pairs: DataFrame, cap: int) -> DataFrame:
    """Adds ``d``: the distance up to ``cap`` (else null) of columns q and s, by the definition: edit distances to all
    substrings of length ``len(q) - cap .. len(q) + cap``. Built-in expressions only."""
    check_cap(cap)
    n, m = F.length("s"), F.length("q")
    lengths = F.sequence(F.greatest(F.lit(1), m - cap), F.greatest(F.lit(1), m + cap))
    starts = F.sequence(F.lit(1), F.greatest(F.lit(1), n))
    one = lambda a, k: F.when(a + k - 1 <= n, F.levenshtein("q", F.substring("s", a, k), cap))
    values = F.flatten(F.transform(starts, lambda a: F.transform(lengths, lambda k: one(a, k))))
    best = F.array_min(F.filter(values, lambda v: v >= 0))
    empty = F.when(m <= cap, m)
    return pairs.withColumn("d", F.when(n > 0, F.least(best, empty)).otherwise(empty))


def row_expr(row: Column, ch: Column, letters: Column, depth: Column, cap: int) -> Column:
    """Row ``depth`` of the full capped table as an array (columns 0..n) from the row before; ``letters``: the string's
    characters. One fold along the row; higher-order functions only."""

    def cell(made: Column, j: Column) -> Column:
        near = F.least(F.element_at(row, j), F.element_at(row, j + 1), F.element_at(made, -1)) + 1
        value = F.when(F.element_at(letters, j) == ch, F.element_at(row, j)).otherwise(near)
        return F.concat(made, F.array(F.least(value, F.lit(cap + 1))))

    return F.aggregate(F.sequence(F.lit(1), F.size(letters)), F.array(F.least(depth, F.lit(cap + 1))), cell)
