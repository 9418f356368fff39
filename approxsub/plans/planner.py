"""Estimate-driven order of approximate predicates.

Native predicates run first; approximate ones follow by how much they cut for what they cost. Predicates on one column
with one threshold are decided by one small trie instead of several UDF calls.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, StructField, StructType

from ..functions.distance import approx_contains, check_cap, check_query
from ..functions.kernel import Strings, walk
from ..operators.trie import build


@dataclass(frozen=True)
class Approx:
    column: str
    q: str
    delta: int


@dataclass
class ApproxQuery:
    """A conjunction. ``estimator(queries, deltas)`` returns cardinalities for ``total`` strings; without one the order
    stays as given."""

    native: list[Column] = field(default_factory=list)
    approx: list[Approx] = field(default_factory=list)
    estimator: Callable | None = None
    total: int = 1
    average_length: float = 100.0

    def selectivity(self, p: Approx) -> float:
        if self.estimator is None:
            return 1.0
        est = float(self.estimator([p.q], [p.delta])[0])
        return min(1.0, max(est, 1.0) / max(self.total, 1))

    def cost(self, p: Approx) -> float:
        """Expected cells: full rows first, then rows that thin out."""
        rows = min(len(p.q), p.delta + 1)
        return 1.0 if p.delta == 0 else self.average_length * (rows + 0.3 * (len(p.q) - rows))

    def ordered(self) -> list[Approx]:
        if self.estimator is None:
            return list(self.approx)
        rank = {p: (self.selectivity(p) - 1) / self.cost(p) for p in self.approx}
        return sorted(self.approx, key=lambda p: (rank[p], p.column, p.q))

    def apply(self, df: DataFrame) -> DataFrame:
        for p in self.approx:
            check_query(p.q)
            check_cap(p.delta)
        for condition in self.native:
            df = df.where(condition)
        done: set[Approx] = set()
        for p in self.ordered():
            if p in done:
                continue
            same = [o for o in self.approx if (o.column, o.delta) == (p.column, p.delta) and 0 < o.delta < len(o.q)]
            if p in same and len(same) > 2:
                df = all_of(df, p.column, [o.q for o in same], p.delta)
                done.update(same)
            else:
                df = df.where(approx_contains(F.col(p.column), p.q, p.delta))
                done.add(p)
        return df


def all_of(df: DataFrame, column: str, queries: list[str], delta: int) -> DataFrame:
    """Rows whose ``column`` matches every query within ``delta``, by one trie over the queries."""
    listed = sorted(set(queries))
    trie = build(listed)
    schema = StructType([*df.schema.fields, StructField("__all", BooleanType())])
    at = df.columns.index(column)

    def run(batches):
        for batch in batches:
            texts = batch.column(at).to_pylist()
            tally = walk(trie, Strings.of([t or "" for t in texts]), delta, len(listed), pairs=True)
            met = [0] * len(texts)
            for part in tally.pairs:
                for sid in part[:, 1]:
                    met[sid] += 1
            flags = [m == len(listed) and t is not None for m, t in zip(met, texts)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(flags)], names=[f.name for f in schema])

    return df.mapInArrow(run, schema).where("__all").drop("__all")


def choose_join(pairs_expected: float, strings: int, queries: int) -> str:
    """``gram`` where a filter leaves few pairs, else ``trie``."""
    return "gram" if pairs_expected < 0.001 * strings * queries else "trie"
