"""SQL names for the functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, BooleanType, DoubleType, LongType

from ..models.wildcard import base_forms, minimal_forms
from .distance import batch_distances, dsub_capped_udf, dsub_udf


@pandas_udf(BooleanType())
def _contains(s: pd.Series, q: pd.Series, delta: pd.Series) -> pd.Series:
    made = batch_distances(q, s, delta)
    known = s.notna() & q.notna() & delta.notna()
    return pd.Series([d is not None if k else None for d, k in zip(made, known)], dtype="boolean")


class BaseForms:
    """Rows of all base forms of (q, delta)."""

    def eval(self, q: str, delta: int) -> Iterator[tuple[str]]:
        for f in sorted(base_forms(q, delta)):
            yield (f,)


class MinimalForms:
    """Rows of the minimal base forms of (q, delta)."""

    def eval(self, q: str, delta: int) -> Iterator[tuple[str]]:
        for f in sorted(minimal_forms(q, delta)):
            yield (f,)


class PrefixesOf:
    """Rows (t, p) of all prefixes of q."""

    def eval(self, q: str) -> Iterator[tuple[int, str]]:
        for t in range(1, len(q or "") + 1):
            yield t, q[:t]


def register(spark: SparkSession) -> None:
    """Installs dsub, dsub_capped, approx_contains, base_forms, minimal_base_forms, prefixes_of and q_error."""
    spark.udf.register("dsub", dsub_udf)
    spark.udf.register("dsub_capped", dsub_capped_udf)
    spark.udf.register("approx_contains", _contains)
    spark.udtf.register("base_forms", udtf(BaseForms, returnType="form string"))
    spark.udtf.register("minimal_base_forms", udtf(MinimalForms, returnType="form string"))
    spark.udtf.register("prefixes_of", udtf(PrefixesOf, returnType="t int, p string"))
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION q_error(est DOUBLE, act DOUBLE) RETURNS DOUBLE RETURN "
        "greatest(greatest(est, 1D) / greatest(act, 1D), greatest(act, 1D) / greatest(est, 1D))"
    )


def estimate_card(spark: SparkSession, model):
    """A column function (q, delta) -> double bound to a broadcast model."""
    shipped = spark.sparkContext.broadcast(model)

    @pandas_udf(DoubleType())
    def run(q: pd.Series, delta: pd.Series) -> pd.Series:
        return pd.Series(shipped.value.estimate(q.tolist(), delta.astype(int).tolist()))

    return run


def estimate_prefix_cards(spark: SparkSession, model):
    """A column function (q, delta) -> array of the estimates of all prefixes."""
    shipped = spark.sparkContext.broadcast(model)

    @pandas_udf(ArrayType(DoubleType()))
    def run(q: pd.Series, delta: pd.Series) -> pd.Series:
        return pd.Series([e.tolist() for e in shipped.value.estimate_prefixes(q.tolist(), delta.astype(int).tolist())])

    return run


def count_vector_sum(df: DataFrame, column: str, by: list[str]) -> DataFrame:
    """Element-wise sums of equally long count arrays."""
    each = df.select(*by, F.posexplode(column).alias("k", "v")).groupBy(*by, "k").agg(F.sum("v").alias("v"))
    return each.groupBy(*by).agg(F.sort_array(F.collect_list(F.struct("k", "v"))).alias("x")).select(*by, F.transform("x", lambda e: e["v"]).alias(column))


@pandas_udf(ArrayType(LongType()))
def wgram_sketch(sid: pd.Series) -> list[int]:
    """A grouped aggregate: 32 least mixed hashes of whole numbers."""
    x = sid.to_numpy(np.int64).view(np.uint64)
    out = []
    with np.errstate(over="ignore"):
        for k in range(32):
            h = (x ^ np.uint64(k * 0x9E3779B97F4A7C15 & (1 << 64) - 1)) * np.uint64(0xBF58476D1CE4E5B9)
            h = (h ^ (h >> np.uint64(31))) * np.uint64(0x94D049BB133111EB)
            out.append(int(((h ^ (h >> np.uint64(29))) >> np.uint64(1)).min()))
    return out
