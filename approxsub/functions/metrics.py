"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PERCENTILES = (0.5, 0.9, 0.99, 1.0)


def q_error(est: Column, act: Column) -> Column:
    """The larger of estimate / actual and actual / estimate, both floored at 1."""
    e, a = F.greatest(est.cast("double"), F.lit(1.0)), F.greatest(act.cast("double"), F.lit(1.0))
    return F.greatest(e / a, a / e)


def summary(errors: DataFrame, column: str = "qerr", by: list[str] | None = None, *, approximate: bool = False) -> DataFrame:
    """avg, p50, p90, p99 and max; ``approximate`` bounds memory by a quantile sketch."""
    if approximate:
        p = F.percentile_approx(column, list(PERCENTILES), 10_000)
    else:
        p = F.percentile(column, F.array(*map(F.lit, PERCENTILES)))
    made = errors.groupBy(*(by or [])).agg(F.avg(column).alias("avg"), p.alias("p"), F.count("*").alias("n"))
    pick = [F.round(F.element_at("p", k + 1), 6).alias(n) for k, n in enumerate(("p50", "p90", "p99", "max"))]
    return made.select(*(by or []), "n", F.round("avg", 6).alias("avg"), *pick)


def max_over_p99(table: DataFrame) -> DataFrame:
    return table.agg(F.round(F.avg(F.col("max") / F.col("p99")), 6).alias("ratio"))


def msle(rows: DataFrame, est: str = "est", act: str = "act") -> DataFrame:
    """Mean squared error of logarithms, counts floored at 1."""
    log = lambda c: F.log(F.greatest(F.col(c).cast("double"), F.lit(1.0)))
    return rows.agg(F.round(F.avg(F.pow(log(act) - log(est), 2)), 6).alias("msle"))


def msle_prefix(rows: DataFrame, est: str = "est", act: str = "act") -> DataFrame:
    """Columns hold arrays over prefixes: averaged inside a query first."""
    log = lambda v: F.log(F.greatest(v.cast("double"), F.lit(1.0)))
    squares = F.zip_with(act, est, lambda a, e: F.pow(log(a) - log(e), 2))
    mean = F.aggregate(squares, F.lit(0.0), lambda x, y: x + y) / F.size(squares)
    return rows.agg(F.round(F.avg(mean), 6).alias("msle"))


def cells_avoided(cells: Column, full: Column) -> Column:
    return 1 - cells / full


def passes(queries: DataFrame) -> DataFrame:
    """Cell steps of one epoch: packed learning takes len(q) a query, conventional learning on prefixes the triangular
    number."""
    n = F.length("q").cast("long")
    return queries.agg(F.sum(n).alias("packed"), F.sum((n * (n + 1) / 2).cast("long")).alias("conventional"))
