"""All queries outside the training-data operators."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators import counting
from ..sources import corpus
from . import experiments, methods, relational


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trie-walk counts of benchmark words and phrases over document sentences, for every distance up to 3."""
    return counting.count(corpus.strings(spark, sf_dir, "ency"), corpus.queries(spark, sf_dir, "ency", 10), "trie", cap=3)


def queries() -> dict:
    return methods.QUERIES | relational.QUERIES | experiments.QUERIES


def oracles() -> dict[str, str]:
    return methods.ORACLES | relational.ORACLES | experiments.ORACLES
