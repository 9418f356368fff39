"""Count tables and training instances."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.corpus import bucket


def count_table(counts: DataFrame, cap: int) -> DataFrame:
    """``q, c0, ..., c<cap>``."""
    wide = counts.groupBy(F.col("key").alias("q")).pivot("delta", list(range(cap + 1))).agg(F.first("c"))
    return wide.select("q", *(F.col(f"`{d}`").alias(f"c{d}") for d in range(cap + 1)))


def unpivoted(table: DataFrame, cap: int) -> DataFrame:
    return table.unpivot(["q"], [f"c{d}" for d in range(cap + 1)], "name", "c").select("q", F.substring("name", 2, 9).cast("int").alias("delta"), "c")


def base(counts: DataFrame) -> DataFrame:
    """``q, delta, c``."""
    return counts.select(F.col("key").alias("q"), "delta", "c")


def prefix_augmented(queries: DataFrame, counts: DataFrame) -> DataFrame:
    """``q, delta, cards``: the counts of all prefixes of a query, shortest first. ``counts`` covers every prefix."""
    whole = queries.select("q").dropna().distinct()
    each = whole.select("q", F.explode(F.sequence(F.lit(1), F.length("q"))).alias("t")).withColumn("key", F.substring("q", F.lit(1), F.col("t")))
    joined = each.join(counts, "key")
    rows = joined.groupBy("q", "delta").agg(F.sort_array(F.collect_list(F.struct("t", "c"))).alias("x"))
    return rows.select("q", "delta", F.transform("x", lambda v: v["c"]).alias("cards"))


def unrolled(prefix_rows: DataFrame) -> DataFrame:
    """``q, delta, c``: an instance for every prefix of every query; shared prefixes stay repeated."""
    each = prefix_rows.select("q", "delta", F.posexplode("cards").alias("t", "c"))
    return each.select(F.substring("q", F.lit(1), F.col("t") + 1).alias("q"), "delta", "c")


def split(rows: DataFrame, *, by: str = "query", fractions: tuple[float, float, float] = (0.8, 0.1, 0.1), salt: str = "") -> DataFrame:
    """Adds ``part``: train, valid or test, by md5 of the query (a query is in one part) or of the instance. Another
    ``salt`` deals them anew."""
    key = F.col("q") if by == "query" else F.concat_ws("|", "q", F.col("delta").cast("string"))
    n = bucket(F.concat(key, F.lit(salt)) if salt else key, 4)
    a, b = int(65536 * fractions[0]), int(65536 * (fractions[0] + fractions[1]))
    return rows.withColumn("part", F.when(n < a, "train").when(n < b, "valid").otherwise("test"))


def write(rows: DataFrame, path: str, kind: str = "parquet") -> None:
    """Training files: parquet, or json lines."""
    rows.write.mode("overwrite").format(kind).save(path)
