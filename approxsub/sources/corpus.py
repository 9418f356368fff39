"""Loaders, string sets and query sets on the given tables, and files of other formats.

Choices are reproducible across engines: a row or substring is taken where the first hex digits of an md5 of its own text
lie under a bound, never by ``rand``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ROLES = ("ency", "film", "biblio", "dna")
CHUNK = 225
#: Characters that are written as letters at once.
DNA_CHARS = 1 << 18
MAX_QUERY = 20


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    table = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    missing = [c for c in columns or [] if c not in table.columns]
    if missing:
        raise ValueError(f"table {name} lacks column {missing[0]!r}")
    return table.select(*columns) if columns else table


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; one is chosen only where the session names none, as in tests."""
    return (spark.conf.get("spark.checkpoint.dir", None) or "/tmp/checkpoints/approxsub").rstrip("/")


def from_path(spark: SparkSession, path: str, kind: str, column: str = "s", schema: str | None = None) -> DataFrame:
    """A one-column string set from text (a string a line), csv, json, orc or parquet files."""
    if kind == "text":
        return spark.read.text(path).select(F.col("value").alias("s"))
    reader = spark.read.schema(schema) if schema else spark.read
    table = reader.option("header", True).csv(path) if kind == "csv" else reader.format(kind).load(path)
    if column not in table.columns:
        raise ValueError(f"{path} lacks column {column!r}")
    return table.select(F.col(column).cast("string").alias("s"))


def bucket(key: Column, digits: int = 2) -> Column:
    """A whole number from the first hex digits of a text's md5."""
    return F.conv(F.substring(F.md5(key.cast("binary")), 1, digits), 16, 10).cast("int")


def sample(df: DataFrame, column: str, percent: float) -> DataFrame:
    """About ``percent`` of the rows by md5 of a text column; a larger percentage holds a smaller one."""
    return df.where(bucket(F.col(column).cast("string"), 4) < int(round(65536 * percent / 100)))


def sentences(docs: DataFrame, longest: int | None = None) -> DataFrame:
    """``doc_id, lang, source, s``: texts split on runs of full stops and line feeds, trimmed."""
    each = docs.select("doc_id", "lang", "source", F.explode(F.split("text", r"[.\n]+")).alias("s")).withColumn("s", F.trim("s"))
    rows = each.where(F.length("s") > 0)
    return rows.where(F.length("s") <= longest) if longest else rows


def titles(pages: DataFrame) -> DataFrame:
    return pages.select("page_id", F.regexp_extract("html", r"<title>([^<]*)</title>", 1).alias("s")).where(F.length("s") > 0)


def dna(docs: DataFrame) -> DataFrame:
    """All chunks of 225 characters of each text, the last one as long as the text's rest, each character written as one
    of four letters."""
    rows = docs.select("doc_id", "text").where(F.length("text") > 0)
    return rows.mapInArrow(_dna, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, chunk int, s string")


def _dna(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A letter is told by the two lowest bits of a character's code."""
    letters = np.frombuffer(b"ACGT", np.uint8)
    for batch in batches:
        texts = batch.column(1).to_pylist()
        ends = np.cumsum([len(t) for t in texts])
        edge = np.unique([0, *(np.searchsorted(ends, np.arange(DNA_CHARS, ends[-1], DNA_CHARS)) + 1), len(texts)]).tolist() if texts else []
        for lo, hi in zip(edge, edge[1:]):
            codes = np.frombuffer("".join(texts[lo:hi]).encode("utf-32-le"), "<u4")
            n = np.array([len(t) for t in texts[lo:hi]], np.int64)
            chunks = -(-n // CHUNK)
            own = np.repeat(np.arange(hi - lo), chunks)
            chunk = np.arange(len(own)) - np.repeat(np.cumsum(chunks) - chunks, chunks)
            at = np.append((np.cumsum(n) - n)[own] + CHUNK * chunk, len(codes)).astype(np.int32)
            made = pa.StringArray.from_buffers(len(own), pa.py_buffer(at), pa.py_buffer(letters[codes & 3]))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(lo + own)), pa.array(chunk.astype(np.int32)), made], names=["doc_id", "chunk", "s"])


def film(parts: DataFrame) -> DataFrame:
    return parts.select(F.col("p_partkey").alias("sid"), F.concat_ws(" ", "p_name", "p_type", "p_brand").alias("s"))


def strings(spark: SparkSession, sf_dir: str, role: str) -> DataFrame:
    """The string set of a role: one column ``s``."""
    if role == "ency":
        return sentences(load(spark, sf_dir, "documents", ["doc_id", "lang", "source", "text"])).select("s")
    if role == "film":
        return film(load(spark, sf_dir, "part")).select("s")
    if role == "biblio":
        return titles(load(spark, sf_dir, "pages", ["page_id", "html"])).select("s")
    if role == "dna":
        return dna(load(spark, sf_dir, "documents", ["doc_id", "text"])).select("s")
    raise ValueError(f"role must be one of {ROLES}, not {role!r}")


def substring_queries(rows: DataFrame, percent: float = 2.0, shortest: int = 4, longest: int = MAX_QUERY) -> DataFrame:
    """Distinct substrings: each string gives one, its place and length taken from its md5, where the md5 is under the
    bound that ``percent`` sets."""
    kept = sample(rows.where(F.length("s") >= shortest).select("s").distinct(), "s", percent)
    digest = F.md5(F.col("s").cast("binary"))
    number = lambda at: F.conv(F.substring(digest, at, 4), 16, 10).cast("int")
    n = F.least(F.length("s"), F.lit(shortest) + F.pmod(number(9), F.lit(longest - shortest + 1)))
    start = F.lit(1) + F.pmod(number(13), F.length("s") - n + 1)
    return kept.select(F.substring("s", start, n).alias("q")).distinct()


def mention_queries(benchmark: DataFrame, longest: int = MAX_QUERY) -> DataFrame:
    """Distinct words and pairs of neighbouring words of the benchmark, 2 to ``longest`` characters, letters only."""
    parts = F.filter(F.split(F.regexp_replace("text", r"[.,\n]+", " "), " +"), lambda w: F.length(w) > 0)
    rows = benchmark.select(parts.alias("w"))
    single = rows.select(F.explode("w").alias("q"))
    two = rows.where(F.size("w") > 1).select(F.explode(F.zip_with(F.slice("w", F.lit(1), F.size("w") - 1), F.slice("w", F.lit(2), F.size("w") - 1), lambda a, b: F.concat(a, F.lit(" "), b))).alias("q"))
    return single.union(two).where(F.length("q").between(2, longest)).distinct()


def typo_queries(queries: DataFrame) -> DataFrame:
    """Each query with its middle character replaced by ``x``."""
    k = F.floor(F.length("q") / 2).cast("int")
    return queries.select("q", F.concat(F.substring("q", F.lit(1), k), F.lit("x"), F.substring("q", k + 2, F.length("q"))).alias("typo"))


def queries(spark: SparkSession, sf_dir: str, role: str, percent: float = 2.0) -> DataFrame:
    if role == "ency":
        return sample(mention_queries(load(spark, sf_dir, "benchmark", ["text"])), "q", percent)
    return substring_queries(strings(spark, sf_dir, role), percent)


def dataset_stats(rows: DataFrame, asked: DataFrame) -> DataFrame:
    """Alphabet, strings, average and longest length, queries, average and longest, distinct prefixes, prefixes a query."""
    s = rows.agg(F.count("*").alias("strings"), F.round(F.avg(F.length("s")), 6).alias("s_avg"), F.max(F.length("s")).alias("s_max"))
    letters = rows.select(F.explode(F.array_distinct(F.split("s", ""))).alias("c")).where("c <> ''").agg(F.countDistinct("c").alias("alphabet"))
    q = asked.select("q").distinct()
    sizes = q.agg(F.count("*").alias("queries"), F.round(F.avg(F.length("q")), 6).alias("q_avg"), F.max(F.length("q")).alias("q_max"))
    p = q.select(F.explode(F.transform(F.sequence(F.lit(1), F.length("q")), lambda k: F.substring("q", F.lit(1), k))).alias("p"))
    heads = p.agg(F.countDistinct("p").alias("prefixes"))
    out = letters.join(s).join(sizes).join(heads)
    return out.withColumn("prefixes_per_query", F.round(F.col("prefixes") / F.col("queries"), 6))
