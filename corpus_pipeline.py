"""The corpus pipeline: quality rules, near-duplicate removal, benchmark decontamination, secret redaction, tokens.

Each stage takes (spark, docs, sf_dir), works on every row that its predecessor kept, and returns a DataFrame; all but
the last return the columns of documents. Nulls, empty and long texts, repeated rows and empty tables are defined by the
operators that the stages call.
"""

from __future__ import annotations

from approxsub import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from approxsub.llm import bpe, decontaminate, neardup, quality, secrets
from approxsub.llm.common import saved

#: What stands for a secret in a redacted text.
MASK = "[secret]"


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops what the base rules or the trees reject."""
    model = quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    judged = quality.judge(docs, model, docs.columns, prefix="__quality_")
    return judged.where("__quality_kept").select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies (five-word shingles, similarity 0.8 or more)."""
    return neardup.keep_one(docs, size=5, percent=80)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a passage of the benchmark."""
    index = decontaminate.build_index(spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    found = decontaminate.find_leaks(docs, index, docs.columns, prefix="__leak_")
    return found.where(~F.col("__leak_contaminated")).select(*docs.columns)


def secret_scans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces every secret by ``MASK``; documents stay."""
    return secrets.redact(docs, MASK)


def byte_bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of the ids and of the decoded bytes, beside the decoded text's length."""
    done = bpe.round_trip(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, ["doc_id", "lang", "source"])
    return done.select("doc_id", "lang", "source", "n_tokens", "ids_sha256", "decoded_sha256")


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("benchmark_decontamination", benchmark_decontamination),
    ("secret_scans", secret_scans),
    ("byte_bpe", byte_bpe),
]

#: The trees and the registers are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = saved(docs, name)
    return docs
