"""Worker processes give up what an operator kept once another one runs in them."""

from approxsub import _tokenizer_assets
from pyspark.sql.types import LongType, StructField

from approxsub.llm import bpe
from approxsub.llm.textmap import map_text


def test_caches_go_with_the_next_operator(spark):
    docs = spark.createDataFrame([(k, f"some words {k}") for k in range(64)], "doc_id long, text string").repartition(8)
    bpe.round_trip(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, ["doc_id"]).collect()

    def start():
        import pyarrow as pa

        from approxsub.llm import bpe as own

        return lambda col: [pa.array([own._coder.cache_info().currsize] * len(col), pa.int64())]

    seen = map_text(docs, ["doc_id"], [StructField("kept", LongType())], start).collect()
    assert len(seen) == 64 and not any(r["kept"] for r in seen)
