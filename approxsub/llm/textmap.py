"""Arrow maps over a text column that keep other columns beside the new ones."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from .common import forget, give_back, small_batches, unused


def map_text(
    df: DataFrame,
    keep: list[str],
    fields: list[StructField],
    start: Callable[[], Callable[[pa.Array], list[pa.Array]]],
    text: str = "text",
    cached: bool = False,
) -> DataFrame:
    """``keep`` columns of ``df`` followed by ``fields``, which the function that ``start`` returns in each task makes
    from a batch of texts (nulls as they are). Columns are taken by position, so names in ``keep`` may equal ``text``.
    ``cached``: the function uses what worker processes keep between tasks; else that is dropped first.
    """
    small_batches(df.sparkSession)
    schema = StructType([df.schema[k] for k in keep] + fields)
    names = [f.name for f in schema]
    n = len(keep)

    def run(batches):
        if not cached:
            forget()
        made = start()
        for batch in batches:
            cols = made(batch.column(n))
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(n)), *cols], names=names)
        batch = cols = made = None
        give_back()

    return df.select(*(df[k] for k in keep), df[text].alias(unused(df, "body")[0])).mapInArrow(run, schema)
