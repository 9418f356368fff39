"""Sharding by vector bin packing: bytes, tokens and rows are balanced jointly, bytes before the others.

Equal texts form a group, and a group goes to one shard whole unless it alone outweighs a shard's fair share of all
bytes. Groups of more than a set part of a share are units of their own; all lighter groups are pooled, whole, by hash into
a fixed number of lots. Units and lots are bounded in number by parameters, whatever the input's size, and are packed at
the driver.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import saved

#: A group heavier than a shard divided by this is a unit of its own; so there are at most shards * PARTS of them.
PARTS = 64
#: Lots: (first slot of 65,536, slots a lot). The last lots are small and even out what the large ones leave.
TIERS = ((0, 24), (49152, 12), (61440, 4))
WEIGHTS = np.array([4.0, 1.0, 1.0])
#: Rows of a shard that one task numbers, on average, and the parts of a shard at least.
SUB_ROWS, SUBS = 1_000_000, 64


def pack(load: np.ndarray, shards: int, rounds: int = 4000) -> np.ndarray:
    """Shard of each unit. ``load`` has a row of (bytes, tokens, rows) for each. Heaviest first, a unit goes where the
    dot product of its load with the residual capacity is highest; then units move from the fullest shard in bytes to
    the emptiest while that narrows the gap, each time the unit that leaves these two most alike in all three."""
    total = np.maximum(load.sum(0), 1)
    share = load / total * WEIGHTS
    room = np.tile(WEIGHTS / shards, (shards, 1))
    at = np.zeros(len(load), np.int64)
    for k in np.lexsort((np.arange(len(load)), -share.sum(1))):
        at[k] = int(np.argmax(room @ share[k]))
        room[at[k]] -= share[k]
    filled = np.stack([np.bincount(at, column, shards) for column in load.T], 1)
    for _ in range(rounds):
        a, b = int(filled[:, 0].argmax()), int(filled[:, 0].argmin())
        gap = filled[a] - filled[b]
        own = np.flatnonzero((at == a) & (load[:, 0] > 0) & (load[:, 0] < gap[0]))
        if not len(own):
            break
        k = own[np.argmin((((gap - 2 * load[own]) / total * WEIGHTS) ** 2).sum(1))]
        at[k] = b
        filled[a] -= load[k]
        filled[b] += load[k]
    return at


def _lot(key: Column) -> Column:
    slot = F.pmod(key, F.lit(65536))
    expr, first = None, 0
    for k, (start, width) in enumerate(TIERS):
        end = TIERS[k + 1][0] if k + 1 < len(TIERS) else 65536
        lot = F.lit(first) + F.floor((slot - start) / width)
        expr = F.when(slot < end, lot) if expr is None else expr.when(slot < end, lot)
        first += (end - start) // width
    return expr


def shard(docs: DataFrame, shards: int, *, extra_bytes: int = 8, doc_id: str = "doc_id", text: str = "text", tokens: str | None = None) -> DataFrame:
    """``doc_id, size, text_crc32, shard, slot`` for every row.

    Size: UTF-8 bytes of the text (null: none) plus ``extra_bytes``. ``tokens`` names a column of token counts; without
    it the words between spaces stand for them. Slots count from 0 in each shard without gaps. Equal texts stay together
    unless they outweigh a shard's share of all bytes; then their rows are dealt by a hash of the id. Repeated rows are
    rows of their own; an empty table gives none. Only ids, sizes and hashes are shuffled.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    words = F.length(body) - F.length(F.replace(body, F.lit(" "), F.lit(""))) + 1
    rows = saved(
        docs.select(
            F.col(doc_id).alias("doc_id"),
            (F.octet_length(body) + extra_bytes).cast("long").alias("size"),
            F.crc32(body.cast("binary")).alias("text_crc32"),
            (F.coalesce(F.col(tokens), F.lit(0)) if tokens else words).cast("long").alias("tokens"),
            F.xxhash64(body).alias("grp"),
        ),
        "rows",
    )
    groups = rows.groupBy("grp").agg(F.sum("size").alias("bytes"))
    total = rows.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
    share = max(1, total // shards)
    limit = max(1, share // PARTS)
    pieces = F.when(F.col("bytes") > share, F.ceil(F.col("bytes") / limit)).otherwise(F.lit(1))
    heavy = groups.where(F.col("bytes") > limit).select(F.col("grp").alias("heavy"), pieces.alias("pieces"))
    salt = F.pmod(F.xxhash64("doc_id", "size", F.lit("piece")), F.col("pieces"))
    unit = F.when(F.col("heavy").isNull(), _lot(F.col("grp"))).otherwise(F.xxhash64("grp", salt).bitwiseOR(F.lit(1 << 40)))
    # at most shards * PARTS heavy groups exist, as each holds over a (shards * PARTS)th of all bytes
    placed = rows.join(F.broadcast(heavy), F.col("grp") == F.col("heavy"), "left").withColumn("unit", unit.cast("long"))
    loads = placed.groupBy("unit").agg(F.sum("size"), F.sum("tokens"), F.count("*")).orderBy("unit").collect()
    at = pack(np.array([[r[1], r[2], r[3]] for r in loads], float).reshape(-1, 3), shards)
    spark = docs.sparkSession
    where = spark.createDataFrame([(int(r[0]), int(s)) for r, s in zip(loads, at)], "unit long, shard int")
    subs = max(SUBS, sum(r[3] for r in loads) // (shards * SUB_ROWS))
    sharded = placed.join(F.broadcast(where), "unit").withColumn("sub", F.pmod(F.xxhash64("doc_id", "text_crc32"), F.lit(subs)))
    slim = sharded.select("doc_id", "size", "text_crc32", "shard", "sub")
    counts = slim.groupBy("shard", "sub").agg(F.count("*").alias("n"))
    before = counts.select("shard", "sub", (F.sum("n").over(Window.partitionBy("shard").orderBy("sub")) - F.col("n")).alias("before"))
    inside = F.row_number().over(Window.partitionBy("shard", "sub").orderBy("doc_id", "text_crc32")) - 1
    # a row of 20 bytes for every million rows, or one for each of shards * SUBS parts
    return (
        slim.withColumn("inside", inside)
        .join(F.broadcast(before), ["shard", "sub"])
        .select("doc_id", "size", "text_crc32", "shard", (F.col("before") + F.col("inside")).cast("long").alias("slot"))
    )
