"""Token-id files: Parquet with one list of 32-bit ids a document.

Ids are dictionary encoded while a column chunk's dictionary fits and delta encoded beyond; lengths and starts are delta
encoded. Row groups and pages have set sizes and page indexes are written, so a reader of some documents or of the
metadata columns alone touches few pages. Spark's committer writes the files, so a lost executor leaves no half file.
"""

from __future__ import annotations

import re
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, LongType, StructField

from .common import keeps, saved, slabs
from .pieces import PieceTable
from .textmap import map_text

#: Words that go to the library in one text.
RUN = 1000
ROW_GROUP_BYTES = 16 << 20
PAGE_BYTES = 256 << 10
FORMAT = {
    "compression": "snappy", "parquet.block.size": str(ROW_GROUP_BYTES), "parquet.page.size": str(PAGE_BYTES),
    "parquet.writer.version": "PARQUET_2_0", "parquet.enable.dictionary": "true",
    "parquet.dictionary.page.size": str(1 << 20), "parquet.columnindex.truncate.length": "64",
}


class LibraryEncoder:
    """Whole texts as a ``tokenizers`` file encodes them. Pieces of the tokenizer's own pre-tokenisation are independent,
    so each new piece goes through the library once. Texts that spell one of the file's added (special) tokens go through
    the library whole, as do all texts where the file normalises them."""

    def __init__(self, path: str, pattern: str):
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        added = [token.content for token in self.model.get_added_tokens_decoder().values()]
        self.spelled = re.compile(b"|".join(re.escape(token.encode()) for token in sorted(added))) if added else None
        self.table = PieceTable(pattern, self.pieces)
        # in a byte-level vocabulary each character of a token's name stands for a byte
        vocabulary = self.model.get_vocab(with_added_tokens=True)
        self.length = np.zeros(max(vocabulary.values()) + 1, np.int64)
        self.length[list(vocabulary.values())] = [len(token) for token in vocabulary]

    def pieces(self, pieces: list[bytes]) -> list[list[int]]:
        """Words with a space before them go to the library strung together, and words without one with line feeds
        between: pre-tokenisation takes both apart again, and the tokens' bytes tell which are whose."""
        out: list[list[int]] = [[]] * len(pieces)
        texts = [p.decode() for p in pieces]
        spaced = [k for k, t in enumerate(texts) if t[0] == " " and t[1:].isalpha()]
        bare = [k for k, t in enumerate(texts) if t.isalpha()]
        rest = set(range(len(pieces))).difference(spaced, bare)
        for own, gap in ((spaced, b""), (bare, b"\n")):
            for lo in range(0, len(own), RUN):
                part = own[lo : lo + RUN]
                parts = [pieces[k] for k in part]
                ids = self.model.encode_batch_fast([gap.join(parts).decode()], add_special_tokens=False)[0].ids
                ends = np.cumsum(self.length[ids])
                sizes = np.fromiter(map(len, parts), np.int64, len(parts))
                stop = np.cumsum(sizes + len(gap)) - len(gap)
                first = np.searchsorted(ends, stop - sizes, side="right").tolist()
                last = (np.searchsorted(ends, stop, side="left") + 1).tolist()
                for k, a, b in zip(part, first, last):
                    out[k] = ids[a:b]
        left = sorted(rest)
        for lo in range(0, len(left), 20_000):
            part = left[lo : lo + 20_000]
            for k, coded in zip(part, self.model.encode_batch_fast([texts[k] for k in part], add_special_tokens=False)):
                out[k] = coded.ids
        return out

    def whole(self, column: pa.Array) -> list[int]:
        """Rows that the library takes whole."""
        if self.model.normalizer is not None:
            return list(range(len(column)))
        rows: set[int] = set()
        for slab in slabs(column) if self.spelled else []:
            # a hit may reach into the next row: then both are taken
            at = [k for m in self.spelled.finditer(slab.data) for k in (m.start(), m.end() - 1)]
            rows.update((slab.lo + np.searchsorted(slab.offs, at, side="right") - 1).tolist())
        return sorted(rows)

    def encode(self, column: pa.Array) -> list[np.ndarray]:
        rows = self.whole(column)
        if not rows:
            return self.table.encode(column)
        apart = pa.array(rows, pa.int64())
        rest = pc.replace_with_mask(column, pc.is_in(pa.array(range(len(column)), pa.int64()), apart), pa.scalar(None, column.type))
        out = self.table.encode(rest)
        for r in rows:
            out[r] = np.array(self.model.encode(column[r].as_py() or "", add_special_tokens=False).ids, np.uint32)
        return out


@lru_cache(maxsize=2)
def _encoder(path: str, pattern: str) -> LibraryEncoder:
    return LibraryEncoder(path, pattern)


keeps(_encoder.cache_clear)


def encode_documents(df: DataFrame, path: str, pattern: str, end_id: int, keep: list[str], text: str = "text") -> DataFrame:
    """``keep`` columns, ``ids`` (array of int, with the end id) and ``n_tokens``. A null text counts as empty."""

    def start():
        encoder = _encoder(path, pattern)

        def run(col):
            made = encoder.encode(col)
            lengths = np.array([len(m) + 1 for m in made], np.int64)
            offsets = np.concatenate(([0], np.cumsum(lengths)))
            flat = np.full(offsets[-1], end_id, np.int32)
            inside = np.ones(len(flat), bool)
            inside[offsets[1:] - 1] = False
            if made:
                flat[inside] = np.concatenate(made).astype(np.int32)
            return [pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(flat)), pa.array(lengths)]

        return run

    return map_text(df, keep, [StructField("ids", ArrayType(IntegerType(), False)), StructField("n_tokens", LongType())], start, text, cached=True)


def write_token_files(df: DataFrame, path: str, pattern: str, *, end_id: int = 2, parts: int | None = None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Writes all documents in ascending id order and returns the files' table: doc_id, part (long), n_tokens, ids.

    Texts are dealt by ranges of ids and of their texts' digests, so part ``p`` holds lower ids than part ``p + 1``, no
    task sorts more than its range, and an id that repeats very often is dealt to several parts. Null ids come first; rows of one id are ordered by their text's digest. Empty and null texts hold the end id
    only; an empty table gives an empty file set. Other columns are not read.
    """
    rows = df.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    tie = F.xxhash64("text")
    parts = parts or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ordered = rows.repartitionByRange(parts, F.col("doc_id"), tie).sortWithinPartitions(F.col("doc_id"), tie)
    coded = encode_documents(ordered, path, pattern, end_id, ["doc_id"])
    numbered = coded.select("doc_id", F.spark_partition_id().cast("long").alias("part"), F.monotonically_increasing_id().alias("at"), "n_tokens", "ids")
    return saved(numbered, "tokens", **FORMAT)


def starts(files: DataFrame, rows: DataFrame | None = None) -> DataFrame:
    """Adds ``start``, the token position where each document begins, to ``rows`` (default: the files' metadata columns).
    A running sum inside each part is added to the sum of the parts before it, of which there is one row each."""
    rows = files.select("doc_id", "part", "at", "n_tokens") if rows is None else rows
    sums = files.groupBy("part").agg(F.sum("n_tokens").alias("of_part"))
    before = sums.select("part", (F.sum("of_part").over(Window.orderBy("part")) - F.col("of_part")).alias("before"))
    inside = F.sum("n_tokens").over(Window.partitionBy("part").orderBy("at")) - F.col("n_tokens")
    return rows.withColumn("inside", inside).join(F.broadcast(before), "part").withColumn("start", F.col("before") + F.col("inside")).drop("before", "inside")


def read_tokens(files: DataFrame, doc_ids: list[int] | None = None) -> DataFrame:
    """``doc_id, ids`` of all or of the named documents; the filter reaches the scan's page indexes."""
    return (files.where(F.col("doc_id").isin(doc_ids)) if doc_ids is not None else files).select("doc_id", "ids")


def digests(files: DataFrame) -> DataFrame:
    """``doc_id, start, n_tokens, ids_crc32`` read back from the files. One pass reads the ids for their checksums and
    another the metadata for the starts; both are keyed by the row's place in the files, so ids that repeat don't mix."""

    def run(batches):
        for b in batches:
            ids = b.column(3)
            flat = ids.values.to_numpy(zero_copy_only=False).astype("<u4", copy=False)
            offs = ids.offsets.to_numpy()
            data = memoryview(np.ascontiguousarray(flat)).cast("B")
            crc = [zlib.crc32(data[4 * a : 4 * c]) for a, c in zip(offs[:-1], offs[1:])]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(np.diff(offs).astype(np.int64)), pa.array(crc, pa.int64())], names=["doc_id", "part", "at", "n_tokens", "ids_crc32"])

    kind = dict(files.dtypes)["doc_id"]
    table = files.select("doc_id", "part", "at", "ids").mapInArrow(run, f"doc_id {kind}, part long, at long, n_tokens long, ids_crc32 long")
    return starts(files, table).select("doc_id", "start", "n_tokens", "ids_crc32")
