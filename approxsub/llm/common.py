"""Helpers shared by the operators: byte-level word splitting, hashes, row keys and shared-folder tables.

Texts reach Python as Arrow string columns. ``slabs`` cuts a batch into runs of neighbouring rows whose bytes stay
under a bound, so the numpy arrays beside them are bounded as well; a single longer text forms a run of its own.
"""

from __future__ import annotations

import contextlib
import ctypes
import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SLAB_BYTES = 1 << 19
U64 = np.uint64


@dataclass
class Slab:
    """Neighbouring rows ``lo..hi`` of a batch: their bytes and the row offsets in them (``hi - lo + 1`` values)."""

    lo: int
    hi: int
    data: np.ndarray
    offs: np.ndarray


def text_buffers(column: pa.Array, kind: pa.DataType = pa.large_string()) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets of an Arrow string (or binary) column; null rows count as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.type != kind:
        column = column.cast(kind)
    if column.null_count:
        column = column.fill_null("")
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.empty(0, np.uint8)
    return raw, offs


def slabs(column: pa.Array, limit: int = SLAB_BYTES) -> Iterator[Slab]:
    if len(column) == 0:
        return
    raw, offs = text_buffers(column)
    n, lo = len(offs) - 1, 0
    while lo < n:
        hi = int(np.searchsorted(offs, offs[lo] + limit, side="right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield Slab(lo, hi, raw[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo])
        lo = hi


def splitmix(x: np.ndarray) -> np.ndarray:
    """The finaliser of splitmix64, on unsigned 64-bit arrays."""
    with np.errstate(over="ignore"):
        x = x + U64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
        return x ^ (x >> U64(31))


#: The prime that ``RangeHash`` counts modulo, and a fixed base. Equal-length ranges of n bytes collide for at most n of
#: the bases. (Modulo a power of two, some pairs of long texts would collide for every base.)
PRIME = (1 << 61) - 1
_BASE = 0x0B3C5F6E9A1D4C27
#: Bytes that one difference of running sums covers without overflow.
_SPAN = 1 << 24


def _fold(x: np.ndarray) -> np.ndarray:
    """Numbers below 2 ** 64, modulo ``PRIME``, up to one more ``PRIME``."""
    return (x & U64(PRIME)) + (x >> U64(61))


def _times(x: np.ndarray, high: np.ndarray, low: np.ndarray) -> np.ndarray:
    """``x`` (below 2 ** 61 + 16) times ``high * 2 ** 31 + low``, modulo ``PRIME``."""
    xh, xl = x >> U64(31), x & U64((1 << 31) - 1)
    middle = xh * low + xl * high
    return _fold(((xh * high) << U64(1)) + (middle >> U64(30)) + ((middle & U64((1 << 30) - 1)) << U64(31)) + xl * low)


def _power_table(base: int, size: int) -> np.ndarray:
    made = np.ones(1, np.uint64)
    while len(made) < size:
        step = U64(pow(base, len(made), PRIME))
        made = np.concatenate((made, _times(made, step >> U64(31), step & U64((1 << 31) - 1))))
    made = _fold(made[:size])
    return np.where(made == U64(PRIME), U64(0), made)


_powers: list[np.ndarray] = []


def _powers_to(n: int) -> list[np.ndarray]:
    """Powers of the base in 30-bit halves, and of its inverse in 31-bit halves, as 32-bit integers."""
    if not _powers or len(_powers[0]) < n:
        size = max(n, SLAB_BYTES + 1)
        up, down = _power_table(_BASE, size), _power_table(pow(_BASE, -1, PRIME), size)
        _powers[:] = [(x.astype(np.uint32)) for x in (up >> U64(30), up & U64((1 << 30) - 1), down >> U64(31), down & U64((1 << 31) - 1))]
    return _powers


class RangeHash:
    """64-bit hashes of byte ranges of one buffer, each in constant time: a polynomial of the byte values modulo a prime,
    mixed with the length. Equal ranges hash alike wherever they stand."""

    def __init__(self, data: np.ndarray, fold: np.ndarray | None = None):
        high, low, self.inverse_high, self.inverse_low = _powers_to(len(data) + 1)
        values = (data if fold is None else fold[data]).astype(np.uint64) + U64(1)
        self.high, self.low = np.zeros(len(data) + 1, np.uint64), np.zeros(len(data) + 1, np.uint64)
        with np.errstate(over="ignore"):
            np.cumsum(values * high[: len(data)], out=self.high[1:])
            np.cumsum(values * low[: len(data)], out=self.low[1:])

    def _sum(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            h, low = self.high[end] - self.high[start], self.low[end] - self.low[start]
        h = _fold(h)
        return _fold((h >> U64(31)) + ((h & U64((1 << 31) - 1)) << U64(30)) + _fold(low))

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        start, end = np.asarray(start), np.asarray(end)
        size = end - start
        total = self._sum(start, np.minimum(end, start + _SPAN))
        for k in range(1, -(-int(size.max()) // _SPAN) if len(size) else 0):
            total = _fold(total + self._sum(np.minimum(start + k * _SPAN, end), np.minimum(start + (k + 1) * _SPAN, end)))
        total = _fold(_times(total, self.inverse_high[start].astype(np.uint64), self.inverse_low[start].astype(np.uint64)))
        total = np.where(total >= U64(PRIME), total - U64(PRIME), total)
        with np.errstate(over="ignore"):
            return splitmix(total + size.astype(np.uint64) * U64(0xA0761D6478BD642F))


#: Bytes 0x09-0x0D and 0x20 end a word.
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def words(data: np.ndarray, offs: np.ndarray, space: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words of every row, and the word offsets of the rows."""
    n = len(data)
    first = np.zeros(n + 1, bool)
    first[offs] = True
    inside = ~space[data]
    before = np.empty(n, bool)
    if n:
        before[0] = False
        before[1:] = inside[:-1]
    start = np.flatnonzero(inside & (~before | first[:n]))
    after = np.zeros(n, bool)
    after[:-1] = inside[1:] & ~first[1:n] if n else False
    end = np.flatnonzero(inside & ~after) + 1
    return start, end, np.searchsorted(start, offs)


def windows(hashes: np.ndarray, row_at: np.ndarray, size: int, whole_if_short: bool) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of ``size`` words inside a row, and the run offsets of the rows. With ``whole_if_short`` a row
    of fewer words gives one run of them all."""
    count = np.diff(row_at)
    runs = np.maximum(count - size + 1, 0)
    short = (count > 0) & (count < size) if whole_if_short else np.zeros(len(count), bool)
    out_at = np.concatenate(([0], np.cumsum(runs + short)))
    with np.errstate(over="ignore"):
        mixed = np.zeros(max(len(hashes) - size + 1, 0), np.uint64)
        for k in range(size):
            mixed = mixed * U64(0x9FB21C651E98DF25) + splitmix(hashes[k : k + len(mixed)] + U64(k))
        mixed = splitmix(mixed)
    out = np.empty(out_at[-1], np.uint64)
    long_rows = np.flatnonzero(runs)
    if len(long_rows):
        total = runs[long_rows]
        shift = np.repeat(row_at[long_rows] - np.concatenate(([0], np.cumsum(total)[:-1])), total)
        take = np.arange(total.sum()) + shift
        put = np.repeat(out_at[long_rows] - np.concatenate(([0], np.cumsum(total)[:-1])), total) + np.arange(total.sum())
        out[put] = mixed[take]
    for r in np.flatnonzero(short):
        h = U64(count[r])
        with np.errstate(over="ignore"):
            for x in hashes[row_at[r] : row_at[r + 1]]:
                h = splitmix(np.array([h * U64(0x9FB21C651E98DF25) + x], np.uint64))[0]
        out[out_at[r]] = h
    return out, out_at


def row_key(df: DataFrame, text: str = "text", doc_id: str = "doc_id") -> Column:
    """128 bits (binary) of a row's id and text. Rows equal in both have one key and are alike in every result."""
    parts = F.concat(
        F.coalesce(df[doc_id].cast("string"), F.lit("?")), F.when(df[text].isNull(), F.lit("-")).otherwise(F.lit("+")), F.coalesce(df[text], F.lit(""))
    )
    return F.unhex(F.md5(parts.cast("binary")))


def unused(df: DataFrame, *names: str) -> list[str]:
    """Column names made from ``names`` that no column of ``df`` has, in either case of letters."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share; only where the cluster names none (tests) one is chosen."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not named:
        named = "/tmp/checkpoints/approxsub"
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


#: Rows and bytes of an Arrow batch at most, so that a batch of long texts stays small beside an executor's memory.
BATCH_ROWS, BATCH_BYTES = 1000, 8 << 20


def small_batches(spark: SparkSession) -> None:
    for key, value in (("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS), ("spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES)):
        if spark.conf.get(key, None) is not None:
            spark.conf.set(key, str(value))


#: Clears what worker processes keep between tasks, by module.
_caches: list[Callable[[], None]] = []


def keeps(clear: Callable[[], None]) -> None:
    """Registers a cache that lives as long as its worker process."""
    _caches.append(clear)


def give_back() -> None:
    """Returns freed memory to the system. Worker processes serve one operator after the other beside the same JVM, and
    the allocators would hold what each has once needed."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def forget() -> None:
    """Drops the caches of operators that ran before in this process."""
    for clear in _caches:
        clear()
    give_back()


#: With it, a query's shuffle files go when it ends; a saved table needs them no more.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def saved(df: DataFrame, name: str, **options: str) -> DataFrame:
    """Writes a table to the shared folder and reads it back: lineage is cut, and lost executors cost nothing."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    writer = df.write.options(**options) if options else df.write
    before = spark.conf.get(CLEANUP, None)
    if before is not None:
        spark.conf.set(CLEANUP, "true")
    try:
        writer.parquet(path)
    finally:
        if before is not None:
            spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)


def remove(df: DataFrame) -> None:
    """Deletes a table that ``saved`` wrote, by the file system it lies in."""
    spark = df.sparkSession
    files = df.inputFiles()
    if files:
        jvm = spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(files[0]).getParent()
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


#: A join's key is hot when it has over this many rows, and over a share of all rows such that ``HOT_KEYS`` keys at most are.
HOT_ROWS, HOT_KEYS = 1000, 20_000


def spread_join(big: DataFrame, small: DataFrame, key: str, weight: str, total: int) -> DataFrame:
    """``big`` joined with ``small``, which has one row for each key and in ``weight`` the rows of ``big`` with that key,
    ``total`` in all. Rows of hot keys stay where they are and meet a broadcast of at most ``HOT_KEYS`` rows; the others
    are shuffled. ``weight`` is dropped."""
    limit = max(HOT_ROWS, total // HOT_KEYS)
    hot = F.broadcast(small.where(F.col(weight) > limit).drop(weight))
    cold = small.where(F.col(weight) <= limit).drop(weight)
    rest = big.join(hot.select(key), key, "left_anti").join(cold, key)
    return big.join(hot, key).unionByName(rest)


def components(edges: DataFrame) -> DataFrame:
    """Connected components of ``edges(a, b)`` (ids of one orderable type, any order, loops allowed) as ``(node,
    component)``, where the component is its least node. Alternates two local rewrites that hang nodes on their least
    neighbour, and stops when neither changes an edge, which they do after a number of rounds that grows with the
    logarithm of the nodes; the driver sees one sum a round. A node with very many neighbours is never gathered: its
    least is found by partial sums, and its edges meet it by ``spread_join``. Nodes without an edge are absent.
    """
    mark = lambda df: df.agg(F.count("*"), F.sum(F.xxhash64("v", "u").cast("decimal(38,0)"))).first()
    now = saved(
        edges.where("a <> b").select(F.greatest("a", "b").alias("v"), F.least("a", "b").alias("u")).distinct(), "edges"
    )
    seen = mark(now)
    while seen[0]:
        both = now.union(now.select(F.col("u").alias("v"), F.col("v").alias("u")))
        least = saved(both.groupBy("v").agg(F.min("u").alias("m"), F.count("*").alias("n")).withColumn("m", F.least("m", "v")), "least")
        large = spread_join(both.where("u > v"), least, "v", "n", 2 * seen[0]).where("u <> m").select(F.col("u").alias("v"), F.col("m").alias("u")).distinct()
        large = saved(large, "large")
        down = saved(large.groupBy("v").agg(F.min("u").alias("m"), F.count("*").alias("n")), "down")
        small = (
            spread_join(large, down, "v", "n", 2 * seen[0])
            .select(F.explode(F.array(F.struct("v", F.col("m").alias("u")), F.struct(F.col("u").alias("v"), F.col("m").alias("u")))).alias("e"))
            .select("e.v", "e.u")
            .where("v <> u")
            .distinct()
        )
        after = saved(small, "edges")
        was, seen = seen, mark(after)
        for table in (now, least, large, down):
            remove(table)
        now = after
        if seen == was:
            break
    star = now.groupBy("v").agg(F.min("u").alias("component")).select(F.col("v").alias("node"), "component")
    roots = now.select(F.col("u").alias("node")).distinct().withColumn("component", F.col("node"))
    return star.union(roots.join(star.select("node"), "node", "left_anti"))
