"""Near-duplicate components by SetSketch registers: bands of registers propose, a likelihood estimate and full sets decide.

A document's set holds the hashes of its word shingles. Each register keeps the least of exponential variates, truncated
to powers of ``BASE``: sketches of unions are element-wise maxima, and two registers agree about as often as the sets'
Jaccard similarity. Texts with the same words become one node first, by a 128-bit BLAKE2 digest of their words; equal sets
of different texts are linked like any other pair, on their full sets. Documents with an equal band of registers meet at the band's least
node (its pivot), so a bucket of n members gives n - 1 pairs. All members of a pivot come together with their texts and
are resolved there: each pair of members that shares a pivot is decided on full sets unless both are linked already.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, LongType, StructField

from .common import LOWER, SPACE, RangeHash, components, remove, row_key, saved, slabs, small_batches, splitmix, spread_join, unused, windows, words
from .textmap import map_text

REGISTERS, BAND = 128, 4
BASE, RATE, TOP = 1.001, 20.0, (1 << 16) - 2
#: Members that one task resolves at once. Larger groups are cut into blocks, and every two blocks meet.
BLOCK = 3000
#: Pairs whose estimate is this many standard errors under the threshold are not verified.
MARGIN = 6.5

_ODD = splitmix(np.arange(REGISTERS, dtype=np.uint64) + np.uint64(77)) | np.uint64(1)
_XOR = splitmix(np.arange(REGISTERS, dtype=np.uint64) + np.uint64(7777))


def shingles(data: np.ndarray, offs: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each row, ascending, and the row offsets."""
    start, end, at = words(data, offs)
    run, run_at = windows(RangeHash(data, LOWER)(start, end), at, size, True)
    row = np.repeat(np.arange(len(offs) - 1), np.diff(run_at))
    order = np.lexsort((run, row))
    h, r = run[order], row[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (r[1:] != r[:-1])
    h, r = h[new], r[new]
    return h, np.searchsorted(r, np.arange(len(offs)))


def registers(hashes: np.ndarray, at: np.ndarray) -> np.ndarray:
    """(rows, REGISTERS) array of 16-bit registers; rows without hashes have zeros. The maximum of two rows is the row
    of the union. A register is floor(1 - log_BASE(x)), kept in 0..TOP+1, for the least x, exponential with RATE."""
    rows = len(at) - 1
    out = np.zeros((rows, REGISTERS), np.uint16)
    full = np.flatnonzero(np.diff(at))
    if not len(full):
        return out
    first = at[:-1][full]
    best = np.empty((REGISTERS, len(full)), np.uint64)
    with np.errstate(over="ignore"):
        for k in range(REGISTERS):
            mixed = (hashes ^ _XOR[k]) * _ODD[k]
            mixed ^= mixed >> np.uint64(32)
            mixed *= _ODD[k]
            best[k] = np.maximum.reduceat(mixed, first)
    u = (best.astype(np.float64) + 0.5) / 2.0**64
    least = -np.log(np.minimum(u, 1 - 2.0**-53)) / RATE
    level = np.floor(1 - np.log(least) / np.log(BASE))
    out[full] = np.clip(level, 0, TOP + 1).T.astype(np.uint16)
    return out


def estimate(a: np.ndarray, b: np.ndarray, size_a, size_b) -> np.ndarray:
    """Most likely Jaccard similarity given how many registers are lower, equal and higher, and both set sizes.

    With shares p of the union only in one and q only in the other set, a register is higher in one with chance p, in the
    other with chance q, and else equal, the truncation's own ties being rare at this ``BASE``. The sizes tie p and q to
    the similarity J: p = (u - v J) / (u + v), with u, v the shares of the sizes and of their exchange; the likelihood of
    the three counts is then greatest at the root of a quadratic, found here by a fixed number of Newton steps.
    """
    more = (a > b).sum(-1).astype(float)
    less = (a < b).sum(-1).astype(float)
    same = a.shape[-1] - more - less
    u = np.asarray(size_a, float) / (np.asarray(size_a, float) + np.asarray(size_b, float))
    v = 1 - u
    top = np.minimum(u / v, v / u)
    j = np.clip(same / a.shape[-1], 1e-3, top * (1 - 1e-6))
    for _ in range(12):
        p, q = np.maximum(u - v * j, 1e-9), np.maximum(v - u * j, 1e-9)
        slope = same / j - more * v / p - less * u / q
        curve = -same / j**2 - more * (v / p) ** 2 - less * (u / q) ** 2
        j = np.clip(j - slope / np.minimum(curve, -1e-9), 1e-3, top * (1 - 1e-6))
    return j


def word_digests(data: np.ndarray, offs: np.ndarray) -> list[bytes]:
    """A digest of every row's words, A-Z folded, with one space between them."""
    inside = ~SPACE[data]
    before = np.append(False, inside[:-1]) if len(data) else inside
    before[offs[:-1][offs[:-1] < len(data)]] = False
    keep = inside | before
    plain = np.where(inside, LOWER[data], np.uint8(32))[keep]
    cut = np.concatenate(([0], np.cumsum(keep)))[offs].tolist()
    return [hashlib.blake2b(plain[a:b].tobytes().rstrip(b" "), digest_size=16).digest() for a, b in zip(cut[:-1], cut[1:])]


def sketch(docs: DataFrame, keep: list[str], size: int, text: str = "text") -> DataFrame:
    """``keep`` columns, n_shingles, digest (of the words), bands (one hash each) and regs (binary)."""

    def start():
        def run(col):
            n = np.zeros(len(col), np.int64)
            digest, bands, regs = [], [], []
            for slab in slabs(col):
                h, at = shingles(slab.data, slab.offs, size)
                n[slab.lo : slab.hi] = np.diff(at)
                made = registers(h, at)
                cut = made.astype(np.uint64).reshape(len(made), -1, BAND)
                key = np.broadcast_to(np.arange(REGISTERS // BAND, dtype=np.uint64) + np.uint64(991), cut.shape[:2])
                with np.errstate(over="ignore"):
                    for k in range(BAND):
                        key = splitmix(key ^ (cut[:, :, k] + np.uint64(0x51ED2701)))
                digest += word_digests(slab.data, slab.offs)
                bands.append(key.view(np.int64).ravel())
                regs += [r.tobytes() for r in made]
            flat = pa.array(np.concatenate(bands) if bands else np.empty(0, np.int64))
            per = REGISTERS // BAND
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(col) + 1, dtype=np.int32) * per), flat)
            return [pa.array(n), pa.array(digest, pa.binary()), lists, pa.array(regs, pa.binary())]

        return run

    fields = [StructField("n_shingles", LongType()), StructField("digest", BinaryType()), StructField("bands", ArrayType(LongType(), False)), StructField("regs", BinaryType())]
    return map_text(docs, keep, fields, start, text)


def _counts(mark: np.ndarray, flat: np.ndarray, at: np.ndarray) -> np.ndarray:
    return np.add.reduceat(mark[flat], at[:-1]) if len(flat) else np.zeros(len(at) - 1, np.int64)


def resolve(sets: list[np.ndarray], regs: np.ndarray, percent: int, done: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Links (pairs of positions) that join up all members linked at ``percent``, each confirmed on full sets.

    The first member is compared with all at once; then every member outside the first one's component with all outside
    its own, where the estimate leaves room. ``done`` marks members whose mutual pairs another call decides.
    """
    m = len(sets)
    size = np.array([len(s) for s in sets])
    _, flat = np.unique(np.concatenate(sets), return_inverse=True)
    at = np.concatenate(([0], np.cumsum(size)))
    mark = np.zeros(int(flat.max()) + 1, np.int8)
    parent = np.arange(m)
    links: list[tuple[int, int]] = []

    def compare(k: int, others: np.ndarray) -> np.ndarray:
        mark[flat[at[k] : at[k + 1]]] = 1
        if len(others) == m:
            common = np.add.reduceat(mark[flat], at[:-1], dtype=np.int64)
        else:
            common = np.array([mark[flat[at[o] : at[o + 1]]].sum(dtype=np.int64) for o in others])
        mark[flat[at[k] : at[k + 1]]] = 0
        return others[100 * common >= percent * (size[k] + size[others] - common)]

    def unite(k: int, found: np.ndarray) -> None:
        for o in found:
            if parent[o] != parent[k]:
                links.append((k, int(o)))
                parent[parent == parent[o]] = parent[k]

    everyone = np.arange(m)
    unite(0, compare(0, everyone))
    error = np.sqrt((percent / 100) * (1 - percent / 100) / REGISTERS)
    for k in np.argsort(parent != parent[0], kind="stable"):
        if parent[k] == parent[0]:
            continue
        room = (parent != parent[k]) & (100 * np.minimum(size, size[k]) >= percent * np.maximum(size, size[k]))
        room[0] = False
        if done is not None:
            room &= done != done[k]
        others = np.flatnonzero(room)
        if len(others):
            others = others[estimate(regs[others], regs[k], size[others], size[k]) >= percent / 100 - MARGIN * error]
        if len(others) > m // 2:
            unite(k, np.intersect1d(compare(k, everyone), others))
        elif len(others):
            unite(k, compare(k, others))
    return links


def near_components(docs: DataFrame, *, size: int, percent: int, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc_id, n_shingles, component_id, kept, row`` for every row (``row``: its ``row_key``).

    Rows link where 100 * shared >= percent * union of their sets of distinct ``size``-word shingles (A-Z folded; fewer
    words: the whole sequence). ``component_id`` is the least id reachable; ``kept``: it is the row's own. Null, empty and
    wordless texts have no shingle and link with nothing. Repeated rows and equal sets share one component; a null id
    links with nothing. Very long texts are read whole. No bucket is capped: groups of more than ``BLOCK`` members are
    resolved block against block. A pair at the threshold is missed by all bands with a chance of 5e-11 at 85 percent and
    5e-8 at 80 percent, and by the estimate's margin with one of 4e-11.
    """
    key = row_key(docs, text, doc_id)
    rows = docs.select(docs[doc_id].cast("long").alias("doc_id"), key.alias("row"), docs[text].alias("text"))
    table = saved(sketch(rows, ["doc_id", "row"], size), "sketch")
    live = (F.col("n_shingles") > 0) & F.col("doc_id").isNotNull()
    nodes = table.where(live).groupBy("digest").agg(F.min("doc_id").alias("least"), F.count("*").alias("c"), F.max(F.struct("row", "bands", "regs")).alias("s"))
    # numbered as the table is written, once
    nodes = saved(nodes.select("digest", F.monotonically_increasing_id().alias("nid"), "least", "c", "s.row", "s.bands", "s.regs"), "nodes")
    banded = nodes.select("nid", F.explode("bands").alias("band"))
    pivots = banded.groupBy("band").agg(F.min("nid").alias("pivot"), F.count("*").alias("n")).where("n > 1").select("band", "pivot")
    pairs = saved(banded.join(pivots, "band").where("pivot <> nid").select("pivot", "nid").distinct(), "pairs")
    links, used = _links(rows, nodes, pairs, size, percent)
    found = components(links)
    for table_ in (pairs, *used):
        remove(table_)
    named = nodes.select("nid", "digest", "least", "c").join(found.withColumnRenamed("node", "nid"), "nid", "left").withColumn("component", F.coalesce("component", "nid"))
    named = saved(named.select("component", "digest", "least", "c"), "named")
    leasts = saved(named.groupBy("component").agg(F.min("least").alias("component_id"), F.count("*").alias("m")), "leasts")
    whole, named = named, saved(spread_join(named, leasts, "component", "m", nodes.count()).select("digest", "component_id", "c"), "named")
    for table_ in (nodes, leasts, whole):
        remove(table_)
    columns = ["doc_id", "n_shingles", "component_id", "row"]
    out = spread_join(table.where(live), named, "digest", "c", table.count()).select(columns)
    out = out.unionByName(table.where(~live).withColumn("component_id", F.col("doc_id")).select(columns))
    return out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"), "row")


def _links(rows: DataFrame, nodes: DataFrame, pairs: DataFrame, size: int, percent: int) -> tuple[DataFrame, list[DataFrame]]:
    """``a, b``: confirmed links among the members of every pivot; and the saved tables that they are read from."""
    wanted = pairs.select("nid").union(pairs.select(F.col("pivot").alias("nid"))).distinct()
    wanted = nodes.select("nid", "row", "regs").join(wanted, "nid", "left_semi")
    texts = saved(rows.select("row", "text").join(wanted, "row").select("nid", "regs", "text"), "texts")
    many = saved(pairs.groupBy("pivot").agg((F.count("*") + 1).alias("m")).withColumn("blocks", F.ceil(F.col("m") / BLOCK).cast("int")), "many")
    members = spread_join(pairs.union(many.select("pivot", F.col("pivot").alias("nid"))), many, "pivot", "m", 2 * pairs.count())
    block = F.pmod(F.xxhash64("nid"), F.col("blocks")).cast("int")
    members = members.withColumn("block", F.when(F.col("nid") == F.col("pivot"), -1).otherwise(block))
    last = F.col("blocks") - 1
    cell = lambda i, j: F.struct(i.cast("int").alias("i"), j.cast("int").alias("j"))
    # a pivot is in every pair of blocks; another member in the pairs of its own block
    cells = (
        F.when(F.col("blocks") == 1, F.array(cell(F.lit(0), F.lit(0))))
        .when(F.col("block") >= 0, F.transform(F.sequence(F.lit(0), last), lambda o: cell(F.least(F.col("block"), o), F.greatest(F.col("block"), o))))
        .otherwise(F.flatten(F.transform(F.sequence(F.lit(0), last), lambda i: F.transform(F.sequence(i, last), lambda j: cell(i, j)))))
    )
    small_batches(rows.sparkSession)
    dealt = members.select("pivot", "nid", "block", F.explode(cells).alias("cell")).join(texts, "nid")
    dealt = dealt.select("pivot", F.col("cell.i").alias("i"), F.col("cell.j").alias("j"), "nid", "block", "regs", "text")
    dealt = dealt.repartition("pivot", "i", "j").sortWithinPartitions("pivot", "i", "j", F.col("nid") != F.col("pivot"), "nid")

    def run(batches):
        group: list[list] = []
        now = None

        def flush():
            if len(group) < 2:
                return [], []
            ids = [g[0] for g in group]
            regs_of = np.frombuffer(b"".join(g[2] for g in group), np.uint16).reshape(len(group), -1)
            blocks = np.array([g[1] for g in group]) if now[1] != now[2] else None
            found = resolve([g[3] for g in group], regs_of, percent, blocks)
            return [ids[a] for a, _ in found], [ids[b] for _, b in found]

        for batch in batches:
            out_a, out_b = [], []
            head = list(zip(*(batch.column(k).to_pylist() for k in range(6))))
            for slab in slabs(batch.column(6)):
                h, at = shingles(slab.data, slab.offs, size)
                for r in range(slab.hi - slab.lo):
                    pivot, i, j, nid, block, regs = head[slab.lo + r]
                    if (pivot, i, j) != now:
                        a, b = flush()
                        out_a += a
                        out_b += b
                        group, now = [], (pivot, i, j)
                    # repeated rows bring a node's text more than once
                    if not group or group[-1][0] != nid:
                        group.append([nid, block, regs, h[at[r] : at[r + 1]].copy()])
            yield pa.RecordBatch.from_arrays([pa.array(out_a, pa.int64()), pa.array(out_b, pa.int64())], names=["a", "b"])
        a, b = flush()
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return dealt.mapInArrow(run, "a long, b long"), [texts, many]


def keep_one(docs: DataFrame, *, size: int = 5, percent: int = 80, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of ``docs`` with one row of each component left: the row of the least id (of rows with that id, the one
    with the least key). Rows that link with nothing all stay, nulls included; of repeated rows one stays."""
    found = near_components(docs, size=size, percent=percent, doc_id=doc_id, text=text)
    row, stay, nth = unused(docs, "row_key", "stays", "nth")
    stays = found.where("kept").groupBy(F.col("component_id"), F.when(F.col("n_shingles") == 0, F.col("row"))).agg(F.min("row").alias(stay))
    free = found.where(F.col("doc_id").isNull()).select(F.col("row").alias(stay))
    stays = stays.where("component_id is not null").select(stay).union(free).distinct()
    left = docs.withColumn(row, row_key(docs, text, doc_id)).join(stays, F.col(row) == F.col(stay), "left_semi")
    first = F.row_number().over(Window.partitionBy(row).orderBy(row))
    return left.withColumn(nth, first).where(F.col(nth) == 1).drop(row, nth)
