"""Counting: for each key, how many strings hold a substring within each distance up to a cap.

All methods are exact and return ``key, delta, c`` with zero counts present. Keys are the distinct queries (``base``) or all
their distinct prefixes (``prefix``). The string side streams through executors and is never shuffled; each task keeps its
sums and sends them as one array for each 1,024 keys, which are added up by key range. The key side is small by contract:
it is collected behind a check of its size and broadcast.

Strings: column ``s`` (null rows are dropped, equal rows count each) and optionally ``weight``, which may be negative for
deleted strings. Queries: column ``q`` (nulls dropped, repeats counted once, the empty string is refused).
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bitwalk import OVERLAP, bitscan, bitwalk
from ..functions.distance import check_cap, dsub_by_definition
from ..functions.filters import Filter, filtered_pairs
from ..functions.kernel import Strings, Tally, scan, walk
from .trie import Trie, build

METHODS = ("nested", "gram", "piece", "trie", "sorted", "prune_only", "share_only", "bits")
MAX_KEYS = 5_000_000
MAX_KEY_CHARS = 100_000_000
STATS = ("cells", "sentinels", "physical", "visited", "verified", "pruned")
BATCH = 4096
#: Strings and characters that are run at once, shortest first, where Arrow's batches have fewer.
GATHERED, GATHERED_CHARS = 1 << 14, 1 << 22
#: Keys whose sums travel together, and scan tasks for each core at most.
SPAN, TASKS_A_CORE = 1024, 4
#: Scan tasks for each core where equal strings have been joined; few, as every task walks all keys.
FOLDED_A_CORE = 2


@dataclass
class Keys:
    queries: list[str]
    keys: list[str]
    mode: str


def collect_keys(queries: DataFrame, mode: str, q: str = "q") -> Keys:
    """The distinct queries and keys, sorted; refuses more than ``MAX_KEYS`` keys, since they are broadcast."""
    if mode not in ("base", "prefix"):
        raise ValueError(f"mode must be 'base' or 'prefix', not {mode!r}")
    if q not in queries.columns:
        raise ValueError(f"the queries lack column {q!r}")
    whole = queries.select(F.col(q).cast("string").alias("q")).dropna().distinct().persist()
    size = whole.agg(F.count("*"), F.coalesce(F.sum(F.length("q")), F.lit(0)), F.coalesce(F.min(F.length("q")), F.lit(1))).first()
    if size[2] == 0:
        raise ValueError("a query must have a character at least")
    if size[0] > MAX_KEYS or size[1] > MAX_KEY_CHARS:
        raise ValueError(f"{size[0]} queries of {size[1]} characters; {MAX_KEYS} and {MAX_KEY_CHARS} are supported: count them in parts")
    listed = sorted(r[0] for r in whole.collect())
    whole.unpersist()
    keys = listed if mode == "base" else sorted({x[:k] for x in listed for k in range(1, len(x) + 1)})
    if len(keys) > MAX_KEYS:
        raise ValueError(f"{len(keys)} prefixes; {MAX_KEYS} are supported: count them in parts")
    return Keys(listed, keys, mode)


def prepared(strings: DataFrame, s: str = "s", weight: str | None = None, *, distinct: bool = False, fold: bool = False) -> DataFrame:
    """``s, weight``: nulls dropped; ``fold`` joins equal strings into one with the sum of weights, ``distinct`` counts
    them once."""
    if s not in strings.columns:
        raise ValueError(f"the strings lack column {s!r}")
    rows = strings.select(F.col(s).cast("string").alias("s"), (F.col(weight).cast("long") if weight else F.lit(1).cast("long")).alias("weight")).where(F.col("s").isNotNull())
    if distinct:
        return rows.select("s").distinct().withColumn("weight", F.lit(1).cast("long"))
    if not fold:
        return rows
    # summed before they move, so that a string of very many copies does not go to one task whole; then dealt evenly
    each = rows.groupBy("s").agg(F.sum("weight").alias("weight"))
    return each.repartition(FOLDED_A_CORE * strings.sparkSession.sparkContext.defaultParallelism, "s")


def long_string_windows(strings: DataFrame, width: int, longest_query: int, cap: int) -> DataFrame:
    """Cuts strings of over ``width`` characters into overlapping windows: ``sid, s, weight``. Any match lies whole in one
    of them, so a string's distance is the least of its windows'."""
    reach = longest_query + cap - 1
    if width <= reach:
        raise ValueError(f"windows must be longer than {reach} characters")
    starts = F.sequence(F.lit(1), F.greatest(F.lit(1), F.length("s") - reach), F.lit(width - reach))
    return strings.withColumn("sid", F.monotonically_increasing_id()).select("sid", "weight", F.explode(F.transform(starts, lambda a: F.substring("s", a, F.lit(width)))).alias("s"))


@dataclass
class Plan:
    """What a task needs to count a block of strings: tries, the sorted list, or a trie with a filter. ``cells``: cells and
    filtered pairs are wanted as well, so tables are filled by interval. ``times``: a walk of the distinct prefixes tells what
    the keys' own chains would, each node's figures taken so often."""

    method: str
    cap: int
    keys: Keys
    tries: list[Trie]
    filter: Filter | None = None
    cells: bool = False
    times: np.ndarray | None = None

    @staticmethod
    def of(keys: Keys, cap: int, method: str, shards: int = 1, gram: int = 2, cells: bool = False, fold: bool = False) -> Plan:
        if fold and cells and method in ("nested", "prune_only"):
            tries = [build(keys.keys)]
            return Plan(method, cap, keys, tries, None, cells, tries[0].keys_through())
        if method not in ("gram", "piece"):
            return Plan(method, cap, keys, [] if method == "sorted" else make_tries(keys, method, shards), cells=cells)
        tries = [build(keys.keys)]
        return Plan(method, cap, keys, tries, Filter.of(keys.keys, cap, method, gram, tries[0]), cells)

    def run(self, block: Strings, number: dict[str, int] | None, pairs: bool = False) -> list[Tally]:
        n = len(self.keys.keys)
        # where cells are not asked for, rows of short keys are bit planes
        short = not self.cells and max(map(len, self.keys.queries), default=0) + self.cap <= OVERLAP
        if self.method == "sorted" and short:
            own = number if number is not None else {q: k for k, q in enumerate(self.keys.queries)}
            return [bitscan(self.keys.queries, block, self.cap, own, n, number is not None)]
        if self.method == "trie" and short:
            return [bitwalk(t, block, self.cap, n, pairs=pairs, together=True) for t in self.tries]
        if self.method == "sorted":
            return [scan(self.keys.queries, block, self.cap, every_prefix=number, keys=n)]
        prune = self.method not in ("nested", "share_only")
        if self.filter is not None or self.method == "bits" or self.method in ("nested", "prune_only") and not self.cells:
            made = [bitwalk(t, block, self.cap, n, prune=prune, may=self.filter, pairs=pairs) for t in self.tries]
        else:
            made = [walk(t, block, self.cap, n, prune=prune, pairs=pairs, times=self.times) for t in self.tries]
        if self.filter is not None and self.cells:
            left, every = filtered_pairs(self.filter, self.tries[0], block)
            made[0].verified, made[0].pruned = left, every - left
        return made


def _gathered(batches):
    """Texts and weights of several Arrow batches, shortest first."""
    held, chars = [], 0
    for batch in batches:
        for text, weight in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            held.append((text, weight))
            chars += len(text)
            if len(held) >= GATHERED or chars >= GATHERED_CHARS:
                yield zip(*sorted(held, key=lambda one: len(one[0])))
                held, chars = [], 0
    if held:
        yield zip(*sorted(held, key=lambda one: len(one[0])))


def _sums(rows: DataFrame, plan: Plan) -> DataFrame:
    """``span, sums``: every task's hits for each run of ``SPAN`` keys as 64-bit integers; span -1 holds the stats. Input
    splits are merged into tasks until each core has ``TASKS_A_CORE``, so that no more arrays than that are sent."""
    spark = rows.sparkSession
    shipped = spark.sparkContext.broadcast(plan)

    def run(batches):
        plan = shipped.value
        number = {p: k for k, p in enumerate(plan.keys.keys)} if plan.method == "sorted" and plan.keys.mode == "prefix" else None
        total = np.zeros((len(plan.keys.keys), plan.cap + 1), np.int64)
        stats = np.zeros(len(STATS), np.int64)
        for texts, weights in _gathered(batches):
            for tally in plan.run(Strings.of(texts, weights), number):
                total += tally.hits
                stats += [getattr(tally, name) for name in STATS]
        spans, sums = [-1], [stats.tobytes()]
        for k in range(0, len(total), SPAN):
            if total[k : k + SPAN].any():
                spans.append(k // SPAN)
                sums.append(total[k : k + SPAN].tobytes())
        yield pa.RecordBatch.from_arrays([pa.array(spans, pa.int32()), pa.array(sums, pa.binary())], names=["span", "sums"])

    merged = rows.select("s", "weight").coalesce(TASKS_A_CORE * spark.sparkContext.defaultParallelism)
    return merged.mapInArrow(run, "span int, sums binary")


def _added(partial: DataFrame, keys: Keys, cap: int) -> DataFrame:
    """Adds the arrays of each run of keys, then adds up distances: ``key, delta, c`` with zeros."""
    spark = partial.sparkSession
    shipped = spark.sparkContext.broadcast(keys.keys)
    every = spark.range(-(-len(keys.keys) // SPAN)).select(F.col("id").cast("int").alias("span"), F.lit(None).cast("binary").alias("sums"))

    def run(batches):
        listed = shipped.value
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for span, sums in zip(batch.column(0).to_pylist(), batch.column(1)):
                own = held.setdefault(span, np.zeros((len(listed[span * SPAN : (span + 1) * SPAN]), cap + 1), np.int64))
                if sums.is_valid:
                    own += np.frombuffer(sums.as_buffer(), np.int64).reshape(own.shape)
        for span, own in held.items():
            names = pa.array(listed[span * SPAN : (span + 1) * SPAN], pa.string()).take(pa.array(np.repeat(np.arange(len(own)), cap + 1)))
            yield pa.RecordBatch.from_arrays([names, pa.array(np.tile(np.arange(cap + 1, dtype=np.int32), len(own))), pa.array(np.cumsum(own, 1).ravel())], names=["key", "delta", "c"])

    return partial.where("span >= 0").unionByName(every).repartition("span").mapInArrow(run, "key string, delta int, c long")


def _finish(spark, partial: DataFrame, keys: Keys, cap: int) -> DataFrame:
    """Sums the partial hits, adds up distances and fills in zeros."""
    named = spark.createDataFrame(list(enumerate(keys.keys)), "k long, key string")
    upto = lambda d: F.sum(F.when(F.col("d") <= d, F.col("hits")))
    sums = partial.where("k >= 0").groupBy("k").agg(*(upto(d).alias(f"c{d}") for d in range(cap + 1)))
    full = named.join(sums, "k", "left")
    each = F.explode(F.array(*(F.struct(F.lit(d).alias("delta"), F.coalesce(f"c{d}", F.lit(0)).alias("c")) for d in range(cap + 1))))
    return full.select("key", each.alias("e")).select("key", F.col("e.delta").alias("delta"), F.col("e.c").cast("long").alias("c"))


def make_tries(keys: Keys, method: str, shards: int = 1) -> list[Trie]:
    """Tries over the keys (numbers are places in ``keys.keys``). Shards are cut by order, so a shard's shallow rows are
    all that is computed twice."""
    shared = method in ("trie", "share_only", "bits")
    out = []
    bounds = np.linspace(0, len(keys.keys), max(1, shards) + 1).astype(int)
    for lo, hi in zip(bounds, bounds[1:]):
        t = build(keys.keys[lo:hi], shared=shared)
        t.key[t.key >= 0] += lo
        out.append(t)
    return out


def count(
    strings: DataFrame, queries: DataFrame, method: str = "trie", *, cap: int = 3, mode: str = "base", s: str = "s", q: str = "q",
    weight: str | None = None, distinct: bool = False, fold: bool = False, shards: int = 1, gram: int = 2,
) -> DataFrame:
    """``key, delta, c`` by one of ``METHODS``."""
    check_cap(cap)
    if method not in METHODS:
        raise ValueError(f"method must be one of {METHODS}, not {method!r}")
    keys = collect_keys(queries, mode, q)
    rows = prepared(strings, s, weight, distinct=distinct, fold=fold)
    return _added(_sums(rows, Plan.of(keys, cap, method, shards, gram)), keys, cap)


def stats(strings: DataFrame, queries: DataFrame, method: str, *, cap: int = 3, mode: str = "base", s: str = "s", q: str = "q", fold: bool = False) -> DataFrame:
    """One row of ``cells`` (by the interval definition), ``sentinels``, ``physical`` (matrix entries touched), ``visited``
    ((node, string) pairs), ``verified`` and ``pruned`` ((key, string) pairs that a filter left and dropped), as data, so
    that retried tasks count once. With ``fold`` equal strings are run once and all but ``physical`` count each; so are equal
    rows of several keys' chains in ``nested`` and ``prune_only``."""
    plan = Plan.of(collect_keys(queries, mode, q), check_cap(cap), method, cells=True, fold=fold)

    def run(batches):
        total = np.zeros(len(STATS), np.int64)
        for batch in batches:
            for one in batch.column(0).to_pylist():
                total += np.frombuffer(one, np.int64)
        yield pa.RecordBatch.from_arrays([pa.array([x]) for x in total], names=list(STATS))

    partial = _sums(prepared(strings, s, fold=fold), plan).where("span = -1").select("sums")
    each = partial.mapInArrow(run, ", ".join(f"{n} long" for n in STATS))
    return each.agg(*(F.coalesce(F.sum(n), F.lit(0)).alias(n) for n in STATS))


def closed_forms(strings: DataFrame, queries: DataFrame, s: str = "s", q: str = "q") -> DataFrame:
    """Cells of the full tables: ``nested_base, nested_prefix, share_only``."""
    total = strings.where(F.col(s).isNotNull()).agg(F.coalesce(F.sum(F.length(s)), F.lit(0)).alias("chars"))
    whole = queries.select(F.col(q).alias("q")).dropna().distinct()
    p = whole.select(F.explode(F.transform(F.sequence(F.lit(1), F.length("q")), lambda k: F.substring("q", F.lit(1), k))).alias("p")).distinct()
    a = whole.agg(F.sum(F.length("q")).alias("base"))
    b = p.agg(F.sum(F.length("p")).alias("prefix"), F.count("*").alias("n"))
    joined = total.join(F.broadcast(a)).join(F.broadcast(b))
    return joined.select((F.col("base") * F.col("chars")).alias("nested_base"), (F.col("prefix") * F.col("chars")).alias("nested_prefix"), (F.col("n") * F.col("chars")).alias("share_only"))


def approx_pairs(strings: DataFrame, queries: DataFrame, *, cap: int, method: str = "trie", s: str = "s", q: str = "q", sid: str = "sid") -> DataFrame:
    """``sid, q, d``: the join itself, every (string, query) pair within the cap. ``method`` is any but ``sorted``."""
    keys = collect_keys(queries, "base", q)
    shipped = strings.sparkSession.sparkContext.broadcast(Plan.of(keys, check_cap(cap), method))
    kind = strings.schema[sid].dataType.simpleString()

    def run(batches):
        plan = shipped.value
        listed = plan.keys.keys
        for batch in batches:
            for lo in range(0, batch.num_rows, BATCH):
                part = batch.slice(lo, BATCH)
                made = [p for tally in plan.run(Strings.of(part.column(1).to_pylist()), None, pairs=True) for p in tally.pairs]
                found = np.concatenate(made) if made else np.empty((0, 3), np.int64)
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(found[:, 1])), pa.array([listed[k] for k in found[:, 0]], pa.string()), pa.array(found[:, 2].astype(np.int32))], names=[sid, "q", "d"])

    return strings.select(F.col(sid), F.col(s)).where(F.col(s).isNotNull()).mapInArrow(run, f"{sid} {kind}, q string, d int")


def approx_match_counts(strings: DataFrame, queries: list[str], cap: int, *, method: str = "trie", s: str = "s") -> DataFrame:
    """``key, delta, c`` for a list of queries, in the form that the SQL surface documents: a table, an array, a cap."""
    asked = strings.sparkSession.createDataFrame([(x,) for x in queries], "q string")
    return count(strings, asked, method, cap=cap, s=s)


def count_by_definition(strings: DataFrame, queries: DataFrame, *, cap: int, s: str = "s", q: str = "q") -> DataFrame:
    """The definition in built-in expressions: every pair's substrings compared. For checks on small tables."""
    keys = queries.select(F.col(q).alias("q")).dropna().distinct()
    pairs = strings.select(F.col(s).alias("s")).dropna().join(F.broadcast(keys))
    found = dsub_by_definition(pairs, cap).where("d is not null").groupBy("q", "d").agg(F.count("*").alias("n"))
    grid = keys.select("q", F.explode(F.sequence(F.lit(0), F.lit(cap))).alias("delta"))
    joined = grid.join(found, (grid.q == found.q) & (found.d == grid.delta), "left").select(grid.q, "delta", F.coalesce("n", F.lit(0)).alias("n"))
    running = F.sum("n").over(Window.partitionBy("q").orderBy("delta").rowsBetween(Window.unboundedPreceding, 0))
    return joined.select(F.col("q").alias("key"), "delta", running.cast("long").alias("c"))


def count_long(strings: DataFrame, queries: DataFrame, *, cap: int, width: int, s: str = "s", q: str = "q") -> DataFrame:
    """Counts with long strings cut into windows; a string counts once, at the least distance of its windows."""
    keys = collect_keys(queries, "base", q)
    longest = max((len(k) for k in keys.keys), default=1)
    parts = long_string_windows(prepared(strings, s), width, longest, cap)
    pairs = approx_pairs(parts, queries, cap=cap, q=q)
    least = pairs.groupBy("sid", "q").agg(F.min("d").alias("d"))
    number = strings.sparkSession.createDataFrame(list(enumerate(keys.keys)), "k long, q string")
    partial = least.join(number, "q").groupBy("k", "d").agg(F.count("*").alias("hits"))
    return _finish(strings.sparkSession, partial, keys, cap)


def count_relational(strings: DataFrame, queries: DataFrame, *, cap: int, s: str = "s", q: str = "q") -> DataFrame:
    """The trie walk as joins: one broadcast join a level, rows as arrays. A cross-check on small tables."""
    from ..functions.distance import row_expr
    from ..sources.tables import checkpointed
    from .trie import prefixes

    keys = collect_keys(queries, "base", q)
    depth = max((len(k) for k in keys.keys), default=0)
    nodes = prefixes(queries, q)
    rows = prepared(strings, s)
    state = rows.where(F.length("s") > 0).select(
        F.split("s", "").alias("letters"), F.lit("").alias("p"), F.transform(F.sequence(F.lit(0), F.length("s")), lambda k: F.lit(0)).alias("row")
    )
    found = None
    for i in range(1, depth + 1):
        level = F.broadcast(nodes.where(F.col("depth") == i).select(F.col("p").alias("child"), F.col("parent"), "is_query"))
        made = state.join(level, state.p == level.parent)
        new = row_expr(F.col("row"), F.substring("child", -1, 1), F.col("letters"), F.lit(i), cap)
        made = made.select("letters", F.col("child").alias("p"), new.alias("row"), "is_query")
        best = F.array_min(F.slice("row", F.lit(2), F.size("letters")))
        made = checkpointed(made.withColumn("best", best).where(F.col("best") <= cap))
        hit = made.where("is_query").groupBy(F.col("p").alias("key"), F.col("best").alias("d")).agg(F.count("*").alias("hits"))
        found = hit if found is None else found.unionByName(hit)
        state = made.select("letters", "p", "row")
    blank = rows.where(F.length("s") == 0).agg(F.count("*").alias("n"))
    short = strings.sparkSession.createDataFrame([(k, len(k)) for k in keys.keys if len(k) <= cap] or [("", -1)], "key string, d int").where("d >= 0")
    found = found.unionByName(short.join(F.broadcast(blank)).select("key", "d", F.col("n").alias("hits")))
    number = strings.sparkSession.createDataFrame(list(enumerate(keys.keys)), "k long, key string")
    return _finish(strings.sparkSession, found.join(number, "key").select("k", "d", "hits"), keys, cap)
