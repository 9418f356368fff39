"""Queries for each method and variant on whole tables, with their DuckDB twins."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import distance, metrics
from ..models import wildcard
from ..models.estimators import Constant
from ..operators import counting, training, trie
from ..sources import corpus
from . import sqltext

CAP = 2
FILM, BIBLIO = 1.0, 4.0
FIX_STRINGS = ["jill biden", "joseph biden"]
FIX_QUERIES = ["jo", "joe", "john"]

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return add


def film(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return corpus.strings(spark, d, "film"), corpus.queries(spark, d, "film", FILM)


def biblio(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return corpus.strings(spark, d, "biblio"), corpus.queries(spark, d, "biblio", BIBLIO)


def fixture(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    s = spark.createDataFrame([(k, t) for k, t in enumerate(FIX_STRINGS, 1)], "sid long, s string")
    return s, spark.createDataFrame([(q,) for q in FIX_QUERIES], "q string")


FILM_BASE = sqltext.by_definition(sqltext.STRINGS["film"], sqltext.queries("film", FILM), CAP)
BIBLIO_PREFIX = sqltext.by_recurrence(sqltext.STRINGS["biblio"], sqltext.queries("biblio", BIBLIO), CAP, "prefix")
BIBLIO_BASE = sqltext.by_recurrence(sqltext.STRINGS["biblio"], sqltext.queries("biblio", BIBLIO), CAP)

for _method in counting.METHODS:
    query(f"c_{_method}_base", FILM_BASE)(lambda spark, d, m=_method: counting.count(*film(spark, d), m, cap=CAP, fold=True))
    query(f"c_{_method}_prefix", BIBLIO_PREFIX)(lambda spark, d, m=_method: counting.count(*biblio(spark, d), m, cap=CAP, mode="prefix", fold=True))

query("c_trie_relational", BIBLIO_BASE)(lambda spark, d: counting.count_relational(*biblio(spark, d), cap=CAP))
query("c_folded", FILM_BASE)(lambda spark, d: counting.count(*film(spark, d), "trie", cap=CAP, fold=True))
query("c_sharded", FILM_BASE)(lambda spark, d: counting.count(*film(spark, d), "trie", cap=CAP, shards=4))
query("c_long_windows", BIBLIO_BASE)(lambda spark, d: counting.count_long(*biblio(spark, d), cap=CAP, width=40))
query("k_dsub_definition", FILM_BASE)(lambda spark, d: counting.count_by_definition(*film(spark, d), cap=CAP))

ENCY_ZERO = (
    f"WITH str AS ({sqltext.STRINGS['ency']}), qry AS ({sqltext.queries('ency', 2)}) SELECT q AS key, CAST(0 AS INTEGER) AS delta,"
    " CAST(count(s) AS BIGINT) AS c FROM qry LEFT JOIN str ON contains(s, q) GROUP BY q"
)
query("c_delta0", ENCY_ZERO)(lambda spark, d: counting.count(corpus.strings(spark, d, "ency"), corpus.queries(spark, d, "ency", 2), "trie", cap=0))

PAIRS = f"""WITH RECURSIVE {sqltext.walk(sqltext.STRINGS['biblio'], sqltext.queries('biblio', BIBLIO), CAP)}
    SELECT s, q, CAST(list_min(cells[2:]) AS INTEGER) AS d FROM walk JOIN qry ON q = p, unnest(range(0, w)) WHERE list_min(cells[2:]) <= {CAP}"""


@query("c_pairs", PAIRS)
def c_pairs(spark, d):
    s, q = biblio(spark, d)
    return counting.approx_pairs(s.withColumn("sid", F.col("s")), q, cap=CAP, sid="sid").select(F.col("sid").alias("s"), "q", "d")


CLOSED = """WITH str AS ({s}), qry AS ({q}), pre AS (SELECT DISTINCT substr(q, 1, k) AS p FROM qry, unnest(range(1, length(q) + 1)) t(k))
    SELECT CAST((SELECT sum(length(q)) FROM qry) * (SELECT sum(length(s)) FROM str) AS BIGINT) AS nested_base,
           CAST((SELECT sum(length(p)) FROM pre) * (SELECT sum(length(s)) FROM str) AS BIGINT) AS nested_prefix,
           CAST((SELECT count(*) FROM pre) * (SELECT sum(length(s)) FROM str) AS BIGINT) AS share_only"""
FILM_CLOSED = CLOSED.format(s=sqltext.STRINGS["film"], q=sqltext.queries("film", FILM))
query("c_cells_closed_forms", FILM_CLOSED)(lambda spark, d: counting.closed_forms(*film(spark, d)))


@query("c_cells_counted", FILM_CLOSED)
def c_cells_counted(spark, d):
    """The same numbers as counted by the kernel."""
    s, q = film(spark, d)
    one = lambda m, mode, name: counting.stats(s, q, m, cap=CAP, mode=mode, fold=True).select(F.col("cells").alias(name))
    return one("nested", "base", "nested_base").join(one("nested", "prefix", "nested_prefix")).join(one("share_only", "prefix", "share_only"))


@query("c_cells_pruned", sqltext.pruned_cells(sqltext.STRINGS["biblio"], sqltext.queries("biblio", BIBLIO), CAP))
def c_cells_pruned(spark, d):
    """Cells and visited pairs of the counters that prune. The trie and the sorted list make a row for each distinct prefix of
    the queries in either mode, so one run of each tells both."""
    s, q = biblio(spark, d)
    one = lambda m, mode: counting.stats(s, q, m, cap=CAP, mode=mode, fold=True).select(F.lit(m).alias("method"), "cells", "visited")
    both = F.explode(F.array(F.lit("base"), F.lit("prefix"))).alias("mode")
    parts = [one(m, "base").select("method", both, "cells", "visited") for m in ("trie", "sorted")]
    parts += [one("prune_only", mode).select("method", F.lit(mode).alias("mode"), "cells", "visited") for mode in ("base", "prefix")]
    return reduce(DataFrame.union, parts)


@query("a_candidates", sqltext.filtered(sqltext.STRINGS["film"], sqltext.queries("film", FILM), CAP))
def a_candidates(spark, d):
    """Pairs that the gram and the piece filter leave for the distance table, and those that they drop."""
    s, q = film(spark, d)
    return reduce(DataFrame.union, [counting.stats(s, q, m, cap=CAP).select(F.lit(m).alias("method"), "verified", "pruned") for m in ("gram", "piece")])


@query("sql_match_counts", sqltext.by_recurrence(sqltext.STRINGS["biblio"], "SELECT unnest(['there', 'tion', 'ande']) AS q", 2))
def sql_match_counts(spark, d):
    """Counts for a list of queries given as an array."""
    return counting.approx_match_counts(corpus.strings(spark, d, "biblio"), ["there", "tion", "ande"], 2)


# distances
LEV = "SELECT a.n_name AS a, b.n_name AS b, CAST(levenshtein(a.n_name, b.n_name) AS INTEGER) AS d FROM nation a, nation b"


def _nations(spark, d):
    n = corpus.load(spark, d, "nation", ["n_name"])
    return n.select(F.col("n_name").alias("a")).join(F.broadcast(n.select(F.col("n_name").alias("b"))))


query("k_edit_distance", LEV)(lambda spark, d: _nations(spark, d).select("a", "b", distance.levenshtein(F.col("a"), F.col("b")).alias("d")))
query("k_edit_distance_capped", LEV.replace("CAST(levenshtein(a.n_name, b.n_name) AS INTEGER)", "CAST(CASE WHEN levenshtein(a.n_name, b.n_name) <= 5 THEN levenshtein(a.n_name, b.n_name) ELSE -1 END AS INTEGER)"))(
    lambda spark, d: _nations(spark, d).select("a", "b", distance.levenshtein(F.col("a"), F.col("b"), 5).alias("d"))
)

DSUB = f"""WITH RECURSIVE {sqltext.walk(sqltext.STRINGS['biblio'], "SELECT unnest(['ation', 'the re', 'xq']) AS q", 7)}
    SELECT q, s, CAST(list_min(cells[2:]) AS INTEGER) AS d FROM walk JOIN qry ON q = p"""


def _asked(spark, d):
    q = spark.createDataFrame([("ation",), ("the re",), ("xq",)], "q string")
    return corpus.strings(spark, d, "biblio").distinct().join(F.broadcast(q))


query("k_dsub_dp", DSUB)(lambda spark, d: _asked(spark, d).select("q", "s", distance.dsub_udf("q", "s").alias("d")))
query("k_dsub_capped", DSUB.replace("CAST(list_min(cells[2:]) AS INTEGER)", "CASE WHEN list_min(cells[2:]) <= 2 THEN CAST(list_min(cells[2:]) AS INTEGER) END"))(
    lambda spark, d: _asked(spark, d).select("q", "s", distance.dsub_capped_udf("q", "s", F.lit(2)).alias("d"))
)


@query("k_dsub_row_expr", DSUB.replace("CAST(list_min(cells[2:]) AS INTEGER)", "CAST(least(3, list_min(cells[2:])) AS INTEGER)").replace("['ation', 'the re', 'xq']", "['ation']"))
def k_dsub_row_expr(spark, d):
    """Five rows as array expressions, each from the one before."""
    rows = _asked(spark, d).where("q = 'ation'").withColumn("letters", F.split("s", ""))
    rows = rows.withColumn("row", F.transform(F.sequence(F.lit(0), F.length("s")), lambda k: F.lit(0)))
    for i, ch in enumerate("ation", 1):
        rows = rows.withColumn("row", distance.row_expr(F.col("row"), F.lit(ch), F.col("letters"), F.lit(i), 2))
    return rows.select("q", "s", F.array_min(F.slice("row", F.lit(2), F.length("s"))).alias("d"))


INTERVALS = "VALUES " + ", ".join(f"({i}, {a}, {b})" for i, (a, b) in enumerate([(1, 18), (1, 18), (2, 12), (3, 13), (12, 14), (15, 15), (16, 16), (17, 17), (18, 18)], 1))


def _intervals(spark, d):
    return spark.createDataFrame([(i, *v) for i, v in enumerate(distance.dsub_capped("joe biden", "joseph (joe) biden", 1)[2], 1)], "i int, js int, je int")


query("wk_intervals", f"SELECT CAST(i AS INTEGER) AS i, CAST(js AS INTEGER) AS js, CAST(je AS INTEGER) AS je FROM ({INTERVALS}) t(i, js, je)")(_intervals)
SPANS = sqltext.spans(sqltext.STRINGS["biblio"], "SELECT unnest(['ation', 'the re', 'xq']) AS q", 1)


def _spans(q, s):
    return [(i, *v) for i, v in enumerate(distance.dsub_capped(q, s, 1)[2], 1)]


@query("k_intervals", f"{SPANS} SELECT q, s, CAST(depth AS INTEGER) AS i, CAST(js AS INTEGER) AS js, CAST(je AS INTEGER) AS je FROM spans")
def k_intervals(spark, d):
    """The columns that each row of the capped table fills, for three queries on all distinct titles."""
    return _asked(spark, d).select("q", "s", F.explode(F.udf(_spans, "array<struct<i:int,js:int,je:int>>")("q", "s")).alias("e")).select("q", "s", "e.*")


@query("k_cells_pair", f"{SPANS} SELECT q, s, CAST(sum(je - js + 1) AS BIGINT) AS cells FROM spans GROUP BY q, s")
def k_cells_pair(spark, d):
    """Cells that the capped table of each pair fills."""
    return _asked(spark, d).select("q", "s", F.udf(lambda q, s: distance.dsub_capped(q, s, 1)[1], "long")("q", "s").alias("cells"))


# tries, tables, instances
FQ = sqltext.queries("film", FILM)
query("t_trie_nodes", f"WITH qry AS ({FQ}) SELECT substr(q, 1, k) AS p, CAST(k AS INTEGER) AS depth, substr(q, 1, k - 1) AS parent, max(k = length(q)) AS is_query FROM qry, unnest(range(1, length(q) + 1)) t(k) GROUP BY 1, 2, 3")(
    lambda spark, d: trie.prefixes(film(spark, d)[1])
)
LCP_SQL = f"""WITH qry AS ({FQ}), o AS (SELECT q, lag(q) OVER (ORDER BY q) AS b FROM qry)
    SELECT q, CAST(coalesce(list_max(list_filter(range(1, least(length(q), length(b)) + 1), lambda k: substr(q, 1, k) = substr(b, 1, k))), 0) AS INTEGER) AS lcp FROM o"""
query("t_lcp", LCP_SQL)(lambda spark, d: trie.sorted_with_lcp(film(spark, d)[1]))


def _counts(spark, d):
    return counting.count(*film(spark, d), "trie", cap=CAP)


def _prefix_rows(spark, d):
    s, q = biblio(spark, d)
    return training.prefix_augmented(q, counting.count(s, q, "trie", cap=CAP, mode="prefix"))


COUNTS = f"counts AS ({FILM_BASE})"
query("t_count_table", f"WITH {COUNTS} SELECT key AS q, max(c) FILTER (WHERE delta = 0) AS c0, max(c) FILTER (WHERE delta = 1) AS c1, max(c) FILTER (WHERE delta = 2) AS c2 FROM counts GROUP BY key")(lambda spark, d: training.count_table(_counts(spark, d), CAP))
query("t_base", f"WITH {COUNTS} SELECT key AS q, delta, c FROM counts")(lambda spark, d: training.base(_counts(spark, d)))
BQ = sqltext.queries("biblio", BIBLIO)
PREFIX_CTE = f"counts AS ({BIBLIO_PREFIX}), asked AS ({BQ})"
AUG = "SELECT q, delta, string_agg(c, ',' ORDER BY length(key)) AS cards FROM asked JOIN counts ON starts_with(q, key) GROUP BY q, delta"
query("t_prefix_aug", f"WITH {PREFIX_CTE} {AUG}")(lambda spark, d: _prefix_rows(spark, d).withColumn("cards", F.array_join(F.transform("cards", lambda c: c.cast("string")), ",")))
query("t_unrolled", f"WITH {PREFIX_CTE} SELECT key AS q, delta, c FROM asked JOIN counts ON starts_with(q, key)")(lambda spark, d: training.unrolled(_prefix_rows(spark, d)))
PART = "CASE WHEN {n} < 52428 THEN 'train' WHEN {n} < 58982 THEN 'valid' ELSE 'test' END"
query("t_split", f"WITH {COUNTS} SELECT key AS q, delta, c, {PART.format(n=sqltext.number('key', 1))} AS part FROM counts")(lambda spark, d: training.split(training.base(_counts(spark, d))))
query("t_sample", " UNION ALL ".join(f"SELECT CAST({p} AS INTEGER) AS percent, count(*) AS n FROM ({sqltext.mention_queries(p)})" for p in (1, 5, 10, 20, 40, 60, 80, 100)))(
    lambda spark, d: corpus.mention_queries(corpus.load(spark, d, "benchmark", ["text"])).select(F.explode(F.array(*(F.when(corpus.bucket(F.col("q"), 4) < int(round(65536 * p / 100)), F.lit(p)) for p in (1, 5, 10, 20, 40, 60, 80, 100)))).alias("percent")).dropna().groupBy("percent").agg(F.count("*").alias("n"))
)

STATS = """SELECT * FROM (WITH str AS ({s}), qry AS ({q}),
    c AS (SELECT DISTINCT unnest(string_split(s, '')) AS ch FROM str), pre AS (SELECT DISTINCT substr(q, 1, k) AS p FROM qry, unnest(range(1, length(q) + 1)) t(k))
    SELECT (SELECT count(*) FROM c WHERE ch <> '') AS alphabet, (SELECT count(*) FROM str) AS strings, (SELECT round(avg(length(s)), 6) FROM str) AS s_avg, (SELECT CAST(max(length(s)) AS INTEGER) FROM str) AS s_max,
           (SELECT count(*) FROM qry) AS queries, (SELECT round(avg(length(q)), 6) FROM qry) AS q_avg, (SELECT CAST(max(length(q)) AS INTEGER) FROM qry) AS q_max, (SELECT count(*) FROM pre) AS prefixes,
           round((SELECT count(*) FROM pre) / (SELECT count(*) FROM qry), 6) AS prefixes_per_query, '{r}' AS role)"""
STATS_SQL = " UNION ALL ".join(STATS.format(s=sqltext.STRINGS[r], q=sqltext.queries(r, 100 if r == "ency" else 4), r=r) for r in corpus.ROLES)


def _stats(spark, d):
    out = None
    for r in corpus.ROLES:
        one = corpus.dataset_stats(corpus.strings(spark, d, r), corpus.queries(spark, d, r, 100 if r == "ency" else 4)).withColumn("role", F.lit(r))
        out = one if out is None else out.unionByName(one)
    return out


query("t_stats", STATS_SQL)(_stats)
query("wk_dataset_stats", STATS_SQL)(_stats)

# estimators that SQL can follow
ALL_FORMS, MINIMAL_FORMS = sqltext.forms(sqltext.queries("biblio", BIBLIO)), sqltext.minimal_forms(sqltext.queries("biblio", BIBLIO))


def _forms(spark, d, make):
    """``q, form``: the forms up to distance 1 of each query."""
    return biblio(spark, d)[1].select("q", F.explode(F.udf(lambda q: sorted(make(q, 1)), "array<string>")("q")).alias("form"))


query("e_base_forms", ALL_FORMS)(lambda spark, d: _forms(spark, d, wildcard.base_forms))
query("e_minimal_forms", MINIMAL_FORMS)(lambda spark, d: _forms(spark, d, wildcard.minimal_forms))
query("e_gram_table", f"""WITH str AS (SELECT row_number() OVER () AS sid, s FROM ({sqltext.STRINGS['biblio']})), g AS (
    SELECT sid, substr(s, a, n) AS g, 0 AS wild FROM str, unnest(range(1, 4)) t(n), unnest(range(1, length(s) + 1)) u(a) WHERE a + n - 1 <= length(s)
    UNION SELECT sid, substr(s, a, k - 1) || '?' || substr(s, a + k, n - k), 1 FROM str, unnest(range(1, 4)) t(n), unnest(range(1, n + 1)) v(k), unnest(range(1, length(s) + 1)) u(a) WHERE a + n - 1 <= length(s)
) SELECT g, CAST(wild AS INTEGER) AS wild, count(DISTINCT sid) AS c FROM g GROUP BY g, wild""")(
    lambda spark, d: wildcard.gram_table(corpus.strings(spark, d, "biblio"), n_max=3, cap=1, sig=0).drop("sig")
)


@query("e_wgram_exact_union", f"SELECT delta, c FROM ({sqltext.by_recurrence(sqltext.STRINGS['biblio'], chr(83) + 'ELECT ' + chr(39) + 'there' + chr(39) + ' AS q', 1)})")
def e_wgram_exact_union(spark, d):
    rows = corpus.strings(spark, d, "biblio")
    parts = [wildcard.exact_union(rows, "there", k).select(F.lit(k).alias("delta"), "c") for k in (0, 1)]
    return parts[0].union(parts[1])


query("e_exact", FILM_BASE)(_counts)


@query("e_constant", f"WITH {COUNTS} SELECT delta, round(avg(ln(greatest(c, 1))), 6) AS mean_log FROM counts GROUP BY delta")
def e_constant(spark, d):
    """The fitted baseline's parameters."""
    rows = [(r["key"], r["delta"], r["c"]) for r in _counts(spark, d).collect()]
    return spark.createDataFrame([(k, round(float(v), 6)) for k, v in enumerate(Constant(CAP).fit(rows).params["mean"])], "delta int, mean_log double")


SAMPLED = sqltext.by_definition(f"SELECT s FROM ({sqltext.STRINGS['film']}) WHERE {sqltext.number('s', 1)} < 32768", sqltext.queries("film", FILM), 1)


@query("e_sampled", f"SELECT key, delta, 2.0 * c AS est FROM ({SAMPLED})")
def e_sampled(spark, d):
    """Counts on half of the strings, chosen by md5, scaled up."""
    s, q = film(spark, d)
    return counting.count(corpus.sample(s, "s", 50), q, "trie", cap=1).select("key", "delta", (F.col("c") * 2.0).alias("est"))


# measures on a saved prediction table: the exact count as actual, the threshold's mean as estimate
PRED = f"{COUNTS}, m AS (SELECT delta, exp(avg(ln(greatest(c, 1)))) AS est FROM counts GROUP BY delta), pred AS (SELECT key, delta, c AS act, est, greatest(greatest(est, 1) / greatest(c, 1), greatest(c, 1) / greatest(est, 1)) AS qerr FROM counts JOIN m USING (delta))"


def _pred(spark, d):
    c = _counts(spark, d)
    m = c.groupBy("delta").agg(F.exp(F.avg(F.log(F.greatest("c", F.lit(1))))).alias("est"))
    return c.join(F.broadcast(m), "delta").select("key", "delta", F.col("c").alias("act"), "est").withColumn("qerr", metrics.q_error(F.col("est"), F.col("act")))


query("a_qerror", f"WITH {PRED} SELECT key, delta, act, round(est, 6) AS est, round(qerr, 6) AS qerr FROM pred")(lambda spark, d: _pred(spark, d).select("key", "delta", "act", F.round("est", 6).alias("est"), F.round("qerr", 6).alias("qerr")))
SUMMARY = "count(*) AS n, round(avg(qerr), 6) AS avg, round(quantile_cont(qerr, 0.5), 6) AS p50, round(quantile_cont(qerr, 0.9), 6) AS p90, round(quantile_cont(qerr, 0.99), 6) AS p99, round(max(qerr), 6) AS max"
query("a_qerror_summary", f"WITH {PRED} SELECT delta, {SUMMARY} FROM pred GROUP BY delta")(lambda spark, d: metrics.summary(_pred(spark, d), by=["delta"]))
query("a_max_over_p99", f"WITH {PRED}, t AS (SELECT delta, {SUMMARY} FROM pred GROUP BY delta) SELECT round(avg(max / p99), 6) AS ratio FROM t")(lambda spark, d: metrics.max_over_p99(metrics.summary(_pred(spark, d), by=["delta"])))
query("a_msle", f"WITH {PRED} SELECT round(avg(pow(ln(greatest(act, 1)) - ln(greatest(est, 1)), 2)), 6) AS msle FROM pred")(lambda spark, d: metrics.msle(_pred(spark, d)))
query("a_passes", f"WITH qry AS ({FQ}) SELECT CAST(sum(length(q)) AS BIGINT) AS packed, CAST(sum(length(q) * (length(q) + 1) // 2) AS BIGINT) AS conventional FROM qry")(lambda spark, d: metrics.passes(film(spark, d)[1]))


# the literal fixture
FX = f"SELECT unnest({FIX_STRINGS!r}) AS s"
FXQ = f"SELECT unnest({FIX_QUERIES!r}) AS q"
FX_PREFIX = sqltext.by_recurrence(FX, FXQ, 1, "prefix")
query("wk_fixture_pairs", "SELECT * FROM (VALUES ('jo', CAST(1 AS BIGINT), CAST(1 AS INTEGER)), ('jo', 2, 0), ('joe', 2, 1)) t(q, sid, d)")(lambda spark, d: counting.approx_pairs(*fixture(spark), cap=1).select("q", "sid", "d"))
TITLES = sqltext.by_recurrence(sqltext.STRINGS["biblio"], FXQ, 1)


def _fixture_on_titles(spark, d):
    """Counts of the fixture's queries over all titles."""
    return counting.count(corpus.strings(spark, d, "biblio"), fixture(spark)[1], cap=1, fold=True)


query("wk_fixture_counts", f"SELECT key AS q, max(c) FILTER (WHERE delta = 0) AS c0, max(c) FILTER (WHERE delta = 1) AS c1 FROM ({TITLES}) GROUP BY key")(lambda spark, d: training.count_table(_fixture_on_titles(spark, d), 1))
query("wk_fixture_base", TITLES.replace("SELECT key, CAST(delta", "SELECT key AS q, CAST(delta"))(lambda spark, d: training.base(_fixture_on_titles(spark, d)))
query("wk_fixture_prefix", "SELECT * FROM (VALUES ('jo', CAST(0 AS INTEGER), '2,1'), ('jo', 1, '2,2'), ('joe', 0, '2,1,0'), ('joe', 1, '2,2,1'), ('john', 0, '2,1,0,0'), ('john', 1, '2,2,1,0')) t(q, delta, cards)")(
    lambda spark, d: training.prefix_augmented(fixture(spark)[1], counting.count(*fixture(spark), cap=1, mode="prefix")).withColumn("cards", F.array_join(F.transform("cards", lambda c: c.cast("string")), ","))
)
