"""Relational, scalar, SQL-surface and streaming operators, one query each, with DuckDB twins."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import sqlreg
from ..functions.distance import approx_contains, dsub_udf
from ..models import wildcard
from ..operators import counting, training
from ..plans import planner
from ..sources import corpus, labels
from ..streaming import streams
from . import methods, sqltext

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return add


def t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


SENTENCE = "SELECT doc_id, lang, source, trim(unnest(regexp_split_to_array(text, '[.\\n]+'))) AS s FROM documents"
SENTENCES = f"SELECT * FROM ({SENTENCE}) WHERE length(s) >= 1"


def sent(spark: SparkSession, d: str) -> DataFrame:
    return corpus.sentences(t(spark, d, "documents"))


# the recurrence for one short query over all rows of a string set, as a distance
def near(strings: str, q: str, cap: int) -> str:
    return f"WITH RECURSIVE {sqltext.walk(strings, f'SELECT {q!r} AS q', cap)} SELECT s, w, CAST(list_min(cells[2:]) AS INTEGER) AS d FROM walk WHERE depth = {len(q)}"


BIB = sqltext.STRINGS["biblio"]

# filters and projections
query("op_filter_approx", f"SELECT s FROM ({near(BIB, 'theren', 1)}), unnest(range(0, w)) WHERE d <= 1")(lambda sp, d: corpus.strings(sp, d, "biblio").where(approx_contains(F.col("s"), "theren", 1)))
query("op_project_dsub", f"SELECT s, CAST(least(d, 9) AS INTEGER) AS d FROM ({near(BIB, 'theren', 6)}), unnest(range(0, w))")(lambda sp, d: corpus.strings(sp, d, "biblio").select("s", dsub_udf(F.lit("theren"), "s").alias("d")))
query("op_filter_string", f"SELECT count(*) FILTER (WHERE contains(s, 'ation')) AS has, count(*) FILTER (WHERE starts_with(s, 'The')) AS begins, count(*) FILTER (WHERE ends_with(s, 'ing')) AS ends, count(*) FILTER (WHERE s LIKE '%re_tion%') AS liked, count(*) FILTER (WHERE s ILIKE '%THE%') AS iliked, count(*) FILTER (WHERE regexp_matches(s, 'ha(nt|st)')) AS matched FROM ({SENTENCES})")(
    lambda sp, d: sent(sp, d).agg(F.count_if(F.contains("s", F.lit("ation"))).alias("has"), F.count_if(F.startswith("s", F.lit("The"))).alias("begins"), F.count_if(F.endswith("s", F.lit("ing"))).alias("ends"), F.count_if(F.col("s").like("%re_tion%")).alias("liked"), F.count_if(F.col("s").ilike("%THE%")).alias("iliked"), F.count_if(F.col("s").rlike("ha(nt|st)")).alias("matched"))
)
query("op_filter_wildcard", f"SELECT doc_id, count(*) AS n FROM ({SENTENCES}) WHERE s LIKE '%th_re_t%' GROUP BY doc_id")(lambda sp, d: sent(sp, d).where(wildcard.wildcard_predicate(F.col("s"), "th?re?t")).groupBy("doc_id").agg(F.count("*").alias("n")))
query("op_filter_basic", "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal BETWEEN 0 AND 1000 THEN 'small' ELSE 'large' END AS kind FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY') AND c_name IS NOT NULL AND NOT (c_nationkey = 3 OR c_nationkey > 20)")(
    lambda sp, d: t(sp, d, "customer").where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY") & F.col("c_name").isNotNull() & ~((F.col("c_nationkey") == 3) | (F.col("c_nationkey") > 20))).select("c_custkey", F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal").between(0, 1000), "small").otherwise("large").alias("kind"))
)
query("op_project", "SELECT p_partkey AS part, upper(p_name) AS name, CAST(p_size AS VARCHAR) AS size, TRY_CAST(p_name AS INTEGER) AS bad FROM part")(
    lambda sp, d: t(sp, d, "part").withColumnsRenamed({"p_partkey": "part"}).selectExpr("part", "upper(p_name) AS name", "CAST(p_size AS STRING) AS size", "try_cast(p_name AS INT) AS bad")
)
query("op_sample", f"SELECT c_name FROM customer WHERE {sqltext.number('c_name', 1)} < 6554")(lambda sp, d: corpus.sample(t(sp, d, "customer").select("c_name"), "c_name", 10))

# joins
FQ, BQ = methods.FQ, methods.BQ
query("op_join_approx", f"SELECT q, count(*) AS n, CAST(min(d) AS INTEGER) AS least FROM ({methods.PAIRS}) GROUP BY q")(lambda sp, d: counting.approx_pairs(methods.biblio(sp, d)[0].withColumn("sid", F.monotonically_increasing_id()), methods.biblio(sp, d)[1], cap=methods.CAP).groupBy("q").agg(F.count("*").alias("n"), F.min("d").alias("least")))


def _filter_join(method):
    def run(sp, d):
        s, q = methods.biblio(sp, d)
        return counting.approx_pairs(s.withColumn("sid", F.col("s")), q, cap=methods.CAP, method=method).select(F.col("sid").alias("s"), "q", "d")

    return run


query("op_join_gram", methods.PAIRS)(_filter_join("gram"))
query("op_join_piece", methods.PAIRS)(_filter_join("piece"))
query("op_join_broadcast", "SELECT d.doc_id, quality, toxic FROM documents d JOIN labels USING (doc_id)")(lambda sp, d: t(sp, d, "documents").select("doc_id").join(t(sp, d, "labels"), "doc_id").select("doc_id", "quality", "toxic"))
OL = "SELECT o_orderkey, sum(l_quantity) AS q FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey"
query("op_join_merge", OL)(lambda sp, d: t(sp, d, "orders").hint("merge").join(t(sp, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.sum("l_quantity").alias("q")))
query("op_join_shuffle_hash", OL)(lambda sp, d: t(sp, d, "orders").hint("shuffle_hash").join(t(sp, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.sum("l_quantity").alias("q")))
query("op_join_outer", "SELECT c_custkey, o_orderkey FROM customer FULL JOIN orders ON c_custkey = o_custkey AND o_totalprice > 300000")(lambda sp, d: t(sp, d, "customer").join(t(sp, d, "orders"), (F.col("c_custkey") == F.col("o_custkey")) & (F.col("o_totalprice") > 300000), "full").select("c_custkey", "o_orderkey"))
query("op_join_left", f"WITH qry AS ({BQ}), p AS ({methods.PAIRS}) SELECT q, count(s) AS n FROM qry LEFT JOIN p USING (q) GROUP BY q")(
    lambda sp, d: methods.biblio(sp, d)[1].join(methods.c_pairs(sp, d), "q", "left").groupBy("q").agg(F.count("s").alias("n"))
)
query("op_join_right", "SELECT n_name, count(s_suppkey) AS n FROM supplier RIGHT JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")(lambda sp, d: t(sp, d, "supplier").join(t(sp, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey"), "right").groupBy("n_name").agg(F.count("s_suppkey").alias("n")))
query("op_join_semi", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)")(lambda sp, d: t(sp, d, "documents").select("doc_id").join(t(sp, d, "labels").where("toxic = 1"), "doc_id", "left_semi"))
query("op_join_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")(lambda sp, d: t(sp, d, "documents").select("doc_id").join(t(sp, d, "labels"), "doc_id", "left_anti"))
query("op_join_cross", "SELECT r_name, n_name FROM region, nation")(lambda sp, d: t(sp, d, "region").select("r_name").crossJoin(F.broadcast(t(sp, d, "nation").select("n_name"))))
query("op_join_range", "SELECT b.k AS k, count(*) AS n FROM part JOIN (SELECT unnest(range(0, 50, 10)) AS k) b ON p_size >= b.k AND p_size < b.k + 10 GROUP BY 1")(lambda sp, d: t(sp, d, "part").join(F.broadcast(sp.range(0, 50, 10).toDF("k")), (F.col("p_size") >= F.col("k")) & (F.col("p_size") < F.col("k") + 10)).groupBy("k").agg(F.count("*").alias("n")))
INTERVAL = "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE WHERE a.event_type = (SELECT min(event_type) FROM events) AND b.event_type = (SELECT max(event_type) FROM events)"


def _two_types(sp, d):
    e = t(sp, d, "events")
    ends = e.agg(F.min("event_type").alias("a"), F.max("event_type").alias("b")).first()
    return e.where(F.col("event_type") == ends["a"]), e.where(F.col("event_type") == ends["b"])


query("op_join_interval", INTERVAL)(lambda sp, d: streams.interval_join(*_two_types(sp, d)).select("first_id", "second_id"))
ASOF = "SELECT a.event_id, b.event_id AS before_id FROM events a ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE value > 50 GROUP BY user_id, ts) b ON a.user_id = b.user_id AND a.ts > b.ts"


@query("op_join_asof", ASOF)
def op_join_asof(sp, d):
    """The last earlier event of the user with a value over 50: one window over the events themselves."""
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    return t(sp, d, "events").select("event_id", F.max(F.when(F.col("value") > 50, F.struct("ts", "event_id"))).over(w)["event_id"].alias("before_id"))


# within one edit of its first five characters: one of their substrings of 4 to 6 is that near
STAR = """WITH h AS (SELECT substr(min(p_name), 1, 5) AS q FROM part), near AS (
        SELECT p_partkey FROM part, h WHERE list_min(list_transform(range(1, length(p_name) + 1), lambda a: least(levenshtein(q, substr(p_name, a, 4)), levenshtein(q, substr(p_name, a, 5)), levenshtein(q, substr(p_name, a, 6))))) <= 1)
    SELECT c_mktsegment, count(*) AS n, sum(l_quantity) AS quantity FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey JOIN near ON l_partkey = p_partkey GROUP BY c_mktsegment"""


@query("op_join_star", STAR)
def op_join_star(sp, d):
    head = t(sp, d, "part").agg(F.min("p_name")).first()[0][:5]
    parts = t(sp, d, "part").where(approx_contains(F.col("p_name"), head, 1)).select("p_partkey")
    c = t(sp, d, "customer").select("c_custkey", "c_mktsegment")
    o, li = t(sp, d, "orders").select("o_orderkey", "o_custkey"), t(sp, d, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    j = li.join(parts, F.col("l_partkey") == F.col("p_partkey")).join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
    return j.groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


query("op_join_lateral", f"WITH qry AS ({FQ}) SELECT q, k AS t, substr(q, 1, k) AS p FROM qry, unnest(range(1, length(q) + 1)) u(k)")(lambda sp, d: methods.film(sp, d)[1].select("q", F.explode(F.transform(F.sequence(F.lit(1), F.length("q")), lambda k: F.struct(k.cast("long").alias("t"), F.substring("q", F.lit(1), k).alias("p")))).alias("e")).select("q", "e.t", "e.p"))
query("op_join_self", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")(lambda sp, d: t(sp, d, "nation").alias("a").join(t(sp, d, "nation").alias("b"), (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b")))

# aggregates
query("op_agg_counts", "SELECT event_type, CAST(floor(value / 10) AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1, 2")(lambda sp, d: t(sp, d, "events").groupBy("event_type", F.floor(F.col("value") / 10).alias("k")).agg(F.count("*").alias("n")))
query("op_agg_distinct", f"SELECT lang, count(DISTINCT s) AS n FROM ({SENTENCES}) GROUP BY lang")(lambda sp, d: sent(sp, d).groupBy("lang").agg(F.countDistinct("s").alias("n")))
query("op_agg_distinct_approx")(lambda sp, d: sent(sp, d).groupBy("lang").agg(F.approx_count_distinct("s", 0.02).alias("n"), F.hll_sketch_estimate(F.hll_sketch_agg("s")).alias("hll")))
query("op_agg_signature")(lambda sp, d: sent(sp, d).groupBy("lang").agg(*(F.min(F.xxhash64("s", F.lit(k))).alias(f"h{k}") for k in range(4))))
query("op_agg_qerr", f"WITH {methods.PRED} SELECT {methods.SUMMARY}, round(stddev_samp(qerr), 6) AS sd FROM pred")(lambda sp, d: _qerr(sp, d))


def _qerr(sp, d):
    from ..functions import metrics

    p = methods._pred(sp, d)
    return metrics.summary(p).join(p.agg(F.round(F.stddev_samp("qerr"), 6).alias("sd")))


for _kind, _sql in (("cube", "CUBE (lang, source)"), ("rollup", "ROLLUP (lang, source)")):
    query(f"op_agg_{_kind}", f"SELECT lang, source, count(*) AS n FROM ({SENTENCES}) WHERE contains(s, 'tion') GROUP BY {_sql}")(lambda sp, d, k=_kind: getattr(sent(sp, d).where(F.contains("s", F.lit("tion"))), k)("lang", "source").agg(F.count("*").alias("n")))
query("op_agg_gsets", f"SELECT lang, source, CAST(grouping_id(lang, source) AS BIGINT) AS g, count(*) AS n FROM ({SENTENCES}) GROUP BY GROUPING SETS ((lang), (source), ())")(lambda sp, d: sent(sp, d).groupingSets([[F.col("lang")], [F.col("source")], []], F.col("lang"), F.col("source")).agg(F.grouping_id("lang", "source").alias("g"), F.count("*").alias("n")))
query("op_pivot", "SELECT event_type, count(*) FILTER (WHERE user_id % 3 = 0) AS a, count(*) FILTER (WHERE user_id % 3 = 1) AS b, count(*) FILTER (WHERE user_id % 3 = 2) AS c FROM events GROUP BY event_type")(
    lambda sp, d: t(sp, d, "events").withColumn("m", F.element_at(F.array(F.lit("a"), F.lit("b"), F.lit("c")), (F.pmod("user_id", F.lit(3)) + 1).cast("int"))).groupBy("event_type").pivot("m", ["a", "b", "c"]).agg(F.count(F.lit(1))).na.fill(0)
)
query("op_unpivot", f"WITH counts AS ({methods.FILM_BASE}) SELECT key AS q, delta, c FROM counts")(lambda sp, d: training.unpivoted(training.count_table(methods._counts(sp, d), methods.CAP), methods.CAP))
query("op_agg_cards", "SELECT user_id, string_agg(event_id, ',' ORDER BY event_id) AS ids FROM events GROUP BY user_id")(lambda sp, d: t(sp, d, "events").groupBy("user_id").agg(F.array_join(F.transform(F.sort_array(F.collect_list("event_id")), lambda x: x.cast("string")), ",").alias("ids")))
query("op_agg_filter", "SELECT event_type, count(*) FILTER (WHERE value > 50) AS high, avg(value) AS mean FROM events GROUP BY event_type HAVING count(*) > 10")(lambda sp, d: t(sp, d, "events").groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("high"), F.avg("value").alias("mean"), F.count("*").alias("n")).where("n > 10").drop("n"))
query("op_hist", f"SELECT CAST(d AS INTEGER) AS d, count(*) AS n FROM ({methods.PAIRS}) GROUP BY 1")(lambda sp, d: methods.c_pairs(sp, d).groupBy("d").agg(F.count("*").alias("n")))

# windows
query("op_win_cumulative", f"WITH h AS (SELECT q, d, count(*) AS n FROM ({methods.PAIRS}) GROUP BY 1, 2) SELECT q, d, CAST(sum(n) OVER (PARTITION BY q ORDER BY d ROWS UNBOUNDED PRECEDING) AS BIGINT) AS c FROM h")(
    lambda sp, d: methods.c_pairs(sp, d).groupBy("q", "d").agg(F.count("*").alias("n")).select("q", "d", F.sum("n").over(Window.partitionBy("q").orderBy("d").rowsBetween(Window.unboundedPreceding, 0)).alias("c"))
)
query("op_win_lcp", methods.LCP_SQL)(lambda sp, d: methods.QUERIES["t_lcp"](sp, d))
RANK = "row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd"
query("op_win_rank", f"SELECT c_custkey, {RANK} FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")(lambda sp, d: _rank(sp, d))


def _rank(sp, d):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return t(sp, d, "customer").select("c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


query("op_win_range", "SELECT p_partkey, round(avg(p_retailprice) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING), 6) AS m FROM part")(lambda sp, d: t(sp, d, "part").select("p_partkey", F.round(F.avg("p_retailprice").over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 5)), 6).alias("m")))
query("op_win_value", "SELECT event_id, first_value(event_id) OVER w AS f, last_value(event_id) OVER w AS l, nth_value(event_id, 2) OVER w AS n FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")(lambda sp, d: _value(sp, d))


def _value(sp, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return t(sp, d, "events").select("event_id", F.first("event_id").over(w).alias("f"), F.last("event_id").over(w).alias("l"), F.nth_value("event_id", 2).over(w).alias("n"))


# sorts, top-k, sets
query("op_sort", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 100 OFFSET 10")(lambda sp, d: t(sp, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(100))
query("op_topk", f"SELECT key, c FROM ({methods.FILM_BASE}) WHERE delta = 1 ORDER BY c DESC, key LIMIT 10")(lambda sp, d: methods._counts(sp, d).where("delta = 1").select("key", "c").orderBy(F.desc("c"), "key").limit(10))
query("op_topk_per_query", f"SELECT q, s, d FROM (SELECT DISTINCT q, s, d FROM ({methods.PAIRS})) QUALIFY row_number() OVER (PARTITION BY q ORDER BY d, s) <= 3")(lambda sp, d: methods.c_pairs(sp, d).distinct().withColumn("n", F.row_number().over(Window.partitionBy("q").orderBy("d", "s"))).where("n <= 3").drop("n"))
A, B = f"SELECT doc_id FROM ({SENTENCES}) WHERE contains(s, 'ation')", f"SELECT doc_id FROM ({SENTENCES}) WHERE contains(s, 'there')"
_a, _b = (lambda sp, d: sent(sp, d).where(F.contains("s", F.lit("ation"))).select("doc_id")), (lambda sp, d: sent(sp, d).where(F.contains("s", F.lit("there"))).select("doc_id"))
query("op_union", f"{A} UNION {B}")(lambda sp, d: _a(sp, d).unionByName(_b(sp, d)).distinct())
query("op_union_all", f"{A} UNION ALL {B}")(lambda sp, d: _a(sp, d).unionByName(_b(sp, d)))
query("op_intersect", f"{A} INTERSECT {B}")(lambda sp, d: _a(sp, d).intersect(_b(sp, d)))
query("op_intersect_all", f"{A} INTERSECT ALL {B}")(lambda sp, d: _a(sp, d).intersectAll(_b(sp, d)))
query("op_except", f"{A} EXCEPT {B}")(lambda sp, d: _a(sp, d).subtract(_b(sp, d)))
query("op_except_all", f"{A} EXCEPT ALL {B}")(lambda sp, d: _a(sp, d).exceptAll(_b(sp, d)))

# scalar functions
query("fn_string", "SELECT c_custkey, length(c_name) AS n, lower(c_name) AS lo, substr(c_name, 3, 5) AS sub, reverse(c_name) AS rev, replace(c_name, '0', 'x') AS rep, lpad(CAST(c_custkey AS VARCHAR), 8, '0') AS pad, regexp_replace(c_name, '[0-9]+', '#') AS rx, instr(c_name, '#') AS at, ascii(c_name) AS code, translate(c_name, 'Cu', 'ku') AS tr FROM customer")(
    lambda sp, d: t(sp, d, "customer").select("c_custkey", F.length("c_name").cast("long").alias("n"), F.lower("c_name").alias("lo"), F.substring("c_name", 3, 5).alias("sub"), F.reverse("c_name").alias("rev"), F.replace("c_name", F.lit("0"), F.lit("x")).alias("rep"), F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("pad"), F.regexp_replace("c_name", "[0-9]+", "#").alias("rx"), F.instr("c_name", "#").cast("long").alias("at"), F.ascii("c_name").alias("code"), F.translate("c_name", "Cu", "ku").alias("tr"))
)
query("fn_array", "SELECT p_partkey, len(w) AS n, w[1] AS first, array_to_string(list_sort(w), ' ') AS sorted, list_contains(w, w[1]) AS has, list_sum(list_transform(w, lambda x: length(x))) AS chars, array_to_string(list_filter(w, lambda x: length(x) > 4), ' ') AS long FROM (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part)")(
    lambda sp, d: t(sp, d, "part").select("p_partkey", F.split("p_name", " ").alias("w")).select("p_partkey", F.size("w").cast("long").alias("n"), F.element_at("w", 1).alias("first"), F.array_join(F.array_sort("w"), " ").alias("sorted"), F.array_contains("w", F.element_at("w", 1)).alias("has"), F.aggregate("w", F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("chars"), F.array_join(F.filter("w", lambda x: F.length(x) > 4), " ").alias("long"))
)
query("fn_map", f"WITH counts AS ({methods.FILM_BASE}) SELECT key, array_to_string(list_sort(list(CAST(delta AS VARCHAR))), ',') AS ks, sum(c * 2)::BIGINT AS vs FROM counts GROUP BY key")(
    lambda sp, d: methods._counts(sp, d).groupBy("key").agg(F.map_from_entries(F.collect_list(F.struct(F.col("delta").cast("string"), "c"))).alias("m")).select("key", F.array_join(F.array_sort(F.map_keys("m")), ",").alias("ks"), F.aggregate(F.map_values(F.transform_values("m", lambda k, v: v * 2)), F.lit(0).cast("long"), lambda a, x: a + x).alias("vs"))
)
query("fn_json", "SELECT event_id, len(json_keys(props)) AS n FROM events")(lambda sp, d: t(sp, d, "events").select("event_id", F.size(F.json_object_keys("props")).cast("long").alias("n")))
query("fn_math", "SELECT event_id, round(ln(1 + abs(value)), 6) AS l, round(exp(value / 1000), 6) AS e, round(pow(value, 2), 4) AS p, greatest(value, 10) AS g, least(value, 10) AS s, ceil(value) AS c, floor(value) AS f, CAST(user_id % 7 AS BIGINT) AS m FROM events")(
    lambda sp, d: t(sp, d, "events").select("event_id", F.round(F.log1p(F.abs("value")), 6).alias("l"), F.round(F.exp(F.col("value") / 1000), 6).alias("e"), F.round(F.pow("value", F.lit(2)), 4).alias("p"), F.greatest("value", F.lit(10.0)).alias("g"), F.least("value", F.lit(10.0)).alias("s"), F.ceil("value").cast("double").alias("c"), F.floor("value").cast("double").alias("f"), F.pmod("user_id", F.lit(7)).alias("m"))
)
query("fn_date", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS m, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(datediff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS n, CAST(o_orderdate AS TIMESTAMP) + INTERVAL 36 HOUR AS later FROM orders")(
    lambda sp, d: t(sp, d, "orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").alias("m"), F.year("o_orderdate").alias("y"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1990-01-01").cast("date")).alias("n"), (F.col("o_orderdate") + F.expr("INTERVAL 36 HOURS")).alias("later"))
)
query("fn_hash", "SELECT c_custkey, md5(c_name) AS m, sha256(c_name) AS s FROM customer")(lambda sp, d: t(sp, d, "customer").select("c_custkey", F.md5(F.col("c_name").cast("binary")).alias("m"), F.sha2("c_name", 256).alias("s")))
query("fn_conditional", "SELECT event_id, coalesce(nullif(event_type, 'click'), 'none') AS a, CASE WHEN value > 50 THEN 1 ELSE 0 END AS b FROM events")(lambda sp, d: t(sp, d, "events").select("event_id", F.coalesce(F.nullif("event_type", F.lit("click")), F.lit("none")).alias("a"), F.when(F.col("value") > 50, 1).otherwise(0).alias("b")))

# SQL surface
SQLQ = f"SELECT s, CAST(d AS INTEGER) AS d FROM ({near(BIB, 'therean', 2)}), unnest(range(0, w)) WHERE d <= 2"


@query("sql_functions", SQLQ)
def sql_functions(sp, d):
    sqlreg.register(sp)
    corpus.strings(sp, d, "biblio").createOrReplaceTempView("approxsub_titles")
    return sp.sql("SELECT s, dsub_capped('therean', s, 2) AS d FROM approxsub_titles WHERE approx_contains(s, 'therean', 2)")


@query("sql_udtfs", methods.MINIMAL_FORMS)
def sql_udtfs(sp, d):
    sqlreg.register(sp)
    methods.biblio(sp, d)[1].createOrReplaceTempView("approxsub_asked")
    return sp.sql("SELECT q, x.form FROM approxsub_asked, LATERAL minimal_base_forms(q, 1) x")


@query("sql_prefixes", "SELECT CAST(k AS INTEGER) AS t, substr(n_name, 1, k) AS p FROM nation, unnest(range(1, length(n_name) + 1)) u(k)")
def sql_prefixes(sp, d):
    sqlreg.register(sp)
    t(sp, d, "nation").createOrReplaceTempView("approxsub_nations")
    return sp.sql("SELECT x.t, x.p FROM approxsub_nations, LATERAL prefixes_of(n_name) x")


@query("src_labels", f"SELECT key AS q, delta, c FROM ({methods.FILM_BASE}) WHERE delta = 1")
def src_labels(sp, d):
    """Labels written to a shared folder and read through the Python data source."""
    path = f"{corpus.shared_folder(sp)}/labels-{uuid.uuid4().hex}"
    labels.save_labels(training.base(methods._counts(sp, d)), path)
    labels.register(sp)
    return sp.read.format("approx_labels").option("path", path.removeprefix("file://")).option("delta", "1").load()


# search and planning
#: Percent of the benchmark's words and word pairs that are searched for.
SEARCHED = 1.0
# distances over code points: bytes beyond ASCII are written as one sign that no phrase holds
PLAIN_S, PLAIN_Q = "regexp_replace(s, '[^\\x00-\\x7F]', '~', 'g')", "regexp_replace(q, '[^\\x00-\\x7F]', '^', 'g')"
SEARCH = f"""WITH str AS (SELECT lang, source, {PLAIN_S} AS s FROM ({SENTENCES}) JOIN labels USING (doc_id) WHERE quality = 1),
    qry AS (SELECT q, length(q) AS m FROM ({sqltext.mention_queries(SEARCHED)}) WHERE length(q) >= 6 AND NOT regexp_matches(q, '[^\\x00-\\x7F]')),
    hit AS (SELECT lang, source, q, list_min(list_transform(range(1, length(s) + 1), lambda a: least(levenshtein(q, substr(s, a, m - 1)), levenshtein(q, substr(s, a, m)), levenshtein(q, substr(s, a, m + 1))))) AS d
            FROM str JOIN qry ON contains(s, substr(q, 1, m // 2)) OR contains(s, substr(q, m // 2 + 1)))
    SELECT q, lang, source, count(*) FILTER (WHERE d = 0) AS exact, count(*) AS near FROM hit WHERE d <= 1 GROUP BY q, lang, source"""


@query("wk_search", SEARCH)
def wk_search(sp, d):
    """Benchmark phrases of 6 or more ASCII characters in the sentences of good documents, exactly and within one edit."""
    good = t(sp, d, "labels").where("quality = 1").select("doc_id")
    asked = corpus.queries(sp, d, "ency", SEARCHED).where((F.length("q") >= 6) & ~F.col("q").rlike("[^\\x00-\\x7F]"))
    rows = sent(sp, d).join(good, "doc_id").withColumn("sid", F.struct("lang", "source"))
    found = counting.approx_pairs(rows, asked, cap=1, method="piece")
    return found.groupBy("q", F.col("sid.lang").alias("lang"), F.col("sid.source").alias("source")).agg(F.count_if(F.col("d") == 0).alias("exact"), F.count("*").alias("near"))


@query("wk_optimizer", f"SELECT s FROM ({BIB}) JOIN ({near(BIB, 'there', 1)}) USING (s) WHERE d <= 1 AND contains(s, 'an') AND length(s) > 20 AND w > 0")
def wk_optimizer(sp, d):
    """Two approximate predicates in the order that estimates suggest."""
    rows = corpus.strings(sp, d, "biblio")
    model = wildcard.WildcardEstimator(1, n_max=3, sig=0, min_count=1).fit(rows)
    asked = planner.ApproxQuery([F.length("s") > 20], [planner.Approx("s", "there", 1), planner.Approx("s", "an", 0)], model.estimate, model.total, 50.0)
    return asked.apply(rows)


# streams: batch twins of what the streaming tests run
KEYS = ["click", "view", "purch"]
EV = "SELECT concat_ws(' ', event_type, props) AS s FROM events"
KSQL = f"SELECT unnest({KEYS!r}) AS q"
ST = f"SELECT key, delta, c FROM ({sqltext.by_recurrence(EV, KSQL, 1)}) WHERE c > 0"
query("st_running_counts", ST)(lambda sp, d: streams.running_counts(t(sp, d, "events"), KEYS, 1))
HIT = "SELECT ts, key FROM (SELECT ts, concat_ws(' ', event_type, props) AS s FROM events) JOIN (SELECT unnest(['click', 'view', 'purch']) AS key) ON contains(s, key)"
query("st_tumbling", f"SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR AS \"end\", key, count(*) AS n FROM ({HIT}) GROUP BY 1, 2, 3")(lambda sp, d: streams.windowed_counts(t(sp, d, "events"), KEYS, 0))
query("st_sliding", f"SELECT start, start + INTERVAL 1 HOUR AS \"end\", key, count(*) AS n FROM (SELECT key, time_bucket(INTERVAL 15 MINUTE, ts) - k * INTERVAL 15 MINUTE AS start FROM ({HIT}), unnest(range(0, 4)) u(k)) GROUP BY 1, 2, 3")(lambda sp, d: streams.windowed_counts(t(sp, d, "events"), KEYS, 0, "sliding"))
query("st_session", f"""WITH h AS (SELECT ts, key, CASE WHEN ts >= lag(ts) OVER (PARTITION BY key ORDER BY ts) + INTERVAL 30 MINUTE OR lag(ts) OVER (PARTITION BY key ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS new FROM ({HIT})),
    g AS (SELECT *, sum(new) OVER (PARTITION BY key ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM h)
    SELECT min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS "end", key, count(*) AS n FROM g GROUP BY key, k""")(lambda sp, d: streams.windowed_counts(t(sp, d, "events"), KEYS, 0, "session"))
query("st_dedup", "SELECT DISTINCT event_id FROM events")(lambda sp, d: streams.deduplicated(t(sp, d, "events").union(t(sp, d, "events"))).select("event_id"))
query("st_static_join", f"SELECT key, length(key) AS n, count(*) AS c FROM ({HIT}) GROUP BY 1, 2")(lambda sp, d: streams.with_keys(streams.matches(t(sp, d, "events"), KEYS, 0), sp.createDataFrame([(k, len(k)) for k in KEYS], "key string, n long")).groupBy("key", "n").agg(F.count("*").alias("c")))
query("st_interval_join", INTERVAL)(lambda sp, d: streams.interval_join(*_two_types(sp, d)).select("first_id", "second_id"))
query("st_retract", f"SELECT key, delta, c FROM ({sqltext.by_recurrence(EV + ' WHERE event_id % 2 = 0', KSQL, 1)}) WHERE c > 0")(
    lambda sp, d: streams.running_counts(t(sp, d, "events").withColumn("weight", F.lit(1).cast("long")).unionByName(t(sp, d, "events").where("event_id % 2 <> 0").withColumn("weight", F.lit(-1).cast("long"))), KEYS, 1).where("c > 0")
)
query("st_drift", f"WITH {methods.PRED} SELECT key, count(*) AS n, round(avg(qerr), 6) AS avg_qerr, avg(qerr) > 3 AS drifted FROM pred GROUP BY key")(lambda sp, d: streams.drift_batch(methods._pred(sp, d)).withColumn("avg_qerr", F.round("avg_qerr", 6)))

# queries that run as streams: the events file is read by micro-batches until it is used up
CLOSED = "end_ <= (SELECT max(ts) FROM events) - INTERVAL 10 MINUTE"
NEAR_HIT = f"""near AS (SELECT p AS key, s FROM walk WHERE length(p) > 0 AND list_min(cells[2:]) <= 1 AND p IN (SELECT q FROM qry)),
    hit AS (SELECT ts, key FROM (SELECT ts, concat_ws(' ', event_type, props) AS s FROM events) JOIN near USING (s))"""
WINDOWED = f"""WITH RECURSIVE {sqltext.walk(EV, KSQL, 1)}, {NEAR_HIT}
    SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR AS "end", key, count(*) AS n FROM hit GROUP BY 1, 2, 3"""


def _stream(sp: SparkSession, d: str) -> DataFrame:
    return streams.source(sp, d, pattern="events.parquet")


query("wk_stream", WINDOWED)(lambda sp, d: streams.result(streams.windowed_counts(_stream(sp, d), KEYS, 1), corpus.shared_folder(sp), "complete"))
query("st_watermark", f"SELECT start, end_ AS \"end\", key, n FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR AS end_, key, count(*) AS n FROM ({HIT}) GROUP BY 1, 2, 3) WHERE {CLOSED}")(
    lambda sp, d: streams.result(streams.windowed_counts(_stream(sp, d), KEYS, 0), corpus.shared_folder(sp), "append")
)


@query("st_foreach", ST)
def st_foreach(sp, d):
    """A label table grown by the stream's batches."""
    folder = f"{corpus.shared_folder(sp)}/labels-{uuid.uuid4().hex}"
    table = streams.LabelTable(f"{folder}/table")
    streams.keep_labels(_stream(sp, d), KEYS, 1, table, f"{folder}/checkpoint").awaitTermination()
    return table.read(sp).where("c > 0")
