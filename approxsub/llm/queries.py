"""The ten operators applied to whole tables, with production parameters, and SQL where it can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, decontaminate, neardup, quality, repeats, secrets, sharding, tokenfile, toxicity, urlfilter
from .common import documents

SHARDS = 24
END_ID = 2
#: Host, path and verdict of the url rules.
URL_RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = toxicity.fit(docs, labels, where=~toxicity.held_out())
    scored = toxicity.score(docs, model, ["doc_id"])
    return scored.select("doc_id", toxicity.held_out().alias("held_out"), "score", "predicted")


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality.judge(docs, model, ["doc_id"])


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from approxsub import _tokenizer_assets

    files = tokenfile.write_token_files(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN, end_id=END_ID)
    return tokenfile.digests(files)


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    dealt = sharding.shard(documents(spark, sf_dir), SHARDS)
    return dealt.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op5_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    rules = spark.createDataFrame(URL_RULES, "host string, path string, verdict string")
    return urlfilter.judge(spark.read.parquet(f"{sf_dir}/pages.parquet"), rules)


def op6_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.remove_repeats(documents(spark, sf_dir), keep_first=False).drop("spans")


def op7_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.scan(documents(spark, sf_dir))
    digest = F.sha2(F.col("base_spans").cast("binary"), 256)
    return found.select("doc_id", "n_assign", "n_access", "n_hex", digest.alias("base_sha256"), "spans")


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = decontaminate.build_index(spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    found = decontaminate.find_leaks(documents(spark, sf_dir), index, ["doc_id"])
    best = F.coalesce(F.array_max(F.transform("hits", lambda h: h["share"])), F.lit(0.0))
    items = F.array_join(F.transform(F.array_sort(F.transform("hits", lambda h: h["item_id"])), lambda i: i.cast("string")), ",")
    return found.select("doc_id", "contaminated", F.size("hits").cast("long").alias("n_items"), F.round(best, 6).alias("best_share"), items.alias("items"))


def op9_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from approxsub import _tokenizer_assets

    done = bpe.round_trip(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, ["doc_id"])
    return done.drop("decoded_text")


def op10_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_components(documents(spark, sf_dir), size=3, percent=85).drop("row")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_toxicity, op2_quality, op3_token_files, op4_sharding, op5_url_filter, op6_repeats, op7_secrets, op8_decontaminate, op9_bpe, op10_near_duplicates, pipeline)}



def _secrets_sql() -> str:
    """Spans of every rule from its matches and the texts between them, as ``secrets.scan`` finds them."""
    quoted = lambda x: "'" + x.replace("'", "''") + "'"
    parts = [
        f"SELECT doc_id, {place} AS place, '{rule.kind}' AS kind, {rule.least} AS least, regexp_extract_all(t, {quoted(rule.pattern)}) AS whole,"
        f" regexp_extract_all(t, {quoted(rule.pattern)}, {rule.group}) AS part, string_split_regex(t, {quoted(rule.pattern)}) AS gaps FROM docs"
        for place, rule in enumerate(secrets.RULES)
    ]
    counts = ", ".join(f"count(*) FILTER (WHERE kind = '{r.kind}') AS n_{r.kind}" for r in secrets.BASE)
    zeros = ", ".join(f"coalesce(n_{r.kind}, 0) AS n_{r.kind}" for r in secrets.BASE)
    line = "string_agg(kind || ':' || a || ':' || b, ',' ORDER BY a, place)"
    return f"""
        WITH docs AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), found AS ({' UNION ALL '.join(parts)}),
        each AS (
            SELECT doc_id, place, kind, length(whole[k]) AS n, length(part[k]) >= least AS fits,
                   list_sum(list_transform(gaps[1:k], lambda x: length(x))) + coalesce(list_sum(list_transform(whole[1:k - 1], lambda x: length(x))), 0) AS a0
            FROM found, unnest(range(1, len(whole) + 1)) t(k)
        ), spans AS (SELECT doc_id, place, kind, CAST(a0 AS BIGINT) AS a, CAST(a0 + n AS BIGINT) AS b FROM each WHERE fits),
        lines AS (SELECT doc_id, {counts}, {line} FILTER (WHERE place < {len(secrets.BASE)}) AS base, {line} AS spans FROM spans GROUP BY doc_id)
        SELECT doc_id, {zeros}, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM docs LEFT JOIN lines USING (doc_id)
    """


NEAR_SQL = r"""
    WITH RECURSIVE cut AS (
        SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
    ), sets AS (
        SELECT doc_id, list_sort(list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
               ELSE list_transform(range(1, len(w) - 1), lambda k: w[k] || ' ' || w[k + 1] || ' ' || w[k + 2]) END)) AS s FROM cut
    ), unlike AS (SELECT s, min(doc_id) AS least, len(s) AS n FROM sets WHERE len(s) > 0 GROUP BY s),
    held AS (SELECT least, n, unnest(s) AS g FROM unlike),
    pairs AS (
        SELECT a.least AS a, b.least AS b FROM held a JOIN held b ON a.g = b.g AND a.least < b.least GROUP BY a.least, b.least, a.n, b.n
        HAVING 100 * count(*) >= 85 * (a.n + b.n - count(*))
    ), links AS (SELECT a, b FROM pairs UNION SELECT b, a FROM pairs),
    reach AS (SELECT least AS a, least AS b FROM unlike UNION SELECT reach.a, links.b FROM reach JOIN links ON reach.b = links.a),
    ids AS (SELECT s, min(b) AS id FROM unlike JOIN reach ON reach.a = unlike.least GROUP BY s)
    SELECT doc_id, len(sets.s) AS n_shingles, coalesce(id, doc_id) AS component_id, coalesce(id, doc_id) = doc_id AS kept FROM sets LEFT JOIN ids ON sets.s = ids.s
"""

ORACLES = {
    "op5_url_filter": r"""
        WITH cut AS (
            SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages
        ), parts AS (
            SELECT page_id, coalesce(translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
                   coalesce(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '') AS path FROM cut
        ), rules(rule_host, rule_path, rule_verdict) AS (
            VALUES ('net', '/', 'block'), ('example.net', '/en/', 'allow'), ('example.com', '/de/', 'block'), ('org', '/fr/', 'allow')
        ), fit AS (
            SELECT p.page_id, p.host, p.path, r.rule_host || r.rule_path AS rule, r.rule_verdict,
                   row_number() OVER (PARTITION BY p.page_id ORDER BY length(r.rule_host || r.rule_path) DESC NULLS LAST) AS nth
            FROM parts p LEFT JOIN rules r
              ON (p.host = r.rule_host OR ends_with(p.host, '.' || r.rule_host)) AND starts_with(p.path, r.rule_path)
        )
        SELECT page_id, host, path, rule, coalesce(rule_verdict, 'allow') AS verdict FROM fit WHERE nth = 1
    """,
    "op7_secrets": _secrets_sql(),
    "op10_near_duplicates": NEAR_SQL,
}
