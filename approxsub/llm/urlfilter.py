"""URL filters by host-suffix and path-prefix expressions, joined on short hash prefixes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import unused

UPPER, LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Hex digits of the digest that the join uses; the full digest is confirmed afterwards.
PREFIX_DIGITS = 8
#: Rules up to this count are broadcast (about 100 bytes each); a longer list is joined by a shuffle.
MAX_BROADCAST_RULES = 50_000
#: Parts that a rule of a longer list is dealt to, so that an expression of very many urls meets it in as many tasks.
SALTS = 32


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host: after the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased. Path: from there up to ``?``,
    ``#`` or the end. Both are empty for null and for urls without ``://``."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, url.substr(at + 3, F.length(url)))
    rest = F.coalesce(rest, F.lit(""))
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.translate(host, UPPER, LOW), path


def prepared_rules(rules: DataFrame) -> DataFrame:
    """``rule, verdict, digest, short`` from ``host, path, verdict``. A rule named twice: allow wins. Nulls are dropped."""
    rule = F.concat(F.translate("host", UPPER, LOW), F.col("path"))
    keyed = rules.dropna(subset=["host", "path", "verdict"]).groupBy(rule.alias("rule")).agg(F.min("verdict").alias("verdict"))
    digest = F.sha2(F.col("rule").cast("binary"), 256)
    return keyed.select("rule", "verdict", digest.alias("digest"), F.substring(digest, 1, PREFIX_DIGITS).alias("short"))


def expressions(host: Column, path: Column, labels: int, slashes: int, lengths: list[int]) -> Column:
    """Every host suffix of up to ``labels`` labels with every path prefix that ends in one of the first ``slashes``
    slashes or has one of the ``lengths``. Deeper ones can't be a rule, as the bounds are those of the rules."""
    parts = F.split(host, r"\.")
    n = F.size(parts)
    hosts = F.transform(F.sequence(F.lit(1), F.least(n, F.lit(labels))), lambda k: F.array_join(F.slice(parts, n - k + 1, k), "."))
    steps = F.split(path, "/")
    depth = F.least(F.size(steps) - 1, F.lit(slashes))
    prefixes = F.when(depth > 0, F.transform(F.sequence(F.lit(1), depth), lambda k: F.concat(F.array_join(F.slice(steps, 1, k), "/"), F.lit("/")))).otherwise(F.array().cast("array<string>"))
    if lengths:
        short = F.filter(F.array(*map(F.lit, lengths)), lambda k: k <= F.length(path))
        prefixes = F.array_distinct(F.concat(prefixes, F.transform(short, lambda k: F.substring(path, F.lit(1), k))))
    return F.flatten(F.transform(hosts, lambda h: F.transform(prefixes, lambda p: F.concat(h, p))))


def judge(pages: DataFrame, rules: DataFrame, *, default: str = "allow", keep: list[str] | None = None, url: str = "url") -> DataFrame:
    """``keep`` columns (default: page_id), host, path, rule (null without one) and verdict for every page.

    The longest fitting rule decides. Null, empty and malformed urls have an empty host and path and get ``default``;
    an empty rule table gives ``default`` throughout; repeated urls are judged once and joined back.
    """
    ruled = prepared_rules(rules)
    size = ruled.agg(
        F.count("*").alias("n"),
        F.max(F.size(F.split(F.regexp_extract("rule", "^[^/]*", 0), r"\."))).alias("labels"),
        F.max(F.size(F.split("rule", "/")) - 1).alias("slashes"),
        F.collect_set(F.when(~F.endswith("rule", F.lit("/")), F.length(F.regexp_extract("rule", "^[^/]*(.*)$", 1)))).alias("lengths"),
    ).first()
    lengths = sorted(size["lengths"])
    host, path = host_and_path(F.col("url"))
    urls = pages.select(F.col(url).alias("url")).where(F.col("url").isNotNull()).distinct()
    made = urls.select("url", host.alias("host"), path.alias("path"))
    found = made.select("url", F.explode(F.array_distinct(expressions(F.col("host"), F.col("path"), size["labels"] or 0, size["slashes"] or 0, lengths))).alias("expr"))
    found = found.withColumn("full", F.sha2(F.col("expr").cast("binary"), 256)).withColumn("short", F.substring("full", 1, PREFIX_DIGITS))
    if size["n"] <= MAX_BROADCAST_RULES:
        met = found.join(F.broadcast(ruled), "short")
    else:
        dealt = ruled.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        met = found.withColumn("salt", F.pmod(F.xxhash64("url"), F.lit(SALTS)).cast("int")).join(dealt, ["short", "salt"])
    matched = met.where(F.col("full") == F.col("digest"))
    best = matched.groupBy("url").agg(F.max(F.struct(F.length("rule").alias("n"), "rule", "verdict")).alias("best"))
    names = keep or ["page_id"]
    own, of, rule, verdict = unused(pages, "whole_url", "of_url", "rule_found", "verdict_found")
    best = best.select(F.col("url").alias(of), F.col("best.rule").alias(rule), F.col("best.verdict").alias(verdict))
    host, path = host_and_path(F.col(own))
    rows = pages.select(*(pages[k] for k in names), F.col(url).alias(own))
    judged = rows.join(best, F.col(own) == F.col(of), "left")
    return judged.select(*names, host.alias("host"), path.alias("path"), F.col(rule).alias("rule"), F.coalesce(verdict, F.lit(default)).alias("verdict"))
