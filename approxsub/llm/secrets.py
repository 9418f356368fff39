"""Secret scans by a trigram index: Boolean trigram queries from each rule's regex, postings, then verification.

Everything runs in DataFrame functions. A rule's regex is parsed at the driver into strings of which one must occur; a
text is verified only where all trigrams of such a string are posted for it. Rules that demand no trigram scan all texts.
The index is split by document: each row's postings lie beside its text and are intersected there, so a scan moves no
text. ``postings`` writes them out term by term, for callers who keep an index.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce
from itertools import product
from operator import and_

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import row_key, unused

try:
    from re import _constants as sre, _parser as sre_parse
except ImportError:  # before Python 3.11
    import sre_constants as sre
    import sre_parse

MAX_STRINGS = 64


@dataclass(frozen=True)
class Rule:
    """``group`` of a match must have ``least`` characters, else the match is dropped (its text stays consumed)."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 0


#: The three base kinds.
BASE = (
    Rule("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20),
    Rule("hex", r"[0-9a-f]+", 0, 24),
)
_KEY = "[A-Z ]*PRIVATE KEY(?: [A-Z]+)?-----"
#: Public shapes of other credentials, added to the base kinds.
MORE = (
    # up to the END line, or the end of the text where there is none
    Rule("private_key", f"-----BEGIN {_KEY}(?:(?s:.*?)-----END {_KEY}|(?s:.*))"),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("google", r"AIza[0-9A-Za-z_-]{35}"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{10,}\.eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}"),
)
RULES = BASE + MORE


def required(pattern: str) -> list[set[str]]:
    """Clauses of lower-case strings: every match holds, for each clause, one of its strings. Only clauses whose strings
    all have three characters or more are kept; none: the rule demands no trigram."""
    clauses: list[set[str]] = []

    def close(run: set[str]) -> None:
        if run and all(len(s) >= 3 for s in run):
            # a string that holds another one adds nothing
            clauses.append({s for s in run if not any(o != s and o in s for o in run)})

    def exact(tree) -> set[str] | None:
        """All strings that the tree matches, if these are few."""
        run = {""}
        for op, arg in tree:
            if op is sre.LITERAL:
                found: set[str] | None = {chr(arg).lower()}
            elif op is sre.IN and all(o is sre.LITERAL for o, _ in arg):
                found = {chr(a).lower() for _, a in arg}
            elif op is sre.SUBPATTERN:
                found = exact(arg[-1])
            elif op is sre.BRANCH:
                parts = [exact(t) for t in arg[1]]
                found = set().union(*parts) if all(p is not None for p in parts) else None
            elif op in (sre.MAX_REPEAT, sre.MIN_REPEAT) and arg[1] is not sre.MAXREPEAT and arg[1] <= 4:
                one = exact(arg[2])
                found = {"".join(p) for k in range(arg[0], arg[1] + 1) for p in product(one, repeat=k)} if one else None
            else:
                found = None
            if found is None or len(run) * len(found) > MAX_STRINGS:
                return None
            run = {a + b for a, b in product(run, found)}
        return run

    def walk(tree) -> None:
        run = {""}
        for item in tree:
            found = exact([item])
            if found is not None and len(run) * len(found) <= MAX_STRINGS:
                run = {a + b for a, b in product(run, found)}
                continue
            close(run)
            run = {""} if found is None or len(found) > MAX_STRINGS else found
            op, arg = item
            if found is None and op is sre.SUBPATTERN:
                walk(arg[-1])
            elif found is None and op in (sre.MAX_REPEAT, sre.MIN_REPEAT) and arg[0] > 0:
                walk(arg[2])
        close(run)

    walk(sre_parse.parse(pattern))
    return clauses


def trigrams(text: str) -> set[str]:
    return {text[k : k + 3] for k in range(len(text) - 2)}


def queries(rules: tuple[Rule, ...]) -> list[tuple[str, int, int, str]]:
    """Rows (kind, clause, string number, trigram) of the Boolean queries of all rules that demand trigrams."""
    out = []
    for rule in rules:
        for c, clause in enumerate(required(rule.pattern)):
            for a, text in enumerate(sorted(clause)):
                out += [(rule.kind, c, a, t) for t in sorted(trigrams(text))]
    return out


def posted(low: Column, terms: list[str]) -> Column:
    """The postings of one document: those of ``terms`` that its lower-case text holds."""
    return F.array_compact(F.array(*(F.when(F.contains(low, F.lit(t)), F.lit(t)) for t in terms))) if terms else F.array().cast("array<string>")


def postings(docs: DataFrame, terms: list[str], text: str = "text") -> DataFrame:
    """The inverted index over ``terms``: one row ``term, key`` for each text and term that it holds, case folded."""
    key, low = unused(docs, "key", "low")
    keyed = docs.select(row_key(docs, text).alias(key), F.lower(F.coalesce(docs[text], F.lit(""))).alias(low))
    return keyed.select(F.explode(posted(F.col(low), terms)).alias("term"), F.col(key).alias("key")).distinct()


def satisfied(held: Column, rule: Rule) -> Column:
    """Whether a document's postings satisfy the rule's Boolean query: for each clause, all trigrams of one string."""
    out = F.lit(True)
    for clause in required(rule.pattern):
        one = F.lit(False)
        for text in sorted(clause):
            one = one | reduce(and_, (F.array_contains(held, t) for t in sorted(trigrams(text))))
        out = out & one
    return out


def _java(rule: Rule) -> str:
    """A rule without a group to check that ends in a run of one class can ask for the run's length at once: no shorter
    match can hide a longer one, as runs are maximal."""
    if rule.group == 0 and rule.least and (m := re.fullmatch(r"([A-Za-z0-9]*)(\[[^\]]+\])\+", rule.pattern)):
        return f"{m[1]}{m[2]}{{{rule.least - len(m[1])},}}"
    return rule.pattern


def spans(docs: DataFrame, rules: tuple[Rule, ...] = RULES, text: str = "text") -> DataFrame:
    """``key, kind, place, start, end``: every span of every text (``place``: the rule's number), in code points, end
    exclusive, leftmost non-overlapping for each kind. ``key`` is ``row_key`` of the row. Texts are read once and stay
    where they are; what is shuffled is a line of numbers for each match."""
    terms = sorted({r[3] for r in queries(rules)})
    both = docs.select(row_key(docs, text).alias("key"), docs[text].alias("body")).where(F.col("body").isNotNull())
    both = both.withColumn("low", F.lower("body")).withColumn("held", posted(F.col("low"), terms))

    def scanned(place: int, rule: Rule) -> Column:
        pattern = _java(rule)
        whole = F.regexp_extract_all("body", F.lit(pattern), F.lit(0))
        checked = F.transform(F.regexp_extract_all("body", F.lit(pattern), F.lit(rule.group)), F.length) if rule.group else F.transform(whole, F.length)
        gaps = F.transform(F.split("body", pattern, -1), F.length)
        rows = F.arrays_zip(F.slice(gaps, F.lit(1), F.size(whole)).alias("gap"), F.transform(whole, F.length).alias("size"), checked.alias("checked"))
        hit = F.struct(F.lit(place).alias("place"), rows.alias("rows"))
        return F.when(satisfied(F.col("held"), rule) & F.rlike("body", F.lit(pattern)), hit)

    hits = F.array_compact(F.array(*(scanned(k, r) for k, r in enumerate(rules))))
    each = both.select("key", F.explode(hits).alias("hit")).select("key", "hit.place", F.posexplode("hit.rows").alias("n", "row"))
    # equal rows share a key and give equal lines here
    each = each.select("key", "place", "n", "row.gap", "row.size", "row.checked").distinct()
    run = Window.partitionBy("key", "place").orderBy("n")
    each = each.withColumn("end", F.sum(F.col("gap") + F.col("size")).over(run)).withColumn("start", F.col("end") - F.col("size"))
    least = F.array(*(F.lit(r.least) for r in rules))
    kind = F.array(*(F.lit(r.kind) for r in rules))
    each = each.where(F.col("checked") >= F.element_at(least, F.col("place") + 1))
    return each.select("key", F.element_at(kind, F.col("place") + 1).alias("kind"), "place", "start", "end")


def scan(docs: DataFrame, rules: tuple[Rule, ...] = RULES, keep: list[str] | None = None, text: str = "text") -> DataFrame:
    """``keep`` columns (default: doc_id) with n_<kind> for the base kinds, base_spans and spans (``kind:start:end``,
    comma-joined, by start and then rule order). Null and empty texts have none; repeated rows are repeated."""
    line = F.concat_ws(":", "kind", F.col("start").cast("string"), F.col("end").cast("string"))
    base = F.col("place") < len(BASE)
    item = F.struct("start", "place", line.alias("line"))
    found = spans(docs, rules, text).groupBy("key").agg(
        *(F.sum((F.col("kind") == r.kind).cast("long")).alias(f"n_{r.kind}") for r in BASE),
        F.sort_array(F.collect_list(F.when(base, item))).alias("base_items"),
        F.sort_array(F.collect_list(item)).alias("items"),
    )
    join = lambda c: F.array_join(F.transform(c, lambda x: x["line"]), ",")
    names = keep or ["doc_id"]
    row, key, base_lines, lines, *counts = unused(docs, "row_key", "of_row", "base_lines", "lines", *(f"count_{r.kind}" for r in BASE))
    found = found.select(F.col("key").alias(key), join("base_items").alias(base_lines), join("items").alias(lines), *(F.col(f"n_{r.kind}").alias(c) for r, c in zip(BASE, counts)))
    rows = docs.select(*(docs[k] for k in names), row_key(docs, text).alias(row))
    out = rows.join(found, F.col(row) == F.col(key), "left")
    return out.select(
        *names,
        *(F.coalesce(c, F.lit(0)).cast("long").alias(f"n_{r.kind}") for r, c in zip(BASE, counts)),
        F.coalesce(base_lines, F.lit("")).alias("base_spans"),
        F.coalesce(lines, F.lit("")).alias("spans"),
    )


def redact(docs: DataFrame, mask: str, rules: tuple[Rule, ...] = RULES, text: str = "text") -> DataFrame:
    """``docs`` with every span of its texts replaced by ``mask``; overlapping and touching spans give one mask. Rows,
    columns and texts without spans stay as they are."""
    found = spans(docs, rules, text)
    seen = F.max("end").over(Window.partitionBy("key").orderBy("start", "end").rowsBetween(Window.unboundedPreceding, -1))
    merged = found.withColumn("new", (F.coalesce(seen, F.lit(-1)) < F.col("start")).cast("int"))
    merged = merged.withColumn("run", F.sum("new").over(Window.partitionBy("key").orderBy("start", "end").rowsBetween(Window.unboundedPreceding, 0)))
    merged = merged.groupBy("key", "run").agg(F.min("start").alias("start"), F.max("end").alias("end"))
    # what is kept before each run begins at the last run's end
    last = F.coalesce(F.lag("end").over(Window.partitionBy("key").orderBy("start")), F.lit(0))
    row, key, parts = unused(docs, "row_key", "of_row", "cuts")
    cuts = merged.withColumn("from", last).groupBy("key").agg(F.array_sort(F.collect_list(F.struct("from", "start", "end"))).alias(parts))
    both = docs.withColumn(row, row_key(docs, text)).join(cuts.withColumnRenamed("key", key), F.col(row) == F.col(key), "left")
    body = F.col(text)
    kept = F.transform(parts, lambda c: F.substring(body, c["from"].cast("int") + 1, (c["start"] - c["from"]).cast("int")))
    tail = F.substring(body, F.element_at(parts, -1)["end"].cast("int") + 1, F.length(body))
    masked = F.concat(F.array_join(F.concat(kept, F.array(F.lit(""))), mask), tail)
    done = both.withColumn(text, F.when(F.col(parts).isNull(), body).otherwise(masked))
    return done.select(*docs.columns)
