"""DuckDB twins of the string sets, query sets and counters."""

from __future__ import annotations

STRINGS = {
    "film": "SELECT concat_ws(' ', p_name, p_type, p_brand) AS s FROM part",
    "biblio": "SELECT s FROM (SELECT regexp_extract(html, '<title>([^<]*)</title>', 1) AS s FROM pages) WHERE length(s) > 0",
    "ency": "SELECT s FROM (SELECT trim(unnest(regexp_split_to_array(text, '[.\\n]+'))) AS s FROM documents) WHERE length(s) >= 1",
    "dna": "SELECT array_to_string(list_transform(range(1, length(part) + 1), lambda k: substr('ACGT', 1 + unicode(substr(part, k, 1)) % 4, 1)), '') AS s"
    " FROM (SELECT substr(text, 225 * c + 1, 225) AS part FROM (SELECT text, unnest(range(0, (length(text) + 224) // 225)) AS c FROM documents))",
}


def number(text: str, at: int, digits: int = 4) -> str:
    """A whole number from hex digits of an md5."""
    return f"CAST('0x' || substr(md5({text}), {at}, {digits}) AS INTEGER)"


def substring_queries(role: str, percent: float, shortest: int = 4, longest: int = 20) -> str:
    bound = int(round(65536 * percent / 100))
    n = f"least(length(s), {shortest} + {number('s', 9)} % {longest - shortest + 1})"
    return (
        f"SELECT DISTINCT substr(s, 1 + {number('s', 13)} % (length(s) - {n} + 1), {n}) AS q FROM (SELECT DISTINCT s FROM ({STRINGS[role]}))"
        f" WHERE length(s) >= {shortest} AND {number('s', 1)} < {bound}"
    )


MENTIONS = """SELECT DISTINCT q FROM (
    SELECT unnest(w) AS q FROM words
    UNION ALL SELECT unnest(list_transform(range(1, len(w)), lambda k: w[k] || ' ' || w[k + 1])) FROM words
) WHERE length(q) BETWEEN 2 AND 20"""
WORDS = "words AS (SELECT list_filter(string_split_regex(regexp_replace(text, '[.,\\n]+', ' ', 'g'), ' +'), lambda x: length(x) > 0) AS w FROM benchmark)"


def mention_queries(percent: float = 100) -> str:
    return f"WITH {WORDS} SELECT q FROM ({MENTIONS}) WHERE {number('q', 1)} < {int(round(65536 * percent / 100))}"


def queries(role: str, percent: float) -> str:
    return mention_queries(percent) if role == "ency" else substring_queries(role, percent)


def by_definition(strings: str, asked: str, cap: int) -> str:
    """Counts from edit distances to enumerated substrings; for plain Latin letters, as distances are over bytes."""
    return f"""
    WITH str AS (SELECT s, count(*) AS w FROM ({strings}) GROUP BY s), qry AS ({asked}),
    pairs AS (
        SELECT q, s, any_value(w) AS w, min(levenshtein(q, substr(s, a, k))) AS d
        FROM str, qry, unnest(range(1, length(s) + 1)) t(a), unnest(range(greatest(1, length(q) - {cap}), length(q) + {cap} + 1)) u(k)
        WHERE a + k - 1 <= length(s) GROUP BY q, s
    )
    SELECT q AS key, CAST(delta AS INTEGER) AS delta, CAST(coalesce(sum(w) FILTER (WHERE d <= delta), 0) AS BIGINT) AS c
    FROM (SELECT q, unnest(range(0, {cap + 1})) AS delta FROM qry) LEFT JOIN pairs USING (q) GROUP BY q, delta
    """


def walk(strings: str, asked: str, cap: int) -> str:
    """Common table expressions: ``str``, ``qry``, ``pre`` (prefixes) and ``walk``, a row of the distance table for every
    (prefix, string), made from the parent's row. Columns whose values are within the cap are exact."""
    return f"""
    str AS (SELECT s, count(*) AS w, length(s) AS n FROM ({strings}) GROUP BY s), qry AS ({asked}),
    pre AS (SELECT DISTINCT substr(q, 1, k) AS p, CAST(k AS INTEGER) AS depth, substr(q, 1, k - 1) AS parent, substr(q, k, 1) AS ch
            FROM qry, unnest(range(1, length(q) + 1)) t(k)),
    walk AS (
        SELECT '' AS p, 0 AS depth, s, w, n, list_transform(range(0, n + 1), lambda x: CAST(0 AS BIGINT)) AS cells FROM str
        UNION ALL
        SELECT p, depth, s, w, n,
               [CAST(depth AS BIGINT)] || list_transform(range(1, n + 1), lambda j: least(depth + j,
                   list_min(list_transform(range(0, least({cap}, j - 1) + 1), lambda k: u[j - k] + k)))) AS cells
        FROM (
            SELECT pre.p AS p, pre.depth AS depth, walk.s AS s, walk.w AS w, walk.n AS n,
                   list_transform(range(1, walk.n + 1), lambda j: least(walk.cells[j + 1] + 1,
                       walk.cells[j] + CASE WHEN substr(walk.s, j, 1) = pre.ch THEN 0 ELSE 1 END)) AS u
            FROM walk JOIN pre ON pre.parent = walk.p AND pre.depth = walk.depth + 1
        )
    )"""


def by_recurrence(strings: str, asked: str, cap: int, mode: str = "base") -> str:
    """Counts of queries or of all prefixes from the recurrence, over code points."""
    keys = "SELECT q AS key FROM qry" if mode == "base" else "SELECT DISTINCT p AS key FROM pre"
    return f"""
    WITH RECURSIVE {walk(strings, asked, cap)},
    near AS (SELECT p AS key, w, list_min(cells[2:]) AS d FROM walk WHERE depth > 0)
    SELECT key, CAST(delta AS INTEGER) AS delta, CAST(coalesce(sum(w) FILTER (WHERE d <= delta), 0) AS BIGINT) AS c
    FROM (SELECT key, unnest(range(0, {cap + 1})) AS delta FROM ({keys})) LEFT JOIN near USING (key) GROUP BY key, delta
    """


def spans(strings: str, asked: str, cap: int) -> str:
    """Common table expressions up to ``spans``: the columns ``js..je`` that row ``depth`` of the capped table of (q, s) fills."""
    return f"""
    WITH RECURSIVE {walk(strings, asked, cap)},
    low AS (SELECT pre.p AS p, pre.depth AS depth, s, n, list_filter(range(1, n + 1), lambda j: cells[j + 1] <= {cap}) AS low_at
            FROM pre JOIN walk ON pre.parent = walk.p AND walk.depth = pre.depth - 1),
    wide AS (SELECT p, depth, s, CASE WHEN depth <= {cap + 1} THEN 1 ELSE low_at[1] + 1 END AS js, CASE WHEN depth <= {cap + 1} THEN n ELSE least(low_at[-1] + 1, n) END AS je FROM low),
    spans AS (SELECT q, s, depth, js, je FROM qry JOIN wide ON starts_with(q, p) WHERE js <= je)"""


def forms(asked: str) -> str:
    """``q, form``: every query after at most one edit, in which a new character is the wildcard."""
    return f"""
    WITH qry AS (SELECT q, replace(q, '?', chr(57344)) AS x FROM ({asked}))
    SELECT q, x AS form FROM qry
    UNION SELECT q, substr(x, 1, k - 1) || e || substr(x, k + 1) FROM qry, unnest(range(1, length(x) + 1)) t(k), (VALUES (''), ('?')) u(e)
    UNION SELECT q, substr(x, 1, k) || '?' || substr(x, k + 1) FROM qry, unnest(range(0, length(x) + 1)) t(k)
    """


def minimal_forms(asked: str) -> str:
    """``q, form``: the forms in which no other form of the query lies, its wildcards standing for any character."""
    fits = "list_bool_and(list_transform(range(1, length(b.form) + 1), lambda k: substr(b.form, k, 1) IN ('?', substr(a.form, shift + k - 1, 1))))"
    return f"""
    WITH forms AS ({forms(asked)})
    SELECT q, form FROM forms EXCEPT
    SELECT a.q, a.form FROM forms a JOIN forms b ON a.q = b.q AND a.form <> b.form AND length(b.form) <= length(a.form),
        unnest(range(1, length(a.form) - length(b.form) + 2)) t(shift) WHERE coalesce({fits}, true)
    """


def pruned_cells(strings: str, asked: str, cap: int) -> str:
    """Cells filled and pairs visited by interval: a row beyond ``cap + 1`` spans the columns one right of the first and of
    the last value within the cap in the row before. ``trie`` and ``sorted`` fill a row for each prefix, ``prune_only``
    one for each prefix of each key."""
    return f"""
    WITH RECURSIVE {walk(strings, asked, cap)},
    low AS (SELECT pre.p AS p, pre.depth AS depth, w, n, list_filter(range(1, n + 1), lambda j: cells[j + 1] <= {cap}) AS low_at
            FROM pre JOIN walk ON pre.parent = walk.p AND walk.depth = pre.depth - 1),
    wide AS (SELECT p, w, CASE WHEN depth <= {cap + 1} THEN n WHEN len(low_at) = 0 THEN 0 ELSE greatest(least(low_at[-1] + 1, n) - low_at[1], 0) END AS width FROM low),
    a_prefix AS (SELECT p, CAST(sum(w * width) AS BIGINT) AS cells, CAST(sum(w) FILTER (WHERE width > 0) AS BIGINT) AS visited FROM wide GROUP BY p),
    keys AS (SELECT 'base' AS mode, q AS key FROM qry UNION ALL SELECT 'prefix', p FROM pre)
    SELECT m AS method, mode, CAST(sum(cells) AS BIGINT) AS cells, CAST(sum(visited) AS BIGINT) AS visited
    FROM a_prefix, (VALUES ('trie'), ('sorted')) t(m), (VALUES ('base'), ('prefix')) u(mode) GROUP BY m, mode
    UNION ALL
    SELECT 'prune_only', mode, CAST(sum(cells) AS BIGINT), CAST(sum(visited) AS BIGINT) FROM keys JOIN a_prefix ON starts_with(key, p) GROUP BY mode
    """


def filtered(strings: str, asked: str, cap: int, gram: int = 2) -> str:
    """(key, string) pairs that the gram and the piece filter leave and drop. Keys that a filter can't judge are apart."""
    n = cap + 1
    piece = " OR ".join(f"contains(s, substr(q, {k} * length(q) // {n} + 1, {k + 1} * length(q) // {n} - {k} * length(q) // {n}))" for k in range(n))
    return f"""
    WITH str AS ({strings}), qry AS ({asked}), paired AS (
        SELECT length(q) - {gram - 1} - {gram * cap} AS need, length(q) AS m, {piece} AS kept,
               len(list_filter(range(1, length(q) - {gram - 2}), lambda a: contains(s, substr(q, a, {gram})))) AS have FROM str, qry
    )
    SELECT 'gram' AS method, count(*) FILTER (WHERE need > 0 AND have >= need) AS verified, count(*) FILTER (WHERE need > 0 AND have < need) AS pruned FROM paired
    UNION ALL SELECT 'piece', count(*) FILTER (WHERE m >= {n} AND kept), count(*) FILTER (WHERE m >= {n} AND NOT kept) FROM paired
    """
