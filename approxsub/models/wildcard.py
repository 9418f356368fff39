"""Summary estimator: counts of short grams with wildcards, minimal base forms of a query, and their union.

A base form of (q, delta) is q after at most delta edits, where an inserted or substituted character is the wildcard
``?`` (any one character). A question mark of the query or of a string is written as ``LITERAL`` in forms and grams, so the
two are never taken for each other. A string matches (q, delta) exactly if it holds one of the minimal forms, those that contain
no other form.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.kernel import Strings

WILD, LITERAL = "?", "\ue000"
MAX_FORMS = 100_000
MAX_GRAMS = 2_000_000
#: Characters whose grams are marked at once (few, so that arrays stay in the cache and their memory is used again), entries of a table of (string, gram) pairs, and grams of a task that are joined again.
SLICE, TABLE, MERGE = 1 << 17, 1 << 21, 1 << 20
#: (string, gram) pairs that a block's numbers can tell apart.
PAIRS = 1 << 62


def base_forms(q: str, delta: int, limit: int = MAX_FORMS) -> set[str]:
    """All base forms."""
    if not q:
        raise ValueError("a query must have a character at least")
    q = q.replace(WILD, LITERAL)
    forms = last = {q}
    for _ in range(delta):
        new: set[str] = set()
        for f in last:
            for k in range(len(f)):
                new.add(f[:k] + f[k + 1 :])
                new.add(f[:k] + WILD + f[k + 1 :])
            for k in range(len(f) + 1):
                new.add(f[:k] + WILD + f[k:])
            if len(new) + len(forms) > 4 * limit:
                raise ValueError(f"over {limit} base forms")
        last = new - forms
        forms = forms | new
    if len(forms) > limit:
        raise ValueError(f"{len(forms)} base forms; {limit} are supported")
    return forms


def minimal_forms(q: str, delta: int, limit: int = MAX_FORMS) -> set[str]:
    """Forms that hold no other form: none whose every string holds another form as well."""
    forms = base_forms(q, delta, limit)

    n = len(q)

    def weaker(f: str):
        """Substrings of ``f``, shortest first, with some of their characters made wildcards. A form that is k shorter
        than q has spent k edits on that, so it has at most ``delta - k`` wildcards."""
        for size in range(max(0, n - delta), len(f) + 1):
            most = delta - max(0, n - size)
            for a in range(len(f) - size + 1):
                part = f[a : a + size]
                has = part.count(WILD)
                for more in range(most - has + 1):
                    for at in combinations([k for k, c in enumerate(part) if c != WILD], more):
                        made = list(part)
                        for k in at:
                            made[k] = WILD
                        yield "".join(made)

    return {f for f in forms if not any(w != f and w in forms for w in weaker(f))}


def form_pattern(form: str) -> str:
    """A regular expression that a string holds exactly if it holds the form."""
    return "(?s)" + "".join("." if c == WILD else re.escape(c.replace(LITERAL, WILD)) for c in form)


def wildcard_predicate(s: Column, form: str) -> Column:
    """A form as a LIKE test, which stays in generated code."""
    body = "".join("_" if c == WILD else WILD if c == LITERAL else "\\" + c if c in "%_\\" else c for c in form)
    return s.like(f"%{body}%")


def gram_table(strings: DataFrame, *, n_max: int, cap: int, sig: int = 32, min_count: int = 1) -> DataFrame:
    """``g, wild, c, sig``: for every gram of up to ``n_max`` characters with up to ``cap`` wildcards, how many strings
    hold it, and ``sig`` least hashes of the strings' numbers. Rows are strings; equal strings count each.

    The grams of a string are made distinct before the shuffle; a frequent gram is combined in each task first.
    """
    masks = [(n, set(w)) for n in range(1, n_max + 1) for k in range(0, min(cap, n) + 1) for w in combinations(range(n), k)]
    rows = strings.where(F.col("s").isNotNull() & (F.length("s") > 0)).select(F.monotonically_increasing_id().alias("sid"), F.split(F.translate("s", WILD, LITERAL), "").alias("l"))

    def grams(n: int, wild: set[int]) -> Column:
        at = F.sequence(F.lit(1), F.size("l") - n + 1)
        piece = lambda k: F.concat(*(F.lit(WILD) if j in wild else F.element_at("l", k + j) for j in range(n)))
        return F.when(F.size("l") >= n, F.array_distinct(F.transform(at, piece))).otherwise(F.array().cast("array<string>"))

    each = rows.select("sid", F.explode(F.array_distinct(F.flatten(F.array(*(grams(n, w) for n, w in masks))))).alias("g"))
    least = [F.min(F.xxhash64("sid", F.lit(k))).alias(f"h{k}") for k in range(sig)]
    made = each.groupBy("g").agg(F.count("*").alias("c"), *least).where(F.col("c") >= min_count)
    wild = F.length("g") - F.length(F.replace("g", F.lit(WILD), F.lit("")))
    return made.select("g", wild.alias("wild"), "c", F.array(*(f"h{k}" for k in range(sig))).alias("sig") if sig else F.array().cast("array<bigint>").alias("sig"))


def gram_counts(strings: DataFrame, *, n_max: int = 3, cap: int, min_count: int = 1) -> DataFrame:
    """``g, c`` of ``gram_table``. Equal strings are joined first and count each; tasks mark the grams of a block of strings in
    numpy and send sums, not a row for each string and gram. Grams of up to 3 characters, whose codes fit one number."""
    if not 1 <= n_max <= 3:
        raise ValueError(f"grams of 1 to 3 characters, not {n_max}")
    masks = [(n, w) for n in range(1, n_max + 1) for k in range(0, min(cap, n) + 1) for w in combinations(range(n), k)]
    rows = strings.where(F.col("s").isNotNull() & (F.length("s") > 0)).groupBy(F.translate("s", WILD, LITERAL).alias("s")).agg(F.count("*").alias("weight"))
    made = rows.mapInArrow(lambda batches: _summed(batches, n_max, masks), "g string, c long")
    return made.groupBy("g").agg(F.sum("c").alias("c")).where(F.col("c") >= min_count)


def _summed(batches: Iterator[pa.RecordBatch], n_max: int, masks: list[tuple[int, tuple[int, ...]]]) -> Iterator[pa.RecordBatch]:
    """A task's grams with the strings (by weight) that hold each."""
    held: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {n: [] for n in range(1, n_max + 1)}
    for batch in batches:
        texts, weights = batch.column(0).to_pylist(), batch.column(1).to_pylist()
        ends = np.cumsum([len(t) for t in texts])
        edge = np.unique([0, *(np.searchsorted(ends, np.arange(SLICE, ends[-1], SLICE)) + 1), len(texts)]).tolist() if texts else []
        for lo, hi in zip(edge, edge[1:]):
            block = Strings.of(texts[lo:hi], weights[lo:hi])
            letters, place = _letters(block.flat[: int(block.n.sum())])
            for n, own in held.items():
                own += [_marked(block, letters, place, n, w) for m, w in masks if m == n]
                if sum(len(k) for k, _ in own) > MERGE:
                    own[:] = [_merged(own)]
    for n, own in held.items():
        code, c = _merged(own) if own else (np.empty(0, np.int64), np.empty(0, np.int64))
        letters = np.stack([code >> 21 * (n - 1 - j) & 0x1FFFFF for j in range(n)], 1).astype("<u4")
        for lo in range(0, len(c), MERGE):
            text = letters[lo : lo + MERGE].tobytes().decode("utf-32-le")
            names = [text[k : k + n] for k in range(0, len(text), n)]
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(c[lo : lo + MERGE])], names=["g", "c"])


def _letters(flat: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct characters in order, and each character's place among them."""
    seen = np.zeros(int(flat.max(initial=0)) + 1, np.int64)
    seen[flat] = 1
    letters = np.flatnonzero(seen)
    seen[letters] = np.arange(len(letters))
    return letters, seen[flat]


def _marked(block: Strings, letters: np.ndarray, place: np.ndarray, n: int, wild: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
    """The grams of one length and mask as numbers of 21 bits a character, and the strings (by weight) that hold each.
    ``place``: each character's place among the block's ``letters``."""
    base, half = len(letters), len(block.n) // 2
    if half and len(block.n) * base**n >= PAIRS:
        # so many letters that the numbers of (string, gram) pairs would not fit
        cut = int(block.n[:half].sum())
        parts = ((slice(None, half), place[:cut]), (slice(half, None), place[cut:]))
        return _merged([_marked(Strings(block.flat, block.at[k], block.n[k], block.weight[k]), letters, p, n, wild) for k, p in parts])
    if len(wild) == n:
        own = int(block.weight[block.n >= n].sum())
        return np.array([sum(ord(WILD) << 21 * j for j in range(n))] * bool(own), np.int64), np.array([own] * bool(own), np.int64)
    kinds, end = base ** (n - len(wild)), len(place) - n + 1
    sid = np.repeat(np.arange(len(block.n)), block.n)
    inside = sid[: max(end, 0)] == sid[n - 1 :]
    key = np.zeros(max(end, 0), np.int64)
    for j in range(n):
        if j not in wild:
            key *= base
            key += place[j : j + len(key)]
    sid, key = sid[: len(key)][inside], key[inside]
    step = TABLE // kinds
    if step >= 64:
        # of a string's equal grams the one stays whose number was written last, so that no table is cleared or gone through
        sums, table, edge = np.zeros(kinds), np.empty(TABLE, np.int32), np.searchsorted(sid, np.arange(0, len(block.n) + step, step)).tolist()
        for k, (lo, hi) in enumerate(zip(edge, edge[1:])):
            number = np.arange(hi - lo, dtype=np.int32)
            pair = (sid[lo:hi] - k * step) * kinds
            pair += key[lo:hi]
            table[pair] = number
            last = np.flatnonzero(table.take(pair) == number) + lo
            # weights are counts of rows, which doubles hold exactly
            sums += np.bincount(key.take(last), block.weight.take(sid.take(last)), kinds)
    else:
        pair = sid * kinds + key
        pair = np.sort(pair.astype(np.int32) if len(block.n) * kinds < 1 << 31 else pair)
        pair = pair[np.append(True, pair[1:] != pair[:-1])] if len(pair) else pair
        sid = pair // kinds
        key = pair - sid * kinds
        if kinds > 4 * len(key) + 1:
            held, key = np.unique(key, return_inverse=True)
            return _codes(held.astype(np.int64), letters, n, wild), np.bincount(key, block.weight[sid], len(held)).astype(np.int64)
        sums = np.bincount(key, block.weight[sid], kinds)
    held = np.flatnonzero(sums)
    return _codes(held, letters, n, wild), sums[held].astype(np.int64)


def _codes(rest: np.ndarray, letters: np.ndarray, n: int, wild: tuple[int, ...]) -> np.ndarray:
    """The grams' numbers of 21 bits a character from their places in the alphabet."""
    base, code = len(letters), np.zeros(len(rest), np.int64)
    for j in reversed(range(n)):
        if j in wild:
            letter = np.full(len(rest), ord(WILD), np.int64)
        else:
            letter, rest = letters[rest % base].astype(np.int64), rest // base
        code |= letter << 21 * (n - 1 - j)
    return code


def _merged(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    code, back = np.unique(np.concatenate([k for k, _ in parts]), return_inverse=True)
    return code, np.bincount(back, np.concatenate([c for _, c in parts]), len(code)).astype(np.int64)


@dataclass
class WildcardEstimator:
    """A gram table at the driver, bounded by ``MAX_GRAMS`` (the rarest go first), with the number of strings."""

    cap: int
    n_max: int = 4
    sig: int = 32
    min_count: int = 2
    total: int = 0
    count: dict[str, int] | None = None
    signature: dict[str, np.ndarray] | None = None

    def fit(self, strings: DataFrame) -> WildcardEstimator:
        table = gram_table(strings, n_max=self.n_max, cap=self.cap, sig=self.sig, min_count=self.min_count)
        rows = table.orderBy(F.desc("c"), "g").limit(MAX_GRAMS).toPandas()
        self.total = strings.where(F.col("s").isNotNull() & (F.length("s") > 0)).count()
        self.count = dict(zip(rows["g"], rows["c"].astype(int)))
        self.signature = {g: np.array(s, np.int64) for g, s in zip(rows["g"], rows["sig"])}
        return self

    def fitted_bytes(self, strings: DataFrame) -> int:
        """What ``size_bytes`` is after ``fit``, without signatures, whose values do not matter for it."""
        kept = gram_counts(strings, n_max=self.n_max, cap=self.cap, min_count=self.min_count).orderBy(F.desc("c"), "g").limit(MAX_GRAMS)
        return int(kept.agg(F.coalesce(F.sum(F.octet_length("g") + 8 + 8 * self.sig), F.lit(0))).first()[0])

    def size_bytes(self) -> int:
        return sum(len(g.encode()) + 8 + 8 * self.sig for g in self.count)

    def _one(self, form: str) -> tuple[float, np.ndarray]:
        """Estimated strings that hold a form, and a signature. Long forms: a chain of overlapping stored grams, each
        next one given the part that it shares with the one before."""
        if not form.strip(WILD):
            form = form[: self.n_max] or WILD
            if form not in self.count and len(form) >= 1:
                return float(self.total), np.full(self.sig, np.iinfo(np.int64).max)
        floor = self.min_count / 2
        if len(form) <= self.n_max:
            return float(self.count.get(form, floor)), self.signature.get(form, np.full(self.sig, np.iinfo(np.int64).max))
        n = self.n_max
        parts = [form[k : k + n] for k in range(len(form) - n + 1)]
        sizes = [float(self.count.get(p, floor)) for p in parts]
        value = sizes[0]
        for k in range(1, len(parts)):
            shared = parts[k][:-1]
            value *= min(1.0, sizes[k] / max(float(self.count.get(shared, self.total if not shared.strip(WILD) else floor)), floor))
        sigs = [self.signature[p] for p in parts if p in self.signature]
        # the strings that hold all parts are among those that hold the rarest
        rarest = int(np.argmin(sizes))
        sig = self.signature.get(parts[rarest], sigs[0] if sigs else np.full(self.sig, np.iinfo(np.int64).max))
        return min(value, min(sizes)), sig

    def estimate_one(self, q: str, delta: int) -> float:
        forms = minimal_forms(q, delta)
        if "" in forms or delta >= len(q):
            return float(self.total)
        found = [self._one(f) for f in forms]
        sizes = np.array([v for v, _ in found])
        upper = min(float(sizes.sum()), float(self.total))
        lower = float(sizes.max())
        if self.sig == 0 or len(found) == 1:
            return float(np.clip(upper, lower, upper))
        sigs = np.stack([s for _, s in found])
        union = sigs.min(0)
        top = np.argsort(-sizes)[: min(4, len(sizes))]
        guesses = []
        for k in top:
            share = float((sigs[k] == union).mean())
            if share > 0:
                guesses.append(sizes[k] / share)
        value = float(np.mean(guesses)) if guesses else upper
        return float(np.clip(value, lower, max(upper, lower)))

    def estimate(self, queries: list[str], deltas: list[int]) -> np.ndarray:
        return np.array([self.estimate_one(q, d) for q, d in zip(queries, deltas)])


def exact_union(strings: DataFrame, q: str, delta: int) -> DataFrame:
    """Strings that hold a minimal form: the exact count of (q, delta), by patterns. An all-wildcard form asks for its
    length only. ``c`` is one row."""
    forms = minimal_forms(q, delta)
    held = F.lit(False)
    for f in sorted(forms):
        held = held | (F.col("s").rlike(form_pattern(f)) if f else F.col("s").isNotNull())
    return strings.where(held).agg(F.count("*").alias("c"))
