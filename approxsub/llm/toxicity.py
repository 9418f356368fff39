"""Toxicity scores: gradient-boosted trees over dense features of whole texts, with isotonic calibration.

Features: densities and strongest weights of a lexicon of word and word-stem hashes learnt from labelled rows, the same
after undoing common digit and symbol substitutions, nearness of lexicon hits to second-person words, and rates of
capitals, punctuation, digits inside words and repeated characters.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, IntegerType, LongType, StructField

from .common import LOWER, RangeHash, slabs, words
from .gbt import Forest, Isotonic, fit_forest, fit_isotonic
from .labelled import MAX_LABELLED, labelled_sample
from .textmap import map_text

#: Bytes that end a word here: all but letters, digits, bytes over 127 and the signs that stand in for letters.
BREAK = np.ones(256, bool)
BREAK[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256), *b"@$"]] = False

#: Signs commonly written for letters.
STANDS_FOR = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s"}
PLAIN = LOWER.copy()
for _sign, _letter in STANDS_FOR.items():
    PLAIN[ord(_sign)] = ord(_letter)

#: Second-person words of the four languages.
SECOND_PERSON = "you your yours yourself u ur du dich dir dein deine deiner ihr euch euer tu te toi ton ta tes vous votre vos tú tu ti usted ustedes vosotros su sus".split()

STEMS = (4, 5, 6)
NEAR = 5
MAX_LEXICON = 600
MIN_EVIDENCE = 28.0
FEATURES = ["log_words", "hits", "hit_rate", "weight_sum", "weight_max", "plain_hits", "plain_rate", "plain_weight_max", "near_you", "near_rate", "you_rate", "capital_rate", "capital_words", "punct_rate", "mark_rate", "symbol_rate", "digit_in_word", "repeat_rate"]
#: More or stronger lexicon hits never lower a score.
RISING = {"hits": 1, "hit_rate": 1, "weight_sum": 1, "weight_max": 1, "plain_hits": 1, "plain_rate": 1, "plain_weight_max": 1}


def word_hash(word: str) -> int:
    data = np.frombuffer(word.encode(), np.uint8)
    return int(RangeHash(data, LOWER)(np.array([0]), np.array([len(data)]))[0])


def units(hash_of: RangeHash, start: np.ndarray, end: np.ndarray) -> list[np.ndarray]:
    """Hashes of whole words, then of their first 4, 5 and 6 bytes; a stem is marked by its length, and a shorter word
    has stem hash 0."""
    out = [hash_of(start, end)]
    for size in STEMS:
        long = end - start > size
        h = hash_of(start, np.minimum(start + size, end)) ^ np.uint64(size * 0x9E3779B97F4A7C15 & (1 << 64) - 1)
        out.append(np.where(long, h, np.uint64(0)))
    return out


@dataclass
class Lexicon:
    """Sorted unit hashes (as unsigned 64-bit integers) and their weights."""

    unit: np.ndarray
    weight: np.ndarray

    def look(self, hashes: list[np.ndarray]) -> np.ndarray:
        """The greatest weight among a word's units; 0 where none is listed."""
        out = np.zeros(len(hashes[0]))
        if len(self.unit):
            for h in hashes:
                k = np.minimum(np.searchsorted(self.unit, h), len(self.unit) - 1)
                np.maximum(out, np.where(self.unit[k] == h, self.weight[k], 0), out=out)
        return out


def features(column: pa.Array, lexicon: Lexicon) -> np.ndarray:
    """One row of ``FEATURES`` for each text; an empty or null text has zeros."""
    you = np.sort(np.array([word_hash(w) for w in SECOND_PERSON], np.uint64))
    out = np.zeros((len(column), len(FEATURES)))
    for slab in slabs(column):
        data, offs = slab.data, slab.offs
        if not len(data):
            continue
        start, end, at = words(data, offs, BREAK)
        rows = len(offs) - 1
        seg = lambda flags: np.add.reduceat(np.append(flags, flags[:1] * 0), np.minimum(at[:-1], len(flags))) * (np.diff(at) > 0)
        byte = lambda flags: np.diff(np.concatenate(([0], np.cumsum(flags, dtype=np.int64)))[offs])
        n = np.diff(at).astype(float)
        size = np.diff(offs).astype(float)
        per_word, per_byte = 1 / np.maximum(n, 1), 1 / np.maximum(size, 1)
        low = RangeHash(data, LOWER)
        found = units(low, start, end)
        weight = lexicon.look(found)
        odd = ((data >= 48) & (data <= 57)) | (data == 64) | (data == 36)
        upper = (data >= 65) & (data <= 90)
        sums = lambda flags: np.concatenate(([0], np.cumsum(flags, dtype=np.int64)))
        odd_sum, upper_sum = sums(odd), sums(upper)
        odd_in = odd_sum[end] - odd_sum[start]
        mixed = (odd_in > 0) & (odd_in < end - start)
        plain = weight.copy()
        if mixed.any():
            changed = np.flatnonzero(mixed)
            plain[changed] = np.maximum(plain[changed], lexicon.look(units(RangeHash(data, PLAIN), start[changed], end[changed])))
        k = np.minimum(np.searchsorted(you, found[0]), len(you) - 1)
        second = you[k] == found[0]
        hit, plain_hit = weight > 0, plain > 0
        reach = np.concatenate((np.zeros(NEAR + 1, np.int64), np.cumsum(second), np.full(NEAR, second.sum())))
        near = hit & (reach[2 * NEAR + 1 :] - reach[: len(hit)] > 0) if len(hit) else hit
        capital = (upper_sum[end] - upper_sum[start] == end - start) & (end - start > 1)
        top = lambda w: np.maximum.reduceat(np.append(w, 0), np.minimum(at[:-1], len(w))) * (n > 0)
        same = np.zeros(len(data), bool)
        same[2:] = (data[2:] == data[1:-1]) & (data[1:-1] == data[:-2]) & ~BREAK[data[2:]]
        marks = (data == 33) | (data == 63)
        symbols = np.isin(data, np.frombuffer(b"#*$%&|<>@~^_=", np.uint8))
        punct = (data < 128) & BREAK[data] & ~np.isin(data, np.array([9, 10, 11, 12, 13, 32], np.uint8))
        hits, plain_hits, nears = seg(hit.astype(float)), seg(plain_hit.astype(float)), seg(near.astype(float))
        out[slab.lo : slab.hi] = np.stack([
            np.log1p(n), hits, hits * per_word, seg(weight), top(weight), plain_hits, plain_hits * per_word, top(plain),
            nears, nears * per_word, seg(second.astype(float)) * per_word, byte(upper) * per_byte,
            seg(capital.astype(float)) * per_word, byte(punct) * per_byte, byte(marks) * per_byte, byte(symbols) * per_byte,
            seg(mixed.astype(float)) * per_word, byte(same) * per_byte,
        ], 1) if rows else 0
    return out


def learn_lexicon(sample: DataFrame, limit: int = MAX_LEXICON) -> Lexicon:
    """Units that are far more frequent in toxic rows: a log-likelihood ratio of at least ``MIN_EVIDENCE`` over document
    counts, and toxic rows in at least four of five places. The ``limit`` best are kept. Counting runs in Spark."""

    def start():
        def run(col):
            out: list[np.ndarray] = [np.empty(0, np.uint64)] * len(col)
            for slab in slabs(col):
                first, end, at = words(slab.data, slab.offs, BREAK)
                found = units(RangeHash(slab.data, LOWER), first, end)
                for r in range(slab.hi - slab.lo):
                    own = np.unique(np.concatenate([u[at[r] : at[r + 1]] for u in found]))
                    out[slab.lo + r] = own[own != 0]
            offsets = np.concatenate(([0], np.cumsum([len(o) for o in out]))).astype(np.int32)
            flat = np.concatenate(out) if out else np.empty(0, np.uint64)
            return [pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat.view(np.int64)))]

        return run

    unit = map_text(sample, ["y"], [StructField("units", ArrayType(LongType(), False))], start)
    totals = sample.agg(F.count("*"), F.coalesce(F.sum("y"), F.lit(0))).first()
    rows, toxic = int(totals[0]), int(totals[1])
    if not 0 < toxic < rows:
        return Lexicon(np.empty(0, np.uint64), np.empty(0))
    rate = toxic / rows
    counts = unit.select("y", F.explode("units").alias("unit")).groupBy("unit").agg(F.sum("y").alias("t"), F.count("*").alias("d"))
    clean = F.col("d") - F.col("t")
    part = lambda n, share: F.when(n > 0, n * F.log(n / (F.col("d") * share))).otherwise(0.0)
    evidence = 2 * (part(F.col("t"), rate) + part(clean, 1 - rate))
    listed = (
        counts.where(F.col("t") >= 0.8 * F.col("d"))
        .withColumn("evidence", evidence)
        .where(F.col("evidence") >= MIN_EVIDENCE)
        .orderBy(F.desc("evidence"), "unit")
        .limit(limit)
        .collect()
    )
    unit_hash = np.array([r["unit"] for r in listed], np.int64).view(np.uint64)
    weight = np.array([np.log((r["t"] + 0.5) / toxic) - np.log((r["d"] - r["t"] + 0.5) / (rows - toxic)) for r in listed])
    order = np.argsort(unit_hash)
    return Lexicon(unit_hash[order], weight[order] if len(listed) else np.empty(0))


@dataclass
class ToxicityModel:
    lexicon: Lexicon
    forest: Forest
    calibration: Isotonic

    def score(self, column: pa.Array) -> np.ndarray:
        return self.calibration(self.forest.proba(features(column, self.lexicon)))


def fit(docs: DataFrame, labels: DataFrame, *, limit: int = MAX_LABELLED, where=None) -> ToxicityModel:
    """Learns from at most about ``limit`` labelled rows (a documented bound). A quarter of them, by hash, calibrates."""
    sample = labelled_sample(docs, labels, "toxic", limit, where).persist()
    try:
        lexicon = learn_lexicon(sample)

        def start():
            def run(col):
                x = features(col, lexicon)
                return [pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), x.shape[1]).cast(pa.list_(pa.float64()))]

            return run

        table = map_text(sample.withColumn("fold", F.pmod(F.xxhash64("doc_id", F.lit("fold")), F.lit(4))), ["y", "fold"], [StructField("x", ArrayType(DoubleType(), False))], start)
        rows = table.toPandas()
    finally:
        sample.unpersist()
    width = len(FEATURES)
    x = np.array(rows["x"].tolist(), float).reshape(-1, width)
    y, fold = rows["y"].to_numpy(float), rows["fold"].to_numpy()
    order = np.lexsort((*x.T, y, fold))
    x, y, fold = x[order], y[order], fold[order]
    rising = {FEATURES.index(k): v for k, v in RISING.items()}
    fitting = fold != 0
    forest = fit_forest(x[fitting], y[fitting], monotone=rising)
    return ToxicityModel(lexicon, forest, fit_isotonic(forest.proba(x[~fitting]), y[~fitting]))


def score(docs: DataFrame, model: ToxicityModel, keep: list[str]) -> DataFrame:
    """``keep`` columns, ``score`` (0 to 1) and ``predicted`` (1 from 0.5 on) of whole texts. Null and empty texts are
    scored from zero features; repeated rows score alike; other columns are not read."""

    def start():
        def run(col):
            s = model.score(col)
            return [pa.array(s, pa.float64()), pa.array((s >= 0.5).astype(np.int32))]

        return run

    return map_text(docs, keep, [StructField("score", DoubleType()), StructField("predicted", IntegerType())], start)


def held_out(doc_id: str = "doc_id"):
    """Rows kept from learning: crc32 of the id's digits leaves 0 when divided by 5. A null id counts as no digits."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % 5 == 0
