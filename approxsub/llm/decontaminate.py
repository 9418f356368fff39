"""Benchmark decontamination: rare word n-grams as seeds, then Smith-Waterman alignment of what surrounds them.

The benchmark's items are few; their word numbers, seeds and words are broadcast behind a check of their number of words.
Documents stream through: a word is looked up in the items' vocabulary, runs of words that are seeds open a
passage, and the passage around each seed is aligned with the item by words. Reworded and edited copies share seeds and
score high; chance hits don't.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BooleanType, DoubleType, LongType, StructField, StructType

from .common import RangeHash, slabs, words
from .textmap import map_text
from .toxicity import BREAK
from .common import LOWER, splitmix

#: Words of a seed, and how many benchmark items may share one.
SEED, MAX_ITEMS = 5, 8
MATCH, MISMATCH, GAP = 2, -1, -1
#: A document is contaminated where an alignment reaches this share of the item's own score.
THRESHOLD = 0.5
#: Or, in long items, the score of so many matching words.
LONG_MATCH = 13
#: Items of fewer words than a seed are matched whole.
MAX_BENCHMARK_WORDS = 20_000_000
#: Words on each side of a seed, as a multiple of the item's length, that the alignment sees.
REACH = 1.25


@dataclass
class Index:
    """Sorted word hashes of all items (a word's number is its place), the items as word numbers, and their seeds."""

    words: np.ndarray
    items: list[np.ndarray]
    ids: list[int]
    seed: dict[int, np.ndarray] = field(default_factory=dict)
    seed_item: dict[int, np.ndarray] = field(default_factory=dict)
    seed_at: dict[int, np.ndarray] = field(default_factory=dict)


def _word_hashes(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    start, end, at = words(data, offs, BREAK)
    return RangeHash(data, LOWER)(start, end), at


def _grams(numbers: np.ndarray, size: int) -> np.ndarray:
    """Hashes of all runs of ``size`` word numbers; 0 where a word is unknown (number -1)."""
    n = len(numbers) - size + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    out, known = np.zeros(n, np.uint64), np.ones(n, bool)
    with np.errstate(over="ignore"):
        for k in range(size):
            part = numbers[k : k + n]
            known &= part >= 0
            out = splitmix(out * np.uint64(0x9FB21C651E98DF25) + part.astype(np.uint64) + np.uint64(k + 1))
    return np.where(known, out | np.uint64(1), np.uint64(0))


def build_index(benchmark: DataFrame, *, item_id: str = "item_id", text: str = "text", limit: int = MAX_BENCHMARK_WORDS) -> Index:
    """Reads the benchmark to the driver; more than ``limit`` words raise an error, as the index is broadcast. Null and
    wordless items are left out. A seed that over ``MAX_ITEMS`` items share is not rare and is dropped, unless an item
    has no rarer one: then its rarest are kept."""
    size = benchmark.agg(F.coalesce(F.sum(F.length(text)), F.lit(0))).first()[0]
    if size > 8 * limit:
        raise ValueError(f"the benchmark has {size} characters; {8 * limit} are supported")
    rows = benchmark.select(item_id, text).dropna().orderBy(item_id).collect()
    column = pa.array([r[1] for r in rows], pa.string())
    hashes: list[np.ndarray] = []
    for slab in slabs(column):
        h, at = _word_hashes(slab.data, slab.offs)
        hashes += [h[at[k] : at[k + 1]] for k in range(slab.hi - slab.lo)]
    full = [k for k, h in enumerate(hashes) if len(h)]
    vocabulary = np.unique(np.concatenate([hashes[k] for k in full])) if full else np.empty(0, np.uint64)
    items = [np.searchsorted(vocabulary, hashes[k]).astype(np.int64) for k in full]
    index = Index(vocabulary, items, [rows[k][0] for k in full])
    by_size: dict[int, list[int]] = {}
    for k, item in enumerate(items):
        by_size.setdefault(min(SEED, len(item)), []).append(k)
    for n, members in by_size.items():
        gram = [_grams(items[k], n) for k in members]
        flat = np.concatenate(gram)
        owner = np.repeat(np.array(members), [len(g) for g in gram])
        place = np.concatenate([np.arange(len(g)) for g in gram])
        pairs = np.unique(np.stack([flat, owner.astype(np.uint64)], 1), axis=0)
        value, shared = np.unique(pairs[:, 0], return_counts=True)
        count = shared[np.searchsorted(value, flat)]
        least = np.full(len(items), np.iinfo(np.int64).max)
        np.minimum.at(least, owner, count)
        rare = (count <= MAX_ITEMS) | (count == least[owner])
        order = np.lexsort((place[rare], owner[rare], flat[rare]))
        index.seed[n] = flat[rare][order]
        index.seed_item[n] = owner[rare][order]
        index.seed_at[n] = place[rare][order]
    return index


def align(passage: np.ndarray, item: np.ndarray) -> tuple[int, int, int]:
    """Best local alignment of two word sequences: score, and the passage's first word and end. Anti-dependencies along
    a row are resolved by a running maximum, so a row is one vector step."""
    n = len(passage)
    row = np.zeros(n + 1, np.int64)
    begin = np.arange(n + 1)
    slope = np.arange(n + 1) * -GAP
    best, best_at = 0, (0, 0)
    for word in item:
        diagonal = row[:-1] + np.where(passage == word, MATCH, MISMATCH)
        up = row[1:] + GAP
        value = np.zeros(n + 1, np.int64)
        value[1:] = np.maximum(np.maximum(diagonal, up), 0)
        origin = np.arange(n + 1)
        origin[1:] = np.where(value[1:] == 0, np.arange(1, n + 1), np.where(diagonal >= up, begin[:-1], begin[1:]))
        lifted = value + slope
        top = np.maximum.accumulate(lifted)
        came = np.maximum.accumulate(np.where(lifted == top, np.arange(n + 1), 0))
        row = top - slope
        begin = origin[came]
        k = int(row.argmax())
        if row[k] > best:
            best, best_at = int(row[k]), (int(begin[k]), k)
    return best, *best_at


def _hits(numbers: np.ndarray, index: Index) -> list[tuple[int, float, int, int]]:
    """``(item, share, first word, end)`` of every item that a document's words align with at ``THRESHOLD`` or
    more, or with the score of ``LONG_MATCH`` words."""
    found: dict[int, list[int]] = {}
    for n, seeds in index.seed.items():
        gram = _grams(numbers, n)
        if not len(gram) or not len(seeds):
            continue
        lo = np.searchsorted(seeds, gram)
        hit = np.flatnonzero((seeds[np.minimum(lo, len(seeds) - 1)] == gram) & (gram != 0))
        for p in hit:
            k = int(lo[p])
            while k < len(seeds) and seeds[k] == gram[p]:
                found.setdefault(int(index.seed_item[n][k]), []).append(int(p) - int(index.seed_at[n][k]))
                k += 1
    out = []
    for item, starts in sorted(found.items()):
        words_of = index.items[item]
        m = len(words_of)
        best, top = (0.0, 0, 0), 0
        reach = int(m * (REACH - 1)) + SEED
        done = -1
        for start in sorted(starts):
            lo, hi = max(0, start - reach), min(len(numbers), start + m + reach)
            if hi <= done:
                continue
            # neighbouring starts are seen in one passage of bounded length
            hi = min(len(numbers), max(hi, lo + 3 * (m + reach)))
            done = hi - (m + reach) if hi < len(numbers) else hi
            score, a, b = align(numbers[lo:hi], words_of)
            share = score / (MATCH * m)
            if share > best[0]:
                best, top = (share, lo + a, lo + b), score
        if best[0] >= THRESHOLD or top >= MATCH * LONG_MATCH:
            out.append((item, *best))
    return out


def find_leaks(docs: DataFrame, index: Index, keep: list[str], text: str = "text", prefix: str = "") -> DataFrame:
    """``keep`` columns, ``contaminated`` and ``hits``: item ids, alignment share and the words covered. Null and empty
    texts and an empty benchmark give no hits; an item of fewer than five words is sought whole."""
    hit = StructType([StructField("item_id", LongType()), StructField("share", DoubleType()), StructField("first_word", LongType()), StructField("end_word", LongType())])
    kind = pa.struct([("item_id", pa.int64()), ("share", pa.float64()), ("first_word", pa.int64()), ("end_word", pa.int64())])
    shipped = docs.sparkSession.sparkContext.broadcast(index)

    def start():
        index = shipped.value

        def run(col):
            out: list[list[dict]] = [[] for _ in range(len(col))]
            for slab in slabs(col):
                h, at = _word_hashes(slab.data, slab.offs)
                if not len(index.words) or not len(h):
                    continue
                k = np.minimum(np.searchsorted(index.words, h), len(index.words) - 1)
                numbers = np.where(index.words[k] == h, k, -1).astype(np.int64)
                known = np.concatenate(([0], np.cumsum(numbers >= 0)))
                for r in np.flatnonzero(known[at[1:]] > known[at[:-1]]):
                    for item, share, a, b in _hits(numbers[at[r] : at[r + 1]], index):
                        out[slab.lo + r].append({"item_id": index.ids[item], "share": share, "first_word": a, "end_word": b})
            return [pa.array([bool(o) for o in out], pa.bool_()), pa.array(out, pa.list_(kind))]

        return run

    return map_text(docs, keep, [StructField(prefix + "contaminated", BooleanType()), StructField(prefix + "hits", ArrayType(hit))], start, text)
