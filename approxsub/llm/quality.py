"""Quality rules: two base rules, then gradient-boosted trees over document statistics."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BooleanType, DoubleType, LongType, StructField

from .common import RangeHash, slabs, windows, words
from .gbt import Forest, Isotonic, fit_forest, fit_isotonic
from .labelled import MAX_LABELLED, labelled_sample
from .textmap import map_text

SYMBOLS = np.zeros(256, bool)
SYMBOLS[list(b"#*$%&|<>")] = True
MIN_WORDS, MAX_REPEAT_SHARE, WINDOW = 50, 50, 3
#: A document is rejected where its calibrated chance of being good is under this.
KEEP_FROM = 0.3
COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
FEATURES = ["log_words", "word_length", "symbol_rate", "dup_line_share", "repeat_share", "lines_per_word", "capital_rate", "mark_rate", "digit_rate", "distinct_share", "short_lines", "end_marks"]
#: More symbols, repeated lines, repeated windows or exclamation marks never raise the chance of being good.
FALLING = {"symbol_rate": -1, "dup_line_share": -1, "repeat_share": -1, "mark_rate": -1}


def _later_equal(hashes: np.ndarray, row: np.ndarray) -> np.ndarray:
    """Marks values that stood earlier in the same row."""
    order = np.lexsort((np.arange(len(hashes)), hashes, row))
    h, r = hashes[order], row[order]
    again = np.zeros(len(h), bool)
    again[1:] = (h[1:] == h[:-1]) & (r[1:] == r[:-1])
    out = np.zeros(len(h), bool)
    out[order] = again
    return out


def statistics(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """``COUNTS`` (integers) and ``FEATURES`` of each text."""
    counts = np.zeros((len(column), len(COUNTS)), np.int64)
    made = np.zeros((len(column), len(FEATURES)))
    for slab in slabs(column):
        data, offs = slab.data, slab.offs
        if not len(data):
            continue
        start, end, at = words(data, offs)
        rows = len(offs) - 1
        sums = lambda flags: np.concatenate(([0], np.cumsum(flags, dtype=np.int64)))
        byte = lambda flags: np.diff(sums(flags)[offs])
        n = np.diff(at)
        hash_of = RangeHash(data)
        own = hash_of(start, end)
        row_of_word = np.repeat(np.arange(rows), n)
        first_char = (data & 0xC0) != 0x80
        char_sum = sums(first_char)
        in_word = sums(char_sum[end] - char_sum[start])
        word_chars = in_word[at[1:]] - in_word[at[:-1]]
        # lines: split at line feeds; those that hold a word count
        feed = np.flatnonzero(data == 10)
        line_start = np.unique(np.concatenate((offs[:-1], feed + 1)))
        line_start = line_start[line_start < len(data)]
        line_end = np.append(line_start[1:], len(data))
        line_end = line_end - ((data[line_end - 1] == 10) & (line_end > line_start))
        words_in = np.searchsorted(start, line_end) - np.searchsorted(start, line_start)
        full = words_in > 0
        line_row = np.searchsorted(offs, line_start[full], side="right") - 1
        again = _later_equal(hash_of(line_start[full], line_end[full]), line_row)
        dup_lines = np.bincount(line_row[again], minlength=rows)
        n_lines = np.bincount(line_row, minlength=rows)
        short = np.bincount(line_row[words_in[full] <= 3], minlength=rows)
        # windows of three words found twice or more: their words, each once
        run, run_at = windows(own, at, WINDOW, False)
        run_row = np.repeat(np.arange(rows), np.diff(run_at))
        order = np.lexsort((run, run_row))
        h, r = run[order], run_row[order]
        equal = (h[1:] == h[:-1]) & (r[1:] == r[:-1]) if len(h) else np.zeros(0, bool)
        twice = np.zeros(len(h), bool)
        if len(h):
            twice[order] = np.append(equal, False) | np.append(False, equal)
        where = np.arange(len(run)) - run_at[:-1][run_row] + at[:-1][run_row]
        cover = np.zeros(len(start) + WINDOW, np.int64)
        np.add.at(cover, where[twice], 1)
        np.add.at(cover, where[twice] + WINDOW, -1)
        covered = np.cumsum(cover)[: len(start)] > 0
        repeat = np.bincount(row_of_word[covered], minlength=rows)
        distinct = n - np.bincount(row_of_word[_later_equal(own, row_of_word)], minlength=rows)
        symbols = byte(SYMBOLS[data])
        size, per_word = np.maximum(np.diff(offs), 1), 1 / np.maximum(n, 1)
        last = data[np.maximum(end - 1, 0)] if len(end) else np.zeros(0, np.uint8)
        ends = np.bincount(row_of_word[(last == 46) | (last == 33) | (last == 63)], minlength=rows)
        counts[slab.lo : slab.hi] = np.stack([n, word_chars, symbols, dup_lines, repeat], 1)
        made[slab.lo : slab.hi] = np.stack([
            np.log1p(n), word_chars * per_word, symbols * per_word, dup_lines / np.maximum(n_lines, 1), repeat * per_word,
            n_lines * per_word, byte((data >= 65) & (data <= 90)) / size, byte((data == 33) | (data == 63)) * per_word,
            byte((data >= 48) & (data <= 57)) / size, distinct * per_word, short / np.maximum(n_lines, 1), ends * per_word,
        ], 1)
    return counts, made


def base_failed(counts: np.ndarray) -> np.ndarray:
    """Under 50 words, or over half of the words in repeated windows."""
    n, repeat = counts[:, 0], counts[:, 4]
    return (n < MIN_WORDS) | (100 * repeat > MAX_REPEAT_SHARE * n)


@dataclass
class QualityModel:
    forest: Forest
    calibration: Isotonic

    def good(self, made: np.ndarray) -> np.ndarray:
        return self.calibration(self.forest.proba(made))


def fit(docs: DataFrame, labels: DataFrame, *, limit: int = MAX_LABELLED) -> QualityModel:
    """Learns ``labels.quality`` from at most about ``limit`` labelled documents; a quarter of them calibrates."""
    sample = labelled_sample(docs, labels, "quality", limit)

    def start():
        def run(col):
            _, x = statistics(col)
            return [pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), x.shape[1]).cast(pa.list_(pa.float64()))]

        return run

    table = map_text(sample.withColumn("fold", F.pmod(F.xxhash64("doc_id", F.lit("fold")), F.lit(4))), ["y", "fold"], [StructField("x", ArrayType(DoubleType(), False))], start)
    rows = table.toPandas()
    x = np.array(rows["x"].tolist(), float).reshape(-1, len(FEATURES))
    y, fold = rows["y"].to_numpy(float), rows["fold"].to_numpy()
    order = np.lexsort((*x.T, y, fold))
    x, y, fold = x[order], y[order], fold[order]
    forest = fit_forest(x[fold != 0], y[fold != 0], monotone={FEATURES.index(k): v for k, v in FALLING.items()})
    return QualityModel(forest, fit_isotonic(forest.proba(x[fold == 0]), y[fold == 0]))


def judge(docs: DataFrame, model: QualityModel, keep: list[str], prefix: str = "") -> DataFrame:
    """``keep`` columns, the counts, base_failed, kept and good (the calibrated chance), each named with ``prefix``.

    Null and empty texts have zero counts and fail the base rule; very long texts are read whole; equal texts get equal
    verdicts. Columns of the table that share a new column's name are kept apart by giving a ``prefix``.
    """

    def start():
        def run(col):
            counts, made = statistics(col)
            failed = base_failed(counts)
            good = model.good(made)
            return [*(pa.array(c) for c in counts.T), pa.array(failed), pa.array(~failed & (good >= KEEP_FROM)), pa.array(good)]

        return run

    fields = [StructField(prefix + c, LongType()) for c in COUNTS]
    fields += [StructField(prefix + "base_failed", BooleanType()), StructField(prefix + "kept", BooleanType()), StructField(prefix + "good", DoubleType())]
    return map_text(docs, keep, fields, start)
