"""Removal of long repeated byte strings by suffix order and longest-previous-factor arrays.

Hashes only bring together what may be equal; suffix order decides. Every string of ``LENGTH`` bytes is keyed by the least
hash among its ``GRAM``-byte substrings, so equal strings share a key. Neighbouring strings of one key form a superwindow,
a content of a few hundred bytes. Of each content whose key comes again, the first occurrence's bytes and the last one's
are compared with all others of the key: their suffixes are sorted, and previous and next smaller positions in suffix
order give each position's longest earlier and later match. Occurrences between a content's first and last are taken for
equal by a 128-bit BLAKE2 digest, which is what keeps thousands of copies from being moved.

A key of many contents is dealt to several blocks. Strings without an earlier match in their block then meet once more,
dealt by string, and are compared in the same way.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator
from itertools import groupby, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, LongType, StringType, StructField, StructType

from .common import SLAB_BYTES, remove, row_key, saved, slabs, small_batches, splitmix, spread_join, text_buffers, unused

LENGTH, GRAM = 200, 48
WIDTH = LENGTH - GRAM + 1
#: Strings of one key and run that form a superwindow at most; runs of periodic text are cut here.
MAX_RUN = 512
#: Bytes that are compared at once; a key of more is dealt to blocks of about this size.
BLOCK_BYTES = 1 << 19
#: Bytes that a block may have at most: three numbers below it fit one 64-bit sort key.
MOST_BYTES = 1 << 21
LEVELS = (5, 10, 20, 40, 80, 160)


def _slide(values: np.ndarray, width: int, op: np.ufunc, fill) -> np.ndarray:
    """``op`` (minimum or maximum) over every run of ``width`` values, by prefix and suffix passes over blocks."""
    n = len(values) - width + 1
    if n <= 0:
        return values[:0]
    blocks = -(-len(values) // width)
    full = np.full(blocks * width, fill, values.dtype)
    full[: len(values)] = values
    grid = full.reshape(blocks, width)
    ahead = op.accumulate(grid, axis=1).ravel()
    back = op.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    return op(back[:n], ahead[width - 1 : width - 1 + n])


_ODD = 0xD6E8FEB86659FD93
_steps: list[np.ndarray] = []


def sliding(data: np.ndarray, width: int) -> np.ndarray:
    """64-bit numbers of all runs of ``width`` bytes, equal for equal runs. They deal strings out and decide nothing."""
    with np.errstate(over="ignore"):
        if not _steps or len(_steps[0]) <= len(data):
            size = max(len(data), SLAB_BYTES) + 1
            for base in (_ODD, pow(_ODD, -1, 1 << 64)):
                steps = np.full(size, base, np.uint64)
                steps[0] = 1
                _steps.append(np.multiply.accumulate(steps))
            del _steps[:-2]
        sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(splitmix(np.arange(256, dtype=np.uint64) + np.uint64(1013))[data] * _steps[0][: len(data)], out=sums[1:])
        return splitmix((sums[width:] - sums[:-width]) * _steps[1][: len(data) - width + 1])


def superwindows(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, ...]:
    """Of all rows: row number, start in the row, strings, key, content digest, and whether a string may recur inside."""
    top = np.uint64(0xFFFFFFFFFFFFFFFF)
    size = np.diff(offs)
    none = (*(np.empty(0, t) for t in (np.int64, np.int64, np.int64, np.uint64)), [], np.empty(0, bool))
    if not len(data) or size.max() < LENGTH:
        return none
    gram = sliding(data, GRAM)
    least = _slide(gram, WIDTH, np.minimum, top)
    valid = np.zeros(len(least) + 1, np.int64)
    long = size >= LENGTH
    np.add.at(valid, offs[:-1][long], 1)
    np.add.at(valid, offs[1:][long] - LENGTH + 1, -1)
    valid = np.cumsum(valid[:-1]) > 0
    begins = valid.copy()
    begins[1:] &= ~valid[:-1] | (least[1:] != least[:-1])
    begins[offs[:-1][long]] = True
    run = np.flatnonzero(begins)
    ends = np.append(run[1:], len(least))
    stop = np.flatnonzero(valid & ~np.append(valid[1:], False)) + 1
    ends = np.minimum(ends, stop[np.searchsorted(stop, run, side="right")])
    pieces = -(-(ends - run) // MAX_RUN)
    if pieces.max() > 1:
        nth = np.arange(pieces.sum()) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        run, ends = np.repeat(run, pieces) + nth * MAX_RUN, np.minimum(np.repeat(run, pieces) + (nth + 1) * MAX_RUN, np.repeat(ends, pieces))
    # grams that are some string's least one; two equal neighbours among them may make a string recur in its run
    most = _slide(np.concatenate((np.zeros(WIDTH - 1, np.uint64), np.where(valid, least, np.uint64(0)), np.zeros(WIDTH - 1, np.uint64))), WIDTH, np.maximum, np.uint64(0))
    chosen = np.flatnonzero(most == gram[: len(most)])
    twins = chosen[:-1][(gram[chosen[:-1]] == gram[chosen[1:]]) & (np.diff(chosen) <= WIDTH)] if len(chosen) > 1 else chosen[:0]
    recurs = np.zeros(len(run) + 1, np.int64)
    np.add.at(recurs, np.maximum(np.searchsorted(run, twins - WIDTH, side="right") - 1, 0), 1)
    np.add.at(recurs, np.searchsorted(run, twins, side="right"), -1)
    recurs = np.cumsum(recurs[:-1]) > 0
    row = np.searchsorted(offs, run, side="right") - 1
    raw = memoryview(data)
    digest = [hashlib.blake2b(raw[x:y], digest_size=16).digest() for x, y in zip(run.tolist(), (ends + LENGTH - 1).tolist())]
    return row, run - offs[row], ends - run, least[run], digest, recurs


def suffix_ranks(data: np.ndarray) -> list[np.ndarray]:
    """Ranks of the substrings of 5, 10, ..., 160 bytes at every position (fewer at the end), by doubling."""
    n = len(data)
    if n >= MOST_BYTES:
        raise ValueError(f"a block of {n} bytes; {MOST_BYTES} are supported")
    if n < LEVELS[0]:
        return []
    words = np.zeros(n - LEVELS[0] + 1, np.uint64)
    for k in range(LEVELS[0]):
        words = (words << np.uint64(8)) | data[k : n - LEVELS[0] + 1 + k]
    bits = np.uint64(max(n, 2).bit_length())
    ranks = [_dense(words, bits)]
    for level in LEVELS[:-1]:
        last = ranks[-1]
        if len(last) <= level:
            break
        ranks.append(_dense(last[:-level] << bits | last[level:], bits))
    return ranks


def _dense(values: np.ndarray, bits: np.uint64) -> np.ndarray:
    """Dense ranks. Value and place share one sort key, so a plain sort does for an argsort."""
    key = np.sort(values << bits | np.arange(len(values), dtype=np.uint64))
    place = (key & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
    key >>= bits
    new = np.zeros(len(values), np.uint64)
    new[1:] = key[1:] != key[:-1]
    out = np.empty(len(values), np.uint64)
    out[place] = np.cumsum(new, dtype=np.uint64)
    return out


def _common(data: np.ndarray, ranks: list[np.ndarray], a: np.ndarray, b: np.ndarray, length: int) -> np.ndarray:
    """Common prefix of the suffixes at ``a`` and ``b``, capped at ``length``; -1 where either is negative."""
    known = (a >= 0) & (b >= 0)
    out = np.where(known, 0, -1)
    x, y = np.where(known, a, 0), np.where(known, b, 0)
    done = np.where(known, 0, length)
    for level, rank in reversed(list(zip(LEVELS, ranks))):
        fits = known & (done + level <= length) & (np.maximum(x, y) + done < len(rank))
        p, q = np.where(fits, x + done, 0), np.where(fits, y + done, 0)
        done = done + level * (fits & (rank[p] == rank[q]))
    for _ in range(LEVELS[0] - 1):
        fits = known & (done < length) & (np.maximum(x, y) + done < len(data))
        done = done + (fits & (data[np.where(fits, x + done, 0)] == data[np.where(fits, y + done, 0)]))
    return np.where(known, done, out)


def smaller_neighbours(values: np.ndarray, group: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Index of the previous and of the next smaller value of each value, -1 where there is none, by pointer jumping.
    With ``group`` (ascending numbers) a neighbour is looked for in the value's own group, and else the nearest value of
    the group beside it stands in."""

    def before(v: np.ndarray) -> np.ndarray:
        at = np.arange(len(v)) - 1
        open_ = np.flatnonzero((at >= 0) & (v[np.maximum(at, 0)] > v))
        while len(open_):
            at[open_] = at[at[open_]]
            to = at[open_]
            open_ = open_[(to >= 0) & (v[np.maximum(to, 0)] > v[open_])]
        return at

    lift = 0 if group is None else group * (2 * (int(np.abs(values).max()) + 1) if len(values) else 1)
    back = before((values - lift)[::-1])[::-1]
    return before(values + lift), np.where(back >= 0, len(values) - 1 - back, -1)


def longest_previous(data: np.ndarray, starts: np.ndarray, length: int = LENGTH, *, only_full: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """For each of ``starts`` (ascending, each with ``length`` bytes behind it): the longest match, capped at ``length``
    bytes, with an earlier and with a later start. ``only_full`` leaves 0 for starts that match no other in full, which
    then need no neighbours."""
    ranks = suffix_ranks(data)
    width = LEVELS[len(ranks) - 1]
    while width > length:
        ranks = ranks[:-1]
        width = LEVELS[len(ranks) - 1]
    bits = np.uint64(max(len(data), 2).bit_length())
    key = np.sort((ranks[-1][starts] << bits | ranks[-1][starts + length - width]) << bits | np.arange(len(starts), dtype=np.uint64))
    order = (key & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
    group = None
    if only_full and 2 * width >= length:
        key >>= bits
        same = key[1:] == key[:-1]
        group = np.cumsum(np.append(True, ~same))
        in_group = np.append(same, False) | np.append(False, same)
        order, group = order[in_group], group[in_group]
    place = starts[order]
    out = []
    for sign in (1, -1):
        made = np.zeros(len(starts), np.int64)
        if len(place):
            back, ahead = smaller_neighbours(sign * place, group)
            found = np.maximum(*(_common(data, ranks, place, np.where(k >= 0, place[np.maximum(k, 0)], -1), length) for k in (back, ahead)))
            made[order] = np.maximum(found, 0)
        out.append(made)
    return out[0], out[1]


def _ranges(flags: np.ndarray) -> np.ndarray:
    """Starts and ends of the runs of true values, alternating."""
    return np.flatnonzero(np.diff(np.concatenate(([False], flags, [False])).astype(np.int8)))


def _table(docs: DataFrame, text: str) -> DataFrame:
    """``doc_id, row, start, n, g, h, recurs``: the superwindows of all documents, without their bytes."""
    source = docs.select(docs["doc_id"].cast("long"), row_key(docs, text), docs[text])
    names = ["doc_id", "row", "start", "n", "g", "h", "recurs"]

    def run(batches):
        for batch in batches:
            ids, rows = batch.column(0), batch.column(1)
            for slab in slabs(batch.column(2)):
                row, start, n, g, h, recurs = superwindows(slab.data, slab.offs)
                take = pa.array(row + slab.lo)
                yield pa.RecordBatch.from_arrays([ids.take(take), rows.take(take), pa.array(start.astype(np.int32)), pa.array(n.astype(np.int32)), pa.array(g.view(np.int64)), pa.array(h, pa.binary()), pa.array(recurs)], names=names)

    return source.toDF("doc_id", "row", "body").mapInArrow(run, "doc_id long, row binary, start int, n int, g long, h binary, recurs boolean")


_PLACE = "struct<doc_id:long,row:binary,start:int>"


def _cut(docs: DataFrame, wanted: DataFrame, text: str) -> DataFrame:
    """Adds ``bytes`` to ``wanted(g, block, hot, h, last, place, n)``."""
    per_row = wanted.groupBy(F.col("place.row").alias("row")).agg(F.collect_list(F.struct("g", "block", "hot", "h", "last", "place", "n")).alias("parts"))
    keyed = docs.select(row_key(docs, text).alias("row"), docs[text].alias("body"))
    both = keyed.join(per_row, "row").select("parts", "body")

    def run(batches):
        for batch in batches:
            parts, (raw, offs) = batch.column(0), text_buffers(batch.column(1))
            fields = parts.flatten()
            owner = np.repeat(np.arange(len(parts)), np.diff(parts.offsets.to_numpy()))
            place, n = fields.field(5), fields.field(6).to_numpy()
            lo = offs[owner] + place.field(2).to_numpy()
            for a in range(0, len(lo), 8192):
                b = min(len(lo), a + 8192)
                data = [raw[x : x + m + LENGTH - 1].tobytes() for x, m in zip(lo[a:b].tolist(), n[a:b].tolist())]
                yield pa.RecordBatch.from_arrays([*(fields.field(k).slice(a, b - a) for k in range(6)), pa.array(data, pa.binary())], names=["g", "block", "hot", "h", "last", "place", "bytes"])

    return both.mapInArrow(run, f"g long, block int, hot boolean, h binary, last boolean, place {_PLACE}, bytes binary")


def blocks(rows: Iterable[tuple], size_of=lambda row: len(row[-1])) -> Iterator[list[tuple]]:
    """Runs of ``rows`` (sorted; the first value is a group) that hold whole groups until a run has over ``BLOCK_BYTES``.
    A group that would bring its run to ``MOST_BYTES`` begins a new one. Neighbouring equal rows count once."""
    block: list[tuple] = []
    held = 0
    for _, members in groupby(rows, lambda row: row[0]):
        # repeated rows bring their content more than once
        own = [next(same) for _, same in groupby(members, lambda row: row[1])]
        size = sum(map(size_of, own))
        if block and held + size >= MOST_BYTES:
            yield block
            block, held = [], 0
        block += own
        held += size
        if held > BLOCK_BYTES:
            yield block
            block, held = [], 0
    if block:
        yield block


def matches(contents: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Where each content's strings begin in the list of all strings, and for each string whether it recurs earlier (or
    earlier in its own content), and whether it recurs anywhere."""
    sizes = np.array([len(x) for x in contents])
    data = np.frombuffer(b"".join(contents), np.uint8)
    first = np.concatenate(([0], np.cumsum(sizes)))
    n = sizes - LENGTH + 1
    at = np.concatenate(([0], np.cumsum(n)))
    starts = np.repeat(first[:-1] - at[:-1], n) + np.arange(at[-1])
    back, ahead = longest_previous(data, starts, only_full=True)
    return at, back >= LENGTH, (back >= LENGTH) | (ahead >= LENGTH)


def _range_lists(flags: np.ndarray, at: np.ndarray) -> pa.ListArray:
    """For each content (strings ``at[k]..at[k + 1]``) the starts and ends of the runs of true values, alternating."""
    edge = np.zeros(len(flags) + 1, bool)
    edge[at] = True
    begins = np.flatnonzero(flags & (edge[:-1] | ~np.append(False, flags[:-1])))
    ends = np.flatnonzero(flags & (edge[1:] | ~np.append(flags[1:], False)))
    owner = np.searchsorted(at, begins, side="right") - 1
    flat = np.stack([begins - at[owner], ends + 1 - at[owner]], 1).astype(np.int32).ravel()
    cut = 2 * np.searchsorted(begins, at)
    return pa.ListArray.from_arrays(pa.array(cut.astype(np.int32)), pa.array(flat))


def _order(place: dict) -> tuple:
    """A place's sort key, as Spark orders it."""
    return place["doc_id"] is not None, place["doc_id"], place["row"], place["start"]


def _compare(contents: DataFrame) -> DataFrame:
    """``h, last, place, earlier, any, bytes``: ranges of string offsets in a content that recur in an earlier one of its
    block (or earlier in itself), and that recur in any. Contents stand in the order of their places. Place and bytes stay
    with those of hot keys only."""
    ordered = contents.repartition("g", "block").sortWithinPartitions("g", "block", "place", "last")
    names = ["h", "last", "place", "earlier", "any", "bytes"]

    def rows_of(batches):
        for batch in batches:
            g, block, hot, last = (batch.column(k).to_numpy(zero_copy_only=False).tolist() for k in (0, 1, 2, 4))
            place = batch.column(5)
            for k, (h, data) in enumerate(zip(batch.column(3).to_pylist(), batch.column(6).to_pylist())):
                yield (g[k], block[k]), (h, last[k]), hot[k], place[k].as_py() if hot[k] else None, data

    def run(batches):
        kind = pa.struct([("doc_id", pa.int64()), ("row", pa.binary()), ("start", pa.int32())])
        for group in blocks(rows_of(batches)):
            if any(row[2] for row in group):
                # two blocks of one key may share a run: then all its contents stand in the order of their places
                group.sort(key=lambda row: (row[0][0], _order(row[3]) if row[2] else (), row[1][1] if row[2] else False))
            at, earlier, either = matches([row[4] for row in group])
            cols = [pa.array([row[1][0] for row in group], pa.binary()), pa.array([row[1][1] for row in group]), pa.array([row[3] for row in group], kind)]
            cols += [_range_lists(earlier, at), _range_lists(either, at)]
            yield pa.RecordBatch.from_arrays([*cols, pa.array([row[4] if row[2] else None for row in group], pa.binary())], names=names)

    return ordered.mapInArrow(run, f"h binary, last boolean, place {_PLACE}, earlier array<int>, any array<int>, bytes binary")


#: Hashes of strings that one task sorts at once, on average.
RANGE_STRINGS = 1 << 20


def _meet(hot: DataFrame) -> DataFrame:
    """``h, last, earlier, any`` for contents of keys that were dealt to several blocks: strings without an earlier match
    in their block, so at most one of each in a block, against those of the other blocks. Strings whose hash no other one
    has match none; the others come together by hash and are compared by ``matches``. Hashes travel packed, a row for
    each range of hashes that a batch of contents has."""
    hot = saved(hot.withColumn("cid", F.monotonically_increasing_id()), "hot")
    strings = hot.agg(F.sum(F.length("bytes") - (LENGTH - 1))).first()[0]
    ranges = max(int(hot.sparkSession.conf.get("spark.sql.shuffle.partitions")), strings // RANGE_STRINGS)

    def pack(batches):
        for batch in batches:
            raw, offs = text_buffers(batch.column(2), pa.large_binary())
            data, offs = raw[offs[0] : offs[-1]], offs - offs[0]
            if not len(data):
                continue
            w = sliding(data, LENGTH)
            free = np.zeros(len(w) + LENGTH, np.int64)
            np.add.at(free, offs[:-1], 1)
            np.add.at(free, offs[1:] - LENGTH + 1, -1)
            lists = batch.column(1)
            pairs = lists.flatten().to_numpy(zero_copy_only=False).reshape(-1, 2) + np.repeat(offs[:-1], np.diff(lists.offsets.to_numpy()) // 2)[:, None]
            np.add.at(free, pairs[:, 0], -1)
            np.add.at(free, pairs[:, 1], 1)
            k = np.flatnonzero(np.cumsum(free)[: len(w)] > 0)
            owner = np.searchsorted(offs, k, side="right") - 1
            part = (w[k] % np.uint64(ranges)).astype(np.int64)
            order = np.argsort(part, kind="stable")
            cut = np.flatnonzero(np.diff(part[order], prepend=-1))
            cols = [w[k][order], batch.column(0).to_numpy()[owner[order]], (k - offs[owner]).astype(np.int32)[order]]
            pieces = [[x.tobytes() for x in np.split(c, cut[1:])] if len(cut) else [] for c in cols]
            yield pa.RecordBatch.from_arrays([pa.array(part[order][cut].astype(np.int32)), *(pa.array(p, pa.binary()) for p in pieces)], names=["range", "w", "cid", "k"])

    def pick(batches):
        rows = (row for batch in batches for row in zip(*(batch.column(c).to_pylist() for c in range(4))))
        for _, own in groupby(rows, lambda row: row[0]):
            w, cid, k = (np.frombuffer(b"".join(parts), kind) for parts, kind in zip(list(zip(*own))[1:], (np.uint64, np.int64, np.int32)))
            _, number, many = np.unique(w, return_inverse=True, return_counts=True)
            twice = np.flatnonzero(many[number] > 1)
            twice = twice[np.lexsort((k[twice], cid[twice]))]
            cut = np.flatnonzero(np.diff(cid[twice], prepend=-1))
            picks = pa.StructArray.from_arrays([pa.array(k[twice]), pa.array(w[twice].view(np.int64))], names=["k", "w"])
            yield pa.RecordBatch.from_arrays([pa.array(cid[twice][cut]), pa.ListArray.from_arrays(pa.array(np.append(cut, len(twice)).astype(np.int32)), picks)], names=["cid", "picks"])

    packed = hot.select("cid", "earlier", "bytes").mapInArrow(pack, "range int, w binary, cid binary, k binary").repartition("range").sortWithinPartitions("range")
    picked = packed.mapInArrow(pick, "cid long, picks array<struct<k:int,w:long>>").groupBy("cid").agg(F.flatten(F.collect_list("picks")).alias("picks"))

    def bodies(batches):
        for batch in batches:
            for h, last, place, data, picks in zip(*(batch.column(k).to_pylist() for k in range(5))):
                for pick in picks:
                    yield pick["w"], (*_order(place), last, pick["k"]), h, last, pick["k"], data[pick["k"] : pick["k"] + LENGTH]

    def cut(batches):
        names = ["w", "at", "h", "last", "k", "body"]
        kinds = [pa.int64(), pa.struct([("known", pa.bool_()), ("doc_id", pa.int64()), ("row", pa.binary()), ("start", pa.int32()), ("last", pa.bool_()), ("k", pa.int32())]), pa.binary(), pa.bool_(), pa.int32(), pa.binary()]
        rows = bodies(batches)
        while part := list(islice(rows, 8192)):
            cols = list(zip(*part))
            cols[1] = [dict(zip(("known", "doc_id", "row", "start", "last", "k"), at)) for at in cols[1]]
            yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(cols, kinds)], names=names)

    single = hot.select("cid", "h", "last", "place", "bytes").join(picked, "cid").select("h", "last", "place", "bytes", "picks")
    at = "struct<known:boolean,doc_id:long,row:binary,start:int,last:boolean,k:int>"
    ordered = single.mapInArrow(cut, f"w long, at {at}, h binary, last boolean, k int, body binary").repartition("w").sortWithinPartitions("w", "at")

    def compare(batches):
        rows = ((w, (h, last, k), body) for batch in batches for w, _, h, last, k, body in zip(*(batch.column(c).to_pylist() for c in range(6))))
        for found in compared_runs(rows):
            cols = list(zip(*((*name, e, a) for name, e, a in found)))
            kinds = [pa.binary(), pa.bool_(), pa.int32(), pa.bool_(), pa.bool_()]
            yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(cols or [[]] * 5, kinds)], names=["h", "last", "k", "e", "a"])

    done = ordered.mapInArrow(compare, "h binary, last boolean, k int, e boolean, a boolean").where("a")
    single = lambda c: F.flatten(F.transform(F.array_sort(c), lambda k: F.array(k, k + 1)))
    lists = done.groupBy("h", "last").agg(F.collect_list(F.when(F.col("e"), F.col("k"))).alias("e"), F.collect_list("k").alias("a"))
    return lists.select("h", "last", single("e").alias("earlier"), single("a").alias("any"))


def compared_runs(rows: Iterable[tuple]) -> Iterator[list[tuple]]:
    """``(name, earlier, any)`` for rows of (group, name, string of ``LENGTH`` bytes) that stand in order. Strings come
    in runs of bounded size; of a group that goes on in the next run, the strings without an earlier match go on with it."""
    carried: list[tuple] = []
    rows = iter(rows)
    most = max(2, BLOCK_BYTES // LENGTH)
    while part := list(islice(rows, most)):
        own = [next(same) for _, same in groupby(part, lambda row: row[1])]
        group = carried + [(w, name, body, False) for w, name, body in own]
        # each is one string
        _, earlier, either = matches([row[2] for row in group])
        goes_on = group[-1][0]
        out, after = [], []
        for (w, name, body, was), e, a in zip(group, earlier, either):
            a = bool(a) or was
            if w == goes_on and not e:
                after.append((w, name, body, a))
            else:
                out.append((name, bool(e), a))
        carried = after
        yield out
    yield [(name, False, a) for _, name, _, a in carried]


def repeated(docs: DataFrame, *, keep_first: bool, text: str = "text") -> DataFrame:
    """``row, covers``: for each row key that has repeated strings, structs (start, ranges) of them."""
    table = saved(_table(docs, text), "superwindows")
    keys = saved(table.groupBy("g").agg(F.count("*").alias("c"), F.max("recurs").alias("recurs")).where("c > 1 or recurs").select("g", "c"), "keys")
    mine = saved(spread_join(table, keys, "g", "c", table.count()), "shared")
    remove(table)
    remove(keys)
    place = F.struct("doc_id", "row", "start")
    seen = saved(mine.groupBy("h").agg(F.first("g").alias("g"), F.count("*").alias("c"), F.min(place).alias("first"), F.max(place).alias("last"), F.first("n").alias("n")), "contents")
    sizes = saved(seen.groupBy("g").agg(F.sum((F.col("n") + LENGTH - 1) * F.when(F.col("c") > 1, 2).otherwise(1)).alias("bytes"), F.count("*").alias("m")), "sizes")
    dealt = spread_join(seen, sizes, "g", "m", seen.count()).withColumn("many", F.ceil(F.col("bytes") / BLOCK_BYTES))
    two = F.array_compact(F.array(F.struct(F.lit(False).alias("last"), F.col("first").alias("place")), F.when(F.col("c") > 1, F.struct(F.lit(True).alias("last"), F.col("last").alias("place")))))
    wanted = dealt.select("g", F.pmod(F.xxhash64("h"), "many").cast("int").alias("block"), (F.col("many") > 1).alias("hot"), "h", F.explode(two).alias("o"), "n")
    contents = saved(_cut(docs, wanted.select("g", "block", "hot", "h", "o.last", "o.place", "n"), text), "bytes")
    found = saved(_compare(contents), "compared")
    remove(contents)
    remove(sizes)
    lists = found.select("h", "last", "earlier", "any")
    hot = found.where("bytes is not null")
    if not hot.isEmpty():
        lists = lists.unionByName(_meet(hot))
    flat = lambda c, last: F.flatten(F.collect_list(F.when(F.col("last") == last, F.col(c))))
    mode = "earlier" if keep_first else "any"
    verdicts = lists.where(F.size(mode) > 0).groupBy("h").agg(flat(mode, False).alias("of_first"), flat(mode, True).alias("of_others"))
    verdicts = verdicts.join(seen.select("h", "first", "c"), "h")
    verdicts = saved(verdicts, "verdicts")
    remove(found)
    remove(seen)
    covered = spread_join(mine, verdicts, "h", "c", mine.count())
    ranges = F.when(place == F.col("first"), F.col("of_first")).otherwise(F.col("of_others"))
    covered = covered.select("row", "start", ranges.alias("ranges"))
    return covered.where(F.size("ranges") > 0).groupBy("row").agg(F.collect_list(F.struct("start", "ranges")).alias("covers"))


def remove_repeats(docs: DataFrame, *, keep_first: bool = True, keep: list[str] | None = None, text: str = "text", with_text: bool = False) -> DataFrame:
    """Removes every byte covered by a repeated string of ``LENGTH`` bytes; overlaps count and matches end at a text's end.

    ``keep`` columns (default: doc_id) with n_bytes, n_removed, n_spans (maximal removed runs), kept_sha256 and spans
    (array of start and end, alternating), and with ``with_text`` the bytes left. ``keep_first`` leaves the first place
    (least doc_id, then row key, then start) of each string; else all its places go. Strings are judged on the input.
    Null and empty texts have no bytes. Rows equal in id and text are repeats of each other without ``keep_first`` and
    one row with it.
    """
    small_batches(docs.sparkSession)
    names = keep or ["doc_id"]
    covers = repeated(docs, keep_first=keep_first, text=text)
    key, body, of, cover = unused(docs, "row_key", "body", "of_row", "covers")
    rows = docs.select(*(docs[k] for k in names), row_key(docs, text).alias(key), docs[text].alias(body))
    both = rows.join(covers.toDF(of, cover), F.col(key) == F.col(of), "left").select(*names, cover, body)
    fields = [StructField("n_bytes", LongType()), StructField("n_removed", LongType()), StructField("n_spans", LongType()), StructField("kept_sha256", StringType()), StructField("spans", ArrayType(LongType()))]
    if with_text:
        fields.append(StructField("kept_bytes", BinaryType()))
    schema = StructType([docs.schema[k] for k in names] + fields)
    n = len(names)

    def run(batches):
        for batch in batches:
            covers, (raw, offs) = batch.column(n), text_buffers(batch.column(n + 1))
            n_bytes, removed, spans, digests, where, left = [], [], [], [], [], []
            for r in range(len(covers)):
                body = raw[offs[r] : offs[r + 1]]
                cover = covers[r].as_py()
                at = np.empty(0, np.int64)
                if cover:
                    mark = np.zeros(len(body) + 1, np.int32)
                    lo = np.concatenate([np.array(c["ranges"][::2], np.int64) + c["start"] for c in cover])
                    hi = np.concatenate([np.array(c["ranges"][1::2], np.int64) + c["start"] + LENGTH - 1 for c in cover])
                    np.add.at(mark, lo, 1)
                    np.add.at(mark, hi, -1)
                    gone = np.cumsum(mark[:-1]) > 0
                    at = _ranges(gone)
                    body = body[~gone]
                n_bytes.append(int(offs[r + 1] - offs[r]))
                removed.append(n_bytes[-1] - len(body))
                spans.append(len(at) // 2)
                data = body.tobytes()
                digests.append(hashlib.sha256(data).hexdigest())
                where.append(at)
                if with_text:
                    left.append(data)
            cols = [pa.array(n_bytes, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(digests, pa.string()), pa.array(where, pa.list_(pa.int64()))]
            if with_text:
                cols.append(pa.array(left, pa.binary()))
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(n)), *cols], names=[f.name for f in schema])

    return both.mapInArrow(run, schema)
