"""Query tries as flat arrays, in level order so that children of a node lie together."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass
class Trie:
    """Node 0 is the root. ``key``: number of the key that ends at a node, else -1. Children of a node: ``lo..hi``."""

    char: np.ndarray
    depth: np.ndarray
    parent: np.ndarray
    key: np.ndarray
    lo: np.ndarray
    hi: np.ndarray

    @property
    def nodes(self) -> int:
        return len(self.char) - 1

    def keys_through(self) -> np.ndarray:
        """How many keys end at each node or below it."""
        out = (self.key >= 0).astype(np.int64)
        # a node's number is above its parent's, so the deepest level is added to its parents first
        edge = np.searchsorted(self.depth, np.arange(int(self.depth.max()) + 2))
        for lo, hi in reversed(list(zip(edge[1:-1].tolist(), edge[2:].tolist()))):
            np.add.at(out, self.parent[lo:hi], out[lo:hi])
        return out


def build(keys: list[str], *, shared: bool = True) -> Trie:
    """One node for each distinct prefix; without ``shared`` each key is a chain of its own."""
    grid = [np.frombuffer(k.encode("utf-32-le"), np.uint32) for k in keys]
    order = sorted(range(len(keys)), key=lambda k: keys[k])
    char, depth, parent, key, lo, hi = [0], [0], [-1], [-1], [0], [0]
    level = [(0, order)]
    d = 0
    while level:
        after = []
        for node, members in level:
            lo[node] = len(char)
            groups: list[tuple[int, list[int]]] = []
            for m in members:
                if len(grid[m]) > d:
                    c = int(grid[m][d])
                    if shared and groups and groups[-1][0] == c or not shared and node != 0:
                        groups[-1][1].append(m) if groups else groups.append((c, [m]))
                    else:
                        groups.append((c, [m]))
            for c, group in groups:
                after.append((len(char), group))
                char.append(c)
                depth.append(d + 1)
                parent.append(node)
                key.append(-1)
                lo.append(0)
                hi.append(0)
                for m in group:
                    if len(grid[m]) == d + 1:
                        key[-1] = m
            hi[node] = len(char)
        level = after
        d += 1
    as_array = lambda x, kind: np.array(x, kind)
    return Trie(as_array(char, np.uint32), as_array(depth, np.int32), as_array(parent, np.int64), as_array(key, np.int64), as_array(lo, np.int64), as_array(hi, np.int64))


def common_prefix(a: str, b: str) -> int:
    n = 0
    for x, y in zip(a, b):
        if x != y:
            break
        n += 1
    return n


def prefixes(queries: DataFrame, q: str = "q") -> DataFrame:
    """``p, depth, parent, is_query``: every distinct prefix once."""
    whole = queries.where(F.col(q).isNotNull() & (F.length(q) > 0)).select(F.col(q).alias("q")).distinct()
    each = whole.select("q", F.explode(F.sequence(F.lit(1), F.length("q"))).alias("depth"))
    each = each.select(F.substring("q", F.lit(1), F.col("depth")).alias("p"), "depth", (F.col("depth") == F.length("q")).alias("own"))
    made = each.groupBy("p", "depth").agg(F.max("own").alias("is_query"))
    return made.select("p", "depth", F.substring("p", F.lit(1), F.col("depth") - 1).alias("parent"), "is_query")


def lcp(a: Column, b: Column) -> Column:
    """Length of the longest common prefix of two string columns, without a UDF."""
    n = F.least(F.length(a), F.length(b))
    tried = F.when(n > 0, F.filter(F.sequence(F.lit(1), n), lambda k: F.substring(a, F.lit(1), k) == F.substring(b, F.lit(1), k)))
    return F.coalesce(F.array_max(tried), F.lit(0))


def sorted_with_lcp(queries: DataFrame, q: str = "q") -> DataFrame:
    """``q, lcp``: the sorted distinct queries with the prefix that each shares with the one before. The list is small by
    contract (it becomes a broadcast trie), so one task orders it."""
    whole = queries.where(F.col(q).isNotNull()).select(F.col(q).alias("q")).distinct()
    before = F.lag("q").over(Window.orderBy("q"))
    return whole.withColumn("lcp", F.coalesce(lcp(before, F.col("q")), F.lit(0)))
