"""Connected components of an edge table by alternating large-star and small-star steps.

Each step is a map-side combined minimum per vertex and a join back, so a hub with a third of all edges is never gathered
in one task; the number of rounds grows with the logarithm of the longest path. Nothing but a checksum row reaches the
driver. Self loops and null ends are dropped; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_scratch, hold, materialize, within_bound


def _checksum(edges: DataFrame) -> tuple:
    return tuple(
        edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.sum(F.xxhash64("v", "u").cast("decimal(38,0)"))).first()
    )


def _large_star(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The step's edges, and the held minima that they are made with. Minima are held apart from the edges they are joined to:
    few are broadcast, many are dealt anew, and then a hub's edges can be split."""
    both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = hold(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")))
    up = both.where(F.col("v") > F.col("u")).join(within_bound(least), "u")
    return up.select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), least


def _small_star(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    least = hold(edges.groupBy("u").agg(F.min("v").alias("m")))
    moved = edges.join(within_bound(least), "u").where(F.col("v") != F.col("m")).select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct(), least


def connected_components(edges: DataFrame, left: str, right: str) -> DataFrame:
    """(id, component) for every id with an edge; component is the smallest id reachable."""
    ends = edges.where(F.col(left) != F.col(right))
    now = ends.select(F.greatest(left, right).alias("u"), F.least(left, right).alias("v")).distinct()
    now = materialize(now, "edges")
    before = _checksum(now)
    while before[0]:
        large, first = _large_star(now)
        large = hold(large)
        small, second = _small_star(large)
        after = materialize(small, "edges")
        sums = _checksum(after)
        for old in (now, first, large, second):
            drop_scratch(old)
        now = after
        if sums == before:
            break
        before = sums
    roots = now.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
    return now.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(roots)


def spanning_edges(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Positions of edges of a spanning forest of n nodes, by rounds of hooking roots onto smaller roots."""
    root = np.arange(n)
    chosen = []
    left = np.arange(len(a))
    while len(left):
        ra, rb = root[a[left]], root[b[left]]
        differ = ra != rb
        left, high, low = left[differ], np.maximum(ra, rb)[differ], np.minimum(ra, rb)[differ]
        if not len(left):
            break
        order = np.lexsort((low, high))
        first = order[np.concatenate([[True], high[order][1:] != high[order][:-1]])]
        root[high[first]] = low[first]
        chosen.append(left[first])
        while True:
            jumped = root[root]
            if (jumped == root).all():
                break
            root = jumped
    return np.concatenate(chosen) if chosen else np.zeros(0, np.int64)
