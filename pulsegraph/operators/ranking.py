"""Merging and ranking: deterministic order, combiners, top-k in four ways, and output on change only."""

from __future__ import annotations

import bisect
import heapq
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.expressions import DAY_US, floor_div
from ..sources.tables import stored

GAP_LOW, GAP_HIGH, STEP = 20, 40, 5


def activity_order() -> list[Column]:
    """Score, then the younger post, then id."""
    return [F.col("score").desc(), F.col("post_us").desc(), F.col("post_id").asc()]


def community_order() -> list[Column]:
    """Size, then text in byte order, then id."""
    return [F.col("size").desc(), F.col("text").asc(), F.col("comment_id").asc()]


def merge_ordered(dfs: list[DataFrame], keys: list[str]) -> DataFrame:
    """The workers' outputs as one, in a deterministic order of the keys given."""
    out = dfs[0]
    for df in dfs[1:]:
        out = out.unionByName(df)
    return out.orderBy(*keys)


def merge_combine(df: DataFrame, combiner: Callable[[DataFrame], DataFrame]) -> DataFrame:
    return combiner(df)


def topk_all_sorted(df: DataFrame, k: int, order: list[Column], by: list[str]) -> DataFrame:
    """Everything ranked, then cut: the baseline that keeps all rows sorted. A sum of ranks forbids an early limit."""
    ranked = df.withColumn("rank", F.row_number().over(W.partitionBy(*by).orderBy(*order)))
    total = ranked.withColumn("of", F.count(F.lit(1)).over(W.partitionBy(*by)))
    return total.where(F.col("rank") <= k).drop("of")


def topk_unsorted(df: DataFrame, k: int, order: list[Column], by: list[str]) -> DataFrame:
    """Nothing sorted before the read: a bounded selection per task (the planner's group limit) and a final one."""
    return df.withColumn("rank", F.row_number().over(W.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)


def topk_sharded(df: DataFrame, k: int, order: list[Column], by: list[str], shard: Column) -> DataFrame:
    """Top-k of each shard, then of the shards' winners: the last step reads shards * k rows a group."""
    own = df.withColumn("_shard", shard).withColumn("_own", F.row_number().over(W.partitionBy(*by, "_shard").orderBy(*order)))
    return topk_unsorted(own.where(F.col("_own") <= k).drop("_own", "_shard"), k, order, by)


def topk_tiered(df: DataFrame, k: int, order: list[Column], by: list[str], floor: Column, value: str = "score") -> DataFrame:
    """Winners from the tier at or above floor; groups with fewer than k rows there are ranked whole."""
    tier = df.withColumn("_high", F.col(value) >= floor)
    sizes = tier.groupBy(*by).agg(F.sum(F.col("_high").cast("int")).alias("_n"))
    ranked = topk_unsorted(tier.where("_high"), k, order, by).drop("_high")
    misses = sizes.where(F.col("_n") < k).select(*by)
    whole = topk_unsorted(tier.drop("_high").join(misses, by, "left_semi"), k, order, by)
    return ranked.join(misses, by, "left_anti").unionByName(whole)


def adaptive_floors(scores: DataFrame, k: int, at: str = "at_us", value: str = "score") -> DataFrame:
    """at, floor, kth, n_sorted, missed: the floor that each read of a grid finds when it moves by the k-th score of the read
    before. A count by time and score, combined before it is dealt, tells the k-th score and the tier's size, so the walk over
    the grid reads no posts; rows of scores meet their floor afterwards."""
    counts = scores.groupBy(F.col(at).alias("at_us"), F.col(value).cast("bigint").alias("value")).agg(F.count(F.lit(1)).alias("n"))

    def walk(batches):
        floor, out, held, last = 0, [], [], None

        def read(us: int, rows: list[tuple[int, int]]) -> None:
            nonlocal floor
            above, kth = 0, None
            for v, n in rows:  # from the largest score on
                above += n
                if kth is None and above >= k:
                    kth = v
            inside = sum(n for v, n in rows if v >= floor)
            out.append((us, floor, kth, inside, inside < min(k, above)))
            if kth is not None:
                floor += STEP * ((kth - floor > GAP_HIGH) - (kth - floor < GAP_LOW))

        for batch in batches:
            for us, v, n in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if held and us != last:
                    read(last, held)
                    held = []
                last = us
                held.append((v, n))
        if held:
            read(last, held)
        columns = list(zip(*out, strict=True)) or [[]] * 5
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.bool_())
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=["at_us", "floor", "kth", "n_sorted", "missed"])

    ordered = counts.repartitionById(1, F.lit(0)).sortWithinPartitions("at_us", F.col("value").desc())
    return ordered.mapInArrow(walk, "at_us bigint, floor bigint, kth bigint, n_sorted bigint, missed boolean")


def topk_adaptive(df: DataFrame, k: int, order: list[Column], value: str = "score") -> DataFrame:
    """topk_tiered at each time of a grid with the floors of adaptive_floors(); df holds at_us, is read three times and so stored."""
    df = stored(df, "scores")
    floors = adaptive_floors(df, k, "at_us", value).select("at_us", "floor")
    return topk_tiered(df.join(floors, "at_us"), k, order, ["at_us"], F.col("floor"), value).drop("floor")


def emit_changes(lists: DataFrame, at: str, key: str, bucket: int = DAY_US) -> DataFrame:
    """Of ranked lists over time (at, rank, key, ...) the lists whose keys differ from the list before.

    Lists are compared inside buckets of time; the first of a bucket is compared with the last of the bucket before it, from a
    table of one row a bucket, so no task reads all time points.
    """
    columns = [c for c in lists.columns if c not in (at, "rank")]
    held = lists.groupBy(at).agg(F.array_sort(F.collect_list(F.struct("rank", *columns))).alias("list"))
    held = held.select(at, "list", F.transform("list", lambda x: x[key]).alias("_ids"), floor_div(at, bucket).alias("_bucket"))
    lasts = held.groupBy("_bucket").agg(F.max_by("_ids", at).alias("_last"))
    lasts = lasts.select("_bucket", F.lag("_last").over(W.orderBy("_bucket")).alias("_last"))
    inside = held.withColumn("_before", F.lag("_ids").over(W.partitionBy("_bucket").orderBy(at)))
    changed = inside.join(lasts, "_bucket").where(~F.coalesce("_before", "_last").eqNullSafe(F.col("_ids")))
    return changed.select(at, F.inline("list"))


def rank_communities(sizes: DataFrame, topics: DataFrame, k: int) -> DataFrame:
    """rank, comment_id, size by (size, text, id) of the comments with a topic; texts are joined to those only that can still win."""
    sizes = sizes.join(topics.select("comment_id"), "comment_id", "left_semi")
    kth = sizes.orderBy(F.col("size").desc()).limit(k).agg(F.min("size").alias("least"))
    able = sizes.join(F.broadcast(kth), F.col("size") >= F.col("least")).drop("least")
    named = able.join(topics, "comment_id")
    best = named.orderBy(*community_order()).limit(k)
    return best.withColumn("rank", F.row_number().over(W.orderBy(*community_order()))).select("rank", "comment_id", "size")


@dataclass
class Counters:
    """What a ranking structure did."""

    tree_ops: int = 0
    list_ops: int = 0
    transfers: int = 0
    floor_moves: int = 0
    misses: int = 0
    reads: int = 0
    sorted_rows: int = 0
    least_sorted: int | None = None
    most_sorted: int = 0

    def saw(self, size: int, enough: bool) -> None:
        """The size of the ordered part at a read; the least counts where there are k posts at all."""
        if enough:
            self.least_sorted = size if self.least_sorted is None else min(self.least_sorted, size)
        self.most_sorted = max(self.most_sorted, size)


def _key(item: tuple) -> tuple:
    post, (score, post_us) = item
    return (-score, -post_us, post)


class Ordered:
    """Posts in order of score, youth and id: sorted pieces of bounded length, so that an insertion or a removal looks at one
    piece found by halving, and the first k are read off the front."""

    PIECE = 512

    def __init__(self):
        self.keys: dict[int, tuple] = {}
        self.pieces: list[list[tuple]] = []

    def __len__(self) -> int:
        return len(self.keys)

    def __contains__(self, post: int) -> bool:
        return post in self.keys

    def add(self, post: int, score: int, post_us: int) -> None:
        key = self.keys[post] = (-score, -post_us, post)
        at = self._piece(key)
        if not self.pieces:
            self.pieces.append([])
        piece = self.pieces[at]
        bisect.insort(piece, key)
        if len(piece) > 2 * self.PIECE:
            self.pieces[at : at + 1] = [piece[: self.PIECE], piece[self.PIECE :]]

    def pop(self, post: int) -> tuple[int, int] | None:
        """(score, post_us) of a post that was there and is no more."""
        key = self.keys.pop(post, None)
        if key is None:
            return None
        at = self._piece(key)
        piece = self.pieces[at]
        del piece[bisect.bisect_left(piece, key)]
        if not piece:
            del self.pieces[at]
        return -key[0], -key[1]

    def _piece(self, key: tuple) -> int:
        return min(bisect.bisect_left(self.pieces, key, key=lambda p: p[-1]), max(0, len(self.pieces) - 1))

    def first(self, k: int) -> list[tuple[int, tuple[int, int]]]:
        """The k best as (post, (score, post_us))."""
        out: list = []
        for piece in self.pieces:
            out += [(post, (-score, -us)) for score, us, post in piece[: k - len(out)]]
            if len(out) == k:
                break
        return out

    def below(self, score: int) -> list[int]:
        """Posts with less than a score, from the end on."""
        out: list = []
        for piece in reversed(self.pieces):
            for key in reversed(piece):
                if -key[0] >= score:
                    return out
                out.append(key[2])
        return out


@dataclass
class TieredTopK:
    """Scores at or above a floor are kept in order, the others are not; the floor follows the k-th score.

    After a read the floor moves by one step at most: down when the k-th score is less than `low` above it, up when more than
    `high`. With fewer than k posts there is no k-th score and the floor stays. A read that finds fewer than k posts in the
    ordered tier looks through the other and counts a miss.
    """

    k: int
    floor: int = 0
    low: int = GAP_LOW
    high: int = GAP_HIGH
    step: int = STEP
    upper: Ordered = field(default_factory=Ordered)
    lower: dict = field(default_factory=dict)
    counters: Counters = field(default_factory=Counters)

    def update(self, post: int, score: int, post_us: int) -> None:
        was_upper = self.upper.pop(post) is not None
        was_lower = not was_upper and self.lower.pop(post, None) is not None
        self.counters.tree_ops += was_upper
        self.counters.list_ops += was_lower
        if score <= 0:
            return
        if score >= self.floor:
            self.upper.add(post, score, post_us)
            self.counters.tree_ops += 1
            self.counters.transfers += was_lower
        else:
            self.lower[post] = (score, post_us)
            self.counters.list_ops += 1
            self.counters.transfers += was_upper

    def top(self) -> list[tuple]:
        c = self.counters
        c.reads += 1
        c.saw(len(self.upper), len(self.upper) + len(self.lower) >= self.k)
        best = self.upper.first(self.k)
        if len(best) < self.k and self.lower:
            c.misses += 1
            c.sorted_rows += len(self.lower)
            best += heapq.nsmallest(self.k - len(best), self.lower.items(), key=_key)
        if len(best) == self.k:
            self.move(best[-1][1][0])
        return [(post, score) for post, (score, _) in best]

    def move(self, kth: int) -> None:
        """Let the floor follow the k-th score of a read."""
        c, gap = self.counters, kth - self.floor
        if gap < self.low:
            self.floor -= self.step
            moving = [p for p, v in self.lower.items() if v[0] >= self.floor]
            c.list_ops += len(self.lower)  # the other tier has no order to look by
            for post in moving:
                self.upper.add(post, *self.lower.pop(post))
        elif gap > self.high:
            self.floor += self.step
            moving = self.upper.below(self.floor)
            for post in moving:
                self.lower[post] = self.upper.pop(post)
        else:
            return
        c.floor_moves += 1
        c.transfers += len(moving)
        c.tree_ops += len(moving)


@dataclass
class SortedTopK:
    """Baseline: all posts in one ordered structure."""

    k: int
    rows: Ordered = field(default_factory=Ordered)
    counters: Counters = field(default_factory=Counters)

    def update(self, post: int, score: int, post_us: int) -> None:
        self.counters.tree_ops += self.rows.pop(post) is not None
        if score > 0:
            self.rows.add(post, score, post_us)
            self.counters.tree_ops += 1

    def top(self) -> list[tuple]:
        self.counters.reads += 1
        self.counters.saw(len(self.rows), len(self.rows) >= self.k)
        return [(p, s) for p, (s, _) in self.rows.first(self.k)]


class UnsortedTopK:
    """Baseline: no order is kept; each read looks at every post, whose keys lie side by side in arrays."""

    def __init__(self, k: int):
        self.k, self.counters = k, Counters()
        self.places: dict[int, int] = {}
        self.keys = np.empty((3, 64), np.int64)  # score, post_us, post

    def update(self, post: int, score: int, post_us: int) -> None:
        self.counters.list_ops += 1
        n, at = len(self.places), self.places.get(post)
        if score > 0:
            if at is None:
                at = self.places[post] = n
                if n == self.keys.shape[1]:
                    self.keys = np.concatenate([self.keys, np.empty_like(self.keys)], axis=1)
            self.keys[0, at], self.keys[1, at], self.keys[2, at] = score, post_us, post
        elif at is not None:
            del self.places[post]
            if at < n - 1:  # the last one takes the free place
                self.keys[:, at] = self.keys[:, n - 1]
                self.places[int(self.keys[2, at])] = at

    def top(self) -> list[tuple]:
        n = len(self.places)
        self.counters.reads += 1
        self.counters.sorted_rows += n
        score, post_us, post = self.keys[:, :n]
        best = np.arange(n)
        if n > self.k:  # all that reach the k-th score, ties included, are put in order
            best = np.flatnonzero(score >= np.partition(score, n - self.k)[n - self.k])
        best = best[np.lexsort((post[best], -post_us[best], -score[best]))][: self.k]
        return list(zip(post[best].tolist(), score[best].tolist(), strict=True))
