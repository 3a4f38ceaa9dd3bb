"""Communities of commented topics: the largest clique of mutually befriended likers.

An edge between two likers exists from the latest of their likes and their friendship, so the size at any time is the largest
clique over edges up to then. Small comment graphs are searched inside a task, large ones level by level over the cluster.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..sources.tables import stored
from .cliques import CliqueStats, Options, adjacency, grown, max_clique, timeline
from .ranking import rank_communities
from .vertex import clique_levels, grow_clique_vertex, peeled

LOCAL_EDGES = 20_000
#: likes that may be sent to all tasks; with more of them both joins deal likes and friendships anew
BROADCAST_LIKES = 2_000_000
#: comments that the first look at a ranking searches, for each place of the ranking
FIRST_LOOK = 8


def induced_edges(likes: DataFrame, friendships: DataFrame, few_likes: bool = False) -> DataFrame:
    """comment_id, src, dst, us: friendships whose ends both like the comment, from two equi-joins.

    Friendships meet the likes of one end and must find the other end among the comment's likes; those without any like drop
    out by a semi-join first. With few_likes, which the caller has counted, the users' lists of likes are sent to the friendships.
    """
    one = likes.select("comment_id", F.col("user_id").alias("src"), F.col("us").alias("src_us"))
    two = likes.select("comment_id", F.col("user_id").alias("dst"), F.col("us").alias("dst_us"))
    if few_likes:
        # lists of what each user likes, no longer together than the likes that were counted
        lists = likes.groupBy("user_id").agg(F.collect_list("comment_id").alias("liked"))
        of = lambda end: F.broadcast(lists.select(F.col("user_id").alias(end), F.col("liked").alias(f"{end}_liked")))
        both = friendships.join(of("src"), "src").join(of("dst"), "dst")
        met = both.select("src", "dst", F.col("us").alias("tie_us"), F.explode(F.array_intersect("src_liked", "dst_liked")).alias("comment_id"))
        met = met.join(one, ["comment_id", "src"]).join(two, ["comment_id", "dst"])
    else:
        likers = likes.select(F.col("user_id")).distinct()
        able = friendships.join(likers.select(F.col("user_id").alias("src")), "src", "left_semi").join(likers.select(F.col("user_id").alias("dst")), "dst", "left_semi")
        met = able.select("src", "dst", F.col("us").alias("tie_us")).join(one, "src").join(two, ["comment_id", "dst"])
    return met.select("comment_id", "src", "dst", F.greatest("src_us", "dst_us", "tie_us").alias("us"))


def induced_in_groups(likes: DataFrame, members: DataFrame) -> DataFrame:
    """The same where all members (user_id, us, columns that name a group) of a group are friends, from the latest us of two on:
    a comment's likers meet by group, so friends who like nothing together are never paired."""
    keys = [c for c in members.columns if c not in ("user_id", "us")]
    placed = likes.join(members.withColumnRenamed("us", "since"), "user_id").select("comment_id", *keys, F.struct("user_id", F.greatest("us", "since").alias("us")).alias("liker"))
    met = placed.groupBy("comment_id", *keys).agg(F.collect_list("liker").alias("likers")).where(F.size("likers") > 1)
    one = met.select("comment_id", "likers", F.explode("likers").alias("one"))
    later = F.filter("likers", lambda two: two["user_id"] > F.col("one.user_id"))
    pairs = one.select("comment_id", "one", F.explode(later).alias("two"))
    return pairs.select("comment_id", F.col("one.user_id").alias("src"), F.col("two.user_id").alias("dst"), F.greatest("one.us", "two.us").alias("us"))


def graph_sizes(likes: DataFrame, induced: DataFrame) -> DataFrame:
    """comment_id, n_likers, n_edges, bound: no clique is larger than the largest degree + 1, nor than its edges allow."""
    people = likes.groupBy("comment_id").agg(F.count(F.lit(1)).alias("n_likers"))
    ends = induced.select("comment_id", F.explode(F.array("src", "dst")).alias("user_id")).groupBy("comment_id", "user_id").agg(F.count(F.lit(1)).alias("deg"))
    ties = ends.groupBy("comment_id").agg((F.sum("deg") / 2).cast("bigint").alias("n_edges"), F.max("deg").alias("max_deg"))
    both = people.join(ties, "comment_id", "left").fillna(0, ["n_edges", "max_deg"])
    by_edges = F.floor((1 + F.sqrt(1 + 8.0 * F.col("n_edges"))) / 2)
    return both.select("comment_id", "n_likers", "n_edges", F.least(F.col("max_deg") + 1, by_edges).cast("bigint").alias("bound"))


def clique_bounds(induced: DataFrame) -> DataFrame:
    """comment_id, n_edges, bound: a clique of s needs s likers with s - 1 ties each, so the bound is the largest s that finds so
    many. Likers are counted by their number of ties before a comment's counts meet."""
    ends = induced.select("comment_id", F.explode(F.array("src", "dst")).alias("user_id")).groupBy("comment_id", "user_id").agg(F.count(F.lit(1)).alias("deg"))
    counts = ends.groupBy("comment_id", "deg").agg(F.count(F.lit(1)).alias("n"))
    above = W.partitionBy("comment_id").orderBy(F.col("deg").desc()).rowsBetween(W.unboundedPreceding, 0)
    best = F.least(F.sum("n").over(above), F.col("deg") + 1)
    found = counts.select("comment_id", (F.col("deg") * F.col("n")).alias("ends"), best.alias("s"))
    return found.groupBy("comment_id").agg((F.sum("ends") / 2).cast("bigint").alias("n_edges"), F.max("s").cast("bigint").alias("bound"))


def _start_sizes(likes: DataFrame, sizes: DataFrame) -> DataFrame:
    """Comments with likes but no edge have size 1."""
    return likes.select("comment_id").distinct().join(sizes, "comment_id", "left").select("comment_id", F.coalesce("size", F.lit(1)).cast("bigint").alias("size"))


def per_comment(induced: DataFrame, work, schema: str, columns: tuple[str, ...] = ("us", "src", "dst")) -> DataFrame:
    """Rows that work(comment_id, edges) yields for the edges of each comment, tuples of these integer columns in their order.

    Comments are placed by hash and sorted, so a task streams over its comments and holds the edges of one at a time.
    """
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches):
        held, current = [], None
        for batch in batches:
            ids, *fields = (c.to_numpy() for c in batch.columns)
            if not len(ids):
                continue
            cuts = np.concatenate([[0], np.flatnonzero(ids[1:] != ids[:-1]) + 1, [len(ids)]])
            rows = []
            for k, j in zip(cuts[:-1], cuts[1:], strict=True):
                if current is not None and ids[k] != current:
                    rows.extend(work(current, held))
                    held = []
                current = int(ids[k])
                held.extend(zip(*(f[k:j].tolist() for f in fields), strict=True))
            if rows:
                yield as_batch(rows)
        if current is not None:
            yield as_batch(list(work(current, held)))

    def as_batch(rows: list[tuple]) -> pa.RecordBatch:
        columns = list(zip(*rows, strict=True)) or [[] for _ in names]
        return pa.RecordBatch.from_arrays([pa.array(c, pa.string() if text else pa.int64()) for c, text in zip(columns, texts, strict=True)], names=names)

    texts = [c.split()[1] == "string" for c in schema.split(", ")]
    edges = induced.select("comment_id", *columns)
    return edges.repartition("comment_id").sortWithinPartitions("comment_id", *columns).mapInArrow(run, schema)


def clique_timeline(likes: DataFrame, induced: DataFrame, options: Options = Options(), seed: str = "edge") -> DataFrame:
    """comment_id, us, size on growth: size 1 from the first like, then the incremental search over edges in time order."""

    def grow(comment: int, edges: list[tuple]):
        return [(comment, us, size) for us, size in timeline(edges, options, seed)]

    grown = per_comment(induced, grow, "comment_id bigint, us bigint, size bigint")
    first = likes.groupBy("comment_id").agg(F.min("us").alias("us")).select("comment_id", "us", F.lit(1).cast("bigint").alias("size"))
    # a first edge at the very time of the first like gives one row, the larger
    return first.unionByName(grown).groupBy("comment_id", "us").agg(F.max("size").alias("size"))


def clique_sizes_local(likes: DataFrame, induced: DataFrame, options: Options = Options()) -> DataFrame:
    return clique_timeline(likes, induced, options).groupBy("comment_id").agg(F.max("size").alias("size"))


def clique_sizes_full(likes: DataFrame, induced: DataFrame) -> DataFrame:
    """Baseline: the largest clique of every comment's graph from scratch."""

    def whole(comment: int, edges: list[tuple]):
        return [(comment, max_clique(adjacency((a, b) for _, a, b in edges)))]

    timed = induced if "us" in induced.columns else induced.withColumn("us", F.lit(0).cast("bigint"))
    found = per_comment(timed, whole, "comment_id bigint, size bigint")
    return _start_sizes(likes, found)


def clique_sizes_levels(likes: DataFrame, induced: DataFrame, floor: int = 0) -> DataFrame:
    found = clique_levels(induced.select("comment_id", "src", "dst"), ["comment_id"], floor).groupBy("comment_id").agg(F.max("size").alias("size"))
    return _start_sizes(likes, found)


def clique_sizes_vertex(likes: DataFrame, induced: DataFrame) -> DataFrame:
    """By the vertex program with every liker that has an edge as seed."""
    edges = induced.select("comment_id", "src", "dst")
    seeds = edges.select("comment_id", F.explode(F.array("src", "dst")).alias("x")).distinct()
    found = grow_clique_vertex(edges, seeds, ["comment_id"]).groupBy("comment_id").agg(F.max("size").alias("size"))
    return _start_sizes(likes, found)


def search_stats(induced: DataFrame, variants: dict[str, Options]) -> DataFrame:
    """variant, expanded, by_degree, by_size, by_adjacency: what the prunes save, summed over comments."""

    def count(_: int, edges: list[tuple]):
        for name, options in variants.items():
            stats = CliqueStats()
            timeline(edges, options, stats=stats)
            yield name, stats.expanded, stats.by_degree, stats.by_size, stats.by_adjacency

    schema = "variant string, expanded bigint, by_degree bigint, by_size bigint, by_adjacency bigint"
    per = per_comment(induced, count, schema)
    return per.groupBy("variant").agg(*[F.sum(c).alias(c) for c in ("expanded", "by_degree", "by_size", "by_adjacency")])


def remove_friendships(likes: DataFrame, induced: DataFrame, removed: DataFrame) -> DataFrame:
    """comment_id, size after unfriending. Sizes only grow without removals, so comments that lose an edge are searched anew and
    the others keep their size."""
    gone = removed.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
    touched = induced.join(gone, ["src", "dst"], "left_semi").select("comment_id").distinct()
    left = induced.join(gone, ["src", "dst"], "left_anti").join(touched, "comment_id", "left_semi")
    again = clique_sizes_local(likes.join(touched, "comment_id", "left_semi"), left)
    same = clique_sizes_local(likes.join(touched, "comment_id", "left_anti"), induced.join(touched, "comment_id", "left_anti"))
    return again.unionByName(same)


def expire_comments(likes: DataFrame, born: DataFrame, at_us: int, ttl_us: int | None) -> DataFrame:
    """Likes of comments (comment_id, us) that have not timed out at a time; all without a time to live. A comment that times out
    takes its likes, and with them its likers' ties, out of the graph."""
    if ttl_us is None:
        return likes
    return likes.join(born.where(F.col("us") + ttl_us > at_us).select("comment_id"), "comment_id", "left_semi")


def grown_sizes(edges: DataFrame) -> DataFrame:
    """comment_id, size from edges (comment_id, fresh, src, dst, size): the incremental search around the fresh ones (1), from the
    size that the comment's other edges (0) are known to have."""

    def grow(comment: int, rows: list[tuple]):
        known = [(a, b) for fresh, a, b, _ in rows if not fresh]
        yield comment, grown(known, [(a, b) for fresh, a, b, _ in rows if fresh], rows[0][3])

    return per_comment(edges, grow, "comment_id bigint, size bigint", ("fresh", "src", "dst", "size"))


def sizes_above(wanted: DataFrame, induced: DataFrame, floor: int, local_edges: int) -> DataFrame:
    """comment_id, size of those wanted comments (comment_id, n_edges) whose largest community exceeds floor: by the incremental
    search over their edges in time order, or by the vertex program where a graph has more than local_edges edges."""

    def grow(comment: int, edges: list[tuple]):
        return [(comment, size) for _, size in timeline(edges, floor=floor)[-1:]]

    near = induced.join(wanted.where(F.col("n_edges") <= local_edges).select("comment_id"), "comment_id", "left_semi")
    found = per_comment(near, grow, "comment_id bigint, size bigint")
    wide = wanted.where(F.col("n_edges") > local_edges).select("comment_id")
    if wide.isEmpty():
        return found
    edges = peeled(stored(induced.join(wide, "comment_id", "left_semi").select("comment_id", "src", "dst"), "wide"), ["comment_id"], floor + 1)
    seeds = edges.select("comment_id", F.col("src").alias("x")).distinct()
    far = grow_clique_vertex(edges, seeds, ["comment_id"], first_only=True).groupBy("comment_id").agg(F.max("size").alias("size"))
    return found.unionByName(far.where(F.col("size") > floor))


def largest_communities(likes: DataFrame, friendships: DataFrame, topics: DataFrame, k: int, local_edges: int = LOCAL_EDGES, grouped: bool = False) -> DataFrame:
    """rank, comment_id, size; with grouped, friendships are given as members of groups (see induced_in_groups). The comments with the largest bounds are searched first; the k-th size found among them is proven,
    so of the others only those whose bound reaches it are searched, and only for sizes that reach it."""
    likes = stored(likes, "likes")
    induced = induced_in_groups(likes, friendships) if grouped else induced_edges(likes, friendships, likes.count() <= BROADCAST_LIKES)
    induced = stored(induced, "induced")
    able = likes.select("comment_id").distinct().join(topics.select("comment_id"), "comment_id", "left_semi")
    bounds = stored(able.join(clique_bounds(induced), "comment_id", "left").fillna({"n_edges": 0, "bound": 1}), "bounds")
    leaders = stored(bounds.orderBy(F.col("bound").desc(), "comment_id").limit(FIRST_LOOK * k), "leaders")
    first = leaders.join(sizes_above(leaders, induced, 1, local_edges), "comment_id", "left").select("comment_id", F.coalesce("size", F.lit(1)).cast("bigint").alias("size"))
    first = stored(first, "sizes")
    proven = first.orderBy(F.col("size").desc()).limit(k).agg(F.min("size").alias("s"), F.count(F.lit(1)).alias("n")).first()
    least = int(proven["s"]) if proven["n"] == k else 1
    others = bounds.where(F.col("bound") >= least).join(leaders.select("comment_id"), "comment_id", "left_anti")
    if least > 1:
        rest = sizes_above(others, induced, least - 1, local_edges)
    else:
        rest = others.join(sizes_above(others, induced, 1, local_edges), "comment_id", "left").select("comment_id", F.coalesce("size", F.lit(1)).cast("bigint").alias("size"))
    return rank_communities(first.unionByName(rest), topics, k)


def communities_at(growth: DataFrame, topics: DataFrame, times_us: list[int], k: int) -> DataFrame:
    """at_us, rank, comment_id, size: the ranking at each time of a short grid."""
    from .ranking import community_order

    grid = F.array(*[F.lit(t).cast("bigint") for t in times_us])
    live = growth.select("comment_id", "us", "size", F.explode(grid).alias("at_us")).where(F.col("us") <= F.col("at_us"))
    sizes = live.groupBy("at_us", "comment_id").agg(F.max("size").alias("size")).join(topics, "comment_id")
    ranked = sizes.withColumn("rank", F.row_number().over(W.partitionBy("at_us").orderBy(*community_order()))).where(F.col("rank") <= k)
    return ranked.select("at_us", "rank", "comment_id", "size")
