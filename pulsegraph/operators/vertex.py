"""Vertex programs on DataFrames: a general gather/apply loop, named algorithms, a mutable graph model, and largest cliques as a
vertex program and level by level.

A round is a join of the active rows with the edges and an aggregation by receiver. Every round's result is written to the shared
folder, which cuts the lineage; one count per round tells whether to go on.
"""

from __future__ import annotations

import itertools
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.tables import forget, stored


@dataclass
class VertexRunStats:
    """Per round: active rows, messages and rows of state."""

    rounds: list[dict] = field(default_factory=list)


def symmetric(edges: DataFrame, keys: list[str] = ()) -> DataFrame:
    """Both directions of undirected edges as (keys, u, v), without loops and repeats."""
    plain = edges.where(F.col("src") != F.col("dst"))
    a = plain.select(*keys, F.col("src").alias("u"), F.col("dst").alias("v"))
    return a.unionByName(plain.select(*keys, F.col("dst").alias("u"), F.col("src").alias("v"))).distinct()


def rounds_up_to(most: int | None):
    """Rounds without an end, or an error once most of them have not brought the values to rest."""
    yield from itertools.count() if most is None else range(most)
    raise RuntimeError(f"values still change after {most} rounds; raise max_rounds")


def run_vertex_program(
    vertices: DataFrame, edges: DataFrame, initial: Column, gather: Column, combine: Callable[[str], Column], apply: Column, changed: Column,
    max_rounds: int | None = None, stats: VertexRunStats | None = None,
) -> DataFrame:
    """(id, value) after rounds of messages from vertices whose value changed.

    gather is written over `value` of the sender, combine aggregates the column `message`, apply is written over `value` and
    `message` of the receiver, changed over `value` and `new`.
    """
    adj = symmetric(edges)
    state = stored(vertices.select("id", initial.alias("value")), "state")
    active = state
    for _ in rounds_up_to(max_rounds):
        sent = active.withColumnRenamed("id", "u").join(adj, "u").select(F.col("v").alias("id"), gather.alias("message"))
        received = sent.groupBy("id").agg(combine("message").alias("message"))
        moved = state.join(received, "id").withColumn("new", apply).where(changed).select("id", F.col("new").alias("value"))
        moved = stored(moved, "moved")
        n = moved.count()
        if stats is not None:
            stats.rounds.append({"active": active.count(), "messages": sent.count(), "changed": n})
        if not n:
            break
        after = state.join(moved.withColumnRenamed("value", "new"), "id", "left").select("id", F.coalesce("new", "value").alias("value"))
        after = stored(after, "state")
        forget(state)
        state, active = after, moved
    return state


def degrees(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    counts = symmetric(edges).groupBy(F.col("u").alias("id")).agg(F.count(F.lit(1)).alias("value"))
    return vertices.join(counts, "id", "left").select("id", F.coalesce("value", F.lit(0)).alias("value"))


def components(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """Smallest reachable id, by sending labels until none falls; pointer jumping keeps long paths short."""
    adj = symmetric(edges)
    state = stored(vertices.select("id", F.col("id").alias("value")), "labels")
    while True:
        low = adj.join(state.withColumnRenamed("id", "v"), "v").groupBy(F.col("u").alias("id")).agg(F.min("value").alias("m"))
        hooked = state.join(low, "id", "left").select("id", F.least("value", F.coalesce("m", "value")).alias("value"), F.col("value").alias("old"))
        heads = hooked.select(F.col("id").alias("value"), F.col("value").alias("up"))
        after = hooked.join(heads, "value").select("id", F.col("up").alias("value"), "old")
        after = stored(after, "labels")
        moved = after.where(F.col("value") != F.col("old")).limit(1).count()
        forget(state)
        state = after.select("id", "value")
        state._stored_path = after._stored_path
        if not moved:
            return state


def core_numbers(vertices: DataFrame, edges: DataFrame, max_rounds: int | None = None) -> DataFrame:
    """Core numbers: every vertex takes the largest h such that h neighbours have at least h, until nothing changes.

    Neighbours' values are counted by value before they are ordered, so a hub's task reads one row a value.
    """
    adj = symmetric(edges)
    state = stored(degrees(vertices, edges), "cores")
    for _ in rounds_up_to(max_rounds):
        values = adj.join(state.withColumnRenamed("id", "v"), "v").groupBy(F.col("u").alias("id"), "value").agg(F.count(F.lit(1)).alias("n"))
        above = W.partitionBy("id").orderBy(F.col("value").desc()).rowsBetween(W.unboundedPreceding, 0)
        best = values.withColumn("m", F.least("value", F.sum("n").over(above))).groupBy("id").agg(F.max("m").alias("h"))
        after = state.join(best, "id", "left").select("id", F.least("value", F.coalesce("h", F.lit(0))).cast("bigint").alias("value"), F.col("value").alias("old"))
        after = stored(after, "cores")
        moved = after.where(F.col("value") != F.col("old")).limit(1).count()
        forget(state)
        state = after.select("id", "value")
        state._stored_path = after._stored_path
        if not moved:
            break
    return state


def triangles(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """Triangles of each vertex; edges point to the end of larger degree, so a hub makes few pairs."""
    adj = symmetric(edges)
    deg = degrees(vertices, edges)
    rank = lambda c: F.struct(F.col(f"{c}_deg"), F.col(c))
    both = adj.join(deg.select(F.col("id").alias("u"), F.col("value").alias("u_deg")), "u").join(deg.select(F.col("id").alias("v"), F.col("value").alias("v_deg")), "v")
    up = both.where(rank("u") < rank("v")).select("u", "v")
    wedge = up.join(up.select("u", F.col("v").alias("w")), "u").where(F.col("v") != F.col("w"))
    found = wedge.join(up.select(F.col("u").alias("v"), F.col("v").alias("w")), ["v", "w"], "left_semi")
    corners = found.select(F.explode(F.array("u", "v", "w")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("value"))
    return vertices.join(corners, "id", "left").select("id", F.coalesce("value", F.lit(0)).alias("value"))


ALGORITHMS = {"degree": degrees, "components": components, "core_number": core_numbers, "triangles": triangles}


@dataclass
class GraphModel:
    """Versions of a graph: mutate() makes the next one, run() computes a named algorithm on it."""

    vertices: DataFrame
    edges: DataFrame

    def mutate(self, add_v: DataFrame | None = None, del_v: DataFrame | None = None, add_e: DataFrame | None = None, del_e: DataFrame | None = None) -> GraphModel:
        v, e = self.vertices, self.edges
        if add_v is not None:
            v = v.unionByName(add_v).distinct()
        if add_e is not None:
            more = add_e.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
            e = e.unionByName(more).distinct()
            v = v.unionByName(more.select(F.explode(F.array("src", "dst")).alias("id"))).distinct()
        if del_e is not None:
            gone = del_e.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
            e = e.join(gone, ["src", "dst"], "left_anti")
        if del_v is not None:
            v = v.join(del_v, "id", "left_anti")
            for end in ("src", "dst"):
                e = e.join(del_v.select(F.col("id").alias(end)), end, "left_anti")
        return GraphModel(v, e)

    def run(self, algorithm: str) -> DataFrame:
        if algorithm == "max_clique":
            sizes = clique_levels(self.edges.withColumn("g", F.lit(0)), ["g"])
            return sizes.agg(F.max("size").alias("value"))
        return ALGORITHMS[algorithm](self.vertices, self.edges)


def neighbour_lists(edges: DataFrame, keys: list[str], later_only: bool = False) -> DataFrame:
    """keys, u, nbrs (sorted ids)."""
    adj = symmetric(edges, keys)
    if later_only:
        adj = adj.where(F.col("v") > F.col("u"))
    return adj.groupBy(*keys, "u").agg(F.array_sort(F.collect_list("v")).alias("nbrs"))


def clique_levels(edges: DataFrame, keys: list[str], floor: int = 0, max_rows: int | None = None) -> DataFrame:
    """keys, members, size of all cliques of two or more, each once, level by level.

    A row holds its members in ascending order and the common later neighbours that may extend it. With floor, rows that can't
    reach it are cut. max_rows makes a level that outgrows it fail instead of being cut short.
    """
    later = stored(neighbour_lists(edges, keys, True), "later")
    level = later.select(*keys, F.array("u").alias("members"), F.col("nbrs").alias("cands"))
    out, size = None, 1
    while True:
        grown = level.select(*keys, "members", "cands", F.explode("cands").alias("u"))
        grown = grown.join(later, [*keys, "u"], "left").select(
            *keys, F.concat("members", F.array("u")).alias("members"),
            F.coalesce(F.array_intersect("cands", "nbrs"), F.array().cast("array<bigint>")).alias("cands"),
        )
        size += 1
        if floor:
            grown = grown.where(F.size("cands") + size >= floor)
        grown = stored(grown, "level")
        n = grown.count()
        if max_rows is not None and n > max_rows:
            raise RuntimeError(f"level {size} has {n} cliques; raise floor or max_rows")
        if not n and out is not None:
            return out
        rows = grown.select(*keys, "members", F.lit(size).cast("bigint").alias("size"))
        out = rows if out is None else out.unionByName(rows)
        if not n:
            return out
        level = grown


def peeled(edges: DataFrame, keys: list[str], floor: int, rounds: int = 3) -> DataFrame:
    """Edges whose ends can lie in a clique of floor vertices: both have floor - 1 neighbours that can, as far as so many rounds
    tell. Any number of rounds is safe, as only edges that can't are dropped."""
    for _ in range(rounds if floor > 2 else 0):
        able = symmetric(edges, keys).groupBy(*keys, "u").agg(F.count(F.lit(1)).alias("deg")).where(F.col("deg") >= floor - 1).drop("deg")
        for end in ("src", "dst"):
            edges = edges.join(able.withColumnRenamed("u", end), [*keys, end], "left_semi")
        edges = stored(edges.select(*keys, "src", "dst"), "peeled")
    return edges


def grow_clique_vertex(
    edges: DataFrame, seeds: DataFrame, keys: list[str], max_rounds: int | None = None, stats: VertexRunStats | None = None, first_only: bool = False
) -> DataFrame:
    """keys, x, size: the largest clique that holds x, for many seeds (keys, x) at once, by the vertex program.

    Every vertex u keeps cliques that hold x and u, at first {x} at x. A round unites the cliques of changed neighbours at u,
    keeps those u is adjacent to all members of, adds u, and passes on what is new; neighbours of u are scheduled then. Only x
    and its neighbours take part, as a clique with x lies there. Rows are exploded cliques, so state spills and no vertex gathers
    a set in memory. With first_only the clique is the largest of those whose smallest member is x: with all vertices as seeds
    that finds a graph's largest clique with each clique grown from one of its members only.
    """
    adj = symmetric(edges, keys)
    nbrs = stored(neighbour_lists(edges, keys), "nbrs")
    ego = adj.select(*keys, F.col("u").alias("x"), F.col("v").alias("u"))
    if first_only:
        ego = ego.where(F.col("x") < F.col("u"))
    ego = stored(ego.join(seeds.select(*keys, "x").distinct(), [*keys, "x"], "left_semi"), "ego")
    spot = [*keys, "x", "u", "clique"]
    delta = stored(seeds.select(*keys, "x", F.col("x").alias("u"), F.array("x").alias("clique")).distinct(), "delta")
    found, size = [delta.select(*keys, "x", F.lit(1).cast("bigint").alias("size"))], 1
    for _ in rounds_up_to(max_rounds):
        sent = delta.withColumnRenamed("u", "v").join(adj, [*keys, "v"]).select(*spot)
        here = sent.join(ego, [*keys, "x", "u"], "left_semi").dropDuplicates(spot).join(nbrs, [*keys, "u"])
        fit = here.where(~F.array_contains("clique", F.col("u")) & (F.size(F.array_intersect("clique", "nbrs")) == F.size("clique")))
        # a round's cliques have one member more than those of the round before, so none of them is known from earlier ones
        new = fit.select(*keys, "x", "u", F.array_sort(F.concat("clique", F.array("u"))).alias("clique")).dropDuplicates(spot)
        new = stored(new, "delta")
        n = new.count()
        if stats is not None:
            stats.rounds.append({"active": delta.select(*keys, "x", "u").distinct().count(), "messages": sent.count(), "changed": n})
        if not n:
            break
        size += 1
        found.append(new.select(*keys, "x", F.lit(size).cast("bigint").alias("size")))
        delta = new
    return reduce(DataFrame.unionByName, found).groupBy(*keys, "x").agg(F.max("size").alias("size"))
