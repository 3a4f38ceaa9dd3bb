"""Table and aggregate functions in Python, for semantics that built-in functions lack."""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..operators.cliques import adjacency


def maximal(adj: dict[int, set[int]]):
    """All maximal cliques, each once, by extension with a pivot."""
    todo = [([], set(adj), set())]
    while todo:
        clique, able, done = todo.pop()
        if not able and not done:
            yield sorted(clique)
            continue
        pivot = max(able | done, key=lambda v: len(adj[v] & able))
        for v in sorted(able - adj[pivot]):
            todo.append(([*clique, v], able & adj[v], done & adj[v]))
            able = able - {v}
            done = done | {v}


class MaximalCliques:
    """maximal_cliques(edges): one row a maximal clique of an array of (src, dst)."""

    def eval(self, edges):
        for clique in maximal(adjacency((e[0], e[1]) for e in edges or () if e[0] != e[1])):
            yield (clique,)


maximal_cliques = F.udtf(MaximalCliques, returnType="clique array<bigint>")


def top_scores(k: int):
    """A grouped aggregate: the k largest values, largest first."""

    @F.pandas_udf("array<bigint>")
    def top(values: pd.Series) -> list:
        return heapq.nlargest(k, values.dropna().astype("int64").tolist())

    return top


def register_table_functions(spark: SparkSession) -> None:
    spark.udtf.register("maximal_cliques", maximal_cliques)
