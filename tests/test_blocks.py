"""Graphs given by blocks: their edges are never written, and no block is cut."""

import datetime
import itertools
import math
from collections import Counter

import pytest
from pyspark.sql import functions as F

from pulsegraph.operators import cliques as Q
from pulsegraph.operators import community as C
from pulsegraph.operators import vertex as V
from pulsegraph.plans import catalog
from pulsegraph.sources import workloads

DAYS = [datetime.datetime(1995, 1, 1) + datetime.timedelta(days=k) for k in range(40)]


@pytest.fixture
def orders(spark, tmp_path):
    """A folder with an orders table from rows (customer, day, status)."""

    def made(rows):
        table = [(k, c, status, DAYS[day] if day is not None else None, "1-URGENT") for k, (c, day, status) in enumerate(rows)]
        schema = "o_orderkey long, o_custkey long, o_orderstatus string, o_orderdate timestamp_ntz, o_orderpriority string"
        spark.createDataFrame(table, schema).write.parquet(str(tmp_path / "orders.parquet"))
        return str(tmp_path)

    return made


@pytest.fixture
def no_edges(monkeypatch):
    def fail(*_, **__):
        raise AssertionError("the edges of the blocks were written out")

    monkeypatch.setattr(workloads, "network_edges", fail)


def asked(spark, name, folder):
    return {tuple(r) for r in catalog.QUERIES[name](spark, folder).collect()}


#: a chain of blocks over days, a pair apart, customers without any tie, nulls, and repeats
CHAIN = [(c, c // 2 + k, "O") for c in range(1, 13) for k in (0, 1)] + [(30, 20, "O"), (31, 20, "O"), (31, 20, "F"), (40, 21, "O"), (40, 21, "F"), (41, None, "O"), (None, 20, "O")]
CHAIN_LABELS = {(c, 1) for c in range(1, 13)} | {(30, 30), (31, 30)}


def test_components_write_no_edges(spark, orders, no_edges):
    assert asked(spark, "network_components", orders(CHAIN)) == CHAIN_LABELS


def test_labels_program_writes_no_edges(spark, orders, no_edges):
    assert asked(spark, "network_labels_program", orders(CHAIN)) == CHAIN_LABELS


#: more customers of one date and priority than LARGE_BLOCK, of two statuses
WIDE = [(c, 0, "OF"[c % 2]) for c in range(catalog.LARGE_BLOCK + 2)]


def test_components_of_large_blocks(spark, orders):
    assert asked(spark, "network_components", orders(WIDE)) == {(c, 0) for c, _, _ in WIDE}


def test_labels_program_over_large_blocks(spark, orders):
    assert asked(spark, "network_labels_program", orders(WIDE)) == {(c, 0) for c, _, _ in WIDE}


#: blocks that overlap in part, so that cliques lie across blocks, and customers that are alike
MIXED = [(c, day, "O") for day in range(14) for c in range(24) if (c * 7 + day * day) % 5 < 2 or (c // 6 + day) % 9 == 0] + [(c, 30, "O") for c in range(50, 60)]


def plain_graph(rows):
    days = {}
    for c, day, _ in rows:
        days.setdefault(day, set()).add(c)
    return Q.adjacency(pair for own in days.values() for pair in itertools.combinations(sorted(own), 2))


def plain_cliques(adj):
    """All cliques of two or more, by growing each by later vertices."""
    out, level = [], [((v,), {u for u in adj[v] if u > v}) for v in adj]
    while level:
        level = [((*m, v), {u for u in left & adj[v] if u > v}) for m, left in level for v in left]
        out += [m for m, _ in level]
    return out


def test_triangles_write_no_edges(spark, orders, no_edges):
    adj = plain_graph(MIXED)
    found = Counter(v for m in plain_cliques(adj) if len(m) == 3 for v in m)
    assert asked(spark, "network_triangles", orders(MIXED)) == {(v, found[v]) for v in adj}


@pytest.mark.parametrize("name", ["network_triangles", "network_components", "network_labels_program"])
def test_no_ties_no_rows(spark, orders, no_edges, name):
    assert asked(spark, name, orders([(1, 0, "O"), (1, 0, "O"), (2, 1, "O"), (None, 1, "O")])) == set()


def test_triangles_of_large_blocks(spark, orders):
    n = len(WIDE)
    assert asked(spark, "network_triangles", orders(WIDE)) == {(c, (n - 1) * (n - 2) // 2) for c, _, _ in WIDE}


def test_core_numbers_write_no_edges(spark, orders, no_edges):
    edges = {(min(a, b), max(a, b)) for a, near in plain_graph(MIXED).items() for b in near}
    df = spark.createDataFrame(sorted(edges), "src long, dst long")
    vertices = spark.createDataFrame([(v,) for v in plain_graph(MIXED)], "id long")
    assert asked(spark, "network_core_number", orders(MIXED)) == {tuple(r) for r in V.core_numbers(vertices, df).collect()}


def test_largest_cliques_write_no_edges(spark, orders, no_edges):
    best = {}
    for m in plain_cliques(plain_graph(MIXED)):
        best |= {v: max(len(m), best.get(v, 0)) for v in m}
    assert asked(spark, "network_max_clique_of", orders(MIXED)) == set(best.items())


def test_cliques_are_counted_unlisted(spark, orders, no_edges):
    counts = Counter(len(m) for m in plain_cliques(plain_graph(MIXED)))
    assert asked(spark, "network_cliques", orders(MIXED)) == set(counts.items())


def test_a_block_of_60_is_counted(spark, orders):
    wide = [(c, c // 60, "O") for c in range(61)]
    assert asked(spark, "network_cliques", orders(wide)) == {(k, math.comb(60, k)) for k in range(2, 61)}


def test_counts_beyond_a_bigint_are_no_result(spark, orders):
    with pytest.raises(Exception, match="than a bigint holds"):
        asked(spark, "network_cliques", orders([(c, 0, "O") for c in range(80)]))


def test_largest_cliques_of_large_blocks(spark, orders):
    assert asked(spark, "network_max_clique_of", orders(WIDE)) == {(c, len(WIDE)) for c, _, _ in WIDE}


def test_cliques_of_large_blocks(spark, orders):
    n = len(WIDE)
    assert asked(spark, "network_cliques", orders(WIDE)) == {(k, math.comb(n, k)) for k in range(2, n + 1)}


def test_friends_by_group_are_not_paired(spark, monkeypatch):
    likes = spark.createDataFrame([(10 + u, u, c) for u in range(12) for c in range(4) if (u * 5 + c) % 3], "us long, user_id long, comment_id long")
    members = spark.createDataFrame([(u, 15 + u % 2, u % 4 if u else None) for u in range(12)], "user_id long, us long, team long")
    two = members.select(F.col("user_id").alias("dst"), F.col("us").alias("us2"), "team")
    friends = members.withColumnRenamed("user_id", "src").join(two, "team").where("src < dst").select("src", "dst", F.greatest("us", "us2").alias("us"))
    want = {tuple(r) for r in C.induced_edges(likes, friends).select("comment_id", "src", "dst", "us").collect()}
    got = [tuple(r) for r in C.induced_in_groups(likes, members).select("comment_id", "src", "dst", "us").collect()]
    assert want and set(got) == want and len(got) == len(want)

    def fail(*_, **__):
        raise AssertionError("all friends were paired")

    monkeypatch.setattr(workloads, "friendships_segments", fail)
    assert len(asked(spark, "community_topk_blocks", "/root/testdata/sf0.001")) == catalog.K
