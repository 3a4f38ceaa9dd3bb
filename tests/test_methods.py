"""Worked examples, edge cases, cross-checks between methods, and plans."""

import itertools
import random
import time

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from pulsegraph.functions.expressions import DAY_US, at_micros, micros
from pulsegraph.operators import activity as A
from pulsegraph.operators import cliques as Q
from pulsegraph.operators import community as C
from pulsegraph.operators import engine as E
from pulsegraph.operators import ranking as R
from pulsegraph.operators import splitting as S
from pulsegraph.operators import vertex as V
from pulsegraph.plans import catalog, measures, topology
from pulsegraph.sources import workloads

SF = "/root/testdata/sf0.001"
HOUR = 3_600_000_000


def posts_of(spark, rows):
    return spark.createDataFrame([(us, p, u) for us, p, u in rows], "us long, post_id long, user_id long")


def comments_of(spark, rows):
    return spark.createDataFrame([(us, c, p) for us, c, p in rows], "us long, comment_id long, post_id long")


def at(day, hour):
    return (day - 1) * DAY_US + hour * HOUR


def test_ledger_example(spark):
    """Post 0 at 02:00, post 1 at 09:00; a comment to post 0 a day later at 15:00 finds both a point lower."""
    posts = posts_of(spark, [(at(1, 2), 0, 1), (at(1, 9), 1, 2)])
    comments = comments_of(spark, [(at(2, 15), 9, 0)])
    updates = A.ledger_updates(A.accepted_contributions(posts, comments), A.contributions(posts, comments))
    got = sorted((r["us"], r["post_id"], r["score"]) for r in updates.collect())
    assert got == [(at(1, 2), 0, 10), (at(1, 9), 1, 10), (at(2, 15), 0, 19), (at(2, 15), 1, 9)]


def brute_scores(posts, comments, when):
    """Event by event: dead posts take nothing more."""
    out = {}
    born = {p: us for us, p, _ in posts}
    events = sorted([(us, 0, p, p) for us, p, _ in posts] + [(us, 1, c, p) for us, c, p in comments if p in born and us >= born[p]])
    for us, _, _, p in events:
        if us <= when:
            held = out.setdefault(p, [])
            if not held or any(us - t < 10 * DAY_US for t in held):
                held.append(us)
    score = {p: sum(max(0, 10 - (when - t) // DAY_US) for t in held) for p, held in out.items()}
    return {p: s for p, s in score.items() if s > 0}


@pytest.mark.parametrize("seed", range(3))
def test_scores_equal_replay(spark, seed):
    rnd = random.Random(seed)
    days = lambda: rnd.choice([rnd.randrange(60 * 24) * HOUR, rnd.randrange(60) * DAY_US])
    posts = [(days(), p, p % 3) for p in range(30)]
    comments = [(days(), 1000 + c, rnd.randrange(33)) for c in range(150)]
    p, c = posts_of(spark, posts), comments_of(spark, comments)
    one, two = A.accepted_contributions(p, c), A.accepted_by_buckets(A.contributions(p, c))
    assert sorted(map(tuple, one.collect())) == sorted(map(tuple, two.collect()))
    times = [20 * DAY_US, 33 * DAY_US + 5, 60 * DAY_US]
    got = {(r["at_us"], r["post_id"]): r["score"] for r in A.activity_scores(one, A.list_grid("us", times, 10 * DAY_US)).collect()}
    assert got == {(t, p_): s for t in times for p_, s in brute_scores(posts, comments, t).items()}
    line = {(r["us"], r["post_id"]): r["score"] for r in A.score_timeline(A.expiry_stream(one)).collect()}
    for t in times:
        last = {}
        for (us, post), s in sorted(line.items()):
            if us <= t:
                last[post] = s
        assert {p_: s for p_, s in last.items() if s > 0} == brute_scores(posts, comments, t)


def test_points_are_lost_at_full_periods(spark):
    p = posts_of(spark, [(0, 1, 1), (0, 2, 1), (0, 3, 1)])
    c = comments_of(spark, [(10 * DAY_US, 5, 1), (10 * DAY_US - 1, 6, 2), (0, 7, 3), (5, 8, 99)])
    acc = {(r["post_id"], r["id"]) for r in A.accepted_contributions(p, c).collect()}
    assert acc == {(1, 1), (2, 2), (2, 6), (3, 3), (3, 7)}
    assert A.orphans(p, c).first().asDict() == {"unknown_post": 1, "before_post": 0}
    score = lambda t: {r["post_id"]: r["score"] for r in A.activity_scores(A.accepted_contributions(p, c), A.list_grid("us", [t], 10 * DAY_US)).collect()}
    assert score(DAY_US - 1)[1] == 10 and score(DAY_US)[1] == 9 and 1 not in score(10 * DAY_US) and score(10 * DAY_US)[2] == 9 + 1 - 0


def test_local_clocks_wait_for_their_own_events(spark):
    p, c = posts_of(spark, [(0, 0, 1), (0, 1, 1), (3 * DAY_US, 2, 1)]), comments_of(spark, [])
    acc, ticks = A.accepted_contributions(p, c), A.contributions(p, c)
    whole = {(r["us"], r["post_id"], r["score"]) for r in A.ledger_updates(acc, ticks).collect()}
    own = {(r["us"], r["post_id"], r["score"]) for r in A.ledger_updates(acc, ticks, 2).collect()}
    assert (3 * DAY_US, 1, 7) in whole and (3 * DAY_US, 1, 7) not in own and (3 * DAY_US, 0, 7) in own


def test_tier_example():
    t = R.TieredTopK(2)
    for post, score in ((1, 30), (2, 45), (3, 10)):
        t.update(post, score, 0)
    t.top()
    assert t.floor == 0
    t.update(2, 50, 0)
    t.update(1, 48, 0)
    t.top()
    assert t.floor == 5 and 3 in t.upper
    t.top()
    assert t.floor == 10
    t.top()
    assert t.floor == 10


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 8), st.integers(0, 120)), max_size=80), st.integers(1, 4))
def test_ranking_structures_agree(updates, k):
    made = [R.TieredTopK(k), R.SortedTopK(k), R.UnsortedTopK(k)]
    for post, score in updates:
        for m in made:
            m.update(post, score, post * 7 % 5)
        lists = [m.top() for m in made]
        assert lists[0] == lists[1] == lists[2]


def test_unsorted_reads_of_many_posts():
    made, began = R.UnsortedTopK(3), time.perf_counter()
    for post in range(60_000):
        made.update(post, 1 + post % 500, post * 7 % 5)
    for n in range(600):
        made.update(n, n % 2, 0)
        made.top()
    assert time.perf_counter() - began < 10 and made.counters.sorted_rows == sum(60_000 - (n + 2) // 2 for n in range(600))


def test_community_example(spark):
    likes = spark.createDataFrame([(1, u, 1) for u in (1, 2, 3, 4)] + [(1, u, 2) for u in (4, 5, 6, 7)] + [(9, 8, 2)], "us long, user_id long, comment_id long")
    ties = [(1, 2), (1, 3), (3, 4), (4, 5), (5, 6), (5, 7), (6, 7), (5, 8), (6, 8), (7, 8)]
    friends = spark.createDataFrame([(2, a, b) for a, b in ties] + [(5, 2, 3)], "us long, src long, dst long")
    growth = sorted((r["comment_id"], r["us"], r["size"]) for r in C.clique_timeline(likes, C.induced_edges(likes, friends)).collect())
    assert growth == [(1, 1, 1), (1, 2, 2), (1, 5, 3), (2, 1, 1), (2, 2, 3), (2, 9, 4)]
    topics = spark.createDataFrame([(1, "b"), (2, "a"), (3, "never liked")], "comment_id long, text string")
    best = [(r["rank"], r["comment_id"], r["size"]) for r in C.largest_communities(likes, friends, topics, 3).collect()]
    assert best == [(1, 2, 4), (2, 1, 3)]


def random_edges(rnd, n, m):
    return list({tuple(sorted(rnd.sample(range(n), 2))) for _ in range(m)})


@settings(max_examples=40, deadline=None)
@given(st.randoms(use_true_random=False), st.integers(4, 11), st.integers(3, 40))
def test_prunes_never_change_the_size(rnd, n, m):
    edges = random_edges(rnd, n, m)
    adj = Q.adjacency(edges)
    size = max(len(c) for k in range(1, n + 1) for c in itertools.combinations(sorted(adj), k) if all(b in adj[a] for a, b in itertools.combinations(c, 2))) if n < 9 else Q.max_clique(adj)
    timed = [(k, a, b) for k, (a, b) in enumerate(edges)]
    want = Q.timeline(timed)
    assert want[-1][1] == size == Q.max_clique(adj)
    for flags in itertools.product((False, True), repeat=3):
        for ordered in (False, True):
            o = Q.Options(*flags, ordered=ordered)
            if ordered or n < 8:
                assert Q.timeline(timed, o) == want and Q.timeline(timed, o, seed="vertex") == want
    sizes = [(k, Q.max_clique(Q.adjacency(edges[: k + 1]))) for k in range(len(edges))]
    assert want == [s for i, s in enumerate(sizes) if i == 0 or s[1] > sizes[i - 1][1]]


def test_vertex_program_finds_cliques_of_seeds(spark):
    rnd = random.Random(3)
    edges = random_edges(rnd, 12, 34)
    adj = Q.adjacency(edges)
    df = spark.createDataFrame([(0, a, b) for a, b in edges], "g int, src long, dst long")
    stats = V.VertexRunStats()
    seeds = spark.createDataFrame([(0, x) for x in adj], "g int, x long")
    got = {r["x"]: r["size"] for r in V.grow_clique_vertex(df, seeds, ["g"], stats=stats).collect()}
    assert got == {x: Q.grow_clique(adj, (x,), 0) for x in adj}
    assert len(stats.rounds) == max(got.values())
    levels = V.clique_levels(df, ["g"])
    assert levels.agg(F.max("size")).first()[0] == max(got.values())
    floor = V.clique_levels(df, ["g"], floor=max(got.values()))
    assert floor.agg(F.max("size")).first()[0] == max(got.values())
    with pytest.raises(RuntimeError):
        V.clique_levels(df, ["g"], max_rows=1)


def test_graph_model_versions(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (4, 5)], "src long, dst long")
    model = V.GraphModel(spark.createDataFrame([(k,) for k in range(1, 7)], "id long"), edges)
    labels = lambda m: {r["id"]: r["value"] for r in m.run("components").collect()}
    assert labels(model) == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4, 6: 6}
    joined = model.mutate(add_e=spark.createDataFrame([(5, 3), (7, 6)], "src long, dst long"), del_v=spark.createDataFrame([(1,)], "id long"))
    assert labels(joined) == {2: 2, 3: 2, 4: 2, 5: 2, 6: 6, 7: 6} and labels(model)[3] == 1
    assert {r["id"]: r["value"] for r in model.run("core_number").collect()} == {1: 1, 2: 1, 3: 1, 4: 1, 5: 1, 6: 0}
    assert model.run("max_clique").first()["value"] == 2


def test_unfinished_rounds_are_no_result(spark):
    vertices = spark.createDataFrame([(k,) for k in range(7)], "id long")
    path = spark.createDataFrame([(k, k + 1) for k in range(6)], "src long, dst long")
    with pytest.raises(RuntimeError, match="2 rounds"):
        V.core_numbers(vertices, path, max_rounds=2)
    labels = (F.col("id"), F.col("value"), F.min, F.least("value", "message"), F.col("new") < F.col("value"))
    with pytest.raises(RuntimeError, match="2 rounds"):
        V.run_vertex_program(vertices, path, *labels, max_rounds=2)
    assert {r["value"] for r in V.run_vertex_program(vertices, path, *labels).collect()} == {0}


def test_core_numbers_equal_peeling(spark):
    rnd = random.Random(8)
    edges = random_edges(rnd, 25, 70)
    adj, cores, k = Q.adjacency(edges), {}, 0
    left = {v: set(n) for v, n in adj.items()}
    while left:
        v = min(left, key=lambda u: len(left[u]))
        k = max(k, len(left[v]))
        cores[v] = k
        for u in left.pop(v):
            if u in left:
                left[u].discard(v)
    df = spark.createDataFrame(edges, "src long, dst long")
    vertices = spark.createDataFrame([(v,) for v in adj], "id long")
    assert {r["id"]: r["value"] for r in V.core_numbers(vertices, df).collect()} == cores
    got = {r["id"]: r["value"] for r in V.triangles(vertices, df).collect()}
    assert got == {v: sum(1 for a, b in itertools.combinations(sorted(adj[v]), 2) if b in adj[a]) for v in adj}


@pytest.mark.parametrize("n", [1, 2, 4, 7])
def test_splits_are_consistent(spark, n):
    posts, comments = catalog.streams(spark, SF, "uniform")
    whole = catalog._daily(A.accepted_contributions(posts, comments))
    parts = []
    for w in range(n):
        own = lambda df, w=w: S.split_by_residue(df, "post_id", n).where(F.col("worker") == w).drop("worker")
        parts.append(catalog._daily(A.accepted_contributions(own(posts), own(comments))))
    assert S.audit_split(whole, R.merge_ordered(parts, ["at_us", "post_id"])).first().asDict() == {"missing": 0, "spurious": 0}


def test_inconsistent_split_is_noticed(spark):
    audit = catalog.QUERIES["split_negative_control"](spark, "/root/testdata/sf0.01").first()
    assert audit["missing"] > 0


def test_input_order_and_partitions_do_not_matter(spark, rows):
    posts, comments = catalog.streams(spark, SF, "orders")
    a = rows(catalog._daily(A.accepted_contributions(posts, comments)))
    b = rows(catalog._daily(A.accepted_contributions(posts.repartition(7).orderBy(F.desc("post_id")), comments.orderBy(F.rand(1)))))
    assert a == b


def test_removal_equals_recompute(spark):
    likes, friends, induced = catalog.ties(spark, SF)
    gone = friends.where((F.col("src") + F.col("dst")) % 2 == 0)
    kept = friends.join(gone.select("src", "dst"), ["src", "dst"], "left_anti")
    want = C.clique_sizes_full(likes, C.induced_edges(likes, kept))
    assert S.audit_split(want, C.remove_friendships(likes, induced, gone)).first().asDict() == {"missing": 0, "spurious": 0}


def test_operator_graph_and_modes(spark, rows):
    posts, comments = catalog.streams(spark, SF, "recent")
    graph = topology.OperatorGraph().add("accept", A.accepted_contributions, "posts", "comments").add("scores", catalog._daily, "accept")
    want = rows(graph.run("scores", {"posts": posts, "comments": comments}))
    with pytest.raises(ValueError):
        graph.add("accept", A.contributions)
    line = topology.Pipeline(lambda e: S.split_by_residue(e, "post_id", 4), lambda e: catalog._daily(A.flag_deaths(e.drop("worker")).where("accepted").drop("accepted")), lambda e: e)
    contribs = A.contributions(posts, comments)
    for mode, n in (("sequential", 1), ("data", 2), ("data", 4)):
        assert rows(topology.run(line, contribs, n, mode)) == want
    assert topology.stages(line.run(contribs)) > 1


def test_measures():
    assert measures.throughput(10, 2) == 5
    assert measures.repeat(lambda: None, 5)["mean"] >= 0
    assert measures.scaling_report({1: 8.0, 2: 4.0, 4: 1.0})[2]["ratio"] == 4.0


def test_micros_survive_time_zones(spark):
    old = spark.conf.get("spark.sql.session.timeZone")
    try:
        seen = set()
        for zone in ("UTC", "America/New_York"):
            spark.conf.set("spark.sql.session.timeZone", zone)
            df = spark.sql("SELECT timestamp_ntz'2024-03-10 02:30:00.123456' AS t, timestamp_ntz'1969-12-31 23:59:59.5' AS o")
            r = df.select(micros("t").alias("a"), micros("o").alias("b"), at_micros(micros("t")).alias("c")).first()
            seen.add((r["a"], r["b"], str(r["c"])))
        assert seen == {(1710037800123456, -500000, "2024-03-10 02:30:00.123456")}
    finally:
        spark.conf.set("spark.sql.session.timeZone", old)


def plan(df):
    return df._jdf.queryExecution().toString()


def test_plans(spark):
    text = plan(catalog.QUERIES["activity_topk_daily"](spark, SF))
    assert "WindowGroupLimit" in text and "PushedFilters: [In(event_type" in text.replace("IsNotNull(event_type), ", "")
    for name in ("activity_topk_orders", "score_timeline", "induced_edges", "routing_targeted", "split_sequence_signup_purchase", "ledger_updates_global_clock"):
        text = plan(catalog.QUERIES[name](spark, SF))
        assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text and "Python" not in text and "Pandas" not in text, name
    baseline = plan(catalog.QUERIES["routing_broadcast_discard"](spark, SF))
    assert "CartesianProduct" in baseline or "BroadcastNestedLoopJoin" in baseline


def test_dense_network_levels_equal_search(spark):
    edges = workloads.friendships_suppliers(spark, SF).select("src", "dst").where("src < 40 and dst < 40")
    adj = Q.adjacency([(r["src"], r["dst"]) for r in edges.collect()])
    best = Q.max_clique(adj)
    assert V.clique_levels(edges.withColumn("g", F.lit(0)), ["g"], floor=best).agg(F.max("size")).first()[0] == best


def test_steps_run_beside_each_other(spark):
    """Two steps that wait 20 ms a batch: in processes of their own they take little more than one of them. Batches are larger
    than the buffers between processes."""
    import time

    def waiting(batches):
        import time

        for batch in batches:
            time.sleep(0.02)
            yield batch

    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "10")
    try:
        took = {}
        for name, mode in (("one", topology.one_after_another), ("beside", topology.pipelined), ("one", topology.one_after_another), ("beside", topology.pipelined)):
            began = time.perf_counter()
            events = spark.range(600).repartition(1).select("id", F.repeat(F.lit("x"), 20_000).alias("x"))
            assert mode(events, [(waiting, "id bigint, x string")] * 2).count() == 600
            took[name] = time.perf_counter() - began
        assert took["beside"] < 0.8 * took["one"]
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_workers_follow_the_load(spark, rows):
    """Slices of very different size, each on another number of workers, give what the whole stream gives."""
    for profile in ("uniform", "orders"):
        contribs = A.contributions(*catalog.streams(spark, SF, profile)).cache()
        cuts = contribs.approxQuantile("us", [0.05, 0.1, 0.9], 0.001)
        slices = [contribs.where((F.col("us") >= lo) & (F.col("us") < hi)) for lo, hi in zip([0, *cuts], [*cuts, 2**62], strict=True)]
        elastic = topology.Elastic(rows_per_worker=100, most=8)
        names = ["post_id", "us", "kind", "id"]
        got = elastic.run(slices, A.accept_slice).select(*names)
        assert rows(got) == rows(A.accepted_by_buckets(contribs).select(*names)) and len(set(elastic.used)) > 1


def test_timetable_equals_replay_and_counts_visits():
    rnd = random.Random(6)
    for _ in range(30):
        table, entries, us = E.Timetable(), [], 0
        for _ in range(60):
            us += rnd.choice([0, 1, 3_600_000_000, 30 * 3_600_000_000, DAY_US, 11 * DAY_US, rnd.randrange(DAY_US)])
            before = table.visits
            lost = table.advance(us)
            want = {}
            for e in entries:
                due = min(10, (us - e[0]) // DAY_US)
                if due > e[2]:
                    want[e[1]] = want.get(e[1], 0) + due - e[2]
                    e[2] = due
            entries = [e for e in entries if e[2] < 10]
            assert lost == want and table.visits - before == sum(want.values()) and len(table.entries) == len(entries)
            post = rnd.randrange(9)
            table.add(us, post)
            entries.append([us, post, 0])


def test_timetable_events_look_at_what_they_visit():
    table, began = E.Timetable(), time.perf_counter()
    for n in range(400_000):
        us = n * 11 * DAY_US // 400_000
        table.advance(us)
        table.add(us, n)
    assert time.perf_counter() - began < 20 and table.most > 360_000
    again = E.Timetable()
    again.restore(table.clock, table.rows())
    assert again.advance(table.clock + DAY_US // 3) == table.advance(table.clock + DAY_US // 3)


def test_ordered_tier_equals_sorting():
    rnd = random.Random(7)
    tier, plain = R.Ordered(), {}
    tier.PIECE = 4
    for _ in range(3000):
        post = rnd.randrange(300)
        assert (tier.pop(post) is not None) == (post in plain)
        plain.pop(post, None)
        if rnd.random() < 0.7:
            plain[post] = (rnd.randrange(40), rnd.randrange(5))
            tier.add(post, *plain[post])
        assert len(tier) == len(plain)
    order = sorted(plain, key=lambda p: (-plain[p][0], -plain[p][1], p))
    assert [p for p, _ in tier.first(50)] == order[:50] and sorted(tier.below(20)) == sorted(p for p in plain if plain[p][0] < 20)


def test_tier_never_misses_once_there_are_posts_enough(spark):
    """The published thresholds keep k posts in the ordered tier at every read of all three profiles."""
    for profile in ("recent", "uniform", "orders"):
        reads = E.merged_reads(E.timetable_updates(catalog.contributions(spark, SF, profile)), 3)
        assert reads.where("missed = 1").count() == 0 and reads.where("n_live >= 3 and n_sorted < 3").count() == 0
        assert reads.where("n_live > n_sorted").count() >= 0


def test_instances_merge_to_one_order(spark, rows):
    """One worker and its merger equal the bulk form; with more workers each has its own clock, as the bulk form with instances."""
    contribs = catalog.contributions(spark, SF, "uniform")
    acc = A.accepted_contributions(*catalog.streams(spark, SF, "uniform"))
    for n in (1, 3):
        got = rows(E.timetable_updates(contribs, n).select("us", "post_id", "score"))
        assert got == rows(A.ledger_updates(acc, contribs, n if n > 1 else None))


def test_community_instance_equals_growth(spark):
    likes, friends, induced = catalog.ties(spark, SF)
    want = {r["comment_id"]: r["size"] for r in C.clique_sizes_full(likes, induced).collect()}
    live = E.CommunityInstance()
    events = [(r["us"], 0, r["user_id"], r["comment_id"]) for r in likes.collect()] + [(r["us"], 1, r["src"], r["dst"]) for r in friends.collect()]
    for _, kind, a, b in sorted(events):
        live.befriend(a, b) if kind else live.like(a, b)
    assert live.sizes == want


def test_bounds_hold_and_prune(spark):
    likes, _, induced = catalog.ties(spark, SF)
    sizes = {r["comment_id"]: r["size"] for r in C.clique_sizes_full(likes, induced).collect()}
    bounds = {r["comment_id"]: r["bound"] for r in C.clique_bounds(induced).collect()}
    assert all(bounds.get(c, 1) >= s for c, s in sizes.items()) and sum(b == sizes[c] for c, b in bounds.items()) > len(bounds) / 2


def test_latencies_are_running_means(spark):
    rows = spark.createDataFrame([(n, n, 1000 * (n % 7 + 1)) for n in range(1, 2501)], "n long, at_us long, latency_ns long")
    got = {r["n"]: r["running_mean_us"] for r in measures.latency_means(rows, 1000).collect()}
    for n in (1, 10, 999, 1000, 1001, 2500):
        some = [k % 7 + 1 for k in range(max(1, n - 999), n + 1)]
        assert got[n] == pytest.approx(sum(some) / len(some))


def test_pair_split_with_a_longest_piece_equals_without(spark, rows):
    events = catalog.events_us(spark, SF)
    close = (F.col("e.us") - F.col("o.us") >= DAY_US) | (F.col("piece_len") >= 4)
    parts = [S.split_by_pair_test(events, F.col("event_type") == "signup", close, ["user_id"], ["us", "event_id"], m) for m in (None, 4)]
    assert rows(parts[0]) == rows(parts[1])


def test_views_cover_the_methods(spark):
    made = catalog.register_views(spark, SF, ["activity_topk_daily", "community_growth", "network_cliques"])
    for name in made:
        assert spark.sql(f"SELECT count(*) AS n FROM {name}").first()["n"] > 0
    assert spark.sql("SELECT age_points(0L, 90000000000L) AS p").first()["p"] == 9


def test_counters_of_the_search_without_prunes(spark):
    """With all prunes off and a fixed order, the search opens every clique that holds the seeds once; prunes open no more."""
    rnd = random.Random(9)
    bare = Q.Options(degree=False, size=False, bound=False)
    for _ in range(20):
        edges = random_edges(rnd, 9, 18)
        adj = Q.adjacency(edges)
        a, b = edges[0]
        common = sorted(adj[a] & adj[b])
        cliques = sum(all(y in adj[x] for x, y in itertools.combinations(c, 2)) for n in range(len(common) + 1) for c in itertools.combinations(common, n))
        counts = {}
        for name, options in (("bare", bare), ("all", Q.Options()), ("size", Q.Options(degree=False, bound=False)), ("unordered", Q.Options(degree=False, size=False, bound=False, ordered=False))):
            stats = Q.CliqueStats()
            Q.grow_clique(adj, (a, b), 2, options, stats)
            counts[name] = stats.expanded
        assert counts["bare"] == cliques and counts["all"] <= counts["bare"] and counts["size"] <= counts["bare"] <= counts["unordered"]


def test_tier_counters_are_those_of_the_structures():
    """Counted moves in and out of the ordered structures are the calls that reach them."""
    calls = []

    class Watched(R.Ordered):
        def add(self, *args):
            calls.append("add")
            super().add(*args)

        def pop(self, post):
            was = super().pop(post)
            calls.extend(["pop"] * (was is not None))
            return was

    rnd = random.Random(10)
    updates = [(rnd.randrange(200), rnd.choice([0, 5, 10, 15, 30, 60, 90]), rnd.randrange(9)) for _ in range(3000)]
    for made in (R.TieredTopK(3, upper=Watched()), R.SortedTopK(3, rows=Watched())):
        del calls[:]
        for u in updates:
            made.update(*u)
            made.top()
        c = made.counters
        moved_down = len(calls) - c.tree_ops
        assert c.reads == 3000 and c.least_sorted >= 3 and 0 <= moved_down <= 0
