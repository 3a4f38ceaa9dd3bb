"""Structured Streaming faces of the methods; with all input consumed each gives what its batch face gives.

Jobs run with availableNow over a replay folder and return the result as a DataFrame. Stateful steps are keyed by user, so
micro-batches may be cut anywhere as long as files come in time order; merges and stores live in foreachBatch.
"""

from __future__ import annotations

import json
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.expressions import DAY_US, micros
from ..operators import activity, cliques, community, engine
from ..operators.ranking import TieredTopK, activity_order, rank_communities, topk_tiered, topk_unsorted
from ..sources.tables import load, read_replay, shared_folder

FILES = 5
#: progress of the micro-batches run so far, for latency and state reports
progress: list[dict] = []


def replay_events(spark: SparkSession, sf_dir: str, files: int = FILES) -> str:
    """The events as files that follow each other in time; file streams read in the order of writing."""
    events = load(spark, sf_dir, "events")
    low, high = events.select(micros(F.min("ts")), micros(F.max("ts"))).first()
    path = shared_folder(spark, "replay")
    step = (high - low) // files + 1
    for n in range(files):
        part = events.where((micros("ts") >= low + n * step) & (micros("ts") < low + (n + 1) * step))
        part.coalesce(1).sortWithinPartitions("ts", "event_id").write.mode("append").parquet(path)
    return path


def _run(stream: DataFrame, mode: str, each: Callable[[DataFrame, int], None], folder: str | None = None) -> None:
    """Consume what is there; with the folder of an earlier run the query goes on where that one stopped."""
    folder = folder or shared_folder(stream.sparkSession, "stream")
    query = stream.writeStream.outputMode(mode).option("checkpointLocation", folder).trigger(availableNow=True).foreachBatch(each).start()
    query.awaitTermination()
    progress.extend(json.loads(p.json) if hasattr(p, "json") else p for p in query.recentProgress)


def _latest(stream: DataFrame) -> DataFrame:
    """The last complete result of an aggregating stream."""
    out = shared_folder(stream.sparkSession, "result")
    _run(stream, "complete", lambda df, _: df.write.mode("overwrite").parquet(out))
    return stream.sparkSession.read.parquet(out)


def _appended(stream: DataFrame, mode: str = "append", out: str | None = None, folder: str | None = None) -> DataFrame:
    """Rows appended by all micro-batches; a batch that is run again replaces its own rows."""
    out = out or shared_folder(stream.sparkSession, "result")
    _run(stream, mode, lambda df, n: df.write.mode("overwrite").parquet(f"{out}/batch={n}"), folder)
    return stream.sparkSession.read.parquet(out).drop("batch")


def closed_windows(spark: SparkSession, path: str, length: str = "1 day", delay: str = "1 hour", out: str | None = None, folder: str | None = None) -> DataFrame:
    """Windows once the watermark has passed them; events that come later than the delay are dropped and counted in progress."""
    events = read_replay(spark, path).withWatermark("ts", delay)
    counts = events.groupBy(F.window("ts", length).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return _appended(counts.select(F.unix_micros("w.start").alias("window_us"), "n"), out=out, folder=folder)


def tumbling_counts(spark: SparkSession, path: str, length: str = "1 day") -> DataFrame:
    events = read_replay(spark, path).withWatermark("ts", "1 hour")
    counts = events.groupBy(F.window("ts", length).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return _latest(counts.select(F.unix_micros("w.start").alias("window_us"), "event_type", "n"))


def sliding_counts(spark: SparkSession, path: str, length: str = "7 days", slide: str = "1 day") -> DataFrame:
    events = read_replay(spark, path).withWatermark("ts", "1 hour")
    return _latest(events.groupBy(F.window("ts", length, slide).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.unix_micros("w.start").alias("window_us"), "n"))


def session_counts(spark: SparkSession, path: str, gap: str = "12 hours") -> DataFrame:
    events = read_replay(spark, path).withWatermark("ts", "1 hour")
    sessions = events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return _latest(sessions.select("user_id", F.unix_micros("w.start").alias("start_us"), "n"))


def deduplicated(spark: SparkSession, path: str) -> DataFrame:
    """Events once each, although every one is sent twice."""
    events = read_replay(spark, path)
    twice = events.unionByName(events).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])
    return _appended(twice.select("event_id", "user_id", "event_type"))


def interval_joined(spark: SparkSession, path: str, hours: int = 6) -> DataFrame:
    """Signups with purchases of the user at most some hours later."""
    first = read_replay(spark, path).where(F.col("event_type") == "signup").select(F.col("event_id").alias("signup_id"), "user_id", F.col("ts").alias("from_ts"))
    then = read_replay(spark, path).where(F.col("event_type") == "purchase").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("buyer"), F.col("ts").alias("to_ts"))
    on = (F.col("user_id") == F.col("buyer")) & (F.col("to_ts") >= F.col("from_ts")) & (F.col("to_ts") <= F.col("from_ts") + F.expr(f"interval {hours} hours"))
    met = first.withWatermark("from_ts", "10 days").join(then.withWatermark("to_ts", "10 days"), on)
    return _appended(met.select("user_id", "signup_id", "purchase_id"))


_STATE = "post_id bigint, post_us bigint, last_us bigint"
_ACCEPTED = "post_id bigint, post_us bigint, user_id bigint, us bigint, kind int, id bigint"


_LIVE = "at_us bigint, rank int, post_id bigint, score bigint, floor bigint"


def accept_events(key, batches, state: GroupState):
    """One user's events of a micro-batch in time order: posts open, comments go to the latest post unless it is dead.

    A dead post is forgotten, by the comment that comes too late or by the timer set to its life's end, whichever is first: a user
    without state is one whose comments count for nothing, just as a dead post's do.
    """
    columns = {c: "int64" for c in ("post_id", "post_us", "user_id", "us", "id")} | {"kind": "int32"}
    names = ["post_id", "post_us", "user_id", "us", "kind", "id"]
    if state.hasTimedOut:
        state.remove()
        yield pd.DataFrame([], columns=names).astype(columns)
        return
    rows = pd.concat(list(batches)).sort_values(["us", "event_id"], kind="stable")
    post = list(state.get) if state.exists else None
    life, out = activity.START * DAY_US, []
    for event_id, us, kind in rows[["event_id", "us", "event_type"]].itertuples(index=False, name=None):
        if post and us - post[2] >= life:
            post = None
        if kind == "signup":
            post = [event_id, us, us]
            out.append((event_id, us, key[0], us, 0, event_id))
        elif post:
            post[2] = us
            out.append((post[0], post[1], key[0], us, 1, event_id))
    if post:
        state.update(tuple(post))
        state.setTimeoutTimestamp(max((post[2] + life) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
    elif state.exists:
        state.remove()
    yield pd.DataFrame(out, columns=names).astype(columns)


def activity_topk(spark: SparkSession, path: str, grid, k: int) -> tuple[DataFrame, DataFrame]:
    """(ranking at the grid's times, ranking after each micro-batch) from accepted contributions kept by user.

    The ranking after a micro-batch reads the batches of the last life only and ranks the posts at or above a floor, which moves
    by the k-th score as the two-tier merger's does; a batch that finds fewer than k there ranks all.
    """
    events = read_replay(spark, path).where(F.col("event_type").isin("signup", "click", "view")).withWatermark("ts", "1 hour")
    rows = events.select("event_id", F.unix_micros("ts").alias("us"), "user_id", "event_type", "ts")
    kept = rows.groupBy("user_id").applyInPandasWithState(accept_events, _ACCEPTED, _STATE, "append", GroupStateTimeout.EventTimeTimeout)
    store, live = shared_folder(spark, "accepted"), shared_folder(spark, "live")
    life = activity.START * DAY_US
    lasts: dict[int, int] = {}
    tier = TieredTopK(k)

    def merge(df: DataFrame, n: int) -> None:
        df.write.mode("overwrite").parquet(f"{store}/batch={n}")
        clock = spark.read.schema(_ACCEPTED).parquet(f"{store}/batch={n}").agg(F.max("us")).first()[0]
        if clock is None:
            return
        lasts[n] = clock
        # contributions older than their points no longer count, so the read is bounded by a life
        folders = [f"{store}/batch={b}" for b, us in lasts.items() if us > clock - life]
        alive = spark.read.schema(_ACCEPTED).parquet(*folders).where((F.col("us") <= clock) & (F.col("us") > clock - life))
        scores = activity.activity_scores(alive, F.array(F.lit(clock).cast("bigint")))
        floor = tier.floor
        ranked = topk_tiered(scores, k, activity_order(), ["at_us"], F.lit(floor)).select("at_us", "rank", "post_id", "score", F.lit(floor).cast("bigint").alias("floor"))
        ranked.write.mode("overwrite").parquet(f"{live}/batch={n}")
        kth = spark.read.schema(_LIVE).parquet(f"{live}/batch={n}").where(F.col("rank") == k).select("score").first()
        if kth is not None:
            tier.move(kth[0])

    _run(kept, "append", merge)
    accepted = spark.read.schema(_ACCEPTED).parquet(store)
    scores = activity.activity_scores(accepted, grid(F.col("us")))
    ranked = topk_unsorted(scores, k, activity_order(), ["at_us"]).select("at_us", "rank", "post_id", "score")
    return ranked, spark.read.schema(_LIVE).parquet(live)


def replay_ties(likes: DataFrame, friendships: DataFrame, files: int = FILES) -> str:
    """Likes and friendships as one stream in time order: kind, us, a, b."""
    both = likes.select(F.lit("like").alias("kind"), "us", F.col("user_id").alias("a"), F.col("comment_id").alias("b")).unionByName(
        friendships.select(F.lit("friend").alias("kind"), "us", F.col("src").alias("a"), F.col("dst").alias("b"))
    )
    return replay_rows(both, "ties", files)


def replay_rows(rows: DataFrame, label: str, files: int = FILES) -> str:
    """Rows with a column us as files that follow each other in time."""
    low, high = rows.agg(F.min("us"), F.max("us")).first()
    path = shared_folder(rows.sparkSession, label)
    step = ((high or 0) - (low or 0)) // files + 1
    for n in range(files):
        part = rows.where((F.col("us") >= (low or 0) + n * step) & (F.col("us") < (low or 0) + (n + 1) * step))
        part.coalesce(1).write.mode("append").parquet(path)
    return path


_LEDGER = "clock bigint, tods array<bigint>, posts array<bigint>, points array<bigint>"
_CHANGED = "us bigint, post_id bigint, score bigint, lost bigint"


def advance_ledger(key, batches, state: GroupState):
    """One worker's events of a micro-batch through its timetable. The state is the timetable: entries that have points left, in
    order of time of day, and the clock; scores of posts are sums over their entries, so dead posts leave nothing behind."""
    live = engine.ActivityInstance()
    if state.exists:
        clock, tods, posts, points = state.get
        live.table.restore(clock, list(zip(tods, posts, points, strict=True)))
        for post, left in zip(posts, points, strict=True):
            live.scores[post] = live.scores.get(post, 0) + left
    rows = pd.concat(list(batches)).sort_values(["us", "kind", "id"], kind="stable")
    events = list(rows[["us", "kind", "post_id"]].itertuples(index=False, name=None))
    out = list(engine.moments(live, events))
    entries = live.table.rows()
    state.update((live.table.clock, *([e[k] for e in entries] for k in range(3))))
    yield pd.DataFrame(out, columns=["us", "post_id", "score", "lost"]).astype("int64")


def ledger_updates(spark: SparkSession, path: str, instances: int) -> DataFrame:
    """us, post_id, score, lost: the updates of timetables kept as state by worker (post_id mod instances), from a replay of
    contributions. An event waits for the next micro-batch if its moment is cut in two; files by ranges of time never cut one."""
    schema = "us bigint, kind int, post_id bigint, id bigint"
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    placed = stream.withColumn("instance", F.pmod("post_id", F.lit(instances)).cast("int"))
    return _appended(placed.groupBy("instance").applyInPandasWithState(advance_ledger, _CHANGED, _LEDGER, "append", GroupStateTimeout.NoTimeout))


_GRAPH = "size bigint, born_us bigint, src array<bigint>, dst array<bigint>"
_GROWN = "comment_id bigint, us bigint, size bigint"


def grow_graph(ttl_us: int | None):
    """The step that keeps one comment's graph as state: its first like opens it with size 1, each new tie of two likers is searched
    around. With a time to live the timer set for its end drops the graph and what comes later changes nothing any more."""

    def step(key, batches, state: GroupState):
        if state.hasTimedOut:
            state.remove()
            yield pd.DataFrame([], columns=["comment_id", "us", "size"]).astype("int64")
            return
        rows = pd.concat(list(batches)).sort_values(["us", "opens", "src", "dst"], ascending=[True, False, True, True], kind="stable")
        size, born, src, dst = state.get if state.exists else (0, None, [], [])
        adj, out = cliques.adjacency(zip(src, dst, strict=True)), []
        src, dst = list(src), list(dst)
        for us, opens, a, b in zip(*(rows[c].tolist() for c in ("us", "opens", "src", "dst")), strict=True):
            if opens:
                if born is None:
                    born, size = us, 1
                    out.append((key[0], us, 1))
            elif born is not None and (ttl_us is None or us < born + ttl_us):
                adj.setdefault(a, set()).add(b)
                adj.setdefault(b, set()).add(a)
                src.append(a)
                dst.append(b)
                found = cliques.grow_clique(adj, (a, b), size)
                if found > size:
                    size = found
                    out.append((key[0], us, size))
        if born is not None:
            state.update((size, born, src, dst))
            if ttl_us is not None:
                state.setTimeoutTimestamp(max((born + ttl_us) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["comment_id", "us", "size"]).astype("int64")

    return step


def community_growth(spark: SparkSession, path: str, ttl_us: int | None = None) -> DataFrame:
    """comment_id, us, size on growth, from a replay of events routed to their comments: (us, comment_id) of first likes, with null
    ends, and (us, comment_id, src, dst) of ties between likers. State is a graph a comment, dropped at its end of life if any."""
    schema = "us bigint, comment_id bigint, src bigint, dst bigint"
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    ends = [F.coalesce(c, F.lit(0)).alias(c) for c in ("src", "dst")]
    timed = stream.select("us", "comment_id", F.col("src").isNull().alias("opens"), *ends, F.timestamp_micros("us").alias("ts")).withWatermark("ts", "1 hour")
    timeout = GroupStateTimeout.NoTimeout if ttl_us is None else GroupStateTimeout.EventTimeTimeout
    grown = _appended(timed.groupBy("comment_id").applyInPandasWithState(grow_graph(ttl_us), _GROWN, _GRAPH, "append", timeout))
    return grown.groupBy("comment_id", "us").agg(F.max("size").alias("size"))


#: the stores of a community stream are split by hash into so many folders, of which a micro-batch reads those it needs
BUCKETS = 8


class _Store:
    """Rows appended by micro-batch and found by the bucket of a key."""

    def __init__(self, spark: SparkSession, folder: str, schema: str, key: str):
        self.spark, self.folder, self.schema, self.key = spark, folder, schema, key

    def _bucket(self):
        return F.pmod(F.xxhash64(self.key), F.lit(BUCKETS)).cast("int")

    def append(self, df: DataFrame, n: int) -> None:
        """A batch that is run again replaces its own rows."""
        df.withColumn("bucket", self._bucket()).repartition("bucket").write.mode("overwrite").partitionBy("bucket").parquet(f"{self.folder}/batch={n}")

    def of(self, keys: DataFrame) -> DataFrame:
        """Rows whose key is among keys(key): other buckets are not read."""
        once = keys.select(F.col(keys.columns[0]).alias(self.key)).distinct()
        wanted = [r[0] for r in once.select(self._bucket()).distinct().collect()]
        rows = self.spark.read.schema(f"{self.schema}, batch int, bucket int").option("basePath", self.folder).parquet(self.folder)
        return rows.where(F.col("bucket").isin(wanted)).join(once, self.key, "left_semi").drop("batch", "bucket")


def community_topk(spark: SparkSession, path: str, topics: DataFrame, k: int) -> DataFrame:
    """Stores of likes (by user and by comment), friendships and induced edges grow by micro-batch; new induced edges are those that
    need a new row, and each comment they touch is searched around them only, from the size it had."""
    schema = "kind string, us bigint, a bigint, b bigint"
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    base = shared_folder(spark, "community")
    liked = "comment_id bigint, user_id bigint"
    by_user, by_comment = _Store(spark, f"{base}/by_user", liked, "user_id"), _Store(spark, f"{base}/by_comment", liked, "comment_id")
    ties = _Store(spark, f"{base}/ties", "user_id bigint, friend bigint", "user_id")
    edges = _Store(spark, f"{base}/edges", "comment_id bigint, src bigint, dst bigint, fresh int", "comment_id")
    size_schema = "comment_id bigint, size bigint, version int"
    sizes = _Store(spark, f"{base}/sizes", size_schema, "comment_id")

    def merge(df: DataFrame, n: int) -> None:
        df = df.persist()
        new_likes = df.where("kind = 'like'").select(F.col("b").alias("comment_id"), F.col("a").alias("user_id"))
        new_ties = df.where("kind = 'friend'").select(F.col("a").alias("src"), F.col("b").alias("dst"))
        both = new_ties.select(F.col("src").alias("user_id"), F.col("dst").alias("friend")).unionByName(new_ties.select(F.col("dst").alias("user_id"), F.col("src").alias("friend")))
        by_user.append(new_likes, n)
        by_comment.append(new_likes, n)
        ties.append(both, n)
        pair = [F.least("user_id", "friend").alias("src"), F.greatest("user_id", "friend").alias("dst")]
        mates = by_comment.of(new_likes.select("comment_id")).select("comment_id", F.col("user_id").alias("friend"))
        by_like = new_likes.join(ties.of(new_likes.select("user_id")), "user_id").join(mates, ["comment_id", "friend"]).select("comment_id", *pair)
        ends = by_user.of(both.select("user_id"))
        by_tie = new_ties.join(ends.select("comment_id", F.col("user_id").alias("src")), "src").join(ends.select("comment_id", F.col("user_id").alias("dst")), ["comment_id", "dst"])
        delta = by_like.unionByName(by_tie.select("comment_id", "src", "dst")).distinct().withColumn("fresh", F.lit(n))
        edges.append(delta, n)
        touched = spark.read.schema(edges.schema).parquet(f"{edges.folder}/batch={n}").select("comment_id").distinct()
        before = sizes.of(new_likes.select("comment_id").unionByName(touched)).groupBy("comment_id").agg(F.max("size").alias("size")) if n else None
        known = edges.of(touched).withColumn("fresh", (F.col("fresh") == n).cast("int"))
        known = known.withColumn("size", F.lit(1).cast("bigint")) if before is None else known.join(before, "comment_id", "left").fillna(1, ["size"])
        first = new_likes.select("comment_id").distinct().withColumn("size", F.lit(1).cast("bigint"))
        found = community.grown_sizes(known).unionByName(first).groupBy("comment_id").agg(F.max("size").alias("size"))
        sizes.append(found.withColumn("version", F.lit(n)), n)
        df.unpersist()

    _run(stream, "append", merge)
    found = spark.read.schema(size_schema).parquet(f"{base}/sizes").groupBy("comment_id").agg(F.max("size").alias("size"))
    return rank_communities(found, topics, k)
