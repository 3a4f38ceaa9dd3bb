"""Activity of posts: decaying scores, permanent death, lazy expiry and its baseline.

A contribution (the post itself or a comment) is worth `start` points and loses one for every full period since. A post whose
points are all gone is dead for good. As each contribution stays positive for exactly `start` periods, the sum reaches zero
exactly in a gap of that length between neighbouring contributions: accepted contributions are a prefix in time, found with a
lag and a running sum, and no event has to be replayed. A score at any time is then a sum over rows.

Order of events: time, posts before comments, id. Points due at the very time of an event are lost before it counts.
Comments on unknown posts and comments before their post are left out; orphans() counts them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.expressions import DAY_US, age_points, floor_div

START = 10


def contributions(posts: DataFrame, comments: DataFrame) -> DataFrame:
    """Posts and the comments that are not before their post: post_id, post_us, user_id (author), us, kind, id."""
    own = posts.select("post_id", F.col("us").alias("post_us"), "user_id", "us", F.lit(0).alias("kind"), F.col("post_id").alias("id"))
    heads = posts.select("post_id", F.col("us").alias("post_us"), "user_id")
    said = comments.select("post_id", "us", F.lit(1).alias("kind"), F.col("comment_id").alias("id")).join(heads, "post_id").where(F.col("us") >= F.col("post_us"))
    return own.unionByName(said.select(*own.columns))


def orphans(posts: DataFrame, comments: DataFrame) -> DataFrame:
    """One row: comments on unknown posts, and comments before their post."""
    heads = posts.select("post_id", F.col("us").alias("post_us"))
    met = comments.select("post_id", "us").join(heads, "post_id", "left")
    return met.agg(
        F.coalesce(F.sum(F.col("post_us").isNull().cast("bigint")), F.lit(0)).alias("unknown_post"),
        F.coalesce(F.sum((F.col("us") < F.col("post_us")).cast("bigint")), F.lit(0)).alias("before_post"),
    )


def flag_deaths(contribs: DataFrame, start: int = START, period_us: int = DAY_US) -> DataFrame:
    """contribs with accepted: whether the post was still alive when the contribution came."""
    order = W.partitionBy("post_id").orderBy("us", "kind", "id")
    gap = F.coalesce((F.col("us") - F.lag("us").over(order) >= start * period_us).cast("int"), F.lit(0))
    so_far = order.rowsBetween(W.unboundedPreceding, 0)
    return contribs.withColumn("_gap", gap).withColumn("accepted", F.sum("_gap").over(so_far) == 0).drop("_gap")


def accepted_contributions(posts: DataFrame, comments: DataFrame, start: int = START, period_us: int = DAY_US) -> DataFrame:
    """Contributions that came while their post was alive; a post with a third of all comments loads no task (by buckets)."""
    return accepted_by_buckets(contributions(posts, comments), start, period_us)


def accepted_until(contribs: DataFrame, start: int = START, period_us: int = DAY_US) -> DataFrame:
    """post_id and the time from which it takes nothing more (null: never died), without a sort of all comments of a post.

    Inside a bucket shorter than a life no gap of a life's length fits, so first and last times of buckets decide; they are
    combined before the shuffle, and a post with a third of all comments brings few rows to its task.
    """
    bucket = start * period_us // 2
    spans = contribs.groupBy("post_id", floor_div("us", bucket).alias("bucket")).agg(F.min("us").alias("first"), F.max("us").alias("last"))
    order = W.partitionBy("post_id").orderBy("bucket")
    dead = F.when(F.col("first") - F.lag("last").over(order) >= start * period_us, F.col("first"))
    return spans.select("post_id", dead.alias("dead_us")).groupBy("post_id").agg(F.min("dead_us").alias("dead_us"))


def accepted_by_buckets(contribs: DataFrame, start: int = START, period_us: int = DAY_US) -> DataFrame:
    """The same rows as flag_deaths(...).where("accepted"), by bucket summaries."""
    ends = accepted_until(contribs, start, period_us).where(F.col("dead_us").isNotNull())
    return contribs.join(ends, "post_id", "left").where(F.col("dead_us").isNull() | (F.col("us") < F.col("dead_us"))).drop("dead_us")


def accept_slice(contribs: DataFrame, state: DataFrame | None, workers: int, start: int = START, period_us: int = DAY_US) -> tuple[DataFrame, DataFrame]:
    """(accepted contributions, state) of a slice in time of a stream, on so many workers by post. The state holds post_id, post_us
    and last_us of the posts that live at the slice's end; comments on posts that are neither there nor opened in the slice count
    for nothing."""
    life = start * period_us
    rows = contribs.repartition(workers, "post_id")
    if state is not None:
        carried = state.select("post_id", "post_us", F.lit(None).cast("bigint").alias("user_id"), F.col("last_us").alias("us"), F.lit(-1).alias("kind"), F.col("post_id").alias("id"))
        rows = rows.unionByName(carried.select(*rows.columns)).repartition(workers, "post_id")
    opened = F.max((F.col("kind") < 1).cast("int")).over(W.partitionBy("post_id")) == 1
    alive = flag_deaths(rows.withColumn("_open", opened).where("_open").drop("_open"), start, period_us).where("accepted").drop("accepted")
    now = contribs.agg(F.max("us").alias("now"))
    last = alive.groupBy("post_id", "post_us").agg(F.max("us").alias("last_us")).crossJoin(F.broadcast(now))
    return alive.where("kind >= 0"), last.where(F.col("last_us") + life > F.col("now")).drop("now")


def day_grid(us: Column | str, first_us: int, last_us: int, step_us: int, span_us: int) -> Column:
    """Grid times first, first + step, ... last that lie in [us, us + span): arithmetic, no join."""
    us = F.col(us) if isinstance(us, str) else us
    low = F.greatest(F.lit(0).cast("bigint"), -floor_div(-(us - F.lit(first_us)), step_us))
    high = F.least(F.lit((last_us - first_us) // step_us).cast("bigint"), floor_div(us + F.lit(span_us) - F.lit(1) - F.lit(first_us), step_us))
    steps = F.when(low <= high, F.sequence(low, high)).otherwise(F.array().cast("array<bigint>"))
    return F.transform(steps, lambda k: F.lit(first_us).cast("bigint") + k * F.lit(step_us).cast("bigint"))


def list_grid(us: Column | str, times: list[int], span_us: int) -> Column:
    """The times of a short irregular grid that lie in [us, us + span)."""
    us = F.col(us) if isinstance(us, str) else us
    grid = F.array(*[F.lit(t).cast("bigint") for t in times])
    return F.filter(grid, lambda t: (t >= us) & (t < us + F.lit(span_us)))


def activity_scores(contribs: DataFrame, grid: Column, start: int = START, period_us: int = DAY_US) -> DataFrame:
    """at_us, post_id, post_us, score (above 0) of accepted contributions at the grid times they are alive at."""
    live = contribs.select("post_id", "post_us", "us", F.explode(grid).alias("at_us"))
    scores = live.groupBy("at_us", "post_id", "post_us").agg(F.sum(age_points("us", "at_us", start, period_us)).alias("score"))
    return scores.where("score > 0")


def expiry_stream(contribs: DataFrame, start: int = START, period_us: int = DAY_US) -> DataFrame:
    """The baseline: every contribution and its `start` expiries as one stream of changes (us, post_id, delta)."""
    gains = contribs.select("us", "post_id", F.lit(start).cast("bigint").alias("delta"))
    due = F.transform(F.sequence(F.lit(1), F.lit(start)), lambda k: F.col("us") + k.cast("bigint") * F.lit(period_us))
    losses = contribs.select(F.explode(due).alias("us"), "post_id", F.lit(-1).cast("bigint").alias("delta"))
    return gains.unionByName(losses)


def score_timeline(deltas: DataFrame) -> DataFrame:
    """us, post_id and score after all changes of that time."""
    steps = deltas.groupBy("post_id", "us").agg(F.sum("delta").alias("delta"))
    running = W.partitionBy("post_id").orderBy("us").rowsBetween(W.unboundedPreceding, 0)
    return steps.select("us", "post_id", F.sum("delta").over(running).alias("score"))


def next_tick(times: DataFrame, ticks: DataFrame, keys: list[str], bucket_us: int = DAY_US) -> DataFrame:
    """times with tick_us, the first tick at or after us (null if none), by keys.

    Buckets of time spread the search; the first tick of later buckets comes from one row a bucket.
    """
    spot = floor_div("us", bucket_us).alias("bucket")
    firsts = ticks.groupBy(*keys, spot).agg(F.min("us").alias("first"))
    rows = times.withColumn("_t", F.lit(None).cast("bigint")).withColumn("bucket", spot)
    marks = ticks.select(*keys, "us").distinct().withColumn("_t", F.col("us")).withColumn("bucket", spot)
    both = rows.unionByName(marks, allowMissingColumns=True).withColumn("_is_tick", F.col("_t").isNotNull())
    back = W.partitionBy(*keys, "bucket").orderBy(F.col("us").desc(), F.col("_is_tick").desc()).rowsBetween(W.unboundedPreceding, 0)
    found = both.withColumn("tick_us", F.last("_t", ignorenulls=True).over(back)).where(~F.col("_is_tick"))
    wanted = found.where(F.col("tick_us").isNull()).select(*keys, "bucket").distinct()
    asked = wanted.withColumn("first", F.lit(None).cast("bigint")).unionByName(firsts.select(*keys, "bucket", "first"))
    onward = W.partitionBy(*keys).orderBy(F.col("bucket").desc(), F.col("first").isNotNull()).rowsBetween(W.unboundedPreceding, -1)
    later = asked.withColumn("later", F.last("first", ignorenulls=True).over(onward)).where(F.col("first").isNull()).select(*keys, "bucket", "later")
    out = found.join(later, [*keys, "bucket"], "left")
    return out.withColumn("tick_us", F.coalesce("tick_us", "later")).drop("_t", "_is_tick", "bucket", "later")


#: ticks and expiries that a bucket of next_tick holds on average
BUCKET_ROWS = 1 << 16


def bucket_for(times: DataFrame, rows: int = BUCKET_ROWS, factor: int = 1) -> int:
    """A bucket of time that holds about so many of the rows of times(us), each counted factor times."""
    low, high, n = times.agg(F.min("us"), F.max("us"), F.count(F.lit(1))).first()
    return DAY_US if not n else max(1, min(DAY_US, (high - low + 1) * rows // (n * factor)))


def ledger_updates(contribs: DataFrame, ticks: DataFrame, instances: int | None = None, start: int = START, period_us: int = DAY_US) -> DataFrame:
    """Score updates of the time-of-day ledger with lazy expiry, in closed form: us, post_id, score.

    Points due between two events are taken when the later event arrives. ticks(us, post_id) are the processed events. With
    instances=None the clock is global; otherwise worker post_id mod instances sees its own events only, so its expiries wait
    for its own next event. The next event is found inside buckets of time that hold a bounded number of rows on average.
    engine.timetable_updates() keeps the ledger itself.
    """
    keys = ["instance"]
    worker = F.lit(0) if instances is None else F.pmod("post_id", F.lit(instances)).cast("int")
    due = expiry_stream(contribs, start, period_us).withColumn("instance", worker)
    seen = ticks.withColumn("instance", worker).select("instance", "us").distinct()
    met = next_tick(due, seen, keys, bucket_for(ticks, factor=start + 2)).where(F.col("tick_us").isNotNull())
    steps = met.groupBy("post_id", "tick_us").agg(F.sum("delta").alias("delta"), F.max(F.col("delta") != 0).alias("touched"))
    running = W.partitionBy("post_id").orderBy("tick_us").rowsBetween(W.unboundedPreceding, 0)
    return steps.select(F.col("tick_us").alias("us"), "post_id", F.sum("delta").over(running).alias("score"))


def ledger_cost(contribs: DataFrame, updates: DataFrame, start: int = START) -> DataFrame:
    """One row: accepted contributions, events of the expiry-stream baseline, and the visits of entries that a timetable has
    counted in its updates (engine.timetable_updates)."""
    made = contribs.agg(F.count(F.lit(1)).alias("contributions"), (F.count(F.lit(1)) * (start + 1)).alias("expiry_stream_events"))
    return made.crossJoin(updates.agg(F.coalesce(F.sum("lost"), F.lit(0)).alias("ledger_visits")))
