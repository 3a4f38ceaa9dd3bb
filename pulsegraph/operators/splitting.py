"""The split stage: predicates, windows, composite operators, keys, entities, routing of friendships, and its audit.

Pieces come as one row per membership (piece, event), so pieces may overlap. A closing event belongs to its piece; a piece
that is never closed runs to the end and says closed = false; one event may close a piece and open another.

All splits by key sort within the key only. Without a key there is one sequence, as in the paper's splitter; its events then
share one key, and the day-bucketed forms are the ones to use on large streams.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.expressions import floor_div


def split_time(events: DataFrame, us: str, length_us: int, slide_us: int) -> DataFrame:
    """Sliding time windows (tumbling if slide = length) that start at multiples of slide: rows with window_us."""
    last = floor_div(us, slide_us)
    first = floor_div(F.col(us) - F.lit(length_us), slide_us) + 1
    return events.withColumn("window_us", F.explode(F.transform(F.sequence(first, last), lambda k: k * F.lit(slide_us).cast("bigint"))))


def split_count(events: DataFrame, order: list[str], size: int, step: int, key: list[str]) -> DataFrame:
    """Pieces of `size` events that begin every `step` events of a key: rows with piece (0, 1, ...). Only whole steps count
    from the start; the last pieces may be short."""
    numbered = events.withColumn("_n", F.row_number().over(W.partitionBy(*key).orderBy(*order)) - 1)
    first = F.greatest(F.lit(0), F.ceil((F.col("_n") - F.lit(size) + 1) / F.lit(step)).cast("int"))
    last = floor_div(F.col("_n").cast("bigint"), step).cast("int")
    return numbered.where(first <= last).withColumn("piece", F.explode(F.sequence(first, last))).drop("_n")


def next_matching(events: DataFrame, key: list[str], order: list[str], when: Column, value: str, strict: bool = True) -> Column:
    """value of the next event of the key (after this one) that matches, by a running last over the reversed order."""
    back = W.partitionBy(*key).orderBy(*[F.col(c).desc() for c in order]).rowsBetween(W.unboundedPreceding, -1 if strict else 0)
    return F.last(F.when(when, F.col(value)), ignorenulls=True).over(back)


def split_sequence(events: DataFrame, first: Column, then: Column, key: list[str], order: list[str], us: str = "us", within_us: int | None = None) -> DataFrame:
    """(opener, closer) pairs: from each event A to the next event B of its key, within a gap if one is given."""
    nxt = next_matching(events, key, order, then, "_pack")
    rows = events.withColumn("_pack", F.struct(F.col("event_id").alias("id"), F.col(us).alias("us"))).withColumn("_next", nxt).where(first & F.col("_next").isNotNull())
    out = rows.select(*key, F.col("event_id").alias("first_id"), F.col(us).alias("first_us"), F.col("_next.id").alias("then_id"), F.col("_next.us").alias("then_us"))
    return out if within_us is None else out.where(F.col("then_us") - F.col("first_us") <= within_us)


def split_and(events: DataFrame, types: list[str], key: list[str], order: list[str], type_col: str = "event_type", us: str = "us", within_us: int | None = None) -> DataFrame:
    """Pieces opened by an event of any of the types and closed when all types have been seen: opener and closing time."""
    mine = events.where(F.col(type_col).isin(types))
    for n, t in enumerate(types):
        mine = mine.withColumn(f"_t{n}", next_matching(mine, key, order, F.col(type_col) == t, us, strict=False))
    out = mine.select(*key, F.col("event_id").alias("first_id"), F.col(us).alias("first_us"), F.greatest(*[f"_t{n}" for n in range(len(types))]).alias("all_us"),
                      *[F.col(f"_t{n}").isNotNull().alias(f"_h{n}") for n in range(len(types))])
    for n in range(len(types)):
        out = out.where(f"_h{n}").drop(f"_h{n}")
    return out if within_us is None else out.where(F.col("all_us") - F.col("first_us") <= within_us)


def split_or(events: DataFrame, types: list[str], type_col: str = "event_type") -> DataFrame:
    """Every event of a listed type is a piece of its own."""
    return events.where(F.col(type_col).isin(types)).withColumn("piece", F.col("event_id"))


def split_by_predicates(events: DataFrame, open_when: Column, close_when: Column, key: list[str], order: list[str], us: str = "us") -> DataFrame:
    """The generic split for closing tests on one event: each opener's piece runs to the next event of its key that closes.

    Rows: key, piece (opener's id), event_id, is_closer, closed. The interval join is an equi-join by key with a range test on
    the key's own event numbers.
    """
    sequence = W.partitionBy(*key).orderBy(*order)
    rows = events.withColumn("_n", F.row_number().over(sequence)).withColumn("_close", close_when).withColumn("_open", open_when)
    rows = rows.withColumn("_end", next_matching(rows, key, order, F.col("_close"), "_n"))
    openers = rows.where("_open").select(*key, F.col("event_id").alias("piece"), F.col("_n").alias("_from"), F.col("_end").alias("_to"))
    inside = rows.select(*key, "event_id", "_n")
    held = openers.join(inside, key).where((F.col("_n") >= F.col("_from")) & (F.col("_to").isNull() | (F.col("_n") <= F.col("_to"))))
    return held.select(*key, "piece", "event_id", F.coalesce(F.col("_n") == F.col("_to"), F.lit(False)).alias("is_closer"), F.col("_to").isNotNull().alias("closed"))


def split_by_pair_test(events: DataFrame, open_when: Column, close_when: Column, key: list[str], order: list[str], max_len: int | None = None) -> DataFrame:
    """The generic split for closing tests on (piece, event): close_when is written over o.* (opener), e.* (candidate) and
    piece_len. The first event of the key after the opener that passes closes the piece.

    With max_len, a length at which the test passes at the latest, an opener meets that many events by their numbers and no
    others. Without it each opener meets all later events of its key, as any of them may be the first that passes.
    """
    rows = events.withColumn("n", F.row_number().over(W.partitionBy(*key).orderBy(*order)))
    o, e = rows.where(open_when), rows.alias("e")
    same = [F.col(f"o.{c}") == F.col(f"e.{c}") for c in key]
    if max_len is None:
        met = o.alias("o").join(e, [*same, F.col("e.n") >= F.col("o.n")])
    else:
        reach = o.withColumn("_at", F.explode(F.sequence("n", F.col("n") + (max_len - 1)))).alias("o")
        met = reach.join(e, [*same, F.col("e.n") == F.col("o._at")])
    met = met.withColumn("piece_len", F.col("e.n") - F.col("o.n") + 1)
    met = met.withColumn("hit", F.when((F.col("e.n") > F.col("o.n")) & close_when, F.col("e.n")))
    flat = met.select(*[F.col(f"o.{c}").alias(c) for c in key], F.col("o.event_id").alias("piece"), F.col("e.event_id").alias("event_id"), F.col("e.n").alias("n"), "hit")
    end = F.min("hit").over(W.partitionBy(*key, "piece"))
    flat = flat.withColumn("end", end).where(F.col("end").isNull() | (F.col("n") <= F.col("end")))
    return flat.select(*key, "piece", "event_id", F.coalesce(F.col("n") == F.col("end"), F.lit(False)).alias("is_closer"), F.col("end").isNotNull().alias("closed"))


def split_aperiodic(events: DataFrame, opener: Column, body: Column, closer: Column, key: list[str], order: list[str]) -> DataFrame:
    """Every body event between an opener and its closer."""
    pieces = split_by_predicates(events, opener, closer, key, order).where(~F.col("is_closer"))
    bodies = events.where(body).select("event_id")
    return pieces.where(F.col("piece") != F.col("event_id")).join(bodies, "event_id", "left_semi").select(*key, "piece", "event_id")


def split_periodic(events: DataFrame, opener: Column, closer: Column, every_us: int, key: list[str], order: list[str], us: str = "us") -> DataFrame:
    """A tick every `every_us` from each opener on, up to its closer."""
    pairs = split_sequence(events, opener, closer, key, order, us)
    steps = F.sequence(F.lit(0).cast("bigint"), floor_div(F.col("then_us") - F.col("first_us"), every_us))
    ticks = F.explode(F.transform(steps, lambda k: F.col("first_us") + k * F.lit(every_us).cast("bigint")))
    return pairs.select(*key, F.col("first_id").alias("piece"), ticks.alias("tick_us"))


def range_of(key: str, bounds: list[int]) -> Column:
    """Number of the value range of key: bounds are the first values of ranges 1, 2, ..."""
    out = F.lit(0)
    for n, b in enumerate(sorted(bounds), 1):
        out = F.when(F.col(key) >= b, n).otherwise(out)
    return out


def split_by_ranges(events: DataFrame, key: str, bounds: list[int], place: bool = False) -> DataFrame:
    """worker = the number of the key's range; with place, rows move to the partition of their worker."""
    out = events.withColumn("worker", range_of(key, bounds))
    return out.repartitionById(len(bounds) + 1, F.col("worker")) if place else out


def split_by_residue(events: DataFrame, key: str, n: int, place: bool = False) -> DataFrame:
    """worker = key mod n; with place, rows move to the partition of their worker."""
    out = events.withColumn("worker", F.pmod(key, F.lit(n)).cast("int"))
    return out.repartitionById(n, F.col("worker")) if place else out


def route_by_entity(likes: DataFrame, entity: str = "comment_id") -> DataFrame:
    """A worker for each entity: hash placement on it."""
    return likes.withColumn("worker", F.col(entity)).repartition(entity)


def route_friendships(likes: DataFrame, friendships: DataFrame, strategy: str = "targeted") -> DataFrame:
    """comment_id, src, dst of the friendships whose two ends like the comment.

    targeted: two equi-joins, whose volume follows the result. broadcast: the baseline that copies each friendship to every
    comment's worker and discards it there unless both ends like the comment; |friendships| * |comments| rows are made, which
    only small inputs allow.
    """
    if strategy == "targeted":
        one = likes.select("comment_id", F.col("user_id").alias("src"))
        two = likes.select("comment_id", F.col("user_id").alias("dst"))
        return friendships.select("src", "dst").join(one, "src").join(two, ["comment_id", "dst"]).select("comment_id", "src", "dst")
    copies = friendships.select("src", "dst").crossJoin(likes.select("comment_id").distinct())
    one = likes.select("comment_id", F.col("user_id").alias("src"))
    two = likes.select("comment_id", F.col("user_id").alias("dst"))
    return copies.join(one, ["comment_id", "src"], "left_semi").join(two, ["comment_id", "dst"], "left_semi").select("comment_id", "src", "dst")


def routing_cost(likes: DataFrame, friendships: DataFrame) -> DataFrame:
    """One row: messages of broadcasting to all comments, and of targeted routing (friendship and liker of one end, survivors)."""
    sizes = likes.agg(F.countDistinct("comment_id").alias("comments"), F.count(F.lit(1)).alias("likes"))
    count = friendships.agg(F.count(F.lit(1)).alias("friendships"))
    first = friendships.join(likes.select(F.col("user_id").alias("src"), "comment_id"), "src").agg(F.count(F.lit(1)).alias("half_routed"))
    kept = route_friendships(likes, friendships).agg(F.count(F.lit(1)).alias("kept"))
    one = sizes.crossJoin(count).crossJoin(first).crossJoin(kept)
    return one.select(
        (F.col("friendships") * F.col("comments")).alias("broadcast_messages"), (F.col("half_routed") + F.col("kept")).alias("targeted_messages"), F.col("kept").alias("kept")
    )


def audit_split(sequential: DataFrame, split: DataFrame) -> DataFrame:
    """One row: results of the sequential run that the split misses (false negatives), and spurious ones (false positives)."""
    columns = sequential.columns
    both = sequential.withColumn("_side", F.lit(1)).unionByName(split.select(*columns).withColumn("_side", F.lit(-1)))
    net = both.groupBy(*columns).agg(F.sum("_side").alias("net"))
    return net.agg(
        F.coalesce(F.sum(F.when(F.col("net") > 0, F.col("net"))), F.lit(0)).alias("missing"), F.coalesce(F.sum(F.when(F.col("net") < 0, -F.col("net"))), F.lit(0)).alias("spurious")
    )
