"""Cost and accuracy measures."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators.ranking import SortedTopK, TieredTopK, UnsortedTopK


def running_mean(rows: DataFrame, value: str, order: list[str], by: list[str], width: int = 1000) -> DataFrame:
    """Sum and number of the last `width` values at each row; their quotient is the running mean."""
    frame = W.partitionBy(*by).orderBy(*order).rowsBetween(-(width - 1), 0)
    return rows.withColumn("sum_last", F.sum(value).over(frame)).withColumn("n_last", F.count(value).over(frame))


def latency_means(outputs: DataFrame, width: int = 1000) -> DataFrame:
    """n, at_us, latency_us and its running mean over the last `width` outputs, from (n, at_us, latency_ns) of every output.

    Outputs are numbered, so the sum over a window is the difference of two running sums: numbers are dealt in blocks, summed
    inside them, and moved by the sums of the blocks before, of which there is one row each.
    """
    block = F.floor(F.col("n") / F.lit(width)).alias("block")
    rows = outputs.select("n", "at_us", "latency_ns", block)
    before = rows.groupBy("block").agg(F.sum("latency_ns").alias("sum"))
    before = before.select("block", F.coalesce(F.sum("sum").over(W.orderBy("block").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    so_far = F.sum("latency_ns").over(W.partitionBy("block").orderBy("n"))
    run = rows.withColumn("inside", so_far).join(before, "block").select("n", "at_us", "latency_ns", (F.col("inside") + F.col("before")).alias("total"))
    past = run.select((F.col("n") + width).alias("n"), F.col("total").alias("past"))
    mean = (F.col("total") - F.coalesce("past", F.lit(0))) / F.least("n", F.lit(width)) / 1000.0
    return run.join(past, "n", "left").select("n", "at_us", (F.col("latency_ns") / 1000.0).alias("latency_us"), mean.alias("running_mean_us"))


def throughput(rows: int, seconds: float) -> float:
    return rows / seconds if seconds > 0 else float("inf")


def repeat(fn: Callable[[], object], times: int = 5) -> dict:
    """Seconds of each run, their mean and deviation."""
    took = []
    for _ in range(times):
        began = time.perf_counter()
        fn()
        took.append(time.perf_counter() - began)
    return {"runs": took, "mean": statistics.fmean(took), "deviation": statistics.pstdev(took)}


def scaling_report(seconds: dict[int, float]) -> list[dict]:
    """Cores, seconds, and the ratio to the run with half the cores."""
    return [{"cores": c, "seconds": s, "ratio": seconds[c // 2] / s if c // 2 in seconds else None} for c, s in sorted(seconds.items())]


def latency_report(progress: list[dict]) -> list[dict]:
    """Per micro-batch: input rows, latency in ms, and the running mean."""
    out, total = [], 0.0
    for n, p in enumerate(progress, 1):
        total += (ms := p["durationMs"].get("triggerExecution", 0))
        out.append({"batch": p["batchId"], "in_rows": p["numInputRows"], "latency_ms": ms, "running_mean": total / n})
    return out


def state_report(progress: list[dict]) -> list[dict]:
    """Per micro-batch: rows and bytes of operator state."""
    return [{"batch": p["batchId"], "rows": sum(s["numRowsTotal"] for s in p["stateOperators"]), "bytes": sum(s["memoryUsedBytes"] for s in p["stateOperators"])} for p in progress]


def tier_costs(updates: DataFrame, k: int, instances: int) -> DataFrame:
    """Counters of the two-tier ranking and its two baselines over each instance's score updates (us, post_id, post_us, score),
    with a read after every update time."""

    def replay(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values(["us", "post_id"], kind="stable")
        rows = []
        for name, made in (("tiered", TieredTopK(k)), ("all_sorted", SortedTopK(k)), ("unsorted", UnsortedTopK(k))):
            last, lists = None, []
            for us, post, post_us, score in group[["us", "post_id", "post_us", "score"]].itertuples(index=False, name=None):
                if last is not None and us != last:
                    lists.append(made.top())
                made.update(post, score, post_us)
                last = us
            lists.append(made.top())
            c = made.counters
            digest = pd.util.hash_array(pd.Series([str(x) for x in lists]).to_numpy()).sum()
            rows.append((int(group["instance"].iloc[0]), name, c.reads, c.tree_ops, c.list_ops, c.transfers, c.floor_moves, c.misses, c.sorted_rows, c.least_sorted or 0, c.most_sorted, int(digest) & (2**62 - 1)))
        names = "instance structure reads tree_ops list_ops transfers floor_moves misses sorted_rows least_sorted most_sorted lists".split()
        return pd.DataFrame(rows, columns=names)

    schema = (
        "instance int, structure string, reads bigint, tree_ops bigint, list_ops bigint, transfers bigint, floor_moves bigint, misses bigint, "
        "sorted_rows bigint, least_sorted bigint, most_sorted bigint, lists bigint"
    )
    placed = updates.withColumn("instance", F.pmod("post_id", F.lit(instances)).cast("int"))
    return placed.groupBy("instance").applyInPandas(replay, schema)
