"""Mixing sources to target weights with a multivariate-hypergeometric splitting tree.

Every source is cut into blocks by a hash of doc_id: half of the plan's entries are dealt evenly, the others by the sources'
shares of rows. The sizes of blocks are summed in one aggregation. A plan made from these sums gives each source its target,
counts how many whole passes and which blocks of a permuted order reach it, and so an exact quota of blocks. Where whole blocks
end too far from a target, one more block is taken in part: its documents in the order of a second hash while each of them
brings the running sum nearer. A binary tree over the output shards then splits the vector of quotas: at every node the left
half's share of each source is one draw from the multivariate hypergeometric distribution, so the shards' contents are
distributed as if all blocks had been shuffled together. The shards draw disjoint runs of each source's permuted blocks and are
shuffled locally. Rows meet the plan by (source, block): a source with a third of all rows is spread over all of its blocks.

There are as many shards as words to write ask for, SHARD_WORDS each, up to MAX_SHARDS; a shard of more words is written in parts
by a hash of its rows, each shuffled by itself, so that no task writes much more than SHARD_WORDS until MAX_PARTS tasks are
reached. The plan has at most PLAN_ENTRIES entries and one more a source, for at most MAX_SOURCES sources (more are an error), and
is made on the driver from as many sums; the rows stay in DataFrame operations. Everything depends on the rows and the seed only,
so a rerun gives the same mix.

Defined cases: null text has size 0; a null source is a source of its own, last in order; a null doc_id is hashed as a value of
its own; rows of equal doc_id and text lie in one block and are taken alike; an empty table gives no rows; other columns are kept
or ignored, whatever their names.
"""

from __future__ import annotations

import bisect
import hashlib
import random

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import materialize, owning, packed, read_table

# Weights of the sources in code-point order, repeating; the share of all words; the most passes over a source.
WEIGHTS = (5, 2, 1)
VOLUME = 1.5
MAX_PASSES = 2
SEED = 20_240
MAX_BLOCKS = 4_096
MAX_SWAPS = 4
PLAN_ENTRIES = 1 << 18
MAX_SOURCES = 1 << 20
SHARD_WORDS = 1 << 22
MAX_SHARDS = 4_096
MAX_PARTS = 1 << 16
WORD = r"[^\x20\x09-\x0D]+"


def word_count(text: str = "text") -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("bigint")


def block_of(blocks: Column) -> Column:
    return F.pmod(F.xxhash64("doc_id", "mark", F.lit(SEED)), blocks).cast("int")


def place_of() -> Column:
    """A document's place inside its block, by a hash that does not depend on the block's."""
    return F.xxhash64(F.lit(SEED), "doc_id", "mark")


def _keyed(docs: DataFrame, *more: Column) -> DataFrame:
    """What a row meets the plan by: doc_id, mark (a hash of the text) and source, with more columns of the caller's choice."""
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.xxhash64("text").alias("mark"), F.col("source").cast("string").alias("source"), *more)


def block_counts(rows: list[int]) -> list[int]:
    """Blocks of each source by its number of rows; together at most PLAN_ENTRIES, or one more a source."""
    whole = max(1, sum(rows))
    even = PLAN_ENTRIES // 2 // max(1, len(rows))
    return [max(1, min(MAX_BLOCKS, even + PLAN_ENTRIES // 2 * n // whole)) for n in rows]


def source_targets(sizes: list[int], weights=WEIGHTS, volume: float = VOLUME, most: float = MAX_PASSES) -> list[float]:
    """Shares of volume * sum(sizes) by repeating weights; none above most times its size, the excess goes to the others."""
    total = volume * sum(sizes)
    weight = [weights[k % len(weights)] for k in range(len(sizes))]
    target: list[float] = [0.0] * len(sizes)
    free = list(range(len(sizes)))
    left = total
    while free:
        whole = sum(weight[k] for k in free)
        share = {k: left * weight[k] / whole for k in free}
        full = [k for k in free if share[k] > most * sizes[k]]
        if not full:
            for k in free:
                target[k] = share[k]
            break
        for k in full:
            target[k] = float(most * sizes[k])
            left -= target[k]
        gone = set(full)
        free = [k for k in free if k not in gone]
    return target


def drawn_blocks(words: list[int], longest: list[int], target: float, order: random.Random) -> tuple[list[int], float]:
    """Blocks, repeats included, whose words come nearest to target, and the words to take of the last one (0: all): whole
    passes, then blocks of a permuted order, then the largest that still fit, one more block if that ends closer, and a few
    exchanges that end closer. If all this ends further off than half a longest document, a part of a block is taken instead."""
    size = sum(words)
    drawn: list[int] = []
    if not size:
        return drawn, 0.0
    passes = min(MAX_PASSES, int(target // size))
    for _ in range(passes):
        drawn += order.sample(range(len(words)), len(words))
    gap = target - passes * size
    if passes == MAX_PASSES or gap <= 0:
        return drawn, 0.0
    rest = order.sample(range(len(words)), len(words))
    last: list[int] = []
    while rest and words[rest[0]] <= gap:
        last.append(rest.pop(0))
        gap -= words[last[-1]]
    for k in sorted(rest, key=lambda b: (-words[b], b)):
        if 0 < words[k] <= gap:
            last.append(k)
            gap -= words[k]
    spare = sorted((words[k], k) for k in set(rest) - set(last) if words[k])
    # every spare block holds more than the gap here
    fitting, short = list(last), gap
    part = min(((longest[k], held, k) for held, k in spare), default=None)
    if spare and spare[0][0] - gap < gap:
        gap -= spare[0][0]
        last.append(spare.pop(0)[1])
    for _ in range(MAX_SWAPS):
        # exchange a drawn block for a spare one if that ends closer
        best = (abs(gap), None, None)
        for place, k in enumerate(last):
            at = bisect.bisect_left(spare, (words[k] + gap, -1))
            for other in spare[max(0, at - 1) : at + 1]:
                best = min(best, (abs(gap + words[k] - other[0]), place, other), key=lambda b: b[0])
        if best[1] is None:
            break
        _, place, other = best
        spare.remove(other)
        bisect.insort(spare, (words[last[place]], last[place]))
        gap += words[last[place]] - other[0]
        last[place] = other[1]
    if part and short > 0 and abs(gap) > part[0] / 2:
        return [*drawn, *fitting, part[2]], short
    return drawn + last, 0.0


def quota_leaves(quotas: np.ndarray, shards: int, draw: np.random.Generator, names: np.ndarray | None = None):
    """The tree from its root down: (sources, block counts) of one shard after the other. Nodes hold the sources only that have
    blocks left, so all leaves together are no longer than the quotas' sum."""
    names = np.arange(len(quotas)) if names is None else names
    some = quotas > 0
    names, quotas = names[some], quotas[some]
    if shards == 1:
        yield names, quotas
        return
    left = shards // 2
    take = int(quotas.sum()) * left // shards
    part = draw.multivariate_hypergeometric(quotas, take, method="marginals") if take else np.zeros_like(quotas)
    yield from quota_leaves(part, left, draw, names)
    yield from quota_leaves(quotas - part, shards - left, draw, names)


def split_quotas(quotas: np.ndarray, shards: int, draw: np.random.Generator) -> list[np.ndarray]:
    """Block counts by source for each shard."""
    out = []
    for names, counts in quota_leaves(quotas, shards, draw):
        out.append(np.zeros_like(quotas))
        out[-1][names] = counts
    return out


def shard_parts(words: list[float], room: int = SHARD_WORDS, most: int = MAX_PARTS) -> list[tuple[int, int]]:
    """(first part, number of parts) of each shard of so many words; the room of a part grows where there would be too many."""
    while True:
        parts = [max(1, -(-int(w) // room)) for w in words]
        if sum(parts) <= max(most, len(words)):
            break
        room *= 2
    return [(sum_before, n) for sum_before, n in zip(np.concatenate([[0], np.cumsum(parts)[:-1]]).astype(int).tolist(), parts, strict=True)] if parts else []


_TO = "struct<shard:int,base:int,parts:int>"


def mixing_plan(sized: DataFrame, shards: int | None = None, seed: int = SEED) -> tuple[DataFrame, DataFrame, tuple[int, int, int]]:
    """(sources, entries, counts): source, source_size, target, blocks; source, block, shards (one entry per drawing), part (the
    shard of a drawing that ends inside the block, or null) and cut (the last place that this one takes); rows of both, and the
    number of parts that all shards are written in. A shard comes as (shard, base, parts)."""
    spark = sized.sparkSession
    found = sized.groupBy("source").agg(F.count(F.lit(1)).alias("n")).limit(MAX_SOURCES + 1).collect()
    if len(found) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources; mix by coarser ones")
    rows = {r["source"]: r["n"] for r in found}
    names = sorted(n for n in rows if n is not None) + [None] * (None in rows)
    blocks = dict(zip(names, block_counts([rows[n] for n in names]), strict=True))
    dealt = spark.createDataFrame(list(blocks.items()), "source string, blocks int")
    placed = _joined(sized, dealt, ["source"], len(names), "inner")
    placed = placed.select("source", block_of(F.col("plan_blocks")).alias("block"), place_of().alias("place"), "size")
    sums = placed.groupBy("source", "block").agg(F.sum("size").alias("words"), F.max("size").alias("longest")).collect()
    words = {name: [0] * blocks[name] for name in names}
    longest = {name: [0] * blocks[name] for name in names}
    for r in sums:
        words[r["source"]][r["block"]] = int(r["words"])
        longest[r["source"]][r["block"]] = int(r["longest"])
    sizes = [sum(words[n]) for n in names]
    targets = source_targets(sizes)
    drawn, parts = [], {}
    for name, target in zip(names, targets, strict=True):
        key = hashlib.sha256(f"{seed}:{'' if name is None else 's' + name}".encode()).digest()
        taken, short = drawn_blocks(words[name], longest[name], target, random.Random(key))
        drawn.append(taken)
        if short:
            parts[name] = (taken[-1], short)
    cuts = _cuts(placed, parts)
    held = [[parts[name][1] if name in parts and k == len(d) - 1 else words[name][b] for k, b in enumerate(d)] for name, d in zip(names, drawn, strict=True)]
    if shards is None:
        shards = max(1, min(MAX_SHARDS, -(-int(sum(map(sum, held))) // SHARD_WORDS)))
    dealt_to: list[list[int]] = [[] for _ in names]
    for shard, (some, counts) in enumerate(quota_leaves(np.array([len(d) for d in drawn], np.int64), shards, np.random.Generator(np.random.PCG64(seed)))):
        for s, n in zip(some.tolist(), counts.tolist(), strict=True):
            dealt_to[s] += [shard] * n
    load = [0.0] * shards
    for d, h in zip(dealt_to, held, strict=True):
        for shard, w in zip(d, h, strict=True):
            load[shard] += w
    room = shard_parts(load)
    entries: dict[tuple, tuple[list, tuple | None, int | None]] = {}
    for s, name in enumerate(names):
        for k, (block, shard) in enumerate(zip(drawn[s], dealt_to[s], strict=True)):
            whole, part, cut = entries.get((name, block), ([], None, None))
            to = (shard, *room[shard])
            if name in parts and k == len(drawn[s]) - 1:
                part, cut = to, cuts.get(name)
            else:
                whole.append(to)
            entries[name, block] = (whole, part, cut)
    sources = spark.createDataFrame(list(zip(names, sizes, targets, blocks.values(), strict=True)), "source string, source_size bigint, target double, blocks int")
    plan = spark.createDataFrame([(n, b, *x) for (n, b), x in entries.items()], f"source string, block int, shards array<{_TO}>, part {_TO}, cut bigint")
    return sources, plan, (len(names), len(entries), sum(n for _, n in room))


def _cuts(placed: DataFrame, parts: dict[str | None, tuple[int, float]]) -> dict[str | None, int]:
    """The last place to take of each block in parts: running sums by place, as long as each place brings them nearer."""
    if not parts:
        return {}
    wanted = placed.sparkSession.createDataFrame([(n, b, x) for n, (b, x) in parts.items()], "source string, block int, short double")
    rows = _joined(placed, wanted, ["source", "block"], len(parts), "inner")
    places = rows.groupBy("source", "place").agg(F.sum("size").alias("own"), F.first("plan_short").alias("short"))
    running = F.sum("own").over(W.partitionBy("source").orderBy("place"))
    near = places.withColumn("sum", running).where(F.col("sum") - F.col("own") / 2 <= F.col("short"))
    return {r["source"]: r["cut"] for r in near.groupBy("source").agg(F.max("place").alias("cut")).collect()}


def _joined(rows: DataFrame, other: DataFrame, keys: list[str], size: int, how: str) -> DataFrame:
    """A null-safe join with a table of the plan, whose columns are called plan_...; broadcast only within the plan's bound."""
    renamed = other.select(*[F.col(c).alias(f"plan_{c}") for c in other.columns])
    same = F.lit(True)
    for k in keys:
        same = same & F.col(k).eqNullSafe(F.col(f"plan_{k}"))
    return rows.join(F.broadcast(renamed) if size <= PLAN_ENTRIES else renamed, same, how)


def _with_shards(rows: DataFrame, plan: tuple[DataFrame, DataFrame, tuple[int, int, int]]) -> DataFrame:
    """rows of _keyed() with source_size, target and drawn, the shards drawn for each of them."""
    sources, entries, (n_sources, n_entries, _) = plan
    own = rows.columns
    found = _joined(rows, sources, ["source"], n_sources, "left")
    found = found.select(*own, F.col("plan_source_size").alias("source_size"), F.col("plan_target").alias("target"), block_of(F.col("plan_blocks")).alias("block"))
    found = _joined(found, entries, ["source", "block"], n_entries, "left")
    none = F.array().cast(f"array<{_TO}>")
    part = F.when(place_of() <= F.col("plan_cut"), F.array("plan_part")).otherwise(none)
    return found.select(*own, "source_size", "target", F.concat(F.coalesce("plan_shards", none), part).alias("drawn"))


@owning
def mix(docs: DataFrame, shards: int | None = None, seed: int = SEED) -> DataFrame:
    """One row per row of docs(doc_id, source, text): doc_id, source, size, source_size, target, taken and the shards drawn for it."""
    sized = materialize(_keyed(docs, word_count().alias("size")), "sizes")
    rows = _with_shards(sized, mixing_plan(sized, shards, seed))
    return rows.select(
        "doc_id", "source", "size", "source_size", "target", (F.size("drawn") * F.col("size")).cast("bigint").alias("taken"), F.transform("drawn", lambda x: x["shard"]).alias("shards")
    )


@owning
def mixed_documents(docs: DataFrame, shards: int | None = None, seed: int = SEED) -> DataFrame:
    """The rows of docs as often as the mix takes them, with all their columns, whatever their names, dealt to shards (one part of
    a shard a partition) and shuffled inside each. Null, empty and repeated rows as in the module's text; rows that come in one
    order by their hash and id are equal in id, so ties are rows of one id."""
    sized = materialize(_keyed(docs, word_count().alias("size")), "sizes")
    plan = mixing_plan(sized, shards, seed)
    rows = _with_shards(_keyed(docs, packed(docs)), plan).select("row", "doc_id", "mark", F.posexplode("drawn").alias("copy", "to"))
    part = F.col("to.base") + F.pmod(F.xxhash64("mark", "doc_id", "copy", F.lit(seed)), F.col("to.parts")).cast("int")
    order = F.xxhash64(F.lit(seed), "to.shard", "copy", "doc_id", "mark")
    dealt = rows.select("row", part.alias("part"), order.alias("order"), "doc_id", "mark").repartitionById(max(1, plan[2][2]), F.col("part"))
    return dealt.sortWithinPartitions("part", "order", "doc_id", "mark").select("row.*")


@owning
def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mix(read_table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", "target", "taken", "source", F.size("shards").alias("copies"), "shards")
