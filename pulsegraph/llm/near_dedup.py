"""MinHash near-duplicate detection with tensored banding.

A document draws `collections` small collections of `rows` minhashes each. A table key joins two collections, so c
collections give c*(c-1)/2 tables of 2*rows hashes for the price of c*rows minhashes. With the defaults (12 collections of
2) a pair of similarity 0.8 shares no key with probability 1.1e-4, one of 0.9 with 2e-8.

Documents with equal shingle sets are one class from the start. A collection value that no other class has cannot make a
shared key and is dropped before keys are formed. First every member of a bucket is checked against the bucket's smallest
member, links are confirmed on the full sets, and components are formed. Only members of different components need checking
after that. In buckets of at most SMALL members such pairs are listed, each once, if their sizes and sketches allow a link, and
confirmed on the full sets. Large buckets that share members form families; members outside a family's largest component meet
all others in tiles of bounded size, which compute exact intersections as matrix products and return the edges of a spanning
forest, not pairs; families of a single tile are put together until they have about as many rows as a full one. So components
are exact for all pairs that share a key.

Defined cases: a null or blank text has an empty set and links with nothing; fewer words than a shingle form one shingle;
rows with a null id link with nothing and keep a null component; equal rows get equal components; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import BLANK_WORDS, CACHE_WORDS, hold, materialize, owning, packed, read_table, text_chunks, tidy, within_bound
from .components import connected_components, spanning_edges

SHINGLE = 5
COLLECTIONS = 12
ROWS = 2
PERCENT = 80
#: smallest hashes kept of a set to estimate similarities before full sets are fetched; a pair of similarity 0.8 has 51 of the
#: 64 smallest of its union in common on average and fewer than LEAST_SHARED of 100 of them with probability 2e-6
SKETCH = 64
LEAST_SHARED = 57
#: buckets of more members are searched in tiles of about so many documents and shingles a side
SMALL = 64
TILE_DOCS = 512
TILE_SHINGLES = 400_000
#: shingles with more pairs in a tile go through a matrix product, so many at a time; of the others so many places at a time
DENSE_WORK = 1_000
DENSE_COLUMNS = 4_096
SPARSE_ROWS = 20_000
CHUNK_BYTES = 2 << 20
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_sets(texts, width: int, cache: dict) -> list[np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text."""
    flat: list[int] = []
    lengths = []
    for text in texts:
        found = text.translate(BLANK_WORDS).split() if text else []
        for w in found:
            h = cache.get(w)
            if h is None:
                if len(cache) >= CACHE_WORDS:
                    cache.clear()
                h = cache[w] = xxhash.xxh3_64_intdigest(w)
            flat.append(h)
        lengths.append(len(found))
    words = np.array(flat, dtype=np.uint64)
    with np.errstate(over="ignore"):
        joined = _mix(words + _GOLD)
        for k in range(1, width):
            joined = _mix(joined[: max(0, len(words) - k)] * _GOLD + words[k:])
        out, begin = [], 0
        for n in lengths:
            if n >= width:
                out.append(np.unique(joined[begin : begin + n - width + 1]))
            elif n:
                short = np.uint64(n)
                for h in words[begin : begin + n]:
                    short = _mix(np.array([short * _GOLD + h], np.uint64))[0]
                out.append(np.array([short], np.uint64))
            else:
                out.append(np.zeros(0, np.uint64))
            begin += n
    return out


def signatures(docs: DataFrame, width: int = SHINGLE, collections: int = COLLECTIONS, rows: int = ROWS) -> DataFrame:
    """doc_id, n_shingles, d1 and d2 (a 128-bit digest of the set) and the collection values."""
    seeds = np.random.Generator(np.random.PCG64(20_221)).integers(0, 2**63, size=(collections * rows, 2), dtype=np.uint64)

    def sign(batches):
        cache: dict[bytes, int] = {}
        for chunk in text_chunks(batches, CHUNK_BYTES):
            sets = shingle_sets(chunk.column(1).to_pylist(), width, cache)
            sizes = np.array([len(s) for s in sets], np.int64)
            full = np.flatnonzero(sizes)
            digests = np.zeros((2, len(sets)), np.uint64)
            values = np.zeros((collections, len(full)), np.uint64)
            if len(full):
                with np.errstate(over="ignore"):
                    everything = np.concatenate(sets)
                    at = np.concatenate([[0], np.cumsum(sizes[full])[:-1]])
                    digests[0, full] = np.add.reduceat(_mix(everything ^ _GOLD), at)
                    digests[1, full] = np.add.reduceat(_mix(everything + np.uint64(77)), at)
                    for k, (mask, factor) in enumerate(seeds):
                        least = np.minimum.reduceat((everything ^ mask) * (factor | np.uint64(1)), at)
                        values[k // rows] = _mix(values[k // rows] * _GOLD + least)
            offsets = np.concatenate([[0], np.cumsum(np.where(sizes > 0, collections, 0))]).astype(np.int32)
            yield pa.RecordBatch.from_arrays(
                [
                    chunk.column(0),
                    pa.array(sizes),
                    pa.array(digests[0].view(np.int64)),
                    pa.array(digests[1].view(np.int64)),
                    pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.ascontiguousarray(values.T).reshape(-1).view(np.int64))),
                ],
                names=["doc_id", "n_shingles", "d1", "d2", "values"],
            )

    source = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    return source.mapInArrow(tidy(sign), "doc_id bigint, n_shingles bigint, d1 bigint, d2 bigint, values array<bigint>")


def full_sets(docs: DataFrame, width: int) -> DataFrame:
    """id, items (the whole shingle set of each document), sketch (its smallest 32-bit hashes)."""

    def build(batches):
        cache: dict[bytes, int] = {}
        for chunk in text_chunks(batches, CHUNK_BYTES):
            sets = shingle_sets(chunk.column(1).to_pylist(), width, cache)
            offsets = np.concatenate([[0], np.cumsum([len(s) for s in sets])]).astype(np.int32)
            items = np.concatenate([*sets, np.zeros(0, np.uint64)]).view(np.int64)
            small = [np.unique((_mix(s + _GOLD) >> np.uint64(33)).astype(np.int32))[:SKETCH] for s in sets]
            starts = np.concatenate([[0], np.cumsum([len(s) for s in small])]).astype(np.int32)
            sketch = pa.ListArray.from_arrays(pa.array(starts), pa.array(np.concatenate([*small, np.zeros(0, np.int32)])))
            yield pa.RecordBatch.from_arrays([chunk.column(0), pa.ListArray.from_arrays(pa.array(offsets), pa.array(items)), sketch], names=["id", "items", "sketch"])

    source = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    return source.mapInArrow(tidy(build), "id bigint, items array<bigint>, sketch array<int>")


def bucket_members(classes: DataFrame) -> DataFrame:
    """key, first and second (its collections), id, size, center, center_size, n for the members of all buckets of two or more
    classes."""
    single = classes.select("id", F.posexplode("values").alias("place", "value"))
    shared = single.groupBy("place", "value").agg(F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    alive = (
        single.join(shared, ["place", "value"])
        .groupBy("id")
        .agg(F.array_sort(F.collect_list(F.struct("place", "value"))).alias("held"))  # at most one entry a collection
        .where(F.size("held") > 1)
    )
    first = alive.join(classes.select("id", "size"), "id").select("id", "size", "held", F.posexplode("held").alias("p", "a"))
    keyed = first.select(
        "id", "size", "a", F.explode(F.slice("held", F.col("p") + 2, F.size("held"))).alias("b")
    ).select("id", "size", F.col("a.place").alias("first"), F.col("b.place").alias("second"), F.xxhash64("a.place", "a.value", "b.place", "b.value").alias("key"))
    keyed = hold(keyed)
    heads = (
        keyed.groupBy("key")
        .agg(F.min(F.struct("id", "size")).alias("head"), F.count(F.lit(1)).alias("n"))
        .where("n > 1")
        .select("key", F.col("head.id").alias("center"), F.col("head.size").alias("center_size"), "n")
    )
    return materialize(keyed.join(heads, "key"), "buckets")


def _sizes_allow(a: str, b: str, percent: int):
    return 100 * F.least(a, b) >= percent * F.greatest(a, b)


def _may_link(a: str, b: str):
    """Whether enough of the smallest hashes of two sets' union are in both sketches."""
    first = F.slice(F.sort_array(F.array_union(a, b)), 1, SKETCH)
    return 100 * F.size(F.array_intersect(first, F.array_intersect(a, b))) >= LEAST_SHARED * F.size(first)


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int = PERCENT) -> DataFrame:
    """The pairs (a, b) whose full sets have at least that similarity."""
    left = sets.select(F.col("id").alias("a"), F.col("items").alias("left_items"))
    right = sets.select(F.col("id").alias("b"), F.col("items").alias("right_items"))
    both = F.size(F.array_intersect("left_items", "right_items"))
    either = F.size("left_items") + F.size("right_items") - both
    return pairs.join(left, "a").join(right, "b").where(100 * both >= percent * either).select("a", "b")


def link_classes(members: DataFrame, classes: DataFrame, sets: DataFrame, percent: int = PERCENT) -> DataFrame:
    """(id, component) over the buckets; see the module's text."""
    stars = members.where((F.col("id") != F.col("center")) & _sizes_allow("size", "center_size", percent))
    edges = materialize(confirmed(stars.select(F.col("center").alias("a"), F.col("id").alias("b")).distinct(), sets, percent), "links")
    labels = materialize(connected_components(edges, "a", "b"), "labels")
    tagged = members.where("n > 2").join(labels, "id", "left").withColumn("label", F.coalesce("component", "id")).drop("component")
    heads = tagged.groupBy("key", "label").agg(F.count(F.lit(1)).alias("c")).groupBy("key")
    heads = heads.agg(F.max(F.struct("c", "label")).getField("label").alias("largest"), F.count(F.lit(1)).alias("k")).where("k > 1").drop("k")
    tagged = materialize(tagged.join(heads, "key"), "open")
    found = _small_bucket_pairs(tagged.where(F.col("n") <= SMALL), classes, sets, percent)
    # written apart, as pairs are many small rows and tiles few large groups of them
    more = materialize(confirmed(found, sets, percent), "links")
    more = more.unionByName(materialize(_family_links(tagged.where(F.col("n") > SMALL), sets, percent), "links"))
    if more.isEmpty():
        return labels
    return connected_components(edges.unionByName(more), "a", "b")


def _small_bucket_pairs(tagged: DataFrame, classes: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b) of small buckets that lie in different components and may link, each in the bucket of their first two common
    collections only."""
    rows = tagged.join(classes.select("id", "values"), "id").join(sets.select("id", "sketch"), "id")
    one = rows.where(F.col("label") != F.col("largest")).select(
        "key", "first", "second", *[F.col(c).alias(f"x_{c}") for c in ("id", "size", "label", "values", "sketch")]
    )
    two = rows.select("key", "largest", *[F.col(c).alias(f"y_{c}") for c in ("id", "size", "label", "values", "sketch")])
    places = F.sequence(F.lit(0), F.size("x_values") - 1)
    common = F.filter(places, lambda k: F.get("x_values", k) == F.get("y_values", k))
    apart = (F.col("x_label") != F.col("y_label")) & ((F.col("y_label") == F.col("largest")) | (F.col("x_id") < F.col("y_id")))
    here = (F.get(common, F.lit(0)) == F.col("first")) & (F.get(common, F.lit(1)) == F.col("second"))
    met = one.join(two, "key").where(apart & _sizes_allow("x_size", "y_size", percent) & here & _may_link("x_sketch", "y_sketch"))
    return met.select(F.least("x_id", "y_id").alias("a"), F.greatest("x_id", "y_id").alias("b"))


def _family_links(tagged: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b) links of a spanning forest between the components in large buckets.

    Large buckets that share members form a family. Its members outside the largest component meet all of its members in tiles
    of bounded size; a tile computes the intersections of all its pairs as sums over shingles and returns spanning edges only.
    """
    family = connected_components(tagged.select("center", "id"), "center", "id").withColumnRenamed("component", "family")
    docs = tagged.select("id", "label").distinct().join(family, "id").join(sets.select("id", "items"), "id")
    docs = hold(docs.withColumn("size", F.size("items").cast("bigint")))
    sums = docs.groupBy("family", "label").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("size"))
    sums = sums.groupBy("family").agg(
        F.max(F.struct("n", "label", "size")).alias("top"), F.sum("n").alias("n"), F.sum("size").alias("size"), F.count(F.lit(1)).alias("k")
    )
    blocks = lambda n, size: F.ceil(F.greatest(n / F.lit(float(TILE_DOCS)), size / F.lit(float(TILE_SHINGLES)), F.lit(1.0))).cast("int")
    sums = sums.where("k > 1").select(
        "family", F.col("top.label").alias("largest"),
        blocks(F.col("n") - F.col("top.n"), F.col("size") - F.col("top.size")).alias("low"), blocks(F.col("n"), F.col("size")).alias("high"),
    )
    sums = hold(sums.withColumn("alone", (F.col("low") == 1) & (F.col("high") == 1)))
    # small families share bins of about as many rows as a full tile has, so that tasks read about equally much
    rows_alone = docs.join(within_bound(sums.where("alone").select("family")), "family", "left_semi").count()
    bins = max(1, round(rows_alone / TILE_DOCS))
    docs = docs.join(within_bound(sums), "family")
    part = lambda n: F.pmod(F.xxhash64("id"), F.col(n)).cast("int")
    bin_of = F.when(F.col("alone"), F.pmod(F.xxhash64("family"), F.lit(bins))).otherwise(F.col("family"))
    spot = [F.col("alone"), bin_of.alias("bin"), "family"]
    rows = docs.where(F.col("label") != F.col("largest")).select(*spot, part("low").alias("i"), F.explode(F.sequence(F.lit(0), F.col("high") - 1)).alias("j"), F.lit(0).alias("side"), "id", "label", "items")
    cols = docs.select(*spot, F.explode(F.sequence(F.lit(0), F.col("low") - 1)).alias("i"), part("high").alias("j"), F.lit(1).alias("side"), "id", "label", "items")

    def tile(group: pd.DataFrame) -> pd.DataFrame:
        found = [family_tile(part, percent) for _, part in group.groupby("family", sort=True)]
        return pd.concat(found, ignore_index=True)

    return rows.unionByName(cols).groupBy("alone", "bin", "i", "j").applyInPandas(tile, "a bigint, b bigint")


def family_tile(group: pd.DataFrame, percent: int) -> pd.DataFrame:
    """(a, b): a spanning forest of the links between the two sides of a family's tile."""
    sides = [group[group["side"] == k] for k in (0, 1)]
    ids, labels = [p["id"].to_numpy(np.int64) for p in sides], [p["label"].to_numpy(np.int64) for p in sides]
    none = pd.DataFrame({"a": [], "b": []}).astype("int64")
    if not len(ids[0]) or not len(ids[1]):
        return none
    held = [[np.asarray(x, np.int64) for x in p["items"]] for p in sides]
    sizes = [np.array([len(x) for x in h]) for h in held]
    both = shared_counts(*held)
    either = sizes[0][:, None] + sizes[1][None, :] - both
    a, b = np.nonzero((100 * both >= percent * either) & (labels[0][:, None] != labels[1][None, :]))
    # one node per component, as members of one are linked already
    names, at = np.unique(np.concatenate(labels), return_inverse=True)
    kept = spanning_edges(at[: len(ids[0])][a], at[len(ids[0]) :][b], len(names))
    return pd.DataFrame({"a": ids[0][a[kept]], "b": ids[1][b[kept]]}) if len(kept) else none


def shared_counts(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """How many items every pair of a left and a right set shares. Items of many sets are counted by a matrix product, others
    pair by pair."""
    n, m = len(left), len(right)
    rows = [np.repeat(np.arange(len(side)), [len(x) for x in side]) for side in (left, right)]
    names, code = np.unique(np.concatenate([*left, *right]), return_inverse=True)
    codes = [code[: len(rows[0])], code[len(rows[0]) :]]
    counts = [np.bincount(c, minlength=len(names)) for c in codes]
    work = counts[0] * counts[1]
    out = np.zeros((n, m), np.int64)
    often = np.flatnonzero(work > DENSE_WORK)
    for k in range(0, len(often), DENSE_COLUMNS):
        some = often[k : k + DENSE_COLUMNS]
        place = np.full(len(names), -1)
        place[some] = np.arange(len(some))
        dense = []
        for c, r, size in zip(codes, rows, (n, m), strict=True):
            x = np.zeros((size, len(some)), np.float32)
            at = place[c] >= 0
            x[r[at], place[c[at]]] = 1.0
            dense.append(x)
        out += np.rint(dense[0] @ dense[1].T).astype(np.int64)
    rare = (work > 0) & (work <= DENSE_WORK)
    lists = []
    for c, r in zip(codes, rows, strict=True):
        at = np.flatnonzero(rare[c])
        order = at[np.argsort(c[at], kind="stable")]
        lists.append((c[order], r[order]))
    (c0, r0), (c1, r1) = lists
    begin, end = np.searchsorted(c1, c0, "left"), np.searchsorted(c1, c0, "right")
    span = end - begin
    for k in range(0, len(c0), SPARSE_ROWS):
        s = span[k : k + SPARSE_ROWS]
        a = np.repeat(r0[k : k + SPARSE_ROWS], s)
        b = r1[np.repeat(begin[k : k + SPARSE_ROWS], s) + np.arange(s.sum()) - np.repeat(np.cumsum(s) - s, s)]
        out += np.bincount(a * m + b, minlength=n * m).reshape(n, m)
    return out


@owning
def near_duplicates(
    docs: DataFrame, width: int = SHINGLE, percent: int = PERCENT, collections: int = COLLECTIONS, rows: int = ROWS
) -> DataFrame:
    """One row per row of docs: doc_id, n_shingles, component_id, kept."""
    signed = hold(signatures(docs, width, collections, rows))
    same = ["n_shingles", "d1", "d2"]
    classes = hold(
        signed.where(F.col("doc_id").isNotNull() & (F.col("n_shingles") > 0))
        .groupBy(*same)
        .agg(F.min("doc_id").alias("id"), F.first("values").alias("values"))
        .withColumn("size", F.col("n_shingles"))
    )
    members = bucket_members(classes)
    wanted = members.select(F.col("id").alias("doc_id")).distinct()
    chosen = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").join(within_bound(hold(wanted)), "doc_id", "left_semi")
    sets = hold(full_sets(chosen, width))
    labels = link_classes(members, classes, sets, percent)
    named = classes.join(labels, "id", "left").select(*same, F.coalesce("component", "id").alias("component"))
    return signed.join(named, same, "left").select(
        "doc_id",
        "n_shingles",
        F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id")).alias("component_id"),
        F.coalesce(F.col("doc_id") == F.coalesce("component", "doc_id"), F.lit(True)).alias("kept"),
    )


@owning
def unique_documents(docs: DataFrame, width: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """The rows of docs, with all their columns, whatever their names, of which one document of each group of near-duplicates
    stays. Of rows with one id the first by text stays (null texts first, equal rows alike); rows without an id, and null or
    blank texts, are no one's duplicates and stay; an empty table gives no rows."""
    found = near_duplicates(docs, width, percent)
    kept = within_bound(hold(found.where(F.col("kept") & F.col("doc_id").isNotNull()).select("doc_id").distinct()))
    rows = docs.select(packed(docs), F.col("doc_id").cast("bigint").alias("doc_id"))
    staying = rows.join(kept, "doc_id", "left_semi")
    if not docs.where(F.col("doc_id").isNotNull()).groupBy("doc_id").count().where("count > 1").isEmpty():
        # a limit of one row an id goes ahead of the shuffle, so an id with very many rows is no hot key
        staying = staying.withColumn("turn", F.row_number().over(W.partitionBy("doc_id").orderBy("row.text"))).where("turn = 1")
    return staying.select("row").unionByName(rows.where(F.col("doc_id").isNull()).select("row")).select("row.*")


@owning
def op7_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(read_table(spark, sf_dir, "documents"), width=2)


OP7_SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents),
sh AS (SELECT DISTINCT doc_id, CASE WHEN len(w) = 1 THEN w[1] ELSE w[i] || ' ' || w[i + 1] END AS s
       FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w), 2))) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
both_in AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT a, b FROM both_in JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
sym AS (SELECT a AS u, b AS v FROM link UNION SELECT b, a FROM link),
reach AS (SELECT doc_id AS u, doc_id AS v FROM d UNION SELECT r.u, s.v FROM reach r JOIN sym s ON s.u = r.v),
comp AS (SELECT u, min(v) AS c FROM reach GROUP BY u)
SELECT d.doc_id AS doc_id, coalesce(n.n, 0) AS n_shingles, comp.c AS component_id, comp.c = d.doc_id AS kept
FROM d LEFT JOIN n ON n.doc_id = d.doc_id JOIN comp ON comp.u = d.doc_id
"""
