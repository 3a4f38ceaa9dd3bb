"""Embedding near-duplicates by int8 tile products with rigorous quantisation error bounds.

Vectors are scaled to unit length and quantised to int8 with a step of their own, u = step * q + r. For two vectors
|u.v - step_u * step_v * q_u.q_v| <= |r_u| + |r_v| + |r_u| |r_v|, as both unit vectors have length 1 and the quantised ones at
most 1 + |r|. Vectors are quantised where they are read, so only codes, steps and error bounds are dealt to tiles, the products
of two blocks of vectors with equal labels. A pair whose whole range lies at or above the threshold is a link, one whose range
lies below is none. The vectors of the other pairs, and no others, are fetched in full for a second pass over their tiles, which
decides these pairs in double precision. Tiles return sums of links by vector, the edges of a spanning forest, and the vectors
that are still open, never lists of pairs, so a block of copies costs no more rows than any other. Vectors with equal components
are one class from the start, known by a 128-bit digest, which counts as often as it occurs.

Blocks are dealt by a hash of the class and hold about `block` vectors whatever the sizes of labels, so no label loads a
task more than another; the number of tiles of a label grows with the square of its blocks, which an exact all-pairs answer
needs.

Defined cases: a vector that is null, empty or zero, or holds null or non-finite components, and one whose label is null,
links with nothing; vectors of different lengths do not link; equal vec_ids are counted as separate vectors of one id; other
columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import hold, owning, read_table
from .components import connected_components, spanning_edges

THRESHOLD = 0.98
BLOCK = 2048
#: pairs computed again at a time
PAIRS_AT_ONCE = 200_000
#: float32 keeps integer sums of int8 products exact up to so many components; longer vectors use float64
EXACT_FLOAT32 = (1 << 24) // (127 * 127)


def balanced(vectors: np.ndarray) -> np.ndarray:
    """Each vector times a power of two that brings its largest component to 1/2 or more, so that no square leaves the range."""
    return np.ldexp(vectors, -np.frexp(np.abs(vectors).max(axis=1))[1][:, None])


def quantise(vectors: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """int8 codes, steps and lengths of what rounding lost, with room for the rounding of these figures themselves."""
    vectors = balanced(vectors)
    unit = vectors / np.linalg.norm(vectors, axis=1, keepdims=True)
    step = np.abs(unit).max(axis=1) / 127.0
    codes = np.rint(unit / step[:, None]).astype(np.int8)
    lost = np.linalg.norm(unit - codes * step[:, None], axis=1) * (1 + 1e-9) + 1e-12
    return codes, step, lost


def cosine_bounds(left: tuple, right: tuple) -> tuple[np.ndarray, np.ndarray]:
    """For every pair the figures between which its cosine lies."""
    (q, s, e), (p, t, f) = left, right
    kind = np.float32 if q.shape[1] <= EXACT_FLOAT32 else np.float64
    middle = (q.astype(kind) @ p.astype(kind).T).astype(np.float64) * s[:, None] * t[None, :]
    room = e[:, None] + f[None, :] + e[:, None] * f[None, :]
    return middle - room, middle + room


def pairs_by_bounds(left: tuple, right: tuple, same: bool, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Masks over all pairs, of a block with itself each pair once: those that are links, and those that may be."""
    low, high = cosine_bounds(left, right)
    if same:
        twice = np.tril_indices(len(low))
        low[twice] = high[twice] = -2.0
    sure = low >= threshold
    return sure, (high >= threshold) & ~sure


def exact_links(x: np.ndarray, y: np.ndarray, a: np.ndarray, b: np.ndarray, threshold: float) -> np.ndarray:
    """Which of the pairs (a, b) have a cosine of at least threshold in double precision."""
    x, y = balanced(x), balanced(y)
    norm_x, norm_y = np.sqrt((x * x).sum(axis=1)), np.sqrt((y * y).sum(axis=1))
    kept = np.zeros(len(a), bool)
    for k in range(0, len(a), PAIRS_AT_ONCE):
        i, j = a[k : k + PAIRS_AT_ONCE], b[k : k + PAIRS_AT_ONCE]
        kept[k : k + PAIRS_AT_ONCE] = (x[i] * y[j]).sum(axis=1) / (norm_x[i] * norm_y[j]) >= threshold
    return kept


def coded_vectors(vectors: DataFrame) -> DataFrame:
    """vec_id, label (as text), length, d1, d2 (digest of the components), codes, step, lost of the usable vectors."""
    finite = F.forall("embedding", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf"))))
    usable = (
        F.col("vec_id").isNotNull() & F.col("label").isNotNull() & F.col("embedding").isNotNull()
        & F.coalesce(finite, F.lit(False)) & F.exists("embedding", lambda v: v != 0)
    )
    rows = _plain(vectors).where(usable).select("vec_id", "label", F.size("embedding").alias("length"), "d1", "d2", "embedding")

    def code(batches):
        for batch in batches:
            lengths = batch.column("length").to_numpy()
            flat = batch.column("embedding").flatten().to_numpy()
            starts = np.concatenate([[0], np.cumsum(lengths)])[:-1]
            codes, step, lost = [None] * len(lengths), np.zeros(len(lengths)), np.zeros(len(lengths))
            for n in np.unique(lengths):
                some = np.flatnonzero(lengths == n)
                made, step[some], lost[some] = quantise(flat[starts[some][:, None] + np.arange(n)[None, :]])
                for k, c in zip(some.tolist(), made, strict=True):
                    codes[k] = c.tobytes()
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(codes, pa.binary()), pa.array(step), pa.array(lost)], names=[*_KEY, "codes", "step", "lost"])

    return rows.mapInArrow(code, "vec_id bigint, label string, length int, d1 bigint, d2 bigint, codes binary, step double, lost double")


_KEY = ["vec_id", "label", "length", "d1", "d2"]
_OPEN = "tile string, low int, high int, own int, id bigint, n bigint, d1 bigint, d2 bigint, codes binary, step double, lost double"
_FOUND = f"kind string, other bigint, links bigint, {_OPEN}"


def _plain(vectors: DataFrame) -> DataFrame:
    """vec_id, label (as text), embedding (double), d1, d2."""
    rows = vectors.select(F.col("vec_id").cast("bigint").alias("vec_id"), F.col("label").cast("string").alias("label"), F.col("embedding").cast("array<double>").alias("embedding"))
    return rows.select("*", F.xxhash64("embedding").alias("d1"), F.xxhash64(F.lit(77), "embedding").alias("d2"))


def _halves(group: pd.DataFrame) -> tuple[pd.DataFrame, list[np.ndarray], bool]:
    """A tile's rows in order, the places of its two blocks' rows, and whether these are one."""
    low, high = int(group["low"].iloc[0]), int(group["high"].iloc[0])
    group = group.sort_values(["id", "d1", "d2"], kind="stable", ignore_index=True)
    own = group["own"].to_numpy()
    return group, [np.flatnonzero(own == low), np.flatnonzero(own == high)], low == high


def _codes(group: pd.DataFrame, places: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    some = group.iloc[places]
    return np.frombuffer(b"".join(some["codes"]), np.int8).reshape(len(some), -1), some["step"].to_numpy(), some["lost"].to_numpy()


def _told(group: pd.DataFrame, a: np.ndarray, b: np.ndarray) -> pd.DataFrame:
    """Sums of links by vector and spanning edges of the links between the rows a and b."""
    counts, ids = group["n"].to_numpy(np.float64), group["id"].to_numpy(np.int64)
    links = np.bincount(a, counts[b], len(group)) + np.bincount(b, counts[a], len(group))
    some = np.flatnonzero(links)
    edges = spanning_edges(a, b, len(group))
    sums = pd.DataFrame({"kind": "links", "id": ids[some], "other": -1, "links": np.rint(links[some]).astype(np.int64)})
    return pd.concat([sums, pd.DataFrame({"kind": "edge", "id": ids[a[edges]], "other": ids[b[edges]], "links": 0})], ignore_index=True)


@owning
def embedding_duplicates(vectors: DataFrame, threshold: float = THRESHOLD, block: int = BLOCK) -> DataFrame:
    """One row per row of vectors: vec_id, n_links, component_id, kept."""
    spot = ["label", "length", "d1", "d2"]
    coded = coded_vectors(vectors).groupBy(*spot)
    classes = hold(coded.agg(F.min("vec_id").alias("id"), F.count(F.lit(1)).alias("n"), *[F.first(c).alias(c) for c in ("codes", "step", "lost")]))
    room = classes.groupBy("label", "length").agg(F.ceil(F.count(F.lit(1)) / F.lit(float(block))).cast("int").alias("blocks"))
    placed = (
        classes.join(room, ["label", "length"])
        .withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
        .withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        .withColumn("low", F.least("own", "other"))
        .withColumn("high", F.greatest("own", "other"))
        .withColumn("tile", F.concat_ws(":", "length", "low", "high", "label"))
    )
    names = [c.split()[0] for c in _OPEN.split(", ")]

    def by_codes(group: pd.DataFrame) -> pd.DataFrame:
        group, (x, y), same = _halves(group)
        if not len(x) or not len(y):
            return pd.DataFrame(columns=["kind", "other", "links", *names])
        sure, may = pairs_by_bounds(_codes(group, x), _codes(group, y), same, threshold)
        a, b = np.nonzero(sure)
        # no column may be missing in a part, as integers next to missing ones would turn into floating point
        out = _told(group, x[a], y[b]).assign(tile="", low=0, high=0, own=0, n=0, d1=0, d2=0, codes=b"", step=0.0, lost=0.0)
        still = np.unique(np.concatenate([x[may.any(axis=1)], y[may.any(axis=0)]]))
        return pd.concat([out, group.iloc[still].assign(kind="open", other=-1, links=0)], ignore_index=True)[["kind", "other", "links", *names]]

    def exactly(group: pd.DataFrame) -> pd.DataFrame:
        group, (x, y), same = _halves(group)
        _, may = pairs_by_bounds(_codes(group, x), _codes(group, y), same, threshold)
        a, b = np.nonzero(may)
        full = np.stack(group["embedding"].to_numpy()).astype(np.float64)
        good = exact_links(full[x], full[y], a, b, threshold)
        return _told(group, x[a[good]], y[b[good]])[["kind", "other", "links", "id"]]

    first = hold(placed.select(*names).groupBy("tile").applyInPandas(by_codes, _FOUND))
    wanted = first.where("kind = 'open'").select(*names)
    ids = wanted.select("id", "d1", "d2").distinct()
    full = _plain(vectors).select(F.col("vec_id").alias("id"), "d1", "d2", "embedding").join(ids, ["id", "d1", "d2"], "left_semi").dropDuplicates(["id", "d1", "d2"])
    second = hold(wanted.join(full, ["id", "d1", "d2"]).groupBy("tile").applyInPandas(exactly, "kind string, other bigint, links bigint, id bigint"))
    found = first.where("kind <> 'open'").select("kind", "id", "other", "links").unionByName(second)
    labels = connected_components(found.where("kind = 'edge'"), "id", "other")
    sums = found.where("kind = 'links'").groupBy("id").agg(F.sum("links").alias("links"))
    named = (
        classes.select("id", "n", *spot)
        .join(sums, "id", "left")
        .join(labels, "id", "left")
        .select(*spot, (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("links"), F.coalesce("component", "id").alias("component"))
    )
    rows = _plain(vectors).select("vec_id", "label", F.size("embedding").alias("length"), "d1", "d2")
    return rows.join(named, spot, "left").select(
        "vec_id",
        F.coalesce("links", F.lit(0)).cast("bigint").alias("n_links"),
        F.when(F.col("vec_id").isNotNull(), F.coalesce("component", "vec_id")).alias("component_id"),
        F.coalesce(F.col("vec_id") == F.coalesce("component", "vec_id"), F.lit(True)).alias("kept"),
    )


@owning
def op10_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_duplicates(read_table(spark, sf_dir, "embeddings"))


OP10_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id AS u, b.vec_id AS w FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
      WHERE list_cosine_similarity(a.e, b.e) >= 0.98),
reach AS (SELECT vec_id AS u, vec_id AS w FROM embeddings UNION SELECT r.u, l.w FROM reach r JOIN l ON l.u = r.w),
c AS (SELECT u, min(w) AS c FROM reach GROUP BY u),
n AS (SELECT u, count(*) AS n FROM l GROUP BY u)
SELECT e.vec_id AS vec_id, coalesce(n.n, 0) AS n_links, c.c AS component_id, c.c = e.vec_id AS kept
FROM embeddings e JOIN c ON c.u = e.vec_id LEFT JOIN n ON n.u = e.vec_id
"""
