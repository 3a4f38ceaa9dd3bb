"""Benchmark decontamination with a distributed positional inverted index.

The index is split by documents: a *segment* holds the postings of some megabytes of text, as one row with the document
ids, text hashes, their word counts, the term dictionary and the position lists. Positions count through a segment with one free place
after every document, so no phrase runs over a document's end. Segments are written to the shared folder. Term totals over
all segments order each phrase's terms from the rarest to the most frequent one; every segment then intersects the
offset-adjusted lists in that order. Nothing is keyed by a term or passage, so a passage that a third of all documents
share loads no task more than another.

Defined cases: a null or blank text has no words and is never contaminated; equal rows are judged one by one; a null item
id reads as "null"; an empty benchmark hits nothing; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ALNUM_WORDS, hold, materialize, owning, packed, read_table, text_chunks, tidy, within_bound

WINDOW = 13
SEGMENT_BYTES = 4 << 20
#: phrases are sent to all tasks in blocks of at most so many words; more words make more blocks
BLOCK_WORDS = 2_000_000
#: words of windows that the driver holds; a larger query set is an error, to be given in several runs
MAX_QUERY_WORDS = 50_000_000
SEGMENT_SCHEMA = "doc_ids array<bigint>, marks array<bigint>, n_words array<int>, terms array<binary>, counts array<int>, postings array<int>"
RESULT = ["doc_id", "mark", "n_words", "n_hit", "spans", "items"]
MATCH_SCHEMA = "segment bigint, ordinal int, doc_id bigint, mark bigint, n_words bigint, n_hit bigint, spans array<struct<start:int,end:int>>, items array<string>"


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(ALNUM_WORDS).split() if text else []


def build_index(docs: DataFrame, vocabulary: set[bytes] | None = None, segment_bytes: int = SEGMENT_BYTES) -> DataFrame:
    """Segments of all postings of docs(doc_id, text); of the vocabulary's terms only, if one is given."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary) if vocabulary is not None else None

    def segments(batches):
        known = {w: i for i, w in enumerate(sorted(shared.value))} if shared else None
        for chunk in text_chunks(batches, segment_bytes):
            terms = known if known is not None else {}
            ids, lengths = [], []
            for text in chunk.column(2).to_pylist():
                found = words_of(text)
                if known is None:
                    for w in found:
                        terms.setdefault(w, len(terms))
                get = terms.get
                ids.extend([get(w, -1) for w in found])
                ids.append(-1)
                lengths.append(len(found))
            ids = np.array(ids, dtype=np.int32)
            at = np.flatnonzero(ids >= 0).astype(np.int32)
            at = at[np.argsort(ids[at], kind="stable")]
            counts = np.bincount(ids[at], minlength=len(terms)) if len(terms) else np.zeros(0, np.int64)
            names = list(terms)
            used = np.flatnonzero(counts)
            rows = [chunk.column(0), chunk.column(1), lengths, [names[i] for i in used], counts[used].astype(np.int32), at]
            kinds = [pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.int32(), pa.int32()]
            columns = [
                pa.ListArray.from_arrays(pa.array([0, len(v)], pa.int32()), pa.array(v, k)) for v, k in zip(rows, kinds, strict=True)
            ]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_ids", "marks", "n_words", "terms", "counts", "postings"])

    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.xxhash64("text").alias("mark"), F.col("text").cast("binary").alias("text"))
    return rows.mapInArrow(tidy(segments), SEGMENT_SCHEMA)


def term_counts(index: DataFrame) -> DataFrame:
    """(term, n): occurrences over all segments; one row a segment and term is shuffled."""
    return (
        index.select(F.explode(F.arrays_zip("terms", "counts")).alias("e"))
        .groupBy(F.col("e.terms").alias("term"))
        .agg(F.sum(F.col("e.counts").cast("bigint")).alias("n"))
    )


class Segment:
    """One row of the index, ready for list intersections."""

    def __init__(self, batch: pa.RecordBatch, row: int):
        names = batch.schema.names
        self.id = batch.column(names.index("segment"))[row].as_py() if "segment" in names else 0
        held = {name: batch.column(k)[row].values for k, name in enumerate(names) if name != "segment"}
        self.doc_ids, self.marks = held["doc_ids"], held["marks"]
        self.lengths = held["n_words"].to_numpy().astype(np.int64)
        self.starts = np.concatenate([[0], np.cumsum(self.lengths + 1)]).astype(np.int64)
        counts = held["counts"].to_numpy()
        ends = np.cumsum(counts)
        flat = held["postings"].to_numpy().astype(np.int64)
        self.lists = {t: flat[e - c : e] for t, c, e in zip(held["terms"].to_pylist(), counts.tolist(), ends.tolist(), strict=True)}

    def phrase(self, ordered: list[tuple[bytes, int]]) -> np.ndarray:
        """Start positions at which every (term, offset) stands, given from the rarest term on."""
        term, offset = ordered[0]
        starts = self.lists.get(term)
        if starts is None:
            return np.zeros(0, np.int64)
        starts = starts - offset
        for term, offset in ordered[1:]:
            other = self.lists.get(term)
            if other is None or not len(starts):
                return np.zeros(0, np.int64)
            at = np.searchsorted(other, starts + offset)
            at[at == len(other)] -= 1
            starts = starts[other[at] == starts + offset]
        return starts

    def near(self, terms: list[bytes], slop: int) -> np.ndarray:
        """Positions from which all terms occur, in any order, within slop words of one document."""
        lists = [self.lists.get(t) for t in dict.fromkeys(terms)]
        if not lists or any(x is None for x in lists):
            return np.zeros(0, np.int64)
        firsts = np.unique(np.concatenate(lists))
        last = np.minimum(firsts + slop, self.starts[np.searchsorted(self.starts, firsts, "right")] - 1)
        for other in lists:
            at = np.searchsorted(other, firsts)
            good = at < len(other)
            good[good] = other[at[good]] < last[good]
            firsts, last = firsts[good], last[good]
        return firsts

    def document(self, positions: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.starts, positions, "right") - 1


def segments_of(batches):
    for batch in batches:
        for row in range(batch.num_rows):
            yield Segment(batch, row)


def benchmark_windows(benchmark: DataFrame, width: int = WINDOW, most: int = MAX_QUERY_WORDS) -> list[tuple[tuple[bytes, ...], list[str]]]:
    """Distinct windows of the stated query set, with the items that have them; an error if they hold more than most words."""
    windows: dict[tuple[bytes, ...], dict[str, None]] = {}
    held = 0
    rows = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")), F.col("text").cast("binary"))
    for item, text in rows.toLocalIterator():
        found = words_of(bytes(text) if text is not None else None)
        for begin in range(max(1, len(found) - width + 1)) if found else ():
            window = tuple(found[begin : begin + width])
            if window not in windows:
                held += len(window)
                if held > most:
                    raise ValueError(f"windows of more than {most} words; search for the benchmark in parts")
            windows.setdefault(window, {})[item] = None
    return [(w, list(items)) for w, items in windows.items()]


def by_rarest_term(queries: list) -> dict[bytes, list]:
    """Queries (ordered terms, length, items) by the first of their terms, from the rarest term on."""
    out: dict[bytes, list] = {}
    for q in queries:
        out.setdefault(q[0][0][0], []).append(q)
    return out


@owning
def find_contamination(docs: DataFrame, benchmark: DataFrame, width: int = WINDOW) -> DataFrame:
    """Per row of docs: doc_id, mark (a hash of the text), n_words, n_hit (words inside any occurrence of a window), the merged spans of hit words
    and the items with occurring windows."""
    spark = docs.sparkSession
    windows = benchmark_windows(benchmark, width)
    vocabulary = {w for words, _ in windows for w in words}
    index = materialize(build_index(docs, vocabulary).withColumn("segment", F.monotonically_increasing_id()), "postings")
    totals = {bytes(r["term"]): r["n"] for r in term_counts(index).collect()} if windows else {}
    queries = []
    for words, items in windows:
        if all(w in totals for w in words):
            queries.append((sorted(((w, k) for k, w in enumerate(words)), key=lambda x: (totals[x[0]], x[1])), len(words), items))
    queries.sort(key=lambda q: q[0][0])
    blocks, size = [[]], 0
    for q in queries:
        if size > BLOCK_WORDS:
            blocks.append([])
            size = 0
        blocks[-1].append(q)
        size += q[1]

    def match(block: list) -> DataFrame:
        sent = spark.sparkContext.broadcast(by_rarest_term(block))

        def run(batches):
            for segment in segments_of(batches):
                yield matched(segment, sent.value)

        return index.mapInArrow(tidy(run), MATCH_SCHEMA)

    if len(blocks) == 1:
        return match(blocks[0]).select(*RESULT)
    # one pass a block, so that no task holds more than one; a document's rows of all blocks are united
    passes = [materialize(match(b), "matches") for b in blocks]
    spot = ["segment", "ordinal", "doc_id", "mark", "n_words"]
    rows = reduce(DataFrame.unionByName, passes).groupBy(*spot)
    rows = rows.agg(F.array_sort(F.flatten(F.collect_list("spans"))).alias("spans"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    rows = rows.withColumn("spans", united("spans"))
    length = F.aggregate("spans", F.lit(0).cast("bigint"), lambda a, x: a + x["end"] - x["start"])
    return rows.withColumn("n_hit", length).select(*RESULT)


def united(spans: str):
    """Sorted spans with those that touch or overlap joined."""
    kind = "array<struct<start:int,end:int>>"

    def add(done, x):
        last = F.try_element_at(done, F.lit(-1))
        longer = F.concat(F.slice(done, 1, F.greatest(F.size(done) - 1, F.lit(0))), F.array(F.struct(last["start"].alias("start"), F.greatest(last["end"], x["end"]).alias("end"))))
        return F.when((F.size(done) > 0) & (F.try_element_at(done, F.lit(-1))["end"] >= x["start"]), longer.cast(kind)).otherwise(F.concat(done, F.array(x)).cast(kind))

    return F.aggregate(spans, F.array().cast(kind), add)


def matched(segment: Segment, queries: dict[bytes, list]) -> pa.RecordBatch:
    edges = np.zeros(segment.starts[-1] + 1, np.int32)
    items: dict[int, set[str]] = {}
    # only windows whose rarest term the segment has are looked at: a lookup for each of the shorter list of terms
    few, many = sorted((segment.lists, queries), key=len)
    for term in few:
        if term not in many:
            continue
        for ordered, length, names in queries[term]:
            starts = segment.phrase(ordered)
            if len(starts):
                np.add.at(edges, starts, 1)
                np.add.at(edges, starts + length, -1)
                for doc in set(segment.document(starts).tolist()):
                    items.setdefault(doc, set()).update(names)
    hit = np.cumsum(edges) > 0
    change = np.flatnonzero(np.diff(np.concatenate([[False], hit, [False]]).astype(np.int8)))
    spans: dict[int, list[dict]] = {}
    for begin, end in change.reshape(-1, 2).tolist():
        doc = int(segment.document(np.array([begin]))[0])
        base = int(segment.starts[doc])
        spans.setdefault(doc, []).append({"start": begin - base, "end": end - base})
    n = len(segment.doc_ids)
    kept = [spans.get(d, []) for d in range(n)]
    columns = [
        pa.array(np.full(n, segment.id, np.int64)),
        pa.array(np.arange(n, dtype=np.int32)),
        segment.doc_ids,
        segment.marks,
        pa.array(segment.lengths, pa.int64()),
        pa.array([sum(s["end"] - s["start"] for s in x) for x in kept], pa.int64()),
        pa.array(kept, pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))),
        pa.array([sorted(items.get(d, ())) for d in range(n)], pa.list_(pa.string())),
    ]
    return pa.RecordBatch.from_arrays(columns, names=["segment", "ordinal", *RESULT])


def search_index(index: DataFrame, queries: dict[str, tuple[str, str, int]]) -> DataFrame:
    """Phrase and proximity search: name -> (kind, text, slop), kind "phrase" or "near". Rows: query, doc_id, position."""
    plan = [(name, kind, words_of(text.encode()), slop) for name, (kind, text, slop) in queries.items()]
    terms = {w for p in plan for w in p[2]}
    if len(terms) > MAX_QUERY_WORDS:
        raise ValueError(f"queries of more than {MAX_QUERY_WORDS} terms; search in parts")
    wanted = index.sparkSession.createDataFrame([(w,) for w in terms] or [(b"",)], "term binary")
    totals = {bytes(r["term"]): r["n"] for r in term_counts(index).join(within_bound(wanted), "term", "left_semi").collect()}

    def run(batches):
        for segment in segments_of(batches):
            out = []
            for name, kind, words, slop in plan:
                if not words:
                    continue
                ranked = sorted(((w, k) for k, w in enumerate(words)), key=lambda x: totals.get(x[0], 0))
                found = segment.phrase(ranked) if kind == "phrase" else segment.near(words, slop)
                for p, d in zip(found.tolist(), segment.document(found).tolist(), strict=True):
                    out.append({"query": name, "doc_id": segment.doc_ids[d].as_py(), "position": p - int(segment.starts[d])})
            schema = pa.schema([("query", pa.string()), ("doc_id", pa.int64()), ("position", pa.int64())])
            yield pa.RecordBatch.from_pylist(out, schema=schema)

    return index.mapInArrow(tidy(run), "query string, doc_id bigint, position bigint")


def is_contaminated(n_hit: str = "n_hit", n_words: str = "n_words"):
    return (F.col(n_hit) > 0) & (20 * F.col(n_hit) >= F.col(n_words))


@owning
def clean_documents(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of docs, with all their columns, whatever their names, that are not contaminated. Null and blank texts stay, equal
    rows go or stay together, an empty benchmark drops nothing, an empty table gives no rows."""
    bad = find_contamination(docs, benchmark).where(is_contaminated()).select(F.col("doc_id").alias("bad_id"), F.col("mark").alias("bad_mark")).distinct()
    rows = docs.select(packed(docs), F.col("doc_id").cast("bigint").alias("doc_id"), F.xxhash64("text").alias("mark"))
    same = F.col("doc_id").eqNullSafe(F.col("bad_id")) & (F.col("mark") == F.col("bad_mark"))
    return rows.join(within_bound(hold(bad)), same, "left_anti").select("row.*")


@owning
def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_contamination(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id",
        "n_words",
        "n_hit",
        F.size("items").cast("bigint").alias("n_items"),
        F.sha2(F.array_join(F.array_sort("items"), ",").cast("binary"), 256).alias("items_sha256"),
        is_contaminated().alias("contaminated"),
    )


_WORDS_SQL = (
    r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), "
    r"'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
)
OP2_SQL = f"""
WITH item AS (SELECT coalesce(CAST(item_id AS VARCHAR), 'null') AS item, {_WORDS_SQL} AS w FROM benchmark),
sized AS (SELECT item, w, least(13, len(w)) AS l FROM item WHERE len(w) > 0),
win AS (SELECT DISTINCT item, l, array_to_string(w[s : s + l - 1], ' ') AS k
        FROM (SELECT item, w, l, unnest(range(1, len(w) - l + 2)) AS s FROM sized)),
d AS (SELECT doc_id, {_WORDS_SQL} AS w FROM documents),
place AS (SELECT doc_id, w, l, unnest(range(1, len(w) - l + 2)) AS s FROM d, (SELECT DISTINCT l FROM win)),
hit AS (SELECT doc_id, s, p.l AS l, item FROM place p JOIN win ON win.l = p.l AND win.k = array_to_string(w[s : s + p.l - 1], ' ')),
words AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(s, s + l)) AS p FROM hit) GROUP BY doc_id),
items AS (SELECT doc_id, count(DISTINCT item) AS n, string_agg(DISTINCT item, ',' ORDER BY item) AS ids FROM hit GROUP BY doc_id)
SELECT d.doc_id AS doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(words.n, 0) AS n_hit, coalesce(items.n, 0) AS n_items,
       sha256(coalesce(items.ids, '')) AS items_sha256,
       coalesce(words.n, 0) > 0 AND 20 * coalesce(words.n, 0) >= len(w) AS contaminated
FROM d LEFT JOIN words ON words.doc_id = d.doc_id LEFT JOIN items ON items.doc_id = d.doc_id
"""
