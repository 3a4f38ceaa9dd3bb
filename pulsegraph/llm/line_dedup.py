"""Line dedup by winnowing over line hashes; DataFrame operations only.

A run of lines qualifies with MIN_WORDS words or MAX_LINES lines. What is deleted are the lines of all qualifying runs that stand
somewhere before, in order of doc_id and line. The *windows* are the shortest qualifying runs from each line on and up to each
line. Each window selects the minimum of its line hashes (the leftmost of equal ones) as fingerprint; equal windows select it at
equal places of theirs, so a fingerprint that is selected at one place only rules its windows out. Windows whose fingerprints
repeat are compared by content with their first occurrence, and every later one deletes its lines.

Together this extends matches both ways to their whole length without pairs of documents: a repeated run is covered by the windows
from its lines on, as long as they fit, and what is left at its end by the windows up to each line; all of these stand before as
well, each perhaps in another document. Joining one place a fingerprint and extending that match alone would lose the lines in
which the first copy differs from the others.

Lines are compared without the blanks around them; blank lines neither match nor break a run and stay. The first occurrence of a
run is never deleted by it; a run that repeats inside a document keeps its first period.

Defined cases: null text stays null and has no lines; rows with equal doc_id and equal text are one document, each of them gets
its result; a null doc_id orders first; an empty table gives no rows; other columns are kept, whatever their names. Nothing is
gathered by window, fingerprint or first document: they meet by combined counts and equi-joins, and only lines of one document
share a sort.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import hold, materialize, owning, packed, read_table, within_bound

MIN_WORDS = 50
MAX_LINES = 8
#: first occurrences, of some hundred bytes each, that may be sent to all tasks
FEW_FIRST = 100_000
BLANKS = " \t\n\x0b\f\r"
WORD = r"[^\x20\x09-\x0D]+"
_DOC = ["doc_id", "mark"]


def _mark(text: str = "text"):
    return F.xxhash64(text)


def text_lines(docs: DataFrame) -> DataFrame:
    """doc_id, mark, pos, line (hash), words of the lines with words, once for rows that are equal in id and text."""
    lines = docs.where(F.col("text").isNotNull()).select(
        F.col("doc_id").cast("bigint").alias("doc_id"), _mark().alias("mark"), F.posexplode(F.split("text", "\n", -1)).alias("pos", "raw")
    )
    lines = lines.select(*_DOC, "pos", F.xxhash64(F.trim(F.col("raw"), F.lit(BLANKS))).alias("line"), F.regexp_count("raw", F.lit(WORD)).alias("words"))
    before = F.lag("pos").over(W.partitionBy(*_DOC).orderBy("pos"))
    return lines.where("words > 0").withColumn("before", before).where(F.col("before").isNull() | (F.col("before") != F.col("pos"))).drop("before")


def _window(ahead: bool, held: list[tuple[Column, Column, Column]], min_words: int) -> Column:
    """Struct of gram (content hash), print (the window's minimum), at (its line number) and lines (numbers) of the shortest
    qualifying run over held, the (line, words, pos) of a line and its neighbours in one direction; null where there is none."""
    found = F.lit(None)
    for k in reversed(range(len(held))):
        some = held[: k + 1] if ahead else held[k::-1]
        words = reduce(lambda a, b: a + b, [w for _, w, _ in some])
        fits = words >= min_words if k < len(held) - 1 else words.isNotNull()
        hashes, places = F.array(*[line for line, _, _ in some]), F.array(*[pos for _, _, pos in some])
        least = F.array_min(hashes)
        at = F.get(places, F.array_position(hashes, least).cast("int") - 1)
        made = F.struct(F.xxhash64(F.lit(ahead), F.lit(k), hashes).alias("gram"), least.alias("print"), at.alias("at"), places.alias("lines"))
        found = F.when(fits, made).otherwise(found)
    return found


def windows_of(lines: DataFrame, min_words: int = MIN_WORDS, max_lines: int = MAX_LINES) -> DataFrame:
    """doc_id, mark, pos, gram, print, at, lines: the windows from each line on and up to each line."""
    order = W.partitionBy(*_DOC).orderBy("pos")
    near = [step(c, k).over(order).alias(f"{name}{c}{k}") for name, step in (("next_", F.lead), ("last_", F.lag)) for k in range(1, max_lines) for c in ("line", "words", "pos")]
    wide = lines.select(*_DOC, "pos", "line", "words", *near)
    own = tuple(F.col(c) for c in ("line", "words", "pos"))
    both = [_window(name == "next_", [own, *[tuple(F.col(f"{name}{c}{k}") for c in ("line", "words", "pos")) for k in range(1, max_lines)]], min_words) for name in ("next_", "last_")]
    return wide.select(*_DOC, "pos", F.explode(F.array_compact(F.array(*both))).alias("w")).select(*_DOC, "pos", "w.*")


def repeated_lines(lines: DataFrame, min_words: int = MIN_WORDS, max_lines: int = MAX_LINES) -> DataFrame:
    """doc_id, mark, cut: the sorted numbers of the lines to delete."""
    windows = materialize(windows_of(lines, min_words, max_lines), "windows")
    place = F.xxhash64(*_DOC, "at")
    # tables of fingerprints and of first occurrences are held apart: small ones are broadcast, and where both sides of a join are
    # dealt anew a hot key can be split
    prints = hold(windows.groupBy("print").agg(F.min(place).alias("least"), F.max(place).alias("most")).where("least <> most").select("print"))
    kept = windows.join(within_bound(prints), "print", "left_semi").select(*_DOC, "pos", "gram", "lines")
    spot = F.struct(*_DOC, "pos")
    first = hold(kept.groupBy("gram").agg(F.min(spot).alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").select("gram", "first"))
    later = kept.join(within_bound(first, FEW_FIRST), "gram").where(~spot.eqNullSafe(F.col("first"))).select(*_DOC, F.explode("lines").alias("line"))
    return later.groupBy(*_DOC).agg(F.array_sort(F.collect_set("line")).alias("cut"))


@owning
def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS, max_lines: int = MAX_LINES) -> DataFrame:
    """The rows of docs(doc_id, text, ...) with later repeated runs cut out of text, and n_lines, removed (line numbers from 0;
    in place of columns of these names that docs has)."""
    lines = materialize(text_lines(docs.select("doc_id", "text")), "lines")
    cut = repeated_lines(lines, min_words, max_lines).select(F.col("doc_id").alias("cut_id"), F.col("mark").alias("cut_mark"), "cut")
    rows = docs.select(packed(docs), F.col("doc_id").cast("bigint").alias("doc_id"), _mark().alias("mark"))
    rows = rows.join(cut, F.col("doc_id").eqNullSafe(F.col("cut_id")) & (F.col("mark") == F.col("cut_mark")), "left")
    split = F.split("row.text", "\n", -1)
    left = F.array_except(F.sequence(F.lit(0), F.size(split) - 1), "cut")
    text = F.when(F.col("cut").isNull(), F.col("row.text")).otherwise(F.array_join(F.transform(left, lambda k: F.get("raw", k)), "\n"))
    rows = rows.select("row", "cut", split.alias("raw")).select(
        "row", text.alias("text"), F.when(F.col("row.text").isNull(), 0).otherwise(F.size("raw")).cast("bigint").alias("n_lines"), F.coalesce("cut", F.array().cast("array<int>")).alias("removed")
    )
    own = [c for c in docs.columns if c not in ("n_lines", "removed")]
    return rows.select(*[F.col("text") if c == "text" else F.col(f"row.`{c}`").alias(c) for c in own], "n_lines", "removed")


@owning
def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = dedup_lines(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select(
        "doc_id", "n_lines", F.size("removed").cast("bigint").alias("n_removed"), F.array_join(F.col("removed").cast("array<string>"), ",").alias("removed"), "text"
    )


# every pair of equal lines, its diagonals cut into runs, and the runs that qualify
OP9_SQL = rf"""
WITH raw AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS raw, unnest(range(len(string_split(text, chr(10))))) AS pos FROM documents WHERE text IS NOT NULL),
sized AS (SELECT doc_id, pos, regexp_replace(raw, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g') AS line, len(regexp_extract_all(raw, '[^\x20\x09-\x0D]+')) AS words FROM raw),
line AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY pos) AS rank FROM sized WHERE words > 0),
met AS (SELECT b.doc_id AS b, a.doc_id AS a, b.rank - a.rank AS shift, b.rank AS rank, b.pos AS pos, b.words AS words FROM line b JOIN line a ON a.line = b.line AND (a.doc_id, a.rank) < (b.doc_id, b.rank)),
run AS (SELECT *, rank - row_number() OVER (PARTITION BY b, a, shift ORDER BY rank) AS run FROM met),
long AS (SELECT b, pos, sum(words) OVER w AS words, count(*) OVER w AS lines FROM run WINDOW w AS (PARTITION BY b, a, shift, run)),
cut AS (SELECT DISTINCT b, pos FROM long WHERE words >= {MIN_WORDS} OR lines >= {MAX_LINES}),
done AS (SELECT r.doc_id, count(*) AS n_lines, count(c.pos) AS n_removed, coalesce(string_agg(CAST(c.pos AS VARCHAR), ',' ORDER BY r.pos) FILTER (c.pos IS NOT NULL), '') AS removed,
         coalesce(string_agg(r.raw, chr(10) ORDER BY r.pos) FILTER (c.pos IS NULL), '') AS text
         FROM raw r LEFT JOIN cut c ON c.b = r.doc_id AND c.pos = r.pos GROUP BY r.doc_id)
SELECT d.doc_id AS doc_id, coalesce(done.n_lines, 0) AS n_lines, coalesce(done.n_removed, 0) AS n_removed, coalesce(done.removed, '') AS removed, done.text AS text
FROM documents d LEFT JOIN done ON done.doc_id = d.doc_id
"""
