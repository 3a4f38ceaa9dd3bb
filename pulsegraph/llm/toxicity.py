"""Toxicity: gradient-boosted trees over dense features with isotonic calibration.

Labelled rows outside the held-out fifth teach three things in turn: lexicons of words and of word beginnings whose log odds
speak for the toxic class, trees over the features below, and an isotonic map from tree sums to probabilities. Lexicons,
trees and the map are fitted across folds, so that a word seen by chance in a few toxic rows is not taken for evidence.
At most MAX_TRAINING_ROWS labelled rows, the first by a hash of doc_id, are learned from; every row of docs is scored over
its whole text.

Features: densities, counts and largest weights of both lexicons, hits that appear only once disguises (digits and signs for
letters, repeated or spaced letters) are undone, nearness of hits to second-person words, and rates of second-person words,
capitals, words in capitals, exclamation and question marks, other signs, disguised words and repeated letters, and length.

Defined cases: null and blank texts are scored like any text without words; without labelled rows of both classes every row
gets the share of the toxic class (0 without any); repeated labels of a document count once, toxic if any says so; a null
doc_id is scored and not held out; other columns are ignored.
"""

from __future__ import annotations

import pickle
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.cloudpickle import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .boosting import BoostedTrees, isotonic
from .common import CACHE_WORDS, drop_scratch, hold, owning, read_table, text_chunks, tidy

MAX_TRAINING_ROWS = 20_000
MAX_LEXICON = 4_096
FOLDS = 3
PREFIX = 4
MIN_SUPPORT = 3
MIN_LOG_ODDS = 2.5
CHUNK_BYTES = 2 << 20

# Second-person words.
SECOND_PERSON = frozenset(
    "you your yours yourself youre you're u ur du dich dir dein deine deiner deinen ihr euch euer tu te toi ton tes vous votre vos "
    "usted ustedes tú tus contigo vosotros".split()
)
# Signs and digits that stand for letters.
DISGUISES = str.maketrans({"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "@": "a", "$": "s", "!": "i", "|": "l", "+": "t"})
EDGES = ".,;:!?\"'()[]{}<>«»„“”…*_-#%&/\\"
FEATURES = (
    "word_density word_hits word_weight start_density start_hits start_weight disguised_hits nearness second_person capitals "
    "capital_words marks mark_runs signs disguised_rate repeats length"
).split()


def held_out(doc_id: str = "doc_id") -> Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def plain_words(text: str) -> set[str]:
    return {c for c in (w.strip(EDGES).lower() for w in set(text.split())) if c}


@dataclass
class Lexicon:
    words: dict[str, float]
    starts: dict[str, float]


class Notes(dict):
    """What a token says: None, or (weight, start weight, disguised hit, second person, capitals, disguised, repeats, letter)."""

    def __init__(self, lexicon: Lexicon):
        super().__init__()
        self.lexicon = lexicon

    def __missing__(self, token: str):
        words, starts = self.lexicon.words, self.lexicon.starts
        core = token.strip(EDGES)
        low = core.lower()
        weight = words.get(low, 0.0)
        start = starts.get(low[:PREFIX], 0.0) if len(low) > PREFIX else 0.0
        odd = len(low) > 2 and not low.isalpha() and any(c.isalpha() for c in low)
        tripled = re.search(r"([^\W\d_])\1\1", low)
        disguised = 0.0
        if not weight and (odd or tripled):
            bare = "".join(c for c in low.translate(DISGUISES) if c.isalpha())
            disguised = max(words.get(v, 0.0) for v in (bare, re.sub(r"(.)\1+", r"\1", bare), re.sub(r"(.)\1{2,}", r"\1\1", bare)))
        second = low in SECOND_PERSON
        caps = len(core) > 1 and core.isupper()
        letter = low if len(low) == 1 and low.isalpha() else ""
        found = (weight, start, disguised, second, caps, odd, bool(tripled), letter)
        found = found if any(found) else None
        if len(self) >= CACHE_WORDS:
            self.clear()
        self[token] = found
        return found


_UPPER, _LETTERS = bytes(range(65, 91)), bytes([*range(65, 91), *range(97, 123)])
_SIGNS = b"*#$%&@^~|<>{}[]\\_+="


def features(text: str, notes: Notes) -> list[float]:
    tokens = text.split()
    raw = text.encode("utf-8", "replace")
    n = max(1, len(tokens))
    chars = max(1, len(raw))
    said = [(k, v) for k, v in enumerate(map(notes.__getitem__, tokens)) if v is not None]
    words = [v[0] for _, v in said if v[0]]
    starts = [v[1] for _, v in said if v[1]]
    disguised = sum(1 for _, v in said if v[2])
    spaced, run, last = 0, "", -2
    for k, v in [*((k, v) for k, v in said if v[7]), (-9, (0,) * 7 + ("",))]:
        if k != last + 1:
            if len(run) > 2:
                spaced += run in notes.lexicon.words
            run = ""
        run, last = run + v[7], k
    persons = np.array([k for k, v in said if v[3]])
    hits = np.array([k for k, v in said if v[0] or v[1] or v[2]])
    near = 0.0
    if len(persons) and len(hits):
        at = np.searchsorted(persons, hits)
        gap = np.minimum(np.abs(hits - persons[np.minimum(at, len(persons) - 1)]), np.abs(hits - persons[np.maximum(at - 1, 0)]))
        near = float(np.exp(-gap / 5.0).max())
    letters = chars - len(raw.translate(None, _LETTERS))
    return [
        len(words) / n, len(words), max(words, default=0.0), len(starts) / n, len(starts), max(starts, default=0.0),
        disguised + spaced, near, len(persons) / n, (chars - len(raw.translate(None, _UPPER))) / max(1, letters),
        sum(1 for _, v in said if v[4]) / n, (raw.count(b"!") + raw.count(b"?")) / n, len(re.findall(rb"[!?]{2,}", raw)) / n,
        (chars - len(raw.translate(None, _SIGNS))) / chars, sum(1 for _, v in said if v[5]) / n, sum(1 for _, v in said if v[6]) / n,
        float(np.log1p(len(tokens))),
    ]


def training_rows(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS) -> DataFrame:
    """fold, toxic, text of the labelled rows to learn from."""
    marks = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out())
    marks = marks.groupBy(F.col("doc_id").cast("bigint").alias("doc_id")).agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    marks = marks.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return texts.join(F.broadcast(marks), "doc_id").select(
        F.pmod(F.xxhash64("text", F.lit(1)), F.lit(FOLDS)).cast("int").alias("fold"), "toxic", "text"
    )


def learn_lexicons(rows: DataFrame) -> list[Lexicon]:
    """A lexicon without each fold, and last one of all folds."""

    def count(batches):
        tally: dict[tuple, list[int]] = {}
        for chunk in batches:
            for fold, toxic, text in zip(*(c.to_pylist() for c in chunk.columns), strict=True):
                found = plain_words(text)
                for kind, terms in ((0, found), (1, {w[:PREFIX] for w in found if len(w) > PREFIX})):
                    for term in terms:
                        tally.setdefault((fold, kind, term), [0, 0])[toxic > 0] += 1
        parts = [[*k, *v] for k, v in tally.items()]
        names, kinds = ("fold", "kind", "term", "clean", "toxic"), (pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in parts], t) for k, t in enumerate(kinds)], names=names)

    sums = rows.mapInArrow(tidy(count), "fold int, kind int, term string, clean bigint, toxic bigint")
    sums = sums.groupBy("kind", "term").pivot("fold", list(range(FOLDS))).agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    sums = hold(sums)
    size = {(r[0], r[1]): r[2] for r in rows.groupBy("fold", "toxic").count().collect()}
    out = []
    for left_out in [*range(FOLDS), None]:
        folds = [f for f in range(FOLDS) if f != left_out]
        t, c = (sum((F.coalesce(F.col(f"{f}_{x}"), F.lit(0)) for f in folds), F.lit(0)) for x in ("toxic", "clean"))
        toxic, clean = (sum(size.get((f, x), 0) for f in folds) for x in (1, 0))
        odds = F.log((t + 0.5) / (toxic + 1.0)) - F.log((c + 0.5) / (clean + 1.0))
        best = sums.select("kind", "term", t.alias("n"), odds.alias("odds")).where((F.col("n") >= MIN_SUPPORT) & (F.col("odds") >= MIN_LOG_ODDS))
        # the largest by support and odds together; few terms pass, and no more than MAX_LEXICON of a kind reach the driver
        found = [best.where(F.col("kind") == k).orderBy((F.col("odds") * F.col("n")).desc(), "term").limit(MAX_LEXICON).collect() for k in (0, 1)]
        out.append(Lexicon(*({r["term"]: round(r["odds"], 6) for r in part} for part in found)))
    drop_scratch(sums)
    return out


def feature_rows(rows: DataFrame, lexicons: list[Lexicon]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """fold, toxic and features, each row seen with the lexicon that was made without its fold."""

    def describe(batches):
        notes = [Notes(x) for x in lexicons]
        for chunk in batches:
            folds, toxic, texts = (c.to_pylist() for c in chunk.columns)
            found = [features(t, notes[f]) for f, t in zip(folds, texts, strict=True)]
            yield pa.RecordBatch.from_arrays([chunk.column(0), chunk.column(1), pa.array(found, pa.list_(pa.float64()))], names=["fold", "toxic", "x"])

    got = rows.mapInArrow(tidy(describe), "fold int, toxic int, x array<double>").collect()
    got.sort(key=lambda r: (r["fold"], r["toxic"], r["x"]))
    return np.array([r[0] for r in got]), np.array([r[1] for r in got], float), np.array([r[2] for r in got], float).reshape(-1, len(FEATURES))


@dataclass
class ToxicityModel:
    share: float
    lexicon: Lexicon
    trees: BoostedTrees | None
    knots: np.ndarray | None
    values: np.ndarray | None

    def scores(self, x: np.ndarray) -> np.ndarray:
        if self.trees is None:
            return np.full(len(x), self.share)
        return np.clip(np.interp(self.trees.raw(x), self.knots, self.values), 0.0, 1.0)


def fit_toxicity(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS) -> ToxicityModel:
    rows = hold(training_rows(docs, labels, max_rows))
    lexicons = learn_lexicons(rows)
    fold, y, x = feature_rows(rows, lexicons)
    drop_scratch(rows)
    share = float(y.mean()) if len(y) else 0.0
    if not 0 < y.sum() < len(y):
        return ToxicityModel(share, lexicons[-1], None, None, None)
    raw = np.zeros(len(y))
    for f in range(FOLDS):
        inside, outside = fold != f, fold == f
        if outside.any() and inside.any():
            raw[outside] = BoostedTrees().fit(x[inside], y[inside]).raw(x[outside])
    return ToxicityModel(share, lexicons[-1], BoostedTrees().fit(x, y), *isotonic(raw, y))


def _sent(docs: DataFrame, model: ToxicityModel):
    """The model as a broadcast of bytes that bring their classes along; its size is bounded by lexicons and trees."""
    return docs.sparkSession.sparkContext.broadcast(cloudpickle.dumps(model))


def score_toxicity(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """doc_id and score of every row of docs."""
    shared = _sent(docs, model)

    def score(batches):
        model = pickle.loads(shared.value)
        notes = Notes(model.lexicon)
        for chunk in text_chunks(batches, CHUNK_BYTES):
            x = np.array([features(t or "", notes) for t in chunk.column(1).to_pylist()], float).reshape(-1, len(FEATURES))
            yield pa.RecordBatch.from_arrays([chunk.column(0), pa.array(model.scores(x))], names=["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(tidy(score), "doc_id bigint, score double")


@owning
def tolerable_documents(docs: DataFrame, model: ToxicityModel, limit: float = 0.5) -> DataFrame:
    """The rows of docs, with all their columns, whatever their names, that score below limit. Null and blank texts are scored
    like any text without words; equal rows go or stay together; an empty table gives no rows."""
    shared = _sent(docs, model)
    at = docs.columns.index("text")

    def judge(batches):
        model = pickle.loads(shared.value)
        notes = Notes(model.lexicon)
        for chunk in text_chunks(batches, CHUNK_BYTES, at):
            x = [features(t or "", notes) for t in chunk.column(at).to_pylist()]
            low = model.scores(np.array(x, float).reshape(-1, len(FEATURES))) < limit
            yield chunk.filter(pa.array(low))

    return docs.mapInArrow(tidy(judge), docs.schema)


@owning
def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    scored = score_toxicity(docs, fit_toxicity(docs, read_table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
