"""A corpus pipeline of five stages; each takes (spark, docs, sf_dir), and its result is written and read again as the next one's docs.

toxicity drops documents that score as toxic; near_dedup keeps one document of each group; decontamination drops documents that
hold benchmark passages; mixing takes whole documents as often as target weights ask; token_output gives token sequences.

Every stage but the last returns the columns of its docs, whatever further ones there are and however they are called, and takes
an empty table. Rows without text or id go through all stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pulsegraph.llm.common import materialize, owning, read_table, release
from pulsegraph.llm.decontamination import clean_documents
from pulsegraph.llm.mixing import mixed_documents
from pulsegraph.llm.near_dedup import unique_documents
from pulsegraph.llm.token_output import token_sequences
from pulsegraph.llm.toxicity import fit_toxicity, tolerable_documents


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score below 0.5 by a model that labelled rows of docs teach. Null and blank texts are scored like texts
    without words, equal texts alike; without labels of both classes every row gets the share of toxic ones."""
    return tolerable_documents(docs, fit_toxicity(docs, read_table(spark, sf_dir, "labels")))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by similarities of 0.8 or more over shingles of five words: the one of the smallest id, of
    equal ids the first by text. Null and blank texts, and rows without id, all stay."""
    return unique_documents(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of whose words less than a twentieth lie in windows of the benchmark. Null and blank texts stay, equal rows go or
    stay together."""
    return clean_documents(docs, read_table(spark, sf_dir, "benchmark"))


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them, 0 to 2 times. Null texts have size 0, a null source is one of its own, rows of
    equal id and text are taken alike."""
    return mixed_documents(docs)


def token_output(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token sequences in training order. Null and empty texts give an end mark, equal rows are written as often as they occur."""
    return token_sequences(docs)


STAGES = [
    ("toxicity", toxicity),
    ("near_dedup", near_dedup),
    ("decontamination", decontamination),
    ("mixing", mixing),
    ("token_output", token_output),
]
#: trees, hashes and a tokenizer are beyond SQL; tests hold the stages against brute force instead
ORACLE_SQL = None


@owning
def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; what a stage held is freed once its result is written."""
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        result = owning(stage)(spark, docs, sf_dir)
        docs = materialize(result, f"stage-{name}")
        release(result)
    return STAGES[-1][1](spark, docs, sf_dir)
