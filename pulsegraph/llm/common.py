"""Shared helpers: reading tables, cutting lineage with written tables, byte-level words."""

from __future__ import annotations

import atexit
import ctypes
import gc
import shutil
import tempfile
import uuid

import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import forget as drop_scratch
from ..sources.tables import noted, owning, release

__all__ = ["drop_scratch", "noted", "owning", "release"]

_local_dirs: list[str] = []

ASCII_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
ASCII_LOWER = "abcdefghijklmnopqrstuvwxyz"


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder of spark.checkpoint.dir, else the context's checkpoint folder. Where neither is set a folder of our own
    is used, in local mode only: machines of a cluster would not see each other's files."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if base:
        return f"{base.rstrip('/')}/pulsegraph"
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not _local_dirs:
        _local_dirs.append(tempfile.mkdtemp(prefix="pulsegraph-"))
        atexit.register(shutil.rmtree, _local_dirs[0], True)
    return f"file://{_local_dirs[0]}"


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write df to the shared folder and read it back: lineage ends there and a lost executor loses nothing."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stored_path = path  # lets drop_scratch() free rounds that are no longer read
    return noted(out)


def hold(df: DataFrame) -> DataFrame:
    """Keep df on the executors' disks once it is computed, for tables that later steps read again. Its lineage stays, so
    parts that go with an executor are computed again."""
    return noted(df.persist(StorageLevel.DISK_ONLY))


#: rows of a few numbers that may be broadcast; longer tables are joined by shuffling
BROADCAST_ROWS = 2_000_000


def within_bound(keys: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """keys marked for broadcasting if they are counted to be few enough. More of them are written and read again: a held table
    would bring its partitioning along, and a join that uses that can't split a hot key of the other side."""
    return F.broadcast(keys) if keys.count() <= most else materialize(keys, "keys")


def packed(docs: DataFrame) -> Column:
    """All columns of docs as one struct, so that no column of a caller can clash with one that an operator adds."""
    return F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")


def ascii_lower(text: Column) -> Column:
    return F.translate(text, ASCII_UPPER, ASCII_LOWER)


def translation(separators) -> bytes:
    """Byte table that lower-cases A-Z and turns every separator into a blank; bytes of 0x80 and above stay."""
    table = bytearray(range(256))
    for upper, low in zip(ASCII_UPPER.encode(), ASCII_LOWER.encode(), strict=True):
        table[upper] = low
    for value in range(256):
        if table[value] in separators:
            table[value] = 0x20
    return bytes(table)


#: letters, digits and everything outside ASCII make words
ALNUM_WORDS = translation({*range(0x00, 0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)})
#: anything between blanks makes a word
BLANK_WORDS = translation({0x20, *range(0x09, 0x0E)})


def tidy(run):
    """A function over Arrow batches that hands unused memory back when its task ends; Python workers live on."""

    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # not every C library has it
            if trim:
                trim(0)

    return wrapped


def slices(batches, rows: int):
    """Arrow batches in pieces of few rows, so that what is made of them stays small."""
    for batch in batches:
        for begin in range(0, batch.num_rows, rows):
            yield batch.slice(begin, rows)


#: words that a Python worker remembers in a cache before it starts anew
CACHE_WORDS = 100_000


def text_chunks(batches, limit: int, column: int = -1):
    """Cut Arrow batches into pieces of about limit bytes of text (the last column, or the one given), one row at least."""
    for batch in batches:
        texts = batch.column(column % batch.num_columns)
        begin = size = 0
        for row in range(batch.num_rows):
            length = len(texts[row].as_buffer() or b"") if texts[row].is_valid else 0
            if size and size + length > limit:
                yield batch.slice(begin, row - begin)
                begin, size = row, 0
            size += length + 1
        if batch.num_rows > begin:
            yield batch.slice(begin, batch.num_rows - begin)
