"""Reading tables, replaying them as streams, and sinks."""

from __future__ import annotations

import atexit
import functools
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .schemas import EVENTS

_own: list[str] = []


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession, label: str) -> str:
    """A new folder that driver and executors share: under spark.checkpoint.dir or the context's checkpoint folder. A local one is
    made where neither is set, in local mode only."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        if not _own:
            _own.append(tempfile.mkdtemp(prefix="pulsegraph-"))
            atexit.register(shutil.rmtree, _own[0], True)
        base = f"file://{_own[0]}"
    return f"{base.rstrip('/')}/{label}-{uuid.uuid4().hex}"


#: what stored() and the like made inside the calls of owning functions that are running
_scopes: list[list[DataFrame]] = []


def noted(df: DataFrame) -> DataFrame:
    """df, listed among what the running owning functions have made."""
    if _scopes:
        _scopes[-1].append(df)
    return df


def owning(fn):
    """fn, with all tables that it writes or holds listed in its result, so that release() can free them after use."""

    @functools.wraps(fn)
    def run(*args, **named):
        _scopes.append([])
        try:
            out = fn(*args, **named)
        finally:
            made = _scopes.pop()
            if _scopes:
                _scopes[-1].extend(made)
        out._made = made
        return out

    return run


def release(df: DataFrame) -> None:
    """Free the disk that the result of an owning function rests on; df can't be read any more."""
    for table in getattr(df, "_made", ()):
        forget(table)
    df._made = []


def stored(df: DataFrame, label: str = "table") -> DataFrame:
    """Write df to a shared folder and read it back, which cuts its lineage and survives lost executors."""
    path = shared_folder(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._stored_path = path
    return noted(out)


def forget(df: DataFrame | None) -> None:
    """Delete what stored() wrote for df, and let go of what is held of it."""
    if df is not None and df.is_cached:
        df.unpersist()
    path = getattr(df, "_stored_path", None)
    if path:
        df._stored_path = None
        spark = df.sparkSession
        target = spark._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def write_replay(events: DataFrame, path: str, files: int = 10, order: str = "ts") -> None:
    """Events as files by ranges of time, so that a file stream reads them in about their order."""
    events.repartitionByRange(files, order).sortWithinPartitions(order).write.mode("overwrite").parquet(path)


def read_replay(spark: SparkSession, path: str, schema=EVENTS, files_per_trigger: int = 1) -> DataFrame:
    """A stream over such files, with ts as a timestamp that watermarks accept."""
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def rate_stream(spark: SparkSession, rows_per_second: int = 1000) -> DataFrame:
    """Synthetic load: events at a steady rate."""
    s = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return s.select(F.col("value").alias("event_id"), F.col("timestamp").alias("ts"), F.pmod("value", F.lit(1500)).alias("user_id"))


def kafka_stream(spark: SparkSession, servers: str, topic: str, schema=EVENTS) -> DataFrame:
    """JSON events of a Kafka topic; needs Spark's Kafka package on the class path."""
    raw = spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).load()
    return raw.select(F.from_json(F.col("value").cast("string"), schema).alias("e")).select("e.*")


def write_by_day(df: DataFrame, path: str, ts: str = "ts") -> None:
    """Parquet partitioned by day; rows of a day meet in one task before writing, days with many rows are rebalanced."""
    df.withColumn("day", F.to_date(ts)).hint("rebalance", "day").write.mode("overwrite").partitionBy("day").parquet(path)


def round_trip(df: DataFrame, fmt: str) -> DataFrame:
    """Write df as csv, json, orc or parquet and read it with its schema again."""
    path = shared_folder(df.sparkSession, fmt)
    writer, reader = df.write.format(fmt), df.sparkSession.read.format(fmt).schema(df.schema)
    if fmt == "csv":
        writer, reader = writer.option("header", True), reader.option("header", True)
    writer.save(path)
    return reader.load(path)
