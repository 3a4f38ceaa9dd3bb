"""Fixed schemas of the streams; nothing is inferred."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

EVENTS = T.StructType(
    [
        T.StructField("event_id", T.LongType()),
        T.StructField("ts", T.TimestampNTZType()),
        T.StructField("user_id", T.LongType()),
        T.StructField("event_type", T.StringType()),
        T.StructField("value", T.DoubleType()),
        T.StructField("props", T.StringType()),
    ]
)
POSTS = T.StructType(
    [T.StructField("us", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("post_id", T.LongType()), T.StructField("user_id", T.LongType())]
)
COMMENTS = T.StructType(
    [
        T.StructField("us", T.LongType()),
        T.StructField("ts", T.TimestampNTZType()),
        T.StructField("comment_id", T.LongType()),
        T.StructField("post_id", T.LongType()),
        T.StructField("user_id", T.LongType()),
    ]
)
LIKES = T.StructType([T.StructField("us", T.LongType()), T.StructField("user_id", T.LongType()), T.StructField("comment_id", T.LongType())])
FRIENDSHIPS = T.StructType([T.StructField("us", T.LongType()), T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])


def conform(df: DataFrame, schema: T.StructType) -> DataFrame:
    """Select and cast df's columns to schema; a missing column is an error."""
    missing = [f.name for f in schema if f.name not in df.columns]
    if missing:
        raise ValueError(f"missing columns: {missing}")
    return df.select(*[F.col(f.name).cast(f.dataType).alias(f.name) for f in schema])
