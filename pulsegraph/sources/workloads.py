"""The streams derived from the given tables: posts and comments (P1-P3), likes (L1, L2), friendships (F1-F4), topics, and the
DuckDB text of each for the oracles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.expressions import micros
from .tables import load

POST_TYPE = "signup"
COMMENT_TYPES = ("click", "view")
FRIEND_TYPE = "purchase"


def _numbered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events that matter, with the user's number of posts so far."""
    so_far = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, 0)
    events = load(spark, sf_dir, "events").where(F.col("event_type").isin(POST_TYPE, *COMMENT_TYPES)).select("event_id", "ts", "user_id", "event_type")
    return events.withColumn("np", F.sum(F.when(F.col("event_type") == POST_TYPE, 1).otherwise(0)).over(so_far).cast("bigint")).withColumn("us", micros("ts"))


def posts_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").where(F.col("event_type") == POST_TYPE)
    return e.select(micros("ts").alias("us"), "ts", F.col("event_id").alias("post_id"), "user_id")


def comments_events(spark: SparkSession, sf_dir: str, target: str = "recent") -> DataFrame:
    """Comments on the user's latest post (recent) or on one of the user's earlier posts in turn (uniform)."""
    if target == "recent":
        so_far = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, 0)
        latest = F.last(F.when(F.col("event_type") == POST_TYPE, F.col("event_id")), ignorenulls=True).over(so_far)
        events = load(spark, sf_dir, "events").where(F.col("event_type").isin(POST_TYPE, *COMMENT_TYPES)).select("event_id", "ts", "user_id", "event_type", latest.alias("post_id"))
        said = events.where((F.col("event_type") != POST_TYPE) & F.col("post_id").isNotNull())
        return said.select(micros("ts").alias("us"), "ts", F.col("event_id").alias("comment_id"), "post_id", "user_id")
    numbered = _numbered(spark, sf_dir)
    posts = numbered.where(F.col("event_type") == POST_TYPE).select(F.col("event_id").alias("post_id"), "user_id", "np")
    said = numbered.where((F.col("event_type") != POST_TYPE) & (F.col("np") > 0))
    said = said.withColumn("np", 1 + F.pmod("event_id", "np"))
    return said.join(posts, ["user_id", "np"]).select("us", "ts", F.col("event_id").alias("comment_id"), "post_id", "user_id")


def orphan_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Comments of users who have not posted yet."""
    return _numbered(spark, sf_dir).where((F.col("event_type") != POST_TYPE) & (F.col("np") == 0)).select("us", "ts", F.col("event_id").alias("comment_id"), "user_id")


def posts_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders")
    return o.select(micros("o_orderdate").alias("us"), F.col("o_orderdate").alias("ts"), F.col("o_orderkey").alias("post_id"), F.col("o_custkey").alias("user_id"))


def comments_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One comment for each lineitem at its ship date; comment_id is not unique, each row counts."""
    li = load(spark, sf_dir, "lineitem")
    return li.select(
        micros("l_shipdate").alias("us"), F.col("l_shipdate").alias("ts"), (F.col("l_orderkey") * 8 + F.col("l_linenumber")).cast("bigint").alias("comment_id"),
        F.col("l_orderkey").alias("post_id"), F.col("l_suppkey").alias("user_id"),
    )


def _keyed(spark: SparkSession, sf_dir: str, *types: str) -> DataFrame:
    e = load(spark, sf_dir, "events").where(F.col("event_type").isin(*types))
    return e.select("event_id", "user_id", micros("ts").alias("us"), F.get_json_object("props", "$.k").cast("bigint").alias("k"))


def likes_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _keyed(spark, sf_dir, *COMMENT_TYPES)
    return e.groupBy(F.col("k").alias("comment_id"), "user_id").agg(F.min("us").alias("us")).select("us", "user_id", "comment_id")


def friendships_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users of consecutive purchases with one key."""
    order = W.partitionBy("k").orderBy("us", "event_id")
    e = _keyed(spark, sf_dir, FRIEND_TYPE).withColumn("other", F.lag("user_id").over(order))
    return canonical_pairs(e.select("us", "user_id", "other"), "user_id", "other")


def canonical_pairs(df: DataFrame, a: str, b: str) -> DataFrame:
    """Undirected friendships: src < dst, earliest time, no self-friendship, nulls dropped."""
    pairs = df.where(F.col(a) != F.col(b)).select("us", F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"))
    return pairs.groupBy("src", "dst").agg(F.min("us").alias("us")).select("us", "src", "dst")


def likes_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("comment_id"))
    o = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("user_id"), micros("o_orderdate").alias("us"))
    return li.join(o, "l_orderkey").groupBy("comment_id", "user_id").agg(F.min("us").alias("us")).select("us", "user_id", "comment_id")


F2_START_US = 788_918_400_000_000  # 1995-01-01


def friendships_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers of one nation and market segment: complete blocks by construction."""
    c = load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    d = c.select(F.col("c_custkey").alias("other"), "c_nationkey", "c_mktsegment")
    pairs = c.join(d, ["c_nationkey", "c_mktsegment"]).where(F.col("c_custkey") < F.col("other"))
    return pairs.select(F.lit(F2_START_US).cast("bigint").alias("us"), F.col("c_custkey").alias("src"), F.col("other").alias("dst"))


def segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same friendships as memberships: customers by nation and market segment, friends with all others there since us."""
    c = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_nationkey", "c_mktsegment")
    return c.withColumn("us", F.lit(F2_START_US).cast("bigint")).na.drop()


def friendships_suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers who bought the same part from the same supplier (dense at the smallest size)."""
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    o = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", micros("o_orderdate").alias("us"))
    bought = li.join(o, "l_orderkey").groupBy("l_partkey", "l_suppkey", "o_custkey").agg(F.min("us").alias("us"))
    other = bought.select("l_partkey", "l_suppkey", F.col("o_custkey").alias("other"), F.col("us").alias("us2"))
    pairs = bought.join(other, ["l_partkey", "l_suppkey"]).where(F.col("o_custkey") < F.col("other"))
    return canonical_pairs(pairs.select(F.greatest("us", "us2").alias("us"), "o_custkey", "other"), "o_custkey", "other")


def network_edges(spark: SparkSession, sf_dir: str, split_status: bool = False) -> DataFrame:
    """The static network: customers who ordered on one date with one priority (and status, where blocks would be too large)."""
    keys = ["o_orderdate", "o_orderpriority"] + ["o_orderstatus"] * split_status
    o = load(spark, sf_dir, "orders").select("o_custkey", *keys).distinct()
    other = o.select(*keys, F.col("o_custkey").alias("other"))
    pairs = o.join(other, keys).where(F.col("o_custkey") < F.col("other"))
    return pairs.select(F.col("o_custkey").alias("src"), F.col("other").alias("dst")).distinct()


def network_blocks(spark: SparkSession, sf_dir: str, split_status: bool = False) -> DataFrame:
    """The same network as memberships: customers by the block (date, priority and, if split, status) whose members are all tied."""
    status = F.col("o_orderstatus") if split_status else F.lit("")
    rows = load(spark, sf_dir, "orders").select(F.col("o_custkey").alias("id"), "o_orderdate", "o_orderpriority", status.alias("status"))
    return rows.na.drop()


def topics_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Texts by document; the comments' ids pick theirs when they are joined."""
    return load(spark, sf_dir, "documents").select(F.col("doc_id").alias("comment_id"), "text")


def topics_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part").select(F.col("p_partkey").alias("comment_id"), F.col("p_name").alias("text"))


# DuckDB text of the same streams
_TYPES = "('click', 'view')"
SQL_EVENTS = """ev AS (SELECT *, epoch_us(ts) AS us, count(*) FILTER (event_type = 'signup') OVER (PARTITION BY user_id ORDER BY ts, event_id) AS np FROM events),
p_ev AS (SELECT us, ts, event_id AS post_id, user_id, np FROM ev WHERE event_type = 'signup')"""
SQL_POSTS = {"events": "posts AS (SELECT us, ts, post_id, user_id FROM p_ev)", "orders": "posts AS (SELECT epoch_us(o_orderdate) AS us, o_orderdate AS ts, o_orderkey AS post_id, o_custkey AS user_id FROM orders)"}


def _comments_sql(target: str) -> str:
    return (
        "comments AS (SELECT c.us AS us, c.ts AS ts, c.event_id AS comment_id, p.post_id AS post_id, c.user_id AS user_id FROM ev c "
        f"JOIN p_ev p ON p.user_id = c.user_id AND p.np = {target} WHERE c.event_type IN {_TYPES} AND c.np > 0)"
    )


def streams_sql(profile: str) -> str:
    """CTEs posts and comments of a profile: recent, uniform or orders."""
    if profile == "orders":
        return (
            SQL_POSTS["orders"] + ",\ncomments AS (SELECT epoch_us(l_shipdate) AS us, l_shipdate AS ts, l_orderkey * 8 + l_linenumber AS comment_id, "
            "l_orderkey AS post_id, l_suppkey AS user_id FROM lineitem)"
        )
    return f"{SQL_EVENTS},\n{SQL_POSTS['events']},\n{_comments_sql('c.np' if profile == 'recent' else '1 + c.event_id % c.np')}"


SQL_KEYED = "keyed AS (SELECT event_id, user_id, event_type, epoch_us(ts) AS us, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events)"
SQL_L1 = f"{SQL_KEYED},\nlikes AS (SELECT min(us) AS us, user_id, k AS comment_id FROM keyed WHERE event_type IN {_TYPES} GROUP BY k, user_id)"
SQL_F1 = """fpair AS (SELECT us, user_id, lag(user_id) OVER (PARTITION BY k ORDER BY us, event_id) AS other FROM keyed WHERE event_type = 'purchase'),
friendships AS (SELECT min(us) AS us, least(user_id, other) AS src, greatest(user_id, other) AS dst FROM fpair WHERE user_id <> other GROUP BY 2, 3)"""
SQL_L2 = """likes AS (SELECT min(epoch_us(o_orderdate)) AS us, o_custkey AS user_id, l_partkey AS comment_id
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY l_partkey, o_custkey)"""
SQL_F2 = f"""friendships AS (SELECT CAST({F2_START_US} AS BIGINT) AS us, a.c_custkey AS src, b.c_custkey AS dst
  FROM customer a JOIN customer b ON a.c_nationkey = b.c_nationkey AND a.c_mktsegment = b.c_mktsegment AND a.c_custkey < b.c_custkey)"""


def sql_network(large_block: int) -> str:
    """The static network; status is told apart if any date and priority has more than large_block customers."""
    return f"""o4 AS (SELECT o_custkey, o_orderdate, o_orderpriority, CASE WHEN (SELECT max(n) FROM (SELECT count(DISTINCT o_custkey) AS n FROM orders GROUP BY o_orderdate, o_orderpriority)) > {large_block}
  THEN o_orderstatus ELSE '' END AS status FROM orders),
network AS (SELECT DISTINCT a.o_custkey AS src, b.o_custkey AS dst FROM o4 a JOIN o4 b
  ON a.o_orderdate = b.o_orderdate AND a.o_orderpriority = b.o_orderpriority AND a.status = b.status AND a.o_custkey < b.o_custkey)"""


#: the whole static network, whatever the size of its blocks
SQL_NETWORK = """network AS (SELECT DISTINCT a.o_custkey AS src, b.o_custkey AS dst FROM orders a JOIN orders b
  ON a.o_orderdate = b.o_orderdate AND a.o_orderpriority = b.o_orderpriority AND a.o_custkey < b.o_custkey)"""

SQL_INDUCED = """induced AS (SELECT l.comment_id AS comment_id, f.src AS src, f.dst AS dst, greatest(l.us, m.us, f.us) AS us
  FROM likes l JOIN friendships f ON f.src = l.user_id JOIN likes m ON m.comment_id = l.comment_id AND m.user_id = f.dst)"""
