"""Undirected edge lists from the given tables; each reads only the columns it needs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import text_key, vid

HREF = r'href="([^"]*)"'


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _edge(df: DataFrame, src, tgt) -> DataFrame:
    return df.select(src.alias("src"), tgt.alias("tgt"))


def supply(spark: SparkSession, d: str) -> DataFrame:
    """Part - supplier for every line item: a skewed multigraph."""
    return _edge(read_table(spark, d, "lineitem"), vid("part", F.col("l_partkey")), vid("supplier", F.col("l_suppkey")))


def trade(spark: SparkSession, d: str) -> DataFrame:
    """Customer - order, order - part: sparse and deep."""
    bought = _edge(read_table(spark, d, "orders"), vid("customer", F.col("o_custkey")), vid("order", F.col("o_orderkey")))
    return bought.unionByName(_edge(read_table(spark, d, "lineitem"), vid("order", F.col("l_orderkey")), vid("part", F.col("l_partkey"))))


def commerce(spark: SparkSession, d: str) -> DataFrame:
    """All of trade and supply, and where nations, customers and suppliers belong."""
    parts = (
        _edge(read_table(spark, d, "nation"), vid("region", F.col("n_regionkey")), vid("nation", F.col("n_nationkey"))),
        _edge(read_table(spark, d, "customer"), vid("nation", F.col("c_nationkey")), vid("customer", F.col("c_custkey"))),
        _edge(read_table(spark, d, "supplier"), vid("nation", F.col("s_nationkey")), vid("supplier", F.col("s_suppkey"))),
        supply(spark, d),
    )
    out = trade(spark, d)
    for p in parts:
        out = out.unionByName(p)
    return out


def succession(spark: SparkSession, d: str) -> DataFrame:
    """User of an event -> user of the next one.  Ordered day by day, so that no task orders all events; days are then joined up."""
    events = read_table(spark, d, "events").select("ts", "event_id", vid("user", F.col("user_id")).alias("u"), F.to_date("ts").alias("day"))
    within = events.select(F.col("u").alias("src"), F.lead("u").over(Window.partitionBy("day").orderBy("ts", "event_id")).alias("tgt")).filter("tgt IS NOT NULL")
    days = events.groupBy("day").agg(F.min_by("u", F.struct("ts", "event_id")).alias("first"), F.max_by("u", F.struct("ts", "event_id")).alias("last"))
    border = days.select(F.col("last").alias("src"), F.lead("first").over(Window.orderBy("day")).alias("tgt")).filter("tgt IS NOT NULL")  # one row a day
    return within.unionByName(border)


def usage(spark: SparkSession, d: str) -> DataFrame:
    """User - hour of an event."""
    hour = F.floor(F.unix_timestamp("ts") / 3600)
    return _edge(read_table(spark, d, "events"), vid("user", F.col("user_id")), vid("hour", hour))


def weblinks(spark: SparkSession, d: str) -> DataFrame:
    """Page - link target, string targets by hash."""
    links = read_table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(HREF), 1)).alias("href"))
    return _edge(links, vid("page", F.col("page_id")), vid("token", text_key(F.col("href"))))


def threads(spark: SparkSession, d: str) -> DataFrame:
    """Turn - next turn of a conversation: many short paths."""
    turns = read_table(spark, d, "conversations").select("conv_id", "turn")
    here = F.col("conv_id") * 64
    later = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    return _edge(turns.withColumn("later", later).filter("later = turn + 1"), vid("turn", here + F.col("turn")), vid("turn", here + F.col("later")))


def vecring(spark: SparkSession, d: str) -> DataFrame:
    """Vector - next vector of its label: a few long paths."""
    before = F.lag("vec_id").over(Window.partitionBy("label").orderBy("vec_id"))
    rows = read_table(spark, d, "embeddings").select("vec_id", before.alias("before")).filter("before IS NOT NULL")
    return _edge(rows, vid("vec", F.col("before")), vid("vec", F.col("vec_id")))


def docsource(spark: SparkSession, d: str) -> DataFrame:
    """Document - its source: a star for every source."""
    return _edge(read_table(spark, d, "documents").filter("source IS NOT NULL"), vid("doc", F.col("doc_id")), vid("source", text_key(F.col("source"))))


GRAPHS = {f.__name__: f for f in (supply, trade, commerce, succession, usage, weblinks, threads, vecring, docsource)}
