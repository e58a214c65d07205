"""Which node an edge lives on: by source, by target, by the degree of its source, or by any rule."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import check_args, owner
from ..store import saved, small
from .degrees import degrees, heavy_vertices


def place_source(edges: DataFrame, n: int) -> DataFrame:
    check_args(n)
    return edges.withColumn("heavy", F.lit(False)).withColumn("cn", owner(F.col("src"), n))


def place_target(edges: DataFrame, n: int) -> DataFrame:
    check_args(n)
    return edges.withColumn("heavy", F.lit(True)).withColumn("cn", owner(F.col("tgt"), n))


def flag_heavy(edges: DataFrame, deg: DataFrame, sigma: float) -> DataFrame:
    """Adds ``heavy``: whether the source's degree reaches the threshold.  The heavy set is broadcast if it is small."""
    heavy, rows = saved(heavy_vertices(deg, sigma).select(F.col("v").alias("__v")), "heavy")
    return edges.join(small(heavy, rows), F.col("src") == F.col("__v"), "left").withColumn("heavy", F.col("__v").isNotNull()).drop("__v")


def place_degree(edges: DataFrame, n: int, sigma: float, deg: DataFrame | None = None) -> DataFrame:
    """Light sources' edges at their source, heavy ones' at their targets.  sigma = 0 is place_target, infinite is place_source."""
    check_args(n, sigma)
    if sigma == 0:
        return place_target(edges, n)
    if math.isinf(sigma):
        return place_source(edges, n)
    flagged = flag_heavy(edges, degrees(edges) if deg is None else deg, sigma)
    return flagged.withColumn("cn", F.when(F.col("heavy"), owner(F.col("tgt"), n)).otherwise(owner(F.col("src"), n)))


def place_custom(edges: DataFrame, n: int, rule: Column) -> DataFrame:
    """Any rule over src and tgt that gives a number; it is taken modulo N."""
    check_args(n)
    return edges.withColumn("heavy", F.lit(False)).withColumn("cn", owner(rule, n))


def node_load(placed: DataFrame, n: int) -> DataFrame:
    """Per node: edges, sources, and how far it is over the mean; nodes without an edge appear."""
    spark = placed.sparkSession
    pairs = placed.groupBy("cn", "src").agg(F.count(F.lit(1)).alias("m"))
    load = pairs.groupBy("cn").agg(F.sum("m").alias("edges"), F.count(F.lit(1)).alias("vertices"))
    nodes = spark.range(n).select(F.col("id").cast("int").alias("cn"))
    full = nodes.join(load, "cn", "left").select("cn", F.coalesce("edges", F.lit(0).cast("bigint")).alias("edges"), F.coalesce("vertices", F.lit(0).cast("bigint")).alias("vertices"))
    mean = load.agg(F.sum("edges").alias("__sum"))  # one row
    return full.crossJoin(F.broadcast(mean)).select("cn", "edges", "vertices", F.round(F.col("edges") * n / F.col("__sum"), 4).alias("over_mean"))


def balance(load: DataFrame) -> DataFrame:
    """One row: largest over mean and coefficient of variation of the nodes' edges."""
    return load.agg(F.round(F.max("edges") / F.avg("edges"), 4).alias("max_over_mean"), F.round(F.stddev_pop("edges") / F.avg("edges"), 4).alias("variation"))


def exchange_matrix(parts: DataFrame, n: int, rule: Column) -> DataFrame:
    """(sender, receiver, edges): what the partition phase moves from initial part to node."""
    return parts.groupBy(F.col("part").alias("sender"), owner(rule, n).alias("receiver")).agg(F.count(F.lit(1)).alias("edges"))


def owned_edges(placed: DataFrame) -> DataFrame:
    """Listing for small graphs: per node and way of placement its edges."""
    return placed.groupBy("cn", F.when(F.col("heavy"), "target").otherwise("source").alias("placed_by")).agg(F.array_join(F.array_sort(F.collect_list(F.concat_ws(">", "src", "tgt"))), " ").alias("edges"))


def longest_list(placed: DataFrame) -> DataFrame:
    """Per node the longest list of one source's edges."""
    return placed.groupBy("cn", "src").agg(F.count(F.lit(1)).alias("m")).groupBy("cn").agg(F.max("m").alias("longest"))
