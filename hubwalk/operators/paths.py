"""What a tree answers: reachability, paths, level sizes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..store import saved


def reachable(tree: DataFrame, vertices: DataFrame) -> DataFrame:
    """(v, reachable) of the asked vertices."""
    hit = tree.select(F.col("v").alias("__v"))
    return vertices.select("v").join(hit, F.col("v") == F.col("__v"), "left").select("v", F.col("__v").isNotNull().alias("reachable"))


def path_to(tree: DataFrame, target: int) -> DataFrame:
    """(pos, v) from the root to ``target``: parents are looked up one by one, each a filtered scan; empty if it was not reached."""
    spark, found, v = tree.sparkSession, [], target
    while True:
        row = tree.filter(F.col("v") == v).select("parent", "level").first()
        if row is None:
            break
        found.append((int(row["level"]), v))
        if row["level"] == 0:
            break
        v = row["parent"]
    return spark.createDataFrame(found, "pos int, v bigint")


def paths_to(tree: DataFrame, targets: DataFrame) -> DataFrame:
    """(target, length, path) for many targets at once, from the deepest level up: a join with one level's rows each, written out."""
    depth = tree.agg(F.max("level")).first()[0] or 0
    step = tree.select(F.col("v").alias("__v"), F.col("parent").alias("__p"), F.col("level").alias("__l"))
    asked = targets.select(F.col("v").alias("target")).join(step, F.col("target") == F.col("__v"))
    now = asked.select("target", F.col("__l").alias("length"), F.col("target").alias("head"), F.array("target").alias("path"))
    for level in range(depth, 0, -1):
        # the head of a path that is long enough stands on this level now
        above = step.filter(F.col("__l") == level).select("__v", "__p")
        now = now.join(above, F.col("head") == F.col("__v"), "left")
        grown = F.when(F.col("__p").isNotNull(), F.concat(F.array("__p"), "path")).otherwise(F.col("path"))
        now, _ = saved(now.select("target", "length", F.coalesce("__p", "head").alias("head"), grown.alias("path")), "paths")
    return now.select("target", "length", "path")


def level_profile(tree: DataFrame) -> DataFrame:
    return tree.groupBy("level").agg(F.count(F.lit(1)).alias("cnt"))


def component_edges(tree: DataFrame, deg: DataFrame) -> DataFrame:
    """One row: reached vertices, undirected edges of the component (half the sum of degrees) and the deepest level."""
    return tree.join(deg, "v").agg(F.count(F.lit(1)).alias("reached"), F.floor(F.sum("d") / 2).alias("m"), F.max("level").alias("depth"))
