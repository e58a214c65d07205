"""Connected components of links that may be many: neighbours are pulled to the smallest id in turns, all in shuffles."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_saved, saved


def _both(links: DataFrame) -> DataFrame:
    return links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _settled(links: DataFrame) -> bool:
    """Whether every link points from a node with no other link to a node that points nowhere: then they are stars."""
    roles = links.select(F.explode(F.array(F.struct(F.col("a").alias("v"), F.lit(1).alias("leaf"), F.lit(0).alias("head")), F.struct(F.col("b").alias("v"), F.lit(0).alias("leaf"), F.lit(1).alias("head")))).alias("x")).select("x.*")
    return not roles.groupBy("v").agg(F.sum("leaf").alias("leaf"), F.sum("head").alias("head")).filter("leaf > 1 OR (leaf > 0 AND head > 0)").take(1)


def components(links: DataFrame, most_rounds: int = 60) -> DataFrame:
    """From links (a, b), longs: one row (node, component) for each linked node, the component being its smallest node.

    A round links every larger neighbour of a node with the node's smallest one, then every smaller one likewise; the links become
    stars around the smallest ids after about log(n) rounds.  Each round is written to the shared folder."""
    now = saved(links.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    for _ in range(most_rounds):
        both = _both(now)
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.filter("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.explode(F.array(F.struct(F.col("a"), F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("x")).select("x.a", "x.b").filter("a <> b").distinct()
        then = saved(small, "links")
        drop_saved(now)
        now = then
        if _settled(now):
            break
    else:
        raise RuntimeError("components did not settle")
    heads = now.select(F.col("b").alias("node")).distinct()
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).union(heads.select("node", F.col("node").alias("component"))).groupBy("node").agg(F.min("component").alias("component"))
