"""Five rules that hold for a breadth-first tree and for nothing else."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

RULES = ("root", "parent_level", "tree_edge", "span", "component")


def validate_tree(edges: DataFrame, tree: DataFrame, root: int) -> DataFrame:
    """(rule, violations).

    root: it is its own parent on level 0, and nothing else is.  parent_level: a parent was reached one level earlier.
    tree_edge: each (parent, vertex) is an edge.  span: the ends of an edge are one level apart at most.
    component: an edge's ends are both reached or both not."""
    t = tree.select("v", "parent", "level")
    up = tree.select(F.col("v").alias("__p"), F.col("level").alias("__l"))
    count = lambda df, rule: df.agg(F.count(F.lit(1)).alias("violations")).select(F.lit(rule).alias("rule"), "violations")
    own = (F.col("v") == root) & (F.col("parent") == root) & (F.col("level") == 0)
    root_bad = t.agg((F.sum(F.when((F.col("level") == 0) & ~own, 1).otherwise(0)) + F.when(F.sum(F.when(own, 1).otherwise(0)) == 1, 0).otherwise(1)).cast("bigint").alias("violations"))
    below = t.filter("level > 0")
    parent_bad = below.join(up, F.col("parent") == F.col("__p"), "left").filter("__l IS NULL OR __l <> level - 1")
    pairs = edges.select(F.col("src").alias("parent"), F.col("tgt").alias("v")).distinct()
    edge_bad = below.join(pairs, ["parent", "v"], "left_anti")
    ends = edges.join(t.select(F.col("v").alias("src"), F.col("level").alias("ls")), "src", "left").join(t.select(F.col("v").alias("tgt"), F.col("level").alias("lt")), "tgt", "left")
    both = ends.agg(F.coalesce(F.sum(F.when(F.abs(F.col("ls") - F.col("lt")) > 1, 1).otherwise(0)), F.lit(0)).cast("bigint").alias("span"), F.coalesce(F.sum(F.when(F.col("ls").isNull() != F.col("lt").isNull(), 1).otherwise(0)), F.lit(0)).cast("bigint").alias("component"))
    tail = both.select(F.explode(F.create_map(F.lit("span"), "span", F.lit("component"), "component")).alias("rule", "violations"))
    return root_bad.select(F.lit("root").alias("rule"), "violations").unionByName(count(parent_bad, "parent_level")).unionByName(count(edge_bad, "tree_edge")).unionByName(tail)
