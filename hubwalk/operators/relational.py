"""Relational operators around a search: joins by strategy, as-of and interval joins, groupings, ranks, sets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

STRATEGIES = {"merge": "merge", "hash": "shuffle_hash", "broadcast": "broadcast"}


def join_edges(edges: DataFrame, frontier: DataFrame, strategy: str = "merge") -> DataFrame:
    """Edges that leave a frontier (v), by the join asked for."""
    front = frontier.select(F.col("v").alias("src")).hint(STRATEGIES[strategy])
    return edges.join(front, "src")


def asof(left: DataFrame, right: DataFrame, on: str, by: list[str], value: str, strict: bool = False) -> DataFrame:
    """For each left row the latest ``value`` of the right at or before it (``strict``: before it), by one shuffle on ``by`` and no inequality join."""
    keys = [*by, on]
    a = left.select(*keys, F.lit(1).alias("__side"), F.lit(None).cast(right.schema[value].dataType).alias(value))
    b = right.select(*keys, F.lit(0).alias("__side"), value)
    upto = Window.partitionBy(*by).orderBy(on, F.desc("__side") if strict else "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = a.unionByName(b).withColumn(value, F.last(value, ignorenulls=True).over(upto))
    return both.filter("__side = 1").drop("__side")


def interval_edges(rows: DataFrame, periods: DataFrame, grain: int) -> DataFrame:
    """Rows (src, tgt, at) in periods (label, low, high), numbers: equal buckets of ``grain`` first, exact bounds after."""
    spread = periods.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("low") / grain), F.floor((F.col("high") - 1) / grain))))
    near = (F.floor(F.col("at") / grain) == F.col("bucket")) & (F.col("at") >= F.col("low")) & (F.col("at") < F.col("high"))
    return rows.join(spread, near).select("label", "src", "tgt", "at")


def two_hop(edges: DataFrame, heavy: int = 1000, split: int = 32) -> DataFrame:
    """Different pairs (v, w) two edges apart, v not w; parallel edges are folded before the join.

    The first edges of a middle with ``heavy`` or more are split over ``split`` keys, each of which meets all its second edges."""
    one = edges.select("src", "tgt").distinct()
    size = one.groupBy(F.col("src").alias("m")).agg(F.count(F.lit(1)).alias("n"))
    out = one.select(F.col("src").alias("m"), F.col("tgt").alias("w")).join(size, "m")
    keys = F.when(F.col("n") >= heavy, F.sequence(F.lit(0), F.lit(split - 1))).otherwise(F.array(F.lit(0)))
    second = out.select("m", "w", F.explode(keys).alias("key"))
    into = one.select(F.col("tgt").alias("m"), F.col("src").alias("v")).join(size, "m")
    first = into.select("m", "v", F.when(F.col("n") >= heavy, F.pmod(F.hash("v"), F.lit(split))).otherwise(0).alias("key"))
    return first.join(second, ["m", "key"]).filter("v <> w").select("v", "w").distinct()


def load_groups(placed: DataFrame, how: str) -> DataFrame:
    """(cn, heavy, m): edges by node and kind, for all of a cube, rollup or both single groupings."""
    m = F.count(F.lit(1)).alias("m")
    if how == "cube":
        return placed.cube("cn", "heavy").agg(m)
    if how == "rollup":
        return placed.rollup("cn", "heavy").agg(m)
    return placed.groupingSets([["cn"], ["heavy"]], "cn", "heavy").agg(m).select("cn", "heavy", "m")


def map_histogram(deg: DataFrame) -> DataFrame:
    """One row: degree -> vertices, as a map."""
    return deg.groupBy("d").agg(F.count(F.lit(1)).alias("n")).agg(F.map_from_entries(F.collect_list(F.struct("d", "n"))).alias("hist"))


def log_hist(deg: DataFrame) -> DataFrame:
    return deg.groupBy(F.floor(F.log2("d")).cast("int").alias("bucket")).agg(F.count(F.lit(1)).alias("n"))


def string_ids(words: DataFrame, column: str) -> DataFrame:
    """(word, id): dense numbers for strings without ordering all of them in one task: counts per hash range, then ranks within."""
    one = words.select(F.col(column).alias("word")).filter("word IS NOT NULL").distinct().withColumn("key", F.md5("word")).withColumn("range", F.substring("key", 1, 2))
    base = one.groupBy("range").agg(F.count(F.lit(1)).alias("n")).withColumn("base", F.sum("n").over(Window.orderBy("range")) - F.col("n"))  # 256 rows
    rank = F.row_number().over(Window.partitionBy("range").orderBy("key", "word")) - 1
    return one.withColumn("k", rank).join(F.broadcast(base.select("range", "base")), "range").select("word", (F.col("base") + F.col("k")).alias("id"))


def ranked(deg: DataFrame, k: int, of: Column) -> DataFrame:
    """The k largest degrees of each kind."""
    place = F.row_number().over(Window.partitionBy("kind").orderBy(F.col("d").desc(), "v"))
    return deg.withColumn("kind", of).withColumn("place", place).filter(F.col("place") <= k)
