"""Degrees, statistics of a graph and the split at a threshold."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def initial_parts(edges: DataFrame, n: int, seed: int = 7) -> DataFrame:
    """Adds ``part``: a random but replayable N-way split of an edge list, by a hash of the edge."""
    key = F.concat_ws("|", F.lit(str(seed)), "src", "tgt")
    return edges.withColumn("part", (F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("bigint") % n).cast("int"))


def degrees(edges: DataFrame) -> DataFrame:
    """(v, d): edges leaving each vertex, parallel ones and loops counted."""
    return edges.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("d"))


def local_degrees(parts: DataFrame) -> DataFrame:
    """(part, v, d): what each initial part counts before the reduction."""
    return parts.groupBy("part", F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("d"))


def degrees_two_step(parts: DataFrame) -> DataFrame:
    return local_degrees(parts).groupBy("v").agg(F.sum("d").alias("d"))


def histogram(deg: DataFrame) -> DataFrame:
    """(d, n): vertices of each degree; a small table whatever the graph."""
    return deg.groupBy("d").agg(F.count(F.lit(1)).alias("n"))


def top_share_degree(deg: DataFrame, share: float = 0.01, n_vertices: int | None = None) -> DataFrame:
    """Degree of the vertex that stands at the given share in descending order, from the histogram."""
    hist = histogram(deg)
    total = F.lit(n_vertices).cast("bigint") if n_vertices else F.sum("n").over(Window.partitionBy())
    upto = F.sum("n").over(Window.orderBy(F.col("d").desc()))  # one row per distinct degree
    return hist.withColumn("total", total).withColumn("upto", upto).filter(F.col("upto") >= F.greatest(F.floor(F.col("total") * share), F.lit(1))).agg(F.max("d").alias("top_degree"))


def percentile_degrees(deg: DataFrame, percent: int, accuracy: int) -> DataFrame:
    """One row (low, exact, high): the smallest degree that ``percent`` % of the vertices do not exceed, counted in the histogram, and the
    degrees a sketch of this accuracy may give for it: 1 / ``accuracy`` of the vertices before and after its place."""
    upto = F.sum("n").over(Window.orderBy("d"))  # one row per distinct degree
    steps = histogram(deg).withColumn("total", F.sum("n").over(Window.partitionBy())).withColumn("upto", upto)
    place, off = F.expr(f"({percent} * total + 99) div 100"), F.expr(f"(total + {accuracy} - 1) div {accuracy}")  # whole numbers, rounded up
    at = lambda k: F.min(F.when(F.col("upto") >= F.least(k, F.col("total")), F.col("d")))
    return steps.agg(at(place - off).alias("low"), at(place).alias("exact"), at(place + off).alias("high"))


def graph_stats(edges: DataFrame) -> DataFrame:
    """One row: vertices, directed edges, mean, least and largest degree, the top-1% degree, loops and parallel edges."""
    deg = degrees(edges)
    base = deg.agg(F.count(F.lit(1)).alias("v"), F.sum("d").alias("e"), F.round(F.avg("d"), 4).alias("avg_d"), F.min("d").alias("min_d"), F.max("d").alias("max_d"))
    pairs = edges.groupBy("src", "tgt").agg(F.count(F.lit(1)).alias("m")).agg(F.sum(F.when(F.col("src") == F.col("tgt"), F.col("m")).otherwise(0)).alias("loop_copies"), F.sum(F.col("m") - 1).alias("parallel"))
    return base.crossJoin(F.broadcast(top_share_degree(deg))).crossJoin(F.broadcast(pairs))  # one row each


def heavy_vertices(deg: DataFrame, sigma: float) -> DataFrame:
    return deg.filter(F.col("d") >= sigma)


def is_heavy(d: Column, sigma: float) -> Column:
    return d >= F.lit(sigma)


def split_sizes(deg: DataFrame, sigmas: list[int]) -> DataFrame:
    """Per threshold: light and heavy vertices and edges and the share of heavy vertices; from the degree histogram."""
    heavy = F.col("d") >= F.col("sigma")
    grid = histogram(deg).withColumn("sigma", F.explode(F.array(*[F.lit(s).cast("bigint") for s in sigmas])))
    total = lambda c, x: F.sum(F.when(c, x).otherwise(0))
    edges = F.col("n") * F.col("d")
    out = grid.groupBy("sigma").agg(total(~heavy, F.col("n")).alias("v_l"), total(heavy, F.col("n")).alias("v_g"), total(~heavy, edges).alias("e_l"), total(heavy, edges).alias("e_g"))
    return out.withColumn("heavy_pct", F.round(F.col("v_g") * 100.0 / (F.col("v_l") + F.col("v_g")), 4))


def top_hubs(deg: DataFrame, k: int) -> DataFrame:
    return deg.orderBy(F.col("d").desc(), "v").limit(k)


def hub_root(deg: DataFrame) -> int:
    """The vertex of largest degree, the smallest of them; a search begins there if nothing else is said."""
    return top_hubs(deg, 1).first()["v"]


def sample_roots(deg: DataFrame, k: int = 16, seed: int = 1) -> DataFrame:
    """k different vertices with an edge, in a seeded order."""
    key = F.md5(F.concat_ws("|", F.lit(str(seed)), F.col("v").cast("string")))
    top = deg.select("v", key.alias("key")).orderBy("key", "v").limit(k)
    return top.select((F.row_number().over(Window.orderBy("key", "v")) - 1).cast("int").alias("run"), "v")  # k rows
