"""Choosing the threshold: step up from N and stop after the peak; the smaller graph to do it on; how the choice scales."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.bfs import bfs
from ..operators.degrees import degrees, hub_root
from ..operators.meter import sweep_messages

LAMBDA, RULE, PATIENCE = 0.5, 64, 2


def candidates(n: int, top: int = 4096) -> list[int]:
    """N, 2N, 4N ... up to ``top``."""
    out = [n]
    while out[-1] * 2 <= top:
        out.append(out[-1] * 2)
    return out


def tuning_graph(edges: DataFrame, keep: int, of: int, by: str = "source") -> DataFrame:
    """A sample of ``keep`` in ``of``, by a hash so that it can be made again.  By source, out-degrees stay what they are; by
    vertex (both ends) or by edge they shrink with the sample, and a threshold found there must be scaled."""
    draw = lambda c: F.conv(F.substring(F.md5(c.cast("string")), 1, 8), 16, 10).cast("bigint") % of < keep
    rule: Column = {"source": draw(F.col("src")), "vertex": draw(F.col("src")) & draw(F.col("tgt")), "edge": draw(F.concat_ws("|", F.least("src", "tgt").cast("string"), F.greatest("src", "tgt").cast("string")))}[by]
    return edges.filter(rule)


def score(sweep: DataFrame, weight: float = LAMBDA) -> DataFrame:
    """Modelled cost: messages and ``weight`` times work, both of the whole network."""
    return sweep.withColumn("messages", F.col("fwd_dedup") + F.col("bc")).withColumn("score", F.round(F.col("messages") + weight * F.col("work"), 4))


def tune_trace(edges: DataFrame, n: int, root: int | None = None, weight: float = LAMBDA, patience: int = PATIENCE, deg: DataFrame | None = None, tree: DataFrame | None = None) -> DataFrame:
    """(sigma, messages, work, score, tried, chosen): one search and one pass give every candidate's score; a candidate counts as
    tried until ``patience`` steps have passed without a better one."""
    deg = degrees(edges) if deg is None else deg
    if tree is None:
        tree = bfs(edges, hub_root(deg) if root is None else root, "hybrid", n, 64)  # counts whether edges have reverses: a sample may lack them
    rows = score(sweep_messages(edges, tree, deg, n, candidates(n)), weight)
    order = Window.orderBy("sigma")  # a dozen candidates
    rows = rows.withColumn("step", F.row_number().over(order)).withColumn("best", F.min("score").over(order))
    rows = rows.withColumn("at", F.max(F.when(F.col("score") == F.col("best"), F.col("step"))).over(order))
    over = F.max(F.when(F.col("step") - F.col("at") >= patience, 1).otherwise(0)).over(order.rowsBetween(Window.unboundedPreceding, -1))
    rows = rows.withColumn("tried", F.coalesce(over, F.lit(0)) == 0)
    least = F.min(F.when(F.col("tried"), F.struct("score", "sigma"))).over(Window.partitionBy())
    return rows.select("sigma", "messages", "work", "score", "tried", (F.col("sigma") == least["sigma"]).alias("chosen"))


def climb(steps: list[int], gain: Callable[[int], float], patience: int = PATIENCE) -> list[tuple[int, float, bool]]:
    """(sigma, gain, chosen): tries one threshold after another and stops when ``patience`` of them brought nothing better."""
    tried: list[tuple[int, float]] = []
    for sigma in steps:
        tried.append((sigma, gain(sigma)))
        best = max(range(len(tried)), key=lambda i: (tried[i][1], -i))
        if len(tried) - 1 - best >= patience:
            break
    return [(sigma, g, i == best) for i, (sigma, g) in enumerate(tried)]


def sigma_comm(n: int) -> int:
    """The threshold of least messages if nothing but messages counts."""
    return n


def sigma_rule(n: int, factor: float = RULE) -> int:
    return round(factor * n)


def fit_sigma_rule(points: DataFrame) -> DataFrame:
    """(factor,) of sigma = factor * n by least squares through the origin."""
    return points.agg(F.round(F.sum(F.col("n") * F.col("sigma")) / F.sum(F.col("n") * F.col("n")), 4).alias("factor"))
