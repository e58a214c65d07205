"""Closed forms of the three placements' costs, over a degree histogram."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.degrees import split_sizes

METHODS = ("src", "tgt", "hybrid")


def cost_model(deg: DataFrame, n: int, sigma: int) -> DataFrame:
    """(method, n, sigma, m1, c1, c2, m3, c3), all per node: messages and operations of partition, index and search.

    Search by source has no heavy vertex, by target no light one; hybrid splits at sigma."""
    none, everything = 1 << 62, 0
    sizes = split_sizes(deg, [none, everything, sigma]).select("sigma", *[F.col(c).cast("double").alias(c) for c in ("v_l", "v_g", "e_l", "e_g")])
    method = F.when(F.col("sigma") == none, "src").when(F.col("sigma") == everything, "tgt").otherwise("hybrid")
    v, e = F.col("v_l") + F.col("v_g"), F.col("e_l") + F.col("e_g")
    hybrid = method == "hybrid"
    m1 = (n - 1) / n**2 * e + F.when(hybrid, v / n).otherwise(0.0)
    c2 = F.when(method == "src", (v + e) / n).otherwise(v + e / n)
    m3 = (n - 1) / n**2 * F.col("e_l") + (n - 1) / n * F.col("v_g")
    c3 = (F.col("v_l") + F.col("e_l")) / n + F.col("v_g") + F.col("e_g") / n
    out = {"m1": m1, "c1": e / n, "c2": c2, "m3": m3, "c3": c3}
    return sizes.select(method.alias("method"), F.lit(n).alias("n"), F.when(hybrid, F.col("sigma")).alias("sigma"), *[F.round(x, 4).alias(k) for k, x in out.items()])


def vertex_breakeven(deg: DataFrame, n: int, c_vertex: float = 1.0, c_edge: float = 1.0) -> DataFrame:
    """(v, d, fwd_cost, bc_cost, gap, local_work, spread_work): forwarding a vertex's edges against broadcasting it."""
    fwd = F.col("d") * (n - 1) / n
    return deg.select("v", "d", F.round(fwd, 4).alias("fwd_cost"), F.lit(n - 1).alias("bc_cost"), F.round((F.col("d") - n) * (n - 1) / n, 4).alias("gap"), (F.lit(c_vertex) + F.col("d") * c_edge).alias("local_work"), (F.lit(n * c_vertex) + F.col("d") * c_edge).alias("spread_work"))


def model_sweep(deg: DataFrame, n: int, sigmas: list[int]) -> DataFrame:
    """(sigma, comm, cmpt, ratio) per node for several thresholds."""
    s = split_sizes(deg, sigmas)
    comm = (n - 1) / n * F.col("e_l") / n + (n - 1) * F.col("v_g") / n
    cmpt = (F.col("v_l") + F.col("e_l")) / n + F.col("v_g") + F.col("e_g") / n
    return s.select("sigma", F.round(comm, 4).alias("comm"), F.round(cmpt, 4).alias("cmpt"), F.round(comm / cmpt, 6).alias("ratio"))


def bound_check(deg: DataFrame, n: int) -> DataFrame:
    """(n, m3_hyb, m3_src, m3_tgt, ok): at a threshold of N the modelled messages are at most either baseline's."""
    m = split_sizes(deg, [n]).select(*[((n - 1) / n**2 * F.col(e) + (n - 1) / n * F.col(v)).alias(k) for k, e, v in (("m3_hyb", "e_l", "v_g"),)], ((n - 1) / n**2 * (F.col("e_l") + F.col("e_g"))).alias("m3_src"), ((n - 1) / n * (F.col("v_l") + F.col("v_g"))).alias("m3_tgt"))
    ok = (F.col("m3_hyb") <= F.col("m3_src") + 1e-6) & (F.col("m3_hyb") <= F.col("m3_tgt") + 1e-6)
    return m.select(F.lit(n).alias("n"), *[F.round(c, 4).alias(c) for c in ("m3_hyb", "m3_src", "m3_tgt")], ok.alias("ok"))
