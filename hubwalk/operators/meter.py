"""Messages and work of a search, counted from its tree: what N nodes would have sent and done, level by level.

A reached light vertex forwards each of its edges whose target lives elsewhere; de-duplicated, a sender forwards a target
once a level.  A reached heavy vertex is broadcast to the N - 1 other nodes.  Counting happens after the run, never in it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import owner

EDGE_BYTES = 16


def _steps(edges: DataFrame, tree: DataFrame, deg: DataFrame, n: int) -> DataFrame:
    """Every edge that a search goes along: level, sender, receiver, tgt, degree of the source."""
    ends = tree.join(deg, "v").select(F.col("v").alias("src"), "level", "d")
    return edges.join(ends, "src").select("level", owner(F.col("src"), n).alias("sender"), owner(F.col("tgt"), n).alias("receiver"), "tgt", "d")


def meter_messages(edges: DataFrame, tree: DataFrame, deg: DataFrame, n: int, sigma: float) -> DataFrame:
    """(level, sender, receiver, fwd_raw, fwd_dedup, bc)."""
    sent = _steps(edges, tree, deg, n).filter(F.col("d") < sigma).filter("sender <> receiver")
    once = sent.groupBy("level", "sender", "receiver", "tgt").agg(F.count(F.lit(1)).alias("m"))
    fwd = once.groupBy("level", "sender", "receiver").agg(F.sum("m").alias("fwd_raw"), F.count(F.lit(1)).alias("fwd_dedup")).withColumn("bc", F.lit(0).cast("bigint"))
    heavy = tree.join(deg, "v").filter(F.col("d") >= sigma).groupBy("level", owner(F.col("v"), n).alias("sender")).agg(F.count(F.lit(1)).alias("bc"))
    zero = F.lit(0).cast("bigint")
    bc = heavy.withColumn("receiver", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).filter("sender <> receiver").select("level", "sender", "receiver", zero.alias("fwd_raw"), zero.alias("fwd_dedup"), "bc")
    return fwd.unionByName(bc).groupBy("level", "sender", "receiver").agg(*[F.sum(c).alias(c) for c in ("fwd_raw", "fwd_dedup", "bc")])


def totals(messages: DataFrame) -> DataFrame:
    return messages.agg(*[F.coalesce(F.sum(c), F.lit(0)).cast("bigint").alias(c) for c in ("fwd_raw", "fwd_dedup", "bc")])


def sweep_messages(edges: DataFrame, tree: DataFrame, deg: DataFrame, n: int, sigmas: list[int]) -> DataFrame:
    """(sigma, fwd_raw, fwd_dedup, bc, work) for all thresholds from one pass over the edges.

    The tree does not depend on the threshold.  An edge is forwarded if its source's degree is below it, a (level, sender,
    target) if the least degree of its sources is; so histograms of degrees answer every threshold."""
    steps = _steps(edges, tree, deg, n).filter("sender <> receiver")
    once = steps.groupBy("level", "sender", "tgt", "d").agg(F.count(F.lit(1)).alias("m"))
    raw = once.groupBy("d").agg(F.sum("m").alias("raw")).select("d", "raw", F.lit(0).cast("bigint").alias("dedup"))
    least = once.groupBy("level", "sender", "tgt").agg(F.min("d").alias("d")).groupBy("d").agg(F.count(F.lit(1)).alias("dedup")).select("d", F.lit(0).cast("bigint").alias("raw"), "dedup")
    sent = raw.unionByName(least).groupBy("d").agg(F.sum("raw").alias("raw"), F.sum("dedup").alias("dedup"))
    seen = tree.join(deg, "v").groupBy("d").agg(F.count(F.lit(1)).alias("n"))
    hist = sent.join(seen, "d", "full_outer").select("d", *[F.coalesce(c, F.lit(0)).cast("bigint").alias(c) for c in ("raw", "dedup", "n")])
    grid = hist.withColumn("sigma", F.explode(F.array(*[F.lit(s).cast("bigint") for s in sigmas])))
    light = F.col("d") < F.col("sigma")
    pick = lambda c, x, name: F.sum(F.when(c, x).otherwise(0)).cast("bigint").alias(name)
    work = F.when(light, F.col("n")).otherwise(F.col("n") * n) + F.col("n") * F.col("d")
    return grid.groupBy("sigma").agg(pick(light, F.col("raw"), "fwd_raw"), pick(light, F.col("dedup"), "fwd_dedup"), pick(~light, F.col("n") * (n - 1), "bc"), F.sum(work).cast("bigint").alias("work"))


def message_bytes(messages: DataFrame, n: int, edge_bytes: int = EDGE_BYTES, vertex_bytes: int = EDGE_BYTES) -> DataFrame:
    """(node, bytes) sent, de-duplicated; a broadcast record is as large as an edge unless said otherwise."""
    nodes = messages.sparkSession.range(n).select(F.col("id").cast("int").alias("node"))
    sent = messages.groupBy(F.col("sender").alias("node")).agg((F.sum("fwd_dedup") * edge_bytes + F.sum("bc") * vertex_bytes).alias("bytes"))
    return nodes.join(sent, "node", "left").select("node", F.coalesce("bytes", F.lit(0)).cast("bigint").alias("bytes"))


def meter_work(edges: DataFrame, tree: DataFrame, deg: DataFrame, n: int, sigma: float) -> DataFrame:
    """(node, vertices, edges): what each node accesses and operates on; a heavy vertex is accessed by all nodes."""
    ends = tree.join(deg, "v").select(F.col("v").alias("src"), "d")
    where = F.when(F.col("d") >= sigma, owner(F.col("tgt"), n)).otherwise(owner(F.col("src"), n))
    done = edges.join(ends, "src").groupBy(where.alias("node")).agg(F.count(F.lit(1)).alias("edges"))
    everywhere = F.sequence(F.lit(0), F.lit(n - 1))
    seen = ends.select(F.explode(F.when(F.col("d") >= sigma, everywhere).otherwise(F.array(owner(F.col("src"), n)))).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("vertices"))
    nodes = tree.sparkSession.range(n).select(F.col("id").cast("int").alias("node"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("bigint").alias(c)
    return nodes.join(seen, "node", "left").join(done, "node", "left").select("node", zero("vertices"), zero("edges"))


def imbalance(messages: DataFrame, n: int) -> DataFrame:
    """(level, max_mean): sent messages of the busiest node over the mean of all N."""
    sent = messages.groupBy("level", "sender").agg(F.sum(F.col("fwd_dedup") + F.col("bc")).alias("m"))
    return sent.groupBy("level").agg(F.round(F.max("m") * n / F.sum("m"), 4).alias("max_mean"))


def trace(edges: DataFrame, tree: DataFrame, deg: DataFrame, n: int, sigma: float) -> DataFrame:
    """(level, cn, kind, vertices) for small graphs: what each node visits, forwards, broadcasts and finds, level by level."""
    flagged = tree.join(deg, "v").withColumn("heavy", F.col("d") >= sigma)
    everywhere = F.sequence(F.lit(0), F.lit(n - 1))
    visited = flagged.select("level", F.explode(F.when(F.col("heavy"), everywhere).otherwise(F.array(owner(F.col("v"), n)))).alias("cn"), F.lit("visited").alias("kind"), "v")
    broad = flagged.filter("heavy").select("level", owner(F.col("v"), n).alias("cn"), F.lit("broadcast").alias("kind"), "v")
    fwd = _steps(edges, tree, deg, n).filter(F.col("d") < sigma).filter("sender <> receiver").select("level", F.col("sender").alias("cn"), F.lit("forward").alias("kind"), F.col("tgt").alias("v"))
    found = tree.filter("level > 0").select((F.col("level") - 1).alias("level"), owner(F.col("v"), n).alias("cn"), F.lit("frontier").alias("kind"), "v")
    rows = visited.unionByName(broad).unionByName(fwd).unionByName(found).distinct()
    return rows.groupBy("level", "cn", "kind").agg(F.array_join(F.array_sort(F.collect_list("v")), " ").alias("vertices"))
