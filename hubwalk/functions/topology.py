"""Hops between nodes in a full mesh, a two-layer fat tree and a hypercube, and what they mean for messages.  N * N rows, N nodes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

PER_SWITCH, UPLINKS = 18, 4
#: How much longer a message between two first-layer switches takes.
L2_LATENCY = 1.125
KINDS = ("mesh", "fat_tree", "hypercube")


def topology(spark: SparkSession, n: int, kind: str, per_switch: int = PER_SWITCH) -> DataFrame:
    """(a, b, hops, class) of all ordered pairs."""
    if kind not in KINDS or kind == "hypercube" and n & (n - 1):
        raise ValueError(f"no {kind} of {n} nodes")
    one = spark.range(n).select(F.col("id").cast("int").alias("a"))
    pairs = one.crossJoin(F.broadcast(one.withColumnRenamed("a", "b")))  # N rows
    same = F.floor(F.col("a") / per_switch) == F.floor(F.col("b") / per_switch)
    hops = {"mesh": F.lit(1), "fat_tree": F.when(same, 2).otherwise(4), "hypercube": F.bit_count(F.col("a").bitwiseXOR(F.col("b")))}[kind]
    link = F.when(F.col("a") == F.col("b"), "local").when(same | F.lit(kind != "fat_tree"), "L1").otherwise("L2")
    return pairs.select("a", "b", F.when(F.col("a") == F.col("b"), 0).otherwise(hops).cast("int").alias("hops"), link.alias("class"))


def topology_stats(spark: SparkSession, n: int) -> DataFrame:
    """(kind, n, links, ports, diameter, avg_hops)."""
    switches = -(-n // PER_SWITCH)
    links = {"mesh": n * (n - 1) // 2, "fat_tree": n + UPLINKS * switches, "hypercube": n * (n.bit_length() - 1) // 2}
    ports = {"mesh": n - 1, "fat_tree": 1, "hypercube": n.bit_length() - 1}
    out = None
    for kind in KINDS:
        row = topology(spark, n, kind).filter("a <> b").agg(F.max("hops").alias("diameter"), F.round(F.avg("hops"), 4).alias("avg_hops"))
        row = row.select(F.lit(kind).alias("kind"), F.lit(n).alias("n"), F.lit(links[kind]).alias("links"), F.lit(ports[kind]).alias("ports"), "diameter", "avg_hops")
        out = row if out is None else out.unionByName(row)
    return out


def messages_by_link(messages: DataFrame, n: int, per_switch: int = PER_SWITCH) -> DataFrame:
    """(class, messages, time_model): messages on each class of link, and their time in units of one within a switch."""
    topo = F.broadcast(topology(messages.sparkSession, n, "fat_tree", per_switch))
    sent = messages.join(topo, (F.col("sender") == F.col("a")) & (F.col("receiver") == F.col("b")))
    m = F.sum(F.col("fwd_dedup") + F.col("bc")).cast("bigint")
    return sent.groupBy("class").agg(m.alias("messages")).withColumn("time_model", F.round(F.col("messages") * F.when(F.col("class") == "L2", L2_LATENCY).otherwise(1.0), 3))
