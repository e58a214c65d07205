"""Message buffers of a search: fixed ones as long as the bound, or short flexible ones that are sent when full."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import owner
from .ranks import place_in, running_sum

EDGE_BYTES, LIMIT_BYTES, EAGER_BYTES = 16, 4096, 12288


def buffers_fixed(messages: DataFrame, n_vertices: int, n: int) -> DataFrame:
    """(level, flushes, bytes, padded_bytes): every pair that sends anything sends a whole buffer of V/N edges."""
    room = -(-n_vertices // n) * EDGE_BYTES
    used = messages.withColumn("m", F.col("fwd_dedup") + F.col("bc")).filter("m > 0")
    return used.groupBy("level").agg(F.count(F.lit(1)).alias("flushes"), (F.sum("m") * EDGE_BYTES).alias("bytes"), (F.sum(F.greatest(F.ceil(F.col("m") * EDGE_BYTES / room), F.lit(1))) * room).cast("bigint").alias("padded_bytes"))


def buffers_flex(messages: DataFrame, limit: int = LIMIT_BYTES, dedup: bool = True, shared: bool = True) -> DataFrame:
    """(level, flushes, bytes, max_flush): a buffer leaves when full, the last one of a level as long as it is.

    shared: broadcasts and forwards to one receiver go through one buffer."""
    per = limit // EDGE_BYTES
    m = F.col("fwd_dedup" if dedup else "fwd_raw")
    flushes = F.ceil((m + F.col("bc")) / per) if shared else F.ceil(m / per) + F.ceil(F.col("bc") / per)
    top = F.least(m + F.col("bc") if shared else F.greatest(m, F.col("bc")), F.lit(per)) * EDGE_BYTES
    return messages.groupBy("level").agg(F.sum(flushes).cast("bigint").alias("flushes"), (F.sum(m + F.col("bc")) * EDGE_BYTES).alias("bytes"), F.max(top).cast("bigint").alias("max_flush"))


def dup_bound(messages: DataFrame, n_vertices: int, n: int) -> DataFrame:
    """(level, largest, bound, ok): de-duplicated forwards between two nodes in a level never exceed V/N."""
    bound = -(-n_vertices // n)
    return messages.groupBy("level").agg(F.max("fwd_dedup").alias("largest")).withColumn("bound", F.lit(bound).cast("bigint")).withColumn("ok", F.col("largest") <= F.col("bound"))


def first_flush(edges: DataFrame, tree: DataFrame, n: int, limit: int = LIMIT_BYTES) -> DataFrame:
    """(level, sender, first_pos, scanned): how many of its edges a node has looked at when its first buffer is full or, if
    none fills, at the end; edges are taken in order of source and target."""
    per = limit // EDGE_BYTES
    ends = tree.select(F.col("v").alias("src"), "level")
    steps = edges.join(ends, "src").select("level", "src", "tgt", owner(F.col("src"), n).alias("sender"), owner(F.col("tgt"), n).alias("receiver"))
    own = ["level", "sender"]
    lists = running_sum(steps.groupBy(*own, "src").agg(F.count(F.lit(1)).alias("n")), own, "src", F.col("n"), "base")
    steps = place_in(steps, [*own, "src"], "tgt", "k").join(lists.select(*own, "src", "base"), [*own, "src"])
    steps = steps.withColumn("pos", F.col("base") + F.col("k") + 1)
    pair = [*own, "receiver"]
    fresh = steps.filter("sender <> receiver").groupBy(*pair, "tgt").agg(F.min("pos").alias("pos"))
    nth = place_in(fresh, pair, "pos", "before").filter(F.col("before") == per - 1)
    full = nth.groupBy(*own).agg(F.min("pos").alias("full"))
    scanned = steps.groupBy(*own).agg(F.count(F.lit(1)).alias("scanned"))
    return scanned.join(full, own, "left").select(*own, F.coalesce("full", "scanned").cast("bigint").alias("first_pos"), "scanned")


def buffer_sweep(messages: DataFrame, limits: list[int]) -> DataFrame:
    """(limit_bytes, flushes, bytes, max_flush) for several limits."""
    grid = messages.withColumn("limit_bytes", F.explode(F.array(*[F.lit(x).cast("bigint") for x in limits])))
    m = F.col("fwd_dedup") + F.col("bc")
    return grid.groupBy("limit_bytes").agg(F.sum(F.ceil(m * EDGE_BYTES / F.col("limit_bytes"))).cast("bigint").alias("flushes"), (F.sum(m) * EDGE_BYTES).alias("bytes"), F.max(F.least(m * EDGE_BYTES, "limit_bytes")).cast("bigint").alias("max_flush"))


def protocol_mix(messages: DataFrame, limit: int, threshold: int = EAGER_BYTES) -> DataFrame:
    """(protocol, flushes, bytes): full and last buffers by the size at which the transport changes its protocol."""
    size = (F.col("fwd_dedup") + F.col("bc")) * EDGE_BYTES
    rows = messages.select(F.explode(F.array(F.struct(F.floor(size / limit).alias("k"), F.lit(limit).cast("bigint").alias("size")), F.struct(F.when(size % limit > 0, 1).otherwise(0).cast("bigint").alias("k"), (size % limit).cast("bigint").alias("size")))).alias("x")).select("x.*").filter("k > 0")
    return rows.groupBy(F.when(F.col("size") <= threshold, "eager").otherwise("rendezvous").alias("protocol")).agg(F.sum("k").cast("bigint").alias("flushes"), F.sum(F.col("k") * F.col("size")).cast("bigint").alias("bytes"))
