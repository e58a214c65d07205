"""Edges that arrive: running degrees, windows, late rows, heavy vertices, and a tree that is repaired as edges come.

Every query runs over a file stream with ``availableNow``, so that a replay of a table can be compared with a batch answer."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..model import vid
from ..store import fresh_path, saved


BATCHES, LATE, REPEATED = 6, 10, 7


def replay(spark: SparkSession, sf_dir: str, batches: int = BATCHES, late: bool = False, repeats: bool = False) -> str:
    """The events table as files in a folder, one for each batch, in order of time.

    ``late``: of the first batch's events every ``LATE``-th comes with the last batch instead, long after the watermark has passed it.
    ``repeats``: every ``REPEATED``-th event comes a second time, with the batch after its own."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    low, high = events.agg(F.min(at), F.max(at)).first()
    own = F.floor((at - F.lit(low)) * batches / F.lit((high or 0) - (low or 0) + 1)).cast("int")
    rows = events.withColumn("batch", own)
    if late:
        moved = (F.col("batch") == 0) & (F.col("event_id") % LATE == 0)
        rows = rows.withColumn("batch", F.when(moved, batches - 1).otherwise(F.col("batch")))
    if repeats:
        again = rows.filter((F.col("event_id") % REPEATED == 0) & (F.col("batch") + 1 < batches))
        rows = rows.unionByName(again.withColumn("batch", F.col("batch") + 1))
    path = fresh_path(spark, "replay")
    for k in range(batches):  # files are taken by the time they were written
        rows.filter(F.col("batch") == k).drop("batch").coalesce(1).write.parquet(f"{path}/part{k}")
    return path


def event_stream(spark: SparkSession, sf_dir: str, files: int = 1, **how) -> DataFrame:
    """The events table as a stream of several batches; see :func:`replay`."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    source = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).option("recursiveFileLookup", "true")
    return source.parquet(replay(spark, sf_dir, **how))


def edge_stream(spark: SparkSession, sf_dir: str, **how) -> DataFrame:
    """(ts, src, tgt): user - hour of each arriving event."""
    hour = F.floor(F.unix_timestamp("ts") / 3600)
    return event_stream(spark, sf_dir, **how).select(F.col("ts").cast("timestamp").alias("ts"), vid("user", F.col("user_id")).alias("src"), vid("hour", hour).alias("tgt"))


def drained(stream: DataFrame, mode: str, schema_of: DataFrame | None = None) -> DataFrame:
    """Runs a stream to its end; what it put out, as a batch.  Complete and update modes keep the last state of a batch."""
    spark, path = stream.sparkSession, fresh_path(stream.sparkSession, "stream")

    def put(batch: DataFrame, k: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/out/batch={k}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/state").foreachBatch(put).trigger(availableNow=True).start()
    query.awaitTermination()
    out = spark.read.schema(T.StructType([*stream.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(f"{path}/out")
    if mode == "complete":
        last = out.agg(F.max("batch").alias("last"))  # one row
        out = out.join(F.broadcast(last), F.col("batch") == F.col("last")).drop("last")
    return out.drop("batch")


def stream_degree(edges: DataFrame) -> DataFrame:
    """(v, d): degrees after all edges have come."""
    both = edges.select(F.explode(F.array("src", "tgt")).alias("v"))
    return drained(both.groupBy("v").agg(F.count(F.lit(1)).alias("d")), "complete")


def stream_windows(edges: DataFrame, kind: str, delay: str = "10 minutes") -> DataFrame:
    """(start, v, n): edges per user in tumbling (1 hour), sliding (2 hours every hour) or session (gap 30 minutes) windows.

    A window is put out once, when the watermark has passed its end; rows that come later than that are dropped."""
    window = {"tumbling": F.window("ts", "1 hour"), "sliding": F.window("ts", "2 hours", "1 hour"), "session": F.session_window("ts", "30 minutes")}[kind]
    grouped = edges.withWatermark("ts", delay).groupBy(window.alias("w"), F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("n"))
    return drained(grouped.select(F.col("w.start").alias("start"), "v", "n"), "append")


def stream_late(edges: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """(src, tgt, n): arriving pairs without repeats within the watermark and without rows that it has passed."""
    once = edges.withWatermark("ts", delay).dropDuplicates(["src", "tgt", "ts"])
    return drained(once.select("src", "tgt", "ts"), "append").groupBy("src", "tgt").agg(F.count(F.lit(1)).alias("n"))


def stream_heavy(edges: DataFrame, hubs: DataFrame) -> DataFrame:
    """(src, tgt, heavy): new edges placed by a set of heavy vertices that is known already."""
    known = hubs.select(F.col("v").alias("__v"))
    flagged = edges.join(known, F.col("src") == F.col("__v"), "left").select("src", "tgt", F.col("__v").isNotNull().alias("heavy"))
    return drained(flagged, "append")


def stream_promote(edges: DataFrame, sigma: int) -> DataFrame:
    """(v, d): vertices at the moment their running degree reaches the threshold, each once."""

    def step(key: tuple, rows: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        (d,) = state.get if state.exists else (0,)
        new = d + sum(len(r) for r in rows)
        state.update((new,))
        if d < sigma <= new:
            yield pd.DataFrame({"v": [key[0]], "d": [new]})

    both = edges.select(F.explode(F.array("src", "tgt")).alias("v"))
    return drained(both.groupBy("v").applyInPandasWithState(step, "v bigint, d bigint", "d bigint", "append", GroupStateTimeout.NoTimeout), "append")


def repaired(tree: DataFrame, edges: DataFrame, fresh: DataFrame) -> DataFrame:
    """Levels (v, level) after the undirected edges ``fresh`` joined ``edges``: only vertices that got nearer are followed."""
    both = lambda e: e.select("src", "tgt").unionByName(e.select(F.col("tgt").alias("src"), F.col("src").alias("tgt")))
    everything, now = both(edges).unionByName(both(fresh)), tree.select("v", "level")
    open_ = both(fresh)
    front = now
    while True:
        offer = open_.join(front.select(F.col("v").alias("src"), "level"), "src").groupBy(F.col("tgt").alias("v")).agg((F.min("level") + 1).alias("offer"))
        better, rows = saved(offer.join(now, "v", "left").filter("level IS NULL OR offer < level").select("v", F.col("offer").cast("int").alias("level")), "repair")
        if not rows:
            return now
        now, _ = saved(now.join(better.select("v"), "v", "left_anti").unionByName(better), "repair")
        front, open_ = better, everything


def stream_bfs(edges: DataFrame, root: int, start: Callable[[], DataFrame] | None = None) -> DataFrame:
    """(v, level) from a stream of undirected edges, repaired batch by batch; insertions only."""
    spark = edges.sparkSession
    folder = fresh_path(spark, "arrived")  # the edges so far, a folder a batch; a batch that is run again writes its folder again
    schema = "src bigint, tgt bigint"
    if start:
        start().select("src", "tgt").write.parquet(f"{folder}/start")
    held = {"tree": spark.range(1).select(F.lit(root).cast("bigint").alias("v"), F.lit(0).alias("level")), "folders": [f"{folder}/start"] if start else []}

    def step(batch: DataFrame, k: int) -> None:
        own = f"{folder}/batch{k}"
        batch.select("src", "tgt").write.mode("overwrite").parquet(own)
        known = [f for f in held["folders"] if f != own]
        edges = spark.read.schema(schema).parquet(*known) if known else spark.createDataFrame([], schema)
        held["tree"] = repaired(held["tree"], edges, spark.read.schema(schema).parquet(own))
        held["folders"] = [*known, own]

    path = fresh_path(spark, "stream")
    query = edges.writeStream.option("checkpointLocation", path).foreachBatch(step).trigger(availableNow=True).start()
    query.awaitTermination()
    return held["tree"]
