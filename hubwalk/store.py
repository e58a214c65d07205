"""Tables that outlive a job: written to the folder all executors share, so that lineage ends there."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

LOCAL_SHARED = "/tmp/checkpoints/hubwalk"
#: A side of a join is broadcast only if it is known to have no more rows than this.
BROADCAST_ROWS = 200_000


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a folder of our own only in a local session that has none, as in tests."""
    said = spark.sparkContext.getConf().get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not said:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(LOCAL_SHARED)
        said = LOCAL_SHARED
    return said.rstrip("/")


def fresh_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/hubwalk-{tag}-{uuid.uuid4().hex}"


def saved_counts(df: DataFrame, tag: str, **counts: Column) -> tuple[DataFrame, dict[str, int]]:
    """The frame as read back from the shared folder, and what was counted while it was written."""
    spark, seen = df.sparkSession, Observation()
    path = fresh_path(spark, tag)
    df.observe(seen, *[c.alias(k) for k, c in counts.items()]).write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), seen.get


def saved(df: DataFrame, tag: str) -> tuple[DataFrame, int]:
    """The frame as read back from the shared folder, and its number of rows."""
    out, seen = saved_counts(df, tag, n=F.count(F.lit(1)))
    return out, seen["n"]


def drop_saved(df: DataFrame) -> None:
    """Removes the files of a table made by ``saved`` once nothing reads it any more."""
    spark = df.sparkSession
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    for top in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if "/hubwalk-" in top:
            path = jvm.org.apache.hadoop.fs.Path(top)
            path.getFileSystem(conf).delete(path, True)


def small(df: DataFrame, rows: int) -> DataFrame:
    """``df`` with a broadcast hint if its known size allows that."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df
