"""Edge lists in files: CSV, JSON lines, tab-separated text and Parquet; bucketed tables for graphs that are searched often."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import EDGE
from ..store import fresh_path

FORMATS = ("csv", "json", "text", "parquet")


def write_edges(edges: DataFrame, path: str, fmt: str = "parquet") -> None:
    rows = edges.select("src", "tgt")
    if fmt == "text":
        rows.select(F.concat_ws("\t", "src", "tgt").alias("value")).write.text(path)
    elif fmt in FORMATS:
        rows.write.format(fmt).save(path)
    else:
        raise ValueError(f"unknown format {fmt}")


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    if fmt == "text":
        ends = F.split("value", "\t")
        return spark.read.text(path).select(ends[0].cast("bigint").alias("src"), ends[1].cast("bigint").alias("tgt"))
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}")
    return spark.read.schema(EDGE).format(fmt).load(path)


def save_layout(light: DataFrame | None, heavy: DataFrame | None, name: str, buckets: int) -> None:
    """Edge sets as bucketed tables, each sorted by source within its bucket: light edges (src, tgt) by source, heavy ones
    (p, src, tgt) by the part their target belongs to and their source, so that a hub's edges lie in several buckets."""
    for rows, kind, keys in ((light, "light", ["src"]), (heavy, "heavy", ["p", "src"])):
        if rows is not None:  # each time in a folder of its own: one that an earlier session left would not be taken over
            place = fresh_path(rows.sparkSession, f"layout-{kind}")
            rows.write.mode("overwrite").option("path", place).bucketBy(buckets, *keys).sortBy("src").saveAsTable(f"{name}_{kind}")


def load_layout(spark: SparkSession, name: str, light: bool = True, heavy: bool = True) -> tuple[DataFrame | None, DataFrame | None]:
    return spark.table(f"{name}_light") if light else None, spark.table(f"{name}_heavy") if heavy else None


def append_levels(tree: DataFrame, path: str) -> None:
    """A tree partitioned by level: what a later search or a restart reads of it is pruned to the levels it needs."""
    tree.write.partitionBy("level").mode("append").parquet(path)
