"""A deterministic generator of Kronecker graphs, and the same as a data source.

Each bit of each edge is drawn from a hash, so any part of the list can be made anywhere and made again after a loss.  Labels
are scrambled by a bijection on ``scale`` bits, else the owner of a vertex would follow from its degree."""

from __future__ import annotations

import hashlib

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

INITIATOR = (5700, 1900, 1900, 500)  # of 10000: both bits 0; target's 1; source's 1; both 1
#: Fixed values of the scrambling: multipliers and summands.
SCRAMBLE = ((1597, 7), (2749, 3))
PART_EDGES, BATCH_EDGES = 1 << 20, 1 << 13


def _scrambled(x: Column, scale: int) -> Column:
    half, mask = scale // 2, (1 << scale) - 1
    x = x.bitwiseXOR(F.shiftright(x, half))
    for times, plus in SCRAMBLE:
        x = (x * times + plus).bitwiseAND(F.lit(mask))
        x = x.bitwiseXOR(F.shiftright(x, half))
    return x


def kron_edges(spark: SparkSession, scale: int, ef: int = 10, seed: int = 42, initiator: tuple[int, ...] = INITIATOR) -> DataFrame:
    """ef * 2^scale undirected edges over 2^scale labels."""
    a, b, c, _ = initiator
    src = tgt = F.lit(0).cast("bigint")
    for bit in range(scale):
        h = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}|"), F.col("id").cast("string"), F.lit(f"|{bit}"))), 1, 7), 16, 10).cast("bigint")
        x = F.floor(h * 10000 / F.lit(1 << 28))
        src = src + F.when(x >= a + b, 1 << bit).otherwise(0)
        tgt = tgt + F.when(((x >= a) & (x < a + b)) | (x >= a + b + c), 1 << bit).otherwise(0)
    drawn = spark.range(ef << scale).select(src.alias("src"), tgt.alias("tgt"))
    return drawn.select(_scrambled(F.col("src"), scale).alias("src"), _scrambled(F.col("tgt"), scale).alias("tgt"))


def edge_at(i: int, scale: int, seed: int = 42, initiator: tuple[int, ...] = INITIATOR) -> tuple[int, int]:
    """The same edge in plain Python."""
    a, b, c, _ = initiator
    ends = [0, 0]
    for bit in range(scale):
        x = int(hashlib.md5(f"{seed}|{i}|{bit}".encode()).hexdigest()[:7], 16) * 10000 >> 28
        ends[0] |= (x >= a + b) << bit
        ends[1] |= (a <= x < a + b or x >= a + b + c) << bit
    half, mask = scale // 2, (1 << scale) - 1
    for k, v in enumerate(ends):
        v ^= v >> half
        for times, plus in SCRAMBLE:
            v = (v * times + plus) & mask
            v ^= v >> half
        ends[k] = v
    return ends[0], ends[1]


class _Rows(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class _KronReader(DataSourceReader):
    def __init__(self, options: dict):
        self.scale, self.ef, self.seed = (int(options.get(k, v)) for k, v in (("scale", 10), ("ef", 10), ("seed", 42)))
        self.parts = int(options.get("partitions", 0)) or max(8, (self.ef << self.scale) // PART_EDGES)

    def partitions(self):
        total = self.ef << self.scale
        return [_Rows(total * k // self.parts, total * (k + 1) // self.parts) for k in range(self.parts)]

    def read(self, partition):
        for low in range(partition.low, partition.high, BATCH_EDGES):
            ends = [edge_at(i, self.scale, self.seed) for i in range(low, min(low + BATCH_EDGES, partition.high))]
            yield pa.RecordBatch.from_arrays([pa.array([e[k] for e in ends], pa.int64()) for k in (0, 1)], names=["src", "tgt"])


class KronSource(DataSource):
    """``spark.read.format("hubwalk_kron")`` with options scale, ef, seed, partitions."""

    @classmethod
    def name(cls):
        return "hubwalk_kron"

    def schema(self):
        return "src bigint, tgt bigint"

    def reader(self, schema):
        return _KronReader(self.options)


def read_kron(spark: SparkSession, scale: int, ef: int = 10, seed: int = 42) -> DataFrame:
    spark.dataSource.register(KronSource)
    return spark.read.format("hubwalk_kron").option("scale", str(scale)).option("ef", str(ef)).option("seed", str(seed)).load()
