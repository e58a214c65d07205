"""The index of a placed graph: which sources are heavy, and compressed adjacency per node."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .placement import place_degree
from .ranks import place_in, running_sum

CHUNK, BLOCK_EDGES = 1024, 1 << 16


def heavy_bitmap(deg: DataFrame, sigma: float) -> DataFrame:
    """(bucket, bits, ones): blocks of a bitmap over vertex ids, sharded, never whole on one machine."""
    pos = deg.filter(F.col("d") >= sigma).select((F.col("v") + 1).alias("p"))  # positions of the bitmap functions begin at 1
    blocks = pos.groupBy(F.bitmap_bucket_number("p").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("bits"))
    return blocks.withColumn("ones", F.bitmap_count("bits"))


def bit_test(bitmap: DataFrame, vertices: DataFrame) -> DataFrame:
    """Adds ``heavy`` to rows with a column v, by looking into the blocks."""
    at = vertices.withColumn("__bucket", F.bitmap_bucket_number(F.col("v") + 1)).withColumn("__pos", F.bitmap_bit_position(F.col("v") + 1))
    byte = F.conv(F.hex(F.expr("substring(bits, cast(__pos div 8 as int) + 1, 1)")), 16, 10).cast("int")
    on = F.expr("shiftright(__byte, cast(__pos % 8 as int)) & 1") == 1
    met = at.join(bitmap.select(F.col("bucket").alias("__bucket"), "bits"), "__bucket", "left").withColumn("__byte", byte)
    return met.withColumn("heavy", F.coalesce(on, F.lit(False))).select(*vertices.columns, "heavy")


def csr_offsets(placed: DataFrame) -> DataFrame:
    """(cn, v, offset, degree): where each source's targets begin in its node's edge array."""
    rows = placed.groupBy("cn", F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("degree"))
    return running_sum(rows, ["cn"], "v", F.col("degree"), "offset").select("cn", "v", "offset", "degree")


def csr_edges(placed: DataFrame) -> DataFrame:
    """(cn, pos, src, tgt): the edge array, position by position; a hub's list is ranked in ranges of its targets."""
    ranked = place_in(placed.select("cn", "src", "tgt"), ["cn", "src"], "tgt", "k")
    rows = ranked.join(csr_offsets(placed).withColumnRenamed("v", "src"), ["cn", "src"])
    return rows.select("cn", (F.col("offset") + F.col("k")).alias("pos"), "src", "tgt")


def build_adjacency(placed: DataFrame, max_chunk: int = CHUNK) -> DataFrame:
    """(cn, src, chunk, targets): row form; a source of many edges has several rows of at most ``max_chunk`` targets."""
    ranked = place_in(placed.select("cn", "src", "tgt"), ["cn", "src"], "tgt", "k").withColumn("chunk", F.floor(F.col("k") / max_chunk).cast("int"))
    return ranked.groupBy("cn", "src", "chunk").agg(F.array_sort(F.collect_list("tgt")).alias("targets"))


def csr_blocks(placed: DataFrame, max_chunk: int = CHUNK, block_edges: int = BLOCK_EDGES) -> DataFrame:
    """(cn, block, verts, offsets, targets): arrays for sets of sources; within a block offsets start at 0.

    A node has a block for every ``block_edges`` of its edges, so that blocks stay about that large whatever the graph."""
    nodes = placed.groupBy("cn").agg(F.ceil(F.count(F.lit(1)) / block_edges).alias("blocks"))  # a row per node
    adj = build_adjacency(placed, max_chunk).join(F.broadcast(nodes), "cn")
    adj = adj.withColumn("block", F.pmod(F.xxhash64("src", "chunk"), F.col("blocks")).cast("int"))
    rows = adj.groupBy("cn", "block").agg(F.array_sort(F.collect_list(F.struct("src", "chunk", "targets"))).alias("rows"))
    ends = F.aggregate("rows", F.array(F.lit(0).cast("bigint")), lambda a, x: F.concat(a, F.array(F.element_at(a, -1) + F.size(x["targets"]))))
    verts, targets = F.transform("rows", lambda x: x["src"]), F.flatten(F.transform("rows", lambda x: x["targets"]))
    return rows.select("cn", "block", verts.alias("verts"), ends.alias("offsets"), targets.alias("targets"))


def place_and_index(edges: DataFrame, n: int, sigma: float, path: str, deg: DataFrame | None = None) -> None:
    """Partition and index phase as one job: every edge goes straight to its node's task, which sorts by source and writes the node's file.

    Sorting and writing of a node begin as its rows arrive; no table of placed edges is written in between."""
    placed = place_degree(edges, n, sigma, deg)
    own = placed.repartitionById(n, F.col("cn")).sortWithinPartitions("cn", "src", "tgt")
    own.select("src", "tgt", "heavy", "cn").write.partitionBy("cn").parquet(path)


def load_index(spark: SparkSession, path: str) -> DataFrame:
    """(src, tgt, heavy, cn) of :func:`place_and_index`; a filter on ``cn`` reads that node's file only, one on ``src`` few row groups of it."""
    return spark.read.schema("src bigint, tgt bigint, heavy boolean, cn int").parquet(path)


def csr_expand(csr: DataFrame) -> DataFrame:
    """(cn, src, tgt) back from blocks."""
    rows = csr.select("cn", "offsets", "targets", F.posexplode("verts").alias("i", "src"))
    part = F.slice("targets", (F.col("offsets")[F.col("i")] + 1).cast("int"), (F.col("offsets")[F.col("i") + 1] - F.col("offsets")[F.col("i")]).cast("int"))
    return rows.select("cn", "src", F.explode(part).alias("tgt"))


def index_size(placed: DataFrame, n_vertices: Column | int) -> DataFrame:
    """(cn, bitmap_bits, offset_cnt, target_cnt) per node."""
    pairs = placed.groupBy("cn", "src").agg(F.count(F.lit(1)).alias("m"))
    size = n_vertices if isinstance(n_vertices, Column) else F.lit(n_vertices).cast("bigint")
    return pairs.groupBy("cn").agg(F.count(F.lit(1)).alias("offset_cnt"), F.sum("m").alias("target_cnt")).withColumn("bitmap_bits", size)
