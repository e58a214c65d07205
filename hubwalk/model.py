"""Edges, ids and what makes a list of edges a graph.

An edge is (src, tgt), both bigint and not null.  An undirected graph is held as both directions of every edge; parallel
edges and self-loops are allowed and counted (a pseudograph), unless a kind without them is asked for.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

SPAN = 1 << 40
KINDS = {k: i for i, k in enumerate("region nation customer order part supplier user hour page token doc vec turn source".split())}
EDGE = T.StructType([T.StructField("src", T.LongType(), False), T.StructField("tgt", T.LongType(), False)])


def vid(kind: str, key: Column) -> Column:
    """Vertex id of a table's key: kind times 2^40 plus key, so that the owner depends on the key alone if N is a power of two."""
    return F.lit(KINDS[kind] * SPAN) + key.cast("bigint")


def text_key(text: Column) -> Column:
    """40 bits of a string's md5, for string keys."""
    return F.conv(F.substring(F.md5(text), 1, 10), 16, 10).cast("bigint")


def owner(v: Column, n: int) -> Column:
    return F.pmod(v, F.lit(n)).cast("int")


def checked(edges: DataFrame) -> DataFrame:
    """Raises, when run, on an endpoint that is null."""
    bad = lambda c: F.when(F.col(c).isNull(), F.raise_error(F.lit(f"null {c}")).cast("bigint")).otherwise(F.col(c).cast("bigint"))
    return edges.select(bad("src").alias("src"), bad("tgt").alias("tgt"))


def swap(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("tgt").alias("src"), F.col("src").alias("tgt"))


def normalize(edges: DataFrame, kind: str = "pseudo", directed: bool = False, loops: str = "twice") -> DataFrame:
    """The directed copies of a list of edges.

    kind: pseudo (all as they are), multi (no self-loops), simple (neither those nor parallel edges).
    loops, of an undirected pseudograph: twice (both copies count), once, drop.  Negative ids are allowed."""
    if kind not in ("pseudo", "multi", "simple") or loops not in ("twice", "once", "drop"):
        raise ValueError(f"unknown kind {kind} or loops {loops}")
    edges = edges.select("src", "tgt")
    if kind != "pseudo" or loops == "drop":
        edges = edges.filter("src <> tgt")
    if kind == "simple":
        edges = edges.distinct() if directed else edges.select(F.least("src", "tgt").alias("src"), F.greatest("src", "tgt").alias("tgt")).distinct()
    if directed:
        return edges
    return edges.unionByName(swap(edges.filter("src <> tgt") if loops == "once" else edges))


def check_args(n: int, sigma: float | None = None) -> None:
    if n < 1:
        raise ValueError("there must be at least one node")
    if sigma is not None and sigma < 0:
        raise ValueError("the threshold must not be negative")
