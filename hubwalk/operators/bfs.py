"""Level-synchronous breadth-first search with edges placed by source, by target, or by the degree of their source.

Light edges lie partitioned by source, heavy ones by target.  In a level the light frontier meets the light edges, whose targets
are then shuffled to their owners (forwards), while the heavy part of the frontier goes to every target partition and meets the
heavy edges where their targets live: broadcast if its counted size allows that, else as one shuffled copy for each partition.  In
neither case do edges move.  Both streams are folded to the smallest parent of each new vertex on the map side and settled by
one anti join.  What a level finds is written to the shared folder with its number of heavy and light vertices, so that
a level without one kind leaves that kind's edges alone; a lost executor repeats one level at most.

Search by source and by target are the same with one of the two edge sets empty.  The parent of a vertex is its smallest neighbour on
the level before, so all methods, node counts and partitionings give the same tree; ``parent_rule="any"`` keeps the first.

If every edge has its reverse, neighbours lie one level apart at most and only the last two levels can hold a vertex that was found
before.  Whether that holds is counted unless the caller says so; without it all levels are looked at, so that any list of
edges ends with the right tree.

After ``DEEP`` levels what is left is searched by chains (``operators/chains.py``), since paths would take a job for each of their vertices.

``indexed`` searches over the index instead of edge rows: a source's targets are lists of bounded length, so that a level's join
meets a row for each source, and heavy vertices are told by a bitmap in blocks instead of their ids."""

from __future__ import annotations

import math
from collections import deque
from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import check_args
from ..sources.files import load_layout, save_layout
from ..store import BROADCAST_ROWS, saved, saved_counts, small
from .chains import rest
from .degrees import degrees, heavy_vertices
from .index import CHUNK, bit_test, build_adjacency, heavy_bitmap
from .placement import flag_heavy

TREE = ("run", "v", "parent", "level")
METHODS = ("src", "tgt", "hybrid")
#: Levels that are searched one by one.
DEEP = 16
#: Blocks of a bitmap, four kilobytes each, that may be broadcast.
BITMAP_BLOCKS = 4096


@dataclass
class Placed:
    """Edges ready to be searched: ``light`` (src, tgt) by source, ``heavy`` (p, src, tgt) by target, and the heavy vertices.

    Without ``hubs`` all sources are of the one kind that there is.  An index has ``targets``, a list, in place of tgt, and ``bits``."""

    light: DataFrame | None
    heavy: DataFrame | None
    hubs: DataFrame | None
    n_hubs: int
    symmetric: bool
    parts: int
    bits: DataFrame | None = None
    n_bits: int = 0

    def with_kind(self, rows: DataFrame) -> DataFrame:
        """Adds ``heavy`` to rows with a column v."""
        if self.hubs is None:
            return rows.withColumn("heavy", F.lit(self.light is None))
        if self.bits is not None:
            return bit_test(F.broadcast(self.bits) if self.n_bits <= BITMAP_BLOCKS else self.bits, rows)
        hub = small(self.hubs.select(F.col("v").alias("__v")), self.n_hubs)
        return rows.join(hub, F.col("v") == F.col("__v"), "left").withColumn("heavy", F.col("__v").isNotNull()).drop("__v")

    def edges(self) -> DataFrame:
        light, heavy = (None if x is None else x.select("src", target_of(x).alias("tgt")) for x in (self.light, self.heavy))
        return heavy if light is None else light if heavy is None else light.unionByName(heavy)

    def release(self) -> None:
        for x in (self.light, self.heavy):
            if x is not None:
                x.unpersist()


def is_symmetric(edges: DataFrame) -> bool:
    """Whether every edge has its reverse as often as itself, by order-free sums of hashes: one pass, no shuffle."""
    there, back = F.xxhash64("src", "tgt"), F.xxhash64("tgt", "src")
    total = lambda h: F.sum(h.cast("decimal(38,0)"))
    mixed = lambda h: F.sum(F.xxhash64(h, F.lit(1)).cast("decimal(38,0)"))
    row = edges.agg((total(there) == total(back)).alias("a"), (mixed(there) == mixed(back)).alias("b")).first()
    return row["a"] is None or (row["a"] and row["b"])


def target_part(tgt: Column, parts: int) -> Column:
    return F.pmod(F.hash(tgt), F.lit(parts)).cast("int")


def build(edges: DataFrame, method: str = "hybrid", n: int = 8, sigma: float = 64, symmetric: bool | None = None, deg: DataFrame | None = None, layout: str | None = None, indexed: bool = False) -> Placed:
    """Partition and index phase: splits and distributes the edges once.

    They are kept in the executors' memory and disk or, with a ``layout`` name, in bucketed tables, which outlive executors."""
    check_args(n, sigma)
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    spark, edges = edges.sparkSession, edges.select("src", "tgt")
    symmetric = is_symmetric(edges) if symmetric is None else symmetric
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    sigma = {"src": math.inf, "tgt": 0}.get(method, sigma)
    hubs, n_hubs, light, heavy = None, 0, None, None
    if math.isinf(sigma):
        light = edges
    elif sigma == 0:
        heavy = edges
    else:
        deg = degrees(edges) if deg is None else deg
        hubs, n_hubs = saved(heavy_vertices(deg, sigma).select("v"), "hubs")
        hub = small(hubs.withColumnRenamed("v", "src"), n_hubs)
        light, heavy = edges.join(hub, "src", "left_anti"), edges.join(hub, "src", "left_semi")
    if heavy is not None:
        heavy = heavy.select(target_part(F.col("tgt"), parts).alias("p"), "src", "tgt")
    bits, n_bits = None, 0
    if indexed:
        if light is not None:
            light = lists(light.withColumn("p", target_part(F.col("src"), parts))).drop("p")
        if heavy is not None:
            heavy = lists(heavy)
        if hubs is not None:
            bits, n_bits = saved(heavy_bitmap(hubs.withColumn("d", F.lit(1)), 1), "bits")
    if layout:
        save_layout(light, heavy, layout, parts)
        light, heavy = load_layout(spark, layout, light is not None, heavy is not None)
        return Placed(light, heavy, hubs, n_hubs, symmetric, parts, bits, n_bits)
    keep = lambda x: x.sortWithinPartitions("src").persist(StorageLevel.MEMORY_AND_DISK)
    light = None if light is None else keep(light.repartition(parts, "src"))
    heavy = None if heavy is None else keep(heavy.repartitionById(parts, F.col("p")))
    return Placed(light, heavy, hubs, n_hubs, symmetric, parts, bits, n_bits)


def lists(edges: DataFrame) -> DataFrame:
    """(p, src, targets): each source's targets within a part, in lists of ``CHUNK`` at most."""
    return build_adjacency(edges.withColumnRenamed("p", "cn"), CHUNK).select(F.col("cn").alias("p"), "src", "targets")


def target_of(edges: DataFrame) -> Column:
    return F.explode("targets") if "targets" in edges.columns else F.col("tgt")


def expand_light(light: DataFrame, front: DataFrame, rows: int) -> DataFrame:
    """(run, v, parent) one step along edges that lie by source; a frontier too large to broadcast is shuffled to them."""
    near = small(front.select("run", F.col("v").alias("src")), rows)
    return light.join(near, "src").select("run", target_of(light).alias("v"), F.col("src").alias("parent"))


def expand_heavy(heavy: DataFrame, front: DataFrame, rows: int, parts: int, best) -> DataFrame:
    """(run, v, parent) one step along edges that lie by target, folded where they lie; beyond ``BROADCAST_ROWS`` every target
    partition gets its copy of the frontier by shuffle."""
    near = front.select("run", F.col("v").alias("src"))
    if rows <= BROADCAST_ROWS:
        met = heavy.join(F.broadcast(near), "src")
    else:
        copies = near.withColumn("p", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
        met = heavy.join(copies.repartitionById(parts, F.col("p")), ["p", "src"])
    met = met.select("p", "run", target_of(heavy).alias("v"), "src")
    return met.groupBy("p", "run", "v").agg(best("src").alias("parent")).select("run", "v", "parent")


def search(placed: Placed, roots: DataFrame, max_level: int | None = None, parent_rule: str = "min") -> DataFrame:
    """Tree (run, v, parent, level) from roots (run, v); ends when no run has a frontier left."""
    best = {"min": F.min, "any": F.first}[parent_rule]

    def settle(rows: DataFrame) -> tuple[DataFrame, int, int]:
        """Written rows with their kind, and how many there are of either: a heavy vertex has edges among the heavy ones only."""
        out, seen = saved_counts(placed.with_kind(rows), "level", light=F.count_if(~F.col("heavy")), heavy=F.count_if(F.col("heavy")))
        return out, seen["light"], seen["heavy"]

    first = roots.dropDuplicates(["run"]).select(F.col("run").cast("int").alias("run"), F.col("v").cast("bigint").alias("v"))
    front, n_light, n_heavy = settle(first.select("run", "v", F.col("v").alias("parent"), F.lit(0).alias("level")))
    levels, level = [front], 0
    while n_light + n_heavy and (max_level is None or level < max_level):
        found = []
        if placed.light is not None and n_light:
            found.append(expand_light(placed.light, front.filter("NOT heavy"), n_light))
        if placed.heavy is not None and n_heavy:
            found.append(expand_heavy(placed.heavy, front.filter("heavy"), n_heavy, placed.parts, best))
        step = found[0] if len(found) == 1 else found[0].unionByName(found[1])
        if len(found) > 1 or n_light:  # what heavy edges alone gave is folded already
            step = step.groupBy("run", "v").agg(best("parent").alias("parent"))
        seen = levels[-2:] if placed.symmetric else levels
        known = seen[0].select("run", "v")
        for x in seen[1:]:
            known = known.unionByName(x.select("run", "v"))
        level += 1
        fresh = step.join(known, ["run", "v"], "left_anti")
        front, n_light, n_heavy = settle(fresh.select("run", "v", "parent", F.lit(level).alias("level")))
        if n_light + n_heavy:
            levels.append(front)
        if n_light + n_heavy and level >= DEEP and (max_level is None or level < max_level):
            levels.append(rest(placed.edges(), front, levels, max_level))
            break
    out = levels[0].select(*TREE)
    for x in levels[1:]:
        out = out.unionByName(x.select(*TREE))
    return out


def roots_of(spark: SparkSession, roots: list[int]) -> DataFrame:
    """(run, v) of a list of root ids; runs are numbered in its order, a repeated root is a run of its own."""
    rows = spark.range(len(roots))
    return rows.select(F.col("id").cast("int").alias("run"), F.element_at(F.array(*[F.lit(r).cast("bigint") for r in roots]), F.col("id").cast("int") + 1).alias("v"))


def bfs(edges: DataFrame, root: int, method: str = "hybrid", n: int = 8, sigma: float = 64, symmetric: bool | None = None, max_level: int | None = None, parent_rule: str = "min", layout: str | None = None, indexed: bool = False) -> DataFrame:
    """Tree (v, parent, level) of the vertices reached from ``root``, which must be an endpoint of some edge."""
    spark = edges.sparkSession
    placed = build(edges, method, n, sigma, symmetric, layout=layout, indexed=indexed)
    if not edges.filter((F.col("src") == root) | (F.col("tgt") == root)).take(1):
        raise ValueError(f"no edge has the root {root}")
    out = search(placed, roots_of(spark, [root]), max_level, parent_rule)
    placed.release()
    return out.select("v", "parent", "level")


def bfs_many(edges: DataFrame, roots: DataFrame, method: str = "hybrid", n: int = 8, sigma: float = 64, symmetric: bool | None = None) -> DataFrame:
    """Trees of many roots (run, v); every level's pass over the edges serves all of them."""
    placed = build(edges, method, n, sigma, symmetric)
    out = search(placed, roots)
    placed.release()
    return out


def k_hop(edges: DataFrame, root: int, k: int, method: str = "hybrid", n: int = 8, sigma: float = 64) -> DataFrame:
    """(v, level) within k hops; deeper levels are never expanded."""
    return bfs(edges, root, method, n, sigma, max_level=k).select("v", "level")


def bfs_local(edges: DataFrame, root: int, most: int = 1_000_000) -> dict[int, tuple[int, int]]:
    """The sequential baseline on the driver, v -> (parent, level); refuses more than ``most`` edges."""
    rows = edges.select("src", "tgt").limit(most + 1).toPandas()
    if len(rows) > most:
        raise ValueError("too many edges for one machine's search")
    near: dict[int, list[int]] = {}
    for s, t in zip(rows["src"].tolist(), rows["tgt"].tolist(), strict=True):
        near.setdefault(s, []).append(t)
    tree, queue = {root: (root, 0)}, deque([root])
    while queue:
        u = queue.popleft()
        for t in near.get(u, ()):
            if t not in tree:
                tree[t] = (u, tree[u][1] + 1)
                queue.append(t)
            elif tree[t][1] == tree[u][1] + 1 and u < tree[t][0]:
                tree[t] = (u, tree[t][1])
    return tree


SQL_RECURSIVE = """
WITH RECURSIVE walk(v, level) AS (
  SELECT CAST({root} AS BIGINT), 0
  UNION ALL
  SELECT e.tgt, w.level + 1 FROM walk w JOIN {edges} e ON e.src = w.v WHERE w.level < {most}
) SELECT v, min(level) AS level FROM walk GROUP BY v"""


def sql_small(edges: DataFrame, root: int, most: int = 2) -> DataFrame:
    """The levels of a small graph in one SQL statement, for neighbourhoods of a few hops."""
    edges.select("src", "tgt").distinct().createOrReplaceTempView("hubwalk_small")
    return edges.sparkSession.sql(SQL_RECURSIVE.format(root=root, edges="hubwalk_small", most=most))


__all__ = ["BROADCAST_ROWS", "METHODS", "TREE", "Placed", "bfs", "bfs_local", "bfs_many", "build", "expand_heavy", "expand_light", "flag_heavy", "is_symmetric", "k_hop", "roots_of", "search", "sql_small"]
