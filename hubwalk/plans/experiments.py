"""The experiments: thresholds, sizes, densities, node counts and buffers in counts that SQL checks, and the same measured in time.

Counted ones are deterministic and have SQL.  Measured ones (``timed_*``) report this machine's seconds and have none; their
node count is the number of partitions that edges and frontiers are dealt to."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import normalize
from ..operators import bfs as search
from ..operators import buffers, degrees, index, meter, paths, placement
from ..store import fresh_path, saved
from . import sql as S
from . import tune
from .catalog import LIMITS, N, SIGMA, SWEEP, Run, W, _many_sql, _sweep_sql, _tune_sql, add, edges_of, listed

NODES = (4, 8, 16, 32)
DENSITIES = (8, 16, 32, 64, 128)
EIGHTHS = (1, 2, 4, 8)


def joined(frames: Iterator[DataFrame]) -> DataFrame:
    out = None
    for frame in frames:
        out = frame if out is None else out.unionByName(frame)
    return out


def union_sql(parts: Iterator[str]) -> str:
    """Statements that may have common table expressions of their own, one after another."""
    return " UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts)


class Part(Run):
    """A run over any edge list."""

    def __init__(self, undirected: DataFrame, n: int = N, sigma: float = SIGMA):
        self.edges, _ = saved(normalize(undirected), "edges")
        self.deg, self.n_vertices = saved(degrees.degrees(self.edges), "degrees")
        self.root = degrees.hub_root(self.deg)
        self.tree = search.bfs(self.edges, self.root, "hybrid", n, sigma, symmetric=True)


# --- thresholds for each node count ------------------------------------------------------------
_SWEPT = "n int, sigma bigint, fwd_raw bigint, fwd_dedup bigint, bc bigint, work bigint"


def sweep_nodes(run: Run, ns: tuple[int, ...] = NODES) -> DataFrame:
    """Messages and work by node count and threshold, from one search."""
    return joined(meter.sweep_messages(run.edges, run.tree, run.deg, n, SWEEP).withColumn("n", F.lit(n)) for n in ns)


for _g in ("supply", "commerce", "kron12"):
    _sql = union_sql(f"SELECT {n} AS n, * FROM ({_sweep_sql(_g, n, SWEEP)})" for n in NODES)
    add(f"sigma_sweep_nodes_{_g}", _SWEPT, lambda s, d, g=_g: sweep_nodes(Run(s, d, g)), _sql)


def heavy_shares(deg: DataFrame, choices: DataFrame) -> DataFrame:
    """(n, sigma, heavy_pct): what share of the vertices the chosen thresholds make heavy."""
    grid = deg.groupBy("d").agg(F.count(F.lit(1)).alias("m")).crossJoin(F.broadcast(choices.select("n", "sigma")))  # a row per node count
    share = F.round(F.sum(F.when(F.col("d") >= F.col("sigma"), F.col("m")).otherwise(0)) * 100.0 / F.sum("m"), 4)
    return grid.groupBy("n", "sigma").agg(share.alias("heavy_pct"))


def chosen(run: Run, ns: tuple[int, ...] = NODES) -> DataFrame:
    """(n, sigma): the threshold that the modelled cost chooses."""
    rows = (tune.tune_trace(run.edges, n, deg=run.deg, tree=run.tree).withColumn("n", F.lit(n)) for n in ns)
    return joined(rows).filter("chosen").select("n", "sigma")


def _heavy_at_best(s: SparkSession, d: str) -> DataFrame:
    run = Run(s, d, "commerce")
    return heavy_shares(run.deg, saved(chosen(run), "choices")[0])


_best = union_sql(f"SELECT {n} AS n, sigma FROM ({_tune_sql('commerce', n)}) WHERE chosen" for n in NODES)
add(
    "heavy_share_at_best", "n int, sigma bigint, heavy_pct double", _heavy_at_best,
    f"WITH {S.graph('commerce')}, k AS ({_best}) SELECT n, sigma, round(count(*) FILTER (d >= sigma) * 100.0 / count(*), 4) AS heavy_pct FROM d, k GROUP BY ALL",
)

# --- graphs that grow and graphs that get denser -----------------------------------------------
_EIGHTH = "('0x' || substr(md5(src || '|' || tgt), 1, 8))::BIGINT % 8"


def thinned(edges: DataFrame, eighths: int) -> DataFrame:
    """A share of an edge list by a hash of the edge: fewer edges over about the same vertices."""
    key = F.conv(F.substring(F.md5(F.concat_ws("|", "src", "tgt")), 1, 8), 16, 10).cast("bigint")
    return edges.filter(key % 8 < eighths)


def grown(edges: DataFrame, eighths: int) -> DataFrame:
    """A share of an edge list by a hash of its source: degrees stay what they are, there are fewer vertices."""
    key = F.conv(F.substring(F.md5(F.col("src").cast("string")), 1, 8), 16, 10).cast("bigint")
    return edges.filter(key % 8 < eighths)


def thinned_sql(graph: str, eighths: int) -> str:
    return f"SELECT src, tgt FROM ({S.edge_list(graph)}) WHERE {_EIGHTH} < {eighths}"


def grown_sql(graph: str, eighths: int) -> str:
    return f"SELECT src, tgt FROM ({S.edge_list(graph)}) WHERE ('0x' || substr(md5(src::VARCHAR), 1, 8))::BIGINT % 8 < {eighths}"


_TUNED = "size string, n int, sigma bigint, src bigint, tgt bigint, hybrid bigint"


def tuned_messages(run: Run, n: int, size: str) -> DataFrame:
    """One row: the threshold chosen for this graph and the messages (without repeats) of the three methods with it."""
    pick = chosen(run, (n,)).first()["sigma"]
    rows = meter.sweep_messages(run.edges, run.tree, run.deg, n, [0, pick, 1 << 40])
    count = F.col("fwd_dedup") + F.col("bc")
    of = lambda sigma, name: F.max(F.when(F.col("sigma") == sigma, count)).alias(name)
    return rows.agg(of(1 << 40, "src"), of(0, "tgt"), of(pick, "hybrid")).select(F.lit(size).alias("size"), F.lit(n).alias("n"), F.lit(pick).cast("bigint").alias("sigma"), "src", "tgt", "hybrid")


def tuned_sql(graph: str, n: int, size: str, rows: str | None = None) -> str:
    grid = [0, *tune.candidates(n), 1 << 40]
    swept, picked = _sweep_sql(graph, n, grid, rows), _tune_sql(graph, n, rows=rows)
    of = lambda sigma: f"max(fwd_dedup + bc) FILTER (w.sigma = {sigma})"
    return f"""SELECT '{size}' AS size, {n} AS n, any_value(k.sigma) AS sigma, {of(1 << 40)} AS src, {of(0)} AS tgt, {of('k.sigma')} AS hybrid
      FROM ({swept}) w, (SELECT sigma FROM ({picked}) WHERE chosen) k"""


def _kron_density(s: SparkSession, d: str, scale: int, efs: tuple[int, ...], n: int) -> DataFrame:
    return joined(tuned_messages(Run(s, d, f"kron{scale}x{ef}"), n, f"ef{ef}") for ef in efs)


for _scale, _efs, _n in ((10, DENSITIES, 8), (10, DENSITIES, 16), (11, (8, 32), 16), (12, (8, 32), 16)):
    _sql = union_sql(tuned_sql(f"kron{_scale}x{ef}", _n, f"ef{ef}") for ef in _efs)
    add(f"density_tuned_kron{_scale}_{_n}", _TUNED, lambda s, d, k=_scale, efs=_efs, n=_n: _kron_density(s, d, k, efs, n), _sql)


def _table_series(s: SparkSession, d: str, graph: str, cut: Callable[[DataFrame, int], DataFrame], n: int) -> DataFrame:
    return joined(tuned_messages(Part(cut(listed(s, d, graph), k)), n, f"{k}/8") for k in EIGHTHS)


for _name, _cut, _rows in (("density", thinned, thinned_sql), ("growth", grown, grown_sql)):
    _sql = union_sql(tuned_sql("supply", 8, f"{k}/8", _rows("supply", k)) for k in EIGHTHS)
    add(f"{_name}_tuned_supply", _TUNED, lambda s, d, cut=_cut: _table_series(s, d, "supply", cut, 8), _sql)


def _transfer(s: SparkSession, d: str) -> DataFrame:
    """The chosen threshold while the supply graph grows and its degree law stays."""
    return joined(chosen(Part(grown(listed(s, d, "supply"), k)), (8,)).withColumn("size", F.lit(f"{k}/8")) for k in EIGHTHS)


_sql = union_sql(f"SELECT '{k}/8' AS size, 8 AS n, sigma FROM ({_tune_sql('supply', 8, rows=grown_sql('supply', k))}) WHERE chosen" for k in EIGHTHS)
add("sigma_transfer_supply", "size string, n int, sigma bigint", _transfer, _sql)

_SIZES = (8, 9, 10, 11, 12)


def _size_counts(s: SparkSession, d: str) -> DataFrame:
    """Messages and work of the hybrid over graphs of twice the size each, at 32 nodes."""

    def one(scale: int) -> DataFrame:
        run = Run(s, d, f"kron{scale}", n=32)
        swept = meter.sweep_messages(run.edges, run.tree, run.deg, 32, [32])
        m = paths.component_edges(run.tree, run.deg).select("m")  # one row
        return swept.crossJoin(F.broadcast(m)).select(F.lit(scale).alias("scale"), "m", (F.col("fwd_dedup") + F.col("bc")).alias("messages"), "work")

    return joined(one(k) for k in _SIZES)


def _size_sql(scale: int) -> str:
    m = f"{W} {S.tree(f'kron{scale}')} SELECT sum(d) // 2 AS m FROM t JOIN d USING (v)"
    return f"SELECT {scale} AS scale, m, fwd_dedup + bc AS messages, work FROM ({_sweep_sql(f'kron{scale}', 32, [32])}), ({m})"


add("scaling_size_counts", "scale int, m bigint, messages bigint, work bigint", _size_counts, union_sql(_size_sql(k) for k in _SIZES))

# --- buffers for each node count ---------------------------------------------------------------
_BUFFERS = "n int, limit_bytes bigint, flushes bigint, bytes bigint, max_flush bigint"


def _buffers(s: SparkSession, d: str, graph: str) -> DataFrame:
    run = Run(s, d, graph)
    return joined(buffers.buffer_sweep(run.messages(n, SIGMA), LIMITS).withColumn("n", F.lit(n)) for n in NODES)


def _buffers_sql(graph: str, n: int) -> str:
    size = "(fwd_dedup + bc) * 16"
    return f"""{W} {S.tree(graph)}, {S.messages(n, SIGMA)}
      SELECT {n} AS n, x.lim AS limit_bytes, sum(ceil({size} / x.lim)) AS flushes, sum({size}) AS bytes, max(least({size}, x.lim)) AS max_flush
      FROM m, (SELECT unnest({LIMITS}) AS lim) x GROUP BY x.lim"""


for _g in ("commerce", "kron10", "kron12"):
    add(f"buffer_sweep_nodes_{_g}", _BUFFERS, lambda s, d, g=_g: _buffers(s, d, g), union_sql(_buffers_sql(_g, n) for n in NODES))

# --- one job for partition and index, the layout on disk ---------------------------------------


def _indexed(s: SparkSession, d: str) -> DataFrame:
    path = fresh_path(s, "index")
    index.place_and_index(edges_of(s, d, "commerce"), 8, SIGMA, path)
    return index.load_index(s, path).groupBy("cn", "heavy").agg(F.count(F.lit(1)).alias("m"), F.count_distinct("src").alias("sources"), F.min("tgt").alias("low"))


add(
    "place_and_index", "cn int, heavy boolean, m bigint, sources bigint, low bigint", _indexed,
    f"WITH {S.graph('commerce')}, {S.placed(8, SIGMA)} SELECT cn, heavy, count(*) AS m, count(DISTINCT src) AS sources, min(tgt) AS low FROM p GROUP BY ALL",
)
add(
    "bfs_layout_commerce", "v bigint, parent bigint, level int",
    lambda s, d: (lambda e: search.bfs(e, degrees.hub_root(degrees.degrees(e)), "hybrid", N, SIGMA, True, layout="hubwalk_search"))(edges_of(s, d, "commerce")),
    f"{W} {S.tree('commerce')} SELECT * FROM t",
)

for _m in search.METHODS:
    add(
        f"bfs_indexed_{_m}_commerce", "v bigint, parent bigint, level int",
        lambda s, d, m=_m: (lambda e: search.bfs(e, degrees.hub_root(degrees.degrees(e)), m, N, SIGMA, True, indexed=True))(edges_of(s, d, "commerce")),
        f"{W} {S.tree('commerce')} SELECT * FROM t",
    )

# --- sixteen roots -----------------------------------------------------------------------------


def many_runs(edges: DataFrame, deg: DataFrame, n: int = N, sigma: float = SIGMA, k: int = 16) -> DataFrame:
    """(run, reached, m, depth) of k seeded roots: vertices, undirected edges of the traversed component, deepest level."""
    trees = search.bfs_many(edges, degrees.sample_roots(deg, k), n=n, sigma=sigma, symmetric=True)
    return trees.join(deg, "v").groupBy("run").agg(F.count(F.lit(1)).alias("reached"), F.floor(F.sum("d") / 2).alias("m"), F.max("level").alias("depth"))


def _run_counts(s: SparkSession, d: str) -> DataFrame:
    edges, _ = saved(edges_of(s, d, "supply"), "edges")
    return many_runs(edges, saved(degrees.degrees(edges), "degrees")[0])


_runs_sql = f"{W} {_many_sql} SELECT run, count(*) AS reached, sum(d) // 2 AS m, max(level) AS depth FROM l JOIN d USING (v) GROUP BY run"
add("run_counts", "run int, reached bigint, m bigint, depth int", _run_counts, _runs_sql)
add(
    "median_report", "median_reached double, median_m double, median_depth double",
    lambda s, d: _run_counts(s, d).agg(*[F.percentile(c, F.lit(0.5)).alias(f"median_{c}") for c in ("reached", "m", "depth")]),
    f"SELECT median(reached) AS median_reached, median(m) AS median_m, median(depth) AS median_depth FROM ({_runs_sql})",
)

# --- measured ----------------------------------------------------------------------------------


@contextmanager
def partitions(spark: SparkSession, n: int):
    """As many shuffle partitions as nodes while the block runs."""
    key = "spark.sql.shuffle.partitions"
    before = spark.conf.get(key)
    spark.conf.set(key, str(n))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def stage_times(spark: SparkSession, since: int = -1) -> tuple[float, float, int]:
    """(communication, computation, last stage) of the stages after ``since``: seconds of shuffle reading and writing, and the rest of
    the tasks' time, from the status store of the session."""
    sc, jvm = spark.sparkContext, spark._jvm
    none = sc._gateway.new_array(jvm.double, 0)
    stages = sc._jsc.sc().statusStore().stageList(None, False, False, none, jvm.java.util.ArrayList())
    comm = total = 0.0
    last = since
    for i in range(stages.size()):
        stage = stages.apply(i)
        if stage.stageId() > since:
            comm += stage.shuffleFetchWaitTime() / 1e3 + stage.shuffleWriteTime() / 1e9
            total += stage.executorRunTime() / 1e3
            last = max(last, stage.stageId())
    return comm, max(total - comm, 0.0), last


def timed_build(edges: DataFrame, method: str, n: int, sigma: float, deg: DataFrame | None = None) -> tuple[search.Placed, float]:
    """Partition and index phase, brought to its end, and its seconds."""
    begin = time.perf_counter()
    placed = search.build(edges, method, n, sigma, symmetric=True, deg=deg)
    for part in (placed.light, placed.heavy):
        if part is not None:
            part.count()
    return placed, time.perf_counter() - begin


def timed_search(placed: search.Placed, spark: SparkSession, root: int) -> tuple[DataFrame, float]:
    """The search alone: it writes every level, so nothing is left to run when it returns."""
    begin = time.perf_counter()
    tree = search.search(placed, search.roots_of(spark, [root]))
    return tree, time.perf_counter() - begin


def measure(edges: DataFrame, deg: DataFrame, roots: list[int], n: int, sigma: float, methods: tuple[str, ...] = search.METHODS) -> list[tuple]:
    """(method, n, sigma, root, m, build_s, search_s, teps, comm_s, comp_s) for every root; m counts the traversed component's edges."""
    spark, out = edges.sparkSession, []
    edge_count: dict[int, int] = {}
    with partitions(spark, n):
        for method in methods:
            placed, built = timed_build(edges, method, n, sigma, deg)
            for root in roots:
                since = stage_times(spark)[2]
                tree, took = timed_search(placed, spark, root)
                comm, comp, _ = stage_times(spark, since)
                if root not in edge_count:
                    edge_count[root] = int(paths.component_edges(tree, deg).first()["m"])
                m = edge_count[root]
                out.append((method, n, float(sigma), root, m, built, took, m / took, comm, comp))
            placed.release()
    return out


_MEASURED = "method string, n int, sigma double, root bigint, m bigint, build_s double, search_s double, teps double, comm_s double, comp_s double"


def medians(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """(method, n, runs, build_s, search_s, teps, speedup, comm_comp): medians, and how many times the search takes the hybrid's."""
    made = spark.createDataFrame(rows, _MEASURED)
    middle = lambda c: F.percentile(c, F.lit(0.5)).alias(c)
    ratio = (F.sum("comm_s") / F.sum("comp_s")).alias("comm_comp")
    per = made.groupBy("method", "n").agg(F.count(F.lit(1)).alias("runs"), middle("build_s"), middle("search_s"), middle("teps"), ratio)
    own = F.max(F.when(F.col("method") == "hybrid", F.col("search_s"))).over(Window.partitionBy("n"))  # three rows
    return per.withColumn("speedup", F.col("search_s") / own)


def performance(spark: SparkSession, d: str, graph: str, ns: tuple[int, ...], n_roots: int) -> DataFrame:
    edges, _ = saved(edges_of(spark, d, graph), "edges")
    deg, _ = saved(degrees.degrees(edges), "degrees")
    roots = [r["v"] for r in degrees.sample_roots(deg, n_roots).collect()]  # sixteen at most
    measure(edges, deg, roots[:1], ns[0], SIGMA)  # code is compiled before anything counts
    return medians(spark, [row for n in ns for row in measure(edges, deg, roots, n, SIGMA)])


_PERF = "method string, n int, runs bigint, build_s double, search_s double, teps double, speedup double, comm_comp double"
for _g, _ns in (("supply", (4, 8)), ("commerce", (4, 8)), ("kron12", (8,))):
    add(f"timed_methods_{_g}", _PERF, lambda s, d, g=_g, ns=_ns: performance(s, d, g, ns, 3))


def _tune_measured(s: SparkSession, d: str, graph: str = "commerce", n: int = 8, n_roots: int = 3) -> DataFrame:
    """The threshold of most traversed edges a second: up from N, until ``PATIENCE`` steps brought nothing better."""
    edges, _ = saved(edges_of(s, d, graph), "edges")
    deg, _ = saved(degrees.degrees(edges), "degrees")
    roots = [r["v"] for r in degrees.sample_roots(deg, n_roots).collect()]
    measure(edges, deg, roots[:1], n, SIGMA, ("hybrid",))

    def teps(sigma: int) -> float:
        got = sorted(row[7] for row in measure(edges, deg, roots, n, sigma, ("hybrid",)))
        return got[len(got) // 2]

    rows = tune.climb(tune.candidates(n), teps)
    return s.createDataFrame(rows, "sigma bigint, teps double, chosen boolean")


add("timed_tuning", "sigma bigint, teps double, chosen boolean", _tune_measured)
