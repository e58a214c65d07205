"""All queries of the graph engine by name, each with its columns and, where SQL can say the same, its SQL."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import cost, topology
from ..model import normalize, owner
from ..operators import buffers, degrees, index, meter, paths, placement, validate
from ..operators import bfs as search
from ..sources.graphs import GRAPHS
from ..sources.kron import kron_edges, read_kron
from ..store import saved
from . import sql as S
from . import tune

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
N, SIGMA = 4, 64
SWEEP = [4, 8, 16, 32, 64, 128, 256, 512, 1024]
LIMITS = [1024, 2048, 4096, 8192, 16384, 32768, 65536]


def add(name: str, columns: str, make: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    """columns: "name type, ..."; both sides are brought to these types."""
    cols = [c.split() for c in columns.split(", ")]
    QUERIES[name] = lambda spark, d: make(spark, d).select(*[F.col(c).cast(k).alias(c) for c, k in cols])
    if sql:
        kinds = {"string": "VARCHAR"}
        ORACLE_SQL[name] = "SELECT " + ", ".join(f"CAST({c} AS {kinds.get(k, k.upper())}) AS {c}" for c, k in cols) + f" FROM ({sql}) q"


def listed(spark: SparkSession, d: str, graph: str) -> DataFrame:
    if graph.startswith("kron"):
        scale, _, ef = graph[4:].partition("x")
        return kron_edges(spark, int(scale), int(ef or 10))
    return GRAPHS[graph](spark, d)


def edges_of(spark: SparkSession, d: str, graph: str, directed: bool = False) -> DataFrame:
    return normalize(listed(spark, d, graph), directed=directed)


class Run:
    """A graph written once, its degrees, and the tree from its hub."""

    def __init__(self, spark: SparkSession, d: str, graph: str, method: str = "hybrid", n: int = N, sigma: float = SIGMA, directed: bool = False):
        self.edges, _ = saved(edges_of(spark, d, graph, directed), "edges")
        self.deg, self.n_vertices = saved(degrees.degrees(self.edges), "degrees")
        self.root = degrees.hub_root(self.deg)
        self.tree = search.bfs(self.edges, self.root, method, n, sigma, symmetric=not directed)

    def messages(self, n: int = N, sigma: float = SIGMA) -> DataFrame:
        return meter.meter_messages(self.edges, self.tree, self.deg, n, sigma)


TREE = "v bigint, parent bigint, level int"
W = "WITH RECURSIVE"

# --- framework and placement -------------------------------------------------------------------
for _g in ("supply", "commerce", "succession"):
    add(f"edges_{_g}", "src bigint, tgt bigint", lambda s, d, g=_g: listed(s, d, g), S.edge_list(_g))
for _g in ("trade", "usage", "weblinks", "threads", "vecring", "docsource"):
    add(f"edges_{_g}", "src bigint, tgt bigint", lambda s, d, g=_g: listed(s, d, g), S.edge_list(_g))
add(
    "init_parts",
    "part int, edges bigint, lowest bigint",
    lambda s, d: degrees.initial_parts(listed(s, d, "supply"), N).groupBy("part").agg(F.count(F.lit(1)).alias("edges"), F.min("src").alias("lowest")),
    f"SELECT ('0x' || substr(md5('7|' || src || '|' || tgt), 1, 8))::BIGINT % {N} AS part, count(*) AS edges, min(src) AS lowest "
    f"FROM ({S.edge_list('supply')}) GROUP BY ALL",
)
_norm = "SELECT src, tgt, count(*) AS m FROM ({}) GROUP BY ALL"
_per = lambda df: df.groupBy("src", "tgt").agg(F.count(F.lit(1)).alias("m"))
_u = S.edge_list("succession")
add(
    "norm_pseudo",
    "src bigint, tgt bigint, m bigint",
    lambda s, d: _per(edges_of(s, d, "succession")),
    _norm.format(f"SELECT src, tgt FROM ({_u}) UNION ALL SELECT tgt, src FROM ({_u})"),
)
add(
    "norm_loops_once",
    "src bigint, tgt bigint, m bigint",
    lambda s, d: _per(normalize(listed(s, d, "succession"), loops="once")),
    _norm.format(f"SELECT src, tgt FROM ({_u}) UNION ALL SELECT tgt, src FROM ({_u}) WHERE src <> tgt"),
)
add(
    "norm_multi",
    "src bigint, tgt bigint, m bigint",
    lambda s, d: _per(normalize(listed(s, d, "succession"), "multi")),
    _norm.format(f"SELECT src, tgt FROM ({_u}) WHERE src <> tgt UNION ALL SELECT tgt, src FROM ({_u}) WHERE src <> tgt"),
)
add(
    "norm_simple",
    "src bigint, tgt bigint, m bigint",
    lambda s, d: _per(normalize(listed(s, d, "succession"), "simple")),
    _norm.format(f"SELECT src, tgt FROM ({_u}) WHERE src <> tgt UNION SELECT tgt, src FROM ({_u}) WHERE src <> tgt"),
)
add("norm_directed", "src bigint, tgt bigint, m bigint", lambda s, d: _per(normalize(listed(s, d, "succession"), directed=True)), _norm.format(_u))
add("degrees", "v bigint, d bigint", lambda s, d: degrees.degrees(edges_of(s, d, "commerce")), f"WITH {S.graph('commerce')} SELECT * FROM d")
add(
    "degrees_local",
    "part int, v bigint, d bigint",
    lambda s, d: degrees.local_degrees(degrees.initial_parts(edges_of(s, d, "supply"), N)),
    f"WITH {S.graph('supply')} SELECT ('0x' || substr(md5('7|' || src || '|' || tgt), 1, 8))::BIGINT % {N} AS part, src AS v, count(*) AS d "
    f"FROM e GROUP BY ALL",
)
add(
    "degrees_two_step",
    "v bigint, d bigint",
    lambda s, d: degrees.degrees_two_step(degrees.initial_parts(edges_of(s, d, "supply"), N)),
    f"WITH {S.graph('supply')} SELECT * FROM d",
)
_STATS = "v bigint, e bigint, avg_d double, min_d bigint, max_d bigint, top_degree bigint, loop_copies bigint, parallel bigint"


def _stats_sql(g: str) -> str:
    return f"""WITH {S.graph(g)}, k AS (SELECT d, row_number() OVER (ORDER BY d DESC, v) AS k FROM d)
    SELECT (SELECT count(*) FROM d) AS v, (SELECT count(*) FROM e) AS e, (SELECT round(avg(d), 4) FROM d) AS avg_d, (SELECT min(d) FROM d) AS min_d, (SELECT max(d) FROM d) AS max_d,
      (SELECT d FROM k WHERE k.k = greatest((SELECT count(*) FROM d) * 1 // 100, 1)) AS top_degree, (SELECT count(*) FROM e WHERE src = tgt) AS loop_copies, (SELECT count(*) FROM e) - (SELECT count(*) FROM (SELECT DISTINCT src, tgt FROM e)) AS parallel"""


for _g in ("supply", "trade", "commerce", "succession", "usage", "kron10"):
    add(f"graph_stats_{_g}", _STATS, lambda s, d, g=_g: degrees.graph_stats(edges_of(s, d, g)), _stats_sql(_g))
_PLACED = "cn int, heavy boolean, m bigint, low bigint"
_sum = lambda df: df.groupBy("cn", "heavy").agg(F.count(F.lit(1)).alias("m"), F.min("src").alias("low"))
_psql = lambda rule, heavy: f"WITH {S.graph('commerce')} SELECT {rule} AS cn, {heavy} AS heavy, count(*) AS m, min(src) AS low FROM e GROUP BY ALL"
add("place_src", _PLACED, lambda s, d: _sum(placement.place_source(edges_of(s, d, "commerce"), N)), _psql(f"src % {N}", "false"))
add("place_tgt", _PLACED, lambda s, d: _sum(placement.place_target(edges_of(s, d, "commerce"), N)), _psql(f"tgt % {N}", "true"))
add(
    "place_custom",
    _PLACED,
    lambda s, d: _sum(placement.place_custom(edges_of(s, d, "commerce"), N, F.col("src") * 31 + F.col("tgt"))),
    _psql(f"(src * 31 + tgt) % {N}", "false"),
)
add(
    "place_deg",
    _PLACED,
    lambda s, d: _sum(placement.place_degree(edges_of(s, d, "commerce"), N, SIGMA)),
    f"WITH {S.graph('commerce')}, {S.placed(N, SIGMA)} SELECT cn, heavy, count(*) AS m, min(src) AS low FROM p GROUP BY ALL",
)
for _m, _s in (("src", math.inf), ("tgt", 0), ("deg", SIGMA)):
    _p = S.placed(8, 1 << 62 if _s == math.inf else _s)
    add(
        f"node_load_{_m}",
        "cn int, edges bigint, vertices bigint, over_mean double",
        lambda s, d, x=_s: placement.node_load(placement.place_degree(edges_of(s, d, "commerce"), 8, x), 8),
        f"WITH {S.graph('commerce')}, {_p} "
        f"SELECT x.r AS cn, count(p.src) AS edges, count(DISTINCT p.src) AS vertices, round(count(p.src) * 8 / (SELECT count(*) "
        f"FROM p), 4) AS over_mean FROM range(8) x(r) LEFT JOIN p ON p.cn = x.r GROUP BY x.r",
    )
    add(
        f"balance_{_m}",
        "max_over_mean double",
        lambda s, d, x=_s: placement.balance(placement.node_load(placement.place_degree(edges_of(s, d, "supply"), 8, x), 8)),
        f"WITH {S.graph('supply')}, {_p}, c AS (SELECT x.r, count(p.src) AS n FROM range(8) x(r) LEFT JOIN p ON p.cn = x.r GROUP BY x.r) "
        f"SELECT round(max(n) / avg(n), 4) AS max_over_mean FROM c",
    )
add(
    "exchange_matrix",
    "sender int, receiver int, edges bigint",
    lambda s, d: placement.exchange_matrix(degrees.initial_parts(edges_of(s, d, "supply"), N), N, F.col("src")),
    f"WITH {S.graph('supply')} "
    f"SELECT ('0x' || substr(md5('7|' || src || '|' || tgt), 1, 8))::BIGINT % {N} AS sender, src % {N} AS receiver, count(*) AS edges FROM e "
    f"GROUP BY ALL",
)

# --- index -------------------------------------------------------------------------------------
_heavy = f"WITH {S.graph('commerce')} "
add(
    "heavy_set",
    "v bigint, d bigint",
    lambda s, d: degrees.heavy_vertices(degrees.degrees(edges_of(s, d, "commerce")), SIGMA),
    _heavy + f"SELECT v, d FROM d WHERE d >= {SIGMA}",
)
add(
    "heavy_count",
    "ones bigint",
    lambda s, d: index.heavy_bitmap(degrees.degrees(edges_of(s, d, "commerce")), SIGMA).agg(F.sum("ones").alias("ones")),
    _heavy + f"SELECT count(*) AS ones FROM d WHERE d >= {SIGMA}",
)
add(
    "heavy_share",
    "sigma bigint, heavy_pct double",
    lambda s, d: degrees.split_sizes(degrees.degrees(edges_of(s, d, "commerce")), [SIGMA]),
    _heavy + f"SELECT {SIGMA} AS sigma, round(count(*) FILTER (d >= {SIGMA}) * 100.0 / count(*), 4) AS heavy_pct FROM d",
)


def _bits(s: SparkSession, d: str) -> DataFrame:
    deg, _ = saved(degrees.degrees(edges_of(s, d, "commerce")), "degrees")
    return index.bit_test(index.heavy_bitmap(deg, SIGMA), deg.select("v"))


add("bit_test", "v bigint, heavy boolean", _bits, _heavy + f"SELECT v, d >= {SIGMA} AS heavy FROM d")
_dplaced = lambda s, d, g="supply": placement.place_degree(edges_of(s, d, g), N, SIGMA)
_dsql = f"WITH {S.graph('supply')}, {S.placed(N, SIGMA)} "
_off = "SELECT cn, src AS v, sum(count(*)) OVER (PARTITION BY cn ORDER BY src) - count(*) AS \"offset\", count(*) AS degree FROM p GROUP BY cn, src"
add("csr_offsets", "cn int, v bigint, offset bigint, degree bigint", lambda s, d: index.csr_offsets(_dplaced(s, d)), _dsql + _off)
ORACLE_SQL["csr_offsets"] = ORACLE_SQL["csr_offsets"].replace("CAST(offset AS BIGINT) AS offset", 'CAST("offset" AS BIGINT) AS "offset"')
add(
    "csr_edges",
    "cn int, pos bigint, src bigint, tgt bigint",
    lambda s, d: index.csr_edges(_dplaced(s, d)),
    _dsql + "SELECT cn, row_number() OVER (PARTITION BY cn ORDER BY src, tgt) - 1 AS pos, src, tgt FROM p",
)
add(
    "csr_lookup",
    "cn int, src bigint, m bigint",
    lambda s, d: index.csr_expand(index.csr_blocks(_dplaced(s, d))).groupBy("cn", "src").agg(F.count(F.lit(1)).alias("m")),
    _dsql + "SELECT cn, src, count(*) AS m FROM p GROUP BY ALL",
)
add(
    "adjacency",
    "cn int, src bigint, chunk int, targets string",
    lambda s, d: index.build_adjacency(_dplaced(s, d), 256).withColumn("targets", F.array_join("targets", " ")),
    _dsql + "SELECT cn, src, chunk, string_agg(tgt::VARCHAR, ' ' ORDER BY tgt) AS targets FROM (SELECT cn, src, tgt, (row_number() OVER (PARTITION BY cn, src ORDER BY tgt) - 1) // 256 AS chunk FROM p) GROUP BY ALL",
)


def _isize(s: SparkSession, d: str) -> DataFrame:
    edges, _ = saved(edges_of(s, d, "supply"), "edges")
    deg, n = saved(degrees.degrees(edges), "degrees")
    return index.index_size(placement.place_degree(edges, N, SIGMA, deg), n)


add(
    "index_size",
    "cn int, bitmap_bits bigint, offset_cnt bigint, target_cnt bigint",
    _isize,
    _dsql + "SELECT cn, (SELECT count(*) FROM d) AS bitmap_bits, count(DISTINCT src) AS offset_cnt, count(*) AS target_cnt FROM p GROUP BY cn",
)
for _m, _s in (("src", math.inf), ("tgt", 0), ("deg", SIGMA)):
    add(
        f"longest_list_{_m}",
        "cn int, longest bigint",
        lambda s, d, x=_s: placement.longest_list(placement.place_degree(edges_of(s, d, "commerce"), 16, x)),
        f"WITH {S.graph('commerce')}, {S.placed(16, 1 << 62 if _s == math.inf else _s)} SELECT cn, max(m) AS longest "
        f"FROM (SELECT cn, src, count(*) AS m FROM p GROUP BY ALL) GROUP BY cn",
    )

# --- search ------------------------------------------------------------------------------------
_METHOD = {"src": "src", "tgt": "tgt", "hyb": "hybrid"}
for _g, _ms in (("supply", ("src", "tgt", "hyb")), ("trade", ("src", "tgt", "hyb")), ("commerce", ("src", "tgt", "hyb")), ("succession", ("src", "tgt", "hyb")), ("kron10", ("src", "tgt", "hyb")), ("usage", ("hyb",)), ("weblinks", ("hyb",)), ("threads", ("hyb",)), ("docsource", ("hyb",)), ("vecring", ("hyb",))):
    for _m in _ms:
        add(f"bfs_{_m}_{_g}", TREE, lambda s, d, g=_g, m=_METHOD[_m]: Run(s, d, g, m).tree, f"{W} {S.tree(_g)} SELECT * FROM t")
add(
    "bfs_directed_succession",
    TREE,
    lambda s, d: Run(s, d, "succession", directed=True).tree,
    f"{W} {S.tree('succession', directed=True)} SELECT * FROM t",
)


def _special(s: SparkSession, d: str) -> DataFrame:
    run = Run(s, d, "supply")
    out = None
    for name, sigma, method in (("none_heavy", 1 << 40, "src"), ("all_heavy", 1, "tgt")):
        a = search.bfs(run.edges, run.root, "hybrid", N, sigma, True)
        b = search.bfs(run.edges, run.root, method, N, symmetric=True)
        same = a.exceptAll(b).union(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("tree_diff"))
        m = meter.totals(run.messages(N, sigma))
        row = m.crossJoin(F.broadcast(same)).withColumn("case", F.lit(name))  # one row each
        out = row if out is None else out.unionByName(row)
    return out.withColumnRenamed("case", "kind")


_ms = lambda sg: f"SELECT coalesce(sum(fwd_raw), 0)::BIGINT AS fwd_raw, coalesce(sum(fwd_dedup), 0)::BIGINT AS fwd_dedup, coalesce(sum(bc), 0)::BIGINT AS bc FROM ({W} {S.tree('supply')}, {S.messages(N, sg)} SELECT * FROM m)"
add(
    "special_case_check",
    "kind string, tree_diff bigint, fwd_raw bigint, fwd_dedup bigint, bc bigint",
    _special,
    f"SELECT 'none_heavy' AS kind, 0 AS tree_diff, * FROM ({_ms(math.inf)}) UNION ALL SELECT 'all_heavy', 0, * FROM ({_ms(0)})",
)
add(
    "bfs_any_parent",
    "v bigint, level int",
    lambda s, d: (lambda e: search.bfs(e, degrees.hub_root(degrees.degrees(e)), parent_rule="any"))(edges_of(s, d, "commerce")).select("v", "level"),
    f"{W} {S.tree('commerce')} SELECT v, level FROM t",
)
_roots = "SELECT (row_number() OVER (ORDER BY md5('1|' || v), v) - 1) AS run, v FROM d ORDER BY run LIMIT 16"
add(
    "sample_roots",
    "run int, v bigint",
    lambda s, d: degrees.sample_roots(degrees.degrees(edges_of(s, d, "commerce"))),
    f"WITH {S.graph('commerce')} {_roots}",
)


def _many(s: SparkSession, d: str, g: str = "supply", k: int = 16) -> tuple[DataFrame, DataFrame, DataFrame]:
    edges, _ = saved(edges_of(s, d, g), "edges")
    deg, _ = saved(degrees.degrees(edges), "degrees")
    return edges, deg, search.bfs_many(edges, degrees.sample_roots(deg, k), n=N, sigma=SIGMA, symmetric=True)


_many_sql = f"""{S.graph('supply')}, r AS MATERIALIZED ({_roots}),
  b(run, v, level) USING KEY (run, v) AS (SELECT run, v, 0 FROM r UNION SELECT b.run, e.tgt, (min(b.level) + 1)::INT FROM b JOIN e ON e.src = b.v LEFT JOIN recurring.b k ON k.v = e.tgt AND k.run = b.run WHERE k.v IS NULL GROUP BY b.run, e.tgt),
  l AS MATERIALIZED (SELECT run, v, level FROM b)"""
add(
    "bfs_many",
    "run int, level int, cnt bigint, parents bigint",
    lambda s, d: _many(s, d)[2].groupBy("run", "level").agg(F.count(F.lit(1)).alias("cnt"), F.sum("parent").alias("parents")),
    f"""{W} {_many_sql}, t AS (SELECT run, v, v AS parent, 0 AS level FROM r UNION ALL SELECT l.run, e.tgt, min(e.src), l.level FROM e JOIN l ON l.v = e.tgt JOIN l p ON p.run = l.run AND p.v = e.src AND p.level = l.level - 1 GROUP BY l.run, e.tgt, l.level)
    SELECT run, level, count(*) AS cnt, sum(parent) AS parents FROM t GROUP BY ALL""",
)
add(
    "median_levels",
    "median_depth double, median_reached double",
    lambda s, d: _many(s, d)[2].groupBy("run").agg(F.max("level").alias("depth"), F.count(F.lit(1)).alias("reached")).agg(F.percentile("depth", F.lit(0.5)).alias("median_depth"), F.percentile("reached", F.lit(0.5)).alias("median_reached")),
    f"{W} {_many_sql}, k AS (SELECT run, max(level) AS depth, count(*) AS reached FROM l GROUP BY run) "
    f"SELECT median(depth) AS median_depth, median(reached) AS median_reached FROM k",
)
add(
    "reachability",
    "v bigint, reachable boolean",
    lambda s, d: (lambda r: paths.reachable(r.tree, r.deg))(Run(s, d, "threads")),
    f"{W} {S.tree('threads')} SELECT d.v, t.v IS NOT NULL AS reachable FROM d LEFT JOIN t USING (v)",
)


def _path(s: SparkSession, d: str) -> DataFrame:
    run = Run(s, d, "trade")
    deepest = run.tree.orderBy(F.col("level").desc(), "v").first()["v"]
    return paths.path_to(run.tree, deepest)


add(
    "shortest_path",
    "pos int, v bigint",
    _path,
    f"""{W} {S.tree('trade')}, w(v, level) AS (SELECT v, level FROM (SELECT v, level FROM t ORDER BY level DESC, v LIMIT 1) UNION ALL SELECT t.parent, w.level - 1 FROM w JOIN t USING (v) WHERE w.level > 0) SELECT level AS pos, v FROM w""",
)
add(
    "path_lengths",
    "target bigint, length int, path string",
    lambda s, d: (lambda r: paths.paths_to(r.tree, r.tree.select("v")).withColumn("path", F.array_join("path", " ")))(Run(s, d, "commerce")),
    f"""{W} {S.tree('commerce')}, w(target, v, level, path) AS (SELECT v, v, level, v::VARCHAR FROM t UNION ALL SELECT w.target, t.parent, w.level - 1, t.parent || ' ' || w.path FROM w JOIN t USING (v) WHERE w.level > 0)
    SELECT w.target, t.level AS length, w.path FROM w JOIN t ON t.v = w.target WHERE w.level = 0""",
)
for _k in (1, 2, 3):
    add(
        f"k_hop_{_k}",
        "v bigint, level int",
        lambda s, d, k=_k: (lambda e: search.k_hop(e, degrees.hub_root(degrees.degrees(e)), k))(edges_of(s, d, "trade")),
        f"{W} {S.tree('trade', most=_k)} SELECT v, level FROM t",
    )
add(
    "sql_bfs_small",
    "v bigint, level int",
    lambda s, d: (lambda e: search.sql_small(e, degrees.hub_root(degrees.degrees(e)), 2))(edges_of(s, d, "trade")),
    f"{W} {S.tree('trade', most=2)} SELECT v, level FROM t",
)
for _g in ("supply", "trade", "commerce", "vecring"):
    add(
        f"level_profile_{_g}",
        "level int, cnt bigint",
        lambda s, d, g=_g: paths.level_profile(Run(s, d, g).tree),
        f"{W} {S.tree(_g)} SELECT level, count(*) AS cnt FROM t GROUP BY level",
    )
add(
    "component_edges",
    "reached bigint, m bigint, depth int",
    lambda s, d: (lambda r: paths.component_edges(r.tree, r.deg))(Run(s, d, "threads")),
    f"{W} {S.tree('threads')} SELECT count(*) AS reached, sum(d) // 2 AS m, max(level) AS depth FROM t JOIN d USING (v)",
)
for _g in ("supply", "commerce", "succession", "threads", "kron10"):
    add(
        f"validate_{_g}",
        "rule string, violations bigint",
        lambda s, d, g=_g: (lambda r: validate.validate_tree(r.edges, r.tree, r.root))(Run(s, d, g)),
        "SELECT unnest(['root', 'parent_level', 'tree_edge', 'span', 'component']) AS rule, 0 AS violations",
    )

# --- measures ----------------------------------------------------------------------------------
_MSG = "level int, sender int, receiver int, fwd_raw bigint, fwd_dedup bigint, bc bigint"
for _m, _s in (("src", math.inf), ("tgt", 0), ("hyb", SIGMA)):
    add(
        f"messages_{_m}",
        _MSG,
        lambda s, d, x=_s: Run(s, d, "commerce").messages(N, x),
        f"{W} {S.tree('commerce')}, {S.messages(N, _s)} SELECT * FROM m",
    )
    add(
        f"message_bytes_{_m}",
        "node int, bytes bigint",
        lambda s, d, x=_s: meter.message_bytes(Run(s, d, "commerce").messages(8, x), 8),
        f"{W} {S.tree('commerce')}, {S.messages(8, _s)} SELECT x.r AS node, coalesce(sum(fwd_dedup + bc), 0) * 16 AS bytes FROM range(8) x(r) "
        f"LEFT JOIN m ON m.sender = x.r GROUP BY x.r",
    )
    _sg = 1 << 62 if _s == math.inf else _s
    add(
        f"work_per_node_{_m}",
        "node int, vertices bigint, edges bigint",
        lambda s, d, x=_s: (lambda r: meter.meter_work(r.edges, r.tree, r.deg, N, x))(Run(s, d, "commerce")),
        f"""{W} {S.tree('commerce')}, f AS (SELECT v, d FROM t JOIN d USING (v)), a AS (SELECT x.r AS node, count(*) AS vertices FROM f, range({N}) x(r) WHERE d >= {_sg} OR v % {N} = x.r GROUP BY x.r),
        c AS (SELECT CASE WHEN f.d >= {_sg} THEN e.tgt % {N} ELSE e.src % {N} END AS node, count(*) AS edges FROM e JOIN f ON f.v = e.src GROUP BY 1) SELECT x.r AS node, coalesce(vertices, 0) AS vertices, coalesce(edges, 0) AS edges FROM range({N}) x(r) LEFT JOIN a ON a.node = x.r LEFT JOIN c ON c.node = x.r""",
    )
    add(
        f"imbalance_{_m}",
        "level int, max_mean double",
        lambda s, d, x=_s: meter.imbalance(Run(s, d, "supply").messages(16, x), 16),
        f"{W} {S.tree('supply')}, {S.messages(16, _s)}, k AS (SELECT level, sender, sum(fwd_dedup + bc) AS m FROM m GROUP BY ALL) "
        f"SELECT level, round(max(m) * 16 / sum(m), 4) AS max_mean FROM k GROUP BY level",
    )
_MODEL = "method string, n int, sigma bigint, m1 double, c1 double, c2 double, m3 double, c3 double"


def _model_sql(g: str, n: int, sigma: int) -> str:
    part = lambda m, s, x: f"SELECT '{m}' AS method, {x} AS sigma, v_l::DOUBLE AS v_l, v_g::DOUBLE AS v_g, e_l::DOUBLE AS e_l, e_g::DOUBLE AS e_g FROM z WHERE sigma = {s}"
    none = 1 << 62
    f = f"({n - 1} / {n * n}.0)"
    return f"""WITH {S.graph(g)}, {S.split([none, 0, sigma])}, k AS ({part('src', none, 'NULL')} UNION ALL {part('tgt', 0, 'NULL')} UNION ALL {part('hybrid', sigma, sigma)})
    SELECT method, {n} AS n, sigma, round({f} * (e_l + e_g) + CASE method WHEN 'hybrid' THEN (v_l + v_g) / {n} ELSE 0 END, 4) AS m1, round((e_l + e_g) / {n}, 4) AS c1,
      round(CASE method WHEN 'src' THEN (v_l + v_g + e_l + e_g) / {n} ELSE v_l + v_g + (e_l + e_g) / {n} END, 4) AS c2, round({f} * e_l + {n - 1} / {n}.0 * v_g, 4) AS m3, round((v_l + e_l) / {n} + v_g + e_g / {n}, 4) AS c3 FROM k"""


for _g in ("supply", "commerce"):
    add(f"cost_model_{_g}", _MODEL, lambda s, d, g=_g: cost.cost_model(degrees.degrees(edges_of(s, d, g)), N, SIGMA), _model_sql(_g, N, SIGMA))
add(
    "split_sizes",
    "sigma bigint, v_l bigint, v_g bigint, e_l bigint, e_g bigint, heavy_pct double",
    lambda s, d: degrees.split_sizes(degrees.degrees(edges_of(s, d, "commerce")), SWEEP),
    f"WITH {S.graph('commerce')}, {S.split(SWEEP)} SELECT *, round(v_g * 100.0 / (v_l + v_g), 4) AS heavy_pct FROM z",
)
add(
    "breakeven",
    "v bigint, d bigint, fwd_cost double, bc_cost int, gap double, local_work double, spread_work double",
    lambda s, d: cost.vertex_breakeven(degrees.degrees(edges_of(s, d, "supply")), N),
    f"WITH {S.graph('supply')} "
    f"SELECT v, d, round(d * {N - 1} / {N}, 4) AS fwd_cost, {N - 1} AS bc_cost, round((d - {N}) * {N - 1} / {N}, 4) AS gap, 1.0 + d AS local_work, {N} + d AS spread_work "
    f"FROM d",
)
add(
    "bound_check",
    "n int, m3_hyb double, m3_src double, m3_tgt double, ok boolean",
    lambda s, d: cost.bound_check(degrees.degrees(edges_of(s, d, "commerce")), 16),
    f"WITH {S.graph('commerce')}, {S.split([16])}, k "
    f"AS (SELECT 15 / 256.0 * e_l + 15 / 16.0 * v_g AS h, 15 / 256.0 * (e_l + e_g) AS s, 15 / 16.0 * (v_l + v_g) AS t FROM z) "
    f"SELECT 16 AS n, round(h, 4) AS m3_hyb, round(s, 4) AS m3_src, round(t, 4) AS m3_tgt, h <= s AND h <= t AS ok FROM k",
)
add(
    "cc_model",
    "sigma bigint, comm double, cmpt double, ratio double",
    lambda s, d: cost.model_sweep(degrees.degrees(edges_of(s, d, "commerce")), 16, SWEEP),
    f"WITH {S.graph('commerce')}, {S.split(SWEEP)}, k "
    f"AS (SELECT sigma, 15 / 16.0 * e_l / 16 + 15 * v_g / 16.0 AS a, (v_l + e_l) / 16.0 + v_g + e_g / 16.0 AS b FROM z) "
    f"SELECT sigma, round(a, 4) AS comm, round(b, 4) AS cmpt, round(a / b, 6) AS ratio FROM k",
)
add(
    "teps_edges",
    "reached bigint, m bigint, depth int",
    lambda s, d: (lambda r: paths.component_edges(r.tree, r.deg))(Run(s, d, "commerce")),
    f"{W} {S.tree('commerce')} SELECT count(*) AS reached, sum(d) // 2 AS m, max(level) AS depth FROM t JOIN d USING (v)",
)


def _median_messages(s: SparkSession, d: str) -> DataFrame:
    edges, deg, trees = _many(s, d)
    ends = trees.join(deg, "v").select("run", F.col("v").alias("src"), "level", "d")
    light = edges.join(ends, "src").filter(F.col("d") < SIGMA).filter(owner(F.col("src"), N) != owner(F.col("tgt"), N))
    fwd = light.groupBy("run", "level", owner(F.col("src"), N).alias("sender"), "tgt").agg(F.count(F.lit(1)).alias("m")).groupBy("run").agg(F.count(F.lit(1)).alias("fwd"))
    bc = ends.filter(F.col("d") >= SIGMA).groupBy("run").agg((F.count(F.lit(1)) * (N - 1)).alias("bc"))
    per = fwd.join(bc, "run", "full_outer").select((F.coalesce("fwd", F.lit(0)) + F.coalesce("bc", F.lit(0))).alias("m"))
    return per.agg(F.percentile("m", F.lit(0.5)).alias("median_messages"))


add(
    "median_messages",
    "median_messages double",
    _median_messages,
    f"""{W} {_many_sql}, f AS (SELECT run, count(*) AS fwd FROM (SELECT DISTINCT l.run, l.level, e.src % {N}, e.tgt FROM e JOIN l ON l.v = e.src JOIN d ON d.v = e.src WHERE d.d < {SIGMA} AND e.src % {N} <> e.tgt % {N}) GROUP BY run),
  g AS (SELECT run, count(*) * {N - 1} AS bc FROM l JOIN d USING (v) WHERE d >= {SIGMA} GROUP BY run) SELECT median(coalesce(fwd, 0) + coalesce(bc, 0)) AS median_messages FROM r LEFT JOIN f USING (run) LEFT JOIN g USING (run)""",
)

# --- tuning ------------------------------------------------------------------------------------
def _sweep_sql(g: str, n: int, sigmas: list[int], rows: str | None = None) -> str:
    return f"""{W} {S.tree(g, rows=rows)}, {S.messages(n, 1 << 62)}, x AS (SELECT unnest({sigmas})::BIGINT AS sigma), a AS (SELECT sigma, count(*) AS fwd_raw, count(DISTINCT (level, sender, tgt)) AS fwd_dedup FROM st, x WHERE sender <> receiver AND d < sigma GROUP BY sigma),
    c AS (SELECT sigma, count(*) FILTER (d >= sigma) * {n - 1} AS bc, sum(CASE WHEN d >= sigma THEN {n} ELSE 1 END + d) AS work FROM t JOIN d USING (v), x GROUP BY sigma)
    SELECT sigma, coalesce(fwd_raw, 0)::BIGINT AS fwd_raw, coalesce(fwd_dedup, 0)::BIGINT AS fwd_dedup, bc::BIGINT AS bc, work::BIGINT AS work FROM c LEFT JOIN a USING (sigma)"""


_SW = "sigma bigint, fwd_raw bigint, fwd_dedup bigint, bc bigint, work bigint"
for _g in ("supply", "commerce", "kron10"):
    for _n in (4, 16):
        add(
            f"sigma_sweep_{_g}_{_n}",
            _SW,
            lambda s, d, g=_g, n=_n: (lambda r: meter.sweep_messages(r.edges, r.tree, r.deg, n, SWEEP))(Run(s, d, g)),
            _sweep_sql(_g, _n, SWEEP),
        )
_TUNE = "sigma bigint, messages bigint, work bigint, score double, tried boolean, chosen boolean"


def _tune_sql(g: str, n: int, extra: str = "", rows: str | None = None) -> str:
    return f"""SELECT sigma, messages, work, score, tried, sigma = first_value(sigma) OVER (ORDER BY NOT tried, score, sigma) AS chosen{extra} FROM (
      SELECT *, coalesce(max(CASE WHEN step - best_at >= {tune.PATIENCE} THEN 1 ELSE 0 END) OVER (ORDER BY sigma ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) = 0 AS tried FROM (
        SELECT *, max(CASE WHEN score = best THEN step END) OVER (ORDER BY sigma) AS best_at FROM (
          SELECT *, row_number() OVER (ORDER BY sigma) AS step, min(score) OVER (ORDER BY sigma) AS best FROM (
            SELECT sigma, fwd_dedup + bc AS messages, work, round(fwd_dedup + bc + {tune.LAMBDA} * work, 4) AS score FROM ({_sweep_sql(g, n, tune.candidates(n), rows)})))))"""


def _traced(s: SparkSession, d: str, g: str, ns: tuple[int, ...]) -> DataFrame:
    run, out = Run(s, d, g), None
    for n in ns:
        rows = tune.tune_trace(run.edges, n, deg=run.deg, tree=run.tree).withColumn("n", F.lit(n))
        out = rows if out is None else out.unionByName(rows)
    return out


for _g in ("supply", "commerce", "kron10"):
    add(f"tune_trace_{_g}", _TUNE, lambda s, d, g=_g: _traced(s, d, g, (8,)), _tune_sql(_g, 8))
_NS = (4, 8, 16, 32)
_choice = lambda g: " UNION ALL ".join(f"SELECT {n} AS n, sigma FROM ({_tune_sql(g, n)}) WHERE chosen" for n in _NS)
add("tune_choice", "n int, sigma bigint", lambda s, d: _traced(s, d, "commerce", _NS).filter("chosen"), _choice("commerce"))
add(
    "sigma_rule_fit",
    "factor double",
    lambda s, d: tune.fit_sigma_rule(_traced(s, d, "commerce", _NS).filter("chosen")),
    f"SELECT round(sum(n * sigma) / sum(n * n), 4) AS factor FROM ({_choice('commerce')})",
)
add(
    "sigma_transfer",
    "graph string, n int, sigma bigint",
    lambda s, d: _traced(s, d, "kron10", (8,)).filter("chosen").withColumn("graph", F.lit("kron10")).unionByName(_traced(s, d, "kron11", (8,)).filter("chosen").withColumn("graph", F.lit("kron11"))),
    f"SELECT 'kron10' AS graph, 8 AS n, sigma FROM ({_tune_sql('kron10', 8)}) WHERE chosen UNION ALL SELECT 'kron11', 8, sigma "
    f"FROM ({_tune_sql('kron11', 8)}) WHERE chosen",
)
for _by, _rule in (("source", "h(src)"), ("vertex", "h(src) AND h(tgt)"), ("edge", "h(least(src, tgt) || '|' || greatest(src, tgt))")):
    _cond = _rule
    for _x in ("src", "tgt"):
        _cond = _cond.replace(f"h({_x})", f"('0x' || substr(md5({_x}::VARCHAR), 1, 8))::BIGINT % 4 < 1")
    _cond = _cond.replace("h(least(src, tgt) || '|' || greatest(src, tgt))", "('0x' || substr(md5(least(src, tgt) || '|' || greatest(src, tgt)), 1, 8))::BIGINT % 4 < 1")
    add(
        f"tuning_sample_{_by}",
        "src bigint, m bigint",
        lambda s, d, by=_by: tune.tuning_graph(edges_of(s, d, "supply"), 1, 4, by).groupBy("src").agg(F.count(F.lit(1)).alias("m")),
        f"WITH {S.graph('supply')} SELECT src, count(*) AS m FROM e WHERE {_cond} GROUP BY src",
    )


def _linearity(s: SparkSession, d: str) -> DataFrame:
    out = None
    for scale in (9, 10, 11):
        rows = cost.model_sweep(degrees.degrees(edges_of(s, d, f"kron{scale}")), 8, [SIGMA]).withColumn("scale", F.lit(scale))
        out = rows if out is None else out.unionByName(rows)
    return out


add(
    "linearity",
    "scale int, comm double, cmpt double, ratio double",
    _linearity,
    " UNION ALL ".join(f"SELECT {k} AS scale, round(a, 4) AS comm, round(b, 4) AS cmpt, round(a / b, 6) AS ratio FROM (WITH {S.graph(f'kron{k}')}, {S.split([SIGMA])} SELECT 7 / 8.0 * e_l / 8 + 7 * v_g / 8.0 AS a, (v_l + e_l) / 8.0 + v_g + e_g / 8.0 AS b FROM z)" for k in (9, 10, 11)),
)
add(
    "cc_ratio",
    "sigma bigint, messages bigint, work bigint, ratio double",
    lambda s, d: (lambda r: meter.sweep_messages(r.edges, r.tree, r.deg, 16, SWEEP))(Run(s, d, "commerce")).select("sigma", (F.col("fwd_dedup") + F.col("bc")).alias("messages"), "work", F.round((F.col("fwd_dedup") + F.col("bc")) / F.col("work"), 6).alias("ratio")),
    f"SELECT sigma, fwd_dedup + bc AS messages, work, round((fwd_dedup + bc) / work, 6) AS ratio FROM ({_sweep_sql('commerce', 16, SWEEP)})",
)

# --- buffers and network -----------------------------------------------------------------------
_m8 = f"{W} {S.tree('commerce')}, {S.messages(8, SIGMA)} "
_run8 = lambda s, d: (lambda r: (r, r.messages(8, SIGMA)))(Run(s, d, "commerce"))
_room = "(((SELECT count(*) FROM d) + 7) // 8 * 16)"
add(
    "buffers_fixed",
    "level int, flushes bigint, bytes bigint, padded_bytes bigint",
    lambda s, d: (lambda r, m: buffers.buffers_fixed(m, r.n_vertices, 8))(*_run8(s, d)),
    _m8 + f"SELECT level, count(*) AS flushes, sum(fwd_dedup + bc) * 16 AS bytes, sum(greatest(ceil((fwd_dedup + bc) * 16 / {_room}), 1) * {_room}) AS padded_bytes FROM m WHERE fwd_dedup + bc > 0 GROUP BY level",
)
for _x, _kw, _a, _b in (("flex", {}, "ceil((fwd_dedup + bc) / 256)", "least(fwd_dedup + bc, 256)"), ("raw", {"dedup": False}, "ceil((fwd_raw + bc) / 256)", "least(fwd_raw + bc, 256)"), ("separate", {"shared": False}, "ceil(fwd_dedup / 256) + ceil(bc / 256)", "least(greatest(fwd_dedup, bc), 256)")):
    add(
        f"buffers_{_x}",
        "level int, flushes bigint, bytes bigint, max_flush bigint",
        lambda s, d, kw=_kw: buffers.buffers_flex(_run8(s, d)[1], **kw),
        _m8 + f"SELECT level, sum({_a}) AS flushes, sum({'fwd_raw' if _x == 'raw' else 'fwd_dedup'} + bc) * 16 AS bytes, max({_b}) * 16 AS max_flush FROM m GROUP BY level",
    )
add(
    "dup_bound",
    "level int, largest bigint, bound bigint, ok boolean",
    lambda s, d: (lambda r, m: buffers.dup_bound(m, r.n_vertices, 8))(*_run8(s, d)),
    _m8 + f"SELECT level, max(fwd_dedup) AS largest, {_room} // 16 AS bound, max(fwd_dedup) <= {_room} // 16 AS ok FROM m GROUP BY level",
)
for _l in (1024, 4096, 16384):
    add(
        f"first_flush_{_l}",
        "level int, sender int, first_pos bigint, scanned bigint",
        lambda s, d, x=_l: (lambda r: buffers.first_flush(r.edges, r.tree, 8, x))(Run(s, d, "commerce")),
        f"""{W} {S.tree('commerce')}, q AS (SELECT t.level, e.src % 8 AS sender, e.tgt % 8 AS receiver, e.tgt, row_number() OVER (PARTITION BY t.level, e.src % 8 ORDER BY e.src, e.tgt) AS pos FROM e JOIN t ON t.v = e.src),
        f AS (SELECT level, sender, receiver, tgt, min(pos) AS pos FROM q WHERE sender <> receiver GROUP BY ALL), k AS (SELECT level, sender, pos, row_number() OVER (PARTITION BY level, sender, receiver ORDER BY pos) AS k FROM f),
        g AS (SELECT level, sender, min(pos) AS full_ FROM k WHERE k = {_l // 16} GROUP BY ALL), h AS (SELECT level, sender, max(pos) AS scanned FROM q GROUP BY ALL) SELECT level, sender, coalesce(full_, scanned) AS first_pos, scanned FROM h LEFT JOIN g USING (level, sender)""",
    )
add(
    "buffer_sweep",
    "limit_bytes bigint, flushes bigint, bytes bigint, max_flush bigint",
    lambda s, d: buffers.buffer_sweep(_run8(s, d)[1], LIMITS),
    _m8 + f"SELECT x.lim AS limit_bytes, sum(ceil((fwd_dedup + bc) * 16 / x.lim)) AS flushes, sum(fwd_dedup + bc) * 16 AS bytes, max(least((fwd_dedup + bc) * 16, x.lim)) AS max_flush FROM m, (SELECT unnest({LIMITS}) AS lim) x GROUP BY x.lim",
)
add(
    "protocol_mix",
    "protocol string, flushes bigint, bytes bigint",
    lambda s, d: buffers.protocol_mix(_run8(s, d)[1], 16384),
    _m8 + "SELECT CASE WHEN size <= 12288 THEN 'eager' ELSE 'rendezvous' END AS protocol, sum(k) AS flushes, sum(k * size) AS bytes FROM (SELECT (fwd_dedup + bc) * 16 // 16384 AS k, 16384 AS size FROM m UNION ALL SELECT CASE WHEN (fwd_dedup + bc) * 16 % 16384 > 0 THEN 1 ELSE 0 END, (fwd_dedup + bc) * 16 % 16384 FROM m) WHERE k > 0 GROUP BY ALL",
)
add(
    "topology_stats",
    "kind string, n int, links int, ports int, diameter int, avg_hops double",
    lambda s, d: topology.topology_stats(s, 64),
    "WITH p AS (SELECT x.r AS a, y.r AS b FROM range(64) x(r), range(64) y(r) WHERE x.r <> y.r) "
    "SELECT 'mesh' AS kind, 64 AS n, 2016 AS links, 63 AS ports, 1 AS diameter, 1.0 AS avg_hops UNION ALL "
    "SELECT 'fat_tree', 64, 80, 1, max(h), round(avg(h), 4) FROM (SELECT CASE WHEN a // 18 = b // 18 THEN 2 ELSE 4 END AS h FROM p) "
    "UNION ALL SELECT 'hypercube', 64, 192, 6, max(h), round(avg(h), 4) FROM (SELECT bit_count(xor(a, b)) AS h FROM p)",
)
add(
    "messages_by_link",
    "class string, messages bigint, time_model double",
    lambda s, d: topology.messages_by_link(Run(s, d, "supply").messages(32, SIGMA), 32),
    f"{W} {S.tree('supply')}, {S.messages(32, SIGMA)}, k AS (SELECT CASE WHEN sender // 18 = receiver // 18 THEN 'L1' "
    f"ELSE 'L2' END AS class, sum(fwd_dedup + bc) AS messages FROM m GROUP BY 1) "
    f"SELECT class, messages, round(messages * CASE class WHEN 'L2' THEN 1.125 ELSE 1.0 END, 3) AS time_model FROM k",
)
add(
    "hypercube_bits",
    "a int, b int, hops int",
    lambda s, d: topology.topology(s, 16, "hypercube"),
    "SELECT x.r AS a, y.r AS b, bit_count(xor(x.r, y.r)) AS hops FROM range(16) x(r), range(16) y(r)",
)

# --- generator ---------------------------------------------------------------------------------
add("kron_edges", "src bigint, tgt bigint", lambda s, d: kron_edges(s, 10), S.kron(10))
add("kron_source", "src bigint, tgt bigint", lambda s, d: read_kron(s, 8), S.kron(8))
add("kron_stats", _STATS, lambda s, d: degrees.graph_stats(edges_of(s, d, "kron12")), _stats_sql("kron12"))

# --- the worked example ------------------------------------------------------------------------
_FIG = [(0, 2), (0, 1), (0, 3), (2, 0), (1, 0), (1, 2), (1, 3), (3, 2)]
_FIG_SQL = "SELECT unnest([" + ", ".join(f"{{'src': {a}, 'tgt': {b}}}" for a, b in _FIG) + "], recursive := true)"


def worked_example(spark: SparkSession) -> DataFrame:
    """Four vertices, eight directed edges; two nodes, threshold 2, root 0."""
    pairs = F.array(*[F.struct(F.lit(a).cast("bigint").alias("src"), F.lit(b).cast("bigint").alias("tgt")) for a, b in _FIG])
    return spark.range(1).select(F.explode(pairs).alias("x")).select("x.src", "x.tgt")


def _fig(s: SparkSession, sigma: float) -> DataFrame:
    e = worked_example(s)
    return meter.trace(e, search.bfs(e, 0, "hybrid", 2, sigma, symmetric=False), degrees.degrees(e), 2, sigma)


def _fig_sql(sigma: int) -> str:
    return f"""{W} {S.tree('', True, 'SELECT 0 AS root', f'SELECT src::BIGINT AS src, tgt::BIGINT AS tgt FROM ({_FIG_SQL})')}, {S.messages(2, sigma)},
    k AS (SELECT level, x.r AS cn, 'visited' AS kind, v FROM t JOIN d USING (v), range(2) x(r) WHERE d >= {sigma} OR v % 2 = x.r UNION SELECT level, v % 2, 'broadcast', v FROM t JOIN d USING (v) WHERE d >= {sigma}
      UNION SELECT level, sender, 'forward', tgt FROM st WHERE d < {sigma} AND sender <> receiver UNION SELECT level - 1, v % 2, 'frontier', v FROM t WHERE level > 0)
    SELECT level, cn, kind, string_agg(v::VARCHAR, ' ' ORDER BY v) AS vertices FROM k GROUP BY ALL"""


_TR = "level int, cn int, kind string, vertices string"
add("fig_trace_src", _TR, lambda s, d: _fig(s, 100), _fig_sql(100))
add("fig_trace_hyb", _TR, lambda s, d: _fig(s, 2), _fig_sql(2))
add("fig_trace_tgt", _TR, lambda s, d: _fig(s, 1), _fig_sql(1))
add(
    "fig_owned",
    "cn int, placed_by string, edges string",
    lambda s, d: placement.owned_edges(placement.place_degree(worked_example(s), 2, 2)),
    f"WITH {S.graph('', True, f'SELECT src::BIGINT AS src, tgt::BIGINT AS tgt FROM ({_FIG_SQL})')}, {S.placed(2, 2)} "
    f"SELECT cn, CASE WHEN heavy THEN 'target' ELSE 'source' END AS placed_by, string_agg(src || '>' || tgt, ' ' "
    f"ORDER BY src || '>' || tgt) AS edges FROM p GROUP BY ALL",
)
