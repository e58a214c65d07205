"""Queries of the operators around a search: sources, joins, groupings, windows, sets, functions, streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..model import SPAN, swap, vid
from ..operators import bfs as search
from ..operators import degrees, index, placement, ranks
from ..operators import relational as R
from ..sources import files
from ..sources.graphs import read_table
from ..sources.kron import kron_edges
from ..store import fresh_path, saved
from ..streaming import streams
from . import sql as S
from .catalog import N, SIGMA, Run, W, add, edges_of, listed

_E = "src bigint, tgt bigint"
_U = S.edge_list("supply")
_G = f"WITH {S.graph('commerce')} "
_deg = lambda s, d, g="commerce": degrees.degrees(edges_of(s, d, g))
K = SPAN

# --- sources, sinks, projections, filters ------------------------------------------------------
add(
    "scan_edges",
    _E,
    lambda s, d: read_table(s, d, "lineitem").filter("l_quantity >= 25 AND l_returnflag <> 'R'").select(vid("part", F.col("l_partkey")).alias("src"), vid("supplier", F.col("l_suppkey")).alias("tgt")),
    f"SELECT {4 * K} + l_partkey AS src, {5 * K} + l_suppkey AS tgt FROM lineitem WHERE l_quantity >= 25 AND l_returnflag <> 'R'",
)


def _round_trip(fmt: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        path = fresh_path(s, fmt)
        files.write_edges(listed(s, d, "supply"), path, fmt)
        return files.read_edges(s, path, fmt)

    return run


for _f in files.FORMATS:
    add(f"roundtrip_{_f}", _E, _round_trip(_f), _U)


def _layout(s: SparkSession, d: str) -> DataFrame:
    placed = placement.place_degree(edges_of(s, d, "supply"), N, SIGMA)
    files.save_layout(placed.filter("NOT heavy").select("src", "tgt"), placed.filter("heavy").select(F.col("cn").alias("p"), "src", "tgt"), "hubwalk_layout", 4)
    light, heavy = files.load_layout(s, "hubwalk_layout")
    return light.withColumn("heavy", F.lit(False)).unionByName(heavy.select("src", "tgt").withColumn("heavy", F.lit(True))).groupBy("heavy").agg(F.count(F.lit(1)).alias("m"), F.min("src").alias("low"))


add(
    "layout_roundtrip",
    "heavy boolean, m bigint, low bigint",
    _layout,
    f"WITH {S.graph('supply')}, {S.placed(N, SIGMA)} SELECT heavy, count(*) AS m, min(src) AS low FROM p GROUP BY heavy",
)


def _levels(s: SparkSession, d: str) -> DataFrame:
    path = fresh_path(s, "levels")
    files.append_levels(Run(s, d, "commerce").tree, path)
    return s.read.parquet(path).filter("level <= 2").groupBy("level").agg(F.count(F.lit(1)).alias("cnt"))


add("level_files", "level int, cnt bigint", _levels, f"{W} {S.tree('commerce')} SELECT level, count(*) AS cnt FROM t WHERE level <= 2 GROUP BY level")
add("project_swap", _E, lambda s, d: swap(listed(s, d, "trade")), f"SELECT tgt AS src, src AS tgt FROM ({S.edge_list('trade')})")
add(
    "edge_between",
    _E,
    lambda s, d: listed(s, d, "supply").filter(F.col("tgt").between(5 * K + 3, 5 * K + 7)),
    f"SELECT * FROM ({_U}) WHERE tgt BETWEEN {5 * K + 3} AND {5 * K + 7}",
)
add(
    "edge_isin",
    _E,
    lambda s, d: listed(s, d, "supply").filter(F.col("src").isin(4 * K, 4 * K + 1)),
    f"SELECT * FROM ({_U}) WHERE src IN ({4 * K}, {4 * K + 1})",
)
add(
    "href_filter",
    "page_id bigint, href string",
    lambda s, d: read_table(s, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), 1)).alias("href")).filter(F.col("href").like("/%") & F.col("href").rlike("[0-9]")),
    "SELECT page_id, href FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages) "
    "WHERE href LIKE '/%' AND regexp_matches(href, '[0-9]')",
)
add(
    "case_heavy",
    "v bigint, kind string",
    lambda s, d: _deg(s, d).select("v", F.when(F.col("d") >= SIGMA, "heavy").when(F.col("d") >= 8, "middle").otherwise("light").alias("kind")),
    _G + f"SELECT v, CASE WHEN d >= {SIGMA} THEN 'heavy' WHEN d >= 8 THEN 'middle' ELSE 'light' END AS kind FROM d",
)

# --- joins -------------------------------------------------------------------------------------
_front = _G + f", f AS (SELECT v FROM d WHERE d >= {SIGMA}) "
for _n, _s in (("smj", "merge"), ("shj", "hash"), ("bhj", "broadcast")):
    add(
        f"join_{_n}",
        "src bigint, m bigint",
        lambda s, d, x=_s: R.join_edges(edges_of(s, d, "commerce"), degrees.heavy_vertices(_deg(s, d), SIGMA), x).groupBy("src").agg(F.count(F.lit(1)).alias("m")),
        _front + "SELECT src, count(*) AS m FROM e JOIN f ON f.v = e.src GROUP BY src",
    )
add(
    "semi_frontier",
    "tgt bigint, m bigint",
    lambda s, d: edges_of(s, d, "commerce").join(degrees.heavy_vertices(_deg(s, d), SIGMA), F.col("src") == F.col("v"), "left_semi").groupBy("tgt").agg(F.count(F.lit(1)).alias("m")),
    _front + "SELECT tgt, count(*) AS m FROM e SEMI JOIN f ON f.v = e.src GROUP BY tgt",
)
add(
    "anti_visited",
    "v bigint",
    lambda s, d: (lambda r: r.deg.select("v").join(r.tree.filter("level <= 2"), "v", "left_anti"))(Run(s, d, "commerce")),
    f"{W} {S.tree('commerce')} SELECT v FROM d ANTI JOIN (SELECT v FROM t WHERE level <= 2) x USING (v)",
)


def _two(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    run = Run(s, d, "supply")
    second = degrees.top_hubs(run.deg, 2).orderBy("d", F.col("v").desc()).first()["v"]
    return run.tree, search.bfs(run.edges, second, n=N, sigma=SIGMA)


_two_sql = f"""{S.tree('supply')}, r2 AS (SELECT v AS root FROM (SELECT v, d FROM d ORDER BY d DESC, v LIMIT 2) ORDER BY d, v DESC LIMIT 1),
  b2(v, level) USING KEY (v) AS (SELECT root::BIGINT, 0 FROM r2 UNION SELECT e.tgt, (min(b2.level) + 1)::INT FROM b2 JOIN e ON e.src = b2.v LEFT JOIN recurring.b2 k ON k.v = e.tgt WHERE k.v IS NULL GROUP BY e.tgt), t2 AS MATERIALIZED (SELECT v, level FROM b2)"""


def _two_levels(s: SparkSession, d: str) -> DataFrame:
    a, b = _two(s, d)
    return a.select("v", F.col("level").alias("la")).join(b.select("v", F.col("level").alias("lb")), "v", "full_outer")


add("outer_levels", "v bigint, la int, lb int", _two_levels, f"{W} {_two_sql} SELECT v, t.level AS la, t2.level AS lb FROM t FULL JOIN t2 USING (v)")
add(
    "cross_sigmas",
    "sigma bigint, v bigint",
    lambda s, d: _deg(s, d, "supply").crossJoin(F.broadcast(s.sql("SELECT explode(array(32L, 64L, 128L)) AS sigma"))).filter("d >= sigma").select("sigma", "v"),
    f"WITH {S.graph('supply')} SELECT sigma, v FROM d, (SELECT unnest([32, 64, 128]) AS sigma) WHERE d >= sigma",
)
add(
    "range_degree_bucket",
    "label string, n bigint",
    lambda s, d: _deg(s, d).join(F.broadcast(s.sql("SELECT * FROM VALUES ('a', 0L, 8L), ('b', 8L, 64L), ('c', 64L, 1000000L) AS b(label, low, high)")), F.expr("d >= low AND d < high")).groupBy("label").agg(F.count(F.lit(1)).alias("n")),
    _G + "SELECT label, count(*) AS n FROM d JOIN (VALUES ('a', 0, 8), ('b', 8, 64), ('c', 64, 1000000)) b(label, low, high) ON d.d >= low AND d.d < high GROUP BY label",
)


def _asof(s: SparkSession, d: str) -> DataFrame:
    """Every event with the value of the same user's event before it."""
    e = read_table(s, d, "events").select("user_id", "ts", "value")
    asked = R.asof(e.select("user_id", "ts"), e, "ts", ["user_id"], "value", strict=True)
    return asked.select("user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("micros"), "value")


add(
    "asof_event",
    "user_id bigint, micros bigint, value double",
    _asof,
    "SELECT a.user_id, epoch_us(a.ts) AS micros, b.value FROM events a ASOF LEFT JOIN events b ON a.user_id = b.user_id AND a.ts > b.ts",
)


def _interval(s: SparkSession, d: str) -> DataFrame:
    e = read_table(s, d, "events").select(vid("user", F.col("user_id")).alias("src"), F.col("event_id").alias("tgt"), F.unix_timestamp("ts").alias("at"))
    low = e.agg(F.min("at").alias("b"))  # one row
    periods = low.select(F.explode(F.expr("array(struct('p0' AS label, b AS low, b + 5000 AS high), struct('p1' AS label, b + 3000 AS low, b + 90000 AS high))")).alias("x")).select("x.*")
    return R.interval_edges(e, periods, 3600).groupBy("label", "src").agg(F.count(F.lit(1)).alias("m"))


add(
    "interval_edges",
    "label string, src bigint, m bigint",
    _interval,
    f"WITH e AS (SELECT {6 * K} + user_id AS src, epoch(date_trunc('second', ts))::BIGINT AS moment FROM events), b "
    f"AS (SELECT min(moment) AS b FROM e) SELECT label, src, count(*) AS m FROM e JOIN (SELECT 'p0' AS label, b AS low, b + 5000 AS high "
    f"FROM b UNION ALL SELECT 'p1', b + 3000, b + 90000 FROM b) p ON moment >= low AND moment < high GROUP BY ALL",
)
add(
    "two_hop",
    "v bigint, n bigint",
    lambda s, d: R.two_hop(edges_of(s, d, "usage")).groupBy("v").agg(F.count(F.lit(1)).alias("n")),
    f"WITH {S.graph('usage')} SELECT a.src AS v, count(DISTINCT b.tgt) AS n FROM (SELECT DISTINCT src, tgt FROM e) a "
    f"JOIN (SELECT DISTINCT src, tgt FROM e) b ON a.tgt = b.src WHERE a.src <> b.tgt GROUP BY 1",
)

# --- aggregation and windows -------------------------------------------------------------------
add(
    "array_adjacency",
    "src bigint, near string",
    lambda s, d: edges_of(s, d, "usage").groupBy("src").agg(F.array_join(F.array_sort(F.collect_set("tgt")), " ").alias("near")),
    f"WITH {S.graph('usage')} SELECT src, string_agg(tgt::VARCHAR, ' ' ORDER BY tgt) AS near FROM (SELECT DISTINCT src, tgt FROM e) "
    f"GROUP BY src",
)
add(
    "distinct_neighbors",
    "src bigint, n bigint",
    lambda s, d: edges_of(s, d, "supply").groupBy("src").agg(F.count_distinct("tgt").alias("n")),
    f"WITH {S.graph('supply')} SELECT src, count(DISTINCT tgt) AS n FROM e GROUP BY src",
)


def _approx(s: SparkSession, d: str) -> DataFrame:
    """Whether the sketches keep their bounds: vertices within 5 %, the 99th percentile within its accuracy by place; the percentile itself is counted."""
    deg, accuracy = _deg(s, d), 10000
    own = deg.agg(F.approx_count_distinct("v", 0.01).alias("a"), F.count(F.lit(1)).alias("vertices"), F.percentile_approx("d", 0.99, accuracy).alias("p"))
    known = own.crossJoin(F.broadcast(degrees.percentile_degrees(deg, 99, accuracy)))  # one row each
    near = F.coalesce(F.col("p").between(F.col("low"), F.col("high")), F.col("vertices") == 0)
    return known.select("vertices", ((F.abs(F.col("a") - F.col("vertices")) <= 0.05 * F.col("vertices")) & near).alias("within"), F.col("exact").alias("p99"))


add(
    "approx_degree",
    "vertices bigint, within boolean, p99 bigint",
    _approx,
    _G + "SELECT count(*) AS vertices, true AS within, quantile_disc(d, 0.99) AS p99 FROM d",
)
add(
    "percentile_degree",
    "p50 double, p99 double",
    lambda s, d: _deg(s, d).agg(F.percentile("d", F.lit(0.5)).alias("p50"), F.percentile("d", F.lit(0.99)).alias("p99")),
    _G + "SELECT quantile_cont(d, 0.5) AS p50, quantile_cont(d, 0.99) AS p99 FROM d",
)
for _h, _sql in (("gsets", "GROUPING SETS ((cn), (heavy))"), ("cube", "CUBE (cn, heavy)"), ("rollup", "ROLLUP (cn, heavy)")):
    add(
        f"{_h}_load",
        "cn int, heavy boolean, m bigint",
        lambda s, d, h=_h: R.load_groups(placement.place_degree(edges_of(s, d, "supply"), N, SIGMA), h),
        f"WITH {S.graph('supply')}, {S.placed(N, SIGMA)} SELECT cn, heavy, count(*) AS m FROM p GROUP BY {_sql}",
    )
add(
    "minby_parent",
    "tgt bigint, parent bigint",
    lambda s, d: (lambda e, dg: e.join(dg, F.col("src") == F.col("v")).groupBy("tgt").agg(F.min_by("src", F.struct("d", "src")).alias("parent")))(edges_of(s, d, "supply"), _deg(s, d, "supply")),
    f"WITH {S.graph('supply')} SELECT tgt, min_by(src, (d, src)) AS parent FROM e JOIN d ON d.v = e.src GROUP BY tgt",
)
add(
    "pivot_exchange",
    "part int, n0 bigint, n1 bigint, n2 bigint, n3 bigint",
    lambda s, d: degrees.initial_parts(edges_of(s, d, "supply"), N).withColumn("cn", F.pmod("src", F.lit(N)).cast("int")).groupBy("part").pivot("cn", [0, 1, 2, 3]).count().select("part", *[F.col(str(k)).alias(f"n{k}") for k in range(4)]),
    f"WITH {S.graph('supply')} SELECT ('0x' || substr(md5('7|' || src || '|' || tgt), 1, 8))::BIGINT % 4 AS part, " + ", ".join(f"count(*) FILTER (src % 4 = {k}) AS n{k}" for k in range(4)) + " FROM e GROUP BY 1",
)
add(
    "having_hubs",
    "src bigint, m bigint",
    lambda s, d: edges_of(s, d, "commerce").groupBy("src").agg(F.count(F.lit(1)).alias("m")).filter("m >= 600"),
    _G + "SELECT src, count(*) AS m FROM e GROUP BY src HAVING count(*) >= 600",
)
_kind = f"(v // {K})"
_kinded = lambda s, d: _deg(s, d).withColumn("kind", F.shiftright("v", 40).cast("int"))
add(
    "rank_degree",
    "v bigint, rk int, dense int, pr double",
    lambda s, d: ranks.ranks(_kinded(s, d), "kind", "d").withColumn("pr", F.round("pr", 6)),
    _G + f"SELECT v, rank() OVER w AS rk, dense_rank() OVER w AS dense, round(percent_rank() OVER w, 6) AS pr FROM (SELECT *, {_kind} AS kind FROM d) WINDOW w AS (PARTITION BY kind ORDER BY d DESC)",
)
add(
    "ntile_degree",
    "v bigint, tile int",
    lambda s, d: ranks.tiles(_kinded(s, d), "kind", "d", "v", 10),
    _G + f"SELECT v, ntile(10) OVER (PARTITION BY {_kind} ORDER BY d DESC, v) AS tile FROM d",
)
add("topk_hubs", "v bigint, d bigint", lambda s, d: degrees.top_hubs(_deg(s, d), 20), _G + "SELECT v, d FROM d ORDER BY d DESC, v LIMIT 20")
add(
    "topk_per_kind",
    "kind int, place int, v bigint, d bigint",
    lambda s, d: R.ranked(_deg(s, d), 3, F.shiftright("v", 40).cast("int")),
    _G + f"SELECT * FROM (SELECT {_kind} AS kind, row_number() OVER (PARTITION BY {_kind} ORDER BY d DESC, v) AS place, v, d FROM d) WHERE place <= 3",
)


def _lead(s: SparkSession, d: str) -> DataFrame:
    """Seconds from an event to the same user's next one."""
    own = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = read_table(s, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"), "ts")
    return rows.select("event_id", (F.lead("at").over(own) - F.col("at")).alias("micros"))


def _lag(s: SparkSession, d: str) -> DataFrame:
    """Vector, the one before it of its label, and their dot product."""
    own = Window.partitionBy("label").orderBy("vec_id")
    rows = read_table(s, d, "embeddings").select("vec_id", "embedding", F.lag("vec_id").over(own).alias("before"), F.lag("embedding").over(own).alias("other")).filter("before IS NOT NULL")
    dot = F.aggregate(F.zip_with("embedding", "other", lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return rows.select("vec_id", "before", F.round(dot, 4).alias("dot"))


add(
    "lead_gap",
    "event_id bigint, micros bigint",
    _lead,
    "SELECT event_id, epoch_us(lead(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) - epoch_us(ts) AS micros FROM events",
)
add(
    "lag_dot",
    "vec_id bigint, before bigint, dot double",
    _lag,
    "SELECT vec_id, before, round(list_dot_product(embedding::DOUBLE[], other::DOUBLE[]), 4) AS dot "
    "FROM (SELECT vec_id, embedding, lag(vec_id) OVER w AS before, lag(embedding) OVER w AS other FROM embeddings WINDOW w "
    "AS (PARTITION BY label ORDER BY vec_id)) WHERE before IS NOT NULL",
)
add(
    "running_offsets",
    "v bigint, upto bigint",
    lambda s, d: ranks.running_sum(_kinded(s, d), ["kind"], "v", F.col("d"), "before").select("v", (F.col("before") + F.col("d")).alias("upto")),
    _G + f"SELECT v, sum(d) OVER (PARTITION BY {_kind} ORDER BY v ROWS UNBOUNDED PRECEDING) AS upto FROM d",
)
add(
    "range_frame_events",
    "event_id bigint, n bigint",
    lambda s, d: read_table(s, d, "events").select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(F.unix_timestamp("ts")).rangeBetween(-3600, 0)).alias("n")),
    "SELECT event_id, count(*) OVER (PARTITION BY user_id "
    "ORDER BY epoch(date_trunc('second', ts))::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events",
)
add(
    "sorted_edges",
    "src bigint, tgt bigint, place bigint",
    lambda s, d: listed(s, d, "usage").groupBy("src", "tgt").agg(F.count(F.lit(1)).alias("place")).orderBy("src", "tgt"),
    f"SELECT src, tgt, count(*) AS place FROM ({S.edge_list('usage')}) GROUP BY ALL ORDER BY src, tgt",
)

# --- sets, strings, dates, nested values -------------------------------------------------------
add(
    "union_frontiers",
    "v bigint",
    lambda s, d: (lambda t: t.filter("level = 1").select("v").union(t.filter("level <= 2").select("v")).distinct())(Run(s, d, "supply").tree),
    f"{W} {S.tree('supply')} SELECT v FROM t WHERE level = 1 UNION SELECT v FROM t WHERE level <= 2",
)


def _reach(s: SparkSession, d: str, how: str) -> DataFrame:
    a, b = _two(s, d)
    a, b = a.filter("level <= 1").select("v"), b.filter("level <= 1").select("v")
    return a.intersect(b) if how == "intersect" else a.exceptAll(b)


add(
    "intersect_reach",
    "v bigint",
    lambda s, d: _reach(s, d, "intersect"),
    f"{W} {_two_sql} SELECT v FROM t WHERE level <= 1 INTERSECT SELECT v FROM t2 WHERE level <= 1",
)
add(
    "except_reach",
    "v bigint",
    lambda s, d: _reach(s, d, "except"),
    f"{W} {_two_sql} SELECT v FROM t WHERE level <= 1 EXCEPT ALL SELECT v FROM t2 WHERE level <= 1",
)
add(
    "except_unreached",
    "v bigint",
    lambda s, d: (lambda r: r.deg.select("v").exceptAll(r.tree.select("v")))(Run(s, d, "threads")),
    f"{W} {S.tree('threads')} SELECT v FROM d EXCEPT ALL SELECT v FROM t",
)
add(
    "weblinks",
    "src bigint, links bigint, targets bigint",
    lambda s, d: listed(s, d, "weblinks").groupBy("src").agg(F.count(F.lit(1)).alias("links"), F.count_distinct("tgt").alias("targets")),
    f"SELECT src, count(*) AS links, count(DISTINCT tgt) AS targets FROM ({S.edge_list('weblinks')}) GROUP BY src",
)
add(
    "string_ids",
    "word string, id bigint",
    lambda s, d: R.string_ids(read_table(s, d, "documents"), "source"),
    "SELECT word, row_number() OVER (ORDER BY md5(word), word) - 1 AS id FROM (SELECT DISTINCT source AS word FROM documents "
    "WHERE source IS NOT NULL)",
)
add(
    "usage_edges",
    "src bigint, tgt bigint, m bigint",
    lambda s, d: listed(s, d, "usage").groupBy("src", "tgt").agg(F.count(F.lit(1)).alias("m")),
    f"SELECT src, tgt, count(*) AS m FROM ({S.edge_list('usage')}) GROUP BY ALL",
)
add(
    "orders_per_month_edges",
    "src bigint, month string, m bigint, days bigint",
    lambda s, d: read_table(s, d, "orders").groupBy(vid("customer", F.col("o_custkey")).alias("src"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.count(F.lit(1)).alias("m"), F.datediff(F.max("o_orderdate"), F.min("o_orderdate")).alias("days")),
    f"SELECT {2 * K} + o_custkey AS src, strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, count(*) AS m, max(o_orderdate)::DATE - min(o_orderdate)::DATE AS days "
    f"FROM orders GROUP BY ALL",
)
add(
    "degree_log_hist",
    "bucket int, n bigint",
    lambda s, d: R.log_hist(_deg(s, d)),
    _G + "SELECT floor(log2(d)) AS bucket, count(*) AS n FROM d GROUP BY 1",
)
add(
    "map_histogram",
    "d bigint, n bigint",
    lambda s, d: R.map_histogram(_deg(s, d)).select(F.explode("hist").alias("d", "n")),
    _G + "SELECT d, count(*) AS n FROM d GROUP BY d",
)
add(
    "json_props_edges",
    "src bigint, k bigint, m bigint",
    lambda s, d: read_table(s, d, "events").select(vid("user", F.col("user_id")).alias("src"), F.get_json_object("props", "$.k").cast("bigint").alias("k")).filter("k >= 50").groupBy("src", "k").agg(F.count(F.lit(1)).alias("m")),
    f"SELECT {6 * K} + user_id AS src, json_extract_string(props, '$.k')::BIGINT AS k, count(*) AS m FROM events "
    f"WHERE json_extract_string(props, '$.k')::BIGINT >= 50 GROUP BY ALL",
)


def _udf_bits(s: SparkSession, d: str) -> DataFrame:
    deg, _ = saved(_deg(s, d), "degrees")
    return udfs.bit_test(index.heavy_bitmap(deg, SIGMA), deg)


add("udf_bit_test", "v bigint, heavy boolean", _udf_bits, _G + f"SELECT v, d >= {SIGMA} AS heavy FROM d")
_gini = "WITH {}, k AS (SELECT d, row_number() OVER (ORDER BY d) AS k FROM d) SELECT round(2 * sum(k * d) / (count(*) * sum(d)) - (count(*) + 1) / count(*), 6) AS gini FROM k"
add("udaf_gini", "gini double", lambda s, d: _deg(s, d, "supply").agg(F.round(udfs.gini_udaf("d"), 6).alias("gini")), _gini.format(S.graph("supply")))
add("gini_exact", "gini double", lambda s, d: udfs.gini_exact(_deg(s, d)).select(F.round("gini", 6).alias("gini")), _gini.format(S.graph("commerce")))


def _udtf(s: SparkSession, d: str) -> DataFrame:
    s.udtf.register("hubwalk_csr_scan", udfs.CsrScan)
    index.csr_blocks(placement.place_degree(edges_of(s, d, "supply"), N, SIGMA)).createOrReplaceTempView("hubwalk_csr")
    return s.sql("SELECT x.src, count(*) AS m FROM hubwalk_csr c, LATERAL hubwalk_csr_scan(c.verts, c.offsets, c.targets) x GROUP BY x.src")


add("udtf_csr_scan", "src bigint, m bigint", _udtf, f"WITH {S.graph('supply')} SELECT src, count(*) AS m FROM e GROUP BY src")

# --- streams: six batches in order of time, late rows and repeats where it says so ---------------
_B, _LATE = streams.BATCHES, streams.LATE
_ue = f"(SELECT ts, event_id, {6 * K} + user_id AS src, {7 * K} + epoch(date_trunc('second', ts))::BIGINT // 3600 AS tgt FROM events)"
_span = "(SELECT min(epoch_us(ts)) AS low, max(epoch_us(ts)) - min(epoch_us(ts)) + 1 AS width, max(ts) AS latest FROM events)"
# what is on time: all but the moved events of the first batch
_on_time = f"(SELECT * FROM {_ue}, {_span} WHERE NOT ((epoch_us(ts) - low) * {_B} // width = 0 AND event_id % {_LATE} = 0))"
_closed = lambda end: f"{end} <= epoch_us(latest) / 1e6 - 600"
add(
    "stream_degree",
    "v bigint, d bigint",
    lambda s, d: streams.stream_degree(streams.edge_stream(s, d)),
    f"WITH {S.graph('usage')} SELECT v, d FROM d",
)
_at = lambda df: df.select(F.unix_timestamp("start").alias("start"), "v", "n")
_windowed = lambda kind: lambda s, d: _at(streams.stream_windows(streams.edge_stream(s, d, late=True), kind))
_hour = "epoch(date_trunc('second', ts))::BIGINT // 3600 * 3600"
add(
    "stream_tumbling",
    "start bigint, v bigint, n bigint",
    _windowed("tumbling"),
    f"SELECT {_hour} AS start, src AS v, count(*) AS n FROM {_on_time} WHERE {_closed(f'{_hour} + 3600')} GROUP BY ALL",
)
add(
    "stream_sliding",
    "start bigint, v bigint, n bigint",
    _windowed("sliding"),
    f"SELECT {_hour} - 3600 * k AS start, src AS v, count(*) AS n FROM {_on_time}, range(2) r(k) "
    f"WHERE {_closed(f'{_hour} - 3600 * k + 7200')} GROUP BY ALL",
)
add(
    "stream_session",
    "start bigint, v bigint, n bigint",
    _windowed("session"),
    f"""SELECT epoch(date_trunc('second', min(ts)))::BIGINT AS start, src AS v, count(*) AS n FROM (SELECT src, ts, latest, sum(fresh) OVER (PARTITION BY src ORDER BY ts) AS k FROM (
      SELECT src, ts, latest, CASE WHEN ts - lag(ts) OVER (PARTITION BY src ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM {_on_time}))
      GROUP BY src, k HAVING {_closed('epoch_us(max(ts)) / 1e6 + 1800').replace('latest', 'any_value(latest)')}""",
)
add(
    "stream_late", "src bigint, tgt bigint, n bigint", lambda s, d: streams.stream_late(streams.edge_stream(s, d, late=True, repeats=True)),
    f"SELECT src, tgt, count(DISTINCT ts) AS n FROM {_on_time} GROUP BY ALL",
)
add(
    "stream_heavy",
    "src bigint, heavy boolean, m bigint",
    lambda s, d: streams.stream_heavy(streams.edge_stream(s, d), degrees.heavy_vertices(_deg(s, d, "usage"), SIGMA)).groupBy("src", "heavy").agg(F.count(F.lit(1)).alias("m")),
    f"WITH {S.graph('usage')} SELECT u.src, d.d >= {SIGMA} AS heavy, count(*) AS m FROM u JOIN d ON d.v = u.src GROUP BY ALL",
)
add(
    "stream_promote",
    "v bigint",
    lambda s, d: streams.stream_promote(streams.edge_stream(s, d), SIGMA),
    f"WITH {S.graph('usage')} SELECT v FROM d WHERE d >= {SIGMA}",
)


def _stream_bfs(s: SparkSession, d: str) -> DataFrame:
    root = degrees.hub_root(_deg(s, d, "usage"))
    return streams.stream_bfs(streams.edge_stream(s, d).select("src", "tgt"), root)


add("stream_bfs", "v bigint, level int", _stream_bfs, f"{W} {S.tree('usage')} SELECT v, level FROM t")

# --- workloads ---------------------------------------------------------------------------------
_TOTAL = "n int, method string, messages bigint"


def _per_method(s: SparkSession, d: str, g: str, ns: tuple[int, ...]) -> DataFrame:
    """Messages of all three methods for several node counts, from one search."""
    from ..operators import meter

    run, out = Run(s, d, g), None
    for n in ns:
        rows = meter.sweep_messages(run.edges, run.tree, run.deg, n, [0, n, 1 << 40])
        rows = rows.select(F.lit(n).alias("n"), F.when(F.col("sigma") == 0, "tgt").when(F.col("sigma") == n, "hybrid").otherwise("src").alias("method"), (F.col("fwd_raw") + F.col("bc")).alias("messages"))
        out = rows if out is None else out.unionByName(rows)
    return out


def _method_sql(g: str, ns: tuple[int, ...], rows: str | None = None) -> str:
    one = [f"SELECT {n} AS n, '{m}' AS method, (SELECT count(*) FROM e JOIN t ON t.v = e.src JOIN d ON d.v = e.src WHERE d.d < {x} AND e.src % {n} <> e.tgt % {n}) + (SELECT count(*) FROM t JOIN d USING (v) WHERE d >= {x}) * {n - 1} AS messages" for n in ns for m, x in (("tgt", 0), ("hybrid", n), ("src", 1 << 40))]
    return f"{W} {S.tree(g, rows=rows)} " + " UNION ALL ".join(one)


for _g in ("supply", "commerce", "kron12"):
    add(f"scaling_nodes_{_g}", _TOTAL, lambda s, d, g=_g: _per_method(s, d, g, (4, 8, 16, 32)), _method_sql(_g, (4, 8, 16, 32)))
for _x in (8, 16, 32, 64, 128):
    add(f"density_kron9_ef{_x}", _TOTAL, lambda s, d, x=_x: _per_method(s, d, f"kron9x{x}", (16,)), _method_sql(f"kron9x{_x}", (16,)))


def _speedup(s: SparkSession, d: str, g: str) -> DataFrame:
    """How many times the messages of the hybrid the baselines send, per node count."""
    rows = _per_method(s, d, g, (4, 8, 16, 32))
    wide = rows.groupBy("n").pivot("method", ["src", "tgt", "hybrid"]).agg(F.first("messages"))
    return wide.select("n", F.round(F.col("src") / F.col("hybrid"), 4).alias("over_src"), F.round(F.col("tgt") / F.col("hybrid"), 4).alias("over_tgt"))


for _g in ("supply", "commerce", "kron10"):
    add(
        f"speedup_messages_{_g}",
        "n int, over_src double, over_tgt double",
        lambda s, d, g=_g: _speedup(s, d, g),
        f"SELECT n, round(max(messages) FILTER (method = 'src') / max(messages) FILTER (method = 'hybrid'), 4) AS over_src, round(max(messages) FILTER (method = 'tgt') / max(messages) FILTER (method = 'hybrid'), 4) AS over_tgt "
        f"FROM ({_method_sql(_g, (4, 8, 16, 32))}) GROUP BY n",
    )
add(
    "scaling_size",
    "scale int, e bigint, m bigint, reached bigint",
    lambda s, d: _sizes(s, d),
    " UNION ALL ".join(f"SELECT {k} AS scale, (SELECT count(*) FROM ({S.kron(k)})) AS e, m, reached FROM ({W} {S.tree(f'kron{k}')} SELECT sum(d) // 2 AS m, count(*) AS reached FROM t JOIN d USING (v))" for k in (8, 9, 10, 11)),
)


def _sizes(s: SparkSession, d: str) -> DataFrame:
    from ..operators import paths

    out = None
    for scale in (8, 9, 10, 11):
        run = Run(s, d, f"kron{scale}", n=32)
        rows = paths.component_edges(run.tree, run.deg).select(F.lit(scale).alias("scale"), F.lit(10 << scale).alias("e"), "m", "reached")
        out = rows if out is None else out.unionByName(rows)
    return out


add("kron_head", _E, lambda s, d: kron_edges(s, 6), S.kron(6))
