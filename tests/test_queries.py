import duckdb
import pytest

import __spark_entry__ as entry
from hubwalk.plans import catalog, experiments, relational_catalog  # noqa: F401

NAMES = "edges_commerce norm_loops_once graph_stats_commerce place_deg csr_edges bfs_hyb_commerce bfs_src_supply bfs_tgt_trade bfs_directed_succession bfs_many messages_hyb work_per_node_hyb cost_model_commerce tune_trace_supply buffers_flex first_flush_1024 messages_by_link fig_trace_hyb kron_source asof_event path_lengths cube_load stream_late stream_tumbling rank_degree ntile_degree running_offsets place_and_index run_counts stream_session stream_bfs scaling_nodes_supply".split()


@pytest.mark.parametrize("name", NAMES)
def test_query_says_what_sql_says(spark, data, duck, same, name):
    ours, theirs = same(catalog.QUERIES[name](spark, data), duck, catalog.ORACLE_SQL[name])
    assert ours == theirs and ours


def test_asof_takes_every_event(spark, tmp_path):
    rows = [(k, k * 7 % 5, k * 37 % 101, float(k)) for k in range(90)]
    spark.createDataFrame(rows, "event_id bigint, user_id bigint, at bigint, value double").selectExpr("event_id", "user_id", "timestamp_seconds(at) AS ts", "value").write.parquet(f"{tmp_path}/events.parquet")
    got = sorted(((r["user_id"], r["micros"], r["value"]) for r in catalog.QUERIES["asof_event"](spark, str(tmp_path)).collect()), key=str)
    before = lambda u, t: max(((at, v) for _, w, at, v in rows if w == u and at < t), default=(0, None))[1]
    assert got == sorted(((u, t * 1_000_000, before(u, t)) for _, u, t, _ in rows), key=str) and len(got) == 90


def test_percentile_is_counted_where_the_sketch_is_not_exact(spark, same):
    data, con = "/root/testdata/sf0.01", duckdb.connect()  # 18630 vertices, where the sketch gives 79
    for t in "region nation customer supplier part orders lineitem".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{data}/{t}.parquet')")
    ours, theirs = same(catalog.QUERIES["approx_degree"](spark, data), con, catalog.ORACLE_SQL["approx_degree"])
    assert ours == theirs == [(80, 18630, True)]


def test_paths_take_every_reached_vertex(spark, data):
    asked = {r["target"] for r in catalog.QUERIES["path_lengths"](spark, data).collect()}
    assert asked == {r["v"] for r in catalog.QUERIES["bfs_hyb_commerce"](spark, data).collect()}


def test_entry(spark):
    assert entry.entry(spark).columns == ["v", "parent", "level"]
    assert set(entry.oracle_sql()) <= set(entry.queries())
