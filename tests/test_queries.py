"""Registered queries against their DuckDB texts; a fast share of them, the driver runs all."""

from __future__ import annotations

import pytest
from compare import same

from blockvar import workloads
from blockvar.operators import relational
from blockvar.streaming import windows

SOME = ["exact_variance_events", "exact_variance_docs", "exact_variance_predicate", "hash_slots", "independence_quads", "layout_positions", "layout_odd_keys", "layout_manifest", "approx_variance_gaps", "exact_topk_gaps", "uniform_rows", "block_wraparound", "redraw_rows", "filled_blocks", "interval_refined", "tail_bounds", "variance_trace_refined", "approx_variance_theta", "approx_topk_wide", "topk_pruned", "chernoff_interval", "sd_variance", "pairwise_identity", "maintained_moments", "crossval_blocks", "crossval_variance", "aae_by_eps", "coverage", "methods_by_theta", "methods_by_eps", "page_touches", "ablation_layout"]
OPS = ["op_src_blocks", "op_join_range", "op_join_asof", "op_join_lateral", "op_agg_moments", "op_agg_cube", "op_win_range", "op_win_session", "op_except_all", "op_sql_script", "op_udtf_positions", "op_date"]


@pytest.mark.parametrize("name", SOME)
def test_workload(spark, data, duck, name):
    assert same(workloads.QUERIES[name](spark, data), duck.sql(workloads.ORACLES[name]))


@pytest.mark.parametrize("name", OPS)
def test_operator(spark, data, duck, name):
    assert same(relational.QUERIES[name](spark, data), duck.sql(relational.ORACLES[name]))


@pytest.mark.parametrize("name", ["stream_tumbling", "stream_sliding", "stream_sessions"])
def test_stream(spark, data, duck, name):
    assert same(windows.QUERIES[name](spark, data), duck.sql(windows.ORACLES[name]))


def test_stream_equals_batch(spark, data, duck):
    got = windows.QUERIES["stream_moments_store"](spark, data).first()
    n, v = duck.sql("SELECT count(value), var_pop(value) FROM events").fetchall()[0]
    assert got["n"] == n and got["variance"] == pytest.approx(v, rel=1e-9)
    hours = windows.QUERIES["stream_tumbling"](spark, data).collect()
    assert len(hours) == duck.sql("SELECT count(*) FROM (SELECT DISTINCT epoch_us(ts) // 3600000000, event_type FROM events)").fetchall()[0][0]


def test_late_rows_are_dropped(spark, tmp_path):
    from pyspark.sql.types import StructType

    schema = StructType.fromDDL("event_id long, ts timestamp, event_type string, value double")
    source, sink = str(tmp_path / "in"), str(tmp_path / "out")
    # each file is a batch; the third one's first row is hours behind the watermark
    for rows in ([(1, "2024-01-01 00:10:00")], [(2, "2024-01-01 05:00:00")], [(3, "2024-01-01 00:20:00"), (4, "2024-01-01 09:00:00")], [(5, "2024-01-01 20:00:00")]):
        spark.createDataFrame(rows, "event_id long, t string").selectExpr("event_id", "CAST(t AS timestamp) AS ts", "'a' AS event_type", "1.0D AS value").coalesce(1).write.mode("append").parquet(source)
        out = windows.tumbling(windows.stream_of(spark, source, schema)).selectExpr("window.start AS start", "n")
        out.writeStream.format("parquet").option("path", sink).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start().awaitTermination()
    got = {r["start"].hour: r["n"] for r in spark.read.parquet(sink).collect()}
    assert got[0] == 1 and got[5] == 1


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 1
    assert set(e.oracle_sql()) <= set(e.queries())


def test_moments_outlive_their_driver(spark, tmp_path):
    from blockvar.streaming.moments import MomentStore

    batch, path = spark.range(10).selectExpr("CAST(id AS double) AS x"), str(tmp_path / "moments")
    first = MomentStore(spark, ["x"], path)
    first.update(batch, 0)
    first.update(batch.selectExpr("x + 5 AS x"), 1)
    again = MomentStore(spark, ["x"], path)
    again.update(batch.selectExpr("x + 5 AS x"), 1)  # replayed after a restart
    assert again.variance().collect() == first.variance().collect()
    again.update(batch, 2)
    got = MomentStore(spark, ["x"], path).variance().first()
    want = batch.union(batch.selectExpr("x + 5 AS x")).union(batch).selectExpr("count(x) AS n", "var_pop(x) AS v").first()
    assert got["n"] == want["n"] == 30 and got["variance"] == pytest.approx(want["v"])
    with pytest.raises(ValueError):
        MomentStore(spark, ["y"], path)


def test_methods_end_with_their_sql(spark, data, duck):
    """An error so small that more rounds could run than the SQL follows."""
    assert workloads._final_row(spark, data, "basic", 0.01, "1.00") == duck.sql(workloads._final_sql("basic", 0.01, "1.00")).fetchall()[0]


def test_appended_streams_bypass_the_driver(spark, data, duck):
    got = windows.QUERIES["stream_enriched"](spark, data)
    assert got.inputFiles()  # a memory table has none
    assert same(got, duck.sql(windows.ORACLES["stream_enriched"]))


@pytest.mark.parametrize("name", ["stream_sessions", "stream_unique"])
def test_state_of_streams_lies_on_disk(spark, data, duck, tmp_path, monkeypatch, name):
    monkeypatch.setattr(windows, "fresh_path", lambda s, n: str(tmp_path / n))
    before = spark.conf.get(windows.PROVIDER)
    assert same(windows.QUERIES[name](spark, data), duck.sql(windows.ORACLES[name]))
    assert list(tmp_path.glob("stream/state/**/*.zip"))  # its own snapshots; the store on the heap has none
    assert spark.conf.get(windows.PROVIDER) == before


def test_state_of_a_small_stream_has_few_stores(spark, data, duck, tmp_path, monkeypatch):
    """More partitions than the table is worth: each would open a store and save it for every batch."""
    monkeypatch.setattr(windows, "fresh_path", lambda s, n: str(tmp_path / n))
    before = spark.conf.get(windows.PARTITIONS)
    spark.conf.set(windows.PARTITIONS, "24")
    try:
        assert same(windows.QUERIES["stream_unique"](spark, data), duck.sql(windows.ORACLES["stream_unique"]))
        assert spark.conf.get(windows.PARTITIONS) == "24"
    finally:
        spark.conf.set(windows.PARTITIONS, before)
    stores = [p for p in (tmp_path / "stream/state/0").iterdir() if p.name.isdigit()]
    assert len(stores) == spark.sparkContext.defaultParallelism
    assert all(spark.conf.get(k, None) != "false" for k in windows.STATE)


def test_repeats_go_over_batches(spark, tmp_path):
    from pyspark.sql.types import StructType

    source = str(tmp_path / "in")
    # repeats in a batch and in the next one go; rows without a time stay
    for rows in ([(1, "2024-01-01 00:00:00"), (1, "2024-01-01 00:01:00"), (2, "2024-01-01 05:00:00")], [(2, "2024-01-01 05:05:00"), (3, None), (4, "2024-01-01 05:06:00")]):
        spark.createDataFrame(rows, "event_id long, t string").selectExpr("event_id", "CAST(t AS timestamp) AS ts").coalesce(1).write.mode("append").parquet(source)
    stream = windows.stream_of(spark, source, StructType.fromDDL("event_id long, ts timestamp"))
    got = windows.drain(windows.unique_events(stream), partitions=2)
    assert sorted(r["event_id"] for r in got.collect()) == [1, 2, 3, 4]


READ_TABLES = ["block_count_curve", "enough_block_rows", "independence_pairs", "independence_quads", "layout_manifest", "op_udtf_positions", "tail_bounds"]


@pytest.mark.parametrize("name", READ_TABLES)
def test_tables_are_read(spark, data, duck, name):
    found, sql = workloads.QUERIES | relational.QUERIES, workloads.ORACLES | relational.ORACLES
    got = found[name](spark, data)
    assert got.inputFiles() and same(got, duck.sql(sql[name]))


def test_manifest_tells_its_rows(spark, data):
    from blockvar.sources.layout import view_layout

    got = sorted(tuple(r) for r in workloads.QUERIES["layout_manifest"](spark, data).collect())
    assert got == sorted(view_layout(spark, data, "orders").manifest)


def test_script_follows_its_table(spark, tmp_path):
    blocks = []
    for name, prices in (("even", [0.0, 1.0]), ("odd", [0.0, *[1.0] * 99])):
        spark.createDataFrame([(p,) for p in prices], "o_totalprice double").write.parquet(str(tmp_path / name / "orders.parquet"))
        blocks.append(relational.QUERIES["op_sql_script"](spark, str(tmp_path / name)).first())
    assert blocks[0]["b"] > blocks[1]["b"] and blocks[1]["need"] == pytest.approx(0.0099 + (0.0099**2 + 0.0025) ** 0.5, abs=1e-6)


def test_join_nl_is_the_join_of_all_orders_and_customers(spark, data, duck):
    got = relational.QUERIES["op_join_nl"](spark, data)
    assert "CartesianProduct" in got._jdf.queryExecution().executedPlan().toString()
    assert same(got, duck.sql("SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment"))
    assert same(got, duck.sql(relational.ORACLES["op_join_nl"]))
    assert relational.ORACLES["op_join_nl"] == relational.ORACLES["op_join_merge"]


def test_join_nl_on_odd_keys(spark, tmp_path):
    """Keys that are null, negative, wide, missing or held by several customers, and one of more orders than a block holds."""
    import duckdb

    n, con = 2 * relational.BLOCK_ROWS + 5, duckdb.connect()
    con.sql(f"CREATE TABLE orders AS SELECT i AS o_orderkey, CASE WHEN i < {n} THEN 7 WHEN i % 5 = 0 THEN NULL WHEN i % 5 = 1 THEN -i WHEN i % 5 = 2 THEN i + 9000000000000000000 ELSE i % 300 END AS o_custkey, CAST(i % 1000 AS DOUBLE) AS o_totalprice FROM range({n + 2000}) t(i)")
    con.sql("CREATE TABLE customer AS SELECT DISTINCT o_custkey AS c_custkey, CASE WHEN o_custkey % 4 <> 0 THEN 'S' || o_custkey % 4 END AS c_mktsegment FROM orders WHERE o_custkey IS NULL OR o_custkey % 3 <> 0 UNION ALL SELECT 7, 'twice' UNION ALL SELECT NULL, 'none'")
    for t in ("orders", "customer"):
        con.sql(f"COPY {t} TO '{tmp_path}/{t}.parquet' (FORMAT parquet)")
    want = sorted(con.sql(relational.ORACLES["op_join_nl"]).fetchall(), key=str)
    assert sorted(map(tuple, relational.QUERIES["op_join_nl"](spark, str(tmp_path)).collect()), key=str) == want
    assert sum(r[1] for r in want) > 2 * n
    con.sql(f"COPY (SELECT * FROM orders WHERE false) TO '{tmp_path}/orders.parquet' (FORMAT parquet)")
    assert relational.QUERIES["op_join_nl"](spark, str(tmp_path)).collect() == []
