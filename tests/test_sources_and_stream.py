import importlib.util
import os

import pytest
from pyspark.sql import functions as F

from graftwork import registry
from graftwork.operators import components as C
from graftwork.sources import graphs as R, tables as T
from graftwork.streaming import incremental as I

KEYS = ["cc_relabel_tail_shipment", "app_geo", "gen_rmat_10n", "step_relabel_round1", "size_histogram", "join_asof_purchase", "agg_cube_geo", "label_spread", "transactions_w32_round1", "spanning_forest_shipment", "root_depths_shared_lines", "component_graph_pages", "label_diff_pages", "theory_sort_beats", "theory_pram_cost"]


@pytest.fixture(scope="module")
def duck(tiny):
    import duckdb

    con = duckdb.connect()
    for name in os.listdir(tiny):
        con.sql(f"CREATE VIEW {name.split('.')[0]} AS FROM '{tiny}/{name}'")
    return con


@pytest.mark.parametrize("key", KEYS)
def test_query_equals_sql(spark, duck, tiny, key):
    df = registry.queries()[key](spark, tiny)
    cols = sorted(df.columns)
    other = duck.sql(registry.oracle_sql()[key])
    assert sorted(other.columns) == cols
    assert sorted(map(tuple, df.select(*cols).collect()), key=repr) == sorted(other.select(*cols).fetchall(), key=repr)


GENERATED = ["gen_path", "gen_star", "gen_torus40", "gen_zigzag", "source_synthetic_torus"]


@pytest.mark.parametrize("key", GENERATED)
def test_generated_graphs_cover_any_orders(spark, tmp_path, key):
    """Any number of keys, with gaps, a repeated one and a null; at 1 and 41 keys a torus row is a single place."""
    import duckdb

    for n in (1, 2, 41, 83, 160):
        rows = [(7 * i + i % 3,) for i in range(n)] + [(0,), (None,)]
        spark.createDataFrame(rows, "o_orderkey long").write.parquet(f"{tmp_path}/{n}/orders.parquet")
        con = duckdb.connect()
        con.sql(f"CREATE VIEW orders AS FROM '{tmp_path}/{n}/orders.parquet/*.parquet'")
        got = registry.queries()[key](spark, f"{tmp_path}/{n}")
        ids = {x for r in got.collect() for x in r}
        assert ids == ({r[0] for r in rows if r[0] is not None} if n > 1 else set())
        assert sorted(map(tuple, got.select("u", "v").collect())) == sorted(con.sql(registry.oracle_sql()[key]).select("u", "v").fetchall())


MONTHLY = ["theory_breakeven", "theory_giant_series", "theory_lemma_bounds", "theory_pram_cost", "theory_relabel_bound", "theory_sort_beats", "theory_sort_cost"]


@pytest.mark.parametrize("key", MONTHLY)
def test_closed_forms_read_the_orders(spark, duck, tiny, key):
    df = registry.queries()[key](spark, tiny)
    assert df.inputFiles() and df.inputFiles()[0].endswith("orders.parquet")
    want = sorted(duck.sql(registry.oracle_sql()[key]).select(*df.columns).fetchall())
    assert len(want) >= 12 and sorted(map(tuple, df.collect())) == want


def test_every_oracle_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_entry_file_imports(spark):
    spec = importlib.util.spec_from_file_location("entry_file", os.path.join(os.path.dirname(__file__), "..", "__spark_entry__.py"))
    module = importlib.util.module_from_spec(spec)
    spec.loader.exec_module(module)
    assert set(registry.queries()) <= set(module.queries())
    assert module.entry(spark).select("comp").distinct().count() == 810


@pytest.mark.parametrize("fmt", ["csv", "json", "orc", "parquet"])
def test_edge_round_trip(spark, tmp_path, fmt):
    e = spark.createDataFrame([(1, 2), (3, 4)], "u long, v long")
    T.write_edges(e, str(tmp_path / "e"), fmt)
    assert sorted(map(tuple, T.read_edges(spark, str(tmp_path / "e"), fmt).collect())) == [(1, 2), (3, 4)]


def test_labels_round_trip_and_dense_ids(spark, tmp_path):
    x = spark.createDataFrame([(1, 1), (2, 1)], "id long, comp long")
    T.write_labels(x, str(tmp_path / "l"), 2)
    assert T.read_labels(spark, str(tmp_path / "l")).count() == 2
    keys = spark.createDataFrame([("b",), ("a",), ("b",), (None,)], "k string")
    assert sorted(map(tuple, T.densify_ids(keys, "k").collect())) == [("a", 0), ("b", 1)]


def test_batches_in_any_order_give_the_batch_answer(spark, tmp_path):
    e = spark.range(200).select((F.col("id") * 7 % 150).alias("u"), (F.col("id") * 13 % 150).alias("v"), (F.col("id") % 3).alias("b"))
    state = I.IncrementalLabels(spark, str(tmp_path / "labels"))
    for k, b in enumerate((2, 0, 1)):
        state.add_batch(e.where(F.col("b") == b), k)
    state.add_batch(e.where("b = 1"), 2)  # a replay
    want = {r["id"]: r["comp"] for r in C.components_relabeling(e).labels.collect()}
    assert {r["id"]: r["comp"] for r in state.read().collect()} == want


def test_stream_end_to_end(spark, tmp_path, tiny):
    src = str(tmp_path / "in")
    events = spark.read.parquet(f"{tiny}/events.parquet")
    events.repartition(3).write.parquet(src)
    stream = I.window_edges(I.read_events(spark, src, events.schema), "1 day", watermark="40 days").select("u", "v")
    state = I.IncrementalLabels(spark, str(tmp_path / "labels"))
    query = state.start(stream, str(tmp_path / "check"))
    query.awaitTermination(120)
    batch = I.window_edges(events.withColumn("ts", F.col("ts").cast("timestamp")), "1 day").select("u", "v")
    want = {r["id"]: r["comp"] for r in C.components_relabeling(batch).labels.collect()}
    assert {r["id"]: r["comp"] for r in state.read().collect()} == want


def test_isolated_ids_stay(spark, tiny):
    edges, ids = R.graph(spark, tiny, "random_2n")
    assert C.components_relabeling(edges, ids).labels.count() == R.vertex_count(spark, tiny, 2)


def test_maps_are_compacted_and_old_ones_go(spark, tmp_path):
    e = spark.range(400).select((F.col("id") * 7 % 300).alias("u"), (F.col("id") * 13 % 300).alias("v"), (F.col("id") % 9).alias("b"))
    state = I.IncrementalLabels(spark, str(tmp_path / "labels"), compact_every=2)
    for b in range(9):
        state.add_batch(e.where(F.col("b") == b), b)
    state.add_batch(e.where("b = 8"), 8)  # a replay
    want = {r["id"]: r["comp"] for r in C.components_relabeling(e).labels.collect()}
    assert {r["id"]: r["comp"] for r in state.read().collect()} == want
    assert len(state.versions("whole")) <= 2 and len(state.versions("map")) < 9


def test_stateful_and_late_rows(spark, tmp_path, tiny):
    events = spark.read.parquet(f"{tiny}/events.parquet")
    src = str(tmp_path / "in")
    events.repartition(2).write.parquet(src)
    stream = I.read_events(spark, src, events.schema)
    for name, df in (("totals", I.user_totals(stream)), ("static", I.with_customers(stream, spark.read.parquet(f"{tiny}/customer.parquet")))):
        writer = df.writeStream.format("memory").queryName(name).option("checkpointLocation", str(tmp_path / name)).outputMode("update" if name == "totals" else "append")
        q = writer.trigger(availableNow=True).start()
        q.awaitTermination(120)
        assert I.late_rows(q) == 0
    got = {r["user_id"]: r["n"] for r in spark.table("totals").groupBy("user_id").agg(F.max("n").alias("n")).collect()}
    assert got == {r["user_id"]: r["n"] for r in events.groupBy("user_id").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert spark.table("static").count() == events.join(spark.read.parquet(f"{tiny}/customer.parquet"), F.col("user_id") == F.col("c_custkey")).count()


def test_compressed_edge_lists(spark, tmp_path):
    e = spark.range(50).select(F.col("id").alias("u"), (F.col("id") + 1).alias("v"))
    T.write_edges(e, str(tmp_path / "e"), "csv", compression="gzip")
    assert all(f.endswith(".gz") for f in os.listdir(tmp_path / "e") if f.startswith("part"))
    assert T.read_edges(spark, str(tmp_path / "e"), "csv").exceptAll(e).count() == 0


def test_bucketed_labels_are_joined_where_they_lie(spark, tmp_path):
    labels = spark.range(1000).select("id", (F.col("id") % 7).alias("comp"))
    for side in ("one", "two"):
        T.save_bucketed(labels, f"bucketed_{side}", 4, str(tmp_path / side))
    try:
        one, two = spark.table("bucketed_one"), spark.table("bucketed_two").withColumnRenamed("comp", "other")
        joined = one.hint("merge").join(two, "id")
        assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString()
        assert joined.where("comp = other").count() == 1000
    finally:
        for side in ("one", "two"):
            spark.sql(f"DROP TABLE IF EXISTS bucketed_{side}")


def test_streamed_windows_equal_batch(spark, tmp_path, tiny):
    events = spark.read.parquet(f"{tiny}/events.parquet")
    src = str(tmp_path / "in")
    events.coalesce(1).write.parquet(src)
    stream, batch = I.read_events(spark, src, events.schema), events.withColumn("ts", F.col("ts").cast("timestamp"))
    cases = {
        "sliding": (I.window_edges(stream, "2 days", "1 day"), I.window_edges(batch, "2 days", "1 day"), "append"),
        "sessions": (I.session_edges(stream.withWatermark("ts", "1 hour")), I.session_edges(batch), "complete"),
    }
    for name, (df, want, mode) in cases.items():
        q = df.writeStream.format("memory").queryName(f"w_{name}").option("checkpointLocation", str(tmp_path / name)).outputMode(mode).trigger(availableNow=True).start()
        assert q.awaitTermination(120)
        got = spark.table(f"w_{name}").distinct()
        assert got.count() == want.count() and got.exceptAll(want).count() == 0
