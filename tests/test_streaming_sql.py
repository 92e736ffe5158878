"""Streams against their batch twins; the SQL surface; plans."""

import pytest
from pyspark.sql import functions as F

from tollpath.plans import registry as reg
from tollpath.sources import graphs as gr
from tollpath.sqlapi import register
from tollpath.streaming import hops as st


@pytest.fixture(scope="module")
def folder(spark, sf_small, tmp_path_factory):
    out = str(tmp_path_factory.mktemp("events") / "e")
    spark.read.parquet(f"{sf_small}/events.parquet").orderBy("ts").repartitionByRange(3, "ts").write.parquet(out)
    return out


def test_hourly_stream_equals_batch(spark, sf_small, folder):
    live = st.run_all(st.hourly(st.watermarked(st.read_events(spark, folder, 10))), "hourly_live", "append")
    batch = st.hourly(gr.observations(spark.read.parquet(f"{sf_small}/events.parquet")))
    # The last windows stay open until the watermark passes them.
    closed = live.agg(F.max("hour")).first()[0]
    want = batch.filter(F.col("hour") <= F.lit(closed))
    assert sorted(map(tuple, live.collect())) == sorted(map(tuple, want.collect())) and live.count() > 100


def test_stateful_hops_and_store(spark, sf_small, folder, tmp_path):
    live = st.run_all(st.stream_hops(st.watermarked(st.read_events(spark, folder, 10))), "hops_live").collect()
    batch = gr.hops(spark.read.parquet(f"{sf_small}/events.parquet")).collect()
    keys = {(r["u"], r["v"], r["ts"].timestamp()) for r in batch}
    assert len(live) > 0.8 * len(batch) and {(r["u"], r["v"], r["ts"].timestamp()) for r in live} <= keys
    store = str(tmp_path / "store")
    df = spark.createDataFrame(live)
    st.store_writer(store)(df.limit(200), 0)
    st.store_writer(store)(df, 1)
    st.store_writer(store)(df, 1)  # a repeated batch
    assert st.store_functions(spark, store, upto=0).count() <= st.store_functions(spark, store).count()
    assert st.affected(spark.createDataFrame([(1, [1, 2]), (2, [3])], "query bigint, path array<bigint>"), spark.createDataFrame([(3,)], "arc bigint")).first()["query"] == 2


def test_sliding_and_sessions(spark, sf_small):
    ob = gr.observations(spark.read.parquet(f"{sf_small}/events.parquet"))
    assert st.smoothed(ob).agg(F.sum("n")).first()[0] == 3 * ob.count()
    assert st.sessions(ob).agg(F.sum("n")).first()[0] == ob.count()


def test_sql_surface(spark):
    register(reg.tiny(spark), "t_arcs")
    rows = spark.sql("SELECT * FROM route(0L, 3L, 0D, 7L)").collect()
    assert [r["arc"] for r in rows] == [0, 1] and rows[-1]["arr"] == 16
    assert spark.sql("SELECT * FROM route(0L, 3L, 0D, 1L)").count() == 0


def test_plans_prune_and_do_not_cross(spark, sf_small):
    for name in ("graph_trade_arcs", "topk_routes", "skyline", "trip_asof_toll"):
        text = reg.QUERIES[name](spark, sf_small)._jdf.queryExecution().toString()
        assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text
    plan = gr.hops(gr.table(spark, sf_small, "events"))._jdf.queryExecution().executedPlan().toString()
    assert "event_type" not in plan
