"""Replays of the event log against the batch results."""

import pytest
from pyspark.sql import functions as F

from gapfill.operators.complete import complete, expressions
from gapfill.sources import catalogs
from gapfill.streaming import requests as q

SF = "/root/testdata/sf0.001"
BY_ID = {x[0]: x for x in catalogs.SAMPLE_EXPRESSIONS}
MAPPING = {e: BY_ID[i] for e, i in catalogs.LOG_EXPRESSIONS.items()}


@pytest.fixture()
def replay(spark, tmp_path):
    """Three files of events in time order."""
    df = spark.read.parquet(f"{SF}/events.parquet").orderBy("ts")
    rows = df.count()
    df = df.withColumn("n", F.row_number().over(__import__("pyspark").sql.Window.orderBy("ts", "event_id")) - 1)
    for k in range(3):
        df.filter((F.col("n") * 3 / rows).cast("int") == k).drop("n").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    return f"{tmp_path}/in", tmp_path


def run(stream, name, mode):
    s = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    s.awaitTermination(120)
    assert s.exception() is None


def test_windows_equal_the_batch(spark, replay):
    path, _ = replay
    run(q.counts(q.requests(spark, path, MAPPING), watermark=None), "windows", "complete")
    want = q.counts(q.with_expression(spark.read.parquet(path), MAPPING))
    assert sorted(spark.table("windows").collect()) == sorted(want.collect())
    top = q.topk(want, 2)
    assert top.groupBy("start").count().agg(F.max("count")).first()[0] <= 2
    sliding = q.counts(q.with_expression(spark.read.parquet(path), MAPPING), "1 day", "1 hour")
    assert sliding.agg(F.sum("n")).first()[0] == 24 * want.agg(F.sum("n")).first()[0]


def test_late_rows_and_sessions(spark, replay):
    path, _ = replay
    run(q.counts(q.requests(spark, path, MAPPING)), "closed", "append")
    want = {(r.start, r.query_id): r.n for r in q.counts(q.with_expression(spark.read.parquet(path), MAPPING)).collect()}
    got = {(r.start, r.query_id): r.n for r in spark.table("closed").collect()}
    assert got and all(want[k] >= n for k, n in got.items())
    run(q.bursts(q.requests(spark, path, MAPPING)), "bursts", "append")
    assert spark.table("bursts").count() > 0
    batch = q.bursts(q.with_expression(spark.read.parquet(path), MAPPING))
    assert batch.agg(F.sum("n")).first()[0] == sum(want.values())


def test_requests_are_completed_once(spark, replay):
    path, tmp = replay
    s = q.completing(q.requests(spark, path, MAPPING), catalogs.commerce(spark), f"{tmp}/store", f"{tmp}/out", f"{tmp}/check")
    s.awaitTermination(200)
    assert s.exception() is None
    out = spark.read.parquet(f"{tmp}/out/*")
    assert out.filter("path is null").count() == 0
    log = q.with_expression(spark.read.parquet(path), MAPPING)
    store = complete(expressions(spark, MAPPING.values()), catalogs.commerce(spark))
    assert out.count() == q.answered(log, store).count()
    q.save_store(store, f"{tmp}/saved")
    assert spark.read.parquet(f"{tmp}/saved").count() == store.count()
    q.bucketed_store(spark, store, "saved_completions", 4)
    assert spark.table("saved_completions").count() == store.count()
    spark.sql("DROP TABLE saved_completions")


def test_last_approval_of_each_user(spark, tmp_path):
    rows = [(1, "Q1", "a", "2024-01-01 00:00:00"), (1, "Q1", "b", "2024-01-01 01:00:00"), (2, "Q1", "a", "2024-01-01 02:00:00"), (1, "Q2", "c", "2024-01-01 00:30:00")]
    df = spark.createDataFrame(rows, "user_id long, query_id string, path string, ts string").withColumn("ts", F.to_timestamp("ts"))
    assert {(r.user_id, r.query_id, r.path) for r in q.last_approvals(df).collect()} == {(1, "Q1", "b"), (2, "Q1", "a"), (1, "Q2", "c")}
    versions = spark.createDataFrame([("v1", "2023-01-01"), ("v2", "2024-01-01")], "version string, since string").withColumn("since", F.to_timestamp("since"))
    assert {r.version for r in q.version_at(df, versions).collect()} == {"v2"}
    df.coalesce(1).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(df.schema).parquet(f"{tmp_path}/in")
    state = q.approvals_stream(stream).writeStream.format("memory").queryName("approvals").outputMode("update").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start()
    state.awaitTermination(60)
    assert {(r.user_id, r.query_id, r.path) for r in spark.table("approvals").collect()} == {(1, "Q1", "b"), (2, "Q1", "a"), (1, "Q2", "c")}
    s = q.sink(stream, f"{tmp_path}/out", f"{tmp_path}/check")
    s.awaitTermination(60)
    assert spark.read.parquet(f"{tmp_path}/out").count() == 4
