"""Streams around completion: requests, completions from a store, feedback.

The request log carries event time. Windows count requested expressions, a stream-static join answers them from a store of
completions, misses are completed once for each micro-batch, and approvals keep the last word of each user.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapfill.operators.complete import Options, complete
from gapfill.sources.schema_graph import SchemaGraph

REQUEST_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
WATERMARK = "10 minutes"


def with_expression(events: DataFrame, mapping: dict[str, tuple[str, str, str]]) -> DataFrame:
    """Events with the expression that each type stands for; event time is cast to a timestamp, as watermarks need one."""
    spark = events.sparkSession
    names = F.broadcast(spark.createDataFrame([(t, *x) for t, x in mapping.items()], "event_type string, query_id string, root string, target string"))
    return events.withColumn("ts", F.col("ts").cast("timestamp")).join(names, "event_type")


def asked(events: DataFrame, expressions: list[tuple[str, str, str]], digit: str) -> DataFrame:
    """(query_id, root, target, n_requests): the ten expressions that events ask for by a digit of their props, 0 for the first; others ask for none."""
    names = F.broadcast(events.sparkSession.createDataFrame([(str(i), *x) for i, x in enumerate(expressions)], "digit string, query_id string, root string, target string"))
    counted = events.groupBy(F.regexp_extract("props", digit, 1).alias("digit")).agg(F.count("*").alias("n_requests"))
    return counted.join(names, "digit").select("query_id", "root", "target", "n_requests")


def requests(spark: SparkSession, path: str, mapping: dict[str, tuple[str, str, str]], max_files: int = 1) -> DataFrame:
    """A stream of requests from a folder of Parquet files."""
    stream = spark.readStream.schema(REQUEST_SCHEMA).option("maxFilesPerTrigger", max_files).parquet(path)
    return with_expression(stream, mapping)


def counts(log: DataFrame, window: str = "1 hour", slide: str | None = None, watermark: str | None = WATERMARK) -> DataFrame:
    """Requests by window and expression; late rows beyond the watermark are left out of a stream."""
    log = log.withWatermark("ts", watermark) if watermark and log.isStreaming else log
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return log.groupBy(w.alias("w"), "query_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "query_id", "n")


def topk(counted: DataFrame, k: int = 3) -> DataFrame:
    """The k most requested expressions of each window (batch, or inside foreachBatch)."""
    w = Window.partitionBy("start").orderBy(F.col("n").desc(), "query_id")
    return counted.withColumn("place", F.row_number().over(w)).filter(F.col("place") <= k)


def bursts(log: DataFrame, gap: str = "30 minutes", watermark: str | None = WATERMARK) -> DataFrame:
    """Sessions of a user's requests."""
    log = log.withWatermark("ts", watermark) if watermark and log.isStreaming else log
    s = F.session_window("ts", gap)
    return log.groupBy(s.alias("s"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")


def answered(log: DataFrame, store: DataFrame) -> DataFrame:
    """Requests with their stored completions (null where the store has none)."""
    return log.join(store.select("query_id", "path", "kind", "len"), "query_id", "left")


def completing(log: DataFrame, graph: SchemaGraph, store_path: str, out_path: str, checkpoint: str, options: Options | None = None):
    """Starts a query that answers each micro-batch from the store at `store_path` and adds what is missing there.

    Both outputs are written by batch number, so a batch that runs again replaces its own rows.
    """
    spark = log.sparkSession
    schema = "query_id string, path string, kind int, len int"

    def batch(df: DataFrame, number: int) -> None:
        asked = df.select("query_id", "root", "target").distinct()
        try:
            known = spark.read.schema(schema).parquet(f"{store_path}/*").select("query_id").distinct()
            missing = asked.join(known, "query_id", "left_anti")
        except Exception as e:  # the first batch finds no store yet
            if "PATH_NOT_FOUND" not in str(e):
                raise
            missing = asked
        if not missing.isEmpty():
            # an expression without any completion is kept with a null path, so that it is not searched again
            found = complete(missing, graph, options).select("query_id", "path", "kind", "len")
            missing.select("query_id").distinct().join(found, "query_id", "left").select("query_id", "path", "kind", "len").write.mode("overwrite").parquet(f"{store_path}/batch={number}")
        store = spark.read.schema(schema).parquet(f"{store_path}/*")
        answered(df, store).write.mode("overwrite").parquet(f"{out_path}/batch={number}")

    return log.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def last_approvals(approvals: DataFrame) -> DataFrame:
    """The last approval of each user and expression, in a batch; ties go to the larger path."""
    last = F.max_by("path", F.struct("ts", "path"))
    return approvals.groupBy("user_id", "query_id").agg(last.alias("path"), F.max("ts").alias("ts"))


def approvals_stream(approvals: DataFrame, watermark: str = WATERMARK) -> DataFrame:
    """The same for a stream in update mode, kept in a state of one row for each user and expression.

    Arbitrary state needs the RocksDB store, which is set for the session's next streaming queries.
    """
    import pandas as pd
    from pyspark.sql.streaming import StatefulProcessor

    class Last(StatefulProcessor):
        def init(self, handle) -> None:
            self.last = handle.getValueState("last", "ts timestamp, path string")

        def handleInputRows(self, key, rows, timer):  # noqa: N802
            best = self.last.get() if self.last.exists() else None
            for df in rows:
                for ts, path in zip(df["ts"], df["path"], strict=True):
                    ts = ts.to_pydatetime()
                    if best is None or (ts, path) > (best[0], best[1]):
                        best = (ts, path)
            self.last.update(best)
            yield pd.DataFrame({"user_id": [key[0]], "query_id": [key[1]], "path": [best[1]], "ts": [best[0]]})

        def close(self) -> None:
            pass

    approvals.sparkSession.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    keyed = approvals.withWatermark("ts", watermark).groupBy("user_id", "query_id")
    return keyed.transformWithStateInPandas(Last(), "user_id long, query_id string, path string, ts timestamp", "update", "None")


def version_at(log: DataFrame, versions: DataFrame) -> DataFrame:
    """As-of join: each request with the schema version valid at its time (versions: version, since).

    Versions become intervals; the few of them are broadcast for the range join.
    """
    until = F.lead("since").over(Window.orderBy("since"))
    spans = F.broadcast(versions.select("version", "since", until.alias("until")))
    return log.join(spans, (F.col("ts") >= F.col("since")) & (F.col("until").isNull() | (F.col("ts") < F.col("until"))), "left").drop("since", "until")


def sink(df: DataFrame, path: str, checkpoint: str):
    """A checkpointed Parquet sink that takes what is there and stops."""
    return df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def save_store(completions: DataFrame, path: str) -> None:
    """Completions as a Parquet store, by target name."""
    completions.select("query_id", "root", "target", "path", "kind", "len").write.mode("overwrite").partitionBy("target").parquet(path)


def bucketed_store(spark: SparkSession, completions: DataFrame, name: str, buckets: int = 16) -> None:
    """The same as a bucketed table, so that joins with logs bucketed alike need no shuffle."""
    completions.select("query_id", "root", "target", "path", "kind", "len").write.mode("overwrite").bucketBy(buckets, "query_id").sortBy("query_id").saveAsTable(name)
