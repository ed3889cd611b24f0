"""Shared helpers: table access, durable intermediate tables, size-checked broadcasts."""

from __future__ import annotations

import os
import tempfile
import uuid

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are maximal runs of anything but the ASCII white space bytes.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, through Spark's own reader, so that any store works."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the session names it.

    Only where `spark.checkpoint.dir` is unset and all runs on one machine, as in tests, a local one is made.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
    base = os.path.join(tempfile.gettempdir(), "checkpoints")
    os.makedirs(base, exist_ok=True)
    return "file://" + base


def staged(df: DataFrame, name: str, partition_by: str | None = None) -> DataFrame:
    """`df` written as Parquet to the shared folder and read again.

    Cuts the lineage durably: a lost executor costs no recomputation of what came before, and
    the planner sees the true size of what was written.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"
    writer = df.write.mode("overwrite")
    (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Empties tables made by `staged` that nothing reads any more, as what was made of them is staged itself."""
    for df in tables:
        nothing = df.sparkSession.createDataFrame([], df.schema)
        nothing.write.mode("overwrite").parquet(df.staged_path)


def release(spark: SparkSession) -> None:
    """Lets go of the shuffle files of finished steps: Spark deletes them once the driver has collected what refers to them."""
    import gc

    gc.collect()
    spark.sparkContext._jvm.System.gc()


#: Rows (of a few hundred bytes at most) that may be broadcast.
MOST_BROADCAST = 200_000


def broadcast_if_small(df: DataFrame, rows: int, most: int = MOST_BROADCAST) -> DataFrame:
    """A broadcast hint if `rows`, counted beforehand, is within `most`; else Spark's own choice."""
    return F.broadcast(df) if rows <= most else df


def join_hot_safe(left: DataFrame, right: DataFrame, key: str | list[str], weight: str, hot: int, how: str = "left") -> DataFrame:
    """`left` join `right` on `key`, where `right` is unique by `key` and `weight` counts its rows in `left`.

    Keys of at least `hot` rows are broadcast: there can be no more of them than rows/hot. The
    others meet in a shuffle in which no key is heavier than `hot` rows.
    """
    heavy = right.filter(F.col(weight) >= hot)
    light = right.filter(F.col(weight) < hot)
    by_broadcast = left.join(F.broadcast(heavy), key, "inner")
    rest = left.join(F.broadcast(heavy.select(*([key] if isinstance(key, str) else key))), key, "left_anti")
    return by_broadcast.unionByName(rest.join(light, key, how))


def fresh(df: DataFrame, stem: str) -> str:
    """A column name that `df` does not have, whatever extra columns it carries."""
    taken = {c.lower() for c in df.columns}
    name = f"_{stem}"
    while name.lower() in taken:
        name = "_" + name
    return name


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


#: Bytes of rows that a Python worker holds at once (a longer row comes alone).
BATCH_BYTES = 2 << 20
BATCH_CONF = "spark.sql.execution.arrow.maxBytesPerBatch"
FREED_ONCE = 24 << 20


def map_in_arrow(df: DataFrame, run, schema) -> DataFrame:
    """`df.mapInArrow` with batches bounded in bytes, as a few texts may be very long.

    The C library hands blocks above a threshold back to the system as soon as they are freed, so that arrays of a megabyte are paged in
    anew each time; freeing one larger block raises the threshold for the life of the worker.
    """

    def roomy(batches):
        np.empty(FREED_ONCE, np.uint8)
        yield from run(batches)

    df.sparkSession.conf.set(BATCH_CONF, str(BATCH_BYTES))
    return df.mapInArrow(roomy, schema)
