"""Durable intermediate tables: loops cut their lineage by writing Parquet to the shared folder of the session."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession


def scratch_dir(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir. Where the session names none, a temporary one on a single machine, as in tests;
    an error on a cluster, whose executors don't share it."""
    shared = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not shared:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="labelreach-"))
        shared = spark.sparkContext.getCheckpointDir()
    return shared.rstrip("/")


def new_path(spark: SparkSession, label: str) -> str:
    """A fresh path there, which goes when the application ends."""
    path = f"{scratch_dir(spark)}/tables/{label}-{uuid.uuid4().hex}"
    jvm_path = spark._jvm.org.apache.hadoop.fs.Path(path)
    jvm_path.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(jvm_path)
    return path


def settle(df: DataFrame, label: str = "part") -> DataFrame:
    """Writes a frame and reads it back."""
    path = new_path(df.sparkSession, label)
    df.write.parquet(path)
    table = df.sparkSession.read.schema(df.schema).parquet(path)
    table.settled_at = path
    return table


def release(*tables: DataFrame | None) -> None:
    """Deletes tables of ``settle`` that nothing reads any more, and lets the session drop the shuffle files of finished
    queries, which it does once the driver has collected these. Frames that ``settle`` didn't give stay."""
    spark = None
    for t in tables:
        path = getattr(t, "settled_at", None) if t is not None else None
        if isinstance(path, str):
            spark = t.sparkSession
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
    if spark is not None:
        spark._jvm.System.gc()


def settle_measured(df: DataFrame, label: str, *measures: Column, write=settle) -> tuple[DataFrame, dict]:
    """The same, with aggregates of the rows taken while they are written."""
    seen = Observation()
    table = write(df.observe(seen, *measures), label)
    return table, seen.get or table.agg(*measures).first().asDict()
