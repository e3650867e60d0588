"""Settings that hold while rounds run, and tables in the shared folder."""

from __future__ import annotations

import tempfile
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


@contextmanager
def round_settings(spark: SparkSession, num_parts: int, rows_a_batch: int = 0):
    """Co-partitioned plans: `num_parts` shuffle partitions, no re-planning and no broadcast inside the loop.

    Sides of a join that are dealt by a part of its keys count as co-partitioned, so a placement needs no exchange.
    `rows_a_batch`: rows that go to Python at a time, where other than by the session.
    """
    held = {
        "spark.sql.adaptive.enabled": "false",
        "spark.sql.shuffle.partitions": str(num_parts),
        "spark.sql.autoBroadcastJoinThreshold": "-1",
        "spark.sql.requireAllClusterKeysForCoPartition": "false",
    }
    if rows_a_batch:
        held["spark.sql.execution.arrow.maxRecordsPerBatch"] = str(rows_a_batch)
    before = {k: spark.conf.get(k, None) for k in held}
    try:
        for k, v in held.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder of the session; one of our own only where none is set and all runs on one machine."""
    sc = spark.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="rounds-"))
    return sc._jsc.sc().getCheckpointDir().get()


def reliable(df: DataFrame) -> DataFrame:
    """Cuts the lineage with a checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def forget(df: DataFrame | None) -> None:
    """Deletes the files of a checkpoint that nothing reads any more."""
    if df is None:
        return
    plan = df._jdf.queryExecution().logical()
    if plan.nodeName() != "LogicalRDD" and not plan.getClass().getSimpleName().startswith("LogicalRDD"):
        return
    file = plan.rdd().getCheckpointFile()
    if file.isDefined():
        jvm = df.sparkSession._jvm
        path = jvm.org.apache.hadoop.fs.Path(file.get())
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)
