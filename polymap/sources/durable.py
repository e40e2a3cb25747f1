"""Cutting lineage through the checkpoint folder that the cluster names."""

from __future__ import annotations

import tempfile
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

MEASURED = {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.autoBroadcastJoinThreshold": "10MB"}


@contextmanager
def measured_broadcasts(spark: SparkSession) -> Iterator[None]:
    """Sides of joins are broadcast by their measured size only: a compressed file's says little of its rows.

    For jobs that are planned and run inside; both settings are put back.
    """
    before = {name: spark.conf.get(name, None) for name in MEASURED}
    try:
        for name, value in MEASURED.items():
            if not (before[name] or "").startswith("-"):
                spark.conf.set(name, value)
        yield
    finally:
        for name, value in before.items():
            spark.conf.unset(name) if value is None else spark.conf.set(name, value)


def durable(df: DataFrame) -> DataFrame:
    """An eager checkpoint in spark.checkpoint.dir. Only a local master gets a folder of its own where that is unset."""
    spark = df.sparkSession
    if not spark.conf.get("spark.checkpoint.dir", None) and not spark.sparkContext.getCheckpointDir():
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="polymap-checkpoint-"))
    return df.checkpoint(eager=True)


def discard(stored: DataFrame) -> None:
    """Delete what durable() wrote for a frame that nobody reads any more."""
    written = stored._jdf.queryExecution().analyzed().rdd().getCheckpointFile()
    if written.isDefined():
        context = stored.sparkSession.sparkContext
        path = context._jvm.org.apache.hadoop.fs.Path(written.get())
        path.getFileSystem(context._jsc.hadoopConfiguration()).delete(path, True)
