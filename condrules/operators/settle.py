"""Cutting plans: a written copy of a DataFrame in the shared checkpoint folder."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: the one that the session names.

    Only a local session, whose executors are the driver, may leave it unnamed; it
    gets a folder of this process.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("name a folder that all executors share in spark.checkpoint.dir")
    if "folder" not in _own:
        _own["folder"] = "file://" + tempfile.mkdtemp(prefix="condrules-checkpoint-")
    return _own["folder"]


_own: dict[str, str] = {}


def settled(df: DataFrame) -> DataFrame:
    """``df.checkpoint()``: computed once, short plan, safe when an executor is lost.

    Spark deletes a copy once nothing refers to it any more where
    ``spark.cleaner.referenceTracking.cleanCheckpoints`` is set.
    """
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint()
