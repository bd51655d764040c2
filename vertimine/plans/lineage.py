"""Cutting the lineage of level loops at shared written copies."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame


def shared_folder(spark) -> str:
    """The folder of spark.checkpoint.dir. Only a local session without one, as in tests, gets a folder of its own."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    context = spark.sparkContext._jsc.sc()
    if not where and context.getCheckpointDir().isDefined():
        where = context.getCheckpointDir().get()
    if not where and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a shared folder")
    where = where or tempfile.mkdtemp(prefix="levels-")
    if not context.getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(where)
    return where


def cut(df: DataFrame) -> DataFrame:
    """A copy in the shared folder, so a lost executor loses nothing."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)
