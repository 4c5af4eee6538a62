"""Frames written to the folder that driver and executors share, so that later plans begin at them."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame


def kept(df: DataFrame, held: list[DataFrame]) -> DataFrame:
    """df, read again from its checkpoint: without its lineage, and in as few partitions as its rows need (a persisted frame has all shuffle partitions).

    On a cluster without a checkpoint folder df is persisted instead, and added to held."""
    context = df.sparkSession.sparkContext
    root = context.getConf().get("spark.checkpoint.dir") or context.getCheckpointDir()
    if root is None and context.master.startswith("local"):
        root = "file://" + tempfile.mkdtemp(prefix="shared-")
    if root is None:
        held.append(df.persist())
        return df
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(root)
    return df.select("*").checkpoint()
