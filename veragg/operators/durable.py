"""Cuts of the lineage on storage that all executors share."""

from __future__ import annotations

import os
import tempfile

from pyspark.sql import DataFrame


def settle(df: DataFrame) -> DataFrame:
    """The rows in the checkpoint folder that the cluster names. Only a session on one machine gets a folder of our own where none
    is named; on a cluster its executors would not see it, so that is an error."""
    context = df.sparkSession.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        named = df.sparkSession.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir")
        if not named and not context.master.startswith("local"):
            raise RuntimeError("name a folder that driver and executors share in spark.checkpoint.dir")
        context.setCheckpointDir(named or os.path.join(tempfile.gettempdir(), "veragg-checkpoints"))
    return df.checkpoint()
