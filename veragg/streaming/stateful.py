"""A long-lived partial state for each group of a stream: r bitmaps a side, updated in place."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import sketch
from ..plans.adversary import count_of
from ..spec import PollSpec


def running_polls(stream: DataFrame, spec: PollSpec, group: str) -> DataFrame:
    """group, y_hat, w_hat after each batch in which the group had records. The state is 2 r numbers, whatever it has seen."""
    r = spec.instances
    kind = stream.schema[group].dataType.simpleString()
    rows = sketch.positions(sketch.votes(stream, spec, (group,)), spec).select(group, "side", "instance", "level")

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = np.array(state.get[0] if state.exists else [0] * (2 * r), np.int64).view(np.uint64).copy()
        for b in batches:
            at = b["side"].to_numpy(bool) * r + b["instance"].to_numpy(np.int64)
            np.bitwise_or.at(held, at, np.uint64(1) << b["level"].to_numpy(np.uint64))
        state.update((held.view(np.int64).tolist(),))
        yield pd.DataFrame({group: [key[0]], "y_hat": [count_of(held[r:])], "w_hat": [count_of(held[:r])]})

    return rows.groupBy(group).applyInPandasWithState(update, f"`{group}` {kind}, y_hat double, w_hat double", "bitmaps array<long>", "update", GroupStateTimeout.NoTimeout)


def upsert_bitmaps(stream: DataFrame, path: str, checkpoint: str, spec: PollSpec):
    """A query that keeps the latest window bitmaps in a Parquet folder: each batch is ORed with what is there and written as a
    new version; a batch that is delivered twice changes nothing. Returns the started streaming query."""

    def put(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        fs = spark._jvm.org.apache.hadoop.fs
        old = fs.Path(f"{path}/v={number - 1}")
        rows = batch
        if old.getFileSystem(spark._jsc.hadoopConfiguration()).exists(old):
            rows = rows.unionByName(spark.read.parquet(f"{path}/v={number - 1}"))
        rows.groupBy("start", "side", "instance").agg(F.bit_or("bitmap").alias("bitmap")).write.mode("overwrite").parquet(f"{path}/v={number}")

    return stream.writeStream.outputMode("update").foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
