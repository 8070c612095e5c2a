"""Tracing an alarm back over the topology."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def compared(reported: DataFrame, edges: DataFrame, own: DataFrame) -> DataFrame:
    """node, side, instance, said, should: what each node reported against the OR of what its children reported and what its
    own sensors sent. reported, own: node, side, instance, bitmap; edges: node, parent."""
    below = reported.join(edges.where("parent >= 0"), "node").select(F.col("parent").alias("node"), "side", "instance", "bitmap")
    due = below.unionByName(own.select("node", "side", "instance", "bitmap")).groupBy("node", "side", "instance").agg(F.bit_or("bitmap").alias("should"))
    said = reported.select("node", "side", "instance", F.col("bitmap").alias("said"))
    both = due.join(said, ["node", "side", "instance"], "full_outer")
    return both.select("node", "side", "instance", F.coalesce("said", F.lit(0).cast("long")).alias("said"), F.coalesce("should", F.lit(0).cast("long")).alias("should"))


def trace_deflation(reported: DataFrame, edges: DataFrame, own: DataFrame) -> DataFrame:
    """node, bits: nodes that left out bits which they had received, and how many."""
    lost = F.bit_count(F.col("should").bitwiseAND(F.bitwise_not(F.col("said"))))
    return compared(reported, edges, own).groupBy("node").agg(F.sum(lost).cast("long").alias("bits")).where("bits > 0")


def trace_inflation(reported: DataFrame, edges: DataFrame, own: DataFrame) -> DataFrame:
    """node, bits: nodes that reported bits which nobody sent them, and how many."""
    new = F.bit_count(F.col("said").bitwiseAND(F.bitwise_not(F.col("should"))))
    return compared(reported, edges, own).groupBy("node").agg(F.sum(new).cast("long").alias("bits")).where("bits > 0")


def classify_alarm(inflated: DataFrame, deflated: DataFrame) -> str:
    """inflation, deflation, both, or sketch_noise when no node's report differs from its inputs: a false alarm."""
    up, down = not inflated.isEmpty(), not deflated.isEmpty()
    return "both" if up and down else "inflation" if up else "deflation" if down else "sketch_noise"


def population_timeline(log: DataFrame) -> DataFrame:
    """ts, change, population: the registry's arrivals (+1) and departures (-1) summed over time. log: ts, change. Changes are
    summed for each time before the running sum, whose length is the number of distinct times."""
    from pyspark.sql import Window

    steps = log.groupBy("ts").agg(F.sum("change").alias("change"))
    return steps.withColumn("population", F.sum("change").over(Window.orderBy("ts").rowsBetween(Window.unboundedPreceding, 0)))


def population_at(log: DataFrame, ts) -> DataFrame:
    """population at one time, without a running sum."""
    return log.where(F.col("ts") <= ts).agg(F.coalesce(F.sum("change"), F.lit(0)).alias("population"))
