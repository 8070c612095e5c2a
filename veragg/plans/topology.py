"""Aggregation topologies: who merges whose partial states."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import h60


def tree(spark: SparkSession, nodes: int, fanout: int = 2) -> DataFrame:
    """node, parent, depth of a heap-shaped tree; the root 0 has parent -1."""
    rows = spark.range(nodes).select(F.col("id").alias("node"))
    parent = F.when(F.col("node") == 0, F.lit(-1)).otherwise(F.floor((F.col("node") - 1) / fanout)).cast("long")
    depth = F.floor(F.ln(F.col("node") * (fanout - 1) + 1) / F.lit(math.log(fanout)) + 1e-9).cast("int") if fanout > 1 else F.col("node").cast("int")
    return rows.select("node", parent.alias("parent"), depth.alias("depth"))


def dag(spark: SparkSession, width: int, depth: int) -> DataFrame:
    """node, parent, depth of layers of width nodes, each sending to two nodes of the layer above; the root 0 is alone."""
    rows = spark.range(1, width * depth + 1).select(F.col("id").alias("node"), (F.floor((F.col("id") - 1) / width) + 1).cast("int").alias("depth"))
    slot = (F.col("node") - 1) % width
    above = (F.col("depth") - 2) * width + 1
    two = F.when(F.col("depth") == 1, F.array(F.lit(0).cast("long"))).otherwise(F.array((above + slot).cast("long"), (above + (slot + 1) % width).cast("long")))
    edges = rows.select("node", F.explode(two).alias("parent"), "depth")
    return edges.unionByName(spark.range(1).select(F.lit(0).cast("long").alias("node"), F.lit(-1).cast("long").alias("parent"), F.lit(0).alias("depth")))


def leaf_of(key: Column, leaves: int, first_leaf: int, salt: str = "leaf") -> Column:
    """The node at which a sensor enters, by hash; another salt makes another, redundant, tree."""
    return (h60(salt, key) % leaves + first_leaf).cast("long")


def tree_leaves(nodes: int, fanout: int = 2) -> tuple[int, int]:
    """First leaf and number of leaves of a heap-shaped tree."""
    first = (nodes - 2) // fanout + 1 if nodes > 1 else 0
    return first, nodes - first


def ancestors(node: Column, fanout: int, levels: int) -> Column:
    """A node and its ancestors in a heap-shaped tree, without joins or loops over edges."""
    out, now = [node], node
    for _ in range(levels):
        now = F.when(now > 0, F.floor((now - 1) / fanout).cast("long"))
        out.append(now)
    return F.filter(F.array(*out), lambda x: x.isNotNull())


def node_states(cells: DataFrame, fanout: int, levels: int) -> DataFrame:
    """node, side, instance, bitmap at every node of a tree: each leaf's bitmaps (leaf, side, instance, bitmap) are ORed into
    all of its ancestors in one aggregate."""
    rows = cells.withColumn("node", F.explode(ancestors(F.col("leaf"), fanout, levels)))
    return rows.groupBy("node", "side", "instance").agg(F.bit_or("bitmap").alias("bitmap"))


def dag_states(cells: DataFrame, edges: DataFrame, depth: int) -> DataFrame:
    """node, side, instance, bitmap at every node of a layered DAG, layer by layer: as many rounds as layers, whatever the data."""
    now = cells.select(F.col("leaf").alias("node"), "side", "instance", "bitmap")
    all_ = now
    for _ in range(depth):
        up = now.join(edges.where("parent >= 0"), "node").groupBy(F.col("parent").alias("node"), "side", "instance").agg(F.bit_or("bitmap").alias("bitmap"))
        all_, now = all_.unionByName(up), up
    return all_.groupBy("node", "side", "instance").agg(F.bit_or("bitmap").alias("bitmap"))


def path_survival(sensors: DataFrame, routes: DataFrame, hostile: DataFrame) -> DataFrame:
    """sensor_id, survives: whether at least one of a sensor's routes (sensor_id, route, node) meets no hostile node (node)."""
    marked = routes.join(hostile.select("node").distinct().withColumn("bad", F.lit(1)), "node", "left")
    each = marked.groupBy("sensor_id", "route").agg(F.max(F.coalesce("bad", F.lit(0))).alias("bad"))
    best = each.groupBy("sensor_id").agg(F.min("bad").alias("bad"))
    return sensors.select("sensor_id").join(best, "sensor_id", "left").select("sensor_id", (F.coalesce("bad", F.lit(1)) == 0).alias("survives"))


def coverage_distribution(edges: DataFrame, nodes: int, fanout: int) -> DataFrame:
    """coverage (share of all nodes below, itself included), aggregators: how many nodes cover how much of a tree."""
    levels = int(edges.agg(F.max("depth").alias("d")).first()["d"] or 0)
    up = edges.select(F.explode(ancestors(F.col("node"), fanout, levels)).alias("above"))
    share = up.groupBy("above").agg((F.count(F.lit(1)) / F.lit(float(nodes))).alias("coverage"))
    return share.groupBy("coverage").agg(F.count(F.lit(1)).alias("aggregators"))


def expected_bias(distribution: DataFrame, bias_at: DataFrame) -> DataFrame:
    """The bias that a randomly placed attacker achieves: bias_at (coverage, bias) at the greatest measured coverage that
    does not exceed the node's."""
    b = bias_at.select(F.col("coverage").alias("c"), "bias")
    rows = distribution.join(b, F.col("c") <= F.col("coverage"), "left")
    at = rows.groupBy("coverage", "aggregators").agg(F.max_by("bias", "c").alias("bias"))
    return at.agg((F.sum(F.coalesce("bias", F.lit(0.0)) * F.col("aggregators")) / F.sum("aggregators")).alias("expected_bias"))
