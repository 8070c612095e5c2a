"""Polls over event time. The same plan runs over a table and over a stream."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import lowest_zero, one_bit
from ..operators import poll, sketch
from ..operators.estimate import lowest_zero_estimate
from ..spec import PollSpec


def window_bitmaps(events: DataFrame, spec: PollSpec, span: str, slide: str | None = None, ts: str = "ts") -> DataFrame:
    """start, side, instance, bitmap for each window. ORs are idempotent, so repeated or re-delivered events change nothing."""
    w = F.window(F.col(ts), span, slide) if slide else F.window(F.col(ts), span)
    rows = sketch.positions(sketch.votes(events.withColumn("__w", w), spec, ("__w",)), spec)
    maps = rows.groupBy("__w", "side", "instance").agg(F.bit_or(one_bit(F.col("level"))).alias("bitmap"))
    return maps.select(F.col("__w.start").alias("start"), "side", "instance", "bitmap")


def window_estimates(maps: DataFrame, spec: PollSpec) -> DataFrame:
    """start, y_hat, w_hat from window bitmaps."""
    sums = maps.groupBy("start", "side").agg(F.sum(lowest_zero(F.col("bitmap"))).alias("s"))
    e = lowest_zero_estimate(F.col("s"), spec.instances)
    return sums.groupBy("start").agg(*[F.coalesce(F.max(F.when(F.col("side") == s, e)), F.lit(0.0)).alias(n) for s, n in ((True, "y_hat"), (False, "w_hat"))])


def verified_windows(events: DataFrame, spec: PollSpec, span: str, slide: str | None = None, ts: str = "ts") -> DataFrame:
    """start, y_hat, w_hat, population, rejected and the checks of a verified poll for each window of a table of events. The population
    of a window is the sensors that are registered as active in it."""
    w = F.window(F.col(ts), span, slide) if slide else F.window(F.col(ts), span)
    needed = dict.fromkeys([*spec.identity, spec.sensor, *(c for c in events.columns if c in spec.pred)])
    rows = events.select(*needed, w.alias("__w")).withColumn("start", F.col("__w.start")).drop("__w")
    return poll.verified_poll_by(rows, spec, ("start",))


def session_polls(events: DataFrame, sensor: str, pred: str, gap: str, ts: str = "ts") -> DataFrame:
    """sensor_id, start, yes, no for each sensor's sessions."""
    side = F.coalesce(F.expr(pred), F.lit(False))
    rows = events.groupBy(F.col(sensor).alias("sensor_id"), F.session_window(F.col(ts), gap).alias("w")).agg(F.count_if(side).alias("yes"), F.count_if(~side).alias("no"))
    return rows.select("sensor_id", F.col("w.start").alias("start"), "yes", "no")


def stream_bitmaps(stream: DataFrame, spec: PollSpec, span: str, late: str, slide: str | None = None, ts: str = "ts") -> DataFrame:
    """window_bitmaps over a stream with a watermark: events later than that are dropped by policy; in update mode each batch
    emits the windows whose bitmaps changed."""
    w: Column = F.window(F.col(ts), span, slide) if slide else F.window(F.col(ts), span)
    marked = stream.withWatermark(ts, late)
    voted = marked.select(F.col(ts), F.lit(None).cast("string").alias("pad"), F.col(spec.sensor).alias("sensor_id"), sketch.canon(*spec.identity).alias("key"), spec.side().alias("side"))
    rows = sketch.positions(voted, spec)
    maps = rows.groupBy(w.alias("w"), "side", "instance").agg(F.bit_or(one_bit(F.col("level"))).alias("bitmap"))
    return maps.select(F.col("w.start").alias("start"), "side", "instance", "bitmap")


def deduplicated(stream: DataFrame, identity: tuple[str, ...], late: str, ts: str = "ts") -> DataFrame:
    """Each record once within the watermark; sketches do not need it, counts do."""
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark(list(identity))
