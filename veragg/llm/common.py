"""What the corpus operators share: reading, let-bindings in expressions, durable cuts of the lineage."""

from __future__ import annotations

import ctypes
import functools
import gc
import os
import tempfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def release() -> None:
    """Give what this worker process freed back to the system. Workers live on after a task, beside those of later stages."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def tidy(run: Callable) -> Callable:
    """run, a function over Arrow batches, and then release."""

    @functools.wraps(run)
    def tidied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            release()

    return tidied


def slices(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """The batches in pieces of at most so many rows, so that what is made of a piece stays small."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table of documents below a folder that Spark can read."""
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def let(value: Column, body) -> Column:
    """body(value) with the value computed once for a row, whatever the optimizer does with projections."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def words_of(text: Column) -> Column:
    """Words of a text: runs of anything but the six blanks. Null has none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), "[\\x20\\x09-\\x0D]+", -1), lambda w: w != "")


def shuffle_partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Use the folder that the cluster names. Only a session on one machine gets a folder of our own where none is named; on a
    cluster its executors would not see it, so that is an error."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isDefined():
        return
    named = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir")
    if not named and not context.master.startswith("local"):
        raise RuntimeError("name a folder that driver and executors share in spark.checkpoint.dir")
    context.setCheckpointDir(named or os.path.join(tempfile.gettempdir(), "veragg-checkpoints"))


def settle(df: DataFrame, partitions: int | None = None) -> DataFrame:
    """The rows on the shared checkpoint folder, dealt evenly. Later joins by key get exchanges of their own, so AQE may
    split hot keys; a lost executor costs no recomputation of what came before."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.repartition(partitions or shuffle_partitions(df.sparkSession)).checkpoint()


#: Rows of a few numbers that may be broadcast; beyond it they are shuffled.
BROADCAST_ROWS = 1_000_000


def offered(df: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """df (rows of a few numbers each) for one side of a join: written once and counted; broadcast if there are at most so many,
    else dealt evenly, so that AQE may split hot keys of the join."""
    kept = settle(df)
    return F.broadcast(kept) if kept.count() <= most else kept.repartition(shuffle_partitions(df.sparkSession))


def match_lengths(text: Column, pattern: str, group: int = 0) -> Column:
    """For each leftmost non-overlapping match array<struct<gap, size, part>>: the code points between the match before and
    this one, of the match, and of the given group. The pieces between matches and the matches alternate, so a running sum
    over gap + size gives the places; it is taken over rows, as growing an array in an expression is quadratic."""
    lengths = lambda strings: F.transform(strings, lambda s: F.length(s))
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    part = whole if group == 0 else F.regexp_extract_all(text, F.lit(pattern), F.lit(group))
    zipped = F.arrays_zip(lengths(F.split(text, pattern, -1)).alias("gap"), lengths(whole).alias("size"), lengths(part).alias("part"))
    named = F.transform(zipped, lambda x: F.struct(x["gap"].alias("gap"), x["size"].alias("size"), x["part"].alias("part")))
    none = F.array().cast("array<struct<gap:int,size:int,part:int>>")
    return F.when(text.rlike(pattern), F.filter(named, lambda x: x["size"].isNotNull())).otherwise(none)
