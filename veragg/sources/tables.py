"""Relations to read and states to hand over."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def views(spark: SparkSession, sf_dir: str) -> None:
    """A temporary view for each table."""
    for name in TABLES:
        table(spark, sf_dir, name).createOrReplaceTempView(name)


def read_csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).option("header", "true").csv(path)


def read_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def write_state(state: DataFrame, path: str, query_id: str, epoch: int) -> None:
    """A partial state or witness table below (query_id, epoch), from which the next merge reads only its own."""
    from pyspark.sql import functions as F

    kept = [c for c in state.columns if c not in ("query_id", "epoch")]
    state.select(*kept, F.lit(query_id).alias("query_id"), F.lit(epoch).alias("epoch")).write.mode("append").partitionBy("query_id", "epoch").parquet(path)


def read_state(spark: SparkSession, path: str, query_id: str, epoch: int) -> DataFrame:
    from pyspark.sql import functions as F

    return spark.read.parquet(path).where((F.col("query_id") == query_id) & (F.col("epoch") == epoch))
