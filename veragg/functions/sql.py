"""The library's functions in SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType

from . import ed25519


def register(spark: SparkSession) -> None:
    """SQL scalar functions fm_hash, fm_level, fm_lowest_zero, fm_estimate; the Arrow UDF ed25519_verify; the table functions
    rung_ladder and message_grid."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fm_hash(salt STRING, k STRING) RETURNS BIGINT RETURN cast(conv(substr(md5(concat(salt, ':', k)), 1, 15), 16, 10) AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fm_level(h BIGINT) RETURNS INT RETURN CASE WHEN h = 0 THEN 59 ELSE bit_count((h & -h) - 1) END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fm_lowest_zero(b BIGINT) RETURNS INT RETURN bit_count((~b & (b + 1)) - 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fm_estimate(sum_r BIGINT, r INT) RETURNS DOUBLE RETURN power(2.0D, sum_r / double(r)) / 0.77351D")

    @F.udf(returnType=BooleanType(), useArrow=True)
    def ed25519_verify(public, text, signature):
        return None if public is None or text is None or signature is None else ed25519.verify(bytes(public), text.encode(), bytes(signature))

    spark.udf.register("ed25519_verify", ed25519_verify)

    @F.udtf(returnType="rung int, threshold bigint, weight double")
    class RungLadder:
        def eval(self, top: int, theta: float):
            import math

            w, k = 1.0, 0
            while w <= top:
                yield k, math.ceil(w - 1e-9), w
                w, k = w * (1 + theta), k + 1

    @F.udtf(returnType="population bigint, one_side double, both_sides double")
    class MessageGrid:
        def eval(self, instances: int, decades: int):
            import math

            for d in range(1, decades + 1):
                n = 10**d
                yield n, instances * math.log2(n), 2 * instances * math.log2(n)

    spark.udtf.register("rung_ladder", RungLadder)
    spark.udtf.register("message_grid", MessageGrid)
