"""HMAC-SHA-256 in column expressions, and the registry of sensors' keys."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, StringType

from . import ed25519


def _pad(key_hex: Column, byte: int) -> Column:
    """A 32-byte key, filled up to the 64-byte block, each byte XORed."""
    mask = F.lit(int(f"{byte:02X}" * 4, 16)).cast("long")
    words = [F.lpad(F.hex(F.conv(F.substring(key_hex, at, 8), 16, 10).cast("long").bitwiseXOR(mask)), 8, "0") for at in range(1, 65, 8)]
    return F.unhex(F.concat(*words, F.lit(f"{byte:02X}" * 32)))


def sensor_key(sensor: Column, seed: str) -> Column:
    return F.sha2(F.concat(F.lit(seed + ":"), sensor.cast("string")), 256)


def registry(df: DataFrame, sensor: str, seed: str = "veragg") -> DataFrame:
    """sensor_id, key, active: one row for each sensor of df. Pads are made from keys where a signature is needed."""
    ids = df.select(F.col(sensor).alias("sensor_id")).where("sensor_id IS NOT NULL").distinct()
    return ids.withColumns({"key": sensor_key(F.col("sensor_id"), seed), "active": F.lit(True)})


def public_registry(reg: DataFrame) -> DataFrame:
    """The registry with public keys in place of shared ones. Make it of the sensors that witnesses name, not of all."""
    return reg.withColumn("key", public_keys("key"))


def with_pads(ids: DataFrame, seed: str) -> DataFrame:
    """ids (sensor_id) with ipad and opad of their keys."""
    key = sensor_key(F.col("sensor_id"), seed)
    return ids.withColumns({"ipad": _pad(key, 0x36), "opad": _pad(key, 0x5C)})


def signature(key: Column, said: Column) -> Column:
    """hmac from a key in hex."""
    return hmac(_pad(key, 0x36), _pad(key, 0x5C), said)


def revoke(reg: DataFrame, ids: list[int]) -> DataFrame:
    """The registry with the sensors of ids inactive. ids are the querier's own short list."""
    return reg.withColumn("active", F.col("active") & ~F.col("sensor_id").isin(ids))


def hmac(ipad: Column, opad: Column, message: Column) -> Column:
    """Hex digest."""
    return F.sha2(F.concat(opad, F.unhex(F.sha2(F.concat(ipad, message.cast("binary")), 256))), 256)


def message(query_id: Column, epoch: Column, sensor: Column, record: Column) -> Column:
    """What a sensor signs: bound to the query and its epoch, so old answers cannot be replayed."""
    return F.concat_ws("|", query_id, epoch.cast("string"), sensor.cast("string"), record)


@F.arrow_udf(StringType())
def public_keys(secrets: pa.Array) -> pa.Array:
    """Ed25519 public keys (hex) of secret ones."""
    return pa.array([None if x is None else ed25519.public_key(bytes.fromhex(x)).hex() for x in secrets.to_pylist()], pa.string())


@F.arrow_udf(StringType())
def public_signatures(secrets: pa.Array, said: pa.Array) -> pa.Array:
    """Ed25519 signatures (hex) of texts."""
    return pa.array([None if k is None or m is None else ed25519.sign(bytes.fromhex(k), m.encode()).hex() for k, m in zip(secrets.to_pylist(), said.to_pylist())], pa.string())


def _verified(public: str | None, said: str | None, sig: str | None) -> bool:
    try:
        return ed25519.verify(bytes.fromhex(public or ""), (said or "").encode(), bytes.fromhex(sig or ""))
    except ValueError:  # not hex
        return False


@F.arrow_udf(BooleanType())
def public_verified(publics: pa.Array, said: pa.Array, sigs: pa.Array) -> pa.Array:
    """Whether Ed25519 signatures are right. Pure Python, some milliseconds each: for surviving witnesses, not for all records."""
    return pa.array([_verified(*x) for x in zip(publics.to_pylist(), said.to_pylist(), sigs.to_pylist())], pa.bool_())


def signed_by(scheme: str, sensor: Column, seed: str, said: Column) -> Column:
    """The signature of said by the sensor's key."""
    key = sensor_key(sensor, seed)
    return public_signatures(key, said) if scheme == "ed25519" else signature(key, said)


def is_signed(scheme: str, key: Column, said: Column, sig: Column) -> Column:
    """Whether sig is right. key: what the registry holds for the scheme, the shared key or the public one."""
    return public_verified(key, said, sig) if scheme == "ed25519" else F.coalesce(sig, F.lit("")) == signature(key, said)
