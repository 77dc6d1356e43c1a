"""Benchmark records: fixed length, random key, incompressible payload."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

DISTRIBUTIONS = ("uniform", "sorted", "reverse", "few_distinct", "all_equal", "shared_prefix", "skewed")


def _random_hex(seed: int, salt: str, digits: int) -> Column:
    parts = [F.md5(F.concat(F.lit(f"{seed}:{salt}{k}:"), F.col("rec_id").cast("string"))) for k in range(-(-digits // 32))]
    return F.upper(F.substring(F.concat(*parts), 1, digits))


def generate(spark: SparkSession, n: int, seed: int = 42, key_bytes: int = 10, record_bytes: int = 100,
             distribution: str = "uniform", partitions: int | None = None) -> DataFrame:
    """(rec_id, rec_key, payload), every row a pure function of (seed, rec_id)."""
    if distribution not in DISTRIBUTIONS:
        raise ValueError(f"distribution is one of {DISTRIBUTIONS}")
    df = spark.range(0, n, 1, partitions) if partitions else spark.range(n)
    df = df.select(F.col("id").alias("rec_id"))
    width = 2 * key_bytes
    rand = _random_hex(seed, "k", width)
    ordinal = lambda c: F.lpad(F.hex(c), width, "0")
    key = {
        "uniform": rand,
        "sorted": ordinal(F.col("rec_id")),
        "reverse": ordinal(F.lit(n) - 1 - F.col("rec_id")),
        "few_distinct": ordinal(F.pmod(F.xxhash64("rec_id"), F.lit(16))),
        "all_equal": F.lit("AB" * key_bytes),
        "shared_prefix": F.concat(F.lit("41" * (key_bytes - 2)), _random_hex(seed, "k", 4)),
        "skewed": F.when(F.pmod(F.xxhash64("rec_id"), F.lit(10)) < 6, F.lit("77" * key_bytes)).otherwise(rand),
    }[distribution]
    payload = _random_hex(seed, "p", 2 * max(record_bytes - key_bytes, 0))
    return df.select("rec_id", F.unhex(key).alias("rec_key"), F.unhex(payload).alias("payload"))


def generate_int3(spark: SparkSession, n: int, seed: int = 42, partitions: int | None = None) -> DataFrame:
    """Keys of three 4-byte integers, 88 bytes of payload."""
    df = spark.range(0, n, 1, partitions or spark.sparkContext.defaultParallelism).select(F.col("id").alias("rec_id"))
    part = lambda k: F.pmod(F.xxhash64("rec_id", F.lit(seed), F.lit(k)), F.lit(1 << 30)).cast("int")
    return df.select("rec_id", part(1).alias("k1"), part(2).alias("k2"), part(3).alias("k3"), F.unhex(_random_hex(seed, "p", 176)).alias("payload"))
