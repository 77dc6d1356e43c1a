"""Readers of the given tables and of common formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(f"no table {name}; there are {', '.join(TABLES)}")
    return spark.read.parquet(f"{folder}/{name}.parquet")


def register_views(spark: SparkSession, folder: str) -> None:
    for name in TABLES:
        load(spark, folder, name).createOrReplaceTempView(name)


def read_csv(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.read.schema(schema).option("header", True).csv(path)


def read_json(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.read.schema(schema).json(path)


def read_orc(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.read.schema(schema).orc(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path)
