"""Fixed-length record files, striped files, and sorted or partitioned sinks."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.keys import Spec, orders
from ..operators import lists, positions


def write_fixed(df: DataFrame, path: str, key: str = "rec_key", payload: str = "payload") -> None:
    """Whole records, back to back, one binary file row a partition block; read with ``read_fixed``."""
    import pyarrow as pa

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b"".join(x + y for x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist()))], pa.binary())], ["block"])

    df.select(key, payload).mapInArrow(run, "block binary").write.mode("overwrite").parquet(path)


def read_fixed(spark: SparkSession, path: str, record_bytes: int = 100, key_bytes: int = 10) -> DataFrame:
    """(rec_key, payload), cut on record borders; reads through Spark so any store works."""
    blocks = spark.read.schema("block binary").parquet(path)
    start = F.explode(F.sequence(F.lit(0), (F.octet_length("block") / record_bytes).cast("int") - 1))
    rec = blocks.where(F.octet_length("block") >= record_bytes).select("block", start.alias("k"))
    at = F.col("k") * record_bytes
    return rec.select(F.substring("block", at + 1, F.lit(key_bytes)).alias("rec_key"), F.substring("block", at + 1 + key_bytes, F.lit(record_bytes - key_bytes)).alias("payload"))


def define(spark: SparkSession, path: str, members: list[str], weights: list[int], block_rows: int = 1) -> None:
    """Write a stripe definition: one line a member, beside the members' folders."""
    rows = [(k, m, w, block_rows) for k, (m, w) in enumerate(zip(members, weights))]
    spark.createDataFrame(rows, "member long, name string, weight int, block_rows int").coalesce(1).write.mode("overwrite").json(f"{path}/definition")


def definition(spark: SparkSession, path: str) -> list[dict]:
    return [r.asDict() for r in spark.read.schema("member long, name string, weight int, block_rows int").json(f"{path}/definition").orderBy("member").collect()]


def write_striped(df: DataFrame, path: str, ordinal: str) -> None:
    """Rows go to members by weighted round robin over blocks of their ordinal."""
    d = definition(df.sparkSession, path)
    placed = lists.place(df, ordinal, [m["weight"] for m in d], d[0]["block_rows"]).withColumn("in_block", F.pmod(F.col(ordinal), F.lit(d[0]["block_rows"])).cast("long"))
    n = max(len(d), 1)
    placed.repartitionById(n, F.col("member").cast("int")).sortWithinPartitions(ordinal).write.mode("overwrite").partitionBy("member").parquet(f"{path}/data")


def read_striped(spark: SparkSession, path: str, schema: str, ordinal: str = "ordinal") -> DataFrame:
    """All members with the logical ordinal restored from the placement."""
    d = definition(spark, path)
    total, cum, at = sum(m["weight"] for m in d), [], 0
    for m in d:
        cum.append(at)
        at += m["weight"]
    pick = lambda v: F.element_at(F.array(*[F.lit(x).cast("long") for x in v]), F.col("member").cast("int") + 1)
    rows = spark.read.schema(schema + ", stride_no long, local_block long, in_block long, member long").parquet(f"{path}/data")
    block = F.col("stride_no") * total + pick(cum) + F.col("local_block") - F.col("stride_no") * pick([m["weight"] for m in d])
    return rows.withColumn(ordinal, block * d[0]["block_rows"] + F.col("in_block")).drop("stride_no", "local_block", "in_block", "member")


def open_file(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """A path ending in ``.stripe`` opens all members; any other is a plain Parquet read."""
    return read_striped(spark, path, schema) if path.rstrip("/").endswith(".stripe") else spark.read.schema(schema).parquet(path)


def write_sorted(df: DataFrame, path: str, s: Spec, buckets: int | None = None) -> None:
    """One key-ordered file a range bucket; readers prune by row-group statistics."""
    placed, _ = positions.bucketed(df, s, buckets)
    placed.sortWithinPartitions("bucket", *orders(s)).drop("bucket").write.mode("overwrite").parquet(path)


def write_partitioned(df: DataFrame, path: str, *by: str) -> None:
    """``partitionBy`` after one exchange on the same columns, so each folder gets few files."""
    df.repartition(*by).write.mode("overwrite").partitionBy(*by).parquet(path)


def write_bucketed(df: DataFrame, table: str, buckets: int, *by: str) -> None:
    df.write.mode("overwrite").bucketBy(buckets, *by).sortBy(*by).format("parquet").saveAsTable(table)


def register_striped(spark: SparkSession) -> None:
    """``spark.read.format('striped')``: a Python data source over a local stripe folder of JSON members."""
    import os

    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Member(InputPartition):
        def __init__(self, name, weight, cum, total):
            self.name, self.weight, self.cum, self.total = name, weight, cum, total

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.path = options["path"]

        def partitions(self):
            with open(os.path.join(self.path, "definition.json")) as f:
                members = json.load(f)
            total, at, out = sum(m["weight"] for m in members), 0, []
            for m in members:
                out.append(Member(m["name"], m["weight"], at, total))
                at += m["weight"]
            return out

        def read(self, p):
            with open(os.path.join(self.path, p.name)) as f:
                for k, line in enumerate(f):
                    yield (k // p.weight * p.total + p.cum + k % p.weight, line.rstrip("\n"))

    class Striped(DataSource):
        @classmethod
        def name(cls):
            return "striped"

        def schema(self):
            return "ordinal long, value string"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Striped)
