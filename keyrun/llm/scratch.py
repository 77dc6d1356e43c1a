"""Shared scratch tables: eager Parquet writes that cut lineage.

The folder is the one the session names in ``spark.checkpoint.dir``, which all
executors share, else a folder in the warehouse; a temporary folder is used only on a
local master.  A table read back from here never depends on an executor that
may be lost.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN: dict[str, str] = {}


def root(spark: SparkSession) -> str:
    """The shared folder of this session."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_keyrun"
    if "dir" not in _OWN:
        _OWN["dir"] = tempfile.mkdtemp(prefix="keyrun-scratch-")
        atexit.register(shutil.rmtree, _OWN["dir"], ignore_errors=True)
    return _OWN["dir"]


def new_path(spark: SparkSession, name: str) -> str:
    return f"{root(spark)}/keyrun-{name}-{uuid.uuid4().hex}"


_OPEN: list[list[str]] = []


@contextmanager
def temporary(spark: SparkSession):
    """Tables stored inside are deleted at the end, but for those passed to the function it gives."""
    _OPEN.append([])

    def keep(df: DataFrame) -> DataFrame:
        _OPEN[-1].remove(df.keyrun_path)
        if len(_OPEN) > 1:
            _OPEN[-2].append(df.keyrun_path)
        return df

    try:
        yield keep
    finally:
        for path in _OPEN.pop():
            drop_path(spark, path)
        release(spark)


def store(df: DataFrame, name: str, by: str | None = None) -> DataFrame:
    """Write ``df`` to a fresh scratch table, in folders by a column if asked, and return a reader of it."""
    path = new_path(df.sparkSession, name)
    out = df.write.option("compression", "zstd")
    if _OPEN:
        _OPEN[-1].append(path)
    (out.partitionBy(by) if by else out).parquet(path)
    return _reader(df.sparkSession, df.schema, path)


def _reader(spark: SparkSession, schema, path: str) -> DataFrame:
    out = spark.read.schema(schema).parquet(path)
    out.keyrun_path = path
    return out


def part(df: DataFrame, by: str, value) -> DataFrame:
    """One folder of a table stored by a column, without that column."""
    plain = type(df.schema)([f for f in df.schema.fields if f.name != by])
    return _reader(df.sparkSession, plain, f"{df.keyrun_path}/{by}={value}")


def drop(df: DataFrame) -> None:
    """Delete a table made by ``store`` that no later step reads."""
    drop_path(df.sparkSession, df.keyrun_path)


def drop_path(spark: SparkSession, name: str) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(name)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of plans that nothing refers to any more."""
    import gc

    gc.collect()
    spark._jvm.System.gc()


def shuffle_parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def join_hot(big: DataFrame, small: DataFrame, key: str, n: str = "n", share: int = 1000, least: int = 10_000) -> DataFrame:
    """Inner join on ``key``, of which ``small`` has one row each with the number ``n`` of rows in ``big``.

    Keys that hold more than one row in ``share`` of ``big`` (so at most ``share`` keys) are
    joined where their rows lie, by broadcast; only the others are exchanged by key.
    """
    seen = small.agg(F.sum(n).alias("all"), F.max(n).alias("most")).first()
    limit = max(least, (seen["all"] or 0) // share)
    if (seen["most"] or 0) <= limit:
        return big.join(small.drop(n), key)
    hot = F.broadcast(small.where(F.col(n) > limit).drop(n))
    rest = big.join(F.broadcast(hot.select(key)), key, "left_anti")
    return big.join(hot, key).unionByName(rest.join(small.where(F.col(n) <= limit).drop(n), key))
