"""The production sort: splitters, one exchange, a sort per bucket, global positions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import Spec, orders
from . import splitters


def default_buckets(df: DataFrame) -> int:
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def bucketed(df: DataFrame, s: Spec, buckets: int | None = None, spread: bool = False) -> tuple[DataFrame, splitters.CellMap]:
    """``df`` plus ``bucket``, one bucket a partition, and the cell map.  With
    ``spread`` a heavy key value may span neighbouring buckets."""
    placed, cells = splitters.place(df, s, buckets or default_buckets(df), spread)
    return placed.repartitionById(cells.buckets, F.col("bucket")), cells


def offset_of(cells: splitters.CellMap) -> Column:
    return F.get(splitters._array(cells.offsets, "long"), F.col("bucket"))


def attach(placed: DataFrame, s: Spec, cells: splitters.CellMap, position: str = "position") -> DataFrame:
    """Global row numbers from 1: the bucket's offset plus the rank inside it.  Reuses the exchange."""
    rank = F.row_number().over(Window.partitionBy("bucket").orderBy(*orders(s))).cast("long")
    return placed.withColumn(position, rank + offset_of(cells))


def sort_with_position(df: DataFrame, s: Spec, buckets: int | None = None, position: str = "position") -> DataFrame:
    placed, cells = bucketed(df, s, buckets, spread=True)
    return attach(placed, s, cells, position).drop("bucket")


def lookup(df: DataFrame, s: Spec, first: int, last: int, buckets: int | None = None) -> DataFrame:
    """Rows at positions ``first`` to ``last``: the borders say which buckets hold them, and only
    their rows are exchanged and sorted."""
    placed, cells = splitters.place(df, s, buckets or default_buckets(df))
    ends = [a + n for a, n in zip(cells.offsets, cells.counts)]
    need = [k for k, (a, z) in enumerate(zip(cells.offsets, ends)) if a < last and z >= first]
    held = placed.where(F.col("bucket").between(need[0], need[-1]) if need else F.lit(False))
    return attach(held.repartitionById(cells.buckets, F.col("bucket")), s, cells).drop("bucket").where(F.col("position").between(first, last))
