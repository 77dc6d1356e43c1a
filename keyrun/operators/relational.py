"""Operators around the sort: joins, aggregates, windows and sets that reuse its order and buckets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import Spec, key_hex, orders, spec
from . import positions, splitters

BROADCAST_LIMIT = 64 << 20


def sort_merge_join(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    return left.join(right.hint("merge"), on, how)


def shuffle_hash_join(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    return left.join(right.hint("shuffle_hash"), on, how)


def estimated_bytes(df: DataFrame) -> int:
    """The optimizer's size estimate."""
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())


def broadcast_join(left: DataFrame, right: DataFrame, on, how: str = "inner", limit: int = BROADCAST_LIMIT) -> DataFrame:
    """Broadcasts ``right`` only while its estimated size is within ``limit``; a shuffled join beyond."""
    return left.join(F.broadcast(right) if estimated_bytes(right) <= limit else right, on, how)


def _nullable(df: DataFrame, c: str) -> DataFrame:
    """So that a key is conditioned alike on both sides of a join."""
    return df.withColumn(c, F.when(F.lit(True), F.col(c)))


def bucket_join(left: DataFrame, right: DataFrame, lkey: str, rkey: str, buckets: int | None = None) -> DataFrame:
    """Both sides cut by the same splitters and joined bucket by bucket: one exchange a side, then a
    merge join inside buckets, whose rows come out in key order, as do the buckets.  Equal keys must
    share a bucket here, so a key heavier than a bucket stays whole."""
    left, right = _nullable(left, lkey), _nullable(right, rkey)
    cells, used, cap = splitters.plan(left, spec(lkey), buckets or positions.default_buckets(left))

    def cut(df: DataFrame, key: str, name: str) -> DataFrame:
        placed = df.withColumn("_h", key_hex(df, spec(key), cap)).withColumn(name, splitters.bucket_of(F.col("_h"), cells)).drop("_h")
        return placed.repartitionById(cells.buckets, F.col(name))

    x, y = cut(left, lkey, "bucket"), cut(right, rkey, "_bucket")
    return x.join(y.hint("merge"), (F.col("bucket") == F.col("_bucket")) & (F.col(lkey) == F.col(rkey))).drop("_bucket")


def theta_join(left: DataFrame, right: DataFrame, condition_: Column, limit: int = BROADCAST_LIMIT) -> DataFrame:
    """Any condition; the right side must be small enough to broadcast."""
    if estimated_bytes(right) > limit:
        raise ValueError("theta_join needs a small right side; use range_join or interval_join")
    return left.join(F.broadcast(right), condition_)


def range_join(points: DataFrame, intervals: DataFrame, at: str, lo: str, hi: str, cell: int) -> DataFrame:
    """point in [lo, hi): an equi-join on grid cells, then the exact test.  Integers only."""
    cells = intervals.withColumn("_cell", F.explode(F.sequence(F.floor(F.col(lo) / cell), F.floor((F.col(hi) - 1) / cell))))
    return points.withColumn("_cell", F.floor(F.col(at) / cell)).join(cells, "_cell").where((F.col(at) >= F.col(lo)) & (F.col(at) < F.col(hi))).drop("_cell")


def interval_join(left: DataFrame, right: DataFrame, by: str, lt: str, rt: str, width: int, cell: int | None = None) -> DataFrame:
    """Same ``by`` and rt in (lt, lt + width]: equal-key grid cells, so a hot key is split along time.  Integer times."""
    cell = cell or max(width, 1)
    a = left.withColumn("_cell", F.explode(F.sequence(F.floor(F.col(lt) / cell), F.floor((F.col(lt) + width) / cell))))
    b = right.withColumn("_cell", F.floor(F.col(rt) / cell)).withColumnRenamed(by, f"_{by}")
    return a.join(b, (F.col(by) == F.col(f"_{by}")) & (a["_cell"] == b["_cell"])).where((F.col(rt) > F.col(lt)) & (F.col(rt) <= F.col(lt) + width)).drop(f"_{by}", "_cell")


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, carry: list[str], tie: str) -> DataFrame:
    """For each left row the last right row of the same ``by`` at or before it: one sort of the union."""
    marked = left.withColumns({"_side": F.lit(1), "_r": F.lit(None).cast(_struct(right, carry))})
    other = right.select(*[F.lit(None).cast(t).alias(c) if c not in (by, at, tie) else F.col(c) for c, t in left.dtypes], F.lit(0).alias("_side"), F.struct(*carry).alias("_r"))
    w = Window.partitionBy(by).orderBy(at, "_side", tie).rowsBetween(Window.unboundedPreceding, 0)
    out = marked.unionByName(other).withColumn("_last", F.last("_r", ignorenulls=True).over(w)).where("_side = 1")
    return out.select(*left.columns, *[F.col("_last")[c].alias(f"r_{c}") for c in carry])


def _struct(df: DataFrame, cols: list[str]) -> str:
    kinds = dict(df.dtypes)
    return "struct<" + ",".join(f"{c}:{kinds[c]}" for c in cols) + ">"


def topk_per_group(df: DataFrame, by: list[str], s: Spec, k: int) -> DataFrame:
    """The first k rows of each group; Spark limits groups before the shuffle."""
    rank = F.row_number().over(Window.partitionBy(*by).orderBy(*orders(s)))
    return df.withColumn("rk", rank).where(F.col("rk") <= k).withColumn("rk", F.col("rk").cast("long"))


def percentile_by_position(df: DataFrame, s: Spec, shares: list[float]) -> DataFrame:
    """Exact order statistics: the rows at positions ceil(p * N) of the sort."""
    n = df.count()
    want = sorted({max(1, -(-int(round(p * n * 1e6)) // 10**6)): p for p in shares}.items())
    side = df.sparkSession.createDataFrame([(at, p) for at, p in want], "position long, p double")
    return positions.sort_with_position(df, s).join(F.broadcast(side), "position")


def sort_distinct(df: DataFrame, column: str) -> DataFrame:
    """Rows that differ from their predecessor in key order; equal keys always share a bucket."""
    placed, _ = positions.bucketed(df.select(column), spec(column))
    before = F.lag(column).over(Window.partitionBy("bucket").orderBy(column))
    first = F.row_number().over(Window.partitionBy("bucket").orderBy(column)) == 1
    return placed.withColumn("_new", first | ~before.eqNullSafe(F.col(column))).where("_new").select(column)


def sort_aggregate(df: DataFrame, key: str, aggs: list[Column]) -> DataFrame:
    """Grouping over range buckets: groups come out in key order, inside buckets and across them."""
    placed, _ = positions.bucketed(df, spec(key))
    return placed.groupBy("bucket", key).agg(*aggs).sortWithinPartitions("bucket", key).drop("bucket")
