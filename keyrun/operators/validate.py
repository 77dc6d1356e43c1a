"""Is the output an ascending permutation of the input?"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import Spec, condition


def row_number_of(*cols: str) -> Column:
    """A 32-bit integer per row from its canonical text: integers and strings only."""
    text = F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("~")) for c in cols])
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def checksum(df: DataFrame, *cols: str) -> DataFrame:
    """n_rows and an order-independent sum."""
    return df.agg(F.count("*").alias("n_rows"), F.sum(row_number_of(*cols)).cast("long").alias("checksum"))


def sorted_permutation(before: DataFrame, after: DataFrame, s: Spec, cols: list[str], position: str = "position", slice_rows: int = 1 << 20) -> DataFrame:
    """One row: counts, checksums, inversions, is_permutation, is_sorted.

    Inversions are counted inside slices of positions and across slice borders,
    so no task sees all rows.
    """
    a, b = checksum(before, *cols), checksum(after, *cols)
    keyed = condition(after, s, "_key").select("_key", F.col(position).alias("p")).withColumn("slice", F.floor(F.col("p") / slice_rows))
    inside = Window.partitionBy("slice").orderBy("p")
    bad = keyed.select((F.lag("_key").over(inside) > F.col("_key")).cast("long").alias("bad")).agg(F.coalesce(F.sum("bad"), F.lit(0)).alias("n"))
    ends = keyed.groupBy("slice").agg(F.min_by("_key", "p").alias("first"), F.max_by("_key", "p").alias("last"))
    border = ends.select((F.lag("last").over(Window.partitionBy(F.lit(0)).orderBy("slice")) > F.col("first")).cast("long").alias("bad")).agg(F.coalesce(F.sum("bad"), F.lit(0)).alias("m"))
    x, y = a.select(F.col("n_rows").alias("rows_in"), F.col("checksum").alias("sum_in")), b.select(F.col("n_rows").alias("rows_out"), F.col("checksum").alias("sum_out"))
    out = x.crossJoin(F.broadcast(y)).crossJoin(F.broadcast(bad)).crossJoin(F.broadcast(border))  # four one-row frames
    return out.select("rows_in", "rows_out", F.col("sum_in").eqNullSafe(F.col("sum_out")).alias("checksum_match"), (F.col("n") + F.col("m")).cast("long").alias("inversions")).withColumns({
        "is_permutation": (F.col("rows_in") == F.col("rows_out")) & F.col("checksum_match"), "is_sorted": F.col("inversions") == 0})


def balance(df: DataFrame, bucket: str = "bucket") -> DataFrame:
    """Rows per bucket: count, largest and largest over mean."""
    per = df.groupBy(bucket).agg(F.count("*").alias("n"))
    return per.agg(F.count("*").alias("buckets"), F.sum("n").alias("total_rows"), F.max("n").alias("largest"), (F.max("n") / F.avg("n")).alias("max_over_mean"))


def byte_entropy(df: DataFrame, column: str) -> DataFrame:
    """Bits per byte of a string or binary column, from its byte histogram."""
    h = F.hex(F.encode(column, "UTF-8")) if dict(df.dtypes)[column] == "string" else F.hex(column)
    pairs = F.regexp_extract_all(h, F.lit("(..)"), F.lit(1))
    counts = df.select(F.explode(pairs).alias("b")).groupBy("b").agg(F.count("*").alias("n"))
    total = counts.agg(F.sum("n").alias("t"))
    return counts.crossJoin(F.broadcast(total)).agg(F.round(-F.sum(F.col("n") / F.col("t") * F.log2(F.col("n") / F.col("t"))), 6).alias("entropy"))


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    """Exact multiset equality (two shuffles; for tests)."""
    b = b.select(*a.columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
