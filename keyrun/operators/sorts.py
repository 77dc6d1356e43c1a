"""Complete sorts.  All give the same positions; they differ in how they get there."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import Spec, condition, orders, stable
from ..scratchdir import store
from . import merge, positions, runs, splitters

ONE_TASK = 5_000_000  # rows one task sorts
BUCKET_ROWS = 250_000  # rows a tournament holds at once


def prefix_run_sort(df: DataFrame, s: Spec, buckets: int | None = None, passes: str = "one") -> DataFrame:
    """The flagship.  One pass: one exchange of the records, a sort per bucket, positions.
    Two passes: every task stores one sorted run, then the runs' stretches are merged by range bucket."""
    if passes == "one":
        return positions.sort_with_position(df, s, buckets)
    if passes != "two":
        raise ValueError("passes is one or two")
    made = store(df.sortWithinPartitions(*orders(s)), "runs")
    return merge.sorted_runs(made, s, buckets)


def native(df: DataFrame, s: Spec) -> DataFrame:
    """The engine's own ``orderBy`` over sampled ranges."""
    return df.orderBy(*orders(s))


def native_positions(df: DataFrame, s: Spec) -> DataFrame:
    """``orderBy`` plus positions from partition counts.  Rows and counts come from one stored
    table: a second run of the sort could draw other ranges."""
    ordered = store(native(df, s).withColumn("_id", F.monotonically_increasing_id()), "native")
    part, row = F.shiftright("_id", 33), F.col("_id").bitwiseAND(F.lit((1 << 33) - 1))
    counts = dict(map(tuple, ordered.groupBy(part.cast("int").alias("p")).agg(F.count("*").alias("n")).collect()))  # one row a partition
    offsets, at = [], 0
    for p in range(max(counts, default=-1) + 1):
        offsets.append(at)
        at += counts.get(p, 0)
    before = F.get(splitters._array(offsets or [0], "long"), part.cast("int"))
    return ordered.withColumn("position", before + row + 1).select(*df.columns, "position")


def replacement_selection_sort(df: DataFrame, arrival: str, s: Spec, memory_rows: int) -> DataFrame:
    """Baseline: runs by replacement selection, then a tournament merge."""
    made = store(runs.replacement_selection(df, arrival, s, memory_rows), "runs")
    buckets = max(positions.default_buckets(df), -(-made.count() // BUCKET_ROWS))
    return merge.tournament(made, stable(s, arrival), buckets).select(*df.columns, "position")


def ten_run_sort(df: DataFrame, arrival: str, s: Spec, group_rows: int) -> DataFrame:
    """Groups sorted as they arrive, then one tournament over all of them."""
    return merge.tournament(runs.quicksort_runs(df, arrival, s, group_rows), s)


def shared_nothing_sort(df: DataFrame, s: Spec, targets: int) -> DataFrame:
    """Baseline: sort at the source, split to equal target ranges, merge at the target; output stays partitioned."""
    return merge.sorted_runs(df.sortWithinPartitions(*orders(s)), s, targets, keep_bucket=True)


def byte_bucket_sort(df: DataFrame, s: Spec) -> DataFrame:
    """Distribution into up to 256 buckets by the first byte that tells keys apart, a sort in each.

    Null tags and what all keys share are skipped; the 256 cells are equal ranges between the
    smallest and the largest key, so keys that use few values of that byte still spread.
    """
    keyed = condition(df, s, "_ckey").withColumn("_h", F.hex("_ckey"))
    ends = keyed.agg(F.min("_h").alias("a"), F.max("_h").alias("b")).first()
    a, b = ends["a"] or "", ends["b"] or ""
    skip = next((k for k in range(min(len(a), len(b))) if a[k] != b[k]), min(len(a), len(b)))
    low, high = (int(x[skip:skip + 12].ljust(12, "0"), 16) for x in (a, b))
    value = F.conv(F.rpad(F.substring("_h", skip + 1, 12), 12, "0"), 16, 10).cast("long")
    placed = keyed.withColumn("bucket", F.floor((value - low) * F.lit(256) / F.lit(high - low + 1)).cast("int")).drop("_ckey", "_h")
    counts = {r["bucket"]: r["n"] for r in placed.groupBy("bucket").agg(F.count("*").alias("n")).collect()}  # at most 256
    offsets, at = [], 0
    for k in range(256):
        offsets.append(at)
        at += counts.get(k, 0)
    cells = splitters.CellMap(offsets, [counts.get(k, 0) for k in range(256)])
    return positions.attach(placed.repartitionById(256, F.col("bucket")), s, cells)


def single_stream_sort(df: DataFrame, s: Spec, limit: int | None = None, task_rows: int = ONE_TASK) -> DataFrame:
    """Baseline: everything in one task.  Above ``task_rows`` rows the stream is cut into ranges of about
    that size, each sorted by one task, whose positions follow on.  Refuses inputs above ``limit``, if given."""
    n = df.count()
    if limit is not None and n > limit:
        raise ValueError(f"single_stream_sort takes at most {limit} rows")
    if n > task_rows:
        return positions.sort_with_position(df, s, -(-n // task_rows))
    return df.coalesce(1).withColumn("position", F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(*orders(s))).cast("long"))


def top_k(df: DataFrame, s: Spec, k: int) -> DataFrame:
    """Truncated sort: per-task heaps, k rows to one task."""
    return df.orderBy(*orders(s)).limit(k)
