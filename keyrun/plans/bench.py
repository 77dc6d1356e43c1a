"""The benchmark measures: elapsed by phase, layouts, fixed time, fixed price, categories."""

from __future__ import annotations

import time

from pyspark.sql import SparkSession

from ..functions import records
from ..functions.keys import orders, spec
from ..operators import kernels, positions, sorts
from ..scratchdir import folder

RECORD = 100
S = spec("rec_key", "rec_id")


def stored_records(spark: SparkSession, n: int) -> str:
    """Input files, written before any clock starts."""
    path = folder(spark, "records")
    records.generate(spark, n, partitions=spark.sparkContext.defaultParallelism).write.option("compression", "none").parquet(path)
    return path


def elapsed(spark: SparkSession, path: str, category: str = "purpose_built") -> dict:
    """Disk-to-disk seconds by phase: plan and splitters, sort and write; output checked afterwards, untimed."""
    out = folder(spark, "sorted")
    t0 = time.perf_counter()
    df = spark.read.schema("rec_id long, rec_key binary, payload binary").parquet(path)
    if category == "stock":
        done, t1 = df.orderBy(*orders(S)), time.perf_counter()
    else:
        placed, _ = positions.bucketed(df, S)
        done = placed.sortWithinPartitions("bucket", *orders(S)).drop("bucket")
        t1 = time.perf_counter()
    done.write.option("compression", "none").parquet(out)
    t2 = time.perf_counter()
    n = spark.read.parquet(out).count()
    return {"category": category, "rows": n, "plan_s": round(t1 - t0, 3), "sort_write_s": round(t2 - t1, 3), "total_s": round(t2 - t0, 3),
            "mb_per_s": round(n * RECORD / 1e6 / (t2 - t0), 1)}


def layouts(n: int = 50_000, seed: int = 7) -> list[dict]:
    """CPU seconds of the four layouts in memory: build, sort, output."""
    import random

    r = random.Random(seed)
    keys = [r.randbytes(12) for _ in range(n)]
    out = []
    for name in kernels.LAYOUTS:
        a = time.process_time()
        held = kernels.Layout(keys, name)
        b = time.process_time()
        kernels.quicksort(held)
        c = time.process_time()
        assert all(keys[i] <= keys[j] for i, j in zip(held.refs, held.refs[1:]))
        d = time.process_time()
        out.append({"layout": name, "generate_s": round(b - a, 3), "sort_s": round(c - b, 3), "output_s": round(d - c, 3), **held.c.row()})
    return out


def fixed_time(spark: SparkSession, budget_s: float = 60.0, first: int = 10_000, rounds: int = 3) -> dict:
    """The largest record count sorted disk to disk within the budget: doubling, then bisection."""

    def seconds(n: int) -> float:
        return elapsed(spark, stored_records(spark, n))["total_s"]

    good, n, took = 0, first, 0.0
    while (s := seconds(n)) <= budget_s:
        good, took, n = n, s, 2 * n
    low, high = good, n
    for _ in range(rounds):
        mid = (low + high) // 2
        if mid <= good:
            break
        s = seconds(mid)
        if s <= budget_s:
            good = low = mid
            took = s
        else:
            high = mid
    return {"budget_s": budget_s, "rows": good, "gigabytes": good * RECORD / 1e9, "seconds": round(took, 3)}


def fixed_price(spark: SparkSession, price_usd: float, cents: float = 1.0, **kw) -> dict:
    return fixed_time(spark, 60 * cents * 1e4 / price_usd, **kw) | {"price_usd": price_usd, "cents": cents}


def io_rates(spark: SparkSession, n: int = 1_000_000) -> dict:
    path = stored_records(spark, n)
    df = spark.read.parquet(path)
    a = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    b = time.perf_counter()
    df.write.option("compression", "none").parquet(folder(spark, "copy"))
    c = time.perf_counter()
    return {"read_mb_s": round(n * RECORD / 1e6 / (b - a), 1), "copy_mb_s": round(n * RECORD / 1e6 / (c - b), 1)}


def seven_steps(spark: SparkSession, path: str, launch_s: float = 0.0) -> dict:
    """Seconds by the steps of the published measure.  Reading, sorting and writing overlap in one
    job, so each is the time its part adds: scan alone, scan and sort, scan, sort and write."""
    clock, out = time.perf_counter, folder(spark, "steps")
    t0 = clock()
    df = spark.read.schema("rec_id long, rec_key binary, payload binary").parquet(path)
    t1 = clock()
    df.write.format("noop").mode("overwrite").save()
    t2 = clock()
    placed, cells = positions.bucketed(df, S)
    done = placed.sortWithinPartitions("bucket", *orders(S)).drop("bucket")
    t3 = clock()
    done.write.format("noop").mode("overwrite").save()
    t4 = clock()
    done.write.option("compression", "none").parquet(out)
    t5 = clock()
    n = spark.read.parquet(out).count()
    t6 = clock()
    read, sort = t2 - t1, (t3 - t2) + max(0.0, (t4 - t3) - (t2 - t1))
    return {"launch_s": round(launch_s, 3), "open_s": round(t1 - t0, 3), "read_s": round(read, 3), "plan_s": round(t3 - t2, 3), "sort_s": round(sort, 3),
            "write_s": round(max(0.0, (t5 - t4) - (t4 - t3)), 3), "close_and_check_s": round(t6 - t5, 3), "sort_job_s": round((t3 - t2) + (t5 - t4), 3),
            "rows": n, "buckets": cells.buckets, "max_over_mean": round(max(cells.counts) * cells.buckets / max(n, 1), 4)}


def tournament_ratio(n: int = 30_000, seed: int = 5) -> dict:
    """CPU seconds of a prefix quicksort against a tournament over all records, as studied kernels."""
    import random

    r = random.Random(seed)
    keys = [r.randbytes(10) for _ in range(n)]
    a = time.process_time()
    held = kernels.Layout(keys, "prefix_pointer")
    kernels.quicksort(held)
    b = time.process_time()
    c = kernels.Counters()
    out = [k for _, k in kernels.replacement_selection(zip(keys, range(n)), n, c)]
    d = time.process_time()
    assert len(out) == n and out == sorted(out)
    return {"records": n, "quicksort_s": round(b - a, 3), "tournament_s": round(d - b, 3), "quicksort_compares": held.c.compares, "tournament_compares": c.compares}


def stripe_widths(spark: SparkSession, n: int = 500_000, widths=(1, 2, 4, 8, 16, 36)) -> list[dict]:
    """MB/s of striped writes and reads by width (all members on one disk here)."""
    from ..sources import files

    rows = records.generate(spark, n).select("rec_id", "payload")
    out = []
    for w in widths:
        path = folder(spark, "width") + ".stripe"
        files.define(spark, path, [f"m{k}" for k in range(w)], [1] * w, block_rows=655)
        a = time.perf_counter()
        files.write_striped(rows, path, "rec_id")
        b = time.perf_counter()
        files.open_file(spark, path, "rec_id long, payload binary").write.format("noop").mode("overwrite").save()
        c = time.perf_counter()
        out.append({"width": w, "write_mb_s": round(n * RECORD / 1e6 / (b - a), 1), "read_mb_s": round(n * RECORD / 1e6 / (c - b), 1)})
    return out


def group_counts(spark: SparkSession, n: int = 100_000, counts=(1, 2, 5, 10, 20, 30, 100)) -> list[dict]:
    """Seconds of run generation and tournament merge by number of groups."""
    rows = records.generate(spark, n).select("rec_id", "rec_key")
    out = []
    for k in counts:
        a = time.perf_counter()
        sorts.ten_run_sort(rows, "rec_id", S, -(-n // k)).write.format("noop").mode("overwrite").save()
        out.append({"groups": k, "seconds": round(time.perf_counter() - a, 3)})
    return out


def report(spark: SparkSession, n: int, launch_s: float = 0.0) -> dict:
    path = stored_records(spark, n)
    elapsed(spark, path)  # JVM warm-up
    runs = [elapsed(spark, path, c) for c in ("purpose_built", "stock")]
    return {"metric": "million_record_benchmark", "value": runs[0]["total_s"], "unit": "sec", "rows": n, "cores": spark.sparkContext.defaultParallelism, "categories": runs,
            "steps": seven_steps(spark, path, launch_s), "layouts": layouts(30_000), "io": io_rates(spark, n), "tournament": tournament_ratio(), "stripes": stripe_widths(spark),
            "groups": group_counts(spark), "fixed_time_10s": fixed_time(spark, 10.0, first=500_000, rounds=1)}
