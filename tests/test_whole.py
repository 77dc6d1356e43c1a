"""Checks that look at all rows."""

import pytest
from pyspark.sql import functions as F

from keyrun import catalog
from keyrun.functions import keys
from keyrun.functions.keys import Key
from keyrun.operators import cachesim, kernels, runs, sorts
from keyrun.plans import queries_methods

from .test_catalog import SF

CENTS = [Key("o_totalprice", scale=2), Key("o_orderkey")]


def test_descents_across_slices_count(spark, monkeypatch):
    within = F.lpad(F.hex(F.round(F.pmod("l_extendedprice", F.lit(1000.0)) * 100).cast("long")), 8, "0")
    monkeypatch.setattr(keys, "condition", lambda df, s: df.withColumn("ckey", F.unhex(within)))  # falls back at every 1000
    assert queries_methods.udf_condition_double(spark, SF).first()["wrong"] > 0


def test_several_streams_and_tasks_give_the_whole_sort(spark):
    """Above a stream's rows arrival is cut, not refused: the same positions, no more runs than allowed."""
    df = spark.read.parquet(f"{SF}/orders.parquet").select("o_orderkey", "o_totalprice")
    n = df.count()
    down = df.withColumn("o_totalprice", F.lit(1e6) - F.col("o_orderkey"))  # every run is as short as can be
    for rows in (df, down):
        made = runs.replacement_selection(rows, "o_orderkey", CENTS[:1], 70, stream_rows=300)
        got = runs.invariants(made, CENTS[:1], 70).first()
        assert tuple(got) == (n, 0, True) and made.drop("run_id", "pos_in_run").exceptAll(rows).isEmpty()
        assert made.groupBy("run_id").agg((F.max("o_orderkey") - F.min("o_orderkey")).alias("w")).where("w >= 280").isEmpty()  # 4 memories a stream
    want = sorts.prefix_run_sort(df, CENTS).select("o_orderkey", "position")
    assert sorts.single_stream_sort(df, CENTS, task_rows=n // 3).select("o_orderkey", "position").exceptAll(want).isEmpty()
    small, one = (runs.selection_lines(df, "o_orderkey", CENTS[:1], 70, 32, stream_rows=k).orderBy("layout").collect() for k in (300, n))
    assert [r["n_rows"] for r in small] == [n, n] and small[0]["run_digest"] == small[1]["run_digest"] != one[0]["run_digest"]
    assert one[0]["n_runs"] < small[0]["n_runs"] <= -(-n // 70)


def test_larger_inputs_are_not_refused(spark, monkeypatch):
    from pyspark.sql import DataFrame

    count = DataFrame.count
    monkeypatch.setattr(DataFrame, "count", lambda df: max(count(df), 6_000_000))
    df = spark.read.parquet(f"{SF}/orders.parquet").select("o_orderkey", "o_totalprice")
    assert len(sorts.single_stream_sort(df, CENTS).collect()) == len(df.collect())
    assert len(runs.replacement_selection(df, "o_orderkey", CENTS[:1], 1000).collect()) == len(df.collect())


READERS = "g1_merge_ties a1_direct_mapped a1_lru a2_sort_traces a3_path_lines a7_average_access a8_cpu_breakdown a8_instruction_mix a9_cache_tuning c5_page_touch c6_multiprocessor i10_disk_arrays".split()


@pytest.mark.parametrize("name", READERS)
def test_jobs_follow_their_table(spark, tmp_path, name):
    """A query that reads a table has its rows in its plan and gives other results on other rows."""
    got = catalog.queries()[name](spark, SF)
    assert got.inputFiles() and set(got.inputFiles()) <= {f"file://{SF}/{t}.parquet" for t in ("customer", "orders", "events")}
    for t in ("customer", "orders", "events"):
        df = spark.read.parquet(f"{SF}/{t}.parquet")
        df.where(F.col(df.columns[0]) % 3 != 0).write.parquet(f"{tmp_path}/{t}.parquet")
    assert sorted(map(repr, got.collect())) != sorted(map(repr, catalog.queries()[name](spark, str(tmp_path)).collect()))


def test_counted_traces_are_the_cache_of_the_whole_trace(spark):
    df = spark.createDataFrame([(g, k, bytes([(k * 37 + g) % 251, k % 7])) for g in range(2) for k in range(120)], "grp int, _at long, k binary")
    got = {r["trace"]: r for r in cachesim.layout_work(df, "grp", "k", 16).collect()}
    for layout in kernels.LAYOUTS:
        misses = accesses = compares = 0
        for g in range(2):
            seen = []
            c = kernels.quicksort(kernels.Layout([bytes([(k * 37 + g) % 251, k % 7]) for k in range(120)], layout, trace=seen))
            t = spark.createDataFrame([(layout, i, a) for i, a in enumerate(seen)], "trace string, step long, address long")
            misses, accesses, compares = misses + cachesim.direct_mapped(t, 16).first()["misses"], accesses + len(seen), compares + c.compares
        assert (got[layout]["misses"], got[layout]["accesses"], got[layout]["compares"]) == (misses, accesses, compares)


def test_grouped_trees_by_hand(spark):
    walks = [(n, n + 2 * k, k * k * 7) for n in range(2) for k in range(40)]
    got = {r["trace"]: (r["accesses"], r["misses"]) for r in cachesim.grouped_misses(spark.createDataFrame(walks, "nation int, walk long, leaf long"), "nation", 6, 4).collect()}
    for name, line in (("flat", kernels.flat_line), ("clustered", kernels.clustered_line)):
        caches = [cachesim.Lru(4) for _ in range(2)]
        for n, _, leaf in walks:
            for k in range(6):
                caches[n].touch(line((leaf % 32 + 32) >> k))
        assert got[name] == (sum(c.accesses for c in caches), sum(c.misses for c in caches))
    assert got["indirect"][0] == 2 * got["flat"][0]
