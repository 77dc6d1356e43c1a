"""Kernels, plans, anchors and failure cases of the sort engine."""

import heapq
import random

import pytest
from pyspark.sql import functions as F

from keyrun.functions import keys, models, records
from keyrun.functions.keys import Key, spec
from keyrun.operators import cachesim, kernels, lists, merge, positions, runs, sorts, splitters, validate
from keyrun.operators import relational as rel
from keyrun.plans import checks
from keyrun.sources import files
from keyrun import streaming

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def orders(spark):
    return spark.read.parquet(f"{SF}/orders.parquet").select("o_orderkey", "o_totalprice")


CENTS = [Key("o_totalprice", scale=2), Key("o_orderkey")]


def test_replacement_selection_anchors(spark):
    rows = spark.read.parquet(f"{SF}/orders.parquet").select("o_orderkey", "o_totalprice").collect()
    items = [(r[1], r[0]) for r in sorted(rows)]

    def lengths(xs, m):
        out = {}
        for run, _ in kernels.replacement_selection(xs, m):
            out[run] = out.get(run, 0) + 1
        return [out[k] for k in sorted(out)]

    a = lengths(items, 100)
    assert len(a) == 76 and a[:3] == [155, 188, 209] and a[-1] == 19
    b = lengths(items, 500)
    assert len(b) == 16 and b[:3] == [862, 966, 1012] and b[-1] == 188
    c = lengths(items, 1000)
    assert len(c) == 9 and c[:3] == [1733, 2019, 1998] and c[-1] == 16
    assert len(lengths(sorted(items), 1000)) == 1
    assert len(lengths(sorted(items, reverse=True), 1000)) == 15


def test_replacement_selection_frame(spark, orders):
    got = runs.replacement_selection(orders, "o_orderkey", CENTS[:1], 1000)
    sizes = {r["run_id"]: r["n"] for r in got.groupBy("run_id").agg(F.count("*").alias("n")).collect()}
    assert len(sizes) == 9 and sizes[0] == 1733 and sizes[8] == 16
    assert got.drop("run_id", "pos_in_run").exceptAll(orders).isEmpty()


def test_quicksort_layouts_and_counters():
    r = random.Random(1)
    k = [r.randbytes(12) for _ in range(3000)]
    want = sorted(range(len(k)), key=lambda i: k[i])
    count = {}
    for layout in kernels.LAYOUTS:
        for pivot in ("median3", "intro"):
            a = kernels.Layout(k, layout)
            count[layout] = kernels.quicksort(a, pivot)
            assert [k[i] for i in a.output()] == [k[i] for i in want]
    assert count["pointer"].touches > 100 * max(count["prefix_pointer"].touches, 1)
    assert count["record"].moved_bytes > 5 * count["key_pointer"].moved_bytes > count["prefix_pointer"].moved_bytes
    shared = [b"same" + x for x in k]
    bad = kernels.Layout(shared, "prefix_pointer")
    kernels.quicksort(bad)
    assert bad.c.touches > 10 * count["prefix_pointer"].touches  # a useless prefix behaves like pointer sort
    assert [shared[i] for i in bad.refs] == sorted(shared)


def test_pivot_worst_case():
    k = [i.to_bytes(4, "big") for i in range(600)]
    n = {p: kernels.quicksort(kernels.Layout(k, "key_pointer"), p).compares for p in ("first", "median3", "intro")}
    assert n["first"] > 600 * 600 / 4 and n["median3"] < 20_000 and n["intro"] < 30_000
    for keys_ in (k[::-1], [b"x"] * 300, [], [b"q"]):
        for p in ("first", "median3", "intro"):
            a = kernels.Layout(keys_, "key_pointer")
            kernels.quicksort(a, p)
            assert [keys_[i] for i in a.refs] == sorted(keys_)


def test_other_kernels():
    r = random.Random(2)
    k = [r.randbytes(r.choice([3, 10])) for _ in range(2000)] + [b"dup"] * 5
    assert [k[i] for i in kernels.radix_prefix(k, 4)] == sorted(k)
    order, c = kernels.byte_partition_sort(k)
    whole = kernels.quicksort(kernels.Layout(k, "prefix_pointer"))
    assert [k[i] for i in order] == sorted(k) and c.compares < whole.compares
    parts = [sorted(r.sample(k, 300)) for _ in range(7)] + [[]]
    tree = kernels.LoserTree(parts, 4)
    merged = [parts[a][b] for a, b in tree]
    assert merged == list(heapq.merge(*parts)) and tree.c.ties > 0
    out, looked = kernels.offset_value_merge(parts)
    assert [parts[a][b] for a, b in out] == merged
    urls = [sorted(b"https://example.org/common/path/" + x for x in p) for p in parts]
    _, long = kernels.offset_value_merge(urls)
    assert long < 32 * sum(map(len, urls))  # shared prefixes are not compared again and again


def test_key_order_is_typed_order(spark):
    import math

    vals = [0.0, -0.0, 1.5, -1.5, 1e300, -1e300, float("inf"), float("-inf"), 5e-324, -5e-324, float("nan"), None]
    df = spark.createDataFrame([(i, v) for i, v in enumerate(vals)], "i int, d double")
    got = [r["d"] for r in keys.condition(df, spec("d")).orderBy("ckey", "i").collect()]
    assert got[0] is None and math.isnan(got[-1]) and [x for x in got[1:-1]] == sorted(x for x in vals if x is not None and not math.isnan(x))
    text = ["", "a", "a\x00", "a\x00b", "ab", "é", "b", None, "A"]
    df = spark.createDataFrame([(v, i) for i, v in enumerate(text)], "s string, i int")
    up = [r["s"] for r in keys.condition(df, [Key("s", nulls="last")]).orderBy("ckey").collect()]
    assert up == sorted((x for x in text if x is not None), key=lambda x: x.encode()) + [None]
    down = [r["s"] for r in keys.condition(df, [Key("s", desc=True)]).orderBy("ckey").collect()]
    assert down == [None] + up[:-1][::-1]
    arr = [[], [1], [1, 2], [1, None], [0, 5], None, [2]]
    df = spark.createDataFrame([(v, i) for i, v in enumerate(arr)], "a array<int>, i int")
    assert [r["a"] for r in keys.condition(df, spec("a")).orderBy("ckey").collect()] == [r["a"] for r in df.orderBy("a").collect()]
    with pytest.raises(TypeError):
        keys.condition(spark.sql("select map(1, 2) as m"), spec("m"))


@pytest.mark.parametrize("dist", records.DISTRIBUTIONS)
@pytest.mark.parametrize("buckets", [1, 7])
def test_sort_any_distribution(spark, dist, buckets):
    df = records.generate(spark, 2000, distribution=dist, record_bytes=30)
    s = spec("rec_key", "rec_id")
    got = sorts.prefix_run_sort(df, s, buckets).orderBy("position").collect()
    want = sorted(df.collect(), key=lambda r: (bytes(r["rec_key"]), r["rec_id"]))
    assert [r["rec_id"] for r in got] == [r["rec_id"] for r in want] and [r["position"] for r in got] == list(range(1, 2001))


def test_buckets_are_balanced(spark, orders):
    placed, cells = positions.bucketed(orders, CENTS, 8)
    b = validate.balance(placed).first()
    assert b["buckets"] == 8 and b["max_over_mean"] <= 2
    heavy = records.generate(spark, 4000, distribution="skewed")
    cells = splitters.compute(keys.condition(heavy, spec("rec_key", "rec_id")), "ckey", 8)
    assert sum(cells.counts) == 4000 and max(cells.counts) <= 2 * 4000 / 8  # the ordinal splits the heavy key


def test_many_buckets_bring_few_rows(spark):
    df = spark.range(2_000_000).select(F.unhex(F.md5(F.col("id").cast("string"))).alias("k"))
    cells = splitters.compute(df, "k", 100_000)
    assert cells.collected < 4 * 100_000 and 90_000 < cells.buckets <= 100_000
    assert sum(cells.counts) == 2_000_000 and max(cells.counts) <= 3 * 20


@pytest.mark.parametrize("buckets", [3, 40, 3000])
def test_buckets_hold_what_the_map_says(spark, buckets):
    li = spark.read.parquet(f"{SF}/lineitem.parquet").select("l_returnflag", "l_extendedprice", "l_orderkey")
    for s in ([Key("l_extendedprice", scale=2)], spec("-l_returnflag", "l_orderkey"), spec("l_orderkey")):
        placed, cells = splitters.place(li, s, buckets)
        held = {r["bucket"]: r["n"] for r in placed.groupBy("bucket").agg(F.count("*").alias("n")).collect()}
        assert [held.get(k, 0) for k in range(cells.buckets)] == cells.counts
        assert cells.collected <= 4 * buckets + 64
    text = spark.createDataFrame([("same opening of every text " * 30 + str(i),) for i in range(500)] + [(None,), ("",)] * 40, "t string")
    placed, cells = splitters.place(text, spec("t"), buckets)
    held = {r["bucket"]: r["n"] for r in placed.groupBy("bucket").agg(F.count("*").alias("n")).collect()}
    assert [held.get(k, 0) for k in range(cells.buckets)] == cells.counts and max(cells.counts) <= max(41, 2 * 580 / buckets)


def test_heavy_values_span_buckets(spark):
    df = spark.range(6000).select(F.when(F.col("id") % 3 == 0, "hot").otherwise(F.concat(F.lit("k"), F.col("id").cast("string"))).alias("k"), F.lit(1).alias("v"))
    placed, cells = positions.bucketed(df, spec("k"), 12, spread=True)
    assert max(cells.counts) <= 2 * 6000 / 12
    rows = sorts.prefix_run_sort(df, spec("k"), 12).orderBy("position").collect()
    assert [r["position"] for r in rows] == list(range(1, 6001)) and [r["k"] for r in rows] == sorted(r["k"] for r in rows)
    alike = sorts.prefix_run_sort(spark.range(3000).select(F.lit(None).cast("string").alias("k")), spec("k"), 6)
    assert sorted(r["position"] for r in alike.collect()) == list(range(1, 3001))


@pytest.mark.parametrize("parts", [8, 200])
def test_native_positions_are_gapless(spark, parts):
    li = spark.read.parquet("/root/testdata/sf0.1/lineitem.parquet").select("l_orderkey", "l_linenumber")
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", str(parts))
    try:
        r = sorts.native_positions(li, spec("l_orderkey", "l_linenumber")).agg(F.min("position"), F.max("position"), F.count_distinct("position")).first()
        assert tuple(r) == (1, 600_000, 600_000)
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


@pytest.mark.parametrize("block_rows", [1, 10])
@pytest.mark.parametrize("weights", [[1], [2, 1, 3]])
def test_striped_rows_keep_their_ordinals(spark, tmp_path, block_rows, weights):
    path = f"{tmp_path}/s.stripe"
    files.define(spark, path, [str(k) for k in range(len(weights))], weights, block_rows)
    files.write_striped(spark.range(137).withColumnRenamed("id", "k"), path, "k")
    back = files.open_file(spark, path, "k long")
    assert back.count() == 137 and back.where("k <> ordinal").isEmpty()


def test_clustered_selection_makes_the_same_runs(spark, orders):
    a, b = runs.selection_lines(orders, "o_orderkey", CENTS[:1], 1000, 32).orderBy("layout").collect()
    assert (a["n_rows"], a["n_runs"], a["run_digest"], a["compares"]) == (b["n_rows"], b["n_runs"], b["run_digest"], b["compares"])
    assert a["layout"] == "clustered" and 1.5 < b["misses"] / a["misses"] < 3
    assert [kernels.clustered_line(n) for n in range(1, 8)] == [0, 0, 0, 1, 2, 3, 4]


def test_merges_equal_the_one_pass_sort(spark, orders):
    want = sorts.prefix_run_sort(orders, CENTS).select("o_orderkey", "position")
    for got in (sorts.prefix_run_sort(orders, CENTS, passes="two"), sorts.shared_nothing_sort(orders, CENTS, 5), sorts.byte_bucket_sort(orders, CENTS)):
        assert got.select("o_orderkey", "position").exceptAll(want).isEmpty() and got.count() == want.count()
    used = sorts.byte_bucket_sort(orders, CENTS).select("bucket").distinct().count()
    assert used > 200
    got = positions.lookup(orders, CENTS, 501, 700, 50).select("o_orderkey", "position")
    assert got.exceptAll(want.where("position between 501 and 700")).isEmpty() and got.count() == 200
    r = random.Random(4)
    keys_ = [bytes([r.randrange(3)] * r.randrange(1, 90)) + b"\xff" for _ in range(200)]
    starts = [0] + [k for k in range(1, 200) if keys_[k] < keys_[k - 1]]
    for fan in (None, 2, 7):
        order, levels = merge.natural_order(keys_, starts, fan)
        assert [keys_[k] for k in order] == sorted(keys_) and (fan or levels == 1)


def test_bucket_join_needs_no_second_exchange(spark, orders):
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        li = spark.read.parquet(f"{SF}/lineitem.parquet").select("l_orderkey", "l_linenumber")
        j = rel.bucket_join(orders, li, "o_orderkey", "l_orderkey", 6)
        assert checks.count(j, "Exchange") == 2 and checks.count(j, "SortMergeJoin") == 1
        rows = j.rdd.glom().map(lambda p: [r["o_orderkey"] for r in p]).collect()
        flat = [k for p in rows for k in p]
        assert flat == sorted(flat) and len(flat) == li.count()
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")


def test_sorted_output_is_read_by_other_tools(spark, orders, tmp_path):
    import duckdb

    path = f"{tmp_path}/sorted"
    files.write_sorted(orders, path, CENTS, 4)
    n, bad = duckdb.execute(f"select count(*), count(*) filter (where p < q) from (select o_totalprice as p, lag(o_totalprice) over (partition by filename order by file_row_number) as q "
                            f"from read_parquet('{path}/*.parquet', filename=true, file_row_number=true))").fetchone()
    assert n == 15_000 and bad == 0


def test_traces_follow_the_layouts(spark):
    m = {r["trace"]: r["misses"] for r in cachesim.direct_mapped(cachesim.layout_traces(spark, 2000), 256).collect()}
    assert m["prefix_pointer"] < m["key_pointer"] < m["record"] < m["pointer"]
    one = cachesim.layout_traces(spark, 300).where("trace = 'record'")
    assert cachesim.direct_mapped(one, 64).first()["misses"] == cachesim.lru(one, 64, ways=1).first()["misses"]


def test_empty_and_tiny(spark):
    e = spark.createDataFrame([], "a long, b string")
    assert sorts.prefix_run_sort(e, spec("a", "b")).count() == 0
    one = spark.createDataFrame([(1, None)], "a long, b string")
    assert sorts.prefix_run_sort(one, spec("b", "a"), 5).first()["position"] == 1
    with pytest.raises(ValueError):
        sorts.single_stream_sort(spark.range(10).withColumnRenamed("id", "a"), spec("a"), limit=5)


def test_plan_has_one_record_exchange(spark, orders):
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        df = sorts.prefix_run_sort(orders, CENTS, 8)
        assert checks.count(df, "Exchange") == 1 and "Python" not in checks.executed(df) and "SinglePartition" not in checks.executed(df)
        assert checks.count(sorts.top_k(orders, CENTS, 5), "TakeOrderedAndProject") == 1
        wide = spark.read.parquet(f"{SF}/orders.parquet")
        narrow = keys.condition(wide, CENTS).select(F.hex("ckey"))
        assert set(checks.read_columns(narrow)) == {"o_orderkey", "o_totalprice"}
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")


def test_validator_catches_damage(spark, orders):
    good = sorts.prefix_run_sort(orders, CENTS)
    check = lambda after: validate.sorted_permutation(orders, after, CENTS, ["o_orderkey"], slice_rows=1000).first()
    ok = check(good)
    assert ok["is_permutation"] and ok["is_sorted"]
    assert not check(good.where("position <> 77"))["is_permutation"]
    assert not check(good.unionByName(good.where("position = 5")))["is_permutation"]
    swapped = good.withColumn("position", F.when(F.col("position") == 1000, 1001).when(F.col("position") == 1001, 1000).otherwise(F.col("position")))
    assert check(swapped)["inversions"] == 1
    assert validate.same_rows(good.drop("position"), orders)


def test_codewords_of_runs_do_not_merge(spark, orders):
    df = orders.withColumn("run_id", F.floor(F.col("o_orderkey") / 5000))
    coded = keys.codewords(df, "o_totalprice", run="run_id")
    wrong = [r["o_totalprice"] for r in coded.orderBy("code", "run_id").limit(300).collect()]
    assert wrong != sorted(wrong)


def test_line_list_and_stripes(spark, tmp_path):
    e = spark.read.parquet(f"{SF}/events.parquet")
    a = lists.build(e, "user_id", "event_id", "event_id")
    half = lists.append(lists.build(e.where("event_id < 5000"), "user_id", "event_id", "event_id"), e.where("event_id >= 5000"), "user_id", "event_id", "event_id")
    assert a.exceptAll(half.select(a.columns)).isEmpty()
    path = f"{tmp_path}/x.stripe"
    files.define(spark, path, ["a", "b"], [1, 3], block_rows=1)
    files.write_striped(spark.range(101).withColumnRenamed("id", "k"), path, "k")
    back = files.open_file(spark, path, "k long")
    assert back.count() == 101 and back.where("k <> ordinal").isEmpty()


def test_python_data_source(spark, tmp_path):
    import json

    (tmp_path / "definition.json").write_text(json.dumps([{"name": "a", "weight": 1}, {"name": "b", "weight": 2}]))
    (tmp_path / "a").write_text("r0\nr3\nr6\n")
    (tmp_path / "b").write_text("r1\nr2\nr4\nr5\n")
    files.register_striped(spark)
    rows = sorted(spark.read.format("striped").option("path", str(tmp_path)).load().collect())
    assert [tuple(r) for r in rows] == [(k, f"r{k}") for k in range(7)]


def test_cache_simulators(spark):
    t = cachesim.sort_trace(spark, "record", 500, 3000).withColumn("trace", F.lit("t"))
    a = cachesim.direct_mapped(t, 64).first()
    b = cachesim.lru(t, 64, ways=1).first()
    assert (a["accesses"], a["misses"]) == (b["accesses"], b["misses"])
    m = {r["trace"]: r["misses"] for r in cachesim.tournament_misses(spark, 13, 300, 32).collect()}
    assert 1.4 < m["flat"] / m["clustered"] < 2.2 < m["indirect"] / m["clustered"]


def test_published_anchors(spark):
    one = lambda c: spark.range(1).select(c.alias("x")).first()["x"]
    assert round(one(models.price_per_sort(F.lit(1e6), F.lit(60.0))), 2) == 0.38
    assert round(one(models.fixed_time_price(F.lit(512e3), F.lit(1.08))), 3) == 0.474
    assert one(models.fixed_price_limit(F.lit(1e6))) == 0.6
    assert round(one(models.serial_io(F.lit(100.0), F.lit(4.5), F.lit(3.5))), 1) == 50.8
    assert round(one(models.projection_hours(F.lit(1e12), F.lit(1e9))), 1) == 16.7
    agrees = {r["cfg"]: r["agrees"] for r in models.recheck(spark).collect()}
    assert agrees == {1: True, 2: True, 3: True, 4: False, 5: True}
    assert sum(p for _, p in models.INSTRUCTION_MIX) == 102
    curve = models.group_curve(spark).orderBy("total_s").first()
    assert 5 <= curve["k"] <= 60


def test_multilevel_and_tournament(spark, orders):
    s = CENTS
    made = runs.quicksort_runs(orders, "o_orderkey", s, 1500)
    a = merge.tournament(made, s, 4).select("o_orderkey", "position")
    b = sorts.prefix_run_sort(orders, s).select("o_orderkey", "position")
    assert a.exceptAll(b).isEmpty()
    assert merge.multilevel(made, s, 4).select("levels").distinct().first()[0] == 2


def test_joins_guard_sizes(spark):
    big = spark.range(10).withColumnRenamed("id", "k")
    small = spark.range(5).withColumnRenamed("id", "k")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert "BroadcastHashJoin" in checks.executed(rel.broadcast_join(big, small, "k"))
        assert "BroadcastHashJoin" not in checks.executed(rel.broadcast_join(big, small, "k", limit=1))
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    with pytest.raises(ValueError):
        rel.theta_join(big, spark.range(5).withColumnRenamed("id", "j"), F.col("k") < F.col("j"), limit=1)


def test_streaming(spark, tmp_path):
    s = streaming.read_events(spark, SF)
    q = streaming.windowed(s, "tumbling", "1 day", watermark="1 hour").writeStream.format("memory").queryName("w").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    batch = streaming.windowed(spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp")), "tumbling", "1 day")
    got = {tuple(r) for r in spark.table("w").collect()}
    assert got <= {tuple(r) for r in batch.collect()} and len(got) > 10
    d = streaming.dedup(streaming.read_events(spark, SF), ["user_id"], "1 hour").writeStream.format("memory").queryName("d").trigger(availableNow=True).start()
    d.awaitTermination()
    users = spark.read.parquet(f"{SF}/events.parquet").select("user_id").distinct().count()
    assert spark.table("d").count() >= users
    r = streaming.selection_runs(streaming.read_events(spark, SF), "event_type", "value", 50).writeStream.format("memory").queryName("r").outputMode("append").trigger(availableNow=True).start()
    r.awaitTermination()
    rows = spark.table("r").collect()
    by = {}
    for x in rows:
        by.setdefault((x["event_type"], x["run_id"]), []).append(x["value"])
    assert rows and all(v == sorted(v) for v in by.values())
    pairs = streaming.interval_pairs(streaming.read_events(spark, SF), streaming.read_events(spark, SF), "user_id", "1 hour", "30 minutes").writeStream.format("memory").queryName("p").trigger(availableNow=True).start()
    pairs.awaitTermination()
    assert all(x["ts_b"] > x["ts_a"] for x in spark.table("p").limit(50).collect())


def test_late_rows_and_static_joins(spark, tmp_path):
    e = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    ends = e.agg(F.min("ts").alias("a"), F.max("ts").alias("b")).first()
    late = streaming.late_rows(e, ends["b"]).first()["late"]
    assert late == e.where(F.col("ts") < F.lit(ends["b"])).count() > 0
    users = e.select("user_id").distinct().withColumn("even", F.col("user_id") % 2 == 0)
    q = streaming.enrich(streaming.read_events(spark, SF), users, "user_id").writeStream.format("memory").queryName("j").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("j").count() == e.count()
    # A second file whose rows are older than the watermark the first one set: they are dropped from the windows.
    plain = spark.read.parquet(f"{SF}/events.parquet")
    src = f"{tmp_path}/src"
    plain.coalesce(1).write.parquet(src)
    s = lambda: streaming.windowed(spark.readStream.schema(streaming.EVENTS).parquet(src).withColumn("ts", F.col("ts").cast("timestamp")), "sliding", "2 days", "1 day", "1 hour")
    run = lambda: s().writeStream.format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/cp").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    run()
    before = spark.read.parquet(f"{tmp_path}/out").agg(F.sum("n")).first()[0]
    plain.limit(40).coalesce(1).write.mode("append").parquet(src)
    run()
    twin = streaming.windowed(e, "sliding", "2 days", "1 day")
    rows = spark.read.parquet(f"{tmp_path}/out")
    assert before > 0 and rows.select(twin.columns).exceptAll(twin).isEmpty()
