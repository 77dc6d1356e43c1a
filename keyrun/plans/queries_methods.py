"""Queries for keys, runs, merges, sorts, stripes, chores and cache structures."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F

from ..functions import keys, records
from ..functions.keys import Key, spec
from ..operators import cachesim, kernels, lists, merge, positions, runs, sorts, splitters, validate
from ..sources import files
from ..sources.tables import load
from .registry import query
from ..scratchdir import folder

ORDERS = spec("o_totalprice", "o_orderkey")
CENTS = [Key("o_totalprice", scale=2), Key("o_orderkey")]
GROUP, MEMORY = 1500, 1000
SORTED_ORDERS = "select o_orderkey, o_totalprice, row_number() over (order by o_totalprice, o_orderkey) as position from orders"
SHORT = "select o_orderkey, row_number() over (order by o_totalprice, o_orderkey) as position from orders"


def _orders(spark, d):
    return load(spark, d, "orders").select("o_orderkey", "o_totalprice")


def _cents(c: str):
    return F.round(F.col(c) * 100).cast("long")


@query(SORTED_ORDERS)
def w1_orders_sort(spark, d):
    return sorts.prefix_run_sort(_orders(spark, d), CENTS).select("o_orderkey", "o_totalprice", "position")


LINE_COLUMNS = ["l_extendedprice", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


@query(f"select *, row_number() over (order by {', '.join(LINE_COLUMNS)}) as position from lineitem")
def w1_lineitem_sort(spark, d):
    s = [Key(c, scale=2 if c in ("l_extendedprice", "l_quantity", "l_discount", "l_tax") else None) for c in LINE_COLUMNS]
    return sorts.prefix_run_sort(load(spark, d, "lineitem"), s)


@query("""select id as rec_id, upper(substr(md5('42:k0:' || id::varchar), 1, 20)) as key_hex,
          row_number() over (order by upper(substr(md5('42:k0:' || id::varchar), 1, 20)), id) as position from range(100000) t(id)""")
def w1_record_sort(spark, d):
    r = records.generate(spark, 100_000)
    return sorts.prefix_run_sort(r.select("rec_id", "rec_key"), spec("rec_key", "rec_id")).select("rec_id", F.hex("rec_key").alias("key_hex"), "position")


@query(SHORT)
def g4_two_pass_sort(spark, d):
    return sorts.prefix_run_sort(_orders(spark, d), CENTS, passes="two").select("o_orderkey", "position")


@query(SHORT)
def g7_replacement_sort(spark, d):
    return sorts.replacement_selection_sort(_orders(spark, d), "o_orderkey", CENTS[:1], MEMORY).select("o_orderkey", "position")


@query(SHORT)
def g8_shared_nothing_sort(spark, d):
    return sorts.shared_nothing_sort(_orders(spark, d), CENTS, 8).select("o_orderkey", "position")


@query(SHORT)
def g9_single_stream_sort(spark, d):
    return sorts.single_stream_sort(_orders(spark, d), ORDERS).select("o_orderkey", "position")


@query(SHORT)
def s8_byte_bucket_sort(spark, d):
    return sorts.byte_bucket_sort(_orders(spark, d), CENTS).select("o_orderkey", "position")


@query(SHORT)
def s9_native_sort(spark, d):
    return sorts.native_positions(_orders(spark, d), ORDERS).select("o_orderkey", "position")


@query("""select l_orderkey, l_linenumber, count(*) as n, min(p) as lo, max(p) as hi from (select l_orderkey, l_linenumber, row_number() over (order by l_orderkey, l_linenumber) as p from lineitem) group by 1, 2""")
def s9_native_lineitem(spark, d):
    out = sorts.native_positions(load(spark, d, "lineitem").select("l_orderkey", "l_linenumber"), spec("l_orderkey", "l_linenumber"))
    return out.groupBy("l_orderkey", "l_linenumber").agg(F.count("*").alias("n"), F.min("position").alias("lo"), F.max("position").alias("hi"))


@query("select l_returnflag, min(p) as lo, max(p) as hi, count(*) as n from (select l_returnflag, row_number() over (order by l_returnflag) as p from lineitem) group by 1")
def x5_heavy_keys(spark, d):
    """Three key values over many buckets: each value spans several, positions stay gapless."""
    out = positions.sort_with_position(load(spark, d, "lineitem").select("l_returnflag"), spec("l_returnflag"), 16)
    return out.groupBy("l_returnflag").agg(F.min("position").alias("lo"), F.max("position").alias("hi"), F.count("*").alias("n"))


@query("select 32::bigint as n_buckets, count(*) as total_rows, true as within_bound from lineitem")
def s8_byte_bucket_spread(spark, d):
    """Distribution by the first telling byte: how evenly prices spread over the 256 buckets."""
    out = sorts.byte_bucket_sort(load(spark, d, "lineitem").select("l_extendedprice", "l_orderkey"), [Key("l_extendedprice", scale=2), Key("l_orderkey")])
    b = validate.balance(out)
    return b.select(F.lit(32).cast("long").alias("n_buckets"), "total_rows", ((F.col("buckets") >= 32) & (F.col("largest") <= F.col("total_rows") / 8)).alias("within_bound"))


@query(SHORT)
def g3_sampled_sort(spark, d):
    keyed = keys.condition(_orders(spark, d), CENTS)
    placed = splitters.assign_sampled(keyed, "ckey", splitters.sampled(keyed, "ckey", 8))
    counts = {r["bucket"]: r["n"] for r in placed.groupBy("bucket").agg(F.count("*").alias("n")).collect()}
    offsets, at = [], 0
    for b in range(8):
        offsets.append(at)
        at += counts.get(b, 0)
    cells = splitters.CellMap(offsets, [counts.get(b, 0) for b in range(8)])
    return positions.attach(placed.repartitionById(8, F.col("bucket")), ORDERS, cells).select("o_orderkey", "position")


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 25")
def g11_top_k(spark, d):
    return sorts.top_k(_orders(spark, d), spec("-o_totalprice", "o_orderkey"), 25)


@query("select 8::bigint as n_buckets, count(*) as total_rows, true as within_bound from orders")
def g3_bucket_balance(spark, d):
    placed, _ = positions.bucketed(_orders(spark, d), CENTS, 8)
    return validate.balance(placed).select("buckets", "total_rows", (F.col("largest") <= 2 * F.col("total_rows") / 8).alias("within_bound")).withColumnRenamed("buckets", "n_buckets")


@query("select count(*) as rows_in, count(*) as rows_out, true as checksum_match, 0::bigint as inversions from orders")
def q9_validate_sort(spark, d):
    df = _orders(spark, d)
    return validate.sorted_permutation(df, sorts.prefix_run_sort(df, CENTS), ORDERS, ["o_orderkey"]).select("rows_in", "rows_out", "checksum_match", "inversions")


# ---- keys ------------------------------------------------------------------

def _flip(e: str) -> str:
    return f"lpad(printf('%X', (({e})::hugeint + 9223372036854775808)::ubigint), 16, '0')"


@query(f"select l_orderkey as id, l_linenumber, {_flip('l_orderkey')} as ckey_hex from lineitem")
def k5_condition_long(spark, d):
    df = load(spark, d, "lineitem")
    return df.select(F.col("l_orderkey").alias("id"), "l_linenumber", keys.long_hex(F.col("l_orderkey")).alias("ckey_hex"))


@query(f"select c_custkey as id, '01' || {_flip('round(c_acctbal * 100)::bigint')} as ckey_hex from customer")
def k5_condition_cents(spark, d):
    df = load(spark, d, "customer")
    return df.select(F.col("c_custkey").alias("id"), keys.key_hex(df, [Key("c_acctbal", scale=2)]).alias("ckey_hex"))


@query(f"select event_id as id, '01' || {_flip('epoch_us(ts)')} as ckey_hex from events")
def k5_condition_timestamp(spark, d):
    df = load(spark, d, "events")
    return df.select(F.col("event_id").alias("id"), keys.key_hex(df, spec("ts")).alias("ckey_hex"))


@query("select doc_id as id, '01' || hex(encode(text)) || '0000' as ckey_hex from documents")
def k5_condition_string(spark, d):
    df = load(spark, d, "documents")
    return df.select(F.col("doc_id").alias("id"), keys.key_hex(df, spec("text")).alias("ckey_hex"))


@query(f"select o_orderkey as id, '01' || translate({_flip('o_orderkey')}, '0123456789ABCDEF', 'FEDCBA9876543210') as ckey_hex from orders")
def k5_condition_desc(spark, d):
    df = load(spark, d, "orders")
    return df.select(F.col("o_orderkey").alias("id"), keys.key_hex(df, spec("-o_orderkey")).alias("ckey_hex"))


@query(f"""select o_orderkey as id, '01' || hex(encode(o_orderpriority)) || '0000' || '01' ||
           translate({_flip('o_custkey')}, '0123456789ABCDEF', 'FEDCBA9876543210') as ckey_hex from orders""")
def k5_condition_compound(spark, d):
    df = load(spark, d, "orders")
    return df.select(F.col("o_orderkey").alias("id"), keys.key_hex(df, spec("o_orderpriority", "-o_custkey")).alias("ckey_hex"))


@query("""with p as (select row_number() over (order by l_extendedprice, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_discount, l_tax, l_shipdate, l_returnflag, l_linestatus) as a,
          row_number() over (order by l_extendedprice, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_discount, l_tax, l_shipdate, l_returnflag, l_linestatus) as b from lineitem)
          select count(*) as n, count(*) filter (where a <> b) as wrong from p""")
def udf_condition_double(spark, d):
    """Byte order of conditioned doubles is their numeric order: neighbours by value never descend by key."""
    df = load(spark, d, "lineitem").select("l_extendedprice")
    h = keys.condition(df, spec("l_extendedprice"))
    v = h.groupBy("l_extendedprice", "ckey").agg(F.count("*").alias("n"))
    from pyspark.sql import Window

    v = v.withColumn("slice", F.floor(F.col("l_extendedprice") / 1000))
    w = Window.partitionBy("slice").orderBy("l_extendedprice")
    bad = (F.lag("ckey").over(w) >= F.col("ckey")).cast("long")
    inside = v.select("n", bad.alias("bad")).agg(F.sum("n").cast("long").alias("n"), F.coalesce(F.sum("bad"), F.lit(0)).alias("inner"))
    ends = v.groupBy("slice").agg(F.min_by("ckey", "l_extendedprice").alias("first"), F.max_by("ckey", "l_extendedprice").alias("last"))
    over = (F.lag("last").over(Window.partitionBy(F.lit(0)).orderBy("slice")) >= F.col("first")).cast("long")
    border = ends.select(over.alias("bad")).agg(F.coalesce(F.sum("bad"), F.lit(0)).alias("outer"))
    return inside.crossJoin(F.broadcast(border)).select("n", (F.col("inner") + F.col("outer")).cast("long").alias("wrong"))


@query(f"select o_orderkey as id, substr('01' || {_flip('round(o_totalprice * 100)::bigint')}, 1, 16) as prefix_hex from orders")
def k6_prefix(spark, d):
    h = keys.condition(load(spark, d, "orders"), [Key("o_totalprice", scale=2)])
    return h.select(F.col("o_orderkey").alias("id"), F.hex(keys.prefix("ckey", 8)).alias("prefix_hex"))


def _quality_sql(table: str, hexed: str, sizes) -> str:
    return " union all ".join(
        f"""select {n}::bigint as nbytes, sum(k)::bigint as n_keys, count(*) as n_prefixes, coalesce(sum(r) filter (where k > 1), 0)::bigint as tied_rows, max(r)::bigint as max_tie
            from (select substr(h, 1, {2 * n}) as p, count(*) as k, sum(r) as r from (select {hexed} as h, count(*) as r from {table} group by 1) group by 1)""" for n in sizes)


SIZES = [1, 2, 4, 6, 8, 10, 12]


@query(_quality_sql("lineitem", _flip("round(l_extendedprice * 100)::bigint"), SIZES))
def w5_prefix_quality_price(spark, d):
    df = load(spark, d, "lineitem").select(F.unhex(keys.long_hex(F.round(F.col("l_extendedprice") * 100))).alias("k"))
    return keys.prefix_quality(df, "k", SIZES)


@query(_quality_sql("documents", "hex(encode(text))", SIZES))
def w5_prefix_quality_text(spark, d):
    return keys.prefix_quality(load(spark, d, "documents").select(F.encode("text", "UTF-8").alias("k")), "k", SIZES)


@query(_quality_sql("customer", "hex(encode(c_name))", SIZES))
def w5_prefix_quality_name(spark, d):
    return keys.prefix_quality(load(spark, d, "customer").select(F.encode("c_name", "UTF-8").alias("k")), "k", SIZES)


@query("select o_orderkey, dense_rank() over (order by o_orderpriority) as code from orders")
def k8_codewords(spark, d):
    return keys.codewords(load(spark, d, "orders").select("o_orderkey", "o_orderpriority"), "o_orderpriority").select("o_orderkey", "code")


@query(f"select o_orderkey // {GROUP} as run_id, o_orderkey, dense_rank() over (partition by o_orderkey // {GROUP} order by o_totalprice) as code from orders")
def k8_codewords_per_run(spark, d):
    df = _orders(spark, d).withColumn("run_id", F.floor(F.col("o_orderkey") / GROUP))
    return keys.codewords(df, "o_totalprice", run="run_id").select("run_id", "o_orderkey", "code")


@query("select count(*) as pairs, count(distinct substr(hex(encode(c_name)), 1, 14)) as prefixes from customer")
def k9_pairs(spark, d):
    p = keys.pairs(load(spark, d, "customer"), spec("c_name"), 8)
    return p.agg(F.count_distinct("file", "row").alias("pairs"), F.count_distinct("prefix").alias("prefixes"))


@query(" union all ".join(f"select '{name}' as case_name, case when count(*)::double / sum(k) >= 0.5 then 'prefix_pointer' else 'key_pointer' end as layout from (select substr(h, 1, 16) as p, count(*) as k from (select distinct {h} as h from {table}) group by 1)"
                          for name, h, table in (("price", _flip("round(l_extendedprice * 100)::bigint"), "lineitem"), ("name", "hex(encode(c_name))", "customer"), ("text", "hex(encode(text))", "documents"))))
def k10_advice_from_data(spark, d):
    """The layout adviser fed by the measured discrimination of 8-byte prefixes."""
    from ..functions import models

    cents = F.unhex(keys.long_hex(F.round(F.col("l_extendedprice") * 100)))
    cases = (("price", load(spark, d, "lineitem").select(cents.alias("k"))), ("name", load(spark, d, "customer").select(F.encode("c_name", "UTF-8").alias("k"))),
             ("text", load(spark, d, "documents").select(F.encode("text", "UTF-8").alias("k"))))
    out = None
    for name, df in cases:
        q = keys.prefix_quality(df, "k", [8]).select(F.lit(name).alias("case_name"), models.layout_advice(F.lit(100), F.col("n_prefixes") / F.col("n_keys")).alias("layout"))
        out = q if out is None else out.unionByName(q)
    return out


# ---- runs and merges -------------------------------------------------------

@query(f"""select o_orderkey, o_orderkey // {GROUP} as run_id, row_number() over (partition by o_orderkey // {GROUP} order by o_totalprice, o_orderkey) as pos_in_run from orders""")
def r1_group_runs(spark, d):
    return runs.quicksort_runs(_orders(spark, d), "o_orderkey", ORDERS, GROUP).select("o_orderkey", "run_id", "pos_in_run")


@query(f"select o_orderkey // {GROUP} as run_id, count(*) as n, min(o_totalprice) as lo, max(o_totalprice) as hi from orders group by 1")
def r1_run_stats(spark, d):
    r = runs.quicksort_runs(_orders(spark, d), "o_orderkey", ORDERS, GROUP)
    return r.groupBy("run_id").agg(F.count("*").alias("n"), F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi"))


@query("select count(*) as n_rows, 0::bigint as n_bad_order, true as runs_at_most_bound from orders")
def r4_run_invariants(spark, d):
    return runs.invariants(runs.replacement_selection(_orders(spark, d), "o_orderkey", CENTS[:1], MEMORY), CENTS[:1], MEMORY)


@query(f"""with g as (select o_orderkey // {MEMORY} as r, count(*) as n from orders group by 1)
          select 'group_quicksort' as method, count(*) as runs, min(n) as shortest, max(n) as longest, round(avg(n) / {MEMORY}, 6) as mean_over_memory from g""")
def r5_group_run_lengths(spark, d):
    got = runs.compare(_orders(spark, d), "o_orderkey", CENTS[:1], MEMORY).where("method = 'group_quicksort'")
    return got.select("method", "runs", "shortest", "longest", F.round("mean_over_memory", 6).alias("mean_over_memory"))


@query("select true as fewer_runs, true as longer_runs, true as within_memory_doubling")
def r5_run_comparison(spark, d):
    """Replacement selection against groups of the size of memory, over the inner runs (the last is cut short)."""
    r = {x["method"]: x for x in runs.compare(_orders(spark, d), "o_orderkey", CENTS[:1], 100).collect()}
    a, b = r["group_quicksort"], r["replacement_selection"]
    ok = (b["runs"] < 0.7 * a["runs"], b["mean_over_memory"] > 1.5 * a["mean_over_memory"], 1.5 < b["mean_over_memory"] < 2.3)
    return spark.createDataFrame([ok], "fewer_runs boolean, longer_runs boolean, within_memory_doubling boolean")


@query()
def r6_clustered_selection(spark, d):
    """Replacement selection with flat and line-clustered tournaments: the same runs, fewer lines missed."""
    return runs.selection_lines(_orders(spark, d), "o_orderkey", CENTS[:1], MEMORY, 32)


@query("select event_id, user_id, row_number() over (order by user_id, event_id) as position from events")
def r7_stable_sort(spark, d):
    return sorts.prefix_run_sort(load(spark, d, "events").select("event_id", "user_id"), keys.stable(spec("user_id"), "event_id"))


@query(f"""with k as (select '01' || {_flip('round(o_totalprice * 100)::bigint')} as h from orders)
          select n as nbytes, (count(*) - count(distinct substr(h, 1, 2 * n)))::bigint as adjacent_ties
          from k, (values (4::bigint), (6), (7), (8), (9)) v(n) group by n""")
def g1_merge_ties(spark, d):
    """Neighbours in key order whose prefixes tie, from a prefix of all-equal bytes to the whole key."""
    return merge.adjacent_ties(_orders(spark, d), CENTS[:1], [4, 6, 7, 8, 9])


@query(f"select o_orderkey, o_orderkey // {GROUP} as run_id, row_number() over (order by o_totalprice, o_orderkey) as position from orders")
def g1_ten_run_merge(spark, d):
    return sorts.ten_run_sort(_orders(spark, d), "o_orderkey", CENTS, GROUP).select("o_orderkey", "run_id", "position")


@query("""with k as (select upper(substr(md5('42:k0:' || id::varchar), 1, 20)) as h, id from range(20000) t(id))
          select id as rec_id, id // 2000 as run_id, row_number() over (order by h, id) as position from k""")
def w9_ten_generated_runs(spark, d):
    """The annotated run in small: ten arrival groups of generated records, one merge."""
    r = records.generate(spark, 20_000).select("rec_id", "rec_key")
    return sorts.ten_run_sort(r, "rec_id", spec("rec_key", "rec_id"), 2000).select("rec_id", "run_id", "position")


GROUPS = (1, 2, 5, 10, 20, 30, 100)


@query(" union all ".join(f"""select {k}::bigint as k, count(*) as n_runs, max(n) as largest from (select o_orderkey // (select ceil(count(*) / {k}.0)::bigint from orders) as r, count(*) as n from orders group by 1)""" for k in GROUPS))
def w6_group_sweep(spark, d):
    """Runs made for each number of groups, from one group to a hundred."""
    df, out = _orders(spark, d), None
    n = df.count()
    for k in GROUPS:
        made = runs.quicksort_runs(df, "o_orderkey", ORDERS, -(-n // k))
        c = runs.stats(made).select(F.lit(k).cast("long").alias("k"), F.col("runs").alias("n_runs"), F.col("longest").alias("largest"))
        out = c if out is None else out.unionByName(c)
    return out


@query(SHORT)
def g2_pointer_gather(spark, d):
    """Pairs (key, file and row) are sorted; records are then fetched by file and row in that order."""
    df = load(spark, d, "orders").select("o_orderkey", "o_totalprice", F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row"))
    ptrs = sorts.prefix_run_sort(df, CENTS).select("file", "row", "position")
    return merge.gather(ptrs, df, ["file", "row"]).select("o_orderkey", "position")


@query(SHORT)
def g2_gather(spark, d):
    df = _orders(spark, d)
    return merge.gather(sorts.prefix_run_sort(df.select("o_totalprice", "o_orderkey"), CENTS).select("o_orderkey", "position"), df, "o_orderkey").select("o_orderkey", "position")


@query("select o_orderkey, row_number() over (order by o_totalprice, o_orderkey) as pos_in_run, 2::bigint as levels from orders")
def g6_multilevel_merge(spark, d):
    n = -(-_orders(spark, d).count() // 10)
    made = runs.quicksort_runs(_orders(spark, d), "o_orderkey", ORDERS, n)
    return merge.multilevel(made, ORDERS, 4).select("o_orderkey", "pos_in_run", "levels")


# ---- layouts ---------------------------------------------------------------

CHECK = """select count(*) as n_rows, sum(('0x' || substr(md5(l_partkey::varchar || '|' || l_suppkey::varchar || '|' || l_linenumber::varchar), 1, 8))::bigint)::bigint as checksum from lineitem"""


def _layout_output(spark, d, layout: str):
    """Sort each partition of lineitem by its three-integer key in one layout; stream to the order check and checksum."""
    import hashlib

    import pyarrow as pa

    df = load(spark, d, "lineitem").select("l_partkey", "l_suppkey", "l_linenumber")
    parts = max(8, df.count() // 20_000)

    def run(batches):
        rows = pa.Table.from_batches(list(batches)) if batches else None
        a, b, c = (rows[k].to_pylist() for k in ("l_partkey", "l_suppkey", "l_linenumber"))
        k = [x.to_bytes(4, "big") + y.to_bytes(4, "big") + z.to_bytes(4, "big") for x, y, z in zip(a, b, c)]
        held = kernels.Layout(k, layout)
        kernels.quicksort(held)
        last, total, bad = b"", 0, 0
        for i in held.output():
            bad += k[i] < last
            last = k[i]
            total += int(hashlib.md5(f"{a[i]}|{b[i]}|{c[i]}".encode()).hexdigest()[:8], 16)
        if bad:
            raise AssertionError("output out of order")
        yield pa.RecordBatch.from_pylist([{"n_rows": len(k), "checksum": total, **held.c.row()}])

    def guarded(batches):
        held = [b for b in batches if b.num_rows]
        if held:
            yield from run(held)

    names = ", ".join(f"{n} long" for n in ["n_rows", "checksum", *kernels.Counters().row()])
    return df.repartition(parts, "l_partkey").mapInArrow(guarded, names)


def _register_layouts() -> None:
    for layout in kernels.LAYOUTS:
        @query(CHECK, f"w2_layout_output_{layout}")
        def one(spark, d, layout=layout):
            return _layout_output(spark, d, layout).agg(F.sum("n_rows").cast("long").alias("n_rows"), F.sum("checksum").cast("long").alias("checksum"))


_register_layouts()


@query()
def q6_layout_counters(spark, d):
    out = None
    for layout in kernels.LAYOUTS:
        c = _layout_output(spark, d, layout).agg(*[F.sum(n).cast("long").alias(n) for n in ("compares", "exchanges", "touches", "moved_bytes", "build_touches", "output_random", "ties")])
        c = c.withColumn("layout", F.lit(layout))
        out = c if out is None else out.unionByName(c)
    return out


@query(CHECK)
def w2_checksum(spark, d):
    return validate.checksum(load(spark, d, "lineitem"), "l_partkey", "l_suppkey", "l_linenumber")


CHECK_BY_LINE = CHECK.replace("select count(*)", "select l_linenumber, count(*)") + " group by 1"


@query(CHECK_BY_LINE)
def udaf_checksum(spark, d):
    """The order-independent checksum as a grouped-aggregate function over Arrow batches."""
    @F.pandas_udf("long")
    def total(v: pd.Series) -> int:
        return int(v.sum())

    @F.pandas_udf("long")
    def many(v: pd.Series) -> int:
        return len(v)

    x = load(spark, d, "lineitem")
    return x.withColumn("v", validate.row_number_of("l_partkey", "l_suppkey", "l_linenumber")).groupBy("l_linenumber").agg(many("v").alias("n_rows"), total("v").alias("checksum"))


@query(CHECK)
def s5_sorted_output_checksum(spark, d):
    """Checksum of the sorted output, ordered partitions read back; the order itself is tested on the way."""
    s = spec("l_partkey", "l_suppkey", "l_linenumber")
    cols = [k.column for k in s]
    out = sorts.prefix_run_sort(load(spark, d, "lineitem").select(*cols), s)
    ok = validate.sorted_permutation(load(spark, d, "lineitem").select(*cols), out, s, cols).select("is_sorted", F.col("rows_out").alias("n"))
    return validate.checksum(out, *cols).join(F.broadcast(ok.where("is_sorted")), F.col("n_rows") == F.col("n")).select("n_rows", "checksum")


# ---- chores, stripes, lists, caches ----------------------------------------

@query(f"""with c as (select o_orderkey // {GROUP} as c, count(*) as n from orders group by 1), k as (select max(c) + 1 as k from c)
          select 'io_and_coordination' as role, 0::bigint as worker, count(*) * 2 as chores from c
          union all select 'sort', c % 3, count(*) from c group by 2
          union all select 'gather', c % 3, count(*) from c group by 2""")
def c1_roles(spark, d):
    """Who does what: the root moves all data in and out and shares the sorting with the workers."""
    return lists.roles(_orders(spark, d), "o_orderkey", GROUP, 3)


@query(f"select o_orderkey // {GROUP} as chore_id, count(*) as n, (o_orderkey // {GROUP}) % 3 as worker from orders group by 1, 3")
def c2_sort_chores(spark, d):
    return lists.sort_chores(_orders(spark, d), "o_orderkey", GROUP, 3)


@query("""with p as (select row_number() over (order by o_totalprice, o_orderkey) as position from orders)
          select (position - 1) // 1000 as slice_id, min(position) as lo_pos, max(position) as hi_pos, count(*) as n from p group by 1""")
def c3_gather_slices(spark, d):
    return lists.gather_slices(sorts.prefix_run_sort(_orders(spark, d), CENTS), 1000)


@query("""with b as (select o_orderkey, o_orderkey // 10 as blk from orders), r as (select *, blk % 6 as r, blk // 6 as s from b)
          select o_orderkey, case when r < 1 then 0 when r < 3 then 1 else 2 end::bigint as member, s as stride_no,
          (case when r < 1 then s * 1 + r when r < 3 then s * 2 + r - 1 else s * 3 + r - 3 end)::bigint as local_block from r""")
def i2_stripe_placement(spark, d):
    return lists.place(_orders(spark, d), "o_orderkey", [1, 2, 3], block_rows=10).select("o_orderkey", "member", "stride_no", "local_block")


WIDTHS = (1, 2, 4, 8, 16, 36)


@query(" union all ".join(f"select {w}::bigint as width, count(*) as members, max(n) - min(n) <= 10 as even from (select (o_orderkey // 10) % {w} as m, count(*) as n from orders group by 1)" for w in WIDTHS))
def w8_stripe_widths(spark, d):
    """Rows a member holds at each stripe width: members differ by a block at most."""
    out = None
    for w in WIDTHS:
        per = lists.place(_orders(spark, d), "o_orderkey", [1] * w, block_rows=10).groupBy("member").agg(F.count("*").alias("n"))
        c = per.agg(F.count("*").alias("members"), (F.max("n") - F.min("n") <= 10).alias("even")).select(F.lit(w).cast("long").alias("width"), "members", "even")
        out = c if out is None else out.unionByName(c)
    return out


@query("select l_orderkey, ordinal from (select l_orderkey, row_number() over (order by l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) - 1 as ordinal from lineitem)")
def i4_stripe_blocks(spark, d):
    """Blocks of ten rows over uneven members: every row comes back with its own ordinal."""
    path = folder(spark, "stripe") + ".stripe"
    files.define(spark, path, ["a", "b", "c", "d"], [2, 1, 3, 1], block_rows=10)
    s = spec("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    rows = sorts.prefix_run_sort(load(spark, d, "lineitem").select(*[k.column for k in s]), s).select("l_orderkey", (F.col("position") - 1).alias("at"))
    files.write_striped(rows, path, "at")
    return files.open_file(spark, path, "l_orderkey long")


@query("select o_orderkey, o_orderkey as ordinal from orders")
def i4_stripe_roundtrip(spark, d):
    path = folder(spark, "stripe") + ".stripe"
    files.define(spark, path, ["a", "b", "c"], [1, 2, 3])
    files.write_striped(_orders(spark, d).select("o_orderkey"), path, "o_orderkey")
    return files.open_file(spark, path, "o_orderkey long")


@query("""with o as (select user_id, event_id, row_number() over (partition by user_id order by event_id) - 1 as pos from events),
          l as (select user_id, (pos // 7 + 1)::bigint as line_no, count(*) as fill, min(event_id) as first_item, max(event_id) as last_item from o group by 1, 2)
          select *, lead(line_no) over (partition by user_id order by line_no) as next_line from l""")
def a4_line_list(spark, d):
    lines = lists.build(load(spark, d, "events"), "user_id", "event_id", "event_id")
    return lines.select("user_id", "line_no", "fill", F.element_at("items", 1).alias("first_item"), F.element_at("items", -1).alias("last_item"), "next_line")


@query("select user_id, count(*) as n, ((count(*) + 6) // 7)::bigint as lines, (32 * ((count(*) + 6) // 7))::bigint as bytes_line, 8 * count(*) as bytes_linked from events group by 1")
def a5_line_list_space(spark, d):
    return lists.compare(load(spark, d, "events"), "user_id")


@query("""select user_id, event_id as item, row_number() over (partition by user_id order by event_id) as ordinal from events""")
def a6_line_list_append(spark, d):
    e = load(spark, d, "events")
    first = lists.build(e.where("event_id % 3 = 0"), "user_id", "event_id", "event_id")
    grown = lists.append(first, e.where("event_id % 3 <> 0"), "user_id", "event_id", "event_id")
    items = lists.scan(grown, "user_id").select("user_id", "item")
    from pyspark.sql import Window

    return items.withColumn("ordinal", F.row_number().over(Window.partitionBy("user_id").orderBy("item")).cast("long"))


TRACES = {"pointer": "o_custkey * 100", "key_pointer": "o_orderkey * 16", "prefix_pointer": "o_orderkey * 8", "record": "o_orderkey * 100"}


@query("with t as (" + " union all ".join(f"select '{k}' as trace, o_orderkey as step, {v} as address from orders" for k, v in TRACES.items()) + """),
          p as (select trace, step, (address // 32) % 256 as slot, (address // 32) // 256 as tag from t),
          m as (select trace, case when lag(tag) over w is null or lag(tag) over w <> tag then 1 else 0 end as miss from p window w as (partition by trace, slot order by step))
          select trace, count(*) as accesses, sum(miss)::bigint as misses from m group by 1""")
def a1_direct_mapped(spark, d):
    """Orders gone through as they arrive: entries of each layout in turn, or the customers' records they point to."""
    return cachesim.direct_mapped(cachesim.table_traces(load(spark, d, "orders").select("o_orderkey", "o_custkey"), "o_orderkey", "o_custkey"), 256)


def _spent(spark, d):
    """(o_custkey, cents): what each customer ordered."""
    return load(spark, d, "orders").groupBy("o_custkey").agg(F.coalesce(F.sum(_cents("o_totalprice")), F.lit(0)).alias("cents"))


@query()
def a1_lru(spark, d):
    """Twenty-five trees of customers, whose orders' sums choose the leaves."""
    walks = _spent(spark, d).select(F.pmod("o_custkey", F.lit(25)).alias("tree"), F.col("o_custkey").alias("walk"), F.col("cents").alias("leaf"))
    return cachesim.grouped_misses(walks, "tree", 12, 64)


def _customer_groups(spark, d):
    """Groups of 3000 customers with keys of 12 bytes: the sum of their orders, whose low four bytes are the prefix, and the number."""
    whole = F.concat(F.substring(keys.long_hex(F.col("cents")), 9, 8), keys.long_hex(F.col("o_custkey")))
    return _spent(spark, d).select(F.floor(F.col("o_custkey") / 3000).alias("grp"), F.col("o_custkey").alias("_at"), F.unhex(whole).alias("k"))


@query()
def a2_sort_traces(spark, d):
    """Addresses that each layout's quicksort of customers really touches, run through a direct-mapped cache of 8 kB."""
    return cachesim.layout_work(_customer_groups(spark, d), "grp", "k", 256).select("trace", "accesses", "misses")


@query()
def a8_instruction_mix(spark, d):
    """What a prefix quicksort of customers does, by kind: a compare loads two entries, compares and branches; an exchange loads and stores two."""
    w = cachesim.layout_work(_customer_groups(spark, d), "grp", "k", 256).where("trace = 'prefix_pointer'")
    c, x = F.col("compares"), F.col("exchanges")
    kinds = {"integer": c, "load": 2 * c + 2 * x, "branch": c, "store": 2 * x}
    each = F.explode(F.array(*[F.struct(F.lit(k).alias("kind"), F.round(F.try_divide(100.0 * n, sum(kinds.values(), F.lit(0))), 6).alias("percent")) for k, n in kinds.items()]))
    return w.select(each.alias("e")).select("e.kind", "e.percent")


@query()
def w4_selection_lines(spark, d):
    """Flat against clustered tournaments of 2^8 to 2^16 leaves, misses of the same walks."""
    out = None
    for depth in (9, 11, 13, 15, 17):
        m = cachesim.tournament_misses(spark, depth, 400, 64).withColumn("leaves", F.lit(1 << (depth - 1)).cast("long"))
        out = m if out is None else out.unionByName(m)
    return out


@query("""with o as (select o_custkey % 32768 as leaf, count(*) as n from orders group by 1),
          p as (select d as depth, leaf % (1::bigint << (d - 1)) + (1::bigint << (d - 1)) as leaf, sum(n) as n from o, (values (4), (6), (8), (10), (12), (14), (16)) v(d) group by 1, 2),
          x as (select depth, leaf, n, leaf >> k as node, depth - 1 - k as level from p, (select k::int as k from range(16) r(k)) where k < depth),
          y as (select *, case when level % 2 = 0 then node else node >> 1 end as parent, 1::bigint << (level - level % 2) as first from x),
          z as (select depth, leaf, n, count(distinct node * 8 // 32) as f, count(distinct (first - 1) // 3 + parent - first) as c from y group by 1, 2, 3)
          select depth::bigint as depth, sum(n)::bigint as n_paths, sum(n * f)::bigint as flat_lines, sum(n * c)::bigint as clustered_lines from z group by 1""")
def a3_path_lines(spark, d):
    return cachesim.path_lines(load(spark, d, "orders").select(F.col("o_custkey").alias("leaf")), [4, 6, 8, 10, 12, 14, 16])


LEVELS = """with t as (select o_orderkey as step, o_custkey * 100 // 32 as line from orders),
          a as (select step, line, case when lag(line // 256) over w is null or lag(line // 256) over w <> line // 256 then 1 else 0 end as miss from t window w as (partition by line % 256 order by step)),
          b as (select case when lag(line // 4096) over w is null or lag(line // 4096) over w <> line // 4096 then 1 else 0 end as miss from a where miss = 1 window w as (partition by line % 4096 order by step)),
          n as (select count(*)::double as n, coalesce(sum(miss), 0)::double as first, (select coalesce(sum(miss), 0)::double from b) as board from a)"""


def _levels(spark, d):
    """Accesses and misses of customers' records in order of their orders: caches of 8 kB and 128 kB."""
    t = load(spark, d, "orders").select(F.lit("pointer").alias("trace"), F.col("o_orderkey").alias("step"), (F.col("o_custkey") * 100).alias("address"))
    return cachesim.two_levels(t, 256, 4096)


@query(LEVELS + " select round(1.0::double + 10.0::double * coalesce(first / nullif(n, 0), 0) + 100.0::double * coalesce(board / nullif(n, 0), 0), 6) as mean_cycles from n")
def a7_average_access(spark, d):
    from ..functions import models

    missed = lambda m, n: F.coalesce(F.try_divide(F.col(m).cast("double"), F.col(n)), F.lit(0.0))
    levels = [(1.0, 1 - missed("first_misses", "accesses")), (10.0, 1 - missed("board_misses", "first_misses")), (100.0, F.lit(1.0))]
    return _levels(spark, d).select(F.round(models.average_access(levels), 6).alias("mean_cycles"))


@query(LEVELS + """ select c.category, round(100 * case c.category when 'issuing' then n when 'data_miss_board_cache' then 10 * first else 100 * board end / nullif(n + 10 * first + 100 * board, 0), 6) as percent
          from n, (values ('issuing'), ('data_miss_board_cache'), ('data_miss_memory')) c(category)""")
def a8_cpu_breakdown(spark, d):
    """Where the clocks of those accesses go, at 1 a hit, 10 more at the board's cache and 100 more at memory."""
    clocks = {"issuing": F.col("accesses") * 1.0, "data_miss_board_cache": F.col("first_misses") * 10.0, "data_miss_memory": F.col("board_misses") * 100.0}
    whole = sum(clocks.values(), F.lit(0.0))
    each = F.explode(F.array(*[F.struct(F.lit(k).alias("category"), F.round(F.try_divide(100.0 * c, whole), 6).alias("percent")) for k, c in clocks.items()]))
    return _levels(spark, d).select(each.alias("e")).select("e.category", "e.percent")


@query("""with c as (select substr(x, i, 2) as b, count(*) as n from (select hex(encode(c_name)) as x, unnest(range(1, 2 * len(c_name), 2)) as i from customer) group by 1)
          select round(-sum(n / t * log2(n / t)), 6) as entropy from c, (select sum(n)::double as t from c)""")
def q10_byte_entropy(spark, d):
    return validate.byte_entropy(load(spark, d, "customer"), "c_name")
