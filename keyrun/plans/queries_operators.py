"""Queries for sources, sinks, joins, aggregates, windows, sets, functions and generality of the sort."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import keys
from ..functions.keys import Key, spec
from ..operators import merge, positions, relational as rel, sorts
from ..sources import files, tables
from ..sources.tables import TABLES, load
from .. import streaming
from .registry import query
from ..scratchdir import folder


def _cents(c: str):
    return F.round(F.col(c) * 100).cast("long")


# ---- sources and sinks -----------------------------------------------------

@query(" union all ".join(f"select '{t}' as name, count(*) as n from {t}" for t in TABLES))
def src_rowcounts(spark, d):
    out = None
    for t in TABLES:
        c = load(spark, d, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        out = c if out is None else out.unionByName(c)
    return out


SLIM = "o_orderkey long, o_custkey long, o_orderpriority string"
SLIM_SQL = "select o_orderkey, o_custkey, o_orderpriority from orders"


def _slim(spark, d):
    return load(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderpriority")


@query(SLIM_SQL)
def src_csv_roundtrip(spark, d):
    path = folder(spark, "csv")
    _slim(spark, d).write.option("header", True).csv(path)
    return tables.read_csv(spark, path, SLIM)


@query(SLIM_SQL)
def src_json_roundtrip(spark, d):
    path = folder(spark, "json")
    _slim(spark, d).write.json(path)
    return tables.read_json(spark, path, SLIM)


@query(SLIM_SQL)
def src_orc_roundtrip(spark, d):
    path = folder(spark, "orc")
    _slim(spark, d).write.orc(path)
    return tables.read_orc(spark, path, SLIM)


@query("select upper(substr(md5('42:k0:' || id::varchar), 1, 20)) as key_hex, 90::int as payload_bytes from range(5000) t(id)")
def src_fixed_roundtrip(spark, d):
    from ..functions import records

    path = folder(spark, "fixed")
    files.write_fixed(records.generate(spark, 5000), path)
    return files.read_fixed(spark, path).select(F.hex("rec_key").alias("key_hex"), F.octet_length("payload").alias("payload_bytes"))


@query(SLIM_SQL)
def sink_sorted_roundtrip(spark, d):
    path = folder(spark, "sorted")
    files.write_sorted(_slim(spark, d), path, spec("o_custkey", "o_orderkey"))
    return spark.read.schema(SLIM).parquet(path)


@query(SLIM_SQL)
def sink_partitioned_roundtrip(spark, d):
    path = folder(spark, "parted")
    files.write_partitioned(_slim(spark, d), path, "o_orderpriority")
    return spark.read.schema(SLIM).parquet(path).select("o_orderkey", "o_custkey", "o_orderpriority")


@query(SLIM_SQL)
def sink_bucketed_roundtrip(spark, d):
    import uuid

    name = f"keyrun_bucketed_{uuid.uuid4().hex}"
    _slim(spark, d).write.mode("overwrite").bucketBy(4, "o_custkey").sortBy("o_custkey").option("path", folder(spark, "bucketed")).format("parquet").saveAsTable(name)
    return spark.table(name)


@query("select l_orderkey, l_linenumber, l_returnflag, count(*) as n from lineitem group by all")
def w14_scan_copy(spark, d):
    path = folder(spark, "copy")
    load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_returnflag").write.parquet(path)
    return spark.read.schema("l_orderkey long, l_linenumber int, l_returnflag string").parquet(path).groupBy("l_orderkey", "l_linenumber", "l_returnflag").agg(F.count("*").alias("n"))


@query("""select c_custkey, (round(c_acctbal * 100)::bigint - coalesce(sum(round(o_totalprice * 100)::bigint), 0))::bigint as cents
          from customer left join orders on o_custkey = c_custkey group by c_custkey, c_acctbal""")
def w15_balance_batch(spark, d):
    delta = load(spark, d, "orders").groupBy("o_custkey").agg(F.sum(_cents("o_totalprice")).alias("spent"))
    c = load(spark, d, "customer")
    return c.join(delta, c["c_custkey"] == delta["o_custkey"], "left").select("c_custkey", (_cents("c_acctbal") - F.coalesce("spent", F.lit(0))).cast("long").alias("cents"))


@query("with p as (select o_orderkey, row_number() over (order by o_totalprice, o_orderkey) as position from orders) select o_orderkey, position from p where position between 501 and 700")
def w18_range_index(spark, d):
    df = load(spark, d, "orders").select("o_orderkey", "o_totalprice")
    return positions.lookup(df, [Key("o_totalprice", scale=2), Key("o_orderkey")], 501, 700).select("o_orderkey", "position")


@query("select page_id, url from pages where url >= 'https://' and url < 'https://n'")
def w18_clustered_lookup(spark, d):
    path = folder(spark, "clustered")
    files.write_sorted(load(spark, d, "pages").select("page_id", "url"), path, spec("url", "page_id"))
    return spark.read.schema("page_id long, url string").parquet(path).where("url >= 'https://' and url < 'https://n'")


# ---- generality: one sort a table ------------------------------------------

def _general(table: str, select: list[str], s: list[Key], order: str, expr: dict | None = None, sql: dict | None = None, suffix: str = "") -> None:
    cols = ", ".join(f"{(sql or {}).get(c, c)} as {c}" for c in select)

    @query(f"with t as (select {cols} from {table}) select *, row_number() over (order by {order}) as position from t", f"w19_sort_{table}{suffix}")
    def one(spark, d):
        df = load(spark, d, table)
        df = df.select(*[(expr[c]() if c in (expr or {}) else F.col(c)).alias(c) for c in select])
        return positions.sort_with_position(df, s)


_general("customer", ["c_custkey", "c_mktsegment", "c_acctbal"], [Key("c_mktsegment", desc=True, nulls="last"), Key("c_acctbal", scale=2), Key("c_custkey")], "c_mktsegment desc nulls last, c_acctbal nulls first, c_custkey")
_general("events", ["event_id", "ts", "event_type"], [Key("event_type"), Key("ts", desc=True), Key("event_id")], "event_type, ts desc, event_id")
_general("conversations", ["conv_id", "turn", "role"], spec("-conv_id", "turn", "role"), "conv_id desc, turn, role")
_general("pages", ["page_id", "url"], spec("url", "page_id"), "url, page_id")
_general("benchmark", ["item_id", "text"], spec("-text", "item_id"), "text desc, item_id")
_general("labels", ["doc_id", "quality", "toxic"], spec("toxic", "-quality", "doc_id"), "toxic, quality desc, doc_id")
_general("part", ["p_partkey", "p_brand", "p_size"], spec("p_brand", "-p_size", "p_partkey"), "p_brand, p_size desc, p_partkey")
_general("supplier", ["s_suppkey", "s_acctbal"], [Key("s_acctbal", desc=True, scale=2), Key("s_suppkey")], "s_acctbal desc, s_suppkey")
_general("nation", ["n_nationkey", "n_name"], spec("n_name", "n_nationkey"), "n_name, n_nationkey")
_general("region", ["r_regionkey", "r_name"], spec("-r_name"), "r_name desc")
_general("documents", ["doc_id", "lang", "text"], [Key("lang", nulls="last"), Key("text", desc=True), Key("doc_id")], "lang nulls last, text desc, doc_id",
         {"lang": lambda: F.nullif(F.col("lang"), F.lit("de"))}, {"lang": "nullif(lang, 'de')"})
_general("part", ["p_partkey", "p_type", "p_name"], [Key("p_type", desc=True, nulls="last", fold=True), Key("p_name", fold=True), Key("p_partkey")],
         "lower(p_type) desc nulls last, lower(p_name) nulls first, p_partkey", {"p_type": lambda: F.nullif(F.col("p_type"), F.lit("SMALL BRUSHED COPPER"))}, {"p_type": "nullif(p_type, 'SMALL BRUSHED COPPER')"}, "_folded")
_general("embeddings", ["vec_id", "first"], [Key("first"), Key("vec_id")], "first, vec_id", {"first": lambda: F.element_at("embedding", 1).cast("double")}, {"first": "embedding[1]::double"})


# ---- predicates ------------------------------------------------------------

@query("select l_orderkey, l_linenumber, l_quantity * 2 as doubled, (round(l_extendedprice * 100)::bigint * (100 - round(l_discount * 100)::bigint))::bigint as net_e4 from lineitem")
def op_project_expr(spark, d):
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", (F.col("l_quantity") * 2).alias("doubled"), (_cents("l_extendedprice") * (100 - _cents("l_discount"))).alias("net_e4"))


@query("select count(*) as n, sum(round(l_extendedprice * 100)::bigint)::bigint as cents from lineitem where l_quantity between 10 and 20 and l_shipdate < timestamp '1995-01-01'")
def op_filter_range(spark, d):
    f = load(spark, d, "lineitem").where("l_quantity between 10 and 20 and l_shipdate < timestamp_ntz '1995-01-01'")
    return f.agg(F.count("*").alias("n"), F.sum(_cents("l_extendedprice")).alias("cents"))


@query("select o_orderkey, o_orderpriority from orders where o_orderpriority in ('1-URGENT', '5-LOW')")
def op_in_list(spark, d):
    return load(spark, d, "orders").where(F.col("o_orderpriority").isin("1-URGENT", "5-LOW")).select("o_orderkey", "o_orderpriority")


@query("select p_partkey, p_name from part where p_name like '%1%' and regexp_matches(p_type, '[A-Z]')")
def op_like(spark, d):
    return load(spark, d, "part").where(F.col("p_name").like("%1%") & F.col("p_type").rlike("[A-Z]")).select("p_partkey", "p_name")


@query("select count(*) as n from documents where nullif(lang, 'en') is not distinct from null")
def op_null_safe_eq(spark, d):
    return load(spark, d, "documents").where(F.nullif(F.col("lang"), F.lit("en")).eqNullSafe(F.lit(None))).agg(F.count("*").alias("n"))


# ---- joins -----------------------------------------------------------------

JOIN_OL = "select o_orderkey, o_custkey, count(*) as n, sum(l_linenumber)::bigint as lines from orders join lineitem on o_orderkey = l_orderkey group by all"


def _ol(spark, d, how):
    o, x = load(spark, d, "orders"), load(spark, d, "lineitem")
    j = how(o.select("o_orderkey", "o_custkey"), x.select("l_orderkey", "l_linenumber"))
    return j.groupBy("o_orderkey", "o_custkey").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("lines"))


@query(JOIN_OL)
def join_sort_merge(spark, d):
    return _ol(spark, d, lambda a, b: rel.sort_merge_join(a, b, F.col("o_orderkey") == F.col("l_orderkey")))


@query(JOIN_OL)
def join_range_bucketed(spark, d):
    return _ol(spark, d, lambda a, b: rel.bucket_join(a, b, "o_orderkey", "l_orderkey", 8))


@query("select c_custkey, n_name from customer join nation on c_nationkey = n_nationkey")
def join_broadcast(spark, d):
    return rel.broadcast_join(load(spark, d, "customer"), load(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")


@query("select p_brand, count(*) as n from lineitem join part on l_partkey = p_partkey group by 1")
def join_shuffle_hash(spark, d):
    return rel.shuffle_hash_join(load(spark, d, "lineitem"), load(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"))


def _outer(how: str, sql: str, cols: list[str]) -> None:
    @query(f"select {', '.join(cols)} from customer {sql} orders on c_custkey = o_custkey", f"join_{how}")
    def one(spark, d):
        return load(spark, d, "customer").join(load(spark, d, "orders").where("true"), F.col("c_custkey") == F.col("o_custkey"), how).select(*cols)


for _how, _sql in (("left", "left join"), ("right", "right join"), ("full", "full join")):
    _outer(_how, _sql, ["c_custkey", "o_orderkey"])


@query("select doc_id from documents where doc_id in (select doc_id from labels)")
def join_semi(spark, d):
    return load(spark, d, "documents").join(load(spark, d, "labels"), "doc_id", "left_semi").select("doc_id")


@query("select doc_id from documents where doc_id not in (select doc_id from labels)")
def join_anti(spark, d):
    return load(spark, d, "documents").join(load(spark, d, "labels"), "doc_id", "left_anti").select("doc_id")


@query("select a.p_partkey, b.n_nationkey from part a join nation b on a.p_size < b.n_nationkey")
def join_theta(spark, d):
    return rel.theta_join(load(spark, d, "part"), load(spark, d, "nation"), F.col("p_size") < F.col("n_nationkey")).select("p_partkey", "n_nationkey")


@query("select r_name, n_name from region, nation")
def join_cross(spark, d):
    return load(spark, d, "nation").crossJoin(F.broadcast(load(spark, d, "region"))).select("r_name", "n_name")


@query("""select o_orderkey, lo from orders join (select i * 700 as lo, i * 700 + 1000 as hi from (select unnest(range(0, (select max(o_custkey) // 700 + 1 from orders))) as i)) on o_custkey >= lo and o_custkey < hi""")
def join_range(spark, d):
    orders = load(spark, d, "orders")
    i = orders.agg(F.max("o_custkey").alias("most")).select(F.explode(F.sequence(F.lit(0).cast("long"), F.floor(F.col("most") / 700))).alias("id"))
    return rel.range_join(orders, i.select((F.col("id") * 700).alias("lo"), (F.col("id") * 700 + 1000).alias("hi")), "o_custkey", "lo", "hi", 500).select("o_orderkey", "lo")


@query("""select a.event_id as a_id, b.event_id as b_id from events a join events b on a.user_id = b.user_id and b.event_id > a.event_id and b.event_id <= a.event_id + 200""")
def join_interval(spark, d):
    e = load(spark, d, "events")
    a = e.select("user_id", F.col("event_id").alias("a_id"))
    b = e.select("user_id", F.col("event_id").alias("b_id"))
    return rel.interval_join(a, b, "user_id", "a_id", "b_id", 200).select("a_id", "b_id")


@query("""with c as (select user_id, ts, max(event_id) as event_id from events where event_type = 'click' group by 1, 2)
          select e.event_id, c.event_id as r_click from (select * from events where event_type <> 'click') e asof left join c on e.user_id = c.user_id and e.ts >= c.ts""")
def join_asof(spark, d):
    e = load(spark, d, "events").select("event_id", "ts", "user_id", "event_type")
    clicks = e.where("event_type = 'click'").withColumn("click", F.col("event_id"))
    return rel.asof_join(e.where("event_type <> 'click'"), clicks, "user_id", "ts", ["click"], "event_id").select("event_id", "r_click")


@query("""with u as (select o_orderkey as k, 'o' as side from orders union all select l_orderkey, 'l' from lineitem),
          g as (select k, side, count(*) as n from u group by all) select * from g""")
def op_sorted_union(spark, d):
    a = load(spark, d, "orders").select(F.col("o_orderkey").alias("k"), F.lit("o").alias("side"))
    b = load(spark, d, "lineitem").select(F.col("l_orderkey").alias("k"), F.lit("l").alias("side"))
    return merge.sorted_union([a, b], spec("k", "side")).groupBy("k", "side").agg(F.count("*").alias("n"))


# ---- aggregates ------------------------------------------------------------

@query("select l_returnflag, l_linestatus, count(*) as n, sum(round(l_extendedprice * 100)::bigint)::bigint as cents, min(l_quantity) as lo, max(l_quantity) as hi from lineitem group by 1, 2")
def agg_hash(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(_cents("l_extendedprice")).alias("cents"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"))


@query("select l_returnflag, count(*) filter (where l_quantity > 25) as big, count(*) as n from lineitem group by 1")
def agg_filter(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_if(F.col("l_quantity") > 25).alias("big"), F.count("*").alias("n"))


@query("select l_linestatus, round(avg(l_quantity), 4) as mean, round(stddev_samp(l_quantity), 4) as sd, round(corr(l_quantity, l_extendedprice), 4) as r from lineitem group by 1")
def agg_stats(spark, d):
    return load(spark, d, "lineitem").groupBy("l_linestatus").agg(F.round(F.avg("l_quantity"), 4).alias("mean"), F.round(F.stddev_samp("l_quantity"), 4).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 4).alias("r"))


@query("select lang, count(*) as n, max(source) as last_source from documents group by 1")
def agg_sort_based(spark, d):
    return rel.sort_aggregate(load(spark, d, "documents").select("lang", "source"), "lang", [F.count("*").alias("n"), F.max("source").alias("last_source")])


@query("select l_returnflag, count(distinct l_partkey) as parts, count(distinct l_suppkey) as supps from lineitem group by 1")
def agg_distinct(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("supps"))


_SETS = "select l_returnflag, l_linestatus, grouping(l_returnflag)::int as g1, grouping(l_linestatus)::int as g2, count(*) as n from lineitem group by {} (l_returnflag, l_linestatus)"


def _grouped(g):
    return g.agg(F.grouping("l_returnflag").cast("int").alias("g1"), F.grouping("l_linestatus").cast("int").alias("g2"), F.count("*").alias("n"))


@query(_SETS.format("rollup"))
def agg_rollup(spark, d):
    return _grouped(load(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus"))


@query(_SETS.format("cube"))
def agg_cube(spark, d):
    return _grouped(load(spark, d, "lineitem").cube("l_returnflag", "l_linestatus"))


@query("select c_nationkey, c_mktsegment, count(*) as n from customer group by grouping sets ((c_nationkey), (c_mktsegment), ())")
def agg_grouping_sets(spark, d):
    return load(spark, d, "customer").groupingSets([["c_nationkey"], ["c_mktsegment"], []], "c_nationkey", "c_mktsegment").agg(F.count("*").alias("n"))


@query("select user_id, count(*) filter (where event_type = 'click') as click, count(*) filter (where event_type = 'view') as view from events group by 1")
def agg_pivot(spark, d):
    p = load(spark, d, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1)))
    return p.select("user_id", F.coalesce("click", F.lit(0)).cast("long").alias("click"), F.coalesce("view", F.lit(0)).cast("long").alias("view"))


@query("select doc_id, 'quality' as name, quality as value from labels union all select doc_id, 'toxic', toxic from labels")
def op_unpivot(spark, d):
    return load(spark, d, "labels").unpivot("doc_id", ["quality", "toxic"], "name", "value")


@query("select l_returnflag, true as parts_close, true as median_close from lineitem group by 1")
def agg_approx(spark, d):
    """Sketches against exact values: distinct counts within three standard errors of 2 %, the median's rank within 1 %."""
    x = load(spark, d, "lineitem")
    rough = x.groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.percentile_approx("l_quantity", 0.5, 1000).alias("median"))
    both = x.join(F.broadcast(rough), "l_returnflag").groupBy("l_returnflag", "parts", "median").agg(
        F.count_distinct("l_partkey").alias("exact"), F.avg((F.col("l_quantity") < F.col("median")).cast("int")).alias("below"), F.avg((F.col("l_quantity") <= F.col("median")).cast("int")).alias("upto"))
    close = F.abs(F.col("parts") - F.col("exact")) <= 0.06 * F.col("exact") + 1
    return both.select("l_returnflag", close.alias("parts_close"), ((F.col("below") <= 0.51) & (F.col("upto") >= 0.49)).alias("median_close"))


@query("select p, v.o_totalprice from (select unnest([0.25, 0.5, 0.9]) as p), lateral (select o_totalprice, row_number() over (order by o_totalprice, o_orderkey) as rn, count(*) over () as n from orders) v where rn = ceil(p * n)")
def agg_percentile_by_position(spark, d):
    df = load(spark, d, "orders").select("o_totalprice", "o_orderkey")
    return rel.percentile_by_position(df, [Key("o_totalprice", scale=2), Key("o_orderkey")], [0.25, 0.5, 0.9]).select(F.col("p").cast("decimal(3,2)").alias("p"), "o_totalprice")


# ---- windows ---------------------------------------------------------------

@query("""select o_orderkey, row_number() over w as rn, rank() over (partition by o_orderpriority order by o_custkey) as rk, dense_rank() over (partition by o_orderpriority order by o_custkey) as dr,
          round(percent_rank() over (partition by o_orderpriority order by o_custkey), 6) as pr, round(cume_dist() over (partition by o_orderpriority order by o_custkey), 6) as cd from orders window w as (partition by o_orderpriority order by o_custkey, o_orderkey)""")
def win_rank_family(spark, d):
    w = Window.partitionBy("o_orderpriority").orderBy("o_custkey")
    t = Window.partitionBy("o_orderpriority").orderBy("o_custkey", "o_orderkey")
    long = lambda c: c.cast("long")
    return load(spark, d, "orders").select("o_orderkey", long(F.row_number().over(t)).alias("rn"), long(F.rank().over(w)).alias("rk"), long(F.dense_rank().over(w)).alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("select o_orderkey, ntile(7) over (partition by o_orderpriority order by o_orderkey) as tile from orders")
def win_ntile(spark, d):
    return load(spark, d, "orders").select("o_orderkey", F.ntile(7).over(Window.partitionBy("o_orderpriority").orderBy("o_orderkey")).cast("long").alias("tile"))


@query("select event_id, lag(event_id) over w as prev, lead(event_id, 2) over w as next2 from events window w as (partition by user_id order by event_id)")
def win_lag_lead(spark, d):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return load(spark, d, "events").select("event_id", F.lag("event_id").over(w).alias("prev"), F.lead("event_id", 2).over(w).alias("next2"))


@query("select event_id, first_value(event_id) over w as f, nth_value(event_id, 3) over w as third, last_value(event_id) over w as l from events window w as (partition by user_id order by event_id rows between unbounded preceding and unbounded following)")
def win_nth_value(spark, d):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return load(spark, d, "events").select("event_id", F.first("event_id").over(w).alias("f"), F.nth_value("event_id", 3).over(w).alias("third"), F.last("event_id").over(w).alias("l"))


@query("select o_orderkey, sum(round(o_totalprice * 100)::bigint) over (partition by o_custkey order by o_orderkey)::bigint as running from orders")
def win_running_sum(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return load(spark, d, "orders").select("o_orderkey", F.sum(_cents("o_totalprice")).over(w).alias("running"))


@query("select event_id, sum(event_id) over (partition by user_id order by event_id rows between 2 preceding and 1 following)::bigint as s from events")
def win_sliding(spark, d):
    return load(spark, d, "events").select("event_id", F.sum("event_id").over(Window.partitionBy("user_id").orderBy("event_id").rowsBetween(-2, 1)).alias("s"))


@query("select event_id, count(*) over (partition by user_id order by event_id range between 500 preceding and current row) as n from events")
def win_range_frame(spark, d):
    return load(spark, d, "events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-500, 0)).alias("n"))


# ---- sorts, limits, sets ---------------------------------------------------

@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 10")
def op_topk(spark, d):
    return sorts.top_k(load(spark, d, "orders").select("o_orderkey", "o_totalprice"), spec("-o_totalprice", "o_orderkey"), 10)


@query("select o_orderpriority, o_orderkey, rk from (select *, row_number() over (partition by o_orderpriority order by o_totalprice desc, o_orderkey) as rk from orders) where rk <= 3")
def op_topk_per_group(spark, d):
    return rel.topk_per_group(load(spark, d, "orders"), ["o_orderpriority"], spec("-o_totalprice", "o_orderkey"), 3).select("o_orderpriority", "o_orderkey", "rk")


@query("select o_orderkey from orders order by o_orderkey limit 20 offset 100")
def op_limit_offset(spark, d):
    return load(spark, d, "orders").select("o_orderkey").orderBy("o_orderkey").offset(100).limit(20)


@query("select distinct text from documents")
def op_sort_dedup(spark, d):
    return rel.sort_distinct(load(spark, d, "documents"), "text")


def _set(name: str, sql: str, method: str) -> None:
    @query(f"select o_custkey as k from orders {sql} select c_custkey from customer", f"set_{name}")
    def one(spark, d):
        a = load(spark, d, "orders").select(F.col("o_custkey").alias("k"))
        b = load(spark, d, "customer").select(F.col("c_custkey").alias("k"))
        return a.union(b).distinct() if method == "union" else getattr(a, method)(b)


for _n, _s, _m in (("union", "union", "union"), ("union_all", "union all", "unionAll"), ("intersect", "intersect", "intersect"), ("intersect_all", "intersect all", "intersectAll"),
                   ("except", "except", "subtract"), ("except_all", "except all", "exceptAll")):
    _set(_n, _s, _m)


# ---- scalar functions ------------------------------------------------------

@query("select p_partkey, upper(p_name) as u, length(p_name)::int as n, lpad(p_brand, 12, '*') as padded, replace(p_type, ' ', '_') as t, substr(p_name, 2, 4) as mid from part")
def fn_string(spark, d):
    return load(spark, d, "part").select("p_partkey", F.upper("p_name").alias("u"), F.length("p_name").alias("n"), F.lpad("p_brand", 12, "*").alias("padded"), F.replace("p_type", F.lit(" "), F.lit("_")).alias("t"), F.substring("p_name", 2, 4).alias("mid"))


@query("select doc_id, hex(encode(text)) as h, strlen(text)::int as bytes, md5(text) as m from documents")
def fn_bytes(spark, d):
    return load(spark, d, "documents").select("doc_id", F.hex(F.encode("text", "UTF-8")).alias("h"), F.octet_length("text").alias("bytes"), F.md5("text").alias("m"))


@query("select page_id, regexp_extract(url, '^https?://([^/]+)', 1) as host, regexp_replace(url, '[0-9]+', '#', 'g') as shape from pages")
def fn_regexp(spark, d):
    return load(spark, d, "pages").select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.regexp_replace("url", "[0-9]+", "#").alias("shape"))


@query("select o_orderkey, year(o_orderdate)::int as y, date_trunc('month', o_orderdate)::timestamp as m, date_diff('day', date '1992-01-01', o_orderdate::date)::int as days from orders")
def fn_date(spark, d):
    return load(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("m"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).alias("days"))


@query("select l_orderkey, l_linenumber, round(sqrt(l_quantity), 6) as s, round(log2(l_quantity), 6) as g, pow(l_quantity, 2) as p, (l_orderkey % 7)::bigint as m from lineitem")
def fn_math(spark, d):
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.sqrt("l_quantity"), 6).alias("s"), F.round(F.log2("l_quantity"), 6).alias("g"), F.pow("l_quantity", F.lit(2)).alias("p"), F.pmod("l_orderkey", F.lit(7)).alias("m"))


@query("select o_orderkey, o_orderkey & 255 as a, o_orderkey | 1024 as b, xor(o_orderkey, 4095)::bigint as x, (o_orderkey << 3)::bigint as l, (o_orderkey >> 2)::bigint as r from orders")
def fn_bits(spark, d):
    k = F.col("o_orderkey")
    return load(spark, d, "orders").select("o_orderkey", k.bitwiseAND(255).alias("a"), k.bitwiseOR(1024).alias("b"), k.bitwiseXOR(4095).alias("x"), F.shiftleft(k, 3).alias("l"), F.shiftright(k, 2).alias("r"))


@query("select vec_id, list_sort(embedding)[1]::double as lo, list_sort(embedding)[64]::double as hi from embeddings")
def fn_array_sort(spark, d):
    s = F.sort_array("embedding")
    return load(spark, d, "embeddings").select("vec_id", F.element_at(s, 1).cast("double").alias("lo"), F.element_at(s, 64).cast("double").alias("hi"))


@query("select vec_id, len(list_filter(embedding, lambda x: x > 0))::int as pos, list_sum(list_transform(embedding, lambda x: floor(x::double * 256)::bigint))::bigint as total from embeddings")
def fn_array_agg(spark, d):
    total = F.aggregate("embedding", F.lit(0).cast("long"), lambda a, x: a + F.floor(x.cast("double") * 256))
    return load(spark, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("pos"), total.alias("total"))


@query("select w, count(*) as n from (select unnest(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')) as w from documents) group by 1")
def fn_explode(spark, d):
    words = F.regexp_extract_all("text", F.lit(r"[^\x20\x09-\x0D]+"), F.lit(0))
    return load(spark, d, "documents").select(F.explode(words).alias("w")).groupBy("w").agg(F.count("*").alias("n"))


@query("select doc_id, lang || '=' || source as pair from documents")
def fn_map(spark, d):
    m = F.map_from_arrays(F.array("lang"), F.array("source"))
    e = F.map_entries(m)[0]
    return load(spark, d, "documents").select("doc_id", F.concat(e["key"], F.lit("="), e["value"]).alias("pair"))


@query("select event_id, (props->>'$.k')::bigint as k from events")
def fn_json(spark, d):
    return load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("""select level, node, node * 8 // 32 as line from (select k as level, (13 + 64)::bigint >> k as node from range(7) r(k))""")
def udtf_tree_path(spark, d):
    from pyspark.sql.functions import udtf

    @udtf(returnType="level bigint, node bigint, line bigint")
    class TreePath:
        def eval(self, leaf: int, depth: int):
            node = leaf + (1 << (depth - 1))
            for level in range(depth):
                yield level, node, node * 8 // 32
                node >>= 1

    return TreePath(F.lit(13), F.lit(7))


@query("select o_orderkey, row_number() over (order by o_custkey desc, o_orderkey) as position from orders")
def sql_sort_key(spark, d):
    """Key conditioning from SQL: temporary functions that the optimizer inlines."""
    spark.sql("create or replace temporary function sort_key(x bigint) returns binary return unhex(lpad(hex(x ^ -9223372036854775808L), 16, '0'))")
    spark.sql("create or replace temporary function sort_key_desc(x bigint) returns binary return unhex(translate(lpad(hex(x ^ -9223372036854775808L), 16, '0'), '0123456789ABCDEF', 'FEDCBA9876543210'))")
    load(spark, d, "orders").createOrReplaceTempView("keyrun_orders")
    keyed = spark.sql("select o_orderkey, sort_key_desc(o_custkey) as a, sort_key(o_orderkey) as b from keyrun_orders")
    return positions.sort_with_position(keyed, spec("a", "b")).select("o_orderkey", "position")


# ---- batch twins of the streaming operators --------------------------------

@query("""select date_trunc('day', ts)::timestamptz as start, date_trunc('day', ts)::timestamptz + interval 1 day as "end", event_type, count(*) as n, sum(round(value * 100)::bigint)::bigint as cents from events group by 1, 2, 3""")
def st2_tumbling(spark, d):
    e = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return streaming.windowed(e, "tumbling", "1 day")


@query("select event_id, user_id, position from (select *, row_number() over (order by user_id, event_id) as position from events)")
def st1_run_merge(spark, d):
    """Micro-batches become sorted runs; the merge of all runs equals one batch sort."""
    runs_dir, check = folder(spark, "runs"), folder(spark, "check")
    stream = streaming.read_events(spark, d).select("event_id", "user_id")
    streaming.build_runs(stream, spec("user_id", "event_id"), runs_dir, check).awaitTermination()
    return streaming.merge_runs(spark, runs_dir, spec("user_id", "event_id")).select("event_id", "user_id", "position")
