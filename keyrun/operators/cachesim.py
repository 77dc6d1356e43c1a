"""Cache accounting: address traces, a direct-mapped simulator as a window, an LRU simulator as a kernel."""

from __future__ import annotations

from collections import OrderedDict

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

LINE = 32


def cluster_line(node: Column) -> Column:
    """Line of a tree node (root 1) when each line holds a parent and its two children.

    Parents are the nodes on even levels; the line is the parent's rank in breadth-first order.
    """
    level = F.floor(F.log2(node.cast("double"))).cast("int")
    parent = F.when(level % 2 == 0, node).otherwise(F.shiftright(node, 1))
    up = level - level % 2
    first = F.pow(F.lit(2.0), up).cast("long")
    # Even levels above ``up`` hold (4^(up/2) - 1) / 3 parents.
    return (first - 1) / 3 + (parent - first)


def flat_line(node: Column, node_bytes: int = 8, line: int = LINE) -> Column:
    return F.floor(node * node_bytes / line)


def leaf_paths(walks: DataFrame, depth: int) -> DataFrame:
    """``walks`` (walk, leaf, ...) with a row for each node from leaf to root: ``level``, ``node`` and the access's ``step``.
    ``leaf`` is any number; the tree has ``depth`` levels."""
    first = 1 << (depth - 1)
    base = walks.withColumn("leaf", F.pmod("leaf", F.lit(first)) + first)
    nodes = F.transform(F.sequence(F.lit(0), F.lit(depth - 1)), lambda k: F.floor(F.col("leaf") / F.pow(F.lit(2), k)).cast("long"))
    rest = [c for c in walks.columns if c != "leaf"]
    return base.select(*rest, F.posexplode(nodes).alias("level", "node")).withColumn("step", F.col("walk") * depth + F.col("level"))


def tree_paths(spark: SparkSession, depth: int, walks: int) -> DataFrame:
    """(walk, step, node): leaf-to-root paths of pseudo-random leaves in a tree of ``depth`` levels."""
    return leaf_paths(spark.range(walks).select(F.col("id").alias("walk"), (F.col("id") * 2654435761 + 12345).alias("leaf")), depth)


def path_lines(leaves: DataFrame, depths: list[int]) -> DataFrame:
    """(depth, n_paths, flat_lines, clustered_lines): distinct lines on the leaf-to-root paths of all rows of ``leaves`` (leaf),
    for trees of each depth.  Equal leaves are counted first, so at most a tree's leaves have their paths built."""
    most = 1 << (max(depths) - 1)
    kinds = leaves.groupBy(F.pmod("leaf", F.lit(most)).alias("leaf")).agg(F.count("*").alias("n"))
    tall = kinds.select("leaf", "n", F.explode(F.array(*[F.lit(d).cast("long") for d in depths])).alias("depth"))
    first = F.pow(F.lit(2.0), F.col("depth") - 1).cast("long")
    at = tall.groupBy("depth", (F.pmod("leaf", first) + first).alias("leaf")).agg(F.sum("n").alias("n"))
    node = at.select("depth", "leaf", "n", F.explode(F.sequence(F.lit(0), F.col("depth").cast("int") - 1)).alias("k")).withColumn("node", F.floor(F.col("leaf") / F.pow(F.lit(2.0), F.col("k"))).cast("long"))
    each = node.groupBy("depth", "leaf", "n").agg(F.count_distinct(flat_line(F.col("node"))).alias("f"), F.count_distinct(cluster_line(F.col("node"))).alias("c"))
    return each.groupBy("depth").agg(F.sum("n").cast("long").alias("n_paths"), F.sum(F.col("n") * F.col("f")).cast("long").alias("flat_lines"), F.sum(F.col("n") * F.col("c")).cast("long").alias("clustered_lines"))


def table_traces(df: DataFrame, arrival: str, record: str, record_bytes: int = 100) -> DataFrame:
    """(trace, step, address): what the layouts touch when a table is gone through in order of ``arrival`` while ``record`` points to records."""
    place, found = F.col(arrival), F.col(record)
    address = {"pointer": found * record_bytes, "key_pointer": place * 16, "prefix_pointer": place * 8, "record": place * record_bytes}
    each = F.explode(F.array(*[F.struct(F.lit(k).alias("trace"), a.alias("address")) for k, a in address.items()]))
    return df.select(place.alias("step"), each.alias("x")).select("x.trace", "step", "x.address")


def sort_trace(spark: SparkSession, kind: str, n: int, accesses: int, record_bytes: int = 100) -> DataFrame:
    """(step, address) of a sort's data accesses: sequential pairs, random records, or both per layout."""
    step = spark.range(accesses).select(F.col("id").alias("step"))
    rand = F.pmod(F.col("step") * 2654435761 + 97, F.lit(n))
    seq = F.pmod("step", F.lit(n))
    address = {"pointer": rand * record_bytes, "key_pointer": seq * 16, "prefix_pointer": seq * 8, "record": seq * record_bytes, "gather": rand * record_bytes}[kind]
    return step.withColumn("address", address)


def layout_traces(spark: SparkSession, n: int, seed: int = 11) -> DataFrame:
    """(trace, step, address): what a quicksort of ``n`` random records of 100 bytes touches in each layout."""
    from . import kernels

    if n > 20_000:
        raise ValueError("traces hold some 50 n log n addresses; n is at most 20000")

    def run(batches):
        import random

        import pyarrow as pa

        for b in batches:
            for layout in b.column(0).to_pylist():
                r, seen = random.Random(seed), []
                kernels.quicksort(kernels.Layout([r.randbytes(12) for _ in range(n)], layout, trace=seen))
                for a in range(0, len(seen), 1 << 16):
                    part = seen[a:a + (1 << 16)]
                    yield pa.RecordBatch.from_pydict({"trace": [layout] * len(part), "step": pa.array(range(a, a + len(part)), pa.int64()), "address": pa.array(part, pa.int64())})

    names = spark.createDataFrame([(x,) for x in kernels.LAYOUTS], "layout string").repartition(len(kernels.LAYOUTS))
    return names.mapInArrow(run, "trace string, step long, address long")


def layout_work(df: DataFrame, group: str, key: str, sets: int, line: int = LINE) -> DataFrame:
    """(trace, accesses, misses, compares, exchanges): quicksort of each group's binary keys in every layout.

    Every group has a direct-mapped cache of its own, empty at first.  A group's trace is counted where it
    arises; a group is held at once, so callers keep groups small.
    """
    import pyarrow as pa

    from . import kernels

    def run(rows):
        import numpy as np

        out = []
        held = sorted(zip(rows["_at"].to_pylist(), rows[key].to_pylist()))
        for layout in kernels.LAYOUTS:
            seen: list[int] = []
            c = kernels.quicksort(kernels.Layout([k for _, k in held], layout, trace=seen))
            at = np.array(seen, np.int64) // line
            slot, tag = at % sets, at // sets
            order = np.argsort(slot, kind="stable")
            slot, tag = slot[order], tag[order]
            misses = int(len(at) > 0) + int(((slot[1:] != slot[:-1]) | (tag[1:] != tag[:-1])).sum())
            out.append({"trace": layout, "accesses": len(seen), "misses": misses, "compares": c.compares, "exchanges": c.exchanges})
        return pa.Table.from_pylist(out)

    each = df.groupBy(group).applyInArrow(run, "trace string, accesses long, misses long, compares long, exchanges long")
    return each.groupBy("trace").agg(*[F.sum(c).cast("long").alias(c) for c in ("accesses", "misses", "compares", "exchanges")])


def marked(trace: DataFrame, sets: int, line: int = LINE) -> DataFrame:
    """``trace`` plus ``miss`` (0 or 1) of a direct-mapped cache: a change of tag within its set."""
    at = F.floor(F.col("address") / line)
    placed = trace.withColumns({"_slot": F.pmod(at, F.lit(sets)), "_tag": F.floor(at / sets)})
    before = F.lag("_tag").over(Window.partitionBy("trace", "_slot").orderBy("step"))
    return placed.withColumn("miss", (before.isNull() | (before != F.col("_tag"))).cast("long")).drop("_slot", "_tag")


def direct_mapped(trace: DataFrame, sets: int, line: int = LINE) -> DataFrame:
    """trace, accesses, misses: a miss is a change of tag within its set."""
    return marked(trace, sets, line).groupBy("trace").agg(F.count("*").alias("accesses"), F.sum("miss").cast("long").alias("misses"))


def two_levels(trace: DataFrame, sets: int, board_sets: int, line: int = LINE) -> DataFrame:
    """(accesses, first_misses, board_misses): a direct-mapped cache, and a larger one that sees its misses."""
    first = marked(trace, sets, line)
    inner = first.agg(F.count("*").alias("accesses"), F.coalesce(F.sum("miss"), F.lit(0)).cast("long").alias("first_misses"))
    outer = marked(first.where("miss = 1").drop("miss"), board_sets, line).agg(F.coalesce(F.sum("miss"), F.lit(0)).cast("long").alias("board_misses"))
    return inner.crossJoin(F.broadcast(outer))


class Lru:
    """Set-associative cache with least-recently-used replacement."""

    def __init__(self, capacity_lines: int, ways: int | None = None):
        self.ways = ways or capacity_lines
        self.sets = [OrderedDict() for _ in range(max(1, capacity_lines // self.ways))]
        self.accesses = self.misses = 0

    def touch(self, line: int) -> bool:
        s = self.sets[line % len(self.sets)]
        self.accesses += 1
        if line in s:
            s.move_to_end(line)
            return True
        self.misses += 1
        s[line] = None
        if len(s) > self.ways:
            s.popitem(last=False)
        return False


def lru(trace: DataFrame, capacity_lines: int, ways: int | None = None, line: int = LINE) -> DataFrame:
    """As ``direct_mapped`` with an LRU cache; one task a trace, state bounded by the capacity."""
    import pyarrow as pa

    rows = trace.select("trace", "step", F.floor(F.col("address") / line).alias("line"))

    def run(batches):
        of, cache = None, None
        for batch in batches:
            for t, x in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist()):
                if t != of:
                    if cache:
                        yield pa.RecordBatch.from_pylist([{"trace": of, "accesses": cache.accesses, "misses": cache.misses}])
                    of, cache = t, Lru(capacity_lines, ways)
                cache.touch(x)
        if cache:
            yield pa.RecordBatch.from_pylist([{"trace": of, "accesses": cache.accesses, "misses": cache.misses}])

    return rows.repartition("trace").sortWithinPartitions("trace", "step").mapInArrow(run, "trace string, accesses long, misses long")


def tree_traces(paths: DataFrame, depth: int, rest: list[str] = []) -> DataFrame:
    """(trace, step, address, ...) of flat, clustered and indirect (node plus separately stored item) trees on the same walks."""
    step, node = F.col("step"), F.col("node")
    flat = paths.select(*rest, F.lit("flat").alias("trace"), (step * 2).alias("step"), (flat_line(node) * LINE).alias("address"))
    packed = paths.select(*rest, F.lit("clustered").alias("trace"), (step * 2).alias("step"), (cluster_line(node).cast("long") * LINE).alias("address"))
    item = paths.select(*rest, F.lit("indirect").alias("trace"), (step * 2 + 1).alias("step"), (F.pmod(node * 7919, F.lit(1 << depth)) * LINE + (1 << 40)).alias("address"))
    return flat.unionByName(packed).unionByName(flat.withColumn("trace", F.lit("indirect"))).unionByName(item)


def tournament_misses(spark: SparkSession, depth: int, walks: int, capacity_lines: int) -> DataFrame:
    """Misses of flat, clustered and indirect trees on pseudo-random walks."""
    return lru(tree_traces(tree_paths(spark, depth, walks), depth), capacity_lines)


def grouped_misses(walks: DataFrame, group: str, depth: int, capacity_lines: int) -> DataFrame:
    """The same on ``walks`` (group, walk, leaf), with a tree and a cache for each group; counts are added up."""
    t = tree_traces(leaf_paths(walks, depth), depth, [group])
    each = lru(t.withColumn("trace", F.concat_ws(":", "trace", F.col(group).cast("string"))), capacity_lines)
    return each.groupBy(F.substring_index("trace", ":", 1).alias("trace")).agg(F.sum("accesses").cast("long").alias("accesses"), F.sum("misses").cast("long").alias("misses"))
