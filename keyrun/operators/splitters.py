"""Range buckets of equal weight, from histograms of key cells.

A cell is the next two bytes of the conditioned key.  Each level counts the cells
of the nodes still open, adds the counts up in key order inside Spark, and brings
back only the cells at which a bucket's border may lie and the cells too heavy to
stay whole.  A heavy cell becomes a node of the next level, after its own common
prefix, for its rows only.  So at most a few rows a bucket reach the driver at
any number of buckets and rows.

Borders are key prefixes.  A row's bucket is the number of borders not above its
key: an index over two bytes finds the few borders that share the row's cell, all
in built-in expressions.  The borders' positions give each bucket's global offset.
"""

from __future__ import annotations

from bisect import bisect_left
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.keys import Spec, key_hex
from ..scratchdir import store

CELL = 4  # hex digits a level
AHEAD = 14  # further digits kept as a long, to skip what a heavy cell's keys share
LEVELS = 16
OPEN = 0.5  # a cell above this share of a bucket is cut further
BORDER_BYTES = 256 << 20
FEW = 16


@dataclass
class CellMap:
    offsets: list[int]  # rows before each bucket
    counts: list[int]
    borders: list[str] = field(default_factory=list)  # bucket k > 0 begins at borders[k - 1]
    stuck: dict[int, int] = field(default_factory=dict)  # buckets that hold one key value heavier than a bucket -> its rows
    collected: int = 0  # rows brought to the driver

    @property
    def buckets(self) -> int:
        return len(self.offsets)

    @property
    def rows(self) -> int:
        return sum(self.counts)


def _digits(h: Column, at: Column, n: int) -> Column:
    """``n`` hex digits from place ``at`` on, short keys filled with zeros."""
    return F.rpad(F.substring(h, at + 1, F.lit(n)), n, "0")


def _small(spark, rows: list[tuple], schema: str) -> DataFrame:
    """A broadcast side whose size the caller bounds by the number of buckets."""
    return F.broadcast(spark.createDataFrame(rows, schema))


def _walk(h: DataFrame, known: list[list[tuple]]) -> DataFrame:
    """(_h, _node, _at): rows of the nodes opened last, and the digits they have behind them."""
    at = h.withColumns({"_node": F.lit(0), "_at": F.lit(0)})
    for rows in known:
        at = at.withColumn("_c", _digits(F.col("_h"), F.col("_at"), CELL)).join(_small(h.sparkSession, rows, "_node int, _c string, _child int, _next int"), ["_node", "_c"])
        at = at.select("_h", F.col("_child").alias("_node"), F.col("_next").alias("_at"))
    return at


def _level(h: DataFrame, known: list[list[tuple]], offsets: list[tuple], weight: float | None, buckets: int) -> list:
    """One level: the cells kept of all open nodes, with the rows before each."""
    spark, at = h.sparkSession, _walk(h, known)
    ahead = F.conv(_digits(F.col("_h"), F.col("_at") + CELL, AHEAD), 16, 10).cast("long")
    seen = at.select("_node", _digits(F.col("_h"), F.col("_at"), CELL).alias("_c"), ahead.alias("x"), F.length("_h").alias("l"))
    seen = seen.groupBy("_node", "_c").agg(F.count("*").alias("n"), F.min("x").alias("low"), F.max("x").alias("high"), F.max("l").alias("longest"))
    # At most 65,536 cells a node, so a node's window is small.
    order = Window.partitionBy("_node").orderBy("_c")
    before = F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("n")
    seen = seen.withColumn("before", before)
    if weight is None:  # the first level also learns the number of rows
        whole = F.sum("n").over(Window.partitionBy("_node"))
        seen = seen.withColumns({"whole": whole, "w": F.greatest(whole / F.lit(float(buckets)), F.lit(1.0))})
    else:
        seen = seen.join(_small(spark, offsets, "_node int, start long"), "_node").withColumns({"before": F.col("before") + F.col("start"), "w": F.lit(weight), "whole": F.lit(0).cast("long")})
    target = F.floor(F.col("before") / F.col("w"))
    turn = F.lag(target).over(order).eqNullSafe(target)
    kept = seen.withColumn("turn", ~turn).where(F.col("turn") | (F.col("n") > OPEN * F.col("w")))
    return kept.select("_node", "_c", "n", "before", "low", "high", "longest", "w", "whole").collect()


def _borders(h: DataFrame, buckets: int) -> CellMap:
    """``h`` has the hex key ``_h``.  Reads that column only, once a level."""
    if buckets <= 1:
        return CellMap([0], [h.count()])
    known: list[list[tuple]] = []
    prefix, at_of, offsets = {0: ""}, {0: 0}, [(0, 0)]
    weight, fresh, collected = None, 1, 0
    # (rows before, border, rows of a single value or 0)
    marks: list[tuple[int, str, int]] = []
    total = 0
    for level in range(LEVELS):
        rows = _level(h, known, offsets, weight, buckets)
        collected += len(rows)
        if not level:
            if not rows:
                return CellMap([0], [0])
            total, weight = rows[0]["whole"], rows[0]["w"]
        deeper, offsets, alike = [], [], []
        for r in rows:
            node, cell, n = r["_node"], r["_c"], r["n"]
            path = prefix[node] + cell
            if n > OPEN * weight and (r["low"] != r["high"] or r["longest"] > at_of[node] + CELL + AHEAD) and level + 1 < LEVELS:
                a, b = f"{r['low']:0{AHEAD}X}", f"{r['high']:0{AHEAD}X}"
                same = next((k for k in range(AHEAD) if a[k] != b[k]), AHEAD)
                prefix[fresh], at_of[fresh] = path + a[:same], at_of[node] + CELL + same
                deeper.append((node, cell, fresh, at_of[fresh]))
                offsets.append((fresh, r["before"]))
                marks.append((r["before"], path, 0))
                alike += [fresh] if same == AHEAD else []
                fresh += 1
            else:
                marks.append((r["before"], path, n if n > 1.5 * weight else 0))
        if not deeper:
            break
        known.append(deeper)
        if alike:  # keys that share still more: skip all of it at once
            some = _walk(h, known).join(_small(h.sparkSession, [(k,) for k in alike], "_node int"), "_node")
            for r in some.groupBy("_node").agg(F.min("_h").alias("a"), F.max("_h").alias("b")).collect():
                a, b, k = r["a"], r["b"], r["_node"]
                shared = next((i for i in range(min(len(a), len(b))) if a[i] != b[i]), min(len(a), len(b)))
                at_of[k], prefix[k] = max(at_of[k], shared), a[:max(at_of[k], shared)]
            known[-1] = [(node, cell, child, at_of[child]) for node, cell, child, _ in deeper]
    return _choose(marks, total, weight, buckets, collected)


def _choose(marks: list[tuple[int, str, int]], total: int, weight: float, buckets: int, collected: int) -> CellMap:
    """Borders where the next bucket is due, and around single values too heavy for one."""
    # Where marks share a place the shortest prefix is the lowest border.
    marks.sort(key=lambda m: (m[0], len(m[1])))
    offsets, borders, stuck, last, after = [0], [], {}, 0, None
    for before, path, heavy in marks:
        due = min(int(before / weight), buckets - 1)
        border = path.rstrip("0")
        if before and before > offsets[-1] and (due != last or heavy or before == after) and border and (not borders or border > borders[-1]):
            offsets.append(before)
            borders.append(border)
            last = due
        if heavy and offsets[-1] == before:
            stuck[len(offsets) - 1] = heavy
            after = before + heavy
    if sum(map(len, borders)) > BORDER_BYTES:
        raise ValueError("borders are too large to send to every task; use fewer buckets")
    counts = [b - a for a, b in zip(offsets, [*offsets[1:], total])]
    # A value stands alone only where the next border follows it at once.
    stuck = {k: n for k, n in stuck.items() if counts[k] == n}
    return CellMap(offsets, counts, borders, stuck, collected)


def compute(df: DataFrame, key: str, buckets: int) -> CellMap:
    """``key`` names a binary column.  Reads that column only."""
    return _borders(df.select(F.hex(key).alias("_h")), buckets)


def _array(values: list, kind: str) -> Column:
    """A literal array in one expression (the optimizer folds it)."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast(f"array<{kind}>")


def bucket_of(h: Column, cells: CellMap) -> Column:
    """Number of borders not above the hex key ``h``: a pure function of the key."""
    b = cells.borders
    if len(b) <= FEW:
        return F.coalesce(sum(((h >= F.lit(x)).cast("int") for x in b), F.lit(0)), F.lit(0))
    low, high = b[0], b[-1]
    skip = next((k for k in range(min(len(low), len(high))) if low[k] != high[k]), min(len(low), len(high)))
    cell_of = [int(x[skip:skip + CELL].ljust(CELL, "0"), 16) for x in b]
    starts = [bisect_left(cell_of, c) for c in range(16 ** CELL + 1)]
    most = max(z - a for a, z in zip(starts, starts[1:]))
    index, names = _array(starts, "int"), _array(b, "string")
    cell = F.conv(_digits(h, F.lit(skip), CELL), 16, 10).cast("int")
    first, stop = F.get(index, cell), F.get(index, cell + 1)
    if most <= FEW:
        below = lambda k: F.when(first + k < stop, (F.get(names, first + k) <= h).cast("int")).otherwise(0)
        found = sum((below(k) for k in range(most)), first)
    else:  # many borders in one cell: binary search among them
        steps = F.lit([1 << k for k in range(most.bit_length() - 1, -1, -1)])
        found = F.aggregate(steps, first, lambda acc, s: acc + F.when((acc + s <= stop) & (F.get(names, acc + s - 1) <= h), s).otherwise(0))
    if skip:
        found = F.when(F.substring(h, 1, skip) == low[:skip], found).when(h < F.lit(low[:skip]), 0).otherwise(len(b))
    return F.coalesce(found.cast("int"), F.lit(0))


CAPS = (24, 512, None)


def plan(df: DataFrame, s: Spec, buckets: int) -> tuple[CellMap, Spec, int | None]:
    """The cell map over as few leading key columns as balance the buckets, those
    columns, and how many characters of the last one (None: all).

    Rows that tie on them share a bucket, so more of the key is conditioned only
    where one value would overload it.
    """
    kinds = {f.name: f.dataType for f in df.schema.fields}
    for n in range(1, len(s) + 1):
        long = isinstance(kinds[s[n - 1].column], (T.StringType, T.BinaryType))
        for cap in CAPS if long else (None,):
            cells = _borders(df.select(key_hex(df, s[:n], cap).alias("_h")), buckets)
            if not cells.stuck or n == len(s) and cap is None:
                return cells, s[:n], cap
    return cells, s, None


def place(df: DataFrame, s: Spec, buckets: int, spread: bool = False) -> tuple[DataFrame, CellMap]:
    """``df`` plus ``bucket``, and the cell map.

    ``spread``: a key value heavier than a bucket is dealt over several, so equal
    keys may lie in neighbouring buckets.  Its rows are stored first, so that they
    are counted and read the same.
    """
    cells, used, cap = plan(df, s, buckets)
    placed = df.withColumn("_h", key_hex(df, used, cap)).withColumn("bucket", bucket_of(F.col("_h"), cells)).drop("_h")
    if not spread or not cells.stuck:
        return placed, cells
    weight = max(1.0, cells.rows / buckets)
    ways = [max(1, -(-int(cells.stuck.get(k, 0)) // int(weight))) for k in range(cells.buckets)]
    alone = F.get(_array(ways, "int"), F.col("bucket"))
    dense = store(placed.where(alone > 1).withColumn("_way", F.pmod(F.monotonically_increasing_id(), alone).cast("int")), "heavy")
    held = {(r["bucket"], r["_way"]): r["n"] for r in dense.groupBy("bucket", "_way").agg(F.count("*").alias("n")).collect()}  # at most twice the buckets
    first, offsets, counts = [], [], []
    for k, (before, n) in enumerate(zip(cells.offsets, cells.counts)):
        first.append(len(offsets))
        for w in range(ways[k]):
            own = held.get((k, w), 0) if ways[k] > 1 else n
            offsets.append(before)
            counts.append(own)
            before += own
    to = F.get(_array(first, "int"), F.col("bucket"))
    whole = placed.where(alone == 1).withColumn("bucket", to).unionByName(dense.withColumn("bucket", to + F.col("_way")).drop("_way"))
    return whole, CellMap(offsets, counts, collected=cells.collected + len(held))


def assign(df: DataFrame, key: str, cells: CellMap) -> DataFrame:
    """``df`` plus ``bucket`` for the binary column ``key``.  Equal keys always agree,
    so a join's other side may hold any keys."""
    return df.withColumn("_h", F.hex(key)).withColumn("bucket", bucket_of(F.col("_h"), cells)).drop("_h")


def sampled(df: DataFrame, key: str, buckets: int, per_bucket: int = 64) -> list[bytes]:
    """Splitters from a seeded sample by key hash (bounded: about ``per_bucket`` keys a bucket)."""
    n = df.count()
    share = min(1.0, buckets * per_bucket / max(n, 1))
    limit = int(share * (1 << 20))
    rows = df.select(key).where(F.pmod(F.xxhash64(key), F.lit(1 << 20)) < limit).limit(4 * buckets * per_bucket).collect()
    keys = sorted(bytes(r[0]) for r in rows)
    return [keys[len(keys) * k // buckets] for k in range(1, buckets)] if keys else []


def assign_sampled(df: DataFrame, key: str, splits: list[bytes]) -> DataFrame:
    """``bucket`` = number of splitters not above the key, in built-in expressions (few buckets)."""
    sides = F.array(*[F.lit(s) for s in splits]) if splits else F.array().cast("array<binary>")
    return df.withColumn("bucket", F.size(F.filter(sides, lambda s: s <= F.col(key))))
