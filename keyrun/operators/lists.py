"""Line-lists, chores and stripe placement: bookkeeping in plain DataFrame terms."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

PER_LINE = 7


def build(df: DataFrame, list_key: str, item: str, order: str, per_line: int = PER_LINE) -> DataFrame:
    """Items of each list packed ``per_line`` to a line; the last line knows its fill."""
    at = F.row_number().over(Window.partitionBy(list_key).orderBy(order)) - 1
    placed = df.select(list_key, F.col(item).alias("_item"), at.alias("_at")).withColumn("line_no", (F.floor(F.col("_at") / per_line) + 1).cast("long"))
    lines = placed.groupBy(list_key, "line_no").agg(F.transform(F.sort_array(F.collect_list(F.struct("_at", "_item"))), lambda x: x["_item"]).alias("items"))
    nxt = F.lead("line_no").over(Window.partitionBy(list_key).orderBy("line_no"))
    return lines.withColumns({"fill": F.size("items").cast("long"), "next_line": nxt})


def scan(lines: DataFrame, list_key: str) -> DataFrame:
    """Items back in list order with their ordinal."""
    return lines.select(list_key, "line_no", F.posexplode("items").alias("slot", "item")).withColumn(
        "ordinal", F.row_number().over(Window.partitionBy(list_key).orderBy("line_no", "slot")).cast("long"))


def append(lines: DataFrame, more: DataFrame, list_key: str, item: str, order: str, per_line: int = PER_LINE) -> DataFrame:
    """New items at the ends of their lists; only last lines change."""
    old = scan(lines, list_key).select(list_key, F.col("item").alias("_i"), F.lit(0).alias("_new"), F.col("ordinal").cast("double").alias("_o"))
    new = more.select(list_key, F.col(item).alias("_i"), F.lit(1).alias("_new"), F.col(order).cast("double").alias("_o"))
    both = old.unionByName(new)
    both = both.withColumn("_rank", F.struct("_new", "_o"))
    return build(both, list_key, "_i", "_rank", per_line)


def compare(df: DataFrame, list_key: str, per_line: int = PER_LINE) -> DataFrame:
    """Lines and bytes of a line-list (32-byte lines) against one 8-byte node an item."""
    n = df.groupBy(list_key).agg(F.count("*").alias("n"))
    lines = F.ceil(F.col("n") / per_line).cast("long")
    return n.select(list_key, "n", lines.alias("lines"), (32 * lines).alias("bytes_line"), (8 * F.col("n")).alias("bytes_linked"))


def sort_chores(df: DataFrame, arrival: str, group_rows: int, workers: int) -> DataFrame:
    """Sort-phase chores: one a group, dealt to workers in turn."""
    chore = F.floor(F.col(arrival) / group_rows).cast("long")
    return df.groupBy(chore.alias("chore_id")).agg(F.count("*").alias("n")).withColumn("worker", F.pmod("chore_id", F.lit(workers)).cast("long"))


def roles(df: DataFrame, arrival: str, group_rows: int, workers: int) -> DataFrame:
    """(role, worker, chores): worker 0 is the root, which reads and writes every group and takes its share of the rest."""
    chores = sort_chores(df, arrival, group_rows, workers)
    io = chores.agg((2 * F.count("*")).alias("chores")).select(F.lit("io_and_coordination").alias("role"), F.lit(0).cast("long").alias("worker"), "chores")
    for role in ("sort", "gather"):
        io = io.unionByName(chores.groupBy("worker").agg(F.count("*").alias("chores")).select(F.lit(role).alias("role"), "worker", "chores"))
    return io


def gather_slices(positions: DataFrame, slice_rows: int, position: str = "position") -> DataFrame:
    """Merge-phase chores: contiguous slices of the pointer string."""
    s = F.floor((F.col(position) - 1) / slice_rows).cast("long")
    return positions.groupBy(s.alias("slice_id")).agg(F.min(position).alias("lo_pos"), F.max(position).alias("hi_pos"), F.count("*").alias("n"))


def place(df: DataFrame, ordinal: str, weights: list[int], block_rows: int = 1) -> DataFrame:
    """Stripe placement by weights: ``member``, ``stride_no``, ``local_block``."""
    total, cum, at = sum(weights), [], 0
    for w in weights:
        cum.append(at)
        at += w
    block = F.floor(F.col(ordinal) / block_rows)
    r = F.pmod(block, F.lit(total))
    member = sum(((r >= c).cast("long") for c in cum), F.lit(-1).cast("long"))
    pick = lambda v: F.element_at(F.array(*[F.lit(x).cast("long") for x in v]), (member + 1).cast("int"))
    stride = F.floor(block / total).cast("long")
    return df.withColumns({"member": member, "stride_no": stride, "local_block": (stride * pick(weights) + r - pick(cum)).cast("long")})
