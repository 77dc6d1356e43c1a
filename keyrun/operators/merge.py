"""Merging sorted runs: by tournament (studied), by natural merge within range buckets (production form of
the merges), over several levels, and the gather of records in pointer order."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keys import Spec, condition, prefix
from . import kernels, positions, splitters

WIDE = 64  # keys up to this many bytes are merged as fixed-width arrays


def _placed(df: DataFrame, s: Spec, buckets: int | None) -> tuple[DataFrame, splitters.CellMap]:
    """``df`` plus its whole key ``_key`` and its range ``bucket``, one bucket a partition."""
    placed, cells = splitters.place(df, s, buckets or positions.default_buckets(df))
    return condition(placed, s, "_key").repartitionById(cells.buckets, F.col("bucket")), cells


def tournament(runs: DataFrame, s: Spec, buckets: int | None = None, nbytes: int = 8) -> DataFrame:
    """Global ``position`` of rows already sorted per ``run_id`` (with ``pos_in_run``).

    Rows of all runs are dealt to range buckets; inside each a loser tree merges
    the runs' stretches.  A bucket is bounded by the splitters, except for rows of one key.
    """
    import pyarrow as pa

    placed, cells = _placed(runs, s, buckets)
    shape = runs.schema.simpleString()[7:-1] + ",position:bigint"
    offsets = cells.offsets

    def run(batches):
        batches = [b for b in batches if b.num_rows]
        if not batches:
            return
        rows = pa.Table.from_batches(batches)
        ids, keys, bucket = rows["run_id"].to_pylist(), rows["_key"].to_pylist(), rows["bucket"][0].as_py()
        starts = [0] + [i for i in range(1, len(ids)) if ids[i] != ids[i - 1]] + [len(ids)]
        tree = kernels.LoserTree([keys[a:b] for a, b in zip(starts, starts[1:])], nbytes)
        order = [starts[r] + k for r, k in tree]
        out = rows.take(pa.array(order)).drop_columns(["_key", "bucket"])
        at = offsets[bucket]
        yield from out.append_column("position", pa.array(range(at + 1, at + 1 + len(order)), pa.int64())).to_batches()

    return placed.sortWithinPartitions("run_id", "pos_in_run").mapInArrow(run, shape.replace(":", " "))


def natural_order(keys: list[bytes], starts: list[int], fan_in: int | None = None) -> tuple[list[int], int]:
    """Places in key order of sorted stretches that begin at ``starts``, and the levels it took.

    At most ``fan_in`` neighbouring stretches are merged at a time (all at once if None).
    Both sorts used are natural merge sorts, linear in rows for each doubling of stretches.
    """
    wide = max(map(len, keys), default=0)
    table = np.array(keys, f"S{max(wide, 1)}") if wide <= WIDE else None

    def merged(part):
        if table is not None:
            return np.asarray(part)[np.argsort(table[part], kind="stable")]
        return sorted(part, key=keys.__getitem__)

    edges = [*starts, len(keys)]
    held = [range(a, b) for a, b in zip(edges, edges[1:])]
    levels = 0
    while len(held) > 1:
        step = fan_in or len(held)
        held = [merged(np.concatenate(held[k:k + step])) if len(held[k:k + step]) > 1 else held[k] for k in range(0, len(held), step)]
        levels += 1
    return list(held[0]) if held else [], levels


def sorted_runs(runs: DataFrame, s: Spec, buckets: int | None = None, keep_bucket: bool = False) -> DataFrame:
    """Global ``position`` of the rows of runs sorted by ``s``, one a task: rows go to range
    buckets in their order, and each bucket merges the stretches it receives.

    Stretches are found by where keys descend, so the result is right even if a stretch
    arrives in pieces.  A bucket's rows are held at once; its size is what the splitters allow.
    """
    import pyarrow as pa

    placed, cells = _placed(runs, s, buckets)
    shape = runs.schema.simpleString()[7:-1] + (",bucket:int" if keep_bucket else "") + ",position:bigint"
    offsets = cells.offsets

    def run(batches):
        batches = [b for b in batches if b.num_rows]
        if not batches:
            return
        rows = pa.Table.from_batches(batches)
        keys, bucket = rows["_key"].to_pylist(), rows["bucket"][0].as_py()
        starts = [0] + [k for k in range(1, len(keys)) if keys[k] < keys[k - 1]]
        order, _ = natural_order(keys, starts)
        out = rows.take(pa.array(order)).drop_columns(["_key"] if keep_bucket else ["_key", "bucket"])
        at = offsets[bucket]
        yield from out.append_column("position", pa.array(range(at + 1, at + 1 + len(order)), pa.int64())).to_batches()

    return placed.mapInArrow(run, shape.replace(":", " "))


def gather(ptrs: DataFrame, records: DataFrame, key: str | list[str] = "rec_id", slice_rows: int = 1 << 20) -> DataFrame:
    """Records in pointer order: each is fetched once by its pointer, and every slice of the pointer
    string becomes one ordered output partition (teaching form; the production sort moves rows once)."""
    last = ptrs.agg(F.max("position")).first()[0] or 0
    slices = max(1, -(-last // slice_rows))
    names = [key] if isinstance(key, str) else key
    found = ptrs.select(*names, "position").join(records, names)
    return found.repartitionById(slices, F.floor((F.col("position") - 1) / slice_rows).cast("int")).sortWithinPartitions("position")


def multilevel(runs: DataFrame, s: Spec, fan_in: int, buckets: int | None = None) -> DataFrame:
    """Merge at most ``fan_in`` runs at a time until one is left: ``run_id`` 0, ``pos_in_run``, and how many ``levels`` it took.

    Every run is dealt to the same range buckets once; all levels are merged inside a bucket, so no
    level gathers the table in one task.
    """
    import pyarrow as pa

    placed, cells = _placed(runs, s, buckets)
    offsets = cells.offsets
    n = (runs.agg(F.max("run_id")).first()[0] or 0) + 1
    levels = 0
    while n > 1:
        n, levels = -(-n // fan_in), levels + 1
    keep = [c for c in runs.columns if c not in ("run_id", "pos_in_run")]
    shape = ", ".join(f"{c} {t}" for c, t in runs.dtypes if c in keep) + ", run_id long, pos_in_run long, levels long"

    def run(batches):
        batches = [b for b in batches if b.num_rows]
        if not batches:
            return
        rows = pa.Table.from_batches(batches)
        ids, keys, at = np.asarray(rows["run_id"]), rows["_key"].to_pylist(), offsets[rows["bucket"][0].as_py()]
        held = {}
        edges = np.concatenate([[0], np.flatnonzero(ids[1:] != ids[:-1]) + 1, [len(ids)]])
        for a, b in zip(edges, edges[1:]):
            held[int(ids[a])] = list(range(a, b))
        while len(held) > 1 or any(held):
            groups = {}
            for r in sorted(held):
                groups.setdefault(r // fan_in, []).append(held[r])
            held = {}
            for g, parts in groups.items():
                flat = [k for p in parts for k in p]
                starts = np.cumsum([0] + [len(p) for p in parts[:-1]]).tolist()
                order, _ = natural_order([keys[k] for k in flat], starts)
                held[g] = [flat[k] for k in order]
        order = held[0]
        out = rows.select(keep).take(pa.array(order))
        out = out.append_column("run_id", pa.array([0] * len(order), pa.int64())).append_column("pos_in_run", pa.array(range(at + 1, at + 1 + len(order)), pa.int64()))
        yield from out.append_column("levels", pa.array([levels] * len(order), pa.int64())).to_batches()

    return placed.sortWithinPartitions("run_id", "pos_in_run").mapInArrow(run, shape)


def adjacent_ties(df: DataFrame, s: Spec, sizes: list[int]) -> DataFrame:
    """Per prefix size the pairs of neighbours in key order whose prefixes tie: full-key lookups of a merge."""
    keyed = condition(df, s, "_key").select("_key")
    tall = keyed.select("_key", F.explode(F.array(*[F.lit(n) for n in sizes])).alias("nbytes"))
    counts = tall.groupBy("nbytes", prefix(F.col("_key"), F.col("nbytes")).alias("p")).agg(F.count("*").alias("n"))
    return counts.groupBy(F.col("nbytes").cast("long").alias("nbytes")).agg(F.sum(F.col("n") - 1).cast("long").alias("adjacent_ties"))


def sorted_union(frames: list[DataFrame], s: Spec, buckets: int | None = None) -> DataFrame:
    """Ordered inputs combined into one ordered output with positions."""
    return positions.sort_with_position(reduce(DataFrame.unionByName, frames), s, buckets)
