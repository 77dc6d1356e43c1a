"""Run generation: fixed groups, replacement selection, and their statistics."""

from __future__ import annotations

from itertools import groupby

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import Key, Spec, condition, orders
from . import kernels, positions


def quicksort_runs(df: DataFrame, arrival: str, s: Spec, group_rows: int) -> DataFrame:
    """Arrival order cut into groups, each sorted: ``run_id``, ``pos_in_run``.  ``arrival`` counts from 0."""
    grouped = df.withColumn("run_id", F.floor(F.col(arrival) / group_rows).cast("long"))
    at = F.row_number().over(Window.partitionBy("run_id").orderBy(*orders(s))).cast("long")
    return grouped.withColumn("pos_in_run", at)


STREAM_ROWS = 250_000


def arrival_streams(df: DataFrame, arrival: str, memory_rows: int, stream_rows: int = STREAM_ROWS) -> tuple[DataFrame, int, int]:
    """``df`` plus ``_stream``, how many streams there are, and how many runs one makes at most.

    Streams are stretches of arrival order of whole memories, about ``stream_rows`` rows each, so that
    all streams together make no more runs than one would be allowed.
    """
    most = max(1, stream_rows // memory_rows)
    n = df.count()
    streams = max(1, -(-n // (most * memory_rows)))
    if streams == 1:
        return df.withColumn("_stream", F.lit(0)), 1, most
    placed = positions.sort_with_position(df, [Key(arrival)], max(streams, positions.default_buckets(df)), "_arrived")
    return placed.withColumn("_stream", F.floor((F.col("_arrived") - 1) / (most * memory_rows)).cast("int")).drop("_arrived"), streams, most


def replacement_selection(df: DataFrame, arrival: str, s: Spec, memory_rows: int, stream: str | None = None, stream_rows: int = STREAM_ROWS) -> DataFrame:
    """Runs of about twice ``memory_rows`` on random input: ``run_id``, ``pos_in_run``.

    One tournament per ``stream`` value; a run never spans streams.  State is
    ``memory_rows`` keys and rows; rows pass on as they leave the tournament.
    Without ``stream`` arrival order is cut into streams of about ``stream_rows`` rows,
    and run ids go on from stream to stream; up to that many rows are one stream.
    """
    import pyarrow as pa

    names, last = df.columns, [*s, Key(arrival)]
    if stream:
        keyed, most = df.withColumn("_stream", F.col(stream).cast("string")), 0
        dealt = lambda k: k.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), "_stream")
    else:
        keyed, streams, most = arrival_streams(df, arrival, memory_rows, stream_rows)
        dealt = lambda k: k.repartitionById(streams, F.col("_stream"))
    keyed = condition(keyed, last, "_key")

    def run(batches):
        def rows():
            for batch in batches:
                columns = [batch.column(batch.schema.get_field_index(n)).to_pylist() for n in ("_stream", "_key", *names)]
                yield from zip(columns[0], columns[1], zip(*columns[2:]))

        def made(out, ids, at):
            cells = zip(*out) if out else [()] * len(names)
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip([*cells, ids, at], schema)], schema=schema)

        for of, arriving in groupby(rows(), key=lambda x: x[0]):
            out, ids, places, at, current = [], [], [], 0, -1
            first = of * most if most else 0
            held: dict[int, tuple] = {}

            def keys():
                for k, (_, key, row) in enumerate(arriving):
                    held[k] = row
                    yield key, k

            for run_id, (_, k) in kernels.replacement_selection(keys(), memory_rows):
                at = at + 1 if run_id == current else 1
                current = run_id
                out.append(held.pop(k))
                ids.append(first + run_id)
                places.append(at)
                if len(out) == 4096:
                    yield made(out, ids, places)
                    out, ids, places = [], [], []
            if out:
                yield made(out, ids, places)

    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import LongType, StructType

    shape = StructType(list(df.schema.fields)).add("run_id", LongType()).add("pos_in_run", LongType())
    schema = to_arrow_schema(shape)
    return dealt(keyed).sortWithinPartitions("_stream", arrival).mapInArrow(run, shape)


def selection_lines(df: DataFrame, arrival: str, s: Spec, memory_rows: int, capacity_lines: int, stream_rows: int = STREAM_ROWS) -> DataFrame:
    """Replacement selection with its tournament laid out flat and line-clustered, per layout:
    (layout, n_rows, n_runs, run_digest, compares, touches, misses).  The runs are the same; the cache
    of ``capacity_lines`` lines sees different lines.

    Streams as in ``replacement_selection``, each with an empty cache of its own; counts are added up.  The
    digest of several streams is that of their digests in arrival order.
    """
    import hashlib

    import pyarrow as pa

    from .cachesim import Lru

    cut, streams, _ = arrival_streams(df, arrival, memory_rows, stream_rows)
    keyed = condition(cut, [*s, Key(arrival)], "_key").select("_key", F.explode(F.array(F.lit("flat"), F.lit("clustered"))).alias("layout"), arrival, "_stream")

    def run(batches):
        it = ((layout, stream, key) for b in batches for key, layout, stream in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(3).to_pylist()))
        for (layout, stream), rows in groupby(it, key=lambda x: x[:2]):
            cache, c, digest, n, last = Lru(capacity_lines), kernels.Counters(), hashlib.md5(), 0, -1
            line = kernels.flat_line if layout == "flat" else kernels.clustered_line
            for r, key in kernels.replacement_selection((bytes(k) for *_, k in rows), memory_rows, c, lambda node: cache.touch(line(node))):
                digest.update(r.to_bytes(4, "big") + key)
                n, last = n + 1, r
            yield pa.RecordBatch.from_pylist([{"layout": layout, "stream": stream, "n_rows": n, "n_runs": last + 1, "run_digest": digest.hexdigest(), "compares": c.compares,
                                               "touches": cache.accesses, "misses": cache.misses}])

    parts = keyed.repartitionById(2 * streams, 2 * F.col("_stream") + (F.col("layout") == "flat").cast("int")).sortWithinPartitions("layout", "_stream", arrival)
    each = parts.mapInArrow(run, "layout string, stream long, n_rows long, n_runs long, run_digest string, compares long, touches long, misses long")
    added = lambda c: F.sum(c).cast("long").alias(c)
    digests = F.transform(F.sort_array(F.collect_list(F.struct("stream", "run_digest"))), lambda x: x["run_digest"])
    whole = F.when(F.size(digests) == 1, F.get(digests, F.lit(0))).otherwise(F.md5(F.array_join(digests, "")))
    return each.groupBy("layout").agg(added("n_rows"), added("n_runs"), whole.alias("run_digest"), added("compares"), added("touches"), added("misses"))


def stats(runs: DataFrame, memory_rows: int | None = None) -> DataFrame:
    """Number of runs and their lengths; relative to memory if given."""
    sizes = runs.groupBy("run_id").agg(F.count("*").alias("n"))
    out = sizes.agg(F.count("*").alias("runs"), F.min("n").alias("shortest"), F.max("n").alias("longest"), F.avg("n").alias("mean"))
    return out.withColumn("mean_over_memory", F.col("mean") / memory_rows) if memory_rows else out


def compare(df: DataFrame, arrival: str, s: Spec, memory_rows: int) -> DataFrame:
    """Load-sort-store against replacement selection, side by side."""
    a = stats(quicksort_runs(df, arrival, s, memory_rows), memory_rows).withColumn("method", F.lit("group_quicksort"))
    b = stats(replacement_selection(df, arrival, s, memory_rows), memory_rows).withColumn("method", F.lit("replacement_selection"))
    return a.unionByName(b)


def invariants(runs: DataFrame, s: Spec, memory_rows: int) -> DataFrame:
    """n_rows, n_bad_order and whether the number of runs is within ceil(N / memory)."""
    order = Window.partitionBy("run_id").orderBy("pos_in_run")
    keyed = condition(runs, s, "_key")
    bad = (F.lag("_key").over(order) > F.col("_key")).cast("long")
    return keyed.select("run_id", bad.alias("bad")).agg(
        F.count("*").alias("n_rows"), F.coalesce(F.sum("bad"), F.lit(0)).cast("long").alias("n_bad_order"),
        (F.count_distinct("run_id") <= F.ceil(F.count("*") / memory_rows)).alias("runs_at_most_bound"))
