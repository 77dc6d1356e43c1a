"""Streaming forms: run building per micro-batch, windows, dedup, stateful selection, joins."""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.keys import Spec, orders
from ..operators import positions

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, glob: str = "events.parquet", per_trigger: int | None = None) -> DataFrame:
    """The events table as a file stream, with ``ts`` as an instant so that watermarks work."""
    r = spark.readStream.schema(EVENTS).option("pathGlobFilter", glob)
    r = r.option("maxFilesPerTrigger", per_trigger) if per_trigger else r
    return r.parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def build_runs(stream: DataFrame, s: Spec, path: str, checkpoint: str):
    """Each micro-batch becomes one sorted run in a folder of its own id, so a replay overwrites itself."""

    def one(batch: DataFrame, batch_id: int) -> None:
        batch.sortWithinPartitions(*orders(s)).write.mode("overwrite").parquet(f"{path}/run_id={batch_id}")

    return stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def merge_runs(spark: SparkSession, path: str, s: Spec) -> DataFrame:
    """All runs so far as one sorted frame with positions."""
    return positions.sort_with_position(spark.read.parquet(path), s)


def windowed(df: DataFrame, kind: str, size: str, slide: str | None = None, watermark: str | None = None, by: str = "event_type") -> DataFrame:
    """Counts and sums per tumbling, sliding or session window; same code on a stream and on a table."""
    if watermark and df.isStreaming:
        df = df.withWatermark("ts", watermark)
    w = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", size)}[kind]()
    out = df.groupBy(w.alias("w"), by).agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), by, "n", "cents")


def dedup(df: DataFrame, keys: list[str], watermark: str) -> DataFrame:
    return df.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(keys)


def late_rows(batch: DataFrame, watermark_ts) -> DataFrame:
    """Rows older than a watermark, for a late counter inside foreachBatch."""
    return batch.where(F.col("ts") < F.lit(watermark_ts)).agg(F.count("*").alias("late"))


def selection_runs(df: DataFrame, key: str, value: str, memory: int) -> DataFrame:
    """Replacement selection over an unbounded stream: a heap of ``memory`` values in state per key."""
    import pandas as pd

    def run(name, frames, state):
        heap, last, run_id = [], None, 0
        if state.exists:
            packed, runs, last, run_id = state.get
            heap = [(r, x) for r, x in zip(runs, packed)]
        out = []
        for pdf in frames:
            for x in pdf[value].tolist():
                heapq.heappush(heap, (run_id if last is None or x >= last else run_id + 1, float(x)))
                if len(heap) > memory:
                    run_id, last = heapq.heappop(heap)
                    out.append((name[0], run_id, last))
        state.update(([x for _, x in heap], [r for r, _ in heap], last, run_id))
        yield pd.DataFrame(out, columns=[key, "run_id", "value"])

    kind = dict(df.dtypes)[key]
    return df.groupBy(key).applyInPandasWithState(
        run, f"{key} {kind}, run_id long, value double", "packed array<double>, runs array<long>, last double, run_id long", "append", "NoTimeout")


def enrich(stream: DataFrame, table: DataFrame, on: str) -> DataFrame:
    """Stream-static join."""
    return stream.join(table, on)


def interval_pairs(a: DataFrame, b: DataFrame, by: str, watermark: str, width: str) -> DataFrame:
    """Stream-stream join: b within ``width`` after a; both sides watermarked so state is dropped."""
    x = a.withWatermark("ts", watermark).select(F.col(by).alias("by_a"), F.col("ts").alias("ts_a"), F.col("event_id").alias("id_a"))
    y = b.withWatermark("ts", watermark).select(F.col(by).alias("by_b"), F.col("ts").alias("ts_b"), F.col("event_id").alias("id_b"))
    return x.join(y, (F.col("by_a") == F.col("by_b")) & (F.col("ts_b") > F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr(f"interval {width}")))
