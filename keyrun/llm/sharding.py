"""Sharding by vector bin packing.

Each document is a vector (bytes, tokens, rows), and equal texts form a group.
Every group heavy enough to matter is packed by itself; the small rest shares
lots, which are hash buckets of groups, so the table that is packed has a fixed
bound whatever the corpus size.  A group stays whole unless it exceeds a shard's
fair share; only then is it dealt over pieces.  Items are packed on the driver,
heaviest first: an item goes where the dot product of its vector with the residual
capacity is highest among the shards it fits in.  Then single items move from the
fullest shard to the emptiest while that evens out bytes; of the moves that serve
bytes almost alike, the one that serves tokens and rows best is taken.

Defined results: a null text has size 1 (its 0 bytes plus 1) and the CRC of the
empty text; rows with a null or repeated ``doc_id`` are placed as rows of their
own; an empty table gives no rows; only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import scratch

DIMS = ("size", "tokens", "rows")


def measured(docs: DataFrame, lots: int) -> DataFrame:
    t = F.coalesce(docs["text"], F.lit(""))
    return docs.select(
        docs["doc_id"], (F.octet_length(t) + 1).cast("long").alias("size"), F.crc32(F.encode(t, "UTF-8")).alias("text_crc32"),
        (F.regexp_count(t, F.lit(r"[^\x20\x09-\x0D]+")) + 1).cast("long").alias("tokens"), F.lit(1).cast("long").alias("rows"),
        F.xxhash64(t).alias("grp"), F.pmod(F.xxhash64(t), F.lit(lots)).cast("int").alias("lot"), F.monotonically_increasing_id().alias("at_row"))


def pack(vectors: np.ndarray, shards: int, slack: float = 0.002) -> np.ndarray:
    """Shard of each item.  ``vectors`` is (items, dims), bytes first; bounded by the caller."""
    if not len(vectors):
        return np.zeros(0, int)
    share = np.maximum(vectors.sum(0) / shards, 1e-9)
    v = vectors / share
    residual, out = np.full((shards, v.shape[1]), 1 + slack), np.zeros(len(v), int)
    for i in np.argsort(-v.max(1), kind="stable"):
        fits = (residual >= v[i]).all(1)
        gain = residual @ v[i] if fits.any() else (residual - v[i]).min(1)
        out[i] = np.argmax(np.where(fits, gain, -np.inf) if fits.any() else gain)
        residual[out[i]] -= v[i]
    return _even(v, out, shards)


def _even(v: np.ndarray, out: np.ndarray, shards: int, near: float = 0.1) -> np.ndarray:
    """Move single items from the fullest to the emptiest shard while that narrows their gap in bytes."""
    load = np.stack([np.bincount(out, v[:, d], shards) for d in range(v.shape[1])], 1)
    for _ in range(4 * len(v)):
        a, b = int(load[:, 0].argmax()), int(load[:, 0].argmin())
        gap = load[a, 0] - load[b, 0]
        mine = np.flatnonzero((out == a) & (v[:, 0] < gap) & (v[:, 0] > 0))
        if a == b or not len(mine):
            break
        left = np.abs(gap - 2 * v[mine, 0])
        alike = mine[left <= left.min() + near * (gap - left.min())]
        # Of these the one after which the other dimensions of both shards lie closest.
        apart = np.abs((load[a] - load[b])[None, 1:] - 2 * v[alike, 1:]).sum(1)
        best = int(alike[apart.argmin()])
        out[best] = b
        load[a] -= v[best]
        load[b] += v[best]
    return out


def _dealt(spark: SparkSession, table: DataFrame, shards: int, grains: int) -> DataFrame:
    """Adds ``heavy`` (the group, where it is packed by itself, else 0) and ``part`` (a piece of a group beyond a shard)."""
    sums = [F.sum(c).alias(c) for c in DIMS]
    total = table.agg(*sums).first()
    share = {c: max((total[c] or 0) / shards, 1) for c in DIMS}
    over = lambda: F.greatest(*[F.col(c) / F.lit(share[c]) for c in DIMS])
    # At most shards * grains * 3 lots, and as many groups, can weigh over a grain.
    lots = [r["lot"] for r in table.groupBy("lot").agg(*sums).where(over() * grains > 1).select("lot").collect()]
    heavy = table.where(F.col("lot").isin(lots)).groupBy("grp").agg(*sums).where(over() * grains > 1) if lots else None
    pieces = F.when(over() > 1, F.ceil(over() * grains)).otherwise(1)
    found = [(r["grp"], int(r["k"])) for r in heavy.select("grp", pieces.alias("k")).collect()] if lots else []
    parts = spark.createDataFrame(found, "grp long, k int")
    known = F.col("k").isNotNull()
    return table.join(F.broadcast(parts), "grp", "left").withColumns({
        "part": F.when(F.col("k") > 1, F.pmod(F.xxhash64("at_row"), F.col("k"))).otherwise(0).cast("long"),
        "heavy": F.when(known, F.col("grp")).otherwise(0), "alone": known}).drop("k")


def shard_documents(docs: DataFrame, shards: int = 16, law: str = "bytes", lots: int = 4096, grains: int = 256) -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard) for every row.

    ``bytes``: sizes near equal, tokens and rows balanced jointly, equal texts together.
    ``rows``: counts at most one apart.  ``key``: ``doc_id`` and the shard count decide, and
    one more shard takes rows only into itself (highest random weight).  A group above one
    part in ``grains`` of a shard is packed by itself.
    """
    spark = docs.sparkSession
    table = scratch.store(measured(docs, lots), "shard")
    cell = ["lot", "heavy", "alone", "part"]
    if law == "key":
        weigh = lambda n: F.array_max(F.transform(
            F.sequence(F.lit(0), F.lit(n - 1)), lambda s: F.struct(F.xxhash64("doc_id", s), s.alias("s"))))["s"]
        placed = table.withColumns({"shard": weigh(shards), "grown_shard": weigh(shards + 1), "heavy": F.lit(0).cast("long"), "alone": F.lit(False),
                                    "part": F.pmod(F.xxhash64("at_row"), F.lit(256))})
        placed = placed.withColumn("lot", F.col("shard"))
    else:
        placed = _dealt(spark, table, shards, grains)
    counts = placed.groupBy(*cell).agg(*[F.sum(c).alias(c) for c in DIMS]).orderBy(*cell).collect()  # bounded by lots, heavy groups and their pieces
    v = np.array([[r[c] for c in DIMS] for r in counts], float).reshape(-1, len(DIMS))
    if law == "bytes":
        to = pack(v, shards)
    else:
        to = np.array([r["lot"] for r in counts], int) if law == "key" else np.zeros(len(v), int)
    offset, used = [], [0] * max(shards, 1)
    for s, r in zip(to, counts):
        offset.append(used[s])
        used[s] += r["rows"]
    plan = spark.createDataFrame([(*[r[c] for c in cell], int(s), int(o)) for r, s, o in zip(counts, to, offset)],
                                 "lot int, heavy long, alone boolean, part long, to_shard int, offset long")
    rank = F.row_number().over(Window.partitionBy(*cell).orderBy("doc_id", "text_crc32")) - 1
    at = placed.join(F.broadcast(plan), cell).withColumn("at", F.col("offset") + rank)
    if law == "rows":
        where = {"shard": F.pmod("at", F.lit(shards)).cast("int"), "slot": F.floor(F.col("at") / shards)}
    else:
        where = {"shard": F.col("to_shard"), "slot": F.col("at")}
    grown = F.col("grown_shard").cast("int") if law == "key" else F.lit(None).cast("int")
    return at.select("doc_id", "size", "text_crc32", F.lit(law).alias("law"), *[c.cast("int" if n == "shard" else "long").alias(n) for n, c in where.items()], grown.alias("grown_shard"))
