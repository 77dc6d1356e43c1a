"""Exact top-k search over a vector-approximation file.

The file is a stored table of blocks.  A block keeps its vectors' cells, a byte per
component on a grid of its own, and beside them, in a column of its own, the exact
integers.  One scan of the cells serves all queries: blocks and query blocks meet in
the tasks of a grid, where cells give a lower and an upper bound of every inner
product.  A vector survives where its upper bound reaches the k-th best lower bound
known to its task; the lower bounds of all tasks together then give each query one
limit, and only vectors whose upper bound still reaches it are read exactly, in
order of their bounds, until no bound left can reach the k-th best score.

Defined results: vectors that are null, or hold null or non-finite components,
and rows with a null ``vec_id`` take no part; vectors are compared with queries
of the same length only; ties go to the smaller ``vec_id``; repeated rows are
candidates each, while a query repeated with the same vector is asked once; a
query's own ``vec_id`` is never its candidate; fewer than k candidates give
fewer rows.  Scores beyond the range of a long are clamped to it.
"""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import scratch
from .bpe import trimmed

BITS = 8
ROWS = 4096  # vectors a block
TILE = 512  # vectors bounded at once
QUERY_BLOCK = 1024
GROUP = 8  # query blocks a task holds
LONG = np.iinfo(np.int64)


def integers(batch: pa.RecordBatch):
    """Yields (vec_ids, integer matrix) per vector length for the usable rows."""
    ids, vecs = batch.column(0), batch.column(1)
    ok = np.flatnonzero(np.asarray(ids.is_valid()) & np.asarray(vecs.is_valid()))
    if not len(ok):
        return
    ids, vecs = ids.take(pa.array(ok)), vecs.take(pa.array(ok))
    lens = np.asarray(vecs.value_lengths())
    flat = vecs.flatten()
    ends = np.concatenate([[0], np.cumsum(lens)])
    bad = ~np.asarray(flat.is_valid())
    values = np.asarray(flat.fill_null(0).cast(pa.float64()))
    bad |= ~np.isfinite(values)
    per_row = np.diff(np.concatenate([[0], np.cumsum(bad)])[ends])
    names = np.asarray(ids)
    for n in np.unique(lens[per_row == 0]):
        rows = np.flatnonzero((lens == n) & (per_row == 0))
        yield names[rows], np.floor(256 * values[ends[rows][:, None] + np.arange(n)])


def exact(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Row-wise inner products as longs."""
    if a.size == 0 or np.abs(a).max() * np.abs(b).max() * a.shape[1] < 2 ** 53:
        return np.einsum("ij,ij->i", a, b).astype(np.int64)
    sums = [sum(int(x) * int(y) for x, y in zip(p, q)) for p, q in zip(a, b)]
    return np.array([min(max(s, LONG.min), LONG.max) for s in sums], np.int64)


class Best:
    """The k best (score, vec_id) of each query of one length."""

    def __init__(self, query_ids: np.ndarray, queries: np.ndarray, k: int):
        self.ids, self.q, self.k = query_ids, queries, k
        self.kth = np.full(len(query_ids), -np.inf)
        self.qi, self.vec, self.score = (np.zeros(0, np.int64) for _ in range(3))

    def add(self, qi: np.ndarray, vec: np.ndarray, score: np.ndarray) -> None:
        qi, vec, score = (np.concatenate(x) for x in ((self.qi, qi), (self.vec, vec), (self.score, score)))
        order = np.lexsort((vec, np.invert(score), qi))
        qi, vec, score = qi[order], vec[order], score[order]
        first = np.searchsorted(qi, qi, "left")
        rank = np.arange(len(qi)) - first
        keep = rank < self.k
        last = rank == self.k - 1
        self.kth[qi[last]] = score[last]
        self.qi, self.vec, self.score = qi[keep], vec[keep], score[keep]


def _pack(values: np.ndarray) -> bytes:
    import zstandard

    return zstandard.ZstdCompressor(1).compress(np.ascontiguousarray(values).tobytes())


def _unpack(blob: bytes, kind: str, *shape: int) -> np.ndarray:
    import zstandard

    raw = zstandard.ZstdDecompressor().decompress(blob)
    return np.frombuffer(raw, kind).reshape(shape) if raw else np.zeros([max(s, 0) for s in shape], kind)


FILE = "block long, dims int, n int, ids binary, low binary, step binary, high binary, cells binary, exact binary"
ASKED = "qblock long, dims int, n int, ids binary, q binary"


def _number() -> int:
    return uuid.uuid4().int >> 65


def _blocks(batches, size: int):
    """(vec_ids, integers) of up to ``size`` usable rows of one length."""
    held: dict[int, list] = {}
    for batch in batches:
        for s in range(0, batch.num_rows, size):
            for ids, v in integers(batch.slice(s, size)):
                own = held.setdefault(v.shape[1], [])
                own.append((ids, v))
                if sum(len(i) for i, _ in own) >= size:
                    yield tuple(map(np.concatenate, zip(*held.pop(v.shape[1]))))
    for own in held.values():
        yield tuple(map(np.concatenate, zip(*own)))


def approximate(vectors: DataFrame, bits: int = BITS, rows: int = ROWS) -> DataFrame:
    """The approximation file of ``vectors`` (vec_id, embedding), stored."""

    @trimmed
    def run(batches):
        for ids, v in _blocks(batches, rows):
            low, high = (v.min(0), v.max(0)) if v.shape[1] else (np.zeros(0), np.zeros(0))
            step = np.maximum(np.floor((high - low) / (1 << bits)) + 1, 1)
            cells = np.floor((v - low) / step).astype(np.uint8)
            row = {"block": _number(), "dims": v.shape[1], "n": len(v), "ids": _pack(ids.astype(np.int64)), "low": _pack(low), "step": _pack(step), "high": _pack(high),
                   "cells": _pack(cells), "exact": _pack(v)}
            yield pa.RecordBatch.from_pydict({k: pa.array([x], pa.int32() if k in ("dims", "n") else None) for k, x in row.items()})

    return scratch.store(vectors.mapInArrow(run, FILE), "va")


def _question_blocks(queries: DataFrame, size: int) -> DataFrame:
    @trimmed
    def run(batches):
        for ids, q in _blocks(batches, size):
            for s in range(0, len(ids), size):
                i, x = ids[s:s + size], q[s:s + size]
                yield pa.RecordBatch.from_pydict({"qblock": pa.array([_number()]), "dims": pa.array([x.shape[1]], pa.int32()), "n": pa.array([len(i)], pa.int32()),
                                                  "ids": [_pack(i.astype(np.int64))], "q": [_pack(x)]})

    return scratch.store(queries.mapInArrow(run, ASKED), "asked")


class Bounds:
    """One query block in one task: the k best lower bounds of each query, and what may still beat them."""

    def __init__(self, row: dict, k: int):
        self.qblock, self.k = row["qblock"], k
        self.ids = _unpack(row["ids"], "<i8", row["n"])
        self.q = _unpack(row["q"], "<f8", row["n"], row["dims"])
        self.size = np.abs(self.q)
        self.best = np.full((row["n"], k), -np.inf)  # ascending
        self.kept: dict[int, list] = {}

    def scan(self, block: int, ids: np.ndarray, floor: np.ndarray, ceil: np.ndarray) -> None:
        middle, half = (floor + ceil) / 2, (ceil - floor) / 2
        for s in range(0, len(ids), TILE):
            at, room = self.q @ middle[s:s + TILE].T, self.size @ half[s:s + TILE].T
            if at.size and max(np.abs(at).max(), room.max()) >= 2 ** 51:  # beyond exact doubles
                room += (np.abs(at) + room) * 1e-12
            own = self.ids[:, None] == ids[None, s:s + TILE]
            lower = np.where(own, -np.inf, at - room)
            merged = np.concatenate([self.best, lower], 1)
            self.best = np.sort(np.partition(merged, merged.shape[1] - self.k, 1)[:, -self.k:], 1)
            upper = np.where(own, -np.inf, at + room)
            qi, ri = np.nonzero((upper >= self.best[:, :1]) & ~own)
            if len(qi):
                self.kept.setdefault(block, []).append((qi.astype(np.int32), (s + ri).astype(np.int32), upper[qi, ri]))

    def survivors(self):
        """(block, query places, rows, upper bounds) once all of the task's blocks are seen."""
        for block, parts in self.kept.items():
            qi, ri, upper = (np.concatenate(x) for x in zip(*parts))
            go = upper >= self.best[qi, 0]
            if go.any():
                yield block, qi[go], ri[go], upper[go]


FOUND = "kind int, block long, qblock long, dims int, n int, qi binary, ri binary, upper binary, ids binary, q binary"


def _scan(cells: DataFrame, asked: DataFrame, k: int, parts: int) -> DataFrame:
    """Bounds on a grid of vector shards and query groups.  Rows of kind 0: the k best lower
    bounds of a query block in one shard; kind 1: survivors of one block, with their queries."""
    groups = max(1, -(-asked.count() // GROUP))
    deal = lambda c, n: F.pmod(F.xxhash64(c), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    none = F.lit(None).cast("binary")
    left = cells.select(deal("block", parts).alias("shard"), every(groups).alias("grp"), F.lit(1).alias("kind"), F.col("block"), "dims", "n", "ids", F.col("low").alias("a"), F.col("step").alias("b"), F.col("high").alias("c"), F.col("cells").alias("d"))
    right = asked.select(every(parts).alias("shard"), deal("qblock", groups).alias("grp"), F.lit(0).alias("kind"), F.col("qblock").alias("block"), "dims", "n", "ids", F.col("q").alias("a"), none.alias("b"), none.alias("c"), none.alias("d"))
    dealt = left.unionByName(right).repartition(max(parts, min(parts * groups, 4096)), "shard", "grp").sortWithinPartitions("shard", "grp", "kind")

    @trimmed
    def run(batches):
        held, at = [], None

        def done():
            for b in held:
                n, dims = b.q.shape
                base = {"qblock": b.qblock, "dims": dims, "n": n}
                yield base | {"kind": 0, "upper": _pack(b.best)}
                for block, qi, ri, upper in b.survivors():
                    used, place = np.unique(qi, return_inverse=True)
                    yield base | {"kind": 1, "block": block, "n": len(used), "qi": _pack(place.astype(np.int32)), "ri": _pack(ri), "upper": _pack(np.concatenate([upper, used.astype(float)])),
                                  "ids": _pack(b.ids[used]), "q": _pack(b.q[used])}

        def rows():
            nonlocal held, at
            for batch in batches:
                for r in batch.to_pylist():
                    if (r["shard"], r["grp"]) != at:
                        yield from done()
                        held, at = [], (r["shard"], r["grp"])
                    if r["kind"] == 0:
                        held.append(Bounds({"qblock": r["block"], "ids": r["ids"], "q": r["a"], "n": r["n"], "dims": r["dims"]}, k))
                        continue
                    n, dims = r["n"], r["dims"]
                    ids = _unpack(r["ids"], "<i8", n)
                    low, step, high = (_unpack(r[x], "<f8", dims) for x in "abc")
                    floor = low + _unpack(r["d"], "u1", n, dims) * step
                    ceil = np.minimum(floor + step - 1, high)
                    for b in held:
                        if b.q.shape[1] == dims:
                            b.scan(r["block"], ids, floor, ceil)
            yield from done()

        for row in rows():
            yield pa.RecordBatch.from_pylist([row], schema=FOUND_ARROW)

    return dealt.mapInArrow(run, FOUND)


FOUND_ARROW = pa.schema([("kind", pa.int32()), ("block", pa.int64()), ("qblock", pa.int64()), ("dims", pa.int32()), ("n", pa.int32()),
                         *[(c, pa.binary()) for c in ("qi", "ri", "upper", "ids", "q")]])


def _limits(found: DataFrame, k: int, parts: int) -> DataFrame:
    """(qblock, tau): each query's k-th best lower bound over all shards."""

    @trimmed
    def run(batches):
        best, of = None, None
        for batch in batches:
            for r in batch.to_pylist():
                mine = _unpack(r["upper"], "<f8", r["n"], k)
                if r["qblock"] != of:
                    if best is not None:
                        yield pa.RecordBatch.from_pydict({"qblock": pa.array([of]), "tau": [_pack(best[:, 0])]})
                    best, of = mine, r["qblock"]
                else:
                    best = np.sort(np.concatenate([best, mine], 1), 1)[:, -k:]
        if best is not None:
            yield pa.RecordBatch.from_pydict({"qblock": pa.array([of]), "tau": [_pack(best[:, 0])]})

    return found.where("kind = 0").select("qblock", "n", "upper").repartition(parts, "qblock").sortWithinPartitions("qblock").mapInArrow(run, "qblock long, tau binary")


def _read_exact(file: DataFrame, found: DataFrame, tau: DataFrame, k: int, parts: int) -> DataFrame:
    """(query_id, vec_id, score, reads): the k best of each block's survivors; ``reads`` on one row a block and query block."""
    none = lambda c: F.lit(None).cast(c)
    exact = file.select("block", F.lit(0).alias("kind"), "dims", "n", none("binary").alias("qi"), none("binary").alias("ri"), none("binary").alias("upper"), "ids", F.col("exact").alias("q"), none("binary").alias("tau"))
    lists = found.where("kind = 1").join(tau, "qblock").select("block", F.lit(1).alias("kind"), "dims", "n", "qi", "ri", "upper", "ids", "q", "tau")
    beside = exact.join(lists.select("block").distinct(), "block", "left_semi").unionByName(lists).repartition(parts, "block").sortWithinPartitions("block", "kind")

    @trimmed
    def run(batches):
        ids = v = None
        for batch in batches:
            for r in batch.to_pylist():
                if r["kind"] == 0:
                    ids, v = _unpack(r["ids"], "<i8", r["n"]), _unpack(r["q"], "<f8", r["n"], r["dims"])
                    continue
                n = r["n"]
                qi, ri = _unpack(r["qi"], "<i4", -1), _unpack(r["ri"], "<i4", -1)
                both = _unpack(r["upper"], "<f8", -1)
                upper, used = both[:len(qi)], both[len(qi):].astype(np.int64)
                limit = _unpack(r["tau"], "<f8", -1)[used]
                best = Best(_unpack(r["ids"], "<i8", n), _unpack(r["q"], "<f8", n, r["dims"]), k)
                order = np.lexsort((-upper, qi))
                qi, ri, upper = qi[order], ri[order], upper[order]
                rank = np.arange(len(qi)) - np.searchsorted(qi, qi, "left")
                reads = 0
                for s in range(0, int(rank.max(initial=-1)) + 1, k):  # k more of each query at a time, in bound order
                    go = (rank >= s) & (rank < s + k) & (upper >= np.maximum(limit, best.kth)[qi])
                    if not go.any():
                        break
                    reads += int(go.sum())
                    best.add(qi[go], ids[ri[go]], exact_products(best.q[qi[go]], v[ri[go]]))
                if len(best.qi):
                    count = np.zeros(len(best.qi), np.int64)
                    count[0] = reads
                    yield pa.RecordBatch.from_arrays([pa.array(best.ids[best.qi]), pa.array(best.vec), pa.array(best.score), pa.array(count)], ["query_id", "vec_id", "score", "reads"])

    return beside.mapInArrow(run, "query_id long, vec_id long, score long, reads long")


def exact_products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    parts = [exact(a[s:s + (1 << 16)], b[s:s + (1 << 16)]) for s in range(0, len(a), 1 << 16)]
    return np.concatenate(parts) if parts else np.zeros(0, np.int64)


def survivors(vectors: DataFrame, queries: DataFrame, k: int = 5, bits: int = BITS, block: int = QUERY_BLOCK, rows: int = ROWS) -> DataFrame:
    """(query_id, vec_id, score, reads) before the last ranking; ``reads`` sums to the exact vectors read."""
    pick = lambda df: df.select(df["vec_id"].cast("long").alias("vec_id"), df["embedding"].alias("embedding"))
    parts = scratch.shuffle_parts(vectors.sparkSession)
    file = approximate(pick(vectors), bits, rows)
    asked = _question_blocks(pick(queries).distinct(), block)
    cells = file.drop("exact")
    found = scratch.store(_scan(cells, asked, k, parts), "bounds")
    tau = scratch.store(_limits(found, k, parts), "limits")
    return _read_exact(file, found, tau, k, parts)


def search(vectors: DataFrame, queries: DataFrame, k: int = 5, bits: int = BITS, block: int = QUERY_BLOCK, rows: int = ROWS) -> DataFrame:
    """(query_id, rank, vec_id, score): the exact k best of ``vectors`` for each row of ``queries``.

    Both have ``vec_id`` and ``embedding``.  ``block`` bounds the queries of one query block, ``rows`` the vectors of one block of the file.
    """
    found = survivors(vectors, queries, k, bits, block, rows)
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.select("query_id", rank.alias("rank"), "vec_id", "score").where(F.col("rank") <= k)


ORACLE = """
with v as (select vec_id, list_transform(embedding, lambda x: floor(256 * x::double)::bigint) as e from embeddings
           where vec_id is not null and embedding is not null
             and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (select q.vec_id as query_id, c.vec_id, list_sum(list_transform(range(1, len(q.e) + 1), lambda i: q.e[i] * c.e[i]))::bigint as score
      from v q join v c on q.vec_id % 50 = 0 and q.vec_id <> c.vec_id and len(q.e) = len(c.e)),
r as (select query_id, row_number() over (partition by query_id order by score desc, vec_id)::int as rank, vec_id, score from s)
select query_id, rank, vec_id, score from r where rank <= 5"""
