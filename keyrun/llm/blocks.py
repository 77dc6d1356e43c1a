"""Packed text blocks and sorted-run codecs shared by the substring operators.

A block is one row holding many whole documents: ids, byte lengths and the
compressed bytes.  Blocks are written once to scratch; later passes address
documents by (block, place), which stays true across retries.
"""

from __future__ import annotations

import uuid
from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .bpe import trimmed

BLOCK_BYTES = 3 << 20
MULT = np.uint64(0x9E3779B97F4A7C15)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


BYTE_VALUES = mix(np.arange(1, 257, dtype=np.uint64) * MULT)
BASE = 0xD1342543DE82EF95
INVERSE = pow(BASE, -1, 1 << 64)
_POWERS: dict[int, np.ndarray] = {}


def power_table(base: int, n: int) -> np.ndarray:
    """Powers of an odd base modulo 2^64, grown on demand."""
    have = _POWERS.get(base)
    if have is None or len(have) < n:
        have = _POWERS[base] = powers(base, max(n, BLOCK_BYTES + 1024))
    return have[:n]


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """S with S[b] - S[a] = sum of value * BASE^place over bytes a..b-1."""
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(BYTE_VALUES[data] * power_table(BASE, len(data)), out=out[1:])
    return out


def put_sorted(values: np.ndarray) -> bytes:
    """Sorted unsigned 64-bit integers as compressed byte planes of their gaps."""
    import zstandard

    gaps = np.diff(values, prepend=np.uint64(0)).astype("<u8")
    width = max(1, (int(gaps.max()).bit_length() + 7) // 8) if len(gaps) else 1
    rows = gaps.view(np.uint8).reshape(-1, 8)[:, :width]
    return bytes([width]) + zstandard.ZstdCompressor(1).compress(np.ascontiguousarray(rows.T).tobytes())


def get_sorted(blob: bytes) -> np.ndarray:
    import zstandard

    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob[1:]), np.uint8)
    rows = np.zeros((len(raw) // blob[0], 8), np.uint8)
    rows[:, :blob[0]] = raw.reshape(blob[0], -1).T
    return np.cumsum(rows.view("<u8").ravel(), dtype=np.uint64)


def put(values: np.ndarray) -> bytes:
    """Any unsigned 64-bit integers, in order, as compressed byte planes."""
    import zstandard

    v = np.asarray(values).astype("<u8")
    width = max(1, (int(v.max()).bit_length() + 7) // 8) if len(v) else 1
    return bytes([width]) + zstandard.ZstdCompressor(1).compress(np.ascontiguousarray(v.view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes())


def get(blob: bytes) -> np.ndarray:
    import zstandard

    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob[1:]), np.uint8)
    rows = np.zeros((len(raw) // blob[0], 8), np.uint8)
    rows[:, :blob[0]] = raw.reshape(blob[0], -1).T
    return rows.view("<u8").ravel()


SCHEMA = "block long, ids array<long>, lens array<long>, n_bytes long, data binary"


def pack_blocks(docs: DataFrame, edges: list[int] | None = None) -> DataFrame:
    """Whole documents in blocks of about 3 MB; (doc_id long, text) in, ``SCHEMA`` out.

    With ``edges`` a block holds ids of one stretch only, ``batch`` of them: below the first
    edge (null ids too), from the first edge on, and so forth."""

    @trimmed
    def run(batches):
        import zstandard

        def row(which):
            ids, texts, _ = held.pop(which)
            raw = b"".join(texts)
            cols = [pa.array([uuid.uuid4().int >> 65], pa.int64()), pa.array([ids], pa.list_(pa.int64())),
                    pa.array([[len(t) for t in texts]], pa.list_(pa.int64())), pa.array([len(raw)], pa.int64()),
                    pa.array([zstandard.ZstdCompressor(3).compress(raw)], pa.binary())]
            names = ["block", "ids", "lens", "n_bytes", "data"]
            if edges is not None:
                cols, names = [*cols, pa.array([which], pa.int32())], [*names, "batch"]
            return pa.RecordBatch.from_arrays(cols, names)

        held: dict[int, list] = {}
        for batch in batches:
            for i, t in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist()):
                which = bisect_right(edges, i) if edges and i is not None else 0
                own = held.setdefault(which, [[], [], 0])
                own[0].append(i)
                own[1].append(t or b"")
                own[2] += len(own[1][-1])
                if own[2] >= BLOCK_BYTES or len(own[0]) >= 50_000:
                    yield row(which)
        for which in list(held):
            yield row(which)

    return docs.select(docs["doc_id"].cast("long"), docs["text"]).mapInArrow(run, SCHEMA + (", batch int" if edges is not None else ""))


def unpack(data: bytes) -> np.ndarray:
    import zstandard

    return np.frombuffer(zstandard.ZstdDecompressor().decompress(data), np.uint8)
