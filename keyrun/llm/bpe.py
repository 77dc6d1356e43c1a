"""Byte-level BPE by a segment tree over byte positions.

A piece (one match of the splitting pattern) starts as its single bytes.  Each
leaf of the tree holds the rank of the pair that starts at that byte, each inner
node the smallest rank below it, leftmost on ties.  A merge reads the root,
joins the pair, and updates the two leaves whose pairs changed: logarithmic
point updates on the live neighbours.  Short pieces run through one tree per
row of a numpy block, so many pieces advance by one merge together; long pieces
use the scalar tree.  Pieces recur, so results are kept in a bounded cache.

Defined results: a null text is the empty text; a null or repeated ``doc_id``
gives a row of its own; very long pieces cost O(n log n).
"""

from __future__ import annotations

import base64
import functools
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

NONE = np.int64(1) << 40
CACHE = 400_000
SHIFT = 20


@functools.lru_cache(maxsize=2)
def vocabulary(path: str) -> tuple[dict[bytes, int], list[bytes]]:
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    words = [b""] * (max(ranks.values()) + 1)
    for w, r in ranks.items():
        words[r] = w
    return ranks, words


class Encoder:
    """Encodes pieces by the ranks of a vocabulary file."""

    def __init__(self, path: str):
        self.ranks, self.words = vocabulary(path)
        pairs = {}
        for w, r in self.ranks.items():
            for cut in range(1, len(w)):
                a, b = self.ranks.get(w[:cut]), self.ranks.get(w[cut:])
                if a is not None and b is not None:
                    pairs[a << SHIFT | b] = r
        self.pairs = pairs
        self.keys = np.array(sorted(pairs), np.int64)
        self.vals = np.array([pairs[k] for k in sorted(pairs)], np.int64)
        self.byte_id = np.array([self.ranks[bytes([b])] for b in range(256)], np.int64)

    def pair_rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = a << SHIFT | b
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where((self.keys[at] == key) & (b >= 0) & (a >= 0), self.vals[at], NONE)

    def long_piece(self, piece: bytes) -> list[int]:
        """One piece, one scalar tree."""
        n = len(piece)
        size = 1 << max(n - 1, 1).bit_length()
        ids = self.byte_id[np.frombuffer(piece, np.uint8)].tolist()
        nxt, prv = list(range(1, n + 1)), list(range(-1, n - 1))
        none, pairs = int(NONE), self.pairs
        tree = [none] * (2 * size)
        for i in range(n - 1):
            tree[size + i] = pairs.get(ids[i] << SHIFT | ids[i + 1], none)
        for k in range(size - 1, 0, -1):
            tree[k] = min(tree[2 * k], tree[2 * k + 1])

        def put(i: int, value: int) -> None:
            k = size + i
            tree[k] = value
            while k > 1:
                k >>= 1
                low = min(tree[2 * k], tree[2 * k + 1])
                if tree[k] == low:
                    break
                tree[k] = low

        while tree[1] != none:
            k = 1
            while k < size:
                k = 2 * k + (tree[2 * k] != tree[k])
            i = k - size
            j = nxt[i]
            ids[i], ids[j] = tree[1], -1
            after = nxt[i] = nxt[j]
            if after < n:
                prv[after] = i
            put(j, none)
            put(i, pairs.get(ids[i] << SHIFT | ids[after], none) if after < n else none)
            if prv[i] >= 0:
                put(prv[i], pairs.get(ids[prv[i]] << SHIFT | ids[i], none))
        return [t for t in ids if t >= 0]

    def block(self, pieces: list[bytes], size: int) -> list[bytes]:
        """Pieces of at most ``size`` bytes (a power of two), one tree a row; returns ids as little-endian bytes."""
        m = len(pieces)
        lens = np.fromiter(map(len, pieces), np.int64, m)
        raw = np.frombuffer(b"".join(p.ljust(size, b"\0") for p in pieces), np.uint8).reshape(m, size)
        col = np.arange(size)
        ids = np.where(col < lens[:, None], self.byte_id[raw], -1)
        pad = np.full((m, 1), -1)
        nxt = np.broadcast_to(col + 1, (m, size)).copy()
        prv = np.broadcast_to(col - 1, (m, size)).copy()
        tree = np.full((m, 2 * size), NONE)
        tree[:, size:] = self.pair_rank(ids, np.hstack([ids[:, 1:], pad]))
        half = size
        while half > 1:
            level = tree[:, half:2 * half]
            tree[:, half // 2:half] = np.minimum(level[:, ::2], level[:, 1::2])
            half //= 2

        def put(r, i, value):
            k = size + i
            tree[r, k] = value
            while k[0] > 1:
                k = k >> 1
                tree[r, k] = np.minimum(tree[r, 2 * k], tree[r, 2 * k + 1])

        live = np.flatnonzero(tree[:, 1] != NONE)
        while len(live):
            best = tree[live, 1]
            k = np.ones(len(live), np.int64)
            while k[0] < size:
                k = 2 * k + (tree[live, 2 * k] != best)
            i = k - size
            j = nxt[live, i]
            ids[live, i] = best
            ids[live, j] = -1
            after = nxt[live, j]
            nxt[live, i] = after
            inside = after < size
            prv[live[inside], after[inside]] = i[inside]
            put(live, j, NONE)
            right = np.where(inside, ids[live, np.minimum(after, size - 1)], -1)
            put(live, i, self.pair_rank(best, right))
            before = prv[live, i]
            has = before >= 0
            if has.any():
                r, b = live[has], before[has]
                put(r, b, self.pair_rank(ids[r, b], best[has]))
            live = live[tree[live, 1] != NONE]
        flat = ids[ids >= 0].astype("<u4").tobytes()
        ends = np.concatenate([[0], np.cumsum((ids >= 0).sum(1))]) * 4
        ends = ends.tolist()
        return [flat[a:b] for a, b in zip(ends, ends[1:])]

    def pieces(self, found: list[bytes]) -> dict[bytes, bytes]:
        """Ids of each distinct piece as little-endian unsigned 32-bit integers."""
        out: dict[bytes, bytes] = {}
        classes: dict[int, list[bytes]] = {}
        for p in found:
            whole = self.ranks.get(p)
            if whole is not None:
                out[p] = whole.to_bytes(4, "little")
            elif len(p) <= 64:
                classes.setdefault(1 << (len(p) - 1).bit_length(), []).append(p)
            else:
                out[p] = np.array(self.long_piece(p), "<u4").tobytes()
        for size, group in classes.items():
            for k in range(0, len(group), 4096):
                part = group[k:k + 4096]
                out.update(zip(part, self.block(part, size)))
        return out


class TextCodec:
    """Whole texts to ids and back, with a bounded cache of pieces."""

    def __init__(self, path: str, pattern: str):
        import regex

        self.encoder, self.find = Encoder(path), regex.compile(pattern).findall
        self.cache: dict[str, bytes] = {}

    def encode(self, texts: list[str]) -> list[bytes]:
        split = [self.find(t) for t in texts]
        new = set().union(*split).difference(self.cache) if split else set()
        if new:
            if len(self.cache) > CACHE:
                self.cache.clear()
                new = set().union(*split)
            names = list(new)
            raw = [p.encode() for p in names]
            got = self.encoder.pieces(raw)
            self.cache.update(zip(names, map(got.__getitem__, raw)))
        ids = self.cache.__getitem__
        return [b"".join(map(ids, pieces)) for pieces in split]

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.encoder.words.__getitem__, np.frombuffer(ids, "<u4").tolist()))


def trimmed(run):
    """``run`` over batches; gives freed memory back when its task ends, since workers stay alive between tasks."""

    @functools.wraps(run)
    def held(batches):
        import ctypes

        yield from run(batches)
        pa.default_memory_pool().release_unused()
        if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
            libc.malloc_trim(0)

    return held


def _slices(batches: Iterator[pa.RecordBatch], limit: int = 1 << 22) -> Iterator[tuple[pa.Array, list[str]]]:
    """(ids, texts) of about ``limit`` characters at a time."""
    for batch in batches:
        ids, texts = batch.column(0), [t or "" for t in batch.column(1).to_pylist()]
        at = size = 0
        for k, t in enumerate(texts):
            size += len(t)
            if size >= limit or k + 1 == len(texts):
                yield ids.slice(at, k + 1 - at), texts[at:k + 1]
                at, size = k + 1, 0


def encode_documents(docs: DataFrame, path: str, pattern: str, with_ids: bool = True) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256[, ids]): every text encoded, then its ids decoded."""

    @trimmed
    def run(batches):
        codec = TextCodec(path, pattern)
        for ids, texts in _slices(batches):
            coded = codec.encode(texts)
            cols = [ids, pa.array([len(c) // 4 for c in coded], pa.int64()),
                    pa.array([hashlib.sha256(c).hexdigest() for c in coded]),
                    pa.array([hashlib.sha256(codec.decode(c)).hexdigest() for c in coded])]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            if with_ids:
                cols.append(pa.array([np.frombuffer(c, "<u4").astype(np.int64) for c in coded], pa.list_(pa.int64())))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(cols, names)

    kind = dict(docs.select(docs["doc_id"]).dtypes)["doc_id"]
    schema = f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<long>" * with_ids
    return docs.select(docs["doc_id"], docs["text"]).mapInArrow(run, schema)


def decode_documents(encoded: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, text) from (doc_id, ids); ids that are no UTF-8 text decode with replacement characters."""

    def run(batches):
        codec = TextCodec(path, pattern)
        for batch in batches:
            rows = [np.array(v or [], "<u4").tobytes() for v in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([codec.decode(r).decode("utf-8", "replace") for r in rows])], ["doc_id", "text"])

    kind = dict(encoded.select(encoded["doc_id"]).dtypes)["doc_id"]
    return encoded.select(encoded["doc_id"], encoded["ids"]).mapInArrow(run, f"doc_id {kind}, text string")
