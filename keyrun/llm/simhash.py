"""SimHash near-duplicate detection by bit-sliced comparison.

Fingerprints that share enough bit blocks meet in a bucket (pigeonhole: within
radius r of 64 bits cut into r + 2 blocks, two whole blocks agree).  Inside a
bucket fingerprints lie in vertical bit planes; a query adds its differing
planes to carry-save counters that hold many distances at once, and a block of
lanes is left as soon as all its counters exceed the radius.  A bucket too large
for one task is split again on the bits that are left, so no candidate is
dropped.  Each bucket emits a spanning forest of its links; components follow by
alternating star contractions over stored tables.

Defined results: a null text is empty, whose fingerprint is zero and links like
any other; null ``doc_id`` rows keep a row each and give no id to a component
unless it has no other; repeated rows give repeated rows; ties cannot occur.
"""

from __future__ import annotations

from itertools import chain, combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import scratch
from .bpe import _slices, trimmed

BUCKET = 4096
ONES = np.uint64(0xFFFFFFFFFFFFFFFF)


def word_list(text: str) -> list[bytes]:
    """Words of the text with A-Z lower-cased; bytes.split cuts at exactly the six ASCII blanks."""
    return text.encode().lower().split()


def shingle_hashes(text: str, n: int) -> np.ndarray:
    import xxhash

    words = word_list(text)
    if not words:
        return np.zeros(0, np.uint64)
    grams = map(b" ".join, zip(*[words[k:] for k in range(n)])) if len(words) >= n else [b" ".join(words)]
    digest = xxhash.xxh64_intdigest
    return np.array([digest(g, 42) for g in grams], np.uint64)


def majority(hashes: list[np.ndarray]) -> np.ndarray:
    """One fingerprint a document: a bit is set if over half its hashes set it."""
    lens = np.array([len(h) for h in hashes])
    out = np.zeros((len(hashes), 64), bool)
    used = np.flatnonzero(lens)
    if len(used):
        bits = np.unpackbits(np.concatenate([hashes[i] for i in used]).astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        sums = np.add.reduceat(bits, np.concatenate([[0], np.cumsum(lens[used])[:-1]]), axis=0, dtype=np.int32)
        out[used] = sums * 2 > lens[used][:, None]
    return np.packbits(out, axis=1, bitorder="little").view("<u8").ravel()


def fingerprints(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """(doc_id, fp) with the 64-bit fingerprint as a signed long."""

    @trimmed
    def run(batches):
        for ids, texts in _slices(batches, 1 << 20):
            fps = majority([shingle_hashes(t, shingle) for t in texts])
            yield pa.RecordBatch.from_arrays([ids, pa.array(fps.view(np.int64))], ["doc_id", "fp"])

    kind = dict(docs.select(docs["doc_id"]).dtypes)["doc_id"]
    return docs.select(docs["doc_id"], docs["text"]).mapInArrow(run, f"doc_id {kind}, fp long")


# ---- bit-sliced comparison -------------------------------------------------

def planes(fps: np.ndarray) -> np.ndarray:
    """(64, lanes / 64) words: plane p holds bit p of every fingerprint."""
    pad = np.zeros(-len(fps) % 64, np.uint64)
    bits = np.unpackbits(np.concatenate([fps, pad]).astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    return np.packbits(np.ascontiguousarray(bits.T), axis=1, bitorder="little").view("<u8")


def _count(planes_of, shape, radius: int, bits: int = 64) -> tuple[np.ndarray, np.ndarray]:
    """Carry-save counters over all difference planes; returns (live query rows, lanes that exceed)."""
    width = max(1, int(radius + 1).bit_length())
    start = (1 << width) - (radius + 1)  # a counter that starts here overflows at radius + 1
    rows = np.arange(shape[0])
    count = [np.full(shape, ONES if start >> b & 1 else 0, np.uint64) for b in range(width)]
    over = np.zeros(shape, np.uint64)
    for p in range(bits):
        carry = planes_of(p, rows)
        for b in range(width):
            count[b], carry = count[b] ^ carry, count[b] & carry
        over |= carry
        if p % 8 == 7:
            live = np.flatnonzero((over != ONES).any(1))
            if len(live) < len(rows):
                rows, over, count = rows[live], over[live], [c[live] for c in count]
            if not len(rows):
                break
    return rows, over


def close_pairs(fps: np.ndarray, radius: int, tile: int = 256):
    """Yields (i, j) arrays, i < j, of all fingerprints within the radius."""
    table, n = planes(fps), len(fps)
    for s in range(0, n, tile):
        q = fps[s:s + tile]
        first = s // 64
        part = table[:, first:]

        def differ(p, rows, q=q, part=part):
            mask = np.where(q[rows] >> np.uint64(p) & np.uint64(1), ONES, np.uint64(0))
            return part[p][None, :] ^ mask[:, None]

        rows, over = _count(differ, (len(q), part.shape[1]), radius)
        if len(rows):
            hit = np.unpackbits(np.ascontiguousarray(~over).astype("<u8").view(np.uint8), axis=1, bitorder="little")
            r, lane = np.nonzero(hit)
            i, j = s + rows[r], first * 64 + lane
            ok = (i < j) & (j < n)
            yield i[ok], j[ok]


def close_lanes(a: np.ndarray, b: np.ndarray, radius: int) -> np.ndarray:
    """Which lanes of two fingerprint columns lie within the radius."""
    if not len(a):
        return np.zeros(0, bool)
    out = []
    for s in range(0, len(a), 1 << 16):
        table = planes(a[s:s + (1 << 16)] ^ b[s:s + (1 << 16)])
        blocks = np.pad(table, ((0, 0), (0, -table.shape[1] % 4))).reshape(64, -1, 4)
        rows, over = _count(lambda p, r: blocks[p][r], blocks.shape[1:], radius)
        full = np.full(blocks.shape[1:], ONES)
        full[rows] = over
        out.append(~np.unpackbits(full.astype("<u8").view(np.uint8).ravel(), bitorder="little")[:len(a[s:s + (1 << 16)])].astype(bool))
    return np.concatenate(out)


def forest(n: int, pairs) -> np.ndarray:
    """Smallest reachable index of each of n items."""
    lab = np.arange(n)
    for i, j in pairs:
        while True:
            a, b = lab[i], lab[j]
            low, high = np.minimum(a, b), np.maximum(a, b)
            if (low == high).all():
                break
            np.minimum.at(lab, high, low)
            lab = lab[lab]
            while (lab != lab[lab]).any():
                lab = lab[lab]
    return lab


# ---- candidates ------------------------------------------------------------

def block_masks(radius: int, agree: int = 2) -> list[int]:
    """Bit masks of which every pair within the radius shares one wholly."""
    n = radius + agree
    edges = [64 * k // n for k in range(n + 1)]
    whole = [((1 << (b - a)) - 1) << a for a, b in zip(edges, edges[1:])]
    return [sum(c) for c in combinations(whole, agree)]


def _split_mask(mask: int, radius: int) -> list[int]:
    """``mask`` plus one of radius + 1 blocks of the bits outside it."""
    free = [b for b in range(64) if not mask >> b & 1]
    n = radius + 1
    cuts = [len(free) * k // n for k in range(n + 1)]
    return [mask | sum(1 << b for b in free[a:z]) for a, z in zip(cuts, cuts[1:])]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _bucket_links(radius: int, last: bool):
    def run(batches):
        tail = np.zeros((3, 0), np.int64)
        passing = None

        def links(mask, key, fp, final):
            """Consumes whole buckets; returns (links, deferred rows, what is left)."""
            nonlocal passing
            if not len(fp):
                return [], [], np.zeros((3, 0), np.int64)
            cut = np.flatnonzero((mask[1:] != mask[:-1]) | (key[1:] != key[:-1])) + 1
            starts, ends = np.concatenate([[0], cut]), np.concatenate([cut, [len(fp)]])
            keep = len(fp) if final else int(starts[-1])
            out, deferred = [], []
            size = ends - starts
            small = np.repeat(size <= 16, size)
            group = np.repeat(np.arange(len(size)), size)
            for d in range(1, 16):
                i = np.flatnonzero((group[d:] == group[:-d]) & small[d:])
                i = i[i + d < keep]
                if not len(i):
                    break
                near = i[close_lanes(fp[i].view(np.uint64), fp[i + d].view(np.uint64), radius)]
                out.append((fp[near], fp[near + d]))
            for s, e in zip(starts[size > 16], ends[size > 16]):
                if e > keep:
                    continue
                if (e - s > BUCKET or passing == (mask[s], key[s])) and not last:
                    deferred.append((mask[s:e], fp[s:e]))
                    continue
                own = fp[s:e]
                lab = forest(len(own), close_pairs(own.view(np.uint64), radius))
                far = np.flatnonzero(lab != np.arange(len(own)))
                out.append((own[lab[far]], own[far]))
            rest = np.stack([mask[keep:], key[keep:], fp[keep:]])
            if not last and rest.shape[1] > BUCKET:  # one bucket that is already too large: pass it on as it comes
                passing = (rest[0, 0], rest[1, 0])
                deferred.append((rest[0], rest[2]))
                rest = np.zeros((3, 0), np.int64)
            return out, deferred, rest

        def emit(out, deferred):
            if out:
                a, b = (np.concatenate(x) for x in zip(*out))
                if len(a):
                    yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.nulls(len(a), pa.int64())], ["a", "b", "mask"])
            for m, f in deferred:
                yield pa.RecordBatch.from_arrays([pa.array(f), pa.array(f), pa.array(m)], ["a", "b", "mask"])

        for batch in batches:
            cols = [np.concatenate([t, np.asarray(batch.column(k))]) for k, t in enumerate(tail)]
            if passing:  # rows of the bucket that is being passed on
                more = (cols[0] == passing[0]) & (cols[1] == passing[1])
                if more.any():
                    yield from emit([], [(cols[0][more], cols[2][more])])
                    cols = [c[~more] for c in cols]
                else:
                    passing = None
            out, deferred, tail = links(*cols, False)
            yield from emit(out, deferred)
        out, deferred, _ = links(*tail, True)
        yield from emit(out, deferred)

    return run


def link_fingerprints(distinct: DataFrame, radius: int = 3) -> DataFrame:
    """(a, b): links that connect all distinct ``fp`` within the radius."""
    spark = distinct.sparkSession
    parts = scratch.shuffle_parts(spark)
    masks = [_signed(m) for m in block_masks(radius)]
    rows = distinct.select("fp", F.explode(F.array(*[F.lit(m) for m in masks])).alias("mask"))
    found, level = None, 0
    while True:
        keyed = rows.select("mask", F.col("fp").bitwiseAND(F.col("mask")).alias("key"), "fp")
        last = level == 4
        got = scratch.store(
            keyed.repartition(parts, "mask", "key").sortWithinPartitions("mask", "key", "fp")
            .mapInArrow(_bucket_links(radius, last), "a long, b long, mask long"), "links")
        links = got.where("mask is null").select("a", "b")
        found = links if found is None else found.unionByName(links)
        deferred = got.where("mask is not null").select(F.col("a").alias("fp"), "mask")
        masks = [r["mask"] for r in deferred.select("mask").distinct().collect()]  # at most the masks of this level
        if not masks:
            return found.distinct()
        split = F.map_from_arrays(F.array(*[F.lit(m) for m in masks]), F.array(*[
            F.array(*[F.lit(_signed(s)) for s in _split_mask(m & (1 << 64) - 1, radius)]) for m in masks]))
        rows = deferred.select("fp", F.explode(F.element_at(split, F.col("mask"))).alias("mask")).distinct()
        level += 1


# ---- components ------------------------------------------------------------

def components(links: DataFrame, name: str = "cc") -> DataFrame:
    """(node, root): the smallest node each node of ``links`` (a, b) can reach."""
    flat = lambda df, u, v: df.select(F.greatest(u, v).alias("u"), F.least(u, v).alias("v")).where("u <> v").distinct()
    edges = scratch.store(flat(links, F.col("a"), F.col("b")), name)
    mark = None
    while True:
        both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = scratch.store(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"), F.count_if(F.col("v") > F.col("u")).alias("n")), name)
        large = scratch.join_hot(both.where("v > u"), low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = scratch.store(flat(large, F.col("u"), F.col("v")), name)
        least = scratch.store(large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n")), name)
        small = scratch.join_hot(large, least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
        new = scratch.store(flat(small, F.col("u"), F.col("v")), name)
        for old in (edges, low, large, least):
            scratch.drop(old)
        edges = new
        state = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
        if state == mark:
            break
        mark = state
    # Converged: every edge leads from a node to the smallest of its component.
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(
        edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())


def near_duplicates(docs: DataFrame, shingle: int = 3, radius: int = 3) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row of ``docs``."""
    marked = scratch.store(fingerprints(docs, shingle), "fp")
    distinct = scratch.store(marked.groupBy("fp").agg(F.min("doc_id").alias("low"), F.count("*").alias("rows")), "fps")
    tree = components(link_fingerprints(distinct, radius))
    joined = distinct.join(tree, distinct["fp"] == tree["node"], "left").select("fp", "low", "rows", F.coalesce("root", "fp").alias("root"))
    joined = scratch.store(joined, "roots")
    least = scratch.store(joined.groupBy("root").agg(F.min("low").alias("component_id"), F.count("*").alias("n")), "least")
    table = scratch.store(scratch.join_hot(joined, least, "root").select("fp", "component_id", F.col("rows").alias("n")), "named")
    return scratch.join_hot(marked, table, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


# ---- near copies by shingle similarity -------------------------------------

WIDE = 4  # 64-bit words of a wide fingerprint
LOOSE = 64  # of 256 bits: similarity 0.8 differs in about 39, sd 6
SEED = 20_240_607
LOW31 = (1 << 31) - 1
PARITY = 16  # 64-bit words of a parity bitmap
ROOM = 3  # pairs a row of a bucket that gives all of them; beyond, a row has two first links and one row that leaves it open


def parity_bitmap(hashes: np.ndarray) -> bytes:
    """Parities of how many of some distinct hashes fall on each bit, and their number.

    Bits that differ between two bitmaps are at most the hashes that only one set has."""
    odd = np.bincount((hashes >> np.uint64(32)).astype(np.int64) % (64 * PARITY), minlength=64 * PARITY) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes() + len(hashes).to_bytes(8, "little")


def may_be_similar(a: np.ndarray, b: np.ndarray, least: float) -> np.ndarray:
    """False only where two sets, given by rows of ``parity_bitmap`` words, have a Jaccard similarity below ``least``."""
    size, other = a[:, PARITY].astype(np.int64), b[:, PARITY].astype(np.int64)
    apart = np.maximum(np.bitwise_count(a[:, :PARITY] ^ b[:, :PARITY]).sum(1, dtype=np.int64), np.abs(size - other))
    return apart * (1 + least) <= (size + other) * (1 - least + 1e-9)


def wide_fingerprints(docs: DataFrame, shingle: int) -> DataFrame:
    """(doc_id, fp, parity): 256-bit SimHash of the distinct shingles as 32 bytes, and their parity bitmap."""
    from .blocks import mix

    @trimmed
    def run(batches):
        for ids, texts in _slices(batches, 1 << 20):
            h = [np.unique(shingle_hashes(t, shingle)) for t in texts]
            words = [majority([mix(x + np.uint64(k * 0x9E3779B97F4A7C15 & (1 << 64) - 1)) for x in h]) for k in range(WIDE)]
            fp = np.ascontiguousarray(np.stack(words, 1)).astype("<u8")
            yield pa.RecordBatch.from_arrays([ids, pa.array([r.tobytes() for r in fp], pa.binary()), pa.array([parity_bitmap(x) for x in h], pa.binary())], ["doc_id", "fp", "parity"])

    return docs.select(docs["doc_id"].cast("long"), docs["text"]).mapInArrow(run, "doc_id long, fp binary, parity binary")


def table_plan(n: int, miss: float = 0.01, differ: float = 0.1515) -> tuple[int, int]:
    """(bits a key, tables): keys widen with the corpus; tables follow so that a
    pair at similarity 0.8 (each bit differs with chance 0.1515) is missed rarely."""
    width = max(12, int(n).bit_length() - 2)
    return width, int(np.ceil(np.log(miss) / np.log1p(-(1 - differ) ** width)))


def _columns(width: int, tables: int) -> list[np.ndarray]:
    """The bits that make up the key of each table."""
    r = np.random.default_rng(SEED)
    return [r.choice(64 * WIDE, width, replace=False) for _ in range(tables)]


def _masks(width: int, tables: int) -> np.ndarray:
    """The key bits of each table as a row of fingerprint words."""
    bits = np.zeros((tables, 64 * WIDE), bool)
    for t, c in enumerate(_columns(width, tables)):
        bits[t, c] = True
    return np.packbits(bits, axis=1, bitorder="little").view("<u8")


def _first_met(a: np.ndarray, b: np.ndarray, key: np.ndarray, masks: np.ndarray) -> np.ndarray:
    """Which pairs of fingerprints that share ``key`` have equal keys in no table before it."""
    at = np.arange(len(a))
    differ, table = a ^ b, key >> 40
    for t in range(int(table.max(initial=0))):
        new = (table <= t) | (differ & masks[t]).any(1)
        if not new.all():
            at, differ, table = at[new], differ[new], table[new]
    out = np.zeros(len(a), bool)
    out[at] = True
    return out


def _keys(width: int, tables: int):
    """Every row (id, fp, ...) once a table, after its key there."""
    columns = _columns(width, tables)
    weight = (1 << np.arange(width)).astype(np.int64)

    def run(batches):
        for batch in batches:
            fp = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint8).reshape(-1, 8 * WIDE)
            bits = np.unpackbits(fp, axis=1, bitorder="little").astype(np.int64)
            for t, c in enumerate(columns):
                key = bits[:, c] @ weight
                yield pa.RecordBatch.from_arrays([pa.array(np.int64(t) << 40 | key), *batch.columns], ["key", "id", *batch.schema.names[1:]])

    return run


def _distances(a: np.ndarray, b: np.ndarray, tile: int = 512):
    """Yields (first row, distances to all of ``b``) for tiles of rows of ``a``."""
    for s in range(0, len(a), tile):
        d = np.zeros((min(tile, len(a) - s), len(b)), np.uint16)
        for w in range(WIDE):
            d += np.bitwise_count(a[s:s + tile, w][:, None] ^ b[None, :, w])
        yield s, d


def _first_links(fp: np.ndarray, room: int = ROOM):
    """(i, j, whole): all index pairs within the loose radius where they are at
    most ``room`` a row, else each row with its nearest other row and with the
    row closest to the bucket's majority bits."""
    n = len(fp)
    bits = np.unpackbits(np.ascontiguousarray(fp).view(np.uint8).reshape(n, -1), axis=1, bitorder="little")
    middle = np.packbits(bits.sum(0, dtype=np.int64) * 2 > n, bitorder="little").view("<u8")
    hub = int(np.bitwise_count(fp ^ middle).sum(1, dtype=np.int64).argmin())
    few, every, count = [], [], 0
    for s, d in _distances(fp, fp):
        own = np.arange(len(d))
        d[own, s + own] = 64 * WIDE + 1
        near = d.argmin(1)
        i, j = np.concatenate([own, own]), np.concatenate([near, np.full(len(d), hub)])
        ok = d[i, j] <= LOOSE
        few.append((s + i[ok], j[ok]))
        if count <= room * n:
            i, j = np.nonzero(d <= LOOSE)
            ok = s + i < j
            every.append((s + i[ok], j[ok]))
            count += int(ok.sum())
    whole = count <= room * n
    i, j = (np.concatenate(x) for x in zip(*(every if whole else few)))
    return i, j, whole


def _words(column, width: int = WIDE) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), "<u8").reshape(-1, width)


def _wide_pairs(bucket: int, plan: tuple[int, int]):
    """Candidate pairs (a, b) within the loose radius: all of a bucket where they
    are few.  A crowded bucket, or one of more than ``bucket`` rows, gives first
    links only and a row (key, id, open) for each of its rows, which leaves it to ``open_pairs``.
    A pair comes up only in the first table where its keys agree: there it is among
    all pairs of its bucket, or the bucket is open.  A row thus gives ``ROOM`` rows a table at most."""
    masks = _masks(*plan)

    def run(batches):
        tail, seen = None, 0  # rows not yet done; rows of their first bucket that went before them
        for batch in chain(batches, [None]):
            if batch is not None:
                key, ids, fp = np.asarray(batch.column(0)), np.asarray(batch.column(1)), _words(batch.column(2))
                if tail is not None:
                    key, ids, fp = (np.concatenate(x) for x in zip(tail, (key, ids, fp)))
            elif tail is not None:
                key, ids, fp = tail
            else:
                return
            if not len(key):
                continue
            cut = np.flatnonzero(key[1:] != key[:-1]) + 1
            starts, ends = np.concatenate([[0], cut]), np.concatenate([cut, [len(key)]])
            size = ends - starts
            group = np.repeat(np.arange(len(size)), size)
            keep = len(key) if batch is None else int(starts[-1])
            small = size <= 16
            small[0] &= not seen
            pairs, opened, passed = [], [], 0
            for d in range(1, 16):
                i = np.flatnonzero((group[d:] == group[:-d]) & small[group[d:]])
                i = i[i + d < keep]
                if not len(i):
                    break
                near = i[_wide_lanes(fp[i], fp[i + d], LOOSE)]
                pairs.append((near, near + d))
            if pairs:
                i, j = (np.concatenate(x) for x in zip(*pairs))
                crowd = np.bincount(group[i], minlength=len(size)) > ROOM * size
                pairs = [(i[~crowd[group[i]]], j[~crowd[group[i]]])]
                for g in np.flatnonzero(crowd):
                    own = slice(int(starts[g]), int(ends[g]))
                    i, j, _ = _first_links(fp[own])
                    pairs.append((own.start + i, own.start + j))
                    opened.append((key[own], ids[own]))
            for g in np.flatnonzero(~small):
                s, e, before = int(starts[g]), int(ends[g]), 0 if g else seen
                ended = batch is None or g < len(size) - 1
                whole = not before and e - s <= bucket
                while e - s > bucket or ended and s < e:  # memory stays bounded
                    own = slice(s, min(s + bucket, e))
                    i, j, all_of_it = _first_links(fp[own])
                    pairs.append((s + i, s + j))
                    if not (whole and all_of_it):
                        opened.append((key[own], ids[own]))
                    before += own.stop - s
                    s = own.stop
                if not ended:
                    keep, passed = s, before
            if pairs:
                i, j = (np.concatenate(x) for x in zip(*pairs))
                new = _first_met(fp[i], fp[j], key[i], masks)
                a, b = ids[i[new]], ids[j[new]]
                both = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)], 1), axis=0)
                yield pa.RecordBatch.from_arrays([pa.array(both[:, 0]), pa.array(both[:, 1]), pa.array(np.zeros(len(both), bool))], ["a", "b", "open"])
            if opened:
                a, b = (np.concatenate(x) for x in zip(*opened))
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(np.ones(len(a), bool))], ["a", "b", "open"])
            tail, seen = (key[keep:], ids[keep:], fp[keep:]), passed

    return run


def _tile_pairs(width: int, tables: int, least: float):
    """All pairs of a tile within the loose radius whose documents have different
    roots and whose parity bitmaps do not rule the similarity out.  A pair comes up
    only in the first table where its keys agree."""
    masks = _masks(width, tables)

    def run(batches):
        tail = None
        for batch in chain(batches, [None]):
            if batch is not None:
                cols = [np.asarray(batch.column(k)) for k in range(4)] + [batch.column(4).to_numpy(zero_copy_only=False), _words(batch.column(5)), _words(batch.column(6), PARITY + 1)]
                if tail is not None:
                    cols = [np.concatenate(x) for x in zip(tail, cols)]
            elif tail is not None:
                cols = tail
            else:
                return
            key, tile, ids, root, right, fp, parity = cols
            if not len(key):
                continue
            cut = np.flatnonzero((key[1:] != key[:-1]) | (tile[1:] != tile[:-1])) + 1
            edges = np.concatenate([[0], cut, [len(key)] if batch is None else []]).astype(np.int64)
            for s, e in zip(edges, edges[1:]):
                x = s + np.flatnonzero(~right[s:e])
                y = s + np.flatnonzero(right[s:e]) if tile[s] >> 31 != tile[s] & LOW31 else x
                for at, d in _distances(fp[x], fp[y]):
                    i, j = np.nonzero((d <= LOOSE) & (root[x[at:at + len(d)]][:, None] != root[y][None, :]))
                    i, j = x[at + i], y[j]
                    if y is x:
                        i, j = i[i < j], j[i < j]
                    new = _first_met(fp[i], fp[j], key[i], masks)
                    i, j = i[new], j[new]
                    for k in range(0, len(i), 1 << 16):
                        x0, y0 = i[k:k + (1 << 16)], j[k:k + (1 << 16)]
                        ok = may_be_similar(parity[x0], parity[y0], least)
                        a, b = ids[x0[ok]], ids[y0[ok]]
                        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["a", "b"])
            tail = [c[edges[-1]:] for c in cols]

    return run


def open_pairs(marked: DataFrame, distinct: DataFrame, opened: DataFrame, links: DataFrame, plan: tuple[int, int], bucket: int, least: float) -> DataFrame:
    """(a, b): every pair of the buckets whose rows ``opened`` (key, id) lists that is within the
    loose radius, may have similarity ``least`` and is not connected already by verified ``links``.
    A bucket is cut into pieces of about ``bucket`` rows and each two of them meet in a tile of its own."""
    tree = components(links)
    rows = distinct.join(marked.select(F.col("doc_id").alias("low"), "fp", "parity"), ["low", "fp"]).join(opened.select(F.col("id").alias("low")).distinct(), "low", "left_semi")
    rows = rows.join(tree, rows["low"] == tree["node"], "left").select(F.col("low").alias("id"), "fp", "parity", F.coalesce("root", "low").alias("root"))
    sizes = scratch.store(opened.groupBy("key").agg(F.count("*").alias("n")), "sizes").withColumn("size", F.col("n"))
    pieces = F.ceil(F.col("size") / bucket)
    mine = scratch.join_hot(opened, sizes, "key").select("key", "id", "size", F.pmod(F.xxhash64("id"), pieces).alias("piece"))
    tiled = mine.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), pieces - 1))).join(rows, "id").select(
        "key", (F.shiftleft(F.least("piece", "other"), 31) + F.greatest("piece", "other")).alias("tile"), "id", "root",
        (F.col("piece") > F.col("other")).alias("right"), "fp", "parity")
    return (tiled.repartition(scratch.shuffle_parts(distinct.sparkSession), "key", "tile").sortWithinPartitions("key", "tile")
            .mapInArrow(_tile_pairs(*plan, least), "a long, b long"))


def _wide_lanes(a: np.ndarray, b: np.ndarray, radius: int) -> np.ndarray:
    """Bit-sliced over WIDE words: carry-save counters across all planes, blocks abandoned once beyond the radius."""
    if not len(a):
        return np.zeros(0, bool)
    out = []
    for s in range(0, len(a), 1 << 15):
        x = a[s:s + (1 << 15)] ^ b[s:s + (1 << 15)]
        table = np.concatenate([planes(np.ascontiguousarray(x[:, k])) for k in range(x.shape[1])])
        blocks = np.pad(table, ((0, 0), (0, -table.shape[1] % 4))).reshape(len(table), -1, 4)
        rows, over = _count(lambda p, r: blocks[p][r], blocks.shape[1:], radius, len(table))
        full = np.full(blocks.shape[1:], ONES)
        full[rows] = over
        out.append(~np.unpackbits(full.astype("<u8").view(np.uint8).ravel(), bitorder="little")[:len(x)].astype(bool))
    return np.concatenate(out)


def similar_pairs(docs: DataFrame, pairs: DataFrame, shingle: int, least: float) -> DataFrame:
    """Of candidate (a, b) those whose shingle sets have Jaccard similarity ``least`` or more."""
    wanted = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct()
    texts = docs.select(docs["doc_id"].cast("long").alias("id"), docs["text"].alias("text")).join(wanted, "id", "left_semi")

    @trimmed
    def sets(batches):
        for ids, texts in _slices(batches, 1 << 20):
            yield pa.RecordBatch.from_arrays([ids, pa.array([np.unique(shingle_hashes(t, shingle)).tobytes() for t in texts], pa.binary())], ["id", "set"])

    held = scratch.store(texts.mapInArrow(sets, "id long, set binary"), "shingles")

    @trimmed
    def judge(batches):
        for batch in batches:
            ok = []
            for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist()):
                x, y = np.frombuffer(x, "<u8"), np.frombuffer(y, "<u8")
                both = len(np.intersect1d(x, y, assume_unique=True))
                ok.append(both >= least * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(ok, pa.bool_()))

    joined = pairs.join(held.select(F.col("id").alias("a"), F.col("set").alias("x")), "a").join(held.select(F.col("id").alias("b"), F.col("set").alias("y")), "b")
    return joined.select("a", "b", "x", "y").mapInArrow(judge, "a long, b long")


def near_copies(docs: DataFrame, shingle: int = 5, least: float = 0.8, bucket: int = BUCKET) -> DataFrame:
    """(doc_id, root) of every document of a group but the smallest: texts linked
    by Jaccard similarity ``least`` or more over word shingles, candidates by
    comparison of wide fingerprints.  First links of crowded buckets are verified
    first; then all their pairs that these do not connect.  Null ``doc_id`` rows
    take no part."""
    marked = scratch.store(wide_fingerprints(docs.where(docs["doc_id"].isNotNull()), shingle), "wide")
    distinct = scratch.store(marked.groupBy("fp").agg(F.min("doc_id").alias("low"), F.count("*").alias("n")), "wides")
    plan = table_plan(distinct.count())
    keyed = distinct.select("low", "fp").mapInArrow(_keys(*plan), "key long, id long, fp binary")
    found = keyed.repartition(scratch.shuffle_parts(docs.sparkSession), "key").sortWithinPartitions("key", "id")
    found = scratch.store(found.mapInArrow(_wide_pairs(bucket, plan), "a long, b long, open boolean"), "found")
    pairs = found.where("not open").select("a", "b")
    links = scratch.store(similar_pairs(docs, pairs, shingle, least), "similar")
    opened = found.where("open").select(F.col("a").alias("key"), F.col("b").alias("id"))
    if not opened.isEmpty():
        left = scratch.store(open_pairs(marked, distinct, opened, links, plan, bucket, least), "left")
        links = links.unionByName(scratch.store(similar_pairs(docs, left, shingle, least), "similar"))
    tree = components(links)
    joined = scratch.join_hot(marked, distinct, "fp").select("doc_id", "low")
    roots = joined.join(tree, joined["low"] == tree["node"], "left").select("doc_id", F.coalesce("root", "low").alias("root"))
    return roots.where("doc_id <> root").distinct()


def one_of_each(docs: DataFrame, shingle: int = 5, least: float = 0.8) -> DataFrame:
    """``docs`` without the documents that a smaller one of their group stands for."""
    with scratch.temporary(docs.sparkSession) as keep:
        gone = keep(scratch.store(near_copies(docs, shingle, least), "gone"))
    whole = docs.select(docs["doc_id"].alias("_id"), F.struct(*[docs[c] for c in docs.columns]).alias("_row"))
    return whole.join(gone, whole["_id"] == gone["doc_id"], "left_anti").select("_row.*")
