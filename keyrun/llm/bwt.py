"""Substring dedup over bytes by merging shard Burrows-Wheeler transforms.

Every window of 50 bytes belongs to the smallest 26-gram hash inside it (its
anchor), so equal windows have equal anchors and can only meet in the partition
of that anchor.  Texts pass as packed blocks; sorted runs of anchor hashes are
joined first and only windows whose anchor occurs in two documents go on.  Per
partition, hash range by hash range, their surrounding strings are cut into shards.  Each shard gets its
transform, over grams of four (or two) bytes, from a suffix sort of that shard alone.  Two
transforms are merged by refining their interleave: each round sorts one gram
deeper by a stable distribution of the merged transform, and block borders
that appear give the common prefixes.  Once the depth reaches a window, blocks
are the repeated intervals, and each block's smallest document decides.

Exact copies of whole texts are settled beforehand by their digests, so a group
of any number of copies enters once.

Defined results: a null text is empty (0 bytes); a null ``doc_id`` counts as
smaller than any other; rows with equal ``doc_id`` remove nothing from each
other; texts under 50 bytes lose nothing; an empty table gives no rows; ``text``
output replaces bytes that a cut left without their character by U+FFFD.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import scratch
from .blocks import INVERSE, get, get_sorted, mix, pack_blocks, power_table, prefix_hash, put, put_sorted, unpack
from .bpe import trimmed
from .fingerprint_index import NULL_ID, _ranges, _rows, hash_bits

WINDOW = 50
GRAM = 26
SPAN = WINDOW - GRAM + 1
SHARD = 1 << 20
RANGE_BYTES = 4 << 20  # of the corpus for each hash range, which one transform covers
GATHERED = 8  # blocks whose strings share a row a part, and how many bytes of strings at most
GATHERED_BYTES = 48 << 20


# ---- anchors ---------------------------------------------------------------

def _slide(values: np.ndarray, span: int, least) -> np.ndarray:
    """Minimum (or maximum) over each stretch of ``span`` values, by doubling."""
    out, width = values, 1
    while width * 2 <= span:
        out = least(out[:-width], out[width:])
        width *= 2
    return least(out[:len(values) - span + 1], out[span - width:span - width + len(values) - span + 1]) if width < span else out


class Block:
    """Bytes of one block, its anchors and its windows."""

    def __init__(self, ids: list, lens: list, data: bytes, skip: set[int] = frozenset()):
        self.raw = unpack(data)
        self.ids = np.array([NULL_ID if i is None else i for i in ids], np.int64)
        self.lens = np.array(lens, np.int64)
        self.ends = np.cumsum(self.lens)
        self.begins = self.ends - self.lens
        self.skip = skip

    def anchors(self) -> None:
        """``window``: starts of whole windows; ``place``: anchors' places; ``at``: each
        window's index into ``place``; ``gram``: hash of the gram at each place."""
        n = len(self.raw)
        self.window = self.place = self.at = np.zeros(0, np.int64)
        self.gram = np.zeros(0, np.uint64)
        if n < WINDOW:
            return
        s = prefix_hash(self.raw)
        gram = mix((s[GRAM:] - s[:-GRAM]) * power_table(INVERSE, n + 1)[:n - GRAM + 1])
        del s
        order = np.maximum((gram >> np.uint64(32)).astype(np.uint32), 1)  # 0 is kept for places without a whole window
        low = _slide(order, SPAN, np.minimum)
        valid = np.zeros(n - WINDOW + 1, bool)
        for k, (a, e) in enumerate(zip(self.begins.tolist(), self.ends.tolist())):
            if e - a >= WINDOW and k not in self.skip:
                valid[a:e - WINDOW + 1] = True
        low[~valid] = 0
        # A place is an anchor if some window that holds it has no smaller order.
        edge = np.zeros(SPAN - 1, np.uint32)
        mark = (_slide(np.concatenate([edge, low, edge]), SPAN, np.maximum) == order) & (order > 0)
        self.place = np.flatnonzero(mark)
        self.gram = gram[self.place]
        self.window = np.flatnonzero(low)
        # Of the anchors from the window's start on, the first that holds its minimum.
        before = np.cumsum(mark, dtype=np.int32)
        at = before[self.window] - mark[self.window]
        wanted, held = low[self.window], order[self.place]
        wrong = np.flatnonzero(held[at] != wanted)
        while len(wrong):
            at[wrong] += 1
            wrong = wrong[held[at[wrong]] != wanted[wrong]]
        self.at = at

    def doc_of(self, place: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.ends, place, "right")


def build_runs(blocks: DataFrame, bits: int, parts: int) -> DataFrame:
    """Sorted runs of anchor hashes per block and hash range."""

    @trimmed
    def run(batches):
        for r in _rows(batches):
            b = Block(r["ids"], r["lens"], r["data"], set(r["skip"] or ()))
            b.anchors()
            used = np.zeros(len(b.place), bool)
            used[b.at] = True
            h = b.gram[used] >> np.uint64(64 - bits)
            owner = b.ids[b.doc_of(b.place[used])]
            order = np.argsort(h, kind="stable")
            h, owner = h[order], owner[order]
            if not len(h):
                continue
            heads = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
            twice = np.minimum.reduceat(owner, heads) != np.maximum.reduceat(owner, heads)
            h = h[heads]
            lo, hi = _ranges(h, parts, bits)
            used = [k for k in range(parts) if hi[k] > lo[k]]
            yield pa.RecordBatch.from_pydict({
                "part": pa.array(used, pa.int32()), "block": pa.array([r["block"]] * len(used), pa.int64()),
                "run": [put_sorted(h[lo[k]:hi[k]]) for k in used], "twice": [put_sorted(h[lo[k]:hi[k]][twice[lo[k]:hi[k]]]) for k in used]})

    return blocks.mapInArrow(run, RUN_SCHEMA)


RUN_SCHEMA = "part int, block long, run binary, twice binary"


def merge_join(runs: DataFrame, parts: int) -> DataFrame:
    """(block, hits): per block and range the hashes that another document has too."""

    @trimmed
    def run(batches):
        blocks, own, twice = [], [], []
        for r in _rows(batches):
            blocks.append(r["block"])
            own.append(get_sorted(r["run"]))
            twice.append(get_sorted(r["twice"]))
        if not blocks:
            return
        merged = np.concatenate(own)
        merged.sort()
        repeated = np.unique(np.concatenate([merged[1:][merged[1:] == merged[:-1]], *twice]))
        if not len(repeated):
            return
        for b, h in zip(blocks, own):
            at = np.minimum(np.searchsorted(repeated, h), len(repeated) - 1)
            hits = h[repeated[at] == h]
            if len(hits):
                yield pa.RecordBatch.from_pydict({"block": pa.array([b], pa.int64()), "hits": [put_sorted(hits)]})

    return runs.repartitionById(parts, F.col("part")).mapInArrow(run, "block long, hits binary")


# ---- transforms ------------------------------------------------------------

MARKS = 4  # end marks a string, so that both strides end on one


class Shard:
    """Suffixes of some strings in order to a window's depth, and their transform."""

    def __init__(self, grams: np.ndarray, before: np.ndarray, stride: int):
        """grams: code of the ``stride`` bytes at each place (0: end mark); before: the code one stride earlier (0: none)."""
        n = len(grams)
        pad = lambda x, k: np.concatenate([x[k:], np.zeros(k, x.dtype)])
        key = grams.astype(np.uint64)
        if grams.dtype == np.uint16:
            key = key << np.uint64(48) | pad(key, stride) << np.uint64(32) | pad(key, 2 * stride) << np.uint64(16) | pad(key, 3 * stride)
            depth = 4 * stride
        else:
            key = key << np.uint64(32) | pad(key, stride)
            depth = 2 * stride
        order = np.argsort(key)
        while depth < WINDOW:
            step = min(depth, WINDOW - depth)
            ranked = key[order]
            rank = np.empty(n, np.uint64)
            rank[order] = np.cumsum(np.concatenate([[1], ranked[1:] != ranked[:-1]]), dtype=np.uint32)
            key = rank << np.uint64(32) | pad(rank, step)
            order = np.argsort(key)
            depth += step
        self.place = order
        self.symbols = before[order]


def merge(a: tuple, b: tuple, marks: tuple[int, int], rounds: int) -> tuple[np.ndarray, np.ndarray]:
    """Interleave of two transforms and the block number of each suffix.

    a and b are (symbols, first codes) in suffix order; first codes hold the two
    leading bytes, each round adds one stride.  ``marks``: how many end marks
    each has; their suffixes come first, a's before b's.
    """
    n, heads = len(a[0]) + len(b[0]), sum(marks)
    first = np.concatenate([a[1], b[1]])
    order = np.argsort(first, kind="stable")
    z, first = order >= len(a[0]), first[order]
    edge = np.empty(n, bool)
    edge[0] = False
    np.not_equal(first[1:], first[:-1], out=edge[1:])
    block = np.cumsum(edge, dtype=np.int32)
    front = np.zeros(heads, bool)
    front[marks[0]:] = True
    merged = np.empty(n, a[0].dtype)
    for _ in range(rounds):
        merged[~z], merged[z] = a[0], b[0]
        order = np.argsort(merged, kind="stable")[heads:]
        symbol, old = merged[order], block[order]
        edge[:heads] = False
        edge[heads] = True
        np.logical_or(symbol[1:] != symbol[:-1], old[1:] != old[:-1], out=edge[heads + 1:])
        z = np.concatenate([front, z[order]])
        block = np.cumsum(edge, dtype=np.int32)
    return z, block


def _ranked(codes: np.ndarray, space: int) -> tuple[np.ndarray, int]:
    """Dense ranks of codes below ``space`` (0 stays 0) and how many there are."""
    seen = np.zeros(space, bool)
    seen[codes] = True
    seen[0] = False
    n = int(seen.sum()) + 1
    rank = np.cumsum(seen, dtype=np.uint32).astype(np.uint16 if n <= 1 << 16 else np.uint32)
    return rank[codes], n


def smallest(texts: list[bytes], ids: np.ndarray) -> list[np.ndarray]:
    """For each string and each of its windows the smallest id of a string that holds the same window."""
    lens = np.fromiter(map(len, texts), np.int64, len(texts))
    total = int(lens.sum()) + MARKS * len(texts)
    shards = max(2, -(-total // SHARD))
    groups = np.array_split(np.arange(len(texts)), min(shards, len(texts)))
    flat = np.frombuffer(b"".join([t + b"\0" * MARKS for t in texts]), np.uint8).astype(np.uint32)
    first = np.concatenate([[0], np.cumsum(lens + MARKS)])
    ends = first[1:] - MARKS
    tails = (ends[:, None] + np.arange(MARKS)).ravel()
    flat += 1
    flat[tails] = 0
    pair = flat * 257 + np.concatenate([flat[1:], [0]])
    pair[tails] = 0
    pair, kinds = _ranked(pair, 257 * 257)
    stride, grams = 2, pair
    if kinds <= 4096:
        four = pair.astype(np.uint32) * kinds + np.concatenate([pair[2:], [0, 0]])
        four[tails] = 0
        four, fours = _ranked(four, kinds * kinds)
        if fours <= 1 << 16:
            stride, grams = 4, four
    before = np.concatenate([np.zeros(stride, grams.dtype), grams[:-stride]])
    before[(first[:-1, None] + np.arange(stride)).ravel()] = 0

    parts = []
    for g in groups:
        lo, hi = first[g[0]], first[g[-1] + 1]
        s = Shard(grams[lo:hi], before[lo:hi], stride)
        place = s.place + lo
        parts.append((s.symbols, pair[place], place, MARKS * len(g), None))
    while len(parts) > 1 or parts[0][4] is None:
        rest = []
        for k in range(0, len(parts), 2):
            if k + 1 == len(parts) and len(parts) > 1:
                rest.append(parts[k])
                continue
            a = parts[k]
            b = parts[k + 1] if k + 1 < len(parts) else (a[0][:0], a[1][:0], a[2][:0], 0, None)
            z, block = merge(a[:2], b[:2], (a[3], b[3]), (WINDOW - 2) // stride)
            mixed = []
            for x, y in zip(a[:3], b[:3]):
                both = np.empty(len(z), x.dtype)
                both[~z], both[z] = x, y
                mixed.append(both)
            rest.append((*mixed, a[3] + b[3], block))
        parts = rest
    place, block = parts[0][2], parts[0][4]
    owner = np.repeat(ids, lens + MARKS)[place]
    heads = np.flatnonzero(np.concatenate([[True], block[1:] != block[:-1]]))
    by_place = np.empty(total, np.int64)
    by_place[place] = np.repeat(np.minimum.reduceat(owner, heads), np.diff(np.append(heads, len(block))))
    return [by_place[a:e - WINDOW + 1] for a, e in zip(first[:-1].tolist(), ends.tolist())]


# ---- passes ----------------------------------------------------------------

def _beside(blocks: DataFrame, extras: list[tuple[int, DataFrame]], parts: int) -> DataFrame:
    """Blocks with extra rows (block, data) before them, marked by kind."""
    out = blocks.select("block", F.lit(9).alias("kind"), "ids", "lens", "skip", "data")
    for kind, df in extras:
        none = lambda: F.lit(None).cast("array<long>")
        out = out.unionByName(df.select("block", F.lit(kind).alias("kind"), none().alias("ids"), none().alias("lens"), none().alias("skip"), "data"))
    return out.repartition(parts, "block").sortWithinPartitions("block", "kind")


def _grouped(batches):
    gathered, of = [], None
    for r in _rows(batches):
        if r["block"] != of:
            gathered, of = [], r["block"]
        if r["kind"] == 9:
            yield r, gathered
        else:
            gathered.append(r["data"])


CANDIDATES = "part int, texts binary, lens binary, low binary, range binary, blocks array<long>, counts array<long>, start binary, which binary, doc binary"


class _Gathered:
    """Distinct strings of one part from several blocks, and where they lie."""

    def __init__(self):
        self.names: dict[bytes, int] = {}
        self.low, self.range = np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.blocks, self.start, self.which, self.doc = [], [], [], []

    def add(self, block: int, raw: bytes, start: np.ndarray, count: np.ndarray, doc: np.ndarray, of: np.ndarray) -> int:
        """Takes a block's strings; ``of``: their hash ranges.  Returns the bytes of strings that are new."""
        names, had = self.names, len(self.names)
        ends = start + count + WINDOW - 1
        which = np.array([names.setdefault(raw[s:e], len(names)) for s, e in zip(start.tolist(), ends.tolist())])
        grow = len(names) - had
        self.low = np.concatenate([self.low, np.full(grow, np.iinfo(np.int64).max)])
        self.range = np.concatenate([self.range, np.zeros(grow, np.int64)])
        np.minimum.at(self.low, which, doc)
        self.range[which] = of
        self.blocks.append(block), self.start.append(start), self.which.append(which), self.doc.append(doc)
        first = np.unique(which, return_index=True)[1]
        return int((ends - start)[first[which[first] >= had]].sum())

    def row(self, part: int) -> tuple:
        import zstandard

        texts = list(self.names)
        return (part, zstandard.ZstdCompressor(1).compress(b"".join(texts)), put(np.array([len(t) for t in texts])), put(self.low.view(np.uint64)), put(self.range),
                self.blocks, [len(x) for x in self.start], put(np.concatenate(self.start)), put(np.concatenate(self.which)), put(np.concatenate(self.doc).view(np.uint64)))


def candidates(blocks: DataFrame, hits: DataFrame, bits: int, parts: int, spread: int, fold: int = 1) -> DataFrame:
    """Per ``GATHERED`` blocks and part, which is ``fold`` of ``spread`` hash ranges: distinct strings around
    windows with a repeated anchor, and where they lie."""

    @trimmed
    def run(batches):
        held: dict[int, _Gathered] = {}

        def rows():
            cols = list(zip(*[held[k].row(k) for k in sorted(held)]))
            kinds = [pa.int32(), *[pa.binary()] * 4, *[pa.list_(pa.int64())] * 2, *[pa.binary()] * 3]
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)],
                                              ["part", "texts", "lens", "low", "range", "blocks", "counts", "start", "which", "doc"])

        of, size = 0, 0
        for r, blobs in _grouped(batches):
            if not blobs:
                continue
            b = Block(r["ids"], r["lens"], r["data"], set(r["skip"] or ()))
            b.anchors()
            wanted = np.sort(np.concatenate([get_sorted(x) for x in blobs]))
            h = b.gram >> np.uint64(64 - bits)
            at = np.minimum(np.searchsorted(wanted, h), len(wanted) - 1)
            go = (wanted[at] == h)[b.at]
            window, owner = b.window[go], b.at[go]
            if not len(window):
                continue
            head = np.flatnonzero(np.concatenate([[True], (owner[1:] != owner[:-1]) | (window[1:] != window[:-1] + 1)]))
            start, count = window[head], np.diff(np.append(head, len(window)))
            doc = b.ids[b.doc_of(start)]
            within = (mix(b.gram[owner[head]]) % np.uint64(spread)).astype(np.int64)
            part = within // fold
            order = np.argsort(part, kind="stable")
            cuts = np.flatnonzero(np.diff(part[order], prepend=-1, append=-1))
            raw = b.raw.tobytes()
            del b, window, owner, go, h, at
            for s, e in zip(cuts.tolist(), cuts[1:].tolist()):
                own = order[s:e]
                size += held.setdefault(int(part[own[0]]), _Gathered()).add(r["block"], raw, start[own], count[own], doc[own], within[own])
            of += 1
            if of == GATHERED or size >= GATHERED_BYTES:
                yield rows()
                of, size = 0, 0
        if held:
            yield rows()

    return _beside(blocks, [(1, hits.select("block", F.col("hits").alias("data")))], parts).mapInArrow(run, CANDIDATES)


class _Found:
    """One row of ``candidates`` while its part is solved, by hash range."""

    def __init__(self, r: dict):
        import zstandard

        self.raw = zstandard.ZstdDecompressor().decompress(r["texts"])
        end = np.cumsum(get(r["lens"]).astype(np.int64))
        self.begin, self.end = np.concatenate([[0], end[:-1]]), end
        self.low, self.range = get(r["low"]).view(np.int64), get(r["range"]).astype(np.int64)
        self.blocks, counts = r["blocks"], r["counts"]
        self.start, self.which, self.doc = get(r["start"]).astype(np.int64), get(r["which"]).astype(np.int64), get(r["doc"]).view(np.int64)
        self.of = np.repeat(np.arange(len(counts)), counts)
        self.names, self.places = np.argsort(self.range, kind="stable"), np.argsort(self.range[self.which], kind="stable")
        self.name_range, self.place_range = self.range[self.names], self.range[self.which][self.places]
        self.out: list[tuple] = []

    def texts(self, k: int, names: dict[bytes, int], low: list[int]) -> tuple[np.ndarray, np.ndarray]:
        """Adds the strings of range ``k`` to ``names``; gives them and their numbers there."""
        own = self.names[np.searchsorted(self.name_range, k):np.searchsorted(self.name_range, k, "right")]
        to = []
        for s, e, d in zip(self.begin[own].tolist(), self.end[own].tolist(), self.low[own].tolist()):
            i = names.setdefault(self.raw[s:e], len(names))
            if i == len(low):
                low.append(d)
            elif d < low[i]:
                low[i] = d
            to.append(i)
        return own, np.array(to, np.int64)

    def settle(self, k: int, own: np.ndarray, to: np.ndarray, n: np.ndarray, first: np.ndarray, flat: np.ndarray) -> None:
        """Notes runs of windows that a smaller document has."""
        at = self.places[np.searchsorted(self.place_range, k):np.searchsorted(self.place_range, k, "right")]
        if not len(at):
            return
        name = to[np.searchsorted(own, self.which[at])]  # ``own`` rises within a range
        count = n[name]
        step = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)
        gone = flat[np.repeat(first[name], count) + step] < np.repeat(self.doc[at], count)
        before = np.concatenate([[False], gone[:-1]]) & (step > 0)
        after = np.concatenate([gone[1:] & (step[1:] > 0), [False]])
        head, tail = np.flatnonzero(gone & ~before), np.flatnonzero(gone & ~after)
        place = at[np.searchsorted(np.cumsum(count), head, "right")]
        self.out.append((self.of[place], self.start[place] + step[head], tail - head + 1))

    def answers(self) -> tuple[list, list]:
        of, start, length = (np.concatenate(x) for x in zip(*self.out))
        order = np.lexsort((start, of))
        cuts = np.searchsorted(of[order], np.arange(len(self.blocks) + 1)).tolist()
        blocks, data = [], []
        for b, s, e in zip(self.blocks, cuts, cuts[1:]):
            if e > s:
                blob = put_sorted(start[order[s:e]].astype(np.uint64))
                blocks.append(b), data.append(len(blob).to_bytes(8, "little") + blob + put(length[order[s:e]]))
        return blocks, data


def solve(found: DataFrame, parts: int) -> DataFrame:
    """(block, data): per block runs of windows that a smaller document has, as starts and lengths."""

    @trimmed
    def run(batches):
        rows = [_Found(r) for r in _rows(batches)]
        for k in np.unique(np.concatenate([f.range for f in rows])).tolist() if rows else ():
            names: dict[bytes, int] = {}
            low: list[int] = []
            mine = [f.texts(k, names, low) for f in rows]
            least = smallest(list(names), np.array(low, np.int64))
            n = np.fromiter(map(len, least), np.int64, len(least))
            flat, first = np.concatenate(least), np.cumsum(n) - n
            del names, low, least
            for f, (own, to) in zip(rows, mine):
                f.settle(k, own, to, n, first, flat)
        for f in rows:
            blocks, data = f.answers()
            if blocks:
                yield pa.RecordBatch.from_arrays([pa.array(blocks, pa.int64()), pa.array(data, pa.binary())], ["block", "data"])

    return found.repartitionById(parts, F.col("part")).mapInArrow(run, "block long, data binary")


def resolve(blocks: DataFrame, answers: DataFrame, parts: int, texts: bool) -> DataFrame:
    @trimmed
    def run(batches):
        for r, blobs in _grouped(batches):
            b = Block(r["ids"], r["lens"], r["data"])
            edge = np.zeros(len(b.raw) + 1, np.int32)
            for x in blobs:
                n = int.from_bytes(x[:8], "little")
                start, length = get_sorted(x[8:8 + n]).astype(np.int64), get(x[8 + n:]).astype(np.int64)
                np.add.at(edge, start, 1)
                np.add.at(edge, start + length - 1 + WINDOW, -1)
            gone = np.cumsum(edge[:-1]) > 0
            for k in r["skip"] or ():
                if b.lens[k] >= WINDOW:
                    gone[b.begins[k]:b.ends[k]] = True
            removed, spans, kept = [], [], []
            raw = b.raw.tobytes()
            for s, e in zip(b.begins.tolist(), b.ends.tolist()):
                g = gone[s:e]
                if not g.any():
                    removed.append(0), spans.append(0)
                    body = raw[s:e]
                else:
                    turn = np.diff(g.astype(np.int8), prepend=0, append=0)
                    removed.append(int(g.sum())), spans.append(int((turn == 1).sum()))
                    body = b.raw[s:e][~g].tobytes()
                kept.append(body.decode("utf-8", "replace") if texts else hashlib.sha256(body).hexdigest())
            yield pa.RecordBatch.from_pydict({"doc_id": pa.array(r["ids"], pa.int64()), "n_bytes": pa.array(b.lens), "n_removed": pa.array(removed, pa.int64()),
                                              "n_spans": pa.array(spans, pa.int64()), "text" if texts else "kept_sha256": pa.array(kept)})

    name = "text" if texts else "kept_sha256"
    return _beside(blocks, [(1, answers)], parts).mapInArrow(run, f"doc_id long, n_bytes long, n_removed long, n_spans long, {name} string")


def _copies(blocks: DataFrame) -> DataFrame:
    """(block, skip): the places of documents whose whole text a smaller document has."""

    @trimmed
    def digests(batches):
        for r in _rows(batches):
            raw, at, out = unpack(r["data"]).tobytes(), 0, []
            for n in r["lens"]:
                out.append(hashlib.sha256(raw[at:at + n]).digest())
                at += n
            yield pa.RecordBatch.from_pydict({"block": pa.array([r["block"]] * len(out), pa.int64()), "place": pa.array(range(len(out)), pa.int64()),
                                              "doc": pa.array([NULL_ID if i is None else i for i in r["ids"]], pa.int64()), "digest": pa.array(out, pa.binary())})

    marks = scratch.store(blocks.mapInArrow(digests, "block long, place long, doc long, digest binary"), "digests")
    low = scratch.store(marks.groupBy("digest").agg(F.min("doc").alias("low"), F.max("doc").alias("high"), F.count("*").alias("n")).where("low < high"), "copies")
    skip = scratch.join_hot(marks, low, "digest").where("doc > low").groupBy("block").agg(F.sort_array(F.collect_list("place")).alias("skip"))
    return skip


def dedup(docs: DataFrame, texts: bool = False) -> DataFrame:
    """Per document what is left once bytes of repeated windows are removed."""
    spark = docs.sparkSession
    plain = scratch.store(pack_blocks(docs), "blocks")
    size = plain.selectExpr("coalesce(sum(n_bytes), 0) as n").first()["n"]
    parts = max(scratch.shuffle_parts(spark), size // (32 << 20))
    fold = -(-max(parts, size // RANGE_BYTES) // parts)
    spread = fold * parts
    bits = hash_bits(size // 8 + 1)
    blocks = scratch.store(plain.join(_copies(plain), "block", "left"), "blocks")
    scratch.drop(plain)
    runs = build_runs(blocks, bits, parts)
    hits = scratch.store(merge_join(runs, parts), "hits")
    answers = scratch.store(solve(candidates(blocks, hits, bits, parts, spread, fold), parts), "answers")
    return resolve(blocks, answers, parts, texts)


def contract(docs: DataFrame) -> DataFrame:
    return dedup(docs).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
