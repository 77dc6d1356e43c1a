"""Substring dedup with a log-structured fingerprint index.

Documents come in batches of rising ids.  A batch's windows are hashed and sorted into
an immutable run, a table with one sorted row a hash range.  Before it is stored, the run is
merge-joined with the runs of all earlier batches, range by range: hashes that another
document has too are candidates, in the batch's blocks and in the historical ones.  Only
blocks with candidates are read again.  Candidates are verified by a cryptographic digest of the
words: each block reduces its windows to (digest, smallest document), and the minimum over
blocks decides which windows a smaller document has.  When more runs have gathered than stay
side by side, the join that reads them anyway merges them into one.  A manifest names all tables,
so an index can be opened again.

Hashes are cut to a width that follows the number of windows: a false match costs
one verification and never a result.  Rows of the first exchange hold many hashes at any size:
several blocks are merged before it, and many ranges are reached over coarse ones.

Defined results: a null text has no words; a null ``doc_id`` counts as smaller
than any other, and null rows among themselves remove nothing; rows with equal
``doc_id`` are one document and remove nothing from each other; a text shorter
than a window loses nothing; an empty table gives no rows.  A text is held whole by
one task, with some 40 bytes for each of its bytes.
"""

from __future__ import annotations

import hashlib
import json

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import scratch
from .blocks import BASE, INVERSE, get, get_sorted, mix, pack_blocks, power_table, powers, prefix_hash, put, put_sorted, unpack
from .bpe import trimmed

WINDOW = 13
DIGEST = 12
FAN_IN = 4  # runs kept side by side
BATCHES = 3
MERGED = 8  # blocks merged into one row a range before the first exchange
COARSE = 2048  # ranges reached in one exchange; more take two
CHUNK = 4 << 20  # hashes held while coarse ranges are cut finer
NULL_ID = -(1 << 63)
BLANK = np.zeros(256, bool)
BLANK[[32, 9, 10, 11, 12, 13]] = True


class Block:
    """Words of the documents of one block, and the hashes of their windows."""

    def __init__(self, ids: list, lens: list, data: bytes, window: int):
        self.raw = unpack(data)
        self.ids = np.array([NULL_ID if i is None else i for i in ids], np.int64)
        self.ends = np.cumsum(np.array(lens, np.int64))
        self.begins = self.ends - np.array(lens, np.int64)
        solid = ~BLANK[self.raw] if len(self.raw) else np.zeros(0, bool)
        before = np.concatenate([[False], solid[:-1]])
        before[self.begins[self.begins < len(self.raw)]] = False
        after = np.concatenate([solid[1:], [False]])
        after[self.ends[(self.ends > 0)] - 1] = False
        self.start = np.flatnonzero(solid & ~before)
        self.stop = np.flatnonzero(solid & ~after) + 1
        self.doc = np.searchsorted(self.ends, self.start, "right")
        self.window = window
        n = len(self.start) - window + 1
        self.at = np.flatnonzero(self.doc[:n] == self.doc[window - 1:]) if n > 0 else np.zeros(0, np.int64)

    def hashes(self) -> np.ndarray:
        """One 64-bit hash for each window in ``at``."""
        if not len(self.at):
            return np.zeros(0, np.uint64)
        s = prefix_hash(self.raw)
        word = mix((s[self.stop] - s[self.start]) * power_table(INVERSE, len(self.raw) + 1)[self.start] + (self.stop - self.start).astype(np.uint64))
        total = np.zeros(len(word) - self.window + 1, np.uint64)
        for k, p in enumerate(powers(BASE, self.window)):
            total += word[k:len(word) - self.window + 1 + k] * p
        return mix(total)[self.at]

    def digests(self, which: np.ndarray) -> np.ndarray:
        """Digest of the words of each window in ``at[which]``."""
        text, made, memo = self.raw.tobytes(), [], hashlib.blake2b
        lens = self.stop - self.start
        joined = b" ".join([text[a:b] for a, b in zip(self.start.tolist(), self.stop.tolist())])
        first = np.concatenate([[0], np.cumsum(lens + 1)])
        begin = self.at[which]
        a, b = first[begin].tolist(), (first[begin + self.window] - 1).tolist()
        for x, y in zip(a, b):
            made.append(memo(joined[x:y], digest_size=DIGEST).digest())
        return np.frombuffer(b"".join(made), np.uint8).reshape(-1, DIGEST)

    def removed(self, starts: np.ndarray) -> np.ndarray:
        """Which words the windows that begin at ``starts`` cover."""
        edge = np.zeros(len(self.start) + 1, np.int64)
        np.add.at(edge, starts, 1)
        np.add.at(edge, starts + self.window, -1)
        return np.cumsum(edge[:-1]) > 0


def _rows(batches):
    for batch in batches:
        yield from batch.to_pylist()


def _ranges(values: np.ndarray, n: int, bits: int, which: range | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Borders of n equal hash ranges (or some of them in a row) within sorted values."""
    which = which if which is not None else range(n)
    edges = np.array([(k << bits) // n for k in range(which.start, which.stop)] + [min((which.stop << bits) // n, (1 << 64) - 1)], np.uint64)
    return np.searchsorted(values, edges[:-1]), np.searchsorted(values, edges[1:] - np.uint64(1), "right")


RUN = "part int, run binary, owner binary, twice binary, blocks array<long>"
JOINED = RUN + ", block long, hits binary, kind int"
RUN_ARROW = pa.schema([("part", pa.int32()), ("run", pa.binary()), ("owner", pa.binary()), ("twice", pa.binary()), ("blocks", pa.list_(pa.int64()))])


def _merged(pieces: list[tuple]) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[int]]:
    """(hashes, owners, twice, blocks) of several sorted pieces as one, sorted by (hash, piece)."""
    names: dict[int, int] = {}
    renamed = []
    for _, owner, _, blocks in pieces:
        to = np.array([names.setdefault(b, len(names)) for b in blocks], np.uint64)
        renamed.append(to[owner.astype(np.int64)])
    h = np.concatenate([p[0] for p in pieces])
    order = np.argsort(h, kind="stable")
    return h[order], np.concatenate(renamed)[order], np.unique(np.concatenate([p[2] for p in pieces])), list(names)


def _cut(merged: tuple, ranges: range, of: int, bits: int):
    """Rows of the ``ranges`` (out of ``of`` equal hash ranges) of one merged piece."""
    h, owner, twice, blocks = merged
    lo, hi = _ranges(h, of, bits, ranges)
    tl, th = _ranges(twice, of, bits, ranges)
    for k, part in enumerate(ranges):
        if hi[k] > lo[k]:
            own = owner[lo[k]:hi[k]]
            used, place = np.unique(own, return_inverse=True)
            yield {"part": part, "run": put_sorted(h[lo[k]:hi[k]]), "owner": put(place.astype(np.uint64)), "twice": put_sorted(twice[tl[k]:th[k]]), "blocks": [blocks[int(u)] for u in used]}


def _piece(r: dict) -> tuple:
    return get_sorted(r["run"]), get(r["owner"]), get_sorted(r["twice"]), r["blocks"]


def _emit(rows):
    held = []
    for r in rows:
        held.append(r)
        if len(held) == 64:
            yield pa.RecordBatch.from_pylist(held, schema=RUN_ARROW)
            held = []
    if held:
        yield pa.RecordBatch.from_pylist(held, schema=RUN_ARROW)


def build_runs(blocks: DataFrame, window: int, bits: int, parts: int, coarse: int = COARSE) -> DataFrame:
    """Sorted pieces of the blocks' distinct window hashes, a row a hash range and ``MERGED``
    blocks, and which of them two documents of one block have."""
    fine = -(-parts // coarse)
    first = -(-parts // fine)  # parts = first * fine, or a little more

    @trimmed
    def run(batches):
        def rows():
            held = []
            for r in _rows(batches):
                b = Block(r["ids"], r["lens"], r["data"], window)
                h = b.hashes() >> np.uint64(64 - bits)
                owner = b.ids[b.doc[b.at]]
                order = np.argsort(h, kind="stable")
                h, owner = h[order], owner[order]
                heads = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.zeros(0, np.int64)
                if not len(heads):
                    continue
                twice = np.minimum.reduceat(owner, heads) != np.maximum.reduceat(owner, heads)
                h = h[heads]
                held.append((h, np.zeros(len(h), np.uint64), h[twice], [r["block"]]))
                if len(held) == MERGED:
                    yield from _cut(_merged(held), range(first), first, bits)
                    held = []
            if held:
                yield from _cut(_merged(held), range(first), first, bits)

        yield from _emit(rows())

    @trimmed
    def refine(batches):
        """Coarse ranges cut into fine ones, many pieces at a time."""
        def rows():
            held, part, size = [], None, 0
            for r in _rows(batches):
                if held and (r["part"] != part or size > CHUNK):
                    yield from _cut(_merged(held), range(part * fine, part * fine + fine), first * fine, bits)
                    held, size = [], 0
                part = r["part"]
                held.append(_piece(r))
                size += len(held[-1][0])
            if held:
                yield from _cut(_merged(held), range(part * fine, part * fine + fine), first * fine, bits)

        yield from _emit(rows())

    made = blocks.mapInArrow(run, RUN)
    return made if fine == 1 else made.repartitionById(first, F.col("part")).mapInArrow(refine, RUN)


def ranges_of(parts: int, coarse: int = COARSE) -> int:
    """How many hash ranges ``build_runs`` makes of ``parts``."""
    fine = -(-parts // coarse)
    return fine * -(-parts // fine)


def merge_join(fresh: DataFrame, history: list[DataFrame], parts: int, compact: bool) -> DataFrame:
    """Per range the new run joined with the historical ones.  Rows of kind 0: the run to store (all
    of them merged, if ``compact``); of kind 1: a block's hashes that another document has."""
    rows = fresh.withColumn("old", F.lit(False))
    for h in history:
        rows = rows.unionByName(h.withColumn("old", F.lit(True)))
    arrow = pa.schema([*RUN_ARROW, ("block", pa.int64()), ("hits", pa.binary()), ("kind", pa.int32())])

    @trimmed
    def run(batches):
        new, old, part = [], [], None
        for r in _rows(batches):
            part = r["part"]
            (old if r["old"] else new).append(_piece(r))
        if part is None:
            return
        if new:
            h, owner, twice, blocks = mine = _merged(new)
            known = np.unique(h)
            shared = [_common(known, p[0]) for p in old]
            # Equal neighbours come from different blocks, or one block's documents repeat it.
            again = np.unique(np.concatenate([h[1:][h[1:] == h[:-1]], twice, *shared]))
            for (hashes, who, names) in [(h, owner, blocks), *[(p[0], p[1], p[3]) for p in old]]:
                if not len(again):
                    break
                at = np.minimum(np.searchsorted(again, hashes), len(again) - 1)
                go = again[at] == hashes
                hit, of = hashes[go], who[go].astype(np.int64)
                order = np.argsort(of, kind="stable")
                cuts = np.searchsorted(of[order], np.arange(len(names) + 1))
                for k, b in enumerate(names):
                    own = hit[order[cuts[k]:cuts[k + 1]]]
                    if len(own):
                        yield pa.RecordBatch.from_pylist([{"block": b, "hits": put_sorted(own), "kind": 1}], schema=arrow)
        else:
            mine = None
        keep = _merged([*old, *([mine] if mine else [])]) if compact else mine
        if keep:
            h, owner, _, blocks = keep
            yield pa.RecordBatch.from_pylist([{"part": part, "run": put_sorted(h), "owner": put(owner), "twice": put_sorted(h[:0]), "blocks": blocks, "kind": 0}], schema=arrow)

    return rows.repartitionById(parts, F.col("part")).mapInArrow(run, JOINED)


def _common(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Values of the sorted ``a`` that the sorted ``b`` has."""
    if not len(b):
        return a[:0]
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    return a[b[at] == a]


def _beside(blocks: DataFrame, extras: list[tuple[int, DataFrame]], parts: int) -> DataFrame:
    """Blocks and their extra rows (block, part, a, b, c) in one partition, a block's extra rows first."""
    none = lambda c: F.lit(None).cast(c)
    out = blocks.select("block", F.lit(9).alias("kind"), none("int").alias("part"), "ids", "lens", F.col("data").alias("a"), none("binary").alias("b"), none("binary").alias("c"))
    for kind, df in extras:
        out = out.unionByName(df.select("block", F.lit(kind).alias("kind"), "part", none("array<long>").alias("ids"), none("array<long>").alias("lens"), "a", "b", "c"))
    return out.repartition(parts, "block").sortWithinPartitions("block", "kind")


def _per_block(batches):
    """(row of the block, its extra rows)"""
    gathered, of = [], None
    for r in _rows(batches):
        if r["block"] != of:
            gathered, of = [], r["block"]
        if r["kind"] == 9:
            yield r, gathered
        else:
            gathered.append(r)


ASKED = "part int, block long, fresh boolean, digests binary, low binary, inverse binary, word binary, above binary"


def ask(blocks: DataFrame, hits: DataFrame, fresh: bool, window: int, bits: int, parts: int) -> DataFrame:
    """Per block and digest range the different digests of its candidate windows, each with the block's
    smallest document; of new blocks also where the windows are."""

    @trimmed
    def run(batches):
        for r, extras in _per_block(batches):
            if not extras:
                continue
            b = Block(r["ids"], r["lens"], r["a"], window)
            wanted = np.sort(np.concatenate([get_sorted(x["a"]) for x in extras]))
            h = b.hashes() >> np.uint64(64 - bits)
            at = np.minimum(np.searchsorted(wanted, h), len(wanted) - 1)
            which = np.flatnonzero(wanted[at] == h)
            d = b.digests(which)
            word = b.at[which]
            ids = b.ids[b.doc[word]]
            hi, lo = np.ascontiguousarray(d[:, :8]).view("<u8").ravel(), np.ascontiguousarray(d[:, 8:]).view("<u4").ravel()
            bucket = ((hi >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int64)
            order = np.argsort(bucket, kind="stable")
            cuts = np.searchsorted(bucket[order], np.arange(parts + 1))
            for k in np.flatnonzero(cuts[1:] > cuts[:-1]).tolist():
                own = order[cuts[k]:cuts[k + 1]]
                by = np.lexsort((lo[own], hi[own]))
                x, y = hi[own][by], lo[own][by]
                heads = np.concatenate([[True], (x[1:] != x[:-1]) | (y[1:] != y[:-1])])
                low = np.minimum.reduceat(ids[own][by], np.flatnonzero(heads))
                inverse = np.empty(len(own), np.int64)
                inverse[by] = np.cumsum(heads) - 1
                row = {"part": pa.array([k], pa.int32()), "block": pa.array([r["block"]], pa.int64()), "fresh": [fresh],
                       "digests": [d[own[by[heads]]].tobytes()], "low": [put(low.view(np.uint64))]}
                row |= {"inverse": [put(inverse)], "word": [put_sorted(word[own].astype(np.uint64))], "above": [np.packbits(ids[own] > low[inverse]).tobytes()]} if fresh else {
                    c: pa.array([None], pa.binary()) for c in ("inverse", "word", "above")}
                yield pa.RecordBatch.from_pydict(row)

    found = hits.select("block", F.lit(None).cast("int").alias("part"), F.col("hits").alias("a"), F.lit(None).cast("binary").alias("b"), F.lit(None).cast("binary").alias("c"))
    some = blocks.join(hits.select("block").distinct(), "block", "left_semi")
    return _beside(some, [(0, found)], parts).mapInArrow(run, ASKED)


def answer(asked: DataFrame, parts: int) -> DataFrame:
    """(block, part, bits): of a new block's digests those that a smaller document of another block has."""

    @trimmed
    def run(batches):
        rows = list(_rows(batches))
        if not rows:
            return
        raw = np.frombuffer(b"".join(r["digests"] for r in rows), np.uint8).reshape(-1, DIGEST)
        hi, lo = np.ascontiguousarray(raw[:, :8]).view("<u8").ravel(), np.ascontiguousarray(raw[:, 8:]).view("<u4").ravel()
        low = np.concatenate([get(r["low"]) for r in rows]).view(np.int64)
        order = np.lexsort((lo, hi))
        hi, lo = hi[order], lo[order]
        heads = np.flatnonzero(np.concatenate([[True], (hi[1:] != hi[:-1]) | (lo[1:] != lo[:-1])]))
        least = np.empty(len(low), np.int64)
        least[order] = np.repeat(np.minimum.reduceat(low[order], heads), np.diff(np.append(heads, len(hi))))
        smaller, at = least < low, 0
        for r in rows:
            n = len(r["digests"]) // DIGEST
            bits = smaller[at:at + n]
            at += n
            if r["fresh"] and bits.any():
                yield pa.RecordBatch.from_pydict({"block": pa.array([r["block"]], pa.int64()), "part": pa.array([r["part"]], pa.int32()), "bits": [np.packbits(bits).tobytes()]})

    return asked.select("part", "block", "fresh", "digests", "low").repartitionById(parts, F.col("part")).mapInArrow(run, "block long, part int, bits binary")


def _starts(extras: list[dict]) -> np.ndarray:
    """Words at which a window starts that a smaller document has."""
    bits = {x["part"]: x["a"] for x in extras if x["kind"] == 1}
    out = [np.zeros(0, np.int64)]
    for x in extras:
        if x["kind"] == 0:
            word, inverse = get_sorted(x["a"]).astype(np.int64), get(x["b"]).astype(np.int64)
            gone = np.unpackbits(np.frombuffer(x["c"], np.uint8), count=len(word)).astype(bool)
            if x["part"] in bits:
                gone |= np.unpackbits(np.frombuffer(bits[x["part"]], np.uint8))[inverse].astype(bool)
            out.append(word[gone])
    return np.concatenate(out)


def resolve(blocks: DataFrame, asked: DataFrame, answers: DataFrame, window: int, parts: int, texts: bool) -> DataFrame:
    """Per document the words left, as a digest or (``texts``) as the text itself without the removed words."""

    @trimmed
    def run(batches):
        for r, extras in _per_block(batches):
            b = Block(r["ids"], r["lens"], r["a"], window)
            gone = b.removed(_starts(extras)) if extras else np.zeros(len(b.start), bool)
            raw, words = b.raw.tobytes(), np.bincount(b.doc, minlength=len(b.ids))
            last = np.cumsum(words)
            out, was = [], []
            for k, e in enumerate(last.tolist()):
                s = e - int(words[k])
                g = gone[s:e]
                a, z = b.start[s:e], b.stop[s:e]
                if texts:
                    was.append(hashlib.md5(raw[b.begins[k]:b.ends[k]]).hexdigest())
                if not texts:
                    kept = b" ".join([raw[x:y] for x, y in zip(a[~g].tolist(), z[~g].tolist())])
                    out.append(hashlib.sha256(kept).hexdigest())
                elif not g.any():
                    out.append(raw[b.begins[k]:b.ends[k]].decode())
                else:
                    # Each word carries the blanks before it; a removed word takes them along.
                    left = np.concatenate([[b.begins[k]], z[:-1]])
                    body = b"".join([raw[x:y] for x, y in zip(left[~g].tolist(), z[~g].tolist())])
                    out.append((body + raw[z[-1]:b.ends[k]]).decode())
            removed = np.bincount(b.doc, gone, len(b.ids)).astype(np.int64)
            yield pa.RecordBatch.from_pydict({"doc_id": pa.array(r["ids"], pa.int64()), "n_words": pa.array(words.astype(np.int64)),
                                              "n_removed": pa.array(removed), **({"text": out, "was": was} if texts else {"kept_sha256": out})})

    names = "text string, was string" if texts else "kept_sha256 string"
    none = F.lit(None).cast("binary")
    where = asked.where("fresh").select("block", "part", F.col("word").alias("a"), F.col("inverse").alias("b"), F.col("above").alias("c"))
    bits = answers.select("block", "part", F.col("bits").alias("a"), none.alias("b"), none.alias("c"))
    return _beside(blocks, [(0, where), (1, bits)], parts).mapInArrow(run, f"doc_id long, n_words long, n_removed long, {names}")


class FingerprintIndex:
    """Incremental dedup over stored runs.  Documents of a batch must not have smaller ids than
    those of earlier batches, nor share one with them, for the results to equal those of one pass."""

    def __init__(self, spark: SparkSession, path: str | None = None, window: int = WINDOW, bits: int = 48, parts: int | None = None, coarse: int = COARSE, fan_in: int | None = None):
        self.spark, self.path = spark, path or scratch.new_path(spark, "index")
        self.window, self.bits, self.coarse, self.fan_in = window, bits, coarse, fan_in or FAN_IN
        self.parts = ranges_of(parts or scratch.shuffle_parts(spark), coarse)
        self.blocks: list[str] = []
        self.runs: list[str] = []
        self.version = 0

    @classmethod
    def open(cls, spark: SparkSession, path: str) -> FingerprintIndex:
        """The index as its last finished batch left it."""
        last = max(spark.read.text(f"{path}/manifest").collect(), key=lambda r: r["version"])  # a row a batch
        state = json.loads(last["value"])
        out = cls(spark, path, state["window"], state["bits"], state["parts"], state["coarse"], state["fan_in"])
        out.blocks, out.runs, out.version = state["blocks"], state["runs"], last["version"]
        return out

    def _save(self) -> None:
        self.version += 1
        state = {k: getattr(self, k) for k in ("window", "bits", "parts", "coarse", "fan_in", "blocks", "runs")}
        self.spark.createDataFrame([(json.dumps(state),)], "value string").coalesce(1).write.text(f"{self.path}/manifest/version={self.version}")

    def add(self, docs: DataFrame, texts: bool = False, last: bool = False) -> DataFrame:
        return self.add_blocks(scratch.store(pack_blocks(docs), "blocks"), texts, last)

    def add_blocks(self, new: DataFrame, texts: bool = False, last: bool = False, changed: bool = False) -> DataFrame:
        """Results of one batch, or of its ``changed`` documents only.  ``last``: no batch follows, so its run is not kept and the index ends empty."""
        spark, parts = self.spark, self.parts
        history = [spark.read.schema(JOINED).parquet(p).where("kind = 0").select(*RUN_ARROW.names) for p in self.runs]
        compact = len(history) + 1 > self.fan_in and not last
        joined = scratch.store(merge_join(build_runs(new, self.window, self.bits, parts, self.coarse), history, parts, compact), "run", "kind")
        hits = joined.where("kind = 1").select("block", "hits")
        gone, kept = (self.runs, []) if compact else ([], self.runs)
        if last:  # nothing is joined with these any more
            gone, kept = [], []
            for p in [*self.runs, f"{joined.keyrun_path}/kind=0"]:
                scratch.drop_path(spark, p)
        scratch.release(spark)
        asked = ask(new, hits, True, self.window, self.bits, parts)
        if self.blocks:
            old = new.limit(0)
            for p in self.blocks:
                old = old.unionByName(spark.read.schema(new.schema).parquet(p))
            asked = asked.unionByName(ask(old, hits, False, self.window, self.bits, parts))
        asked = scratch.store(asked, "asked")
        scratch.release(spark)
        answers = scratch.store(answer(asked, parts), "answers")
        scratch.release(spark)
        out = resolve(new, asked, answers, self.window, parts, texts)
        out = scratch.store(out.where("n_removed > 0") if changed else out, "result")
        for path in (asked.keyrun_path, answers.keyrun_path, f"{joined.keyrun_path}/kind=1"):
            scratch.drop_path(spark, path)
        if last:
            self.runs, self.blocks = [], []
            return out
        self.runs = [*kept, joined.keyrun_path]
        self.blocks.append(new.keyrun_path)
        self._save()
        for p in gone:  # merged, and no longer named by the manifest
            scratch.drop_path(spark, p)
        scratch.release(spark)
        return out


def hash_bits(n_windows: int) -> int:
    """Wide enough that about one window in 2^13 matches another by chance."""
    return min(64, max(40, int(n_windows).bit_length() + 13))


def dedup(docs: DataFrame, window: int = WINDOW, texts: bool = False, batches: int = BATCHES, changed: bool = False) -> DataFrame:
    """Batches of rising ids through an index whose hash width and ranges are fitted to the whole;
    ``changed``: results of documents that lose words only."""
    spark = docs.sparkSession
    scratch.release(spark)
    ids = docs.select(docs["doc_id"].cast("long").alias("id"))
    edges = ids.agg(F.percentile_approx("id", [k / batches for k in range(1, batches)], 1000)).first()[0] if batches > 1 else None
    out = None
    with scratch.temporary(spark) as keep:
        blocks = scratch.store(pack_blocks(docs, sorted(set(edges or []))), "blocks", "batch")
        size = blocks.agg(F.coalesce(F.sum("n_bytes"), F.lit(0)).alias("n")).first()["n"]
        parts = max(scratch.shuffle_parts(spark), size // (32 << 20))
        index = FingerprintIndex(spark, window=window, bits=hash_bits(size // 2 + 1), parts=parts, fan_in=1)
        numbers = sorted(r["batch"] for r in blocks.select("batch").distinct().collect())  # at most ``batches``
        for k in numbers:
            got = keep(index.add_blocks(scratch.part(blocks, "batch", k), texts, k == numbers[-1], changed))
            out = got if out is None else out.unionByName(got)
        scratch.drop_path(spark, index.path)
    if out is None:
        names = "text string, was string" if texts else "kept_sha256 string"
        return spark.createDataFrame([], f"doc_id long, n_words long, n_removed long, {names}")
    return out


def dedup_rows(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """``docs`` with repeated passages taken out of ``text``; rows that lose nothing are unchanged.

    A result finds its row by ``doc_id`` and the digest of the text it came from.
    """
    with scratch.temporary(docs.sparkSession) as keep:
        changed = dedup(docs, window, texts=True, changed=True).select(F.col("doc_id").alias("_id"), F.col("was").alias("_was"), F.col("text").alias("_text"))
        changed = keep(scratch.store(changed, "changed")).dropDuplicates(["_id", "_was"])
    whole = docs.select(docs["doc_id"].alias("_doc"), F.md5(docs["text"]).alias("_md5"), F.struct(*[docs[c] for c in docs.columns]).alias("_row"))
    both = whole.join(changed, (F.col("_doc") == F.col("_id")) & (F.col("_md5") == F.col("_was")), "left")
    return both.select(*[F.coalesce("_text", F.col("_row")[c]).alias(c) if c == "text" else F.col("_row")[c].alias(c) for c in docs.columns])


def contract(docs: DataFrame) -> DataFrame:
    return dedup(docs).select("doc_id", "n_words", "n_removed", "kept_sha256")
