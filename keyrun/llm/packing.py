"""Best-fit packing by minimum bin slack.

Texts become token ids plus an end id; only documents longer than a sequence
are cut, the first piece taking the remainder.  What has to be packed is then a
histogram of piece lengths, whose size is bounded by the sequence length and not
by the corpus.  For each bin pattern a bitset subset-sum over the available
lengths finds the fullest feasible combination; the pattern is used as often as
the counts allow and removed.  Pieces find their place by their rank within
their length and a salt, so no task sees all rows; a piece as long as a sequence fills one by itself.

Defined results: a null text is empty (one piece, the end id alone); null or
repeated ``doc_id`` rows are packed as rows of their own (same pieces repeated);
an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import functools
import re
import zlib
from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import scratch
from .bpe import _slices, trimmed

SALTS = 256
FULL = 1 << 40  # sequence ids of full pieces start here
# Texts of these characters only split alike in both tokenizer libraries; any other text goes to the slower one.
PLAIN = re.compile("[^\t\n\r -~¡-¬®-ɏ–—‘-„…€]").search


@functools.lru_cache(maxsize=1)
def _tokenizer(path: str):
    """A function from texts to lists of ids equal to the tokenizer file's own encoding."""
    import gc
    import json

    import tiktoken
    from keyrun._tokenizer_assets import PATTERN

    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    special = {t["content"]: t["id"] for t in spec["added_tokens"]}
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    back = {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(b for b in range(256) if b not in shown)}
    ranks = {bytes(back[c] for c in w): i for w, i in spec["model"]["vocab"].items() if w not in special}
    quick = tiktoken.Encoding("file", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens=special)

    del spec, ranks
    gc.collect()

    @functools.lru_cache(maxsize=1)
    def whole():  # loaded only where a text needs it
        from tokenizers import Tokenizer

        return Tokenizer.from_file(path)

    def encode(texts: list[str]) -> list[list[int]]:
        return [whole().encode(t, add_special_tokens=False).ids if PLAIN(t) else quick.encode(t, allowed_special="all") for t in texts]

    return encode


def cut(length: int, limit: int) -> list[tuple[int, int]]:
    """(start, length) of each piece; the first takes the remainder."""
    first = length % limit or min(length, limit)
    return [(0, first)] + [(s, limit) for s in range(first, length, limit)]


def tokenized(docs: DataFrame, path: str, end_id: int, limit: int, with_ids: bool) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]) of every document."""

    @trimmed
    def run(batches):
        encode = _tokenizer(path)
        for ids, texts in _slices(batches):
            out = []
            for k, tokens in enumerate(encode(texts)):
                tokens.append(end_id)
                raw = np.array(tokens, "<u4")
                for p, (s, n) in enumerate(cut(len(raw), limit)):
                    out.append((k, p, s, n, zlib.crc32(raw[s:s + n].tobytes()), raw[s:s + n] if with_ids else None))
            at, piece, start, length, crc, values = zip(*out)
            cols = [ids.take(pa.array(at)), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            if with_ids:
                cols.append(pa.array([v.astype(np.int64) for v in values], pa.list_(pa.int64())))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(cols, names)

    kind = dict(docs.select(docs["doc_id"]).dtypes)["doc_id"]
    schema = f"doc_id {kind}, piece int, start long, length long, ids_crc32 long" + ", ids array<long>" * with_ids
    return docs.select(docs["doc_id"], docs["text"]).mapInArrow(run, schema)


def fullest(counts: dict[int, int], limit: int) -> dict[int, int]:
    """The combination of available lengths, the longest always in it, with the least slack."""
    top = max(counts)
    reach, full = 1, 1 << (limit - top)
    mask = (full << 1) - 1
    steps = []
    for n in sorted(counts, reverse=True):
        have = counts[n] - (n == top)
        # Multiplicities by binary splitting: 1, 2, 4, ... copies of the length.
        have, unit = min(have, (limit - top) // n), 1
        while have > 0:
            take = min(unit, have)
            steps.append((n, take, reach))
            reach |= (reach << (n * take)) & mask
            have, unit = have - take, unit * 2
            if reach & full:
                break
        if reach & full:
            break
    left, chosen = reach.bit_length() - 1, {top: 1}
    for n, take, before in reversed(steps):
        if not before >> left & 1:
            left -= n * take
            chosen[n] = chosen.get(n, 0) + take
    return chosen


def plan(counts: dict[int, int], limit: int) -> list[tuple[dict[int, int], int]]:
    """Patterns with the number of bins each fills; uses up all of ``counts``."""
    counts, out = {n: c for n, c in counts.items() if c}, []
    while counts:
        chosen = fullest(counts, limit)
        times = min(counts[n] // k for n, k in chosen.items())
        out.append((chosen, times))
        for n, k in chosen.items():
            counts[n] -= k * times
            if not counts[n]:
                del counts[n]
    return out


def places(patterns: list[tuple[dict[int, int], int]]) -> dict[int, list[tuple[int, int, int, int]]]:
    """length -> (first rank, first bin, pieces a bin, offset of the first) in rank order."""
    table: dict[int, list] = {}
    used: dict[int, int] = {}
    bin_no = 0
    for chosen, times in patterns:
        offset = 0
        for n in sorted(chosen, reverse=True):
            k = chosen[n]
            table.setdefault(n, []).append((used.get(n, 0), bin_no, k, offset))
            used[n] = used.get(n, 0) + k * times
            offset += n * k
        bin_no += times
    return table


def pack_documents(docs: DataFrame, path: str, end_id: int = 2, limit: int = 1024, with_ids: bool = True) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset[, ids]) for every piece."""
    table = scratch.store(tokenized(docs, path, end_id, limit, with_ids).withColumn("row", F.monotonically_increasing_id()), "pieces")
    # A full piece is a sequence by itself and needs no rank: most rows of long texts, at any number of tasks.
    full = table.where(F.col("length") == limit).withColumns({"sequence_id": F.col("row") + F.lit(FULL), "offset": F.lit(0).cast("long")}).drop("row")
    salted = table.where(F.col("length") < limit).drop("row").withColumn("salt", F.pmod(F.xxhash64("doc_id", "start"), F.lit(SALTS)).cast("int"))
    cells = salted.groupBy("length", "salt").count().orderBy("length", "salt").collect()  # at most limit * SALTS rows
    counts: dict[int, int] = {}
    offsets = []
    for r in cells:
        offsets.append((r["length"], r["salt"], counts.get(r["length"], 0)))
        counts[r["length"]] = counts.get(r["length"], 0) + r["count"]
    where = places(plan(counts, limit))
    starts = {n: [x[0] for x in rows] for n, rows in where.items()}
    offset_of = {(n, s): o for n, s, o in offsets}

    def assign(batches):
        for batch in batches:
            rows = pa.Table.from_batches([batch])
            seq, off = [], []
            for n, s, r in zip(rows["length"].to_pylist(), rows["salt"].to_pylist(), rows["rank"].to_pylist()):
                rank = offset_of[n, s] + r - 1
                first, bin_no, k, at = where[n][bisect_right(starts[n], rank) - 1]
                seq.append(bin_no + (rank - first) // k)
                off.append(at + (rank - first) % k * n)
            rows = rows.drop_columns(["salt", "rank"]).append_column("sequence_id", pa.array(seq, pa.int64())).append_column("offset", pa.array(off, pa.int64()))
            yield from rows.to_batches()

    ranked = salted.withColumn("rank", F.row_number().over(Window.partitionBy("length", "salt").orderBy("doc_id", "start", "ids_crc32")))
    schema = ", ".join(f"{n} {t}" for n, t in table.dtypes if n != "row") + ", sequence_id long, offset long"
    return ranked.mapInArrow(assign, schema).unionByName(full)


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, ids): the packed sequences themselves, each at most the limit long."""
    return packed.groupBy("sequence_id").agg(
        F.flatten(F.transform(F.sort_array(F.collect_list(F.struct("offset", "ids"))), lambda x: x["ids"])).alias("ids"))
