"""Operators against brute force on small fixtures with nulls, ties, copies and long texts."""

import hashlib
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from keyrun.llm import bpe, bwt, fingerprint_index, lines, packing, quality, scratch, sharding, simhash, topk, toxicity

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi pi rho sigma tau ünïcode étude".split()
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def corpus(seed=1, n=120):
    r = random.Random(seed)
    prose = lambda k: " ".join(r.choice(WORDS) for _ in range(k))
    shared = [prose(30) + "\n" + prose(12) + "\n" + prose(9) for _ in range(3)]
    rows = []
    for i in range(n):
        kind = i % 8
        if kind == 0:
            t = prose(40) + "\n" + r.choice(shared) + "\t\n" + prose(20)
        elif kind == 1 and rows:
            t = r.choice(rows)[1]
        elif kind == 2:
            t = prose(15) + " " + shared[0][: r.randrange(40, 150)] + " " + prose(5)
        elif kind == 3:
            t = r.choice(["", None, "  \n\t", "one", "one two", "ab" * 60, "\x00 nul"])
        elif kind == 4:
            t = "spam spam " * 60 + prose(30)
        else:
            t = prose(r.randrange(5, 120))
        rows.append((i * 3 + 1, t, "en", "s", 0))
    rows += [(None, shared[1], "en", "s", 0), (7, rows[2][1], "en", "s", 0), (7, rows[2][1], "en", "s", 0), (10**6, prose(30000), "en", "s", 0)]
    r.shuffle(rows)
    return rows


@pytest.fixture(scope="module")
def docs(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("docs") / "documents.parquet")
    spark.createDataFrame(corpus(), SCHEMA).repartition(5).write.parquet(path)
    return spark.read.parquet(path)


EMPTY = "doc_id long, text string"


def words(t):
    return (t or "").encode().split()


def key(rows):
    return sorted(rows, key=repr)


def low_id(i):
    return -(1 << 63) if i is None else i


def test_quality(spark, docs):
    got = {(r["doc_id"], r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) for r in quality.contract(docs).collect()}
    want = set()
    for i, t, *_ in corpus():
        t = t or ""
        w = [x.decode() for x in words(t)]
        n, seen = len(w), defaultdict(list)
        for k in range(n - 7):
            seen[tuple(w[k:k + 8])].append(k)
        rep = {k + j for v in seen.values() if len(v) > 1 for k in v for j in range(8)}
        ln = [x for x in t.split("\n") if x.encode().split()]
        want.add((i, n, sum(map(len, w)), sum(t.count(c) for c in "#*$%&|<>"), len(ln) - len(set(ln)), len(rep), n < 20 or 100 * len(rep) > 30 * n))
    assert got == want
    kept = quality.filter_documents(docs)
    assert kept.columns == docs.columns and 0 < kept.count() < docs.count()
    assert quality.contract(spark.createDataFrame([], EMPTY)).count() == 0


def test_sharding(spark, docs):
    rows = corpus()
    total = sum(len((t or "").encode()) + 1 for _, t, *_ in rows)
    for law in ("bytes", "rows", "key"):
        got = sharding.shard_documents(docs, shards=4, law=law).collect()
        assert len(got) == len(rows)
        assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in got) == Counter((i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t, *_ in rows)
        by = defaultdict(list)
        for r in got:
            by[r["shard"]].append(r)
        assert all(sorted(r["slot"] for r in v) == list(range(len(v))) for v in by.values())
        if law == "rows":
            assert max(map(len, by.values())) - min(map(len, by.values())) <= 1
        if law == "key":
            assert all(r["grown_shard"] in (r["shard"], 4) for r in got) and any(r["grown_shard"] == 4 for r in got)
    even = sharding.shard_documents(docs.where("doc_id < 1000000"), shards=4).groupBy("shard").sum("size").collect()
    sizes = [r[1] for r in even]
    assert max(sizes) - min(sizes) < 0.05 * total
    assert sharding.shard_documents(spark.createDataFrame([], EMPTY)).count() == 0
    hot = spark.createDataFrame([(i, "same text" if i % 3 else f"text {i}") for i in range(900)], EMPTY)
    load = [r[1] for r in sharding.shard_documents(hot, shards=8).groupBy("shard").sum("size").collect()]
    assert len(load) == 8 and max(load) < 1.1 * min(load)


def test_sharding_keeps_groups_together(spark):
    rows = [(i, f"text {i % 200}" * (1 + i % 7)) for i in range(2000)]
    got = sharding.shard_documents(spark.createDataFrame(rows, EMPTY), shards=4).collect()
    where = defaultdict(set)
    for r in got:
        where[r["size"], r["text_crc32"]].add(r["shard"])
    assert all(len(s) == 1 for s in where.values())


def test_groups_that_fit_a_shard_stay_whole_in_the_given_table(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = sharding.shard_documents(d).join(d.select("doc_id", "text"), "doc_id").collect()
    where, load = defaultdict(set), Counter()
    for r in got:
        where[r["text"]].add(r["shard"])
        load[r["shard"]] += r["size"]
    assert all(len(s) == 1 for s in where.values())
    assert max(load.values()) < 1.01 * min(load.values()) and len(load) == 16


def test_packing_of_groups_against_a_plain_loop():
    """The same choice made one group and one shard at a time, without the moves at the end."""
    r = np.random.default_rng(8)
    v = np.concatenate([r.integers(1, 400, (60, 3)), r.integers(1, 20, (200, 3))]).astype(float)
    share = v.sum(0) / 5
    left, want = [[1.002] * 3 for _ in range(5)], []
    for i in sorted(range(len(v)), key=lambda i: (-max(v[i] / share), i)):
        x = v[i] / share
        fits = [s for s in range(5) if all(left[s][d] >= x[d] for d in range(3))]
        score = {s: sum(left[s][d] * x[d] for d in range(3)) for s in fits} or {s: min(left[s][d] - x[d] for d in range(3)) for s in range(5)}
        s = max(score, key=lambda s: (round(score[s], 12), -s))
        left[s] = [left[s][d] - x[d] for d in range(3)]
        want.append((i, s))
    plain = sharding._even
    try:
        sharding._even = lambda v, out, shards: out
        got = sharding.pack(v, 5)
    finally:
        sharding._even = plain
    assert sum(got[i] == s for i, s in want) >= 0.98 * len(want)
    final = sharding.pack(v, 5)
    for d in range(3):
        load = np.bincount(final, v[:, d], 5)
        assert load.max() < (1.002 if d == 0 else 1.03) * load.mean()


def test_bpe_equals_library(spark, docs):
    import base64

    from keyrun import _tokenizer_assets as P
    import tiktoken

    path = P.path("byte_bpe_50k.tiktoken")
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    lib = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = bpe.encode_documents(docs, path, P.PATTERN).collect()
    want = Counter()
    for i, t, *_ in corpus():
        ids = np.array(lib.encode_ordinary(t or ""), "<u4")
        want[i, len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()] += 1
    assert Counter((r["doc_id"], r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in got) == want
    codec = bpe.TextCodec(path, P.PATTERN)
    for t in ["x" * 5000, "日本語テキスト" * 50, "á‍\U0001f600!!  \n\n  é", "ab" * 70, "".join(map(chr, range(1, 900)))]:
        assert np.frombuffer(codec.encode([t])[0], "<u4").tolist() == lib.encode_ordinary(t)
    back = bpe.decode_documents(bpe.encode_documents(docs, path, P.PATTERN), path, P.PATTERN)
    assert Counter((r["doc_id"], r["text"]) for r in back.collect()) == Counter((i, t or "") for i, t, *_ in corpus())


def test_packing(spark, docs):
    from keyrun import _tokenizer_assets as P
    from tokenizers import Tokenizer

    path = P.path("byte_bpe_50k.json")
    tk = Tokenizer.from_file(path)
    got = packing.pack_documents(docs, path).collect()
    want = Counter()
    for i, t, *_ in corpus():
        ids = tk.encode(t or "", add_special_tokens=False).ids + [2]
        for p, (s, n) in enumerate(packing.cut(len(ids), 1024)):
            want[i, p, s, n, tuple(ids[s:s + n])] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], tuple(r["ids"])) for r in got) == want
    bins = defaultdict(list)
    for r in got:
        assert zlib.crc32(np.array(r["ids"], "<u4").tobytes()) == r["ids_crc32"]
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for v in bins.values():
        at = 0
        for o, n in sorted(v):
            assert o == at
            at += n
        assert at <= 1024
    total = sum(r["length"] for r in got)
    assert len(bins) <= -(-total // 1024) + 1
    encode = packing._tokenizer(path)
    odd = ["<|endoftext|> x", "   y", "日本語 ١٢٣", "a\x0b\x0cb\x85c", "tab\t\tend  ", "naïve  café\n\n"]
    assert encode(odd) == [e.ids for e in tk.encode_batch(odd, add_special_tokens=False)]
    assert packing.pack_documents(spark.createDataFrame([], EMPTY), path).count() == 0


def test_bin_plan_is_exact_on_random_histograms():
    r = random.Random(3)
    for _ in range(30):
        limit = r.choice([10, 37, 64])
        counts = {r.randrange(1, limit + 1): r.randrange(1, 9) for _ in range(8)}
        plan = packing.plan(counts, limit)
        used = Counter()
        for chosen, times in plan:
            assert sum(n * k for n, k in chosen.items()) <= limit and times >= 1
            for n, k in chosen.items():
                used[n] += k * times
        assert used == Counter(counts)


def test_topk(spark):
    r = np.random.default_rng(5)
    rows = [(i, r.normal(size=8).astype(float).tolist(), 1) for i in range(400)]
    rows += [(400 + i, rows[i][1], 0) for i in range(30)]
    rows += [(500, None, 0), (550, [1.0, None] + [0.0] * 6, 0), (600, [float("nan")] * 8, 0), (650, [0.5] * 4, 0), (651, [0.25] * 4, 0), (None, [1.0] * 8, 0), (50, rows[50][1], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").repartition(6)
    got = sorted((x["query_id"], x["rank"], x["vec_id"], x["score"]) for x in topk.search(df, df.where("vec_id % 50 = 0"), k=5).collect())
    usable = [(i, np.floor(256 * np.array(v, np.float32).astype(float))) for i, v, _ in rows if i is not None and v and None not in v and np.isfinite(v).all()]
    want = []
    for i in sorted({i for i, _ in usable if i % 50 == 0}):
        q = next(v for j, v in usable if j == i)
        best = sorted((-int(q @ v), j) for j, v in usable if j != i and len(v) == len(q))[:5]
        want += [(i, k + 1, j, -s) for k, (s, j) in enumerate(best)]
    assert got == sorted(want)
    small = sorted((x["query_id"], x["rank"], x["vec_id"], x["score"]) for x in topk.search(df, df.where("vec_id % 50 = 0"), k=5, block=1, bits=2, rows=20).collect())
    assert small == got
    assert topk.search(spark.createDataFrame([], df.schema), df, k=5).count() == 0 == topk.search(df, df.limit(0), k=5).count()
    e = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    asked = e.where("vec_id % 50 = 0")
    reads = topk.survivors(e, asked).agg({"reads": "sum"}).first()[0]
    pairs = asked.count() * (e.count() - 1)
    assert 5 * asked.count() <= reads < pairs / 20


def brute_fp(t):
    import xxhash

    w = words((t or "").encode().lower().decode())
    if not w:
        return 0
    grams = [b" ".join(w[k:k + 3]) for k in range(max(1, len(w) - 2))]
    h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash(spark, docs):
    got = simhash.near_duplicates(docs).collect()
    rows = [(i, brute_fp(t)) for i, t, *_ in corpus()]
    fps = sorted({f for _, f in rows})
    root = {f: f for f in fps}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, a in enumerate(fps):
        for b in fps[:k]:
            if bin(a ^ b).count("1") <= 3:
                root[find(a)] = find(b)
    low = {}
    for i, f in rows:
        if i is not None:
            low[find(f)] = min(i, low.get(find(f), i))
    assert Counter((r["doc_id"], r["fingerprint"], r["component_id"]) for r in got) == Counter((i, f"{f:016x}", low.get(find(f))) for i, f in rows)


@pytest.mark.parametrize("bucket", [8, 4096])
def test_bit_sliced_links_match_brute_force(spark, bucket, monkeypatch):
    r = np.random.default_rng(bucket)
    centers = r.integers(0, 2**63, 12, dtype=np.uint64)
    fps = set(r.integers(0, 2**63, 150, dtype=np.uint64).tolist())
    for c in centers.tolist():
        for _ in range(40):
            x = c
            for b in r.integers(0, 64, r.integers(1, 6)).tolist():
                x ^= 1 << b
            fps.add(x)
    fps = np.array(sorted(fps), np.uint64)
    pairs = {(int(a), int(b)) for i, j in simhash.close_pairs(fps, 3) for a, b in zip(fps[i], fps[j])}
    want = {(int(a), int(b)) for k, a in enumerate(fps) for b in fps[k + 1:] if bin(int(a) ^ int(b)).count("1") <= 3}
    assert pairs == want
    i, j = (x.ravel() for x in np.meshgrid(np.arange(len(fps)), np.arange(len(fps))))
    near = simhash.close_lanes(fps[i[:70000]], fps[j[:70000]], 3)
    assert near.tolist() == [bin(int(fps[a]) ^ int(fps[b])).count("1") <= 3 for a, b in zip(i[:70000], j[:70000])]
    monkeypatch.setattr(simhash, "BUCKET", bucket)
    df = spark.createDataFrame([(int(np.uint64(f).astype(np.int64)),) for f in fps], "fp long")
    got = {r["node"]: r["root"] for r in simhash.components(simhash.link_fingerprints(df, 3)).collect()}
    lab = simhash.forest(len(fps), [(np.array([np.searchsorted(fps, np.uint64(a))]), np.array([np.searchsorted(fps, np.uint64(b))])) for a, b in want])
    groups = defaultdict(set)
    for k, f in enumerate(fps.view(np.int64).tolist()):
        groups[lab[k]].add(f)
    for g in groups.values():
        if len(g) > 1:
            assert {got[f] for f in g} == {min(g)}
        else:
            assert not g & got.keys()


def brute_words(rows, window=13):
    low = {}
    for i, t in rows:
        w = words(t)
        for k in range(len(w) - window + 1):
            g = tuple(w[k:k + window])
            low[g] = min(low_id(i), low.get(g, low_id(i)))
    out = Counter()
    for i, t in rows:
        w = words(t)
        gone = set()
        for k in range(len(w) - window + 1):
            if low[tuple(w[k:k + window])] < low_id(i):
                gone |= set(range(k, k + window))
        kept = b" ".join(x for k, x in enumerate(w) if k not in gone)
        out[i, len(w), len(gone), hashlib.sha256(kept).hexdigest()] += 1
    return out


def test_fingerprint_index(spark, docs):
    rows = [(i, t) for i, t, *_ in corpus()]
    got = fingerprint_index.contract(docs).collect()
    assert Counter(map(tuple, got)) == brute_words(rows)
    assert Counter(map(tuple, fingerprint_index.dedup(docs, batches=1).collect())) == brute_words(rows)
    text = fingerprint_index.dedup(docs, texts=True).collect()
    assert Counter((r["doc_id"], len(r["text"].encode().split())) for r in text) == Counter((r["doc_id"], r["n_words"] - r["n_removed"]) for r in got)
    assert fingerprint_index.contract(spark.createDataFrame([], EMPTY)).count() == 0


def test_fingerprint_index_is_incremental(spark):
    rows = sorted((i, t) for i, t, *_ in corpus(4, 90) if i is not None)
    want, got, runs = brute_words(rows), Counter(), []
    index = fingerprint_index.FingerprintIndex(spark, parts=4, fan_in=2)
    for k in range(0, len(rows), 20):
        s, e = k, k + 20
        while 0 < s < len(rows) and rows[s][0] == rows[s - 1][0]:
            s += 1
        while e < len(rows) and rows[e][0] == rows[e - 1][0]:
            e += 1
        got += Counter(map(tuple, index.add(spark.createDataFrame(rows[s:e], EMPTY)).collect()))
        runs.append(len(index.runs))
        index = fingerprint_index.FingerprintIndex.open(spark, index.path)
    assert got == want
    assert runs[:5] == [1, 2, 1, 2, 1] and len(index.blocks) == len(runs)  # every third batch merges the runs


def test_fingerprint_index_reads_old_texts_only_for_hits(spark, monkeypatch):
    prose = lambda k, n: " ".join(f"w{k}x{j}" for j in range(n))
    index = fingerprint_index.FingerprintIndex(spark, parts=3)
    index.add(spark.createDataFrame([(1, prose(1, 60))], EMPTY)).collect()
    index.add(spark.createDataFrame([(2, prose(2, 60))], EMPTY)).collect()
    seen, ask = [], fingerprint_index.ask

    def watched(blocks, hits, fresh, *rest):
        if not fresh:
            seen.append(blocks.join(hits.select("block").distinct(), "block", "left_semi").selectExpr("ids[0] as i").collect())
        return ask(blocks, hits, fresh, *rest)

    monkeypatch.setattr(fingerprint_index, "ask", watched)
    got = index.add(spark.createDataFrame([(3, prose(2, 30) + " " + prose(3, 40)), (4, prose(3, 20))], EMPTY)).collect()
    assert {(r["doc_id"], r["n_removed"]) for r in got} == {(3, 30), (4, 20)}
    assert [[r["i"] for r in s] for s in seen] == [[2]]


def test_many_ranges_are_reached_over_coarse_ones(spark, docs, monkeypatch):
    monkeypatch.setattr(fingerprint_index, "MERGED", 2)
    monkeypatch.setattr(fingerprint_index, "CHUNK", 1000)
    rows = [(i, t) for i, t, *_ in corpus()]
    blocks = fingerprint_index.scratch.store(fingerprint_index.pack_blocks(docs), "blocks")
    index = fingerprint_index.FingerprintIndex(spark, parts=11, coarse=4)
    assert index.parts == 12
    assert Counter(map(tuple, index.add_blocks(blocks).collect())) == brute_words(rows)


def brute_bytes(rows, window=50):
    low = {}
    for i, t in rows:
        b = (t or "").encode()
        for k in range(len(b) - window + 1):
            g = b[k:k + window]
            low[g] = min(low_id(i), low.get(g, low_id(i)))
    out = Counter()
    for i, t in rows:
        b = (t or "").encode()
        gone = bytearray(len(b))
        for k in range(len(b) - window + 1):
            if low[b[k:k + window]] < low_id(i):
                gone[k:k + window] = b"\1" * window
        spans = sum(1 for k, g in enumerate(gone) if g and (k == 0 or not gone[k - 1]))
        out[i, len(b), sum(gone), spans, hashlib.sha256(bytes(x for x, g in zip(b, gone) if not g)).hexdigest()] += 1
    return out


def test_bwt(spark, docs, monkeypatch):
    rows = [(i, t) for i, t, *_ in corpus()]
    want = brute_bytes(rows)
    assert Counter(map(tuple, bwt.contract(docs).collect())) == want
    assert bwt.contract(spark.createDataFrame([], EMPTY)).count() == 0


def test_bwt_rows_follow_parts_and_not_hash_ranges(spark, monkeypatch):
    """Many hash ranges a part, several blocks a row: one answer a block and part, same results."""
    monkeypatch.setattr(bwt, "RANGE_BYTES", 512)
    rows = [(i, t) for i, t, *_ in corpus(6, 60)]
    stored = {}
    real = scratch.store

    def store(df, name, by=None):
        out = stored[name] = real(df, name, by)
        return out

    monkeypatch.setattr(scratch, "store", store)
    got = bwt.contract(spark.createDataFrame(rows, "doc_id long, text string").repartition(12)).collect()
    assert Counter(map(tuple, got)) == brute_bytes(rows)
    blocks, parts = stored["blocks"].count(), scratch.shuffle_parts(spark)
    assert sum(len((t or "").encode()) for _, t in rows) // bwt.RANGE_BYTES > 3 * parts
    assert blocks > 8 and 0 < stored["answers"].count() <= blocks * parts


def test_transform_merge_finds_smallest_owner(monkeypatch):
    r = random.Random(9)
    monkeypatch.setattr(bwt, "SHARD", 700)
    texts = list({("".join(r.choice("ab") for _ in range(r.randrange(50, 90))) if r.random() < 0.3 else "ab" * 25 + "xyz"[: r.randrange(3)] + "q" * r.randrange(30)).encode() for _ in range(60)})
    ids = np.array([r.randrange(1000) for _ in texts])
    low = {}
    for t, i in zip(texts, ids.tolist()):
        for k in range(len(t) - 49):
            low[t[k:k + 50]] = min(i, low.get(t[k:k + 50], i))
    for t, got in zip(texts, bwt.smallest(texts, ids)):
        assert got.tolist() == [low[t[k:k + 50]] for k in range(len(t) - 49)]


def test_lines(spark, docs):
    rows = corpus()
    md5 = lambda s: hashlib.md5(s.encode()).hexdigest()

    def chunks(t):
        w = t.split("\n")
        h = [md5(x) for x in w]
        roll = [md5(h[k - 1] + h[k]) if k else "" for k in range(len(w))]
        at = lambda k: roll[k] if 0 <= k < len(roll) else ""
        starts = [0] + [k for k in range(1, len(w)) if at(k - 1) > at(k - 2) and at(k - 1) > at(k)]
        return [w[a:b] for a, b in zip(starts, starts[1:] + [len(w)])]

    first, held = {}, []
    for i, t, *_ in rows:
        for no, c in enumerate(chunks(t or "")):
            if sum(bool(x.encode().split()) for x in c) >= 2:
                place = (low_id(i), t or "", no)
                held.append(("\n".join(c), place))
    got = {(r["doc_id"], r["n_lines"], r["n_removed"]) for r in lines.contract(docs).collect()}
    assert {(i, n) for i, n, _ in got} == {(i, (t or "").count("\n") + 1) for i, t, *_ in rows}
    lowest = {}
    for t, place in held:
        lowest[t] = min(place[0::2], lowest.get(t, place[0::2]))
    want = Counter()
    for (i, text, no), t in {(p, t) for t, p in held if p[0] != -(1 << 63) and p[0] != 7}:
        want[i] += (t.count("\n") + 1) * ((i, no) > lowest[t])
    mine = Counter({i: r for i, _, r in got if i is not None and i != 7})
    assert sum(want.values()) > 0 and {i: n for i, n in want.items() if n} == {i: n for i, n in mine.items() if n}
    out = lines.dedup_lines(docs)
    assert out.columns == docs.columns and out.count() == len(rows)
    left = Counter()
    for i, t in {(r["doc_id"], r["text"]) for r in out.collect()}:
        left.update(t2 for t2 in [t] if t2)
    assert lines.contract(spark.createDataFrame([], EMPTY)).count() == 0


def test_toxicity_does_not_depend_on_where_rows_lie(spark):
    d, l = (spark.read.parquet(f"/root/testdata/sf0.01/{n}.parquet") for n in ("documents", "labels"))
    a, b = toxicity.fit(d, l), toxicity.fit(d.repartition(7, "text").unionByName(d.limit(50)), l.repartition(3))
    assert (a.bias, a.weights, a.strong) == (b.bias, b.weights, b.strong)
    # A score is the logistic of the bias, the voters' weights and the others' over the root of their number.
    got = {r["doc_id"]: (r["held_out"], r["score"], r["predicted"]) for r in toxicity.score_documents(d, a).collect()}
    for i, t in d.select("doc_id", "text").collect():
        known = sorted(v for v in toxicity.terms(t or "") if v in a.weights)
        z = a.bias + sum(a.weights[v] for v in known if v in a.strong) + sum(a.weights[v] for v in known if v not in a.strong) / max(len(known), 1) ** 0.5
        held, score, predicted = got[i]
        assert held == (zlib.crc32(str(i).encode()) % 5 == 0) and abs(score - 1 / (1 + np.exp(-z))) < 1e-9 and predicted == (score >= 0.5)
    # No held-out row trains, and both bounds hold.
    rows = toxicity.training_rows(d, l, 100, 50_000).collect()
    assert 0 < len(rows) <= 100 and sum(len(r["text"].encode()) for r in rows) <= 50_000
    assert all(zlib.crc32(str(r["doc_id"]).encode()) % 5 for r in rows)


def test_label_model_discounts_copies_of_a_voter():
    r = np.random.default_rng(3)
    y = (r.random(3000) < 0.2).astype(float)
    vote = lambda a, b: np.where(y > 0, r.random(3000) < a, r.random(3000) < b).astype(float)
    good = [vote(0.8, 0.02) for _ in range(3)]
    noisy = vote(0.5, 0.3)
    copies = [np.where(r.random(3000) < 0.98, noisy, 1 - noisy) for _ in range(12)]
    label = np.where(r.random(3000) < 0.95, y, 1 - y)
    post = toxicity.Model()._label_model(np.stack([*good, *copies, label], 1), label)
    assert ((post > 0.5) == (y > 0)).mean() > 0.97  # twelve copies of one weak voter do not outvote the rest


def test_hot_keys_join_like_any_other(spark):
    big = spark.range(5000).select(F.when(F.col("id") < 3000, 0).otherwise(F.col("id")).alias("k"), F.col("id").alias("v"))
    small = big.groupBy("k").agg(F.count("*").alias("n")).withColumn("w", F.col("k") * 2)
    got = fingerprint_index.scratch.join_hot(big, small, "k", least=100)
    assert got.exceptAll(big.join(small.drop("n"), "k").select(got.columns)).isEmpty() and got.count() == 5000
