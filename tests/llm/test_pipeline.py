"""The pipeline's stages, one by one, against brute force; near copies against exact similarity."""

import random
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")

from keyrun.llm import fingerprint_index, lines, quality, scratch, simhash, toxicity  # noqa: E402

from .test_operators import SCHEMA, WORDS, corpus, low_id, words  # noqa: E402

VOCAB = [a + b for a in WORDS for b in WORDS]


def sets(t, n=5):
    w = (t or "").encode().lower().split()
    return {b" ".join(w[k:k + n]) for k in range(max(1, len(w) - n + 1))} if w else set()


def near_corpus():
    r = random.Random(11)
    rows = []
    for base in range(40):
        t = [r.choice(VOCAB) for _ in range(r.randrange(60, 300))]
        rows.append(t)
        for edits in (0, 1, 2, 3, 6, 20):
            u = list(t)
            for _ in range(edits):
                u[r.randrange(len(u))] = r.choice(VOCAB)
            rows.append(u)
    r.shuffle(rows)
    return [(i, "the of and " + " ".join(t), "en", "s", 0) for i, t in enumerate(rows)]


def test_near_copies(spark):
    rows = near_corpus()
    got = {r["doc_id"]: r["root"] for r in simhash.near_copies(spark.createDataFrame(rows, SCHEMA)).collect()}
    s = [sets(t) for _, t, *_ in rows]
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    close = 0
    for a in range(len(rows)):
        for b in range(a):
            both = len(s[a] & s[b])
            if both and both >= 0.8 * (len(s[a]) + len(s[b]) - both):
                close += 1
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    want = {i: find(i) for i in range(len(rows)) if find(i) != i}
    assert close > 50
    assert all(i in want for i in got)  # nothing joined below the similarity
    assert sum(i in got for i in want) >= 0.97 * len(want)


def test_large_group_of_near_copies_stays_connected(spark):
    r = random.Random(5)
    base = [r.choice(VOCAB) for _ in range(150)]
    rows = []
    for i in range(500):
        u = list(base)
        for _ in range(r.randrange(0, 5)):
            u[r.randrange(len(u))] = r.choice(VOCAB)
        rows.append((i, " ".join(u), "en", "s", 0))
    s = [sets(t) for _, t, *_ in rows]
    seen, stack = {0}, [0]
    while stack:
        a = stack.pop()
        for b in range(len(rows)):
            if b not in seen:
                both = len(s[a] & s[b])
                if both >= 0.8 * (len(s[a]) + len(s[b]) - both):
                    seen.add(b)
                    stack.append(b)
    got = {x["doc_id"] for x in simhash.near_copies(spark.createDataFrame(rows, SCHEMA)).where("root = 0").collect()} | {0}
    assert got <= seen and len(got) >= 0.98 * len(seen) > 300


def linked(rows):
    """{doc_id: smallest of its group} by brute force over all pairs."""
    s = [sets(t) for _, t, *_ in rows]
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            both = len(s[a] & s[b])
            if both >= 0.8 * (len(s[a]) + len(s[b]) - both):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in range(len(rows)) if find(i) != i}


def crowded_corpus(n=400, seed=3):
    """Copies of one text so far from each other that few pairs, and seldom the nearest, pass the similarity."""
    r = random.Random(seed)
    base = [r.choice(VOCAB) for _ in range(200)]
    rows = []
    for i in range(n):
        u = list(base)
        for _ in range(r.choice((3, 4))):
            u[r.randrange(len(u))] = r.choice(VOCAB)
        rows.append((i, " ".join(u), "en", "s", 0))
    return rows


def test_no_pair_of_a_crowded_bucket_is_left_out(spark):
    rows = crowded_corpus()
    want = linked(rows)
    got = {r["doc_id"]: r["root"] for r in simhash.near_copies(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert len(want) > 100 and set(got) <= set(want)
    assert len(got) >= 0.98 * len(want)


def test_distant_ids_of_a_large_bucket_meet(spark):
    rows = [(i, *x) for i, (_, *x) in enumerate(crowded_corpus())]
    half = len(rows) // 2
    r = random.Random(8)
    for k in range(0, half, 4):  # a near copy far away in the order of ids
        u = rows[k][1].split()
        u[r.randrange(len(u))] = r.choice(VOCAB)
        rows[half + k] = (half + k, " ".join(u), "en", "s", 0)
    want = linked(rows)
    got = {x["doc_id"]: x["root"] for x in simhash.near_copies(spark.createDataFrame(rows, SCHEMA), bucket=32).collect()}
    assert set(got) <= set(want) and len(got) >= 0.98 * len(want)


def test_crowded_texts_that_cannot_be_similar_are_not_paired(spark, monkeypatch):
    r = random.Random(4)
    base = [r.choice(VOCAB) for _ in range(200)]
    rows = []
    for i in range(400):  # within the loose radius of most others, similarity about 0.6
        u = list(base)
        for _ in range(5):
            u[r.randrange(len(u))] = r.choice(VOCAB)
        rows.append((i, " ".join(u), "en", "s", 0))
    stored = {}
    real = scratch.store

    def store(df, name, by=None):
        out = real(df, name, by)
        stored[name] = stored.get(name, 0) + out.count()
        return out

    monkeypatch.setattr(scratch, "store", store)
    want = linked(rows)
    got = {x["doc_id"]: x["root"] for x in simhash.near_copies(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert "left" in stored and stored["left"] <= 5 * len(rows)  # of 79800 pairs
    assert set(got) <= set(want) and len(got) >= 0.98 * len(want)


def test_pairs_of_a_group_come_up_once_and_bounded_by_its_rows():
    r = np.random.default_rng(9)
    plan = simhash.table_plan(20_000)
    base = r.integers(0, 1 << 63, simhash.WIDE, np.uint64)
    fp = np.repeat(base[None], 300, 0)
    for row in fp:  # most pairs lie within the loose radius
        for b in r.choice(64 * simhash.WIDE, 26, replace=False).tolist():
            row[b // 64] ^= np.uint64(1 << b % 64)
    key, ids, rows = [], [], []
    for got in simhash._keys(*plan)([pa.RecordBatch.from_arrays([pa.array(range(len(fp))), pa.array([x.tobytes() for x in fp])], ["id", "fp"])]):
        key.append(np.asarray(got.column(0)))
        ids.append(np.asarray(got.column(1)))
    key, ids = np.concatenate(key), np.concatenate(ids)
    order = np.lexsort((ids, key))
    key, ids = key[order], ids[order]
    batches = [pa.RecordBatch.from_arrays([pa.array(key[k:k + 500]), pa.array(ids[k:k + 500]), pa.array([fp[i].tobytes() for i in ids[k:k + 500]])], ["key", "id", "fp"]) for k in range(0, len(key), 500)]
    for got in simhash._wide_pairs(simhash.BUCKET, plan)(iter(batches)):
        rows += got.to_pylist()
    pairs = [(x["a"], x["b"]) for x in rows if not x["open"]]
    opened = {(x["a"], x["b"]) for x in rows if x["open"]}
    assert len(pairs) == len(set(pairs)) and len(rows) <= simhash.ROOM * len(key)
    table = {t: dict(zip(ids[key >> 40 == t].tolist(), key[key >> 40 == t].tolist())) for t in range(plan[1])}
    close, met = 0, set(pairs)
    for a in range(len(fp)):
        for b in range(a + 1, len(fp)):
            first = next((t for t in range(plan[1]) if table[t][a] == table[t][b]), None)
            if first is not None and int(np.bitwise_count(fp[a] ^ fp[b]).sum()) <= simhash.LOOSE:
                close += 1  # a candidate, or both rows are open where they first meet
                assert (a, b) in met or {(table[first][a], a), (table[first][a], b)} <= opened
    assert close > 5000 and opened


def test_stages_keep_no_text_twice(spark, monkeypatch):
    df = spark.createDataFrame(corpus(), SCHEMA)
    stored, gone = {}, []
    real, real_drop = scratch.store, scratch.drop_path

    def store(df, name, by=None):
        out = real(df, name, by)
        stored.setdefault(name, []).append(out)
        return out

    monkeypatch.setattr(scratch, "store", store)
    monkeypatch.setattr(scratch, "drop_path", lambda spark, path: (gone.append(path), real_drop(spark, path)))
    lines.dedup_lines(df).count()
    assert str(stored["found"][0].schema).count("'text'") == 1
    out = fingerprint_index.dedup_rows(df)
    assert all(x.keyrun_path in gone for x in stored["result"]) and stored["changed"][-1].keyrun_path not in gone
    want = fingerprint_index.dedup(df, texts=True).where("n_removed > 0")
    assert 0 < want.count() == stored["changed"][-1].count() < df.count() == out.count()


def test_parity_bitmaps_rule_out_no_similar_pair():
    r = np.random.default_rng(6)
    ruled = 0
    for n in (0, 1, 2, 5, 9, 40, 300, 3000):
        for gone in (0, 1, n // 20, n // 9, n // 8, n // 3):
            for more in (0, n // 9, n // 4, n // 3):
                h = r.integers(0, 1 << 63, n + more, np.uint64)
                x, y = h[:n], h[min(gone, n):]
                both = len(np.intersect1d(x, y))
                a, b = (np.frombuffer(simhash.parity_bitmap(z), "<u8")[None] for z in (x, y))
                ok = bool(simhash.may_be_similar(a, b, 0.8)[0])
                assert ok or both < 0.8 * (len(x) + len(y) - both)
                ruled += not ok
    assert ruled > 50


def test_rows_without_passages(spark):
    rows = corpus()
    df = spark.createDataFrame(rows, SCHEMA)
    out = fingerprint_index.dedup_rows(df)
    assert out.columns == df.columns and out.count() == len(rows)
    left = Counter((r["doc_id"], len(words(r["text"]))) for r in out.collect())
    want = Counter((r["doc_id"], r["n_words"] - r["n_removed"]) for r in fingerprint_index.contract(df).collect())
    assert left == want


def test_pipeline_end_to_end(spark, tmp_path):
    rows = near_corpus() + [(i + 10_000, t, *x) for i, (_, t, *x) in enumerate(corpus(6, 60))]
    spark.createDataFrame(rows, SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality_rules", "line_dedup", "near_dedup", "substring_dedup", "best_fit_packing"]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, str(tmp_path))
        if k < 4:
            assert out.columns == docs.columns
            assert out.count() <= docs.count()
            out.write.parquet(f"{tmp_path}/stage{k}")
            out = spark.read.parquet(f"{tmp_path}/stage{k}")
        if k == 0:
            kept = {r["doc_id"] for r in quality.contract(docs).where("kept").collect()}
            assert {r["doc_id"] for r in out.collect()} == kept
        docs = out
    whole = corpus_pipeline.run(spark, str(tmp_path))
    assert Counter(map(tuple, whole.drop("sequence_id", "offset").collect())) == Counter(map(tuple, docs.drop("sequence_id", "offset").collect()))


def test_toxicity(spark):
    r = random.Random(2)
    bad = ["idiot", "moron", "zzgrump"]
    rows, labels = [], []
    for i in range(600):
        toxic = i % 6 == 0
        t = [r.choice(VOCAB) for _ in range(60)]
        if toxic:
            for _ in range(4):
                t.insert(r.randrange(60), r.choice(bad))
        rows.append((i, " ".join(t) if i % 97 else None, "en", "s", 0))
        if i % 2 == 0 and i % 97:
            labels.append((i, 1, int(toxic)))
    docs = spark.createDataFrame(rows, SCHEMA)
    lab = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    out = toxicity.score_documents(docs, toxicity.fit(docs, lab)).collect()
    assert len(out) == 600 and all(0 <= x["score"] <= 1 and x["predicted"] == int(x["score"] >= 0.5) for x in out)
    wrong = [x for x in out if x["doc_id"] % 97 and x["held_out"] and x["predicted"] != int(x["doc_id"] % 6 == 0)]
    assert len(wrong) <= 3
    none = toxicity.score_documents(docs, toxicity.fit(docs, lab.where("false"))).collect()
    assert len(none) == 600
    assert low_id(None) < 0
