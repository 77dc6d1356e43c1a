"""Every operator and stage on empty tables, null columns and clashing extra column names."""

import pytest
from pyspark.sql import functions as F

from keyrun import _tokenizer_assets as P
from keyrun.llm import bpe, bwt, fingerprint_index, lines, packing, quality, sharding, simhash, topk, toxicity

from .test_operators import SCHEMA, corpus

EXTRA = ["_row", "_id", "_gone", "_t", "_w", "_chunks", "fp", "block", "ids", "lot", "part", "salt", "rank", "length", "root", "n_words", "kept", "key", "_key", "_text", "_was", "a", "b"]

CONTRACTS = {
    "quality": quality.contract, "sharding": sharding.shard_documents, "simhash": simhash.near_duplicates, "substring": fingerprint_index.contract,
    "bwt": bwt.contract, "lines": lines.contract, "packing": lambda d: packing.pack_documents(d, P.path("byte_bpe_50k.json")),
    "bpe": lambda d: bpe.encode_documents(d, P.path("byte_bpe_50k.tiktoken"), P.PATTERN),
}
ROWS = {"quality": quality.filter_documents, "lines": lines.dedup_lines, "near": simhash.one_of_each, "substring": fingerprint_index.dedup_rows}


@pytest.fixture(scope="module")
def wide(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("wide") / "documents.parquet")
    df = spark.createDataFrame(corpus(3, 40), SCHEMA)
    df.withColumns({c: F.lit(c) for c in EXTRA}).write.parquet(path)
    return spark.read.parquet(path)


@pytest.mark.parametrize("name", sorted(CONTRACTS))
def test_contract(spark, wide, name):
    assert CONTRACTS[name](wide.limit(0)).count() == 0
    plain = CONTRACTS[name](wide.select("doc_id", "text"))
    got = CONTRACTS[name](wide)
    assert got.columns == plain.columns
    if name != "packing":
        assert got.count() == wide.count()
    nulls = spark.createDataFrame([(None, None), (None, None), (1, None)], "doc_id long, text string")
    assert CONTRACTS[name](nulls).count() == 3


@pytest.mark.parametrize("name", sorted(ROWS))
def test_rows(spark, wide, name):
    out = ROWS[name](wide)
    assert out.columns == wide.columns and {r["block"] for r in out.collect()} <= {"block"}
    assert ROWS[name](wide.limit(0)).count() == 0
    nulls = spark.createDataFrame([(None, None, None), (1, None, "x")], "doc_id long, text string, lang string")
    assert ROWS[name](nulls).count() == (0 if name == "quality" else 2)


def test_search_and_scores_on_empty_tables(spark, wide):
    v = spark.createDataFrame([], "vec_id long, embedding array<float>, label int")
    assert topk.search(v, v).count() == 0
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    out = toxicity.score_documents(wide, toxicity.fit(wide, labels))
    assert out.count() == wide.count() and out.where("score is null or predicted is null or held_out is null").isEmpty()
    assert toxicity.score_documents(wide.limit(0), toxicity.Model()).count() == 0
