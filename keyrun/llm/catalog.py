"""The ``opN_<name>`` queries and, where SQL can express them, their oracles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_topk_va_file(spark, sf_dir):
    from . import topk

    v = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return topk.search(v, v.where(v["vec_id"] % 50 == 0), k=5)


def op2_simhash(spark, sf_dir):
    from . import simhash

    return simhash.near_duplicates(_docs(spark, sf_dir), shingle=3, radius=3)


def op3_substring_dedup(spark, sf_dir):
    from . import fingerprint_index

    return fingerprint_index.contract(_docs(spark, sf_dir))


def op4_quality_rules(spark, sf_dir):
    from . import quality

    return quality.contract(_docs(spark, sf_dir))


def op5_suffix_array_dedup(spark, sf_dir):
    from . import bwt

    return bwt.contract(_docs(spark, sf_dir))


def op6_best_fit_packing(spark, sf_dir):
    from keyrun import _tokenizer_assets

    from . import packing

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    return packing.pack_documents(_docs(spark, sf_dir), path, end_id=2, limit=1024, with_ids=False)


def op7_sharding(spark, sf_dir):
    from . import sharding

    return sharding.shard_documents(_docs(spark, sf_dir), shards=16, law="bytes")


def op8_byte_bpe(spark, sf_dir):
    from keyrun import _tokenizer_assets

    from . import bpe

    return bpe.encode_documents(_docs(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, with_ids=False)


def op9_line_dedup(spark, sf_dir):
    from . import lines

    return lines.contract(_docs(spark, sf_dir))


def op10_toxicity(spark, sf_dir):
    from . import toxicity

    docs = _docs(spark, sf_dir)
    return toxicity.score_documents(docs, toxicity.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def queries() -> dict:
    return {f.__name__: f for f in (
        op1_topk_va_file, op2_simhash, op3_substring_dedup, op4_quality_rules, op5_suffix_array_dedup,
        op6_best_fit_packing, op7_sharding, op8_byte_bpe, op9_line_dedup, op10_toxicity)}


def oracle_sql() -> dict[str, str]:
    from . import lines, quality, topk

    return {"op1_topk_va_file": topk.ORACLE, "op4_quality_rules": quality.oracle(), "op9_line_dedup": lines.ORACLE}
