"""The training-data operators as queries over the given tables, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from signedviews.llm import batched_bpe, binary_ids, byte_cnn, decontaminate, ef_trie, golay_simhash, kn_quality, permutation_index, pii, weak_toxicity

BYTE_BPE = "byte_bpe_50k.json"


def tokenizer_path(name: str = BYTE_BPE) -> str:
    from signedviews import _tokenizer_assets

    return _tokenizer_assets.path(name)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents")


def op1_token_id_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return binary_ids.token_files(documents(spark, sf_dir), tokenizer_path())


def op2_elias_fano_trie(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ef_trie.scored(documents(spark, sf_dir))


def op3_golay_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return golay_simhash.near_duplicates(documents(spark, sf_dir))


def op4_batched_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return batched_bpe.encode_decode(documents(spark, sf_dir), tokenizer_path())


def op5_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(documents(spark, sf_dir), table(spark, sf_dir, "benchmark"))


def op6_byte_cnn(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_cnn.identified(documents(spark, sf_dir))


def op7_permutation_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return permutation_index.neighbours(table(spark, sf_dir, "embeddings"))


def op8_pii_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.detect(documents(spark, sf_dir))


def op9_weak_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return weak_toxicity.scored(documents(spark, sf_dir), table(spark, sf_dir, "labels"))


def op10_kn_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kn_quality.judged(documents(spark, sf_dir), table(spark, sf_dir, "labels"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_token_id_files, op2_elias_fano_trie, op3_golay_simhash, op4_batched_bpe, op5_decontaminate, op6_byte_cnn, op7_permutation_index, op8_pii_spans, op9_weak_toxicity, op10_kn_quality)}

ORACLE_SQL: dict[str, str] = {}
