"""A training corpus from raw documents: quality, near-duplicates, benchmark leaks, personal data, token ids.

Each stage takes (spark, docs, sf_dir); all but the last return rows with the columns of `documents`. run()
writes each stage's rows as Parquet in the shared folder and reads them again for the next one.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from signedviews.llm import batched_bpe, decontaminate, golay_simhash, kn_quality, pii
from signedviews.llm.common import by_bytes, drop_folder, new_folder, stage_table
from signedviews.llm.queries import documents, table, tokenizer_path


def good_text(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the Kneser-Ney quality classifier keeps."""
    return by_bytes(kn_quality.kept(docs, table(spark, sf_dir, "labels")))


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of texts that the SimHash operator links: five-word shingles, similarity 0.8 or more."""
    return by_bytes(golay_simhash.one_of_each(docs))


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage of a benchmark item."""
    return by_bytes(decontaminate.clean(docs, table(spark, sf_dir, "benchmark")))


def without_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, each span of personal data replaced by its kind."""
    return by_bytes(pii.redacted(docs))


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of the ids and of the text they decode to."""
    return by_bytes(batched_bpe.encode_decode(docs, tokenizer_path()))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality", good_text),
    ("near_duplicates", one_of_each_group),
    ("decontamination", without_benchmark),
    ("personal_data", without_personal_data),
    ("token_ids", token_ids),
]

#: No SQL: perplexities, fingerprints, BM25 search and merges are not expressible; tests hold it against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder, docs = new_folder(spark, "pipeline"), documents(spark, sf_dir)
    for i, (name, stage) in enumerate(STAGES):
        docs = stage_table(stage(spark, docs, sf_dir), f"{folder}/{i}-{name}")
        if i:
            drop_folder(spark, f"{folder}/{i - 1}-{STAGES[i - 1][0]}")
    return docs.select(*(F.col(c) for c in docs.columns))
