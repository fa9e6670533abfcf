"""A training-data pipeline over ``documents``: rules, exact dedup, near dedup, mixing, encoding.

Every stage takes (spark, docs, sf_dir), works on all its predecessor kept, and is written as
Parquet and read again for the next one. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from inferguard.llm import exact_dedup, mixing, pieces, quality, simhash
from inferguard.llm.common import documents, stored
from inferguard.llm.queries import TOKENIZERS


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.passing(docs)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(docs).select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.near_dedup(docs).select(*docs.columns)


def drop_similar(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.similar_dedup(docs).select(*docs.columns)


def mix_sources_bounded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed(docs, bounded=True)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pieces.encode_documents(docs, pieces.Vocabulary.from_file(f"{TOKENIZERS}/piece_bpe_32k.model"))


STAGES = [
    ("quality rules", quality_rules),
    ("exact dedup", drop_copies),
    ("SimHash near-dedup", drop_near_copies),
    ("mixing sources to target weights", mix_sources),
    ("SentencePiece encoding and decoding", encode_pieces),
]

#: The stages whose near-dedup finds Jaccard 0.8 of five words and whose mix passes on what full cells lack.
WHOLE_STAGES = [*STAGES[:2], ("Jaccard near-dedup", drop_similar), ("mixing within the cells", mix_sources_bounded), STAGES[4]]

#: Fingerprints and segmentation have no SQL; tests/llm compares run() with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str, stages: list = STAGES) -> DataFrame:
    docs = documents(spark, sf_dir)
    for i, (_, stage) in enumerate(stages):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(stages):
            docs = stored(docs, f"stage-{i}")
    return docs


def run_whole(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run(spark, sf_dir, WHOLE_STAGES)
