"""From raw documents to packed training sequences: five stages, each over all that the one before kept.

``run`` applies them to ``documents``; every stage's rows are written as Parquet in the shared folder and read back.

Defined cases: null, empty and short texts fail the quality rules; a null source is one host and one source; of equal
texts the largest id stays, a null id loses and repeated rows leave one; of near copies the smallest id stays, and rows
without an id; a document taken twice by the mix is two rows; very long texts make several pieces; an empty table gives an
empty result; further columns go along until packing, which returns its own.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from sharebatch.llm import exact_dedup, mixing, ngram_join, packing, quality
from sharebatch.llm.common import documents, materialise

#: Near copies share four fifths of their five-word shingles.
NEAR_WIDTH = 5
NEAR_PERCENT = 80


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.keep_good(docs)


def exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_copies(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return ngram_join.keep_one(docs, width=NEAR_WIDTH, percent=NEAR_PERCENT)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed_documents(docs, length_col="n_chars" if "n_chars" in docs.columns else None, cut_texts=False)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs)


STAGES = [
    ("quality rules", quality_rules),
    ("exact dedup", exact_copies),
    ("n-gram Jaccard join", near_copies),
    ("mixing sources", mix_sources),
    ("best-fit packing", pack_sequences),
]

#: Packing depends on a tokenizer and the mix on seeded hashes, which SQL cannot express; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for number, (_, stage) in enumerate(STAGES):
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{number}")
    return docs
