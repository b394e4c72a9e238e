"""A training-data pipeline of corpus operators.

Documents that the quality classifier rejects go, of exact copies the one with the largest doc_id stays, of near
copies (SimHash components) the one with the smallest, the rest is put in an order that follows target weights of the
sources, and is encoded. Every stage reads what its predecessor wrote; all but the last return the columns of
documents, whatever they are. Rows without a doc_id stay in the near-duplicate stage; an empty table passes
through empty.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from flowengine.llm import bpe, exact_dedup, mixing, quality, simhash
from flowengine.llm.common import documents, fresh, materialise


def keep_good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 2: the rows that the classifier predicts as good; it learns from labels outside the held-out third."""
    return quality.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 1: one row of each group of texts that are equal without regard to the case of A-Z."""
    return exact_dedup.drop_exact_copies(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 5: one row (the smallest doc_id) of each component of texts whose five-word shingles have a similarity of 0.8 or more."""
    return simhash.one_of_each(docs, SHINGLE_WORDS, SIMILARITY)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 3: all rows, in an order that follows the target weights of their sources block by block."""
    return mixing.in_mixed_order(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 6: token ids of every text, with their digest, that of the decoded bytes, and the row's position in the mixture."""
    name = fresh(docs, "_position")
    return bpe.tokenise(mixing.with_positions(docs, name), with_ids=True, position=name)


#: Near copies: words of a shingle, and the least Jaccard similarity of the shingle sets.
SHINGLE_WORDS, SIMILARITY = 5, 0.8

STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality classifier", keep_good_quality),
    ("exact dedup", drop_exact_copies),
    ("simhash near-dedup", drop_near_copies),
    ("mixing", mix_sources),
    ("byte-level bpe", encode),
]

#: The classifier and the fingerprints cannot be said in SQL; tests hold every stage against a plain version.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each stage's rows are written once and read again."""
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name.replace(' ', '-')}")
    return STAGES[-1][1](spark, docs, sf_dir)
