"""A corpus from documents to training windows: STAGES in turn, each written and read again before the next one.

Documents that language identification rejects go; one document of each group of near duplicates stays; personal data is
replaced; sources are mixed to target weights; what is left is packed into windows.
"""

from pyspark.sql import DataFrame, SparkSession

from blockpar.llm import lang_id, mixing, near_dup, packing, pii
from blockpar.llm.common import drop_written, read, written
from blockpar.llm.queries import DOMAIN_WEIGHTS, WINDOW_TOKENS, domain


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which the language can be told; null and empty texts go."""
    return lang_id.accepted_only(docs, lang_id.train(docs))


def dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates; rows without a key or without words stay."""
    return near_dup.without_duplicates(docs)


def privacy(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data and secrets replaced by their kinds; n_chars follows the text; all rows stay."""
    return pii.redacted(docs, pii.train(docs), length="n_chars")


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Domains of the labelled table thinned to their target weights; rows that repeat stay or go together."""
    return mixing.thinned(docs, read(spark, sf_dir, "labels"), domain(), DOMAIN_WEIGHTS)


def windows(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Windows of tokens, near-equal within a group; texts without tokens take no part."""
    return packing.pack(docs, WINDOW_TOKENS)


STAGES = [("language ID", language), ("MinHash near-dedup", dedup), ("PII", privacy), ("mixing", mixture), ("packing", windows)]

#: No stage before packing can be put as SQL: trained machines, hashed darts, expectation-maximisation, gradients.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole documents. Each stage's table is deleted once the next one is written; the last one is read by the result.

    Rows with null or empty texts go with language identification. An empty table of documents gives no rows.
    """
    docs, before = read(spark, sf_dir, "documents"), None
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = written(docs, f"stage-{k}")
            if before is not None:
                drop_written(before)
            before = docs
    return docs
