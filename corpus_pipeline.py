"""Training-corpus pipeline: stages over ``documents``, each a table that the next one reads.

1. quality: documents the classifier rejects go; 2. lines: lines that stand earlier go, and with them documents that have
no words left; 3. near copies: the document with the smallest id of each SimHash group stays; 4. packing: the rest
as pieces of token sequences. Every stage but the last returns the columns of ``documents``.
"""

from __future__ import annotations

from pairlab import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairlab.llm import line_dedup, packing, quality, simhash
from pairlab.llm.common import durable, table

#: The classifier and the groups depend on trained weights and hashes that SQL can't express.
ORACLE_SQL = None


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored at or over the classifier's threshold."""
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def unique_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated lines removed; a document with nothing but repeats goes, n_chars follows the text."""
    columns = docs.columns
    left = line_dedup.dedup_lines(docs).where("n_removed = 0 OR text RLIKE '\\\\S'")
    if "n_chars" in columns:
        left = left.withColumn("n_chars", F.when(F.col("n_removed") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return left.select(*columns)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of every group of near copies, once where rows repeat."""
    return simhash.one_of_each(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of at most 4096 token ids."""
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("quality", good_quality), ("lines", unique_lines), ("near copies", one_of_each), ("packing", packed)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = durable(stage(spark, docs, sf_dir), name.replace(" ", "_"))
    return STAGES[-1][1](spark, docs, sf_dir)
