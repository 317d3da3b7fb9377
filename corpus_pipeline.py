"""The corpus pipeline over the documents table: rules, repeated lines, near duplicates, repeated passages, packing.

STAGES lists (name, function); a function takes (spark, docs, sf_dir) and returns a DataFrame, which is written as
Parquet and read again as the next function's docs. All but the last return the columns of documents.

A document's text shrinks as lines and passages go; n_chars follows it. A document of which nothing but white space
is left goes. Documents with a null id pass through every stage but packing's numbering unharmed; a null text
goes with the quality rules.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tideview.llm import cascade, linededup, packing, simhash, suffixes
from tideview.llm.common import documents, drop_shared, write_shared


def _tidy(docs: DataFrame) -> DataFrame:
    """Drop what has no visible character left and measure the texts again."""
    left = docs.where(F.col("text").rlike(r"[^\x00-\x20]"))
    return left.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else left


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no quality rule rejects, unchanged. Null and empty texts go."""
    return cascade.keep_good(docs)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of every line the first in the corpus stays; documents of which nothing visible is left go. Null ids and texts take no part."""
    return _tidy(linededup.dedup_lines(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates, unchanged. Null ids, null texts and texts without a word stay."""
    return simhash.keep_one_of_each(docs)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of every passage of 50 words or more one occurrence stays; documents of which nothing visible is left go."""
    return _tidy(suffixes.cut_repeats(docs))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in bins of 2,048 words. Texts without a word have no piece."""
    return packing.harmonic_pack(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup),
    ("near_duplicates", near_duplicates),
    ("repeated_passages", repeated_passages),
    ("packing", packed),
]

#: Near-duplicate groups are connected components of Hamming neighbours, which DuckDB's SQL cannot express;
#: tests/llm holds run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pieces of the documents that the stages keep. A stage's table goes when the next one is written; the last one stays for the result."""
    docs, before = documents(spark, sf_dir), None
    for _, stage in STAGES[:-1]:
        docs, path = write_shared(stage(spark, docs, sf_dir))
        if before:
            drop_shared(spark, before)
        before = path
    return STAGES[-1][1](spark, docs, sf_dir)
