"""A corpus through five stages: quality rules, near duplicates, benchmark decontamination, secret scans, packing.

Each stage takes (spark, docs, sf_dir) and returns what goes on; all but the last return documents with the columns
they came with. run() writes each stage's result as Parquet in the shared folder and reads it again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ngraph.llm import decontamination, jaccard, packing, quality, secrets, tokens
from ngraph.llm.common import materialise, table


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents within the adaptive thresholds of their language and source."""
    return quality.kept(docs)


def keep_distinct(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies: five-word shingles, Jaccard similarity of 0.8 or more."""
    return jaccard.distinct_documents(docs, n=5, percent=80)


def keep_unseen(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a window of ten consecutive words of a benchmark item; a shorter item is one window."""
    return decontamination.clean(docs, table(spark, sf_dir, "benchmark"))


def hide_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with every secret span replaced by a mark; n_chars follows the text."""
    rows, base, every = secrets.scanned(docs, secrets.fitted(spark, docs))
    found = F.size(every) > 0
    changes = {"text": secrets.redacted(F.col("text"), F.col(every))}
    if "n_chars" in docs.columns:
        changes["n_chars"] = F.when(found, F.char_length(changes["text"]).cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars"))
    return rows.withColumns(changes).select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of at most 2048 tokens: one row per piece."""
    return packing.packed(docs, tokens.public_path("word_bpe_49k.json"), 1)


STAGES = [("quality rules", keep_good), ("near duplicates", keep_distinct), ("decontamination", keep_unseen), ("secrets", hide_secrets), ("packing", pack)]
#: The sketches' quartiles and the packing have no SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name.replace(' ', '-')}")
    return docs
