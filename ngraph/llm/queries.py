"""The corpus queries: each applies one operator, with production parameters, to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ngraph.llm import decontamination, html_text, jaccard, packing, quality, secrets, substrings, suffix_tree, token_files, tokens, toxicity
from ngraph.llm.common import crc_mod, table


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    rows, verdict = quality.judged(docs)
    v = F.col(verdict)
    return rows.select("doc_id", *(v[c].alias(c) for c in (*quality.COUNTS, "base_failed", "kept", *quality.MEASURES)))


QUERIES = {"op1_quality_rules": op1_quality_rules}
ORACLES: dict[str, str] = {}


def op10_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    rows, base, every = secrets.scanned(docs, secrets.fitted(spark, docs))
    n = lambda rank: F.size(F.filter(F.col(base), lambda s: s["rank"] == rank)).cast("long")
    return rows.select("doc_id", n(0).alias("n_assign"), n(1).alias("n_access"), n(2).alias("n_hex"), F.sha2(secrets.described(F.col(base)), 256).alias("base_sha256"), secrets.described(F.col(every)).alias("spans"))


QUERIES["op10_secret_scans"] = op10_secret_scans


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(table(spark, sf_dir, "documents"), tokens.public_path("word_bpe_49k.json"), 1)


def op5_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_files.round_trip(table(spark, sf_dir, "documents"), tokens.public_path("byte_bpe_50k.json"), 0)


QUERIES |= {"op4_packing": op4_packing, "op5_token_files": op5_token_files}


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held = crc_mod("doc_id", 4) == 2
    sample = toxicity.labelled_sample(docs, table(spark, sf_dir, "labels"), crc_mod("id", 4) != 2)
    rows = toxicity.scored(docs, toxicity.fit_sample(sample))
    return rows.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= toxicity.THRESHOLD).cast("int").alias("predicted"))


def op3_suffix_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    held = suffix_tree.held_out()
    rows = suffix_tree.scored(table(spark, sf_dir, "documents").select("doc_id", "text"), ~held)
    return rows.select("doc_id", held.alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")


QUERIES |= {"op2_toxicity": op2_toxicity, "op3_suffix_tree": op3_suffix_tree}


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    rows, verdict = decontamination.matched(docs, table(spark, sf_dir, "benchmark"))
    v = F.col(verdict)
    return rows.select("doc_id", v["n_words"].alias("n_words"), v["n_hit"].alias("n_hit"), F.size(v["item_ids"]).cast("long").alias("n_items"), F.sha2(F.array_join(v["item_ids"], ","), 256).alias("items_sha256"), (v["n_hit"] > 0).alias("contaminated"))


QUERIES["op7_decontamination"] = op7_decontamination
ORACLES["op7_decontamination"] = decontamination.ORACLE


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = substrings.deduplicated(table(spark, sf_dir, "documents").select("doc_id", "text"), with_text=False)
    return rows.select(F.col("doc_key").alias("doc_id"), "n_words", "n_removed", "kept_sha256")


QUERIES["op8_substring_dedup"] = op8_substring_dedup


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    classes, _ = jaccard.joined(table(spark, sf_dir, "documents").select("doc_id", "text"), n=4, percent=85)
    return classes.select(F.col("doc_key").alias("doc_id"), "n_shingles", F.col("component").alias("component_id"))


QUERIES["op9_jaccard_join"] = op9_jaccard_join


def op6_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extracted(table(spark, sf_dir, "pages").select("page_id", "url", "html")).drop("html")


QUERIES["op6_html_text"] = op6_html_text
