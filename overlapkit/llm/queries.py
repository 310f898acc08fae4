"""The thin opN queries: each applies its operator to its whole table and derives the digest columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from overlapkit.llm import decontam, html_text, langid, nn_descent, oracles, piece_fst, secrets, simhash_trie, suffix_dedup, token_counts, toxicity
from overlapkit.llm.common import table


def op1_nn_descent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nn_descent.near_duplicates(table(spark, sf_dir, "embeddings")).drop("audited_links", "recall")


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    net = toxicity.train(docs, labels.where(~langid.held_out("doc_id", 3, 1)))
    out = toxicity.score(docs, net)
    return out.select("doc_id", langid.held_out("doc_id", 3, 1).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(table(spark, sf_dir, "documents"))


def op4_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(table(spark, sf_dir, "documents")).drop("kept")


def op5_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract(table(spark, sf_dir, "pages"))


def op6_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_fst.encode(table(spark, sf_dir, "documents"), ids=False)


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = decontam.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("items")
    return out.fillna(-1, ["longest_item", "longest_item_word", "longest_word"])  # -1: nothing is hit


def op8_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(table(spark, sf_dir, "documents")).drop("redacted")


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    apart = langid.held_out("doc_id", 4, 2)
    model = langid.train(docs.where(~apart))
    out = langid.predict(docs, model)
    return out.select("doc_id", langid.held_out("doc_id", 4, 2).alias("held_out"), "lang_pred", "score")


def op10_simhash_trie(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_trie.simhash_components(table(spark, sf_dir, "documents")).select("doc_id", "fingerprint", "component_id")


def secret_base_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of op8 that SQL can express: what the fixed patterns find."""
    return op8_secret_scans(spark, sf_dir).drop("spans")


QUERIES = {f.__name__: f for f in (op1_nn_descent, op2_toxicity, op3_token_counts, op4_suffix_dedup, op5_html_text, op6_sentencepiece, op7_decontamination, op8_secret_scans, op9_language_id, op10_simhash_trie, secret_base_spans)}
ORACLES: dict[str, str] = {"op1_nn_descent": oracles.OP1, "op4_suffix_dedup": oracles.OP4, "op7_decontamination": oracles.OP7, "secret_base_spans": oracles.SECRET_BASE}
