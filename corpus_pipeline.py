"""A training-corpus pipeline of five stages over `documents`.

Each stage takes (spark, docs, sf_dir); its result is written as Parquet to the shared folder and
read again as the next stage's docs. All stages but the last return the columns of documents.

The stages' operators state what they do with nulls in any column, empty and very long texts, ties
and repeated rows, empty tables and columns whose names clash. In short: such rows pass all filters
unless their text is found guilty, near-duplicates keep one of equal rows, and columns keep
their names and values.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from overlapkit.llm import decontam, langid, piece_fst, secrets, simhash_trie, toxicity
from overlapkit.llm.common import delete, shared_dir, sweep, table, tables_written


def toxicity_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored 0.7 or more go; labels of the training folds only are learned from.

    Null and empty texts stay, very long ones are scored whole, repeated rows go or stay together, a tie with 0.7
    goes, an empty table stays empty; extra columns pass through, whatever their names.
    """
    net = toxicity.train(docs, table(spark, sf_dir, "labels").where(~langid.held_out("doc_id", 3, 1)))
    return toxicity.drop_toxic(docs, net, 0.7)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near-duplicates stays: that of the smallest id.

    Null and empty texts are one class, very long ones are read whole, of repeated rows and ids one stays,
    rows without id stay only where no other of their class has one, an empty table stays empty; extra
    columns pass through, whatever their names.
    """
    return simhash_trie.keep_one(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a window of a benchmark item go.

    Null and empty texts stay, very long ones are read whole, repeated rows go or stay together, an empty
    table stays empty; extra columns pass through, whatever their names.
    """
    return decontam.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets in texts are replaced by a mark; no document goes.

    Null texts stay null, empty ones empty, very long ones are read whole, overlapping secrets are one
    mark, repeated rows stay, an empty table stays empty; n_chars follows the text and other
    columns pass through, whatever their names.
    """
    return secrets.redact(docs)


def tokenise(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids of each text beside the columns of documents.

    Null and empty texts have no pieces, very long ones are read whole, repeated rows give a row each, an
    empty table gives no rows; a result whose name a column has gets an underscore at its end.
    """
    return piece_fst.encode(docs, keep=[c for c in docs.columns if c != "doc_id"])


STAGES = [
    ("toxicity", toxicity_filter),
    ("simhash_near_dedup", near_duplicates),
    ("benchmark_decontamination", decontaminate),
    ("secret_scan", redact_secrets),
    ("sentencepiece", tokenise),
]

ORACLE_SQL: str | None = None  # trained scores and merges are not SQL; tests hold run() against brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; a stage's input and helper tables are deleted once its result is written."""
    folder = f"{shared_dir(spark)}/pipeline/{uuid.uuid4().hex}"
    docs, before = table(spark, sf_dir, "documents"), None
    for i, (name, stage) in enumerate(STAGES):
        since = tables_written()
        out = stage(spark, docs, sf_dir)
        path = f"{folder}/{i}_{name}"
        out.write.parquet(path)
        docs = spark.read.schema(out.schema).parquet(path)
        sweep(spark, since)
        if before:
            delete(spark, before)
        before = path
    return docs
