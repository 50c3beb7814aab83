"""The corpus pipeline: toxicity, near duplicates, secrets, source mixing, tokens.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet and read again as the
next stage's docs. All but the last return the columns of documents.

Defined cases, for every stage: columns other than those of documents are left out, whatever their names; an empty table
gives an empty result. Toxicity keeps null and empty texts and null ids (score 0). Near-dedup keeps documents without
words and rows with a null doc_id; rows that repeat a doc_id stay or go together. Secrets keeps every row; a null text
stays null. Mixing leaves out rows with a null doc_id or a null or empty text, since they have no tokens; a null source
is a source of its own, and rows that repeat a doc_id are documents of their own. BPE gives null tokens for null text and an
empty list for empty text. Very long texts are processed whole in every stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relvec.llm import bpe, mixing, secrets, simhash, toxicity
from relvec.session import ship, stored, table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def _toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the model rejects go; it is trained on the labelled documents."""
    ship(spark)
    return toxicity.drop_toxic(docs.select(*COLUMNS), table(spark, sf_dir, "labels"))


def _near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays."""
    ship(spark)
    return simhash.drop_near_duplicates(docs.select(*COLUMNS))


def _secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced in the text; every document stays."""
    ship(spark)
    samples = secrets.labelled_samples(docs, table(spark, sf_dir, "labels"), table(spark, sf_dir, "benchmark"))
    return secrets.redact(docs.select(*COLUMNS), secrets.train(samples))


def _mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Blocks drawn to target weights, one row for each document's piece of a drawn block, with that document's doc_id and lang."""
    ship(spark)
    mixed = mixing.mix_pieces(docs.select(*COLUMNS), carry=("lang",))
    return mixed.select("doc_id", "text", "lang", "source", F.length("text").cast("long").alias("n_chars"))


def _bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The columns of documents and token_ids."""
    ship(spark)
    return bpe.encode(docs.select(*COLUMNS))


STAGES = [("toxicity", _toxicity), ("simhash_near_dedup", _near_dedup), ("secret_scans", _secrets), ("source_mixing", _mixing), ("bpe", _bpe)]

#: Trained models, hashed signatures and seeded draws are beyond SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
