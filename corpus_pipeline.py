"""Training-data pipeline: stages in order, each written as Parquet and read again by the next.

toxic documents go; of near copies one document stays; passages that repeat are removed from the texts;
documents with benchmark passages go; the rest is encoded and checked by decoding.

Defined cases: rows are judged one by one, whatever their key, so null and repeated keys neither save nor cost a row. Null texts
are not toxic, are near copies of each other and of blank texts, hold no passage and give no ids. Columns beyond those of
documents do not enter. No rows give no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from stopaudit.llm.bpe import encode_documents
from stopaudit.llm.common import discard, load, store
from stopaudit.llm.decontaminate import drop_leaks
from stopaudit.llm.queries import byte_vocabulary
from stopaudit.llm.simhash import drop_near_duplicates
from stopaudit.llm.substrings import cut_repeats
from stopaudit.llm.toxicity import drop_toxic, fit_toxicity

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier does not call toxic; it learns from the labels of these documents."""
    model = fit_toxicity(docs, load(spark, sf_dir, "labels", "doc_id", "toxic"))
    return drop_toxic(docs, model)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: five-word shingles, similarity 0.8."""
    return drop_near_duplicates(docs, words=5, similarity=0.8)


def repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the passages that occur more than once."""
    return cut_repeats(docs, window=35)


def leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without benchmark passages."""
    return drop_leaks(docs, load(spark, sf_dir, "benchmark", "item_id", "text"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document, and whether they decode to its text."""
    return encode_documents(docs, byte_vocabulary())


STAGES = [("toxicity", toxicity), ("simhash near copies", near_copies), ("substring repeats", repeats), ("benchmark leaks", leaks), ("bpe encoding", encode)]

#: Training, fingerprints and automata have no SQL form: tested against brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to documents; a stage's table goes when the next one is written, the last one when the driver ends."""
    docs, before = load(spark, sf_dir, "documents", *COLUMNS), None
    for _, stage in STAGES:
        docs = store(stage(spark, docs, sf_dir), "pipeline")
        if before is not None:
            discard(before)
        before = docs
    return docs
