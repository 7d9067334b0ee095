"""Corpus preparation in five stages: host quality rules, language mixture, near duplicates, repeated passages, packing.

Each stage takes (spark, docs, sf_dir) and works on all that the one before kept; all but the last return
the columns of documents, and extra columns as they are.  Every stage is written to the shared folder before the next
one reads it.  An empty table passes all stages as an empty table; repeated rows are judged alike.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandwagon.llm import language_mixture, near_duplicates, packing, quality_rules, repeated_passages
from bandwagon.llm._tables import free_name, table, written
from bandwagon.llm.queries import TRAINING_ROWS, vocabulary

#: A document stays if its leading language has at least this share of it.
LEAST_SHARE = 0.4


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rule and what their host's verdict asks of them.  Null and empty texts fail; a null source is a host of its own."""
    return quality_rules.keep_documents(docs)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a language; those with a null text, without a letter or without a leading language go.

    The model is fitted to a bounded sample of the rows that it then judges, as this is a filter and no test of the model;
    rows with a null lang are judged but don't train.
    """
    model = language_mixture.train(docs, "text", "lang", TRAINING_ROWS, F.col("doc_id"))
    named, share = free_name(docs, "lang_pred"), free_name(docs, "score")
    told = language_mixture.predict(docs, docs.columns, "text", model, named, share)
    return told.where((F.col(named) != language_mixture.UNDETERMINED) & (F.col(share) >= LEAST_SHARE)).select(*docs.columns)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of each group of near duplicates (five-word shingles).

    Texts without a word have no near duplicate; of repeated rows with one doc_id all stay or go; a null doc_id stays.
    """
    return near_duplicates.keep_first(docs)


def passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the passages that stand in a document with a smaller doc_id; n_chars follows the text.

    A null text stays null; a null doc_id counts as larger than all others; rows with one doc_id leave each other alone.
    """
    out = repeated_passages.cut_repeats(docs)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Places of all pieces in sequences of 2048 tokens.  A null or empty text has its end token only; a null doc_id is packed like any other."""
    return packing.pack(docs, F.col("doc_id").cast("long"), F.col("text"), vocabulary("byte_bpe_50k.json"))


STAGES = [("quality_rules", quality), ("language_id", language), ("minhash_near_dedup", near_copies), ("substring_dedup", passages), ("best_fit_packing", packed)]

#: SQL can't express the language model and the packing search; the tests hold each stage against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
