"""From documents to token files: language, near-duplicates, contamination, mixture, tokens.

Every stage but the last returns the columns it was given, whatever further columns
there are, and each has a defined result for nulls, empty and very long texts, ties,
repeated rows and empty tables, stated with it.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from topicforge.llm import cross_parse, edit_decontam, simhash_near, source_mix, token_planes
from topicforge.llm.queries import table, tokenizer_path
from topicforge.plans.lineage import shared_folder


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents in a language: learned from labelled rows (not held-out ones), judged by text alone.

    Null texts and texts without a letter go; so do texts that need more phrases than running text does. Texts that
    tie between languages stay. Repeated rows are judged alike. Where nothing is labelled, all rows go.
    """
    return cross_parse.keep_identified(docs, cross_parse.fit(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near-duplicates: the one with the least id, of rows with that id the least text.

    Null and empty texts are alike and form one group. Of rows without id one stays for each fingerprint that no id
    has. Repeated rows are one group.
    """
    return simhash_near.keep_first(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents in which a benchmark item occurs, up to edits of a fifth of its words.

    Null and empty texts hold no item; null, empty and repeated items are harmless; repeated rows are judged alike;
    an empty benchmark drops nothing.
    """
    return edit_decontam.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes documents by their sources' weights, up to three times each; a repeat is a row of its own.

    Null and empty texts have no words and go. Null sources are one source. Documents without id are drawn by their
    texts; repeated rows are taken alike.
    """
    return source_mix.apply_mix(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Writes token files in ascending order of id (rows without id first, then by text) and returns what they hold.

    Null and empty texts are the end id alone; repeated rows follow each other, a row each; an empty table gives none.
    """
    return token_planes.export_tokens(docs, tokenizer_path())


STAGES = [
    ("language", language),
    ("near_duplicates", near_duplicates),
    ("decontaminate", decontaminate),
    ("mix", mix),
    ("tokens", tokens),
]

#: Fingerprints, cross-parsing and edit distances are beyond SQL; the tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, each written as Parquet to the shared folder and read again by the next."""
    folder = f"{shared_folder(spark)}/corpus-pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
    return docs
