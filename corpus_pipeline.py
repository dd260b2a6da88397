"""The corpus pipeline: language ID, near-duplicates, decontamination, surrogates, encoding; each stage on what the last one kept.

Every stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame that is written as Parquet and read again as the next
stage's ``docs``. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crowdgrid.llm.common import table, with_membership, with_row_key, without_keys, written
from crowdgrid.llm.decontaminate import contamination
from crowdgrid.llm.langid import identify
from crowdgrid.llm.neardup import near_duplicates
from crowdgrid.llm.pieces import encode_documents
from crowdgrid.llm.pii import pseudonymize
from crowdgrid.llm.queries import PIECES, PII_KEY


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no language is found (null text, or no letters) go."""
    return identify(docs).where("lang_pred <> 'und'").select(*docs.columns)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class stays: the one with the least id (of repeated rows, one).

    Only rows that go, or are repeated, are shuffled. Null texts stay, each id once; an empty table stays empty.
    """
    classes = written(near_duplicates(docs), "classes")
    keyed = with_row_key(docs, "doc_id", "text", "_row_key")
    gone = classes.where("k <> class_k").select(F.col("k").alias("_row_key"))
    repeated = classes.groupBy(F.col("k").alias("_row_key")).count().where("count > 1").select("_row_key")
    left = with_membership(without_keys(keyed, gone, "_row_key"), repeated, "_row_key", "_repeated")
    return left.where("not _repeated").unionByName(left.where("_repeated").dropDuplicates(["_row_key"])).select(*docs.columns)


def clean_of_tests(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a window of a benchmark item go; null texts, null ids and rows that only share an id stay."""
    found = written(contamination(docs, table(spark, sf_dir, "benchmark")).where("contaminated").select("doc_id", "text_hash"), "contaminated")
    hit = found.select(F.struct(F.col("doc_id").cast(docs.schema["doc_id"].dataType).alias("id"), F.col("text_hash").alias("h")).alias("_row_key"))
    return without_keys(with_row_key(docs, "doc_id", "text", "_row_key"), hit, "_row_key").select(*docs.columns)


def surrogates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data is replaced; the count of characters follows the new text."""
    out = pseudonymize(docs, PII_KEY)
    new = {"n_chars": F.length("text").cast(docs.schema["n_chars"].dataType)} if "n_chars" in docs.columns else {}
    return out.withColumns(new).select(*docs.columns)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each document."""
    return encode_documents(docs, PIECES, keep_ids=True, keep_text=False).drop("text")


STAGES = [("language", language), ("near_duplicates", one_of_each), ("decontaminate", clean_of_tests), ("pii", surrogates), ("pieces", encoded)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), name)
    return docs
