"""The corpus pipeline: language, lines, near duplicates, benchmark passages, mixture.

Every stage takes any table with ``doc_id``, ``text``, ``lang`` and ``source`` and keeps all columns of its input, also
those whose names an operator uses itself (they are set aside meanwhile).  An empty table gives an empty
table with the same columns.  Rows that repeat a doc_id are rows of their own unless a stage says otherwise, and a
null doc_id is an id like any other.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from groupwise.llm import decontam, langid, linededup, mixing, simhash
from groupwise.llm.common import scratch, table


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without letters, and those that resemble no learned language at all.

    A null or empty text has no letter and goes.  Rows with a null ``lang`` are judged but not learned from; if
    no row has one, nothing is learned and every row stays.  Equal texts are judged alike; a tie between languages
    goes to the first in code point order and does not drop a row.
    """
    prototypes = langid.train(docs.where(~langid.held_out()))
    return langid.known_only(docs, prototypes)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops lines that many documents share; ``n_chars``, where there is one, follows the text.

    A null text becomes the empty text.  A shared line stays in the largest doc_id that holds it, in all rows of that
    id; a null doc_id is never the largest unless no other holds the line.
    """
    out = linededup.dedup_lines(docs)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*[F.col(f"`{c}`") for c in docs.columns])


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of linked fingerprints stays: the smallest doc_id, of equal rows one.

    Texts without words have one fingerprint and form one group.  A null doc_id stays only if its group has no other.
    """
    return simhash.keep_one(docs)


def benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a window of a benchmark item.  Null texts and null items hold nothing; with an empty
    benchmark every row stays."""
    return decontam.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the target weights of the sources ask for, numbered by ``copy``.

    A null source is a source, the last one.  Null and empty texts weigh nothing and may be taken or not.  Repeated rows
    are drawn for one by one.
    """
    return mixing.mixed_documents(docs)


STAGES = [
    ("language", language),
    ("lines", lines),
    ("near_duplicates", near_duplicates),
    ("benchmark_passages", benchmark_passages),
    ("mixture", mixture),
]

#: Learned languages and fingerprints are beyond SQL; the tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in turn; each result is written to the shared folder and read again, and goes when the driver's
    Python ends."""
    folder = scratch(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        if k == len(STAGES) - 1:
            return out
        path = f"{folder}/{k}-{name}"
        out.write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
