"""A corpus pipeline of five stages over ``documents``.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes
each result as Parquet to the shared folder and rereads it as the next stage's
input.  All stages but the last return the columns of ``documents``.

Defined cases, in every stage: columns beside doc_id, text, lang, source and
n_chars may have any name and null; a null id is a document like any other; rows
that repeat are documents of their own unless the stage says otherwise; texts
have any length; an empty table gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridbfs.llm import line_dedup, minhash, mixing, packing, quality_rules
from gridbfs.sources.scratch import materialize
from gridbfs.sources.tables import load_table

# SQL cannot express signatures, seeded mixing and tokenisation; the tests hold run() against a brute-force version.
ORACLE_SQL = None


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail a rule of the default policy go; a null or empty text fails for want of words."""
    return quality_rules.passing(docs)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of repeated line runs go, and with them documents left without a word.

    A text without lines stays; rows that repeat an id and a text lose the same
    lines; other columns are not read, and n_chars is counted anew.
    """
    done = line_dedup.dedup_lines(docs, carry=("lang", "source"))
    kept = done.filter((F.col("n_deleted") == 0) | F.col("text").rlike(r"[^\x20\x09-\x0D]"))
    return kept.select("doc_id", "text", "lang", "source", F.length("text").cast("long").alias("n_chars"))


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays (five-word shingles, similarity 0.8).

    A text without words is near to nothing; rows that share an id stay or go
    together; a null id stays.
    """
    dropped = minhash.near_duplicates(docs, width=5, percent=80).filter(~F.col("kept")).select("doc_id").distinct()
    rows = docs.select(F.struct(*[F.col(c) for c in docs.columns]).alias("row"), F.col("doc_id").cast("long").alias("doc_id"))
    return rows.join(dropped, "doc_id", "left_anti").select("row.*")


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Domains and languages are mixed to the target weights ``mixing.TARGETS``; a document may be taken for two epochs.

    A null language or source is a leaf of its own; a text without words counts
    no tokens.
    """
    return mixing.take(docs, mixing.mix_sources(docs, mixing.TARGETS))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces with the sequence and the place each gets; a null text is its end token."""
    return packing.pack_documents(docs)


STAGES = [
    ("quality rules", quality_stage),
    ("line dedup", line_stage),
    ("near dedup", near_stage),
    ("mixing", mixing_stage),
    ("packing", packing_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name.replace(' ', '-')}")
    return docs
