"""Corpus pipeline: quality rules, near-duplicates, repeated passages, mixing, packing.

Each stage works on all that its predecessor kept.  ``run`` writes every stage as Parquet
in the session's shared folder and reads it again as the next one's ``docs``.

Defined results, for every stage: a null text is an empty one, which the quality rules reject
(no words); rows with a null ``doc_id`` are documents like all others; rows that share an id
but not the text are different documents and none is lost; rows that repeat id and text are
one document (the row with the least other columns stays); ties go to the least id, then the
least digest of the text; a null source is a source of its own; an empty table gives an empty
result.  All stages but the last hand on the columns that they were given, whatever their
names, and change none but ``text`` and ``n_chars`` (suffix_dedup; a text that lost everything
stays, empty).  The order of the mix reaches the last stage: packing finds the position of each
row again (it depends on nothing but the rows), takes equal sizes and numbers sequences by it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reachwork.llm import bestfit_pack, dart_minhash, pfair_mix, quality_rules, suffix_dedup
from reachwork.llm.common import stage, table

#: Name of a column that holds a whole row, so that no operator's column meets one of its names.
ROW = "whole_row"


def rows(docs: DataFrame, *names: str) -> DataFrame:
    """``names`` of ``docs``, and the row itself as one column."""
    return docs.select(*names, F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias(ROW))


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rules learned from the labels; documents that they reject go."""
    rules = quality_rules.learn_rules(docs, table(spark, sf_dir, "labels"))
    return quality_rules.apply_rules(rows(docs, "text"), rules).where("kept").select(f"{ROW}.*")


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class stays: the one with the least id."""
    return dart_minhash.keep_representatives(docs, dart_minhash.near_duplicates(docs)).select(*docs.columns)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Strings of 200 bytes that come twice go from the texts; every document stays."""
    return suffix_dedup.remove_repeats(docs).withColumn("n_chars", F.char_length("text").cast("long")).select(*docs.columns)


def mixed(docs: DataFrame) -> DataFrame:
    """Rows with their ``position`` in the mix, which depends on nothing but the rows: stages hand
    on the columns of ``docs`` only, so packing finds the position of each row again."""
    out = pfair_mix.mix_sources(rows(docs, "doc_id", "source"))
    return out.select(*[F.col(f"{ROW}.`{c}`") for c in docs.columns if c != "position"], "position")


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources interleaved to their target weights: the rows in the order of ``position``."""
    out = pfair_mix.mix_sources(rows(docs, "doc_id", "source"))
    return out.repartitionByRange("position", "source").sortWithinPartitions("position", "source").select(f"{ROW}.*")


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents, packed best-fit into sequences; equal sizes are taken, and
    sequences numbered, in the order of the mix."""
    return bestfit_pack.pack_documents(mixed(docs), order="position")


STAGES = [
    ("quality_rules", quality),
    ("near_dedup", near_dedup),
    ("suffix_dedup", repeated_passages),
    ("source_mixing", mix),
    ("best_fit_packing", packing),
]

#: Learned rules, components and tokens have no SQL form; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, function in STAGES:
        docs = stage(function(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
