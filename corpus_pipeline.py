"""A corpus through four stages: language ID, line dedup, near-dedup, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rangecube.llm.common import discard, materialize
from rangecube.llm.language_id import keep_identified
from rangecube.llm.line_dedup import remove_repeated
from rangecube.llm.packing import pack_documents
from rangecube.llm.simhash import drop_near_copies


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter are rejected, null and empty texts among them; a null
    label is filled in. Repeated rows and null ids are kept or rejected by their text;
    extra columns are kept; an empty table stays empty."""
    return keep_identified(docs)


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated passages of lines go, and so do documents of which nothing is left;
    n_chars follows the text. Null and empty texts, null and repeated ids stay as
    `remove_repeated` says; extra columns are kept; an empty table stays empty."""
    out = remove_repeated(docs, "__removed").where("not (__removed > 0 and trim(text) = '')")
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("__removed") > 0, F.char_length("text").cast("bigint")).otherwise(F.col("n_chars")))
    return out.drop("__removed")


def dedup_near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays: that with the smallest id; rows
    that repeat an id stay or go together, and null ids stay only in groups without
    others. Null and empty texts are copies of each other; extra columns are kept; an
    empty table stays empty."""
    return drop_near_copies(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces with their ids and places in sequences of 4096 tokens. A null text has the
    end id only; null and repeated ids stay documents of their own; other columns are
    left out; an empty table packs to nothing."""
    return pack_documents(docs)


STAGES = [("language ID", identify_language), ("line dedup", dedup_lines), ("SimHash near-dedup", dedup_near), ("best-fit packing", pack)]

#: SQL can't express these stages; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents. What a stage wrote is deleted once nothing reads it
    any more: the packed pieces are a table of their own."""
    df, last = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for name, stage in STAGES[:-1]:
        kept = materialize(stage(spark, df, sf_dir), name.replace(" ", "-"))
        if last is not None:
            discard(last)
        df = last = kept
    out = STAGES[-1][1](spark, df, sf_dir)
    discard(df)
    return out
