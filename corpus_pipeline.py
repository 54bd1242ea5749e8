"""From raw documents to packed training windows, one operator a stage.

Stages: robust-outlier quality rules, fuzzy line dedup, near-dedup by shingles, benchmark decontamination, packing.  Each
stage takes ``(spark, docs, sf_dir)`` and works on all rows its predecessor kept; all but the last return the columns of
``documents`` (``n_chars`` follows the text).  ``run`` writes every stage as Parquet in the shared folder and reads it
back for the next.  SQL cannot express the estimates, the fingerprints or the packing, so there is no oracle; the tests
compare with brute force.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gapseg.llm import fuzzy_lines, lsa_decontam, packing, robust_outliers, shingle_dedup
from gapseg.llm.common import ROW, Scratch, numbered, table

ORACLE_SQL = None


def _without(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """Numbered ``docs`` without the rows of ``gone``; its columns as they were."""
    return docs.join(gone, F.col(ROW) == F.col("__gapseg_gone"), "left_anti").drop(ROW)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that fail the base rules or are robust outliers of their language and source."""
    rows = numbered(docs, Scratch(spark, "rows"))
    found = robust_outliers.quality(rows, keep=(ROW, "lang", "source"))
    return _without(rows, found.where(~F.col("kept")).select(F.col(ROW).alias("__gapseg_gone")))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Removes all but the first occurrence of every group of like lines."""
    columns = docs.columns
    out = fuzzy_lines.dedup_lines(docs, min_words=1).withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*columns)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the first document, by id and row, of every group linked by 0.8 of their five-word shingles or more."""
    rows = numbered(docs, Scratch(spark, "rows"))
    return _without(rows, shingle_dedup.later_copies(rows, ROW))


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark passage or a paraphrase of one."""
    return lsa_decontam.drop_leaked(docs, table(spark, sf_dir, "benchmark"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of 1024-token windows."""
    return packing.digest(packing.pack(docs, packing.tokenizer_path()))


STAGES = [("quality_rules", quality_rules), ("line_dedup", line_dedup), ("near_dedup", near_dedup), ("decontaminate", decontaminate), ("pack", pack)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch, docs = Scratch(spark, "pipeline"), table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        after = stage(spark, docs, sf_dir)
        if k == len(STAGES) - 1:
            return after
        after = scratch.save(after)
        if k:
            scratch.drop(docs)
        docs = after
    return docs
