"""Index terms of segmented text."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def index_terms(segmented: DataFrame, doc: str, column: str = "segmented", least: int = 2) -> DataFrame:
    """``lang, term, tf, df`` of terms with at least ``least`` characters."""
    rows = segmented.select("lang", doc, F.explode(F.split(F.lower(column), " ")).alias("term")).where(F.char_length("term") >= least)
    each = rows.groupBy("lang", "term", doc).agg(F.count("*").alias("n"))
    return each.groupBy("lang", "term").agg(F.sum("n").alias("tf"), F.count("*").alias("df"))
