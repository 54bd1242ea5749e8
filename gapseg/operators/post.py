"""Rules after tagging; off unless registered."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.operators.weak import by_sentence

RULES: list[Callable[[DataFrame], DataFrame]] = []


def register(rule: Callable[[DataFrame], DataFrame]) -> None:
    """Adds a recogniser: a function from tagged gaps to tagged gaps (lexicon, numbers, names)."""
    RULES.append(rule)


def run(tagged: DataFrame) -> DataFrame:
    for rule in RULES:
        tagged = rule(tagged)
    return tagged


def limit_single(tagged: DataFrame, langs: tuple[str, ...], column: str = "tag3") -> DataFrame:
    """Joins a single character to the word before it in the given languages."""
    after = F.coalesce(F.lead(column).over(by_sentence()), F.lit(1))
    lone = F.col("lang").isin(*langs) & (F.col("gap") > 0) & (F.col(column) == 1) & (after == 1)
    return tagged.withColumn("_lone", lone).withColumn(column, F.when(F.col("_lone"), 0).otherwise(F.col(column))).drop("_lone")
