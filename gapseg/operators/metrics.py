"""Accuracy and cost measures; every ratio comes with its integer numerator and denominator."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gapseg.functions.ratio import share
from gapseg.schema import KEYS


def scored(gaps: DataFrame) -> DataFrame:
    """Gaps that count: all but the sentence edge."""
    return gaps.where("gap > 0")


def gap_totals(gaps: DataFrame) -> DataFrame:
    one = scored(gaps).groupBy("lang").agg(F.count("*").alias("positions"), F.count_if(F.col("tag") == 1).alias("boundaries"), F.count_if(F.col("tag") == 0).alias("non_boundaries"))
    return one


def length_stats(gaps: DataFrame) -> DataFrame:
    """Characters, words, mean word length and boundary rate."""
    one = gaps.groupBy("lang").agg(F.count("*").alias("chars"), F.sum("tag").alias("words"), F.count_if(F.col("gap") > 0).alias("positions"), F.count_if((F.col("gap") > 0) & (F.col("tag") == 1)).alias("boundaries"))
    return one.withColumn("mean_length", share("chars", "words")).withColumn("boundary_rate", share("boundaries", "positions"))


def pass_stats(tagged: DataFrame, *by: str) -> DataFrame:
    """Gaps decided and wrong by pass; errors are of the decided, coverage is of all gaps of the language."""
    rows = scored(tagged).groupBy("lang", "decided_by", *by).agg(F.count("*").alias("decided"), F.count_if(F.col("tag2") != F.col("tag")).alias("errors"))
    rows = rows.withColumn("positions", F.sum("decided").over(Window.partitionBy("lang", *by)))
    return rows.withColumn("coverage", share("decided", "positions")).withColumn("error_rate", share("errors", "decided"))


def stage_stats(tagged: DataFrame, passes: tuple[str, ...]) -> DataFrame:
    """The same for a group of passes together."""
    inside = F.col("decided_by").isin(*passes)
    rows = scored(tagged).groupBy("lang").agg(F.count("*").alias("positions"), F.count_if(inside).alias("decided"), F.count_if(inside & (F.col("tag2") != F.col("tag"))).alias("errors"))
    return rows.withColumn("coverage", share("decided", "positions")).withColumn("error_rate", share("errors", "decided"))


def override_stats(tagged: DataFrame) -> DataFrame:
    bad = F.col("modified") & (F.col("tag3") != F.col("tag"))
    rows = scored(tagged).groupBy("lang").agg(F.count("*").alias("positions"), F.count_if("modified").alias("modified"), F.count_if(bad).alias("bad"))
    return rows.withColumn("modified_rate", share("modified", "positions")).withColumn("bad_rate", share("bad", "modified"))


def tag_accuracy(tagged: DataFrame) -> DataFrame:
    rows = scored(tagged).groupBy("lang").agg(F.count("*").alias("positions"), F.count_if(F.col("tag2") == F.col("tag")).alias("right_before"), F.count_if(F.col("tag3") == F.col("tag")).alias("right_after"))
    return rows.withColumn("before", share("right_before", "positions")).withColumn("after", share("right_after", "positions"))


def next_boundary(column: str, keys=KEYS):
    """Where the word that starts at or before a gap ends."""
    w = Window.partitionBy(*keys).orderBy(F.desc("gap")).rowsBetween(Window.unboundedPreceding, -1)
    return F.coalesce(F.last(F.when(F.col(column) == 1, F.col("gap")), ignorenulls=True).over(w), F.col("n_chars"))


def word_hits(tagged: DataFrame, column: str = "tag3", keys=KEYS) -> DataFrame:
    """Rows at word starts with ``hit``: a gold word whose two ends are predicted and nothing between.

    One sort by sentence serves both segmentations.
    """
    out = tagged.withColumn("gold_end", next_boundary("tag", keys)).withColumn("pred_end", next_boundary(column, keys))
    return out.withColumn("hit", (F.col("tag") == 1) & (F.col(column) == 1) & (F.col("gold_end") == F.col("pred_end")))


def prf(hits: DataFrame, column: str = "tag3", *by: str) -> DataFrame:
    """Gold, predicted and common words; recall, precision and F."""
    rows = hits.groupBy("lang", *by).agg(F.count_if(F.col("tag") == 1).alias("gold"), F.count_if(F.col(column) == 1).alias("pred"), F.count_if("hit").alias("hits"))
    return rows.withColumn("r", share("hits", "gold")).withColumn("p", share("hits", "pred")).withColumn("f", share(F.col("hits") * 2, F.col("gold") + F.col("pred")))


def words(tagged: DataFrame, column: str = "tag3", *by: str) -> DataFrame:
    return prf(word_hits(tagged, column), column, *by)


def vocabulary(gaps: DataFrame) -> DataFrame:
    return gaps.where("tag = 1").select(F.col("lang").alias("vl"), F.col("word").alias("vw")).distinct()


def oov_recall(hits: DataFrame, vocab: DataFrame) -> DataFrame:
    """Recall over gold words outside and inside a vocabulary, and the share outside."""
    gold = hits.where("tag = 1").select("lang", "word", "hit")
    known = gold.join(vocab.withColumn("known", F.lit(True)), (F.col("lang") == F.col("vl")) & (F.col("word") == F.col("vw")), "left")
    oov = F.col("known").isNull()
    rows = known.groupBy("lang").agg(F.count("*").alias("gold"), F.count_if(oov).alias("oov"), F.count_if(oov & F.col("hit")).alias("oov_hits"), F.count_if(~oov & F.col("hit")).alias("iv_hits"))
    return rows.withColumn("r_oov", share("oov_hits", "oov")).withColumn("r_iv", share(F.col("iv_hits"), F.col("gold") - F.col("oov"))).withColumn("oov_rate", share("oov", "gold"))


def subset_recall(hits: DataFrame, subsets: dict) -> DataFrame:
    """Recall over words that satisfy each named predicate."""
    parts = None
    for name, predicate in subsets.items():
        one = hits.where((F.col("tag") == 1) & predicate).groupBy("lang").agg(F.count("*").alias("gold"), F.count_if("hit").alias("hits")).withColumn("subset", F.lit(name))
        parts = one if parts is None else parts.unionByName(one)
    return parts.withColumn("r", share("hits", "gold"))


def feature_census(tri: DataFrame, bi: DataFrame, uni: DataFrame) -> DataFrame:
    """Distinct character keys by least frequency, and non-empty cells (key by tag pattern) of the trigrams."""
    cells = sum((F.col(f"n{p}") > 0).cast("int") for p in ("00", "01", "10", "11"))
    t = tri.groupBy("lang").agg(*[F.count_if(F.col("total") >= k).alias(f"tri{k}") for k in (1, 2, 3, 4)], F.sum(cells).alias("tri_cells"))
    b = bi.groupBy(F.col("lang").alias("bl")).agg(F.count("*").alias("bi1"))
    u = uni.groupBy(F.col("lang").alias("ul")).agg(F.count("*").alias("uni1"))
    return t.join(b, F.col("lang") == F.col("bl")).join(u, F.col("lang") == F.col("ul")).drop("bl", "ul")


def confidence_hist(conf: DataFrame, width: int = 50) -> DataFrame:
    """Gaps and errors by margin bin, and how many are in conflict."""
    rows = scored(conf).withColumn("bin", F.floor(F.col("margin") * 1000 / width).cast("int"))
    return rows.groupBy("lang", "bin").agg(F.count("*").alias("n"), F.count_if(F.col("tag2") != F.col("tag")).alias("errors"), F.count_if("conflict").alias("conflicts"))


def cost_report(tri: DataFrame, tri_full: DataFrame) -> DataFrame:
    """Keys and non-empty cells with four and with sixteen trigram tag types."""
    from gapseg.operators.features import patterns

    cells = lambda ps: sum((F.col(f"n{p}") > 0).cast("int") for p in ps)
    four = tri.groupBy("lang").agg(F.count("*").alias("keys"), F.sum(cells(patterns("11"))).alias("cells4"))
    full = tri_full.groupBy(F.col("lang").alias("fl")).agg(F.sum(cells(patterns("1111"))).alias("cells16"))
    return four.join(full, F.col("lang") == F.col("fl")).drop("fl")
