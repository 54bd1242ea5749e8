"""Methods to compare with: the earlier bigram-first method, its halves, and a constant floor."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.operators import tune, weak


def simple_scores(gaps: DataFrame, bi: DataFrame, uni: DataFrame, prior: DataFrame, hint: str | None = "broadcast") -> DataFrame:
    none = F.lit(None).cast("int")
    return weak.score(gaps.withColumn("left", none).withColumn("right", none), bi, uni, prior, hint)


def cut_scores(scored: DataFrame, cut) -> DataFrame:
    """``tag2`` by a cut per mille: a number, or rows ``lang, cut``."""
    if isinstance(cut, DataFrame):
        scored = scored.join(F.broadcast(cut.select(F.col("lang").alias("cut_lang"), "cut")), F.col("lang") == F.col("cut_lang"), "left").drop("cut_lang")
        limit = F.coalesce("cut", F.lit(500))
    else:
        limit = F.lit(cut)
    return scored.withColumn("tag2", F.when(F.col("gap") == 0, 1).when(F.col("w") >= limit / 1000.0, 1).otherwise(0)).drop("cut")


def fit_cut(dev: DataFrame, bi: DataFrame, uni: DataFrame, prior: DataFrame, step: int = 10, hint: str | None = "broadcast") -> DataFrame:
    """``lang, cut``: the cut of the simple bigram score with the fewest wrong gaps on ``dev``."""
    scored = simple_scores(dev, bi, uni, prior, hint).withColumn("tag1", F.lit(None).cast("int"))
    return tune.choose_weak(tune.weak_curve(tune.weak_histogram(scored), step)).select("lang", F.col("final_cut").alias("cut"))


def bigram_only(gaps: DataFrame, bi: DataFrame, uni: DataFrame, prior: DataFrame, cut=500, hint: str | None = "broadcast") -> DataFrame:
    """``tag2`` by the simple bigram, the unigram pair for unseen pairs, cut at ``cut`` per mille (a number or ``lang, cut``)."""
    return cut_scores(simple_scores(gaps, bi, uni, prior, hint), cut)


def tagged_bigram(gaps: DataFrame, bi: DataFrame, uni: DataFrame, prior: DataFrame, cut=500, hint: str | None = "broadcast") -> DataFrame:
    """``tag2`` by the bigram with its space tags: the simple bigram's tags of the neighbours condition a second look."""
    first = bigram_only(gaps, bi, uni, prior, cut, hint).drop("left", "right", "e1", "e", "s1", "s", "q", "w", "source")
    near = weak.neighbours(first.withColumnRenamed("tag2", "seen"), column="seen")
    return cut_scores(weak.score(near, bi, uni, prior, hint), cut).drop("seen")


def biased(tri: DataFrame, share: int = 95) -> DataFrame:
    """Trigrams one of whose four tag types holds at least ``share`` per cent: ``lang, key, top, total, i1, i2``."""
    names = ("n00", "n01", "n10", "n11")
    top = F.greatest(*names)
    found = tri.where(top * 100 >= share * F.col("total"))
    pattern = reduce(lambda acc, i: F.when(F.col(names[i]) == top, i).otherwise(acc), (2, 1, 0), F.lit(3))
    return found.select("lang", "key", top.alias("top"), "total", F.expr("0").alias("z"), pattern.alias("pattern")).select("lang", "key", "top", "total", F.expr("pattern div 2").cast("int").alias("i1"), (F.col("pattern") % 2).cast("int").alias("i2"))


def repair(tagged: DataFrame, tri: DataFrame, share: int = 95, hint: str | None = "broadcast") -> DataFrame:
    """``tag3``: one-sided trigrams impose their inner tags; of two that disagree the larger share, then the larger count, then the first wins."""
    b = biased(tri, share)
    c = F.col
    one = b.select(c("lang").alias("ol"), c("key").alias("ok"), c("i2").alias("o_tag"), c("top").alias("o_top"), c("total").alias("o_n"))
    two = b.select(c("lang").alias("tl"), c("key").alias("tk"), c("i1").alias("t_tag"), c("top").alias("t_top"), c("total").alias("t_n"))
    one, two = (one.hint(hint), two.hint(hint)) if hint else (one, two)
    out = tagged.join(one, (c("lang") == c("ol")) & (F.concat("l2", "l1", "r0") == c("ok")), "left")
    out = out.join(two, (c("lang") == c("tl")) & (F.concat("l1", "r0", "r1") == c("tk")), "left")
    left, right = c("o_top") * c("t_n"), c("t_top") * c("o_n")
    second = c("o_tag").isNull() | (c("t_tag").isNotNull() & ((right > left) | ((right == left) & (c("t_n") > c("o_n")))))
    imposed = F.when(second, c("t_tag")).otherwise(c("o_tag"))
    return out.withColumn("tag3", F.when(c("gap") == 0, 1).otherwise(F.coalesce(imposed, "tag2"))).drop("ol", "ok", "tl", "tk", "o_tag", "o_top", "o_n", "t_tag", "t_top", "t_n")


def earlier_method(gaps: DataFrame, bi: DataFrame, tri: DataFrame, uni: DataFrame, prior: DataFrame, cut=500, share: int = 95, tags: bool = False, hint: str | None = "broadcast") -> DataFrame:
    """Bigrams (``tags``: with their space tags), then the repair by one-sided trigrams."""
    first = (tagged_bigram if tags else bigram_only)(gaps, bi, uni, prior, cut, hint)
    return repair(first, tri, share, hint)


def prior_floor(gaps: DataFrame) -> DataFrame:
    """The commoner tag everywhere: no boundary at all."""
    return gaps.withColumn("tag3", F.when(F.col("gap") == 0, 1).otherwise(0))
