"""Threshold fitting from histograms: gaps are read once, limits are chosen on a few thousand bins."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gapseg.operators.strong import WINDOWS


def strong_histogram(attached: DataFrame) -> DataFrame:
    """``lang, lo_bin, hi_bin, n0, n1``: the least share (floor) and greatest share (ceiling) of a gap's windows, per mille."""
    floor = [F.when(F.col(w).isNotNull(), F.expr(f"{w}1 * 1000 div {w}")) for w in WINDOWS]
    ceil = [F.when(F.col(w).isNotNull(), F.expr(f"({w}1 * 1000 + {w} - 1) div {w}")) for w in WINDOWS]
    rows = attached.where((F.col("gap") > 0) & reduce(lambda x, y: x | y, [F.col(w).isNotNull() for w in WINDOWS]))
    rows = rows.select("lang", "tag", F.least(*floor).alias("lo_bin"), F.greatest(*ceil).alias("hi_bin"))
    return rows.groupBy("lang", "lo_bin", "hi_bin").agg(F.count_if(F.col("tag") == 0).alias("n0"), F.count_if(F.col("tag") == 1).alias("n1"))


def grid(spark, step: int) -> DataFrame:
    return F.broadcast(spark.range(0, 1001, step).select(F.col("id").cast("int").alias("t")))


def strong_curve(hist: DataFrame, step: int = 10) -> DataFrame:
    """``lang, t, up, up_wrong, down, down_wrong``: gaps fixed and wrong if the high (the low) limit were ``t``.

    Either limit reads one of the two bins, so the grid meets at most 2002 sums a language.
    """
    none = F.lit(None).cast(hist.schema["lo_bin"].dataType)
    sides = F.explode(F.array(F.struct(F.col("lo_bin"), none.alias("hi_bin")), F.struct(none.alias("lo_bin"), F.col("hi_bin")))).alias("side")
    hist = hist.select("lang", sides, "n0", "n1").groupBy("lang", "side.lo_bin", "side.hi_bin").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    up, down = F.col("lo_bin") >= F.col("t"), F.col("hi_bin") <= F.col("t")
    n = F.col("n0") + F.col("n1")
    z = F.lit(0)
    return hist.join(grid(hist.sparkSession, step), F.lit(True)).groupBy("lang", "t").agg(
        F.sum(F.when(up, n).otherwise(z)).alias("up"), F.sum(F.when(up, F.col("n0")).otherwise(z)).alias("up_wrong"),
        F.sum(F.when(down, n).otherwise(z)).alias("down"), F.sum(F.when(down, F.col("n1")).otherwise(z)).alias("down_wrong"),
    )


def choose_strong(curve: DataFrame, target: int = 20) -> DataFrame:
    """Widest coverage with at most ``target`` per mille wrong among the fixed; no such limit leaves its side unused."""
    ok_up = (F.col("up") > 0) & (F.col("up_wrong") * 1000 <= target * F.col("up"))
    ok_down = (F.col("down") > 0) & (F.col("down_wrong") * 1000 <= target * F.col("down"))
    rows = curve.groupBy("lang").agg(F.min(F.when(ok_up, F.col("t"))).alias("hi"), F.max(F.when(ok_down, F.col("t"))).alias("lo"))
    hi = F.coalesce("hi", F.lit(1000))
    return rows.select("lang", F.least(F.coalesce("lo", F.lit(0)), hi).alias("strong_lo"), hi.alias("strong_hi"))


def weak_histogram(scored: DataFrame) -> DataFrame:
    """``lang, bin, n0, n1`` of the weak score, per mille, over gaps the strong pass left open."""
    rows = scored.where((F.col("gap") > 0) & F.col("tag1").isNull()).select("lang", "tag", F.floor(F.col("w") * 1000).cast("int").alias("bin"))
    return rows.groupBy("lang", "bin").agg(F.count_if(F.col("tag") == 0).alias("n0"), F.count_if(F.col("tag") == 1).alias("n1"))


def weak_curve(hist: DataFrame, step: int = 10) -> DataFrame:
    """``lang, t, above0, above1, below0, below1``: gaps of either tag at or above ``t``, and at or below it, by running sums."""
    cells = hist.groupBy("lang", "bin").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    up, down = F.col("bin") >= F.col("t"), F.col("bin") <= F.col("t")
    s = lambda c, n: F.sum(F.when(c, F.col(n)).otherwise(F.lit(0)))
    return cells.join(grid(hist.sparkSession, step), F.lit(True)).groupBy("lang", "t").agg(s(up, "n0").alias("above0"), s(up, "n1").alias("above1"), s(down, "n0").alias("below0"), s(down, "n1").alias("below1"), F.sum("n0").alias("all0"), F.sum("n1").alias("all1"))


def choose_weak(curve: DataFrame, target: int = 250) -> DataFrame:
    """The cut with fewest errors (the lowest of equals), and the band beyond which at most ``target`` per mille are wrong."""
    wrong = F.col("above0") + F.col("all1") - F.col("above1")
    w = Window.partitionBy("lang").orderBy(wrong, "t")
    cut = curve.withColumn("rn", F.row_number().over(w)).where("rn = 1").select(F.col("lang").alias("cl"), F.col("t").alias("final_cut"))
    rows = curve.join(F.broadcast(cut), F.col("lang") == F.col("cl"))
    above, below = F.col("above0") + F.col("above1"), F.col("below0") + F.col("below1")
    ok_up = (above > 0) & (F.col("above0") * 1000 <= target * above) & (F.col("t") >= F.col("final_cut"))
    ok_down = (below > 0) & (F.col("below1") * 1000 <= target * below) & (F.col("t") <= F.col("final_cut"))
    rows = rows.groupBy("lang", "final_cut").agg(F.min(F.when(ok_up, F.col("t"))).alias("hi"), F.max(F.when(ok_down, F.col("t"))).alias("lo"))
    return rows.select("lang", F.coalesce("lo", "final_cut").alias("weak_lo"), F.coalesce("hi", "final_cut").alias("weak_hi"), "final_cut")


def default_limits(mean_length: float) -> dict[str, int]:
    """Start values from the mean word length: boundaries are the rarer the longer words are, so limits shift down with it."""
    cut = max(50, min(950, round(1000 * 0.77 / max(mean_length, 1.0))))
    spread = min(cut, 1000 - cut) // 2
    return {"strong_lo": max(0, cut - spread), "strong_hi": min(1000, cut + spread), "weak_lo": max(0, cut - 20), "weak_hi": min(1000, cut + 20), "final_cut": cut}
