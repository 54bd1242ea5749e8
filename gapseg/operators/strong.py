"""Strong pass: three trigram windows cross-check a gap; only agreeing evidence beyond the limits fixes it."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gapseg.functions.ratio import at_least, at_most, share

WINDOWS = ("a", "b", "c")  # gap second, gap first, gap in front


def lookups(tri: DataFrame, full: bool = False) -> dict[str, DataFrame]:
    """The three small tables ``lang, key, n1, n`` that the windows read."""
    if full:
        s = lambda *ps: reduce(lambda x, y: x + y, [F.col("n" + p) for p in ps])
        from gapseg.operators.features import patterns

        every = patterns("1111")
        pairs = {"a": s(*[p for p in every if p[2] == "1"]), "b": s(*[p for p in every if p[1] == "1"]), "c": s(*[p for p in every if p[0] == "1"])}
    else:
        pairs = {"a": F.col("n01") + F.col("n11"), "b": F.col("n10") + F.col("n11"), "c": F.col("m1")}
    return {w: tri.select(F.col("lang").alias(f"{w}_lang"), F.col("key").alias(f"{w}_key"), n1.alias(f"{w}1"), F.col("total").alias(w)) for w, n1 in pairs.items()}


def attach(gaps: DataFrame, tri: DataFrame, hint: str | None = "broadcast", full: bool = False, windows: int = 3) -> DataFrame:
    """Gaps with ``a1, a, b1, b, c1, c``: boundaries and occurrences of each window, null where it is cut or unseen."""
    keys = {"a": F.concat("l2", "l1", "r0"), "b": F.concat("l1", "r0", "r1"), "c": F.concat("r0", "r1", "r2")}
    for w, small in lookups(tri, full).items():
        if w == "c" and windows < 3:
            gaps = gaps.withColumn("c1", F.lit(None).cast("long")).withColumn("c", F.lit(None).cast("long"))
            continue
        small = small.hint(hint) if hint else small
        gaps = gaps.join(small, (F.col("lang") == F.col(f"{w}_lang")) & (keys[w] == F.col(f"{w}_key")), "left").drop(f"{w}_lang", f"{w}_key")
    return gaps


def fill_missing(gaps: DataFrame, bi: DataFrame) -> DataFrame:
    """Absent windows take the simple bigram's counts."""
    one, n = F.col("n010") + F.col("n011") + F.col("n110") + F.col("n111"), F.col("total")
    small = F.broadcast(bi.select(F.col("lang").alias("bl"), F.col("key").alias("bk"), one.alias("s1"), n.alias("s")))
    out = gaps.join(small, (F.col("lang") == F.col("bl")) & (F.concat("l1", "r0") == F.col("bk")), "left")
    for w in WINDOWS:
        out = out.withColumn(f"{w}1", F.when(F.col(w).isNull(), F.col("s1")).otherwise(F.col(f"{w}1"))).withColumn(w, F.coalesce(w, "s"))
    return out.drop("bl", "bk", "s1", "s")


def decision(lo: Column, hi: Column, vote: str = "unanimous", missing: str = "abstain", strict: bool = False) -> Column:
    """1, 0 or null from the windows' counts; a window that is absent casts no vote."""
    there = [F.col(w).isNotNull() for w in WINDOWS]
    n_there = reduce(lambda x, y: x + y, [t.cast("int") for t in there])
    enough = n_there == 3 if missing == "block" else n_there > 0
    up = [F.coalesce(at_least(F.col(f"{w}1"), F.col(w), hi, strict), F.lit(False)) for w in WINDOWS]
    down = [F.coalesce(at_most(F.col(f"{w}1"), F.col(w), lo, strict), F.lit(False)) for w in WINDOWS]
    n = lambda flags: reduce(lambda x, y: x + y, [f.cast("int") for f in flags])
    if vote == "unanimous":
        one, zero = n(up) == n_there, n(down) == n_there
    elif vote == "majority":
        one, zero = n(up) * 2 > n_there, n(down) * 2 > n_there
    elif vote == "mean":
        p = reduce(lambda x, y: x + y, [F.coalesce(share(f"{w}1", w), F.lit(0.0)) for w in WINDOWS]) / n_there
        one, zero = p >= hi / 1000.0, p <= lo / 1000.0
    else:
        raise ValueError(f"unknown vote: {vote}")
    return F.when(F.col("gap") == 0, 1).when(enough & one, 1).when(enough & zero, 0)


def fix(gaps: DataFrame, tri: DataFrame, limits: DataFrame, vote="unanimous", missing="abstain", strict=False, hint="broadcast", full=False, windows=3, bi: DataFrame | None = None) -> DataFrame:
    """Gaps with window counts, limits and ``tag1``: 1, 0 or null where the pass leaves the gap open."""
    out = attach(gaps, tri, hint, full, windows)
    if missing == "backoff":
        out = fill_missing(out, bi)
    lim = F.broadcast(limits.withColumnRenamed("lang", "lim_lang"))
    out = out.join(lim, F.col("lang") == F.col("lim_lang")).drop("lim_lang")
    return out.withColumn("tag1", decision(F.col("strong_lo"), F.col("strong_hi"), vote, missing, strict))


def unanimous(gaps: DataFrame, tri: DataFrame) -> DataFrame:
    """The cross-check without limits: boundary if tag 1 outweighs tag 0 in every window, none if in no window."""
    out = attach(gaps, tri)
    n = lambda test: reduce(lambda x, y: x + y, [F.coalesce(test(w), F.lit(False)).cast("int") for w in WINDOWS])
    there = n(lambda w: F.col(w).isNotNull())
    up, down = n(lambda w: F.col(f"{w}1") * 2 > F.col(w)), n(lambda w: F.col(f"{w}1") * 2 < F.col(w))
    return out.withColumn("vote", F.when((there > 0) & (up == there), 1).when((there > 0) & (down == there), 0))
