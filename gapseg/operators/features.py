"""Counts of character n-grams by the tags in and around them.

A class of n characters and a mask of n + 1 tag places (before, inner, after) becomes one table: a row a character key,
one counter a pattern of the kept tags, counted in one aggregation that combines before the shuffle.
"""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.functions.ratio import share, total
from gapseg.schema import require

UNI, BI, TRI, TRI_FULL = (1, "11"), (2, "111"), (3, "0110"), (3, "1111")


def windows(sents: DataFrame, n: int) -> DataFrame:
    """``lang, key, t0..tn`` of every run of ``n`` characters; tags beyond an edge are 1."""
    require(sents, "lang", "chars", "tags")
    tag = lambda i: F.coalesce(F.get("tags", i), F.lit(1))
    cell = lambda i: F.struct(F.array_join(F.slice("chars", i + 1, n), "").alias("key"), *[tag(i + j).alias(f"t{j}") for j in range(n + 1)])
    runs = F.transform(F.sequence(F.lit(0), F.size("chars") - n), cell)
    return sents.where(F.size("chars") >= n).select("lang", F.explode(runs).alias("w")).select("lang", "w.*")


def patterns(mask: str) -> list[str]:
    return ["".join(p) for p in product("01", repeat=mask.count("1"))]


def count_class(sents: DataFrame, n: int, mask: str, lead: bool = False) -> DataFrame:
    """``lang, key, n<pattern>.., total``; ``lead`` adds ``m0, m1``, the counts by the tag in front of the key."""
    kept = [j for j, m in enumerate(mask) if m == "1"]
    test = lambda p: [F.col(f"t{j}") == int(v) for j, v in zip(kept, p)]
    counters = []
    for p in patterns(mask):
        cond = F.lit(True)
        for t in test(p):
            cond = cond & t
        counters.append(F.count_if(cond).alias("n" + p))
    if lead:
        counters += [F.count_if(F.col("t0") == v).alias(f"m{v}") for v in (0, 1)]
    return windows(sents, n).groupBy("lang", "key").agg(*counters, F.count("*").alias("total"))


def count_uni(sents: DataFrame) -> DataFrame:
    return count_class(sents, *UNI)


def count_bi(sents: DataFrame) -> DataFrame:
    return count_class(sents, *BI)


def count_tri(sents: DataFrame, outer: bool = False, lead: bool = True) -> DataFrame:
    return count_class(sents, *(TRI_FULL if outer else TRI), lead=lead and not outer)


def prune(df: DataFrame, min_count: int) -> DataFrame:
    return df if min_count <= 1 else df.where(F.col("total") >= min_count)


def marginal(df: DataFrame, places: int, target: int, fixed: dict[int, int] | None = None) -> list:
    """``n1, n`` of the tag at place ``target`` of patterns with ``places`` tags, some places fixed, the others summed."""
    fixed = fixed or {}
    ok = [p for p in patterns("1" * places) if all(p[i] == str(v) for i, v in fixed.items())]
    return [total(["n" + p for p in ok if p[target] == "1"]), total(["n" + p for p in ok])]


def count_once(sents: DataFrame) -> DataFrame:
    """``lang, key, bits, n``: every run of three characters (shorter at the end) with its four tags as bits; one shuffle.

    All classes of up to three characters are sums of this table (``family``), so a corpus is read once.
    """
    require(sents, "lang", "chars", "tags")
    tag = lambda i: F.coalesce(F.get("tags", i), F.lit(1))
    cell = lambda i: F.struct(
        F.array_join(F.slice("chars", i + 1, 3), "").alias("key"), (tag(i) * 8 + tag(i + 1) * 4 + tag(i + 2) * 2 + tag(i + 3)).cast("int").alias("bits")
    )
    runs = F.transform(F.sequence(F.lit(0), F.size("chars") - 1), cell)
    rows = sents.where(F.size("chars") >= 1).select("lang", F.explode(runs).alias("w")).select("lang", "w.*")
    return rows.groupBy("lang", "key", "bits").agg(F.count("*").alias("n"))


def family(once: DataFrame, n: int, mask: str, lead: bool = False) -> DataFrame:
    """``count_class(.., n, mask, lead)`` from the table of ``count_once``."""
    kept = [j for j, m in enumerate(mask) if m == "1"]
    held = lambda places, values: (F.col("bits").bitwiseAND(F.lit(sum(8 >> j for j in places))) == sum(8 >> j for j, v in zip(places, values) if v == "1"))
    count = lambda places, values: F.sum(F.when(held(places, values), F.col("n")).otherwise(0))
    counters = [count(kept, p).alias("n" + p) for p in patterns(mask)]
    if lead:
        counters += [count([0], v).alias(f"m{v}") for v in "01"]
    rows = once.where(F.length("key") >= n).select("lang", F.substring("key", 1, n).alias("key"), "bits", "n")
    return rows.groupBy("lang", "key").agg(*counters, F.sum("n").alias("total"))


def boundary_rate(once: DataFrame) -> DataFrame:
    """``lang, rate``: share of boundaries among gaps inside sentences; each sentence has one run of a single character."""
    n = F.col("n")
    some = lambda c: F.sum(F.when(c, n).otherwise(0))
    lines, ones = some(F.length("key") == 1), some(F.col("bits").bitwiseAND(F.lit(8)) == 8)
    return once.groupBy("lang").agg(lines.alias("lines"), ones.alias("ones"), F.sum("n").alias("all")).select("lang", share(F.col("ones") - F.col("lines"), F.col("all") - F.col("lines")).alias("rate"))
