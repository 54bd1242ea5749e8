"""Weak pass: what the strong pass left open goes to bigrams, given the neighbour tags it fixed."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gapseg.functions.ratio import share
from gapseg.operators.features import marginal
from gapseg.schema import KEYS


def by_sentence(keys=KEYS) -> Window:
    return Window.partitionBy(*keys).orderBy("gap")


def neighbours(tagged: DataFrame, keys=KEYS, column: str = "tag1") -> DataFrame:
    """``left`` and ``right``: the fixed tags of the gaps beside; a sentence edge counts as fixed at 1."""
    w = by_sentence(keys)
    last = F.col("gap") == F.col("n_chars") - 1
    return tagged.withColumn("left", F.lag(column).over(w)).withColumn("right", F.when(last, 1).otherwise(F.lead(column).over(w)))


def pick(left: Column, right: Column, table: dict[tuple, Column]) -> Column:
    """The table's entry for what is known on either side (None: unknown)."""
    out = None
    for (a, b), value in table.items():
        ta = left.isNull() if a is None else left == a
        tb = right.isNull() if b is None else right == b
        cond = ta & tb
        out = F.when(cond, value) if out is None else out.when(cond, value)
    return out


SIDES = [(a, b) for a in (None, 0, 1) for b in (None, 0, 1)]


def conditioned(gaps: DataFrame, bi: DataFrame, key: Column, target: int, first: Column, second: Column, names: tuple[str, str, str, str], hint: str | None = "broadcast") -> DataFrame:
    """Adds four columns ``names``: boundaries and occurrences at tag place ``target`` of the bigram ``key`` given the two other
    places' tags (null: unknown), then the same with no tag known."""
    others = [p for p in range(3) if p != target]
    name = lambda a, b: f"x{'_' if a is None else a}{'_' if b is None else b}"
    cols = [F.col("lang").alias("bl"), F.col("key").alias("bk")]
    for a, b in SIDES:
        n1, n = marginal(bi, 3, target, {p: v for p, v in zip(others, (a, b)) if v is not None})
        cols += [n1.alias(name(a, b) + "1"), n.alias(name(a, b))]
    small = bi.select(*cols)
    small = small.hint(hint) if hint else small
    out = gaps.join(small, (F.col("lang") == F.col("bl")) & (key == F.col("bk")), "left")
    values = [pick(first, second, {s: F.col(name(*s) + end) for s in SIDES}) for end in ("1", "")] + [F.col("x__1"), F.col("x__")]
    out = out.withColumns(dict(zip(names, values)))
    return out.drop("bl", "bk", *[name(*s) for s in SIDES], *[name(*s) + "1" for s in SIDES])


def extended(gaps: DataFrame, bi: DataFrame, hint: str | None = "broadcast") -> DataFrame:
    """``e1, e`` (bigram given the fixed neighbours) and ``s1, s`` (simple bigram)."""
    return conditioned(gaps, bi, F.concat("l1", "r0"), 1, F.col("left"), F.col("right"), ("e1", "e", "s1", "s"), hint)


def side_bigrams(gaps: DataFrame, bi: DataFrame, hint: str | None = "broadcast", keys=KEYS, column: str = "tag1") -> DataFrame:
    """``p_last`` and ``p_first``: share of boundaries by the bigram in front of the gap and by the one behind it.

    Each is conditioned on the fixed tags among its two other gaps, else simple; null where the bigram is cut or unseen.
    """
    w = by_sentence(keys)
    over = F.when(F.col("gap") == F.col("n_chars") - 2, 1).otherwise(F.lead(column, 2).over(w))
    out = gaps.withColumn("left2", F.lag(column, 2).over(w)).withColumn("right2", over)
    c = F.col
    for name, key, target, first, second in (("p_last", F.concat("l2", "l1"), 2, c("left2"), c("left")), ("p_first", F.concat("r0", "r1"), 0, c("right"), c("right2"))):
        out = conditioned(out, bi, key, target, first, second, ("y1", "y", "z1", "z"), hint)
        out = out.withColumn(name, F.when(c("y") > 0, share("y1", "y")).otherwise(share("z1", "z"))).drop("y1", "y", "z1", "z")
    return out.drop("left2", "right2")


def mean_of(*shares: Column) -> Column:
    """Mean of the shares that are there; null if none is."""
    there = reduce(lambda x, y: x + y, [s.isNotNull().cast("int") for s in shares])
    return F.when(there > 0, reduce(lambda x, y: x + y, [F.coalesce(s, F.lit(0.0)) for s in shares]) / there)


def extended_tri(gaps: DataFrame, tri: DataFrame, hint: str | None = "broadcast") -> DataFrame:
    """``u1, u`` and ``v1, v``: trigrams whose other inner gap is the left or the right neighbour, given its tag if fixed."""
    c = F.col
    a = tri.select(c("lang").alias("al"), c("key").alias("ak"), *[c(n).alias("a" + n) for n in ("n00", "n01", "n10", "n11")])
    b = tri.select(c("lang").alias("bl"), c("key").alias("bk"), *[c(n).alias("b" + n) for n in ("n00", "n01", "n10", "n11")])
    a, b = (a.hint(hint), b.hint(hint)) if hint else (a, b)
    out = gaps.join(a, (c("lang") == c("al")) & (F.concat("l2", "l1", "r0") == c("ak")), "left")
    out = out.join(b, (c("lang") == c("bl")) & (F.concat("l1", "r0", "r1") == c("bk")), "left")
    left, right = c("left"), c("right")
    u1 = F.when(left == 0, c("an01")).when(left == 1, c("an11")).otherwise(c("an01") + c("an11"))
    u = F.when(left == 0, c("an00") + c("an01")).when(left == 1, c("an10") + c("an11")).otherwise(c("an00") + c("an01") + c("an10") + c("an11"))
    v1 = F.when(right == 0, c("bn10")).when(right == 1, c("bn11")).otherwise(c("bn10") + c("bn11"))
    v = F.when(right == 0, c("bn00") + c("bn10")).when(right == 1, c("bn01") + c("bn11")).otherwise(c("bn00") + c("bn01") + c("bn10") + c("bn11"))
    out = out.withColumn("u1", u1).withColumn("u", u).withColumn("v1", v1).withColumn("v", v)
    return out.drop("al", "ak", "bl", "bk", *[x + n for x in "ab" for n in ("n00", "n01", "n10", "n11")])


def unigrams(gaps: DataFrame, uni: DataFrame, combine: str = "mean") -> DataFrame:
    """``q``: share of boundaries after the left and before the right character."""
    c = F.col
    after = uni.select(c("lang").alias("yl"), c("key").alias("yk"), (c("n01") + c("n11")).alias("y1"), c("total").alias("y"))
    before = uni.select(c("lang").alias("zl"), c("key").alias("zk"), (c("n10") + c("n11")).alias("z1"), c("total").alias("z"))
    out = gaps.join(F.broadcast(after), (c("lang") == c("yl")) & (c("l1") == c("yk")), "left")
    out = out.join(F.broadcast(before), (c("lang") == c("zl")) & (c("r0") == c("zk")), "left")
    p, q = share("y1", "y"), share("z1", "z")
    both = {
        "mean": (p + q) / 2.0,
        "product": F.try_divide(p * q, p * q + (1.0 - p) * (1.0 - q)),
        "pool": share(c("y1") + c("z1"), c("y") + c("z")),
    }[combine]
    return out.withColumn("q", F.coalesce(both, p, q)).drop("yl", "yk", "zl", "zk", "y1", "y", "z1", "z")


def score(gaps: DataFrame, bi: DataFrame, uni: DataFrame, prior: DataFrame, hint="broadcast", combine="mean", backoff=True, windows="centre", order=2, tri: DataFrame | None = None, keys=KEYS) -> DataFrame:
    """``w`` and ``source``: conditioned bigram, simple bigram, unigram pair, corpus rate, the first that has counts.

    ``windows="all"`` takes the mean of the three bigrams that touch the gap (source ``side`` if only the outer ones are known).
    ``order=3`` puts in front the mean of the trigrams whose other inner gap is fixed (source ``tri``).
    """
    if windows not in ("centre", "all") or order not in (2, 3):
        raise ValueError("windows is centre or all, order 2 or 3")
    out = unigrams(extended(gaps, bi, hint), uni, combine)
    pr = F.broadcast(prior.select(F.col("lang").alias("pl"), F.col("rate")))
    out = out.join(pr, F.col("lang") == F.col("pl"), "left").drop("pl")
    known = F.col("left").isNotNull().cast("int") + F.col("right").isNotNull().cast("int")
    cond = (known > 0) & (F.col("e") > 0)
    simple = F.col("s") > 0
    uni_ok = F.col("q").isNotNull() & F.lit(backoff)
    centre = F.when(cond, share("e1", "e")).when(simple, share("s1", "s"))
    choices = [(cond & (known == 2), "ext2", centre), (cond, "ext1", centre), (simple, "simple", centre), (uni_ok, "uni", F.col("q"))]
    if windows == "all":
        out = side_bigrams(out, bi, hint, keys)
        every = mean_of(centre, F.col("p_last"), F.col("p_first"))
        choices = [(c, n, every) for c, n, _ in choices[:3]] + [(every.isNotNull(), "side", every), choices[3]]
    if order == 3:
        out = extended_tri(out, tri, hint)
        u = F.when(F.col("left").isNotNull() & (F.col("u") > 0), share("u1", "u"))
        v = F.when(F.col("right").isNotNull() & (F.col("v") > 0), share("v1", "v"))
        choices = [(mean_of(u, v).isNotNull(), "tri", mean_of(u, v)), *choices]
    source, w = F.lit("prior"), F.col("rate")
    for cond, name, value in reversed(choices):
        source, w = F.when(cond, name).otherwise(source), F.when(cond, value).otherwise(w)
    extra = ["p_last", "p_first"] * (windows == "all") + ["u1", "u", "v1", "v"] * (order == 3)
    return out.withColumn("source", source).withColumn("w", w).drop("rate", *extra)


def decide(scored: DataFrame) -> DataFrame:
    """``tag2`` and ``decided_by`` for every gap: strong, weak (beyond the weak limits) or final (the last cut)."""
    w = F.col("w")
    up, down = w >= F.col("weak_hi") / 1000.0, w <= F.col("weak_lo") / 1000.0
    tag2 = F.when(F.col("tag1").isNotNull(), F.col("tag1")).when(up, 1).when(down, 0).when(w >= F.col("final_cut") / 1000.0, 1).otherwise(0)
    by = F.when(F.col("gap") == 0, "edge").when(F.col("tag1").isNotNull(), "strong").when(up | down, "weak").otherwise("final")
    return scored.withColumn("tag2", tag2).withColumn("decided_by", by)


def refresh(decided: DataFrame, bi: DataFrame, uni: DataFrame, prior: DataFrame, keys=KEYS, hint="broadcast") -> DataFrame:
    """Option: tags of the weak band fix neighbours too before the last cut is made on a fresh score."""
    fixed = F.when(F.col("decided_by") != "final", F.col("tag2"))
    base = decided.withColumn("fixed", fixed).withColumn("was", F.col("decided_by"))
    again = neighbours(base.drop("left", "right", "e1", "e", "s1", "s", "q", "w", "source", "tag2", "decided_by"), keys, "fixed")
    again = score(again, bi, uni, prior, hint)
    tag2 = F.coalesce("fixed", F.when(F.col("w") >= F.col("final_cut") / 1000.0, 1).otherwise(0))
    return again.withColumn("tag2", tag2).withColumn("decided_by", F.col("was")).drop("fixed", "was")


def mean3(decided: DataFrame, bi: DataFrame, hint="broadcast", keys=KEYS) -> DataFrame:
    """Option: the last cut is made on the mean of the gap's three bigrams instead of the weak score."""
    out = side_bigrams(decided, bi, hint, keys)
    centre = F.when((F.col("e") > 0) & (F.col("left").isNotNull() | F.col("right").isNotNull()), share("e1", "e")).when(F.col("s") > 0, share("s1", "s"))
    w3 = F.coalesce(mean_of(centre, F.col("p_last"), F.col("p_first")), F.col("w"))
    again = F.when(F.col("decided_by") == "final", F.when(w3 >= F.col("final_cut") / 1000.0, 1).otherwise(0)).otherwise(F.col("tag2"))
    return out.withColumn("tag2", again).drop("p_last", "p_first")
