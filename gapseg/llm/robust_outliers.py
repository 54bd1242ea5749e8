"""Quality rules by robust multivariate outliers: minimum covariance determinant per group.

Every text gives a vector of transformed statistics.  Each (language, source) group fits location and scatter on the
half of its rows with the least Mahalanobis distance, repeating the concentration step from a start at the medians and
median absolute deviations; a reweighting step follows.  A row is rejected if its squared distance exceeds a chi-square
quantile.

All rows take part.  A step aggregates rows by (group, fine bin of log distance) with counts, sums and cross products, so
the half is found on cells, never by sorting a group: it is the least run of whole bins that holds half the rows.  Cells
are bounded by the bin count and pre-aggregated on the map side, so a hot source costs no more than others.  Group
parameters are broadcast while there are at most ``broadcast_groups`` of them; beyond, the join is left to the planner.

A small floor (a fixed standard deviation per statistic) is added to every scatter, so exact fits stay regular.  Groups under
``min_group`` rows are pooled by language, and such pools under it into one; a last pool still under it, or
a group of 0 rows, rejects nothing.

Defined results: null text counts as no words; null language or source form groups of their own; repeated rows each
count; other columns are carried along untouched; an empty table gives an empty result.
"""

from __future__ import annotations

import math
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gapseg.llm.common import Scratch, batches, small, table, tidy

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper")
# The symbols that are counted, and white space.
SYMBOLS, SPACES = b"#*$%&|<>", b"\t\n\x0b\x0c\r "
# Floors in the units of the transformed statistics, in the order of ``vector``: a fraction of what one word or line makes in
# a short text.  Each statistic alone can pass the cut by far.
FLOORS = (0.05, 0.03, 0.10, 0.08, 0.05)
BINS_PER_OCTAVE = 32


def repeated_words(words: list[bytes], n: int = 3) -> int:
    """Words that lie in an n-word window which occurs at least twice."""
    grams = list(zip(*(words[i:] for i in range(n))))
    if len(set(grams)) == len(grams):
        return 0
    seen, again = set(), set()
    for g in grams:
        (again if g in seen else seen).add(g)
    total, reach = 0, 0
    for i, g in enumerate(grams):
        if g in again:
            total += i + n - max(i, reach)
            reach = i + n
    return total


def counts(text: str | None) -> tuple[int, ...]:
    """The counts of one text, in the order of ``COUNTS``."""
    text = text or ""
    data = text.encode("utf-8", "surrogatepass")
    words = data.split()
    if not words:
        return (0,) * len(COUNTS)
    of = np.bincount(np.frombuffer(data, np.uint8), minlength=256)
    lines = [x for x in data.split(b"\n") if x and not x.isspace()]
    return (
        len(words), len(text) - int(of[list(SPACES)].sum()), int(of[list(SYMBOLS)].sum()), len(lines) - len(set(lines)),
        repeated_words(words), len(lines), int(of[65:91].sum()),
    )


def statistics(docs: DataFrame, text_col: str = "text", keep: tuple[str, ...] = ("doc_id", "lang", "source")) -> DataFrame:
    """The kept columns and the counts of each text."""
    fields = [docs.schema[c] for c in keep]
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in fields] + [f"{c} long" for c in COUNTS])

    def run(it):
        for batch in it:
            for b in batches(batch):
                rows = np.array([counts(t.as_py()) for t in b.column(b.num_columns - 1)], dtype=np.int64).reshape(-1, len(COUNTS))
                arrays = [b.column(i) for i in range(b.num_columns - 1)] + [pa.array(rows[:, i]) for i in range(len(COUNTS))]
                yield pa.RecordBatch.from_arrays(arrays, names=[*keep, *COUNTS])

    return docs.select(*keep, F.col(text_col).alias("__text")).mapInArrow(tidy(run), schema)


def vector() -> list:
    """Transformed statistics: log of mean word length, and square roots of four shares."""
    share = lambda a, b: F.sqrt(F.col(a) / F.greatest(F.col(b), F.lit(1)))
    return [
        F.log(F.greatest(F.col("word_chars"), F.lit(1)) / F.greatest(F.col("n_words"), F.lit(1))),
        share("n_symbols", "word_chars"), share("n_dup_lines", "n_lines"), share("n_repeat_words", "n_words"), share("n_upper", "word_chars"),
    ]


def chi2_cdf(x: float, k: int) -> float:
    """Regularised lower incomplete gamma by its series."""
    a, z = k / 2, x / 2
    if z <= 0:
        return 0.0
    term = total = 1 / a
    n = a
    while term > total * 1e-15:
        n += 1
        term *= z / n
        total += term
    return min(1.0, total * math.exp(a * math.log(z) - z - math.lgamma(a)))


def chi2_quantile(p: float, k: int) -> float:
    lo, hi = 0.0, 400.0
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if chi2_cdf(mid, k) < p else (lo, mid)
    return (lo + hi) / 2


def _fit(rows: DataFrame, p: int, floors: tuple[float, ...], scale_by_share: bool, keys: list[str]) -> DataFrame:
    """Centre and precision of each group from its sums; the scatter is made consistent for the share of rows used."""
    head = ", ".join(f"{k} {rows.schema[k].dataType.simpleString()}" for k in keys)

    def run(it):
        for pdf in it:
            mus, precs, dets = [], [], []
            for n, total, s, c in zip(pdf["n"], pdf["total"], pdf["s"], pdf["c"]):
                m = np.array(s, float) / n
                cov = np.zeros((p, p))
                cov[np.triu_indices(p)] = np.array(c, float) / n
                cov = cov + np.triu(cov, 1).T - np.outer(m, m)
                share = min(1.0, n / total) if scale_by_share else 0.975
                factor = 1.0 if share >= 1 else share / max(chi2_cdf(chi2_quantile(share, p), p + 2), 1e-9)
                cov = cov * factor + np.diag(np.square(floors))
                mus.append(m.tolist())
                precs.append(np.linalg.inv(cov).ravel().tolist())
                dets.append(float(np.linalg.slogdet(cov)[1]))
            yield pd.DataFrame({**{k: pdf[k] for k in keys}, "mu": mus, "prec": precs, "logdet": dets})

    return rows.select(*keys, "n", "total", "s", "c").mapInPandas(run, f"{head}, mu array<double>, prec array<double>, logdet double")


def distances(rows: DataFrame, params: DataFrame, p: int, broadcast_groups: int) -> DataFrame:
    """Rows with ``d2``, the squared distance to their group's centre."""
    params = params.withColumnRenamed("g", "__g")
    if small(params.select("__g"), broadcast_groups) is not None:
        params = F.broadcast(params)
    joined = rows.join(params, F.col("g") == F.col("__g"), "left").drop("__g")
    diff = [F.col("x")[i] - F.col("mu")[i] for i in range(p)]
    terms = [diff[i] * diff[j] * F.col("prec")[i * p + j] * F.lit(1.0 if i == j else 2.0) for i in range(p) for j in range(i, p)]
    return joined.withColumn("d2", F.greatest(F.lit(0.0), reduce(lambda a, b: a + b, terms))).drop("mu", "prec", "logdet")


def _sums(p: int) -> list:
    s = F.array(*[F.sum(F.col("x")[i]) for i in range(p)])
    c = F.array(*[F.sum(F.col("x")[i] * F.col("x")[j]) for i in range(p) for j in range(i, p)])
    return [F.count("*").alias("n"), s.alias("s"), c.alias("c")]


def _half(rows: DataFrame, p: int) -> DataFrame:
    """Sums over the least run of whole distance bins that holds half of each group."""
    cell = F.floor(F.log2(F.col("d2") + F.lit(2.0**-24)) * BINS_PER_OCTAVE)
    cells = rows.groupBy("g", cell.alias("bin")).agg(*_sums(p))
    by = Window.partitionBy("g")
    upto = by.orderBy("bin").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    cells = cells.withColumn("total", F.sum("n").over(by)).withColumn("before", F.sum("n").over(upto) - F.col("n"))
    inside = cells.where(F.col("before") < F.floor((F.col("total") + p + 1) / 2))
    parts = [F.sum(F.col("s")[i]) for i in range(p)], [F.sum(F.col("c")[i]) for i in range(p * (p + 1) // 2)]
    return inside.groupBy("g").agg(F.sum("n").alias("n"), F.first("total").alias("total"), F.array(*parts[0]).alias("s"), F.array(*parts[1]).alias("c"))


def reject_outliers(
    stats: DataFrame, xs: list, group: tuple[str, ...] = ("lang", "source"), floors: tuple[float, ...] = FLOORS, alpha: float = 1e-3,
    min_group: int = 60, steps: int = 4, broadcast_groups: int = 100_000,
) -> DataFrame:
    """``stats`` with ``d2`` and ``outlier``; ``xs`` are the vector's columns."""
    p, scratch = len(xs), Scratch(stats.sparkSession, "mcd")
    key = lambda cs: F.to_json(F.array(*[F.col(c).cast("string") for c in cs]))
    rows = stats.withColumn("x", F.array(*[x.cast("double") for x in xs])).withColumn("g2", key(group)).withColumn("g1", key(group[:1]))
    sizes = rows.groupBy("g2", "g1").agg(F.count("*").alias("n2"))
    kept = F.when(F.col("n2") >= min_group, F.col("g2"))
    sizes = sizes.withColumn("n1", F.sum(F.when(kept.isNull(), F.col("n2"))).over(Window.partitionBy("g1")))
    names = sizes.select(F.col("g2").alias("k2"), F.coalesce(kept, F.when(F.col("n1") >= min_group, F.col("g1")), F.lit("")).alias("g"))
    names = scratch.save(names)
    if small(names, broadcast_groups) is not None:
        names = F.broadcast(names)
    rows = scratch.save(rows.join(names, F.col("g2") == F.col("k2")).drop("g2", "g1", "k2"))
    core = rows.select("g", "x")
    middle = [F.percentile_approx(F.col("x")[i], 0.5, 2000).alias(f"m{i}") for i in range(p)]
    start = core.groupBy("g").agg(F.count("*").alias("total"), *middle).select(F.col("g").alias("k"), "total", F.array(*[f"m{i}" for i in range(p)]).alias("m"))
    start = scratch.save(start)
    if small(start.select("k"), broadcast_groups) is not None:
        start = F.broadcast(start)
    around = core.join(start, F.col("g") == F.col("k"))
    spread = [F.percentile_approx(F.abs(F.col("x")[i] - F.col("m")[i]), 0.5, 2000).alias(f"d{i}") for i in range(p)]
    spread = around.groupBy("g").agg(F.first("m").alias("mu"), *spread)
    scales = [1 / (F.pow(F.col(f"d{i}") * 1.4826, 2) + floors[i] ** 2) for i in range(p)]
    prec = F.array(*[scales[i] if i == j else F.lit(0.0) for i in range(p) for j in range(p)])
    params = scratch.save(spread.select("g", "mu", prec.alias("prec"), F.lit(float("inf")).alias("logdet")))
    for _ in range(steps):
        after = scratch.save(_fit(_half(distances(core, params, p, broadcast_groups), p), p, floors, True, ["g"]))
        gain = after.join(params.select(F.col("g").alias("k"), F.col("logdet").alias("was")), F.col("g") == F.col("k"))
        gain = gain.agg(F.max(F.col("was") - F.col("logdet"))).first()[0]
        params = after
        if gain is not None and gain < 1e-3:
            break
    inner = distances(core, params, p, broadcast_groups).where(F.col("d2") <= chi2_quantile(0.975, p))
    sums = inner.groupBy("g").agg(*_sums(p)).withColumn("total", F.col("n"))
    params = scratch.save(_fit(sums, p, floors, False, ["g"]))
    out = distances(rows, params, p, broadcast_groups)
    bad = F.coalesce(F.col("d2") > chi2_quantile(1 - alpha, p), F.lit(False))
    pool = F.col("g") != ""
    big = rows.where(F.col("g") == "").limit(min_group).count() >= min_group
    return out.withColumn("outlier", bad if big else bad & pool).drop("x", "g")



def base_failed():
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def quality(docs: DataFrame, text_col: str = "text", keep: tuple[str, ...] = ("doc_id", "lang", "source"), group: tuple[str, ...] = ("lang", "source"), **options) -> DataFrame:
    """Kept columns, counts, ``d2``, ``base_failed`` and ``kept`` of every row.

    Rows that fail the base rules are rejected and take no part in the estimates.
    """
    scratch = Scratch(docs.sparkSession, "quality")
    stats = scratch.save(statistics(docs, text_col, tuple(dict.fromkeys((*keep, *group)))).withColumn("base_failed", base_failed()))
    good = reject_outliers(stats.where(~F.col("base_failed")), vector(), group, **options)
    rest = stats.where("base_failed").withColumn("d2", F.lit(None).cast("double")).withColumn("outlier", F.lit(False))
    both = good.unionByName(rest)
    return both.withColumn("kept", ~F.col("base_failed") & ~F.col("outlier"))


def op1_mcd_outliers(spark, sf_dir):
    found = quality(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "d2")
