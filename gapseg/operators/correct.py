"""Override dictionary: 4-grams on which the tagger errs on its own training text, and the tag they impose."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

KEY4 = ("l2", "l1", "r0", "r1")


def four_grams(tagged: DataFrame) -> DataFrame:
    """``lang, key4, n, n1, n_pred1, n_err`` over scored gaps with all four characters."""
    key = F.concat(*KEY4)
    rows = tagged.where((F.col("gap") > 0) & key.isNotNull())
    err = (F.col("tag2") != F.col("tag")).cast("int")
    return rows.groupBy("lang", key.alias("key4")).agg(F.count("*").alias("n"), F.sum("tag").alias("n1"), F.sum("tag2").alias("n_pred1"), F.sum(err).alias("n_err"))


def choose(counts: DataFrame, policy: str = "majority", min_support: int = 2, share: int = 95) -> DataFrame:
    """``lang, key4, tag, support, errors`` of the keys a policy takes."""
    n, n1 = F.col("n"), F.col("n1")
    gold = F.when(n1 * 2 > n, 1).otherwise(0)
    rule = {
        "majority": gold != F.when(F.col("n_pred1") * 2 > n, 1).otherwise(0),
        "any_error": F.col("n_err") > 0,
        "biased": (F.col("n_err") > 0) & (F.greatest(n1, n - n1) * 100 >= share * n),
    }[policy]
    return counts.where(rule & (n >= min_support)).select("lang", "key4", gold.alias("tag"), n.alias("support"), F.col("n_err").alias("errors"))


def learn(tagged: DataFrame, policy: str = "majority", min_support: int = 2) -> DataFrame:
    return choose(four_grams(tagged), policy, min_support)


def apply(tagged: DataFrame, override: DataFrame, hint: str | None = "broadcast") -> DataFrame:
    """``tag3`` and ``modified``: a hit sets the tag whatever it was."""
    small = override.select(F.col("lang").alias("ol"), F.col("key4").alias("ok"), F.col("tag").alias("ot"))
    small = small.hint(hint) if hint else small
    out = tagged.join(small, (F.col("lang") == F.col("ol")) & (F.concat(*KEY4) == F.col("ok")) & (F.col("gap") > 0), "left")
    modified = F.coalesce(F.col("ot") != F.col("tag2"), F.lit(False))
    return out.withColumn("tag3", F.coalesce("ot", "tag2")).withColumn("modified", modified).drop("ol", "ok", "ot")


def error_prone(counts: DataFrame, k: int) -> DataFrame:
    """The ``k`` 4-grams of each language with most errors, then the highest error share, then the key."""
    w = Window.partitionBy("lang").orderBy(F.desc("n_err"), F.desc(F.col("n_err") / F.col("n")), "key4")
    return counts.where("n_err > 0").withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
