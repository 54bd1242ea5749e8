"""Corpora: text rows to sentence rows to gap rows, and the train, dev and test split.

A sentence is a non-empty line, its white space collapsed.  Its row holds arrays of characters (code points), of tags (1
where a word starts; the first is always 1) and of the word at each start.  Gap rows are exploded from an array of small
structs, so no long array is copied into every row of a long line.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gapseg.schema import GAP, KEYS, SENTENCE, require


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lines(df: DataFrame, text: str = "text", keys: tuple[str, ...] = ("lang", "doc_id")) -> DataFrame:
    """``keys, sent_id, line`` of every non-empty line; ``sent_id`` counts the empty ones too."""
    require(df, text, *keys)
    one = df.select(*keys, F.posexplode(F.split(F.col(text), "\n")).alias("sent_id", "line"))
    clean = F.trim(F.regexp_replace("line", r"\s+", " "))
    return one.withColumn("line", clean).where(F.col("line") != "")


def from_lines(df: DataFrame) -> DataFrame:
    """Sentence rows of rows with a clean ``line``."""
    cell = lambda w: F.transform(F.split(w, ""), lambda c, j: F.struct(c.alias("c"), F.when(j == 0, 1).otherwise(0).alias("t"), F.when(j == 0, w).alias("w")))
    cells = F.flatten(F.transform(F.split("line", " "), cell))
    rest = [c for c in df.columns if c != "line"]
    pick = lambda name: F.transform("cells", lambda x: x[name])
    return df.select(*rest, cells.alias("cells")).select(*rest, pick("c").alias("chars"), pick("t").alias("tags"), pick("w").alias("starts"))


def sentences(df: DataFrame, text: str = "text", keys: tuple[str, ...] = ("lang", "doc_id")) -> DataFrame:
    return from_lines(lines(df, text, keys))


def split(df: DataFrame, mod: int = 5, test: int = 0, dev: int | None = 1) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Train, dev and test rows by ``doc_id`` modulo ``mod``; ``dev=None`` leaves dev empty and its rows to train."""
    fold = F.col("doc_id") % mod
    in_dev = F.lit(False) if dev is None else fold == dev
    return df.where((fold != test) & ~in_dev), df.where(in_dev), df.where(fold == test)


def drop_seen_lines(test: DataFrame, train: DataFrame) -> DataFrame:
    """Test lines that do not occur in train, by language and line."""
    seen = lines(train).select(F.col("lang").alias("sl"), F.col("line").alias("st")).distinct()
    return lines(test).join(seen, (F.col("lang") == F.col("sl")) & (F.col("line") == F.col("st")), "left_anti")


def gaps(sents: DataFrame, keys: tuple[str, ...] = KEYS) -> DataFrame:
    """One row a character: the gap in front of it.  Gap 0 is the sentence edge: its tag is 1 and it is never scored."""
    require(sents, *keys, "chars", "tags", "starts")
    c = lambda i: F.get("chars", i)
    cell = lambda i: F.struct(i.alias("gap"), c(i - 2).alias("l2"), c(i - 1).alias("l1"), c(i).alias("r0"), c(i + 1).alias("r1"), c(i + 2).alias("r2"), F.get("tags", i).alias("tag"), F.get("starts", i).alias("word"), F.size("chars").alias("n_chars"))
    return sents.select(*keys, F.explode(F.transform(F.sequence(F.lit(0), F.size("chars") - 1), cell)).alias("g")).select(*keys, "g.*")


def blind(sents: DataFrame) -> DataFrame:
    """Sentence rows whose tags are unknown: what a decoder may see."""
    return sents.withColumn("tags", F.transform("chars", lambda c, i: F.when(i == 0, 1).otherwise(0)))


def read_text(spark: SparkSession, path: str, lang: str) -> DataFrame:
    """A plain-text corpus, one document a file."""
    raw = spark.read.text(path, wholetext=True).select(F.lit(lang).alias("lang"), F.xxhash64(F.input_file_name()).alias("doc_id"), F.col("value").alias("text"))
    return raw


def read_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("lang string, doc_id long, text string").json(path)


def read_csv(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("lang string, doc_id long, text string").option("header", True).option("multiLine", True).option("escape", '"').csv(path)


__all__ = ["GAP", "SENTENCE", "blind", "drop_seen_lines", "from_lines", "gaps", "lines", "read_csv", "read_json", "read_text", "sentences", "split", "table"]
