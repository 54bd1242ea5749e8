"""Streams of queries: stateless decoding, growing counts, and windowed reports bounded by a watermark."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gapseg.operators import features
from gapseg.operators.local import LocalTagger, segment_arrow
from gapseg.plans import pipeline
from gapseg.plans.pipeline import SegModel
from gapseg.sources import corpus


def read(spark: SparkSession, path: str, schema: str, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def segment(df: DataFrame, model: SegModel) -> DataFrame:
    """Whole texts decoded in Arrow batches: neighbour tags need no window over the stream."""
    return segment_arrow(df, LocalTagger.of(model))


def batch_segmenter(model: SegModel, sink: Callable[[DataFrame, int], None]) -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` function that runs the join-based plan on each micro-batch, for models beyond the broadcast bound."""

    def run(batch: DataFrame, epoch: int) -> None:
        sink(pipeline.segment(corpus.sentences(batch), model), epoch)

    return run


def growing_counts(df: DataFrame, n: int = 2, mask: str = "111") -> DataFrame:
    """n-gram counts of all text so far (update or complete mode); counts add up, so a model can grow."""
    return features.count_class(corpus.sentences(df), n, mask)


def windowed(df: DataFrame, time: str, length: str, slide: str | None = None, late: str = "10 minutes", **sums) -> DataFrame:
    """Rows and sums per tumbling or sliding window; rows later than the watermark are dropped."""
    w = F.window(time, length, slide) if slide else F.window(time, length)
    out = df.withWatermark(time, late).groupBy(w.alias("win")).agg(F.count("*").alias("n"), *[F.sum(c).alias(a) for a, c in sums.items()])
    return out.select(F.col("win.start").alias("start"), "n", *sums)


def sessions(df: DataFrame, time: str, key: str, gap: str, late: str = "10 minutes") -> DataFrame:
    out = df.withWatermark(time, late).groupBy(key, F.session_window(time, gap).alias("win")).agg(F.count("*").alias("n"))
    return out.select(key, F.col("win.start").alias("start"), F.col("win.end").alias("end"), "n")


def deduplicated(df: DataFrame, time: str, keys: list[str], late: str = "10 minutes") -> DataFrame:
    return df.withWatermark(time, late).dropDuplicatesWithinWatermark(keys)


def with_feedback(queries: DataFrame, feedback: DataFrame, key: str, within: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """Inner interval join of queries and the feedback on them that follows within a bound; state is bounded by both watermarks."""
    q = queries.withWatermark("ts", late)
    f = feedback.withColumnsRenamed({c: f"f_{c}" for c in feedback.columns}).withWatermark("f_ts", late)
    return q.join(f, (F.col(key) == F.col(f"f_{key}")) & (F.col("f_ts") >= F.col("ts")) & (F.col("f_ts") <= F.col("ts") + F.expr(f"INTERVAL {within}")))
