"""Models and tables kept for a session, in the folder that executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_TEMP: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; only a local session without it gets a temporary folder."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    if not _TEMP:
        _TEMP.append(tempfile.mkdtemp(prefix="gapseg-model-"))
        atexit.register(shutil.rmtree, _TEMP[0], ignore_errors=True)
    return "file://" + _TEMP[0]


def keeper(spark: SparkSession, tag: str = "model"):
    """A function that writes a frame as Parquet and reads it back, cutting its lineage."""
    root = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    count = iter(range(1 << 30))

    def keep(df: DataFrame) -> DataFrame:
        path = f"{root}/{next(count)}"
        df.write.parquet(path)
        return spark.read.schema(df.schema).parquet(path)

    return keep
