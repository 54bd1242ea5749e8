"""Sharding in Hilbert-curve order: several metadata dimensions quantised, sorted by curve index, cut into runs.

Each dimension is cut into ``2**bits`` cells at its own quantiles, so a hot value does not swallow the curve.  Numbers
use approximate quantiles, strings the cumulative share of smaller whole values, by one rule at every number of values.
``run_index`` holds the bounds of each run and ``prune`` the runs a query has to read.  Rows are ordered by (curve index,
text checksum, id, size, whole other order columns), and dealt by range over that whole key, so equal keys of a hot cell
still spread over tasks.  Row numbers come from each range's row count: no window over the whole table.

Only narrow columns are ordered; the curve position is joined to nothing.

Laws: ``rows`` cuts runs of equal row counts (at most one apart); ``bytes`` cuts at equal shares of the size.
Defined results: null text has size 1 and checksum 0; null metadata sorts before all values; a null id is carried along;
repeated rows take places beside each other; fewer rows than shards leave shards empty; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gapseg.llm.common import Scratch, slots, table


def hilbert_index(cells: np.ndarray, bits: int) -> np.ndarray:
    """Curve index of each row of ``cells`` (rows x dimensions, each below ``2**bits``), by the transpose method."""
    x = cells.astype(np.int64).T.copy()
    n = len(x)
    q = 1 << (bits - 1)
    while q > 1:
        p = q - 1
        for i in range(n):
            on = (x[i] & q) != 0
            t = np.where(on, 0, (x[0] ^ x[i]) & p)
            x[0] ^= np.where(on, p, t)
            x[i] ^= t
        q >>= 1
    for i in range(1, n):
        x[i] ^= x[i - 1]
    t = np.zeros_like(x[0])
    q = 1 << (bits - 1)
    while q > 1:
        t ^= np.where((x[n - 1] & q) != 0, q - 1, 0)
        q >>= 1
    x ^= t
    out = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(n):
            out = (out << 1) | ((x[i] >> b) & 1)
    return out


def value_cuts(df: DataFrame, name: str, cells: int, scratch: Scratch) -> list[str]:
    """Whole values, at most ``cells - 1`` and in order, at which the cumulative share of smaller values reaches 1, 2, .. parts of ``cells``.

    Values are counted with a map-side sum, dealt by range and summed up range by range; only the cuts reach the driver.
    """
    spark = df.sparkSession
    counts = df.where(F.col(name).isNotNull()).groupBy(F.col(name).cast("string").alias("v")).agg(F.count("*").alias("n"))
    ranged = scratch.save(counts.repartitionByRange(slots(spark), "v").withColumn("part", F.spark_partition_id()))
    sums, offsets, total = sorted(tuple(r) for r in ranged.groupBy("part").agg(F.sum("n")).collect()), [], 0
    for part, n in sums:
        offsets.append((part, total))
        total += n
    if not total:
        return []
    starts = F.broadcast(spark.createDataFrame(offsets, "p int, start long"))
    before = F.col("start") + F.sum("n").over(Window.partitionBy("part").orderBy("v")) - F.col("n")
    # Cell numbers fit a decimal for any row count.
    cell = F.expr(f"cast(cast(before as decimal(30,0)) * {cells} div {total} as int)")
    rows = ranged.join(starts, F.col("part") == F.col("p")).withColumn("before", before).groupBy(cell.alias("cell")).agg(F.min("v").alias("v"))
    first = sorted((r.cell, r.v) for r in rows.collect())
    return [next(v for c, v in first if c >= i) for i in range(1, first[-1][0] + 1)]


def quantiser(df: DataFrame, name: str, bits: int, scratch: Scratch):
    """Column of the dimension's cell, 0 to ``2**bits - 1``; null is cell 0."""
    cells, kind = 1 << bits, df.schema[name].dataType
    if isinstance(kind, (T.StringType, T.BooleanType)):
        value, cuts = F.col(name).cast("string"), value_cuts(df, name, cells, scratch)
    else:
        value = F.col(name).cast("double")
        cuts = df.select(F.percentile_approx(value, [i / cells for i in range(1, cells)], 20 * cells)).first()[0] or []
        cuts = sorted({float(c) for c in cuts})
    # Count of cuts at or below the value.
    return F.when(value.isNull(), 0).otherwise(F.size(F.filter(F.array(*[F.lit(c) for c in cuts]), lambda c: c <= value))) if cuts else F.lit(0)


def run_index(placed: DataFrame, n_dims: int, run_rows: int = 10_000) -> DataFrame:
    """``run, n_rows, lo0, hi0, nulls0, ..``: bounds of every run of ``run_rows`` rows in curve order, the table a reader prunes files by."""
    bounds = [c for i in range(n_dims) for c in (F.min(f"d{i}").alias(f"lo{i}"), F.max(f"d{i}").alias(f"hi{i}"), F.count_if(F.col(f"d{i}").isNull()).alias(f"nulls{i}"))]
    return placed.groupBy(F.expr(f"place div {run_rows}").alias("run")).agg(F.count("*").alias("n_rows"), *bounds)


def prune(index: DataFrame, ranges: dict[int, tuple]) -> DataFrame:
    """Runs that can hold rows whose dimension ``i`` lies in ``ranges[i]`` (both ends included), for every ``i`` given."""
    for i, (lo, hi) in ranges.items():
        index = index.where((F.col(f"lo{i}") <= F.lit(hi)) & (F.col(f"hi{i}") >= F.lit(lo)))
    return index


def shards(
    docs: DataFrame, dims: tuple[str, ...] = ("lang", "source", "n_chars"), n_shards: int = 8, law: str = "rows", bits: int = 5,
    id_col: str = "doc_id", text_col: str = "text",
) -> DataFrame:
    """``doc_id, size, text_crc32, curve, shard, slot`` and the order number ``place`` of every row."""
    if law not in ("rows", "bytes"):
        raise ValueError("law is rows or bytes")
    scratch, spark = Scratch(docs.sparkSession, "hilbert"), docs.sparkSession
    body = F.encode(F.coalesce(F.col(text_col), F.lit("")), "UTF-8")
    narrow = docs.select(F.col(id_col).alias("doc_id"), (F.octet_length(body) + 1).cast("long").alias("size"), F.crc32(body).alias("text_crc32"), *[F.col(d).alias(f"d{i}") for i, d in enumerate(dims)])
    narrow = scratch.save(narrow)
    cells = [quantiser(narrow, f"d{i}", bits, scratch).cast("long") for i in range(len(dims))]

    @F.pandas_udf("long")
    def curve(*cols: pd.Series) -> pd.Series:
        return pd.Series(hilbert_index(np.column_stack([c.to_numpy() for c in cols]), bits))

    key = ["curve", "text_crc32", "doc_id", "size", "salt"]
    rows = narrow.withColumn("curve", curve(*cells)).withColumn("salt", F.monotonically_increasing_id())
    rows = scratch.save(rows.select("doc_id", "size", "text_crc32", "curve", "salt", *[f"d{i}" for i in range(len(dims))]))
    ordered = rows.repartitionByRange(slots(spark), *key).sortWithinPartitions(*key).withColumn("at", F.monotonically_increasing_id())
    ordered = ordered.withColumn("part", F.shiftrightunsigned("at", 33)).withColumn("at", F.col("at").bitwiseAND(F.lit((1 << 33) - 1)))
    ordered = scratch.save(ordered.drop("salt"))
    sums = sorted(ordered.groupBy("part").agg(F.count("*").alias("n"), F.sum("size").alias("bytes")).collect())
    total, total_bytes, offsets, n, size = sum(r.n for r in sums), sum(r.bytes for r in sums), [], 0, 0
    for r in sums:
        offsets.append((r.part, n, size))
        n, size = n + r.n, size + r.bytes
    starts = spark.createDataFrame(offsets, "p long, rows_before long, bytes_before long")
    placed = ordered.join(F.broadcast(starts), F.col("part") == F.col("p")).withColumn("place", F.col("rows_before") + F.col("at"))
    if law == "rows":
        # Shard s holds the places from ceil(s * total / n) on.
        shard = F.expr(f"cast(place * {n_shards} div {max(total, 1)} as int)")
        return placed.withColumn("shard", shard).withColumn("slot", F.expr(f"place - (cast(shard as long) * {total} + {n_shards - 1}) div {n_shards}"))
    run = F.sum("size").over(Window.partitionBy("part").orderBy("at").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    middle = F.col("bytes_before") + run - F.col("size") / 2
    placed = placed.withColumn("shard", F.least(F.lit(n_shards - 1), F.floor(middle * n_shards / F.lit(max(total_bytes, 1)))).cast("int"))
    placed = scratch.save(placed)
    first = placed.groupBy(F.col("shard").alias("s")).agg(F.min("place").alias("first"))
    return placed.join(F.broadcast(first), F.col("shard") == F.col("s")).withColumn("slot", F.col("place") - F.col("first"))


def op3_hilbert_shards(spark, sf_dir):
    found = shards(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "curve")
