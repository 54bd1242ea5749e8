"""Helpers shared by the training-data operators."""

from __future__ import annotations

import atexit
import ctypes
import functools
import gc
import shutil
import tempfile
import time
import uuid

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN: dict[str, str] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir`` of the session.

    Only a local session without that setting gets a temporary folder of its own.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    if "dir" not in _OWN:
        _OWN["dir"] = tempfile.mkdtemp(prefix="gapseg-")
        atexit.register(shutil.rmtree, _OWN["dir"], ignore_errors=True)
    return "file://" + _OWN["dir"]


class Scratch:
    """Written tables that cut lineage; every one lies in the shared folder.

    ``save`` writes a frame as Parquet and reads it back, ``drop`` removes tables that no later plan reads.  The shuffle files
    of written plans go when the driver collects its garbage, so after the first, large tables and every few others it is asked to.
    """

    def __init__(self, spark: SparkSession, tag: str):
        self.spark, self.root, self.n = spark, f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}", 0
        self.live: dict[str, int] = {}

    def save(self, df: DataFrame, by: str | None = None) -> DataFrame:
        self.n += 1
        path = f"{self.root}/{self.n}"
        (df.write.partitionBy(by) if by else df.write).parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out.scratch_path = path
        self.live[path] = self.n
        if self.n <= 3 or self.n % 4 == 0:
            self.settle(2 if self.n <= 3 else 1)
        return out

    def settle(self, times: int = 2) -> None:
        """Asks the driver to let go of the shuffle files of written plans; after large ones twice, as something may hold the last plan a moment longer."""
        for again in range(times):
            time.sleep(0.3 * again)
            release()
            self.spark._jvm.System.gc()

    def drop(self, *frames: DataFrame) -> None:
        jvm = self.spark._jvm
        for f in frames:
            path = jvm.org.apache.hadoop.fs.Path(f.scratch_path)
            path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)
            self.live.pop(f.scratch_path, None)

    def only(self, *kept: DataFrame, since: int = 0) -> None:
        """Removes every table written after the first ``since`` but those kept."""
        stay = {getattr(f, "scratch_path", None) for f in kept}
        for path in [p for p, n in self.live.items() if n > since and p not in stay]:
            gone = self.spark._jvm.org.apache.hadoop.fs.Path(path)
            gone.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(gone, True)
            del self.live[path]


ROW = "__gapseg_row"


def numbered(docs: DataFrame, scratch: Scratch) -> DataFrame:
    """``docs`` with ``ROW`` (names that start with ``__gapseg_`` are the library's own), a struct ``(f, i)`` that names a row in every plan and on every attempt.

    Rows of Parquet files are named by file and place there, whatever the splits.  Other frames are numbered once and saved.
    """
    try:
        named = docs.select("*", F.struct(F.xxhash64("_metadata.file_path").alias("f"), F.col("_metadata.row_index").alias("i")).alias(ROW))
        if _one_scan(named):
            return named
    except AnalysisException:
        pass
    return scratch.save(docs.select("*", F.struct(F.lit(0).cast("long").alias("f"), F.monotonically_increasing_id().alias("i")).alias(ROW)))


def _one_scan(df: DataFrame) -> bool:
    """Whether the plan is one file scan under projections and filters, so that no row comes twice."""
    found = df._jdf.queryExecution().optimizedPlan()
    while found.children().size() == 1 and found.nodeName() in ("Project", "Filter", "SubqueryAlias"):
        found = found.children().head()
    return found.children().size() == 0 and found.nodeName().startswith(("LogicalRelation", "Relation"))


def free_name(names: list[str], name: str) -> str:
    """``name``, with as many trailing underscores as it takes to clash with no column."""
    taken = {n.lower() for n in names}
    while name.lower() in taken:
        name += "_"
    return name


def small(df: DataFrame, most: int) -> list | None:
    """All rows of a frame that has at most ``most`` of them, else None: the check before any broadcast."""
    rows = df.limit(most + 1).collect()
    return rows if len(rows) <= most else None


def slots(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def components(edges: DataFrame, scratch: Scratch, most_rounds: int = 60) -> DataFrame:
    """Connected components of undirected ``edges(a, b)`` as ``(node, root)``, root the least node reachable.

    Alternating large-star and small-star rounds; each is two joins with a per-node minimum, so a node with many
    links is pre-aggregated and its join can be split.  Each round's edges are a written table, the first only if ``edges`` is not.
    """
    now = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct()
    if getattr(edges, "scratch_path", None) is None:
        now = scratch.save(now)
    seen = None
    for _ in range(most_rounds):
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("v")).select("u", F.least("u", "v").alias("m"))
        large = both.join(low, F.col("a") == F.col("u")).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = large.where("a <> b").distinct()
        least = large.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m"))
        star = large.join(least, F.col("a") == F.col("u")).select(
            F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")
        )
        after = scratch.save(star.select("e.a", "e.b").where("a <> b").distinct())
        sign = after.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if getattr(now, "scratch_path", None) is not None:
            scratch.drop(now)
        now = after
        if sign == seen:
            break
        seen = sign
    else:
        raise RuntimeError("components did not settle")
    roots = now.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("root"))
    return roots.unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


def apart(pairs: DataFrame, roots: DataFrame | None, names: tuple[str, str] | None = None) -> DataFrame:
    """Pairs whose ends lie in different components, with their roots if names are given."""
    if roots is None:
        return pairs
    of = lambda end, root: roots.select(F.col("node").alias(f"n_{end}"), F.col("root").alias(root))
    ra, rb = names or ("r_a", "r_b")
    found = pairs.join(of("a", ra), F.col("a") == F.col("n_a"), "left").join(of("b", rb), F.col("b") == F.col("n_b"), "left")
    found = found.withColumns({ra: F.coalesce(ra, "a"), rb: F.coalesce(rb, "b")}).where(F.col(ra) != F.col(rb))
    return found.select(*pairs.columns, *(names or ()))


def ascii_lower(c: Column) -> Column:
    """A-Z to a-z, nothing else."""
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def batches(column, most: int = 512):
    """Slices of at most ``most`` rows of an Arrow batch, so that Python holds few texts at a time."""
    for at in range(0, column.num_rows, most):
        yield column.slice(at, most)


def release() -> None:
    """Return what this process has freed to the system: workers are reused by later stages, beside the executor's own memory."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def tidy(run):
    """``run`` over batches, then ``release``."""

    @functools.wraps(run)
    def wrapped(it):
        yield from run(it)
        release()

    return wrapped
