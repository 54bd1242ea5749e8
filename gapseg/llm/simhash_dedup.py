"""Near-duplicate documents: SimHash fingerprints linked by multi-index hashing.

A fingerprint has 64 bits; two of them link at ``radius`` or fewer differing bits.  The bits are cut into ``segments``;
two linked fingerprints differ in at most ``radius // segments`` bits of some segment.  Each segment value is stored
exactly and also under its small ball of bit clearings: of two values one bit apart, one is the other with a bit cleared,
so storing only clearings meets every pair within one bit and emits half the full ball.  Fetched pairs are verified on
all 64 bits inside the join.

Equal fingerprints are one class before anything is joined, so a group of copies costs one row.  Links run between
classes only; components come from :func:`common.components`.

Defined results: null text counts as no words (fingerprint zero); documents without words link like any other; a null
``doc_id`` keeps its row and never becomes a component's id (null if the component has no other); repeated rows stay
repeated; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.llm.common import Scratch, batches, components, table, tidy

SHINGLE, SEED = 4, 42


def shingle_hashes(text: str | None, words_per_shingle: int = SHINGLE) -> np.ndarray:
    """XXH64 of each shingle in turn, repeats included; a text of fewer words is one shingle."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, "<u8")
    joined, k = b" ".join(words), min(words_per_shingle, len(words))
    ends = np.cumsum([len(w) + 1 for w in words])
    starts = np.concatenate(([0], ends[:-1]))[: len(words) - k + 1].tolist()
    stops, digest = (ends[k - 1 :] - 1).tolist(), xxhash.xxh64_intdigest
    return np.fromiter((digest(joined[a:b], SEED) for a, b in zip(starts, stops)), dtype="<u8", count=len(stops))


def majority(values: np.ndarray) -> int:
    """64 bits; a bit is set if more than half of the values have it."""
    counts = np.zeros(64, dtype=np.int64)
    for at in range(0, len(values), 16384):
        part = values[at : at + 16384]
        counts += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(counts * 2 > len(values), bitorder="little").view("<u8")[0])


def fingerprint(text: str | None, words_per_shingle: int = SHINGLE) -> int:
    """The majority bits of the shingles' XXH64 values."""
    return majority(shingle_hashes(text, words_per_shingle))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words_per_shingle: int = SHINGLE) -> DataFrame:
    """``(doc_id, fp)`` with fp as a signed long."""
    kind = docs.schema[id_col].dataType.simpleString()

    def run(it):
        for batch in it:
            for b in batches(batch):
                values = np.array([fingerprint(t.as_py(), words_per_shingle) for t in b.column(1)], dtype=np.uint64)
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(values.view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(tidy(run), f"doc_id {kind}, fp long")


def links(classes: DataFrame, radius: int = 4, segments: int = 3) -> DataFrame:
    """Pairs ``(a, b)`` of distinct fingerprints at most ``radius`` bits apart, each pair once for each segment that meets."""
    if radius // segments > 1:
        raise ValueError("balls of more than one bit are not enumerated: use more segments")
    cuts = [round(i * 64 / segments) for i in range(segments + 1)]
    exact, balls = [], []
    for i, (lo, hi) in enumerate(zip(cuts, cuts[1:])):
        mask = (1 << (hi - lo)) - 1
        value = F.shiftrightunsigned("fp", lo).bitwiseAND(F.lit(mask))
        exact.append(F.struct(F.lit(i).alias("seg"), value.alias("v")))
        balls.append(F.struct(F.lit(i).alias("seg"), value.alias("v")))
        if radius // segments == 1:
            for bit in range(hi - lo):
                on = value.bitwiseAND(F.lit(1 << bit)) != 0
                balls.append(F.when(on, F.struct(F.lit(i).alias("seg"), value.bitwiseXOR(F.lit(1 << bit)).alias("v"))))
    stored = classes.select(F.col("fp").alias("a"), F.explode(F.array(*exact)).alias("k")).select("a", "k.seg", "k.v")
    probes = (
        classes.select(F.col("fp").alias("b"), F.explode(F.array(*balls)).alias("k"))
        .where(F.col("k").isNotNull())
        .select("b", F.col("k.seg").alias("seg2"), F.col("k.v").alias("v2"))
    )
    near = F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius
    return stored.join(probes, (F.col("seg") == F.col("seg2")) & (F.col("v") == F.col("v2")) & (F.col("a") != F.col("b")) & near).select("a", "b")


def near_duplicates(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words_per_shingle: int = SHINGLE, radius: int = 4, segments: int = 3
) -> DataFrame:
    """``(doc_id, fp, component_id)`` for every row of ``docs``."""
    scratch = Scratch(docs.sparkSession, "simhash")
    prints = scratch.save(fingerprints(docs, id_col, text_col, words_per_shingle))
    classes = scratch.save(prints.groupBy("fp").agg(F.min("doc_id").alias("least")))
    roots = components(links(classes, radius, segments), scratch)
    rooted = classes.join(roots, F.col("fp") == F.col("node"), "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    rooted = scratch.save(rooted)
    ids = rooted.groupBy(F.col("root").alias("r")).agg(F.min("least").alias("component_id"))
    named = rooted.join(ids, F.col("root") == F.col("r")).select(F.col("fp").alias("f"), "component_id")
    return prints.join(named, F.col("fp") == F.col("f")).select("doc_id", "fp", "component_id")


def op4_simhash_mih(spark, sf_dir):
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
