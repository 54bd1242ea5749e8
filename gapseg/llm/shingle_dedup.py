"""Near-duplicate documents by the Jaccard similarity of their word shingles: multi-index hashing, then least shingles.

A text is the set of its shingles' 64-bit hashes; equal sets are one class.  Classes meet in two ways:

* by operator 4: SimHash fingerprints of the shingles within a few bits, from the Hamming balls of their segments;
* as four bits reach only very close copies, by their ``LEAST`` least hashes: of sets with a similarity J a part of about
  (1 - J) ** LEAST shares none of them, 4e-9 at the cut of 0.8; smaller sets hold more than a prefix filter needs.

In a bucket every member is first verified against the bucket's first class.  Members that hang together with it are done;
the others meet those of other components, the likest pair of two components first, the rest only if the two are still apart.

Verification never rests on a sketch: it counts the shingles of both texts.  But texts are only fetched for pairs whose
``SKETCH`` least hashes leave the similarity open, four standard errors about the estimate.

Defined results: texts of fewer words than a shingle are one shingle; texts without words, null ones too, are one class;
an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.llm import simhash_dedup
from gapseg.llm.common import Scratch, apart, batches, components, tidy

SHINGLE, SEED = 5, 42
LEAST, SKETCH = 12, 128
# Buckets of more classes give each pair once, whatever other such buckets it shares.
LARGE = 16


def shingles(text: str | None, k: int = SHINGLE) -> np.ndarray:
    """Sorted distinct hashes of the text's shingles."""
    return np.unique(simhash_dedup.shingle_hashes(text, k))


def open_(a: np.ndarray, b: np.ndarray, similarity: float) -> float:
    """Estimated similarity of two sets from their least hashes, or -1 if it lies four standard errors under the cut."""
    top = min(a[-1] if len(a) == SKETCH else np.uint64(2**64 - 1), b[-1] if len(b) == SKETCH else np.uint64(2**64 - 1)) if len(a) and len(b) else 0
    a, b = a[a <= top], b[b <= top]
    common = len(np.intersect1d(a, b, assume_unique=True))
    either = len(a) + len(b) - common
    if common < similarity * either - 4 * np.sqrt(similarity * (1 - similarity) * either):
        return -1.0
    return common / max(either, 1)


def alike(a: np.ndarray, b: np.ndarray, similarity: float) -> bool:
    common = len(np.intersect1d(a, b, assume_unique=True))
    return common >= similarity * (len(a) + len(b) - common) - 1e-9


def sketches(docs: DataFrame, row_col: str, id_col: str, text_col: str, k: int) -> DataFrame:
    """``id, row, c, n, fp, q``: class (hash of the whole set), number of shingles, fingerprint and least hashes."""
    kinds = [docs.schema[x].dataType.simpleString() for x in (id_col, row_col)]

    def run(it):
        for batch in it:
            for b in batches(batch):
                every = [simhash_dedup.shingle_hashes(t.as_py(), k) for t in b.column(2)]
                prints = np.array([simhash_dedup.majority(x) for x in every], np.uint64).view(np.int64)
                sets = [np.unique(x) for x in every]
                c = np.array([xxhash.xxh64_intdigest(s.tobytes(), SEED) for s in sets], np.uint64).view(np.int64)
                heads = [s[:SKETCH].view(np.int64) for s in sets]
                arrays = [b.column(0), b.column(1), pa.array(c), pa.array([len(s) for s in sets], pa.int64()), pa.array(prints), pa.array(heads, pa.list_(pa.int64()))]
                yield pa.RecordBatch.from_arrays(arrays, names=["id", "row", "c", "n", "fp", "q"])

    return docs.select(F.col(id_col).alias("id"), F.col(row_col).alias("row"), F.col(text_col).alias("t")).mapInArrow(
        tidy(run), f"id {kinds[0]}, row {kinds[1]}, c long, n long, fp long, q array<long>"
    )


def left_open(pairs: DataFrame, classes: DataFrame, scratch: Scratch, similarity: float) -> DataFrame:
    """``a, b, e``: pairs whose sizes and sketches leave the similarity open, with the estimate; a saved table."""
    of = lambda end: classes.select(F.col("c").alias(f"c{end}"), F.col("n").alias(f"n{end}"), F.col("q").alias(f"q{end}"))
    both = pairs.join(of("a"), F.col("a") == F.col("ca")).join(of("b"), F.col("b") == F.col("cb"))
    both = both.where(F.least("na", "nb") >= F.lit(similarity) * F.greatest("na", "nb") - 1e-9).select("a", "b", "qa", "qb")

    def run(it):
        for batch in it:
            for x in batches(batch):
                qa, qb = ([v.values.to_numpy().view(np.uint64) for v in x.column(i)] for i in (2, 3))
                e = np.array([open_(u, v, similarity) for u, v in zip(qa, qb)])
                found = pa.RecordBatch.from_arrays([x.column(0), x.column(1), pa.array(e, pa.float64())], names=["a", "b", "e"])
                yield found.filter(pa.array(e >= 0))

    return scratch.save(both.mapInArrow(tidy(run), "a long, b long, e double"))


def verified(pairs: DataFrame, docs: DataFrame, classes: DataFrame, scratch: Scratch, row_col: str, text_col: str, k: int, similarity: float) -> DataFrame:
    """Pairs of classes that reach the similarity; a class is read at its first row."""
    keys = pairs.select(F.col("a").alias("key")).union(pairs.select("b")).distinct()
    want = classes.join(keys, F.col("c") == F.col("key")).select("c", F.col("first.row").alias("r"))
    texts = scratch.save(docs.select(F.col(row_col).alias("at"), F.col(text_col).alias("t")).join(want, F.col("at") == F.col("r")).select("c", "t"))
    both = pairs.join(texts.select(F.col("c").alias("cb"), F.col("t").alias("tb")), F.col("b") == F.col("cb"))
    both = both.join(texts.select(F.col("c").alias("ca"), F.col("t").alias("ta")), F.col("a") == F.col("ca")).select("a", "b", "ta", "tb")

    def run(it):
        last, left = None, None
        for batch in it:
            for x in batches(batch, 64):
                keep = []
                for a, ta, tb in zip(x.column(0).to_pylist(), x.column(2), x.column(3)):
                    if a != last:
                        last, left = a, shingles(ta.as_py(), k)
                    keep.append(alike(left, shingles(tb.as_py(), k), similarity))
                yield x.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    return scratch.save(both.mapInArrow(tidy(run), "a long, b long"))


def links(classes: DataFrame, docs: DataFrame, scratch: Scratch, row_col: str, text_col: str, k: int, similarity: float, radius: int) -> DataFrame:
    """Verified pairs ``(a, b)`` of classes that connect every group."""
    c = F.col

    def verify(pairs, before):
        at = scratch.n
        found = verified(pairs, docs, classes, scratch, row_col, text_col, k, similarity)
        found = found if before is None else scratch.save(found.unionByName(before))
        scratch.only(found, since=at)
        return found

    def rooted(pairs):
        at = scratch.n
        found = scratch.save(components(pairs, scratch))
        scratch.only(found, since=at)
        return found

    # Operator 4: fingerprints within the radius, and classes of one fingerprint.
    prints = scratch.save(classes.groupBy("fp").agg(F.min("c").alias("least")))
    of = lambda end: prints.select(c("fp").alias(f"f{end}"), c("least").alias(f"l{end}"))
    near = simhash_dedup.links(prints.select("fp"), radius).distinct().join(of("a"), c("a") == c("fa")).join(of("b"), c("b") == c("fb"))
    same = classes.join(of("a"), c("fp") == c("fa")).where("c <> la").select(c("la").alias("a"), c("c").alias("b"))
    pairs = near.select(F.least("la", "lb").alias("a"), F.greatest("la", "lb").alias("b")).distinct().unionByName(same)
    # Least hashes: each member against the first of its bucket.
    rows = classes.select("c", F.explode(F.slice("q", 1, LEAST)).alias("q"))
    heads = rows.groupBy(c("q").alias("h")).agg(F.min("c").alias("f"), F.count("*").alias("m")).where("m > 1")
    met = scratch.save(rows.join(heads, c("q") == c("h")).where("c <> f").select("q", "c", "f", "m"))
    stars = met.select(c("f").alias("a"), c("c").alias("b")).unionByName(pairs).distinct()
    passed = verify(left_open(stars, classes, scratch, similarity).select("a", "b"), None)
    roots = rooted(passed)
    # What does not hang together with the first meets the other components of the bucket.
    of = lambda node, root: roots.select(c("node").alias(node), c("root").alias(root))
    # Members of large buckets name those they lie in: a pair is made in the first that both lie in, so once, not in each of them.
    shared = met.where(c("m") > LARGE).groupBy(c("c").alias("sc")).agg(F.collect_list("q").alias("qs"))
    state = met.where("m > 2").join(of("cn", "g"), c("c") == c("cn"), "left").join(of("fn", "fg"), c("f") == c("fn"), "left")
    state = state.join(classes.select(c("c").alias("k"), "n"), c("c") == c("k"))
    state = state.join(shared, c("c") == c("sc"), "left")
    state = scratch.save(state.select("q", "c", "n", "m", F.when(c("m") > LARGE, c("qs")).alias("qs"), F.coalesce("g", "c").alias("g"), (F.coalesce("g", "c") == F.coalesce("fg", "f")).alias("solved")))
    others = state.select(c("q").alias("q2"), c("c").alias("c2"), c("n").alias("n2"), c("g").alias("g2"), c("solved").alias("solved2"), c("qs").alias("qs2"))
    like = F.least("n", "n2") >= F.lit(similarity) * F.greatest("n", "n2") - 1e-9
    first = (c("m") <= LARGE) | (c("q") == F.array_min(F.array_intersect("qs", "qs2")))
    rest = state.where(~c("solved")).join(others, (c("q") == c("q2")) & (c("g") != c("g2")) & (c("solved2") | (c("c") < c("c2"))) & like & first)
    rest = left_open(rest.select(F.least("c", "c2").alias("a"), F.greatest("c", "c2").alias("b")).distinct(), classes, scratch, similarity)
    ends = apart(rest, roots, ("ra", "rb"))
    best = ends.groupBy(F.least("ra", "rb").alias("x"), F.greatest("ra", "rb").alias("y")).agg(F.max(F.struct("e", "a", "b")).alias("best"))
    passed = verify(best.select("best.a", "best.b"), passed)
    return verify(apart(rest.select("a", "b"), rooted(passed)), passed)


def later_copies(
    docs: DataFrame, row_col: str, id_col: str = "doc_id", text_col: str = "text", k: int = SHINGLE, similarity: float = 0.8, radius: int = 4
) -> DataFrame:
    """``__gapseg_gone``: the row of every document of a group but the first, by id and row."""
    scratch, c = Scratch(docs.sparkSession, "shingles"), F.col
    found = scratch.save(sketches(docs, row_col, id_col, text_col, k))
    firsts = found.groupBy(c("c").alias("k")).agg(F.min(F.struct("id", "row")).alias("first"))
    classes = scratch.save(found.join(firsts, (c("c") == c("k")) & (c("row") == c("first.row"))).select("c", "n", "fp", "q", "first"))
    roots = components(links(classes, docs, scratch, row_col, text_col, k, similarity, radius), scratch)
    rooted = scratch.save(classes.select("c", "first").join(roots, c("c") == c("node"), "left").select("c", "first", F.coalesce("root", "c").alias("g")))
    heads = rooted.groupBy(c("g").alias("gg")).agg(F.min("first").alias("head"))
    named = rooted.join(heads, c("g") == c("gg")).select(c("c").alias("cc"), c("head.row").alias("head"))
    gone = scratch.save(found.select("c", "row").join(named, c("c") == c("cc")).where("row <> head").select(c("row").alias("__gapseg_gone")))
    scratch.only(gone)
    return gone
