"""Tests of how operator 8 and near-dedup make pairs: small buckets where they are dealt, pairs of large ones once."""

import random

from pyspark.sql import functions as F

import corpus_pipeline
from gapseg.llm import fuzzy_lines, shingle_dedup


def test_small_buckets_give_their_pairs_and_large_ones_their_members(spark, tmp_path):
    r = random.Random(1)
    fps = [r.getrandbits(62) for _ in range(40)]
    rows = [(q, 100 * i + q, fps[i % 40] ^ r.getrandbits(2), 90 + i % 3) for q in range(12) for i in range(q)]
    spark.createDataFrame(rows, "q long, k long, fp long, m long").write.parquet(f"{tmp_path}/k")
    close = (F.bit_count(F.col("fp1").bitwiseXOR(F.col("fp2"))) <= 30) & (F.col("m1") + F.col("m2") > 0)
    got = fuzzy_lines.bucket_rows(spark.read.parquet(f"{tmp_path}/k"), 6, close)
    want = set()
    for q in range(2, 12):
        bucket = sorted(x for x in rows if x[0] == q)
        for i, x in enumerate(bucket):
            if q > 6 and i:
                want.add((q, bucket[0][1], x[1], q))
            if q <= 6:
                want |= {(q, x[1], y[1], int(i == 0)) for y in bucket[i + 1 :] if (x[2] ^ y[2]).bit_count() <= 30}
    assert sorted((x.q, x.a, x.b, x.n) for x in got.collect()) == sorted(want)
    plan = got._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
    dealt = [x for x in plan.splitlines() if "Exchange hashpartitioning(q" in x]
    assert sum("Reused" not in x for x in dealt) == 1, dealt


def test_narrow_marks_leave_out_no_pair(spark):
    """Whatever bytes two lines' windows have in common, their narrow marks show at least as many."""
    r = random.Random(2)
    base = [[r.getrandbits(60) if r.random() < 0.8 else None for _ in range(14)] for _ in range(30)]
    rows = [(i, [x if r.random() < 0.7 else r.getrandbits(60) for x in base[i % 30]], r.choice([90, 101, 3_000_000])) for i in range(300)]
    df = spark.createDataFrame([(i, n, *w) for i, w, n in rows], "i int, len long, " + ", ".join(f"w{j} long" for j in range(14)))
    df = df.select("i", fuzzy_lines.narrow_mark(F.col("len") > 100).alias("m"), fuzzy_lines.window_bytes([f"w{j}" for j in range(7)]).alias("u"), fuzzy_lines.window_bytes([f"w{j}" for j in range(7, 14)]).alias("v"))
    marks = {x.i: x for x in df.collect()}
    tops = [0, 8, 16, 24, 32, 40, 48]
    for a in range(0, 300, 7):
        for b in range(a % 30, 300, 30):
            x, y = marks[a], marks[b]
            bytes_ = sum((p >> s & 255) == (q >> s & 255) != 0 for p, q in ((x.u, y.u), (x.v, y.v)) for s in tops)
            lanes = sum((x.m >> s & 7) == (y.m >> s & 7) != 0 for s in range(21, 63, 3))
            assert lanes >= bytes_ and x.m >= 0
            assert (x.m >> 20 & 1) == (rows[a][2] > 100) and (x.m & 0xFFFFF) == min(rows[a][2], 0xFFFFF)


def lines_of_one_passage(r, n):
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(r.randint(3, 8)))
    passage = [word() for _ in range(24)]
    rows = [" ".join(passage + [word() for _ in range(16)]) for _ in range(n)]
    return rows + [x[:-3] + "xyz" for x in rows[::9]]


def test_size_of_small_buckets_and_parts_change_nothing(spark, monkeypatch):
    rows = lines_of_one_passage(random.Random(6), 14)
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    calls, verified = [], fuzzy_lines.verified
    monkeypatch.setattr(fuzzy_lines, "verified", lambda pairs, *a: calls.append(1) or verified(pairs, *a))
    found = []
    for cold, least in ((128, 100_000), (4, 1)):
        monkeypatch.setattr(fuzzy_lines, "COLD", cold)
        monkeypatch.setattr(fuzzy_lines, "LEAST_PAIRS", least)
        calls.clear()
        found.append({x.doc_id for x in fuzzy_lines.dedup_lines(docs, min_words=1).collect() if x.n_removed})
    assert found[0] == found[1] and found[0] >= set(range(14, len(rows)))
    assert len(calls) > 3


def test_documents_of_one_passage_meet_once(spark, monkeypatch):
    """Documents that share a long passage share most of their least hashes; each pair is still made once."""
    texts = lines_of_one_passage(random.Random(7), 60)
    made, left_open = [], shingle_dedup.left_open
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").createOrReplaceTempView("passages")

    def counted(pairs, *a):
        made.append(pairs._jdf.queryExecution().optimizedPlan().toString())
        return left_open(pairs, *a)

    monkeypatch.setattr(shingle_dedup, "left_open", counted)
    got = {x.doc_id for x in corpus_pipeline.near_dedup(spark, spark.table("passages"), "").collect()}
    assert got == set(range(60)) and "array_intersect" in made[-1]
