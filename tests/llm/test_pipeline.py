"""The pipeline's stages on given documents."""

import random

from pyspark.sql import functions as F

import corpus_pipeline
from gapseg.llm.common import ROW, Scratch, numbered, table

SF = "/root/testdata/sf0.001"


def test_stages_keep_columns_and_shrink(spark):
    docs = table(spark, SF, "documents")
    names, n = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, docs, SF)
        path = spark.createDataFrame(after.collect(), after.schema)
        assert after.columns == names and path.count() <= n, name
        docs, n = path, path.count()
    out = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    assert out.select("doc_id").distinct().count() == n > 50


def test_empty_documents(spark):
    docs = table(spark, SF, "documents").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, SF).count() == 0


def test_near_dedup_equals_brute_force(spark):
    r = random.Random(8)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(5))
    texts = [None, "", "a b", "A  b", "a c"]
    for n in (40, 100, 300) * 3:
        base = [word() for _ in range(n)]
        for changed in (0, 1, 2, n // 60, n // 45, n // 30, n // 10):
            at = set(r.sample(range(n), changed))
            texts.append(" ".join(word() if i in at else w for i, w in enumerate(base)))
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if (w := (t or "").lower().split()) else set() for t in texts]
    group = list(range(len(texts)))
    for b in range(len(texts)):
        for a in range(b):
            if sets[a] == sets[b] or len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                x, y = sorted((group[a], group[b]))
                group = [x if g == y else g for g in group]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {x.doc_id for x in corpus_pipeline.near_dedup(spark, df, "").collect()}
    assert got == {i for i, g in enumerate(group) if g == i} and len(got) < 40


ODD = [(1, "a b c d e f\nx", "en", "s"), (1, "a b c d e f\nx", "en", "s"), (None, None, None, None), (3, "", "en", None), (4, " \n\t ", None, "s"), (5, "x", "en", "s"), (6, "word " * 9000, "fr", "s")]


def test_odd_rows_pass_every_stage(spark, tmp_path):
    """Nulls, repeated rows, empty and very long texts, and columns named as those inside."""
    docs = spark.createDataFrame(ODD, "doc_id long, text string, lang string, source string").withColumn("n_chars", F.char_length("text"))
    for name in ("row", "rid", "k", "n_lines", "n_removed", "d2", "kept", "c", "fp", "id", "w"):
        docs = docs.withColumn(name, F.lit(3))
    for i, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, SF)
        if i == len(corpus_pipeline.STAGES) - 1:
            assert out.where("doc_id = 6").count() > 0 and out.where("doc_id is null").count() == 1
            break
        assert out.columns == docs.columns, name
        kept = sorted((x.doc_id or 0, x.text or "") for x in out.collect())
        if name == "quality_rules":
            assert kept == []
        if name == "line_dedup":
            assert kept == [(0, ""), (1, ""), (1, "a b c d e f\nx"), (3, ""), (4, " \n\t "), (5, ""), (6, "word " * 9000)]
        if name == "near_dedup":
            assert kept == [(0, ""), (1, ODD[0][1]), (5, "x"), (6, ODD[-1][1])]
        if name == "decontaminate":
            assert len(kept) == len(ODD)


def test_rows_keep_their_names_when_dealt_anew(spark, tmp_path):
    """A frame that no file scan names is numbered once; a file's rows are named by place, whatever the splits."""
    docs = table(spark, SF, "documents")
    want = sorted(x.doc_id for x in corpus_pipeline.near_dedup(spark, docs, SF).collect())
    dealt = docs.repartition(7, F.rand(3))
    assert sorted(x.doc_id for x in corpus_pipeline.near_dedup(spark, dealt, SF).collect()) == want
    before = spark.conf.get("spark.sql.files.maxPartitionBytes")
    names = lambda: {x.doc_id: x[ROW] for x in numbered(docs, Scratch(spark, "t")).select("doc_id", ROW).collect()}
    try:
        first = names()
        spark.conf.set("spark.sql.files.maxPartitionBytes", "50k")
        assert names() == first
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", before)
