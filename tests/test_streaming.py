"""Streams give what their batch twins give."""

from pyspark.sql import functions as F

from gapseg.operators import features
from gapseg.plans import pipeline
from gapseg.sources import corpus
from gapseg.streaming import stream

LIMITS = {"strong_lo": 360, "strong_hi": 690, "weak_lo": 460, "weak_hi": 510, "final_cut": 480}


def drain(df, name, mode):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).start()
    q.processAllAvailable()
    q.stop()
    return df.sparkSession.table(name)


def test_segment_and_growing_counts(spark, tmp_path):
    docs = spark.createDataFrame([("x", i, t) for i, t in enumerate(["ab c", "ab d", "a bc", "ab c\nab c"])], "lang string, doc_id long, text string")
    for i in range(2):
        docs.where(F.col("doc_id") % 2 == i).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    m = pipeline.fit(corpus.sentences(docs), limits=LIMITS, override=False)
    src = lambda: stream.read(spark, str(tmp_path / "in"), "lang string, doc_id long, text string")
    got = {r.doc_id: r.segmented for r in drain(stream.segment(src(), m), "seg", "append").collect()}
    want = {}
    for r in pipeline.segment(corpus.sentences(docs), m).orderBy("doc_id", "sent_id").collect():
        want.setdefault(r.doc_id, []).append(r.segmented)
    assert got == {k: "\n".join(v) for k, v in want.items()}
    counts = drain(stream.growing_counts(src()), "counts", "complete")
    assert counts.exceptAll(features.count_bi(corpus.sentences(docs))).count() == 0
    seen = []
    q = src().writeStream.foreachBatch(stream.batch_segmenter(m, lambda df, e: seen.extend(df.collect()))).start()
    q.processAllAvailable()
    q.stop()
    assert len(seen) == 5


def test_windows_drop_late_rows(spark, tmp_path):
    rows = [(i, f"2024-01-01 {h:02d}:{m:02d}:00") for i, (h, m) in enumerate([(0, 5), (0, 20), (1, 10), (1, 40), (3, 0), (0, 1), (9, 0)])]
    e = spark.createDataFrame(rows, "id long, t string").select("id", F.to_timestamp("t").alias("ts"))
    for ids in ([0, 1], [2, 3], [4], [5], [6]):
        e.where(F.col("id").isin(ids)).coalesce(1).write.mode("append").parquet(str(tmp_path / "ev"))
    src = stream.read(spark, str(tmp_path / "ev"), "id long, ts timestamp")
    got = {r.start.hour: r.n for r in drain(stream.windowed(src, "ts", "1 hour"), "win", "append").collect()}
    assert got == {0: 2, 1: 2, 3: 1}
    uniq = drain(stream.deduplicated(stream.read(spark, str(tmp_path / "ev"), "id long, ts timestamp"), "ts", ["id"]), "dd", "append")
    assert uniq.count() >= 6
