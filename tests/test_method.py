"""Worked examples with hand-computed answers, published accounting and invariants of the method."""

import pytest
from pyspark.sql import functions as F

from gapseg.operators import baselines, correct, decode, features, metrics, strong, tune
from gapseg.operators.local import LocalTagger, register_sql, segment_arrow
from gapseg.plans import pipeline
from gapseg.plans.store import keeper
from gapseg.sources import corpus

LIMITS = {"strong_lo": 360, "strong_hi": 690, "weak_lo": 460, "weak_hi": 510, "final_cut": 480}


def texts(spark, *lines, start=0):
    return spark.createDataFrame([("x", start + i, t) for i, t in enumerate(lines)], "lang string, doc_id long, text string")


@pytest.fixture(scope="module")
def model(spark):
    sents = corpus.sentences(texts(spark, "ab c", "ab d", "a bc", "ab c"))
    return pipeline.fit(sents, limits=LIMITS, override=False)


def table(df):
    return {r.key: r for r in df.collect()}


def segmented(spark, model, *lines):
    out = pipeline.segment(corpus.sentences(texts(spark, *lines)), model)
    return [r.segmented for r in out.orderBy("doc_id", "sent_id").collect()]


def test_counts(model):
    uni, bi, tri = table(model.uni), table(model.bi), table(model.tri)
    assert (uni["a"].n10, uni["a"].n11, uni["b"].n01, uni["b"].n10, uni["c"].n01, uni["c"].n11, uni["d"].n11) == (3, 1, 3, 1, 1, 2, 1)
    assert (bi["ab"].n101, bi["ab"].n110, bi["bc"].n011, bi["bc"].n101, bi["bd"].n011) == (3, 1, 2, 1, 1)
    assert (tri["abc"].n01, tri["abc"].n10, tri["abd"].n01, tri["abc"].m1, tri["abd"].m1) == (2, 1, 1, 3, 1)
    r = metrics.feature_census(model.tri, model.bi, model.uni).first()
    assert (r.tri1, r.tri2, r.tri3, r.tri4, r.bi1, r.uni1) == (2, 1, 1, 0, 3, 4)


def test_both_passes_and_smoothing(spark, model):
    assert segmented(spark, model, "abc", "abd", "adc", "xy") == ["ab c", "ab d", "a d c", "x y"]
    t = pipeline.tag(corpus.gaps(corpus.sentences(texts(spark, "abc", "abd"))), model).where("gap > 0").orderBy("doc_id", "gap").collect()
    assert [r.decided_by for r in t] == ["strong", "weak", "strong", "strong"]


def test_votes(spark):
    row = spark.createDataFrame([(1, 90, 100, 80, 100, 10, 100)], "gap int, a1 long, a long, b1 long, b long, c1 long, c long")
    got = [row.select(strong.decision(F.lit(360), F.lit(690), v).alias("t")).first().t for v in ("unanimous", "mean", "majority")]
    assert got == [None, None, 1]


def test_override_policies(spark):
    rows = [("x", 3, "x", "y", "z", "w", g, 0) for g in (1, 1, 0)]
    t = spark.createDataFrame(rows, "lang string, gap int, l2 string, l1 string, r0 string, r1 string, tag int, tag2 int")
    counts = correct.four_grams(t)
    assert [correct.choose(counts, p).count() for p in ("majority", "any_error", "biased")] == [1, 1, 0]
    out = correct.apply(t.limit(1).unionByName(t.limit(1).withColumn("tag2", F.lit(1))), correct.choose(counts)).orderBy("tag2").collect()
    assert [(r.tag3, r.modified) for r in out] == [(1, True), (1, False)]


def test_word_scores(spark):
    g = corpus.gaps(corpus.sentences(texts(spark, "ab c"))).withColumn("tag3", F.lit(1))
    hits = metrics.word_hits(g)
    r = metrics.prf(hits).first()
    assert (r.hits, r.r, r.p, r.f) == (1, 1 / 2, 1 / 3, 0.4)
    vocab = spark.createDataFrame([("x", "c")], "vl string, vw string")
    o = metrics.oov_recall(hits, vocab).first()
    assert (o.r_iv, o.r_oov, o.oov) == (1.0, 0.0, 1)


def test_edges_and_odd_text(spark, model):
    s = corpus.sentences(texts(spark, "a", "", "  a \t b  ", "a\U0001f600 b", "é x", None))
    rows = {r.doc_id: r for r in s.collect()}
    assert sorted(rows) == [0, 2, 3, 4]
    assert rows[2].tags == [1, 1] and len(rows[3].chars) == 3 and rows[4].chars == ["e", "́", "x"]
    assert corpus.gaps(s).where("gap > 0").count() == 0 + 1 + 2 + 2
    long = "ab" * 4000 + " c"
    assert segmented(spark, model, long)[0].replace(" ", "") == long.replace(" ", "")


def test_empty_corpus(spark, model):
    none = corpus.sentences(texts(spark, "a").limit(0))
    assert pipeline.segment(none, model).count() == 0
    assert metrics.words(pipeline.tag(corpus.gaps(none), model)).count() == 0


def test_missing_column(spark):
    with pytest.raises(ValueError, match="missing column: lang"):
        corpus.lines(spark.createDataFrame([("a",)], "text string"))


# Published accounting of gaps, passes and overrides.
PUBLISHED = [
    (356791, 212662, 144129, 342035, 5024, 14756, 3672, 418, 47),
    (135123, 80387, 54736, 128081, 2818, 7042, 1710, 320, 94),
    (168236, 95995, 72241, 160437, 3155, 7799, 2349, 778, 153),
    (251418, 149747, 101671, 235710, 6601, 15708, 4565, 178, 61),
]


def test_published_accounting():
    for gaps, ones, zeros, strong_n, strong_bad, weak_n, weak_bad, changed, bad in PUBLISHED:
        assert ones + zeros == gaps and strong_n + weak_n == gaps
        assert strong_bad / strong_n < weak_bad / weak_n
        before, after = strong_bad + weak_bad, strong_bad + weak_bad - changed + 2 * bad
        assert after < before


@pytest.fixture(scope="module")
def real(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("lang", "doc_id", "text")
    train, dev, test = (corpus.sentences(d) for d in corpus.split(docs))
    m = pipeline.fit(train, dev=dev, keep=keeper(spark))
    return m, corpus.gaps(test), pipeline.tag(corpus.gaps(test), m).cache(), docs


def test_invariants(real):
    m, gaps, tagged, _ = real
    totals = {r.lang: r for r in metrics.gap_totals(gaps).collect()}
    stats = metrics.pass_stats(tagged).collect()
    for lang, t in totals.items():
        assert t.boundaries + t.non_boundaries == t.positions == sum(r.decided for r in stats if r.lang == lang)
    rate = {(r.lang, r.decided_by): r.error_rate for r in stats}
    assert all(rate[g, "strong"] < rate[g, "final"] for g in totals if (g, "final") in rate)
    for a, o in zip(metrics.tag_accuracy(tagged).orderBy("lang").collect(), metrics.override_stats(tagged).orderBy("lang").collect()):
        assert a.right_after == a.right_before + o.modified - 2 * o.bad
    for r in metrics.words(tagged).collect():
        assert r.f == pytest.approx(2 * r.r * r.p / (r.r + r.p))


def test_method_beats_floor(real):
    _, gaps, tagged, _ = real
    ours = {r.lang: r.f for r in metrics.words(tagged).collect()}
    floor = {r.lang: r.f for r in metrics.words(baselines.prior_floor(gaps)).collect()}
    assert all(ours[g] > floor[g] for g in ours)


def test_marginals(spark, real):
    m = real[0]
    t = m.tri.agg(F.sum(F.expr("n00 + n01 + n10 + n11 - total")), F.sum(F.expr("m0 + m1 - total"))).first()
    assert tuple(t) == (0, 0)
    n1, n = features.marginal(m.bi, 3, 1)
    assert m.bi.select((n - F.col("total")).alias("d"), n1.alias("n1")).where("d <> 0 or n1 > total + d").count() == 0


def test_plans_agree(spark, real):
    m, gaps, tagged, docs = real
    want = {(r.doc_id, r.sent_id): r.segmented for r in pipeline.rebuild(tagged).collect()}
    merged = strong.fix(gaps, m.tri, m.limits, hint="merge").select("doc_id", "sent_id", "gap", "tag1")
    assert merged.exceptAll(tagged.select("doc_id", "sent_id", "gap", "tag1")).count() == 0
    tagger = LocalTagger.of(m)
    test = corpus.lines(corpus.split(docs)[2]).withColumnRenamed("line", "text")
    for r in segment_arrow(test, tagger).collect():
        assert r.segmented == want[r.doc_id, r.sent_id]


def test_weak_band_does_not_change_tags(real):
    tagged = real[2]
    other = F.when(F.col("w") >= F.col("final_cut") / 1000.0, 1).otherwise(0)
    assert tagged.where("tag1 is null and gap > 0").where(other != F.col("tag2")).count() == 0


def test_limits_are_ordered(real):
    for r in real[0].limits.collect():
        assert r.strong_lo <= r.strong_hi and r.weak_lo <= r.final_cut <= r.weak_hi


def test_save_and_load(spark, real, tmp_path):
    m = real[0]
    m.save(str(tmp_path / "m"))
    again = pipeline.SegModel.load(spark, str(tmp_path / "m"))
    assert again.spec == m.spec and again.override.count() == m.override.count()
    assert again.tri.select("lang", "key", "total").exceptAll(m.tri.select("lang", "key", "total")).count() == 0


def test_sql_functions(spark, real):
    m = real[0]
    register_sql(spark, LocalTagger.of(m), "en")
    text = spark.sql("SELECT gs_segment('theandof') AS s").first().s
    words = [r.word for r in spark.sql("SELECT * FROM gs_words('theandof')").collect()]
    assert text.split(" ") == words and "".join(words) == "theandof"


def test_exact_sequence():
    bi = {"ab": {"n101": 3, "n110": 1}, "bc": {"n011": 2, "n101": 1}}
    assert decode.exact_sequence(list("abc"), bi) == [1, 0, 1]
    assert decode.exact_sequence(["a"], bi) == [1]


def test_options_run(real):
    m, gaps, tagged, _ = real
    some = gaps.where("doc_id < 40")
    for spec in ({"final_score": "refreshed"}, {"missing": "backoff"}, {"unigram": "product"}, {"unigram": "pool"}, {"vote": "mean"}, {"strict": True}):
        out = pipeline.tag(some, m.with_spec(**spec))
        assert out.count() == some.count() and out.where("tag3 is null").count() == 0


def test_default_limits_fall_with_word_length():
    assert tune.default_limits(1.6)["final_cut"] > tune.default_limits(3.2)["final_cut"]


def test_weak_options(spark, model):
    """A gap with a fixed neighbour: the three bigrams' mean, and the trigram given that neighbour."""
    from gapseg.operators import weak

    gaps = corpus.gaps(corpus.blind(corpus.sentences(texts(spark, "abc"))))
    fixed = weak.neighbours(pipeline.strong_pass(gaps, model))
    got = {}
    for name, kw in (("centre", {}), ("all", {"windows": "all"}), ("order3", {"order": 3, "tri": model.tri})):
        got[name] = weak.score(fixed, model.bi, model.uni, model.prior, **kw).where("gap = 2").first()
    # Left tag 0: bc [0,.,1] is 2 of 2; ab [1,0,.] is 3 of 3 in front; abc [0,.] is 2 of 2.
    assert (got["centre"].w, got["centre"].source) == (1.0, "ext2")
    assert (got["all"].w, got["all"].source) == (1.0, "ext2")
    assert (got["order3"].w, got["order3"].source) == (1.0, "tri")
    first = weak.score(fixed.withColumn("left", F.lit(None).cast("int")), model.bi, model.uni, model.prior, windows="all").where("gap = 2").first()
    # bc [.,.,1] 2 of 3, ab [1,.,.] 3 of 4 at its last place.
    assert first.w == pytest.approx((2 / 3 + 3 / 4) / 2)
    with pytest.raises(ValueError):
        weak.score(fixed, model.bi, model.uni, model.prior, windows="two")


def test_earlier_cut_is_the_best(spark, model):
    gaps = corpus.gaps(corpus.sentences(texts(spark, "ab c", "a bd", "abd", "ab cd")))
    wrong = lambda cut: baselines.bigram_only(gaps, model.bi, model.uni, model.prior, cut).where("gap > 0 and tag2 <> tag").count()
    best = baselines.fit_cut(gaps, model.bi, model.uni, model.prior)
    assert wrong(best) == min(wrong(c) for c in (0, 250, 500, 700, 900, 1000))
