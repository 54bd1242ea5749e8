"""The passes over whole lines give what the join-based plans give (findings F5 to F26: too slow at 1 GB)."""

import pytest
from pyspark.sql import functions as F

from gapseg.operators import baselines, correct, dense, features, metrics, post, strong, tune
from gapseg.plans import pipeline, workloads
from gapseg.plans.store import keeper
from gapseg.sources import corpus

ODD = ["a", "", None, " \t ", "  ab \t c\n\n\x0bd e\x0b\n", "x\x00y \x00", "a\U0001f600 b\U0001f600c ab", "é xé e\r\nb", "\n\nthe the\n", "字 字典 the字", "ab" * 400 + " c", "q"]


def rows(df, *columns):
    found = [tuple(round(v, 12) if isinstance(v, float) else v for v in r) for r in df.select(*columns).collect()]
    return sorted(found, key=lambda r: tuple((v is None, str(v)) for v in r))


@pytest.fixture(scope="module")
def real(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("lang", "doc_id", "text").where("doc_id < 120")
    odd = spark.createDataFrame([(g, 1000 + 3 * i + j, t) for j, g in enumerate(("en", "xx", None)) for i, t in enumerate(ODD)], "lang string, doc_id long, text string")
    train, dev, test = corpus.split(docs)
    m = pipeline.fit(corpus.sentences(train), dev=corpus.sentences(dev), keep=keeper(spark))
    return m, dense.load(m), train.unionByName(odd), dev.unionByName(odd), test.unionByName(odd).repartition(3)


def test_counts_and_limits(spark, real):
    m, model, train, dev, _ = real
    columns = ("lang", "key", "bits", "n")
    assert rows(dense.count_once(train), *columns) == rows(features.count_once(corpus.sentences(train)), *columns)
    gaps = corpus.gaps(corpus.sentences(dev))
    want = tune.strong_histogram(strong.attach(gaps, m.tri))
    assert rows(dense.strong_histogram(dev, model), "lang", "lo_bin", "hi_bin", "n0", "n1") == rows(want, "lang", "lo_bin", "hi_bin", "n0", "n1")
    want = tune.weak_histogram(pipeline.weak_scores(pipeline.strong_pass(gaps, m), m))
    assert rows(dense.weak_histogram(dev, model), "lang", "bin", "n0", "n1") == rows(want, "lang", "bin", "n0", "n1")
    again = pipeline.fit_text_limits(pipeline.count_texts(train, keep=keeper(spark)), dev, keeper(spark))
    alone = pipeline.fit(corpus.sentences(train), dev=corpus.sentences(dev), keep=keeper(spark), override=False)
    assert rows(again.limits, *alone.limits.columns) == rows(alone.limits, *alone.limits.columns)


def test_dictionary(real):
    m, model, train, _, _ = real
    want = correct.four_grams(pipeline.tag(corpus.gaps(corpus.sentences(train)), m, False))
    assert rows(dense.four_grams(train, model), *want.columns) == rows(want, *want.columns)


def test_words(real):
    m, model, _, _, test = real
    gaps = corpus.gaps(corpus.sentences(test))
    options = {"plain": {}, "no_backoff": {"backoff": False}, "two": {"windows": 2}, **workloads.WEAK_VARIANTS}
    want = {name: pipeline.tag(gaps, m.with_spec(**spec), False) for name, spec in options.items()} | {"whole": pipeline.tag(gaps, m)}
    settings = {name: spec | {"override": False} for name, spec in options.items()} | {"whole": {}}
    for cut, tags in ((500, False), (300, True)):
        want[f"earlier{cut}"] = baselines.earlier_method(gaps, m.bi, m.tri, m.uni, m.prior, cut, tags=tags)
        settings[f"earlier{cut}"] = {"earlier": cut, "tags": tags}
    want["floor"], settings["floor"] = baselines.prior_floor(gaps), {"floor": True}
    got = rows(dense.words(test, model, settings), "setting", "lang", "gold", "pred", "hits", "f")
    assert got == sorted((r for n, t in want.items() for r in rows(metrics.words(t).withColumn("setting", F.lit(n)), "setting", "lang", "gold", "pred", "hits", "f")), key=lambda r: tuple((v is None, str(v)) for v in r))


def test_gaps_and_lines(real):
    m, model, _, _, test = real
    tagged = pipeline.tag(corpus.gaps(corpus.sentences(test)), m)
    columns = ("decided_by", "source", "left", "right", "tag", "tag1", "tag2", "tag3", "modified", "conflict")
    want = metrics.scored(pipeline.confidence(tagged)).groupBy("lang", *columns).agg(F.count("*").alias("n"))
    assert rows(dense.counted(test, model, columns), "lang", *columns, "n") == rows(want, "lang", *columns, "n")
    keys = ("lang", "doc_id", "sent_id", "segmented", "n_words")
    assert rows(dense.rebuild(test, model, "keep"), *keys) == rows(pipeline.respace(corpus.sentences(test), m, "keep"), *keys)
    assert rows(dense.rebuild(test, model), *keys) == rows(pipeline.segment(corpus.sentences(test), m), *keys)


def test_small_parts_and_large_tables(real, monkeypatch):
    """Searched instead of dense lookups, keys handed on often, and rules after tagging take the other plan."""
    m, model, train, _, test = real
    whole = rows(dense.words(test, model, {"whole": {}}), "lang", "gold", "pred", "hits")
    x = dense.Lines([t for t in ODD if t])
    for t in (model.of("en"), model.of("none")):
        want = dense.Passes(t, x).tri, dense.Passes(t, x).bi
        for r in (t.tri_rows, t.bi_rows):
            monkeypatch.setattr(r, "size", dense.TABLE + 1)
        assert (dense.Passes(t, x).tri == want[0]).all() and (dense.Passes(t, x).bi == want[1]).all()
    assert whole == rows(dense.words(test, model, {"whole": {}}), "lang", "gold", "pred", "hits")
    held = dense.Keys(3, 4, lambda lang, keys, bits, n: [(k, int(c)) for k, c in zip(keys, n)])
    monkeypatch.setattr(dense, "HELD", 3)
    out = [r for text in ("abcab", "bcabc", "cab") for r in held.add("x", dense.Lines([text]), lambda i: i[3:-3] << 34)] + list(held.flush())
    assert {k: sum(n for j, n in out if j == k) for k in "abc"} == {"a": 4, "b": 5, "c": 4}
    assert pipeline.by_arrays(m) and not pipeline.by_arrays(m.with_spec(vote="mean"))
    monkeypatch.setattr(post, "RULES", [lambda t: t])
    assert not pipeline.by_arrays(m)
