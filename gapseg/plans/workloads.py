"""The registered queries: experiments of the method re-expressed on the given tables, and its operators."""

from __future__ import annotations

import uuid
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapseg.functions.ratio import share
from gapseg.operators import baselines, correct, dense, features, metrics, strong, terms, tune, weak
from gapseg.plans import pipeline
from gapseg.plans.pipeline import ModelSpec, SegModel
from gapseg.plans.store import keeper, shared_dir
from gapseg.schema import KEYS
from gapseg.sources import corpus
from gapseg.sources.corpus import table

QUERIES: dict = {}
_KEPT: dict[tuple, object] = {}
LIMITS = pipeline.DEFAULT_LIMITS


def query(f):
    QUERIES[f.__name__] = f
    return f


def kept(spark: SparkSession, sf_dir: str, name: str, make):
    """Stored once for a session and input."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


def docs(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("lang", "doc_id", "text")


def parts(spark, sf_dir):
    """Sentence rows of train, dev and test."""
    return [corpus.sentences(d) for d in corpus.split(docs(spark, sf_dir))]


def folds(spark, sf_dir) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Texts of train, dev and test."""
    return corpus.split(docs(spark, sf_dir))


def counts(spark, sf_dir) -> SegModel:
    """The default model's counts of train, with the default limits; stored once."""
    return kept(spark, sf_dir, "counts", lambda: pipeline.count_texts(folds(spark, sf_dir)[0], ModelSpec(), keeper(spark)))


def limited(spark, sf_dir) -> SegModel:
    """The counts with limits fitted on dev; stored once."""
    return kept(spark, sf_dir, "limited", lambda: pipeline.fit_text_limits(counts(spark, sf_dir), folds(spark, sf_dir)[1], keeper(spark)))


def model(spark, sf_dir) -> SegModel:
    """The default model: train counts, limits fitted on dev, override learnt on train; stored once."""

    def make():
        m = limited(spark, sf_dir)
        return replace(m, override=keeper(spark)(correct.choose(_train_counts(spark, sf_dir), m.spec.override, m.spec.override_min)))

    return kept(spark, sf_dir, "model", make)


def arrays(spark, sf_dir, stage=model) -> dense.Model | None:
    """A model for the passes over whole lines, or None if it is too large for them."""
    m = stage(spark, sf_dir)
    return kept(spark, sf_dir, f"arrays of {stage.__name__}", lambda: dense.load(m)) if pipeline.by_arrays(m) else None


def by_words(spark, sf_dir, texts: DataFrame, settings: dict[str, dict], stage=model) -> DataFrame | None:
    """Word measures of each setting over texts in whole lines, or None if the model is too large for that."""
    found = arrays(spark, sf_dir, stage)
    return None if found is None else dense.words(texts, found, settings)


def test_texts(spark, sf_dir) -> DataFrame:
    return folds(spark, sf_dir)[2]


def counted(spark, sf_dir, *columns) -> DataFrame:
    """Test gaps by language and ``columns`` with their number ``n``."""
    found = arrays(spark, sf_dir)
    if found is not None:
        return dense.counted(test_texts(spark, sf_dir), found, columns)
    t = metrics.scored(pipeline.confidence(tagged(spark, sf_dir))).withColumn("bin", F.floor(F.col("margin") * 1000 / 50).cast("int"))
    return t.groupBy("lang", *columns).agg(F.count("*").alias("n"))


def number(*conditions):
    """How many of counted gaps fulfil the conditions."""
    out = F.lit(True)
    for c in conditions:
        out = out & c
    return F.sum(F.when(out, F.col("n")).otherwise(F.lit(0)))


def tagged(spark, sf_dir) -> DataFrame:
    """Test gaps with all decisions."""
    return pipeline.tag(corpus.gaps(parts(spark, sf_dir)[2]), model(spark, sf_dir))


# --- Corpus and features -----------------------------------------------------------------------------------------------


@query
def gap_table_counts(spark, sf_dir):
    g = corpus.gaps(corpus.sentences(docs(spark, sf_dir)))
    return g.groupBy("lang").agg(F.count_if(F.col("gap") == 0).alias("sentences"), F.count("*").alias("chars"), F.count_if(F.col("gap") > 0).alias("gaps"), F.sum("tag").alias("words"), F.max("n_chars").alias("longest"))


def _train_texts(spark, sf_dir):
    return folds(spark, sf_dir)[0]


def _train(spark, sf_dir):
    return parts(spark, sf_dir)[0]


@query
def unigram_features(spark, sf_dir):
    return features.count_uni(_train(spark, sf_dir))


@query
def bigram_features(spark, sf_dir):
    return features.count_bi(_train(spark, sf_dir))


@query
def trigram_features(spark, sf_dir):
    return features.count_tri(_train(spark, sf_dir), lead=False)


@query
def trigram_features_full(spark, sf_dir):
    return features.count_tri(_train(spark, sf_dir), outer=True)


@query
def trigram_lead_features(spark, sf_dir):
    return features.count_tri(_train(spark, sf_dir)).select("lang", "key", "m0", "m1", "total")


@query
def feature_class_c2t1(spark, sf_dir):
    return features.count_class(_train(spark, sf_dir), 2, "010")


@query
def bigram_marginals(spark, sf_dir):
    m = counts(spark, sf_dir)
    cols = []
    for name, fixed in (("simple", {}), ("left0", {0: 0}), ("right1", {2: 1}), ("both0", {0: 0, 2: 0})):
        n1, n = features.marginal(m.bi, 3, 1, fixed)
        cols += [n1.alias(name + "_1"), n.alias(name)]
    return m.bi.select("lang", "key", *cols)


@query
def trigram_pruned(spark, sf_dir):
    return features.prune(counts(spark, sf_dir).tri, 4).select("lang", "key", "total")


@query
def class_cell_counts(spark, sf_dir):
    train = _train(spark, sf_dir)
    return metrics.cost_report(features.count_tri(train), features.count_tri(train, outer=True))


@query
def feature_census(spark, sf_dir):
    m = counts(spark, sf_dir)
    return metrics.feature_census(m.tri, m.bi, m.uni)


@query
def mean_word_length(spark, sf_dir):
    return metrics.length_stats(corpus.gaps(_train(spark, sf_dir)))


# --- Passes ------------------------------------------------------------------------------------------------------------


@query
def unanimous_vote(spark, sf_dir):
    g = strong.unanimous(corpus.gaps(parts(spark, sf_dir)[2]), counts(spark, sf_dir).tri)
    rows = metrics.scored(g).groupBy("lang").agg(F.count("*").alias("positions"), F.count("vote").alias("decided"), F.count_if(F.col("vote") != F.col("tag")).alias("errors"))
    return rows


def _strong_counts(g):
    return metrics.scored(g).groupBy("lang").agg(F.count("*").alias("positions"), F.count_if(F.col("tag1") == 1).alias("ones"), F.count_if(F.col("tag1") == 0).alias("zeros"), F.count_if(F.col("tag1") != F.col("tag")).alias("errors"))


def _strong_texts(spark, sf_dir, windows=3):
    """The same counts over whole lines."""
    found = arrays(spark, sf_dir, limited)
    if found is None:
        return _strong_counts(pipeline.strong_pass(corpus.gaps(parts(spark, sf_dir)[2]), limited(spark, sf_dir).with_spec(windows=windows)))
    t = dense.strong_counts(test_texts(spark, sf_dir), found, windows)
    return t.groupBy("lang").agg(F.sum("n").alias("positions"), number(F.col("tag1") == 1).alias("ones"), number(F.col("tag1") == 0).alias("zeros"), number(F.col("tag1") != F.col("tag")).alias("errors"))


@query
def strong_pass(spark, sf_dir):
    return _strong_texts(spark, sf_dir)


@query
def strong_two_windows(spark, sf_dir):
    return _strong_texts(spark, sf_dir, 2)


@query
def strong_pass_smj(spark, sf_dir):
    """The same with shuffled lookups, for tables beyond the broadcast bound."""
    m = limited(spark, sf_dir)
    return _strong_counts(strong.fix(corpus.gaps(parts(spark, sf_dir)[2]), m.tri, m.limits, hint="merge"))


@query
def strong_pass_dedup(spark, sf_dir):
    """The same by distinct contexts: a gap's decision depends on five characters, so equal contexts are scored once."""
    m = limited(spark, sf_dir)
    g = metrics.scored(corpus.gaps(parts(spark, sf_dir)[2]))
    context = ["lang", "l2", "l1", "r0", "r1", "r2"]
    once = g.groupBy(*context).agg(F.count("*").alias("n"), F.sum("tag").alias("n1")).withColumn("gap", F.lit(1))
    once = strong.fix(once, m.tri, m.limits, hint=m.hint)
    wrong = F.when(F.col("tag1") == 1, F.col("n") - F.col("n1")).when(F.col("tag1") == 0, F.col("n1")).otherwise(0)
    z = F.lit(0)
    return once.groupBy("lang").agg(F.sum("n").alias("positions"), F.sum(F.when(F.col("tag1") == 1, F.col("n")).otherwise(z)).alias("ones"), F.sum(F.when(F.col("tag1") == 0, F.col("n")).otherwise(z)).alias("zeros"), F.sum(wrong).alias("errors"))


def _votes(name, **kw):
    def run(spark, sf_dir):
        m = limited(spark, sf_dir)
        return _strong_counts(strong.fix(corpus.gaps(parts(spark, sf_dir)[2]), m.tri, m.limits, bi=m.bi, hint=m.hint, **kw))

    run.__name__ = name
    return query(run)


_votes("strong_mean_vote", vote="mean")
_votes("strong_majority_vote", vote="majority")
_votes("strong_block_missing", missing="block")
_votes("strong_backoff_missing", missing="backoff")


@query
def weak_extended_scores(spark, sf_dir):
    t = tagged(spark, sf_dir).where("gap > 0 and tag1 is null")
    return t.groupBy("lang", "left", "right").agg(F.count("*").alias("n"), F.sum("e1").alias("e1"), F.sum("e").alias("e"))


@query
def weak_extended_tri(spark, sf_dir):
    t = weak.extended_tri(tagged(spark, sf_dir).where("gap > 0 and tag1 is null"), model(spark, sf_dir).tri)
    return t.groupBy("lang").agg(F.count("*").alias("n"), F.sum("u1").alias("u1"), F.sum("u").alias("u"), F.sum("v1").alias("v1"), F.sum("v").alias("v"))


@query
def weak_pass(spark, sf_dir):
    t = metrics.scored(tagged(spark, sf_dir)).where("tag1 is null")
    return t.groupBy("lang", "source", "decided_by").agg(F.count("*").alias("n"), F.sum("tag2").alias("ones"), F.count_if(F.col("tag2") != F.col("tag")).alias("errors"))


def _untaught(spark, sf_dir, **spec) -> DataFrame:
    """Test gaps by the default model with other options, without the dictionary."""
    return pipeline.tag(corpus.gaps(parts(spark, sf_dir)[2]), model(spark, sf_dir).with_spec(**spec), False)


WEAK_VARIANTS = {"windows_all": {"weak_windows": "all"}, "order3": {"weak_order": 3}, "mean3": {"final_score": "mean3"}}


def _weak_variant(name):
    def run(spark, sf_dir):
        t = metrics.scored(_untaught(spark, sf_dir, **WEAK_VARIANTS[name])).where("tag1 is null")
        return t.groupBy("lang", "source", "decided_by").agg(F.count("*").alias("n"), F.sum("tag2").alias("ones"), F.count_if(F.col("tag2") != F.col("tag")).alias("errors"))

    QUERIES[f"weak_{name}"] = run


for _name in WEAK_VARIANTS:
    _weak_variant(_name)


@query
def ablation_words(spark, sf_dir):
    """Word scores of the whole method, without the dictionary, and of each option without it."""
    pick = ("lang", "gold", "pred", "hits", "f", "setting")
    untaught = {"no_override": {}, "no_backoff": {"backoff": False}, **WEAK_VARIANTS}
    fast = by_words(spark, sf_dir, test_texts(spark, sf_dir), {"whole": {}} | {k: v | {"override": False} for k, v in untaught.items()})
    if fast is not None:
        return fast.select(*pick)
    each = [metrics.words(tagged(spark, sf_dir)).withColumn("setting", F.lit("whole"))]
    for name, spec in untaught.items():
        each.append(metrics.words(_untaught(spark, sf_dir, **spec)).withColumn("setting", F.lit(name)))
    return reduce(DataFrame.unionByName, [e.select(*pick) for e in each])


@query
def unigram_backoff(spark, sf_dir):
    t = metrics.scored(tagged(spark, sf_dir))
    return t.groupBy("lang").agg(F.count_if(F.col("s").isNull()).alias("unseen_pairs"), F.count_if(F.col("q").isNull()).alias("unseen_both"), F.count_if(F.coalesce(F.col("q"), F.lit(0.0)) >= 0.5).alias("likely"))


@query
def threshold_curve(spark, sf_dir):
    found, m = arrays(spark, sf_dir, counts), counts(spark, sf_dir)
    dev = folds(spark, sf_dir)[1]
    hist = tune.strong_histogram(strong.attach(corpus.gaps(corpus.sentences(dev)), m.tri, m.hint)) if found is None else dense.strong_histogram(dev, found)
    return tune.strong_curve(hist, 50)


@query
def threshold_choice(spark, sf_dir):
    return limited(spark, sf_dir).limits.select("lang", "strong_lo", "strong_hi", "weak_lo", "weak_hi", "final_cut")


# --- Override ----------------------------------------------------------------------------------------------------------


def _train_counts(spark, sf_dir):
    return kept(spark, sf_dir, "four_grams", lambda: keeper(spark)(pipeline.text_four_grams(limited(spark, sf_dir), _train_texts(spark, sf_dir))))


@query
def override_dictionary(spark, sf_dir):
    return model(spark, sf_dir).override.select("lang", "key4", "tag", "support", "errors")


@query
def override_policies(spark, sf_dir):
    counts = _train_counts(spark, sf_dir)
    each = [correct.choose(counts, p).groupBy("lang").agg(F.count("*").alias("entries"), F.sum("tag").alias("ones")).withColumn("policy", F.lit(p)) for p in ("majority", "any_error", "biased")]
    return reduce(DataFrame.unionByName, each)


@query
def override_size(spark, sf_dir):
    return model(spark, sf_dir).override.groupBy("lang").agg(F.count("*").alias("entries"), F.sum("support").alias("support"))


@query
def override_apply(spark, sf_dir):
    t = metrics.scored(tagged(spark, sf_dir))
    return t.groupBy("lang", "tag2", "tag3").agg(F.count("*").alias("n"), F.count_if(F.col("tag3") != F.col("tag")).alias("errors"))


@query
def error_prone_topk(spark, sf_dir):
    return correct.error_prone(_train_counts(spark, sf_dir), 20).select("lang", "key4", "n", "n_err", "rank")


# --- Confidence --------------------------------------------------------------------------------------------------------


@query
def ambiguous_gaps(spark, sf_dir):
    c = counted(spark, sf_dir, "conflict", "decided_by", "tag", "tag2")
    unsure = F.col("conflict") | (F.col("decided_by") == "final")
    return c.groupBy("lang").agg(F.sum("n").alias("positions"), number(F.col("conflict")).alias("conflicts"), number(unsure).alias("ambiguous"), number(unsure, F.col("tag2") != F.col("tag")).alias("ambiguous_errors"))


@query
def confidence_hist(spark, sf_dir):
    c = counted(spark, sf_dir, "bin", "tag", "tag2", "conflict")
    return c.groupBy("lang", "bin").agg(F.sum("n").alias("n"), number(F.col("tag2") != F.col("tag")).alias("errors"), number(F.col("conflict")).alias("conflicts"))


# --- Whole method and measures -----------------------------------------------------------------------------------------


@query
def segment_documents(spark, sf_dir):
    found = arrays(spark, sf_dir)
    return pipeline.segment(parts(spark, sf_dir)[2], model(spark, sf_dir)) if found is None else dense.rebuild(test_texts(spark, sf_dir), found)


@query
def gap_totals(spark, sf_dir):
    return metrics.gap_totals(corpus.gaps(parts(spark, sf_dir)[2]))


@query
def strong_pass_stats(spark, sf_dir):
    return metrics.stage_stats(tagged(spark, sf_dir), ("strong",))


@query
def weak_pass_stats(spark, sf_dir):
    return metrics.stage_stats(tagged(spark, sf_dir), ("weak", "final"))


@query
def pass_stats(spark, sf_dir):
    return metrics.pass_stats(tagged(spark, sf_dir))


@query
def override_stats(spark, sf_dir):
    return metrics.override_stats(tagged(spark, sf_dir))


@query
def tag_accuracy(spark, sf_dir):
    return metrics.tag_accuracy(tagged(spark, sf_dir))


PRF = ("lang", "gold", "pred", "hits", "r", "p", "f")


@query
def word_prf(spark, sf_dir):
    fast = by_words(spark, sf_dir, test_texts(spark, sf_dir), {"whole": {}})
    return metrics.words(tagged(spark, sf_dir)) if fast is None else fast.select(*PRF)


@query
def metrics_before_override(spark, sf_dir):
    fast = by_words(spark, sf_dir, test_texts(spark, sf_dir), {"before": {"column": "tag2", "override": False}}, limited)
    return metrics.words(pipeline.tag(corpus.gaps(parts(spark, sf_dir)[2]), limited(spark, sf_dir)), "tag2") if fast is None else fast.select(*PRF)


@query
def word_prf_dedup(spark, sf_dir):
    train, dev, test = corpus.split(docs(spark, sf_dir))
    clean = corpus.from_lines(corpus.drop_seen_lines(test, train.unionByName(dev)))
    return metrics.words(pipeline.tag(corpus.gaps(clean), model(spark, sf_dir)))


@query
def oov_recall(spark, sf_dir):
    vocab = metrics.vocabulary(corpus.gaps(_train(spark, sf_dir)))
    return metrics.oov_recall(metrics.word_hits(tagged(spark, sf_dir)), vocab)


@query
def subset_recall(spark, sf_dir):
    hits = metrics.word_hits(tagged(spark, sf_dir))
    return metrics.subset_recall(hits, {"digit": F.col("word").rlike("[0-9]"), "capital": F.col("word").rlike("[A-Z]"), "long": F.char_length("word") > 10})


# --- Baselines ---------------------------------------------------------------------------------------------------------


def _earlier(spark, sf_dir, cut=500, tags=False):
    m = counts(spark, sf_dir)
    return baselines.earlier_method(corpus.gaps(parts(spark, sf_dir)[2]), m.bi, m.tri, m.uni, m.prior, cut, tags=tags, hint=m.hint)


@query
def earlier_cut(spark, sf_dir):
    """The earlier method's cut, fitted on the dev fold as the two-pass limits are."""

    def make():
        m, found, dev = counts(spark, sf_dir), arrays(spark, sf_dir, counts), folds(spark, sf_dir)[1]
        if found is None:
            return keeper(spark)(baselines.fit_cut(corpus.gaps(corpus.sentences(dev)), m.bi, m.uni, m.prior, hint=m.hint))
        hist = keeper(spark)(dense.weak_histogram(dev, found, simple=True))
        return keeper(spark)(tune.choose_weak(tune.weak_curve(hist)).select("lang", F.col("final_cut").alias("cut")))

    return kept(spark, sf_dir, "earlier_cut", make)


@query
def biased_trigrams(spark, sf_dir):
    return baselines.biased(counts(spark, sf_dir).tri).select("lang", "key", "top", "total", "i1", "i2")


@query
def bigram_only(spark, sf_dir):
    fast = by_words(spark, sf_dir, test_texts(spark, sf_dir), {"bigram": {"earlier": 500, "column": "tag2"}}, counts)
    return metrics.words(_earlier(spark, sf_dir), "tag2") if fast is None else fast.select(*PRF)


@query
def earlier_method(spark, sf_dir):
    fast = by_words(spark, sf_dir, test_texts(spark, sf_dir), {"earlier": {"earlier": 500}}, counts)
    return metrics.words(_earlier(spark, sf_dir), "tag3") if fast is None else fast.select(*PRF)


@query
def prior_floor(spark, sf_dir):
    g = baselines.prior_floor(corpus.gaps(parts(spark, sf_dir)[2]))
    rows = metrics.scored(g).groupBy("lang").agg(F.count("*").alias("positions"), F.count_if(F.col("tag3") == F.col("tag")).alias("right"))
    return rows.withColumn("accuracy", share("right", "positions"))


@query
def method_comparison(spark, sf_dir):
    pick = ("lang", "gold", "pred", "hits", "f")
    if arrays(spark, sf_dir) is not None:
        cuts = {r.lang: r.cut for r in earlier_cut(spark, sf_dir).collect()}
        settings = {"two_pass": {}, "earlier": {"earlier": 500}, "earlier_fitted": {"earlier": cuts}, "earlier_tagged": {"earlier": cuts, "tags": True}, "floor": {"floor": True}}
        return by_words(spark, sf_dir, test_texts(spark, sf_dir), settings).select(*pick, F.col("setting").alias("method"))
    a = metrics.words(tagged(spark, sf_dir)).select(*pick, F.lit("two_pass").alias("method"))
    b = metrics.words(_earlier(spark, sf_dir)).select(*pick, F.lit("earlier").alias("method"))
    cut = earlier_cut(spark, sf_dir)
    fair = [metrics.words(_earlier(spark, sf_dir, cut, tags)).select(*pick, F.lit(name).alias("method")) for name, tags in (("earlier_fitted", False), ("earlier_tagged", True))]
    c = metrics.words(baselines.prior_floor(corpus.gaps(parts(spark, sf_dir)[2]))).select(*pick, F.lit("floor").alias("method"))
    return reduce(DataFrame.unionByName, [a, b, *fair, c])


@query
def cross_language_matrix(spark, sf_dir):
    """Strong pass of every language's model on every language: the model's language takes the gap's place."""
    m, found = limited(spark, sf_dir), arrays(spark, sf_dir, limited)
    if found is not None:
        return dense.cross_counts(test_texts(spark, sf_dir), found)
    g = metrics.scored(corpus.gaps(parts(spark, sf_dir)[2]))
    context = ["lang", "l2", "l1", "r0", "r1", "r2"]
    once = g.groupBy(*context).agg(F.count("*").alias("n"), F.sum("tag").alias("n1")).withColumn("gap", F.lit(1)).withColumnRenamed("lang", "text_lang")
    every = once.join(F.broadcast(m.limits.select("lang")), F.lit(True))
    out = strong.fix(every, m.tri, m.limits, hint=m.hint)
    wrong = F.when(F.col("tag1") == 1, F.col("n") - F.col("n1")).when(F.col("tag1") == 0, F.col("n1"))
    return out.groupBy(F.col("lang").alias("model_lang"), "text_lang").agg(F.sum("n").alias("positions"), F.coalesce(F.sum(F.when(F.col("tag1").isNotNull(), F.col("n"))), F.lit(0)).alias("decided"), F.coalesce(F.sum(wrong), F.lit(0)).alias("errors"))


@query
def ablation_grid(spark, sf_dir):
    """Coverage and errors of the strong pass by vote, missing-window rule, windows and frequency floor."""
    m = limited(spark, sf_dir)
    g = corpus.gaps(parts(spark, sf_dir)[2])
    settings = {
        "default": {}, "mean": {"vote": "mean"}, "majority": {"vote": "majority"}, "block": {"missing": "block"}, "two_windows": {"windows": 2},
        "floor2": {"floor": 2}, "floor3": {"floor": 3}, "floor4": {"floor": 4},
    }
    each = []
    for name, kw in settings.items():
        kw = dict(kw)
        tri = features.prune(m.tri, kw.pop("floor", 1))
        each.append(_strong_counts(strong.fix(g, tri, m.limits, hint=m.hint, **kw)).withColumn("setting", F.lit(name)))
    return reduce(DataFrame.unionByName, each)


# --- Other inputs ------------------------------------------------------------------------------------------------------


def _query_lines(spark, sf_dir):
    """Benchmark items as queries: the language of most of the corpus is assumed."""
    return table(spark, sf_dir, "benchmark").select(F.lit("en").alias("lang"), F.col("item_id").alias("doc_id"), "text")


@query
def segment_queries(spark, sf_dir):
    t = pipeline.tag(corpus.gaps(corpus.sentences(_query_lines(spark, sf_dir))), model(spark, sf_dir))
    return metrics.words(t)


@query
def segment_part_names(spark, sf_dir):
    """Two-word names: a model of its own, counts of even keys, fixed limits, tested on odd keys."""
    p = table(spark, sf_dir, "part").select(F.lit("name").alias("lang"), F.col("p_partkey").alias("doc_id"), F.col("p_name").alias("text"))
    train, test = corpus.sentences(p.where("doc_id % 2 = 0")), corpus.sentences(p.where("doc_id % 2 = 1"))
    m = kept(spark, sf_dir, "names", lambda: pipeline.fit(train, limits=LIMITS, keep=keeper(spark)))
    return metrics.words(pipeline.tag(corpus.gaps(test), m))


def damaged(spark, sf_dir) -> DataFrame:
    """Conversation lines in which every third blank is gone, with the true text beside."""
    c = table(spark, sf_dir, "conversations").select(F.lit("en").alias("lang"), (F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text")
    one = corpus.lines(c)
    words = F.split("line", " ")
    glued = F.array_join(F.transform(words, lambda w, i: F.concat(F.when((i == 0) | (i % 3 == 0), "").otherwise(" "), w)), "")
    return one.withColumn("damaged", glued)


@query
def respace_noisy(spark, sf_dir):
    d, found = damaged(spark, sf_dir), arrays(spark, sf_dir)
    if found is not None:
        return dense.rebuild(d.select("lang", "doc_id", "sent_id", F.col("damaged").alias("text")), found, trust="keep")
    return pipeline.respace(corpus.from_lines(d.select("lang", "doc_id", "sent_id", F.col("damaged").alias("line"))), model(spark, sf_dir), trust="keep")


@query
def index_terms(spark, sf_dir):
    return terms.index_terms(respace_noisy(spark, sf_dir), "doc_id")


@query
def segment_pages(spark, sf_dir):
    """Markup-stripped pages under the language their head names."""
    p = table(spark, sf_dir, "pages").select(F.regexp_extract("html", 'lang="([a-z]+)"', 1).alias("lang"), F.col("page_id").alias("doc_id"), F.regexp_replace("html", "<[^>]*>", "\n").alias("text"))
    fast = by_words(spark, sf_dir, p, {"whole": {}})
    return metrics.words(pipeline.tag(corpus.gaps(corpus.sentences(p)), model(spark, sf_dir))) if fast is None else fast.select(*PRF)


# --- Event time: arrivals of queries -----------------------------------------------------------------------------------


def arrivals(spark, sf_dir) -> DataFrame:
    """Events as query arrivals, each with its query's count of unsure gaps."""
    t = metrics.scored(pipeline.confidence(pipeline.tag(corpus.gaps(corpus.sentences(_query_lines(spark, sf_dir))), model(spark, sf_dir))))
    unsure = F.col("conflict") | (F.col("decided_by") == "final")
    q = t.groupBy("doc_id").agg(F.count("*").alias("gaps"), F.count_if(unsure).alias("unsure"))
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", (F.col("event_id") % F.greatest(F.lit(table(spark, sf_dir, "benchmark").count()), F.lit(1))).alias("item"))
    return e.join(F.broadcast(q), F.col("item") == F.col("doc_id"))


@query
def windowed_ambiguity(spark, sf_dir):
    w = arrivals(spark, sf_dir).groupBy(F.window("ts", "1 hour").alias("win")).agg(F.count("*").alias("queries"), F.sum("unsure").alias("unsure"))
    return w.select(F.col("win.start").alias("start"), "queries", "unsure")


@query
def sliding_ambiguity(spark, sf_dir):
    w = arrivals(spark, sf_dir).groupBy(F.window("ts", "1 hour", "15 minutes").alias("win")).agg(F.count("*").alias("queries"), F.sum("unsure").alias("unsure"))
    return w.select(F.col("win.start").alias("start"), "queries", "unsure")


@query
def session_queries(spark, sf_dir):
    s = arrivals(spark, sf_dir).groupBy("user_id", F.session_window("ts", "1 hour").alias("win")).agg(F.count("*").alias("queries"), F.sum("unsure").alias("unsure"))
    return s.select("user_id", F.col("win.start").alias("start"), F.col("win.end").alias("end"), "queries", "unsure")


@query
def model_asof(spark, sf_dir):
    """The model version in force at each event: versions come out weekly, an event takes the latest before it."""
    e = table(spark, sf_dir, "events").select("event_id", "ts")
    versions = e.select(F.date_trunc("WEEK", "ts").alias("released")).distinct().withColumn("version", F.dense_rank().over(Window.orderBy("released")))
    joined = e.join(F.broadcast(versions), F.col("released") <= F.col("ts"))
    last = joined.groupBy("event_id").agg(F.max("version").alias("version"))
    return last.groupBy("version").agg(F.count("*").alias("n"))


# --- Surrounding operators ---------------------------------------------------------------------------------------------


@query
def sentence_projection(spark, sf_dir):
    s = parts(spark, sf_dir)[2]
    return s.select("lang", "doc_id", "sent_id", F.size("chars").alias("n"), F.element_at("chars", 1).alias("first"), F.element_at("chars", -1).alias("last"))


@query
def clean_sentences(spark, sf_dir):
    good = table(spark, sf_dir, "labels").where("quality = 1 and toxic = 0").select(F.col("doc_id").alias("gid"))
    rows = corpus.lines(docs(spark, sf_dir).join(good, F.col("doc_id") == F.col("gid"), "left_semi"))
    return rows.where(F.char_length("line").between(20, 200) & F.col("line").rlike("[.]$") & F.col("lang").isin("en", "de")).groupBy("lang").agg(F.count("*").alias("n"), F.sum(F.char_length("line")).alias("chars"))


def _vocab_words(spark, sf_dir, how):
    gold = corpus.gaps(parts(spark, sf_dir)[2]).where("tag = 1").select("lang", "word")
    vocab = metrics.vocabulary(corpus.gaps(_train(spark, sf_dir)))
    return gold.join(vocab, (F.col("lang") == F.col("vl")) & (F.col("word") == F.col("vw")), how).groupBy("lang").agg(F.count("*").alias("words"), F.count_distinct("word").alias("types"))


@query
def oov_words(spark, sf_dir):
    return _vocab_words(spark, sf_dir, "left_anti")


@query
def iv_words(spark, sf_dir):
    return _vocab_words(spark, sf_dir, "left_semi")


def _spans(hits, column, end):
    return hits.where(F.col(column) == 1).select(*KEYS, F.col("gap").alias("b"), F.col(end).alias("e"))


@query
def span_diff(spark, sf_dir):
    """Full outer join of gold and predicted spans."""
    h = metrics.word_hits(tagged(spark, sf_dir))
    a, b = _spans(h, "tag", "gold_end").withColumn("g", F.lit(1)), _spans(h, "tag3", "pred_end").withColumn("p", F.lit(1))
    j = a.join(b, [*KEYS, "b", "e"], "full_outer")
    return j.groupBy("lang").agg(F.count_if(F.col("g").isNotNull() & F.col("p").isNotNull()).alias("both"), F.count_if(F.col("p").isNull()).alias("gold_only"), F.count_if(F.col("g").isNull()).alias("pred_only"))


@query
def span_cover(spark, sf_dir):
    """Range join: false boundaries inside a gold word."""
    h = metrics.word_hits(tagged(spark, sf_dir))
    gold = _spans(h, "tag", "gold_end")
    false_ = h.where("tag = 0 and tag3 = 1").select(F.col("lang").alias("fl"), F.col("doc_id").alias("fd"), F.col("sent_id").alias("fs"), F.col("gap").alias("at"))
    c = F.col
    j = gold.join(false_, (c("lang") == c("fl")) & (c("doc_id") == c("fd")) & (c("sent_id") == c("fs")) & (c("b") < c("at")) & (c("at") < c("e")))
    return j.groupBy("lang").agg(F.count("*").alias("cuts"), F.count_distinct("doc_id", "sent_id", "b").alias("words_cut"))


@query
def rebuild_sentences(spark, sf_dir):
    """Round trip: gaps with their gold tags give the lines back."""
    g = corpus.gaps(parts(spark, sf_dir)[2])
    return pipeline.rebuild(g, "tag")


@query
def distinct_ngrams(spark, sf_dir):
    w = features.windows(_train(spark, sf_dir), 3)
    return w.groupBy("lang").agg(F.count_distinct("key").alias("types"), F.count("*").alias("tokens"))


@query
def pass_stats_rollup(spark, sf_dir):
    t = counted(spark, sf_dir, "decided_by", "tag", "tag2")
    return t.rollup("lang", "decided_by").agg(F.sum("n").alias("n"), number(F.col("tag2") != F.col("tag")).alias("errors"))


@query
def pass_stats_cube(spark, sf_dir):
    t = counted(spark, sf_dir, "decided_by")
    return t.cube("lang", "decided_by").agg(F.sum("n").alias("n"), F.grouping_id().cast("int").alias("level"))


@query
def gap_grouping_sets(spark, sf_dir):
    g = metrics.scored(corpus.gaps(parts(spark, sf_dir)[2]))
    return g.groupingSets([["lang"], ["tag"], []], "lang", "tag").agg(F.count("*").alias("n"))


@query
def pivot_tags(spark, sf_dir):
    t = metrics.scored(tagged(spark, sf_dir))
    return t.groupBy("lang").pivot("decided_by", ["strong", "weak", "final"]).agg(F.count("gap"))


@query
def p_quantiles(spark, sf_dir):
    t = metrics.scored(tagged(spark, sf_dir))
    return t.groupBy("lang").agg(*[F.percentile("w", q).alias(f"w{int(q * 100)}") for q in (0.25, 0.5, 0.75)])


@query
def word_numbers(spark, sf_dir):
    w = weak.by_sentence().rowsBetween(Window.unboundedPreceding, Window.currentRow)
    g = corpus.gaps(parts(spark, sf_dir)[2]).withColumn("no", F.sum("tag").over(w))
    return g.groupBy("lang", "no").agg(F.count("*").alias("chars"))


@query
def ngram_ranks(spark, sf_dir):
    w = Window.partitionBy("lang").orderBy(F.desc("total"), "key")
    b = counts(spark, sf_dir).bi.select("lang", "key", "total", F.row_number().over(w).alias("rn"), F.rank().over(Window.partitionBy("lang").orderBy(F.desc("total"))).alias("rk"), F.dense_rank().over(Window.partitionBy("lang").orderBy(F.desc("total"))).alias("dr"), F.ntile(4).over(w).alias("quarter"), F.first("key").over(w).alias("top"))
    return b.where("rn <= 100")


@query
def moving_error(spark, sf_dir):
    """Errors among the gaps within ten places."""
    w = weak.by_sentence().rowsBetween(-10, 10)
    t = metrics.scored(tagged(spark, sf_dir)).withColumn("err", (F.col("tag3") != F.col("tag")).cast("int")).withColumn("near", F.sum("err").over(w))
    return t.groupBy("lang").agg(F.max("near").alias("worst"), F.sum("near").alias("sum_near"))


@query
def top_trigrams(spark, sf_dir):
    return counts(spark, sf_dir).tri.where("lang = 'en'").select("key", "total").orderBy(F.desc("total"), "key").limit(50)


def _keys(spark, sf_dir, lang):
    return counts(spark, sf_dir).tri.where(F.col("lang") == lang).select("key")


@query
def shared_trigrams(spark, sf_dir):
    return _keys(spark, sf_dir, "en").intersect(_keys(spark, sf_dir, "fr"))


@query
def private_trigrams(spark, sf_dir):
    return _keys(spark, sf_dir, "en").exceptAll(_keys(spark, sf_dir, "fr"))


@query
def all_texts_union(spark, sf_dir):
    d = docs(spark, sf_dir).select(F.lit("documents").alias("origin"), "text")
    c = table(spark, sf_dir, "conversations").select("text", F.lit("conversations").alias("origin"))
    b = table(spark, sf_dir, "benchmark").select("text", F.lit("benchmark").alias("origin"))
    u = d.unionByName(c).unionByName(b)
    return u.groupBy("origin").agg(F.count("*").alias("n"), F.sum(F.char_length("text")).alias("chars"))


@query
def distinct_lines(spark, sf_dir):
    one = corpus.lines(docs(spark, sf_dir)).select("lang", "line")
    return one.dropDuplicates().groupBy("lang").agg(F.count("*").alias("lines"))


@query
def string_functions(spark, sf_dir):
    b = table(spark, sf_dir, "benchmark")
    t = F.col("text")
    return b.select("item_id", F.upper(F.replace(t, F.lit("ß"), F.lit("ss"))).alias("up"), F.lower(t).alias("low"), F.reverse(t).alias("rev"), F.char_length(t).alias("n"), F.instr(t, " ").alias("first_blank"), F.substring(t, 1, 5).alias("head"), F.lpad(F.substring(t, 1, 3), 6, "*").alias("padded"), F.translate(t, "aeiou", "AEIOU").alias("vowels"), F.regexp_extract(t, "([A-Za-z]+)", 1).alias("first_word"), F.ascii(t).alias("code"), F.levenshtein(F.substring(F.sha2(t, 256), 1, 8), F.substring(F.sha2(t, 256), 3, 8)).alias("lev"), F.sha2(t, 256).alias("sha"))


@query
def array_functions(spark, sf_dir):
    w = table(spark, sf_dir, "benchmark").select("item_id", F.split(F.regexp_replace("text", r"\s+", " "), " ").alias("w"))
    size = F.transform("w", lambda x: F.char_length(x))
    return w.select("item_id", F.size("w").alias("n"), F.aggregate(size, F.lit(0), lambda a, x: a + x).alias("letters"), F.size(F.filter("w", lambda x: F.char_length(x) > 5)).alias("long"), F.exists("w", lambda x: x == "the").alias("has_the"), F.element_at("w", 1).alias("first"), F.array_join(F.slice("w", 1, 3), "+").alias("head"), F.size(F.array_distinct("w")).alias("types"), F.array_position("w", "of").cast("int").alias("of_at"))


@query
def json_functions(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_id", "event_type", "value")
    packed = e.select("event_id", F.to_json(F.struct("event_type", F.col("event_id").alias("id"))).alias("j"))
    back = packed.select("event_id", F.from_json("j", "event_type string, id long").alias("s"), F.get_json_object("j", "$.event_type").alias("g"))
    return back.groupBy(F.col("s.event_type").alias("kind"), "g").agg(F.count("*").alias("n"), F.sum("s.id").alias("ids"))


@query
def map_functions(spark, sf_dir):
    m = table(spark, sf_dir, "benchmark").select("item_id", F.create_map(F.lit("n"), F.char_length("text"), F.lit("id"), F.col("item_id").cast("int")).alias("m"))
    return m.select("item_id", F.element_at("m", "n").alias("n"), F.array_join(F.array_sort(F.map_keys("m")), ",").alias("names"), F.size("m").alias("size"))


@query
def math_functions(spark, sf_dir):
    b = counts(spark, sf_dir).bi
    p = share("n010", "total")
    return b.select("lang", "key", F.greatest("n000", "n010", "n111").alias("g"), F.least("n000", "n010", "n111").alias("l"), F.pmod(F.col("total"), F.lit(7)).alias("m"), F.shiftleft(F.col("total").cast("int"), 1).alias("twice"), F.width_bucket(F.coalesce(p, F.lit(0.0)), F.lit(0.0), F.lit(1.0), F.lit(10)).cast("long").alias("bucket"), F.col("total").bitwiseAND(F.lit(1)).alias("odd"), F.coalesce(F.nullif(F.col("n111"), F.lit(0)), F.lit(-1)).alias("nz"))


@query
def above_prior_bigrams(spark, sf_dir):
    """Scalar subquery, EXISTS and a common table expression: pairs likelier than their corpus rate that occur in trigrams."""
    m = counts(spark, sf_dir)
    m.bi.createOrReplaceTempView("gs_bi")
    m.tri.createOrReplaceTempView("gs_tri")
    m.prior.createOrReplaceTempView("gs_prior")
    return spark.sql(
        """WITH pairs AS (SELECT lang, key, total, n010 + n011 + n110 + n111 AS n1 FROM gs_bi WHERE total >= 20)
        SELECT p.lang, p.key, p.n1, p.total FROM pairs p
        WHERE p.n1 / p.total > (SELECT max(rate) FROM gs_prior)
          AND EXISTS (SELECT 1 FROM gs_tri t WHERE t.lang = p.lang AND substring(t.key, 1, 2) = p.key AND t.total >= 10)
          AND p.lang IN (SELECT lang FROM gs_prior)"""
    )


@query
def sql_surface(spark, sf_dir):
    """Ratio and decision as SQL functions over registered model tables."""
    m = counts(spark, sf_dir)
    m.tri.createOrReplaceTempView("gs_tri")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION gs_share(n1 BIGINT, n BIGINT) RETURNS DOUBLE RETURN try_divide(CAST(n1 AS DOUBLE), CAST(n AS DOUBLE))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION gs_decide(n1 BIGINT, n BIGINT, lo INT, hi INT) RETURNS INT RETURN CASE WHEN n1 * 1000 >= hi * n THEN 1 WHEN n1 * 1000 <= lo * n THEN 0 END")
    return spark.sql("SELECT lang, gs_decide(m1, total, 200, 600) AS decision, count(*) AS n, max(gs_share(m1, total)) AS top FROM gs_tri GROUP BY lang, gs_decide(m1, total, 200, 600)")


@query
def sample_train(spark, sf_dir):
    """A repeatable sample of training documents: a sampling operator."""
    return corpus.split(docs(spark, sf_dir))[0].where((F.col("doc_id") * 7919) % 100 < 20).groupBy("lang").agg(F.count("*").alias("n"))


@query
def model_roundtrip(spark, sf_dir):
    """A saved and loaded model has the same tables."""
    m, path = model(spark, sf_dir), f"{shared_dir(spark)}/saved-model-{uuid.uuid4().hex}"
    m.save(path)
    again = SegModel.load(spark, path)
    return again.tri.groupBy("lang").agg(F.count("*").alias("keys"), F.sum("total").alias("total"), F.sum("m1").alias("m1"))
