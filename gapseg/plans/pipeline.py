"""The whole method: fit a model on spaced text, tag and segment unspaced text."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gapseg.functions.ratio import share
from gapseg.operators import correct, dense, features, post, strong, tune, weak
from gapseg.schema import KEYS, LIMITS
from gapseg.sources import corpus

TABLES = ("uni", "bi", "tri", "limits", "prior", "override")
DEFAULT_LIMITS = {"strong_lo": 200, "strong_hi": 600, "weak_lo": 350, "weak_hi": 450, "final_cut": 400}


@dataclass(frozen=True)
class ModelSpec:
    """Choices the method leaves open; the defaults are the literal readings."""

    trigram: str = "inner"
    min_trigram: int = 1
    vote: str = "unanimous"
    missing: str = "abstain"
    windows: int = 3
    final_score: str = "same"
    unigram: str = "mean"
    backoff: bool = True
    weak_windows: str = "centre"
    weak_order: int = 2
    strict: bool = False
    override: str = "majority"
    override_min: int = 2
    strong_target: int = 20
    weak_target: int = 250
    step: int = 10
    # Rows beyond which a lookup table is no longer broadcast.
    broadcast_rows: int = 2_000_000


@dataclass
class SegModel:
    spec: ModelSpec
    uni: DataFrame
    bi: DataFrame
    tri: DataFrame
    limits: DataFrame
    prior: DataFrame
    override: DataFrame | None = None
    hint: str | None = "broadcast"

    def save(self, path: str) -> None:
        """A Parquet table for each part, n-gram tables partitioned by language, and the spec as JSON."""
        for name in TABLES:
            df = getattr(self, name)
            if df is not None:
                df.write.mode("overwrite").partitionBy("lang").parquet(f"{path}/{name}")
        spark = self.uni.sparkSession
        spark.createDataFrame([(json.dumps(asdict(self.spec)),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/_spec")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> SegModel:
        spec = ModelSpec(**json.loads(spark.read.text(f"{path}/_spec").first()[0]))
        read = {n: spark.read.parquet(f"{path}/{n}") for n in TABLES}
        model = cls(spec, **{n: df.withColumn("lang", F.col("lang").cast("string")) for n, df in read.items()})
        return model.sized()

    def sized(self) -> SegModel:
        """Drops the broadcast hint if the largest lookup table has more rows than the spec allows."""
        big = self.tri.limit(self.spec.broadcast_rows + 1).count() > self.spec.broadcast_rows
        self.hint = None if big else "broadcast"
        return self

    def with_spec(self, **changes) -> SegModel:
        return replace(self, spec=replace(self.spec, **changes))


def count_tables(sents: DataFrame, spec: ModelSpec, keep=None) -> dict[str, DataFrame]:
    """All tables of counts from one pass over the sentences."""
    return class_tables((keep or (lambda df: df))(features.count_once(sents)), spec)


def class_tables(once: DataFrame, spec: ModelSpec) -> dict[str, DataFrame]:
    """All tables of counts from the table of ``count_once``."""
    tri = features.family(once, *features.TRI_FULL) if spec.trigram == "full" else features.family(once, *features.TRI, lead=True)
    return {"uni": features.family(once, *features.UNI), "bi": features.family(once, *features.BI), "tri": features.prune(tri, spec.min_trigram), "prior": features.boundary_rate(once)}


def fixed_limits(langs: DataFrame, limits: dict[str, int] | None = None) -> DataFrame:
    values = limits or DEFAULT_LIMITS
    return langs.select("lang", *[F.lit(values[c]).alias(c) for c in LIMITS])


def strong_pass(gaps: DataFrame, model: SegModel) -> DataFrame:
    s = model.spec
    return strong.fix(gaps, model.tri, model.limits, s.vote, s.missing, s.strict, model.hint, s.trigram == "full", s.windows, model.bi)


def weak_scores(fixed: DataFrame, model: SegModel) -> DataFrame:
    s = model.spec
    return weak.score(weak.neighbours(fixed), model.bi, model.uni, model.prior, model.hint, s.unigram, s.backoff, s.weak_windows, s.weak_order, model.tri)


def tag(gaps: DataFrame, model: SegModel, apply_override: bool = True) -> DataFrame:
    """Gap rows with every pass's decision: ``tag1, w, source, tag2, decided_by, tag3, modified``."""
    s = model.spec
    out = weak.decide(weak_scores(strong_pass(gaps, model), model))
    if s.final_score == "refreshed":
        out = weak.refresh(out, model.bi, model.uni, model.prior, hint=model.hint)
    elif s.final_score == "mean3":
        out = weak.mean3(out, model.bi, model.hint)
    if apply_override and model.override is not None:
        out = correct.apply(out, model.override, model.hint)
    else:
        out = out.withColumn("tag3", F.col("tag2")).withColumn("modified", F.lit(False))
    return post.run(out)


def fit_limits(dev: DataFrame, model: SegModel, keep=lambda df: df) -> DataFrame:
    """Five limits a language from dev gaps: strong ones first, weak ones on what those leave open."""
    s = model.spec
    attached = strong.attach(dev, model.tri, model.hint, s.trigram == "full", s.windows)
    first = keep(tune.choose_strong(tune.strong_curve(tune.strong_histogram(attached), s.step), s.strong_target))
    half = replace(model, limits=first.withColumn("weak_lo", F.lit(0)).withColumn("weak_hi", F.lit(0)).withColumn("final_cut", F.lit(0)))
    scored = weak_scores(strong_pass(dev, half), half)
    second = tune.choose_weak(tune.weak_curve(keep(tune.weak_histogram(scored)), s.step), s.weak_target)
    return both_limits(first, second)


def both_limits(first: DataFrame, second: DataFrame) -> DataFrame:
    return first.join(second.withColumnRenamed("lang", "l2"), F.col("lang") == F.col("l2"), "left").select("lang", "strong_lo", "strong_hi", *[F.coalesce(c, F.lit(500)).alias(c) for c in LIMITS[2:]])


def fit(train: DataFrame, spec: ModelSpec | None = None, dev: DataFrame | None = None, limits: dict[str, int] | None = None, keep=None, override: bool = True) -> SegModel:
    """A model from sentence rows: counts, limits (fitted on ``dev`` unless given) and the override dictionary of ``train``.

    ``keep`` maps a frame to a stored one (a function that writes and reads back); without it the plan stays lazy.
    """
    spec, keep = spec or ModelSpec(), keep or (lambda df: df)
    parts = {k: keep(v) for k, v in count_tables(train, spec, keep).items()}
    model = SegModel(spec, **parts, limits=fixed_limits(parts["prior"], limits)).sized()
    if limits is None and dev is not None:
        model.limits = keep(fit_limits(corpus.gaps(dev), model, keep))
    if override:
        model.override = keep(correct.learn(tag(corpus.gaps(train), model, False), spec.override, spec.override_min))
    return model


def by_arrays(model: SegModel) -> bool:
    """Whether ``dense`` has the model's options and its tables are small enough for it; else the join-based plan is taken."""
    s, usual = model.spec, ModelSpec()
    same = all(getattr(s, n) == getattr(usual, n) for n in ("trigram", "vote", "missing", "unigram", "strict"))
    return same and s.final_score in ("same", "mean3") and model.hint is not None and not post.RULES


def count_texts(train: DataFrame, spec: ModelSpec | None = None, keep=None) -> SegModel:
    """A model with counts and the default limits only, from ``lang, doc_id, text``."""
    spec, keep = spec or ModelSpec(), keep or (lambda df: df)
    parts = {k: keep(v) for k, v in class_tables(keep(dense.count_once(train)), spec).items()}
    return SegModel(spec, **parts, limits=fixed_limits(parts["prior"])).sized()


def fit_text_limits(model: SegModel, dev: DataFrame, keep=None) -> SegModel:
    """The model with limits fitted on ``lang, doc_id, text``."""
    keep, s = keep or (lambda df: df), model.spec
    if not by_arrays(model) or s.windows != 3 or s.weak_windows != "centre" or s.weak_order != 2 or not s.backoff:
        return replace(model, limits=keep(fit_limits(corpus.gaps(corpus.sentences(dev)), model, keep)))
    hist = keep(dense.strong_histogram(dev, dense.load(model, False)))
    first = keep(tune.choose_strong(tune.strong_curve(hist, s.step), s.strong_target))
    half = replace(model, limits=first.withColumn("weak_lo", F.lit(0)).withColumn("weak_hi", F.lit(0)).withColumn("final_cut", F.lit(0)))
    weak_hist = keep(dense.weak_histogram(dev, dense.load(half, False)))
    return replace(model, limits=keep(both_limits(first, tune.choose_weak(tune.weak_curve(weak_hist, s.step), s.weak_target))))


def text_four_grams(model: SegModel, train: DataFrame) -> DataFrame:
    """``correct.four_grams`` of ``lang, doc_id, text`` tagged without the dictionary."""
    s = model.spec
    if by_arrays(model):
        return dense.four_grams(train, dense.load(model, False), options(s))
    return correct.four_grams(tag(corpus.gaps(corpus.sentences(train)), model, False))


def options(spec: ModelSpec) -> dict:
    """What ``dense`` reads of a spec."""
    return {n: getattr(spec, n) for n in ("windows", "backoff", "weak_windows", "weak_order", "final_score")}


def rebuild(tagged: DataFrame, column: str = "tag3", keys=KEYS) -> DataFrame:
    """``keys, segmented, n_words`` from tagged gaps; a sentence's characters are gathered in order."""
    piece = F.concat(F.when((F.col(column) == 1) & (F.col("gap") > 0), " ").otherwise(""), F.col("r0"))
    rows = tagged.select(*keys, F.struct("gap", piece.alias("s"), F.col(column).alias("t")).alias("p")).groupBy(*keys).agg(F.array_sort(F.collect_list("p")).alias("ps"))
    return rows.select(*keys, F.array_join(F.transform("ps", lambda p: p["s"]), "").alias("segmented"), F.aggregate("ps", F.lit(0).cast("long"), lambda a, p: a + p["t"]).alias("n_words"))


def segment(sents: DataFrame, model: SegModel, apply_override: bool = True) -> DataFrame:
    """Segmented sentences of sentence rows, whose own spacing is ignored."""
    return rebuild(tag(corpus.gaps(corpus.blind(sents)), model, apply_override))


def respace(sents: DataFrame, model: SegModel, trust: str = "none") -> DataFrame:
    """Tagged gaps of badly spaced text; ``trust='keep'`` keeps the boundaries that are there."""
    tagged = tag(corpus.gaps(sents), model)
    if trust == "keep":
        tagged = tagged.withColumn("tag3", F.greatest("tag3", "tag"))
    return rebuild(tagged)


def confidence(tagged: DataFrame) -> DataFrame:
    """``p_min, p_max, votes_for, votes_against, margin, conflict`` of every gap."""
    p = {w: share(f"{w}1", w) for w in strong.WINDOWS}
    n = lambda test: sum(F.coalesce(test(p[w]), F.lit(False)).cast("int") for w in strong.WINDOWS)
    out = tagged.withColumn("p_min", F.least(*p.values())).withColumn("p_max", F.greatest(*p.values()))
    out = out.withColumn("votes_for", n(lambda x: x > 0.5)).withColumn("votes_against", n(lambda x: x < 0.5))
    return out.withColumn("margin", F.abs(F.col("w") - 0.5) * 2.0).withColumn("conflict", (F.col("votes_for") > 0) & (F.col("votes_against") > 0))
