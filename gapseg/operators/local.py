"""The tagger over one sentence in memory, for Arrow batches, UDFs and streams.

It holds a fitted model as dictionaries; the model's size is checked before it is collected.
"""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.plans.pipeline import SegModel

BI = [f"n{i:03b}" for i in range(8)]


class LocalTagger:
    """Default choices of the model spec: unanimous vote, absent windows abstain, same final score."""

    def __init__(self, uni: dict, bi: dict, tri: dict, limits: dict, prior: dict, override: dict):
        self.uni, self.bi, self.tri, self.limits, self.prior, self.override = uni, bi, tri, limits, prior, override

    @classmethod
    def of(cls, model: SegModel) -> LocalTagger:
        if model.hint is None:
            raise ValueError("the model has more rows than its broadcast bound: use the join-based plan")
        rows = lambda df: df.collect()
        uni = {(r.lang, r.key): (r.n01 + r.n11, r.n10 + r.n11, r.total) for r in rows(model.uni)}
        bi = {(r.lang, r.key): tuple(r[n] for n in BI) for r in rows(model.bi)}
        tri = {(r.lang, r.key): (r.n01 + r.n11, r.n10 + r.n11, r.m1, r.total) for r in rows(model.tri)}
        limits = {r.lang: (r.strong_lo, r.strong_hi, r.weak_lo, r.weak_hi, r.final_cut) for r in rows(model.limits)}
        override = {(r.lang, r.key4): r.tag for r in rows(model.override)} if model.override is not None else {}
        return cls(uni, bi, tri, limits, {r.lang: r.rate for r in rows(model.prior)}, override)

    def strong(self, lang: str, c: list[str]) -> list:
        lo, hi = self.limits[lang][:2]
        out: list = [1]
        for g in range(1, len(c)):
            votes = []
            for at, k in ((g - 2, 0), (g - 1, 1), (g, 2)):
                key = "".join(c[at : at + 3]) if at >= 0 and at + 3 <= len(c) else None
                hit = self.tri.get((lang, key))
                if hit:
                    votes.append((hit[k], hit[3]))
            up, down = [n1 * 1000 >= hi * n for n1, n in votes], [n1 * 1000 <= lo * n for n1, n in votes]
            out.append(1 if votes and all(up) else 0 if votes and all(down) else None)
        return out

    def weak(self, lang: str, c: list[str], fixed: list, g: int) -> float:
        left, right = fixed[g - 1], fixed[g + 1] if g + 1 < len(c) else 1
        counts = self.bi.get((lang, c[g - 1] + c[g]))
        if counts:
            fit = lambda i: (left is None or i >> 2 == left) and (right is None or i & 1 == right)
            for known in ([i for i in range(8) if fit(i)], range(8)):
                n = sum(counts[i] for i in known)
                if n:
                    return sum(counts[i] for i in known if i >> 1 & 1) / n
        a, b = self.uni.get((lang, c[g - 1])), self.uni.get((lang, c[g]))
        shares = ([a[0] / a[2]] if a else []) + ([b[1] / b[2]] if b else [])
        return sum(shares) / len(shares) if shares else self.prior[lang]

    def tags(self, lang: str, c: list[str], apply_override: bool = True) -> list[int]:
        _, _, weak_lo, weak_hi, cut = self.limits[lang]
        fixed = self.strong(lang, c)
        out = []
        for g, t in enumerate(fixed):
            if t is None:
                w = self.weak(lang, c, fixed, g)
                t = 1 if w >= weak_hi / 1000 else 0 if w <= weak_lo / 1000 else int(w >= cut / 1000)
            if apply_override and g >= 2 and g + 1 < len(c):
                t = self.override.get((lang, "".join(c[g - 2 : g + 2])), t)
            out.append(t)
        return out

    def segment(self, lang: str, text: str) -> str:
        c = [x for x in text if not x.isspace()]
        if not c or lang not in self.limits:
            return "".join(c)
        return "".join((" " if t and g else "") + x for g, (x, t) in enumerate(zip(c, self.tags(lang, c))))


def segment_arrow(df: DataFrame, tagger: LocalTagger, text: str = "text") -> DataFrame:
    """``df`` with ``segmented``: each line of each text decoded in Arrow batches, without a shuffle; works on streams."""
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema) + ", segmented string"
    lang_at, text_at = df.columns.index("lang"), df.columns.index(text)

    def run(it):
        for b in it:
            out = [None if t is None else "\n".join(tagger.segment(g, x) for x in t.split("\n")) for g, t in zip(b.column(lang_at).to_pylist(), b.column(text_at).to_pylist())]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out, pa.string())], names=[*b.schema.names, "segmented"])

    return df.mapInArrow(run, schema)


def register_sql(spark, tagger: LocalTagger, lang: str) -> None:
    """SQL function ``gs_segment(text)`` and table function ``gs_words(text)`` of word, begin and end."""
    def decode(texts):
        return texts.map(lambda t: None if t is None else tagger.segment(lang, t))

    decode.__annotations__ = {"texts": pd.Series, "return": pd.Series}
    gs_segment = F.pandas_udf(decode, "string")

    class Words:
        def eval(self, text: str):
            at = 0
            for w in tagger.segment(lang, text or "").split(" "):
                if w:
                    yield w, at, at + len(w)
                    at += len(w)

    spark.udf.register("gs_segment", gs_segment)
    spark.udtf.register("gs_words", F.udtf(Words, returnType="word string, begin int, end int"))


