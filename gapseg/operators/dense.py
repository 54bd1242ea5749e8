"""The passes over whole lines in arrays: the same decisions as ``strong``, ``weak``, ``correct`` and ``baselines``, without gap rows.

Texts come in Arrow batches of ``lang, doc_id, text`` (and ``sent_id``, the number of a text's first line).  A batch's lines of one
language are laid into one array with three empty places between them, so that a neighbour is a shift and never one of another
line.  A model is small tables a language (its rows are checked, ``SegModel.sized``): characters are numbered, an n-gram is a
number, and what the passes ask of an n-gram is computed once for each n-gram.  Only sums by language, key or bin leave a task,
or the rows asked for.  Nothing is sorted by sentence or shuffled but those sums.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.functions.ratio import share

# Characters laid out at once, keys held by a task before they are handed on, n-grams looked up by a table of all.
MOST, HELD, TABLE = 500_000, 1_000_000, 1 << 22
SOURCES = np.array(["", "ext2", "ext1", "simple", "uni", "prior", "side", "tri"])
PASSES = np.array(["edge", "strong", "weak", "final"])
NONE = -1


def points(text: str) -> np.ndarray:
    """Code points of a text."""
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4") if text else np.zeros(0, np.uint32)


class Lines:
    """Characters of texts in one array: three empty places in front, and three behind every line with a character."""

    def __init__(self, texts: list[str]):
        cp = points("\n".join(texts))
        blank = (cp == 32) | ((cp >= 9) & (cp <= 13))
        keep = np.flatnonzero(~blank)
        line = np.cumsum(cp == 10)[keep]
        first = np.ones(len(keep), bool)
        first[1:] = line[1:] != line[:-1]
        place = np.arange(3, len(keep) + 3) + 3 * (np.cumsum(first) - 1)
        self.n, self.place = len(keep) + 3 * (int(first.sum()) + 1), place
        self.start, self.raw = place[first], line[first]
        self.end = np.append(self.start[1:] - 3, self.n - 3) if len(keep) else self.start
        self.cp, self.there = np.zeros(self.n, np.uint32), np.zeros(self.n, bool)
        self.cp[place], self.there[place] = cp[keep], True
        self.inside = self.there.copy()
        self.inside[self.start] = False
        before = np.ones(len(cp), bool)
        before[1:] = blank[:-1]
        before = before[: len(cp)]
        self.tag = np.zeros(self.n, np.int8)
        self.tag[place] = before[keep]
        # First raw line of each text.
        self.base = np.concatenate(([0], np.cumsum([t.count("\n") + 1 for t in texts])))[: len(texts)]

    def owners(self) -> tuple[np.ndarray, np.ndarray]:
        """Text and line in it of every line."""
        text = np.searchsorted(self.base, self.raw, side="right") - 1
        return text, self.raw - self.base[text]


def edged(x: Lines, tags: np.ndarray) -> np.ndarray:
    """Tags as neighbours see them: behind a line 1, elsewhere beyond it unknown."""
    out = np.where(x.there, tags, NONE).astype(np.int8)
    out[x.end] = 1
    return out


def code_points(keys: list[str], n: int) -> np.ndarray:
    return points("".join(keys)).reshape(-1, n)


class Rows:
    """The row of an n-gram's number in a table whose row 0 stands for all that are absent."""

    def __init__(self, codes: np.ndarray, size: int):
        self.order = np.argsort(codes)
        self.codes, self.size, self.table = codes[self.order], size, None

    def __getstate__(self):
        return self.__dict__ | {"table": None}

    def __call__(self, codes: np.ndarray) -> np.ndarray:
        if self.size <= TABLE:
            if self.table is None:
                self.table = np.zeros(self.size, np.int32)
                self.table[self.codes] = self.order + 1
            return self.table[codes]
        if not len(self.codes):
            return np.zeros(len(codes), np.int64)
        at = np.minimum(np.searchsorted(self.codes, codes), len(self.codes) - 1)
        return np.where(self.codes[at] == codes, self.order[at] + 1, 0)


def ratio(n1: np.ndarray, n: np.ndarray) -> np.ndarray:
    """``n1 / n``; NaN if there is nothing to divide."""
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(n > 0, n1.astype(float) / n.astype(float), np.nan)


def mean_of(*shares: np.ndarray) -> np.ndarray:
    there = sum((~np.isnan(s)).astype(np.int64) for s in shares)
    total = sum(np.nan_to_num(s) for s in shares)
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(there > 0, total / there, np.nan)


class Lang:
    """What the passes ask of the n-grams of one language; row 0 of every table is an absent n-gram."""

    def __init__(self, uni: dict, bi: dict, tri: dict, rate: float | None, limits: dict | None, override: tuple[list, list] | None):
        self.rate, self.limits = np.nan if rate is None else rate, limits
        grams = {n: code_points(t["key"], n) for n, t in ((1, uni), (2, bi), (3, tri))}
        self.chars = np.unique(np.concatenate([g.ravel() for g in grams.values()]))
        self.base = len(self.chars) + 1
        # Beyond the last character everything is unknown.
        self.lut = np.full(int(self.chars[-1]) + 2 if len(self.chars) else 1, len(self.chars), np.int32)
        self.lut[self.chars] = np.arange(len(self.chars))
        self.bi_rows, self.tri_rows = (Rows(self.coded(grams[n]), self.base**n) for n in (2, 3))
        c = lambda t, name: np.concatenate(([0], np.asarray(t[name], np.int64)))
        at = np.full(self.base, 0)
        at[self.lut[grams[1][:, 0]]] = np.arange(1, len(grams[1]) + 1)
        self.after = ratio(c(uni, "n01") + c(uni, "n11"), c(uni, "total"))[at]
        self.before = ratio(c(uni, "n10") + c(uni, "n11"), c(uni, "total"))[at]
        n = {p: c(bi, "n" + p) for p in (format(i, "03b") for i in range(8))}
        self.given = {target: self.sides(n, target) for target in range(3)}
        self.pattern = [c(tri, "n" + p) for p in ("00", "01", "10", "11")]
        self.total = c(tri, "total")
        self.ones = [c(tri, "n01") + c(tri, "n11"), c(tri, "n10") + c(tri, "n11"), c(tri, "m1")]
        self.over = None
        if override and override[0]:
            codes = self.coded(code_points(override[0], 4))
            order = np.argsort(codes)
            self.over = codes[order], np.asarray(override[1], np.int8)[order]

    def ids(self, cp: np.ndarray) -> np.ndarray:
        return self.lut[np.minimum(cp, len(self.lut) - 1)]

    def coded(self, grams: np.ndarray) -> np.ndarray:
        out = np.zeros(len(grams), np.int64)
        for j in range(grams.shape[1]):
            out = out * self.base + self.ids(grams[:, j])
        return out

    @staticmethod
    def sides(n: dict, target: int) -> tuple[np.ndarray, np.ndarray]:
        """Share of boundaries at a place by (row, tag of the first and second other place: unknown, 0, 1), and how it was found:
        1 given both, 2 given one, 3 given none, 0 absent."""
        others = [p for p in range(3) if p != target]
        counts = lambda fits: (sum(v for p, v in n.items() if fits(p) and p[target] == "1"), sum(v for p, v in n.items() if fits(p)))
        n1, every = counts(lambda p: True)
        simple = ratio(n1 + 0 * every, every)
        shares, kinds = [], []
        for tags in ((a, b) for a in ("", "0", "1") for b in ("", "0", "1")):
            known = sum(t != "" for t in tags)
            n1, some = counts(lambda p, tags=tags: all(t in ("", p[o]) for t, o in zip(tags, others)))
            cond = (some > 0) & (known > 0)
            shares.append(np.where(cond, ratio(n1, some), simple))
            kinds.append(np.where(cond, 3 - known, np.where(every > 0, 3, 0)))
        return np.stack(shares, 1).ravel(), np.stack(kinds, 1).astype(np.int8).ravel()

    def flags(self, lo: int, hi: int) -> np.ndarray:
        """Bits of a trigram: 0 there, then for the gap second, first, in front: nothing against a boundary, nothing against none."""
        out = (self.total > 0).astype(np.uint8)
        for j, n1 in enumerate(self.ones):
            out |= (n1 * 1000 >= hi * self.total).astype(np.uint8) << (1 + 2 * j)
            out |= (n1 * 1000 <= lo * self.total).astype(np.uint8) << (2 + 2 * j)
        out[0] = 126
        return out

    def trigrams(self, ids: np.ndarray) -> np.ndarray:
        i = ids.astype(np.int64)
        return self.tri_rows((i * self.base + np.roll(i, -1)) * self.base + np.roll(i, -2))

    def bigrams(self, ids: np.ndarray) -> np.ndarray:
        """Rows of the bigram around each gap."""
        i = ids.astype(np.int64)
        return self.bi_rows(np.roll(i, 1) * self.base + i).astype(np.int64)


class Model:
    """A fitted model's tables by language, small enough to be sent to all tasks."""

    def __init__(self, langs: dict):
        self.langs = langs
        self.empty = Lang(*[{"key": [], "total": [], **{k: [] for k in names}} for names in (UNI, BI, TRI)], None, None, None)

    def of(self, lang) -> Lang:
        return self.langs.get(lang, self.empty)


UNI = tuple("n" + format(i, "02b") for i in range(4))
BI = tuple("n" + format(i, "03b") for i in range(8))
TRI = (*UNI, "m1")


def load(model, override: bool = True) -> Model:
    """The arrays of a ``SegModel`` whose tables are within its broadcast bound and whose trigrams count inner tags."""
    if model.hint is None:
        raise ValueError("the model has more rows than its broadcast bound: use the join-based plan")

    def by_lang(df, *names):
        found = df.select("lang", *names).toArrow().to_pandas()
        return {k if isinstance(k, str) else None: {n: g[n].to_list() for n in names} for k, g in found.groupby("lang", dropna=True)}

    uni, bi, tri = (by_lang(df, "key", *names, "total") for df, names in ((model.uni, UNI), (model.bi, BI), (model.tri, TRI)))
    over = by_lang(model.override, "key4", "tag") if override and model.override is not None else {}
    rate = {r.lang: r.rate for r in model.prior.collect()}
    limits = {r.lang: r.asDict() for r in model.limits.collect()}
    none = lambda names: {"key": [], "total": [], **{k: [] for k in names}}
    every = {k for k in (*uni, *bi, *tri, *rate, *limits) if k is not None}
    return Model({
        k: Lang(uni.get(k, none(UNI)), bi.get(k, none(BI)), tri.get(k, none(TRI)), rate.get(k), limits.get(k), (over[k]["key4"], over[k]["tag"]) if k in over else None)
        for k in every
    })


# --- Passes over one language's lines ------------------------------------------------------------------------------------------------


class Passes:
    """Decisions of all gaps of ``x``; arrays over its places."""

    def __init__(self, t: Lang, x: Lines):
        self.t, self.x = t, x
        self.ids = np.where(x.there, t.ids(x.cp), t.base - 1)
        self.tri = t.trigrams(self.ids)
        self.bi = t.bigrams(self.ids)

    def window(self, j: int) -> np.ndarray:
        """Rows of the trigram whose gap is second (0), first (1) or in front (2)."""
        return np.roll(self.tri, 2 - j) if j < 2 else self.tri

    def strong(self, windows: int = 3) -> np.ndarray:
        """1, 0 or ``NONE``; behind a line 1."""
        x, lim = self.x, self.t.limits
        found = self.t.flags(lim["strong_lo"], lim["strong_hi"])[self.tri]
        a, b, c = np.roll(found, 2), np.roll(found, 1), found if windows == 3 else np.full_like(found, 126)
        some = a | b | c
        one, zero = some & (a >> 1) & (b >> 3) & (c >> 5) & 1, some & (a >> 2) & (b >> 4) & (c >> 6) & 1
        tag1 = np.where(one == 1, 1, np.where(zero == 1, 0, NONE)).astype(np.int8)
        tag1[x.start] = 1
        return edged(x, tag1)

    def given(self, target: int, first: np.ndarray, second: np.ndarray, shift: int = 0) -> tuple[np.ndarray, np.ndarray]:
        share, kind = self.t.given[target]
        rows = np.roll(self.bi, shift) if shift else self.bi
        at = rows * 9 + (first.astype(np.int64) + 1) * 3 + second + 1
        return share[at], kind[at]

    def outer(self, tag1: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Shares by the bigram in front of the gap and by the one behind it."""
        left2, left, right, right2 = (np.roll(tag1, k) for k in (2, 1, -1, -2))
        return self.given(2, left2, left, 1)[0], self.given(0, right, right2, -1)[0]

    def score(self, left: np.ndarray, right: np.ndarray, backoff: bool = True, windows: str = "centre", order: int = 2, tag1: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """``w`` and the number of its source."""
        t = self.t
        w, source = self.given(1, left, right)
        if windows == "all":
            every = mean_of(w, *self.outer(tag1))
            w, source = every, np.where(source > 0, source, np.where(np.isnan(every), 0, 6)).astype(np.int8)
        if order == 3:
            n00, n01, n10, n11 = t.pattern
            nan = np.full(len(n00), np.nan)
            u = np.stack([nan, ratio(n01, n00 + n01), ratio(n11, n10 + n11)], 1).ravel()[self.window(0).astype(np.int64) * 3 + left + 1]
            v = np.stack([nan, ratio(n10, n00 + n10), ratio(n11, n01 + n11)], 1).ravel()[self.window(1).astype(np.int64) * 3 + right + 1]
            both = mean_of(u, v)
            w, source = np.where(np.isnan(both), w, both), np.where(np.isnan(both), source, 7).astype(np.int8)
        open_ = np.flatnonzero((source == 0) & self.x.there)
        if len(open_):
            w, source = w.copy(), source.copy()
            known = np.roll(self.x.there, 1)[open_]
            p = np.where(known, t.after[np.roll(self.ids, 1)[open_]], np.nan)
            q = t.before[self.ids[open_]]
            q = np.where(np.isnan(p), q, np.where(np.isnan(q), p, (p + q) / 2.0))
            use = ~np.isnan(q) & backoff
            w[open_], source[open_] = np.where(use, q, t.rate), np.where(use, 4, 5)
        return w, source

    def tags(self, spec: dict) -> dict[str, np.ndarray]:
        """``tag1, left, right, w, source, tag2, by, tag3, modified`` by the options of ``ModelSpec`` named in ``spec``."""
        x, t, lim = self.x, self.t, self.t.limits
        tag1 = self.strong(spec.get("windows", 3))
        left, right = np.roll(tag1, 1), np.roll(tag1, -1)
        w, source = self.score(left, right, spec.get("backoff", True), spec.get("weak_windows", "centre"), spec.get("weak_order", 2), tag1)
        up, down, cut = w >= lim["weak_hi"] / 1000.0, w <= lim["weak_lo"] / 1000.0, w >= lim["final_cut"] / 1000.0
        fixed = tag1 >= 0
        tag2 = np.where(fixed, tag1, np.where(up, 1, np.where(down, 0, cut))).astype(np.int8)
        by = np.where(fixed, 1, np.where(up | down, 2, 3)).astype(np.int8)
        by[x.start] = 0
        if spec.get("final_score", "same") == "mean3":
            last = mean_of(self.given(1, left, right)[0], *self.outer(tag1))
            again = np.where(np.isnan(last), w, last) >= lim["final_cut"] / 1000.0
            tag2 = np.where(by == 3, again, tag2).astype(np.int8)
        tag3 = tag2
        if t.over is not None and spec.get("override", True):
            keys, values = t.over
            i = self.ids.astype(np.int64)
            code = ((np.roll(i, 2) * t.base + np.roll(i, 1)) * t.base + i) * t.base + np.roll(i, -1)
            at = np.minimum(np.searchsorted(keys, code), len(keys) - 1)
            tag3 = np.where((keys[at] == code) & x.inside, values[at], tag2).astype(np.int8)
        return {"tag1": tag1, "left": left, "right": right, "w": w, "source": source, "tag2": tag2, "by": by, "tag3": tag3, "modified": tag3 != tag2}

    def earlier(self, cut: float, tags: bool = False) -> np.ndarray:
        """``tag2`` of the bigram-first method; ``tags``: with a second look by the neighbours' first tags."""
        x = self.x
        none = np.full(x.n, NONE, np.int8)
        out = (self.score(none, none)[0] >= cut / 1000.0).astype(np.int8)
        out[x.start] = 1
        if tags:
            near = edged(x, out)
            out = (self.score(np.roll(near, 1), np.roll(near, -1))[0] >= cut / 1000.0).astype(np.int8)
            out[x.start] = 1
        return out

    def repair(self, tag2: np.ndarray, least: int = 95) -> np.ndarray:
        """``tag3`` after one-sided trigrams have imposed their tags."""
        p = np.stack(self.t.pattern)
        top, total, kind = p.max(axis=0), self.t.total, p.argmax(axis=0)
        biased = (top * 100 >= least * total) & (total > 0)
        o, s = self.window(0), self.window(1)
        left, right = top[o] * total[s], top[s] * total[o]
        second = ~biased[o] | (biased[s] & ((right > left) | ((right == left) & (total[s] > total[o]))))
        out = np.where(second, np.where(biased[s], kind[s] // 2, tag2), kind[o] % 2).astype(np.int8)
        out[self.x.start] = 1
        return out


def word_counts(x: Lines, tags: np.ndarray) -> tuple[int, int, int]:
    """Gold words, predicted words, and gold words whose two ends are predicted and nothing between."""
    mine = (tags == 1) & x.there
    at = np.flatnonzero((x.tag == 1) & x.there)
    seen = np.cumsum(mine)
    # The next word's first place; all first places of lines are predicted.
    after = np.append(at[1:], x.n - 1)
    hit = mine[at] & (seen[after - 1] == seen[at]) & np.append(mine[at[1:]], True)
    return len(at), int(mine.sum()), int(hit.sum())


# --- Frames --------------------------------------------------------------------------------------------------------------------------


def over(docs: DataFrame, schema: str, work, finish=None) -> DataFrame:
    """``work(lang, lines, rows)`` over the lines of ``docs``, one language at a time; it and ``finish`` yield tuples of columns."""
    names = [part.split()[0] for part in schema.split(", ")]
    columns = ["lang", "doc_id", "text", *(["sent_id"] if "sent_id" in docs.columns else [])]

    def batch(found, kinds):
        return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, k) for c, k in zip(found, kinds)], names=names)

    def run(it):
        kinds = None
        for b in it:
            kinds = kinds or [KINDS.get(p.split()[1]) or b.schema.field("doc_id").type for p in schema.split(", ")]
            langs, texts = b.column(0).to_pylist(), b.column(2)
            at = 0
            while at < b.num_rows:
                group, size = {}, 0
                while at < b.num_rows and size < MOST:
                    t = texts[at].as_py()
                    if t is not None:
                        group.setdefault(langs[at], []).append((at, t))
                        size += len(t)
                    at += 1
                for lang, found in group.items():
                    x = Lines([t for _, t in found])
                    if len(x.start):
                        for out in work(lang, x, lambda name, found=found: b.column(columns.index(name)).take(pa.array([i for i, _ in found]))):
                            yield batch(out, kinds)
        if finish and kinds:
            for out in finish():
                yield batch(out, kinds)

    return docs.select(*columns).mapInArrow(run, schema)


KINDS = {"string": pa.string(), "int": pa.int32(), "long": pa.int64(), "double": pa.float64(), "boolean": pa.bool_()}


class Alphabet:
    """Numbers from 1 of the characters that a task meets."""

    SIZE = (1 << 15) - 1

    def __init__(self):
        self.lut, self.chars = np.zeros(0x110000, np.int64), np.zeros(1, np.uint32)

    def ids(self, x: Lines) -> np.ndarray | None:
        """Numbers of ``x``, 0 where nothing is; None if they are too many."""
        new = np.flatnonzero(np.bincount(x.cp[x.there], minlength=1))
        new = new[self.lut[new] == 0]
        if len(self.chars) + len(new) > self.SIZE:
            return None
        self.lut[new] = np.arange(len(self.chars), len(self.chars) + len(new))
        self.chars = np.append(self.chars, new.astype(np.uint32))
        return np.where(x.there, self.lut[x.cp], 0)


class Keys:
    """Sums of coded keys by language, handed on as rows when they are many."""

    def __init__(self, n: int, low: int, rows):
        self.n, self.low, self.rows = n, low, rows
        self.alphabet, self.held, self.size = Alphabet(), {}, 0

    def add(self, lang, x: Lines, coded):
        """Adds ``coded(ids)``: for each occurrence, numbers of ``n`` characters of 15 bits and ``low`` bits below."""
        ids = self.alphabet.ids(x)
        if ids is None:
            yield from self.flush()
            ids = self.alphabet.ids(x)
            if ids is None:
                raise ValueError("more than 32,766 characters in one text")
        found = np.unique(coded(ids), return_counts=True)
        self.held.setdefault(lang, []).append(found)
        self.size += len(found[0])
        if self.size > HELD:
            self.merge()
            if self.size > HELD // 2:
                yield from self.flush()

    def merge(self) -> None:
        self.size = 0
        for lang, found in self.held.items():
            codes, at = np.unique(np.concatenate([c for c, _ in found]), return_inverse=True)
            counts = np.bincount(at, weights=np.concatenate([n for _, n in found])).astype(np.int64)
            self.held[lang] = [(codes, counts)]
            self.size += len(codes)

    def flush(self):
        self.merge()
        for lang, [(codes, counts)] in self.held.items():
            marks = codes & ((1 << self.low) - 1)
            each = [(codes >> (self.low + 15 * (self.n - 1 - j))) & 0x7FFF for j in range(self.n)]
            chars = np.stack([self.alphabet.chars[i] for i in each], 1)
            lens = sum((i > 0).astype(np.int64) for i in each)
            text = chars.astype("<u4").tobytes().decode("utf-32-le", "surrogatepass")
            keys = [text[self.n * i : self.n * i + n] for i, n in enumerate(lens.tolist())]
            yield from self.rows(lang, keys, marks, counts)
        self.alphabet, self.held, self.size = Alphabet(), {}, 0


def count_once(docs: DataFrame) -> DataFrame:
    """The table of ``features.count_once``, from texts."""
    keys = Keys(3, 4, lambda lang, keys, bits, n: [([lang] * len(keys), keys, bits, n)])

    def work(lang, x, _):
        tag = np.where(x.there, x.tag, 1).astype(np.int64)
        bits = tag * 8 + np.roll(tag, -1) * 4 + np.roll(tag, -2) * 2 + np.roll(tag, -3)
        coded = lambda i: ((((i << 15) | np.roll(i, -1)) << 15 | np.roll(i, -2)) << 4 | bits)[x.place]
        yield from keys.add(lang, x, coded)

    rows = over(docs, "lang string, key string, bits int, n long", work, lambda: keys.flush())
    return rows.groupBy("lang", "key", "bits").agg(F.sum("n").alias("n"))


def sent(docs: DataFrame, model: Model):
    return docs.sparkSession.sparkContext.broadcast(model)


def four_grams(docs: DataFrame, model: Model, spec: dict | None = None) -> DataFrame:
    """The table of ``correct.four_grams`` over the tags before any override."""

    def rows(lang, keys, marks, n):
        gold, pred = marks >> 1, marks & 1
        return [([lang] * len(keys), keys, n, n * gold, n * pred, n * (gold != pred))]

    keys, state = Keys(4, 2, rows), sent(docs, model)

    def work(lang, x, _):
        t = state.value.of(lang)
        if t.limits is None:
            return
        tag2 = Passes(t, x).tags((spec or {}) | {"override": False})["tag2"].astype(np.int64)
        there = np.flatnonzero(x.inside & np.roll(x.there, 2) & np.roll(x.there, 1) & np.roll(x.there, -1))
        coded = lambda i: ((((np.roll(i, 2) << 15 | np.roll(i, 1)) << 15 | i) << 15 | np.roll(i, -1)) << 2 | x.tag * np.int64(2) | tag2)[there]
        yield from keys.add(lang, x, coded)

    found = over(docs, "lang string, key4 string, n long, n1 long, n_pred1 long, n_err long", work, lambda: keys.flush())
    return found.groupBy("lang", "key4").agg(*[F.sum(c).alias(c) for c in ("n", "n1", "n_pred1", "n_err")])


def binned(lang, bins: list[np.ndarray], tag: np.ndarray):
    """Columns ``lang, bins.., n0, n1`` of the distinct bins of gaps with tags."""
    low = [int(b.min()) for b in bins] if len(tag) else []
    code = np.zeros(len(tag), np.int64)
    for b, at in zip(bins, low):
        code = code * 4096 + (b - at)
    found, where = np.unique(code, return_inverse=True)
    sums = [np.bincount(where, weights=tag == v, minlength=len(found)).astype(np.int64) for v in (0, 1)]
    out = []
    for at in reversed(low):
        out.append(found % 4096 + at)
        found = found // 4096
    return ([lang] * len(sums[0]), *reversed(out), *sums)


def strong_histogram(docs: DataFrame, model: Model) -> DataFrame:
    """The table of ``tune.strong_histogram``."""
    state = sent(docs, model)

    def work(lang, x, _):
        t = state.value.of(lang)
        total = np.maximum(t.total, 1)
        lo = hi = None
        p = Passes(t, x)
        for j, n1 in enumerate(t.ones):
            floor, ceil = n1 * 1000 // total, (n1 * 1000 + total - 1) // total
            floor[0], ceil[0] = 2000, -1
            rows = p.window(j)
            lo = floor[rows] if lo is None else np.minimum(lo, floor[rows])
            hi = ceil[rows] if hi is None else np.maximum(hi, ceil[rows])
        at = x.inside & (lo < 2000)
        if at.any():
            yield binned(lang, [lo[at], hi[at]], x.tag[at])

    rows = over(docs, "lang string, lo_bin long, hi_bin long, n0 long, n1 long", work)
    return rows.groupBy("lang", "lo_bin", "hi_bin").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))


def weak_histogram(docs: DataFrame, model: Model, simple: bool = False) -> DataFrame:
    """The table of ``tune.weak_histogram``; ``simple``: of all gaps, by simple bigrams."""
    state = sent(docs, model)

    def work(lang, x, _):
        t = state.value.of(lang)
        if t.limits is None and not simple:
            return
        p = Passes(t, x)
        tag1 = np.full(x.n, NONE, np.int8) if simple else p.strong()
        none = np.full(x.n, NONE, np.int8)
        w = p.score(none, none)[0] if simple else p.score(np.roll(tag1, 1), np.roll(tag1, -1))[0]
        at = x.inside & (tag1 == NONE)
        bins = np.where(np.isnan(w[at]), -1, np.floor(np.nan_to_num(w[at]) * 1000)).astype(np.int64)
        if at.any():
            out = binned(lang, [bins], x.tag[at])
            yield (out[0], [None if b < 0 else b for b in out[1].tolist()], *out[2:])

    rows = over(docs, "lang string, bin int, n0 long, n1 long", work)
    return rows.groupBy("lang", "bin").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))


def words(docs: DataFrame, model: Model, settings: dict[str, dict]) -> DataFrame:
    """The measures of ``metrics.prf`` for each setting: options of ``ModelSpec``, ``column`` (tag2 or tag3), or ``earlier``: a cut
    per mille or cuts by language, with ``tags``; or ``floor``."""
    state = sent(docs, model)

    def work(lang, x, _):
        t = state.value.of(lang)
        p = Passes(t, x)
        for name, spec in settings.items():
            if "floor" in spec:
                tags = np.zeros(x.n, np.int8)
                tags[x.start] = 1
            elif "earlier" in spec:
                cut = spec["earlier"]
                tags = p.earlier(cut.get(lang, 500) if isinstance(cut, dict) else cut, spec.get("tags", False))
                tags = p.repair(tags) if spec.get("column", "tag3") == "tag3" else tags
            elif t.limits is None:
                continue
            else:
                tags = p.tags(spec)[spec.get("column", "tag3")]
            yield ([lang], [name], *[[n] for n in word_counts(x, tags)])

    rows = over(docs, "lang string, setting string, gold long, pred long, hits long", work)
    rows = rows.groupBy("lang", "setting").agg(*[F.sum(c).alias(c) for c in ("gold", "pred", "hits")])
    return rows.withColumn("r", share("hits", "gold")).withColumn("p", share("hits", "pred")).withColumn("f", share(F.col("hits") * 2, F.col("gold") + F.col("pred")))


def counted(docs: DataFrame, model: Model, columns: tuple[str, ...], spec: dict | None = None) -> DataFrame:
    """Gaps (no edges) of ``pipeline.confidence(pipeline.tag(..))`` by ``lang`` and ``columns``, and ``n``, how many they are.

    Columns: tag, tag1, tag2, tag3, decided_by, source, left, right, modified, conflict, bin (of the margin, 50 per mille each).
    """
    state, spec = sent(docs, model), spec or {}
    kinds = {"decided_by": "string", "source": "string", "modified": "boolean", "conflict": "boolean"}

    def work(lang, x, _):
        t = state.value.of(lang)
        if t.limits is None:
            return
        p = Passes(t, x)
        got = p.tags(spec) | {"tag": x.tag}
        if "conflict" in columns:
            halves = [(n1 * 2 > t.total, n1 * 2 < t.total) for n1 in t.ones]
            for_, against = (np.any([h[k][p.window(j)] for j, h in enumerate(halves)], axis=0) for k in (0, 1))
            got["conflict"] = for_ & against
        if "bin" in columns:
            margin = np.abs(got["w"] - 0.5) * 2.0
            got["bin"] = np.where(np.isnan(margin), -1, np.floor(np.nan_to_num(margin) * 1000 / 50))
        got["decided_by"] = got["by"]
        at = np.flatnonzero(x.inside)
        if not len(at):
            return
        code = np.zeros(len(at), np.int64)
        for c in columns:
            code = code * 64 + got[c][at].astype(np.int64) + 1
        found, n = np.unique(code, return_counts=True)
        out = []
        for c in reversed(columns):
            v, found = found % 64 - 1, found // 64
            out.append({"decided_by": PASSES, "source": SOURCES}[c][v].tolist() if c in ("decided_by", "source") else v > 0 if c in kinds else [None if i < 0 else i for i in v.tolist()])
        yield ([lang] * len(n), *reversed(out), n)

    schema = ", ".join(["lang string", *[f"{c} {kinds.get(c, 'int')}" for c in columns], "n long"])
    return over(docs, schema, work).groupBy("lang", *columns).agg(F.sum("n").alias("n"))


def strong_counts(docs: DataFrame, model: Model, windows: int = 3) -> DataFrame:
    """``lang, tag, tag1, n`` of the gaps after the strong pass."""
    state = sent(docs, model)

    def work(lang, x, _):
        t = state.value.of(lang)
        if t.limits is None or not x.inside.any():
            return
        n = np.bincount(((Passes(t, x).strong(windows).astype(np.int64) + 1) * 2 + x.tag)[x.inside], minlength=6)
        at = np.flatnonzero(n)
        yield ([lang] * len(at), at % 2, [None if v < 2 else v // 2 - 1 for v in at.tolist()], n[at])

    rows = over(docs, "lang string, tag int, tag1 int, n long", work)
    return rows.groupBy("lang", "tag", "tag1").agg(F.sum("n").alias("n"))


def cross_counts(docs: DataFrame, model: Model) -> DataFrame:
    """``model_lang, text_lang, positions, decided, errors`` of every language's strong pass on every language."""
    state = sent(docs, model)

    def work(lang, x, _):
        for name, t in state.value.langs.items():
            if t.limits is not None and x.inside.any():
                tag1, tag = Passes(t, x).strong()[x.inside], x.tag[x.inside]
                fixed = tag1 >= 0
                yield ([name], [lang], [len(tag)], [int(fixed.sum())], [int((fixed & (tag1 != tag)).sum())])

    rows = over(docs, "model_lang string, text_lang string, positions long, decided long, errors long", work)
    return rows.groupBy("model_lang", "text_lang").agg(*[F.sum(c).alias(c) for c in ("positions", "decided", "errors")])


def rebuild(docs: DataFrame, model: Model, trust: str = "none") -> DataFrame:
    """``lang, doc_id, sent_id, segmented, n_words`` of every line; ``trust='keep'`` keeps the boundaries that are there."""
    state = sent(docs, model)
    numbered = "sent_id" in docs.columns

    def work(lang, x, column):
        t = state.value.of(lang)
        if t.limits is None:
            return
        tags = Passes(t, x).tags({})["tag3"]
        tags = np.maximum(tags, x.tag) if trust == "keep" else tags
        # A character, in front of it a blank or, at a line's start, a line end.
        gap = np.zeros(x.n, np.uint32)
        gap[(tags == 1) & x.there] = 32
        gap[x.start] = 10
        both = np.stack([gap[x.place], x.cp[x.place]], 1).ravel()
        both = both[np.repeat(gap[x.place] > 0, 2) | (np.arange(len(both)) % 2 == 1)]
        texts = both.astype("<u4").tobytes().decode("utf-32-le", "surrogatepass").split("\n")[1:]
        n = np.add.reduceat((tags[x.place] == 1).astype(np.int64), np.searchsorted(x.place, x.start))
        text, line = x.owners()
        line = line + column("sent_id").to_numpy(zero_copy_only=False)[text] if numbered else line
        yield ([lang] * len(texts), column("doc_id").take(pa.array(text)), line, texts, n)

    kind = docs.schema["doc_id"].dataType.simpleString()
    return over(docs, f"lang string, doc_id {kind}, sent_id int, segmented string, n_words long", work)
