"""Katz backoff language model: Good-Turing discounted bigram and unigram counts, exactly normalised backoff weights.

Tables are partitioned by word and by context, and everything between tasks travels in packed blocks:

1. Documents are tokenised once, in chunks of bounded size.  A chunk leaves its distinct words with their training counts
   and its documents as local word numbers.
2. Words are summed by word partition and numbered by falling training count.  The count of a number is then a step
   function with at most about ``sqrt(2 N)`` steps; it and each partition's sizes by count are all that every task holds.
3. Each chunk sends its distinct bigrams, as number pairs with training counts, to the partitions of the count table:
   by context, and for the few contexts that hold more than a quarter partition of the corpus by the pair, so no context
   lands in one task whole.
4. A partition adds the counts up, leaves its counts of counts and, for every chunk that asked, the
   counts of the chunk's bigrams and what backoff needs of each context.  Sums of spread contexts are added on the driver
   (their number is bounded by the partitions').
5. Each chunk evaluates its tokens: a seen bigram by its discounted share, an unseen one by the context's backoff weight
   times the word's unigram probability, which backs off in turn to the class of unknown words.

The outcomes are the training words, the end of text and one class of all unknown words; probabilities in every context
sum to one.  A context whose counts leave no discounted mass gives up half a count, so no token has probability zero.

Defined results: null text is empty (its end is still a token); a null ``doc_id`` is carried through and trains; repeated
rows count each; an empty table gives no rows; without training text every word is unknown.
"""

from __future__ import annotations

import math
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.llm.common import Scratch, batches, slots, small, table

K = 5
BOS = (1 << 32) - 1


def held_out(doc_id, folds: int = 5, fold: int = 1) -> bool:
    return doc_id is not None and zlib.crc32(str(doc_id).encode()) % folds == fold


def squeeze(a: np.ndarray) -> bytes:
    """Packed numbers, their first bytes before all second ones and so on: high bytes are mostly equal."""
    planes = np.ascontiguousarray(a).view(np.uint8).reshape(-1, a.dtype.itemsize).T
    return zlib.compress(planes.tobytes(), 1)


def opened(b: bytes, kind: str) -> np.ndarray:
    planes = np.frombuffer(zlib.decompress(b), np.uint8).reshape(np.dtype(kind).itemsize, -1)
    return np.ascontiguousarray(planes.T).view(kind).ravel()


def good_turing(n: np.ndarray) -> np.ndarray:
    """Discount of counts 0..K (1 where none); ``n[r]`` is the number of events seen r times, up to K + 1.

    Counts above the largest k for which every discount lies strictly between 0 and 1 stay as they are.
    """
    d = np.ones(K + 1)
    for k in range(K, 0, -1):
        if np.any(n[1 : k + 2] <= 0):
            continue
        cut = (k + 1) * n[k + 1] / n[1]
        if cut >= 1:
            continue
        r = np.arange(1, k + 1)
        found = ((r + 1) * n[2 : k + 2] / (r * n[1 : k + 1]) - cut) / (1 - cut)
        if np.all((found > 0) & (found < 1)):
            d[1 : k + 1] = found
            return d
    return d


def discounted(c: np.ndarray, d: np.ndarray) -> np.ndarray:
    """Counts after discounting."""
    return c * d[np.minimum(c, K).astype(np.int64)] * (c <= K) + c * (c > K)


class Unigrams:
    """Counts and probabilities of word numbers, from ``steps`` of (count, how many words) by falling count."""

    def __init__(self, steps: list[tuple[int, int]]):
        steps = sorted((s for s in steps if s[0] > 0), reverse=True)
        self.counts = np.array([c for c, _ in steps] + [0], dtype=np.int64)
        self.ends = np.cumsum([n for _, n in steps], dtype=np.int64) if steps else np.zeros(0, np.int64)
        self.vocabulary = int(self.ends[-1]) if steps else 0
        self.total = sum(c * n for c, n in steps)
        by = dict(steps)
        d = good_turing(np.array([0] + [by.get(r, 0) for r in range(1, K + 2)], dtype=float))
        c = self.counts.astype(float)
        taken = discounted(c, d)
        left = self.total - sum(t * n for t, (_, n) in zip(taken, steps))
        self.whole = self.total + (0.5 if left <= 1e-9 else 0.0)
        self.probability = taken / max(self.whole, 1e-12)
        self.probability[-1] = (left if left > 1e-9 else 0.5) / self.whole

    def at(self, ids: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.ends, ids, side="right")

    def count(self, ids: np.ndarray) -> np.ndarray:
        return self.counts[self.at(ids)]

    def p(self, ids: np.ndarray) -> np.ndarray:
        return self.probability[self.at(ids)]


BLOCK = "kind string, p long, chunk long, a binary, b binary, c binary"
NAMES = ["kind", "p", "chunk", "a", "b", "c"]


def chunks(docs: DataFrame, id_col: str, text_col: str, chunk_tokens: int, word_parts: int, folds: int, fold: int) -> DataFrame:
    """Blocks of kind ``w`` (a chunk's distinct words of one word partition, sorted, with training counts) and one row of
    kind ``d`` a chunk: its documents as local word numbers, most frequent first, and the place of each among the ``w``.
    """
    kind = docs.schema[id_col].dataType.simpleString()

    def run(it):
        from pyspark import TaskContext

        number = TaskContext.get().partitionId() << 20
        id_type = pa.int64()
        lists = (pa.bool_(), pa.int64())

        def close():
            words = np.array(list(local), dtype=object)
            stream = np.concatenate(parts)
            train = np.repeat(~np.array(held, dtype=bool), lens)
            times, used = np.bincount(stream, minlength=len(words)), np.bincount(stream[train], minlength=len(words))
            rank = np.argsort(-times, kind="stable")
            local_of = np.empty(len(words), np.uint32)
            local_of[rank] = np.arange(len(words))
            where = np.fromiter((zlib.crc32(w) % word_parts for w in words), dtype=np.int64, count=len(words))
            order = sorted(range(len(words)), key=lambda i: (where[i], words[i]))
            edges = np.searchsorted(where[order], np.arange(word_parts + 1))
            rows = []
            for p in range(word_parts):
                mine = order[edges[p] : edges[p + 1]]
                if mine:
                    rows.append(("w", p, number, zlib.compress(b"\n".join(words[mine]), 1), squeeze(used[mine].astype("<u4")), None, None, None, None))
            place = np.empty(len(words), np.uint32)
            place[local_of[order]] = np.arange(len(words))
            rows.append(("d", -1, number, squeeze(local_of[stream]), squeeze(place), None, ids, held, lens))
            cols = list(zip(*rows))
            types = [pa.string(), pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.binary(), pa.list_(id_type), *(pa.list_(t) for t in lists)]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], names=[*NAMES, "ids", "held", "lens"])

        local, parts, ids, held, lens, size = {}, [], [], [], [], 0
        for batch in it:
            id_type = batch.schema.field(0).type
            for b in batches(batch):
                for doc, t in zip(b.column(0).to_pylist(), b.column(1)):
                    words = (t.as_py() or "").encode("utf-8", "surrogatepass").lower().split()
                    words.append(b"")
                    for w in words:
                        if w not in local:
                            local[w] = len(local)
                    parts.append(np.array([local[w] for w in words], dtype=np.uint32))
                    ids.append(doc)
                    held.append(held_out(doc, folds, fold))
                    lens.append(len(words))
                    size += len(words)
                    if size >= chunk_tokens:
                        yield close()
                        number += 1
                        local, parts, ids, held, lens, size = {}, [], [], [], [], 0
        if ids:
            yield close()

    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, f"{BLOCK}, ids array<{kind}>, held array<boolean>, lens array<long>")


def number_words(key, rows: pd.DataFrame) -> pd.DataFrame:
    """One word partition: its sizes by count (``s``), and each chunk's words' places among its words by falling count (``i``)."""
    each = [(r.chunk, zlib.decompress(r.a).split(b"\n"), opened(r.b, "<u4")) for r in rows.itertuples()]
    total: dict[bytes, int] = {}
    for _, words, counts in each:
        for w, n in zip(words, counts.tolist()):
            total[w] = total.get(w, 0) + n
    table = sorted(total, key=lambda w: (-total[w], w))
    place = {w: i for i, w in enumerate(table)}
    counts = np.array([total[w] for w in table], dtype="<i8")
    values, sizes = np.unique(counts, return_counts=True)
    out = [("s", key[0], -1, squeeze(values[::-1]), squeeze(sizes[::-1].astype("<i8")), None)]
    for chunk, words, _ in each:
        out.append(("i", key[0], chunk, squeeze(np.array([place[w] for w in words], dtype="<u4")), None, None))
    return pd.DataFrame(out, columns=NAMES)


class Numbering:
    """Numbers of all words by falling count, then word partition, then place: from the partitions' sizes by count."""

    def __init__(self, sizes: dict[int, tuple[np.ndarray, np.ndarray]]):
        every = sorted(((-int(c), p, int(n)) for p, (values, ns) in sizes.items() for c, n in zip(values, ns)))
        self.starts: dict[int, tuple[list, list]] = {p: ([], []) for p in sizes}
        seen, at = {p: 0 for p in sizes}, 0
        steps: dict[int, int] = {}
        for c, p, n in every:
            self.starts[p][0].append(seen[p])
            self.starts[p][1].append(at)
            seen[p] += n
            at += n
            steps[-c] = steps.get(-c, 0) + n
        self.starts = {p: (np.array(a, np.int64), np.array(b, np.int64)) for p, (a, b) in self.starts.items()}
        self.size, self.steps = at, list(steps.items())

    def of(self, p: int, places: np.ndarray) -> np.ndarray:
        first, number = self.starts[p]
        k = np.searchsorted(first, places, side="right") - 1
        return number[k] + places - first[k]


def renumbered(row, answers: pd.DataFrame, numbering: Numbering) -> np.ndarray:
    """A chunk's tokens as word numbers, from its partitions' answers."""
    mine = answers[answers["kind"] == "i"].sort_values("p")
    ids = np.concatenate([numbering.of(r.p, opened(r.a, "<u4").astype(np.int64)) for r in mine.itertuples()])
    return ids[opened(row.b, "<u4")][opened(row.a, "<u4")].astype(np.uint32)


def bigrams(stream: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """Context and word of every token as one number; the first token's context is the start of text."""
    before = np.empty(len(stream), np.uint64)
    before[1:] = stream[:-1]
    before[np.concatenate(([0], np.cumsum(lens)[:-1]))] = BOS
    return (before << np.uint64(32)) | stream.astype(np.uint64)


def home(codes: np.ndarray, hot: np.ndarray, parts: int) -> np.ndarray:
    """Partition of each bigram: by its context, or by the pair if the context is hot."""
    context = codes >> np.uint64(32)
    key = np.where(np.isin(context, hot), codes, context)
    mixed = key * np.uint64(0x9E3779B97F4A7C15)
    return ((mixed >> np.uint64(33)) % np.uint64(parts)).astype(np.int64)


def dealt(codes: np.ndarray, hot: np.ndarray, parts: int):
    """``(partition, positions)`` of sorted distinct codes, positions in code order."""
    where = home(codes, hot, parts)
    order = np.argsort(where, kind="stable")
    edges = np.searchsorted(where[order], np.arange(parts + 1))
    return [(p, order[edges[p] : edges[p + 1]]) for p in range(parts) if edges[p + 1] > edges[p]]


def context_sums(codes: np.ndarray, counts: np.ndarray, uni: Unigrams) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct contexts of sorted codes, their numbers of words seen 1..K times and the unigram mass of their seen words."""
    seen = counts > 0
    codes, counts = codes[seen], counts[seen]
    contexts, at = np.unique(codes >> np.uint64(32), return_inverse=True)
    small = np.zeros((len(contexts), K), np.int64)
    for r in range(1, K + 1):
        small[:, r - 1] = np.bincount(at[counts == r], minlength=len(contexts))
    mass = np.bincount(at, weights=uni.p((codes & np.uint64(0xFFFFFFFF)).astype(np.int64)), minlength=len(contexts))
    return contexts, small, mass


def known_contexts(codes, counts, contexts, small, mass):
    """For the sorted codes of a chunk: which of its contexts have an unseen word, and small counts and mass of all of them."""
    mine, of = np.unique(codes >> np.uint64(32), return_inverse=True)
    if not len(contexts):
        return np.unique(of[counts == 0]), np.zeros((len(mine), K), np.int64), np.zeros(len(mine))
    where = np.minimum(np.searchsorted(contexts, mine), len(contexts) - 1)
    there = contexts[where] == mine
    return np.unique(of[counts == 0]), np.where(there[:, None], small[where], 0), np.where(there, mass[where], 0.0)


def small_or_fail(df: DataFrame, most: int) -> list:
    """Rows of per-partition size tables, whose number is the partitions'; an error beyond ``most``."""
    rows = small(df, most)
    if rows is None:
        raise ValueError("too many partitions to number words")
    return rows


def backoff(total: np.ndarray, small: np.ndarray, mass: np.ndarray, d: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Denominator and backoff weight of contexts: the freed mass over the unigram mass of unseen words."""
    left = (small * np.arange(1, K + 1) * (1 - d[1:])).sum(axis=1)
    none = left <= 1e-9
    whole = total + 0.5 * none
    left = np.where(none, 0.5, left) / np.maximum(whole, 1e-12)
    return whole, left / np.maximum(1 - mass, 1e-12)


def score_texts(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", folds: int = 5, fold: int = 1, chunk_tokens: int = 2_000_000, partition_tokens: int = 3_000_000,
    most_steps: int = 100_000,
) -> DataFrame:
    """``doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score`` of every row.

    Rows of ``fold`` (of ``folds``, by the checksum of the id) are held out; the model learns from all others.
    """
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession, "katz")
    kind = docs.schema[id_col].dataType.simpleString()
    result = f"doc_id {kind}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    first = scratch.save(chunks(docs, id_col, text_col, chunk_tokens, slots(spark), folds, fold), by="kind")
    heads = first.where("kind = 'd'").select("chunk", "a", "b", "ids", "held", "lens")
    words = scratch.save(first.where("kind = 'w'").select(*NAMES).groupBy("p").applyInPandas(number_words, BLOCK), by="kind")
    sizes = {r.p: (opened(r.a, "<i8"), opened(r.b, "<i8")) for r in small_or_fail(words.where("kind = 's'").select("p", "a", "b"), most_steps)}
    numbering = Numbering(sizes)
    if numbering.size >= BOS:
        raise ValueError("more words than 32-bit numbers")
    uni = Unigrams(numbering.steps)
    parts = max(4, -(-uni.total // partition_tokens))
    hot = np.append(np.flatnonzero(uni.count(np.arange(min(uni.vocabulary, 8 * parts))) * 4 * parts > uni.total), BOS).astype(np.uint64)
    sent = spark.sparkContext.broadcast((uni, hot, numbering))
    places = words.where("kind = 'i'").select(*NAMES)

    def send(key, docs_rows: pd.DataFrame, answers: pd.DataFrame) -> pd.DataFrame:
        uni, hot, numbering = sent.value
        out = []
        for row in docs_rows.itertuples():
            lens = np.asarray(row.lens, dtype=np.int64)
            train = np.repeat(~np.asarray(row.held, dtype=bool), lens)
            distinct, at = np.unique(bigrams(renumbered(row, answers, numbering), lens), return_inverse=True)
            counts = np.bincount(at[train], minlength=len(distinct)).astype("<u4")
            for p, where in dealt(distinct, hot, parts):
                out.append(("b", p, key[0], squeeze(np.diff(distinct[where], prepend=np.uint64(0))), squeeze(counts[where]), None))
        return pd.DataFrame(out, columns=NAMES)

    asked = heads.groupBy("chunk").cogroup(places.groupBy("chunk")).applyInPandas(send, BLOCK)

    def add(key, rows: pd.DataFrame) -> pd.DataFrame:
        uni, hot, _ = sent.value
        each = [(r.chunk, np.cumsum(opened(r.a, "<u8"), dtype=np.uint64), opened(r.b, "<u4")) for r in rows.sort_values("chunk").itertuples()]
        codes, at = np.unique(np.concatenate([c for _, c, _ in each]), return_inverse=True)
        counts = np.bincount(at, weights=np.concatenate([n for _, _, n in each]), minlength=len(codes)).astype(np.int64)
        contexts, small, mass = context_sums(codes, counts, uni)
        of_counts = np.bincount(np.minimum(counts, K + 2), minlength=K + 3)[: K + 2]
        spread = np.isin(contexts, hot)
        out = [
            ("n", key[0], -1, squeeze(of_counts.astype("<i8")), None, None),
            ("h", key[0], -1, squeeze(contexts[spread]), squeeze(small[spread].astype("<i8")), squeeze(mass[spread])),
        ]
        for chunk, c, _ in each:
            mine = counts[np.searchsorted(codes, c)]
            asks, s, m = known_contexts(c, mine, contexts, small, mass)
            out.append(("r", key[0], chunk, squeeze(mine.astype("<u4")), squeeze(s.astype("<u4")), squeeze(m[asks])))
        return pd.DataFrame(out, columns=NAMES)

    answers = scratch.save(asked.groupBy("p").applyInPandas(add, BLOCK), by="kind")
    of_counts = np.zeros(K + 2)
    for r in answers.where("kind = 'n'").select("a").collect():
        of_counts += opened(r.a, "<i8")
    d = good_turing(of_counts)
    spread: dict[int, tuple] = {}
    for r in answers.where("kind = 'h'").select("a", "b", "c").collect():
        for c, s, m in zip(opened(r.a, "<u8").tolist(), opened(r.b, "<i8").reshape(-1, K), opened(r.c, "<f8")):
            s0, m0 = spread.get(c, (0, 0.0))
            spread[c] = (s0 + s, m0 + m)
    train_docs = first.where("kind = 'd'").select(F.sum(F.size(F.filter("held", lambda h: ~h)))).first()[0] or 0
    state = spark.sparkContext.broadcast((d, spread, int(train_docs)))

    def evaluate(key, docs_rows: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
        (uni, hot, numbering), (d, spread, train_docs) = sent.value, state.value
        out = []
        for row in docs_rows.itertuples():
            stream, lens = renumbered(row, rows, numbering), np.asarray(row.lens, dtype=np.int64)
            distinct, at = np.unique(bigrams(stream, lens), return_inverse=True)
            got = {r.p: r for r in rows[rows["kind"] == "r"].itertuples()}
            log = np.zeros(len(distinct))
            for p, where in dealt(distinct, hot, parts):
                codes, c = distinct[where], opened(got[p].a, "<u4").astype(np.int64)
                contexts, of = np.unique(codes >> np.uint64(32), return_inverse=True)
                small, mass = opened(got[p].b, "<u4").reshape(-1, K).astype(np.int64), np.zeros(len(contexts))
                mass[np.unique(of[c == 0])] = opened(got[p].c, "<f8")
                for i in np.flatnonzero(np.isin(contexts, hot)):
                    small[i], mass[i] = spread.get(int(contexts[i]), (0, 0.0))
                total = np.where(contexts == BOS, train_docs, uni.count(contexts.astype(np.int64)))
                whole, alpha = backoff(total, small, mass, d)
                lower = uni.p((codes & np.uint64(0xFFFFFFFF)).astype(np.int64))
                seen = discounted(c.astype(float), d) / np.maximum(whole[of], 1e-12)
                log[where] = np.log10(np.where(c > 0, seen, np.where(total[of] > 0, alpha[of] * lower, lower)))
            starts = np.concatenate(([0], np.cumsum(lens)[:-1]))
            own = uni.count(stream.astype(np.int64))
            base = np.log10((own + 0.5) / (uni.total + 0.5 * (uni.vocabulary + 1)))
            sums = lambda x, s=starts: np.add.reduceat(x, s)
            out.append(pd.DataFrame({"doc_id": list(row.ids), "held_out": list(row.held), "n_tokens": lens, "n_known": sums((own > 0).astype(np.int64)), "train_tokens": uni.total, "base_score": sums(base), "score": sums(log[at])}))
        return pd.concat(out)

    replies = places.unionByName(answers.where("kind = 'r'").select(*NAMES))
    return heads.groupBy("chunk").cogroup(replies.groupBy("chunk")).applyInPandas(evaluate, result)


def perplexity(log10_score: float, tokens: int) -> float:
    return math.pow(10, -log10_score / max(tokens, 1))


def op2_katz_bigram(spark, sf_dir):
    return score_texts(table(spark, sf_dir, "documents"))
