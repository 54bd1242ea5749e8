"""Benchmark decontamination by latent semantic retrieval.

1. Document frequencies of the benchmark's words over all documents (one pass, counts summed by word).
2. TF-IDF rows of a block's passages and their randomised SVD: a random test matrix, power steps and the projected Gram matrix;
   sizes depend on the block alone.
3. A passage is cut into parts of at most ``window`` words.  Documents are read in windows of 8, 16, 32, ... words that
   overlap by half, for each part the least that always holds it whole.  A window's TF-IDF weights, folded into the latent
   space, are multiplied with the parts of its width.  The limit of a part is the product that the lightest words
   with which verification could accept it would give, so retrieval loses nothing that lies in one window.
4. A candidate is verified on its words: longest common subsequence with the passage over the window and its margins.
   A share of ``lcs_cut`` is a leak; a share of ``paraphrase_cut`` is one if the passage's answer (its last words) is
   found there in order too.

The benchmark is a stated query set: its passages go to tasks in blocks of about ``block_items`` or ``rank``, the less, one
pass of the documents for each block.  A block's space has as many dimensions as passages, so each keeps its whole norm.  Nothing that grows with the documents is broadcast, sorted or shuffled.

Defined results: null text has no words and is kept; null or wordless benchmark items match nothing; repeated rows are
tested each; other columns stay as they are; an empty table on either side gives no leaks.
"""

from __future__ import annotations

import functools
import operator
from itertools import repeat

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.llm.common import batches, table, tidy


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def document_frequencies(docs: DataFrame, vocabulary: list[bytes], text_col: str) -> tuple[np.ndarray, int]:
    """Documents that hold each word, and documents with any word."""
    known = {w: i for i, w in enumerate(vocabulary)}

    def run(it):
        df, n = np.zeros(len(known), np.int64), 0
        names = known.keys()
        for batch in it:
            for b in batches(batch):
                for t in b.column(0):
                    found = set(words_of(t.as_py()))
                    n += bool(found)
                    df[[known[w] for w in names & found]] += 1
        at = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1)), pa.array(np.append(df[at], n))], names=["w", "n"])

    rows = docs.select(text_col).mapInArrow(tidy(run), "w long, n long").groupBy("w").agg(F.sum("n").alias("n")).collect()
    df = np.zeros(len(known))
    total = 0
    for r in rows:
        if r.w < 0:
            total = r.n
        else:
            df[r.w] = r.n
    return df, total


def randomised_svd(items: DataFrame | list[tuple], width: int, rank: int, seed: int = 3, power_steps: int = 2) -> np.ndarray:
    """Leading right singular vectors (width x rank) of the sparse rows ``(ids array<long>, weights array<double>)``.

    Each step sums A'(A Q): of a list here, of a frame over row blocks, of which only width x rank blocks leave a task, added by word.
    """
    rng = np.random.default_rng(seed)
    q = np.linalg.qr(rng.normal(size=(width, min(width, rank))))[0]

    def add(out, q, rows):
        for ids, weights in rows:
            out[ids] += np.outer(weights, weights @ q[ids])

    def gram(q):
        if isinstance(items, list):
            y = np.zeros_like(q)
            add(y, q, items)
            return y
        sent = items.sparkSession.sparkContext.broadcast(q)

        def run(it):
            out = np.zeros_like(sent.value)
            for pdf in it:
                add(out, sent.value, zip(pdf["ids"], pdf["weights"]))
            at = np.flatnonzero(out.any(axis=1))
            if len(at):
                yield pd.DataFrame({"w": at, "v": list(out[at])})

        sums = [F.sum(F.col("v")[i]).alias(f"s{i}") for i in range(q.shape[1])]
        rows = items.select("ids", "weights").mapInPandas(run, "w long, v array<double>").groupBy("w").agg(F.array(*sums).alias("v")).collect()
        y = np.zeros_like(q)
        for r in rows:
            y[r.w] = r.v
        return y

    for _ in range(power_steps):
        q = np.linalg.qr(gram(q))[0]
    small = q.T @ gram(q)
    values, vectors = np.linalg.eigh((small + small.T) / 2)
    keep = values > max(values.max(), 0) * 1e-9
    return q @ vectors[:, keep][:, ::-1]


def common_subsequence(a: list, b: list) -> int:
    """Length of the longest common subsequence, one bit a position of ``a``."""
    at: dict = {}
    for i, w in enumerate(a):
        at[w] = at.get(w, 0) | (1 << i)
    full = (1 << len(a)) - 1
    row = full
    for w in b:
        hit = at.get(w)
        if hit:
            u = row & hit
            row = ((row + u) | (row - u)) & full
    return len(a) - row.bit_count()


def cut(words: list, most: int) -> list[list]:
    """Consecutive parts of like length, at most ``most`` words each."""
    n = -(-len(words) // most)
    at = [i * len(words) // n for i in range(n + 1)]
    return [words[a:b] for a, b in zip(at, at[1:])]


class Index:
    """Passages of one block: words, parts by window width, idf, and the latent likeness of each word to each part."""

    def __init__(self, ids: list, texts: list[list[bytes]], parts: list[tuple[int, list[bytes]]], vocabulary: list[bytes], idf: np.ndarray, default: float, basis: np.ndarray, lcs_cut: float, paraphrase_cut: float, answer: int):
        self.ids, self.texts = ids, texts
        self.known = {w: i for i, w in enumerate(vocabulary)}
        self.squares = np.append(idf**2, default**2)
        widths = np.array([2 << max(2, (len(t) - 1).bit_length()) for _, t in parts])
        order = np.argsort(widths, kind="stable")
        parts, widths = [parts[i] for i in order], widths[order]
        # Distinct words that any accepted region shares with a passage.
        self.sets = [frozenset(t) for t in texts]
        self.shared = [int(np.ceil(min(lcs_cut, paraphrase_cut) * len(t) - 1e-9)) - len(t) + len(s) for t, s in zip(texts, self.sets)]
        self.items = np.array([i for i, _ in parts])
        # The words of each passage as bits.
        self.masks = [sum(1 << self.known[w] for w in found) for found in self.sets]
        latent = basis * idf[:, None]
        q = np.array([latent[[self.known[w] for w in t]].sum(axis=0) for _, t in parts])
        full = np.array([np.sqrt(np.square(np.bincount([self.known[w] for w in t], minlength=len(idf)) * idf).sum()) for _, t in parts])
        least = [self.least(np.array([idf[self.known[w]] ** 2 for w in t]), len(t) == len(texts[i]), lcs_cut, paraphrase_cut, answer) for i, t in parts]
        self.limits = 0.999 * np.array(least) / np.maximum(full, 1e-12)
        like = (latent @ (q / np.maximum(full, 1e-12)[:, None]).T).astype(np.float32)
        self.classes = [(int(w), slice(*np.searchsorted(widths, [w, w + 1]).tolist())) for w in np.unique(widths)]
        self.like = {w: np.ascontiguousarray(like[:, cols]) for w, cols in self.classes}

    @staticmethod
    def least(weights: np.ndarray, whole: bool, lcs_cut: float, paraphrase_cut: float, answer: int) -> float:
        """Least weight of the words a part must share; of a passage in several parts, one has the average share."""
        need = lambda share: int(np.ceil(share * len(weights) - 1e-9))
        light = np.sort(weights)
        if not whole:
            return light[: need(min(lcs_cut, paraphrase_cut))].sum()
        head, tail = np.sort(weights[:-answer]), weights[-answer:]
        return min(light[: need(lcs_cut)].sum(), tail.sum() + head[: max(0, need(paraphrase_cut) - len(tail))].sum())

    def windows(self, at: np.ndarray, ids: np.ndarray, n: int, width: int) -> np.ndarray:
        """Sums of the words' likeness over windows of ``width`` at every half width; ``at`` are the known words' places."""
        half, like = width // 2, self.like[width]
        sums = np.zeros((-(-n // half) + 1, like.shape[1]), np.float32)
        # Places rise, so a block begins where its number changes.
        blocks = at // half
        first = np.flatnonzero(np.diff(blocks, prepend=-1))
        sums[blocks[first]] = np.add.reduceat(like.take(ids, axis=0), first, axis=0)
        return sums[:-1] + sums[1:]

    def blocks(self, places: np.ndarray, ids: np.ndarray, n: int, half: int) -> list[int]:
        """Known words of every ``half`` words, as bits; some blocks at a time."""
        size, some, out = len(self.known), max(1, (1 << 22) // max(1, len(self.known))), []
        for k in range(0, n // half + 1, some):
            at = places[slice(*np.searchsorted(places, (k * half, (k + some) * half)).tolist())]
            seen = np.zeros((min(some, n // half + 1 - k), size), bool)
            seen[at // half - k, ids[at]] = True
            packed = np.packbits(seen, axis=1, bitorder="little")
            data, each = packed.tobytes(), packed.shape[1]
            out += [int.from_bytes(data[i : i + each], "little") for i in range(0, len(data), each)]
        return out

    def leaks(self, words: list[bytes], lcs_cut: float, paraphrase_cut: float, answer: int) -> list[tuple]:
        """``(item_id, lcs, item_words, cosine, start)`` of every leaked passage, its best window."""
        n, other = len(words), len(self.known)
        ids = np.fromiter(map(self.known.get, words, repeat(other)), np.int64, n)
        places = np.flatnonzero(ids < other)
        mass = np.concatenate(([0], np.cumsum(self.squares[ids])))
        best: dict = {}
        for width, cols in self.classes:
            half = width // 2
            step = half * 2048
            limits = self.limits[cols]
            blocks: list[int] = []
            # Long texts by stretches; the last window of one reaches into the next.
            for lo in range(0, n, step):
                hi = min(n, lo + step + half)
                at = places[np.searchsorted(places, lo) : np.searchsorted(places, hi)]
                if not len(at):
                    continue
                sums = self.windows(at - lo, ids[at], hi - lo, width)
                starts = lo + half * np.arange(len(sums))
                size = np.sqrt(mass[np.minimum(n, starts + width)] - mass[starts])
                last, around = None, {}
                rows, parts = np.nonzero(sums >= limits)
                if len(rows) and not blocks:
                    blocks = self.blocks(places, ids, n, half)
                for r, j, i in zip(rows.tolist(), parts.tolist(), self.items[cols][parts].tolist()):
                    item = self.texts[i]
                    if r != last:
                        last, around, a = r, {}, int(starts[r])
                    # Blocks that hold the window and the passage's length on either side.
                    reach = -(-len(item) // half)
                    if reach not in around:
                        around[reach] = functools.reduce(operator.or_, blocks[max(0, a // half - reach) : a // half + 2 + reach], 0)
                    if (self.masks[i] & around[reach]).bit_count() < self.shared[i]:
                        continue
                    near = words[max(0, a - len(item)) : a + width + len(item)]
                    lcs = common_subsequence(item, near)
                    share = lcs / len(item)
                    if share < lcs_cut:
                        tail = item[-answer:]
                        if share < paraphrase_cut or common_subsequence(tail, near) < len(tail):
                            continue
                    if i not in best or lcs > best[i][0]:
                        best[i] = (lcs, float(sums[r, j] / max(size[r], 1e-12)), a)
        return [(self.ids[i], v[0], len(self.texts[i]), v[1], v[2]) for i, v in sorted(best.items())]


def indexes(docs: DataFrame, benchmark: DataFrame, text_col: str, item_col: str, item_text_col: str, rank: int, block_items: int, window: int, **cuts):
    """An ``Index`` for each block of benchmark items."""
    spark = docs.sparkSession
    items = benchmark.select(F.col(item_col).alias("i"), F.col(item_text_col).alias("t"))
    # Fewer dimensions than passages would take norm, and so cosine, even from verbatim copies.
    n_blocks = -(-items.count() // min(block_items, rank))
    for k in range(n_blocks):
        part = items.where(F.pmod(F.xxhash64("i", "t"), F.lit(n_blocks)) == k) if n_blocks > 1 else items
        rows = [(r.i, words_of(r.t)) for r in part.collect()]
        rows = [(i, t) for i, t in rows if t]
        # All parts of a passage lie in one index, so a leak is found once.
        groups, size = [], 0
        for i, t in rows:
            n = -(-len(t) // window)
            if not groups or size + n > 2 * rank:
                groups.append([])
                size = 0
            groups[-1].append((i, t))
            size += n
        for group in groups:
            yield index_of(docs, group, text_col, window, cuts)


def index_of(docs: DataFrame, rows: list[tuple], text_col: str, window: int, cuts: dict) -> Index:
    vocabulary = sorted({w for _, t in rows for w in t})
    at = {w: i for i, w in enumerate(vocabulary)}
    df, total = document_frequencies(docs, vocabulary, text_col)
    idf = np.log((1 + total) / (1 + df)) + 1e-3
    # A word outside the vocabulary weighs as an average benchmark word does.
    default = float(np.mean([idf[at[w]] for _, t in rows for w in t]))
    parts = [(i, part) for i, (_, t) in enumerate(rows) for part in cut(t, window)]
    sparse = []
    for _, t in parts:
        ids, tf = np.unique([at[w] for w in t], return_counts=True)
        sparse.append((ids, tf * idf[ids]))
    # A block is bounded, so its rows need no tasks.
    basis = randomised_svd(sparse, len(vocabulary), len(parts))
    return Index([i for i, _ in rows], [t for _, t in rows], parts, vocabulary, idf, default, basis, **cuts)


OPTIONS = dict(window=32, lcs_cut=0.6, paraphrase_cut=0.45, answer=5)


def find_leaks(
    docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text",
    rank: int = 256, block_items: int = 2000, **options,
) -> DataFrame:
    """``doc_id, item_id, lcs, item_words, cosine, start`` of every leaked passage of every document."""
    opts = OPTIONS | options
    window = opts.pop("window")
    kind, item_kind = docs.schema[id_col].dataType.simpleString(), benchmark.schema[item_col].dataType.simpleString()
    schema = f"doc_id {kind}, item_id {item_kind}, lcs long, item_words long, cosine double, start long"
    out = docs.sparkSession.createDataFrame([], schema)
    for index in indexes(docs, benchmark, text_col, item_col, item_text_col, rank, block_items, window, **opts):
        sent = docs.sparkSession.sparkContext.broadcast(index)

        def run(it, sent=sent):
            for batch in it:
                for b in batches(batch):
                    rows = [(d, *hit) for d, t in zip(b.column(0).to_pylist(), b.column(1)) for hit in sent.value.leaks(words_of(t.as_py()), **opts)]
                    if rows:
                        yield pa.RecordBatch.from_pandas(pd.DataFrame(rows, columns=["doc_id", "item_id", "lcs", "item_words", "cosine", "start"]), preserve_index=False)

        out = out.unionByName(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(tidy(run), schema))
    return out


def drop_leaked(
    docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", rank: int = 256, block_items: int = 2000, **options
) -> DataFrame:
    """``docs`` without the rows that hold a leaked passage; filtered where they are read, so nothing is shuffled."""
    opts, schema = OPTIONS | options, docs.schema
    window = opts.pop("window")
    for index in indexes(docs, benchmark, text_col, item_col, item_text_col, rank, block_items, window, **opts):
        sent, at = docs.sparkSession.sparkContext.broadcast(index), docs.columns.index(text_col)

        def run(it, sent=sent, at=at):
            for batch in it:
                for b in batches(batch):
                    yield b.filter(pa.array([not sent.value.leaks(words_of(t.as_py()), **opts) for t in b.column(at)], pa.bool_()))

        docs = docs.mapInArrow(tidy(run), schema)
    return docs


def op9_lsa_leaks(spark, sf_dir):
    return find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
