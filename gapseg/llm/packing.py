"""Packing documents into fixed windows with Karmarkar-Karp multiway differencing.

A task tokenises its documents, cuts each at whole windows and the rest into ``grain``-token pieces, and collects pieces
until a block is full.  Full windows need no packing.  The pieces of a block are dealt to ``ceil(total / window)``
sequences by largest differencing: every piece starts as a partial partition with one loaded bin; the two partial
partitions with the widest spread merge, heavy bins against light ones, until one is left.  If a bin exceeds the window,
the count of sequences rises and the block is dealt again.  Blocks are bounded, so a task's memory is too, and no row is
shuffled.

Token ids are those of the ``tokenizers`` file.  A pre-token is encoded once, with the file's vocabulary as merge ranks,
and remembered; texts outside a set of characters whose class is certain are encoded whole by the library.

Defined results: a null or empty text is one end token; repeated rows are packed each; a null ``doc_id`` is carried
through; an empty table gives no rows.
"""

from __future__ import annotations

import heapq
import json
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.llm.common import batches, table, tidy

# The pre-token pattern of the byte-level vocabulary, written for the characters below.
LETTERS = "A-Za-zªµºÀ-ÖØ-öø-ſ"
OTHER = re.compile(f"[^\\x00-\\x1b\\x20-\\x7f{LETTERS}]|<\\|")
PRETOKEN = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d| ?[{LETTERS}]+| ?[0-9]+| ?[^\\s{LETTERS}0-9]+|\\s+(?!\\S)|\\s+", re.ASCII)

# The printable character that stands for each byte in the vocabulary file.
BYTES = [*range(33, 127), *range(161, 173), *range(174, 256)]
UNBYTE = {chr(b): b for b in BYTES} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in BYTES)}


class Encoder:
    """Token ids as little-endian 32-bit bytes; one instance for each worker and file."""

    made: dict[str, Encoder] = {}

    def __init__(self, path: str, most: int = 400_000):
        import tiktoken
        from tokenizers import Tokenizer

        self.tokenizer, self.cache, self.most = Tokenizer.from_file(path), {}, most
        # The file's vocabulary as merge ranks, for single pre-tokens: ids are the order of merges there.
        ranks = {bytes(UNBYTE[c] for c in w): i for w, i in json.loads(self.tokenizer.to_str())["model"]["vocab"].items() if all(c in UNBYTE for c in w)}
        ranks = {w: i for w, i in ranks.items() if w != b"<|endoftext|>"}
        self.pieces = tiktoken.Encoding("pretokens", pat_str=r"\n|[^\n]+", mergeable_ranks=ranks, special_tokens={})
        self.newline = ranks[b"\n"]

    @classmethod
    def of(cls, path: str) -> Encoder:
        if path not in cls.made:
            cls.made[path] = cls(path)
        return cls.made[path]

    def whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()

    def learn(self, words: list[str]) -> None:
        """Remember pre-tokens.  Those without line ends are encoded as one text, a line each: a line end is a pre-token of its own."""
        plain = [w for w in words if not w.isspace()]
        ids = np.array(self.pieces.encode_ordinary("\n".join(plain)), dtype="<u4")
        parts = np.split(ids, np.flatnonzero(ids == self.newline))
        if plain and len(parts) == len(plain):
            self.cache[plain[0]] = parts[0].tobytes()
            self.cache.update((w, p[1:].tobytes()) for w, p in zip(plain[1:], parts[1:]))
        for w in words:
            if w not in self.cache:
                self.cache[w] = self.whole(w)

    def many(self, texts: list[str]) -> list[bytes]:
        if len(self.cache) > self.most:
            self.cache.clear()
        cache, words, out = self.cache, [], []
        for t in texts:
            words.append(None if OTHER.search(t) else PRETOKEN.findall(t))
        new = list({w for ws in words if ws for w in ws if w not in cache})
        for at in range(0, len(new), 2048):
            self.learn(new[at : at + 2048])
        for t, ws in zip(texts, words):
            out.append(self.whole(t) if ws is None else b"".join(map(cache.__getitem__, ws)))
        return out


def differencing(sizes: list[int], k: int) -> list[list[int]]:
    """Indices of ``sizes`` dealt to ``k`` bins by multiway largest differencing."""
    if k == 1 or not sizes:
        return [list(range(len(sizes)))] + [[] for _ in range(k - 1)]
    heap: list[tuple] = []
    # Only loaded bins are kept, heaviest first; a partition with spare bins has spread = its heaviest bin.
    for i, s in enumerate(sizes):
        heap.append((-s, i, [(s, [i])]))
    heapq.heapify(heap)
    order = len(sizes)
    while len(heap) > 1:
        _, _, a = heapq.heappop(heap)
        _, _, b = heapq.heappop(heap)
        if len(a) + len(b) <= k:
            merged = a + b
        else:
            # Bin j of a (from the heaviest) meets bin k-1-j of b; places past the end are empty bins.
            merged, first = [], k - len(b)
            for j in range(k):
                x = a[j] if j < len(a) else None
                y = b[k - 1 - j] if j >= first else None
                if x and y:
                    merged.append((x[0] + y[0], x[1] + y[1]))
                elif x or y:
                    merged.append(x or y)
        merged.sort(key=lambda t: -t[0])
        low = merged[-1][0] if len(merged) == k else 0
        heapq.heappush(heap, (low - merged[0][0], order, merged))
        order += 1
    bins = [m for _, m in heap[0][2]]
    return bins + [[] for _ in range(k - len(bins))]


def deal(sizes: list[int], window: int) -> list[list[int]]:
    """Bins of at most ``window``; their count rises until every one fits."""
    k = max(1, -(-sum(sizes) // window))
    while True:
        bins = [b for b in differencing(sizes, k) if b]
        if all(sum(sizes[i] for i in b) <= window for b in bins):
            return bins
        k += max(1, k // 256)


def pack(
    docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", window: int = 1024, grain: int = 128,
    end_id: int = 0, block: int = 1024,
) -> DataFrame:
    """One row a piece: ``doc_id, start, length, doc_tokens, sequence_id, offset, ids`` (ids as little-endian 32-bit bytes)."""
    if not 0 < grain <= window:
        raise ValueError("grain must lie between 1 and window")
    kind = docs.schema[id_col].dataType.simpleString()
    end = int(end_id).to_bytes(4, "little")
    schema = f"doc_id {kind}, start long, length long, doc_tokens long, sequence_id long, offset long, ids binary"

    def run(it):
        from pyspark import TaskContext

        encoder, base, made = Encoder.of(tokenizer_path), TaskContext.get().partitionId() << 36, 0
        wait: list[tuple] = []
        out: list[tuple] = []

        def close():
            nonlocal made
            for b in deal([p[2] for p in wait], window):
                at = 0
                for i in b:
                    doc, start, n, total, ids = wait[i]
                    out.append((doc, start, n, total, base + made, at, ids))
                    at += n
                made += 1
            wait.clear()

        def flush():
            rows = list(zip(*out)) if out else [[]] * 7
            out.clear()
            return pa.RecordBatch.from_arrays(
                [pa.array(rows[0], id_type), *(pa.array(rows[i], pa.int64()) for i in range(1, 6)), pa.array(rows[6], pa.binary())],
                names=["doc_id", "start", "length", "doc_tokens", "sequence_id", "offset", "ids"],
            )

        id_type = pa.int64()
        for batch in it:
            id_type = batch.schema.field(0).type
            for b in batches(batch, 128):
                ids = b.column(0).to_pylist()
                for doc, data in zip(ids, encoder.many([t or "" for t in b.column(1).to_pylist()])):
                    data += end
                    total = len(data) // 4
                    at = 0
                    while at < total:
                        n = window if total - at >= window else min(grain, total - at)
                        piece = (doc, at, n, total, data[4 * at : 4 * (at + n)])
                        if n == window:
                            out.append((*piece[:4], base + made, 0, piece[4]))
                            made += 1
                        else:
                            wait.append(piece)
                            if len(wait) >= block:
                                close()
                        at += n
                if len(out) >= 4096:
                    yield flush()
        close()
        if out:
            yield flush()

    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(tidy(run), schema)



def digest(packed: DataFrame) -> DataFrame:
    return packed.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def tokenizer_path() -> str:
    from gapseg import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op5_kk_packing(spark, sf_dir):
    return digest(pack(table(spark, sf_dir, "documents"), tokenizer_path()))
