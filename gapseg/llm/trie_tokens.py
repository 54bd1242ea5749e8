"""Token counts by trie-shared dynamic programming.

A unigram segmentation takes the pieces of a vocabulary with the greatest total log-probability.  The distinct pre-tokens
of a task go into one trie; each node holds the best forward score and token count of its prefix, computed once from the
nodes above it however many words share the prefix.  The count at a word's terminal node is stored, so a later occurrence
costs one lookup.  Trie and store are bounded: when full they start again, which changes no result.

Pieces come from a public vocabulary file; their log-probability is Zipf's law of the rank (no tokenizer is trained).
Characters outside the vocabulary fall back to bytes.  Ties go to fewer tokens.

Defined results: null or empty text has no words and no tokens; texts are read whole; repeated rows are counted each;
a null ``doc_id`` is carried through; an empty table gives no rows.
"""

from __future__ import annotations

import math
from array import array

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.llm.common import batches, table

MARK = "▁"


def zipf_scores(pieces: list[str], shift: float = 2.7) -> dict[str, float]:
    """Log-probability of each piece from its rank."""
    total = sum(1 / (i + shift) for i in range(len(pieces)))
    return {p: -math.log((i + shift) * total) for i, p in enumerate(pieces)}


def read_vocabulary(path: str) -> tuple[dict[str, float], float]:
    """Piece scores and the score of one fallback byte, from a sentencepiece file."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    pieces = [sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i))]
    scores = zipf_scores(pieces)
    return scores, min(scores.values()) - 2.0


class Trie:
    """Prefix nodes with forward scores; ``count`` gives a word's tokens and score."""

    made: dict[str, Trie] = {}

    def __init__(self, scores: dict[str, float], byte_score: float, most_nodes: int = 700_000):
        self.scores, self.byte_score, self.most = scores, byte_score, most_nodes
        self.longest = max(map(len, scores))
        self.clear()

    @classmethod
    def of(cls, path: str) -> Trie:
        if path not in cls.made:
            cls.made[path] = cls(*read_vocabulary(path))
        return cls.made[path]

    def clear(self) -> None:
        self.child: dict[tuple[int, str], int] = {}
        self.best, self.tokens = array("d", [0.0]), array("q", [0])
        self.terminals: dict[str, tuple[int, float]] = {}

    def insert(self, word: str) -> tuple[int, float]:
        if len(self.best) > self.most or len(self.terminals) > self.most:
            self.clear()
        child, best, tokens, scores = self.child, self.best, self.tokens, self.scores
        node, path = 0, [0]
        marked = MARK + word
        for d, c in enumerate(marked, 1):
            key = (node, c)
            node = child.get(key, -1)
            if node < 0:
                # A new prefix: the last piece ends here and starts at one of the prefixes above.
                top, least = -math.inf, 0
                for at in range(max(0, d - self.longest), d):
                    s = scores.get(marked[at:d])
                    if s is not None:
                        s += best[path[at]]
                        n = tokens[path[at]] + 1
                        if s > top or (s == top and n < least):
                            top, least = s, n
                if c not in scores:
                    n = len(c.encode("utf-8", "surrogatepass"))
                    s, n = best[path[-1]] + n * self.byte_score, tokens[path[-1]] + n
                    if s > top or (s == top and n < least):
                        top, least = s, n
                node = child[key] = len(best)
                best.append(top)
                tokens.append(least)
            path.append(node)
        found = self.terminals[word] = (tokens[node], best[node])
        return found

    def count(self, words: list[str]) -> tuple[int, float]:
        n, score, known = 0, 0.0, self.terminals
        for w in words:
            hit = known.get(w)
            if hit is None:
                hit = self.insert(w)
                known = self.terminals
            n += hit[0]
            score += hit[1]
        return n, score


def token_counts(docs: DataFrame, vocabulary_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_words, n_chars, n_tokens, score`` of every row."""
    kind = docs.schema[id_col].dataType.simpleString()

    def run(it):
        trie = Trie.of(vocabulary_path)
        for batch in it:
            for b in batches(batch):
                rows = []
                for t in b.column(1):
                    text = t.as_py() or ""
                    words = text.split()
                    rows.append((len(words), len(text), *trie.count(words)))
                cols = list(zip(*rows)) if rows else [[]] * 4
                arrays = [b.column(0), *(pa.array(c, pa.int64()) for c in cols[:3]), pa.array(cols[3], pa.float64())]
                yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "n_words", "n_chars", "n_tokens", "score"])

    schema = f"doc_id {kind}, n_words long, n_chars long, n_tokens long, score double"
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, schema)


def vocabulary_path() -> str:
    from gapseg import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op6_trie_tokens(spark, sf_dir):
    return token_counts(table(spark, sf_dir, "documents"), vocabulary_path())
