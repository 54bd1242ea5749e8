"""Secret scans: fixed patterns, and character Markov models of random strings and of ordinary identifiers.

The patterns give the base spans.  Beside them every maximal run of key characters that no base span touches is scored
by two first-order character models; the run is a span of kind ``random`` if the log-likelihood ratio per character and
in total reach their limits.  Both models are trained from labelled samples: lists of strings known to be random or
ordinary.  The default samples come from a seeded generator (random strings over the usual key alphabets; identifiers,
numbers, words and addresses put together from syllables), so training is the same everywhere and reads no corpus.

Defined results: null text is empty and gives no spans; texts are scanned whole; offsets are code points; repeated rows
are scanned each; a null ``doc_id`` is carried through; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import math
import random
import re
from itertools import pairwise

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.llm.common import batches, table

# The base patterns, their order and least lengths.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
ASSIGN_LEAST, ACCESS_LEAST = 6, 20
KINDS = ("assign", "access", "hex", "random")
RUN = re.compile(r"[A-Za-z0-9+/_=-]{20,}")

ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
INDEX = {c: i for i, c in enumerate(ALPHABET)}
START = len(ALPHABET)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """``(start, kind, end)`` of the patterns' spans, in order."""
    found = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_LEAST]
    found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def samples(n: int = 4000, seed: int = 7) -> tuple[list[str], list[str]]:
    """Labelled strings ``(random, ordinary)`` from a seeded generator."""
    r = random.Random(seed)
    alphabets = (ALPHABET[:62], ALPHABET, "0123456789abcdef", ALPHABET[:26] + ALPHABET[52:62], ALPHABET[26:62])
    noise = ["".join(r.choices(r.choice(alphabets), k=r.randint(20, 64))) for _ in range(n)]
    onsets, nuclei, codas = "b c d f g h k l m n p r s t v w st tr pl ch sh th".split(), "a e i o u ea ou io ie au".split(), ["", "", "n", "r", "s", "t", "ng", "nt", "st", "l"]
    word = lambda: "".join(r.choice(onsets) + r.choice(nuclei) + r.choice(codas) for _ in range(r.randint(1, 4)))
    plain = []
    for _ in range(n):
        words = [word() for _ in range(r.randint(1, 6))]
        shape = r.randrange(8)
        if shape == 0:
            s = "_".join(words)
        elif shape == 1:
            s = "".join(w.title() for w in words)
        elif shape == 2:
            s = "-".join(words)
        elif shape == 3:
            s = "/".join(words)
        elif shape == 4:
            s = "_".join(words).upper()
        elif shape == 5:
            s = "".join(words) + str(r.randrange(10 ** r.randint(1, 4)))
        elif shape == 6:
            s = r.choice("-=_+") * r.randint(20, 60) if r.random() < 0.5 else str(r.randrange(2000, 2030)) + "-" + "-".join(words)
        else:
            s = "".join(words)
        plain.append(s)
    return noise, plain


def markov(strings: list[str], smooth: float = 0.5) -> list[list[float]]:
    """Log transition probabilities of a first-order character model, with additive smoothing."""
    counts = [[smooth] * START for _ in range(START + 1)]
    for s in strings:
        last = START
        for c in s:
            counts[last][INDEX[c]] += 1
            last = INDEX[c]
    return [[math.log(x / sum(row)) for x in row] for row in counts]


class Ratio:
    """Log-likelihood ratio of random against ordinary, trained from two lists of strings."""

    def __init__(self, noise: list[str], plain: list[str]):
        a, b = markov(noise), markov(plain)
        self.first = {c: a[START][i] - b[START][i] for c, i in INDEX.items()}
        self.step = {(c, d): a[i][j] - b[i][j] for c, i in INDEX.items() for d, j in INDEX.items()}

    def __call__(self, s: str) -> float:
        return self.first[s[0]] + sum(map(self.step.__getitem__, pairwise(s)))


_RATIO: dict[str, Ratio] = {}


def default_ratio() -> Ratio:
    if "own" not in _RATIO:
        _RATIO["own"] = Ratio(*samples())
    return _RATIO["own"]


def scan(text: str | None, ratio: Ratio, per_char: float = 0.6, total: float = 18.0) -> list[tuple[int, int, int]]:
    """All spans of one text: the base spans, and random runs that touch none of them."""
    text = text or ""
    found = base_spans(text)
    for m in RUN.finditer(text):
        s = m.group()
        score = ratio(s)
        if score >= total and score >= per_char * len(s) and len(set(s)) >= 8 and not any(a < m.end() and m.start() < b for a, _, b in found):
            found.append((m.start(), 3, m.end()))
    return sorted(found)


def joined(spans) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def secrets(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", labelled: tuple[list[str], list[str]] | None = None, per_char: float = 0.6, total: float = 18.0
) -> DataFrame:
    """``doc_id, spans`` (array of kind, start, end) of every row; ``labelled`` replaces the default training strings."""
    kind = docs.schema[id_col].dataType.simpleString()
    span = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

    def run(it):
        ratio = Ratio(*labelled) if labelled else default_ratio()
        for batch in it:
            for b in batches(batch):
                rows = [[{"kind": KINDS[k], "start": a, "end": e} for a, k, e in scan(t.as_py(), ratio, per_char, total)] for t in b.column(1)]
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(rows, span)], names=["doc_id", "spans"])

    schema = f"doc_id {kind}, spans array<struct<kind:string,start:long,end:long>>"
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, schema)


def digest(found: DataFrame) -> DataFrame:
    """Counts and joined spans of each row."""
    line = lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))
    base = F.filter("spans", lambda s: s["kind"] != KINDS[3])
    count = lambda k: F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("long")
    return found.select(
        "doc_id", *[count(k).alias(f"n_{k}") for k in KINDS[:3]],
        F.sha2(F.array_join(F.transform(base, line), ","), 256).alias("base_sha256"),
        F.array_join(F.transform("spans", line), ",").alias("spans"),
    )


def base_sha256(text: str | None) -> str:
    return hashlib.sha256(joined(base_spans(text or "")).encode()).hexdigest()


def op7_secret_markov(spark, sf_dir):
    return digest(secrets(table(spark, sf_dir, "documents")))
