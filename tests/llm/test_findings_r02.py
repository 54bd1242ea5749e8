"""Tests of what the second review found."""

import random
import zlib

import numpy as np
import pandas as pd

from gapseg.llm import fuzzy_lines, katz, lsa_decontam


def test_pairs_with_one_shared_window_in_a_hot_bucket(spark):
    r = random.Random(7)
    word = lambda: "".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(4))
    head, rows, pairs = "internationalisation telecommunication", [], []
    for i in range(60):
        rows.append(f"{head} " + " ".join(word() for _ in range(6)))
        if i % 6 == 5:
            # One letter of every other word differs, so the two share no window but the common one.
            rows.append(f"{head} " + " ".join(w[:2] + "0" + w[3:] for w in rows[-1].split()[2:]))
            pairs.append(len(rows) - 1)
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    got = {x.doc_id: x.n_removed for x in fuzzy_lines.dedup_lines(docs, min_words=1, most=8).collect()}
    assert got == {i: int(i in pairs) for i in range(len(rows))}


def test_block_svd_needs_no_tasks():
    """The pipeline's driver failed in decontaminate: a block's rows are multiplied where they are."""
    rng = np.random.default_rng(0)
    a = rng.normal(size=(30, 8)) @ rng.normal(size=(8, 50))
    v = lsa_decontam.randomised_svd([(np.arange(50), x) for x in a], 50, 8)
    assert np.allclose(a @ v @ v.T, a, atol=1e-6)


def test_words_of_blocks_as_bits():
    words = [f"w{i}".encode() for i in range(40)]
    item = words[:30]
    index = lsa_decontam.Index([7], [item], [(0, item)], sorted(set(item)), np.ones(30), 1.0, np.eye(30), 0.6, 0.45, 5)
    text = words[35:] * 9 + item + words[30:] * 20
    ids = np.array([index.known.get(w, 30) for w in text])
    places = np.flatnonzero(ids < 30)
    got = index.blocks(places, ids, len(text), 16)
    assert got == [sum(1 << k for k in {int(i) for i in ids[b : b + 16] if i < 30}) for b in range(0, len(text) + 1, 16)]
    assert [(i, n) for i, n, *_ in index.leaks(text, 0.6, 0.45, 5)] == [(7, 30)]
    assert index.leaks(words[30:] * 30, 0.6, 0.45, 5) == [] and index.leaks([], 0.6, 0.45, 5) == []


def test_packed_bigrams_are_small():
    """op2 took 4.25 times the input of disk: numbers are packed by byte, and no table is written that nothing reads."""
    rng = np.random.default_rng(1)
    gaps = np.diff(np.sort(rng.choice(1 << 40, 50_000, replace=False)), prepend=0).astype(np.uint64)
    assert len(katz.squeeze(gaps)) < 0.9 * len(zlib.compress(gaps.tobytes(), 1))
    for kind in ("<u4", "<i8", "<u8", "<f8"):
        for n in (0, 1, 7, 4000):
            a = (np.arange(n)[::-1] * 77).astype(kind)
            assert np.array_equal(katz.opened(katz.squeeze(a), kind), a)
    block = np.arange(40).reshape(-1, katz.K).astype("<u4")
    assert np.array_equal(katz.opened(katz.squeeze(block), "<u4").reshape(-1, katz.K), block)
    rows = pd.DataFrame([("w", 0, 3, zlib.compress(b"a\nb"), katz.squeeze(np.array([1, 5], "<u4")), None)], columns=katz.NAMES)
    assert sorted(katz.number_words((0,), rows)["kind"]) == ["i", "s"]
