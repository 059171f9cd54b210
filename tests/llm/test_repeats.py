"""Removed bytes against brute force over all windows; odd rows."""

import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from gramlens.llm.repeats import anchors, remove_repeats


def brute(texts, depth):
    raw = [(t or "").encode() for t in texts]
    count = Counter(r[i:i + depth] for r in raw for i in range(len(r) - depth + 1))
    out = []
    for r in raw:
        gone = np.zeros(len(r), bool)
        for i in range(len(r) - depth + 1):
            if count[r[i:i + depth]] > 1:
                gone[i:i + depth] = True
        spans = int((np.diff(np.concatenate([[0], gone.astype(int), [0]])) == 1).sum())
        out.append((len(r), int(gone.sum()), spans, hashlib.sha256(np.frombuffer(r, np.uint8)[~gone].tobytes()).hexdigest()))
    return out


def run(spark, texts, depth=200, ids=None):
    docs = spark.createDataFrame([(i, t, "x") for i, t in zip(ids or range(len(texts)), texts)], "doc_id long, text string, k string").repartition(5)
    rows = remove_repeats(docs, depth).collect()
    for r in rows:
        assert hashlib.sha256(r.kept).hexdigest() == r.kept_sha256
    return [(r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in rows]


def test_every_window_has_one_anchor():
    rng = np.random.default_rng(1)
    data = rng.integers(97, 100, 5000).astype(np.uint8)
    offsets = np.array([0, 10, 10, 1210, 1409, 5000])
    row, first, count, anchor = anchors(data, offsets, 200)
    starts = [s + k for s, n in zip(first, count) for k in range(n)]
    assert starts == [s for a, b in zip(offsets, offsets[1:]) for s in range(a, b - 199)]
    assert ((anchor >= first + count - 1) & (anchor <= first + 152)).all() and len(row) < 200


@pytest.mark.parametrize("seed", range(4))
def test_planted(spark, seed):
    rng = random.Random(seed)
    text = lambda n: "".join(rng.choice("abcdefgé ") for _ in range(n))
    passages = [text(rng.randrange(150, 420)) for _ in range(8)]
    texts = []
    for _ in range(150):
        parts = [text(rng.randrange(0, 300))]
        for _ in range(rng.randrange(4)):
            p = rng.choice(passages)
            if rng.random() < 0.5:
                i = rng.randrange(len(p))
                p = p[:i] + rng.choice("xyz") + p[i + 1:]
            parts += [p[rng.randrange(40):], text(rng.randrange(0, 60))]
        texts.append("".join(parts))
    texts += [texts[0], texts[1], "a" * 199, "a" * 200, "b" * 201, "ab" * 400, "c" * 3000, None, "", "é" * 99, "x" + "é" * 160]
    assert sorted(run(spark, texts)) == [(i, *r) for i, r in enumerate(brute(texts, 200))]


def test_ties_and_null_ids(spark):
    rng = random.Random(9)
    a, b = ("".join(rng.choice("abcdef") for _ in range(400)) for _ in range(2))
    texts, ids = [a, a, b, b + "!", None, a[:150]], [1, 1, 2, 2, None, None]
    assert sorted(run(spark, texts, ids=ids), key=str) == sorted(((i, *r) for i, r in zip(ids, brute(texts, 200))), key=str)
    assert remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_table(spark, sf):
    rows = spark.read.parquet(f"{sf}/documents.parquet").collect()
    assert sorted(run(spark, [r.text for r in rows], ids=[r.doc_id for r in rows])) == sorted((r.doc_id, *b) for r, b in zip(rows, brute([r.text for r in rows], 200)))
