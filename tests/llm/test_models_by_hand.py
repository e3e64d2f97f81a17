"""Scores of the text models against a plain computation over Python sets, and bounded samples."""

import math
import re

import numpy as np
import pyarrow as pa
import pytest
from loopframe.llm import features, hamming_index, quality, toxicity
from loopframe.llm.quality import labelled_sample
from tests.llm.test_operators import prose


def plain_columns(text: str, *, starts=(), shape_grams=0) -> set[int]:
    """Columns of one text, a word at a time."""
    from zlib import crc32

    words, out = re.split(r"\s+", text), set()  # an empty text is one empty word, and so is the end after a last space
    for w in words:
        out.update(features.word_parts(w, starts))
    if shape_grams:
        shapes = [7 if k and words[k - 1] == w else crc32(features.shape(w).encode()) for k, w in enumerate(words)]
        for n in range(1, shape_grams + 1):
            for k in range(len(words) - n + 1):
                run = shapes[k]
                if n == 1:
                    out.add(run * 2654435761 % (1 << 64) % features.SIZE)
                    continue
                for s in shapes[k + 1 : k + n]:
                    run = (run * 11400714819323198485 + s) % (1 << 64)
                out.add((run >> 20) % features.SIZE)
    return out


TEXTS = [prose(k, 5 + 7 * k) + ("!! GO NOW | now now" if k % 3 else "") for k in range(30)] + ["", " ", "one", "A A A a1 ..."]


def test_quality_scores_equal_a_plain_sum(spark):
    labels = np.array([k % 3 == 0 for k in range(len(TEXTS))]).astype(int)
    weights, bias, slope, offset = model = quality.fit(pa.array(TEXTS), labels)
    frame = spark.createDataFrame([(k, t) for k, t in enumerate(TEXTS)] + [(-1, None)], "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: r["score"] for r in quality.score(frame, model).collect()}
    for k, t in [*enumerate(TEXTS), (-1, "")]:
        margin = sum(float(weights[c]) for c in plain_columns(t, **quality.HOW)) + bias
        assert got[k] == pytest.approx(1 / (1 + math.exp(-(slope * margin + offset))), rel=1e-4, abs=1e-6)


def test_dual_coordinate_descent_reaches_the_least_loss():
    """The fitted primal loss is not above that of nearby weights, and equals a long run of subgradient steps."""
    rng = np.random.default_rng(4)
    rows = [np.unique(rng.integers(0, 40, 6)) for _ in range(60)]
    labels = np.array([int((r < 18).sum() > 2) for r in rows])
    bounds, columns = np.concatenate(([0], np.cumsum([len(r) for r in rows]))), np.concatenate(rows)
    ratios = quality.log_ratios(bounds, columns, labels)
    drawn, bias = quality.hinge_fit(bounds, columns, ratios, labels, epochs=400, blend=0.0)
    x = np.zeros((60, 40))
    for k, r in enumerate(rows):
        x[k, r] = ratios[r]
    w, y = np.divide(drawn[:40], ratios[:40], out=np.zeros(40), where=ratios[:40] != 0), 2 * labels - 1

    def loss(w, b):
        return 0.5 * (w @ w + b * b) + np.maximum(0, 1 - y * (x @ w + b)).sum()

    best, v, c = math.inf, np.zeros(40), 0.0
    for t in range(1, 40_000):
        bad = y * (x @ v + c) < 1
        v, c = v - (v - (y * bad) @ x) / (t + 10), c - (c - (y * bad).sum()) / (t + 10)
        best = min(best, loss(v, c))
    assert loss(w, bias) <= best * 1.01 + 1e-6


def test_severities_equal_a_plain_sum(spark):
    texts = [t + (" awfulword vileword nastyword" if k % 2 else "") for k, t in enumerate(TEXTS)] * 3
    weights, thresholds = model = toxicity.fit(pa.array(texts), np.array([k % len(TEXTS) % 2 for k in range(len(texts))]))
    assert list(thresholds) == sorted(thresholds)
    frame = spark.createDataFrame([(k, t) for k, t in enumerate(texts[:40])] + [(-1, None)], "doc_id long, text string")
    for r in toxicity.severity(frame, model).collect():
        t = texts[r["doc_id"]] if r["doc_id"] >= 0 else ""
        total = sum(float(weights[c]) for c in plain_columns(t, **toxicity.HOW))
        above = [1 / (1 + math.exp(-(total - h))) for h in thresholds]
        assert r["severity"] == pytest.approx(sum(above), rel=1e-4, abs=1e-6) and r["grade"] == sum(a >= 0.5 for a in above)


def test_samples_are_bounded_after_the_join_and_by_bytes(spark):
    docs = spark.createDataFrame([(k % 20, f"text {k} " + "w " * 50) for k in range(2000)], "doc_id long, text string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(20)], "doc_id long, y int")
    assert 0 < labelled_sample(docs, labels, "y", rows=100).count() <= 100
    small = labelled_sample(docs, labels, "y", most_bytes=20_000)
    assert 0 < sum(len(r["text"]) for r in small.collect()) <= 22_000
    assert labelled_sample(docs, labels.limit(0), "y").count() == 0


def test_cosines_of_tiny_and_huge_vectors(spark):
    rows = [(0, [1e-200, 2e-200]), (50, [1e200, -1e200]), (51, [3e-310, 6e-310]), (52, [1.0, 2.0]), (53, [1e300, 1e-300])]
    got = {(r["query_id"], r["vec_id"]): r["score"] for r in hamming_index.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), lambda i: i % 50 == 0).collect()}
    assert got[0, 51] == pytest.approx(1.0) and got[0, 52] == pytest.approx(1.0) and got[0, 50] == pytest.approx(-1 / 10**0.5)
