"""Document quality by naive-Bayes support vectors.

Indicators of words and of n-grams of word shapes are scaled by the log ratio of
their smoothed counts in the two classes; a linear hinge-loss model is then
fitted on the scaled indicators by dual coordinate descent, and its weights are
drawn towards their mean by ``blend``.  Margins become scores by a logistic curve
fitted on a fifth of the sample that the weights have not seen, so 0.5 is where
both classes are equally likely.

The model is fitted on at most ``TRAIN_ROWS`` labelled rows and about ``TRAIN_BYTES``
bytes of text (chosen by a hash), in one task of an executor; every text is scored whole, in
parallel.  Label, language, source and id are no input of a score.

Defined cases: null text is empty; an empty text has the score of the bias; with
labels of one class only, or none, every score is the smoothed share of class 1;
labels that are null or neither 0 nor 1 are ignored; repeated rows are scored
alike and count repeatedly in the fit; very long texts are scored whole, alone in
their slice; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loopframe.llm import features
from loopframe.llm.memory import give_back
from loopframe.llm.sampling import bounded_sample

TRAIN_ROWS = 10_000
TRAIN_BYTES = 64 << 20
HOW = {"starts": (), "shape_grams": 3}


def log_ratios(bounds, columns, labels, smoothing: float = 1.0) -> np.ndarray:
    """Log of each column's smoothed share among class 1 over its share among class 0."""
    of_row = np.repeat(labels, np.diff(bounds))
    counts = [np.bincount(columns[of_row == k], minlength=features.SIZE) + smoothing for k in (1, 0)]
    return np.log(counts[0] / counts[0].sum()) - np.log(counts[1] / counts[1].sum())


def hinge_fit(bounds, columns, ratios, labels, *, cost: float = 1.0, epochs: int = 8, seed: int = 1, blend: float = 0.25) -> tuple[np.ndarray, float]:
    """Weights (with the log ratios multiplied in) and bias, by dual coordinate descent on the L1 hinge loss."""
    weights, bias, signs = np.zeros(features.SIZE), 0.0, np.where(labels == 1, 1.0, -1.0)
    dual, rows = np.zeros(len(labels)), [columns[bounds[k] : bounds[k + 1]] for k in range(len(labels))]
    scaled = [ratios[r] for r in rows]
    norms = np.array([s @ s for s in scaled]) + 1.0
    order = np.random.default_rng(seed)
    for _ in range(epochs):
        moved = 0.0
        for k in order.permutation(len(labels)):
            slope = signs[k] * (weights[rows[k]] @ scaled[k] + bias) - 1.0
            after = min(max(dual[k] - slope / norms[k], 0.0), cost)
            step = (after - dual[k]) * signs[k]
            if step:
                weights[rows[k]] += step * scaled[k]
                bias += step
                dual[k] = after
                moved = max(moved, abs(step))
        if moved < 1e-4:
            break
    used = np.flatnonzero(weights)
    mean = np.abs(weights[used]).mean() if len(used) else 0.0
    drawn = np.zeros(features.SIZE)
    drawn[used] = ((1 - blend) * weights[used] + blend * mean * np.sign(weights[used])) * ratios[used]
    return drawn, bias


def logistic_fit(margins, labels, steps: int = 60) -> tuple[float, float]:
    """Slope (not negative) and offset of P(1) as a logistic curve of the margin, with smoothed targets."""
    high, low = labels.sum(), len(labels) - labels.sum()
    wanted = np.where(labels == 1, (high + 1) / (high + 2), 1 / (low + 2))
    scale = max(margins.std(), 1e-9)
    x, slope, offset = margins / scale, 1.0, 0.0
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(slope * x + offset, -30, 30)))
        g, h = p - wanted, p * (1 - p) + 1e-9
        grad = np.array([(g * x).sum() + 1e-3 * slope, g.sum()])
        curve = np.array([[(h * x * x).sum() + 1e-3, (h * x).sum()], [(h * x).sum(), h.sum()]])
        change = np.linalg.solve(curve + 1e-9 * np.eye(2), grad)
        slope, offset = slope - change[0], offset - change[1]
    return max(slope, 1e-6) / scale, offset


def fit(texts: pa.Array, labels: np.ndarray) -> tuple[np.ndarray, float, float, float]:
    """(weights, bias, slope, offset); see the module for samples of one class."""
    if len(set(labels.tolist())) < 2:
        share = (labels.sum() + 1) / (len(labels) + 2)
        return np.zeros(features.SIZE, dtype=np.float32), 0.0, 1e-6, float(np.log(share / (1 - share)))
    bounds, columns = features.matrix(texts, **HOW)
    apart = np.arange(len(labels)) % 5 == 4
    if len(set(labels[apart].tolist())) < 2 or len(set(labels[~apart].tolist())) < 2:
        apart[:] = False

    def of(keep):
        return np.concatenate(([0], np.cumsum(np.diff(bounds)[keep]))), columns[np.repeat(keep, np.diff(bounds))]

    inside = of(~apart)
    ratios = log_ratios(*inside, labels[~apart])
    weights, bias = hinge_fit(*inside, ratios, labels[~apart])
    held = apart if apart.any() else ~apart
    b, c = of(held)
    slope, offset = logistic_fit(features.sums(b, weights[c]) + bias, labels[held])
    return weights.astype(np.float32), bias, slope, offset


def train(labelled: DataFrame, *, text_col: str = "text", label_col: str = "label"):
    """Fit on all of ``labelled`` (a bounded sample) in one task; the model comes back as one row."""

    def run(frames):
        rows = pd.concat(list(frames), ignore_index=True)
        rows = rows.sort_values(list(rows.columns), kind="stable")
        weights, bias, slope, offset = fit(pa.array(rows[text_col].fillna(""), type=pa.string()), rows[label_col].to_numpy(dtype=np.int64))
        del rows
        give_back()
        yield pd.DataFrame({"weights": [weights.tobytes()], "bias": [bias], "slope": [slope], "offset": [offset]})

    model = labelled.select(text_col, label_col).repartition(1).mapInPandas(run, "weights binary, bias double, slope double, offset double").collect()
    if not model:
        return fit(pa.array([], type=pa.string()), np.zeros(0, dtype=np.int64))
    return np.frombuffer(bytes(model[0]["weights"]), dtype=np.float32), model[0]["bias"], model[0]["slope"], model[0]["offset"]


def score(docs: DataFrame, model, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, score) of every whole text."""
    weights, bias, slope, offset = model
    shared = docs.sparkSession.sparkContext.broadcast(weights)  # SIZE numbers

    def run(batches):
        w = shared.value
        for batch in batches:
            texts = pc.fill_null(batch.column(1), "")
            for lo, hi in features.slices(texts):
                bounds, columns = features.indicators(texts.slice(lo, hi - lo), **HOW)
                margins = features.sums(bounds, w[columns]) + bias
                scores = 1 / (1 + np.exp(-np.clip(slope * margins + offset, -700, 700)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(scores)], names=[id_col, "score"])

    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {docs.schema[id_col].dataType.simpleString()}, score double")


def labelled_sample(
    docs: DataFrame, labels: DataFrame, label: str, *, id_col: str = "doc_id", text_col: str = "text", rows: int = TRAIN_ROWS, most_bytes: int = TRAIN_BYTES
) -> DataFrame:
    """(text, label) of at most ``rows`` labelled rows and about ``most_bytes`` bytes of text outside the held-out third.

    Ids are cut first, so that at most ``rows`` of them are broadcast; rows are cut
    again after the join, since ids may be repeated and texts may be long.
    """
    outside = labels.filter(F.col(label).isNotNull() & (F.crc32(F.col(id_col).cast("string")) % 3 != 1))
    chosen = bounded_sample(outside.select(id_col, F.col(label).cast("int").alias("label")), rows, id_col)
    joined = docs.select(id_col, text_col).join(F.broadcast(chosen), id_col)
    return bounded_sample(joined, rows, id_col, text_col, text_col=text_col, most_bytes=most_bytes).select(text_col, "label")


def op2_naive_bayes_support_vectors(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").filter("quality in (0, 1)")
    model = train(labelled_sample(docs, labels, "quality"))
    return score(docs, model).select(
        "doc_id",
        F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 3 == 1, F.lit(False)).alias("held_out"),
        "score",
        F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted"),
    )
