"""Toxicity as an ordered severity: a cumulative-link (proportional odds) model.

``P(grade <= k) = logistic(threshold_k - w . x)`` with one weight vector for all
thresholds, thresholds kept in order, and ``x`` the indicators of words and of
word beginnings, each scaled by its log-count ratio between graded and clean
texts.  Columns whose counts could be chance (less than ``SURE`` standard errors
from independence) are left out, so single words of one text are not learnt.  The expected severity is the sum of ``P(grade > k)``, from 0 to
the number of thresholds; a text is flagged when grade 1 or more has probability
``FLAG`` or more (toxic texts are rare, so most texts with that much evidence are).

Labels that only say toxic or not are graded first: indicators that nearly only
toxic texts have are markers, and a toxic text with at least the median number of
distinct markers has grade 2, another grade 1.  Real grades are used as given.

The model is fitted on at most ``TRAIN_ROWS`` labelled rows and about
``quality.TRAIN_BYTES`` bytes of text, in one task of an executor, by adaptive gradient
steps per row.

Defined cases: null text is empty, and an empty text has the severity of the
thresholds alone; labels that are null are ignored; with one grade only, or none,
every severity is that of the smoothed share of grades; repeated rows are scored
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
from loopframe.llm.quality import labelled_sample

TRAIN_ROWS = 10_000
HOW = {"starts": (4, 5, 6), "shape_grams": 0}
GRADES = 3
SURE = 5.0
FLAG = 0.3


def _logistic(x):
    return 1 / (1 + np.exp(-np.clip(x, -35, 35)))


def grades_of(bounds, columns, toxic: np.ndarray) -> np.ndarray:
    """0 for clean texts; toxic ones get 1, or 2 from the median number of distinct markers on."""
    of_row = np.repeat(toxic, np.diff(bounds))
    hits = np.bincount(columns[of_row == 1], minlength=features.SIZE)
    clean = np.bincount(columns[of_row == 0], minlength=features.SIZE)
    markers = (hits >= 5) & (hits >= 19 * clean)
    number = features.sums(bounds, markers[columns])
    usual = np.median(number[toxic == 1]) if (toxic == 1).any() else 0
    return np.where(toxic == 1, np.where(number >= max(usual, 1), 2, 1), 0)


def scales(bounds, columns, grades) -> np.ndarray:
    """Log-count ratio of each column between graded and clean texts; NaN for columns that are left out."""
    toxic = grades > 0
    of_row = np.repeat(toxic, np.diff(bounds))
    hits, clean = (np.bincount(columns[of_row == k], minlength=features.SIZE).astype(float) for k in (True, False))
    n, share = hits + clean, toxic.mean() if len(toxic) else 0.5
    sure = np.abs(hits - n * share) / np.sqrt(np.maximum(n * share * (1 - share), 1e-9))
    ratio = np.log((hits + 0.1) / (toxic.sum() + 0.2)) - np.log((clean + 0.1) / ((~toxic).sum() + 0.2))
    return np.where((n >= 3) & (sure >= SURE), ratio, np.nan)


def ordinal_fit(bounds, columns, values, grades, *, levels: int = GRADES, epochs: int = 12, rate: float = 0.3, decay: float = 1e-4, seed: int = 1):
    """(weights, thresholds) of the proportional-odds model over scaled indicators."""
    weights, speed = np.zeros(features.SIZE), np.full(features.SIZE, 1e-2)
    share = (np.bincount(grades, minlength=levels) + 1.0) / (len(grades) + levels)
    thresholds = np.log(np.cumsum(share)[:-1] / (1 - np.cumsum(share)[:-1]))
    pace = np.full(levels - 1, 1e-2)
    order = np.random.default_rng(seed)
    for _ in range(epochs if len(set(grades.tolist())) > 1 else 0):
        for k in order.permutation(len(grades)):
            row, x, grade = columns[bounds[k] : bounds[k + 1]], values[bounds[k] : bounds[k + 1]], grades[k]
            s = weights[row] @ x
            above = _logistic(thresholds[grade] - s) if grade < levels - 1 else 1.0
            below = _logistic(thresholds[grade - 1] - s) if grade else 0.0
            g = (1 - above - below) * x + decay * weights[row]  # of the negative log likelihood
            speed[row] += g * g
            weights[row] -= rate * g / np.sqrt(speed[row])
            part, change = max(above - below, 1e-9), np.zeros(levels - 1)
            if grade < levels - 1:
                change[grade] -= above * (1 - above) / part
            if grade:
                change[grade - 1] += below * (1 - below) / part
            change = np.clip(change, -2.0, 2.0)
            pace += change * change
            thresholds = thresholds - rate * change / np.sqrt(pace)
            for level in range(1, levels - 1):  # apart, so that no grade becomes impossible
                thresholds[level] = max(thresholds[level], thresholds[level - 1] + 0.1)
    return weights, thresholds


def exceedances(bounds, columns, weights, thresholds) -> np.ndarray:
    """P(grade > k) of every text, a column for each threshold; ``weights`` have the scales multiplied in."""
    return _logistic(features.sums(bounds, weights[columns])[:, None] - thresholds[None])


def fit(texts: pa.Array, labels: np.ndarray, *, graded: bool = False):
    bounds, columns = features.matrix(texts, **HOW)
    grades = labels if graded else grades_of(bounds, columns, labels)
    levels = max(GRADES, int(grades.max(initial=0)) + 1)
    scale = scales(bounds, columns, grades)
    keep = ~np.isnan(scale[columns])
    kept = np.concatenate(([0], np.cumsum(features.sums(bounds, keep)))).astype(np.int64)
    weights, thresholds = ordinal_fit(kept, columns[keep], scale[columns[keep]], grades, levels=levels)
    return (weights * np.nan_to_num(scale)).astype(np.float32), thresholds


def train(labelled: DataFrame, *, text_col: str = "text", label_col: str = "label", graded: bool = False):
    """Fit on all of ``labelled`` (a bounded sample) in one task; the model comes back as one row."""

    def run(frames):
        rows = pd.concat(list(frames), ignore_index=True)
        rows = rows.sort_values(list(rows.columns), kind="stable")
        weights, thresholds = fit(pa.array(rows[text_col].fillna(""), type=pa.string()), rows[label_col].to_numpy(dtype=np.int64), graded=graded)
        del rows
        give_back()
        yield pd.DataFrame({"weights": [weights.tobytes()], "thresholds": [list(map(float, thresholds))]})

    model = labelled.select(text_col, label_col).repartition(1).mapInPandas(run, "weights binary, thresholds array<double>").collect()
    if not model:
        return fit(pa.array([], type=pa.string()), np.zeros(0, dtype=np.int64))
    return np.frombuffer(bytes(model[0]["weights"]), dtype=np.float32), np.array(model[0]["thresholds"])


def severity(docs: DataFrame, model, *, id_col: str = "doc_id", text_col: str = "text", flag: float = FLAG) -> DataFrame:
    """(id, severity, toxic_probability, grade, toxic) of every whole text."""
    weights, thresholds = model
    shared = docs.sparkSession.sparkContext.broadcast(weights)  # features.SIZE numbers
    names = [id_col, "severity", "toxic_probability", "grade", "toxic"]

    def run(batches):
        w = shared.value
        for batch in batches:
            texts = pc.fill_null(batch.column(1), "")
            for lo, hi in features.slices(texts):
                bounds, columns = features.indicators(texts.slice(lo, hi - lo), **HOW)
                above = exceedances(bounds, columns, w, thresholds)
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).slice(lo, hi - lo),
                        pa.array(above.sum(axis=1)),
                        pa.array(above[:, 0]),
                        pa.array((above >= 0.5).sum(axis=1).astype(np.int32)),
                        pa.array(above[:, 0] >= flag),
                    ],
                    names=names,
                )

    id_type = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {id_type}, severity double, toxic_probability double, grade int, toxic boolean")


def op9_ordinal_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").filter("toxic in (0, 1)")
    return severity(docs, train(labelled_sample(docs, labels, "toxic", rows=TRAIN_ROWS)))
