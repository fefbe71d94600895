"""Quality classifier: naive Bayes support vectors.

Features are indicators of n-grams, hashed: characters (1 to 3 of them),
shapes of words (runs of lower case, capitals, digits and marks, 1 to 4 of
them), and whether neighbouring words are equal (1 to 4 of them).  The
indicators are scaled by the log ratio of their class frequencies, and a
linear model with hinge loss is fitted by dual coordinate descent.  A logistic
curve fitted to margins of held-back rows turns the margin into a probability.

The fit uses a bounded sample, ``TRAINING_DOCS`` labelled rows a class,
expected, chosen by a hash of the id.  Every document is scored over its whole
text.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusloom.llm.codepoints import joined, letters, mixed
from corpusloom.llm.common import for_python, u01

BITS = 16
TRAINING_DOCS, CALIBRATION_SHARE = 1500, 0.25
SMOOTHING, COST, ROUNDS = 1.0, 1.0, 12
PRIME = np.uint64(0x9E3779B97F4A7C15)
#: Shape of a character: what it is, or for a mark the character itself.
LOWER, UPPER, DIGIT, BLANK, LINE = 1, 2, 3, 4, 5


def _shapes(points: np.ndarray) -> np.ndarray:
    out = points + np.uint32(16)
    is_letter = letters()[points]
    upper = is_letter & (((points >= 65) & (points <= 90)) | ((points >= 0xC0) & (points <= 0xDE)))
    out[is_letter] = LOWER
    out[upper] = UPPER
    out[(points >= 48) & (points <= 57)] = DIGIT
    out[(points == 32) | (points == 9)] = BLANK
    out[(points == 10) | (points == 13)] = LINE
    return out


def _rolled(values: np.ndarray, most: int, kind: int) -> list[np.ndarray]:
    """Hashed n-grams of 1 to ``most`` of the values of one text."""
    raw, out = values.astype(np.uint64) + np.uint64(1), []
    for n in range(1, most + 1):
        if n > 1:
            if len(raw) < 2:
                break
            raw = raw[1:] * PRIME + values[: len(raw) - 1].astype(np.uint64) + np.uint64(1)
        out.append(mixed(raw + np.uint64(kind << 40 | n << 32)) >> np.uint64(64 - BITS))
    return out


def _word_ids(points: np.ndarray) -> np.ndarray:
    """A number for each blank-separated word, equal for equal words."""
    blank = (points == 32) | (points == 9) | (points == 10) | (points == 13)
    edge = np.flatnonzero(np.diff(np.concatenate([[1], blank.astype(np.int8), [1]])))
    start, end = edge[::2], edge[1::2]
    if not len(start):
        return np.zeros(0, np.uint64)
    place = np.arange(len(points)) - np.repeat(start, np.diff(np.append(start, len(points))))if start[0] == 0 else np.arange(len(points)) - np.concatenate([np.zeros(start[0], np.int64), np.repeat(start, np.diff(np.append(start, len(points))))])
    own = mixed((points.astype(np.uint64) << np.uint64(24)) + place.astype(np.uint64) + np.uint64(1))
    own[blank] = 0
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(own, dtype=np.uint64)])
    return sums[end] - sums[start]


def features(text: str | None) -> np.ndarray:
    """Sorted numbers of the features that a text has; an empty text has none."""
    if not text:
        return np.zeros(0, np.int64)
    points, _ = joined([text])
    shapes = _shapes(points)
    run = shapes[np.concatenate([[True], shapes[1:] != shapes[:-1]])]
    words = _word_ids(points)
    same = (words[1:] == words[:-1]).astype(np.uint32)
    seen = np.zeros(1 << BITS, bool)
    for part in (*_rolled(points, 3, 1), *_rolled(run, 4, 2), *_rolled(same, 4, 3)):
        seen[part] = True
    return np.flatnonzero(seen)


@dataclass
class Model:
    weight: np.ndarray  #: of each feature, scaled by its log ratio
    bias: float
    slope: float
    shift: float

    def margins(self, texts: list[str | None]) -> np.ndarray:
        out = np.empty(len(texts))
        for i, text in enumerate(texts):
            own = features(text)
            out[i] = self.weight[own].sum() / max(1.0, len(own)) ** 0.5 + self.bias
        return out

    def probability(self, margins: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * margins + self.shift, -50, 50)))


def log_ratios(rows: list[np.ndarray], positive: np.ndarray) -> np.ndarray:
    """Log ratio of a feature's share of the positive and the negative rows' indicators."""
    counts = np.full((2, 1 << BITS), SMOOTHING)
    for own, label in zip(rows, positive, strict=True):
        counts[int(label), own] += 1
    share = counts / counts.sum(axis=1, keepdims=True)
    return np.log(share[1] / share[0])


def scaled(own: np.ndarray, ratios: np.ndarray) -> np.ndarray:
    """Values of a row's features: their log ratios, a long row's made smaller."""
    return ratios[own] / max(1.0, len(own)) ** 0.5


def dual_coordinate_descent(rows: list[np.ndarray], ratios: np.ndarray, sign: np.ndarray, cost: float = COST, rounds: int = ROUNDS, seed: int = 0) -> tuple[np.ndarray, float]:
    """Weights and bias of min ½(|w|² + bias²) + cost · Σ hinge, one dual variable at a time in a shuffled order."""
    w, bias = np.zeros(1 << BITS), 0.0
    alpha = np.zeros(len(rows))
    diagonal = np.array([v @ v + 1 for v in (scaled(r, ratios) for r in rows)])
    order = np.random.default_rng(seed)
    for _ in range(rounds):
        moved = 0.0
        for i in order.permutation(len(rows)):
            values = scaled(rows[i], ratios)
            gradient = sign[i] * (w[rows[i]] @ values + bias) - 1
            new = min(max(alpha[i] - gradient / diagonal[i], 0.0), cost)
            step = (new - alpha[i]) * sign[i]
            if step:
                w[rows[i]] += step * values
                bias += step
                moved = max(moved, abs(step))
                alpha[i] = new
        if moved < 1e-4:
            break
    return w, bias


def fit_curve(margins: np.ndarray, positive: np.ndarray, weight: np.ndarray) -> tuple[float, float]:
    """Slope and shift of a logistic curve by Newton steps, with a little pull toward slope 1."""
    a, b = 1.0, 0.0
    x = np.stack([margins, np.ones_like(margins)])
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(a * margins + b, -50, 50)))
        gradient = x @ (weight * (p - positive)) + np.array([1e-2 * (a - 1), 1e-3 * b])
        curvature = (x * (weight * p * (1 - p))) @ x.T + np.diag([1e-2, 1e-3])
        step = np.linalg.solve(curvature, gradient)
        a, b = a - step[0], b - step[1]
        if abs(step).max() < 1e-8:
            break
    return max(a, 1e-3), b


def fit(rows: list[np.ndarray], positive: np.ndarray, held_back: np.ndarray, prior: float) -> Model:
    """prior: share of label 1 among all usable labels, which the sample's balance hides."""
    own = np.flatnonzero(~held_back) if len(set(positive[~held_back].tolist())) == 2 else np.arange(len(rows))
    ratios = log_ratios([rows[i] for i in own], positive[own])
    w, bias = dual_coordinate_descent([rows[i] for i in own], ratios, np.where(positive[own], 1.0, -1.0))
    model = Model((w * ratios).astype(np.float64), bias, 1.0, 0.0)
    test = np.flatnonzero(held_back) if len(set(positive[held_back].tolist())) == 2 else own
    margins = np.array([w[rows[i]] @ scaled(rows[i], ratios) + bias for i in test])
    share = positive[test].mean()
    weight = np.where(positive[test], prior / share, (1 - prior) / (1 - share))
    model.slope, model.shift = fit_curve(margins, positive[test].astype(float), weight)
    return model


def train(docs: DataFrame, labels: DataFrame, usable: Column, per_class: int = TRAINING_DOCS, seed: int = 11) -> Model | None:
    """Fit on a sample of the usable labelled rows.  None if not both classes have one.

    ``usable`` is a condition on doc_id.  The sampled labels are bounded by
    ``per_class`` (expected), so they are broadcast and the texts stay in place.
    """
    spark = docs.sparkSession
    for_python(spark)
    known = labels.filter(usable & F.col("quality").isin(0, 1)).select("doc_id", F.col("quality").cast("int").alias("quality"))
    sizes = {r["quality"]: r["count"] for r in known.groupBy("quality").count().collect()}
    if len(sizes) < 2:
        return None
    rate = F.when(F.col("quality") == 1, min(1.0, per_class / sizes[1])).otherwise(min(1.0, per_class / sizes[0]))
    chosen = known.withColumn("__u", u01(seed, F.col("doc_id"))).withColumn("__rate", rate).filter("__u < __rate")
    chosen = chosen.select("doc_id", "quality", (F.col("__u") < F.col("__rate") * CALIBRATION_SHARE).alias("held_back"))
    sample = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = [features(t).astype("<u2").tobytes() for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), batch.column(3), pa.array(own, pa.binary())], ["doc_id", "quality", "held_back", "features"])

    got = sample.select("doc_id", "text", "quality", "held_back").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, quality int, held_back boolean, features binary")
    rows = sorted(got.collect(), key=lambda r: (r["doc_id"], r["quality"], bytes(r["features"])))
    positive = np.array([r["quality"] == 1 for r in rows], bool)
    if len(set(positive.tolist())) < 2:
        return None
    held_back = np.array([r["held_back"] for r in rows], bool)
    return fit([np.frombuffer(r["features"], "<u2") for r in rows], positive, held_back, sizes[1] / sum(sizes.values()))


SCORED = "score double, predicted int"


def score(docs: DataFrame, model: Model | None, keep: list[str] | None = None) -> DataFrame:
    """Add score (probability of label 1) and predicted to the columns ``keep`` (all others by default).

    Null and empty texts have no feature and get the score of the bias alone.
    Without a model every score is 0.5.  Columns of the input with those names
    are replaced.
    """
    for_python(docs.sparkSession)
    keep = [c for c in (docs.columns if keep is None else keep) if c not in ("score", "predicted")]
    shipped = docs.sparkSession.sparkContext.broadcast(model)
    names = list(dict.fromkeys([*keep, "text"]))
    at = names.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own_model = shipped.value
        for batch in batches:
            texts = batch.column(at).to_pylist()
            p = own_model.probability(own_model.margins(texts)) if own_model else np.full(len(texts), 0.5)
            own = batch.select(keep)
            yield pa.RecordBatch.from_arrays([*own.columns, pa.array(p, pa.float64()), pa.array((p >= 0.5).astype(np.int32), pa.int32())], [*keep, "score", "predicted"])

    schema = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in docs.select(*keep).schema)
    return docs.select(*names).mapInArrow(run, schema + SCORED)
