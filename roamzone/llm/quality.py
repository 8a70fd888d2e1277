"""Quality scores by positive-unlabelled learning.

Texts become byte-shape features: frequencies of byte classes, of neighbouring class pairs and word
statistics, over whole texts. A linear model minimises the non-negative unbiased risk
``prior * R+(positive) + max(0, R-(unlabelled) - prior * R-(positive))`` with the logistic loss, on
trusted positives (label 1 of the training part) and unlabelled documents (any of the training part, labels
unused). The class prior is estimated from the same two samples: a model of positives against unlabelled texts is
fitted on one half, and on the other half the share of unlabelled texts above a bound, over that of positives, is
least where hardly any negative lies above it. Margins become probabilities by the quotient of the two samples'
densities along them. Label 0 is never read.

Cases: null text counts as empty and is scored like any text; a null doc_id is training data
for nobody and held out from nothing; repeated rows are scored alike; without any usable label 1 every score
is 0.5; an empty table gives no row; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roamzone.llm.common import arrow_map, id_text

#: Bounds of the fitted sample: so many trusted positives and twice as many unlabelled documents.
MOST_ROWS = 2000
THRESHOLD = 0.3


def byte_classes() -> np.ndarray:
    """Lower-case, upper-case, digit, space, line end, non-ASCII and control bytes share a class each;
    every punctuation mark has its own."""
    table = np.zeros(256, np.uint8)
    punctuation = [b for b in range(33, 127) if not chr(b).isalnum()]
    for b in range(256):
        c = chr(b)
        table[b] = 0 if "a" <= c <= "z" else 1 if "A" <= c <= "Z" else 2 if "0" <= c <= "9" else 3 if c == " " else 4 if c == "\n" else 5 if b > 127 else 7 + punctuation.index(b) if b in punctuation else 6
    return table


CLASSES = byte_classes()
K = int(CLASSES.max()) + 1
N_FEATURES = K + K * K + 8


def features(text: bytes) -> np.ndarray:
    out = np.zeros(N_FEATURES, np.float32)
    raw = CLASSES[np.frombuffer(text, np.uint8)]
    n = max(1, len(raw))
    out[:K] = np.sqrt(np.bincount(raw, minlength=K) / n)
    pairs = np.bincount(raw[:-1].astype(np.int64) * K + raw[1:], minlength=K * K)
    out[K : K + K * K] = np.sqrt(pairs / n)
    words = text.split()
    m = len(words)
    distinct = len(set(words))
    lines = text.split(b"\n")
    out[K + K * K :] = (
        np.log1p(m) / 10,
        distinct / m if m else 0,
        np.log1p(m / max(1, distinct)),
        len(text) / max(1, m) / 20,
        len(set(lines)) / len(lines),
        np.log1p(len(text) / len(lines)) / 10,
        m < 20,
        distinct < m / 4,
    )
    return out


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0


def feature_rows(docs: DataFrame) -> np.ndarray:
    """Features of a bounded number of documents, in the order of their doc_ids, on the driver."""

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            x = np.stack([features(t or b"") for t in batch.column(1).cast(pa.binary()).to_pylist()]).astype("<f2")
            return pa.RecordBatch.from_arrays([batch.column(0), pa.array([r.tobytes() for r in x], pa.binary())], ["doc_id", "x"])

        return step

    rows = arrow_map(docs.select("doc_id", "text"), make, "doc_id long, x binary").collect()
    rows.sort(key=lambda r: r["doc_id"])
    return np.array([np.frombuffer(r["x"], "<f2") for r in rows], np.float32).reshape(-1, N_FEATURES)


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


class Model:
    def __init__(self, mean: np.ndarray, scale: np.ndarray, weights: np.ndarray, bias: float):
        self.mean, self.scale, self.weights, self.bias = mean, scale, weights, bias
        self.knots: tuple[np.ndarray, np.ndarray] | None = None

    def margin(self, x: np.ndarray) -> np.ndarray:
        return (x - self.mean) * self.scale @ self.weights + self.bias

    def score(self, x: np.ndarray) -> np.ndarray:
        """Probabilities; a hundredth of each is the margin's own, so that ranks stay apart where the pools are flat."""
        z = self.margin(x)
        return sigmoid(z) if self.knots is None else 0.99 * np.interp(z, *self.knots) + 0.01 * sigmoid(z)


def nn_risk_fit(positive: np.ndarray, unlabelled: np.ndarray, prior: float, rounds: int = 400, rate: float = 0.02, decay: float = 1e-3) -> Model:
    """Gradient steps on the non-negative risk; where the negative part falls below zero, steps undo it."""
    both = np.concatenate([positive, unlabelled])
    mean = both.mean(axis=0)
    scale = (1 / np.maximum(both.std(axis=0), 0.02)).astype(np.float32)
    p, u = (positive - mean) * scale, (unlabelled - mean) * scale
    w, b = np.zeros(p.shape[1], np.float32), 0.0
    m, v = np.zeros(len(w) + 1), np.zeros(len(w) + 1)
    for t in range(1, rounds + 1):
        sp, su = sigmoid(p @ w + b), sigmoid(u @ w + b)
        negative = -np.log(np.maximum(1e-9, 1 - su)).mean() + prior * np.log(np.maximum(1e-9, 1 - sp)).mean()
        grad_u, grad_p = su / len(u), -prior * sp / len(p)  # of the negative part
        if negative >= 0:
            gp, gu = grad_p - prior * (1 - sp) / len(p), grad_u
        else:
            gp, gu = -grad_p, -grad_u
        g = np.append(p.T @ gp + u.T @ gu + decay * w, gp.sum() + gu.sum())
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        step = rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        w, b = (w - step[:-1]).astype(np.float32), b - step[-1]
    return Model(mean, scale, w, float(b))


def class_prior(positive: np.ndarray, unlabelled: np.ndarray, confidence: float = 0.1) -> float:
    """Share of positives among the unlabelled rows, from both samples alone.

    Above any bound on a score, the unlabelled share is at least prior times the positive share; the bound
    with the least upper confidence limit of their quotient is taken.
    """
    found = []
    for k in (0, 1):  # each half judges a model of the other
        p1, p2, u1, u2 = positive[k::2], positive[1 - k :: 2], unlabelled[k::2], unlabelled[1 - k :: 2]
        if not min(map(len, (p1, p2, u1, u2))):
            return 0.5
        apart = nn_risk_fit(p1, u1, 0.5, rounds=200)
        zp, zu = np.sort(apart.margin(p2)), np.sort(apart.margin(u2))
        share_p = 1 - np.searchsorted(zp, zp) / len(zp)
        share_u = 1 - np.searchsorted(zu, zp) / len(zu)
        slack = np.sqrt(np.log(4 / confidence) / 2) * (1 / np.sqrt(len(zu)) + 1 / np.sqrt(len(zp)))
        at = int(np.argmin((share_u + slack) / share_p))
        found.append(share_u[at] / share_p[at])
    return float(np.clip(np.mean(found), 0.02, 0.98))


def calibrate(model: Model, positive: np.ndarray, unlabelled: np.ndarray, prior: float) -> Model:
    """Probabilities by margin: prior times the positives' density over the unlabelled one, made monotone by pooling
    neighbours that violate it. Between pools values are interpolated."""
    zp, zu = model.margin(positive), model.margin(unlabelled)
    z = np.concatenate([zp, zu])
    order = np.argsort(z, kind="stable")
    up = np.where(order < len(zp), prior / len(zp), 0.0)
    all_ = np.where(order < len(zp), 0.0, 1 / len(zu))
    pools: list[list[float]] = []  # positives, unlabelled, first place, end
    for i in range(len(z)):
        pools.append([up[i], all_[i], i, i + 1])
        while len(pools) > 1 and pools[-2][0] * pools[-1][1] >= pools[-1][0] * pools[-2][1]:
            last = pools.pop()
            pools[-1] = [pools[-1][0] + last[0], pools[-1][1] + last[1], pools[-1][2], last[3]]
    sorted_z = z[order]
    ends = np.array([[sorted_z[int(p[2])], sorted_z[int(p[3]) - 1]] for p in pools])
    values = np.array([min(1.0, p[0] / max(p[1], 1e-12)) for p in pools])
    tail = 0.25 * (np.quantile(zp, 0.05) - zp.min())  # positives unlike those of the sample lie a little below them
    begin = int(np.argmax(values > 0))
    floor = ends[begin, 0] - tail
    ends[begin, 0] = floor
    ends[:begin] = np.minimum(ends[:begin], floor - 1e-9)
    model.knots = (ends.ravel(), np.repeat(np.clip(values, 0.01, 0.99), 2))
    return model


def fit(docs: DataFrame, labels: DataFrame, most_rows: int = MOST_ROWS) -> Model | None:
    """Fit on the training part of ``docs`` (doc_id, text). Samples are the least by a hash of doc_id, at most ``most_rows``
    positives and twice as many unlabelled rows."""
    label = labels.select(F.col("doc_id").cast("long").alias("doc_id"), "quality").where("doc_id is not null and quality is not null").where(~held_out(F.col("doc_id")))
    label = label.groupBy("doc_id").agg(F.max("quality").alias("quality"))

    def sample(ids: DataFrame, most: int) -> list[int]:
        return [r[0] for r in ids.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most).collect()]

    here = docs.select("doc_id").where("doc_id is not null").where(~held_out(F.col("doc_id"))).distinct()
    good = sample(label.where("quality = 1").select("doc_id").join(here, "doc_id"), most_rows)
    if not good:
        return None
    free = sample(here, 2 * most_rows)
    wanted = sorted({*good, *free})
    x = feature_rows(docs.where(F.col("doc_id").isin(wanted)).groupBy("doc_id").agg(F.max("text").alias("text")))
    at = {d: i for i, d in enumerate(wanted)}
    positive, unlabelled = (x[[at[d] for d in ids]] for ids in (good, free))
    prior = class_prior(positive, unlabelled)
    return calibrate(nn_risk_fit(positive, unlabelled, prior), positive, unlabelled, prior)


def score(docs: DataFrame, model: Model | None) -> DataFrame:
    """doc_id, held_out, score, predicted of every row."""

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            if model is None:
                s = np.full(batch.num_rows, 0.5)
            else:
                s = model.score(np.stack([features(t or b"") for t in batch.column(1).cast(pa.binary()).to_pylist()]))
            return pa.RecordBatch.from_arrays([batch.column(0), pa.array(s.astype(np.float64))], ["doc_id", "score"])

        return step

    out = arrow_map(docs, make, "doc_id long, score double")
    return out.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def fit_and_score(docs: DataFrame, labels: DataFrame, most_rows: int = MOST_ROWS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    own = id_text(docs, id_col, text_col)
    return score(own, fit(own, labels, most_rows))


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """All columns of the rows that the classifier doesn't reject, in one pass over the texts."""
    model = fit(id_text(docs, "doc_id", "text"), labels)
    if model is None:
        return docs
    names = docs.columns
    at = names.index("text")

    def run(batches):
        from roamzone.llm.common import slices

        for batch in slices(batches, "text"):
            x = np.stack([features(t or b"") for t in batch.column(at).cast(pa.binary()).to_pylist()])
            yield batch.filter(pa.array(model.score(x) >= THRESHOLD))

    return docs.mapInArrow(run, docs.schema)
