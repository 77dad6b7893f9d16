"""Quality classifier: hashed word n-gram logistic regression trained with FTRL-proximal.

A row's features are the distinct hashed unigrams and bigrams of its tokens
(words and single marks, case kept). A score is the sparse dot product of those
indicators with the weights, so the model is one float array of 2**18 entries
whatever the corpus size. Training reads a bounded sample of labelled rows
(``sample_rows``, the first in hash order of ``doc_id``); a fifth of it is held
out to place the threshold: the highest one that still keeps ``keep_rate`` of the
good held-out rows. ``good`` means quality = 1 and, with ``reject_toxic``, toxic = 0.

Defined results: null, empty and blank texts score the bias alone; a null
``doc_id`` is carried through; a document labelled more than once is good only if
all its labels are; labels without document or with a null quality are ignored; without any usable label
the model has no weights and keeps every row. Rows are scored one by one: repeated
rows get repeated results. Columns besides ``doc_id`` and ``text`` are not read,
except that the stage passes every column of its input through unchanged.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernel as K
from .store import by_place, first_by_hash

BUCKET_BITS = 18


def features(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows and buckets of the distinct features, ordered by row and bucket."""
    start, end, row = K.tokens(buf, offs, marks=True)
    if len(start) == 0:
        return row, row
    h = K.token_hash(buf, start, end)
    with np.errstate(over="ignore"):
        pair = K.mix64(h[:-1] * np.uint64(3) + h[1:])
    same = row[:-1] == row[1:]
    rows = np.concatenate([row, row[:-1][same]])
    hashes = np.concatenate([h, pair[same]])
    key = (rows << BUCKET_BITS) | (hashes >> np.uint64(64 - BUCKET_BITS)).astype(np.int64)
    key.sort()
    key = key[K.run_starts(key)]
    return key >> BUCKET_BITS, key & ((1 << BUCKET_BITS) - 1)


@dataclass
class QualityModel:
    weights: np.ndarray
    bias: float = 0.0
    threshold: float = 0.0
    report: dict = field(default_factory=dict)

    def score(self, buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
        row, bucket = features(buf, offs)
        return self.bias + np.bincount(row, self.weights[bucket].astype(np.float64), len(offs) - 1)

    def score_rows(self, buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
        out = np.full(len(offs) - 1, self.bias)
        for lo, hi in K.slices(offs):
            o = offs[lo : hi + 1]
            out[lo:hi] = self.score(buf[o[0] : o[-1]], o - o[0])
        return out


def ftrl(bags: list[np.ndarray], y: np.ndarray, *, alpha: float = 0.5, beta: float = 1.0, l1: float = 4.0, l2: float = 1.0, epochs: int = 4, seed: int = 1) -> tuple[np.ndarray, float]:
    """Per-coordinate FTRL-proximal on sparse indicator rows; the bias is one more coordinate, without L1."""
    size = 1 << BUCKET_BITS
    z, n, zb, nb = np.zeros(size), np.zeros(size), 0.0, 0.0
    rng = np.random.default_rng(seed)

    def weights(zi, ni):
        return np.where(np.abs(zi) <= l1, 0.0, -(zi - np.sign(zi) * l1) / ((beta + np.sqrt(ni)) / alpha + l2))

    for _ in range(epochs):
        for i in rng.permutation(len(bags)):
            idx = bags[i]
            w, b = weights(z[idx], n[idx]), -zb / ((beta + np.sqrt(nb)) / alpha)
            g = 1 / (1 + np.exp(-np.clip(w.sum() + b, -35, 35))) - y[i]
            z[idx] += g - (np.sqrt(n[idx] + g * g) - np.sqrt(n[idx])) / alpha * w
            n[idx] += g * g
            zb += g - (np.sqrt(nb + g * g) - np.sqrt(nb)) / alpha * b
            nb += g * g
    return weights(z, n).astype(np.float32), float(-zb / ((beta + np.sqrt(nb)) / alpha))


def labelled_sample(docs: DataFrame, labels: DataFrame, size: int, seed: int, reject_toxic: bool) -> list:
    """At most ``size`` labelled texts. The ids are picked from the label table alone, so that only the texts picked are gathered."""
    bad = F.col("quality") != 1
    if reject_toxic:
        bad = bad | (F.coalesce("toxic", F.lit(0)) == 1)
    named = labels.where("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.min(F.when(bad, 0).otherwise(1)).alias("good"))
    picked = first_by_hash(named, "doc_id", size, seed, labels.count())
    joined = docs.select("doc_id", "text").where("text is not null").join(F.broadcast(picked), "doc_id")
    return sorted(joined.select("doc_id", "text", "good").collect(), key=lambda r: (r.doc_id, r.text))


def train(texts: list[str], good: list[int], *, holdout: float = 0.2, keep_rate: float = 0.995, seed: int = 1, **options) -> QualityModel:
    size = 1 << BUCKET_BITS
    if not texts:
        return QualityModel(np.zeros(size, np.float32), threshold=-np.inf)
    bags = []
    for t in texts:
        buf = np.frombuffer(t.encode(), np.uint8)
        bags.append(features(buf, np.array([0, len(buf)]))[1])
    y = np.array(good, float)
    order = np.random.default_rng(seed).permutation(len(bags))
    held, fit_on = np.split(order, [int(holdout * len(bags))])
    w, b = ftrl([bags[i] for i in fit_on], y[fit_on], seed=seed, **options)
    model = QualityModel(w, b, 0.0)
    score = np.array([b + w[bags[i]].sum(dtype=np.float64) for i in held])
    fine = np.sort(score[y[held] == 1])
    if len(fine):
        model.threshold = min(0.0, float(fine[int((1 - keep_rate) * len(fine))]))
    kept = score >= model.threshold
    model.report = {"held_out": len(held), "good_kept": float(kept[y[held] == 1].mean()) if len(fine) else None, "bad_rejected": float(1 - kept[y[held] == 0].mean()) if (y[held] == 0).any() else None, "accuracy": float((kept == (y[held] == 1)).mean()) if len(held) else None, "threshold": model.threshold}
    return model


def fit(docs: DataFrame, labels: DataFrame, *, sample_rows: int = 8000, reject_toxic: bool = True, seed: int = 1, **options) -> QualityModel:
    rows = labelled_sample(docs, labels, sample_rows, seed, reject_toxic)
    return train([r.text for r in rows], [r.good for r in rows], seed=seed, **options)


def classify(docs: DataFrame, model: QualityModel) -> DataFrame:
    """``doc_id, score, keep`` for every row; one narrow pass."""
    import pyarrow as pa

    sent = docs.sparkSession.sparkContext.broadcast(model)

    def score(batches):
        m = sent.value
        for batch in batches:
            buf, offs, _ = K.string_column(batch.column(1))
            s = m.score_rows(buf, offs)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.round(s, 6)), pa.array(s >= m.threshold)], ["doc_id", "score", "keep"])

    kind = dict(docs.dtypes)["doc_id"]
    return docs.select("doc_id", "text").mapInArrow(score, f"doc_id {kind}, score double, keep boolean")


def keep_good(docs: DataFrame, model: QualityModel) -> DataFrame:
    """The rows of ``docs`` that the model keeps, with all their columns, in one narrow pass."""
    import pyarrow as pa

    sent = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")
    docs, names, _ = by_place(docs)

    def select(batches):
        m = sent.value
        for batch in batches:
            buf, offs, _ = K.string_column(batch.column(at))
            yield batch.filter(pa.array(m.score_rows(buf, offs) >= m.threshold))

    return docs.mapInArrow(select, T.StructType([T.StructField(f.name, f.dataType, True) for f in docs.schema])).toDF(*names)
