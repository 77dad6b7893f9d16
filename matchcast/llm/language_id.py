"""Language identification with averaged hashed subword embeddings.

A document is the mean of the embeddings of its byte n-grams (n = 2, 3, 4, over
lower-cased text in which each run of non-letters is one boundary mark), followed by a linear softmax.
Embeddings and softmax are trained together by stochastic gradient descent in
numpy on a bounded sample of labelled rows. As the layer behind the mean is
linear, scoring uses the product table (buckets x languages), which is the whole
model that travels to the workers: 65,536 x languages floats at any corpus size.

Rejection is calibrated on held-out rows of the sample: a temperature fitted by
likelihood makes the confidences honest, and the threshold is the least one at
which the rows still accepted are right as often as ``target_precision`` asks.

Defined results: a null, empty or letterless text has language ``und``, confidence 0 and
is not accepted; a null ``doc_id`` is carried through; every row is scored by
itself, so repeated rows give repeated results; columns other than ``doc_id``,
``text`` and ``lang`` are not read. With no labelled row at all every row is ``und``.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .store import first_by_hash

LETTER = np.zeros(256, bool)
LETTER[[*range(65, 91), *range(97, 123), *range(128, 256)]] = True
_FOLD = np.where(LETTER, np.arange(256), 32).astype(np.uint8)
BUCKET_BITS = 16
ORDERS = (2, 3, 4)


def subword_buckets(buf: np.ndarray, offs: np.ndarray):
    """For each n: the bucket at every start, and each row's range of starts."""
    r = (K.RANDOM_BYTE[_FOLD[buf]] >> np.uint64(32)).astype(np.uint32)
    h, step = r.copy(), np.uint32(0x9E3779B1)
    scale = np.uint32(1)
    for n in range(2, max(ORDERS) + 1):
        if len(h) <= 1:
            return
        with np.errstate(over="ignore"):
            scale = np.uint32((int(scale) * int(step)) & 0xFFFFFFFF)
            h = h[:-1] + scale * r[n - 1 :]
            mixed = (h ^ (h >> np.uint32(15))) * np.uint32(0x85EBCA6B)
        if n in ORDERS:
            yield n, (mixed >> np.uint32(32 - BUCKET_BITS)).astype(np.int64), offs[:-1], np.maximum(offs[:-1], offs[1:] - n + 1)


def letter_counts(buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
    return np.diff(np.concatenate([[0], np.cumsum(LETTER[buf])])[offs])


@dataclass
class LanguageModel:
    languages: list[str]
    table: np.ndarray  # buckets x languages, float32
    bias: np.ndarray
    temperature: float = 1.0
    threshold: float = 0.5
    held_out_accuracy: float = float("nan")
    report: dict = field(default_factory=dict)

    def logits(self, buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
        n, c = len(offs) - 1, len(self.languages)
        total, count = np.zeros((n, c)), np.zeros(n)
        for _, bucket, lo, hi in subword_buckets(buf, offs):
            count += hi - lo
            for k in range(c):
                total[:, k] += K.segment_sum(self.table[:, k][bucket], lo, hi)
        return total / np.maximum(count, 1)[:, None] + self.bias

    def predict(self, buf: np.ndarray, offs: np.ndarray):
        """Index of the best language, its calibrated confidence, and whether it is accepted."""
        z = self.logits(buf, offs) / self.temperature
        z -= z.max(1, keepdims=True)
        p = np.exp(z)
        p /= p.sum(1, keepdims=True)
        best = p.argmax(1)
        confidence = p[np.arange(len(best)), best]
        blank = letter_counts(buf, offs) == 0
        confidence[blank] = 0.0
        return np.where(blank, -1, best), confidence, (confidence >= self.threshold) & ~blank


def labelled_sample(docs: DataFrame, size: int, seed: int) -> list:
    """At most ``size`` labelled rows, the first in hash order of ``doc_id``: the same rows under any partitioning."""
    rows = docs.select("doc_id", "text", "lang").where("lang is not null and length(text) > 0")
    about = docs.where("lang is not null").count()
    return first_by_hash(rows, "doc_id", size, seed, about).select("text", "lang").collect()


def train(texts: list[str], labels: list[str], *, dim: int = 16, epochs: int = 5, rate: float = 0.5, holdout: float = 0.2, target_precision: float = 0.99, floor: float = 0.5, seed: int = 1) -> LanguageModel:
    """Embeddings and softmax by plain SGD; temperature and threshold on the held-out share."""
    languages = sorted(set(labels))
    c, b = len(languages), 1 << BUCKET_BITS
    if not texts:
        return LanguageModel([], np.zeros((b, 0), np.float32), np.zeros(0))
    rng = np.random.default_rng(seed)
    bags = []
    for t in texts:
        buf = np.frombuffer(t.lower().encode(), np.uint8)
        offs = np.array([0, len(buf)])
        got = [bucket[lo[0] : hi[0]] for _, bucket, lo, hi in subword_buckets(buf, offs)]
        idx, cnt = np.unique(np.concatenate(got) if got else np.zeros(0, np.int64), return_counts=True)
        bags.append((idx, (cnt / max(1, cnt.sum())).astype(np.float32)))
    y = np.array([languages.index(x) for x in labels])
    order = rng.permutation(len(texts))
    n_held = int(holdout * len(texts))
    held, fit = order[:n_held], order[n_held:]
    emb = rng.uniform(-1 / dim, 1 / dim, (b, dim)).astype(np.float32)
    out, bias = np.zeros((dim, c), np.float32), np.zeros(c, np.float32)
    steps, done = epochs * len(fit), 0
    for _ in range(epochs):
        for i in rng.permutation(fit):
            idx, w = bags[i]
            lr, done = rate * (1 - done / steps), done + 1
            if len(idx) == 0:
                continue
            x = w @ emb[idx]
            z = x @ out + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y[i]] -= 1
            back = out @ p
            out -= lr * np.outer(x, p)
            bias -= lr * 0.1 * p
            # the mean spreads a gradient thin over its n-grams; scaling by their number undoes that
            emb[idx] -= (lr * len(idx) * w)[:, None] * back[None, :] * 0.1
    model = LanguageModel(languages, np.ascontiguousarray((emb @ out).astype(np.float32)), bias.astype(np.float64))
    model.table = np.asfortranarray(model.table)
    if n_held:
        calibrate(model, [texts[i] for i in held], y[held], target_precision, floor)
    return model


def calibrate(model: LanguageModel, texts: list[str], y: np.ndarray, target_precision: float, floor: float) -> None:
    parts = [t.lower().encode() for t in texts]
    buf = np.frombuffer(b"".join(parts), np.uint8)
    offs = np.concatenate([[0], np.cumsum([len(p) for p in parts])])
    z = model.logits(buf, offs)

    def nll(t: float) -> float:
        s = z / t
        s = s - s.max(1, keepdims=True)
        return float((np.log(np.exp(s).sum(1)) - s[np.arange(len(y)), y]).mean())

    model.temperature = float(min(np.geomspace(0.25, 4, 81), key=nll))
    best, confidence, _ = model.predict(buf, offs)
    right = best == y
    model.held_out_accuracy = float(right.mean())
    model.threshold = 1.0
    for t in [floor, *np.sort(confidence[confidence > floor])]:
        accepted = confidence >= t
        if accepted.any() and right[accepted].mean() >= target_precision:
            model.threshold = float(t)
            break
    model.report = {"held_out": len(y), "accuracy": model.held_out_accuracy, "temperature": model.temperature, "threshold": model.threshold}


def fit(docs: DataFrame, *, sample_rows: int = 2000, seed: int = 1, **options) -> LanguageModel:
    rows = labelled_sample(docs, sample_rows, seed)
    return train([r.text for r in rows], [r.lang for r in rows], seed=seed, **options)


def detect(docs: DataFrame, model: LanguageModel, extra: Column | None = None) -> DataFrame:
    """``doc_id, lang, predicted, confidence, accepted`` for every row of ``docs``; one narrow pass, no shuffle."""
    import pyarrow as pa

    sent = docs.sparkSession.sparkContext.broadcast(model)

    def score(batches):
        m = sent.value
        names = np.array([*m.languages, "und"], object)
        for batch in batches:
            buf, offs, null = K.string_column(batch.column(2))
            best, conf, ok = np.full(len(null), -1), np.zeros(len(null)), np.zeros(len(null), bool)
            if m.languages:
                for lo, hi in K.slices(offs):
                    o = offs[lo : hi + 1]
                    best[lo:hi], conf[lo:hi], ok[lo:hi] = m.predict(buf[o[0] : o[-1]], o - o[0])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(names[best], pa.string()), pa.array(np.round(conf, 6)), pa.array(ok)], ["doc_id", "lang", "predicted", "confidence", "accepted"])

    kind = dict(docs.dtypes)["doc_id"]
    return docs.select("doc_id", "lang", F.lower("text").alias("text")).mapInArrow(score, f"doc_id {kind}, lang string, predicted string, confidence double, accepted boolean")
