"""Mixing sources to target weights by temperature, realised as budgeted block permutations.

A source with token share p gets weight p**t / sum(p**t). The exponent t in [0, 1]
is bisected so that the weights reach a target entropy (``target_entropy``, as a fraction
of the logarithm of the number of sources), or is the least one at which no source is
repeated more often than ``max_repeats`` within the budget.

Each source is cut into blocks by the hash of its ids. An epoch visits the
blocks in a seeded permutation. A source's quota is its weight times the budget:
whole epochs first, then whole blocks of the next epoch in its order, then
the documents of one last block in hash order as long as they fit. Only that last block is
ever summed document by document, so a hot source is no hot task.

Defined results: tokens are runs without white space; documents without any
(null, empty, blank) are left out, as are null ids, which cannot be named; rows
that share a ``doc_id`` are one document with the largest of their token numbers and the smallest of their sources;
a null source is a source of its own; with no document or no budget the result is empty. Ties in a hash go by
``doc_id``. Other columns are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .store import cut


def weights(tokens: list[int], t: float) -> list[float]:
    total = sum(tokens)
    raw = [(n / total) ** t for n in tokens]
    s = math.fsum(raw)
    return [r / s for r in raw]


def entropy(q: list[float]) -> float:
    return -math.fsum(x * math.log(x) for x in q if x > 0)


def bisect(done, steps: int = 60) -> float:
    """The least t in [0, 1] at which ``done`` holds; it must hold from some t on. 1 if nowhere before."""
    if done(0.0):
        return 0.0
    lo, hi = 0.0, 1.0
    for _ in range(steps):
        mid = (lo + hi) / 2
        lo, hi = (lo, mid) if done(mid) else (mid, hi)
    return hi


def exponent(tokens: list[int], budget: float, *, target_entropy: float | None = None, max_repeats: float | None = None) -> float:
    if target_entropy is not None:
        goal = target_entropy * math.log(len(tokens)) if len(tokens) > 1 else 0.0
        t = bisect(lambda t: entropy(weights(tokens, t)) <= goal)
    else:
        t = 0.0
    if max_repeats is not None:
        t = max(t, bisect(lambda t: all(q * budget <= max_repeats * n * (1 + 1e-12) for q, n in zip(weights(tokens, t), tokens))))
    return t


@dataclass
class MixPlan:
    exponent: float
    rows: list[tuple]  # source, tokens, weight, quota


def document_tokens(docs: DataFrame) -> DataFrame:
    """``doc_id, source, n_tokens`` of every document that has an id and a token."""
    n = F.regexp_count("text", F.lit(r"[^ \t\n\r\x0b\x0c]+")).cast("long")
    rows = docs.where("doc_id is not null and text is not null").select("doc_id", "source", n.alias("n_tokens")).where("n_tokens > 0")
    return rows.groupBy("doc_id").agg(F.min("source").alias("source"), F.max("n_tokens").alias("n_tokens"))


def plan(measured: DataFrame, budget_tokens: int | None, target_entropy: float | None, max_repeats: float | None) -> MixPlan:
    shares = measured.groupBy("source").agg(F.sum("n_tokens").alias("n")).collect()
    shares.sort(key=lambda r: (r.source is not None, r.source))
    tokens = [r.n for r in shares]
    if not tokens:
        return MixPlan(1.0, [])
    budget = sum(tokens) if budget_tokens is None else budget_tokens
    if max_repeats is not None:
        budget = min(budget, math.floor(max_repeats * sum(tokens)))
    t = exponent(tokens, budget, target_entropy=target_entropy, max_repeats=max_repeats)
    return MixPlan(t, [(r.source, r.n, q, math.floor(q * budget)) for r, q in zip(shares, weights(tokens, t))])


def mix(docs: DataFrame, *, budget_tokens: int | None = None, target_entropy: float | None = 0.9, max_repeats: float | None = 4.0, block_tokens: int = 1 << 16, seed: int = 1, broadcast_sources: int = 100_000) -> DataFrame:
    """``doc_id, source, n_tokens, epoch, block, turn``: one row for each time a document is drawn; ``turn`` is its block's place in the epoch."""
    spark = docs.sparkSession
    measured = cut(document_tokens(docs))
    made = plan(measured, budget_tokens, target_entropy, max_repeats)
    kind = dict(docs.dtypes)["source"]
    per_source = [(s, int(n), int(quota // n), int(quota % n), max(1, math.ceil(n / block_tokens))) for s, n, _, quota in made.rows]
    targets = spark.createDataFrame(per_source, f"t_source {kind}, t_tokens long, full_epochs long, rest long, n_blocks long")
    if len(per_source) <= broadcast_sources:
        targets = F.broadcast(targets)  # beyond that many the join is shuffled
    h = F.xxhash64(F.lit(seed), "doc_id")
    placed = measured.join(targets, F.col("source").eqNullSafe(F.col("t_source"))).drop("t_source", "t_tokens")
    placed = placed.withColumn("block", F.pmod(h, F.col("n_blocks"))).withColumn("h", F.xxhash64(F.lit(seed + 1), "doc_id"))
    blocks = placed.groupBy("source", "block").agg(F.sum("n_tokens").alias("block_tokens"), F.first("full_epochs").alias("full_epochs"), F.first("rest").alias("rest"))
    epochs = blocks.withColumn("epoch", F.explode(F.sequence(F.lit(0).cast("long"), F.col("full_epochs"))))
    order = Window.partitionBy("source", "epoch").orderBy(F.xxhash64(F.lit(seed + 2), "epoch", "block"), "block")
    visits = epochs.withColumn("turn", F.row_number().over(order) - 1).withColumn("before", F.sum("block_tokens").over(order) - F.col("block_tokens"))
    whole = (F.col("epoch") < F.col("full_epochs")) | (F.col("before") + F.col("block_tokens") <= F.col("rest"))
    visits = cut(visits.where((F.col("epoch") < F.col("full_epochs")) | (F.col("before") < F.col("rest"))).select("source", "block", "epoch", "turn", (F.col("rest") - F.col("before")).alias("room"), whole.alias("whole")))
    names = ["doc_id", "source", "n_tokens", "epoch", "block", "turn"]
    drawn = placed.select("doc_id", F.col("source").alias("d_source"), "n_tokens", "h", F.col("block").alias("d_block"))
    met = drawn.join(visits, F.col("d_source").eqNullSafe(F.col("source")) & (F.col("d_block") == F.col("block")))
    inside = Window.partitionBy("source", "block", "epoch").orderBy("h", "doc_id")
    last = met.where("not whole").withColumn("sum", F.sum("n_tokens").over(inside)).where("sum <= room").select(*names)
    return met.where("whole").select(*names).unionByName(last)
