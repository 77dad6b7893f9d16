"""Document fingerprints: digests of statistically improbable features.

A feature is a window of 64 bytes. Its entropy falls into one of 1,000 bins; bins
are ranked by how rare they are among all windows of all documents, rarest
first (bins of nearly constant windows never count). In every neighbourhood of 64
consecutive windows the leftmost of the lowest rank scores a point, and a window with
16 points is selected. Selected features set five bits each in a chain of
2,048-bit Bloom filters of 160 features.

Two filters compare by their common bits above what chance would give, scaled to
0..100; two digests by the mean, over the filters of the shorter chain, of the best score in the other.

``fingerprints`` yields every document's digest and its best match among all documents that share
a selected feature with it, whichever of the two is longer or comes first. Lists of the holders of a feature are complete; equal digests are
one member of a list, lists with the same members are one list, and all members of a list are compared, hot
lists by matrix products, without any cap. Each list leaves the best matches of its members only, so what is moved
grows with the postings, not with the pairs. Documents without a common feature overlap by chance alone and do not match.

Defined results: texts under 127 bytes (null and empty ones too) have no whole neighbourhood and an empty digest, which
matches nothing; a null ``doc_id`` keeps its digest but is not compared; every
row has its own digest and match, and rows that share a ``doc_id`` do not match one another; ties between windows go to the leftmost,
between matches to the smallest ``doc_id``; other columns are not read.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .store import cut

WINDOW, NEAR, POINTS = 64, 64, 16
BINS, LOWEST_BIN = 1000, 100
FILTER_BITS, FILTER_FEATURES, SUB_HASHES = 2048, 160, 5
_ONE = 1 << 20
_n = np.arange(WINDOW + 1, dtype=np.float64)
_NLOGN = np.where(_n > 0, _n * np.log2(np.maximum(_n, 1)), 0)
#: What one more occurrence adds to the sum of n log n, in fixed point.
_GAIN = np.round(np.diff(_NLOGN) * _ONE).astype(np.int64)


def entropy_bins(buf: np.ndarray) -> np.ndarray:
    """Bin of the window that starts at each position (len - 63 of them), by running sums."""
    n = len(buf)
    if n < WINDOW:
        return np.zeros(0, np.int64)
    order = np.argsort(buf, kind="stable")
    key = buf[order].astype(np.int64) * (n + WINDOW) + order
    back = np.empty(n, np.int64)
    ahead = np.empty(n, np.int64)
    rank = np.arange(n)
    back[order] = rank - np.searchsorted(key, key - (WINDOW - 1), "left")
    ahead[order] = np.searchsorted(key, key + (WINDOW - 1), "right") - 1 - rank
    # sliding by one byte takes the gain of the byte that leaves and gives that of the one that enters
    enter = np.cumsum(_GAIN[back])
    leave = np.concatenate([[0], np.cumsum(_GAIN[ahead])[: n - WINDOW]])
    first = int(_GAIN[_first_counts(buf[:WINDOW])].sum())
    total = first + (enter[WINDOW - 1 :] - enter[WINDOW - 1]) - leave
    entropy = np.log2(WINDOW) - total / (_ONE * WINDOW)
    return np.clip((entropy / np.log2(WINDOW) * BINS).astype(np.int64), 0, BINS - 1)


def _first_counts(head: np.ndarray) -> np.ndarray:
    """For each byte of the first window, how often it stood there before."""
    order = np.argsort(head, kind="stable")
    s = head[order]
    starts = K.run_starts(s)
    out = np.empty(len(head), np.int64)
    out[order] = np.arange(len(head)) - np.repeat(starts, np.diff(np.append(starts, len(s))))
    return out


def _inside(offs: np.ndarray, n: int, reach: int) -> np.ndarray:
    """Which starts, of those 0..n-1, have ``reach`` bytes left in their own row."""
    step = np.zeros(n + 1, np.int64)
    lo, hi = np.minimum(offs[:-1], n), np.clip(offs[1:] - reach + 1, 0, n)
    fits = hi > lo
    np.add.at(step, lo[fits], 1)
    np.add.at(step, hi[fits], -1)
    return np.cumsum(step[:-1]) > 0


def bin_histogram(docs: DataFrame) -> np.ndarray:
    """How many windows of all documents fall into each bin."""
    import pyarrow as pa

    def count(batches):
        total = np.zeros(BINS, np.int64)
        for batch in batches:
            buf, offs, _ = K.string_column(batch.column(0))
            for lo, hi in K.slices(offs):
                o = offs[lo : hi + 1]
                b = entropy_bins(buf[o[0] : o[-1]])
                if len(b):
                    total += np.bincount(b[_inside(o - o[0], len(b), WINDOW)], minlength=BINS)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(BINS)), pa.array(total)], ["bin", "n"])

    rows = docs.where("text is not null").select("text").mapInArrow(count, "bin long, n long").groupBy("bin").agg(F.sum("n").alias("n")).collect()
    out = np.zeros(BINS, np.int64)
    for r in rows:
        out[r.bin] = r.n
    return out


def bin_ranks(histogram: np.ndarray) -> np.ndarray:
    """Rank of each bin, rarest first; ``BINS`` for bins that never count."""
    rank = np.empty(BINS, np.int64)
    rank[np.lexsort((np.arange(BINS), histogram))] = np.arange(BINS)
    rank[:LOWEST_BIN] = BINS
    return rank


def select_features(buf: np.ndarray, offs: np.ndarray, ranks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row and hash of the selected features, in order of position, each distinct one of a row once."""
    none = np.zeros(0, np.int64), np.zeros(0, np.uint64)
    bins = entropy_bins(buf)
    n = len(bins) - NEAR + 1
    if n <= 0:
        return none
    rank = ranks[bins]
    low = (rank << 40) | np.arange(len(bins))
    step = 1
    while step < NEAR:
        low = np.minimum(low[:-step], low[step:])
        step *= 2
    low = low[_inside(offs, n, WINDOW + NEAR - 1)]
    low = low[(low >> 40) < BINS] & ((1 << 40) - 1)
    at = np.flatnonzero(np.bincount(low, minlength=1) >= POINTS)
    if len(at) == 0:
        return none
    row = np.searchsorted(offs, at, "right") - 1
    h = K.range_hash(K.prefix_hash(K.RANDOM_BYTE[buf]), at, at + WINDOW)
    order = np.lexsort((at, h, row))
    r, x = row[order], h[order]
    new = np.ones(len(order), bool)
    new[1:] = (r[1:] != r[:-1]) | (x[1:] != x[:-1])
    keep = np.sort(order[new])
    return row[keep], h[keep]


def digest(h: np.ndarray) -> bytes:
    """Chained filters of one document's features, 256 bytes each."""
    if len(h) == 0:
        return b""
    which = np.arange(len(h)) // FILTER_FEATURES
    bits = np.zeros((int(which[-1]) + 1, FILTER_BITS), np.uint8)
    for j in range(SUB_HASHES):
        bits[which, ((h >> np.uint64(11 * j)) & np.uint64(FILTER_BITS - 1)).astype(np.int64)] = 1
    return np.packbits(bits, axis=1).tobytes()


def similarity(a: bytes, b: bytes) -> int:
    """0..100; 0 if either digest is empty."""
    if not a or not b:
        return 0
    x, y = (np.unpackbits(np.frombuffer(d, np.uint8).reshape(-1, FILTER_BITS // 8), axis=1).astype(np.float32) for d in (a, b))
    if len(x) > len(y):
        x, y = y, x
    common, most = x @ y.T, np.minimum.outer(x.sum(1), y.sum(1))
    chance = np.outer(x.sum(1), y.sum(1)) / FILTER_BITS
    floor = chance + 0.3 * (most - chance)
    score = np.where(common > floor, (common - floor) / np.maximum(most - floor, 1e-9), 0)
    return int(np.floor(100 * score.max(1).mean(dtype=np.float64) + 1e-6))


def digests(docs: DataFrame, ranks: np.ndarray) -> DataFrame:
    """``doc_id, n_features, digest, features``: the features are the hashes of all that were selected."""
    import pyarrow as pa

    def make(batches):
        for batch in batches:
            buf, offs, _ = K.string_column(batch.column(1))
            for lo, hi in K.slices(offs):
                o = offs[lo : hi + 1]
                row, h = select_features(buf[o[0] : o[-1]], o - o[0], ranks)
                edge = np.searchsorted(row, np.arange(hi - lo + 1))
                made = [digest(h[a:b]) for a, b in zip(edge[:-1], edge[1:])]
                features = pa.ListArray.from_arrays(pa.array(edge.astype(np.int32)), pa.array(h.view(np.int64)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(np.diff(edge).astype(np.int64)), pa.array(made, pa.binary()), features], ["doc_id", "n_features", "digest", "features"])

    kind = dict(docs.dtypes)["doc_id"]
    return docs.select("doc_id", "text").mapInArrow(make, f"doc_id {kind}, n_features long, digest binary, features array<long>")


def shared_lists(posted: DataFrame) -> DataFrame:
    """``list, node``: the holders of each feature that two or more nodes have; lists are named by their members. ``posted`` is ``feature, node``."""
    import pyarrow as pa

    def meet(batches):
        held = np.zeros((0, 2), np.int64)  # the run still open at the end of a batch
        for batch in batches:
            rows = np.stack([np.asarray(batch.column(k)) for k in range(2)], 1)
            rows = np.concatenate([held, rows]) if len(held) else rows
            if len(rows):
                open_at = int(np.searchsorted(rows[:, 0], rows[-1, 0]))
                yield from lists(rows[:open_at])
                held = rows[open_at:]
        yield from lists(held)

    def lists(rows):
        new = np.ones(len(rows), bool)
        new[1:] = (rows[1:] != rows[:-1]).any(1)
        rows = rows[new]
        start = K.run_starts(rows[:, 0])
        size = np.diff(np.append(start, len(rows)))
        if not (size > 1).any():
            return
        with np.errstate(over="ignore"):
            name = K.mix64(np.add.reduceat(K.mix64(rows[:, 1].view(np.uint64)), start) + size.astype(np.uint64))
        many = np.flatnonzero(size > 1)
        many = many[np.unique(name[many], return_index=True)[1]]
        took = np.zeros(len(size), bool)
        took[many] = True
        inside = np.repeat(took, size)
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(name, size)[inside].view(np.int64)), pa.array(rows[inside, 1])], ["list", "node"])

    met = posted.repartition("feature").sortWithinPartitions("feature", "node").mapInArrow(meet, "list long, node long")
    return met.distinct()


def _overlaps(bits: list[np.ndarray], lo: int, hi: int) -> np.ndarray:
    """``similarity`` of members lo..hi-1, one row each, with all members; -1 with itself."""
    n = np.array([len(b) for b in bits])
    edge = np.append(0, np.cumsum(n))
    x = np.unpackbits(np.concatenate(bits[lo:hi]), axis=1).astype(np.float32)
    x_at, x_bits = edge[lo:hi] - edge[lo], x.sum(1)
    out = np.empty((hi - lo, len(bits)), np.int8)
    a = 0
    while a < len(bits):
        b = max(a + 1, int(np.searchsorted(edge, edge[a] + 1024, "right")) - 1)
        y = np.unpackbits(np.concatenate(bits[a:b]), axis=1).astype(np.float32)
        y_at, y_bits = edge[a:b] - edge[a], y.sum(1)
        common, most = x @ y.T, np.minimum.outer(x_bits, y_bits)
        chance = np.outer(x_bits, y_bits) / FILTER_BITS
        floor = chance + 0.3 * (most - chance)
        score = np.where(common > floor, (common - floor) / np.maximum(most - floor, 1e-9), 0)
        # the mean over the shorter chain of the best in the other
        mine = np.add.reduceat(np.maximum.reduceat(score, y_at, axis=1).astype(np.float64), x_at, axis=0) / n[lo:hi, None]
        other = np.add.reduceat(np.maximum.reduceat(score, x_at, axis=0).astype(np.float64), y_at, axis=1) / n[None, a:b]
        out[:, a:b] = np.floor(100 * np.where(n[lo:hi, None] <= n[None, a:b], mine, other) + 1e-6)
        a = b
    out[np.arange(hi - lo), np.arange(lo, hi)] = -1
    return out


def best_in_list(found: list[bytes], least: list, second: list):
    """Member, match and overlap of the best match of every member, and of the best under another ``doc_id`` than that.

    A member stands for all documents of its digest, of which it offers the two smallest ids: whoever must not
    be matched with the one takes the other."""
    bits = [np.frombuffer(d, np.uint8).reshape(-1, FILTER_BITS // 8) for d in found]
    offers = sorted([(i, k) for k, i in enumerate(least)] + [(i, k) for k, i in enumerate(second) if i is not None])
    ids, whose = [i for i, _ in offers], np.array([k for _, k in offers])
    same = np.cumsum([False] + [a != b for a, b in zip(ids, ids[1:])])
    edge = np.append(0, np.cumsum([len(b) for b in bits]))
    lo = 0
    while lo < len(bits):
        hi = max(lo + 1, int(np.searchsorted(edge, edge[lo] + 512, "right")) - 1)
        rated = _overlaps(bits, lo, hi)[:, whose]
        row = np.arange(hi - lo)
        first = rated.argmax(1)
        top = rated[row, first]
        rated[same[None, :] == same[first][:, None]] = -1
        next_ = rated.argmax(1)
        for at, value in ((first, top), (next_, rated[row, next_])):
            yield from ((lo + r, ids[at[r]], int(value[r])) for r in np.flatnonzero(value >= 0))
        lo = hi


def best_matches(listed: DataFrame) -> DataFrame:
    """``node, match_id, overlap`` from ``list, node, digest, least, second``: the offers that each list makes its members."""
    import pyarrow as pa

    kind = dict(listed.dtypes)["least"]

    def rate(batches):
        held, name = [], None  # the run still open at the end of a batch
        for batch in batches:
            lists = np.asarray(batch.column(0))
            starts = K.run_starts(lists)
            out = []
            for a, b in zip(starts, np.append(starts[1:], len(lists))):
                if lists[a] != name:
                    out += run(held)
                    held, name = [], lists[a]
                held.append(batch.slice(a, b - a))
            if out:
                yield packed(out, batch.column(3).type)
        if held and (out := run(held)):
            yield packed(out, held[0].column(3).type)

    def run(held):
        if not held:
            return []
        node, found, least, second = ([x for part in held for x in part.column(k).to_pylist()] for k in range(1, 5))
        return [(node[k], i, n) for k, i, n in best_in_list(found, least, second)]

    def packed(out, id_type):
        node, match, overlap = zip(*out)
        return pa.RecordBatch.from_arrays([pa.array(node, pa.int64()), pa.array(match, id_type), pa.array(overlap, pa.int64())], ["node", "match_id", "overlap"])

    return listed.select("list", "node", "digest", "least", "second").repartition("list").sortWithinPartitions("list").mapInArrow(rate, f"node long, match_id {kind}, overlap long")


def fingerprints(docs: DataFrame) -> DataFrame:
    """``doc_id, n_features, digest, match_id, overlap``."""
    # a digest is named by a hash of itself
    made = cut(digests(docs, bin_ranks(bin_histogram(docs))).withColumn("node", F.xxhash64("digest")))
    named = made.where("doc_id is not null and n_features > 0")
    holders = named.select("node", "doc_id").distinct()
    least = holders.groupBy("node").agg(F.min("doc_id").alias("least"))
    second = holders.join(least, "node").where("doc_id <> least").groupBy("node").agg(F.min("doc_id").alias("second"))
    nodes = cut(least.join(second, "node", "left"))
    lists = shared_lists(named.select(F.explode("features").alias("feature"), "node"))
    # one row of each digest, that of its smallest holder, gives the bytes
    found = named.select("node", "doc_id", "digest").join(nodes.withColumnRenamed("node", "head"), (F.col("node") == F.col("head")) & (F.col("doc_id") == F.col("least")))
    found = found.groupBy("node").agg(F.first("digest").alias("digest"), F.first("least").alias("least"), F.first("second").alias("second"))
    offers = best_matches(lists.join(found, "node"))
    copies = nodes.where("second is not null").select("node", F.explode(F.array("least", "second")).alias("match_id"), F.lit(100).cast("long").alias("overlap"))
    rated = holders.join(offers.unionByName(copies), "node").where("match_id <> doc_id")
    best = rated.groupBy("doc_id", "node").agg(F.min(F.struct((-F.col("overlap")).alias("less"), "match_id")).alias("best"))
    return made.join(best, ["doc_id", "node"], "left").select("doc_id", "n_features", "digest", F.col("best.match_id").alias("match_id"), (-F.col("best.less")).alias("overlap"))
