"""SimHash near-duplicates through a byte-position inverted index with count filtering.

A signature has 256 bits: every distinct word (lower-cased, marks left out) votes
on each bit with the square root of its frequency. Two signatures within
``radius`` = 29 bits agree on at least 32 - 29 = 3 of their 32 bytes, position by
position; that is the guaranteed minimum of the count filter.

Posting lists of single bytes would hold a 256th of the corpus each, so a posting
list is addressed by three positional bytes at once: ``keys`` triples of positions
(disjoint within a round). Whatever shares a list gets its shared positional bytes
tallied, pairs under the minimum are dropped, and the rest are verified by
Hamming distance. All members of a list are compared, hot lists by matrix
products, without any cap; identical signatures are collapsed before, so
thousands of exact copies are one posting. A list reports a spanning forest of its verified
pairs, which has the same connected components as all of them. Pairs close to
the radius share 12 bytes or so, hence each of 64 triples with probability 0.04: recall against brute force is
tested to be above 0.9 over all pairs within the radius, and near 1 below 24 bits.

A group is a connected component of verified pairs; its smallest ``doc_id`` stays.

Defined results: null, empty and wordless texts have no signature and are in no group; rows with a null
``doc_id`` cannot be named, are in no group and stay; rows that share a ``doc_id`` are versions of one
document, of which ``deduplicate`` keeps one; ties have no effect, as groups
depend on the set of signatures alone; further columns are only passed through.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernel as K
from .store import by_place, cut

BITS, BYTES, RADIUS = 256, 32, 29
MINIMUM = BYTES - RADIUS
#: Bits of a sort key that hold the row; the word's hash keeps the other 40 whatever the number of rows, or equal texts would differ.
ROW_BITS = 24
_SEEDS = K.mix64(np.arange(11, 15, dtype=np.uint64))
POPCOUNT = np.array([bin(i).count("1") for i in range(256)], np.uint8)


def signatures(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Signature bytes (rows x 32) and the number of distinct words of each row."""
    n = len(offs) - 1
    out, count = np.zeros((n, BYTES), np.uint8), np.zeros(n, np.int64)
    start, end, row = K.tokens(buf, offs, marks=False)
    if len(start) == 0:
        return out, count
    if n > 1 << ROW_BITS:
        parts = [signatures(buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]) for lo, hi in ((0, n // 2), (n // 2, n))]
        return np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
    bits = ROW_BITS
    with np.errstate(over="ignore"):
        key = (row.astype(np.uint64) << np.uint64(64 - bits)) | (K.token_hash(buf, start, end) >> np.uint64(bits))
    key.sort()
    first = K.run_starts(key)
    weight = np.sqrt(np.diff(np.append(first, len(key)))).astype(np.float32)
    key = key[first]
    row = (key >> np.uint64(64 - bits)).astype(np.int64)
    with np.errstate(over="ignore"):
        word = key << np.uint64(bits)
        wide = np.stack([K.mix64(word ^ s) for s in _SEEDS], 1).view(np.uint8).reshape(len(key), BYTES)
    count = np.bincount(row, minlength=n)
    edge = np.concatenate([[0], np.cumsum(count)])
    for i in np.flatnonzero(count):
        a, b = edge[i], edge[i + 1]
        total = np.zeros(BITS)
        for lo in range(a, b, 8192):
            hi = min(b, lo + 8192)
            w = weight[lo:hi]
            # votes are +1 and -1: twice the weight of the ones, less all weight
            total += 2.0 * (w @ np.unpackbits(wide[lo:hi], axis=1).astype(np.float32)) - w.sum(dtype=np.float64)
        out[i] = np.packbits(total > 0)
    return out, count


def triples(keys: int, seed: int = 7) -> np.ndarray:
    """``keys`` triples of byte positions; within a round of ten they are disjoint."""
    rng = np.random.default_rng(seed)
    rounds = [rng.permutation(BYTES)[: BYTES // 3 * 3].reshape(-1, 3) for _ in range(-(-keys // (BYTES // 3)))]
    return np.concatenate(rounds)[:keys]


def signature_table(docs: DataFrame) -> DataFrame:
    """``doc_id, s0, s1, s2, s3``: the signature as four longs, for rows that have an id and a word."""
    import pyarrow as pa

    def sign(batches):
        for batch in batches:
            buf, offs, _ = K.string_column(batch.column(1))
            for lo, hi in K.slices(offs):
                o = offs[lo : hi + 1]
                sig, count = signatures(buf[o[0] : o[-1]], o - o[0])
                has = np.flatnonzero(count)
                words = np.ascontiguousarray(sig[has]).view("<i8").reshape(len(has), 4)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(has + lo)), *(pa.array(words[:, k]) for k in range(4))], ["doc_id", "s0", "s1", "s2", "s3"])

    kind = dict(docs.dtypes)["doc_id"]
    rows = docs.where("doc_id is not null and text is not null").select("doc_id", F.lower("text").alias("text"))
    return rows.mapInArrow(sign, f"doc_id {kind}, s0 long, s1 long, s2 long, s3 long")


def _forest(n: int, a: np.ndarray, b: np.ndarray) -> list[int]:
    """Indices of edges that join two trees, in order."""
    parent = list(range(n))

    def find(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    kept = []
    for i, (x, y) in enumerate(zip(a.tolist(), b.tolist())):
        x, y = find(x), find(y)
        if x != y:
            parent[max(x, y)] = min(x, y)
            kept.append(i)
    return kept


def _tally(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Shared positional bytes of each pair."""
    return (a == b).sum(1)


def verified_edges(sig: np.ndarray, first: np.ndarray, end: np.ndarray, radius: int = RADIUS) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs within ``radius`` inside the runs [first, end) of ``sig``; a spanning forest for each long run."""
    size = end - first
    left, right = [], []
    for length in range(2, 9):  # short runs: all of one length at a time
        run = first[size == length]
        for x in range(length if len(run) else 0):
            for y in range(x + 1, length):
                a, b = run + x, run + y
                enough = _tally(sig[a], sig[b]) >= BYTES - radius
                a, b = a[enough], b[enough]
                close = POPCOUNT[sig[a] ^ sig[b]].sum(1, dtype=np.int64) <= radius
                left.append(a[close])
                right.append(b[close])
    for lo, hi in zip(first[size > 8].tolist(), end[size > 8].tolist()):
        n = hi - lo
        signs = np.unpackbits(sig[lo:hi], axis=1).astype(np.float32) * 2 - 1
        got_a, got_b = [], []
        for i in range(0, n, 1024):
            for j in range(i, n, 1024):
                # the product of signs is 256 - 2 * distance
                a, b = np.nonzero(signs[i : i + 1024] @ signs[j : j + 1024].T >= BITS - 2 * radius)
                a, b = a + i, b + j
                up = a < b
                a, b = a[up], b[up]
                enough = _tally(sig[lo + a], sig[lo + b]) >= BYTES - radius
                a, b = a[enough], b[enough]
                if len(a):
                    keep = _forest(n, a, b)
                    got_a.append(a[keep])
                    got_b.append(b[keep])
        if got_a:
            a, b = np.concatenate(got_a), np.concatenate(got_b)
            keep = _forest(n, a, b)
            left.append(a[keep] + lo)
            right.append(b[keep] + lo)
    none = np.zeros(0, np.int64)
    return (np.concatenate(left), np.concatenate(right)) if left else (none, none)


def edges(nodes: DataFrame, *, keys: int = 64, radius: int = RADIUS) -> DataFrame:
    """``a, b``: node pairs verified within the radius. ``nodes`` is ``node, s0..s3`` with distinct signatures."""
    import pyarrow as pa

    places = triples(keys)

    def post(batches):
        for batch in batches:
            sig = np.stack([np.asarray(batch.column(k)) for k in range(1, 5)], 1).astype("<i8").view(np.uint8).reshape(-1, BYTES)
            for k, p in enumerate(places):
                key = (np.int64(k) << 24) | (sig[:, p[0]].astype(np.int64) << 16) | (sig[:, p[1]].astype(np.int64) << 8) | sig[:, p[2]]
                yield pa.RecordBatch.from_arrays([pa.array(key), *batch.columns], ["key", "node", "s0", "s1", "s2", "s3"])

    def compare(batches):
        held = np.zeros((0, 6), np.int64)  # the run still open at the end of a batch
        for batch in batches:
            rows = np.stack([np.asarray(batch.column(k)) for k in range(6)], 1).astype(np.int64)
            rows = np.concatenate([held, rows]) if len(held) else rows
            if len(rows):
                open_at = int(np.searchsorted(rows[:, 0], rows[-1, 0]))
                yield from pairs(rows[:open_at])
                held = rows[open_at:]
        yield from pairs(held)

    def pairs(rows):
        starts = K.run_starts(rows[:, 0])
        ends = np.append(starts[1:], len(rows))
        many = ends - starts > 1
        if not many.any():
            return
        sig = np.ascontiguousarray(rows[:, 2:]).view(np.uint8).reshape(-1, BYTES)
        a, b = verified_edges(sig, starts[many], ends[many], radius)
        if len(a):
            x, y = rows[a, 1], rows[b, 1]
            both = np.unique(np.stack([np.minimum(x, y), np.maximum(x, y)], 1), axis=0)
            yield pa.RecordBatch.from_arrays([pa.array(both[:, 0]), pa.array(both[:, 1])], ["a", "b"])

    posted = nodes.select("node", "s0", "s1", "s2", "s3").mapInArrow(post, "key long, node long, s0 long, s1 long, s2 long, s3 long")
    met = posted.repartition("key").sortWithinPartitions("key").mapInArrow(compare, "a long, b long")
    return met.distinct()


def components(pairs: DataFrame) -> DataFrame:
    """``node, root``: the least node reachable, for every node that has an edge.

    Alternates hooking every node to its least neighbour's root and halving the
    paths to the roots; rounds grow with the logarithm of a component's width. Each
    round is a written table, so a lost executor costs one round at most.
    """
    both = cut(pairs.select(F.col("a").alias("x"), F.col("b").alias("y")).union(pairs.select("b", "a")))
    roots = cut(both.groupBy("x").agg(F.min("y").alias("m")).select(F.col("x").alias("node"), F.least("x", "m").alias("root")))
    while True:
        # the least root among a node and its neighbours, offered to the node and to its present root
        seen = both.join(roots, both.y == roots.node).select("x", F.col("root").alias("offer"))
        best = seen.groupBy("x").agg(F.min("offer").alias("offer"))
        mine = roots.join(best, roots.node == best.x, "left").select("node", "root", F.least("root", F.coalesce("offer", "root")).alias("low"))
        offers = mine.select("node", "low").union(mine.select(F.col("root").alias("node"), "low"))
        hooked = offers.groupBy("node").agg(F.min("low").alias("root"))
        up = hooked.select(F.col("node").alias("root"), F.col("root").alias("above"))
        new = cut(hooked.join(up, "root", "left").select("node", F.least("root", F.coalesce("above", "root")).alias("root")))
        changed = new.join(roots.select("node", F.col("root").alias("old")), "node").where("root <> old").limit(1).count()
        roots = new
        if not changed:
            return roots


def near_duplicates(docs: DataFrame, *, keys: int = 64, radius: int = RADIUS) -> DataFrame:
    """``doc_id, group_id, keep`` for every document in a group of two or more; ``group_id`` is the group's smallest ``doc_id``."""
    signed = cut(signature_table(docs).dropDuplicates(["doc_id", "s0", "s1", "s2", "s3"]))
    sig = ["s0", "s1", "s2", "s3"]
    # a signature is named by a hash of itself; two with one name would only share a group
    named = signed.withColumn("node", F.xxhash64(*sig))
    nodes = named.groupBy("node").agg(F.min(F.struct(*sig)).alias("s"), F.min("doc_id").alias("least"), F.count_distinct("doc_id").alias("copies"))
    nodes = cut(nodes.select("node", *(F.col(f"s.{c}").alias(c) for c in sig), "least", "copies"))
    linked = components(edges(nodes, keys=keys, radius=radius))
    member = nodes.join(linked, "node", "left").withColumn("root", F.coalesce("root", "node"))
    grouped = member.groupBy("root").agg(F.min("least").alias("group_id"), F.sum("copies").alias("size")).where("size > 1")
    in_group = member.select("node", "root").join(grouped, "root").select("node", "group_id")
    out = named.select("doc_id", "node").join(in_group, "node").groupBy("doc_id").agg(F.min("group_id").alias("group_id"))
    return out.select("doc_id", "group_id", (F.col("doc_id") == F.col("group_id")).alias("keep"))


def _holds_map(kind: T.DataType) -> bool:
    return "map<" in kind.simpleString() or "variant" in kind.simpleString()


def deduplicate(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one document of each group, all columns kept."""
    docs, names, new = by_place(docs)
    name, text = new["doc_id"], new["text"]
    groups = near_duplicates(docs.select(F.col(name).alias("doc_id"), F.col(text).alias("text")), **options)
    gone = groups.where("not keep").select(F.col("doc_id").alias("gone"))
    kept = docs.where(F.col(name).isNotNull()).join(gone, F.col(name) == F.col("gone"), "left_anti")
    others = [c for c in docs.columns if c != name]
    sortable = [c for c in others if not _holds_map(docs.schema[c].dataType)]
    rank = F.struct(F.col(text).isNull(), text, *(c for c in sortable if c != text))
    row = F.struct(*others)
    versions = kept.groupBy(name).agg((F.min(F.struct(F.col(text).isNull(), *others)) if sortable == others else F.min_by(row, rank)).alias("row"))
    one = versions.select(*(F.col(name) if c == name else F.col(f"row.{c}").alias(c) for c in docs.columns))
    return one.unionByName(docs.where(F.col(name).isNull())).toDF(*names)
