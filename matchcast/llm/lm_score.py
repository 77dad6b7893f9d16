"""Language-model scores from a log-frequency Bloom filter.

Unigrams and bigrams of all documents are counted exactly, those seen once too (``min_bigrams`` can ask for more). A count c enters the
filter as its level 1 + floor(log2 c): the n-gram is inserted once for every level up to its own. A lookup
probes level after level until one is absent and answers the mean count of the last level present.
The filter is built in shards by the executors in the job that counts, so counts are never written. There are so many
shards that each stays small, and unigrams and bigrams have files of their own.

P(w | v) = mix * min(c(vw), c(v)) / c(v) + (1 - mix) * (c(w) + 1) / (tokens + types + 1),
the first token of a text taking the second term alone. The filter is broadcast up to ``max_filter_bytes``. Beyond, only
the unigrams are, which grow more slowly than the corpus (past the limit they too are read from their files, ``group_bytes``
at a time), and every bigram is sent to the task that holds its shard, with the levels of its
two words; each shard is read once. The filter, its false positives and the rows and scores of the result are the same either way:
log-probabilities are summed as whole numbers of 2**-28, so the order of summing has no effect.

Tokens are words and single marks of lower-cased text. Defined results: a text without
token (null, empty, blank) has 0 tokens and null scores; a null ``doc_id`` is
carried; rows are scored one by one, repeated rows alike; other columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .store import ShardedBloom, SizedBloom, new_folder, shard_of, shared_files

MAX_LEVEL = 48
#: Hashes that a task sorts at a time: 64 MB.
BUFFER = 1 << 23
#: Tokens that are probed at a time where unigrams are read from files.
WINDOW = 1 << 22
#: Bytes of text behind one shard, which holds a few tenths of that.
SHARD_TEXT = 1 << 26
#: A log-probability is a whole number of these.
UNIT = 2.0**-28
#: Low bits of a bigram's hash that are kept free, for the levels of its two words on their way.
_LEVELS = np.uint64(0xFFF)


def grams(buf: np.ndarray, offs: np.ndarray):
    """Unigram hash of every token, bigram hash of every token with the one before, row, and whether a text begins there.

    The lowest bit of a hash tells the order; bigrams have 11 bits of zeros above it."""
    start, end, row = K.tokens(buf, offs, marks=True)
    one = K.token_hash(buf, start, end)
    two = np.zeros(len(one), np.uint64)
    with np.errstate(over="ignore"):
        two[1:] = K.mix64(one[:-1] * np.uint64(3) + one[1:])
    begins = np.ones(len(row), bool)
    begins[1:] = row[1:] != row[:-1]
    return one & ~np.uint64(1), (two & ~_LEVELS) | np.uint64(1), row, begins


def partial_counts(docs: DataFrame) -> DataFrame:
    """``h, n``: counts of unigrams and bigrams, to be summed by ``h``."""
    import pyarrow as pa

    def count(batches):
        # one buffer for the hashes of many texts, sorted in place: each distinct one leaves once
        held, size = np.empty(BUFFER, np.uint64), 0

        def flush():
            h = held[:size]
            h.sort()
            first = K.run_starts(h)
            for a in range(0, len(first), 1 << 16):
                at = first[a : a + (1 << 16) + 1]
                n = np.diff(at if len(at) > 1 << 16 else np.append(at, size))
                yield pa.RecordBatch.from_arrays([pa.array(h[at[: len(n)]].view(np.int64)), pa.array(n)], ["h", "n"])

        for batch in batches:
            buf, offs, _ = K.string_column(batch.column(0))
            for lo, hi in K.slices(offs):
                o = offs[lo : hi + 1]
                one, two, _, begins = grams(buf[o[0] : o[-1]], o - o[0])
                for h in (one, two[~begins]):
                    for a in range(0, len(h), BUFFER):
                        part = h[a : a + BUFFER]
                        if size + len(part) > BUFFER:
                            yield from flush()
                            size = 0
                        held[size : size + len(part)] = part
                        size += len(part)
        if size:
            yield from flush()

    return docs.where("text is not null").select(F.lower("text").alias("text")).mapInArrow(count, "h long, n long")


def gram_counts(docs: DataFrame, min_bigrams: int = 1) -> DataFrame:
    """``h, n``: counts over all documents of every unigram and of the bigrams seen ``min_bigrams`` times."""
    total = partial_counts(docs).repartition("h").groupBy("h").agg(F.sum("n").alias("n"))
    return total.where((F.col("h").bitwiseAND(1) == 0) | (F.col("n") >= min_bigrams))


def level(n: np.ndarray) -> np.ndarray:
    """1 + floor(log2 n)."""
    return np.minimum(np.frexp(n.astype(np.float64))[1], MAX_LEVEL)


def level_mean(k: np.ndarray) -> np.ndarray:
    """Mean of the counts of level k, 0 for level 0."""
    return np.where(k > 0, (np.exp2(k - 1.0) + np.exp2(k * 1.0) - 1) / 2, 0.0)


def level_hash(h: np.ndarray, k: int, shard_bits: int = 8) -> np.ndarray:
    """What stands in the filter for level k of an n-gram; in the n-gram's own shard."""
    low = np.uint64((1 << (64 - shard_bits)) - 1)
    with np.errstate(over="ignore"):
        return (h & ~low) | (K.mix64(h + np.uint64(k) * np.uint64(0x9E3779B97F4A7C15)) & low)


def expand_levels(batch) -> np.ndarray:
    h, k = np.asarray(batch.column(0)).astype(np.int64).view(np.uint64), level(np.asarray(batch.column(1)))
    return np.concatenate([level_hash(h[k >= j], j) for j in range(1, int(k.max(initial=0)) + 1)] or [np.zeros(0, np.uint64)])


@dataclass
class Filter:
    """Where the files are, and the bytes of each shard's unigrams (row 0) and bigrams (row 1)."""

    folder: str
    shard_bits: int
    widths: np.ndarray
    tokens: int
    types: int
    probes: int

    def load(self, order: int, first: int, end: int) -> SizedBloom:
        return SizedBloom.load(f"{self.folder}/{order}", self.widths[order], first, end, self.probes, self.shard_bits)

    def levels(self, bloom: SizedBloom, h: np.ndarray) -> np.ndarray:
        """Levels, by repeated membership probes."""
        k, live = np.zeros(len(h), np.int64), np.arange(len(h))
        for j in range(1, MAX_LEVEL + 1):
            live = live[bloom.probe(level_hash(h[live], j, self.shard_bits))]
            if len(live) == 0:
                break
            k[live] = j
        return k


def build_filter(docs: DataFrame, folder: str, min_bigrams: int, bits_per_item: float, probes: int) -> Filter:
    """Counts all n-grams and writes the filter into ``folder``, two files a shard.

    A shard is sized by the levels that it holds, so the count and the filter take one shuffle together."""
    import pyarrow as pa

    size = docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    shard_bits = max(8, (size // SHARD_TEXT).bit_length())

    def summed(h: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        order = np.argsort(h)
        h, n = h[order], n[order]
        at = K.run_starts(h)
        return (h[at], np.add.reduceat(n, at)) if len(at) else (h, n)

    def shard_file(h: np.ndarray, n: np.ndarray, order: int, name: int) -> int:
        k = level(n)
        width = max(8, int(np.ceil(k.sum() * bits_per_item / 8)))
        block = np.zeros(width * 8, np.uint8)
        for lo in range(0, len(h), 1 << 20):
            part, deep = h[lo : lo + (1 << 20)], k[lo : lo + (1 << 20)]
            for j in range(1, int(deep.max(initial=0)) + 1):
                level_j = level_hash(part[deep >= j], j, shard_bits)
                for probe in range(probes):
                    block[ShardedBloom.positions(level_j, probe, np.uint64(width * 8)).astype(np.int64)] = 1
        shared_files(f"{folder}/{order}").write(str(name), np.packbits(block, bitorder="little").tobytes())
        return width

    def fill(batches):
        h, n = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        open_h, open_n, size = [], [], 0
        for batch in batches:
            open_h.append(np.asarray(batch.column(0)).view(np.uint64))
            open_n.append(np.asarray(batch.column(1)))
            size += batch.num_rows
            if size > BUFFER // 2:
                h, n = summed(np.concatenate([h, *open_h]), np.concatenate([n, *open_n]))
                open_h, open_n, size = [], [], 0
        h, n = summed(np.concatenate([h, *open_h]), np.concatenate([n, *open_n]))
        one = (h & np.uint64(1)) == 0
        shard = (h >> np.uint64(64 - shard_bits)).astype(np.int64)
        starts = K.run_starts(shard)
        for a, b in zip(starts, np.append(starts[1:], len(h))):
            g, c, first = h[a:b], n[a:b], one[a:b]
            name, pairs = int(shard[a]), ~first & (c >= min_bigrams)
            wide = [shard_file(g[used], c[used], order, name) if used.any() else 0 for order, used in enumerate((first, pairs))]
            yield pa.RecordBatch.from_arrays([pa.array([int(x)], pa.int64()) for x in (name, *wide, c[first].sum(), first.sum())], ["shard", "one", "two", "tokens", "types"])

    made = partial_counts(docs).repartition(shard_of("h", shard_bits)).mapInArrow(fill, "shard long, one long, two long, tokens long, types long")
    widths, tokens, types = np.zeros((2, 1 << shard_bits), np.int64), 0, 0
    for r in made.toLocalIterator() if shard_bits > 16 else made.collect():
        widths[:, r.shard] = r.one, r.two
        tokens, types = tokens + r.tokens, types + r.types
    return Filter(folder, shard_bits, widths, tokens, types, probes)


@dataclass
class LogFrequencyLM:
    """A filter with the parts of it that a worker holds: both orders, or unigrams alone, or none."""

    filter: Filter
    mix: float
    one: SizedBloom | None
    two: SizedBloom | None
    group_bytes: int

    def levels(self, h: np.ndarray, order: int) -> np.ndarray:
        """Levels of hashes, each distinct one probed once."""
        u, back = np.unique(h, return_inverse=True)
        held = self.two if order else self.one
        if held is not None:
            return self.filter.levels(held, u)[back]
        out, widths = np.zeros(len(u), np.int64), self.filter.widths[order]
        shard = (u >> np.uint64(64 - self.filter.shard_bits)).astype(np.int64)
        lo = 0
        while lo < len(widths):
            hi = max(lo + 1, lo + int(np.searchsorted(np.cumsum(widths[lo:]), self.group_bytes, "right")))
            a, b = np.searchsorted(shard, [lo, hi])
            if a < b:
                out[a:b] = self.filter.levels(self.filter.load(order, lo, hi), u[a:b])
            lo = hi
        return out[back]

    def log_probs(self, k_w: np.ndarray, k_v: np.ndarray, k_vw: np.ndarray, begins: np.ndarray) -> np.ndarray:
        """In whole units of 2**-28."""
        p = log_probs(level_mean(k_w), level_mean(k_v), level_mean(k_vw), begins, self.filter.tokens, self.filter.types, self.mix)
        return np.rint(p / UNIT).astype(np.int64)


def log_probs(c_w, c_v, c_vw, begins, tokens: int, types: int, mix: float) -> np.ndarray:
    low = (c_w + 1) / (tokens + types + 1)
    high = np.minimum(c_vw, c_v) / np.maximum(c_v, 1)
    return np.log(np.where(begins, low, mix * high + (1 - mix) * low))


def _means(n: np.ndarray, s: np.ndarray):
    import pyarrow as pa

    none = n == 0
    mean = np.divide(s * UNIT, n, out=np.zeros(len(n)), where=~none)
    return pa.array(n), pa.array(np.round(mean, 6), mask=none), pa.array(np.round(np.exp(-mean), 4), mask=none)


def score(docs: DataFrame, *, mix: float = 0.7, min_bigrams: int = 1, bits_per_item: float = 10, probes: int = 5, max_filter_bytes: int = 256 << 20, group_bytes: int = 64 << 20, reference: DataFrame | None = None) -> DataFrame:
    """``doc_id, n_tokens, mean_log_prob, perplexity`` under the model of ``reference`` (``docs`` itself unless given)."""
    made = build_filter(docs if reference is None else reference, new_folder(docs.sparkSession, "lm"), min_bigrams, bits_per_item, probes)
    shards = made.widths.shape[1]
    size = made.widths.sum(1)
    one = made.load(0, 0, shards) if size[0] <= max_filter_bytes else None
    if size.sum() <= max_filter_bytes:
        lm = LogFrequencyLM(made, mix, one, made.load(1, 0, shards), group_bytes)
        shared_files(made.folder).drop()
        return score_in_place(docs, lm)
    return score_at_shards(docs, LogFrequencyLM(made, mix, one, None, group_bytes))


def score_in_place(docs: DataFrame, lm: LogFrequencyLM) -> DataFrame:
    """With the whole filter at every worker: one narrow pass."""
    import pyarrow as pa

    sent = docs.sparkSession.sparkContext.broadcast(lm)

    def rate(batches):
        lm = sent.value
        for batch in batches:
            buf, offs, _ = K.string_column(batch.column(1))
            for lo, hi in K.slices(offs):
                o = offs[lo : hi + 1]
                one, two, row, begins = grams(buf[o[0] : o[-1]], o - o[0])
                k_w = lm.levels(one, 0)
                p = lm.log_probs(k_w, np.append(0, k_w[:-1])[: len(k_w)], lm.levels(two, 1), begins)
                n, s = np.bincount(row, minlength=hi - lo), np.zeros(hi - lo, np.int64)
                np.add.at(s, row, p)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), *_means(n, s)], ["doc_id", "n_tokens", "mean_log_prob", "perplexity"])

    kind = dict(docs.dtypes)["doc_id"]
    return docs.select("doc_id", F.lower("text").alias("text")).mapInArrow(rate, f"doc_id {kind}, n_tokens long, mean_log_prob double, perplexity double")


def score_at_shards(docs: DataFrame, lm: LogFrequencyLM) -> DataFrame:
    """With the bigrams' filter in its files: bigrams travel to their shards, sums of log-probabilities back.

    Sums belong to texts, named by 64 bits of hash and their length: equal texts have equal scores, and each row takes that of its text."""
    import pyarrow as pa

    sent, bits = docs.sparkSession.sparkContext.broadcast(lm), lm.filter.shard_bits

    def ask(batches):
        lm = sent.value
        held, size = [], 0

        def out():
            k = lm.levels(np.concatenate([x[0] for x in held]), 0).astype(np.uint64)
            at = 0
            for one, two, key, begins in held:
                k_w = k[at : at + len(one)]
                k_v = np.append(np.uint64(63), k_w[:-1])
                k_v[begins] = 63  # marks a text's first token
                at += len(one)
                yield pa.RecordBatch.from_arrays([pa.array(((two & ~_LEVELS) | (k_v << np.uint64(6)) | k_w).view(np.int64)), pa.array(key)], ["h", "key"])

        for batch in batches:
            buf, offs, _ = K.string_column(batch.column(1))
            keys = np.asarray(batch.column(0))
            for lo, hi in K.slices(offs):
                o = offs[lo : hi + 1]
                one, two, row, begins = grams(buf[o[0] : o[-1]], o - o[0])
                if len(one) == 0:
                    continue
                held.append((one, two, keys[lo:hi][row], begins))
                size += len(one)
                if lm.one is not None or size > WINDOW:
                    yield from out()
                    held, size = [], 0
        if held:
            yield from out()

    def answer(batches):
        lm = sent.value
        at, bloom = -1, None
        for batch in batches:
            packed, key = np.asarray(batch.column(0)).view(np.uint64), np.asarray(batch.column(1))
            h, k_w = (packed & ~_LEVELS) | np.uint64(1), (packed & np.uint64(63)).astype(np.int64)
            k_v = ((packed >> np.uint64(6)) & np.uint64(63)).astype(np.int64)
            begins = k_v == 63
            shard = (h >> np.uint64(64 - bits)).astype(np.int64)
            k = np.zeros(len(h), np.int64)
            starts = K.run_starts(shard)
            for a, b in zip(starts, np.append(starts[1:], len(h))):
                if shard[a] != at:
                    at = int(shard[a])
                    bloom = lm.filter.load(1, at, at + 1)
                u, back = np.unique(h[a:b], return_inverse=True)
                k[a:b] = lm.filter.levels(bloom, u)[back]
            p = lm.log_probs(k_w, np.where(begins, 0, k_v), k, begins)
            u, back = np.unique(key, return_inverse=True)
            n, s = np.bincount(back), np.zeros(len(u), np.int64)
            np.add.at(s, back, p)
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(n), pa.array(s)], ["key", "n", "s"])

    def means(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), *_means(np.asarray(batch.column(1)), np.asarray(batch.column(2)))], ["doc_id", "n_tokens", "mean_log_prob", "perplexity"])

    text = F.lower("text")
    key = F.xxhash64(F.length(text), text)
    asked = docs.where("text is not null").select(key.alias("key"), text.alias("text")).mapInArrow(ask, "h long, key long")
    # sorted by hash, so the rows of a shard stand together, and nothing but hash and text travels
    sums = asked.repartition(shard_of("h", bits)).sortWithinPartitions("h").mapInArrow(answer, "key long, n long, s long").groupBy("key").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))
    # texts that stand in several rows were summed once for each: the mean is the same, the number is divided
    rows = docs.select("doc_id", key.alias("key"))
    copies = rows.groupBy("key").agg(F.count("*").alias("copies"))
    each = sums.join(copies, "key").select("key", F.expr("n div copies").alias("n"), F.expr("s div copies").alias("s"))
    kind = dict(docs.dtypes)["doc_id"]
    met = rows.join(each, "key", "left").select("doc_id", F.coalesce("n", F.lit(0).cast("long")).alias("n"), F.coalesce("s", F.lit(0).cast("long")).alias("s"))
    return met.mapInArrow(means, f"doc_id {kind}, n_tokens long, mean_log_prob double, perplexity double")
