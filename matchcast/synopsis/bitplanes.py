"""Counts in Bloom filters, one filter for each binary digit of the count."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import bloom
from ..operators.extract import TABLE_ORDER, dictionary_keys, order_of
from ..operators.grams import Histogram
from ..sources import store
from . import allocate


def set_words(grams: DataFrame, m: list[int], h: list[int], family: str = "xx") -> DataFrame:
    """``plane, word, bits``: 64-bit words of all planes. The gram's text stays in the scan; partial
    aggregation bounds the shuffle by filter size times tasks."""
    sizes, probes = F.array(*[F.lit(x).cast("long") for x in m]), F.array(*[F.lit(x) for x in h])
    planes = F.filter(F.sequence(F.lit(0), F.lit(len(m) - 1)), lambda i: (F.getbit("cnt", i) == 1) & (F.get(sizes, i) > 0))
    hashed = grams.select("cnt", bloom.probe_hashes(F.col("gram"), max(h, default=1), family).alias("hs"))
    each = hashed.select("hs", F.explode(planes).alias("plane"))
    each = each.select("plane", "hs", F.get(sizes, F.col("plane")).alias("m"), F.explode(F.sequence(F.lit(0), F.get(probes, F.col("plane")) - 1)).alias("j"))
    at = each.select("plane", bloom.position(F.col("hs"), F.col("j"), F.col("m")).alias("at"))
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod("at", F.lit(64)).cast("int"))
    return at.groupBy("plane", F.floor(F.col("at") / 64).cast("int").alias("word")).agg(F.bit_or(bit).alias("bits"))


def pack(words: DataFrame, n: list[int], m: list[int], h: list[int]) -> DataFrame:
    """``plane, n_in, m, h, words, fill``: one dense row for each plane that has elements."""
    spark = words.sparkSession
    params = [(i, int(k), int(b), int(x)) for i, (k, b, x) in enumerate(zip(n, m, h)) if k and b]
    frame = spark.createDataFrame(params, "plane int, n_in long, m long, h int")
    blank = frame.select("plane", F.explode(F.sequence(F.lit(0), F.floor((F.col("m") - 1) / 64).cast("int"))).alias("word"), F.lit(0).cast("long").alias("bits"))
    dense = words.unionByName(blank).groupBy("plane", "word").agg(F.bit_or("bits").alias("bits"))
    rows = dense.groupBy("plane").agg(F.transform(F.sort_array(F.collect_list(F.struct("word", "bits"))), lambda s: s["bits"]).alias("words"))
    ones = F.aggregate("words", F.lit(0).cast("long"), lambda a, w: a + F.bit_count(w))
    return frame.join(F.broadcast(rows), "plane").withColumn("fill", ones / F.col("m"))


def contained(gram):
    """What stands for a gram in the planes: itself, or all grams of the longest order within it."""
    parts = F.split(gram, " ")
    cut_out = F.transform(F.sequence(F.lit(1), F.greatest(F.size(parts) - (TABLE_ORDER - 1), F.lit(1))), lambda i: F.array_join(F.slice(parts, i, TABLE_ORDER), " "))
    return F.when(order_of(gram) <= TABLE_ORDER, F.array(gram)).otherwise(F.array_distinct(cut_out))


@dataclass
class BitPlanes:
    """``planes``: one row a plane, broadcast at use; its size is the byte budget."""

    planes: DataFrame
    n: list[int]
    m: list[int]
    h: list[int]
    family: str = "xx"
    kept: int = 0
    distinct: int = 0

    @classmethod
    def build(cls, grams: DataFrame, budget_bytes: int, *, allocation: str = "climb", objective: str = "corrected", family: str = "xx", trim: allocate.Trim | None = None, hist: Histogram | None = None) -> "BitPlanes":
        hist = hist or Histogram.of(grams)
        n = allocate.plane_sizes(hist, trim) if trim else hist.by_plane()
        m = allocate.climb(n, budget_bytes * 8, objective) if allocation == "climb" else allocate.even(n, budget_bytes * 8)
        return cls.with_sizes(keep(grams, trim), n, m, allocate.hashes(n, m), family, trim.kept if trim else hist.distinct, hist.distinct)

    @classmethod
    def with_sizes(cls, grams: DataFrame, n: list[int], m: list[int], h: list[int], family: str = "xx", kept: int = 0, distinct: int = 0) -> "BitPlanes":
        return cls(store.cut(pack(set_words(grams, m, h, family), n, m, h)), n, m, h, family, kept, distinct)

    def size_bytes(self) -> int:
        return sum(self.m) // 8

    def masks(self, keys: DataFrame, whole: bool = False) -> DataFrame:
        """``gram, mask`` for distinct grams: bit i is set where plane i reports a hit. The mask is the estimate,
        so a gram longer than those of the table gets the least mask of the grams within it; ``whole``: what the
        planes say of its own key, as of any key that was never put in.

        The hashes are JVM expressions; the bits are tested on arrays. A join with the planes' rows would copy
        a plane's words for each gram and plane, as higher-order functions are interpreted.
        """
        import pyarrow as pa

        width = max(self.h, default=1)
        planes = [(r.plane, r.m, r.h, np.array(r.words, np.int64).view(np.uint8)) for r in self.planes.select("plane", "m", "h", "words").collect()]
        sent = keys.sparkSession.sparkContext.broadcast(planes)

        def test(batches):
            for batch in batches:
                hashes = np.asarray(batch.column(1).flatten()).reshape(batch.num_rows, width)
                mask = np.zeros(batch.num_rows, np.int64)
                for plane, m, h, bits in sent.value:
                    hit = np.ones(batch.num_rows, np.int64)
                    for j in range(h):
                        at = np.mod(hashes[:, j], m)
                        hit &= (bits[at >> 3] >> (at & 7).astype(np.uint8)) & 1
                    mask |= hit << plane
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(mask)], ["gram", "mask"])

        parts = keys.select("gram").distinct().select("gram", F.explode(F.array("gram") if whole else contained(F.col("gram"))).alias("part"))
        hashed = parts.select("gram", bloom.probe_hashes(F.col("part"), width, self.family).alias("hs"))
        return hashed.mapInArrow(test, "gram string, mask long").groupBy("gram").agg(F.min("mask").alias("mask"))

    def hits(self, keys: DataFrame) -> DataFrame:
        """``keys`` (with ``gram``) times planes: ``plane, hit``."""
        planes = F.array(*[F.lit(i) for i, (k, m) in enumerate(zip(self.n, self.m)) if k and m])
        each = keys.join(self.masks(keys), "gram").withColumn("plane", F.explode(planes))
        return each.withColumn("hit", F.getbit("mask", F.col("plane")) == 1).drop("mask")

    def est_ngrams(self, keys: DataFrame) -> DataFrame:
        """``gram, est`` for distinct grams: weights of the planes that report a hit, uncorrected."""
        weight = F.when(F.col("hit"), F.pow(F.lit(2.0), F.col("plane"))).otherwise(0.0)
        return self.hits(keys.select("gram").distinct()).groupBy("gram").agg(F.sum(weight).alias("est"))

    def rates(self, rate: str = "fill") -> DataFrame:
        """``plane, p``: measured from the bits set, or by the formula for the best number of hashes."""
        p = F.pow("fill", "h") if rate == "fill" else F.pow(F.lit(bloom.BEST), F.col("m") / F.col("n_in"))
        return self.planes.select("plane", p.alias("p"))

    def est_dictionary(self, entries: DataFrame, correction: str = "misses", *, rate: str = "fill", clamp: bool = False, saturation: float = 0.999, whole: bool = False) -> DataFrame:
        """``dict_id, est``. ``misses``: absent entries are reported absent with rate 1 - p, so the
        misses over 1 - p estimate their number; a plane above ``saturation`` says nothing and counts 0.
        ``whole``: see ``masks``."""
        keys = dictionary_keys(entries).select("dict_id", "gram")
        # each distinct gram is probed once, and its hits travel to the dictionaries as one bit mask
        masks = self.masks(keys, whole)
        rates = {r.plane: r.p for r in self.rates(rate).collect()}
        tally = keys.join(masks, "gram").groupBy("dict_id").agg(F.count("*").alias("n"), *[F.count_if(F.getbit("mask", F.lit(i)) == 1).alias(f"h{i}") for i in rates])
        est = F.lit(0.0)
        for i, p in rates.items():
            hits = F.col(f"h{i}").cast("double")
            if correction == "none":
                present = hits
            elif correction == "misses":
                present = F.lit(0.0) if p > saturation else F.col("n") - (F.col("n") - hits) / (1 - p)
            elif correction == "scaled_hits":
                present = hits * (1 - p)
            else:
                raise ValueError(correction)
            est = est + F.lit(2.0**i) * (F.greatest(present, F.lit(0.0)) if clamp else present)
        return tally.select("dict_id", est.alias("est"))

    def report(self) -> DataFrame:
        """``plane, n_in, m, h, fill, p_fill, p_formula``."""
        return self.planes.select("plane", "n_in", "m", "h", "fill", F.pow("fill", "h").alias("p_fill"), F.pow(F.lit(bloom.BEST), F.col("m") / F.col("n_in")).alias("p_formula"))

    def save(self, path: str) -> None:
        store.save(path, {"kind": "planes", "n": self.n, "m": self.m, "h": self.h, "family": self.family, "kept": self.kept, "distinct": self.distinct}, planes=self.planes)

    @classmethod
    def load(cls, spark, path: str) -> "BitPlanes":
        h, frames = store.load_saved(spark, path)
        return cls(frames["planes"], h["n"], h["m"], h["h"], h["family"], h["kept"], h["distinct"])


def keep(grams: DataFrame, trim: allocate.Trim | None) -> DataFrame:
    """The grams a trim keeps: whole classes above the threshold, within its class by a hash cut (no sort)."""
    if trim is None or trim.threshold == 0:
        return grams
    share = trim.extra / max(1, trim.in_class)
    u = F.pmod(F.xxhash64(F.lit(5), "gram"), F.lit(1 << 40)) / float(1 << 40)
    return grams.where((F.col("cnt") > trim.threshold) | ((F.col("cnt") == trim.threshold) & (u < share)))


def trimmed(grams: DataFrame, budget_bytes: int, c: float = 0.5, objective: str = "corrected", hist: Histogram | None = None, **options) -> BitPlanes:
    """Bit planes over the heaviest grams only, so many as balance what is dropped against what cannot be corrected."""
    hist = hist or Histogram.of(grams)
    return BitPlanes.build(grams, budget_bytes, objective=objective, trim=allocate.choose_k(hist, budget_bytes * 8, c, objective), hist=hist, **options)


@dataclass
class Plan:
    """One synopsis of a batch: sizes and probes of its planes, the grams it keeps, how its hits are read."""

    name: str
    n: list[int]
    m: list[int]
    h: list[int]
    correction: str = "misses"
    trim: allocate.Trim | None = None
    #: None for one plane a digit, else the mean count that one filter for membership answers with.
    mean: float | None = None


def plans(hist: Histogram, budget_bytes: int, variants=None) -> list[Plan]:
    """What ``variant_estimate`` builds for a budget, for many synopses at once."""
    bits, n, out = budget_bytes * 8, hist.by_plane(), []
    for v in variants or VARIANTS:
        if v == "one_filter":
            out.append(Plan(v, [hist.distinct], [bits], allocate.hashes([hist.distinct], [bits]), mean=hist.mass / max(1, hist.distinct)))
            continue
        trim = allocate.choose_k(hist, bits) if v == "trimmed" else None
        size = allocate.plane_sizes(hist, trim) if trim else n
        m = allocate.even(size, bits) if v in ("naive", "track_false") else allocate.climb(size, bits)
        out.append(Plan(v, size, m, allocate.hashes(size, m), "none" if v in ("naive", "redistributed") else "misses", trim))
    return out


def _share(trim: allocate.Trim | None) -> tuple[int, float]:
    return (0, 0.0) if trim is None or trim.threshold == 0 else (trim.threshold, trim.extra / max(1, trim.in_class))


def _used(p: Plan) -> list[tuple[int, int, int]]:
    return [(i, m, h) for i, (k, m, h) in enumerate(zip(p.n, p.m, p.h)) if k and m]


def filters_of(batch: list[Plan]) -> tuple[list[list[tuple]], list[tuple]]:
    """The filters ``(digit, bits, probes, cut)`` of each plan, and all different ones: plans that differ only in how hits are
    read share theirs. One for membership takes every gram and has digit -1."""
    kinds = [[(-1 if p.mean is not None else i, m, h, _share(p.trim)) for i, m, h in _used(p)] for p in batch]
    return kinds, sorted({f for fs in kinds for f in fs})


def estimate_many(grams: DataFrame, entries: DataFrame, batch: list[Plan], saturation: float = 0.999) -> DataFrame:
    """``dict_id, plan, est`` (``plan`` is the place in ``batch``): the same estimates as one by one, from one pass over
    the grams that fills all filters and one over the entries that probes them.

    Each task fills filters of the size of all budgets; their bits are joined by OR. Every distinct gram of the entries is hashed once.
    """
    import pyarrow as pa

    width = max((x for p in batch for x in p.h), default=1)
    u = F.pmod(F.xxhash64(F.lit(5), "gram"), F.lit(1 << 40)) / float(1 << 40)

    kinds, filters = filters_of(batch)
    slot_of = {f: k for k, f in enumerate(filters)}
    # a gram is hashed as often as its digits ask for: most grams occur once, and the plane of the ones has few probes
    asks = {i: max(h for j, _, h, _ in filters if j == i) for i in {f[0] for f in filters}}
    low = max(asks.get(-1, 1), asks.get(0, 1))
    more = sum(1 << i for i, h in asks.items() if h > low)
    hashes = F.when(F.col("cnt").bitwiseAND(F.lit(more)) == 0, bloom.probe_hashes(F.col("gram"), low)).otherwise(bloom.probe_hashes(F.col("gram"), width))
    hashed = grams.select("cnt", u.alias("u"), hashes.alias("hs"))

    def put(bits: np.ndarray, m: int, at: np.ndarray) -> None:
        if len(at) * 64 >= m:  # by way of a byte for each bit
            marks = np.zeros(m, bool)
            marks[at] = True
            bits |= np.packbits(marks, bitorder="little")
        else:
            np.bitwise_or.at(bits, at >> 3, np.left_shift(1, at & 7).astype(np.uint8))

    def fill(batches):
        made = [np.zeros((m + 7) // 8, np.uint8) for _, m, _, _ in filters]
        full = set()

        def take(held: list) -> None:
            table = pa.Table.from_batches(held).combine_chunks()
            cnt, share = np.asarray(table.column(0)), np.asarray(table.column(1))
            lists = table.column(2).combine_chunks()
            lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
            start, hs = np.asarray(lists.offsets)[:-1], np.asarray(lists.values)
            rows_of: dict = {}
            for k, (i, m, h, (least, part)) in enumerate(filters):
                if k in full:
                    continue
                if i not in rows_of:
                    rows_of[i] = np.arange(len(cnt)) if i < 0 else np.flatnonzero(cnt >> i & 1)
                rows = rows_of[i]
                if least:
                    rows = rows[(cnt[rows] > least) | ((cnt[rows] == least) & (share[rows] < part))]
                if len(rows):
                    for j in range(h):
                        put(made[k], m, np.mod(hs[start[rows] + j], m))
                    if m <= len(rows) * h and int(np.bitwise_count(made[k]).sum()) == m:
                        full.add(k)  # nothing can be added to it

        held, rows = [], 0
        for b in batches:
            held.append(b)
            rows += b.num_rows
            if rows >= 1 << 19:
                take(held)
                held, rows = [], 0
        if rows:
            take(held)
        for k, bits in enumerate(made):
            if bits.any():
                yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([bits.tobytes()], pa.binary())], ["slot", "bits"])

    def either(table):
        bits = np.bitwise_or.reduce([np.frombuffer(x.as_py(), np.uint8) for x in table.column("bits")])
        return pa.table({"slot": table.column("slot").slice(0, 1), "bits": pa.array([bits.tobytes()], pa.binary())})

    filled = hashed.mapInArrow(fill, "slot int, bits binary").groupBy("slot").applyInArrow(either, "slot int, bits binary").collect()
    bits = {r.slot: np.frombuffer(r.bits, np.uint8) for r in filled}
    slots, weights = [], []
    for k, p in enumerate(batch):
        base = 0.0
        for (i, m, h), f in zip(_used(p), kinds[k]):
            b = bits.get(slot_of[f], np.zeros((m + 7) // 8, np.uint8))
            rate = (int(np.bitwise_count(b).sum()) / m) ** h
            slots.append((k, i, m, h, b))
            if p.mean is not None:
                weights.append(p.mean)
            elif p.correction == "none":
                weights.append(2.0**i)
            elif rate > saturation:
                weights.append(0.0)
            else:  # n - (n - hits) / (1 - rate)
                weights.append(2.0**i / (1 - rate))
                base += 2.0**i * (1 - 1 / (1 - rate))
        weights.append(base)
    sent = entries.sparkSession.sparkContext.broadcast((slots, np.array(weights)))

    def probe(batches):
        slots, weights = sent.value
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table = pa.Table.from_batches(held)
        ids, grams = table.column(0).combine_chunks().dictionary_encode(), table.column(1).combine_chunks().dictionary_encode()
        code, gram = np.asarray(ids.indices), np.asarray(grams.indices)
        hs = np.asarray(table.column(2).combine_chunks().flatten()).reshape(table.num_rows, width)
        # a gram stands once for each part of it and dictionary: the parts are probed for one dictionary each
        pair = np.unique(code.astype(np.int64) * len(grams.dictionary) + gram)
        who, what = pair // len(grams.dictionary), pair % len(grams.dictionary)
        _, one = np.unique(np.stack([gram, hs[:, 0]], 1), axis=0, return_index=True)
        part, hs = gram[one], hs[one]
        n = np.bincount(who, minlength=len(ids.dictionary))
        est, at = [], 0
        for k, p in enumerate(batch):
            mask = np.zeros(len(one), np.int64)
            mine = [x for x in slots if x[0] == k]
            for _, i, m, h, b in mine:
                hit = np.ones(len(one), np.int64)
                for j in range(h):
                    spot = np.mod(hs[:, j], m)
                    hit &= b[spot >> 3] >> (spot & 7).astype(np.uint8) & 1
                mask |= hit << i
            low = np.full(len(grams.dictionary), np.iinfo(np.int64).max)
            np.minimum.at(low, part, mask)
            total = n * weights[at + len(mine)]
            for w, (_, i, _, _, _) in zip(weights[at : at + len(mine)], mine):
                total = total + w * np.bincount(who, low[what] >> i & 1, len(n))
            at += len(mine) + 1
            est.append(total)
        rows = len(n)
        yield pa.RecordBatch.from_arrays([ids.dictionary.take(pa.array(np.tile(np.arange(rows), len(est)))), pa.array(np.repeat(np.arange(len(est)), rows).astype(np.int32)), pa.array(np.concatenate(est))], ["dict_id", "plan", "est"])

    keys = dictionary_keys(entries).select("dict_id", "gram").repartition("gram").select("dict_id", "gram", F.explode(contained(F.col("gram"))).alias("part"))
    asked = keys.select("dict_id", "gram", bloom.probe_hashes(F.col("part"), width).alias("hs"))
    return asked.mapInArrow(probe, "dict_id string, plan int, est double").groupBy("dict_id", "plan").agg(F.sum("est").alias("est"))


#: The six variants: how they divide space and correct.
VARIANTS = ("one_filter", "naive", "track_false", "redistributed", "full", "trimmed")


def variant_estimate(grams: DataFrame, entries: DataFrame, budget_bytes: int, variant: str, hist: Histogram | None = None) -> DataFrame:
    """``dict_id, est`` by one of the six variants."""
    hist = hist or Histogram.of(grams)
    if variant == "one_filter":
        return SingleBloom.build(grams, budget_bytes, hist=hist).est_dictionary(entries)
    if variant == "trimmed":
        return trimmed(grams, budget_bytes, hist=hist).est_dictionary(entries)
    allocation = "even" if variant in ("naive", "track_false") else "climb"
    correction = "none" if variant in ("naive", "redistributed") else "misses"
    return BitPlanes.build(grams, budget_bytes, allocation=allocation, hist=hist).est_dictionary(entries, correction)


@dataclass
class SingleBloom:
    """One filter for everything: membership with the mean count, or (gram, digit) pairs as elements."""

    inner: BitPlanes
    mode: str
    mean: float
    digits: int

    @classmethod
    def build(cls, grams: DataFrame, budget_bytes: int, mode: str = "membership_avg", hist: Histogram | None = None) -> "SingleBloom":
        hist = hist or Histogram.of(grams)
        if mode == "membership_avg":
            elements, n = grams.select("gram", F.lit(1).cast("long").alias("cnt")), hist.distinct
        elif mode == "tagged_bits":
            digits = F.filter(F.sequence(F.lit(0), F.lit(hist.planes - 1)), lambda i: F.getbit("cnt", i) == 1)
            tagged = grams.select("gram", F.explode(digits).alias("i"))
            elements, n = tagged.select(F.concat_ws("\u0000", F.col("i").cast("string"), "gram").alias("gram"), F.lit(1).cast("long").alias("cnt")), sum(hist.by_plane())
        else:
            raise ValueError(mode)
        m = [budget_bytes * 8]
        return cls(BitPlanes.with_sizes(elements, [n], m, allocate.hashes([n], m)), mode, hist.mass / max(1, hist.distinct), hist.planes)

    def est_dictionary(self, entries: DataFrame) -> DataFrame:
        keys = dictionary_keys(entries).select("dict_id", "gram")
        if self.mode == "membership_avg":
            return self.inner.hits(keys).groupBy("dict_id").agg((F.count_if(F.col("hit")) * F.lit(self.mean)).alias("est"))
        parts = keys.withColumn("part", F.explode(contained(F.col("gram"))))
        tagged = parts.select("dict_id", F.col("gram").alias("entry"), "part", F.explode(F.sequence(F.lit(0), F.lit(self.digits - 1))).alias("i"))
        asked = tagged.withColumn("gram", F.concat_ws("\u0000", F.col("i").cast("string"), "part"))
        weight = F.when(F.col("hit"), F.pow(F.lit(2.0), F.col("i"))).otherwise(0.0)
        each = self.inner.hits(asked).groupBy("dict_id", "entry", "part").agg(F.sum(weight).alias("est"))
        return each.groupBy("dict_id", "entry").agg(F.min("est").alias("est")).groupBy("dict_id").agg(F.sum("est").alias("est"))


def error_model(count: int, rates: list[float]) -> tuple[float, float]:
    """Mean and variance of the error of one probe: only planes where the count has a zero can err."""
    zero = [(2.0**i, p) for i, p in enumerate(rates) if not count >> i & 1]
    return sum(w * p for w, p in zero), sum(w * w * p * (1 - p) for w, p in zero)
