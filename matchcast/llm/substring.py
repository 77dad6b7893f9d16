"""Substring dedup with difference-cover anchors.

Texts are sequences of words (runs without white space, compared byte by byte).
A passage of ``LENGTH`` = 50 words is a repeat where an equal one stands earlier, in
the order of ``doc_id`` and position; the words of all repeats go, first occurrences stay.

Finding them without hashing every window: positions modulo ``PERIOD`` = 31 that
lie in the difference cover {1, 5, 11, 24, 25, 27} are anchors. For any two
positions some shift under 31 puts both on an anchor, so two equal passages of 50
words hold a pair of aligned anchors whose 20-word windows (50 - 31 + 1) agree.
Fewer than a fifth of all positions are hashed.

1. Anchor hashes are counted; those that occur twice are the seeds.
2. The seeds, as a sharded Bloom filter, go to a second scan of the texts. Around each
   seeded anchor the match extends: every 50-word window that holds it is a candidate. False
   positives of the filter only add candidates. Beyond ``max_filter_bytes`` the
   seeds are joined to the anchors by a shuffle instead, with equal results.
3. Candidate windows meet by their 64-bit hash; all but the first of each are repeats.
4. Repeats are merged into word spans for each document.

Defined results: null, empty and shorter texts have no passage. Rows with a null
``doc_id`` cannot be ordered or named and take no part. Rows that share a ``doc_id`` and the text are one
document; with other texts they are versions told apart by a text hash. A repeat
inside one document counts like one across documents. Further columns are only
passed through.
"""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernel as K
from .store import ShardedBloom, by_place, cut

LENGTH, PERIOD = 50, 31
COVER = (1, 5, 11, 24, 25, 27)
POSITION_BITS = 40


def is_cover(cover, period: int) -> bool:
    return {(a - b) % period for a in cover for b in cover} == set(range(period))


def word_arrays(buf: np.ndarray, offs: np.ndarray):
    """Prefix hash over the words, first word of each row (rows + 1), and a hash of each text."""
    start, end, row = K.spaced(buf, offs)
    letters = K.prefix_hash(K.RANDOM_BYTE[buf])
    words = K.range_hash(letters, start, end)
    return K.prefix_hash(words), np.searchsorted(row, np.arange(len(offs))), K.range_hash(letters, offs[:-1], offs[1:])


def anchors(first: np.ndarray, window: int, cover, period: int) -> tuple[np.ndarray, np.ndarray]:
    """Word index and row of every anchor whose window fits its row."""
    n = int(first[-1])
    row = np.repeat(np.arange(len(first) - 1), np.diff(first))
    place = np.arange(n) - first[row]
    mark = np.zeros(period, bool)
    mark[list(cover)] = True
    at = np.flatnonzero(mark[place % period] & (np.arange(n) + window <= first[row + 1]))
    return at, row[at]


def _usable(docs: DataFrame) -> DataFrame:
    return docs.where("doc_id is not null and text is not null").select("doc_id", "text")


def anchor_counts(docs: DataFrame, window: int, cover, period: int) -> DataFrame:
    """``h, n``: anchor hashes with their numbers within an Arrow batch's slice."""
    import pyarrow as pa

    def count(batches):
        for batch in batches:
            buf, offs, _ = K.string_column(batch.column(1))
            for lo, hi in K.slices(offs, 1 << 21):
                o = offs[lo : hi + 1]
                prefix, first, _ = word_arrays(buf[o[0] : o[-1]], o - o[0])
                at, _ = anchors(first, window, cover, period)
                h, n = np.unique(K.range_hash(prefix, at, at + window), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n)], ["h", "n"])

    return _usable(docs).mapInArrow(count, "h long, n long")


def candidate_windows(docs: DataFrame, seeds, length: int, window: int, cover, period: int) -> DataFrame:
    """``h, doc_id, place``: every window of ``length`` words that holds a seeded anchor. ``place`` is the text's hash and the position."""
    import pyarrow as pa

    sent = docs.sparkSession.sparkContext.broadcast(seeds)

    def extend(batches):
        for batch in batches:
            buf, offs, _ = K.string_column(batch.column(1))
            for lo, hi in K.slices(offs):
                o = offs[lo : hi + 1]
                prefix, first, whole = word_arrays(buf[o[0] : o[-1]], o - o[0])
                at, row = anchors(first, window, cover, period)
                seeded = sent.value.probe(K.range_hash(prefix, at, at + window))
                at, row = at[seeded], row[seeded]
                # a window that holds the anchor starts up to length - window words before it
                begin, end = np.maximum(first[row], at + window - length), np.minimum(at, first[row + 1] - length) + 1
                good = end > begin
                depth = np.zeros(int(first[-1]) + 1, np.int64)
                np.add.at(depth, begin[good], 1)
                np.add.at(depth, end[good], -1)
                start = np.flatnonzero(np.cumsum(depth) > 0)
                if len(start) == 0:
                    continue
                row = np.searchsorted(first, start, "right") - 1
                place = ((whole[row] >> np.uint64(POSITION_BITS + 1)).astype(np.int64) << POSITION_BITS) | (start - first[row])
                h = K.range_hash(prefix, start, start + length).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(h), batch.column(0).take(pa.array(row + lo)), pa.array(place)], ["h", "doc_id", "place"])

    kind = dict(docs.dtypes)["doc_id"]
    return _usable(docs).mapInArrow(extend, f"h long, doc_id {kind}, place long")


class _Anywhere:
    """Stands for a filter that has everything."""

    def probe(self, h):
        return np.ones(len(h), bool)


def repeats(docs: DataFrame, *, length: int = LENGTH, period: int = PERIOD, cover=COVER, max_filter_bytes: int = 256 << 20) -> DataFrame:
    """``doc_id, text_key, spans, repeat_words``: maximal word spans [start, end) covered by repeated passages."""
    import pyarrow as pa

    if not is_cover(cover, period):
        raise ValueError("not a difference cover")
    window = length - period + 1
    if window < 1:
        raise ValueError("the period must not exceed the length")
    counted = anchor_counts(docs, window, cover, period).repartition("h").groupBy("h").agg(F.sum("n").alias("n"))
    seeds = cut(counted.where("n > 1").select("h"))
    n = seeds.count()
    if ShardedBloom.shard_bytes(n, 10) * 256 <= max_filter_bytes:
        windows = candidate_windows(docs, ShardedBloom.build(seeds, n), length, window, cover, period)
    else:
        # every window is hashed once, and only those of documents with a seeded anchor are compared
        named = _named_anchors(docs, window, cover, period).join(seeds, "h", "left_semi").select("doc_id").distinct()
        windows = candidate_windows(docs.join(named, "doc_id", "left_semi"), _Anywhere(), length, window, cover, period)

    kind = dict(docs.dtypes)["doc_id"]

    def later(batches):
        last_h = None
        last_id = last_place = None
        for batch in batches:
            if batch.num_rows == 0:
                continue
            h, place = np.asarray(batch.column(0)), np.asarray(batch.column(2))
            ids = batch.column(1).dictionary_encode()
            code = np.asarray(ids.indices)
            head = np.zeros(len(h), bool)
            head[K.run_starts(h)] = True
            lead = np.maximum.accumulate(np.where(head, np.arange(len(h)), 0))
            # the same passage of the same document twice over is a repeated row, not a repeat
            same = (code == code[lead]) & (place == place[lead])
            if last_h == h[0]:
                run = h == h[0]
                key = batch.column(1).to_pylist() if run.all() else batch.column(1).slice(0, int(run.sum())).to_pylist()
                same[: int(run.sum())] = [k == last_id and p == last_place for k, p in zip(key, place[: int(run.sum())].tolist())]
            if h[-1] != last_h:
                k = int(lead[-1])
                last_h, last_id, last_place = int(h[-1]), batch.column(1)[k].as_py(), int(place[k])
            gone = np.flatnonzero(~same)
            if len(gone):
                at = place[gone]
                yield pa.RecordBatch.from_arrays([batch.column(1).take(pa.array(gone)), pa.array(at >> POSITION_BITS), pa.array((at & ((1 << POSITION_BITS) - 1)).astype(np.int32))], ["doc_id", "text_key", "word"])

    met = windows.repartition("h").sortWithinPartitions("h", "doc_id", "place")
    starts = met.mapInArrow(later, f"doc_id {kind}, text_key long, word int")
    lists = starts.groupBy("doc_id", "text_key").agg(F.sort_array(F.collect_set("word")).alias("words"))

    def merge(batches):
        for batch in batches:
            lists = batch.column(2)
            words, edge = np.asarray(lists.flatten()).astype(np.int64), np.concatenate([[0], np.cumsum(np.asarray(lists.value_lengths()))])
            row = np.repeat(np.arange(batch.num_rows), np.diff(edge))
            new = np.concatenate([[True], (row[1:] != row[:-1]) | (words[1:] > words[:-1] + length)]) if len(words) else np.zeros(0, bool)
            begin = np.flatnonzero(new)
            end = np.append(begin[1:], len(words)) - 1
            span_start, span_end = words[begin], words[end] + length
            per = np.bincount(row[begin], minlength=batch.num_rows)
            spans = pa.StructArray.from_arrays([pa.array(span_start.astype(np.int32)), pa.array(span_end.astype(np.int32))], ["start", "end"])
            total = np.bincount(row[begin], span_end - span_start, batch.num_rows).astype(np.int64)
            offsets = np.concatenate([[0], np.cumsum(per)]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.ListArray.from_arrays(pa.array(offsets), spans), pa.array(total)], ["doc_id", "text_key", "spans", "repeat_words"])

    return lists.mapInArrow(merge, f"doc_id {kind}, text_key long, spans array<struct<start:int,end:int>>, repeat_words long")


def _named_anchors(docs: DataFrame, window: int, cover, period: int) -> DataFrame:
    import pyarrow as pa

    def name(batches):
        for batch in batches:
            buf, offs, _ = K.string_column(batch.column(1))
            for lo, hi in K.slices(offs):
                o = offs[lo : hi + 1]
                prefix, first, _ = word_arrays(buf[o[0] : o[-1]], o - o[0])
                at, row = anchors(first, window, cover, period)
                h = K.range_hash(prefix, at, at + window).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(h), batch.column(0).take(pa.array(row + lo))], ["h", "doc_id"])

    return _usable(docs).mapInArrow(name, f"h long, doc_id {dict(docs.dtypes)['doc_id']}")


_WORD = re.compile(rb"[^ \t\n\r\x0b\x0c]+[ \t\n\r\x0b\x0c]*")


def without(text: str, spans) -> str:
    """The text without the words of the spans and the white space that follows each of them."""
    raw = text.encode()
    edge = [m.start() for m in _WORD.finditer(raw)] + [len(raw)]
    out, at = [], 0
    for start, end in spans:
        out.append(raw[at : edge[start]])
        at = edge[end]
    return b"".join([*out, raw[at:]]).decode()


def remove_repeats(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with the repeats cut out of the texts and ``n_chars``, if there, set anew. A text left without a word goes with its row."""
    import pyarrow as pa

    docs, names, new = by_place(docs)
    found = repeats(docs.select(F.col(new["doc_id"]).alias("doc_id"), F.col(new["text"]).alias("text")), **options)
    by_id = found.groupBy(F.col("doc_id").alias("id")).agg(F.collect_list(F.struct(F.col("text_key").alias("key"), "spans")).alias("versions"))
    joined = docs.join(by_id, F.col(new["doc_id"]) == F.col("id"), "left").drop("id")
    columns, width = docs.columns, len(docs.columns)
    text_at = names.index("text")
    count_at = names.index("n_chars") if "n_chars" in names else None
    schema = T.StructType([T.StructField(f.name, f.dataType, True) for f in docs.schema])

    def rewrite(batches):
        for batch in batches:
            touched = np.flatnonzero(np.asarray(batch.column(width).is_valid()))
            arrays = [batch.column(k) for k in range(width)]
            if len(touched):
                some = arrays[text_at].take(pa.array(touched))
                buf, offs, _ = K.string_column(some)
                key = K.range_hash(K.prefix_hash(K.RANDOM_BYTE[buf]), offs[:-1], offs[1:]) >> np.uint64(POSITION_BITS + 1)
                versions = batch.column(width).take(pa.array(touched)).to_pylist()
                fresh, keep = {}, np.ones(batch.num_rows, bool)
                for i, text, k, v in zip(touched.tolist(), some.to_pylist(), key.tolist(), versions):
                    for one in v:
                        if text is not None and one["key"] == k:
                            fresh[i] = without(text, [(s["start"], s["end"]) for s in one["spans"]])
                            keep[i] = bool(fresh[i].strip(" \t\n\r\x0b\x0c"))
                texts = arrays[text_at].to_pylist()
                for i, t in fresh.items():
                    texts[i] = t
                arrays[text_at] = pa.array(texts, arrays[text_at].type)
                if count_at is not None:
                    counts = arrays[count_at].to_pylist()
                    for i, t in fresh.items():
                        counts[i] = len(t)
                    arrays[count_at] = pa.array(counts, arrays[count_at].type)
                yield pa.RecordBatch.from_arrays(arrays, columns).filter(pa.array(keep))
            else:
                yield pa.RecordBatch.from_arrays(arrays, columns)

    return joined.mapInArrow(rewrite, schema).toDF(*names)


ORACLE = r"""
WITH words AS (
  SELECT doc_id, list_filter(string_split_regex(text, '[ \t\n\r\x0b\x0c]+'), lambda x: x <> '') AS w FROM documents WHERE text IS NOT NULL AND doc_id IS NOT NULL
), windows AS (
  SELECT doc_id, i, md5(array_to_string(list_slice(w, i + 1, i + 50), ' ')) AS h
  FROM words, unnest(range(0, len(w) - 49)) AS r(i) WHERE len(w) >= 50
), ranked AS (
  SELECT doc_id, i, row_number() OVER (PARTITION BY h ORDER BY doc_id, i) AS k FROM windows
), starts AS (SELECT doc_id, i FROM ranked WHERE k > 1),
gaps AS (SELECT doc_id, i, lag(i) OVER (PARTITION BY doc_id ORDER BY i) AS p FROM starts)
SELECT doc_id, CAST(sum(CASE WHEN p IS NULL OR p + 50 < i THEN 50 ELSE i - p END) AS BIGINT) AS repeat_words,
       CAST(count(*) FILTER (p IS NULL OR p + 50 < i) AS BIGINT) AS n_spans
FROM gaps GROUP BY doc_id
"""
