"""Benchmark decontamination by Wu-Manber multi-pattern search, many windows at a time.

Benchmark items become test strings: every run of ``window_words`` consecutive
normalised words, or the whole item where it is shorter (items under
``min_words`` words are ignored, so that common words are no leak). Text and strings are lower-cased and every run of
other characters becomes one blank, so case, punctuation and line breaks do not hide a leak.

The searcher has the three tables of the method: a shift per hashed block of
eight bytes (how far a window may jump when it ends in that block), the test
strings bucketed by the hash of their last block within the shortest length, and
the strings themselves for direct comparison. The text is cut into segments with
one cursor each, and all cursors jump together, one numpy step at a time.

The tables grow with the benchmark, not with the corpus. A benchmark whose test strings exceed
``max_table_bytes`` is searched in as many passes over the text as keep each table below that size (an item is never divided).
Strings of less than a block, which have no suffix to be filed under, are looked for one by one.

Defined results: null and empty texts match nothing; null benchmark texts are
ignored; each row of ``docs`` is searched by itself, so repeated rows give repeated
results and a null ``doc_id`` is carried; an item that occurs twice under one id
counts once; other columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import groupby

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .store import by_place

BLOCK = 8
TABLE_BITS = 20
#: Bytes that normalisation keeps: of lower-case words.
KEPT = np.zeros(256, bool)
KEPT[[*range(48, 58), *range(97, 123), *range(128, 256)]] = True
#: The same set for SQL engines: what separates words.
SEPARATORS = r"[\x00-\x2f\x3a-\x60\x7b-\x7f]+"


def normalised(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words parted by single blanks; each row, which must begin with two blanks and end in one, is led by a zero byte."""
    keep = KEPT[buf]
    emit = keep.copy()
    emit[1:] |= keep[:-1]
    lead = offs[:-1]
    emit[lead] = True
    emit[lead + 1] = True
    out = np.where(keep, buf, 32).astype(np.uint8)
    out[lead] = 0
    return out[emit], np.concatenate([[0], np.cumsum(emit)])[offs]


def test_strings(items: list[tuple[object, str]], window_words: int, min_words: int) -> list[tuple[bytes, object]]:
    """Distinct (string, item) pairs; strings are framed by blanks, so matches are of whole words."""
    out = set()
    table = bytes(b if KEPT[b] else 32 for b in range(256))
    for item, text in items:
        words = text.lower().encode().translate(table).split()
        if len(words) >= max(1, min_words):
            n = min(window_words, len(words))
            out.update((b" " + b" ".join(words[i : i + n]) + b" ", item) for i in range(len(words) - n + 1))
    return sorted(out, key=lambda p: (p[0], str(p[1])))


def _block_slot(blocks: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return ((blocks * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - TABLE_BITS)).astype(np.int64)


def _blocks(buf: np.ndarray) -> np.ndarray:
    """The eight bytes at every position as one number, without copying."""
    return np.ndarray((max(0, len(buf) - BLOCK + 1),), "<u8", buffer=buf, strides=(1,)) if len(buf) >= BLOCK else np.zeros(0, "<u8")


@dataclass
class WuManber:
    strings: list[bytes]
    short: list[int]  # indices of strings of less than a block, which have no suffix block and are searched one by one
    long: np.ndarray  # indices of the others
    shortest: int
    shift: np.ndarray
    suffix: np.ndarray  # sorted last blocks
    by_suffix: np.ndarray  # string index in that order
    first: np.ndarray  # first block of each string

    @classmethod
    def build(cls, strings: list[bytes]) -> "WuManber":
        short = [i for i, t in enumerate(strings) if len(t) < BLOCK]
        long = np.array([i for i, t in enumerate(strings) if len(t) >= BLOCK], np.int64)
        body = [strings[i] for i in long]
        m = min(map(len, body), default=BLOCK)
        far = min(m - BLOCK + 1, 255)
        shift = np.full(1 << TABLE_BITS, far, np.uint8)
        heads = np.frombuffer(b"".join(s[:m] for s in body), np.uint8).reshape(-1, m)
        for end in range(BLOCK, m + 1):
            block = np.ascontiguousarray(heads[:, end - BLOCK : end]).view("<u8").ravel().astype(np.uint64)
            np.minimum.at(shift, _block_slot(block), min(m - end, 255))
        suffix = np.ascontiguousarray(heads[:, m - BLOCK :]).view("<u8").ravel().astype(np.uint64)
        order = np.argsort(suffix, kind="stable")
        first = np.ascontiguousarray(heads[:, :BLOCK]).view("<u8").ravel().astype(np.uint64)
        return cls(strings, short, long, m, shift, suffix[order], order, first)

    def search(self, buf: np.ndarray, segment: int = 1024) -> tuple[np.ndarray, np.ndarray]:
        """Position and string index of every occurrence in ``buf``."""
        at, k = self._search(buf, segment)
        k = self.long[k]
        if self.short:
            whole, more = bytes(buf), []
            for i in self.short:
                p = whole.find(self.strings[i])
                while p >= 0:
                    more.append((p, i))
                    p = whole.find(self.strings[i], p + 1)
            if more:
                at, k = np.append(at, [p for p, _ in more]), np.append(k, [i for _, i in more])
        return at, k

    def _search(self, buf: np.ndarray, segment: int) -> tuple[np.ndarray, np.ndarray]:
        """The same over the strings of a block and more, numbered among themselves."""
        m, last = self.shortest, len(buf) - self.shortest
        none = np.zeros(0, np.int64)
        if last < 0 or len(self.long) == 0:
            return none, none
        blocks = _blocks(buf)
        at = np.arange(0, last + 1, segment)
        stop = np.minimum(at + segment, last + 1)
        found = []
        while len(at):
            jump = self.shift[_block_slot(blocks[at + (m - BLOCK)].astype(np.uint64))]
            found.append(at[jump == 0])
            at = at + np.maximum(jump, 1)
            live = at < stop
            at, stop = at[live], stop[live]
        spot = np.concatenate(found)
        tail = blocks[spot + (m - BLOCK)].astype(np.uint64)
        lo, hi = np.searchsorted(self.suffix, tail, "left"), np.searchsorted(self.suffix, tail, "right")
        n = hi - lo
        spot, lo, n = spot[n > 0], lo[n > 0], n[n > 0]
        if len(spot) == 0:
            return none, none
        where = np.repeat(spot, n)
        k = self.by_suffix[np.repeat(lo - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())]
        same = blocks[where].astype(np.uint64) == self.first[k]
        where, k = where[same], k[same]
        whole = bytes(buf)
        hit = np.fromiter((whole.startswith(self.strings[j], p) for p, j in zip(where.tolist(), self.long[k].tolist())), bool, len(where))
        return where[hit], k[hit]


def passes(benchmark: DataFrame, window_words: int, min_words: int, max_table_bytes: int):
    """Groups of distinct (string, item) pairs, each within the size limit; an item, in however many rows, is in one group."""
    items = benchmark.select("item_id", "text").where("text is not null")
    group, size = [], 0
    for _, rows in groupby(items.orderBy("item_id", "text").toLocalIterator(), key=lambda r: r.item_id):
        more = sorted({pair for r in rows for pair in test_strings([(r.item_id, r.text)], window_words, min_words)}, key=lambda p: p[0])
        weight = sum(len(s) + 100 for s, _ in more)
        if group and size + weight > max_table_bytes:
            yield group
            group, size = [], 0
        group += more
        size += weight
    if group:
        yield group


def leaks(docs: DataFrame, benchmark: DataFrame, *, window_words: int = 13, min_words: int = 5, max_table_bytes: int = 64 << 20) -> DataFrame:
    """``doc_id, item_id, hits``: how many distinct test strings of the item the document holds. One narrow pass a table."""
    import pyarrow as pa

    kind, item_kind = dict(docs.dtypes)["doc_id"], dict(benchmark.dtypes)["item_id"]
    schema = f"doc_id {kind}, item_id {item_kind}, hits long"
    framed = docs.where("text is not null").select("doc_id", F.concat(F.lit("  "), F.lower("text"), F.lit(" ")).alias("text"))
    out = None
    for pairs in passes(benchmark, window_words, min_words, max_table_bytes):
        strings = sorted({s for s, _ in pairs})
        number = {s: i for i, s in enumerate(strings)}
        items = sorted({i for _, i in pairs}, key=lambda i: (i is None, i))
        item_number = {x: i for i, x in enumerate(items)}
        owner = sorted((number[s], item_number[i]) for s, i in set(pairs))
        sent = docs.sparkSession.sparkContext.broadcast((WuManber.build(strings), np.array(owner, np.int64), items))

        def find(batches, sent=sent):
            tables, owner, items = sent.value
            first = np.searchsorted(owner[:, 0], np.arange(len(tables.strings) + 1))
            names = pa.array(items)
            for batch in batches:
                buf, offs, _ = K.string_column(batch.column(1))
                for lo, hi in K.slices(offs):
                    o = offs[lo : hi + 1]
                    text, edges = normalised(buf[o[0] : o[-1]], o - o[0])
                    where, k = tables.search(text)
                    if len(where) == 0:
                        continue
                    row = np.searchsorted(edges, where, "right") - 1
                    pair = np.unique(np.stack([row, k], 1), axis=0)
                    n = first[pair[:, 1] + 1] - first[pair[:, 1]]
                    row = np.repeat(pair[:, 0], n)
                    own = owner[np.repeat(first[pair[:, 1]] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum()), 1]
                    both, hits = np.unique(np.stack([row, own], 1), axis=0, return_counts=True)
                    ids = batch.column(0).take(pa.array(both[:, 0] + lo))
                    yield pa.RecordBatch.from_arrays([ids, names.take(pa.array(both[:, 1])).cast(schema_type), pa.array(hits, pa.int64())], ["doc_id", "item_id", "hits"])

        from pyspark.sql.pandas.types import to_arrow_type

        schema_type = to_arrow_type(benchmark.schema["item_id"].dataType)
        part = framed.mapInArrow(find, schema)
        out = part if out is None else out.unionByName(part)
    return out if out is not None else docs.sparkSession.createDataFrame([], schema)


def clean(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` that hold no test string, all columns kept; rows are judged one by one, in narrow passes."""
    import pyarrow as pa
    from pyspark.sql import types as T

    window_words, min_words = options.get("window_words", 13), options.get("min_words", 5)
    docs, names, new = by_place(docs)
    text = new["text"]
    schema = T.StructType([T.StructField(f.name, f.dataType, True) for f in docs.schema])
    for pairs in passes(benchmark, window_words, min_words, options.get("max_table_bytes", 64 << 20)):
        sent = docs.sparkSession.sparkContext.broadcast(WuManber.build(sorted({s for s, _ in pairs})))

        def drop(batches, sent=sent):
            tables = sent.value
            for batch in batches:
                # the lower-cased, framed copy of the text rides as the last column
                buf, offs, _ = K.string_column(batch.column(batch.num_columns - 1))
                bad = np.zeros(batch.num_rows, bool)
                for lo, hi in K.slices(offs):
                    o = offs[lo : hi + 1]
                    text, edges = normalised(buf[o[0] : o[-1]], o - o[0])
                    where, _ = tables.search(text)
                    bad[lo + np.searchsorted(edges, where, "right") - 1] = True
                kept = batch.select(range(batch.num_columns - 1))
                yield kept.filter(pa.array(~bad))

        framed = F.concat(F.lit("  "), F.lower(F.coalesce(F.col(text), F.lit(""))), F.lit(" "))
        docs = docs.select("*", framed.alias("framed")).mapInArrow(drop, schema)
    return docs.toDF(*names)


ORACLE = r"""
WITH words AS (
  SELECT DISTINCT item_id, list_filter(string_split_regex(lower(text), '[\x00-\x2f\x3a-\x60\x7b-\x7f]+'), lambda x: x <> '') AS w
  FROM benchmark WHERE text IS NOT NULL
), strings AS (
  SELECT DISTINCT item_id, ' ' || array_to_string(list_slice(w, i, i + least(13, len(w)) - 1), ' ') || ' ' AS s
  FROM words, unnest(range(1, len(w) - least(13, len(w)) + 2)) AS r(i) WHERE len(w) >= 5
), texts AS (
  SELECT doc_id, ' ' || regexp_replace(lower(text), '[\x00-\x2f\x3a-\x60\x7b-\x7f]+', ' ', 'g') || ' ' AS t
  FROM documents WHERE text IS NOT NULL
), framed AS (SELECT doc_id, regexp_replace(t, ' +', ' ', 'g') AS t FROM texts)
SELECT doc_id, item_id, CAST(count(*) AS BIGINT) AS hits
FROM framed JOIN strings ON contains(t, s) GROUP BY doc_id, item_id
"""
