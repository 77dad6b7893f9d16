"""Token counts of documents without token ids.

The pieces of a byte-level BPE vocabulary are counted once for every distinct
pre-token of the corpus. A document's count is the sum over its pre-tokens of
frequency times pieces. The merge loop therefore runs once per vocabulary word,
not once per occurrence.

Plan: (1) distinct pre-tokens by a map-side combined aggregate, cut and written
to the shared checkpoint folder; (2) pieces per pre-token in one Arrow pass over
that table; (3) the most frequent pre-tokens, at most ``head_size`` and so a table bounded in rows
and in bytes, are looked up by a broadcast join in a scan and summed there; in a
second scan only the rare rest travels, and its per-document frequencies meet the vocabulary in a
shuffled join. Nothing that is broadcast grows with the corpus.

Defined results: null and empty texts have 0 tokens; rows that share a ``doc_id``
(nulls count as one) are one document whose tokens add up; other columns are not read.
"""

from __future__ import annotations

import base64

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import cut

#: The pre-tokenisation of byte-level BPE for Java's engine; (?U) gives \\s its Unicode meaning.
PRE_TOKEN = r"(?U)'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
PYTHON_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
HEAD_PIECE_BYTES = 64


def load_encoding(path: str):
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("by_path", pat_str=PYTHON_PATTERN, mergeable_ranks=ranks, special_tokens={})


def pre_tokens(docs: DataFrame) -> DataFrame:
    """``doc_id, piece``: one row per occurrence; a document without any has one row with a null."""
    found = F.regexp_extract_all("text", F.lit(PRE_TOKEN), F.lit(0))
    return docs.select("doc_id", F.explode_outer(found).alias("piece"))


def piece_counts(docs: DataFrame, vocabulary_path: str) -> DataFrame:
    """``piece, occurrences, n_tokens`` for every distinct pre-token of the corpus."""
    import pyarrow as pa

    raw = open(vocabulary_path, "rb").read()
    sent = docs.sparkSession.sparkContext.broadcast(raw)

    def count(batches):
        import tempfile

        encoding = None
        for batch in batches:
            if encoding is None:
                with tempfile.NamedTemporaryFile() as f:  # a worker's own scratch file, gone with this call
                    f.write(sent.value)
                    f.flush()
                    encoding = load_encoding(f.name)
            n = [len(encoding.encode_ordinary(p)) for p in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64())], ["piece", "occurrences", "n_tokens"])

    distinct = pre_tokens(docs).where("piece is not null").groupBy("piece").agg(F.count("*").alias("occurrences"))
    return distinct.mapInArrow(count, "piece string, occurrences long, n_tokens long")


def head_threshold(vocabulary: DataFrame, head_size: int) -> int:
    """The least number of occurrences that at most ``head_size`` short pre-tokens have; from a histogram, without a sort."""
    short = vocabulary.where(F.octet_length("piece") <= HEAD_PIECE_BYTES)
    left, least = head_size, 1 << 62
    for row in sorted(short.groupBy("occurrences").agg(F.count("*").alias("n")).collect(), reverse=True):
        left -= row.n
        if left < 0:
            break
        least = row.occurrences
    return least


def token_counts(docs: DataFrame, vocabulary_path: str, *, head_size: int = 1 << 17) -> DataFrame:
    """``doc_id, n_tokens`` for every document."""
    vocabulary = cut(piece_counts(docs, vocabulary_path))
    is_head = (F.octet_length("piece") <= HEAD_PIECE_BYTES) & (F.col("occurrences") >= head_threshold(vocabulary, head_size))
    head = F.broadcast(vocabulary.where(is_head).select(F.col("piece").alias("head_piece"), F.col("n_tokens").alias("head_tokens")))
    known = F.col("piece") == F.col("head_piece")
    # frequent pre-tokens are summed up in the scan: one row a document leaves each task
    frequent = pre_tokens(docs).join(head, known, "left").groupBy("doc_id").agg(F.coalesce(F.sum("head_tokens"), F.lit(0)).alias("n"))
    # rare ones travel once: one partitioning by piece serves their frequencies and the join
    rare = pre_tokens(docs).where("piece is not null").join(head, known, "left_anti").repartition("piece")
    frequency = rare.groupBy("piece", "doc_id").agg(F.count("*").alias("frequency"))
    met = frequency.join(vocabulary.where(~is_head).select("piece", "n_tokens"), "piece")
    summed = met.groupBy("doc_id").agg(F.sum(F.col("frequency") * F.col("n_tokens")).alias("n"))
    return frequent.unionByName(summed).groupBy("doc_id").agg(F.sum("n").alias("n_tokens"))
