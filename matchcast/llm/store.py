"""Cutting lineage, and Bloom filters built shard by shard."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K


def shared_folder(spark) -> str:
    """The folder all executors share, as the cluster names it; one of our own only where none is set."""
    sc = spark.sparkContext
    here = sc._jsc.sc().getCheckpointDir()
    if here.isDefined():
        return here.get()
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not sc.master.startswith("local[") and sc.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="matchcast-")
    sc.setCheckpointDir(folder)
    return sc._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """The same rows from files in the shared folder: computed once, safe when executors are lost."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def by_place(docs: DataFrame) -> tuple[DataFrame, list[str], dict[str, str]]:
    """``docs`` with columns named ``c0, c1, ...``, the old names to give back, and the new name of each old one.

    Names with dots or marks and names that an operator uses itself then do no harm."""
    names = docs.columns
    new = [f"c{k}" for k in range(len(names))]
    return docs.toDF(*new), names, dict(zip(reversed(names), reversed(new)))


def new_folder(spark, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


class shared_files:
    """Files of bytes in a shared folder, from the driver and from tasks alike."""

    def __init__(self, folder: str):
        from pyarrow import fs

        if folder.startswith("file:"):
            folder = "/" + folder[len("file:") :].lstrip("/")
        self.fs, self.path = fs.FileSystem.from_uri(folder)

    def write(self, name: str, data: bytes) -> None:
        """Whole or not at all, so a task may be repeated."""
        self.fs.create_dir(self.path)
        with self.fs.open_output_stream(part := f"{self.path}/{uuid.uuid4().hex}") as out:
            out.write(data)
        self.fs.move(part, f"{self.path}/{name}")

    def read(self, name: str) -> bytes:
        with self.fs.open_input_stream(f"{self.path}/{name}") as f:
            return f.read()

    def drop(self) -> None:
        from pyarrow import fs

        if self.fs.get_file_info(self.path).type == fs.FileType.Directory:
            self.fs.delete_dir(self.path)


def first_by_hash(rows: DataFrame, key: str, size: int, seed: int, about: int) -> DataFrame:
    """The ``size`` rows that come first by hash of the key, then by all their columns in order.

    ``about`` is the number of rows or more. A threshold on the hash drops in the scan
    all but about twice as many rows as are asked for, so no task sends a full quota of its own
    to the driver. Where the threshold proves too low it is raised: the rows are the same in any case.
    """
    h = F.xxhash64(F.lit(seed), key)
    share = min(1.0, (2 * size + 100) / max(1, about))
    while True:
        below = rows if share >= 1 else rows.where(h <= F.lit(int(-(2**63) + share * 2**64)))
        if share >= 1 or below.limit(size).count() >= size:
            return below.orderBy(h, key, *(c for c in rows.columns if c != key)).limit(size)
        share = min(1.0, share * 8)


SHARD_BITS = 8


def shard_of(column: str, bits: int = SHARD_BITS):
    return F.shiftrightunsigned(F.col(column), 64 - bits).cast("int")


class ShardedBloom:
    """Bloom filter over 64-bit hashes, cut into 256 shards by their leading bits.

    Each shard is built whole by one task from the rows of its hash range, so no
    task holds, and no shuffle carries, more than a shard's share of the filter.
    """

    def __init__(self, bits: np.ndarray, probes: int):
        self.bits, self.probes, self.m = bits, probes, np.uint64(bits.shape[1] * 8)
        self.flat = bits.reshape(-1)

    @staticmethod
    def positions(h: np.ndarray, j: int, m: np.uint64) -> np.ndarray:
        with np.errstate(over="ignore"):
            x = (h + np.uint64(j) * (K.mix64(h ^ np.uint64(0xA5A5A5A5)) | np.uint64(1))) if j else h
            return ((x * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(20)) % m

    def __contains__(self, h: int) -> bool:
        return bool(self.probe(np.array([h], np.uint64))[0])

    def probe(self, h: np.ndarray) -> np.ndarray:
        out = np.ones(len(h), bool)
        live = np.arange(len(h))
        base = (h >> np.uint64(64 - SHARD_BITS)).astype(np.int64) * self.bits.shape[1]
        for j in range(self.probes):
            at = self.positions(h[live], j, self.m)
            hit = (self.flat[base[live] + (at >> np.uint64(3)).astype(np.int64)] >> (at & np.uint64(7)).astype(np.uint8)) & 1
            out[live[hit == 0]] = False
            live = live[hit == 1]
            if len(live) == 0:
                break
        return out

    @classmethod
    def shard_bytes(cls, items: int, bits_per_item: float) -> int:
        return max(8, int(np.ceil(items / (1 << SHARD_BITS) * bits_per_item / 8 * 1.02)))

    @classmethod
    def build(cls, hashes: DataFrame, items: int, *, bits_per_item: float = 10, probes: int = 4, expand=None) -> "ShardedBloom":
        """From the first column of ``hashes`` (long). ``expand`` turns a batch into the uint64 hashes to insert."""
        import pyarrow as pa

        width = cls.shard_bytes(items, bits_per_item)
        column = hashes.columns[0]

        def fill(batches):
            made: dict[int, np.ndarray] = {}
            for batch in batches:
                h = expand(batch) if expand else np.asarray(batch.column(0)).astype(np.int64).view(np.uint64)
                shard = (h >> np.uint64(64 - SHARD_BITS)).astype(np.int64)
                order = np.argsort(shard, kind="stable")
                h, shard = h[order], shard[order]
                starts = K.run_starts(shard)
                for a, b in zip(starts, [*starts[1:], len(shard)]):
                    block = made.setdefault(int(shard[a]), np.zeros(width * 8, np.uint8))
                    for j in range(probes):
                        block[cls.positions(h[a:b], j, np.uint64(width * 8)).astype(np.int64)] = 1
            for shard, block in made.items():
                yield pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), pa.array([np.packbits(block, bitorder="little").tobytes()], pa.binary())], ["shard", "bits"])

        rows = hashes.repartition(shard_of(column)).mapInArrow(fill, "shard int, bits binary").collect()
        bits = np.zeros((1 << SHARD_BITS, width), np.uint8)
        for r in rows:
            bits[r.shard] = np.frombuffer(r.bits, np.uint8)
        return cls(bits, probes)


class SizedBloom:
    """Shards ``first`` and on of a filter whose shards differ in size; ``widths`` are their bytes, 0 for one without rows."""

    def __init__(self, flat: np.ndarray, widths: np.ndarray, first: int, probes: int, bits: int = SHARD_BITS):
        self.flat, self.first, self.probes, self.bits = np.append(flat, np.uint8(0)), first, probes, bits
        self.base = np.cumsum(widths) - widths
        self.m = np.maximum(widths * 8, 1).astype(np.uint64)

    @classmethod
    def load(cls, folder: str, widths: np.ndarray, first: int, end: int, probes: int, bits: int = SHARD_BITS) -> "SizedBloom":
        files = shared_files(folder)
        parts = [np.frombuffer(files.read(str(k)), np.uint8) for k in range(first, end) if widths[k]]
        return cls(np.concatenate([np.zeros(0, np.uint8), *parts]), widths[first:end], first, probes, bits)

    def probe(self, h: np.ndarray) -> np.ndarray:
        out = np.zeros(len(h), bool)
        shard = (h >> np.uint64(64 - self.bits)).astype(np.int64) - self.first
        live = np.flatnonzero(self.m[shard] > 1)
        for j in range(self.probes):
            at = ShardedBloom.positions(h[live], j, self.m[shard[live]])
            hit = (self.flat[self.base[shard[live]] + (at >> np.uint64(3)).astype(np.int64)] >> (at & np.uint64(7)).astype(np.uint8)) & 1
            live = live[hit == 1]
            if len(live) == 0:
                return out
        out[live] = True
        return out
