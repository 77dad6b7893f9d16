"""Bloom filters as column expressions: hash positions, rates, set and test of bits."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

#: log of the false-positive rate per bit and element at the best number of hashes: 2 ** -ln 2.
BEST = math.exp(-math.log(2) ** 2)


def rate(m: float, n: float, h: int) -> float:
    """False-positive rate of n elements in m bits under h hashes."""
    return 0.0 if n == 0 else 1.0 if m <= 0 else (1 - math.exp(-h * n / m)) ** h


def rate_best(m: float, n: float) -> float:
    return 0.0 if n == 0 else BEST ** (m / n)


def best_hashes(m: float, n: float, most: int = 16) -> int:
    return 1 if n == 0 else max(1, min(most, round(m / n * math.log(2))))


def probe_hashes(gram: Column, count: int, family: str = "xx") -> Column:
    """An array of independent hashes, one a probe; ``md5`` gives numbers that any engine can rebuild.

    Deriving all probes from two hashes reduced modulo m would leave only m * m patterns, far too few for
    the small filters of the high digits, whose errors weigh most.
    """
    if family == "xx":
        return F.array(*[F.xxhash64(F.lit(j), gram) for j in range(count)])
    return F.array(*[F.conv(F.substring(F.md5(F.concat(gram, F.lit(f":{j}")).cast("binary")), 1, 15), 16, 10).cast("long") for j in range(count)])


def position(hashes: Column, j: Column, m: Column) -> Column:
    """Position of probe j in m bits."""
    return F.pmod(F.get(hashes, j), m)


def md5_sql(gram: str, j: str) -> str:
    """The hash of probe j in DuckDB's SQL."""
    return f"CAST(concat('0x', substr(md5({gram} || ':' || {j}), 1, 15)) AS BIGINT)"


def test_bit(words: Column, at: Column) -> Column:
    return F.getbit(F.element_at(words, (F.floor(at / 64) + 1).cast("int")), F.pmod(at, F.lit(64)).cast("int")) == 1
