"""The part of a table that comes first in some order and fits a budget, without a global sort."""

from __future__ import annotations

from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources import store


def first_in_order(rows: DataFrame, by: list[str], weight: Column, budget: int) -> DataFrame:
    """The longest prefix of ``rows`` in the order of ``by`` whose weights sum to ``budget`` at most.

    Rows are range partitioned. The sums of the partitions tell the one in which the budget ends, and only that one is summed up row by row.
    """
    if budget <= 0:
        return rows.limit(0)
    placed = store.cut(rows.withColumn("w_", weight).repartitionByRange(*by).withColumn("part_", F.spark_partition_id()))
    left, last = budget, None
    for r in sorted(placed.groupBy("part_").agg(F.sum("w_").alias("w")).collect()):
        if r.w > left:
            last = r.part_
            break
        left -= r.w
    if last is None:
        return placed.select(*rows.columns)
    running = Window.partitionBy("part_").orderBy(*by).rowsBetween(Window.unboundedPreceding, 0)
    edge = placed.where(F.col("part_") == last).withColumn("sum_", F.sum("w_").over(running)).where(F.col("sum_") <= left)
    return placed.where(F.col("part_") < last).select(*rows.columns).unionByName(edge.select(*rows.columns))


def heaviest(grams: DataFrame, budget: int, weight: Column) -> DataFrame:
    """The longest prefix by falling ``cnt``, ties by ``gram``, within the budget. The histogram of counts gives the
    count at which the budget ends; only the grams of that count are put in order."""
    left, edge = budget, None
    for r in sorted(grams.groupBy("cnt").agg(F.sum(weight).alias("w")).collect(), reverse=True):
        if r.w > left:
            edge = r.cnt
            break
        left -= r.w
    if edge is None:
        return grams
    return grams.where(F.col("cnt") > edge).unionByName(first_in_order(grams.where(F.col("cnt") == edge), ["gram"], weight, left))


def heaviest_of(grams: DataFrame, budgets: list[int], count: Column | None = None, few: int = 50_000) -> list[Column]:
    """For each budget of rows whether a row is in its ``heaviest``, as conditions on ``gram`` and ``cnt`` (or what is given as ``count``).

    Grams must be distinct. No row is moved.
    """
    count = F.col("cnt") if count is None else count
    hist = sorted(((r.cnt, r["count"]) for r in grams.groupBy("cnt").count().collect()), reverse=True)
    ends: list[tuple[int, int] | None] = []  # the count within which the budget ends, and the rows that it takes there
    for budget in budgets:
        left, edge = max(0, budget), None
        for c, n in hist:
            if n > left:
                edge = (c, left)
                break
            left -= n
        ends.append(edge)
    last = _in_order(grams.select("cnt", "gram"), {e for e in ends if e is not None and e[1] > 0}, few)
    return [F.lit(True) if e is None else (count > e[0]) | ((count == e[0]) & (F.col("gram") <= last[e])) if e[1] else count > e[0] for e in ends]


def _in_order(grams: DataFrame, places: set[tuple[int, int]], few: int) -> dict[tuple[int, int], str]:
    """The gram at each place ``(cnt, k)``: the k-th among those of that count by text, from 1.

    Counts by ever longer beginnings narrow down where it lies, until the grams that begin so are few enough to be put in order here.
    """
    at = {p: ("", p[1]) for p in places}  # the beginning, and the place among the grams that begin so
    size = 1
    while at:
        open_ = {(c, begin) for (c, _), (begin, _) in at.items()}
        within = F.lit(False)
        for c, begin in sorted(open_):
            within = within | ((F.col("cnt") == c) & F.startswith(F.col("gram"), F.lit(begin)))
        rows = grams.where(within)
        size *= 2
        by: dict = {}
        for r in rows.groupBy("cnt", F.substring("gram", 1, size).alias("begin")).count().collect():
            by.setdefault(r.cnt, []).append((r.begin, r["count"]))
        taken = {}
        for (c, k), (begin, place) in at.items():
            for longer, n in sorted(((b, n) for b, n in by[c] if b.startswith(begin)), key=lambda x: x[0].encode()):
                if n >= place:
                    at[c, k] = (longer, place)
                    taken[c, longer] = n
                    break
                place -= n
        if sum(taken.values()) <= max(few, len(taken)):
            found: dict = {}
            for r in grams.where(reduce(or_, [(F.col("cnt") == c) & F.startswith(F.col("gram"), F.lit(b)) if len(b) == size else (F.col("cnt") == c) & (F.col("gram") == b) for c, b in sorted(taken)])).collect():
                found.setdefault((r.cnt, r.gram[:size]), []).append(r.gram)
            return {(c, k): sorted(found[c, b], key=str.encode)[place - 1] for (c, k), (b, place) in at.items()}
    return {}


def prefix_levels(rows: DataFrame, by: list[str], weight: Column, budgets: list[int]) -> DataFrame:
    """``rows`` and ``level``: the first of the rising ``budgets`` whose ``first_in_order`` holds the row, null beyond all; one ordering for all of them."""
    placed = store.cut(rows.withColumn("w_", weight).repartitionByRange(*by).withColumn("part_", F.spark_partition_id()))
    sums = sorted((r.part_, r.w) for r in placed.groupBy("part_").agg(F.sum("w_").alias("w")).collect())
    held = []
    for k, budget in enumerate(budgets):
        if budget <= 0:
            continue
        left, last = budget, None
        for part, w in sums:
            if w > left:
                last = part
                break
            left -= w
        inside = F.lit(True) if last is None else (F.col("part_") < last) | ((F.col("part_") == last) & (F.col("sum_") <= left))
        held.append(F.when(inside, F.lit(k)))
    running = Window.partitionBy("part_").orderBy(*by).rowsBetween(Window.unboundedPreceding, 0)
    level = F.coalesce(*held) if held else F.lit(None).cast("int")
    return placed.withColumn("sum_", F.sum("w_").over(running)).select(*rows.columns, level.alias("level"))
