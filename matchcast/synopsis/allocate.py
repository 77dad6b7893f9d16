"""Dividing a bit budget among planes, and choosing how many grams to keep.

Both searches run on at most 64 numbers and the histogram of counts; no data pass.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from ..functions.bloom import best_hashes, rate_best
from ..operators.grams import Histogram


def variance(i: int, p: float, objective: str) -> float:
    """What plane i (weight 2**i) adds to the error of a probe of count 0, at false-positive rate p."""
    if objective == "bernoulli":
        return 4.0**i * p * (1 - p)
    if objective == "printed":
        j = i + 1
        return (4.0**j - 2.0 ** (j + 1)) * p * p + p
    if objective == "corrected":
        return 4.0**i * p / (1 - p) if p < 1 else float("inf")
    raise ValueError(objective)


def total_variance(n: list[int], m: list[int], objective: str) -> float:
    return sum(variance(i, min(rate_best(b, k), 1 - 1e-15), objective) for i, (k, b) in enumerate(zip(n, m)) if k)


def even(n: list[int], bits: int) -> list[int]:
    """Equal shares, in whole bytes, for the planes that have elements."""
    used = [i for i, k in enumerate(n) if k]
    out = [0] * len(n)
    units = bits // 8
    for rank, i in enumerate(used):
        out[i] = 8 * (units // len(used) + (rank < units % len(used)))
    return out


def climb(n: list[int], bits: int, objective: str = "corrected", trace: list | None = None) -> list[int]:
    """From the even split, blocks of bits wander to where they help most: large blocks first, single bytes last.

    For the convex objectives (printed, corrected) no better division exists at
    the end. The Bernoulli form falls again as a filter fills up, so moves that push a
    plane's rate over one half are refused.
    """
    m = even(n, bits)
    used = [i for i, k in enumerate(n) if k]
    if len(used) < 2:
        return m

    def cost(i: int, b: int) -> float:
        return variance(i, min(rate_best(b, n[i]), 1 - 1e-15), objective)

    step = 8
    while step * 4 * len(used) <= bits:
        step *= 2
    while step >= 8:
        give, take = np.full(len(used), np.inf), np.full(len(used), -np.inf)
        stale = range(len(used))
        for _ in range(10_000):
            for x in stale:  # only the two planes of the last move cost another sum than before
                i, now = used[x], cost(used[x], m[used[x]])
                able = m[i] - step >= 8 and not (objective == "bernoulli" and rate_best(m[i] - step, n[i]) > 0.5)
                give[x] = cost(i, m[i] - step) - now if able else np.inf
                take[x] = now - cost(i, m[i] + step)
            gain = take[None, :] - give[:, None]
            np.fill_diagonal(gain, -np.inf)
            best = gain.max()
            if best <= 0:
                break
            giver, taker = np.nonzero(gain == best)
            x = giver.max()  # among equal moves, the last plane that gives and the last that takes
            y = taker[giver == x].max()
            m[used[x]] -= step
            m[used[y]] += step
            stale = (x, y)
            if trace is not None:
                trace.append(total_variance(n, m, objective))
        step //= 2
    return m


@dataclass
class Trim:
    """Keep counts above ``threshold`` and ``extra`` of the ``in_class`` grams that have it."""

    kept: int
    threshold: int
    extra: int
    in_class: int
    lost_mass: int
    false_mass: float


def cut_at(hist: Histogram, k: int) -> Trim:
    """The k heaviest grams, by count class."""
    left = k
    lost = hist.mass
    for c, n in sorted(zip(hist.counts, hist.n_grams), reverse=True):
        if left <= n:
            return Trim(k, c, left, n, lost - left * c, 0.0)
        left -= n
        lost -= n * c
    return Trim(hist.distinct, 0, 0, 0, 0, 0.0)


def plane_sizes(hist: Histogram, trim: Trim) -> list[int]:
    return hist.by_plane(trim.threshold + 1, trim.extra)


def judge(hist: Histogram, k: int, bits: int, c: float, objective: str) -> Trim:
    """Mass lost by keeping k grams, against the false mass of planes too full (rate over c) to be corrected."""
    trim = cut_at(hist, k)
    n = plane_sizes(hist, trim)
    m = climb(n, bits, objective)
    rates = [rate_best(b, x) if x else 0.0 for b, x in zip(m, n)]
    trim.false_mass = sum(2.0**i * p * (hist.distinct - x) for i, (p, x) in enumerate(zip(rates, n)) if p > c)
    return trim


def choose_k(hist: Histogram, bits: int, c: float = 0.5, objective: str = "corrected", trace: list | None = None) -> Trim:
    """The largest k at which the mass lost has caught up with the uncorrectable false mass."""
    whole = judge(hist, hist.distinct, bits, c, objective)
    if trace is not None:
        trace.append(whole)
    if whole.lost_mass >= whole.false_mass:
        return whole
    lo, hi, best = 0, hist.distinct, None  # at lo the loss prevails, at hi the false mass
    while hi - lo > 1:
        mid = (lo + hi) // 2
        now = judge(hist, mid, bits, c, objective)
        if trace is not None:
            trace.append(now)
        if now.lost_mass >= now.false_mass:
            lo, best = mid, now
        else:
            hi = mid
    return best or judge(hist, max(1, lo), bits, c, objective)


def hashes(n: list[int], m: list[int]) -> list[int]:
    return [best_hashes(b, k) if k else 1 for k, b in zip(n, m)]
