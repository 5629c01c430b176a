"""Size bands: consecutive ranges of sizes such that partners lie in the same or in neighbouring bands."""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass

from setsim.plans.predicates import Predicate, UnsupportedPredicate

#: Widest band whose distance bound is found by trying all size pairs; beyond it the general bound is used.
SCAN = 1500


@dataclass(frozen=True)
class Band:
    number: int
    low: int
    high: int
    k: int  # largest distance of a pair whose larger set lies in this band


def size_bands(pred: Predicate, max_len: int, tight: bool = True) -> list[Band]:
    """Bands from size 1 up to max_len (one more than needed, for the neighbours of the last)."""
    out: list[Band] = []
    low, number = 1, 1
    while True:
        lo, high = pred.size_bounds(low)
        if high is None or pred.hamming_bound(low) is None:
            raise UnsupportedPredicate("partner sizes or distances have no upper bound")
        high = max(high, low)
        out.append(Band(number, low, high, distance_bound(pred, out[-1].low if out else low, low, high, tight)))
        if low > max_len:
            return out
        low, number = high + 1, number + 1


def distance_bound(pred: Predicate, before: int, low: int, high: int, tight: bool) -> int:
    """Largest distance of a pair whose larger set has a size low .. high, the smaller one at least before."""
    if not tight or high - before > SCAN:
        return max(pred.hamming_bound(high), pred.hamming_bound(low))
    best = 0
    for b in range(low, high + 1):
        for a in range(max(before, pred.size_bounds(b)[0]), b + 1):
            best = max(best, a + b - 2 * pred.min_overlap(a, b))
    return best


class BandIndex:
    def __init__(self, bands: list[Band]):
        self.bands, self.lows = bands, [b.low for b in bands]

    def of(self, size: int) -> Band:
        return self.bands[bisect_right(self.lows, size) - 1]

    def next(self, band: Band) -> Band:
        return self.bands[min(band.number, len(self.bands) - 1)]


def weight_bands(gamma, least: int, largest: int) -> list[tuple[int, int, int]]:
    """(number, low, high) of geometric bands of weighted sizes for a jaccard-like threshold p / q."""
    from setsim.plans.predicates import as_fraction

    g = as_fraction(gamma)
    out, low = [], max(1, least)
    while True:
        high = max(low, low * g.denominator // g.numerator)
        out.append((len(out) + 1, low, high))
        if low > largest:
            return out
        low = high + 1
