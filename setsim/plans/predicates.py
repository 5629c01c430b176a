"""Predicates made of lower bounds on the overlap of two sets, in exact integer arithmetic.

Every predicate can say: the least overlap that two sizes need, the sizes a partner of a set can have, the largest
symmetric difference to any partner, and the test itself, for Spark columns or numpy arrays.
"""

from __future__ import annotations

from fractions import Fraction

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


class UnsupportedPredicate(ValueError):
    """The predicate bounds neither partner sizes nor distances, so this scheme cannot serve it."""


def ceil_div(a: int, b: int) -> int:
    return -(-a // b)


def as_fraction(x) -> Fraction:
    out = Fraction(str(x)) if isinstance(x, float) else Fraction(x)
    if not 0 < out <= 1:
        raise ValueError("a threshold must lie in (0, 1]")
    return out


def greatest(a, b):
    return F.greatest(a, b) if isinstance(a, Column) else np.maximum(a, b)


def least(a, b):
    return F.least(a, b) if isinstance(a, Column) else np.minimum(a, b)


def always(a):
    return F.lit(True) if isinstance(a, Column) else np.ones(np.shape(a), bool)


class Predicate:
    #: whether sets without elements can be in a result
    empty_sets = False
    #: whether the two sides play the same part
    symmetric = True

    def min_overlap(self, a: int, b: int) -> int:
        raise NotImplementedError

    def size_bounds(self, a: int) -> tuple[int, int | None]:
        """Least and largest size of a partner; None: no upper bound."""
        raise NotImplementedError

    def column(self, isize: Column, a: Column, b: Column) -> Column:
        raise NotImplementedError

    def size_column(self, a: Column, b: Column) -> Column:
        """Whether two sizes can be partners at all."""
        return always(a)

    def holds(self, isize: int, a: int, b: int) -> bool:
        lo, hi = self.size_bounds(a)
        return lo <= b and (hi is None or b <= hi) and isize >= self.min_overlap(a, b)

    def hamming_bound(self, a: int) -> int | None:
        """Largest symmetric difference of a set of size a and a partner."""
        lo, hi = self.size_bounds(a)
        if hi is None:
            return None
        return max((a + b - 2 * self.min_overlap(a, b) for b in range(max(lo, 0), hi + 1)), default=0)

    def __and__(self, other: Predicate) -> Conj:
        return Conj(self, other)


class Overlap(Predicate):
    def __init__(self, t: int):
        self.t = int(t)

    def min_overlap(self, a, b):
        return self.t

    def size_bounds(self, a):
        return self.t, None

    def column(self, isize, a, b):
        return isize >= self.t

    def size_column(self, a, b):
        return (a >= self.t) & (b >= self.t)


class Hamming(Predicate):
    empty_sets = True

    def __init__(self, k: int):
        self.k = int(k)

    def min_overlap(self, a, b):
        return max(0, ceil_div(a + b - self.k, 2))

    def size_bounds(self, a):
        return max(0, a - self.k), a + self.k

    def hamming_bound(self, a):
        return self.k

    def column(self, isize, a, b):
        return 2 * isize >= a + b - self.k

    def size_column(self, a, b):
        return greatest(a, b) - least(a, b) <= self.k


class Ratio(Predicate):
    """A predicate with a threshold p / q."""

    def __init__(self, gamma):
        self.gamma = as_fraction(gamma)
        self.p, self.q = self.gamma.numerator, self.gamma.denominator


class Jaccard(Ratio):
    def min_overlap(self, a, b):
        return ceil_div(self.p * (a + b), self.p + self.q)

    def size_bounds(self, a):
        return ceil_div(self.p * a, self.q), self.q * a // self.p

    def hamming_bound(self, a):
        return a * (self.q - self.p) // self.p

    def column(self, isize, a, b):
        return (isize > 0) & ((self.p + self.q) * isize >= self.p * (a + b))

    def size_column(self, a, b):
        return self.p * greatest(a, b) <= self.q * least(a, b)


class MaxFraction(Ratio):
    def min_overlap(self, a, b):
        return ceil_div(self.p * max(a, b), self.q)

    def size_bounds(self, a):
        return ceil_div(self.p * a, self.q), self.q * a // self.p

    def column(self, isize, a, b):
        return (isize > 0) & (self.q * isize >= self.p * greatest(a, b))

    def size_column(self, a, b):
        return self.p * greatest(a, b) <= self.q * least(a, b)


class Dice(Ratio):
    def min_overlap(self, a, b):
        return ceil_div(self.p * (a + b), 2 * self.q)

    def size_bounds(self, a):
        return ceil_div(self.p * a, 2 * self.q - self.p), (2 * self.q - self.p) * a // self.p

    def hamming_bound(self, a):
        return 2 * a * (self.q - self.p) // self.p

    def column(self, isize, a, b):
        return (isize > 0) & (2 * self.q * isize >= self.p * (a + b))

    def size_column(self, a, b):
        return self.p * greatest(a, b) <= (2 * self.q - self.p) * least(a, b)


class Cosine(Ratio):
    def min_overlap(self, a, b):
        o = int((Fraction(self.p * self.p * a * b, self.q * self.q)) ** 0.5)
        while o * o * self.q * self.q >= self.p * self.p * a * b and o:
            o -= 1
        while o * o * self.q * self.q < self.p * self.p * a * b:
            o += 1
        return o

    def size_bounds(self, a):
        p2, q2 = self.p**2, self.q**2
        return ceil_div(p2 * a, q2), q2 * a // p2

    def column(self, isize, a, b):
        return (isize > 0) & (self.q**2 * isize * isize >= self.p**2 * a * b)

    def size_column(self, a, b):
        return self.p**2 * greatest(a, b) <= self.q**2 * least(a, b)


class Containment(Ratio):
    """Overlap at least a share of the first set (of="left") or of the smaller one (of="min")."""

    def __init__(self, gamma, of: str = "left"):
        super().__init__(gamma)
        if of not in ("left", "min"):
            raise ValueError("of is left or min")
        self.of, self.symmetric = of, of == "min"

    def min_overlap(self, a, b):
        return max(1, ceil_div(self.p * (a if self.of == "left" else min(a, b)), self.q))

    def size_bounds(self, a):
        return (max(1, ceil_div(self.p * a, self.q)) if self.of == "left" else 1), None

    def column(self, isize, a, b):
        return (isize > 0) & (self.q * isize >= self.p * (a if self.of == "left" else least(a, b)))

    def size_column(self, a, b):
        return self.q * b >= self.p * a if self.of == "left" else always(a)


class Conj(Predicate):
    """All of several predicates: bounds meet, the largest least overlap counts."""

    def __init__(self, *parts: Predicate):
        self.parts = parts
        self.empty_sets = all(p.empty_sets for p in parts)
        self.symmetric = all(p.symmetric for p in parts)

    def min_overlap(self, a, b):
        return max(p.min_overlap(a, b) for p in self.parts)

    def size_bounds(self, a):
        bounds = [p.size_bounds(a) for p in self.parts]
        highs = [h for _, h in bounds if h is not None]
        return max(lo for lo, _ in bounds), min(highs) if highs else None

    def hamming_bound(self, a):
        found = [h for p in self.parts if (h := p.hamming_bound(a)) is not None]
        return min(found) if found else None

    def column(self, isize, a, b):
        out = self.parts[0].column(isize, a, b)
        for p in self.parts[1:]:
            out = out & p.column(isize, a, b)
        return out

    def size_column(self, a, b):
        out = self.parts[0].size_column(a, b)
        for p in self.parts[1:]:
            out = out & p.size_column(a, b)
        return out


class WeightedOverlap:
    """Summed weight of the overlap at least t (weights are whole numbers, for example 1000 times their value)."""

    symmetric = True

    def __init__(self, t: int):
        self.t = int(t)

    def column(self, wisize, w1, w2):
        return wisize >= self.t

    def size_column(self, w1, w2):
        return always(w1)


class WeightedJaccard(Ratio):
    def column(self, wisize, w1, w2):
        return (wisize > 0) & ((self.p + self.q) * wisize >= self.p * (w1 + w2))

    def size_column(self, w1, w2):
        return self.p * greatest(w1, w2) <= self.q * least(w1, w2)


class WeightedHamming:
    def __init__(self, k: int):
        self.k = int(k)

    def column(self, wisize, w1, w2):
        return w1 + w2 - 2 * wisize <= self.k


def jaccard_as_hamming(gamma, size: int) -> int:
    """For two sets of one size, jaccard >= gamma is a symmetric difference of at most this."""
    return 2 * size - 2 * Jaccard(gamma).min_overlap(size, size)
