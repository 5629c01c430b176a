"""Parameters by estimated intermediate size: a hash sample of sets, all settings in one pass, extrapolated."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setsim.operators.schemes import Banded, Identity, Prefix, Scheme, TwoLevel, settings
from setsim.plans.predicates import Hamming, Predicate

#: Sets of a sample, about; documented bound of what tuning reads.
SAMPLE_SETS = 1_000_000


@dataclass(frozen=True)
class Estimate:
    scheme: Scheme
    signatures: float
    collisions: float

    @property
    def f2(self) -> float:
        return self.signatures + self.collisions


def grid(k: int, max_signatures: int = 64) -> list[tuple[int, int]]:
    """Valid (n1, n2) for distance k with at most so many signatures a set."""
    out = []
    for n1 in range(1, k + 2):
        for n2 in range(1, 2 * k + 4):
            if n1 * n2 > k + 1:
                try:
                    if TwoLevel(k, n1, n2).count() <= max_signatures:
                        out.append((n1, n2))
                except ValueError:
                    continue
    return out


def sample(sets: DataFrame, rate: float) -> DataFrame:
    return sets.where(F.pmod(F.xxhash64("id", F.lit(13)), F.lit(1 << 20)) < rate * (1 << 20)) if rate < 1 else sets


def measure(sets: DataFrame, schemes: list[Scheme], rate: float, target: float) -> list[Estimate]:
    """Signatures grow with the number of sets, collisions with its square; both from one grouped pass."""
    tagged = None
    for i, s in enumerate(schemes):
        rows = s.signatures(sets).select(F.lit(i).alias("setting"), "level", "sig")
        tagged = rows if tagged is None else tagged.unionByName(rows)
    counts = tagged.groupBy("setting", "level", "sig").agg(F.count("*").alias("c"))
    found = counts.groupBy("setting").agg(F.sum("c").alias("n"), F.sum(F.expr("c * (c - 1) div 2")).alias("x")).collect()
    by = {r["setting"]: (r["n"], r["x"]) for r in found}
    grow = target / rate
    return [Estimate(s, by.get(i, (0, 0))[0] * grow, by.get(i, (0, 0))[1] * grow**2) for i, s in enumerate(schemes)]


def tune_two_level(sets: DataFrame, k: int, growth: float = 1.0, settings: list[tuple[int, int]] | None = None, sample_sets: int = SAMPLE_SETS, by: str = "sample") -> list[Estimate]:
    """Estimates for all settings, the least first. growth: how many times larger the real input is than sets.
    by: "sample", or "sketch" for measure_sketch over all sets."""
    if by == "sketch":
        found = measure_sketch(sets, [TwoLevel(k, a, b) for a, b in settings or grid(k)])
        return sorted((Estimate(e.scheme, e.signatures * growth, e.collisions * growth**2) for e in found), key=lambda e: e.f2)
    n = sets.count()
    rate = min(1.0, sample_sets / max(1, n))
    schemes = [TwoLevel(k, a, b) for a, b in settings or grid(k)]
    return sorted(measure(sample(sets, rate), schemes, rate, growth), key=lambda e: e.f2)


def choose_scheme(sets: DataFrame | tuple, pred: Predicate, sample_sets: int = 5_000) -> Scheme:
    """The exact scheme with the least estimated intermediate size over a hash sample; hashing that may lose pairs is
    never chosen. sets: one collection, or those of both sides."""
    from functools import reduce

    sets = reduce(DataFrame.unionByName, sets) if isinstance(sets, tuple) else sets
    sets = sets if pred.empty_sets else sets.where("len > 0")
    size = sets.agg(F.count("*").alias("n"), F.sum("len").alias("e")).first()
    rate = min(1.0, sample_sets / max(1, size["n"]), 100 * sample_sets / max(1, size["e"] or 1))
    some = sample(sets, rate).persist()
    options: list[Scheme] = [Identity(), Prefix()]
    banded = Banded()
    if isinstance(pred, Hamming):
        options += [TwoLevel(pred.k, n1, n2) for n1, n2 in settings(pred.k, 3)]
    elif banded.supports(pred):
        options += [banded, Prefix(banded=True)]
    options = [o for o in options if o.supports(pred)]
    if len(options) > 1:
        ready = [s.prepare(pred, some) for s in options]
        best = min(measure(some, ready, rate, 1.0), key=lambda e: e.f2).scheme
        options = [options[next(i for i, r in enumerate(ready) if r is best)]]
    some.unpersist()
    return options[0]


def tune_minhash(sets: DataFrame, gamma, recall: float = 0.95, sizes=(2, 3, 4, 5, 6)) -> list[Estimate]:
    from setsim.operators.schemes import MinHash

    n = sets.count()
    rate = min(1.0, SAMPLE_SETS / max(1, n))
    return sorted(measure(sample(sets, rate), [MinHash(gamma, recall, g) for g in sizes], rate, 1.0), key=lambda e: e.f2)


def measure_sketch(sets: DataFrame, schemes: list[Scheme], width: int = 5, depth: int = 32) -> list[Estimate]:
    """The same estimates from one pass of random counters a scheme over all signatures, instead of a sample."""
    from setsim.operators import measures

    out = []
    for s in schemes:
        sig = s.signatures(sets)
        row = measures.f2_sketch(sig, width, depth).crossJoin(sig.agg(F.count("*").alias("n"))).first()  # one row each
        out.append(Estimate(s, row["n"], max(0.0, ((row["second_moment"] or 0.0) - row["n"]) / 2)))
    return out
