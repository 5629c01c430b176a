"""Predicates, bands and counts against the worked examples and plain search."""

from fractions import Fraction

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from setsim.operators.schemes import MinHash, TwoLevel
from setsim.operators.weighted import heavy_prefixes, minimal_subsets, weighted_prefix
from setsim.plans import predicates as P
from setsim.plans.bands import BandIndex, size_bands, weight_bands
from setsim.plans.tuning import grid

RATIOS = ["0.6", "0.7", "0.8", "0.85", "0.9"]


def test_prefix_example():
    assert P.Jaccard("0.8").min_overlap(20, 20) == 18


def test_maxfraction_example():
    p = P.MaxFraction("0.9")
    assert p.size_bounds(100) == (90, 111)
    assert p.hamming_bound(100) == 20


def test_bands_example():
    bands = {b.number: (b.low, b.high) for b in size_bands(P.Jaccard("0.9"), 21)}
    assert [bands[i] for i in range(9, 15)] == [(9, 10), (11, 12), (13, 14), (15, 16), (17, 18), (19, 21)]
    assert all(bands[i] == (i, i) for i in range(1, 9))


def test_equal_sizes():
    assert P.jaccard_as_hamming("0.8", 50) == 10


def test_thresholds_stay_exact():
    assert P.Jaccard(0.85).gamma == Fraction(17, 20)
    with pytest.raises(ValueError):
        P.Jaccard("1.5")


@pytest.mark.parametrize(("n1", "n2", "count"), [(9, 3, 13), (6, 3, 16), (4, 4, 22), (3, 5, 30)])
def test_published_signature_counts(n1, n2, count):
    assert TwoLevel(10, n1, n2).count() == count


@pytest.mark.parametrize(("n1", "n2", "count"), [(9, 3, 15), (6, 3, 18), (4, 4, 24), (3, 5, 30)])
def test_counts_without_tightening(n1, n2, count):
    assert TwoLevel(11, n1, n2).count() == count


def test_count_example():
    assert TwoLevel(5, 3, 4, balanced=False).residuals() == [1, 1, 1]
    assert TwoLevel(5, 3, 4).count() == 12


def test_special_cases():
    assert TwoLevel.partition(7).count() == 8
    assert TwoLevel.enumeration(3, 8).count() == 56
    assert TwoLevel.preset(40, "theory").count() > 0
    with pytest.raises(ValueError):
        TwoLevel(5, 7, 2)
    assert len(grid(10)) > 20


PREDICATES = [P.Jaccard("0.8"), P.Jaccard("0.55"), P.MaxFraction("0.7"), P.Dice("0.8"), P.Cosine("0.75"), P.Hamming(5), P.Overlap(4), P.Containment("0.7"), P.Containment("0.7", "min"), P.Jaccard("0.5") & P.Overlap(3)]


@pytest.mark.parametrize("pred", PREDICATES, ids=lambda p: type(p).__name__)
def test_bounds_by_search(pred):
    def true(o, a, b):
        g = getattr(pred, "gamma", None)
        return {
            "Jaccard": lambda: o >= g * (a + b - o),
            "MaxFraction": lambda: o >= g * max(a, b),
            "Dice": lambda: 2 * o >= g * (a + b),
            "Cosine": lambda: o * o >= g * g * a * b,
            "Hamming": lambda: a + b - 2 * o <= 5,
            "Overlap": lambda: o >= 4,
            "Containment": lambda: o >= g * (a if pred.of == "left" else min(a, b)) and o > 0,
            "Conj": lambda: 2 * o >= (a + b - o) and o >= 3,
        }[type(pred).__name__]()

    for a in range(1, 16):
        lo, hi = pred.size_bounds(a)
        for b in range(1, 30):
            possible = [o for o in range(0, min(a, b) + 1) if true(o, a, b)]
            if possible:
                assert possible[0] == pred.min_overlap(a, b)
                assert lo <= b and (hi is None or b <= hi)
                bound = pred.hamming_bound(a)
                assert bound is None or a + b - 2 * possible[0] <= bound


@pytest.mark.parametrize("gamma", RATIOS)
def test_pairs_meet_and_tight_bounds_hold(gamma):
    pred = P.Jaccard(gamma)
    tight, loose = size_bands(pred, 60), size_bands(pred, 60, tight=False)
    index = BandIndex(tight)
    assert all(t.k <= x.k for t, x in zip(tight, loose))
    for b in range(1, 61):
        for a in range(pred.size_bounds(b)[0], b + 1):
            upper = index.of(b)
            assert upper.number - index.of(a).number in (0, 1)
            assert a + b - 2 * pred.min_overlap(a, b) <= upper.k


def test_unbounded_predicates_have_no_bands():
    for pred in (P.Overlap(20), P.Containment("0.9")):
        with pytest.raises(P.UnsupportedPredicate):
            size_bands(pred, 10)


def test_weight_bands_cover():
    bands = weight_bands("0.8", 7, 1000)
    assert bands[0][1] == 7 and bands[-1][1] > 1000
    assert all(a[2] + 1 == b[1] for a, b in zip(bands, bands[1:]))


def test_heavy_prefix_example():
    w = [8, 4, 3, 2, 1, 1, 1]
    assert len(minimal_subsets(w, 17)) == 5
    assert heavy_prefixes(w, 17, 14) == [(0, 1, 2), (0, 1, 3)]


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(1, 12), min_size=1, max_size=9), st.integers(1, 40), st.integers(1, 30))
def test_enumeration_is_the_cut_minimal_subsets(weights, t, heavy):
    w = sorted(weights, reverse=True)
    want = set()
    for subset in minimal_subsets(w, t):
        total = 0
        for n, i in enumerate(subset, 1):
            total += w[i]
            if total >= heavy or n == len(subset):
                want.add(subset[:n])
                break
    assert set(heavy_prefixes(w, t, heavy)) == want


def test_heavy_prefix_limit_and_tail():
    assert heavy_prefixes([1] * 30, 15, 100, limit=50) is None
    assert weighted_prefix([5, 4, 3, 2, 1], 4) == 3


def test_minhash_rounds():
    scheme = MinHash("0.8", 0.95, 3)
    assert scheme.probability(0.8) >= 0.95 > 1 - (1 - 0.8**3) ** (scheme.rounds() - 1)
    assert MinHash("0.8", 0.95, 3, rule="approximate").rounds() >= scheme.rounds()
