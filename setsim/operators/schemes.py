"""Signature schemes: partners of an exact scheme share a signature; what shares one is a candidate.

A scheme turns sets (id, elems, len) into rows (id, len, band, level, sig). Unbanded schemes have band and level 0.
The level is hashed into the signature, so levels never meet each other. What both inputs must agree on (seed,
frequencies, largest size) is taken from their union by prepare().
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, replace
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setsim.plans.bands import Band, BandIndex, distance_bound, size_bands
from setsim.plans.predicates import Containment, Hamming, Jaccard, Predicate, UnsupportedPredicate, as_fraction

SIGNATURES = "id long, len long, band int, level int, sig long"
_ARROW = pa.schema([("id", pa.int64()), ("len", pa.int64()), ("band", pa.int32()), ("level", pa.int32()), ("sig", pa.int64())])
#: More signatures a set than this are refused, but for partitions, which have one more than the distance.
MAX_SIGNATURES = 10_000
#: Sets, and elements of sets, of a sample that parameters are tuned on; documented bounds of what tuning reads.
TUNE_SETS = 20_000
TUNE_ELEMENTS = 2_000_000
#: Elements of sets whose signatures are made together.
BATCH_ELEMENTS = 500_000
CATCH_ALL = 0x5EED
#: Elements that prefixes put last by frequency; the others come before them by element.
FREQUENT = 500_000


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit scrambler (xor shifts and odd multipliers)."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xA24BAED4963EE407)
    return x ^ (x >> np.uint64(29))


def largest(*sets: DataFrame) -> int:
    return max((s.agg(F.max("len").alias("m")).first()["m"] or 0) for s in sets)


class Scheme:
    exact = True
    name = "scheme"

    def supports(self, pred: Predicate) -> bool:
        return True

    def prepare(self, pred: Predicate, *sets: DataFrame) -> Scheme:
        return self

    def signatures(self, sets: DataFrame) -> DataFrame:
        raise NotImplementedError

    def signatures_right(self, sets: DataFrame) -> DataFrame:
        """Signatures of the second input, where a predicate treats the two sides differently."""
        return self.signatures(sets)


def _batches(whole: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Slices of at most 1000 sets and about BATCH_ELEMENTS elements; a larger set is a slice of its own."""
    lens, at, total = whole.column(1).value_lengths().to_numpy(zero_copy_only=False), 0, 0
    for i in range(whole.num_rows):
        if i > at and (i - at == 1000 or total + lens[i] > BATCH_ELEMENTS):
            yield whole.slice(at, i - at)
            at, total = i, 0
        total += lens[i]
    if whole.num_rows > at:
        yield whole.slice(at, whole.num_rows - at)


def _rows(sets: DataFrame, make) -> DataFrame:
    """make(lens, flat elements, offsets) yields (row numbers, band, level, signatures) for batches of sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in _batches(whole):
                ids, lens = batch.column(0).to_numpy(), batch.column(2).to_numpy()
                lists = batch.column(1)
                flat = lists.flatten().to_numpy(zero_copy_only=False).view(np.uint64)
                offsets = np.concatenate([[0], np.cumsum(lens)])
                for rows, band, level, sigs in make(lens, flat, offsets):
                    yield signature_rows(ids[rows], lens[rows], band, level, sigs)

    return signature_frame(sets.select("id", "elems", F.col("len").cast("bigint")), run)


def signature_rows(ids: np.ndarray, lens: np.ndarray, band, level, sigs: np.ndarray) -> pa.RecordBatch:
    columns = [pa.array(ids), pa.array(lens), *(pa.array(np.broadcast_to(np.asarray(x, np.int32), len(ids))) for x in (band, level)), pa.array(sigs.view(np.int64))]
    return pa.RecordBatch.from_arrays(columns, schema=_ARROW)


def signature_frame(sets: DataFrame, run) -> DataFrame:
    """Signatures by a function of Arrow batches of sets; made_of lets a join make them where it sends them."""
    out = sets.mapInArrow(run, SIGNATURES)
    out.made_of = (sets, run)
    return out


def _pick(flat: np.ndarray, offsets: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Elements of some of the sets, and for each the number of its set among them."""
    sizes = offsets[rows + 1] - offsets[rows]
    owner = np.repeat(np.arange(len(rows)), sizes)
    at = np.arange(len(owner)) - np.repeat(np.cumsum(sizes) - sizes, sizes) + np.repeat(offsets[rows], sizes)
    return flat[at], owner


@dataclass(frozen=True)
class TwoLevel(Scheme):
    """Hamming distance at most k: n1 parts of n2 buckets; in a part that differs little, most buckets are equal.

    If k differences fall on n1 parts, some part i has at most k2_i of them, for any k2 with sum(k2_i + 1) = k + 1; so
    n2 - k2_i of its n2 buckets are equal, and each choice of as many buckets is a signature. balanced spreads the
    k2_i as evenly as possible; otherwise all are ceil((k + 1) / n1) - 1. n1 = k + 1 is partitioning alone, n1 = 1
    enumeration alone. A bucket is the xor of its elements' hashes, so a set costs its size plus its signatures.
    """

    k: int
    n1: int
    n2: int
    balanced: bool = True
    seed: int = 42
    level: int = 0
    identity_domain: int | None = None
    sig_bits: int = 64
    name = "two_level"

    def __post_init__(self):
        if self.k < 0 or not 1 <= self.n1 <= self.k + 1 or self.n2 < 1 or (self.n1 * self.n2 <= self.k + 1 and not self.n1 * self.n2 == self.k + 1 == self.n1):
            raise ValueError(f"n1 = {self.n1}, n2 = {self.n2} do not serve k = {self.k}")
        if self.count() > MAX_SIGNATURES and self.n1 != self.k + 1:
            raise ValueError(f"{self.count()} signatures a set")
        if self.sig_bits not in (32, 64):
            raise ValueError("signatures have 32 or 64 bits")

    @staticmethod
    def partition(k: int, **more) -> TwoLevel:
        return TwoLevel(k, k + 1, 1 if k else 2, **more)

    @staticmethod
    def enumeration(k: int, n2: int | None = None, **more) -> TwoLevel:
        return TwoLevel(k, 1, n2 or 2 * k + 2, **more)

    @staticmethod
    def preset(k: int, kind: str = "halves", **more) -> TwoLevel:
        """halves: two differences a part; theory: parts of about ln k differences."""
        if kind == "halves":
            return TwoLevel(k, max(1, -(-(k + 1) // 2)), 4, **more)
        if kind == "theory":
            log = math.log(max(k, 3))
            n1 = min(k + 1, max(1, round(k / log)))
            n2 = max(2, round(2 * log))
            while n1 * n2 <= k + 1:
                n2 += 1
            return TwoLevel(k, n1, n2, **more)
        raise ValueError(kind)

    def residuals(self) -> list[int]:
        if not self.balanced:
            return [-(-(self.k + 1) // self.n1) - 1] * self.n1
        share, rest = divmod(self.k + 1, self.n1)
        return [share - 1 + (i < rest) for i in range(self.n1)]

    def count(self) -> int:
        return sum(math.comb(self.n2, min(r, self.n2)) for r in self.residuals())

    def supports(self, pred):
        return isinstance(pred, Hamming) and pred.k <= self.k

    def of(self, elements: np.ndarray, owner: np.ndarray, n: int) -> Iterator[np.ndarray]:
        """Signatures of n sets, as arrays of a row a set and a column a part."""
        with np.errstate(over="ignore"):
            buckets = self.n1 * self.n2
            if self.identity_domain:
                bucket = (elements.astype(np.int64) * buckets // self.identity_domain).astype(np.int64)
            else:
                bucket = (mix(elements ^ np.uint64(self.seed)) % np.uint64(buckets)).astype(np.int64)
            digest = np.zeros((n, buckets), np.uint64)
            np.bitwise_xor.at(digest, (owner, bucket), mix(elements + np.uint64(0x9E3779B97F4A7C15 ^ self.seed)))
            digest = digest.reshape(n, self.n1, self.n2)
            residuals = np.array(self.residuals())
            for r in np.unique(residuals):
                parts = np.flatnonzero(residuals == r)
                part = digest[:, parts]
                for j, chosen in enumerate(combinations(range(self.n2), max(0, self.n2 - int(r)))):
                    sig = np.broadcast_to(np.uint64((self.level << 40) ^ j) ^ (parts.astype(np.uint64) << np.uint64(20)), (n, len(parts)))
                    for c in chosen:
                        sig = mix(sig * np.uint64(0x9E3779B97F4A7C15) + part[:, :, c])
                    yield sig if self.sig_bits == 64 else sig >> np.uint64(32)

    def signatures(self, sets):
        def make(lens, flat, offsets):
            rows = np.arange(len(lens))
            for sig in self.of(flat, np.repeat(rows, lens), len(lens)):
                yield np.repeat(rows, sig.shape[1]), 0, 0, np.ascontiguousarray(sig).ravel()

        return _rows(sets, make)


@dataclass(frozen=True)
class SetSample:
    """Some sets on the driver, bounded by TUNE_SETS and TUNE_ELEMENTS: sizes, flat elements, and their share of all."""

    lens: np.ndarray
    flat: np.ndarray
    rate: float

    def part(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return _pick(self.flat, np.concatenate([[0], np.cumsum(self.lens)]), rows)


def set_sample(*sets: DataFrame, most: int = TUNE_SETS, elements: int = TUNE_ELEMENTS) -> SetSample:
    """A hash sample of sets for tuning. Sets of over a tenth of the bound of elements are left out of it."""
    size = [s.agg(F.count("*").alias("n"), F.sum("len").alias("e")).first() for s in sets]
    n, e = sum(r["n"] for r in size), sum(r["e"] or 0 for r in size)
    rate = min(1.0, most / max(1, n), elements / max(1, e))
    unit = F.pmod(F.xxhash64("id", F.lit(13)), F.lit(1 << 52)) / (1 << 52)
    tables = [s.where((unit < rate) & (F.col("len") <= elements // 10)).select("elems").toArrow().column("elems").combine_chunks() for s in sets]
    lens = [np.diff(t.offsets.to_numpy()).astype(np.int64) if len(t) else np.zeros(0, np.int64) for t in tables]
    flat = [t.flatten().to_numpy(zero_copy_only=False).astype(np.int64) if len(t) else np.zeros(0, np.int64) for t in tables]
    return SetSample(np.concatenate(lens), np.concatenate(flat).view(np.uint64), rate)


def estimated_f2(schemes: list, elements: np.ndarray, owner: np.ndarray, n: int, rate: float) -> list[float]:
    """Intermediate size of two-level schemes over all sets, from a sample of n: signatures grow with the sets,
    collisions with their square."""
    out = []
    for scheme in schemes:
        total = hits = 0
        for sig in scheme.of(elements, owner, n):
            counts = np.unique(sig, return_counts=True)[1].astype(np.float64)
            total, hits = total + sig.size, hits + float((counts * (counts - 1) / 2).sum())
        out.append(total / rate + hits / rate**2)
    return out


def settings(k: int, most: int = 4) -> list[tuple[int, int]]:
    """(n1, n2) worth trying for distance k: parts of 0 to most - 1 differences, each with few buckets more than that;
    at most four times the signatures of the partition, and 64 more."""
    out = []
    for d in range(most):
        n1 = -(-(k + 1) // (d + 1))
        for n2 in range(max(1, d + 1), 2 * d + 4):
            if n1 * n2 > k + 1 or n1 == k + 1:
                try:
                    if TwoLevel(k, n1, n2).count() <= 4 * (k + 1) + 64:
                        out.append((n1, n2))
                except ValueError:
                    continue
            if d == 0:
                break
    return out


@dataclass(frozen=True)
class Banded(Scheme):
    """Size bands around a hamming scheme: a set enters the level of its band and the next one.

    A pair meets at the level of its larger set's band. inner says how a level's scheme is made: tuned (the setting of
    least estimated intermediate size for the sets of that level, from a bounded sample), halves, theory, partition.
    Hamming distance is served by bands of k + 1 sizes.
    """

    inner: str = "tuned"
    params: tuple = ()  # (k, n1, n2) for the level of that distance, or (level, k, n1, n2); replace inner
    tight: bool = True
    seed: int = 42
    pred: Predicate | None = None
    max_len: int = 0
    name = "banded_two_level"

    def supports(self, pred):
        if isinstance(pred, Hamming):
            return True
        try:
            size_bands(pred, 1)
        except UnsupportedPredicate:
            return False
        return not pred.empty_sets

    def prepare(self, pred, *sets):
        if not self.supports(pred):
            raise UnsupportedPredicate("size bands need bounds on partner sizes and distances")
        ready = replace(self, pred=pred, max_len=largest(*sets))
        return replace(ready, params=(*self.params, *ready.tuned(set_sample(*sets)))) if self.inner == "tuned" else ready

    def tuned(self, sample: SetSample) -> tuple[tuple[int, int, int, int], ...]:
        """(level, k, n1, n2) of least estimated intermediate size; levels the sample says nothing about are left out."""
        bands, out = self.bands(), []
        band = np.searchsorted(np.array([b.low for b in bands]), sample.lens, side="right")
        for b in bands:
            rows = np.flatnonzero((band == b.number) | (band + 1 == b.number))
            if len(rows) < 2 or b.k == 0:
                continue
            elements, owner = sample.part(rows)
            tried = settings(b.k)
            costs = estimated_f2([TwoLevel(b.k, n1, n2, seed=self.seed, level=b.number) for n1, n2 in tried], elements, owner, len(rows), sample.rate)
            out.append((b.number, b.k, *tried[int(np.argmin(costs))]))
        return tuple(out)

    def scheme(self, band: Band) -> TwoLevel:
        for *level, k, n1, n2 in self.params:
            if k == band.k and level in ([], [band.number]):
                return TwoLevel(k, n1, n2, seed=self.seed, level=band.number)
        kind = "halves" if self.inner == "tuned" else self.inner
        if kind != "partition":
            try:
                return TwoLevel.preset(band.k, kind, seed=self.seed, level=band.number)
            except ValueError:
                pass  # too many signatures: partitions have the fewest that lose nothing
        return TwoLevel.partition(band.k, seed=self.seed, level=band.number)

    def bands(self) -> list[Band]:
        """Bands up to the largest set; the last one ends there, which lowers its distance bound."""
        pred, top = self.pred, self.max_len
        if isinstance(pred, Hamming):
            return [Band(i + 1, i * (pred.k + 1), i * (pred.k + 1) + pred.k, pred.k) for i in range(top // (pred.k + 1) + 2)]
        found = [b for b in size_bands(pred, top, self.tight) if b.low <= top]
        if found and found[-1].high > top and self.tight:
            last, before = found[-1], found[-2].low if len(found) > 1 else found[-1].low
            found[-1] = replace(last, high=top, k=distance_bound(pred, before, last.low, top, True))
        return found

    def signatures(self, sets):
        bands = self.bands()
        schemes = {b.number: self.scheme(b) for b in bands}
        lows = np.array([b.low for b in bands])

        def make(lens, flat, offsets):
            band = np.searchsorted(lows, lens, side="right")
            for level in np.unique(np.concatenate([band, band + 1])):
                rows = np.flatnonzero(((band == level) | (band + 1 == level)) & ((lens > 0) | self.pred.empty_sets))
                if len(rows) and level in schemes:
                    elements, owner = _pick(flat, offsets, rows)
                    for sig in schemes[level].of(elements, owner, len(rows)):
                        each = np.repeat(rows, sig.shape[1])
                        yield each, band[each], level, np.ascontiguousarray(sig).ravel()

        return _rows(sets, make)


def general(pred: Predicate, **more) -> Banded:
    """Size bands driven by any predicate that bounds partner sizes and distances."""
    scheme = Banded(**more)
    if not scheme.supports(pred):
        raise UnsupportedPredicate("this predicate bounds neither partner sizes nor distances")
    return scheme


@dataclass(frozen=True)
class BandedBy(Scheme):
    """Size bands around any scheme that makes signatures without levels: identity, minhash. Sets meet at the level of
    the larger one's band only, so pairs of sizes too far apart never meet."""

    inner: Scheme
    lows: tuple = ()

    @property
    def name(self):
        return f"banded_{self.inner.name}"

    @property
    def exact(self):
        return self.inner.exact

    def supports(self, pred):
        return self.inner.supports(pred) and not pred.empty_sets and Banded(inner="partition").supports(pred)

    def prepare(self, pred, *sets):
        bands = replace(Banded(inner="partition"), pred=pred, max_len=largest(*sets)).bands()
        return replace(self, inner=self.inner.prepare(pred, *sets), lows=tuple(b.low for b in bands))

    def signatures(self, sets):
        made = self.inner.signatures(sets).where("len > 0")
        band = F.size(F.filter(F.array(*(F.lit(x) for x in self.lows)), lambda x: x <= F.col("len")))
        rows = made.select("id", "len", band.alias("band"), "sig").withColumn("level", F.explode(F.array(F.col("band"), F.col("band") + 1)))
        return rows.select("id", "len", "band", "level", F.xxhash64("level", "sig").alias("sig"))


@dataclass(frozen=True)
class Identity(Scheme):
    """Every element is a signature."""

    name = "identity"
    catch_all: int = -1

    def prepare(self, pred, *sets):
        return replace(self, catch_all=pred.k if isinstance(pred, Hamming) else -1)

    def signatures(self, sets):
        flat = sets.select("id", "len", F.explode("elems").alias("e"))
        out = flat.select("id", "len", F.lit(0).alias("band"), F.lit(0).alias("level"), F.xxhash64("e").alias("sig"))
        return out.unionByName(_catch_all(sets, self.catch_all)) if self.catch_all >= 0 else out


def _catch_all(sets: DataFrame, k: int) -> DataFrame:
    """Sets so small that a partner may share no element: all of them share one signature."""
    return sets.where(F.col("len") <= k).select("id", "len", F.lit(0).alias("band"), F.lit(0).alias("level"), F.lit(CATCH_ALL).cast("long").alias("sig"))


def frequencies(*sets: DataFrame) -> DataFrame:
    """elem, freq over all inputs."""
    rows = None
    for s in sets:
        e = s.select(F.explode("elems").alias("elem"))
        rows = e if rows is None else rows.unionByName(e)
    return rows.groupBy("elem").agg(F.count("*").alias("freq"))


def frequent(*sets: DataFrame) -> np.ndarray:
    """The elements that several sets have, at most FREQUENT, the most frequent last, ties by element."""
    counted = frequencies(*sets).where("freq > 1").orderBy(F.desc("freq"), F.desc("elem")).limit(FREQUENT)
    return counted.select("elem").toArrow().column("elem").to_numpy()[::-1].copy()


@dataclass(frozen=True)
class Prefix(Scheme):
    """The rarest elements of a set, as many as must include one that a partner shares; ties by element.

    Frequent elements (see frequent) come last by frequency, all others before them by element; any one order loses
    nothing. Prefixes are cut where the sets lie, so only they are shuffled. banded assumes at each level only the
    partners that meet there, which shortens the prefix.
    """

    banded: bool = False
    pred: Predicate | None = None
    last: np.ndarray | None = None
    max_len: int = 0
    name = "prefix"

    def prepare(self, pred, *sets):
        top = largest(*sets)
        if self.banded:
            size_bands(pred, 1)
        return replace(self, pred=pred, last=frequent(*sets) if self.last is None else self.last, max_len=top)

    def lengths(self, sizes) -> list[tuple[int, int, int, int]]:
        """(size, band, level, prefix length) for every size."""
        pred, out = self.pred, []
        index = BandIndex(size_bands(pred, self.max_len)) if self.banded else None
        for a in sizes:
            lo, hi = pred.size_bounds(a)
            if not index:
                least = pred.min_overlap(a, max(lo, 0 if pred.empty_sets else 1)) if not isinstance(pred, Hamming) else max(0, a - pred.k)
                out.append((a, 0, 0, min(a, a - least + 1)))
                continue
            band = index.of(a)
            before = index.bands[band.number - 2].low if band.number > 1 else band.low
            for level, partner in ((band, max(lo, before)), (index.next(band), index.next(band).low)):
                if hi is not None and partner > hi:
                    continue
                h = a - pred.min_overlap(a, partner) + 1
                if h > 0:
                    out.append((a, band.number, level.number, min(a, h)))
        return out

    def signatures(self, sets):
        by_elem = np.argsort(self.last)
        keys, known, small = self.last[by_elem], {}, self.pred.k if isinstance(self.pred, Hamming) else -1

        def make(lens, flat, offsets):
            new = [n for n in np.unique(lens).tolist() if n not in known]
            known.update((n, []) for n in new)
            for n, *plan in self.lengths([n for n in new if n]):
                known[n].append(plan)
            elems, owner = flat.view(np.int64), np.repeat(np.arange(len(lens)), lens)
            place = np.zeros(len(elems), np.int64)
            if len(keys):
                at = np.minimum(np.searchsorted(keys, elems), len(keys) - 1)
                place = np.where(keys[at] == elems, by_elem[at] + 1, 0)
            ordered = flat[np.lexsort((elems, place, owner))]
            parts = []
            for n in np.unique(lens).tolist():
                rows = np.flatnonzero(lens == n)
                for band, level, h in known[n]:
                    if h > 0:
                        sigs = _leveled(ordered[(offsets[rows][:, None] + np.arange(h)).ravel()], level)
                        parts.append((np.repeat(rows, h), np.full(len(sigs), band), np.full(len(sigs), level), sigs))
            few = np.flatnonzero(lens <= small)
            if len(few):
                parts.append((few, np.zeros(len(few), int), np.zeros(len(few), int), np.full(len(few), CATCH_ALL, np.uint64)))
            if parts:
                yield tuple(np.concatenate(c) for c in zip(*parts))

        return _rows(sets, make)

    def signatures_right(self, sets):
        if not (isinstance(self.pred, Containment) and self.pred.of == "left"):
            return self.signatures(sets)

        def make(lens, flat, offsets):
            # nothing bounds how little of the containing set is shared, so all its elements count
            yield np.repeat(np.arange(len(lens)), lens), 0, 0, _leveled(flat, 0)

        return _rows(sets, make)


def _leveled(elements: np.ndarray, level: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix(elements + np.uint64((level + 1) * 0x9E3779B97F4A7C15 % (1 << 64)))


@dataclass(frozen=True)
class MinHash(Scheme):
    """Locality-sensitive hashing for jaccard: l signatures of g minima each. May lose pairs; recall is predicted."""

    gamma: object = "0.8"
    recall: float = 0.95
    g: int | None = None  # None: tuned by prepare, 3 without it
    l: int | None = None  # noqa: E741
    rule: str = "exact"
    seed: int = 42
    name = "minhash_lsh"
    exact = False

    def rounds(self) -> int:
        if self.l:
            return self.l
        s = float(as_fraction(self.gamma)) ** (self.g or 3)
        miss = math.log(1 - self.recall)
        return max(1, math.ceil(miss / math.log(1 - s)) if self.rule == "exact" and s < 1 else math.ceil(-miss / s))

    def probability(self, similarity: float) -> float:
        return 1 - (1 - similarity ** (self.g or 3)) ** self.rounds()

    def supports(self, pred):
        return isinstance(pred, Jaccard)

    def signatures(self, sets):
        def make(lens, flat, offsets):
            rows = np.flatnonzero(lens > 0)
            if len(rows):
                for sig in self.of(flat, offsets[rows]):
                    yield rows, 0, 0, sig

        return _rows(sets, make)

    def of(self, elements: np.ndarray, starts: np.ndarray) -> Iterator[np.ndarray]:
        """Signatures of sets that begin at starts, one array a round."""
        g = self.g or 3
        with np.errstate(over="ignore"):
            for i in range(self.rounds()):
                sig = np.full(len(starts), i + 1, np.uint64)
                for j in range(g):
                    h = mix(elements ^ np.uint64((self.seed * 0x9E3779B97F4A7C15 + (i * g + j + 1) * 0xC2B2AE3D27D4EB4F) % (1 << 64)))
                    sig = mix(sig * np.uint64(0x9E3779B97F4A7C15) + np.minimum.reduceat(h, starts))
                yield sig

    def prepare(self, pred, *sets):
        """Of the sizes 2 to 6 the one with the least estimated intermediate size at the recall asked for."""
        if self.g or self.l:
            return self
        sample = set_sample(*sets, elements=TUNE_ELEMENTS // 4)
        lens = sample.lens[sample.lens > 0]
        if not len(lens):
            return replace(self, g=3)
        starts = np.concatenate([[0], np.cumsum(lens)[:-1]])
        costs = {}
        for g in (2, 3, 4, 5, 6):
            total = hits = 0.0
            for sig in replace(self, g=g).of(sample.flat, starts):
                counts = np.unique(sig, return_counts=True)[1].astype(np.float64)
                total, hits = total + len(sig), hits + float((counts * (counts - 1) / 2).sum())
            costs[g] = total / sample.rate + hits / sample.rate**2
        return replace(self, g=min(costs, key=costs.get))
