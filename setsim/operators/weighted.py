"""Weighted sets: weights, heavy-prefix enumeration, weighted prefixes, copy expansion, weighted minhash.

Weights are whole numbers (value times 1000, rounded). A weighted set is a row id, we (array of struct<w, elem>, the
heaviest first, ties by element) and wsize (sum of w). Elements of weight zero are dropped.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setsim.operators.join import PARITY_SEED, Sketch, candidates, together
from setsim.operators.schemes import MAX_SIGNATURES, _batches, frequencies, mix, signature_frame, signature_rows
from setsim.plans.bands import weight_bands
from setsim.plans.predicates import WeightedHamming, WeightedJaccard, WeightedOverlap, ceil_div

PAIRS = ["id1", "id2", "wisize", "w1", "w2"]
SCALE = 1000
#: Weights up to which sets get them where they lie (16 bytes each); beyond it elements are joined with weights.
WEIGHTS_AT_HAND = 2_000_000


def idf_weights(*sets: DataFrame, scale: int = SCALE) -> DataFrame:
    """elem, freq, w = round(scale * ln(N / freq)) over all sets given."""
    n = sum(s.count() for s in sets)
    return frequencies(*sets).withColumn("w", F.round(scale * F.log(F.lit(n) / F.col("freq"))).cast("bigint"))


def attach(sets: DataFrame, weights: DataFrame, order: DataFrame | None = None, whole: bool = False) -> DataFrame:
    """Weighted sets; order: other weights (elem, w) to sort and prune by, kept as o. whole: every element of the sets is
    among the weights, so those of the most common weight (with idf mostly elements of one set) need not be at hand."""
    rows = sets.select("id", F.explode("elems").alias("elem")).join(weights.select("elem", "w"), "elem").where("w > 0")
    if order is not None:
        rows = rows.join(order.select("elem", F.col("w").alias("o")), "elem")
        grouped = rows.groupBy("id").agg(F.sort_array(F.collect_list(F.struct("o", "elem", "w")), False).alias("we"), F.sum("w").alias("wsize"))
        return grouped
    usual = weights.groupBy("w").count().orderBy(F.desc("count"), "w").first()["w"] if whole and not weights.isEmpty() else 0
    few = weights.where(F.col("w") != usual) if usual else weights
    if few.count() <= WEIGHTS_AT_HAND:
        return _attached(sets, few, usual)
    # heaviest first, then smallest element: sort by the negated weight
    packed = F.array_sort(F.collect_list(F.struct((-F.col("w")).alias("n"), "elem")))
    grouped = rows.groupBy("id").agg(packed.alias("we"), F.sum("w").alias("wsize"))
    return grouped.withColumn("we", F.transform("we", lambda x: F.struct((-x["n"]).alias("w"), x["elem"].alias("elem"))))


def _attached(sets: DataFrame, weights: DataFrame, usual: int) -> DataFrame:
    """Weighted sets made where the sets lie, with all weights but the usual one at hand; elements are not shuffled."""
    table = weights.where("w IS NOT NULL").select("elem", F.col("w").cast("bigint").alias("w")).orderBy("elem").toArrow()
    keys, values = (table.column(c).to_numpy() for c in ("elem", "w"))
    kind = pa.list_(pa.struct([("w", pa.int64()), ("elem", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for i in range(0, whole.num_rows, 1000):
                batch = whole.slice(i, 1000)
                lists = batch.column(1)
                elems = lists.flatten().to_numpy(zero_copy_only=False)
                owner = np.repeat(np.arange(batch.num_rows), lists.value_lengths().fill_null(0).to_numpy())
                at = np.minimum(np.searchsorted(keys, elems), max(0, len(keys) - 1))
                known = keys[at] == elems if len(keys) else np.zeros(len(elems), bool)
                w = np.full(len(elems), usual, np.int64)
                w[known] = values[at[known]]
                elems, owner, w = elems[w > 0], owner[w > 0], w[w > 0]
                order = np.lexsort((elems, -w, owner))
                elems, owner, w = elems[order], owner[order], w[order]
                rows, sizes = np.unique(owner, return_counts=True)
                if len(rows):
                    starts = np.cumsum(sizes) - sizes
                    we = pa.ListArray.from_arrays(pa.array(np.append(starts, len(w)), pa.int32()), pa.StructArray.from_arrays([pa.array(w), pa.array(elems)], ["w", "elem"]))
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(rows)), we.cast(kind), pa.array(np.add.reduceat(w, starts))], names=["id", "we", "wsize"])

    return sets.select("id", "elems").mapInArrow(run, "id long, we array<struct<w:bigint,elem:bigint>>, wsize long")


def minimal_subsets(weights: list[int], t: int) -> list[tuple[int, ...]]:
    """Index sets of weight at least t that lose it with any element; by definition, for tests."""
    out = []
    for mask in range(1 << len(weights)):
        chosen = [i for i in range(len(weights)) if mask >> i & 1]
        total = sum(weights[i] for i in chosen)
        if total >= t and all(total - weights[i] < t for i in chosen):
            out.append(tuple(chosen))
    return out


def heavy_prefixes(weights: list[int], t: int, heavy: int, order: list[int] | None = None, limit: int = MAX_SIGNATURES) -> list[tuple[int, ...]] | None:
    """Signatures of one set, as index tuples; None if there are more than limit.

    In falling order of weight every element is taken or left out. A branch ends as a signature when what is taken
    weighs heavy or t, and ends without one when what is left cannot reach t. The ends are the minimal subsets of
    weight t, cut where they get heavy. order: weights that decide what is heavy (weights then only decide about t).
    """
    order = order or weights
    rest = [0] * (len(weights) + 1)
    for i in range(len(weights) - 1, -1, -1):
        rest[i] = rest[i + 1] + weights[i]
    out, todo = [], [(0, 0, 0, ())]
    while todo:
        i, total, order_total, taken = todo.pop()
        if taken and (total >= t or order_total >= heavy):
            out.append(taken)
            if len(out) > limit:
                return None
            continue
        if i < len(weights) and total + rest[i] >= t:
            todo.append((i + 1, total, order_total, taken))
            todo.append((i + 1, total + weights[i], order_total + order[i], (*taken, i)))
    return out


def weighted_prefix(weights: list[int], t: int) -> int:
    """Elements to keep so that what is left out weighs less than t."""
    left = sum(weights)
    for i, w in enumerate(weights):
        if left < t:
            return i
        left -= w
    return len(weights)


_ARROW = pa.schema([("id", pa.int64()), ("wsize", pa.int64()), ("band", pa.int32()), ("level", pa.int32()), ("kind", pa.int32()), ("sig", pa.int64())])
_DDL = "id long, wsize long, band int, level int, kind int, sig long"
DFS, OVER = 0, 2


def prefix_signatures(sets: DataFrame, levels: list[tuple[int, int, int, int]]) -> DataFrame:
    """Weighted prefixes at every level of a set: id, wsize, band, level, sig."""
    return _prefix_rows(sets, levels).withColumnRenamed("len", "wsize")


def _flat(sets: DataFrame) -> DataFrame:
    """Weighted sets with two lists of longs, elems and w, which are in Arrow what they are here."""
    return sets.select("id", F.transform("we", lambda x: x["elem"]).alias("elems"), F.transform("we", lambda x: x["w"]).alias("w"), F.col("wsize").cast("bigint"))


def _lists(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Elements, weights, and for each the number of its set, of a batch of _flat."""
    lens = batch.column(1).value_lengths().to_numpy(zero_copy_only=False)
    return *(batch.column(i).flatten().to_numpy(zero_copy_only=False) for i in (1, 2)), np.repeat(np.arange(batch.num_rows), lens)


def _prefix_rows(sets: DataFrame, levels: list[tuple[int, int, int, int]]) -> DataFrame:
    """Weighted prefixes as signature rows, cut where the sets lie: elements are kept, the heaviest first, as long as what
    is not yet kept weighs t or more. A set enters the level of its band and the next (one level: only that)."""
    single, never = len(levels) == 1, np.iinfo(np.int64).max
    top = max(n for n, *_ in levels)
    least = np.full(top + 2, never)
    for n, _, _, t in levels:
        least[n] = t

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in _batches(whole):
                elems, w, owner = _lists(batch)
                ids, wsize = batch.column(0).to_numpy(), batch.column(3).to_numpy()
                band = np.zeros(len(ids), np.int64)
                for n, lo, hi, _ in levels:
                    band[(lo <= wsize) & (wsize <= hi)] = n
                # what the elements before one in its set weigh
                before = np.cumsum(w) - w
                first = np.searchsorted(owner, owner)
                before -= before[first]
                for level in [np.full(len(ids), levels[0][0])] if single else [band, band + 1]:
                    rows = np.flatnonzero(wsize[owner] - before >= least[level][owner])
                    of = owner[rows]
                    with np.errstate(over="ignore"):
                        sigs = mix(elems[rows].view(np.uint64) + (level[of].astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15))
                    yield signature_rows(ids[of], wsize[of], band[of], level[of], sigs)

    return signature_frame(_flat(sets), run)


@dataclass(frozen=True)
class WeightSums(Sketch):
    """Sums of weights by hashed elements, in whole units, four to a word. As much as the sums of two sets differ, the
    weights of elements that only one of them has differ at least."""

    words: int = 8
    unit: int = 1

    @staticmethod
    def fit(sets: DataFrame) -> WeightSums:
        """A sum for about two elements of a usual set, as far as eight words go."""
        usual, most = sets.agg(F.avg(F.size("we")), F.max("wsize")).first()
        return WeightSums(next((n for n in (1, 2, 4) if 8 * n >= (usual or 0)), 8), max(1, ceil_div(most or 0, (1 << 16) - 1)))

    def of(self, sets):
        elems, w, owner = _lists(sets)
        n, sums = sets.num_rows, 4 * self.words
        at = owner * sums + (mix(elems.view(np.uint64) ^ np.uint64(PARITY_SEED)) % np.uint64(sums)).astype(np.int64)
        total = np.bincount(at, weights=w, minlength=n * sums).astype(np.int64)
        return np.minimum(total // self.unit, (1 << 16) - 1).astype(np.uint16).view(np.uint64).reshape(n, self.words)

    def unlike(self, a, b):
        apart = np.abs(a.view(np.uint16).astype(np.int32) - b.view(np.uint16))
        # a unit may be lost to rounding in each sum
        return (apart if self.unit == 1 else np.maximum(apart - 1, 0)).sum(axis=1, dtype=np.int64) * self.unit


def signatures(sets: DataFrame, levels: list[tuple[int, int, int, int]], heavy: int, limit: int = MAX_SIGNATURES) -> DataFrame:
    """levels: (number, low, high, t): a set enters the level of its band and the next (one level: only that).

    kind: DFS for enumerated signatures; a set with too many of them at a level has one row of kind OVER instead.
    """
    single = len(levels) == 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        digest = lambda level, elems: xxhash.xxh3_64_intdigest(f"{level}:{','.join(map(str, elems))}") - (1 << 63)
        give = lambda out: pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), _ARROW)], schema=_ARROW)
        for batch in batches:
            out = []
            for row in batch.to_pylist():
                elems = [x["elem"] for x in row["we"]]
                w = [x["w"] for x in row["we"]]
                order = [x["o"] for x in row["we"]] if row["we"] and "o" in row["we"][0] else None
                wsize = row["wsize"]
                band = next((n for n, lo, hi, _ in levels if lo <= wsize <= hi), 0)
                for number, _, _, t in levels:
                    if wsize < t or not (single or number in (band, band + 1)):
                        continue
                    found = heavy_prefixes(w, t, heavy, order, limit)
                    if found is None:
                        out.append((row["id"], wsize, band, number, OVER, 0))
                    for taken in found or ():
                        out.append((row["id"], wsize, band, number, DFS, digest(number, sorted(elems[i] for i in taken))))
                    if len(out) > 50_000:
                        yield give(out)
                        out = []
            if out:
                yield give(out)

    return sets.select("id", "we", "wsize").mapInArrow(run, _DDL)


def _pairs(sig: DataFrame, pred, near: tuple | None = None) -> DataFrame:
    """Candidates of signature rows (with wsize, or len): id1, id2, w1, w2; near: see join.candidates."""
    sig = sig.select("id", F.col("wsize").alias("len"), "band", "level", "sig") if "wsize" in sig.columns else sig
    return candidates(sig, sig, pred, True, near=near).withColumnsRenamed({"len1": "w1", "len2": "w2"})


def verify_weighted(pairs: DataFrame, sets: DataFrame, pred) -> DataFrame:
    """Pairs verified where their sets lie together (see join.verify_together), so a set travels once a group of alike
    ones; elements and weights travel as two lists of longs."""
    both = _flat(sets).drop("wsize")
    counted = together(pairs.select("id1", "id2", F.col("w1").alias("len1"), F.col("w2").alias("len2")), both)
    found = counted.select("id1", "id2", F.col("isize").alias("wisize"), F.col("len1").alias("w1"), F.col("len2").alias("w2"))
    return found.where(pred.column(F.col("wisize"), F.col("w1"), F.col("w2"))).select(*PAIRS)


def levels_of(sets: DataFrame, pred) -> list[tuple[int, int, int, int]]:
    bounds = sets.agg(F.min("wsize").alias("lo"), F.max("wsize").alias("hi")).first()
    if isinstance(pred, WeightedOverlap):
        return [(0, 0, 1 << 62, pred.t)]
    if bounds["hi"] is None:
        return [(0, 0, 0, 1)]
    return [(n, lo, hi, max(1, ceil_div(pred.p * lo, pred.q))) for n, lo, hi in weight_bands(pred.gamma, bounds["lo"], bounds["hi"])]


def weighted_self_join(sets: DataFrame, pred, scheme: str = "heavy_prefix", prune_weight: int | str | None = None, limit: int = MAX_SIGNATURES) -> DataFrame:
    """Pairs of weighted sets (from attach): id1, id2, wisize, w1, w2.

    heavy_prefix: prune_weight is how heavy a prefix must be to stand alone, by default 1000 ln N; "tuned" takes the
    multiple of that with the least estimated intermediate size. prefix: the rare elements whose rest is too light.
    Weighted jaccard is served level by level of weighted size bands. A set with over limit signatures meets all others
    by its prefix, which loses nothing either.
    """
    levels = levels_of(sets, pred)
    if scheme == "prefix":
        return verify_weighted(_pairs(_prefix_rows(sets, levels), pred, (pred, WeightSums.fit(sets))), sets, pred)
    heavy = prune_weight if prune_weight is not None else round(SCALE * math.log(max(2, sets.count())))
    heavy = tune_prune_weight(sets, pred, limit) if heavy == "tuned" else heavy
    # enumeration is the dear part and its rows are read twice
    sig = signatures(sets, levels, heavy, limit).persist()
    found = _pairs(sig.where(F.col("kind") == DFS), pred)
    over = sig.where(F.col("kind") == OVER).select("id", "level").distinct()
    if not over.take(1):
        return verify_weighted(found, sets, pred)
    tails = prefix_signatures(sets, levels)
    hot = tails.join(over, ["id", "level"], "left_semi").select("sig").distinct()
    return verify_weighted(found.unionByName(_pairs(tails.join(hot, "sig", "left_semi"), pred)).distinct(), sets, pred)


def tune_prune_weight(sets: DataFrame, pred, limit: int = MAX_SIGNATURES, factors: tuple[float, ...] = (0.25, 0.5, 1.0, 2.0), most: int = 2_000) -> int:
    """The prune weight of least estimated intermediate size, from a hash sample of about most sets: signatures grow
    with the sets, collisions with their square."""
    n = sets.count()
    rate = min(1.0, most / max(1, n))
    some = sets.where(F.pmod(F.xxhash64("id", F.lit(19)), F.lit(1 << 52)) < rate * (1 << 52)).persist()
    usual = SCALE * math.log(max(2, n))
    rows = prune_weight_report(some, pred, factors, limit, usual).collect()
    some.unpersist()
    return min(rows, key=lambda r: (r["signatures"] / rate + r["collisions"] / rate**2, r["prune_weight"]))["prune_weight"]


def unit_weights(sets: DataFrame) -> DataFrame:
    """Plain sets as weighted ones in which every element weighs 1, so that a weighted overlap is an overlap."""
    return sets.where("len > 0").select("id", F.transform("elems", lambda x: F.struct(F.lit(1).cast("bigint").alias("w"), x.alias("elem"))).alias("we"), F.col("len").alias("wsize"))


def prune_weight_report(sets: DataFrame, pred, factors: tuple[float, ...] = (0.25, 0.5, 0.75, 1.0, 1.5, 2.0), limit: int = MAX_SIGNATURES, usual: float | None = None) -> DataFrame:
    """Intermediate size of heavy prefixes by how heavy they must be, as a multiple of 1000 ln N."""
    from setsim.operators import measures

    usual = SCALE * math.log(max(2, sets.count())) if usual is None else usual
    levels, out = levels_of(sets, pred), None
    for f in factors:
        heavy = max(1, round(f * usual))
        sig = signatures(sets, levels, heavy, limit).where(F.col("kind") == DFS)
        row = measures.f2(sig).select(F.lit(f).alias("factor"), F.lit(heavy).cast("bigint").alias("prune_weight"), "signatures", "collisions", "f2")
        out = row if out is None else out.unionByName(row)
    return out


def copies(sets: DataFrame, scale: int = 1) -> DataFrame:
    """Weighted sets as plain sets: w div scale numbered copies of each element (id, elems, len)."""
    each = F.transform(
        "we", lambda x: F.transform(F.sequence(F.lit(1).cast("bigint"), F.round(x["w"] / scale).cast("bigint")), lambda i: F.xxhash64(x["elem"], i))
    )
    heavy = F.filter("we", lambda x: F.round(x["w"] / scale) >= 1)
    rows = sets.withColumn("we", heavy)
    return rows.select("id", F.array_sort(F.flatten(each)).alias("elems")).withColumn("len", F.size("elems").cast("bigint"))


def weighted_hamming_join(sets: DataFrame, pred: WeightedHamming) -> DataFrame:
    """Weighted symmetric difference at most k, through copies with scale 1 and an unweighted hamming scheme."""
    from setsim.operators.join import set_similarity_self_join
    from setsim.plans.predicates import Hamming

    pairs = set_similarity_self_join(copies(sets, 1), Hamming(pred.k))
    return pairs.select("id1", "id2", F.col("isize").alias("wisize"), F.col("len1").alias("w1"), F.col("len2").alias("w2"))


def weighted_minhash(sets: DataFrame, gamma, recall: float = 0.95, scale: int = 500):
    """Candidates by minhash over copies, verified exactly; may lose pairs."""
    from setsim.operators.schemes import MinHash
    from setsim.plans.predicates import Overlap

    sig = MinHash(gamma, recall).signatures(copies(sets, scale).where("len > 0"))
    pairs = candidates(sig, sig, Overlap(0), True).select("id1", "id2")
    sizes = sets.select("id", "wsize")
    pairs = pairs.join(sizes.toDF("id1", "w1"), "id1").join(sizes.toDF("id2", "w2"), "id2")
    return verify_weighted(pairs, sets, WeightedJaccard(gamma))
