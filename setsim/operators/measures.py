"""Cost and accuracy measures of signature schemes, all without building a pair unless pairs are given."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Sets with a common element that are compared in one place; those of a more frequent element go to block pairs.
HOT_ELEMENT = 2_000
#: Elements of the sets that come to one place, about, and of the sets that are multiplied at once.
ELEMENTS_TOGETHER = 500_000
ELEMENTS_AT_ONCE = 4_096


def f2(sig_r: DataFrame, sig_s: DataFrame | None = None) -> DataFrame:
    """Intermediate size: signatures, collisions and their sum. Self join: collisions count each pair once."""
    if sig_s is None:
        c = sig_r.groupBy("level", "sig").agg(F.count("*").alias("c"))
        return c.agg(
            F.coalesce(F.sum("c"), F.lit(0)).cast("bigint").alias("signatures"),
            F.coalesce(F.sum(F.expr("c * (c - 1) div 2")), F.lit(0)).cast("bigint").alias("collisions"),
        ).withColumn("f2", F.col("signatures") + F.col("collisions"))
    both = sig_r.select("level", "sig", F.lit(1).alias("r"), F.lit(0).alias("s")).unionByName(sig_s.select("level", "sig", F.lit(0).alias("r"), F.lit(1).alias("s")))
    c = both.groupBy("level", "sig").agg(F.sum("r").alias("r"), F.sum("s").alias("s"))
    return c.agg(F.sum(F.expr("r + s")).cast("bigint").alias("signatures"), F.sum(F.expr("r * s")).cast("bigint").alias("collisions")).withColumn("f2", F.col("signatures") + F.col("collisions"))


def f2_sketch(sig: DataFrame, width: int = 5, depth: int = 64, seed: int = 42) -> DataFrame:
    """Second moment of the signature column from width x depth counters in one pass: median of means of squares."""
    sign = lambda i: F.sum(F.when(F.xxhash64("level", "sig", F.lit(seed + i)) % 2 == 0, 1).otherwise(-1)).cast("double")
    counters = sig.agg(*(sign(i).alias(f"c{i}") for i in range(width * depth)))
    means = [sum((F.col(f"c{w * depth + d}") ** 2 for d in range(depth)), F.lit(0.0)) / depth for w in range(width)]
    return counters.select(F.array_sort(F.array(*means))[width // 2].alias("second_moment"))


def signature_stats(sig: DataFrame) -> DataFrame:
    """sets, total, mean and largest number of signatures of a set."""
    per = sig.groupBy("id").agg(F.count("*").alias("c"))
    return per.agg(F.count("*").alias("sets"), F.sum("c").alias("total"), F.avg("c").alias("mean"), F.max("c").alias("largest"))


def filter_report(candidates: DataFrame, results: DataFrame) -> DataFrame:
    """candidates, results, false_positives, precision."""
    c, k = candidates.agg(F.count("*").alias("candidates")), results.agg(F.count("*").alias("results"))
    out = c.crossJoin(k)  # one row each
    return out.withColumn("false_positives", F.col("candidates") - F.col("results")).withColumn("precision", F.try_divide("results", "candidates"))


def recall(found: DataFrame, exact: DataFrame) -> DataFrame:
    hits = exact.join(found.select("id1", "id2").distinct(), ["id1", "id2"], "left_semi").agg(F.count("*").alias("found"))
    return hits.crossJoin(exact.agg(F.count("*").alias("exact"))).withColumn("recall", F.try_divide("found", "exact"))


def _bin(bins: int) -> Column:
    similarity = F.col("isize") / (F.col("len1") + F.col("len2") - F.col("isize"))
    return F.least(F.floor(similarity * bins), F.lit(bins - 1)).alias("bin")


def collision_curve(candidates: DataFrame, pairs: DataFrame, bins: int = 10) -> DataFrame:
    """Share of pairs that became candidates, by similarity bin. pairs: id1, id2, isize, len1, len2."""
    hit = candidates.select("id1", "id2", F.lit(1).alias("hit")).distinct()
    rows = pairs.join(hit, ["id1", "id2"], "left").withColumn("bin", _bin(bins))
    return rows.groupBy("bin").agg(F.count("*").alias("pairs"), F.count("hit").alias("met"), (F.count("hit") / F.count("*")).alias("rate"))


def collision_curve_of(met: DataFrame, pairs: DataFrame, bins: int = 10) -> DataFrame:
    """The same of counted pairs. met: the candidates with a common element, as id1, id2, isize, len1, len2; pairs: bin,
    pairs, as pairs_by_similarity gives them."""
    hit = met.groupBy(_bin(bins)).agg(F.count("*").alias("met"))
    rows = pairs.join(hit, "bin", "left").withColumn("met", F.coalesce("met", F.lit(0)).cast("bigint"))
    return rows.select("bin", "pairs", "met", (F.col("met") / F.col("pairs")).alias("rate"))


def pairs_by_similarity(sets: DataFrame, bins: int = 10, hot: int = HOT_ELEMENT) -> DataFrame:
    """bin, pairs: all pairs of sets with a common element, counted by jaccard. Sets meet at each of their elements and a
    pair counts at its smallest common one, so sets are shuffled, once an element, and no pair ever becomes a row."""
    from setsim.operators.join import _blocks

    rows = sets.select("id", "elems", F.explode("elems").alias("sig"), F.lit(0).alias("level"))
    blocks, _ = _blocks(rows, hot)
    if blocks is None:
        rows = rows.select("elems", "sig", *(F.lit(0).alias(c) for c in ("own", "row", "column")))
    else:
        # a pair of blocks is one place; at most a row for hot elements of the input
        marked = rows.join(blocks, ["sig", "level"], "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
        marked = marked.withColumn("own", F.pmod(F.xxhash64("id", F.lit(11)), F.col("blocks")).cast("int"))
        marked = marked.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        rows = marked.select("elems", "sig", "own", F.least("own", "other").alias("row"), F.greatest("own", "other").alias("column"))
    moved = sets.agg(F.sum(F.col("len") * F.col("len")).alias("e")).first()["e"] or 0
    place = F.pmod(F.xxhash64("sig", "row", "column"), F.lit(max(8, -(-moved // ELEMENTS_TOGETHER)))).alias("place")

    def count(part: pa.Table) -> pa.Table:
        part = part.combine_chunks()
        lists = part.column("elems").combine_chunks()
        flat, offsets = lists.values.to_numpy(zero_copy_only=False), lists.offsets.to_numpy().astype(np.int64)
        sig, own, row, column = (part.column(c).to_numpy() for c in ("sig", "own", "row", "column"))
        order = np.lexsort((column, row, sig))
        fresh = (np.diff(sig[order]) != 0) | (np.diff(row[order]) != 0) | (np.diff(column[order]) != 0)
        edges = np.concatenate([[0], np.flatnonzero(fresh) + 1, [len(order)]])
        total = np.zeros(bins, np.int64)
        for i in np.flatnonzero(np.diff(edges) > 1):
            here = order[edges[i] : edges[i + 1]]
            total += _met_at(flat, offsets, here, int(sig[here[0]]), own[here] if row[here[0]] != column[here[0]] else None, bins)
        return pa.table({"bin": pa.array(np.arange(bins)), "pairs": pa.array(total)})

    counted = rows.select(place, "elems", "sig", "own", "row", "column").groupBy("place").applyInArrow(count, "bin long, pairs long")
    return counted.groupBy("bin").agg(F.sum("pairs").alias("pairs")).where("pairs > 0")


def _met_at(flat: np.ndarray, offsets: np.ndarray, rows: np.ndarray, least: int, own: np.ndarray | None, bins: int) -> np.ndarray:
    """Pairs of the sets whose smallest common element is least, by jaccard; with own only those of unequal own."""
    from setsim.operators.schemes import _pick

    out, sizes = np.zeros(bins, np.int64), offsets[rows + 1] - offsets[rows]
    cut = np.cumsum(sizes) // ELEMENTS_AT_ONCE
    heads = np.flatnonzero(np.concatenate([[True], cut[1:] != cut[:-1]]))
    blocks = list(zip(heads.tolist(), [*heads[1:].tolist(), len(rows)]))
    for n, (a, b) in enumerate(blocks):
        elems, owner = _pick(flat, offsets, rows[a:b])
        known, code = np.unique(elems, return_inverse=True)
        below = int(np.searchsorted(known, least))
        left = np.zeros((b - a, len(known)), np.float32)
        left[owner, code] = 1
        for c, d in blocks[n:]:
            right = left
            if c != a:
                elems, owner = _pick(flat, offsets, rows[c:d])
                at = np.minimum(np.searchsorted(known, elems), len(known) - 1)
                same = known[at] == elems
                right = np.zeros((d - c, len(known)), np.float32)
                right[owner[same], at[same]] = 1
            shared = left @ right.T
            counts = np.triu(np.ones(shared.shape, bool), 1) if c == a else np.ones(shared.shape, bool)
            if below:
                counts &= left[:, :below] @ right[:, :below].T == 0
            if own is not None:
                counts &= own[a:b, None] != own[None, c:d]
            shared = shared[counts].astype(np.int64)
            union = (sizes[a:b, None] + sizes[None, c:d])[counts] - shared
            out += np.bincount(np.minimum(np.floor(shared / union * bins), bins - 1).astype(np.int64), minlength=bins)
    return out


def scaling_slope(df: DataFrame, x: str, y: str) -> DataFrame:
    """Slope of log y over log x: 1 is linear, 2 quadratic."""
    return df.agg(F.round(F.regr_slope(F.log(y), F.log(x)), 3).alias("slope"))


def rank_agreement(df: DataFrame, a: str, b: str) -> DataFrame:
    """Correlation of the ranks of two measures over parameter settings."""
    from pyspark.sql import Window

    # a row per parameter setting, so one partition is enough
    ranked = df.select(F.rank().over(Window.orderBy(a)).alias("ra"), F.rank().over(Window.orderBy(b)).alias("rb"))
    return ranked.agg(F.corr("ra", "rb").alias("agreement"))


def speedup(slow: float, fast: float) -> float:
    return slow / fast


def timed_join(sets: DataFrame, pred, scheme, verify: str = "array"):
    """(result, seconds of signatures / candidates / verification), each step materialised. For benches."""
    import time

    from setsim.operators.join import candidates, resolve, verify_arrays

    ready = resolve(scheme, pred, sets).prepare(pred, sets)
    marks = [time.time()]
    sig = ready.signatures(sets).persist()
    sig.count()
    marks.append(time.time())
    found = candidates(sig, sig, pred, True).persist()
    found.count()
    marks.append(time.time())
    out = verify_arrays(found, sets, sets, pred).persist()
    out.count()
    marks.append(time.time())
    times = dict(zip(("signatures", "candidates", "verify"), (b - a for a, b in zip(marks, marks[1:]))))
    sizes = {"signatures": sig.count(), "candidates": found.count(), "results": out.count()}
    sig.unpersist()
    found.unpersist()
    return out, times, sizes
