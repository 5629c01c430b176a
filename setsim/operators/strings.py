"""String joins through set joins: edit distance by n-gram bags, entities by the values that go with them."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setsim.functions import tokens
from setsim.llm.common import lean, stage
from setsim.operators import measures
from setsim.operators.join import Parities, candidates, set_similarity_join, set_similarity_self_join
from setsim.operators.schemes import BATCH_ELEMENTS, Prefix, TwoLevel, mix
from setsim.plans.predicates import Hamming, Predicate, greatest, least
from setsim.sources.sets import from_groups, sets_of


def safe_threshold(k: int, n: int, bound: str = "safe") -> int:
    """Symmetric difference of n-gram bags within k edits: an edit takes away and adds up to n grams, so 2 n k.

    bound="narrow" is n k, which is too small for the symmetric difference; kept to measure what it loses.
    """
    return {"safe": 2 * n * k, "narrow": n * k}[bound]


def gram_sets(strings: DataFrame, n: int = 1) -> DataFrame:
    """Numbered n-gram bags of id, str as sets, made where the strings lie, in time that grows with their lengths (and
    the logarithm of a batch's). A gram is the hash of its n characters, mixed with the number of its copy."""

    def bags(texts: list[str | None]) -> pa.ListArray:
        letters = np.frombuffer("".join(x or "" for x in texts).encode("utf-32-le"), np.uint32).astype(np.uint64)
        sizes = np.array([len(x or "") for x in texts], np.int64)
        grams = np.maximum(sizes - n + 1, 0)
        owner, offsets = np.repeat(np.arange(len(texts)), grams), np.concatenate([[0], np.cumsum(grams)])
        at = np.arange(len(owner)) - offsets[owner] + np.repeat(np.cumsum(sizes) - sizes, grams)
        with np.errstate(over="ignore"):
            h = np.zeros(len(owner), np.uint64)
            for i in range(n):
                h = mix(h * np.uint64(0x9E3779B97F4A7C15) + letters[at + i] + np.uint64(1))
            order = np.lexsort((h, owner))
            h = h[order]
            fresh = np.flatnonzero(np.concatenate([[True], (h[1:] != h[:-1]) | (owner[1:] != owner[:-1])]) if len(h) else [])
            copy = np.arange(len(h)) - np.repeat(fresh, np.diff(np.append(fresh, len(h))))
            elems = mix(h + (copy.astype(np.uint64) + np.uint64(1)) * np.uint64(0xC2B2AE3D27D4EB4F)).view(np.int64)
        return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(elems[np.lexsort((elems, owner))]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in pieces(whole):
                yield pa.RecordBatch.from_arrays([batch.column(0), bags(batch.column(1).to_pylist())], names=["id", "elems"])

    def pieces(whole: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        """Slices of about BATCH_ELEMENTS letters; a longer string is a slice of its own."""
        at, total = 0, 0
        for i, size in enumerate(pc.utf8_length(whole.column(1)).fill_null(0).to_pylist()):
            if i > at and total + size > BATCH_ELEMENTS:
                yield whole.slice(at, i - at)
                at, total = i, 0
            total += size
        yield whole.slice(at)

    made = strings.select(F.col("id").cast("bigint").alias("id"), F.col("str").cast("string")).mapInArrow(lean(run), "id long, elems array<bigint>")
    return sets_of(made, F.col("id"), F.col("elems"))


def _gram_candidates(one: DataFrame, k: int, n: int, scheme: str, bound: str = "safe", params: tuple[int, int] | None = None, sketched: bool = False):
    """Signatures, candidates, bags and the bags' predicate. one: distinct strings. sketched: without the candidates whose
    bags are farther apart than their bound by their sketches."""
    bags = gram_sets(one, n)
    h = safe_threshold(k, n, bound)
    pred = Hamming(h)
    if scheme == "two_level":
        made = TwoLevel(h, *params) if params else TwoLevel.preset(h)
    else:
        made = Prefix().prepare(pred, bags)
    sig = made.signatures(bags)
    # a bag has (length - n + 1) grams, so its size is the string's length up to a constant
    near = (pred, Parities.fit(bags)) if sketched else None
    return sig, candidates(sig, sig, _Near(k, h), True, near=near), bags, pred


def edit_filter_report(strings: DataFrame, k: int, n: int, scheme: str) -> DataFrame:
    """Cost of an edit join over distinct strings: k, n, scheme, signatures, collisions, f2, candidates, results and
    false_positives, the candidates that the edit check throws out."""
    one = strings.where("id IS NOT NULL AND str IS NOT NULL").groupBy("str").agg(F.min("id").alias("id"))
    sig, found, _, _ = _gram_candidates(one, k, n, scheme)
    left, right = (one.select(F.col("id").alias(f"id{i}"), F.col("str").alias(f"s{i}")) for i in (1, 2))
    close = F.sum((F.levenshtein("s1", "s2", k) >= 0).cast("bigint"))
    checked = found.join(left, "id1").join(right, "id2").agg(F.count("*").alias("candidates"), F.coalesce(close, F.lit(0)).alias("results"))
    out = measures.f2(sig).crossJoin(checked)  # one row each
    return out.select(
        F.lit(k).cast("bigint").alias("k"), F.lit(n).cast("bigint").alias("n"), F.lit(scheme).alias("scheme"),
        "signatures", "collisions", "f2", "candidates", "results", (F.col("candidates") - F.col("results")).alias("false_positives"),
    )


def edit_distance_join(strings: DataFrame, k: int, n: int = 1, scheme: str = "two_level", bound: str = "safe", prefilter: bool = False, params: tuple[int, int] | None = None) -> DataFrame:
    """Pairs id1 < id2 within edit distance k: id1, id2, dist. strings: id, str (null strings are left out).

    Equal strings are joined as one and expanded at the end. Candidates go straight to the bounded edit check;
    prefilter tests the bags' distance before it. Lengths differ by at most k, which is tested inside the join.
    """
    strings = strings.where("id IS NOT NULL AND str IS NOT NULL").select(F.col("id").cast("bigint").alias("id"), "str")
    # stored once: neither the shuffle that made them nor that of their candidates' signatures is kept
    one = stage(strings.groupBy("str").agg(F.min("id").alias("id")), "strings", tidy=True)
    _, found, bags, pred = _gram_candidates(one, k, n, scheme, bound, params, sketched=True)
    found = stage(found, "edit-candidates", tidy=True)
    if prefilter:
        from setsim.operators.join import verify_arrays

        found = verify_arrays(found, bags, bags, pred)
    left, right = (one.select(F.col("id").alias(f"id{i}"), F.col("str").alias(f"s{i}")) for i in (1, 2))
    checked = found.select("id1", "id2").join(left, "id1").join(right, "id2").withColumn("dist", F.levenshtein("s1", "s2", k).cast("bigint")).where("dist >= 0")
    # back to all rows: pairs of different strings, and pairs of rows with one string
    a, b = (strings.select(F.col("id").alias(f"row{i}"), F.col("str").alias(f"s{i}")) for i in (1, 2))
    apart = checked.select("s1", "s2", "dist").join(a, "s1").join(b, "s2").select(F.least("row1", "row2").alias("id1"), F.greatest("row1", "row2").alias("id2"), "dist")
    equal = a.join(b, (F.col("s1") == F.col("s2")) & (F.col("row1") < F.col("row2"))).select(F.col("row1").alias("id1"), F.col("row2").alias("id2"), F.lit(0).cast("bigint").alias("dist"))
    return apart.unionByName(equal)


class _Near(Predicate):
    """Hamming distance at most h of bags whose sizes differ by at most k."""

    empty_sets = True

    def __init__(self, k: int, h: int):
        self.k, self.h = k, h

    def size_column(self, a, b):
        return greatest(a, b) - least(a, b) <= self.k


def edit_bound_ablation(strings: DataFrame, k: int, n: int) -> DataFrame:
    """How many of the true pairs have bags within each bound: k, n, total, kept_narrow, kept_safe."""
    bags = gram_sets(strings, n).select("id", "elems", "len")
    pairs = edit_distance_join(strings, k, n)
    a, b = (bags.select(F.col("id").alias(f"id{i}"), F.col("elems").alias(f"e{i}"), F.col("len").alias(f"n{i}")) for i in (1, 2))
    d = F.col("n1") + F.col("n2") - 2 * tokens.overlap(F.col("e1"), F.col("e2"))
    rows = pairs.join(a, "id1").join(b, "id2").withColumn("d", d)
    kept = lambda f: F.sum(F.when(F.col("d") <= f * n * F.col("dist"), 1).otherwise(0)).cast("bigint")
    return rows.agg(F.count("*").alias("total"), kept(1).alias("kept_narrow"), kept(2).alias("kept_safe")).select(
        F.lit(k).cast("bigint").alias("k"), F.lit(n).cast("bigint").alias("n"), "total", "kept_narrow", "kept_safe"
    )


def group_similarity_join(df1: DataFrame, key1: str, val1: str, df2: DataFrame | None, key2: str, val2: str, pred: Predicate, scheme="auto") -> DataFrame:
    """Keys whose sets of values are similar: key1, key2, isize, len1, len2. df2 None: within one table."""
    r = from_groups(df1, key1, val1)
    pairs = set_similarity_self_join(r, pred, scheme) if df2 is None else set_similarity_join(r, from_groups(df2, key2, val2), pred, scheme)
    return pairs.withColumnsRenamed({"id1": "key1", "id2": "key2"})

