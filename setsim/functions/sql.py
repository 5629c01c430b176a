"""The same functions for SQL users."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

DEFINITIONS = {
    "overlap_size(a ARRAY<BIGINT>, b ARRAY<BIGINT>)": ("BIGINT", "CAST(size(array_intersect(a, b)) AS BIGINT)"),
    "hamming_size(a ARRAY<BIGINT>, b ARRAY<BIGINT>)": ("BIGINT", "CAST(size(a) + size(b) - 2 * size(array_intersect(a, b)) AS BIGINT)"),
    "jaccard_size(a ARRAY<BIGINT>, b ARRAY<BIGINT>)": (
        "DOUBLE",
        "CASE WHEN size(array_union(a, b)) = 0 THEN NULL ELSE size(array_intersect(a, b)) / size(array_union(a, b)) END",
    ),
    "qgrams(s STRING, n INT)": (
        "ARRAY<STRING>",
        "CASE WHEN length(s) >= n THEN transform(sequence(1, length(s) - n + 1), i -> substring(s, i, n)) ELSE array() END",
    ),
    # n1 x n2 buckets, all but k2 of each part's n2 buckets in a signature; k2 = 0 or 1, as in the halves preset
    "partition_sigs(a ARRAY<BIGINT>, parts INT, seed BIGINT)": (
        "ARRAY<BIGINT>",
        "transform(sequence(0, parts - 1), p -> xxhash64(p, array_sort(filter(a, x -> pmod(xxhash64(x, seed), parts) = p))))",
    ),
}


class HeavyPrefixSignatures:
    """Rows of the table function heavy_prefix_signatures(elems, weights, t, heavy): a signature's elements, sorted.

    A set with more than MAX_SIGNATURES of them is an error; the join in operators/weighted.py has a way around that.
    """

    def eval(self, elems: list[int], weights: list[int], t: int, heavy: int):
        from setsim.operators.weighted import heavy_prefixes

        if elems is None or weights is None:
            return
        order = sorted(range(len(elems)), key=lambda i: (-weights[i], elems[i]))
        found = heavy_prefixes([weights[i] for i in order], t, heavy)
        if found is None:
            raise ValueError("too many signatures")
        for taken in found:
            yield (sorted(elems[order[i]] for i in taken),)


def register_functions(spark: SparkSession) -> None:
    """CREATE TEMPORARY FUNCTION for each, so that they inline into the plan like any expression; one table function."""
    spark.udtf.register("heavy_prefix_signatures", udtf(HeavyPrefixSignatures, returnType="elems array<bigint>"))
    for head, (kind, body) in DEFINITIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS {kind} RETURN {body}")


def similar_pairs(spark: SparkSession, view: str, predicate, scheme="auto") -> None:
    """Register view name_pairs of all similar pairs of a view with columns id and elems."""
    from setsim.operators.join import set_similarity_self_join
    from setsim.sources.sets import from_arrays

    pairs = set_similarity_self_join(from_arrays(spark.table(view), "id", "elems"), predicate, scheme)
    pairs.createOrReplaceTempView(f"{view}_pairs")
