"""For large and skewed inputs: duplicate classes, hot signatures, neighbours, clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from setsim.operators.join import PAIRS, set_similarity_self_join
from setsim.plans.predicates import Predicate


def collapse_duplicates(sets: DataFrame) -> tuple[DataFrame, DataFrame]:
    """One set of each class of equal sets (smallest id), and the map id -> class."""
    classes = sets.groupBy("elems", "len").agg(F.min("id").alias("class"))
    reps = classes.select(F.col("class").alias("id"), "elems", "len")
    return reps, sets.join(classes, ["elems", "len"]).select("id", "class", "len")


def expand_duplicates(pairs: DataFrame, members: DataFrame) -> DataFrame:
    """Pairs of classes to pairs of sets, with the pairs inside each class."""
    a, b = (members.select(F.col("id").alias(f"m{i}"), F.col("class").alias(f"id{i}")) for i in (1, 2))
    swap = F.col("m1") > F.col("m2")
    across = pairs.join(a, "id1").join(b, "id2").select(
        F.least("m1", "m2").alias("id1"), F.greatest("m1", "m2").alias("id2"), "isize",
        F.when(swap, F.col("len2")).otherwise(F.col("len1")).alias("len1"),
        F.when(swap, F.col("len1")).otherwise(F.col("len2")).alias("len2"),
    )
    x = members.select(F.col("id").alias("id1"), "class", "len")
    y = members.select(F.col("id").alias("id2"), "class")
    inside = x.join(y, "class").where("id1 < id2").select("id1", "id2", F.col("len").alias("isize"), F.col("len").alias("len1"), F.col("len").alias("len2"))
    return across.unionByName(inside)


def join_with_classes(sets: DataFrame, pred: Predicate, scheme="auto") -> DataFrame:
    """Self join in which equal sets take part once; for predicates that every set satisfies with itself."""
    reps, members = collapse_duplicates(sets.where("len > 0"))
    return expand_duplicates(set_similarity_self_join(reps, pred, scheme), members).select(*PAIRS)


def split_hot_signatures(sig: DataFrame, limit: int) -> DataFrame:
    """Signature rows with a cell: a signature of more than limit sets is dealt to block pairs.

    A set of block b enters the cells (min(b, j), max(b, j)) of all blocks j; two sets meet in exactly one cell (those of
    one block only in the cell of that block), so the largest task shrinks with the square of the number of blocks.
    """
    hot = sig.groupBy("sig", "level").agg(F.count("*").alias("rows")).where(F.col("rows") > limit)
    blocks = hot.select("sig", "level", F.ceil(F.col("rows") / limit).cast("int").alias("blocks"))
    marked = sig.join(blocks, ["sig", "level"], "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    dealt = marked.withColumn("block", F.pmod(F.xxhash64("id", F.lit(11)), F.col("blocks")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    return dealt.withColumn("cell_i", F.least("block", "other")).withColumn("cell_j", F.greatest("block", "other")).drop("blocks", "other")


def candidates_split(sig: DataFrame, pred: Predicate, limit: int) -> DataFrame:
    """Self-join candidates over split signatures: id1, id2, len1, len2."""
    cells = split_hot_signatures(sig, limit)
    a, b = (cells.select("sig", "level", "cell_i", "cell_j", *(F.col(c).alias(f"{c}{i}") for c in ("id", "len", "band", "block"))) for i in (1, 2))
    met = a.join(b, ["sig", "level", "cell_i", "cell_j"]).where("id1 < id2")
    met = met.where(((F.col("cell_i") == F.col("cell_j")) | (F.col("block1") != F.col("block2"))) & pred.size_column(F.col("len1"), F.col("len2")))
    met = met.where((F.col("level") == 0) | (F.col("level") == F.greatest("band1", "band2")))
    return met.select("id1", "id2", "len1", "len2").distinct()


def top_k_neighbours(pairs: DataFrame, k: int) -> DataFrame:
    """For every set its k most similar partners by jaccard, ties by id: id, nbr, rank, isize."""
    both = pairs.select(F.col("id1").alias("id"), F.col("id2").alias("nbr"), "isize", "len1", "len2").unionByName(
        pairs.select(F.col("id2").alias("id"), F.col("id1").alias("nbr"), "isize", "len1", "len2")
    )
    # isize / (len1 + len2 - isize) falls as (len1 + len2) / isize grows
    order = Window.partitionBy("id").orderBy((F.col("isize") / (F.col("len1") + F.col("len2"))).desc(), "nbr")
    return both.withColumn("rank", F.row_number().over(order).cast("bigint")).where(F.col("rank") <= k).select("id", "nbr", "rank", "isize")


def duplicate_clusters(pairs: DataFrame, checkpoint=None, max_rounds: int = 30) -> DataFrame:
    """(id, cluster): smallest id reachable. Smallest-label rounds with pointer jumping; each round is materialised.

    checkpoint(df) cuts the lineage; by default DataFrame.checkpoint where a directory is set, else an eager cache.
    """
    edges = pairs.select(F.col("id1").alias("a"), F.col("id2").alias("b"))
    edges = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
    cut = checkpoint or (lambda df: df.checkpoint() if df.sparkSession.sparkContext.getCheckpointDir() else df.persist())
    edges = cut(edges)
    labels = cut(edges.groupBy(F.col("a").alias("id")).agg(F.min("b").alias("m")).select("id", F.least("id", "m").alias("cluster")))
    for _ in range(max_rounds):
        near = edges.join(labels, edges["b"] == labels["id"]).groupBy("a").agg(F.min("cluster").alias("m"))
        hop = labels.select(F.col("id").alias("cluster"), F.col("cluster").alias("up"))
        new = labels.join(near, labels["id"] == near["a"]).join(hop, "cluster", "left")
        new = cut(new.select("id", F.least("cluster", "m", F.coalesce("up", "cluster")).alias("cluster")))
        if not new.join(labels.withColumnRenamed("cluster", "old"), "id").where("cluster <> old").take(1):
            return new
        labels = new
    raise RuntimeError("clusters did not settle")


def survivors(sets: DataFrame, pairs: DataFrame) -> DataFrame:
    """Ids to keep: all but those that are not the smallest of their cluster."""
    lost = duplicate_clusters(pairs).where("id <> cluster").select("id")
    return sets.select("id").join(lost, "id", "left_anti")
