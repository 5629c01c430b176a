"""Connected components of a link table, smallest id as the label, by joins alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setsim.llm.common import stage

MAX_ROUNDS = 60


def _roots(parents: DataFrame) -> DataFrame:
    """Pointer doubling: node -> parent becomes node -> root; the pointers always fall, so there are no cycles."""
    for _ in range(MAX_ROUNDS):
        up = parents.select(F.col("node").alias("parent"), F.col("parent").alias("above"))
        parents = stage(
            parents.join(up, "parent", "left").select(
                "node",
                F.coalesce("above", "parent").alias("parent"),
                (F.coalesce("above", "parent") != F.col("parent")).alias("moved"),
            ),
            "component-parents",
        )
        if not parents.filter("moved").take(1):
            return parents.select("node", "parent")
    raise RuntimeError("pointer doubling did not end")


def components(edges: DataFrame) -> DataFrame:
    """(node, root) of every node with a link to another one; root is the smallest id reachable.

    edges: two long columns a and b, in any order, repeats and self links allowed, nulls dropped. Each round hooks
    every node to its smallest neighbour, shortens the pointers and keeps the links between different roots, of which
    at least half the nodes are gone. Every round is a written table, so a lost executor costs a task, not a round.
    """
    links = stage(
        edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(),
        "component-links",
    )
    found = None
    for _ in range(MAX_ROUNDS):
        if found is not None and not links.take(1):
            return found
        both = links.union(links.select("v", "u"))
        hooked = both.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("low"))
        roots = _roots(hooked.select("node", F.least("node", "low").alias("parent")))
        to_u, to_v = (roots.select(F.col("node").alias(c), F.col("parent").alias(f"r{c}")) for c in "uv")
        joined = links.join(to_u, "u").join(to_v, "v").where("ru <> rv")
        links = stage(joined.select(F.greatest("ru", "rv").alias("u"), F.least("ru", "rv").alias("v")).distinct(), "component-links")
        if found is None:
            found = roots.withColumnRenamed("parent", "root")
        else:
            step = roots.select(F.col("node").alias("root"), "parent")
            found = stage(found.join(step, "root", "left").select("node", F.coalesce("parent", "root").alias("root")), "component-roots")
    raise RuntimeError("the components did not settle")
