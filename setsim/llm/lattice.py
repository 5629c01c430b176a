"""Near-duplicate vectors by lattice hashing with E8.

A table is two random orthonormal projections to eight dimensions, scaled, each with the nearest point of the lattice
E8 (the densest packing there, with a cheap exact decoder); a pair of lattice points is a cell. Besides its own point a
vector probes on each side the neighbouring point that is nearest to it, out of the 240 around, so it enters four cells
a table. Two vectors meet in a table if they share a cell. Only ids and cells are exchanged at first; cells that one
vector has alone are dropped, and vectors are fetched for the others. Within a cell cosines are taken by blocks of a
matrix product in double precision; a pair that meets in several cells counts in the first of them only. Equal vectors
are one row until the end, so copies cost nothing.

With 12 tables and scale 4 a pair at cosine 0.93 in 64 dimensions misses all of them with probability below 0.001;
closer pairs meet more surely. A random pair meets with probability 0.002 (the tests hold 0.999 and 0.005).
"""

from __future__ import annotations

from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from setsim.llm.common import known_id, plain_id, stage, table
from setsim.llm.components import components
from setsim.llm.simhash import hook

THRESHOLD = 0.93
TABLES = 12
#: Points on each of the two sides of a table: the own one and the nearest neighbours.
POINTS = 2
SCALE = 4.0
SEED = 20
#: Rows of a block of a cell; cells with more rows are split into pairs of blocks. Rows of a shard of cells, about.
BLOCK = 2000
SHARD_ROWS = 10_000


def roots() -> np.ndarray:
    """The 240 shortest vectors of E8: two entries of +-1, or all +-1/2 with an even number of minus signs."""
    out = []
    for i in range(8):
        for j in range(i):
            for a, b in product((1.0, -1.0), repeat=2):
                v = np.zeros(8)
                v[i], v[j] = a, b
                out.append(v)
    out += [np.array(v) for v in product((0.5, -0.5), repeat=8) if sum(x < 0 for x in v) % 2 == 0]
    return np.array(out)


ROOTS = roots()


def _nearest_d8(x: np.ndarray) -> np.ndarray:
    """Nearest point of D8: round, and where the sum is odd move the worst rounded entry the other way."""
    r = np.rint(x)
    odd = np.flatnonzero(r.sum(axis=1) % 2)
    if len(odd):
        err = x[odd] - r[odd]
        k = np.abs(err).argmax(axis=1)
        r[odd, k] += np.where(err[np.arange(len(odd)), k] >= 0, 1.0, -1.0)
    return r


def nearest(x: np.ndarray) -> np.ndarray:
    """Nearest point of E8, the union of D8 and D8 shifted by one half."""
    a, b = _nearest_d8(x), _nearest_d8(x - 0.5) + 0.5
    closer = ((x - a) ** 2).sum(axis=1) <= ((x - b) ** 2).sum(axis=1)
    return np.where(closer[:, None], a, b)


def projections(dim: int, count: int, seed: int) -> np.ndarray:
    rng = np.random.default_rng(seed)
    out = []
    for _ in range(count):
        q, _ = np.linalg.qr(rng.standard_normal((max(dim, 8), 8)))
        out.append(q[:dim])
    return np.array(out)


def points(unit: np.ndarray, tables: int = TABLES, scale: float = SCALE, seed: int = SEED) -> np.ndarray:
    """(rows, tables, 2 sides, POINTS) hashes of 32 bits of lattice points.

    scale is meant for 64 dimensions; it follows the root of the dimension, since a projection to eight dimensions
    keeps sqrt(8 / dim) of a distance.
    """
    mult = np.random.default_rng(seed + 1).integers(1, 1 << 62, 8, dtype=np.int64) | 1
    out = np.empty((len(unit), tables * 2, POINTS), np.uint32)
    for t, p in enumerate(projections(unit.shape[1], 2 * tables, seed)):
        x = unit @ p * (scale * (unit.shape[1] / 64) ** 0.5)
        own = nearest(x)
        toward = (x - own) @ ROOTS.T
        near = toward.argmax(axis=1)[:, None] if POINTS == 2 else np.argsort(-toward, axis=1, kind="stable")[:, : POINTS - 1]
        found = np.concatenate([own[:, None], own[:, None] + ROOTS[near]], axis=1)
        h = (np.rint(2 * found).astype(np.int64) * mult).sum(axis=2).view(np.uint64)
        out[:, t] = ((h ^ (h >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)).astype(np.uint32)
    return out.reshape(len(unit), tables, 2, POINTS)


def _keys(sides: np.ndarray, table: int) -> np.ndarray:
    """(rows, POINTS^2) cell keys of one table: its number and the hashes of both points, mixed."""
    both = (sides[:, 0, :, None].astype(np.uint64) << np.uint64(32)) | sides[:, 1, None, :]
    both = (both ^ (both >> np.uint64(31))) * np.uint64(0xD6E8FEB86659FD93) + np.uint64(table)
    return both.reshape(len(sides), -1).view(np.int64)


def cells(sides: np.ndarray) -> np.ndarray:
    """(rows, tables * POINTS^2) cell keys of points."""
    return np.concatenate([_keys(sides[:, t], t) for t in range(sides.shape[1])], axis=1)


def _unit(raw: list[bytes], dim: int) -> np.ndarray:
    x = np.frombuffer(b"".join(raw), np.float64).reshape(-1, dim)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def valid(embedding: Column, label: Column) -> Column:
    """Vectors that can link: a label, no null or non-finite component, not zero."""
    finite = F.forall(embedding, lambda v: F.coalesce(~F.isnan(v) & (F.abs(v) < float("inf")), F.lit(False)))
    return F.coalesce(label.isNotNull() & finite & F.exists(embedding, lambda v: v != 0), F.lit(False))


def _cell_rows(distinct: DataFrame) -> DataFrame:
    """A row for every cell that a vector enters: label, dim, id, v (hash of the vector), cell, slot (its place among the vector's cells)."""

    def run(batches):
        for part in batches:
            out = []
            for dim, group in part.groupby("dim"):
                x = _unit([np.asarray(v, np.float64).tobytes() for v in group["embedding"]], int(dim))
                keys = cells(points(x))
                k = keys.shape[1]
                out.append(pd.DataFrame({"label": np.repeat(group["label"].to_numpy(), k), "dim": int(dim), "id": np.repeat(group["id"].to_numpy(), k), "v": np.repeat(group["v"].to_numpy(), k), "cell": keys.ravel(), "slot": np.tile(np.arange(k, dtype=np.int32), len(keys))}))
            if out:
                yield pd.concat(out)

    named = distinct.select("label", "dim", "id", F.xxhash64("embedding").alias("v"), "embedding")
    return named.mapInPandas(run, "label string, dim long, id long, v long, cell long, slot int")


def _split(rows: DataFrame, total: int) -> DataFrame:
    """Rows of cells that several vectors enter, with their block pair (i <= j) and shard; a cell of one block has the
    pair 0, 0."""
    key = ["label", "dim", "cell"]
    counted = rows.groupBy(*key).agg(F.count("*").alias("rows")).where(F.col("rows") > 1)
    blocks = counted.select(*key, F.ceil(F.col("rows") / BLOCK).cast("int").alias("blocks"))
    own = F.pmod(F.xxhash64("id", F.lit(3)), F.col("blocks")).cast("int")
    paired = rows.join(blocks, key).withColumn("block", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    pair = paired.withColumn("i", F.least("block", "other")).withColumn("j", F.greatest("block", "other"))
    shards = max(8, -(-total // SHARD_ROWS))
    return pair.withColumn("shard", F.pmod(F.xxhash64(*key, "i", "j"), F.lit(shards)))


def _links_of(x: np.ndarray, block: np.ndarray, i: int, j: int, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Positions (u, v) of linked rows of one cell: within a block, or between two different ones."""
    us, vs = [], []
    for a in range(0, len(x), 1024):
        u, v = np.nonzero(x[a : a + 1024] @ x.T >= threshold)
        u += a
        ok = u < v if i == j else (block[u] == i) & (block[v] == j)
        us.append(u[ok])
        vs.append(v[ok])
    return np.concatenate(us), np.concatenate(vs)


def _counts_here(a: np.ndarray, b: np.ndarray, table: int, cell: int) -> np.ndarray:
    """Whether pairs of points that share a cell of a table share none of an earlier table, and no smaller one of it."""
    left = np.arange(len(a))
    for t in range(table):
        x, y = a[left, t], b[left, t]
        met = (x[:, :, :, None] == y[:, :, None, :]).any(axis=(2, 3)).all(axis=1)
        left = left[~met]
    out = np.zeros(len(a), bool)
    if len(left):
        x, y = _keys(a[left, table], table), _keys(b[left, table], table)
        low = np.where((x[:, :, None] == y[:, None, :]).any(axis=2), x, np.iinfo(np.int64).max).min(axis=1)
        out[left] = low == cell
    return out


def _search(part: pd.DataFrame, threshold: float) -> pd.DataFrame:
    out = []
    for dim, same in part.groupby("dim"):
        # a vector of the shard is unpacked and hashed once, however many of the shard's cells it is in
        where = same.groupby(["id", "v"]).ngroup().to_numpy()
        _, one = np.unique(where, return_index=True)
        ids = same["id"].to_numpy(np.int64)[one]
        unit = _unit([np.asarray(v, np.float64).tobytes() for v in same["embedding"].iloc[one]], int(dim))
        counts = same["n"].to_numpy(np.int64)[one]
        sides = None
        columns = same[["label", "cell", "slot", "i", "j", "block"]].reset_index(drop=True)
        for (_, cell, i, j), g in columns.groupby(["label", "cell", "i", "j"]):
            if len(g) < 2:
                continue
            rows = where[g.index.to_numpy()]
            u, v = _links_of(unit[rows], g["block"].to_numpy(), i, j, threshold)
            if not len(u):
                continue
            if sides is None:
                sides = points(unit)
            links, table_ = np.zeros(len(rows), np.int64), int(g["slot"].iloc[0]) // POINTS**2
            for a in range(0, len(u), 1 << 16):
                x, y = u[a : a + (1 << 16)], v[a : a + (1 << 16)]
                mine = _counts_here(sides[rows[x]], sides[rows[y]], table_, cell)
                np.add.at(links, x[mine], counts[rows[y[mine]]])
                np.add.at(links, y[mine], counts[rows[x[mine]]])
            own = ids[rows]
            order = np.argsort(own, kind="stable")
            rank = np.empty(len(order), np.int64)
            rank[order] = np.arange(len(order))
            label = np.arange(len(order))
            hook(label, rank[u], rank[v])
            root = own[order[label[rank]]]
            some = (links > 0) | (root != own)
            out.append(pd.DataFrame({"a": own[some], "b": root[some], "links": links[some]}))
    return pd.concat(out) if out else pd.DataFrame({"a": [], "b": [], "links": []}).astype("int64")


def near_duplicates(vectors: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """Per vector: vec_id, n_links, component_id, kept.

    vectors: vec_id, embedding (array of float or double), label; other columns are ignored. Only vectors with the same
    label and dimension are compared. Null or zero vectors, those with null or non-finite components and those without
    a label link with nothing and are their own component. A null vec_id counts as larger than all others. Equal vectors are compared once and counted as often as
    they come. Nothing is capped: a crowded cell is split into pairs of blocks.
    """
    rows = vectors.select(known_id("vec_id").alias("vec_id"), "embedding", F.col("label").cast("string").alias("label"))
    ok = valid(F.col("embedding"), F.col("label"))
    good = rows.where(ok)
    distinct = stage(
        good.groupBy("label", "embedding").agg(F.min("vec_id").alias("id"), F.count("*").alias("n")).withColumn("dim", F.size("embedding").cast("long")),
        "lattice-distinct",
    )
    total = distinct.count() * TABLES * POINTS**2
    entered = stage(_cell_rows(distinct.repartition(max(8, total // 500_000))), "lattice-cells")
    # rows of one id may have different vectors, which their hash tells apart
    vectors = distinct.select("id", "n", "embedding", F.xxhash64("embedding").alias("v"))
    met = _split(entered, total).join(vectors, ["id", "v"])
    found = stage(met.groupBy("shard").applyInPandas(lambda part: _search(part, threshold), "a long, b long, links long"), "lattice-links")
    roots = components(found.select("a", "b"))
    counts = found.groupBy(F.col("a").alias("id")).agg(F.sum("links").alias("links"))
    per_distinct = (
        distinct.join(counts, "id", "left")
        .join(roots.withColumnRenamed("node", "id"), "id", "left")
        .select("label", "embedding", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("root", "id").alias("component_id"))
    )
    linked = good.join(per_distinct, ["label", "embedding"]).select("vec_id", "n_links", "component_id")
    alone = rows.where(~ok).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    out = linked.unionByName(alone).withColumn("kept", F.col("vec_id") == F.col("component_id"))
    return out.select(plain_id("vec_id").alias("vec_id"), "n_links", plain_id("component_id").alias("component_id"), "kept")


def op2_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings", "vec_id", "embedding", "label"))


#: The same rows in SQL: all pairs of a label, and closure over the links.
OP2_SQL = r"""
WITH RECURSIVE v AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS x,
         coalesce(label IS NOT NULL AND len(list_filter(embedding, lambda y: y IS NULL OR NOT isfinite(y))) = 0 AND len(list_filter(embedding, lambda y: y <> 0)) > 0, false) AS valid
  FROM embeddings
), link AS (
  SELECT a.vec_id AS u, b.vec_id AS v FROM v a JOIN v b ON a.label = b.label AND len(a.x) = len(b.x) AND a.vec_id <> b.vec_id
  WHERE a.valid AND b.valid AND list_cosine_similarity(a.x, b.x) >= 0.93
), reach AS (
  SELECT vec_id, vec_id AS other FROM v
  UNION
  SELECT reach.vec_id, link.v FROM reach JOIN link ON link.u = reach.other
), n AS (
  SELECT u, count(*) AS n FROM link GROUP BY u
)
SELECT r.vec_id, CAST(coalesce(any_value(n.n), 0) AS BIGINT) AS n_links, min(r.other) AS component_id, r.vec_id = min(r.other) AS kept
FROM reach r LEFT JOIN n ON n.u = r.vec_id GROUP BY r.vec_id
"""
