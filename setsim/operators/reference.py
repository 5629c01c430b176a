"""Spark's own minhash join as an outside reference: approximate candidates, exact verification."""

from __future__ import annotations

from pyspark.ml.feature import HashingTF, MinHashLSH
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setsim.operators.join import verify_arrays
from setsim.plans.predicates import Jaccard


def ml_minhash_join(sets: DataFrame, gamma, tables: int = 5, features: int = 1 << 18, seed: int = 42) -> DataFrame:
    """Self join by pyspark.ml's MinHashLSH (one minimum a table); a subset of the exact result."""
    pred = Jaccard(gamma)
    sets = sets.where("len > 0")
    text = sets.withColumn("words", F.transform("elems", lambda x: x.cast("string")))
    vectors = HashingTF(numFeatures=features, binary=True, inputCol="words", outputCol="features").transform(text).select("id", "len", "features")
    # stored, so that the empty sets are gone before the hash function, which refuses them, can meet one
    vectors = vectors.persist()
    model = MinHashLSH(inputCol="features", outputCol="hashes", numHashTables=tables, seed=seed).fit(vectors)
    # elements may share a feature, so the distance gets some room before the exact test
    near = model.approxSimilarityJoin(vectors, vectors, 1.05 - float(pred.gamma) + 1e-9, distCol="distance")
    pairs = near.select(F.col("datasetA.id").alias("id1"), F.col("datasetB.id").alias("id2"), F.col("datasetA.len").alias("len1"), F.col("datasetB.len").alias("len2"))
    return verify_arrays(pairs.where("id1 < id2"), sets, sets, pred)
