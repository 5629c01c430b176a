"""The experiments on the given tables: one function a query, each (spark, sf_dir) -> DataFrame."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setsim.functions import tokens
from setsim.llm.common import stage
from setsim.operators import measures, scale, strings, weighted
from setsim.operators.join import (
    banded_union_join,
    candidates,
    completeness_violations,
    probe_join,
    set_similarity_join,
    set_similarity_self_join,
    verify_arrays,
)
from setsim.operators.reference import ml_minhash_join
from setsim.operators.schemes import Banded, BandedBy, Identity, MinHash, Prefix, TwoLevel, estimated_f2, set_sample, settings
from setsim.plans import predicates as P
from setsim.plans.bands import size_bands
from setsim.plans.tuning import choose_scheme, tune_two_level
from setsim.sources.sets import from_groups, from_text, read_table, sets_of, spread, to_rows
from setsim.streaming import windows

Query = Callable[[SparkSession, str], DataFrame]


def _tasks(spark: SparkSession) -> int:
    """As many tasks as a shuffle has, at least one a core: what is all computing is never squeezed into fewer."""
    return max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))


# ---- collections ------------------------------------------------------------------------------------------------


def docs(spark: SparkSession, d: str) -> DataFrame:
    return from_text(spread(read_table(spark, d, "documents", "doc_id", "text")), "doc_id", "text")


def line_rows(spark: SparkSession, d: str) -> DataFrame:
    """id, str: all lines but empty ones; id is 2^32 doc_id + position."""
    rows = spread(read_table(spark, d, "documents", "doc_id", "text")).select("doc_id", F.posexplode(tokens.lines(F.col("text"))).alias("pos", "str"))
    return rows.where(F.trim("str") != "").select((F.col("doc_id") * (1 << 32) + F.col("pos")).alias("id"), "str")


def lines(spark: SparkSession, d: str) -> DataFrame:
    """Distinct lines as word sets, named by their first occurrence."""
    return from_text(line_rows(spark, d).groupBy("str").agg(F.min("id").alias("id")), "id", "str")


def conversations(spark: SparkSession, d: str) -> DataFrame:
    rows = read_table(spark, d, "conversations", "conv_id", "turn", "text")
    return from_text(rows.select((F.col("conv_id") * (1 << 32) + F.col("turn")).alias("id"), "text"), "id", "text")


def parts(spark: SparkSession, d: str) -> DataFrame:
    rows = read_table(spark, d, "part", "p_partkey", "p_name", "p_brand", "p_type")
    return from_text(rows.select(F.col("p_partkey").alias("id"), F.concat_ws(" ", "p_name", "p_brand", "p_type").alias("text")), "id", "text")


def order_parts(spark: SparkSession, d: str) -> DataFrame:
    return from_groups(read_table(spark, d, "lineitem", "l_orderkey", "l_partkey"), "l_orderkey", "l_partkey")


def customer_parts(spark: SparkSession, d: str) -> DataFrame:
    o = read_table(spark, d, "orders", "o_orderkey", "o_custkey")
    li = read_table(spark, d, "lineitem", "l_orderkey", "l_partkey")
    return from_groups(li.join(o, li["l_orderkey"] == o["o_orderkey"]), "o_custkey", "l_partkey")


def user_props(spark: SparkSession, d: str) -> DataFrame:
    return from_groups(read_table(spark, d, "events", "user_id", "props"), "user_id", "props")


def sign_sets(spark: SparkSession, d: str) -> DataFrame:
    return sets_of(read_table(spark, d, "embeddings", "vec_id", "embedding"), F.col("vec_id"), tokens.sign_set(F.col("embedding")))


def benchmark(spark: SparkSession, d: str) -> DataFrame:
    return from_text(read_table(spark, d, "benchmark", "item_id", "text"), "item_id", "text")


def synthetic(spark: SparkSession, d: str) -> DataFrame:
    """Sets of exactly 50 elements from a domain of 10,000, one in each stratum of 200; every 97th is a near copy."""
    k = F.col("k")

    def value_at(k, j):
        copy = (k > 0) & (k % 97 == 0) & (j >= 1 + F.floor(k / 97) % 6)
        seed = F.when(copy, k - 1).otherwise(k).cast("string")
        return F.conv(F.substring(F.md5(F.concat(seed, F.lit(":"), j.cast("string")).cast("binary")), 1, 8), 16, 10).cast("bigint") % 200

    # few bytes in, much to compute: dealt to all cores
    keys = read_table(spark, d, "orders", "o_orderkey").select(F.col("o_orderkey").cast("bigint").alias("k")).repartition(_tasks(spark), "k")
    return sets_of(keys, k, F.transform(F.sequence(F.lit(0).cast("bigint"), F.lit(49).cast("bigint")), lambda j: 200 * j + value_at(k, j)))


def urls(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "pages", "page_id", "url").select(F.col("page_id").alias("id"), F.col("url").alias("str"))


def part_names(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "part", "p_partkey", "p_name").groupBy(F.col("p_name").alias("str")).agg(F.min("p_partkey").alias("id"))


def supplier_names(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "supplier", "s_suppkey", "s_name").select(F.col("s_suppkey").alias("id"), F.col("s_name").alias("str"))


def planted_typos(rows: DataFrame, k: int) -> DataFrame:
    """A misspelt copy of every string with k letters replaced at places and by letters that md5 chooses."""
    out = F.col("str")
    for i in range(k):
        h = F.md5(F.concat(F.col("id").cast("string"), F.lit(f":{i}")).cast("binary"))
        at = (F.conv(F.substring(h, 1, 6), 16, 10).cast("int") % F.length("str") + 1).cast("int")
        letter = F.chr(F.lit(97) + F.conv(F.substring(h, 7, 4), 16, 10).cast("int") % 26)
        out = F.concat(F.substring(out, F.lit(1), at - 1), letter, F.substring(out, at + 1, F.length("str")))
    return rows.select((-F.col("id") - 1).alias("id"), out.alias("str"))


def stored(sets: DataFrame, name: str) -> DataFrame:
    """Sets written out once: neither they nor the shuffles that made them take room in memory or as Spark's own files.
    Elements and weights recur, so a file has a dictionary of all of them."""
    return stage(sets, name, tidy=True, **{"parquet.dictionary.page.size": 64 << 20})


def weighted_by_idf(collection: Callable, scale: int = weighted.SCALE) -> Callable:
    def make(spark: SparkSession, d: str) -> DataFrame:
        sets = stored(collection(spark, d), "sets")
        weights = stage(weighted.idf_weights(sets, scale=scale), "weights", tidy=True)
        # enumeration is all computing: over all cores, however few bytes the sets have; larger inputs lie over them
        few = sets._jdf.queryExecution().toRdd().getNumPartitions() < spark.sparkContext.defaultParallelism
        made = weighted.attach(sets.repartition(_tasks(spark), "id") if few else sets, weights, whole=True)
        made = stored(made, "weighted")
        spread_out = made._jdf.queryExecution().toRdd().getNumPartitions() >= spark.sparkContext.defaultParallelism
        return made if spread_out else made.repartition(_tasks(spark), "id").persist()

    return make


weighted_docs = weighted_by_idf(docs)
weighted_lines = weighted_by_idf(lines)


# ---- helpers ----------------------------------------------------------------------------------------------------


def self_join(sets: Callable, pred: P.Predicate, scheme="auto", verify: str = "array") -> Query:
    """The sets are stored once, as a user's would be; signatures and both sides of verification read them."""
    return lambda spark, d: set_similarity_self_join(stored(sets(spark, d), "sets"), pred, scheme, verify)


def stored_lines(spark: SparkSession, d: str) -> DataFrame:
    return stored(lines(spark, d), "lines")


def lines_join(pred: P.Predicate, scheme: str, verify: str = "array") -> Query:
    return lambda spark, d: set_similarity_self_join(stored_lines(spark, d), pred, scheme, verify)


def slim(query: Query, *columns: str) -> Query:
    return lambda spark, d: query(spark, d).select(*columns)


def distances(query: Query) -> Query:
    return lambda spark, d: query(spark, d).select("id1", "id2", (F.col("len1") + F.col("len2") - 2 * F.col("isize")).alias("dist"))


def weighted_join(pred, scheme: str = "heavy_prefix", sets: Callable = weighted_docs, **more) -> Query:
    return lambda spark, d: weighted.weighted_self_join(sets(spark, d), pred, scheme, **more)


def unit_overlap(spark, d):
    """Overlap of at least four parts through heavy prefixes of unit weights."""
    return weighted.weighted_self_join(weighted.unit_weights(order_parts(spark, d)), P.WeightedOverlap(4), prune_weight=3).select("id1", "id2", F.col("wisize").alias("isize"))


def bit_vectors(spark: SparkSession, d: str) -> DataFrame:
    """Embeddings as 0/1 vectors of their signs, and these as sets."""
    rows = read_table(spark, d, "embeddings", "vec_id", "embedding").select("vec_id", F.transform("embedding", lambda x: F.when(x > 0, 1).otherwise(0)).alias("bits"))
    return sets_of(rows, F.col("vec_id"), tokens.vector_to_set(F.col("bits")))


def edits(rows: Callable, k: int, **more) -> Query:
    return lambda spark, d: strings.edit_distance_join(rows(spark, d), k, **more)


# ---- queries with a life of their own ---------------------------------------------------------------------------


def binary_jaccard(spark, d):
    pairs = set_similarity_join(conversations(spark, d), docs(spark, d), P.Jaccard("0.15"), "banded_prefix")
    return pairs.select(F.col("id1").alias("id_r"), F.col("id2").alias("id_s"), "isize")


def binary_contain(spark, d):
    pairs = set_similarity_join(benchmark(spark, d), docs(spark, d), P.Containment("0.9"), "prefix")
    return pairs.select(F.col("id1").alias("id_r"), F.col("id2").alias("id_s"), "isize")


def wjaccard_copies(spark, d):
    """Weighted jaccard by copy expansion of rounded weights; exact for the rounded weights."""
    sets = weighted.copies(weighted_docs(spark, d), 1000).where("len > 0")
    return set_similarity_self_join(sets, P.Jaccard("0.8"), "banded_prefix")


def wjaccard_lsh(gamma: str) -> Query:
    return lambda spark, d: weighted.weighted_minhash(weighted_docs(spark, d), gamma)


def whamming_lines(spark, d):
    """Lines whose differing words weigh at most 8, the weights being ln(N / frequency) as whole numbers."""
    return weighted.weighted_hamming_join(weighted_by_idf(lines, 1)(spark, d), P.WeightedHamming(8))


def prune_weight_sweep(spark, d):
    return weighted.prune_weight_report(weighted_lines(spark, d), P.WeightedJaccard("0.8"))


def copies_bag(spark, d):
    """Parts in orders with their whole quantities as weights: numbered copies."""
    li = read_table(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_quantity")
    bag = li.groupBy(F.col("l_orderkey").alias("id"), F.col("l_partkey").alias("elem")).agg(F.sum("l_quantity").cast("bigint").alias("w"))
    return bag.where("w > 0").select("id", "elem", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("w"))).alias("occ"))


def idf(spark, d):
    words = read_table(spark, d, "documents", "doc_id", "text").select("doc_id", F.explode(tokens.words(F.col("text"))).alias("elem"))
    n = read_table(spark, d, "documents", "doc_id").count()
    return words.groupBy("elem").agg(F.count("*").alias("freq")).withColumn("w", F.round(1000 * F.log(F.lit(n) / F.col("freq"))).cast("bigint"))


def edit_bound_recall(spark, d):
    return strings.edit_bound_ablation(urls(spark, d), 3, 1)


def gram_length_sweep(spark, d):
    """Work and false positives of the edit join over urls by n-gram length, for both schemes."""
    strs, out = urls(spark, d).persist(), None
    for k in (1, 2, 3):
        for n in range(1, 7):
            for scheme in ("two_level", "prefix"):
                row = strings.edit_filter_report(strs, k, n, scheme)
                out = row if out is None else out.unionByName(row)
    return out


def ngram_sets(spark, d):
    return urls(spark, d).select("id", F.explode(F.array_distinct(tokens.qgrams(F.col("str"), 3))).alias("gram"))


def ngram_bags(spark, d):
    grams = F.explode(tokens.numbered(tokens.qgrams(F.col("str"), 2))).alias("g")
    return urls(spark, d).select("id", grams).select("id", F.split("g", "\x01")[0].alias("gram"), F.split("g", "\x01")[1].cast("bigint").alias("occ"))


def semantic_group_join(spark, d):
    li = read_table(spark, d, "lineitem", "l_suppkey", "l_partkey")
    return strings.group_similarity_join(li, "l_suppkey", "l_partkey", None, "", "", P.Jaccard("0.16"), "identity")


def band_table(spark, d):
    """The size bands at 0.9 up to the largest order."""
    top = order_parts(spark, d).agg(F.max("len")).first()[0] or 1
    rows = [(b.number, b.low, b.high, b.k) for b in size_bands(P.Jaccard("0.9"), top, tight=False)]
    return spark.createDataFrame(rows, "band long, l long, r long, k long")


def band_membership(spark, d):
    sets = order_parts(spark, d)
    top = sets.agg(F.max("len")).first()[0] or 1
    bands = size_bands(P.Jaccard("0.8"), top)
    rows = spark.createDataFrame([(b.number, b.low, b.high) for b in bands], "band long, l long, r long")
    return sets.join(F.broadcast(rows), F.col("len").between(F.col("l"), F.col("r"))).select("id", F.explode(F.array(F.col("band"), F.col("band") + 1)).alias("band"))


def signature_count_table(spark, d):
    """Signatures made of all parts by the published settings for k = 10, counted."""
    sets, out = parts(spark, d), None
    for a, b in ((9, 3), (6, 3), (4, 4), (3, 5)):
        row = TwoLevel(10, a, b).signatures(sets).agg(F.count("*").alias("sigs"))
        row = row.select(*(F.lit(x).cast("bigint").alias(c) for c, x in (("n1", a), ("n2", b), ("k", 10))), "sigs")
        out = row if out is None else out.unionByName(row)
    return out


def prefix_signatures(spark, d):
    """The prefixes of the plain scheme for jaccard 0.8 over part tokens, elements as words."""
    rows = read_table(spark, d, "part", "p_partkey", "p_name", "p_brand", "p_type")
    e = rows.select(F.col("p_partkey").alias("id"), F.explode(tokens.words(F.concat_ws(" ", "p_name", "p_brand", "p_type"))).alias("elem"))
    freq = e.groupBy("elem").agg(F.count("*").alias("freq"))
    ranked = e.join(freq, "elem").groupBy("id").agg(F.array_sort(F.collect_list(F.struct("freq", "elem"))).alias("r"))
    h = F.size("r") - F.ceil(4 * F.size("r") / 5).cast("int") + 1
    return ranked.select("id", F.posexplode(F.slice("r", F.lit(1), h)).alias("pos", "e")).select("id", "e.elem", (F.col("pos") + 1).cast("bigint").alias("rank"))


def identity_candidates(spark, d):
    rows = to_rows(docs(spark, d))
    a, b = rows.toDF("id1", "elem"), rows.toDF("id2", "elem")
    return a.join(b, "elem").where("id1 < id2").select("id1", "id2").distinct().agg(F.count("*").alias("candidates"))


def f2_identity(spark, d):
    return measures.f2(Identity().signatures(docs(spark, d)))


def f2_prefix(spark, d):
    sets = docs(spark, d)
    return measures.f2(Prefix().prepare(P.Jaccard("0.8"), sets).signatures(sets))


def f2_two_level(spark, d):
    sets = docs(spark, d).persist()
    out = None
    for gamma in ("0.8", "0.85", "0.9"):
        for name, scheme in (("two_level", Banded()), ("two_level_preset", Banded(inner="halves")), ("partition", Banded(inner="partition")), ("banded_prefix", Prefix(banded=True)), ("lsh_95", MinHash(gamma))):
            sig = scheme.prepare(P.Jaccard(gamma), sets).signatures(sets)
            row = measures.f2(sig).select(F.lit(gamma).alias("gamma"), F.lit(name).alias("scheme"), "signatures", "collisions", "f2")
            out = row if out is None else out.unionByName(row)
    return out


def f2_sketch(spark, d):
    return measures.f2_sketch(Identity().signatures(order_parts(spark, d)))


def lsh_jaccard(spark, d):
    return set_similarity_self_join(docs(spark, d).persist(), P.Jaccard("0.8"), MinHash("0.8", 0.95))


def ml_minhash_lines(spark, d):
    """Recall of Spark's own minhash join over lines at 0.8: found, exact, recall."""
    sets = lines(spark, d).persist()
    return measures.recall(ml_minhash_join(sets, "0.8"), set_similarity_self_join(sets, P.Jaccard("0.8")))


def lsh_recall_sweep(spark, d):
    """Observed and predicted recall over the synthetic sets, by threshold and recall setting."""
    sets = synthetic(spark, d).persist()
    out = None
    for gamma in ("0.8", "0.85", "0.9"):
        exact = set_similarity_self_join(sets, P.Jaccard(gamma), by_strata(gamma)).persist()
        for r in (0.9, 0.95, 0.99):
            scheme = MinHash(gamma, r)
            sig = scheme.signatures(sets)
            found = candidates(sig, sig, P.Jaccard(gamma), True)
            row = measures.recall(found, exact).select(F.lit(gamma).alias("gamma"), F.lit(r).alias("setting"), F.lit(scheme.rounds()).alias("l"), "found", "exact", "recall")
            out = row if out is None else out.unionByName(row)
    return out


def lsh_subset_check(spark, d):
    sets = lines(spark, d)
    exact = set_similarity_self_join(sets, P.Jaccard("0.8"))
    found = set_similarity_self_join(sets, P.Jaccard("0.8"), MinHash("0.8"))
    return found.join(exact, ["id1", "id2"], "left_anti").agg(F.count("*").alias("violations"))


def two_level_complete_check(spark, d):
    return completeness_violations(conversations(spark, d), P.Jaccard("0.2"), Banded(inner="partition")).agg(F.count("*").alias("violations"))


def filter_precision_identity(spark, d):
    """Candidates of the identity scheme without any size test, and results, over orders at 0.8."""
    sets = order_parts(spark, d)
    sig = Identity().signatures(sets)
    found = candidates(sig, sig, P.Overlap(0), True)
    return measures.filter_report(found, set_similarity_self_join(sets, P.Jaccard("0.8"), "identity", "count")).select("candidates", "results")


def filter_report_schemes(spark, d):
    """Candidates, results and precision of each scheme over lines at 0.8."""
    sets, pred, out = lines(spark, d).persist(), P.Jaccard("0.8"), None
    for name, scheme in (("two_level", Banded()), ("partition", Banded(inner="partition")), ("prefix", Prefix()), ("banded_prefix", Prefix(banded=True)), ("lsh_95", MinHash("0.8"))):
        sig = scheme.prepare(pred, sets).signatures(sets)
        row = measures.filter_report(candidates(sig, sig, pred, True), set_similarity_self_join(sets, pred, scheme)).withColumn("scheme", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


def collision_curve(spark, d):
    """How often pairs of orders meet under two_level and minhash, by jaccard in tenths."""
    sets, out = order_parts(spark, d).persist(), None
    pairs = measures.pairs_by_similarity(sets).persist()
    for name, scheme in (("two_level", Banded()), ("lsh_95", MinHash("0.8"))):
        sig = scheme.prepare(P.Jaccard("0.8"), sets).signatures(sets)
        met = verify_arrays(candidates(sig, sig, P.Overlap(0), True), sets, sets, P.Overlap(1))
        row = measures.collision_curve_of(met, pairs).withColumn("scheme", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


def tuned_bands(spark, d):
    """Every level's own best setting over documents at 0.8, and the estimated intermediate size of it and of the preset."""
    sets, rows = docs(spark, d).persist(), []
    sample = set_sample(sets)
    ready = Banded().prepare(P.Jaccard("0.8"), sets)
    bands = ready.bands()
    band = np.searchsorted(np.array([b.low for b in bands]), sample.lens, side="right")
    for b in bands:
        some = np.flatnonzero((band == b.number) | (band + 1 == b.number))
        if len(some) > 1 and b.k:
            elements, owner = sample.part(some)
            tuned = ready.scheme(b)
            fixed = Banded(inner="halves", pred=ready.pred, max_len=ready.max_len).scheme(b)
            costs = estimated_f2([tuned, fixed], elements, owner, len(some), sample.rate)
            rows.append((b.number, b.k, tuned.n1, tuned.n2, len(some), *costs))
    return spark.createDataFrame(rows, "level long, k long, n1 long, n2 long, sets long, f2_tuned double, f2_preset double")


def fixed_and_tuned_growth(spark, d):
    """Intermediate size over the synthetic sets at 0.8, estimated for inputs up to 1,000 times as large: (4, 4) as it
    is, and the best setting at each size."""
    sets, rows = synthetic(spark, d).persist(), []
    n = sets.count()
    found = tune_two_level(sets, 10, settings=settings(10))
    for growth in (1, 10, 100, 1000):
        cost = {(e.scheme.n1, e.scheme.n2): e.signatures * growth + e.collisions * growth**2 for e in found}
        best = min(cost, key=cost.get)
        rows.append((growth, n * growth, cost[4, 4], cost[best], *best))
    return spark.createDataFrame(rows, "growth long, n long, f2_fixed double, f2_tuned double, n1 long, n2 long")


def f2_thresholds(spark, d):
    """Intermediate size over the synthetic sets by threshold: two_level at its best setting, minhash at 0.95 and 0.99."""
    sets, out = synthetic(spark, d).persist(), None
    for gamma in ("0.8", "0.85", "0.9", "0.95"):
        pred = P.Jaccard(gamma)
        k = P.jaccard_as_hamming(gamma, 50)
        for name, scheme in (("two_level", tune_two_level(sets, k, settings=settings(k))[0].scheme), ("lsh_95", MinHash(gamma)), ("lsh_99", MinHash(gamma, 0.99))):
            row = measures.f2(scheme.prepare(pred, sets).signatures(sets)).select(F.lit(gamma).alias("gamma"), F.lit(name).alias("scheme"), "signatures", "collisions", "f2")
            out = row if out is None else out.unionByName(row)
    return out


def grid_lines(spark, d):
    """Schemes by threshold and size over lines (hash subsets of a quarter, a half and all): intermediate size, seconds,
    and how much faster than banded prefixes."""
    sets, rows = lines(spark, d).where("len > 0").persist(), []
    for gamma in ("0.8", "0.85", "0.9"):
        for part in (1, 2, 4):
            some = sets.where(F.pmod(F.xxhash64("id", F.lit(5)), F.lit(4)) < part).persist()
            n, taken = some.count(), {}
            for name, scheme in (("banded_prefix", Prefix(banded=True)), ("two_level", Banded()), ("lsh_95", MinHash(gamma))):
                ready = scheme.prepare(P.Jaccard(gamma), some)
                size = measures.f2(ready.signatures(some)).first()["f2"]
                out, times, sizes = measures.timed_join(some, P.Jaccard(gamma), ready)
                out.unpersist()
                taken[name] = sum(times.values())
                rows.append((gamma, n, name, size, sizes["results"], taken[name], measures.speedup(taken["banded_prefix"], taken[name])))
            some.unpersist()
    return spark.createDataFrame(rows, "gamma string, n long, scheme string, f2 long, results long, seconds double, speedup double")


def wjaccard_lsh_recall(spark, d):
    """Recall of weighted minhash over documents, against weighted prefixes, by threshold."""
    sets, out = weighted_docs(spark, d), None
    for gamma in ("0.8", "0.85", "0.9"):
        row = measures.recall(weighted.weighted_minhash(sets, gamma), weighted.weighted_self_join(sets, P.WeightedJaccard(gamma), "prefix"))
        row = row.select(F.lit(gamma).alias("gamma"), "found", "exact", "recall")
        out = row if out is None else out.unionByName(row)
    return out


def equal_size(gamma: str) -> TwoLevel:
    """The scheme for sets of 50 elements: jaccard at that size is a hamming distance."""
    k = P.jaccard_as_hamming(gamma, 50)
    return _AsHamming(k, 4, 4) if k >= 3 else _AsHamming(k, 1, 4)


class _AsHamming(TwoLevel):
    """Two-level scheme whose k was derived from a jaccard threshold for sets of one size."""

    def supports(self, pred):
        return True


def by_strata(gamma: str) -> TwoLevel:
    """The same scheme with ranges of the domain as buckets: a set has an element in each stratum, so no bucket is empty
    and sets that are not near copies hardly ever meet. Hashed buckets are empty in one of 23 sets, which all meet."""
    return replace(equal_size(gamma), identity_domain=10_000)


def jaccard_synth(spark, d):
    return set_similarity_self_join(synthetic(spark, d).persist(), P.Jaccard("0.8"), by_strata("0.8"))


def tradeoff_n1(spark, d):
    """Signatures against collisions over n1, with as many buckets left out as kept, on the synthetic sets at 0.8."""
    settings = [(n1, max(2, -(-11 // n1) + 1)) for n1 in (2, 3, 4, 5, 6, 8, 11)]
    return _estimates(spark, tune_two_level(synthetic(spark, d), 10, settings=settings))


def tune_grid(spark, d):
    """The published settings for k = 10, measured, at this size and for inputs 10 and 100 times as large."""
    out, sets = None, synthetic(spark, d).persist()
    for growth in (1, 10, 100):
        rows = _estimates(spark, tune_two_level(sets, 10, growth, settings=[(9, 3), (6, 3), (4, 4), (3, 5)])).withColumn("growth", F.lit(growth))
        out = rows if out is None else out.unionByName(rows)
    return out


def time_split(spark, d):
    """Seconds of signatures, candidates and verification by scheme, over lines at 0.8."""
    sets, rows = lines(spark, d).where("len > 0").persist(), []
    for name, scheme in (("two_level", Banded()), ("banded_prefix", Prefix(banded=True)), ("lsh_95", MinHash("0.8"))):
        out, times, sizes = measures.timed_join(sets, P.Jaccard("0.8"), scheme)
        out.unpersist()
        rows += [(name, step, sizes[of], times[step]) for step, of in (("signatures", "signatures"), ("candidates", "candidates"), ("verify", "results"))]
    return spark.createDataFrame(rows, "scheme string, step string, rows long, seconds double")


def time_agreement(spark, d):
    """Whether intermediate size predicts time: both by setting on the synthetic sets at 0.8, and their ranks' correlation."""
    sets, rows = synthetic(spark, d).persist(), []
    for n1, n2 in ((2, 8), (3, 5), (4, 4), (6, 3), (9, 3)):
        scheme = _AsHamming(10, n1, n2)
        size = measures.f2(scheme.signatures(sets)).first()["f2"]
        out, times, _ = measures.timed_join(sets, P.Jaccard("0.8"), scheme)
        out.unpersist()
        rows.append((n1, n2, size, sum(times.values())))
    found = spark.createDataFrame(rows, "n1 long, n2 long, f2 long, seconds double")
    return found.crossJoin(measures.rank_agreement(found, "f2", "seconds"))  # one row on the right


def scheme_choice(spark, d):
    """What choose_scheme takes for each collection at 0.8."""
    rows = []
    for name, collection in (("docs", docs), ("lines", lines), ("parts", parts), ("orders", order_parts), ("users", user_props)):
        chosen = choose_scheme(collection(spark, d).persist(), P.Jaccard("0.8"))
        rows.append((name, chosen.name, bool(getattr(chosen, "banded", isinstance(chosen, Banded))), chosen.exact))
    return spark.createDataFrame(rows, "collection string, scheme string, banded boolean, exact boolean")


def _estimates(spark, found):
    return spark.createDataFrame([(e.scheme.n1, e.scheme.n2, e.signatures, e.collisions, e.f2) for e in found], "n1 long, n2 long, signatures double, collisions double, f2 double")


def _growth(spark: SparkSession, d: str, gamma: str, schemes: dict) -> DataFrame:
    """Intermediate size of schemes over nested hash samples of 1/8, 1/4, 1/2 and all synthetic sets: scheme, n, f2."""
    sets, out = synthetic(spark, d).persist(), None
    for part in (1, 2, 4, 8):
        some = sets.where(F.pmod(F.xxhash64("id", F.lit(5)), F.lit(8)) < part)
        for name, scheme in schemes.items():
            sig = scheme.prepare(P.Jaccard(gamma), some).signatures(some)
            row = measures.f2(sig).crossJoin(some.agg(F.count("*").alias("n"))).select(F.lit(name).alias("scheme"), "n", "signatures", "collisions", "f2")
            out = row if out is None else out.unionByName(row)
    return out


def scaling_slope(name: str) -> Query:
    """Exponent of that growth: 1 is linear, 2 quadratic."""
    return lambda spark, d: measures.scaling_slope(_growth(spark, d, "0.8", {name: compared("0.8")[name]}), "n", "f2")


def compared(gamma: str) -> dict:
    return {"two_level": equal_size(gamma), "prefix": Prefix(), "lsh_95": MinHash(gamma), "identity": Identity()}


def f2_growth(spark, d):
    """The comparison of schemes by input size, at 0.8 and 0.9."""
    out = None
    for gamma in ("0.8", "0.9"):
        schemes = {k: v for k, v in compared(gamma).items() if k != "identity"}
        row = _growth(spark, d, gamma, schemes).withColumn("gamma", F.lit(gamma))
        out = row if out is None else out.unionByName(row)
    return out


def topk_neighbours(spark, d):
    return scale.top_k_neighbours(set_similarity_self_join(stored(docs(spark, d), "sets"), P.Jaccard("0.5")), 3)


def dup_clusters(spark, d):
    return scale.duplicate_clusters(set_similarity_self_join(docs(spark, d), P.Jaccard("0.8")))


def dedup_survivors(spark, d):
    sets = docs(spark, d)
    return scale.survivors(sets, set_similarity_self_join(sets, P.Jaccard("0.8")))


def result_cube(spark, d):
    pairs = set_similarity_self_join(docs(spark, d), P.Jaccard("0.8"))
    about = read_table(spark, d, "documents", "doc_id", "lang", "source")
    joined = pairs.join(about, pairs["id1"] == about["doc_id"])
    return joined.cube("lang", "source").agg(F.count("*").alias("pairs"))


def exact_vs_pf_diff(spark, d):
    sets = docs(spark, d)
    a = set_similarity_self_join(sets, P.Jaccard("0.8"), "banded").select("id1", "id2")
    b = set_similarity_self_join(sets, P.Jaccard("0.8"), "banded_prefix").select("id1", "id2")
    return a.exceptAll(b).unionByName(b.exceptAll(a))


def union_bands(spark, d):
    return banded_union_join(order_parts(spark, d).where("len > 0"), P.Jaccard("0.8")).select("id1", "id2")


def hot_split(spark, d):
    """Order sets at 0.8 with signatures of more than 50 sets dealt to block pairs."""
    sets, pred = order_parts(spark, d), P.Jaccard("0.8")
    sig = Banded().prepare(pred, sets).signatures(sets)
    return verify_arrays(scale.candidates_split(sig, pred, 50), sets, sets, pred)


def events_props_json(spark, d):
    rows = read_table(spark, d, "events", "props").select(F.explode(F.from_json("props", "map<string,string>")).alias("k", "v"))
    return rows.groupBy("k").agg(F.count("*").alias("n"), F.countDistinct("v").alias("values"))


def page_text_tokens(spark, d):
    pages = read_table(spark, d, "pages", "page_id", "html")
    return pages.select("page_id", F.size(F.filter(F.split(tokens.html_text(F.col("html")), r"\s+"), lambda w: w != "")).cast("bigint").alias("n"))


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {}
    for tag, g in (("080", "0.8"), ("085", "0.85"), ("090", "0.9")):
        out[f"jaccard_docs_{tag}"] = self_join(docs, P.Jaccard(g), "banded")
        out[f"jaccard_docs_{tag}_pf"] = self_join(docs, P.Jaccard(g), "banded_prefix")
        out[f"wjaccard_docs_{tag}"] = weighted_join(P.WeightedJaccard(g))
        out[f"wjaccard_docs_{tag}_pf"] = weighted_join(P.WeightedJaccard(g), "prefix")
        out[f"wjaccard_lines_{tag}"] = weighted_join(P.WeightedJaccard(g), sets=weighted_lines)
        out[f"wjaccard_lines_{tag}_pf"] = weighted_join(P.WeightedJaccard(g), "prefix", weighted_lines)
        out[f"wjaccard_lines_{tag}_lsh"] = lambda spark, d, g=g: weighted.weighted_minhash(weighted_lines(spark, d), g)
    out |= {
        "jaccard_docs_080_id": self_join(docs, P.Jaccard("0.8"), "identity", "count"),
        "jaccard_docs_080_plain_pf": self_join(docs, P.Jaccard("0.8"), "prefix"),
        "jaccard_docs_plain_partition": self_join(docs, P.Jaccard("0.8"), "partition"),
        "jaccard_docs_relational": self_join(docs, P.Jaccard("0.8"), "banded", "relational"),
        "jaccard_lines_080": lines_join(P.Jaccard("0.8"), "banded"),
        "jaccard_lines_inline": lines_join(P.Jaccard("0.8"), "banded", "inline"),
        "jaccard_lines_dup": lambda spark, d: scale.join_with_classes(from_text(line_rows(spark, d), "id", "str"), P.Jaccard("0.8")),
        "jaccard_part": self_join(parts, P.Jaccard("0.8"), "banded"),
        "jaccard_orders": self_join(order_parts, P.Jaccard("0.8"), "banded"),
        "jaccard_users": self_join(user_props, P.Jaccard("0.5"), "banded"),
        "jaccard_conv": self_join(conversations, P.Jaccard("0.2"), "banded_prefix"),
        "jaccard_cust_parts": self_join(customer_parts, P.Jaccard("0.1"), "banded_prefix"),
        "jaccard_synth": jaccard_synth,
        "hot_split": hot_split,
        "jaccard_docs_preset": self_join(docs, P.Jaccard("0.8"), "halves"),
        "jaccard_docs_auto": self_join(docs, P.Jaccard("0.8"), "auto"),
        "jaccard_docs_probe": lambda spark, d: probe_join(docs(spark, d), docs(spark, d), P.Jaccard("0.8"), True),
        "jaccard_docs_banded_id": self_join(docs, P.Jaccard("0.8"), BandedBy(Identity())),
        "jaccard_lines_085": lines_join(P.Jaccard("0.85"), "banded"),
        "jaccard_lines_090": lines_join(P.Jaccard("0.9"), "banded"),
        "jaccard_lines_080_pf": lines_join(P.Jaccard("0.8"), "banded_prefix"),
        "jaccard_lines_085_pf": lines_join(P.Jaccard("0.85"), "banded_prefix"),
        "jaccard_lines_090_pf": lines_join(P.Jaccard("0.9"), "banded_prefix"),
        "hamming_docs_banded": distances(self_join(docs, P.Hamming(6), Banded())),
        "hamming_docs_32_bits": distances(self_join(docs, P.Hamming(6), TwoLevel.preset(6, sig_bits=32))),
        "hamming_vectors": distances(self_join(bit_vectors, P.Hamming(16), Banded())),
        "hamming_docs": distances(self_join(docs, P.Hamming(6))),
        "hamming_docs_pf": distances(self_join(docs, P.Hamming(6), Prefix())),
        "hamming_docs_theory": distances(self_join(docs, P.Hamming(6), TwoLevel.preset(6, "theory"))),
        "hamming_emb": distances(self_join(sign_sets, P.Hamming(16), TwoLevel(16, 6, 4))),
        "hamming_emb_partition": distances(self_join(sign_sets, P.Hamming(16), TwoLevel.partition(16))),
        "hamming_docs_enumeration": distances(self_join(docs, P.Hamming(3), TwoLevel.enumeration(3))),
        "overlap_join": slim(self_join(docs, P.Overlap(20), "prefix"), "id1", "id2", "isize"),
        "maxfraction_join": slim(self_join(docs, P.MaxFraction("0.9"), "banded"), "id1", "id2", "isize"),
        "dice_join": slim(self_join(docs, P.Dice("0.9"), "banded"), "id1", "id2", "isize"),
        "cosine_join": slim(self_join(docs, P.Cosine("0.9"), "banded"), "id1", "id2", "isize"),
        "conj_join": slim(self_join(docs, P.Jaccard("0.8") & P.Overlap(100), "banded"), "id1", "id2", "isize"),
        "containment_join": slim(self_join(docs, P.Containment("0.9", "min"), "identity", "count"), "id1", "id2", "isize"),
        "binary_jaccard": binary_jaccard,
        "binary_contain": binary_contain,
        "woverlap_join": weighted_join(P.WeightedOverlap(400_000)),
        "wjaccard_copies": wjaccard_copies,
        "wjaccard_lsh": wjaccard_lsh("0.8"),
        "wjaccard_lsh_085": wjaccard_lsh("0.85"),
        "wjaccard_lsh_090": wjaccard_lsh("0.9"),
        "wjaccard_lsh_recall": wjaccard_lsh_recall,
        "wjaccard_lines_tuned": weighted_join(P.WeightedJaccard("0.8"), sets=weighted_lines, prune_weight="tuned"),
        "overlap_unit_weights": unit_overlap,
        "whamming_lines": whamming_lines,
        "prune_weight_sweep": prune_weight_sweep,
        "copies_bag": copies_bag,
        "idf_weights": idf,
        "edit_join_url": edits(urls, 3),
        "edit_join_url_pf": edits(urls, 3, n=4, scheme="prefix"),
        "edit_join_url_k1": edits(urls, 1),
        "edit_join_url_k1_pf": edits(urls, 1, n=3, scheme="prefix"),
        "edit_join_url_k2": edits(urls, 2),
        "edit_join_url_k2_pf": edits(urls, 2, n=4, scheme="prefix"),
        "edit_join_url_filtered": edits(urls, 2, prefilter=True),
        "edit_join_part": edits(part_names, 2),
        "edit_join_supp": edits(supplier_names, 2),
        "edit_join_lines": edits(line_rows, 2),
        "edit_join_typos": lambda spark, d: strings.edit_distance_join(urls(spark, d).unionByName(planted_typos(urls(spark, d), 2)), 2),
        "edit_bound_recall": edit_bound_recall,
        "ngram_sets": ngram_sets,
        "ngram_bags": ngram_bags,
        "semantic_group_join": semantic_group_join,
        "band_table": band_table,
        "band_membership": band_membership,
        "signature_count_table": signature_count_table,
        "prefix_signatures": prefix_signatures,
        "identity_candidates": identity_candidates,
        "f2_identity": f2_identity,
        "f2_prefix": f2_prefix,
        "f2_two_level": f2_two_level,
        "f2_sketch": f2_sketch,
        "lsh_jaccard": lsh_jaccard,
        "ml_minhash_lines": ml_minhash_lines,
        "lsh_recall_sweep": lsh_recall_sweep,
        "lsh_subset_check": lsh_subset_check,
        "two_level_complete_check": two_level_complete_check,
        "filter_precision_identity": filter_precision_identity,
        "filter_report_schemes": filter_report_schemes,
        "collision_curve": collision_curve,
        "tradeoff_n1": tradeoff_n1,
        "tune_grid": tune_grid,
        "gram_length_sweep": gram_length_sweep,
        "time_split": time_split,
        "time_agreement": time_agreement,
        "scheme_choice": scheme_choice,
        "scaling_slope_identity": scaling_slope("identity"),
        "scaling_slope_prefix": scaling_slope("prefix"),
        "scaling_slope_two_level": scaling_slope("two_level"),
        "scaling_slope_lsh": scaling_slope("lsh_95"),
        "f2_growth": f2_growth,
        "tuned_bands": tuned_bands,
        "fixed_and_tuned_growth": fixed_and_tuned_growth,
        "f2_thresholds": f2_thresholds,
        "grid_lines": grid_lines,
        "topk_neighbours": topk_neighbours,
        "dup_clusters": dup_clusters,
        "dedup_survivors": dedup_survivors,
        "result_cube": result_cube,
        "exact_vs_pf_diff": exact_vs_pf_diff,
        "union_bands": union_bands,
        "tumbling_sets": lambda spark, d: windows.batch_sets(read_table(spark, d, "events"), "tumbling"),
        "sliding_sets": lambda spark, d: windows.batch_sets(read_table(spark, d, "events"), "sliding"),
        "session_sets": lambda spark, d: windows.batch_sets(read_table(spark, d, "events"), "session"),
        "events_props_json": events_props_json,
        "page_text_tokens": page_text_tokens,
    }
    return out

