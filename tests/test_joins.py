"""Every scheme against brute force on random sets with planted near copies."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from setsim.functions import tokens
from setsim.functions.sql import register_functions, similar_pairs
from setsim.operators import join as join_module
from setsim.operators import measures, scale, strings, weighted
from setsim.operators.join import banded_union_join, brute_force, candidates, completeness_violations, probe_join, set_similarity_join, set_similarity_self_join
from setsim.operators.schemes import Banded, BandedBy, Identity, MinHash, Prefix, TwoLevel, general
from setsim.plans import predicates as P
from setsim.plans.tuning import choose_scheme, tune_minhash, tune_two_level
from setsim.sources import sets as S


def collection(seed: int, n: int = 120, domain: int = 60) -> list[tuple[int, list[int]]]:
    rnd = random.Random(seed)
    out = []
    for i in range(n):
        if out and rnd.random() < 0.5:
            base = set(rnd.choice(out)[1])
            for _ in range(rnd.randint(0, 3)):
                base ^= {rnd.randrange(domain)}
        else:
            base = set(rnd.sample(range(domain), rnd.randint(0, 25)))
        out.append((i, sorted(base)))
    return out


@pytest.fixture(scope="module")
def sets(spark):
    return S.from_arrays(spark.createDataFrame(collection(1), "id long, elems array<long>"), "id", "elems").persist()


def rows(df):
    return sorted(map(tuple, df.select("id1", "id2", "isize", "len1", "len2").collect()))


CASES = [
    (P.Jaccard("0.8"), [Banded(), Banded(inner="partition"), Banded(inner="theory"), Banded(tight=False), Prefix(), Prefix(banded=True), Identity()]),
    (P.Jaccard("0.6"), [Banded(), Prefix(banded=True)]),
    (P.Hamming(4), [TwoLevel.preset(4), TwoLevel.partition(4), TwoLevel.enumeration(4, 7), TwoLevel(4, 2, 5, balanced=False), TwoLevel.preset(4, "theory"), Prefix(), Identity()]),
    (P.Hamming(0), [TwoLevel.preset(0), TwoLevel.partition(0)]),
    (P.MaxFraction("0.8"), [general(P.MaxFraction("0.8")), Prefix()]),
    (P.Dice("0.85"), [Banded(), Prefix(banded=True)]),
    (P.Cosine("0.85"), [Banded(), Prefix()]),
    (P.Overlap(8), [Prefix(), Identity()]),
    (P.Containment("0.8"), [Prefix(), Identity()]),
    (P.Containment("0.8", "min"), [Prefix(), Identity()]),
    (P.Jaccard("0.7") & P.Overlap(5), [Banded(), Prefix()]),
]


@pytest.mark.parametrize(("pred", "schemes"), CASES, ids=lambda x: type(x).__name__ if not isinstance(x, list) else "schemes")
def test_schemes_are_exact(sets, pred, schemes):
    base = sets if pred.empty_sets else sets.where("len > 0")
    want = rows(brute_force(base, base, pred))
    for scheme in schemes:
        assert rows(set_similarity_self_join(sets, pred, scheme)) == want, scheme


@pytest.mark.parametrize("verify", ["array", "relational", "inline"])
def test_forms_of_verification(sets, verify):
    pred = P.Jaccard("0.75")
    assert rows(set_similarity_self_join(sets, pred, "banded", verify)) == rows(set_similarity_self_join(sets, pred, "identity", "count"))


def test_binary_join(spark, sets):
    other = S.from_arrays(spark.createDataFrame([(i + 1000, e) for i, e in collection(1, 60)], "id long, elems array<long>"), "id", "elems")
    for pred, scheme in ((P.Jaccard("0.7"), "banded"), (P.Containment("0.7"), "prefix"), (P.Hamming(3), "auto"), (P.Overlap(6), "auto")):
        a, b = (sets, other) if pred.empty_sets else (sets.where("len > 0"), other.where("len > 0"))
        assert rows(set_similarity_join(sets, other, pred, scheme)) == rows(brute_force(a, b, pred, self_join=False))


def test_seed_does_not_matter(sets):
    pred = P.Jaccard("0.8")
    assert rows(set_similarity_self_join(sets, pred, Banded(seed=1))) == rows(set_similarity_self_join(sets, pred, Banded(seed=2)))


def test_levels_joined_one_by_one(sets):
    pred = P.Jaccard("0.8")
    assert rows(banded_union_join(sets.where("len > 0"), pred)) == rows(set_similarity_self_join(sets, pred))
    assert completeness_violations(sets, pred, Banded()).count() == 0


def test_minhash_is_a_subset_and_not_automatic(sets):
    pred = P.Jaccard("0.8")
    exact = set(rows(set_similarity_self_join(sets, pred)))
    found = set(rows(set_similarity_self_join(sets, pred, MinHash("0.8", 0.99))))
    assert found <= exact and len(found) >= 0.9 * len(exact)
    assert choose_scheme(sets, pred).exact
    with pytest.raises(P.UnsupportedPredicate):
        set_similarity_self_join(sets, P.Overlap(3), MinHash())
    with pytest.raises(P.UnsupportedPredicate):
        set_similarity_self_join(sets, P.Overlap(3), Banded())


def test_no_nested_loop_in_plans(sets):
    for scheme in ("banded", "prefix", "identity"):
        plan = set_similarity_self_join(sets, P.Jaccard("0.8"), scheme)._jdf.queryExecution().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_vector_example():
    """Six projections of the vector 010110 for two parts of three buckets and distance 3, in identity order."""
    scheme = TwoLevel(3, 2, 3, identity_domain=6)
    elements = np.array([1, 3, 4], np.uint64)
    by_part = lambda e: [int(x) for x in np.stack([s[0] for s in scheme.of(e, np.zeros(len(e), np.int64), 1)]).T.ravel()]
    sigs = by_part(elements)
    assert len(sigs) == len(set(sigs)) == 6
    other = np.array([1, 3, 4, 5], np.uint64)  # one more element in the last bucket
    both = by_part(other)
    assert [a == b for a, b in zip(sigs, both)] == [True, True, True, True, False, False]


def test_far_sets_seldom_meet():
    rng = np.random.default_rng(0)
    scheme, n, met = TwoLevel.preset(6, "theory"), 300, 0
    for _ in range(n):
        a, b = rng.choice(2000, 50, replace=False).astype(np.uint64), rng.choice(2000, 50, replace=False).astype(np.uint64)
        pair = list(scheme.of(np.concatenate([a, b]), np.repeat([0, 1], 50), 2))
        met += any((s[0] == s[1]).any() for s in pair)
    assert met < 0.2 * n


def test_sources(spark, tmp_path):
    df = spark.createDataFrame([(1, ["a", None, "b", "a"]), (2, None), (None, ["x"])], "id long, elems array<string>")
    got = S.from_arrays(df, "id", "elems").collect()
    assert [(r["id"], r["len"]) for r in got] == [(1, 2)]
    pairs = spark.createDataFrame([(1, 5), (1, 5), (1, 7), (2, None)], "k long, v long")
    assert [(r["id"], r["elems"]) for r in S.from_groups(pairs, "k", "v").collect()] == [(1, [5, 7])]
    S.write_pairs(pairs, str(tmp_path / "p"), "k")
    assert S.read_any(spark, "parquet", str(tmp_path / "p")).count() == 4
    with pytest.raises(ValueError):
        S.read_any(spark, "csv", "x")


def test_sql_functions(spark, sets):
    register_functions(spark)
    row = spark.sql("SELECT hamming_size(array(1L,2L,3L), array(2L,3L,4L)) h, jaccard_size(array(1L,2L,3L), array(2L,3L,4L)) j, qgrams('abcd', 3) g, size(partition_sigs(array(1L,2L), 3, 7L)) s").first()
    assert (row["h"], row["j"], row["g"], row["s"]) == (2, 0.5, ["abc", "bcd"], 3)
    found = spark.sql("SELECT * FROM heavy_prefix_signatures(array(1L,2L,3L,4L,5L,6L,7L), array(8L,4L,3L,2L,1L,1L,1L), 17, 14)").collect()
    assert sorted(r["elems"] for r in found) == [[1, 2, 3], [1, 2, 4]]
    sets.createOrReplaceTempView("some_sets")
    similar_pairs(spark, "some_sets", P.Jaccard("0.8"))
    assert spark.sql("SELECT count(*) FROM some_sets_pairs").first()[0] == len(rows(set_similarity_self_join(sets, P.Jaccard("0.8"))))


def test_gram_example(spark):
    df = spark.createDataFrame([(1, "washington"), (2, "woshington")], "id long, str string")
    sets = S.sets_of(df, F.col("id"), tokens.hashed(tokens.qgrams(F.col("str"), 3)))
    row = brute_force(sets, sets, P.Overlap(0)).first()
    assert (row["isize"], row["len1"] + row["len2"] - 2 * row["isize"]) == (6, 4)
    assert strings.safe_threshold(1, 3) == 6 and strings.safe_threshold(1, 3, "narrow") == 3


@pytest.mark.parametrize(("scheme", "n"), [("two_level", 1), ("two_level", 2), ("prefix", 2), ("prefix", 3)])
def test_edit_join(spark, scheme, n):
    rnd = random.Random(3)
    base = ["".join(rnd.choice("abcd") for _ in range(rnd.randint(0, 9))) for _ in range(40)]
    names = base + [s[:1] + "x" + s[2:] for s in base] + base[:5] + [None, "é", "e"]
    df = spark.createDataFrame(list(enumerate(names)), "id long, str string")

    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            row = _step(row, i, x, b)
        return row[-1]

    def _step(row, i, x, b):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(new[-1] + 1, row[j] + 1, row[j - 1] + (x != y)))
        return new

    want = sorted((i, j, d) for i, a in enumerate(names) for j, b in enumerate(names) if i < j and a is not None and b is not None and (d := distance(a, b)) <= 2)
    got = sorted(map(tuple, strings.edit_distance_join(df, 2, n, scheme).collect()))
    assert got == want
    if scheme == "two_level" and n == 1:
        assert sorted(map(tuple, strings.edit_distance_join(df, 2, 1, prefilter=True).collect())) == want


def test_semantic_join(spark):
    cities = [("CA", c) for c in ("San Diego", "Santa Barbara", "San Francisco", "Sacramento")] + [("California", c) for c in ("Santa Barbara", "San Francisco", "Sacramento", "San Diego")]
    cities += [("WA", "Seattle"), ("WA", "Spokane"), ("Washington", "Seattle"), ("Washington", "Spokane")]
    keys = {k: i for i, k in enumerate(dict.fromkeys(k for k, _ in cities))}
    df = spark.createDataFrame([(keys[k], c) for k, c in cities], "k long, c string")
    got = strings.group_similarity_join(df, "k", "c", None, "", "", P.Jaccard("0.8")).collect()
    assert sorted((r["key1"], r["key2"]) for r in got) == [(keys["CA"], keys["California"]), (keys["WA"], keys["Washington"])]


def weighted_brute(data, weights, test):
    out = []
    for i, a in data:
        for j, b in data:
            if i < j:
                w = lambda s: sum(weights[e] for e in s)
                o, x, y = w(set(a) & set(b)), w(a), w(b)
                if o and test(o, x, y):
                    out.append((i, j, o, x, y))
    return sorted(out)


@pytest.mark.parametrize("scheme", ["heavy_prefix", "prefix"])
def test_weighted_joins(spark, sets, scheme):
    data = collection(1)
    weights = {e: 1 + (e * 7) % 13 for e in range(60)}
    w = spark.createDataFrame(list(weights.items()), "elem long, w long")
    ws = weighted.attach(sets, w).persist()
    got = weighted.weighted_self_join(ws, P.WeightedJaccard("0.75"), scheme, prune_weight=20)
    assert sorted(map(tuple, got.collect())) == weighted_brute(data, weights, lambda o, x, y: 4 * o >= 3 * (x + y - o))
    got = weighted.weighted_self_join(ws, P.WeightedOverlap(60), scheme, prune_weight=25, limit=40)
    assert sorted(map(tuple, got.collect())) == weighted_brute(data, weights, lambda o, x, y: o >= 60)


def test_weighted_hamming_and_other_order(spark, sets):
    data = collection(1)
    weights = {e: 1 + e % 3 for e in range(60)}
    w = spark.createDataFrame(list(weights.items()), "elem long, w long")
    ws = weighted.attach(sets, w)
    got = [t for t in sorted(map(tuple, weighted.weighted_hamming_join(ws, P.WeightedHamming(5)).collect())) if t[2]]
    assert got == weighted_brute(data, weights, lambda o, x, y: x + y - 2 * o <= 5)
    ordered = weighted.attach(sets, w, weighted.idf_weights(sets))
    got = weighted.weighted_self_join(ordered, P.WeightedOverlap(25), prune_weight=2000)
    assert sorted(map(tuple, got.collect())) == weighted_brute(data, weights, lambda o, x, y: o >= 25)


def test_weighted_minhash_finds_most(spark, sets):
    weights = {e: 1000 * (1 + e % 5) for e in range(60)}
    ws = weighted.attach(sets, spark.createDataFrame(list(weights.items()), "elem long, w long"))
    exact = set(map(tuple, weighted.weighted_self_join(ws, P.WeightedJaccard("0.8")).collect()))
    found = set(map(tuple, weighted.weighted_minhash(ws, "0.8", 0.99).collect()))
    assert found <= exact and len(found) >= 0.85 * len(exact)


def test_duplicates_and_hot_signatures(spark):
    data = [(i, [1, 2, 3, 4, 5] if i < 300 else [i, i + 1, 7, 8]) for i in range(400)]
    sets = S.from_arrays(spark.createDataFrame(data, "id long, elems array<long>"), "id", "elems")
    pred = P.Jaccard("0.8")
    plain = rows(set_similarity_self_join(sets, pred))
    assert len(plain) >= 300 * 299 // 2
    assert rows(scale.join_with_classes(sets, pred)) == plain
    sig = Banded().prepare(pred, sets).signatures(sets)
    split = sorted((r[0], r[1]) for r in scale.candidates_split(sig, pred, 40).collect())
    assert split == sorted((r[0], r[1]) for r in candidates(sig, sig, pred, True).collect())


def test_clusters_and_neighbours(spark, sets):
    pairs = set_similarity_self_join(sets, P.Jaccard("0.7")).persist()
    label = {}
    for i, _ in collection(1):
        label[i] = i
    edges = [(r["id1"], r["id2"]) for r in pairs.collect()]
    for _ in range(200):
        for a, b in edges:
            label[a] = label[b] = min(label[a], label[b])
    got = {r["id"]: r["cluster"] for r in scale.duplicate_clusters(pairs).collect()}
    touched = {x for e in edges for x in e}
    assert got == {i: label[i] for i in touched}
    kept = {r["id"] for r in scale.survivors(sets, pairs).collect()}
    assert kept == {i for i, _ in collection(1) if label[i] == i}
    top = scale.top_k_neighbours(pairs, 2).collect()
    assert max(r["rank"] for r in top) <= 2


def test_measures(spark, sets):
    sig = Identity().signatures(sets).persist()
    m = measures.f2(sig).first()
    counts = [r["c"] for r in sig.groupBy("sig").agg(F.count("*").alias("c")).collect()]
    assert m["signatures"] == sum(counts) and m["collisions"] == sum(c * (c - 1) // 2 for c in counts)
    two = measures.f2(sig, sig).first()
    assert two["f2"] == 2 * sum(counts) + sum(c * c for c in counts)
    sketch = measures.f2_sketch(sig, 3, 64).first()[0]
    assert 0.6 < sketch / sum(c * c for c in counts) < 1.5
    stats = measures.signature_stats(sig).first()
    assert stats["total"] == sum(counts)
    pairs = set_similarity_self_join(sets, P.Jaccard("0.8"))
    report = measures.filter_report(candidates(sig, sig, P.Overlap(0), True), pairs).first()
    assert report["candidates"] - report["results"] == report["false_positives"]
    assert measures.recall(pairs, pairs).first()["recall"] == 1
    line = spark.createDataFrame([(10, 100), (100, 10000), (1000, 1000000)], "n long, f2 long")
    assert measures.scaling_slope(line, "n", "f2").first()["slope"] == 2.0
    assert abs(measures.rank_agreement(line, "n", "f2").first()[0] - 1) < 1e-9
    _, times, sizes = measures.timed_join(sets, P.Jaccard("0.8"), "banded")
    assert set(times) == {"signatures", "candidates", "verify"} and sizes["results"] <= sizes["candidates"]


def test_tuning_takes_more_signatures_for_larger_inputs(spark, sf):
    from setsim.workloads import synthetic

    sets = synthetic(spark, sf).persist()
    settings = [(9, 3), (6, 3), (4, 4), (3, 5)]
    best = [tune_two_level(sets, 10, g, settings)[0].scheme.count() for g in (1, 100, 10_000)]
    assert best == sorted(best) and best[0] < best[-1]
    assert tune_minhash(sets, "0.8", sizes=(2, 3))[0].f2 > 0


def test_outside_reference_is_a_subset(sets):
    from setsim.operators.reference import ml_minhash_join

    exact = set(rows(set_similarity_self_join(sets, P.Jaccard("0.8"))))
    found = set(rows(ml_minhash_join(sets, "0.8", tables=8)))
    assert found <= exact and len(found) >= 0.8 * len(exact)


def test_large_sets_and_tuned_bands(spark):
    """One set of 60,000 elements beside small ones: no band has too many signatures, and nothing is lost."""
    rng = np.random.default_rng(4)
    big = sorted(rng.choice(10**9, 60_000, replace=False).tolist())
    near = sorted([*big[:57_000], *range(-2000, 0)])
    small = [sorted(rng.choice(50, 12, replace=False).tolist()) for _ in range(300)]
    sets = spark.createDataFrame([(i, e, len(e)) for i, e in enumerate([big, near, *small])], "id long, elems array<bigint>, len long")
    pred = P.Jaccard("0.8")
    found = rows(set_similarity_self_join(sets, pred, Banded()))
    few = sets.where("len < 100")
    want = rows(brute_force(few, few, pred))
    assert (0, 1) in [(r[0], r[1]) for r in found]
    assert sorted(r for r in found if r[0] > 1) == sorted(want)
    ready = Banded().prepare(pred, few)
    assert ready.params and all(len(p) == 4 for p in ready.params)


def test_hamming_in_size_bands_and_narrow_signatures(spark, sets):
    for pred in (P.Hamming(4), P.Hamming(0), P.Hamming(7)):
        want = rows(brute_force(sets, sets, pred))
        assert rows(set_similarity_self_join(sets, pred, Banded())) == want
        assert rows(set_similarity_self_join(sets, pred, Banded(inner="halves"))) == want
        assert rows(set_similarity_self_join(sets, pred, TwoLevel.preset(pred.k, sig_bits=32))) == want
    assert TwoLevel.preset(4, sig_bits=32).prepare(P.Hamming(4)).signatures(sets).where("sig < 0 OR sig >= 4294967296").count() == 0


def test_banded_identity_and_minhash(spark, sets):
    pred = P.Jaccard("0.7")
    want = rows(brute_force(sets, sets, pred))
    assert rows(set_similarity_self_join(sets, pred, BandedBy(Identity()))) == want
    found = rows(set_similarity_self_join(sets, pred, BandedBy(MinHash("0.7", 0.99))))
    assert set(found) <= set(want) and len(found) >= 0.9 * len(want)


def test_probe_form_and_auto(spark, sets):
    for pred in (P.Jaccard("0.7"), P.Overlap(3)):
        want = rows(brute_force(sets, sets, pred))
        assert rows(probe_join(sets, sets, pred, True, list_limit=3)) == want
        assert rows(set_similarity_self_join(sets, pred)) == want


def test_hot_signatures_are_dealt(spark, sets):
    """With a limit of 5 rows almost every signature is hot; self and binary candidates stay the same."""
    pred = P.Jaccard("0.7")
    sig = Identity().signatures(sets.where("len > 0"))
    pairs = lambda hot, own: sorted((r[0], r[1]) for r in candidates(sig, sig, pred, own, hot=hot).collect())
    for own in (True, False):
        assert pairs(5, own) == pairs(10**6, own)


def test_unit_weights_serve_overlap(spark, sets):
    want = sorted((r[0], r[1]) for r in rows(brute_force(sets, sets, P.Overlap(4))))
    for scheme in ("heavy_prefix", "prefix"):
        got = weighted.weighted_self_join(weighted.unit_weights(sets), P.WeightedOverlap(4), scheme, prune_weight=4)
        assert sorted((r["id1"], r["id2"]) for r in got.collect()) == want
        assert all(r["wisize"] >= 4 for r in got.collect())


def test_vectors_as_sets(spark):
    df = spark.createDataFrame([(1, [0, 1, 0, 1, 1, 0]), (2, [0, 0]), (3, [])], "id long, v array<int>")
    assert [r[0] for r in df.select(tokens.vector_to_set(F.col("v"))).collect()] == [[1, 3, 4], [], []]


def test_sketch_tunes_like_counts(spark, sets):
    from setsim.plans.tuning import tune_two_level

    tried = [(1, 6), (2, 3), (4, 1)]
    by = {m: {(e.scheme.n1, e.scheme.n2): e for e in tune_two_level(sets, 3, settings=tried, by=m)} for m in ("sample", "sketch")}
    for k, exact in by["sample"].items():
        assert by["sketch"][k].signatures == exact.signatures
        assert abs(by["sketch"][k].f2 - exact.f2) <= 0.35 * exact.f2


def test_edit_join_of_lines_with_accents(spark):
    """Letters, not bytes, count: a line of accented letters against brute force."""
    words = ["é" * 5, "è" * 5, "éééée", "ééééée", "plain", "plane", "日本語の行", "日本語行", ""]
    strs = spark.createDataFrame(list(enumerate(words)), "id long, str string")

    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            row, before = [i], row
            for j, y in enumerate(b, 1):
                row.append(min(before[j] + 1, row[-1] + 1, before[j - 1] + (x != y)))
        return row[-1]

    want = sorted((i, j, distance(a, b)) for i, a in enumerate(words) for j, b in enumerate(words) if i < j and distance(a, b) <= 2)
    assert sorted(map(tuple, strings.edit_distance_join(strs, 2).collect())) == want


def test_equal_sets_meet_once_and_sets_travel_together(spark, monkeypatch):
    from setsim.operators import join

    rows = [(i, [1, 2, 3, 4, 5, 6, 7, 8, 9, 10 + i % 3]) for i in range(40)] + [(99, [100, 200]), (98, [100, 200])]
    sets = spark.createDataFrame(rows, "id long, elems array<long>").withColumn("len", F.size("elems").cast("long"))
    seen, check = [], join.verify_together
    monkeypatch.setattr(join, "verify_together", lambda pairs, *more: seen.append(pairs.count()) or check(pairs, *more))
    got = sorted(tuple(r) for r in join.set_similarity_self_join(sets, P.Jaccard("0.8"), "banded").collect())
    assert got == sorted(tuple(r) for r in join.brute_force(sets, sets, P.Jaccard("0.8")).collect()) and len(got) == 781
    assert seen == [3]


def test_prefixes_are_cut_without_shuffling_whole_sets(spark):
    from setsim.operators.schemes import largest

    sets = spark.createDataFrame([(i, [j * (i % 7 + 1) for j in range(1, 60)], 59) for i in range(50)], "id long, elems array<bigint>, len bigint")
    ready = Prefix(banded=True).prepare(P.Jaccard("0.9"), sets)
    sig = ready.signatures(sets)
    assert "Exchange" not in sig._jdf.queryExecution().executedPlan().toString()
    assert sig.groupBy("id", "level").count().agg(F.max("count")).first()[0] < largest(sets) // 4


def test_rare_elements_come_first_in_prefixes(spark):
    # the larger elements are the rare ones, so an order by element alone would keep the common one
    sets = spark.createDataFrame([(i, [1, 100 + i], 2) for i in range(20)], "id long, elems array<bigint>, len bigint")
    sig = Prefix().prepare(P.Jaccard("0.9"), sets).signatures(sets)
    assert sig.count() == sig.select("sig").distinct().count() == 20


def test_weights_are_attached_where_sets_lie(spark, monkeypatch):
    rng = random.Random(4)
    rows = [(i, sorted(rng.sample(range(-50, 50), rng.randint(0, 30)))) for i in range(80)] + [(99, [])]
    sets = spark.createDataFrame([(i, e, len(e)) for i, e in rows], "id long, elems array<bigint>, len bigint")
    weights = spark.createDataFrame([(e, 1, rng.randint(0, 5)) for e in range(-45, 50)], "elem long, freq long, w long")
    near = weighted.attach(sets, weights)
    assert "Exchange" not in near._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(weighted, "WEIGHTS_AT_HAND", 0, raising=False)
    joined = weighted.attach(sets, weights)
    assert near.schema.simpleString() == joined.schema.simpleString()
    assert sorted(map(str, near.collect())) == sorted(map(str, joined.collect()))


def test_the_most_common_weight_need_not_be_at_hand(spark, monkeypatch):
    rng = random.Random(6)
    rows = [(i, sorted({rng.randrange(20), rng.randrange(20), 1000 + i, 2000 + i})) for i in range(60)] + [(99, [7])]
    sets = spark.createDataFrame([(i, e, len(e)) for i, e in rows], "id long, elems array<bigint>, len bigint")
    weights = weighted.idf_weights(sets).withColumn("w", F.when(F.col("elem") == 7, 0).otherwise(F.col("w")))
    monkeypatch.setattr(weighted, "WEIGHTS_AT_HAND", 30)
    near = weighted.attach(sets, weights, whole=True)
    assert "Exchange" not in near._jdf.queryExecution().executedPlan().toString()
    joined = weighted.attach(sets, weights)
    assert "Exchange" in joined._jdf.queryExecution().executedPlan().toString()
    assert sorted(map(str, near.collect())) == sorted(map(str, joined.collect()))


@pytest.mark.parametrize("hot", [2000, 7])
def test_pairs_are_counted_by_similarity_where_sets_meet(spark, sets, monkeypatch, hot):
    """The same counts as of joined pairs, also in small pieces and with elements dealt to block pairs; and none of the
    tables that are shuffled for it has a pair's two ids."""
    monkeypatch.setattr(measures, "ELEMENTS_AT_ONCE", 40)
    pairs = set_similarity_self_join(sets, P.Overlap(1), "identity", "count")
    counted = measures.pairs_by_similarity(sets, hot=hot)
    assert "id1" not in counted._jdf.queryExecution().optimizedPlan().toString()
    sig = MinHash("0.8").prepare(P.Jaccard("0.8"), sets).signatures(sets)
    found = candidates(sig, sig, P.Overlap(0), True)
    met = join_module.verify_arrays(found, sets, sets, P.Overlap(1))
    want = measures.collision_curve(found, pairs)
    got = measures.collision_curve_of(met, counted)
    assert sorted(got.collect()) == sorted(want.collect()) and got.dtypes == want.dtypes and got.count() > 3


@pytest.mark.parametrize("scheme", [Banded(), TwoLevel.preset(6), Prefix(banded=True), MinHash("0.7")])
def test_packed_candidates_lose_none_and_shuffle_no_signature_rows(sets, monkeypatch, scheme):
    """The candidates of the plain join of signatures, from packed rows of several batches and buckets."""
    pred = P.Hamming(6) if isinstance(scheme, TwoLevel) else P.Jaccard("0.7")
    sig = scheme.prepare(pred, sets).signatures(sets).persist()
    plain = candidates(sig, sig.select("*"), pred, True)
    for together, bucket in ((1_000_000, 3_000_000), (100, 50)):
        monkeypatch.setattr(join_module, "SENT_TOGETHER", together)
        monkeypatch.setattr(join_module, "BUCKET_SIGNATURES", bucket)
        packed = candidates(sig, sig, pred, True)
        assert "sig#" not in str(packed._jdf.queryExecution().sparkPlan().toString()).split("FlatMapGroupsInArrow")[0]
        assert "FlatMapGroupsInArrow" in packed._jdf.queryExecution().sparkPlan().toString()
        assert sorted(map(tuple, packed.collect())) == sorted(map(tuple, plain.collect())) and packed.count() > 10


@pytest.mark.parametrize("pred", [P.Jaccard("0.8"), P.Cosine("0.9"), P.Hamming(8), P.Jaccard("0.8") & P.Overlap(30)])
def test_parities_lose_no_pair_and_leave_few_others(spark, pred, monkeypatch):
    """All pairs as candidates: those that qualify are left, and sets of others do not travel."""
    made = [(i, sorted({(j * 31 + 7 * (i // 2) * j * j) % 100_003 for j in range(40 + i % 2 * (i % 5))})) for i in range(60)]
    sets = S.from_arrays(spark.createDataFrame(made, "id long, elems array<long>"), "id", "elems").persist()
    want = rows(brute_force(sets, sets, pred))
    a, b = (sets.select(F.col("id").alias(f"id{i}"), F.col("len").alias(f"len{i}")) for i in (1, 2))
    pairs = a.crossJoin(b).where("id1 < id2")
    travelled, go = [], join_module.together
    monkeypatch.setattr(join_module, "together", lambda pairs, sets: travelled.append(pairs.count()) or go(pairs, sets))
    assert rows(join_module.verify_together(pairs, sets, pred)) == want and len(want) >= 20
    assert len(want) <= travelled[0] < 100 < pairs.count()


def test_bytes_by_place_come_back_and_pack_ascending_signatures():
    rng = np.random.default_rng(3)
    low = np.sort(rng.integers(0, 1 << 32, 8000, dtype=np.uint64)).astype(np.uint32)
    steps = np.diff(low, prepend=np.uint32(0))
    for x in (steps, np.arange(700, dtype=np.uint16), np.array([-5, 1 << 60, 0]), np.zeros(0, np.int64)):
        data = b"ab" + join_module.by_place(x) + b"c"
        assert np.array_equal(join_module.from_places(data, x.dtype, len(x), 2), x)
    assert np.array_equal(np.cumsum(steps, dtype=np.uint32), low)
    packed = lambda data: len(join_module.zstandard.ZstdCompressor(level=1).compress(data))
    assert packed(join_module.by_place(steps)) < 0.8 * packed(low.tobytes())


@pytest.mark.parametrize("scheme", [Banded(), Prefix(), Prefix(banded=True)])
def test_unlike_sets_that_meet_become_no_candidates(spark, monkeypatch, scheme):
    """All sets share their prefixes, so nearly every pair meets; only those that sketches leave become rows, in pieces
    of any size and with hot signatures dealt to blocks, and none that qualifies is lost."""
    rng = random.Random(5)
    made = [sorted(rng.sample(range(100), 12)) for _ in range(150)]
    made += [sorted({*x[:-1], 200 + i}) for i, x in enumerate(made[:40])]
    sets = S.from_arrays(spark.createDataFrame(list(enumerate(made)), "id long, elems array<long>"), "id", "elems").persist()
    pred = P.Jaccard("0.8")
    want = rows(brute_force(sets, sets, pred))
    sig = scheme.prepare(pred, sets).signatures(sets)
    plain = sorted(map(tuple, candidates(sig, sig, pred, True).collect()))
    for hot, pieces in ((5_000, 1 << 19), (6, 30)):
        monkeypatch.setattr(join_module, "MET_TOGETHER", pieces)
        found = candidates(sig, sig, pred, True, hot=hot, near=(pred, join_module.Parities.fit(sets)))
        assert "FlatMapGroupsInArrow" in found._jdf.queryExecution().sparkPlan().toString()
        assert {r[:2] for r in want} <= {tuple(r)[:2] for r in found.collect()} and len(want) >= 40
        assert found.count() <= 2 * len(want)
        assert sorted(map(tuple, candidates(sig, sig, pred, True, hot=hot).collect())) == plain
    assert rows(set_similarity_self_join(sets, pred, scheme)) == want


@pytest.mark.parametrize("at_hand", [2_000_000, 0])
@pytest.mark.parametrize("weighed", [False, True])
def test_sets_are_packed_for_the_places_that_need_them(spark, monkeypatch, at_hand, weighed):
    """Every needed set comes to each of its places whole, with elements of any sign and one's own weights; others not."""
    monkeypatch.setattr(join_module, "NEEDS_AT_HAND", at_hand)
    monkeypatch.setattr(join_module, "PACKED_ELEMENTS", 200)
    rng = random.Random(9)
    made = {i: sorted(rng.sample([-(1 << 63), (1 << 63) - 1, *range(-20, 20)], rng.randint(0, 15))) for i in range(60)}
    weights = {i: [rng.randint(1, 5) for _ in e] for i, e in made.items()}
    sets = spark.createDataFrame([(i, e, weights[i]) for i, e in made.items()], "id long, elems array<bigint>, w array<bigint>")
    sets = sets if weighed else sets.drop("w")
    needs = [(spot, i) for i in range(0, 60, 2) for spot in rng.sample(range(5), rng.randint(0, 3))]
    monkeypatch.setattr(join_module, "USUAL", 20)
    packed, usual = join_module.packed_sets(sets, spark.createDataFrame(needs, "spot long, id long"))
    got = []
    for spot, part in packed.toPandas().groupby("spot"):
        ids, sizes, elems, w = join_module.unpacked_sets(part, weighed, usual)
        cuts = np.cumsum(sizes)[:-1]
        lists = zip(ids.tolist(), np.split(elems, cuts), np.split(w, cuts) if weighed else [None] * len(ids))
        got += [(spot, i, e.tolist(), v.tolist() if weighed else None) for i, e, v in lists]
    assert sorted(map(str, got)) == sorted(str((spot, i, made[i], weights[i] if weighed else None)) for spot, i in needs)


def test_weighted_prefixes_that_meet_become_few_candidates(spark):
    """Weighted sketches keep every pair that qualifies, also when sums are rounded to units, and leave out nearly all others."""
    rng = random.Random(8)
    heavy = [rng.randint(1_000, 90_000) for _ in range(40)]
    made = [[(heavy[e], e) for e in rng.sample(range(40), 12)] for _ in range(120)]
    made += [[*x, (500, 100 + i)] for i, x in enumerate(made[:50])]
    made = [(i, sorted(x, key=lambda y: (-y[0], y[1])), sum(w for w, _ in x)) for i, x in enumerate(made)]
    sets = spark.createDataFrame(made, "id long, we array<struct<w:bigint,elem:bigint>>, wsize long").persist()
    pred = P.WeightedJaccard("0.75")
    weight = {i: {e: w for w, e in x} for i, x, _ in made}
    shared = lambda i, j: sum(w for e, w in weight[i].items() if e in weight[j])
    want = {(i, j) for i in weight for j in weight if i < j and 7 * shared(i, j) >= 3 * (made[i][2] + made[j][2])}
    sketch = weighted.WeightSums.fit(sets)
    rows_of = weighted._prefix_rows(sets, weighted.levels_of(sets, pred))
    met = weighted._pairs(rows_of, pred)
    few = weighted._pairs(rows_of, pred, (pred, sketch))
    assert sketch.unit > 1 and few.columns == ["id1", "id2", "w1", "w2"]
    ids = {tuple(r)[:2] for r in few.collect()}
    assert ids <= {tuple(r)[:2] for r in met.collect()} and len(ids) < met.count() // 5
    assert {tuple(r)[:2] for r in weighted.weighted_self_join(sets, pred, "prefix").collect()} == want <= ids and len(want) >= 40


@pytest.mark.parametrize("n", [1, 3])
def test_grams_are_made_where_the_strings_lie(spark, n):
    """Bags with as many common elements as common numbered grams, without a shuffle."""
    from collections import Counter

    words = ["", "a", "abcabcabc", "abcabc", "äöüäöü", "a\U0001f600b\U0001f600", "\U0001f600b\U0001f600", "zz" * 40, "z" * 79, "aabb", None]
    sets = strings.gram_sets(spark.createDataFrame(list(enumerate(words)), "id long, str string"), n)
    assert "Exchange" not in sets._jdf.queryExecution().executedPlan().toString()
    got = {r["id"]: r for r in sets.collect()}
    bags = [Counter((w or "")[i : i + n] for i in range(len(w or "") - n + 1)) for w in words]
    for i, a in enumerate(bags):
        assert got[i]["elems"] == sorted(set(got[i]["elems"])) and got[i]["len"] == sum(a.values())
        for j, b in enumerate(bags):
            assert len({*got[i]["elems"]} & {*got[j]["elems"]}) == sum((a & b).values())
