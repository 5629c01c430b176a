"""Registered queries against their SQL in DuckDB, and what their measures must show."""

import math
import time

import duckdb
import pandas as pd
import pytest

from setsim import oracles, workloads
from setsim.llm import common
from setsim.operators import strings

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = [
    "jaccard_docs_080", "jaccard_docs_085_pf", "jaccard_docs_080_id", "jaccard_docs_plain_partition", "jaccard_docs_relational", "jaccard_lines_dup",
    "jaccard_part", "jaccard_orders", "hot_split", "hamming_docs", "hamming_emb", "overlap_join", "maxfraction_join", "cosine_join", "containment_join",
    "binary_contain", "wjaccard_docs_080", "wjaccard_docs_080_pf", "wjaccard_lines_080", "wjaccard_lines_085_pf", "wjaccard_copies", "whamming_lines", "copies_bag", "idf_weights", "edit_join_url", "edit_join_typos", "edit_bound_recall",
    "ngram_bags", "semantic_group_join", "band_table", "band_membership", "signature_count_table", "prefix_signatures", "f2_identity",
    "jaccard_docs_preset", "jaccard_docs_auto", "jaccard_docs_probe", "jaccard_docs_banded_id", "jaccard_lines_090", "jaccard_lines_085_pf", "hamming_docs_banded", "hamming_docs_32_bits", "hamming_vectors",
    "overlap_unit_weights", "wjaccard_lines_tuned", "woverlap_join", "edit_join_url_k1", "edit_join_url_k2_pf", "filter_precision_identity", "two_level_complete_check", "lsh_subset_check",
    "topk_neighbours", "dup_clusters", "dedup_survivors", "result_cube", "exact_vs_pf_diff", "sliding_sets", "session_sets", "page_text_tokens",
]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    con.sql("SET TimeZone = 'UTC'")
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def values(df, columns):
    return sorted(str([None if pd.isna(v) else v for v in row]) for row in df[columns].astype(object).itertuples(index=False))


def test_every_sql_has_a_query():
    assert set(oracles.oracle_sql()) <= set(workloads.queries())


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, sf, duck, name):
    got, want = workloads.queries()[name](spark, sf).toPandas(), duck.sql(oracles.oracle_sql()[name]).df()
    columns = sorted(want.columns)
    assert sorted(got.columns) == columns
    assert values(got, columns) == values(want, columns)


def test_growth_of_the_schemes(spark, sf):
    slope = {n: workloads.queries()[f"scaling_slope_{n}"](spark, sf).first()["slope"] for n in ("prefix", "two_level", "lsh")}
    assert slope["two_level"] < 1.2 and slope["lsh"] < 1.2 < slope["prefix"]


def test_recall_is_near_its_setting(spark, sf):
    for r in workloads.queries()["lsh_recall_sweep"](spark, sf.replace("sf0.001", "sf0.01")).collect():
        assert r["exact"] > 40 and r["recall"] >= r["setting"] - 0.04


def test_synthetic_sets_meet_only_if_they_are_near(spark, sf):
    """Strata as buckets: hashed ones let sets meet by empty buckets, in number with the square of the sets."""
    from setsim.operators import join
    from setsim.plans import predicates as P

    sets = workloads.synthetic(spark, sf.replace("sf0.001", "sf0.01")).persist()
    for gamma in ("0.8", "0.85", "0.9"):
        sig = workloads.by_strata(gamma).signatures(sets)
        met = join.candidates(sig, sig, P.Jaccard(gamma), True).count()
        hashed = workloads.set_similarity_self_join(sets, P.Jaccard(gamma), workloads.equal_size(gamma))
        found = workloads.set_similarity_self_join(sets, P.Jaccard(gamma), workloads.by_strata(gamma))
        assert sorted(found.collect()) == sorted(hashed.collect()) and 40 < found.count() <= met <= 2 * (sets.count() // 97)


def test_tuned_settings_grow_slower_than_fixed_ones(spark, sf):
    """A setting that is kept turns quadratic; the best one at each size costs less and grows slower."""
    rows = workloads.queries()["fixed_and_tuned_growth"](spark, sf.replace("sf0.001", "sf0.01")).orderBy("growth").collect()
    slope = lambda c: math.log10(rows[-1][c] / rows[-2][c])
    assert slope("f2_fixed") > 1.7 and slope("f2_tuned") < slope("f2_fixed") - 0.1
    assert all(r["f2_tuned"] <= r["f2_fixed"] for r in rows)


def test_tuned_bands_are_no_worse_than_the_preset(spark, sf):
    rows = workloads.queries()["tuned_bands"](spark, sf.replace("sf0.001", "sf0.01")).collect()
    assert rows and all(r["f2_tuned"] <= r["f2_preset"] for r in rows)
    assert sum(r["f2_tuned"] for r in rows) < 0.8 * sum(r["f2_preset"] for r in rows)


def test_thresholds_move_the_measures(spark, sf):
    """Intermediate size falls as the threshold rises, and minhash pays for a higher recall."""
    f2 = {(r["scheme"], r["gamma"]): r["f2"] for r in workloads.queries()["f2_thresholds"](spark, sf).collect()}
    for scheme in ("two_level", "lsh_95", "lsh_99"):
        assert f2[scheme, "0.8"] > f2[scheme, "0.9"] > f2[scheme, "0.95"]
    assert all(f2["lsh_99", g] > f2["lsh_95", g] for g in ("0.8", "0.85", "0.9", "0.95"))


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).columns == ["id1", "id2", "isize", "len1", "len2"]
    assert set(e.oracle_sql()) <= set(e.queries())


def test_gram_lengths(spark, sf):
    """On enough strings short grams suit the two-level scheme and longer ones prefixes; no length loses a result."""
    strs = workloads.urls(spark, sf.replace("sf0.001", "sf0.01")).persist()
    by = {(s, n): strings.edit_filter_report(strs, 1, n, s).first() for s in ("two_level", "prefix") for n in (1, 3)}
    assert len({r["results"] for r in by.values()}) == 1
    assert by["two_level", 1]["signatures"] < by["two_level", 3]["signatures"]
    assert by["two_level", 1]["f2"] < by["prefix", 1]["f2"] and by["prefix", 3]["f2"] < by["prefix", 1]["f2"]


def test_tables_of_bands_and_signatures_come_from_given_tables(spark, sf):
    from setsim import workloads

    n = spark.read.parquet(f"{sf}/part.parquet").count()
    assert sorted((r["n1"], r["sigs"]) for r in workloads.signature_count_table(spark, sf).collect()) == [(3, 30 * n), (4, 22 * n), (6, 16 * n), (9, 13 * n)]
    top = workloads.order_parts(spark, sf).agg({"len": "max"}).first()[0]
    bands = [(r["l"], r["r"]) for r in workloads.band_table(spark, sf).collect()]
    assert any(low <= top <= high for low, high in bands) and sum(low > top for low, _ in bands) <= 1


def test_lines_are_stored_and_leave_no_shuffle_of_texts(spark, sf):
    disk = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()

    def shuffled():
        blocks = disk.getAllBlocks()
        return {name for name in (blocks.apply(i).name() for i in range(blocks.size())) if name.startswith("shuffle_")}

    before, setting = shuffled(), spark.conf.get(common.CLEANUP, None)
    sets = workloads.stored_lines(spark, sf)
    for _ in range(50):
        if not shuffled() - before:
            break
        time.sleep(0.2)
    assert not shuffled() - before and spark.conf.get(common.CLEANUP, None) == setting
    assert "lines-" in sets.inputFiles()[0]
    rows = lambda df: sorted((r["id"], r["elems"], r["len"]) for r in df.collect())
    assert rows(sets) == rows(workloads.lines(spark, sf))
