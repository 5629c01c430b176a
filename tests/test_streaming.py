"""Streams replayed in small batches against the batch answer."""

import datetime as dt
import time

import pytest
from pyspark.sql import functions as F

from setsim.operators.join import set_similarity_self_join
from setsim.operators.schemes import Banded
from setsim.plans.predicates import Jaccard
from setsim.sources import sets as S
from setsim.streaming import windows
from tests.test_joins import collection

START = dt.datetime(2024, 1, 1)


def write_files(spark, rows, schema, folder, parts=3):
    for i in range(parts):
        spark.createDataFrame(rows[i::parts], schema).coalesce(1).write.mode("append").parquet(str(folder))


def files(spark, folder, schema):
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(folder))


def drain(query):
    try:
        query.processAllAvailable()
    finally:
        query.stop()


@pytest.mark.parametrize("kind", ["tumbling", "sliding"])
def test_windows_of_a_stream(spark, tmp_path, kind):
    schema = "ts timestamp, user_id long, event_type string"
    rows = [(START + dt.timedelta(minutes=7 * i), i % 5, "abc"[i % 3]) for i in range(300)]
    write_files(spark, rows, schema, tmp_path / "in")
    stream = windows.window_sets(files(spark, tmp_path / "in", schema), kind, watermark="3 days")
    query = stream.writeStream.outputMode("complete").format("memory").queryName(f"w_{kind}").option("checkpointLocation", str(tmp_path / "c")).start()
    drain(query)
    got = sorted(map(str, spark.table(f"w_{kind}").collect()))
    want = sorted(map(str, windows.window_sets(spark.createDataFrame(rows, schema), kind).collect()))
    assert got == want


def test_late_events_are_dropped(spark, tmp_path):
    schema = "ts timestamp, user_id long, event_type string"
    for i, rows in enumerate(([(START, 1, "a")], [(START + dt.timedelta(days=9), 1, "b")], [(START, 1, "late")])):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(str(tmp_path / "in" / f"x={i}"))
        stream = windows.window_sets(files(spark, tmp_path / "in", schema + ", x int").drop("x"), watermark="1 hour")
        query = stream.writeStream.outputMode("append").format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "c")).start()
        drain(query)
    out = spark.read.parquet(str(tmp_path / "out")).collect()
    assert [(r["key"], r["elems"]) for r in out] == [(1, ["a"])]


def test_micro_batches_find_all_pairs(spark, tmp_path):
    schema = "id long, elems array<long>, len long"
    rows = [(i, e, len(e)) for i, e in collection(4, 90) if e]
    write_files(spark, rows, schema, tmp_path / "in")
    sets = spark.createDataFrame(rows, schema)
    pred = Jaccard("0.75")
    scheme = Banded().prepare(pred, sets)
    paths = [str(tmp_path / x) for x in ("sets", "sigs", "pairs", "check")]
    writer = windows.join_stored(files(spark, tmp_path / "in", schema), paths[0], paths[1], pred, scheme, paths[2], paths[3])
    drain(writer.start())
    found = spark.read.parquet(paths[2]).select("id1", "id2", "isize", "len1", "len2")
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, set_similarity_self_join(sets, pred).collect()))


def test_two_streams_and_state(spark, tmp_path):
    schema = "id long, sig long, ts timestamp"
    rows = [(i, s, START + dt.timedelta(minutes=i)) for i in range(12) for s in (i % 3, 100 + i % 4)]
    write_files(spark, rows, schema, tmp_path / "in", 2)
    a, b = (files(spark, tmp_path / "in", schema) for _ in range(2))
    met = windows.stream_candidates(a, b, "1 hour")
    query = met.writeStream.outputMode("append").format("memory").queryName("met").option("checkpointLocation", str(tmp_path / "c1")).start()
    drain(query)
    want = {(i, j) for i in range(12) for j in range(12) if i % 3 == j % 3 or i % 4 == j % 4}
    assert {tuple(r) for r in spark.table("met").collect()} == want
    index = windows.stateful_index(files(spark, tmp_path / "in", schema).select("id", "sig"))
    query = index.writeStream.outputMode("append").format("memory").queryName("idx").option("checkpointLocation", str(tmp_path / "c2")).start()
    wanted = {(i, j) for i, j in want if i < j}
    # timeouts by the clock keep empty batches coming for ever, so the test waits for the rows themselves
    until = time.time() + 60
    while {tuple(r) for r in spark.table("idx").select("id1", "id2").collect()} != wanted and time.time() < until:
        time.sleep(0.5)
    query.stop()
    assert {tuple(r) for r in spark.table("idx").select("id1", "id2").collect()} == wanted


def test_session_windows(spark):
    rows = [(START + dt.timedelta(minutes=m), 1, t) for m, t in ((0, "a"), (10, "b"), (200, "c"))]
    df = spark.createDataFrame(rows, "ts timestamp, user_id long, event_type string")
    got = windows.window_sets(df, "session", gap="30 minutes").orderBy("start").collect()
    assert [(r["n"], r["elems"]) for r in got] == [(2, ["a", "b"]), (1, ["c"])]
    assert S.from_groups(df, "user_id", "event_type").select(F.size("elems")).first()[0] == 3
