"""Sets from event windows, and joins of streaming sets by signature."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setsim.plans.predicates import Predicate

#: Late events are dropped after this.
WATERMARK = "1 hour"


def window_sets(events: DataFrame, kind: str = "tumbling", size: str = "1 day", slide: str | None = None, gap: str = "1 hour", key: str = "user_id", value: str = "event_type", time: str = "ts", watermark: str = WATERMARK) -> DataFrame:
    """Per key and window the set of values: key, start, n (events), elems. The same for batches and streams."""
    rows = events.withWatermark(time, watermark) if events.isStreaming else events
    window = {"tumbling": lambda: F.window(time, size), "sliding": lambda: F.window(time, size, slide or "12 hours"), "session": lambda: F.session_window(time, gap)}[kind]()
    grouped = rows.groupBy(F.col(key), window.alias("w")).agg(F.count("*").alias("n"), F.array_sort(F.collect_set(value)).alias("elems"))
    return grouped.select(F.col(key).alias("key"), F.col("w.start").alias("start"), "n", "elems")


def batch_sets(events: DataFrame, kind: str) -> DataFrame:
    """window_sets over a finished table, with plain columns: user_id, start (text), n, types (joined)."""
    gap = {"session": "6 hours"}.get(kind, "1 hour")
    sets = window_sets(events, kind, gap=gap)
    return sets.select(F.col("key").alias("user_id"), F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n", F.concat_ws(",", "elems").alias("types"))


def join_stored(stream: DataFrame, stored_sets: str, stored_signatures: str, pred: Predicate, scheme, out: str, checkpoint: str):
    """Each micro-batch of sets (id, elems, len) against all sets stored so far, and against itself.

    Pairs go to out, then the batch's sets and signatures are stored under its number, so that a batch that is run
    again after a failure overwrites what it wrote. scheme must be prepared: what both sides have to agree on (seed,
    bands, a frozen table of frequencies) stays the same for all batches.
    """
    from setsim.operators.join import PAIRS, candidates, verify_arrays

    def step(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch = batch.persist()
        mine = scheme.signatures(batch).persist()
        found = verify_arrays(candidates(mine, mine, pred, True), batch, batch, pred)
        try:
            old_sets, old = spark.read.parquet(stored_sets).where(F.col("batch") < number), spark.read.parquet(stored_signatures).where(F.col("batch") < number)
        except Exception as e:  # nothing is stored before the first batch
            if "PATH_NOT_FOUND" not in str(e):
                raise
        else:
            across = verify_arrays(candidates(old.drop("batch"), mine, pred, False), old_sets, batch, pred)
            swap = F.col("id1") > F.col("id2")
            found = found.unionByName(across.select(F.least("id1", "id2").alias("id1"), F.greatest("id1", "id2").alias("id2"), "isize", F.when(swap, F.col("len2")).otherwise(F.col("len1")).alias("len1"), F.when(swap, F.col("len1")).otherwise(F.col("len2")).alias("len2")))
        found.select(*PAIRS).write.mode("overwrite").parquet(f"{out}/batch={number}")
        batch.select("id", "elems", "len").write.mode("overwrite").parquet(f"{stored_sets}/batch={number}")
        mine.write.mode("overwrite").parquet(f"{stored_signatures}/batch={number}")
        mine.unpersist()
        batch.unpersist()

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint)


def stream_candidates(a: DataFrame, b: DataFrame, bound: str = "1 hour", time: str = "ts") -> DataFrame:
    """Signature rows (id, sig, time) of two streams that meet within a time bound: id1, id2, once each."""
    left = a.select(F.col("id").alias("id1"), F.col("sig").alias("sig1"), F.col(time).alias("t1")).withWatermark("t1", WATERMARK)
    right = b.select(F.col("id").alias("id2"), F.col("sig").alias("sig2"), F.col(time).alias("t2")).withWatermark("t2", WATERMARK)
    near = F.expr(f"t2 BETWEEN t1 - INTERVAL {bound} AND t1 + INTERVAL {bound}")
    met = left.join(right, (F.col("sig1") == F.col("sig2")) & near)
    # duplicates are kept apart by one event time
    return met.select("id1", "id2", "t1").dropDuplicatesWithinWatermark(["id1", "id2"]).select("id1", "id2")


def stateful_index(signatures: DataFrame, ttl_ms: int = 3_600_000) -> DataFrame:
    """Streaming rows (id, sig) -> candidate pairs (id1, id2) with all earlier ids of the signature.

    State is a signature's ids, dropped when it saw nothing new for ttl_ms. The pairs of one signature are exact; a
    pair that shares several signatures comes several times, so remove duplicates downstream.
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        known = list(state.get[0]) if state.exists else []
        pairs = []
        for part in parts:
            for x in part["id"].tolist():
                pairs += [(min(x, y), max(x, y)) for y in known if x != y]
                if x not in known:
                    known.append(x)
        state.update((known,))
        state.setTimeoutDuration(ttl_ms)
        yield pd.DataFrame(pairs, columns=["id1", "id2"]).astype("int64")

    return signatures.groupBy("sig").applyInPandasWithState(step, "id1 long, id2 long", "ids array<long>", "append", GroupStateTimeout.ProcessingTimeTimeout)


