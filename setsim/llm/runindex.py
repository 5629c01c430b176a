"""Substring deduplication with a sharded, run-length Burrows-Wheeler index.

A string of WINDOW bytes is removed wherever it also starts in a document with a smaller id. The anchor exchange
(exchange.py) leaves the places that can matter: anchors (24-byte strings) that several documents hold. Around each,
the 26 bytes to the left and to the right hold every window that chose it. A shard, that is a range of anchor hashes,
gets the distinct contexts of every lane and builds the transform of their text, in which an anchor is one symbol:

- level t holds the suffixes that start t bytes left of an anchor, in suffix order; its transform is the byte before
  each. It is kept as runs of equal bytes: their heads, where they begin, and where the LF mapping sends them, so that
  the next level's order is the runs' order, block by block;
- a run ends where a suffix interval of length 50 ends, and keeps the smallest document id in it as its sample, so the
  samples of an interval's runs say in which document its window starts first;
- every context streams through the index: from its row it steps along LF, and at each level the run it is in tells
  whether its matching statistic against smaller documents, cut off at 50, is full. These long matches go back to the
  lane as 27 bits, where the covered bytes are removed.

A document meets each shard only with what recurs in it, so the index of the corpus is never in one place. An anchor in
so many lanes that its contexts must not meet in one shard (a separator line of all documents) is left to the hashes
of its windows instead, which spread over all buckets (confirm in exchange.py).
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession

from setsim.llm import exchange as ex
from setsim.llm.common import plain_id, table

WINDOW = 50
ANCHOR = 24
SIDE = WINDOW - ANCHOR
RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<struct<start:long,end:long>>"
NEVER = np.iinfo(np.int64).max


def lane_bytes(docs: pd.DataFrame) -> tuple[ex.Symbols, bytes]:
    docs = docs.sort_values("doc_id", kind="stable")
    raw = [t.encode("utf-8", "replace") if isinstance(t, str) else b"" for t in docs["text"]]
    edges = np.concatenate([[0], np.cumsum([len(r) for r in raw])]).astype(np.int64)
    whole = b"".join(raw)
    return ex.Symbols(docs["doc_id"].to_numpy(np.int64), edges, np.frombuffer(whole, np.uint8)), whole


class Contexts:
    """Distinct contexts of a lane's recurring anchors, sorted by anchor; which context each occurrence has."""

    def __init__(self, lane: ex.Symbols, a: ex.Anchors, again: np.ndarray):
        keep = again[a.which]
        self.at, owner = a.at[keep], a.owner[keep]
        self.ids = lane.ids[owner]
        start, end = lane.edges[owner], lane.edges[owner + 1]
        left = np.minimum(SIDE, self.at - start).astype(np.uint8)
        right = np.minimum(SIDE, end - self.at - ANCHOR).astype(np.uint8)
        i = np.arange(SIDE)
        rows = np.zeros((len(self.at), 2 * SIDE + 2), np.uint8)
        if len(self.at):
            top = len(lane.values) - 1
            take = lambda at, ok: np.where(ok, lane.values[np.clip(at, 0, top)], 0)
            # left context nearest byte first, so that prefixes of both sides are what a window covers
            rows[:, :SIDE] = take(self.at[:, None] - 1 - i, i < left[:, None])
            rows[:, SIDE : 2 * SIDE] = take(self.at[:, None] + ANCHOR + i, i < right[:, None])
        rows[:, -2], rows[:, -1] = left, right
        anchor = a.hashes[a.which[keep]]
        padded = np.zeros((len(rows), 56), np.uint8)
        padded[:, : rows.shape[1]] = rows
        digest = anchor.copy()
        for word in padded.view(np.uint64).T:
            digest = ex.mix(digest * np.uint64(0x9E3779B97F4A7C15) + word)
        order = np.lexsort((self.ids, digest, anchor))
        fresh = np.ones(len(order), bool)
        fresh[1:] = (digest[order][1:] != digest[order][:-1]) | (anchor[order][1:] != anchor[order][:-1])
        self.which = np.empty(len(order), np.int64)
        self.which[order] = np.cumsum(fresh) - 1
        first = order[fresh]
        self.anchor, self.rows, self.first = anchor[first], rows[first], self.ids[first]

    def rows_by_bucket(self, bits: int) -> list[tuple[int, int, bytes]]:
        return [(bucket, b - a, ex.pack(self.anchor[a:b], self.first[a:b], self.rows[a:b])) for bucket, a, b in ex.bucket_slices(self.anchor, bits)]


@dataclass
class Level:
    """Runs of one level's transform: first rows, bytes, first rows on the next level, and the smallest document of the
    window whose interval a run lies in (NEVER where the window leaves its document)."""

    starts: np.ndarray
    heads: np.ndarray
    next: np.ndarray
    first: np.ndarray

    def run_of(self, rows: int) -> np.ndarray:
        return np.repeat(np.arange(len(self.starts)), np.diff(np.append(self.starts, rows)))


class RunIndex:
    """The run-length transform of contexts, level by level. A row of level 0 is a distinct context."""

    def __init__(self, anchor: np.ndarray, rows: np.ndarray, ids: np.ndarray):
        left, right, valid = rows[:, :SIDE], rows[:, SIDE : 2 * SIDE], rows[:, -2:]
        wide = np.zeros((len(rows), 64), np.uint8)
        wide[:, :SIDE], wide[:, 32 : 32 + SIDE], wide[:, 58:60] = right, left, valid
        words = wide.view(">u8")
        order = np.lexsort((ids, *words.T[::-1], anchor))
        wide, anchor_sorted = wide[order], anchor[order]
        fresh = np.ones(len(order), bool)
        fresh[1:] = (anchor_sorted[1:] != anchor_sorted[:-1]) | (wide[1:] != wide[:-1]).any(axis=1)
        self.row_of = np.empty(len(order), np.int64)
        self.row_of[order] = np.cumsum(fresh) - 1
        heads = order[fresh]
        self.rows = len(heads)
        self._parts = (anchor[heads], left[heads], right[heads], valid[heads], ids[heads])

    def levels(self) -> Iterator[Level]:
        """One level after the other; none is kept."""
        anchor, left, right, valid, ids = self._parts
        n = self.rows
        row = np.arange(n)  # context of each row of the level
        apart = np.ones(n, bool)  # the anchor and the bytes left of it differ from the row before
        apart[1:] = anchor[1:] != anchor[:-1]
        differ = right[1:] != right[:-1]
        shared = np.where(differ.any(axis=1), differ.argmax(axis=1), SIDE)
        shared[apart[1:]] = -1
        for t in range(SIDE + 1):
            width = SIDE - t
            # which right context of that width, by rank
            kind = np.cumsum(np.concatenate([[True], shared < width])) - 1
            whole = (valid[row, 0] >= t) & (valid[row, 1] >= width)
            interval = apart.copy()
            interval[1:] |= kind[row][1:] != kind[row][:-1]
            interval[1:] |= whole[1:] != whole[:-1]
            byte = np.where(valid[row, 0] > t, left[row, min(t, SIDE - 1)].astype(np.uint16), np.uint16(256)) if t < SIDE else np.zeros(n, np.uint16)
            run = interval.copy()
            run[1:] |= byte[1:] != byte[:-1]
            starts = np.flatnonzero(run)
            sample = np.minimum.reduceat(np.where(whole, ids[row], NEVER), starts)
            own = np.flatnonzero(interval[starts])
            first = np.repeat(np.minimum.reduceat(sample, own), np.diff(np.append(own, len(starts))))
            heads, sizes = byte[starts], np.diff(np.append(starts, n))
            order = np.argsort(heads, kind="stable")
            ends = np.cumsum(sizes[order])
            following = np.empty(len(starts), np.int64)
            following[order] = ends - sizes[order]
            yield Level(starts, heads, following, first)
            if t < SIDE:
                # the blocks of the runs in the order of the next level
                moved = np.repeat(starts[order] - following[order], sizes[order]) + np.arange(n)
                klass = np.cumsum(apart)[moved]
                byte = byte[moved]
                apart = np.ones(n, bool)
                apart[1:] = (klass[1:] != klass[:-1]) | (byte[1:] != byte[:-1])
                row = row[moved]

    def long_matches(self, ids: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """(t, for every context given whether its window t bytes left of the anchor starts in a document before its
        own one in ids) along LF from level 0: the matching statistics, cut off at the window. Equal contexts walk as
        one row."""
        at = np.arange(self.rows)
        for t, level in enumerate(self.levels()):
            run = level.run_of(self.rows)[at]
            yield t, level.first[run][self.row_of] < ids
            at = level.next[run] + (at - level.starts[run])


def answer_contexts(part: pd.DataFrame) -> pd.DataFrame:
    """Per context of a lane: bit t is set if its window with t bytes to the left starts in an earlier document."""
    anchors, ids, rows, flags = [], [], [], []
    for n, data in zip(part["size"], part["payload"]):
        flag, body = ex.split_flags(data)
        flags.append(flag)
        raw = ex.unpack(body)
        anchors.append(np.frombuffer(raw, np.uint64, n))
        ids.append(np.frombuffer(raw, np.int64, n, 8 * n))
        rows.append(np.frombuffer(raw, np.uint8, offset=16 * n).reshape(n, 2 * SIDE + 2))
    own = np.concatenate(ids)
    index = RunIndex(np.concatenate(anchors), np.concatenate(rows), own)
    bits = np.zeros(len(own), np.uint32)
    for t, hit in index.long_matches(own):
        bits |= hit.astype(np.uint32) << np.uint32(t)
    cuts = np.cumsum(part["size"].to_numpy())[:-1]
    packed = [ex.with_flags(f, ex.pack(x)) for f, x in zip(flags, np.split(bits, cuts))]
    return pd.DataFrame({"lane": part["lane"].to_numpy(), "bucket": part["bucket"].to_numpy(), "payload": packed})


def covered(lane: ex.Symbols, c: Contexts, claims: ex.WindowClaims, answers: dict[int, bytes], bits: int) -> np.ndarray:
    """Bytes of the lane that a recurring window covers."""
    verdict = np.zeros(len(c.anchor), np.uint32)
    for bucket, a, b in ex.bucket_slices(c.anchor, bits):
        verdict[a:b] = np.frombuffer(ex.unpack(answers[bucket]), np.uint32)
    mine = verdict[c.which]
    # a context that a smaller document of this lane has too recurs with all its windows
    mine[c.ids > c.first[c.which]] = np.uint32((1 << (SIDE + 1)) - 1)
    left, right = c.rows[c.which, -2], c.rows[c.which, -1]
    depth = np.zeros(len(lane.values) + 1, np.int32)
    for t in range(SIDE + 1):
        ok = ((mine >> np.uint32(t)) & 1).astype(bool) & (left >= t) & (right >= SIDE - t)
        np.add.at(depth, c.at[ok] - t, 1)
        np.subtract.at(depth, c.at[ok] - t + WINDOW, 1)
    gone = claims.earlier(answers, bits, 1 << bits)[claims.which] | (claims.ids > claims.first[claims.which])
    np.add.at(depth, claims.starts[gone], 1)
    np.subtract.at(depth, claims.starts[gone] + WINDOW, 1)
    return np.cumsum(depth[:-1]) > 0


def remove_repeats(docs: DataFrame) -> DataFrame:
    """Per document: n_bytes, n_removed, n_spans, kept_sha256 and the removed spans (byte offsets).

    Null text is empty; rows with a null id are one document after all others; texts shorter than a window lose
    nothing; rows with one doc_id never remove each other's bytes; other columns of docs are ignored; an empty table
    gives no row. Matches never cross documents.
    """
    total = ex.text_bytes(docs)
    plan = ex.layout(total, total * 2 / (SIDE + 2))
    bits = plan.bits

    def seen(part: pd.DataFrame, flags: dict[int, bytes]) -> tuple[ex.Symbols, bytes, Contexts, ex.WindowClaims]:
        lane, whole = lane_bytes(part)
        a = ex.find_anchors(lane, WINDOW, ANCHOR)
        again, hot = ex.recurring(a, flags, bits)
        return lane, whole, Contexts(lane, a, again & ~hot), ex.WindowClaims(lane, a.windows(again & hot), WINDOW)

    def first(part: pd.DataFrame) -> pd.DataFrame:
        return ex.send_anchors(ex.find_anchors(lane_bytes(part)[0], WINDOW, ANCHOR), int(part["lane"].iloc[0]), bits)

    def second(part: pd.DataFrame, answers: pd.DataFrame) -> pd.DataFrame:
        flags = dict(zip(answers["bucket"], answers["payload"]))
        _, _, contexts, claims = seen(part, flags)
        return ex.evidence(contexts.rows_by_bucket(bits) + claims.rows(bits, 1 << bits), int(part["lane"].iloc[0]), flags)

    def answer(part: pd.DataFrame) -> pd.DataFrame:
        return (answer_contexts if part["bucket"].iloc[0] < 1 << bits else ex.confirm)(part)

    def last(part: pd.DataFrame, answers: pd.DataFrame) -> pd.DataFrame:
        flags, by_bucket = ex.verdicts(answers)
        lane, whole, contexts, claims = seen(part, flags)
        gone = covered(lane, contexts, claims, by_bucket, bits)
        out = []
        for i, doc_id in enumerate(lane.ids.tolist()):
            a0, b0 = int(lane.edges[i]), int(lane.edges[i + 1])
            g = gone[a0:b0]
            if not g.any():
                out.append((doc_id, b0 - a0, 0, 0, hashlib.sha256(whole[a0:b0]).hexdigest(), []))
                continue
            flips = np.flatnonzero(np.diff(np.concatenate([[False], g, [False]]).astype(np.int8))).reshape(-1, 2)
            kept = lane.values[a0:b0][~g].tobytes()
            spans = [{"start": s, "end": e} for s, e in flips.tolist()]
            out.append((doc_id, b0 - a0, int(g.sum()), len(flips), hashlib.sha256(kept).hexdigest(), spans))
        return pd.DataFrame(out, columns=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans"])

    found = ex.two_rounds(ex.deal(docs, plan.lanes), first, second, answer, last, RESULT)
    return found.withColumn("doc_id", plain_id("doc_id"))


def op1_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents", "doc_id", "text")).drop("spans")


#: The same rows in SQL: every window of every document by its digest; hex digits stand for bytes, pieces keep substr short.
OP1_SQL = r"""
WITH d AS (
  SELECT doc_id, hex(coalesce(text, '')) AS h FROM documents
), p AS (
  SELECT doc_id, c, substr(h, 2000 * c + 1, 2098) AS part FROM (SELECT doc_id, h, unnest(range(length(h) // 2000 + 1)) AS c FROM d)
), w AS (
  SELECT doc_id, 1000 * c + i AS i, md5_number(substr(part, 2 * i + 1, 100)) AS key
  FROM (SELECT doc_id, c, part, unnest(range(least(1000, (length(part) - 98) // 2))) AS i FROM p WHERE length(part) >= 100)
), hit AS (
  SELECT doc_id, i FROM (SELECT doc_id, i, min(doc_id) OVER (PARTITION BY key) AS first_id FROM w) WHERE first_id < doc_id
), run AS (
  SELECT doc_id, i, sum(fresh) OVER (PARTITION BY doc_id ORDER BY i ROWS UNBOUNDED PRECEDING) AS run
  FROM (SELECT doc_id, i, CASE WHEN i <= lag(i) OVER (PARTITION BY doc_id ORDER BY i) + 50 THEN 0 ELSE 1 END AS fresh FROM hit)
), span AS (
  SELECT doc_id, min(i) AS a, max(i) + 50 AS b FROM run GROUP BY doc_id, run
), cut AS (
  SELECT doc_id, coalesce(lag(b) OVER o, 0) AS a, s.a AS b FROM span s WINDOW o AS (PARTITION BY doc_id ORDER BY s.a)
  UNION ALL
  SELECT d.doc_id, coalesce(max(b), 0), any_value(length(h) // 2) FROM d LEFT JOIN span ON span.doc_id = d.doc_id GROUP BY d.doc_id
), kept AS (
  SELECT d.doc_id, string_agg(substr(h, 2 * a + 1, 2 * (b - a)), '' ORDER BY a) AS k FROM cut JOIN d ON d.doc_id = cut.doc_id GROUP BY d.doc_id
), n AS (
  SELECT doc_id, sum(b - a) AS removed, count(*) AS spans FROM span GROUP BY doc_id
)
SELECT d.doc_id, CAST(length(h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(removed, 0) AS BIGINT) AS n_removed,
       CAST(coalesce(spans, 0) AS BIGINT) AS n_spans, sha256(unhex(k)) AS kept_sha256
FROM d JOIN kept ON kept.doc_id = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id
"""
