"""SimHash near-duplicates through a Gray-order hierarchical index.

Distinct fingerprints are cut into four 16-bit blocks; two that differ in at most two bits agree on two blocks at
least, so each goes to six shards, keyed by a pair of blocks. In a shard the fingerprints, with the agreed blocks in
front, are sorted by the rank of their bits read as a Gray code, in which neighbours tend to share bits. Runs of
sixteen become nodes, level by level. A node keeps the bits that all below it share, less those its parent keeps, so
a bit position is compared once on each way down. A search goes down all ways at once, adds up the differences, and
drops a group as soon as the sum is over the threshold. Shards hand on a spanning forest of their links, never all
pairs, and the forests meet in the distributed component search.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setsim.llm.common import broadcast_if_small, drop_staged, known_id, lean, pieces, plain_id, stage, staged, table
from setsim.llm.components import components

SHINGLE = 3
SEED = 42
DISTANCE = 2
FANOUT = 16
#: Fingerprints of a shard, about; queries searched together.
SHARD_ROWS = 20_000
QUERIES = 2048
#: Shingles whose bits are unpacked together.
UNPACK = 1 << 15

_LOWER = bytes(range(256)).lower()


def shingle_hashes(text: str | None, shingle: int = SHINGLE) -> np.ndarray:
    """Hashes of all shingles of a whole text in order, repeats included; a shorter text is one shingle, no word none."""
    words = (text or "").encode("utf-8", "replace").translate(_LOWER).split()
    if not words:
        return np.zeros(0, np.uint64)
    h, line = xxhash.xxh64_intdigest, b" ".join(words)
    if len(words) <= shingle:
        return np.array([h(line, SEED)], np.uint64)
    n = len(words) - shingle + 1
    ends = np.cumsum([len(w) + 1 for w in words])
    starts = np.concatenate([[0], ends[: n - 1]]).tolist()
    return np.fromiter((h(line[a:b], SEED) for a, b in zip(starts, (ends[shingle - 1 :] - 1).tolist())), np.uint64, n)


def fingerprint(hashes: np.ndarray) -> int:
    """64-bit fingerprint of a text's shingle hashes: a bit is set if over half of them have it; 0 for none."""
    ones = np.zeros(64, np.int64)
    for i in range(0, len(hashes), UNPACK):
        part = np.ascontiguousarray(hashes[i : i + UNPACK]).view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(ones * 2 > len(hashes), bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, fp (as a signed long). Null and wordless texts have fingerprint 0; repeated rows repeat."""
    schema = pa.schema([("doc_id", pa.int64()), ("fp", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            fps = np.array([fingerprint(shingle_hashes(t, shingle)) for t in batch.column(1).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps)], schema=schema)

    return docs.select(known_id("doc_id"), F.col("text").cast("string")).mapInArrow(lean(run), "doc_id long, fp long")


def gray_rank(x: np.ndarray) -> np.ndarray:
    x = x.copy()
    for s in (1, 2, 4, 8, 16, 32):
        x ^= x >> np.uint64(s)
    return x


class GrayTree:
    """Levels from the roots down to the fingerprints: own mask, pattern under it; children of node i are 16 i .. ."""

    def __init__(self, keys: np.ndarray):
        masks, patterns = [np.full(len(keys), ~np.uint64(0))], [keys]
        while len(keys) > FANOUT:
            at = np.arange(0, len(keys), FANOUT)
            differ = np.bitwise_or.reduceat(keys ^ np.repeat(keys[at], np.diff(np.append(at, len(keys)))), at)
            common = np.bitwise_and.reduceat(masks[-1], at) & ~differ
            keys = keys[at]
            masks.append(common)
            patterns.append(keys)
        self.patterns = patterns[::-1]
        full = masks[::-1]
        # what a parent keeps is not kept again below it
        self.masks = [full[0]] + [m & ~np.repeat(up, FANOUT)[: len(m)] for up, m in zip(full, full[1:])]

    def pairs(self, queries: np.ndarray, first: int, limit: int, strict: np.uint64) -> tuple[np.ndarray, np.ndarray]:
        """(query, fingerprint) positions with at most limit differing bits, none under strict, the later one second."""
        top = len(self.patterns[0])
        q = np.repeat(np.arange(len(queries)), top)
        node = np.tile(np.arange(top), len(queries))
        sums = np.zeros(len(q), np.int64)
        for level, (mask, pattern) in enumerate(zip(self.masks, self.patterns)):
            if level:
                width = len(pattern)
                q, sums = np.repeat(q, FANOUT), np.repeat(sums, FANOUT)
                node = (node[:, None] * FANOUT + np.arange(FANOUT)).ravel()
                ok = node < width
                q, node, sums = q[ok], node[ok], sums[ok]
            # the last fingerprint below a node must come after the query
            span = FANOUT ** (len(self.patterns) - 1 - level)
            diff = (queries[q] ^ pattern[node]) & mask[node]
            sums = sums + np.bitwise_count(diff)
            ok = (sums <= limit) & ((diff & strict) == 0) & ((node + 1) * span - 1 > q + first)
            q, node, sums = q[ok], node[ok], sums[ok]
        return q + first, node


def hook(label: np.ndarray, u: np.ndarray, v: np.ndarray) -> None:
    """Join the classes of u[i] and v[i] in place; a label is the smallest position of its class."""
    while len(u):
        a, b = label[u], label[v]
        ok = a != b
        u, v, a, b = u[ok], v[ok], a[ok], b[ok]
        np.minimum.at(label, np.maximum(a, b), np.minimum(a, b))
        while True:
            up = label[label]
            if np.array_equal(up, label):
                break
            label[:] = up


def forest(keys: np.ndarray, strict: np.uint64, limit: int) -> np.ndarray:
    """Label of every key: the smallest position linked to it within the threshold."""
    order = np.argsort(gray_rank(keys), kind="stable")
    tree = GrayTree(keys[order])
    label = np.arange(len(keys))
    for i in range(0, len(keys), QUERIES):
        u, v = tree.pairs(tree.patterns[-1][i : i + QUERIES], i, limit, strict)
        hook(label, u, v)
    out = np.empty_like(label)
    out[order] = order[label]
    return out


def _front(keys: np.ndarray, blocks: tuple[int, int]) -> np.ndarray:
    """The two blocks (0: lowest 16 bits) moved to the top, the others below them."""
    out = np.zeros_like(keys)
    for b in (*blocks, *(x for x in range(4) if x not in blocks)):
        out = (out << np.uint64(16)) | ((keys >> np.uint64(16 * b)) & np.uint64(0xFFFF))
    return out


PAIRS = list(combinations(range(4), 2))


def links(distinct: DataFrame, rows: int) -> DataFrame:
    """Spanning links (a, b: ids) of fingerprints within two bits. distinct: fp, id, one row per fingerprint."""
    shards = max(8, -(-rows // SHARD_ROWS))
    keyed = [
        F.struct(
            F.lit(k).alias("blocks"),
            F.pmod(F.xxhash64(*(F.shiftrightunsigned("fp", 16 * b).bitwiseAND(0xFFFF) for b in pair)), F.lit(shards)).alias("shard"),
        )
        for k, pair in enumerate(PAIRS)
    ]
    spread = distinct.select("fp", "id", F.explode(F.array(*keyed)).alias("k")).select("fp", "id", "k.*")
    strict = np.uint64(0xFFFFFFFF00000000)

    def search(part: pd.DataFrame) -> pd.DataFrame:
        fps, ids = part["fp"].to_numpy(np.int64).view(np.uint64), part["id"].to_numpy(np.int64)
        label = forest(_front(fps, PAIRS[int(part["blocks"].iloc[0])]), strict, DISTANCE)
        moved = label != np.arange(len(label))
        return pd.DataFrame({"a": ids[moved], "b": ids[label[moved]]})

    return spread.groupBy("blocks", "shard").applyInPandas(search, "a long, b long")


def classes(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id: smallest doc_id reachable over links of at most two bits.

    Any further columns of docs are ignored. Wordless texts share fingerprint 0 and link like any other; equal texts
    have equal fingerprints and so one class. A null id counts as larger than all others. An empty table gives an empty result.
    """
    fps = stage(fingerprints(docs), "simhash-fingerprints")
    distinct = stage(fps.groupBy("fp").agg(F.min("doc_id").alias("id")), "simhash-distinct")
    roots = components(links(distinct, distinct.count()))
    by_fp = distinct.join(roots.withColumnRenamed("node", "id"), "id", "left").select(
        "fp", F.coalesce("root", "id").alias("component_id")
    )
    return fps.join(by_fp, "fp").select(
        plain_id("doc_id").alias("doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), plain_id("component_id").alias("component_id")
    )


def keep_first(docs: DataFrame) -> DataFrame:
    """The rows of docs whose document is the smallest of its class, all columns. Rows with one doc_id stay together,
    rows without one stay."""
    mark = staged()
    found = classes(docs)
    lost = stage(found.where("doc_id <> component_id").select(F.col("doc_id").alias("lost_id")).distinct(), "simhash-lost")
    drop_staged(docs.sparkSession, mark, lost)
    small = broadcast_if_small(lost, lost.count(), 8)
    return docs.join(small, docs["doc_id"] == small["lost_id"], "left_anti")


def op3_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(table(spark, sf_dir, "documents", "doc_id", "text"))
