"""Exchange of anchor hashes between lanes of documents, for finding windows that recur in other documents.

A lane is a bounded set of whole documents, dealt by a hash of the id. Windows of n symbols are found through anchors:
the k-gram with the smallest hash among the n - k + 1 of a window. Equal windows have equal anchors, and neighbouring
windows mostly share theirs, so there are few. Lanes send their distinct anchors, packed and sorted, to buckets of the
hash range; a bucket answers with two bits an anchor: whether a second document has it, and whether so many lanes have
it that what surrounds it must not meet in one place. An anchor that a third of all documents hold is one entry a lane,
so no bucket grows with a group of copies, and nothing is collected.

A lane sends one row a bucket, so rows are lanes times buckets. Both sizes grow with the root of the input, which keeps
PAYLOAD anchors in a row and lets rows grow in proportion to the input. Work inside a lane goes by blocks, so its memory
is its text and its anchors, and a document may be of any length.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pandas as pd
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setsim.llm.common import known_id, trimmed

#: Anchors of a row, about, and text bytes of a lane for each anchor of a bucket.
PAYLOAD = 256
LANE_BYTES_A_BUCKET_ANCHOR = 16
#: Least and largest text bytes of a lane (the largest from 4 TB on, where rows begin to hold fewer anchors).
LANE_BYTES = (1 << 20, 128 << 20)
#: An anchor in more lanes than this is hot.
HOT_LANES = 1024
#: Symbols that are hashed together (with a window more they stay below 2^18, the length of the tables of powers).
BLOCK = (1 << 18) - 256
#: Bits of a position within a block; the other bits of a sort key are hash.
POSITION_BITS = 20
#: Words of more bytes are hashed one by one.
LONG_WORD = 64
_BASES = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)
#: White space, as bytes, to spaces.
SPACES = bytes(32 if i in b"\t\n\v\f\r" else i for i in range(256))

SENT = "bucket long, lane long, size long, payload binary"
ANSWER = "lane long, bucket long, payload binary"


@lru_cache(4)
def _powers(log2: int, base: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2^64."""
    out = []
    for b in (base, pow(base, -1, 1 << 64)):
        x = np.full(1 << log2, b, np.uint64)
        x[0] = 1
        out.append(np.multiply.accumulate(x))
    return tuple(out)


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


class Rolling:
    """Hashes of any slices of a symbol array, from prefix sums of a polynomial modulo 2^64. A slice's hash does not
    depend on what surrounds it."""

    def __init__(self, symbols: np.ndarray, which: int = 0):
        n = len(symbols)
        power, self.inverse = _powers(max(16, int(n + 1).bit_length()), _BASES[which])
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum((symbols.astype(np.uint64) + np.uint64(1)) * power[:n], out=self.sums[1:])

    def slices(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        return mix((self.sums[ends] - self.sums[starts]) * self.inverse[starts])

    def grams(self, k: int) -> np.ndarray:
        n = len(self.sums) - k
        if n <= 0:
            return np.zeros(0, np.uint64)
        return mix((self.sums[k:] - self.sums[:n]) * self.inverse[:n])


def spaced(text: bytes, table: bytes = SPACES) -> bytes:
    """The words of a text with one space between them; the table turns white space into spaces."""
    text = text.translate(table).strip(b" ")
    while b"  " in text:
        text = text.replace(b"  ", b" ")
    return text


def word_hashes(line: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of words given by ascending byte ranges of a line, eight bytes of many words at a time, block by block."""
    out = np.empty(len(starts), np.uint64)
    for i in np.flatnonzero(ends - starts > LONG_WORD).tolist():
        out[i] = xxhash.xxh64_intdigest(line[starts[i] : ends[i]].tobytes())
    padded = np.concatenate([line, np.zeros(8, np.uint8)])
    eights = np.ndarray(len(line) + 1, "<u8", padded, 0, (1,))
    for at in range(0, len(starts), BLOCK):
        begin, sizes = starts[at : at + BLOCK], ends[at : at + BLOCK] - starts[at : at + BLOCK]
        which = np.flatnonzero(sizes <= LONG_WORD)
        begin, sizes = begin[which], sizes[which]
        hashes = sizes.astype(np.uint64) * np.uint64(_BASES[0])
        for k in range(0, int(sizes.max(initial=0)), 8):
            some = np.flatnonzero(sizes > k) if k else slice(None)
            bits = np.minimum(sizes[some] - k, 8).astype(np.uint64) << np.uint64(3)
            chunk = eights[begin[some] + k] & (~np.uint64(0) >> (np.uint64(64) - bits))
            hashes[some] = mix(hashes[some] ^ chunk)
        out[at + which] = hashes
    return out


def window_hashes(values: np.ndarray, starts: np.ndarray, n: int, which: int = 0) -> np.ndarray:
    """Hashes of the windows of n symbols from ascending starts, block by block."""
    out = np.empty(len(starts), np.uint64)
    at = 0
    while at < len(starts):
        base = int(starts[at])
        to = max(at + 1, int(np.searchsorted(starts, base + BLOCK, "left")))
        some = starts[at:to] - base
        out[at:to] = Rolling(values[base : base + int(some[-1]) + n], which).slices(some, some + n)
        at = to
    return out


def anchors(grams: np.ndarray, starts: np.ndarray, span: int) -> np.ndarray:
    """For every window start, the position of the smallest of span grams from there (the leftmost on ties)."""
    low = np.uint64((1 << POSITION_BITS) - 1)
    keys = (grams & ~low) | np.arange(len(grams), dtype=np.uint64)
    width = 1
    while 2 * width <= span:
        keys = np.minimum(keys[:-width], keys[width:]) if len(keys) > width else keys[:0]
        width *= 2
    rest = span - width
    if rest:
        keys = np.minimum(keys[:-rest], keys[rest:]) if len(keys) > rest else keys[:0]
    return (keys[starts] & low).astype(np.int64)


@dataclass
class Symbols:
    """A lane's documents as one symbol array, in order of doc_id."""

    ids: np.ndarray  # per document
    edges: np.ndarray  # first symbol of each document, and the end
    values: np.ndarray  # unsigned

    def owner(self, at: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.edges, at, side="right") - 1


@dataclass
class Anchors:
    """Anchor positions of a lane (ascending), the windows that chose each (a run of starts), and the anchors' distinct
    hashes (ascending)."""

    at: np.ndarray
    low: np.ndarray  # first window start
    high: np.ndarray  # last window start
    owner: np.ndarray
    hashes: np.ndarray
    which: np.ndarray  # index into hashes, per position
    many: np.ndarray  # per hash: in several documents of the lane

    def windows(self, chosen: np.ndarray) -> np.ndarray:
        """Starts of the windows that chose one of the distinct anchors, ascending."""
        keep = chosen[self.which]
        low, sizes = self.low[keep], self.high[keep] - self.low[keep] + 1
        starts = np.repeat(low - np.cumsum(sizes) + sizes, sizes) + np.arange(sizes.sum())
        return np.sort(starts)


def find_anchors(lane: Symbols, n: int, k: int) -> Anchors:
    at, low, high, grams_at = [], [], [], []
    total = len(lane.values)
    for begin in range(0, total, BLOCK):
        part = lane.values[begin : begin + BLOCK + n - 1]
        starts = np.arange(begin, min(begin + BLOCK, total))
        i, j = lane.owner(np.array([begin, starts[-1]])).tolist()
        inside = np.diff(np.clip(lane.edges[i : j + 2], begin, starts[-1] + 1))
        starts = starts[starts + n <= np.repeat(lane.edges[i + 1 : j + 2], inside)]
        if not len(starts):
            continue
        grams = Rolling(part).grams(k)
        chosen = anchors(grams, starts - begin, n - k + 1)
        # windows that chose one place follow each other
        fresh = np.concatenate([[True], chosen[1:] != chosen[:-1]])
        heads = np.flatnonzero(fresh)
        at.append(chosen[heads] + begin)
        low.append(starts[heads])
        high.append(starts[np.append(heads[1:], len(starts)) - 1])
        grams_at.append(grams[chosen[heads]])
    join = lambda parts, kind: np.concatenate(parts) if parts else np.zeros(0, kind)
    at, low, high, grams_at = join(at, np.int64), join(low, np.int64), join(high, np.int64), join(grams_at, np.uint64)
    if len(at):
        # a place chosen on both sides of a block's edge is one
        keep = np.concatenate([[True], at[1:] != at[:-1]])
        heads = np.flatnonzero(keep)
        at, low, grams_at, high = at[heads], low[heads], grams_at[heads], high[np.append(heads[1:], len(at)) - 1]
    owner = lane.owner(at)
    hashes, which = np.unique(grams_at, return_inverse=True)
    ids = lane.ids[owner]
    least, most = np.full(len(hashes), np.iinfo(np.int64).max), np.full(len(hashes), np.iinfo(np.int64).min)
    np.minimum.at(least, which, ids)
    np.maximum.at(most, which, ids)
    return Anchors(at, low, high, owner, hashes, which, least < most)


def pack(*arrays: np.ndarray) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(b"".join(np.ascontiguousarray(a).tobytes() for a in arrays))


def unpack(data: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(data)


def bucket_slices(hashes: np.ndarray, bits: int) -> list[tuple[int, int, int]]:
    """(bucket, from, to) of sorted hashes, bucket being their highest bits."""
    if not len(hashes):
        return []
    buckets = (hashes >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(hashes), np.int64)
    cut = np.flatnonzero(np.diff(buckets)) + 1
    return [(int(buckets[a]), int(a), int(b)) for a, b in zip([0, *cut], [*cut, len(hashes)])]


def _forty(hashes: np.ndarray, bits: int) -> np.ndarray:
    """The forty bits below the bucket's."""
    return (hashes << np.uint64(bits)) >> np.uint64(24)


def send_anchors(a: Anchors, lane: int, bits: int) -> pd.DataFrame:
    rows = []
    for bucket, lo, hi in bucket_slices(a.hashes, bits):
        five = _forty(a.hashes[lo:hi], bits).view(np.uint8).reshape(-1, 8)[:, :5]
        rows.append((bucket, lane, hi - lo, np.ascontiguousarray(five).tobytes() + np.packbits(a.many[lo:hi]).tobytes()))
    return pd.DataFrame(rows, columns=["bucket", "lane", "size", "payload"])


def answer_anchors(part: pd.DataFrame) -> pd.DataFrame:
    """Two bits an anchor: it is in several documents; it is in many lanes. Forty bits decide; a false yes only costs a
    look later."""
    values, many = [], []
    for n, data in zip(part["size"], part["payload"]):
        raw = np.frombuffer(data, np.uint8)
        full = np.zeros((n, 8), np.uint8)
        full[:, :5] = raw[: 5 * n].reshape(n, 5)
        values.append(full.view(np.uint64).ravel())
        many.append(np.unpackbits(raw[5 * n :], count=n).astype(bool))
    joined = np.concatenate(values)
    order = np.argsort(joined, kind="stable")
    ranked = joined[order]
    starts = np.flatnonzero(np.concatenate([[True], ranked[1:] != ranked[:-1]]))
    lanes = np.diff(np.append(starts, len(joined)))
    inside = np.maximum.reduceat(np.concatenate(many)[order], starts)
    found, hot = np.empty(len(joined), bool), np.empty(len(joined), bool)
    found[order] = np.repeat((lanes > 1) | inside, lanes)
    hot[order] = np.repeat(lanes > HOT_LANES, lanes)
    cuts = np.cumsum(part["size"].to_numpy())[:-1]
    bits = [np.packbits(np.concatenate([x, y])).tobytes() for x, y in zip(np.split(found, cuts), np.split(hot, cuts))]
    return pd.DataFrame({"lane": part["lane"].to_numpy(), "bucket": part["bucket"].to_numpy(), "payload": bits})


def recurring(a: Anchors, flags: dict[int, bytes], bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Per distinct anchor of the lane the buckets' answers: in several documents, in many lanes."""
    found, hot = np.zeros(len(a.hashes), bool), np.zeros(len(a.hashes), bool)
    for bucket, lo, hi in bucket_slices(a.hashes, bits):
        if bucket in flags:
            both = np.unpackbits(np.frombuffer(flags[bucket], np.uint8), count=2 * (hi - lo)).astype(bool)
            found[lo:hi], hot[lo:hi] = both[: hi - lo], both[hi - lo :]
    return found, hot


def with_flags(flags: bytes, body: bytes) -> bytes:
    """A lane's anchor flags travel with its evidence and come back, so that the last visit can line both up."""
    return len(flags).to_bytes(8, "little") + flags + body


def split_flags(data: bytes) -> tuple[bytes, bytes]:
    n = int.from_bytes(data[:8], "little")
    return data[8 : 8 + n], data[8 + n :]


def pack_flags(flags: dict[int, bytes]) -> bytes:
    keys = np.array(sorted(flags), np.int64)
    sizes = np.array([len(flags[k]) for k in keys.tolist()], np.int64)
    return np.int64(len(keys)).tobytes() + keys.tobytes() + sizes.tobytes() + b"".join(flags[k] for k in keys.tolist())


def unpack_flags(data: bytes) -> dict[int, bytes]:
    n = int(np.frombuffer(data, np.int64, 1)[0])
    keys, sizes = np.frombuffer(data, np.int64, n, 8), np.frombuffer(data, np.int64, n, 8 + 8 * n)
    at, out = 8 + 16 * n, {}
    for k, s in zip(keys.tolist(), sizes.tolist()):
        out[k] = data[at : at + s]
        at += s
    return out


def evidence(rows: list[tuple[int, int, bytes]], lane: int, flags: dict[int, bytes]) -> pd.DataFrame:
    """Rows (bucket, size, body) of a lane; the first one carries the lane's flags."""
    out = [(bucket, lane, size, with_flags(pack_flags(flags) if i == 0 else b"", body)) for i, (bucket, size, body) in enumerate(rows)]
    return pd.DataFrame(out, columns=["bucket", "lane", "size", "payload"])


def verdicts(answers: pd.DataFrame) -> tuple[dict[int, bytes], dict[int, bytes]]:
    """What comes back: the lane's flags, and the answers by bucket."""
    by_bucket = {b: split_flags(p) for b, p in zip(answers["bucket"], answers["payload"])}
    return next((unpack_flags(f) for f, _ in by_bucket.values() if f), {}), {b: body for b, (_, body) in by_bucket.items()}


class WindowClaims:
    """Windows of a lane by hash: distinct ones, with the smallest document that has each."""

    def __init__(self, lane: Symbols, starts: np.ndarray, n: int):
        self.starts, self.owner = starts, lane.owner(starts)
        self.ids = lane.ids[self.owner]
        self.hashes, at, self.which = np.unique(window_hashes(lane.values, starts, n), return_index=True, return_inverse=True)
        order = np.sort(at)
        check = (window_hashes(lane.values, starts[order], n, 1) >> np.uint64(32)).astype(np.uint32)
        self.check = check[np.searchsorted(order, at)]
        self.first = np.full(len(self.hashes), np.iinfo(np.int64).max)
        np.minimum.at(self.first, self.which, self.ids)

    def rows(self, bits: int, base: int = 0) -> list[tuple[int, int, bytes]]:
        return [(base + bucket, b - a, pack(self.hashes[a:b], self.first[a:b], self.check[a:b])) for bucket, a, b in bucket_slices(self.hashes, bits)]

    def earlier(self, answers: dict[int, bytes], bits: int, base: int = 0) -> np.ndarray:
        """Per distinct window: it starts in a document smaller than all of this lane that have it."""
        out = np.zeros(len(self.hashes), bool)
        for bucket, a, b in bucket_slices(self.hashes, bits):
            out[a:b] = np.unpackbits(np.frombuffer(answers[base + bucket], np.uint8), count=b - a).astype(bool)
        return out


def confirm(part: pd.DataFrame) -> pd.DataFrame:
    """One bit a window: it starts in a document smaller than all of this lane that have it."""
    hashes, ids, checks, flags = [], [], [], []
    for n, data in zip(part["size"], part["payload"]):
        flag, body = split_flags(data)
        raw = unpack(body)
        flags.append(flag)
        hashes.append(np.frombuffer(raw, np.uint64, n))
        ids.append(np.frombuffer(raw, np.int64, n, 8 * n))
        checks.append(np.frombuffer(raw, np.uint32, n, 16 * n))
    h, own, check = np.concatenate(hashes), np.concatenate(ids), np.concatenate(checks)
    order = np.lexsort((check, h))
    fresh = np.ones(len(order), bool)
    fresh[1:] = (h[order][1:] != h[order][:-1]) | (check[order][1:] != check[order][:-1])
    starts = np.flatnonzero(fresh)
    low = np.minimum.reduceat(own[order], starts)
    bit = np.empty(len(order), bool)
    bit[order] = np.repeat(low, np.diff(np.append(starts, len(order)))) < own[order]
    cuts = np.cumsum(part["size"].to_numpy())[:-1]
    packed = [with_flags(f, np.packbits(x).tobytes()) for f, x in zip(flags, np.split(bit, cuts))]
    return pd.DataFrame({"lane": part["lane"].to_numpy(), "bucket": part["bucket"].to_numpy(), "payload": packed})


@dataclass(frozen=True)
class Layout:
    """How many lanes, and how many bits of a hash name its bucket."""

    lanes: int
    bits: int


def layout(total_bytes: int, total_anchors: float) -> Layout:
    bucket = max(1.0, (PAYLOAD * max(1, total_bytes) / LANE_BYTES_A_BUCKET_ANCHOR) ** 0.5)
    lane = min(max(LANE_BYTES_A_BUCKET_ANCHOR * bucket, LANE_BYTES[0]), LANE_BYTES[1])
    bucket = min(max(bucket, LANE_BYTES[0] / LANE_BYTES_A_BUCKET_ANCHOR), LANE_BYTES[1] / LANE_BYTES_A_BUCKET_ANCHOR)
    return Layout(max(8, int(-(-total_bytes // lane))), max(3, int(np.ceil(np.log2(max(1.0, total_anchors / bucket))))))


def deal(docs: DataFrame, lanes: int, carry: bool = False) -> DataFrame:
    """doc_id, text, lane; with carry also the row as it was, so that other columns cannot clash with these."""
    columns = [
        known_id("doc_id").alias("doc_id"),
        F.col("text").cast("string").alias("text"),
        F.pmod(F.xxhash64(known_id("doc_id"), F.lit(1)), F.lit(lanes)).alias("lane"),
    ]
    rest = [F.col(c) for c in docs.columns if c != "text"]
    return docs.select(*columns, *([F.struct(*rest).alias("row")] if carry else []))


def text_bytes(docs: DataFrame) -> int:
    return docs.agg(F.sum(F.octet_length("text")).alias("n")).first()["n"] or 0


def two_rounds(
    dealt: DataFrame, first: Callable, second: Callable, answer: Callable, last: Callable, schema: str
) -> DataFrame:
    """lanes -> anchors -> answers -> lanes -> evidence -> answers -> lanes -> schema.

    All three visits to the lanes share one shuffle of the documents (Spark reuses the exchange). first(lane docs),
    second(lane docs, answers), last(lane docs, answers) and answer(bucket rows) are pandas functions.
    """
    first, second, answer, last = (trimmed(f) for f in (first, second, answer, last))
    by_lane = dealt.groupBy("lane")
    asked = by_lane.applyInPandas(first, SENT)
    told = asked.groupBy("bucket").applyInPandas(trimmed(answer_anchors), ANSWER)
    claims = by_lane.cogroup(told.groupBy("lane")).applyInPandas(second, SENT)
    said = claims.groupBy("bucket").applyInPandas(answer, ANSWER)
    return by_lane.cogroup(said.groupBy("lane")).applyInPandas(last, schema)
