"""The join: signatures, candidates, verification."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setsim.functions.tokens import overlap
from setsim.llm.common import broadcast_if_small, lean, stage, trim, trimmed
from setsim.operators.schemes import TUNE_ELEMENTS, Banded, Identity, Prefix, Scheme, _batches, _pick, mix
from setsim.plans.predicates import Hamming, Predicate, UnsupportedPredicate

PAIRS = ["id1", "id2", "isize", "len1", "len2"]


def resolve(scheme: Scheme | str, pred: Predicate, *sets: DataFrame) -> Scheme:
    """A scheme by name; auto takes the exact scheme of least estimated intermediate size over a sample of the sets."""
    if isinstance(scheme, Scheme):
        return scheme
    if scheme == "auto":
        from setsim.plans.tuning import choose_scheme

        return choose_scheme(sets, pred)
    return {"banded": Banded, "halves": lambda: Banded(inner="halves"), "partition": lambda: Banded(inner="partition"), "prefix": Prefix, "banded_prefix": lambda: Prefix(banded=True), "identity": Identity}[scheme]()


def _sides(sig: DataFrame, n: int, *more: str) -> DataFrame:
    return sig.select("sig", "level", *(c for c in ("row", "column") if c in sig.columns), F.col("id").alias(f"id{n}"), F.col("len").alias(f"len{n}"), F.col("band").alias(f"band{n}"), *(F.col(c).alias(f"{c}{n}") for c in more))


#: Sets of one signature that may meet in one place; the sets of a hotter one are dealt to pairs of blocks.
HOT_SIGNATURE = 5_000
#: Cells in which signatures are counted first; only those of cells with a hot total are counted one by one.
CELLS = 1 << 16
#: Pairs that are verified together, about.
PAIRS_TOGETHER = 20_000
#: Needs of sets in places that are looked up where the sets lie (16 bytes each), and elements that are packed at once.
NEEDS_AT_HAND, PACKED_ELEMENTS = 2_000_000, 4_000_000
#: Elements that packed sets have short numbers for.
USUAL = 1 << 16
#: Words of 64 parities by which candidates of large sets are told apart before the sets travel.
PARITY_WORDS, PARITY_SEED = 8, 0x51AB
#: Pairs that are tested at once where signatures meet, and that wait there to be told apart.
MET_TOGETHER = 1 << 19
#: Hot signatures that are told apart; with more signatures than HOT_SIGNATURE times this, hot means more sets.
MOST_HOT = 1_000_000
#: Signatures that a batch sends together, and signatures of a bucket, about.
SENT_TOGETHER, BUCKET_SIGNATURES = 1_000_000, 3_000_000


def candidates(sig_r: DataFrame, sig_s: DataFrame, pred: Predicate, self_join: bool, dedup: bool = True, hot: int = HOT_SIGNATURE, near: tuple[Predicate, Sketch] | None = None) -> DataFrame:
    """Pairs that share a signature, once each. Sizes and levels are tested inside the join, before a row is made. near:
    a predicate and sketches of the sets; a self join leaves out pairs that cannot satisfy it by their sketches.

    A signature of more than hot sets (on either side) is dealt to block pairs: r's sets to a row of blocks, s's to a
    column, so that two sets still meet in one place, and no place holds more than about 2 hot rows.
    """
    counted = [_blocks(sig, hot) for sig in ([sig_r] if self_join and pred.symmetric else [sig_r, sig_s])]
    sizes = [x for x, _ in counted if x is not None]
    if self_join and dedup and sig_r is sig_s:
        return packed_candidates(sig_r, counted[0][1], pred, sizes[0] if sizes else None, near).distinct()
    dealt, places = [sig_r, sig_s], ("sig", "level")
    if sizes:
        # at most a row for hot signatures of one input
        blocks = sizes[0] if len(sizes) == 1 else sizes[0].unionByName(sizes[1]).groupBy("sig", "level").agg(F.max("blocks").alias("blocks"))
        dealt = [_dealt(sig, blocks, mine) for sig, mine in ((sig_r, True), (sig_s, False))]
        places = ("sig", "level", "row", "column")
    on = [F.col(f"r.{c}") == F.col(f"s.{c}") for c in places]
    on.append(pred.size_column(F.col("len1"), F.col("len2")))
    if self_join:
        on.append(F.col("id1") < F.col("id2"))
    on.append((F.col("r.level") == 0) | (F.col("r.level") == F.greatest("band1", "band2")))
    joined = _sides(dealt[0], 1).alias("r").join(_sides(dealt[1], 2).alias("s"), on).select("id1", "id2", "len1", "len2")
    return joined.distinct() if dedup else joined


def by_place(x: np.ndarray) -> bytes:
    """The first bytes of all values, then the second ones, and so on."""
    return np.ascontiguousarray(x).view(np.uint8).reshape(len(x), x.itemsize).T.tobytes()


def from_places(data: bytes, kind: type, n: int, at: int) -> np.ndarray:
    """n values that by_place has put at a position of data."""
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(data, np.uint8, size * n, at).reshape(size, n).T).view(kind).ravel()


class Sketch:
    """Words of 64 bits a set that bound how unlike two sets are from below, so that no pair is lost by them."""

    words = 0

    def of(self, sets: pa.RecordBatch) -> np.ndarray:
        """A row of words for every set of a batch."""
        raise NotImplementedError

    def unlike(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        raise NotImplementedError


@dataclass(frozen=True)
class Parities(Sketch):
    """Parities of hashed elements. Two sets differ in as many elements as in parities at least."""

    words: int = PARITY_WORDS

    @staticmethod
    def fit(sets: DataFrame) -> Parities:
        """About four parities an element of a usual set, as far as PARITY_WORDS go."""
        usual = sets.agg(F.avg("len")).first()[0] or 0
        return Parities(next((n for n in (1, 2, 4) if 16 * n >= usual), PARITY_WORDS))

    def of(self, sets):
        lens, n, bits = sets.column(2).to_numpy(), sets.num_rows, 64 * self.words
        elems = sets.column(1).flatten().to_numpy(zero_copy_only=False).view(np.uint64)
        with np.errstate(over="ignore"):
            at = np.repeat(np.arange(n), lens) * bits + (mix(elems ^ np.uint64(PARITY_SEED)) % np.uint64(bits)).astype(np.int64)
        odd = (np.bincount(at, minlength=n * bits) & 1).astype(np.uint8)
        return np.packbits(odd).view(np.uint64).reshape(n, self.words)

    def unlike(self, a, b):
        return np.bitwise_count(a ^ b).sum(axis=1, dtype=np.int64)


def packed_candidates(sig: DataFrame, total: int, pred: Predicate, blocks: DataFrame | None = None, near: tuple[Predicate, Sketch] | None = None) -> DataFrame:
    """Pairs id1 < id2 of one collection that share a signature and may meet at its level.

    A batch of sets sends each bucket of signatures one row: of a signature the 32 bits below the bucket's and the place
    of its set, and the sets themselves once. Sets that agree in these bits alone are candidates too, hence few more
    pairs to verify and none fewer. total: signatures, about; buckets grow with them. A set's levels are its band or the
    next one. blocks: of hot signatures, which are dealt to pairs of blocks; a pair of two blocks meets in one of them.
    In a bucket the sets of a signature ascend by size, so a set is held only against those it can be a partner of, and
    pairs are tested and given out in pieces, however many meet. near: see candidates; sketches travel with the sets,
    if the signatures say what they are made of.
    """
    bits = max(4, (-(-total // BUCKET_SIGNATURES) - 1).bit_length())
    buckets = 1 << bits
    sets, make = getattr(sig, "made_of", (None, None)) if near else (None, None)
    test, sketch = near if make else (None, Sketch())
    words = sketch.words
    hot, hot_blocks = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    if blocks is not None:
        # at most MOST_HOT rows
        table = blocks.select("sig", F.col("level").cast("int"), F.col("blocks").cast("bigint")).toArrow()
        hot, hot_blocks = hashed(table.column("sig").to_numpy(), table.column("level").to_numpy()), table.column("blocks").to_numpy()
        hot, hot_blocks = hot[np.argsort(hot)], hot_blocks[np.argsort(hot)]

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for batch in batches:
            held.append(batch)
            rows += batch.num_rows
            if rows >= SENT_TOGETHER:
                yield pack(held)
                held, rows = [], 0
        if rows:
            yield pack(held)

    def send_made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows, sketches = [], 0, []
        for whole in batches:
            for some in _batches(whole):
                sketches.append((some.column(0).to_numpy(), sketch.of(some)))
                for batch in make(iter([some])):
                    held.append(batch)
                    rows += batch.num_rows
                    if rows >= SENT_TOGETHER:
                        yield pack(held, sketches)
                        held, rows, sketches = [], 0, sketches[-1:]
        if rows:
            yield pack(held, sketches)

    def pack(held: list[pa.RecordBatch], sketches: list = ()) -> pa.RecordBatch:
        ids, lens, band, level, sigs = (np.concatenate([b.column(i).to_numpy() for b in held]) for i in range(5))
        known, first, which = np.unique(ids, return_index=True, return_inverse=True)
        lens, band = lens[first], band[first].astype(np.int64)
        if words:
            owners, sketched = (np.concatenate(x) for x in zip(*sketches))
            order = np.argsort(owners)
            sketched = sketched[order[np.searchsorted(owners[order], known)]]
        hashes, side = hashed(sigs, level), np.zeros(len(sigs), np.uint8)
        if len(hot):
            at = np.minimum(np.searchsorted(hot, hashes), len(hot) - 1)
            n = np.where(hot[at] == hashes, hot_blocks[at], 1)
            other = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            own = np.repeat((mix(ids.view(np.uint64)) % n.astype(np.uint64)).astype(np.int64), n)
            dealt, hashes, which, level = np.repeat(n > 1, n), np.repeat(hashes, n), np.repeat(which, n), np.repeat(level, n)
            cell = ((np.minimum(own, other) << 32) + np.maximum(own, other) + 1).view(np.uint64)
            with np.errstate(over="ignore"):
                hashes = np.where(dealt, mix(hashes ^ mix(cell)), hashes)
            side = np.where(own < other, 1, np.where(own > other, 2, 0)).astype(np.uint8)
        order = np.argsort(hashes)
        hashes, which, level, side = hashes[order], which[order], level[order], side[order]
        edges = np.searchsorted(hashes >> np.uint64(64 - bits), np.arange(buckets + 1, dtype=np.uint64))
        out = []
        for b in np.flatnonzero(np.diff(edges)).tolist():
            some = slice(edges[b], edges[b + 1])
            used, at = np.unique(which[some], return_inverse=True)
            low = ((hashes[some] << np.uint64(bits)) >> np.uint64(32)).astype(np.uint32)
            # signatures ascend, so they are sent as differences; bytes of one place lie together, which packs them better
            lists = [np.diff(low, prepend=np.uint32(0)), at.astype(np.uint16 if len(used) <= 1 << 16 else np.uint32), np.diff(known[used], prepend=0), lens[used], band[used]]
            lists += [(level[some] > band[used][at]).astype(np.uint8) | side[some] << np.uint8(1)]
            lists += [sketched[used].ravel()] if words else []
            out.append((b, len(low), len(used), zstandard.ZstdCompressor(level=1).compress(b"".join(by_place(x) for x in lists))))
        return pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(zip(*out), (pa.int64(), pa.int64(), pa.int64(), pa.binary()))], names=["bucket", "n", "used", "payload"])

    def unpack(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, ...]:
        """low, owner and marks of the signatures; id, size, band and sketch of the sets, in the order of their ids."""
        low, owner, marks, sets, sketches, sent = [], [], [], [], [], 0
        for batch in batches:
            for n, used, data in zip(*(batch.column(c).to_pylist() for c in ("n", "used", "payload"))):
                data, wide = zstandard.ZstdDecompressor().decompress(data), 2 if used <= 1 << 16 else 4
                low.append(np.cumsum(from_places(data, np.uint32, n, 0), dtype=np.uint32))
                owner.append(from_places(data, np.uint16 if wide == 2 else np.uint32, n, 4 * n).astype(np.int64) + sent)
                known = np.stack([from_places(data, np.int64, used, (4 + wide) * n + 8 * used * i) for i in range(3)], 1)
                known[:, 0] = np.cumsum(known[:, 0])
                sets.append(known)
                at = (4 + wide) * n + 24 * used
                marks.append(np.frombuffer(data, np.uint8, n, at))
                sketches.append(from_places(data, np.uint64, used * words, at + n).reshape(used, words))
                sent += used
        low, owner, marks, sets, sketches = (np.concatenate(x) for x in (low, owner, marks, sets, sketches))
        ids, first, which = np.unique(sets[:, 0], return_index=True, return_inverse=True)
        return low, which[owner], marks, ids, sets[first, 1], sets[first, 2], sketches[first]

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        low, owner, marks, ids, lens, bands, sketches = unpack(batches)
        sizes, rank = np.unique(lens, return_inverse=True)
        reach = _reach(sizes, pred)
        key = (low.astype(np.uint64) << np.uint64(32)) | rank[owner].astype(np.uint64)
        order = np.argsort(key)
        key, owner, marks = key[order], owner[order].astype(np.int32), marks[order]
        end = np.searchsorted(key, (key & ~np.uint64(0xFFFFFFFF)) | reach[rank[owner]].astype(np.uint64))
        del key, order, low
        up, side = (marks & 1).astype(bool), marks >> 1
        level = (bands[owner] + up).astype(np.int32)
        found, kept = [], 0
        step, alive = 1, np.flatnonzero(end > np.arange(len(end)) + 1)
        while len(alive):
            for i in range(0, len(alive), MET_TOGETHER):
                a = alive[i : i + MET_TOGETHER]
                b = a + step
                x, y = owner[a], owner[b]
                fits = (x != y) & (level[a] == level[b]) & ~(up[a] & up[b])
                if len(hot):
                    fits &= (side[a] == 0) | (side[a] != side[b])
                x, y = x[fits], y[fits]
                if words and len(x):
                    m, n = lens[x], lens[y]
                    most = np.minimum(np.minimum(m, n), (m + n - sketch.unlike(sketches[x], sketches[y])) // 2)
                    may = test.column(most, m, n)
                    x, y = x[may], y[may]
                if len(x):
                    found.append(np.minimum(x, y).astype(np.int64) * len(ids) + np.maximum(x, y))
                    kept += len(x)
                if kept > MET_TOGETHER:
                    found = [np.unique(np.concatenate(found))]
                    kept = len(found[0])
                    if 2 * kept > MET_TOGETHER:
                        yield pairs_of(found[0], ids, lens)
                        found, kept = [], 0
            step += 1
            alive = alive[end[alive] > alive + step]
        if kept:
            yield pairs_of(np.unique(np.concatenate(found)), ids, lens)
        trim()

    made = "bucket long, n long, used long, payload binary"
    sent = sets.mapInArrow(lean(send_made), made) if make else sig.select("id", "len", "band", "level", "sig").mapInArrow(lean(send), made)
    return sent.groupBy("bucket").applyInArrow(meet, "id1 long, id2 long, len1 long, len2 long")


def hashed(sigs: np.ndarray, level: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix(sigs.view(np.uint64) ^ (level.astype(np.uint64) << np.uint64(40)))


def pairs_of(codes: np.ndarray, ids: np.ndarray, lens: np.ndarray) -> pa.RecordBatch:
    a, b = codes // len(ids), codes % len(ids)
    return pa.RecordBatch.from_arrays([pa.array(x) for x in (ids[a], ids[b], lens[a], lens[b])], names=["id1", "id2", "len1", "len2"])


def _reach(sizes: np.ndarray, pred: Predicate) -> np.ndarray:
    """For each of some ascending sizes the place of the first one that is too large for a partner."""
    low, high = np.arange(len(sizes)), np.full(len(sizes), len(sizes))
    while (open_ := low < high).any():
        middle = (low + high) // 2
        fits = pred.size_column(sizes, sizes[np.minimum(middle, len(sizes) - 1)])
        low, high = np.where(open_ & fits, middle + 1, low), np.where(open_ & ~fits, middle, high)
    return low


def _blocks(sig: DataFrame, hot: int) -> tuple[DataFrame | None, int]:
    """Blocks of every signature of more than hot sets, None without any; and the number of rows. Signatures are counted
    by cells, and one by one only in cells with more than hot rows, so that what is shuffled for it is small."""
    cell = F.pmod("sig", F.lit(CELLS)).alias("cell")
    cells = sig.groupBy(cell).agg(F.count("*").alias("rows"))
    full, rows = cells.agg(F.collect_list(F.when(F.col("rows") > hot, F.col("cell"))), F.coalesce(F.sum("rows"), F.lit(0))).first()
    if not full:
        return None, rows
    hot = max(hot, rows // MOST_HOT)
    cells = F.broadcast(sig.sparkSession.createDataFrame([(c,) for c in full], "cell long"))
    counted = sig.withColumn("cell", cell).join(cells, "cell", "left_semi").groupBy("sig", "level").agg(F.count("*").alias("rows")).where(F.col("rows") > hot)
    blocks = counted.select("sig", "level", F.ceil(F.col("rows") / hot).cast("int").alias("blocks"))
    return (blocks, rows) if blocks.take(1) else (None, rows)


def _dealt(sig: DataFrame, sizes: DataFrame, mine: bool) -> DataFrame:
    """Signature rows with the places (row, column) where they meet the other side's; one place unless it is hot."""
    marked = sig.join(sizes, ["sig", "level"], "left")
    own = F.pmod(F.xxhash64("id", F.lit(11)), F.col("blocks")).cast("int")
    other = F.explode(F.when(F.col("blocks").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.col("blocks") - 1)))
    row, column = (F.coalesce(own, F.lit(0)), F.col("other")) if mine else (F.col("other"), F.coalesce(own, F.lit(0)))
    return marked.withColumn("other", other).withColumn("row", row).withColumn("column", column)


def probe_join(r: DataFrame, s: DataFrame, pred: Predicate, self_join: bool = False, list_limit: int = 10_000) -> DataFrame:
    """Identity scheme in probe form: inverted lists of s (chunks of about list_limit sets), probed with every element
    of r; matches are counted a pair. For predicates that ask for a common element."""
    e = s.where("len > 0").select(F.col("id").alias("id2"), F.col("len").alias("len2"), F.explode("elems").alias("elem"))
    counts = e.groupBy("elem").agg(F.ceil(F.count("*") / list_limit).cast("int").alias("chunks"))
    chunk = F.pmod(F.xxhash64("id2", F.lit(17)), F.col("chunks"))
    lists = e.join(counts, "elem").groupBy("elem", chunk.alias("chunk")).agg(F.collect_list(F.struct("id2", "len2")).alias("list"))
    probes = r.where("len > 0").select(F.col("id").alias("id1"), F.col("len").alias("len1"), F.explode("elems").alias("elem"))
    met = probes.join(lists, "elem").select("id1", "len1", F.explode("list").alias("x")).select("id1", "len1", "x.id2", "x.len2")
    met = met.where(pred.size_column(F.col("len1"), F.col("len2")))
    met = met.where("id1 < id2") if self_join else met
    counted = met.groupBy("id1", "id2", "len1", "len2").agg(F.count("*").alias("isize"))
    return counted.where(pred.column(F.col("isize"), F.col("len1"), F.col("len2"))).select(*PAIRS)


def verify_arrays(pairs: DataFrame, r: DataFrame, s: DataFrame, pred: Predicate) -> DataFrame:
    left = r.select(F.col("id").alias("id1"), F.col("elems").alias("e1"))
    right = s.select(F.col("id").alias("id2"), F.col("elems").alias("e2"))
    both = pairs.join(left, "id1").join(right, "id2").withColumn("isize", overlap(F.col("e1"), F.col("e2")))
    return both.where(pred.column(F.col("isize"), F.col("len1"), F.col("len2"))).select(*PAIRS)


def verify_together(pairs: DataFrame, sets: DataFrame, pred: Predicate, told_apart: bool = False) -> DataFrame:
    """Self-join candidates verified where their sets lie together; of large sets only those that parities leave, unless
    that is told apart already."""
    if not told_apart and (sets.agg(F.avg("len")).first()[0] or 0) >= PARITY_WORDS * 4:
        pairs = with_parities(pairs, sets, pred)
    counted = together(pairs, sets.select("id", "elems"))
    return counted.where(pred.column(F.col("isize"), F.col("len1"), F.col("len2"))).select(*PAIRS)


def with_parities(pairs: DataFrame, sets: DataFrame, pred: Predicate) -> DataFrame:
    """Pairs that may still qualify by the parities of their sets' hashed elements. Two sets differ in as many elements
    as in parities at least, which bounds their overlap from above, and predicates only grow with it: none is lost."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in _batches(whole):
                words = Parities().of(batch).view(np.int64)
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(words[:, i]) for i in range(PARITY_WORDS))], names=["id", *names])

    names = [f"p{i}" for i in range(PARITY_WORDS)]
    made = sets.select("id", "elems", F.col("len").cast("bigint")).mapInArrow(run, ", ".join(f"{c} long" for c in ("id", *names)))
    a, b = (made.select(F.col("id").alias(f"id{i}"), *(F.col(c).alias(f"{c}_{i}") for c in names)) for i in (1, 2))
    unlike = sum((F.bit_count(F.col(f"{c}_1").bitwiseXOR(F.col(f"{c}_2"))) for c in names), F.lit(0))
    most = F.least("len1", "len2", F.floor((F.col("len1") + F.col("len2") - unlike) / 2))
    return pairs.join(a, "id1").join(b, "id2").where(pred.column(most, F.col("len1"), F.col("len2"))).select("id1", "id2", "len1", "len2")


def together(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Pairs with their overlap, counted where the sets lie together: a pair goes to the smallest id that meets its first
    one, so the sets of a group of alike ones travel there about once each, and not once a pair. sets: id, elems, and w
    (their weights) if overlaps are weighed."""
    pairs = pairs if hasattr(pairs, "staged_path") else stage(pairs, "join-pairs", tidy=True)
    rows, weighed = pairs.count(), "w" in sets.columns
    tasks = max(8, -(-rows // PAIRS_TOGETHER))
    meets = pairs.select(F.col("id1").alias("id"), F.col("id2").alias("other")).union(pairs.select("id2", "id1"))
    homes = meets.groupBy("id").agg(F.min("other").alias("other")).select(F.col("id").alias("id1"), F.least("id", "other").alias("home"))
    homes = stage(homes, "join-homes", tidy=True)
    homed = pairs.join(homes, "id1")
    # a home of very many pairs is dealt by their first ids; at most rows / PAIRS_TOGETHER rows
    large = pairs.join(homes, "id1").groupBy("home").agg(F.ceil(F.count("*") / PAIRS_TOGETHER).alias("parts")).where("parts > 1")
    homed = homed.join(F.broadcast(large), "home", "left").withColumn("part", F.pmod(F.xxhash64("id1", F.lit(23)), F.coalesce("parts", F.lit(1))))
    homed = stage(homed.select(F.pmod(F.xxhash64("home", "part"), F.lit(tasks)).alias("place"), "id1", "id2", "len1", "len2"), "join-homed", tidy=True)
    needs = homed.select(F.col("place").alias("spot"), F.explode(F.array("id1", "id2")).alias("id")).distinct()
    needs = stage(needs, "join-needs", tidy=True)
    there, usual = packed_sets(sets, needs)

    def count(part: pd.DataFrame, there: pd.DataFrame) -> pd.DataFrame:
        ids, sizes, flat, weight = unpacked_sets(there, weighed, usual)
        codes, offsets = np.unique(flat, return_inverse=True)[1], np.concatenate([[0], np.cumsum(sizes)])
        at = pd.DataFrame({"id": ids, "row": np.arange(len(ids))})
        met = part.merge(at.rename(columns={"id": "id1", "row": "row1"}), on="id1").merge(at.rename(columns={"id": "id2", "row": "row2"}), on="id2").sort_values("row1", kind="stable")
        first, second = met["row1"].to_numpy(), met["row2"].to_numpy()
        mark, both = np.zeros(len(flat) + 1, bool), np.zeros(len(met), np.int64)
        heads = np.flatnonzero(np.concatenate([[True], first[1:] != first[:-1]])) if len(met) else np.zeros(0, np.int64)
        for i, j in zip(heads, np.append(heads[1:], len(met))):
            own = codes[offsets[first[i]] : offsets[first[i] + 1]]
            mark[own] = True
            for k in range(i, j, 1000):
                code, owner = _pick(codes, offsets, second[k : min(j, k + 1000)])
                shared = mark[code]
                if weight is None:
                    both[k : min(j, k + 1000)] = np.bincount(owner[shared], minlength=min(j, k + 1000) - k)
                else:
                    np.add.at(both, k + owner[shared], _pick(weight, offsets, second[k : min(j, k + 1000)])[0][shared])
            mark[own] = False
        return pd.DataFrame({"id1": met["id1"], "id2": met["id2"], "isize": both, "len1": met["len1"], "len2": met["len2"]})

    schema = "id1 long, id2 long, isize long, len1 long, len2 long"
    return homed.groupBy("place").cogroup(there.groupBy("spot")).applyInPandas(trimmed(count), schema)


def packed_sets(sets: DataFrame, needs: DataFrame) -> tuple[DataFrame, tuple[np.ndarray, np.ndarray]]:
    """Sets (id, elems, w if they have it) for the spots that need them (spot, id): spot and payload, the sets that a
    batch sends there. Needs up to NEEDS_AT_HAND are looked up where the sets lie. Elements go as numbers, usual ones by
    the table usual (see usual_elements) and others by one that goes along. Gives the frame and usual."""
    weighed, near = "w" in sets.columns, needs.count() <= NEEDS_AT_HAND
    usual = usual_elements(sets)
    by_value = np.argsort(usual[0])
    ascending, many = usual[0][by_value], len(usual[0])
    if near:
        table = needs.orderBy("id").toArrow()
        keys, spots = (table.column(c).to_numpy() for c in ("id", "spot"))
    else:
        sets = sets.join(needs, "id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, total = [], 0
        for whole in batches:
            for batch in _batches(whole):
                ids = batch.column(0).to_numpy()
                if near:
                    first = np.searchsorted(keys, ids)
                    n = np.searchsorted(keys, ids, side="right") - first
                    rows = np.repeat(np.arange(len(ids)), n)
                    goes = spots[np.arange(len(rows)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first, n)]
                else:
                    rows, goes = np.arange(len(ids)), batch.column(batch.num_columns - 1).to_numpy()
                some, rows = np.unique(rows, return_inverse=True)
                lens = batch.column(1).value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
                offsets = np.concatenate([[0], np.cumsum(lens)])
                lists = [batch.column(i).flatten().to_numpy(zero_copy_only=False) for i in ((1, 2) if weighed else (1,))]
                held.append((ids[some], lens[some], rows, goes, *(_pick(x, offsets, some)[0] for x in lists)))
                total += len(held[-1][4])
                if total >= PACKED_ELEMENTS:
                    yield pack(held)
                    held, total = [], 0
        if held:
            yield pack(held)

    def pack(held: list[tuple[np.ndarray, ...]]) -> pa.RecordBatch:
        starts = np.cumsum([0, *(len(x[0]) for x in held[:-1])])
        rows = np.concatenate([x[2] + start for x, start in zip(held, starts)])
        ids, lens, _, goes, elems, *w = (np.concatenate(x) for x in zip(*held))
        offsets = np.concatenate([[0], np.cumsum(lens)])
        at = np.minimum(np.searchsorted(ascending, elems), max(0, many - 1))
        known = ascending[at] == elems if many else np.zeros(len(elems), bool)
        codes = np.zeros(len(elems), np.int64)
        codes[known] = by_value[at[known]]
        if weighed:
            known &= usual[1][codes] == w[0] if many else False
        rest = np.flatnonzero(~known)
        values, other = np.unique(elems[rest], return_inverse=True)
        if weighed:
            kinds, kind = np.unique(w[0][rest], return_inverse=True)
            both, other = np.unique(other * len(kinds) + kind, return_inverse=True)
            tables = [values[both // max(1, len(kinds))], kinds[both % max(1, len(kinds))]]
        else:
            tables = [values]
        codes[rest] = many + other
        order = np.argsort(goes, kind="stable")
        rows, goes, out = rows[order], goes[order], []
        edges = np.append(np.flatnonzero(np.diff(goes, prepend=-1)), len(goes))
        for i, j in zip(edges[:-1], edges[1:]):
            some = rows[i:j]
            code = _pick(codes, offsets, some)[0]
            own = code >= many
            used, place = np.unique(code[own] - many, return_inverse=True)
            code[own] = many + place
            lists = [ids[some], lens[some], code.astype(np.uint32)]
            lists += [np.diff(tables[0][used], prepend=0), *(x[used] for x in tables[1:])]
            data = zstandard.ZstdCompressor(level=1).compress(b"".join(by_place(x) for x in lists))
            out.append((goes[i], j - i, len(code), len(used), data))
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], kind) for k, kind in enumerate(kinds)], names=["spot", "n", "total", "used", "payload"])

    return sets.mapInArrow(lean(run), "spot long, n long, total long, used long, payload binary"), usual


def usual_elements(sets: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """The most frequent elements of a sample, the most frequent first, and the weight that each has most often (no
    weights without w). They only make packed sets smaller: any other elements do too, so a sample will do."""
    weighed, size = "w" in sets.columns, sets.agg(F.sum(F.size("elems"))).first()[0] or 0
    some = sets.where(F.pmod(F.xxhash64("id", F.lit(29)), F.lit(1 << 52)) < min(1.0, TUNE_ELEMENTS / max(1, size)) * (1 << 52))
    table = some.where(F.size("elems") <= TUNE_ELEMENTS // 10).select("elems", *(["w"] if weighed else [])).toArrow()
    elems, *w = (table.column(c).combine_chunks().flatten().to_numpy(zero_copy_only=False) if len(table) else np.zeros(0, np.int64) for c in table.column_names)
    weight = w[0] if weighed else np.zeros(len(elems), np.int64)
    order = np.lexsort((weight, elems))
    elems, weight = elems[order], weight[order]
    heads = np.flatnonzero(np.concatenate([[True], (elems[1:] != elems[:-1]) | (weight[1:] != weight[:-1])])) if len(elems) else np.zeros(0, np.int64)
    count, elems, weight = np.diff(np.append(heads, len(elems))), elems[heads], weight[heads]
    order = np.argsort(-count, kind="stable")
    first = np.sort(np.unique(elems[order], return_index=True)[1])[:USUAL]
    return elems[order][first], weight[order][first]


def unpacked_sets(there: pd.DataFrame, weighed: bool, usual: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray | None]:
    """ids, sizes, elements and weights of packed sets."""
    out = [(np.zeros(0, np.int64),) * 4]
    for n, total, used, data in zip(*(there[c] for c in ("n", "total", "used", "payload"))):
        data = zstandard.ZstdDecompressor().decompress(data)
        at = 16 * n + 4 * total
        code = from_places(data, np.uint32, total, 16 * n)
        values = np.concatenate([usual[0], np.cumsum(from_places(data, np.int64, used, at))])
        w = np.concatenate([usual[1], from_places(data, np.int64, used, at + 8 * used)])[code] if weighed else np.zeros(0, np.int64)
        out.append((from_places(data, np.int64, n, 0), from_places(data, np.int64, n, 8 * n), values[code], w))
    ids, sizes, elems, w = (np.concatenate(x) for x in zip(*out))
    return ids, sizes, elems, w if weighed else None


def equal_classes(sets: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """One set of each class of equal sets (smallest id), and id, class, len of all sets of classes of two or more; None
    without any. Sets are told apart by 128 bits of hashes and their size, so their elements are not shuffled."""
    keyed = sets.select("id", "len", F.xxhash64(F.lit(1), "elems").alias("h1"), F.xxhash64(F.lit(2), "elems").alias("h2"))
    classes = keyed.groupBy("h1", "h2", "len").agg(F.min("id").alias("class"), F.count("*").alias("n")).where("n > 1").drop("n")
    members = stage(keyed.join(classes, ["h1", "h2", "len"]).select("id", "class", "len"), "join-members")
    rows = members.count()
    if not rows:
        return sets, None
    lost = members.where("id <> class").select("id")
    return sets.join(broadcast_if_small(lost, rows, 8), "id", "left_anti"), members


def with_equal_sets(pairs: DataFrame, members: DataFrame, pred: Predicate) -> DataFrame:
    """Pairs of classes to pairs of all sets, with those inside a class that the predicate takes."""
    a, b = (members.select(F.col("id").alias(f"m{i}"), F.col("class").alias(f"id{i}")) for i in (1, 2))
    m1, m2 = F.coalesce("m1", "id1"), F.coalesce("m2", "id2")
    across = pairs.join(a, "id1", "left").join(b, "id2", "left").select(
        F.least(m1, m2).alias("id1"), F.greatest(m1, m2).alias("id2"), "isize",
        F.when(m1 > m2, F.col("len2")).otherwise(F.col("len1")).alias("len1"),
        F.when(m1 > m2, F.col("len1")).otherwise(F.col("len2")).alias("len2"),
    )
    x, y = members.select(F.col("id").alias("id1"), "class", "len"), members.select(F.col("id").alias("id2"), "class")
    inside = x.join(y, "class").where("id1 < id2").select("id1", "id2", F.col("len").alias("isize"), F.col("len").alias("len1"), F.col("len").alias("len2"))
    return across.unionByName(inside.where(pred.column(F.col("isize"), F.col("len1"), F.col("len2"))))


def verify_relational(pairs: DataFrame, rows_r: DataFrame, rows_s: DataFrame, pred: Predicate) -> DataFrame:
    """Overlaps counted by joining element rows; pairs without a common element count zero."""
    a = rows_r.select(F.col("id").alias("id1"), "elem")
    b = rows_s.select(F.col("id").alias("id2"), "elem")
    counted = pairs.select("id1", "id2").join(a, "id1").join(b, ["id2", "elem"]).groupBy("id1", "id2").agg(F.count("*").alias("isize"))
    both = pairs.join(counted, ["id1", "id2"], "left").withColumn("isize", F.coalesce("isize", F.lit(0)).cast("bigint"))
    return both.where(pred.column(F.col("isize"), F.col("len1"), F.col("len2"))).select(*PAIRS)


def _inline(scheme: Scheme, r: DataFrame, s: DataFrame, pred: Predicate, self_join: bool) -> DataFrame:
    """Sets travel with their signatures: no second join by id, a wider shuffle; for small sets."""
    a = scheme.signatures(r).join(r.select("id", "elems"), "id")
    b = a if self_join and pred.symmetric else scheme.signatures_right(s).join(s.select("id", "elems"), "id")
    on = [F.col("r.sig") == F.col("s.sig"), F.col("r.level") == F.col("s.level"), pred.size_column(F.col("len1"), F.col("len2"))]
    on += [F.col("id1") < F.col("id2")] if self_join else []
    joined = _sides(a, 1, "elems").alias("r").join(_sides(b, 2, "elems").alias("s"), on)
    checked = joined.withColumn("isize", overlap(F.col("elems1"), F.col("elems2"))).where(pred.column(F.col("isize"), F.col("len1"), F.col("len2")))
    return checked.select(*PAIRS).distinct()


def _counted(r: DataFrame, s: DataFrame, pred: Predicate, self_join: bool) -> DataFrame:
    """Identity scheme with counting: the number of shared signatures is the overlap, so nothing is looked up again."""
    a = r.select(F.col("id").alias("id1"), F.col("len").alias("len1"), F.explode("elems").alias("elem"))
    b = s.select(F.col("id").alias("id2"), F.col("len").alias("len2"), F.explode("elems").alias("elem"))
    joined = a.join(b, "elem").where(pred.size_column(F.col("len1"), F.col("len2")))
    joined = joined.where("id1 < id2") if self_join else joined
    counted = joined.groupBy("id1", "id2", "len1", "len2").agg(F.count("*").alias("isize"))
    return counted.where(pred.column(F.col("isize"), F.col("len1"), F.col("len2"))).select(*PAIRS)


def _join(r: DataFrame, s: DataFrame, pred: Predicate, scheme, verify: str, self_join: bool) -> DataFrame:
    scheme = resolve(scheme, pred, *([r] if self_join else [r, s]))
    if not scheme.supports(pred):
        raise UnsupportedPredicate(f"{scheme.name} does not serve {type(pred).__name__}")
    if not pred.empty_sets:
        r, s = r.where("len > 0"), s.where("len > 0")
    if isinstance(scheme, Identity) and verify == "count":
        return _counted(r, s, pred, self_join)
    lean = verify == "array" and self_join and pred.symmetric
    if lean:
        r, members = equal_classes(r.select("id", "elems", F.col("len").cast("bigint").alias("len")))
        s = r
    scheme = scheme.prepare(pred, *([r] if self_join else [r, s]))
    if verify == "inline":
        return _inline(scheme, r, s, pred, self_join)
    sig_r = scheme.signatures(r)
    # one and the same frame on both sides lets Spark shuffle it once
    sig_s = sig_r if self_join and pred.symmetric else scheme.signatures_right(s)
    near = (pred, Parities.fit(r)) if lean and hasattr(sig_r, "made_of") else None
    found = candidates(sig_r, sig_s, pred, self_join, near=near)
    if verify == "relational":
        rows = [x.select("id", F.explode("elems").alias("elem")) for x in (r, s)]
        return verify_relational(found, *rows, pred)
    if lean:
        # signatures are shuffled no longer than it takes to meet
        found = stage(found, "join-candidates", tidy=True)
        pairs = verify_together(found, r, pred, near is not None)
        return with_equal_sets(pairs, members, pred) if members is not None else pairs
    return verify_arrays(found, r, s, pred)


def set_similarity_join(r: DataFrame, s: DataFrame, pred: Predicate, scheme="auto", verify: str = "array") -> DataFrame:
    """All pairs (id1 of r, id2 of s) that satisfy the predicate: id1, id2, isize, len1, len2."""
    return _join(r, s, pred, scheme, verify, False)


def set_similarity_self_join(sets: DataFrame, pred: Predicate, scheme="auto", verify: str = "array") -> DataFrame:
    """All pairs id1 < id2 of one collection that satisfy the predicate."""
    return _join(sets, sets, pred, scheme, verify, True)


def brute_force(r: DataFrame, s: DataFrame, pred: Predicate, self_join: bool = True) -> DataFrame:
    """Every pair tested; ground truth for tests."""
    a = r.select(F.col("id").alias("id1"), F.col("len").alias("len1"), F.col("elems").alias("e1"))
    b = s.select(F.col("id").alias("id2"), F.col("len").alias("len2"), F.col("elems").alias("e2"))
    both = a.crossJoin(b).where("id1 < id2") if self_join else a.crossJoin(b)
    both = both.withColumn("isize", overlap(F.col("e1"), F.col("e2")))
    return both.where(pred.column(F.col("isize"), F.col("len1"), F.col("len2"))).select(*PAIRS)


def banded_union_join(sets: DataFrame, pred: Predicate) -> DataFrame:
    """Size bands spelled out: one join per level, united without duplicates. Test form of Banded."""
    from setsim.operators.schemes import TwoLevel, largest
    from setsim.plans.bands import size_bands

    out = None
    bands = size_bands(pred, largest(sets))
    for before, band in zip([None, *bands], bands):
        part = sets.where(F.col("len").between(before.low if before else band.low, band.high))
        level = set_similarity_self_join(part, Hamming(band.k), TwoLevel.preset(band.k))
        level = level.where(pred.column(F.col("isize"), F.col("len1"), F.col("len2")))
        out = level if out is None else out.unionByName(level)
    return out.distinct()


def completeness_violations(sets: DataFrame, pred: Predicate, scheme: Scheme) -> DataFrame:
    """Similar pairs that share no signature; empty for an exact scheme. Brute force, for samples."""
    sets = sets if pred.empty_sets else sets.where("len > 0")
    ready = scheme.prepare(pred, sets)
    sig = ready.signatures(sets)
    found = candidates(sig, sig, pred, True)
    return brute_force(sets, sets, pred).join(found.select("id1", "id2"), ["id1", "id2"], "left_anti")
