"""Near copies for the pipeline: all documents whose sets of five-word shingles have jaccard 0.8 or more.

Operator 3 leads: five-word fingerprints go through its Gray-order index, and what it links is checked exactly. At
jaccard 0.8, though, two 64-bit fingerprints differ in about ten bits, and in up to twenty by chance, so no radius with
blocks to match is free of loss. The pairs that the index does not reach are found by their shingles: with all sets in
one order, two similar sets share a shingle among the first n - ceil(0.8 n) + 1 of each. The order puts shingles that
are frequent in a sample last; which those are changes the work, never the pairs. Everything that meets is checked exactly,
in rounds: first what the index links and each document with the one that is first in most of its meetings; then, in
every meeting, each document outside the meeting's largest class with the document of another class whose parities are
nearest to its own; last, every pair of a meeting that is of two classes still. Parities, about as many as a set has
shingles, tell pairs that differ in too many: sets differ in at least as many elements as their parities do. They go
with the documents to the meetings. After the last round every pair that meets is of one class or checked, so none is
missed. Whole sets are made only of documents that have a pair to check. The pairs of the last round, whose number can
grow with the square of a group, never become rows: documents with a pair that passes the parities go with their sets to
groups, every pair of which is checked, and a group gives on a spanning forest of its links.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from setsim.llm.common import broadcast_if_small, chunks_of, drop_staged, known_id, lean, pieces, stage, staged, unit_of
from setsim.llm.components import components
from setsim.llm.exchange import SPACES, Rolling, spaced, window_hashes, word_hashes
from setsim.llm.simhash import SEED, fingerprint, hook, links

SHINGLE = 5
#: Least parities of a set; longer sets have a power of two, 0.75 to 1.5 times their size.
PARITIES = 64
#: Documents of the sample that tells frequent shingles, and how many of these are put last.
SAMPLE = 10_000
FREQUENT = 100_000
#: Documents of one fingerprint above which they are joined where they lie; there is one such at most in so many.
HOT = 1000
#: Rows of (shingle, document) of a task, about; pairs given on together.
TASK_ROWS = 250_000
PAIRS = 1 << 17
#: Rounds of nearest documents before the last one; they change the work, never the classes.
ROUNDS = 2
#: Words of a set's parities that go with it to its meetings; longer lists are folded.
BRIEF = 64
#: Parities of whole sets, as a multiple of those of the sketch; bytes of sets of a task, about.
FINE = 8
TASK_BYTES = 48 << 20
#: Letters of texts that are hashed together, about; a longer text is hashed alone.
CHUNK = 1 << 19

#: White space to spaces, and A-Z to a-z.
_PLAIN = SPACES.lower()


def shingled(texts: list[str | None]) -> list[np.ndarray]:
    """Hashes of the five-word shingles of whole texts in order, repeats included; a shorter text is one shingle, no word
    none. Texts are hashed together, words first, then stretches of words; A-Z counts as a-z."""
    return [x for some in chunks_of(texts, lambda t: len(t or ""), CHUNK) for x in _shingled(some)]


def _shingled(texts: list[str | None]) -> list[np.ndarray]:
    lines = [spaced(t.encode("utf-8", "replace"), _PLAIN) if t else b"" for t in texts]
    sizes = np.array([x.count(b" ") + 1 if x else 0 for x in lines], np.int64)
    raw = np.frombuffer(b" ".join(x for x in lines if x), np.uint8)
    if not len(raw):
        return [np.zeros(0, np.uint64) for _ in texts]
    gaps = np.flatnonzero(raw == 32)
    words = word_hashes(raw, np.concatenate([[0], gaps + 1]), np.concatenate([gaps, [len(raw)]]))
    begin = np.cumsum(sizes) - sizes
    count = np.where(sizes < SHINGLE, np.minimum(sizes, 1), sizes - SHINGLE + 1)
    edges = np.concatenate([[0], np.cumsum(count)])
    starts = np.arange(edges[-1]) + np.repeat(begin - edges[:-1], count)
    whole = np.repeat(sizes >= SHINGLE, count)
    hashes = np.empty(len(starts), np.uint64)
    hashes[whole] = window_hashes(words, starts[whole], SHINGLE)
    for i in np.flatnonzero((sizes > 0) & (sizes < SHINGLE)).tolist():
        hashes[edges[i]] = Rolling(words[begin[i] : begin[i] + sizes[i]]).slices(np.array([0]), sizes[i : i + 1])[0]
    return np.split(hashes, edges[1:-1])


def distinct(hashes: np.ndarray) -> np.ndarray:
    """Sorted distinct hashes."""
    x = np.sort(hashes)
    return x[np.concatenate([[True], x[1:] != x[:-1]])] if len(x) else x


def parities(x: np.ndarray, times: int = 1) -> np.ndarray:
    """Whether a set has an odd number of hashes of each remainder, as words of 64."""
    m = PARITIES
    while 4 * m < 3 * times * len(x):
        m *= 2
    return np.packbits(np.bincount((x & np.uint64(m - 1)).astype(np.int64), minlength=m) & 1).view(np.int64)


def folded(words: np.ndarray, most: int = BRIEF) -> np.ndarray:
    """Parities of fewer remainders: the upper half of the list upon the lower one, until at most so many words are left."""
    while len(words) > most:
        words = words[: len(words) // 2] ^ words[len(words) // 2 :]
    return words


def unlike(a: Column, b: Column) -> Column:
    """Remainders at which two sets' parities differ; the longer list is folded to the shorter one's remainders."""
    width = F.least(F.size(a), F.size(b))

    def folded(x: Column) -> Column:
        # sets of similar sizes have lists of one length, or one twice as long
        halves = F.zip_with(F.slice(x, F.lit(1), width), F.slice(x, width + 1, width), lambda u, v: u.bitwiseXOR(v))
        return F.when(F.size(x) > width, halves).otherwise(x)

    return F.aggregate(F.zip_with(folded(a), folded(b), lambda u, v: F.bit_count(u.bitwiseXOR(v))), F.lit(0), lambda s, n: s + n)


def frequent(docs: DataFrame) -> np.ndarray:
    """Shingles that several documents of a sample have, the most frequent last."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches):
            found = [distinct(x) for x in shingled(part.column(0).to_pylist())]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found).view(np.int64))], names=["h"])

    share = F.lit(min(1.0, SAMPLE / max(1, docs.count())))
    found = docs.where(unit_of("doc_id", 5) < share).select(F.col("text").cast("string")).mapInArrow(lean(run), "h long")
    rows = found.groupBy("h").agg(F.count("*").alias("n")).where("n > 2").orderBy(F.desc("n"), "h").limit(FREQUENT).collect()
    return np.array([r["h"] for r in reversed(rows)], np.int64).view(np.uint64)


SKETCH = pa.schema(
    [("doc_id", pa.int64()), ("digest", pa.binary()), ("fp", pa.int64()), ("n", pa.int64()), ("odd", pa.list_(pa.int64())), ("cut", pa.list_(pa.int64())), ("brief", pa.list_(pa.int64()))]
)


def sketches(docs: DataFrame, last: np.ndarray) -> DataFrame:
    """doc_id, digest of the set, fp (fingerprint), n (its size), odd (parities), cut: the shingles, in the common order,
    by which a similar set must meet it; brief: parities that go to the meetings."""
    by_hash = np.argsort(last)
    keys = last[by_hash]

    def cut(x: np.ndarray) -> np.ndarray:
        k = len(x) - (4 * len(x) + 4) // 5 + 1 if len(x) else 0
        if not len(keys) or not len(x):
            return x[:k]
        at = np.minimum(np.searchsorted(keys, x), len(keys) - 1)
        return x[np.argsort(np.where(keys[at] == x, by_hash[at] + 1, 0), kind="stable")[:k]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches):
            rows = []
            for all_ in shingled(part.column(1).to_pylist()):
                x = distinct(all_)
                fp = np.uint64(fingerprint(all_)).view(np.int64)
                odd = parities(x)
                rows.append((xxhash.xxh128_digest(x.tobytes(), SEED), int(fp), len(x), odd, cut(x).view(np.int64), folded(odd)))
            columns = [pa.array([r[k] for r in rows], SKETCH.field(1 + k).type) for k in range(6)]
            yield pa.RecordBatch.from_arrays([part.column(0), *columns], schema=SKETCH)

    return docs.select(known_id("doc_id").alias("doc_id"), F.col("text").cast("string")).mapInArrow(lean(run), "doc_id long, digest binary, fp long, n long, odd array<long>, cut array<long>, brief array<long>")


def shingle_sets(docs: DataFrame) -> DataFrame:
    """doc_id, set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches):
            sets = pa.array([distinct(x).view(np.int64) for x in shingled(part.column(1).to_pylist())], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([part.column(0), sets], names=["doc_id", "set"])

    return docs.mapInArrow(lean(run), "doc_id long, set array<long>")


def prefixes(sets: DataFrame) -> DataFrame:
    """key, id, n: the shingles of every set of n by which a similar one must meet it."""
    return sets.select(F.explode("cut").alias("key"), F.col("doc_id").alias("id"), F.col("n").cast("int").alias("n"))


def _by_key(batches: Iterator[pa.RecordBatch]) -> tuple[dict[str, np.ndarray], np.ndarray, np.ndarray]:
    """Columns of a task's rows in the order of key, n, id; starts and lengths of the meetings of two or more."""
    held = list(batches)
    if not held:
        return {}, np.zeros(0, np.int64), np.zeros(0, np.int64)
    rows = pa.Table.from_batches(held)
    cols = {c: rows.column(c).to_numpy() for c in rows.column_names}
    order = np.lexsort((cols["id"], cols["n"], cols["key"]))
    cols = {c: x[order] for c, x in cols.items()}
    key = cols["key"]
    starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
    sizes = np.diff(np.append(starts, len(key)))
    return cols, starts[sizes > 1], sizes[sizes > 1]


def shared(met: DataFrame, tasks: int) -> DataFrame:
    """The rows whose key some other row has too."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cols, starts, sizes = _by_key(batches)
        at = np.repeat(starts - np.cumsum(sizes) + sizes, sizes) + np.arange(sizes.sum())
        for i in range(0, len(at), PAIRS):
            yield pa.RecordBatch.from_arrays([pa.array(cols[c][at[i : i + PAIRS]]) for c in ("key", "id", "n")], names=["key", "id", "n"])

    return met.repartition(tasks, "key").mapInArrow(lean(run), "key long, id long, n int")


def _possible(cols: dict[str, np.ndarray], a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Whether rows a and b can be of a similar pair, by their sizes."""
    n = cols["n"].astype(np.int64)
    return (cols["id"][a] != cols["id"][b]) & (5 * np.minimum(n[a], n[b]) >= 4 * np.maximum(n[a], n[b]))


def firsts(met: DataFrame, tasks: int) -> DataFrame:
    """(a, b): every document b that meets another one, with the one that is first in most of its meetings."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cols, starts, sizes = _by_key(batches)
        inner = np.repeat(starts - np.cumsum(sizes - 1) + sizes - 1, sizes - 1) + np.arange((sizes - 1).sum()) + 1
        first = np.repeat(starts, sizes - 1)
        for i in range(0, len(inner), PAIRS):
            a, b = first[i : i + PAIRS], inner[i : i + PAIRS]
            ok = _possible(cols, a, b)
            pairs, n = np.unique(np.stack([cols["id"][a[ok]], cols["id"][b[ok]]]), axis=1, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[0]), pa.array(pairs[1]), pa.array(n.astype(np.int64))], names=["a", "b", "n"])

    counted = met.repartition(tasks, "key").mapInArrow(lean(run), "a long, b long, n long").groupBy("a", "b").agg(F.sum("n").alias("n"))
    return counted.groupBy("b").agg(F.max(F.struct("n", "a")).alias("best")).select(F.col("best.a").alias("a"), "b")


def _largest(group: np.ndarray, root: np.ndarray) -> np.ndarray:
    """For rows in the order of group, whether each is of the class that most rows of its group have."""
    order = np.lexsort((root, group))
    g, r = group[order], root[order]
    heads = np.flatnonzero(np.concatenate([[True], (g[1:] != g[:-1]) | (r[1:] != r[:-1])]))
    rows = np.diff(np.append(heads, len(g)))
    best = np.lexsort((-rows, g[heads]))
    first = best[np.concatenate([[True], np.diff(g[heads][best]) != 0])]
    return root == r[heads[first]][np.cumsum(np.concatenate([[False], group[1:] != group[:-1]]))]


def mixed(rows: DataFrame, tasks: int) -> DataFrame:
    """The rows whose key some row of another root has too."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cols, starts, sizes = _by_key(batches)
        if not len(starts):
            return
        kept = np.repeat(starts - np.cumsum(sizes) + sizes, sizes) + np.arange(sizes.sum())
        root, begins = cols["root"][kept], np.cumsum(sizes) - sizes
        some = np.repeat(np.maximum.reduceat(root, begins) != np.minimum.reduceat(root, begins), sizes)
        kept = kept[some]
        for i in range(0, len(kept), PAIRS):
            yield pa.RecordBatch.from_arrays([pa.array(cols[c][kept[i : i + PAIRS]]) for c in ("key", "id", "n", "root")], names=["key", "id", "n", "root"])

    return rows.repartition(tasks, "key").mapInArrow(lean(run), "key long, id long, n int, root long")


def _differing(flat: np.ndarray, at: np.ndarray, width: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Parities in which rows x and y differ, the longer list folded to the shorter one's remainders."""
    out = np.zeros(len(x), np.int64)
    low = np.minimum(width[x], width[y])
    for w in np.unique(low):
        some = np.flatnonzero(low == w)
        for i in range(0, len(some), max(1, (1 << 20) // int(w))):
            part = some[i : i + max(1, (1 << 20) // int(w))]
            total = np.zeros((len(part), int(w)), np.uint64)
            for rows in (x[part], y[part]):
                for k in range(0, int(width[rows].max()), int(w)):
                    more = np.flatnonzero(width[rows] > k)
                    total[more] ^= flat[at[rows[more]][:, None] + k + np.arange(w)]
            out[part] = np.bitwise_count(total).sum(axis=1, dtype=np.int64)
    return out


def _meetings(key: np.ndarray, id_: np.ndarray, n: np.ndarray, root: np.ndarray, like: Callable) -> Iterator[tuple[np.ndarray, ...]]:
    """Rows (x, y) of one key and unlike root that can be of a similar pair by their sizes and by like(x, y), a lower
    bound of the elements in which they differ; with it, in parts. x is never of its meeting's largest class, and if y
    is not either, the pair comes both ways. Rows are in the order of key and n."""
    group = np.cumsum(np.concatenate([[0], key[1:] != key[:-1]]))
    asks = np.flatnonzero(~_largest(group, root))
    # in the order of group and size, the partners that a size allows are a stretch
    place = (group << 32) + n
    low = np.searchsorted(place, (group[asks] << 32) + -(-4 * n[asks] // 5))
    count = np.searchsorted(place, (group[asks] << 32) + 5 * n[asks] // 4, side="right") - low
    total = np.concatenate([[0], np.cumsum(count)])
    i = 0
    while i < len(asks):
        j = max(i + 1, int(np.searchsorted(total, total[i] + 8 * PAIRS, side="right")) - 1)
        x = np.repeat(asks[i:j], count[i:j])
        y = np.arange(total[j] - total[i]) - np.repeat(total[i:j] - total[i], count[i:j]) + np.repeat(low[i:j], count[i:j])
        i = j
        ok = (root[x] != root[y]) & (id_[x] != id_[y])
        x, y = x[ok], y[ok]
        far = like(x, y)
        ok = 9 * far <= n[x] + n[y]
        yield x[ok], y[ok], far[ok]


def _lists(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Values, starts and lengths of a column of lists of longs."""
    lists = column.combine_chunks()
    lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
    ends = lists.offsets.to_numpy().astype(np.int64)
    return lists.values.to_numpy().view(np.uint64), ends[:-1], np.diff(ends)


def _met(batches: Iterator[pa.RecordBatch], lists: str) -> tuple[np.ndarray, ...] | None:
    """key, id, n, root of a task's rows in the order of key, n, id, and values, starts and lengths of a column of lists."""
    held = list(batches)
    if not held or not sum(b.num_rows for b in held):
        return None
    table = pa.Table.from_batches(held)
    del held
    key, id_, n, root = (table.column(c).to_numpy() for c in ("key", "id", "n", "root"))
    flat, at, width = _lists(table.column(lists))
    order = np.lexsort((id_, n, key))
    return key[order], id_[order], n[order].astype(np.int64), root[order], flat, at[order], width[order]


def nearest(rows: DataFrame, tasks: int) -> DataFrame:
    """Distinct pairs (a < b): in every meeting, each document that is not of its largest class with the one of unlike
    root whose parities are nearest, if these and the sizes allow a similar pair. rows: key, id, n, root, brief."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met = _met(batches, "brief")
        if met is None:
            return
        key, id_, n, root, flat, at, width = met
        for x, y, far in _meetings(key, id_, n, root, lambda x, y: _differing(flat, at, width, x, y)):
            if not len(x):
                continue
            by = np.lexsort((far, x))
            by = by[np.concatenate([[True], np.diff(x[by]) != 0])]
            a, b = id_[x[by]], id_[y[by]]
            pairs = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)]), axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[0]), pa.array(pairs[1])], names=["a", "b"])

    return rows.repartition(tasks, "key").mapInArrow(lean(run), "a long, b long").distinct()


def _numbered(*columns: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Every row's number of its values, and the first row of each number."""
    order = np.lexsort(columns)
    if not len(order):
        return order, order
    new = np.concatenate([[True], np.any([c[order[1:]] != c[order[:-1]] for c in columns], axis=0)])
    number = np.empty(len(order), np.int64)
    number[order] = np.cumsum(new) - 1
    return number, order[new]


def asking(rows: DataFrame, tasks: int) -> DataFrame:
    """The documents that have pairs to check, in groups: distinct key, id, root. In every meeting the pairs of unlike
    root that sizes and parities allow to be similar are joined, and what hangs together goes to a group named by its
    smallest id, so that two documents that meet often are in few groups together. rows: key, id, n, root, brief."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met = _met(batches, "brief")
        if met is None:
            return
        key, id_, n, root, flat, at, width = met
        label = np.arange(len(key))
        for x, y, _ in _meetings(key, id_, n, root, lambda x, y: _differing(flat, at, width, x, y)):
            hook(label, x, y)
        home = id_.copy()
        np.minimum.at(home, label, id_)
        home = home[label]
        some = np.flatnonzero(np.bincount(label, minlength=len(key))[label] > 1)
        _, first = _numbered(home[some], id_[some], root[some])
        some = some[first]
        for i in range(0, len(some), PAIRS):
            yield pa.RecordBatch.from_arrays([pa.array(c[some[i : i + PAIRS]]) for c in (home, id_, root)], names=["key", "id", "root"])

    return rows.repartition(tasks, "key").mapInArrow(lean(run), "key long, id long, root long").distinct()


def _together(flat: np.ndarray, at: np.ndarray, width: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Common elements of the sorted lists x and y."""
    out = np.zeros(len(x), np.int64)
    for i in range(0, len(x), 2000):
        u, v = x[i : i + 2000], y[i : i + 2000]
        taken = []
        for rows in (u, v):
            size = width[rows]
            owner = np.repeat(np.arange(len(rows)), size)
            taken.append((owner, flat[np.repeat(at[rows] - np.cumsum(size) + size, size) + np.arange(size.sum())]))
        owner, element = (np.concatenate(c) for c in zip(*taken))
        order = np.lexsort((element, owner))
        owner, element = owner[order], element[order]
        # a set has no element twice, so equal neighbours are one of either list
        same = (owner[1:] == owner[:-1]) & (element[1:] == element[:-1])
        out[i : i + 2000] = np.bincount(owner[1:][same], minlength=len(u))
    return out


def linked(rows: DataFrame, tasks: int) -> DataFrame:
    """Links (a, b) that join all documents of a group which have jaccard 0.8 or more: every pair of two roots is checked
    where its sets lie, and a task gives on a spanning forest of its links, so its rows are no more than its documents.
    rows: key, id, n, root, set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met = _met(batches, "set")
        if met is None:
            return
        key, id_, n, root, flat, at, width = met
        # a document's set is there once a group; one of its rows stands for them
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(flat)])
        digest = sums[at + width] - sums[at]
        same, first = _numbered(id_.view(np.uint64), digest, width.astype(np.uint64))
        odd = [parities(flat[at[r] : at[r] + width[r]], FINE) for r in first]
        long = np.array([len(o) for o in odd])
        words, begin = np.concatenate(odd).view(np.uint64), np.concatenate([[0], np.cumsum(long)[:-1]])
        ids, node = np.unique(id_[first], return_inverse=True)
        label, seen = np.arange(len(ids)), np.zeros(0, np.int64)
        for x, y, _ in _meetings(key, id_, n, root, lambda x, y: _differing(words, begin, long, same[x], same[y])):
            x, y = np.minimum(same[x], same[y]), np.maximum(same[x], same[y])
            code = np.setdiff1d(x * len(first) + y, seen)
            seen = np.union1d(seen, code)
            x, y = code // len(first), code % len(first)
            for i in range(0, len(x), PAIRS):
                u, v = x[i : i + PAIRS], y[i : i + PAIRS]
                apart = label[node[u]] != label[node[v]]
                u, v = u[apart], v[apart]
                both = _together(flat, at[first], width[first], u, v)
                ok = 9 * both >= 4 * (width[first[u]] + width[first[v]])
                hook(label, node[u[ok]], node[v[ok]])
        moved = np.flatnonzero(label != np.arange(len(ids)))
        yield pa.RecordBatch.from_arrays([pa.array(ids[label[moved]]), pa.array(ids[moved])], names=["a", "b"])

    return rows.repartition(tasks, "key").mapInArrow(lean(run), "a long, b long").distinct()


def alike(one: DataFrame, by_fp: DataFrame) -> DataFrame:
    """(a, b): every document b with the first one of its fingerprint; by_fp has fp, id and its number of documents n."""
    hot = by_fp.where(F.col("n") > HOT).select("fp", "id")
    hot = broadcast_if_small(hot, hot.count(), 16)
    few = by_fp.where(F.col("n").between(2, HOT)).select("fp", "id")
    docs = one.select("fp", F.col("doc_id").alias("b"))
    found = docs.join(hot, "fp").union(docs.join(hot, "fp", "left_anti").join(few, "fp"))
    return found.select(F.col("id").alias("a"), "b")


def checked(pairs: DataFrame, sketch: DataFrame, docs: DataFrame) -> DataFrame:
    """The pairs whose sets have jaccard 0.8 or more."""
    sizes = sketch.select("doc_id", "n", "odd")
    left, right = (sizes.toDF(c, f"n_{c}", f"odd_{c}") for c in "ab")
    sized = pairs.where("a <> b").join(left, "a").join(right, "b").where(5 * F.least("n_a", "n_b") >= 4 * F.greatest("n_a", "n_b"))
    near = sized.where(9 * unlike(F.col("odd_a"), F.col("odd_b")) <= F.col("n_a") + F.col("n_b")).select("a", "b").distinct()
    pairs = stage(near, "nearcopies-pairs")
    ids = stage(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct(), "nearcopies-ids")
    texts = docs.select(known_id("doc_id").alias("doc_id"), F.col("text").cast("string").alias("text"))
    used = stage(shingle_sets(texts.join(broadcast_if_small(ids, ids.count(), 8), "doc_id", "left_semi")), "nearcopies-used")
    left, right = (used.toDF(c, f"set_{c}") for c in "ab")
    both = F.size(F.array_intersect("set_a", "set_b")).cast("long")
    similar = 9 * both >= 4 * (F.size("set_a").cast("long") + F.size("set_b"))
    return pairs.join(left, "a").join(right, "b").where(similar).select("a", "b")


def every(asked: DataFrame, docs: DataFrame) -> DataFrame:
    """Links that join all similar documents of a group, for rows from asking."""
    ids = stage(asked.select(F.col("id").alias("doc_id")).distinct(), "nearcopies-ids")
    texts = docs.select(known_id("doc_id").alias("doc_id"), F.col("text").cast("string").alias("text"))
    used = stage(shingle_sets(texts.join(broadcast_if_small(ids, ids.count(), 8), "doc_id", "left_semi")), "nearcopies-used")
    rows = asked.join(used.toDF("id", "set"), "id").withColumn("n", F.size("set"))
    size = asked.join(used.select(F.col("doc_id").alias("id"), F.size("set").alias("n")), "id").agg(F.sum("n").cast("long")).first()[0] or 0
    return linked(rows.select("key", "id", "n", "root", "set"), max(8, -(-8 * size // TASK_BYTES)))


def classes(docs: DataFrame) -> DataFrame:
    """doc_id, component_id: the smallest doc_id reachable over pairs of jaccard 0.8 or more, for every row.

    Null and wordless texts are one class. Repeated rows have one class; rows of one doc_id with different texts link
    what any of them links. A null id counts as larger than all others and is the largest long but one here. Other
    columns are ignored; an empty table gives no row.
    """
    sketch = stage(sketches(docs, frequent(docs)), "nearcopies-sketch")
    distinct = stage(sketch.groupBy("digest").agg(F.min("doc_id").alias("id")), "nearcopies-distinct")
    rows = stage(sketch.select("doc_id", "digest").join(distinct, "digest"), "nearcopies-rows")
    copies = stage(rows.where("doc_id <> id").select("doc_id", "digest").distinct(), "nearcopies-copies")
    one = sketch.join(broadcast_if_small(copies, copies.count(), 32), ["doc_id", "digest"], "left_anti")

    total = one.agg(F.sum(F.size("cut")).alias("n")).first()["n"] or 0
    tasks = max(8, -(-total // TASK_ROWS))
    met = stage(shared(prefixes(one), tasks), "nearcopies-shared")
    by_fp = stage(one.groupBy("fp").agg(F.min("doc_id").alias("id"), F.count("*").alias("n")), "nearcopies-fingerprints")
    indexed = links(by_fp.select("fp", "id"), by_fp.count())
    close = stage(checked(indexed.union(alike(one, by_fp)).union(firsts(met, tasks)), one, docs), "nearcopies-close")
    roots, tried, briefs = components(close), None, one.select(F.col("doc_id").alias("id"), "brief").distinct()

    def rooted(met: DataFrame) -> DataFrame:
        return met.join(roots.withColumnRenamed("node", "id"), "id", "left").withColumn("root", F.coalesce("root", "id"))

    for left in range(ROUNDS, -1, -1):
        met = stage(mixed(rooted(met).select("key", "id", "n", "root"), tasks).drop("root"), "nearcopies-mixed")
        known = rooted(met).join(briefs, "id").select("key", "id", "n", "root", "brief")
        if left:
            pairs = nearest(known, tasks)
            pairs = stage(pairs.join(tried, ["a", "b"], "left_anti") if tried else pairs, "nearcopies-untried")
            more, tried = checked(pairs, one, docs), tried.union(pairs) if tried else pairs
        else:
            more = every(stage(asking(known, tasks), "nearcopies-asking"), docs)
        more = stage(more, "nearcopies-close")
        if more.take(1):
            close = close.union(more)
            roots = components(close)
    return rows.join(roots.withColumnRenamed("node", "id"), "id", "left").select("doc_id", F.coalesce("root", "id").alias("component_id"))


def keep_first(docs: DataFrame) -> DataFrame:
    """The rows of docs whose document is the smallest of its class, all columns. Rows with one doc_id stay together,
    rows without one stay."""
    mark = staged()
    found = classes(docs)
    lost = stage(found.where("doc_id <> component_id").select(F.col("doc_id").alias("lost_id")).distinct(), "nearcopies-lost")
    drop_staged(docs.sparkSession, mark, lost)
    small = broadcast_if_small(lost, lost.count(), 8)
    return docs.join(small, docs["doc_id"] == small["lost_id"], "left_anti")
