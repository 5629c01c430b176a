"""Mixture-controlled packing of tokenised documents into fixed-length sequences.

Every source is a queue of tokens. A window (64 sequences unless told otherwise) is filled from the queues in a
fixed round: a queue's quantum is its target share of the window, and what it could not be granted in whole tokens
is its deficit, which later windows repay. The grants have a closed form. With cum(s) the target share of the queues
up to s, the queues up to s have been granted floor(cum(s) * t) of the first t tokens, so a queue's deficit stays
below one token at every window boundary, in whichever partition the window is filled, and any task can place any
document on its own. No token crosses the network: a document is cut where its tokens stand.

A queue that runs dry leaves the round and the others share its quantum by weight (a new phase), so every token is
packed exactly once. Without weights the target shares are the sources' own shares, and all queues end together.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from setsim.llm.common import broadcast_if_small, chunks_of, lean, stage, table

SEQUENCE = 1024
WINDOW_SEQUENCES = 64
END_ID = 0
#: Characters tokenised between two output batches.
BATCH_CHARS = 1 << 21

STAGED = "doc_id long, source string, queue string, lane int, pos long, n long, ids binary"
PIECES = (
    "doc_id long, source string, start long, length long, ids_crc32 long, doc_tokens long, "
    "sequence_id long, offset long, window_id long, ids binary"
)


class Tokens:
    """Token ids of _tokenizer_assets' byte-level BPE.

    ``engine="ranks"`` runs the same vocabulary and split pattern in tiktoken, which gives the same ids at a quarter
    of the CPU time; texts that hold the special token's string go through tokenizers. ``engine="json"`` always does.
    """

    def __init__(self, folder: str | None = None, engine: str = "ranks"):
        import base64

        from setsim import _tokenizer_assets
        from tokenizers import Tokenizer

        path = _tokenizer_assets.path if folder is None else lambda name: f"{folder}/{name}"
        self.slow = Tokenizer.from_file(path("byte_bpe_50k.json"))
        self.special = "<|endoftext|>"
        self.fast = None
        if engine == "ranks":
            import tiktoken

            with open(path("byte_bpe_50k.tiktoken"), "rb") as f:
                ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self.fast = tiktoken.Encoding(
                "byte_bpe_50k", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}
            )

    def __call__(self, text: str) -> list[int]:
        if self.fast is None or self.special in text:
            return self.slow.encode(text, add_special_tokens=False).ids
        return self.fast.encode_ordinary(text)


def _clean(text: str | None) -> str:
    return "" if text is None else text.encode("utf-8", "replace").decode()


def tokenise(docs: DataFrame, folder: str | None = None, engine: str = "ranks") -> DataFrame:
    """One row per document with its ids (16 bit, little-endian) and its place in its source's queue of this lane."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = Tokens(folder, engine)
        lane, at = TaskContext.get().partitionId(), {}
        for batch in batches:
            rows = zip(*(batch.column(i).to_pylist() for i in range(3)))
            for part in chunks_of(rows, lambda r: len(r[1] or ""), BATCH_CHARS):
                out = []
                for doc_id, text, source in part:
                    ids = np.array([*encode(_clean(text)), END_ID], "<u2").tobytes()
                    queue = "-" if source is None else "s" + source
                    n = len(ids) // 2
                    out.append((doc_id, source, queue, lane, at.get(queue, 0), n, ids))
                    at[queue] = at.get(queue, 0) + n
                yield _batch(out, STAGED_ARROW)

    return docs.select(F.col("doc_id").cast("long"), "text", F.col("source").cast("string")).mapInArrow(lean(run), STAGED)


STAGED_ARROW = pa.schema([
    ("doc_id", pa.int64()), ("source", pa.string()), ("queue", pa.string()), ("lane", pa.int32()),
    ("pos", pa.int64()), ("n", pa.int64()), ("ids", pa.binary()),
])
PIECES_ARROW = pa.schema([
    ("doc_id", pa.int64()), ("source", pa.string()), ("start", pa.int64()), ("length", pa.int64()),
    ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64()),
    ("window_id", pa.int64()), ("ids", pa.binary()),
])


def _batch(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    columns = zip(*rows) if rows else [[] for _ in schema]
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema)], schema=schema)


class Schedule:
    """Grants of all windows: queue totals -> phases of (start token, length, {queue: (cum before, amount)})."""

    def __init__(self, totals: dict[str, int], weights: dict[str, float] | None = None, window: int = SEQUENCE * 64):
        self.window, self.phases, at = window, [], 0
        left = {q: n for q, n in sorted(totals.items()) if n > 0}
        share = {q: Fraction(str((weights or {}).get(q, 1))) if weights else Fraction(n) for q, n in left.items()}
        if any(share[q] <= 0 for q in left):
            raise ValueError("every source needs a weight over zero")
        given = dict.fromkeys(left, 0)
        while left:
            rate = min(left[q] / share[q] for q in left)
            amount = {q: min(left[q], int(share[q] * rate)) for q in left}
            if not any(amount.values()):
                amount = {q: min(1, n) for q, n in left.items()}
            self.phases.append((at, sum(amount.values()), self._groups(amount, given)))
            at += sum(amount.values())
            given = {q: given[q] + amount.get(q, 0) for q in given}
            left = {q: left[q] - amount[q] for q in left if left[q] > amount[q]}
        self.total = at

    def _groups(self, amount: dict[str, int], given: dict[str, int]) -> list[tuple]:
        """Queues in round order; those with a quantum below two tokens share one queue, so that grants never shrink."""
        total = sum(amount.values())
        groups = [[n, [q]] for q, n in amount.items() if n]
        groups.sort(key=lambda g: (g[0], g[1]))
        while len(groups) > 1 and groups[0][0] * self.window < 2 * total:
            n, members = groups.pop(0)
            groups[0] = [groups[0][0] + n, members + groups[0][1]]
            groups.sort(key=lambda g: (g[0], g[1]))
        groups.sort(key=lambda g: g[1])
        out, before = [], 0
        for n, members in groups:
            inner = 0
            for q in members:
                # queue, its first token in this phase, its offset in the shared queue, cum before, the queue's amount
                out.append((q, given[q], inner, amount[q], before, n))
                inner += amount[q]
            before += n
        return out

    def of(self, queue: str) -> list[tuple]:
        return [
            (first, first + own, start, length, inner, before, n)
            for start, length, groups in self.phases
            for q, first, inner, own, before, n in groups
            if q == queue
        ]

    def place(self, parts: list[tuple], a: int, b: int) -> Iterator[tuple[int, int, int]]:
        """(start in queue, length, global token) of the cuts of a queue's tokens a..b at windows."""
        w = self.window
        for first, end, start, length, inner, before, n in parts:
            lo, hi = max(a, first), min(b, end)
            if lo >= hi:
                continue
            x, stop = lo - first + inner, hi - first + inner
            granted = lambda t: (before + n) * t // length - before * t // length
            edge = lambda k: min(max(k * w - start, 0), length)
            k = (start + x * length // n) // w
            while granted(edge(k)) > x:
                k -= 1
            while granted(edge(k + 1)) <= x:
                k += 1
            while x < stop:
                t, u = edge(k), edge(k + 1)
                c, d = granted(t), granted(u)
                y = min(stop, d)
                if y > x:
                    place = t + (before * u // length - before * t // length) + x - c
                    yield x - inner + first, y - x, start + place
                    x = y
                k += 1


def pack(
    docs: DataFrame,
    weights: dict[str, float] | None = None,
    sequence: int = SEQUENCE,
    window_sequences: int = WINDOW_SEQUENCES,
    folder: str | None = None,
    engine: str = "ranks",
    keep_ids: bool = True,
) -> DataFrame:
    """Pieces of documents with their place in the packed sequences.

    docs: doc_id, text, source, and any other columns, which are ignored. weights: target shares by source, None for
    the sources' own shares; a null source is the key None. Null text is an empty one; each document ends with id 0,
    so no document is without a piece. Repeated rows are packed as often as they come. An empty table gives no piece.
    Sequences follow each other without a gap; only the last may be shorter and is padded.

    Of the data, the driver sees one total per source; the offsets of lanes (input partitions) by source are
    broadcast only if small, else joined.
    """
    staged = stage(tokenise(docs, folder, engine), "packing-tokens")
    sums = staged.groupBy("queue", "lane").agg(F.sum("n").alias("lane_n"))
    order = Window.partitionBy("queue").orderBy("lane").rowsBetween(Window.unboundedPreceding, -1)
    offsets = stage(
        sums.select("queue", "lane", "lane_n", F.coalesce(F.sum("lane_n").over(order), F.lit(0)).alias("base")),
        "packing-offsets",
    )
    totals, rows = {}, 0
    for r in offsets.groupBy("queue").agg(F.sum("lane_n").alias("n"), F.count("*").alias("rows")).collect():
        totals[r["queue"]] = r["n"]
        rows += r["rows"]
    named = None if weights is None else {"-" if k is None else "s" + k: v for k, v in weights.items()}
    schedule = Schedule(totals, named, sequence * window_sequences)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: dict[str, list] = {}
        for batch in batches:
            cols = {c: batch.column(c) for c in batch.schema.names}
            plain = zip(*(cols[c].to_pylist() for c in ("doc_id", "source", "queue", "pos", "base")))
            out, size = [], 0
            for i, (doc_id, source, queue, pos, base) in enumerate(plain):
                ids = np.frombuffer(cols["ids"][i].as_buffer(), "<u2")
                at = base + pos
                if queue not in parts:
                    parts[queue] = schedule.of(queue)
                for x, n, g in schedule.place(parts[queue], at, at + len(ids)):
                    while n:
                        m = min(n, sequence - g % sequence)
                        piece = ids[x - at : x - at + m].astype("<u4").tobytes()
                        out.append((
                            doc_id, source, x - at, m, zlib.crc32(piece), len(ids), g // sequence, g % sequence,
                            g // schedule.window, piece if keep_ids else None,
                        ))
                        size += m
                        x, n, g = x + m, n - m, g + m
                if size > 1 << 20:
                    yield _batch(out, PIECES_ARROW)
                    out, size = [], 0
            if out:
                yield _batch(out, PIECES_ARROW)

    small = broadcast_if_small(offsets.select("queue", "lane", "base"), rows, 64)
    return staged.join(small, ["queue", "lane"]).mapInArrow(lean(run), PIECES)


def sequences(pieces: DataFrame) -> DataFrame:
    """The packed sequences themselves: sequence_id, length, ids (array of int) and the documents in order."""
    part = F.struct("offset", "ids", "doc_id", "start", "length")
    sorted_parts = F.array_sort(F.collect_list(part))
    joined = pieces.groupBy("sequence_id").agg(sorted_parts.alias("parts"), F.sum("length").alias("length"))

    def ids(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("sequence_id", pa.int64()), ("length", pa.int64()), ("ids", pa.list_(pa.int32())), ("doc_ids", pa.list_(pa.int64()))])
        for batch in batches:
            rows = [
                (r["sequence_id"], r["length"], np.frombuffer(b"".join(p["ids"] for p in r["parts"]), "<i4").tolist(), [p["doc_id"] for p in r["parts"]])
                for r in batch.to_pylist()
            ]
            yield _batch(rows, schema)

    return joined.mapInArrow(ids, "sequence_id long, length long, ids array<int>, doc_ids array<long>")


def op5_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "source")
    return pack(docs, keep_ids=False).drop("ids")
