"""Substring deduplication on words with repeated-phrase automata.

A word is removed if it lies in a window of 13 words that also starts in a document with a smaller id. The anchor
exchange (exchange.py) leaves windows whose anchor (a 5-word phrase) several documents hold. Lanes send the 96-bit
hashes of their distinct such windows with the smallest document that has each; buckets confirm the recurring ones and
say which start in an earlier document elsewhere.

Then every chunk of a lane is a shard with an automaton of its own: the confirmed phrases that its documents need,
compiled with pyahocorasick. Of a longer recurring passage only every thirteenth window and the last are compiled,
which cover the same words. All the chunk's documents are streamed through the automaton, which locates every
occurrence of every phrase, in whichever document; an occurrence counts unless it stands in the one document in which
the phrase starts first. So a phrase is shipped and compiled once a shard, however many documents repeat it, and an
automaton is bounded by the text of its chunk.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from setsim.llm import exchange as ex
from setsim.llm.common import plain_id, table

WINDOW = 13
ANCHOR = 5
#: Bytes of a word and the space behind it, about; only to size buckets.
WORD_BYTES = 6
RESULT = "doc_id long, n_words long, n_removed long, kept_sha256 string, kept array<struct<start:int,end:int>>"
#: Text bytes of the documents that share an automaton, about.
CHUNK = 1 << 20
#: Phrases that no document is exempt from.
NOBODY = None


class Lane:
    """Words of a lane's documents: one line of text with single spaces, word offsets, symbols for the exchange."""

    def __init__(self, docs: pd.DataFrame):
        docs = docs.sort_values("doc_id", kind="stable")
        self.docs, self.number = docs, int(docs["lane"].iloc[0])
        texts = [ex.spaced(t.encode("utf-8", "replace")) if isinstance(t, str) else b"" for t in docs["text"]]
        sizes = np.array([t.count(b" ") + 1 if t else 0 for t in texts], np.int64)
        self.line = b" ".join(t for t in texts if t)
        raw = np.frombuffer(self.line, np.uint8)
        gaps = np.flatnonzero(raw == 32)
        self.starts = np.concatenate([[0], gaps + 1]) if sizes.sum() else np.zeros(0, np.int64)
        self.ends = np.concatenate([gaps, [len(raw)]]) if sizes.sum() else np.zeros(0, np.int64)
        edges = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
        self.symbols = ex.Symbols(docs["doc_id"].to_numpy(np.int64), edges, ex.word_hashes(raw, self.starts, self.ends))
        self.anchors = ex.find_anchors(self.symbols, WINDOW, ANCHOR)

    def text(self, start: int, end: int) -> bytes:
        """Words start .. end - 1, joined by one space."""
        return self.line[self.starts[start] : self.ends[end - 1]] if end > start else b""

    def claims(self, flags: dict[int, bytes], bits: int) -> ex.WindowClaims:
        again, _ = ex.recurring(self.anchors, flags, bits)
        return ex.WindowClaims(self.symbols, self.anchors.windows(again), WINDOW)

    def chunks(self) -> Iterator[tuple[int, int]]:
        """Ranges of documents with about CHUNK bytes of text."""
        edges, begin = self.symbols.edges, 0
        for i in range(1, len(edges)):
            if i == len(edges) - 1 or self.starts[min(edges[i + 1], len(self.starts)) - 1] - self.starts[min(edges[begin], len(self.starts) - 1)] > CHUNK:
                yield begin, i
                begin = i


def phrases_of(w: ex.WindowClaims, gone: np.ndarray, earlier: np.ndarray) -> list[tuple[int, int | None]]:
    """(window start, exempt document) of the phrases to compile out of some windows (a mask of all); runs of removable
    windows are thinned out."""
    starts, which, owner = w.starts[gone], w.which[gone], w.owner[gone]
    if not len(starts):
        return []
    run = np.ones(len(starts), bool)
    run[1:] = (np.diff(starts) != 1) | (owner[1:] != owner[:-1])
    head = np.maximum.accumulate(np.where(run, starts, 0))
    last = np.append(run[1:], True)
    keep = ((starts - head) % WINDOW == 0) | last
    _, one = np.unique(which[keep], return_index=True)
    at, kind = starts[keep][one], which[keep][one]
    return [(s, NOBODY if e else int(f)) for s, e, f in zip(at.tolist(), earlier[kind].tolist(), w.first[kind].tolist())]


def compile_phrases(lane: Lane, phrases: list[tuple[int, int | None]]):
    """The shard's automaton. Words keep their bytes, one character each; a phrase has a space at both ends."""
    machine = ahocorasick.Automaton()
    for start, exempt in phrases:
        machine.add_word(f" {lane.text(start, start + WINDOW).decode('latin-1')} ", (exempt,))
    if phrases:
        machine.make_automaton()
    return machine


def locate(lane: Lane, machine, begin: int, end: int, depth: np.ndarray) -> None:
    """Count the occurrences of phrases over every word, by streaming documents begin .. end - 1 through the automaton."""
    edges = lane.symbols.edges
    for i in range(begin, end):
        a, b = int(edges[i]), int(edges[i + 1])
        if b - a < WINDOW:
            continue
        doc_id = int(lane.symbols.ids[i])
        found = [at for at, (exempt,) in machine.iter(f" {lane.text(a, b).decode('latin-1')} ") if exempt != doc_id]
        if found:
            # a phrase ends with the space behind its last word
            stop = np.searchsorted(lane.ends[a:b] - lane.starts[a] + 1, np.array(found)) + 1 + a
            np.add.at(depth, stop - WINDOW, 1)
            np.subtract.at(depth, stop, 1)


def mark(lane: Lane, answers: pd.DataFrame, bits: int) -> np.ndarray:
    """Words of the lane that a recurring phrase covers."""
    flags, by_bucket = ex.verdicts(answers)
    w = lane.claims(flags, bits)
    earlier = w.earlier(by_bucket, bits)
    gone = earlier[w.which] | (w.ids > w.first[w.which])
    depth = np.zeros(lane.symbols.edges[-1] + 1, np.int32)
    for begin, end in lane.chunks():
        machine = compile_phrases(lane, phrases_of(w, gone & (w.owner >= begin) & (w.owner < end), earlier))
        if len(machine):
            locate(lane, machine, begin, end, depth)
    return np.cumsum(depth[:-1]) > 0


def remove_repeats(docs: DataFrame, result: str = RESULT, rows_of=None, carry: bool = False) -> DataFrame:
    """Per document: n_words, n_removed, kept_sha256 and the kept word ranges (or what rows_of makes of a lane).

    Null text has no words; rows with a null id are one document after all others; texts shorter than a window lose
    nothing; rows with one doc_id never remove each other's words; other columns of docs are ignored; an empty table
    gives no row.
    """
    total = ex.text_bytes(docs)
    plan = ex.layout(total, total / WORD_BYTES * 2 / (WINDOW - ANCHOR + 2))
    bits = plan.bits
    rows_of = rows_of or digest_rows

    def first(part: pd.DataFrame) -> pd.DataFrame:
        lane = Lane(part)
        return ex.send_anchors(lane.anchors, lane.number, bits)

    def second(part: pd.DataFrame, answers: pd.DataFrame) -> pd.DataFrame:
        flags, lane = dict(zip(answers["bucket"], answers["payload"])), Lane(part)
        return ex.evidence(lane.claims(flags, bits).rows(bits), lane.number, flags)

    def last(part: pd.DataFrame, answers: pd.DataFrame) -> pd.DataFrame:
        lane = Lane(part)
        return rows_of(lane, mark(lane, answers, bits))

    found = ex.two_rounds(ex.deal(docs, plan.lanes, carry=carry), first, second, ex.confirm, last, result)
    return found if carry else found.withColumn("doc_id", plain_id("doc_id"))


def _kept(lane: Lane, i: int, gone: np.ndarray) -> tuple[int, int, list[list[int]]]:
    """First word of a document, words gone, and the kept ranges (within the document)."""
    a, b = int(lane.symbols.edges[i]), int(lane.symbols.edges[i + 1])
    g = gone[a:b]
    flips = np.flatnonzero(np.diff(np.concatenate([[False], ~g, [False]]).astype(np.int8))).reshape(-1, 2).tolist()
    return a, int(g.sum()), flips


def digest_rows(lane: Lane, gone: np.ndarray) -> pd.DataFrame:
    out = []
    for i, doc_id in enumerate(lane.symbols.ids.tolist()):
        a, n, flips = _kept(lane, i, gone)
        kept = b" ".join(lane.text(a + s, a + e) for s, e in flips)
        spans = [{"start": s, "end": e} for s, e in flips]
        out.append((doc_id, int(lane.symbols.edges[i + 1]) - a, n, hashlib.sha256(kept).hexdigest(), spans))
    return pd.DataFrame(out, columns=["doc_id", "n_words", "n_removed", "kept_sha256", "kept"])


def without_repeats(docs: DataFrame) -> DataFrame:
    """docs, all rows and columns, each text without its repeated words; n_chars, if there, follows the new text.

    A text that loses nothing stays as it is, white space and null included; the kept words of others are joined by
    one space. A text may become empty; its row stays.
    """

    def rows(lane: Lane, gone: np.ndarray) -> pd.DataFrame:
        texts = lane.docs["text"].where(lane.docs["text"].notna(), None).tolist()
        for i in range(len(texts)):
            a, n, flips = _kept(lane, i, gone)
            if n:
                texts[i] = b" ".join(lane.text(a + s, a + e) for s, e in flips).decode("utf-8", "replace")
        return pd.DataFrame({"text": texts, "row": lane.docs["row"].tolist()})

    rest = docs.select(*[c for c in docs.columns if c != "text"]).schema
    schema = StructType([StructField("text", StringType()), StructField("row", rest)])
    found = remove_repeats(docs, schema, rows, carry=True)
    text = F.col("text")
    kept = {c: F.col(f"row.`{c}`") for c in docs.columns if c != "text"} | {"text": text}
    if "n_chars" in kept:
        kept["n_chars"] = F.coalesce(F.length(text), kept["n_chars"]).cast(docs.schema["n_chars"].dataType)
    return found.select(*(kept[c].alias(c) for c in docs.columns))


def op9_phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents", "doc_id", "text")).drop("kept")


#: The same rows in SQL: every window of every document as text.
OP9_SQL = r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents
), w AS (
  SELECT doc_id, i, min(doc_id) OVER (PARTITION BY array_to_string(words[i:i + 12], ' ')) AS first_id
  FROM (SELECT doc_id, words, unnest(range(1, len(words) - 11)) AS i FROM d)
), gone AS (
  SELECT DISTINCT doc_id, unnest(range(i, i + 13)) AS j FROM w WHERE first_id < doc_id
), kept AS (
  SELECT x.doc_id, string_agg(x.word, ' ' ORDER BY x.j) AS line, count(*) AS n
  FROM (SELECT doc_id, unnest(words) AS word, unnest(range(1, len(words) + 1)) AS j FROM d) x
  ANTI JOIN gone ON gone.doc_id = x.doc_id AND gone.j = x.j
  GROUP BY x.doc_id
)
SELECT d.doc_id, CAST(len(words) AS BIGINT) AS n_words, CAST(len(words) - coalesce(n, 0) AS BIGINT) AS n_removed,
       sha256(coalesce(line, '')) AS kept_sha256
FROM d LEFT JOIN kept ON kept.doc_id = d.doc_id
"""
