"""Language identification with bit-sliced Bloom filters of letter n-grams.

One table holds the filters of all languages: bit l of a slot belongs to language l, a slot being as many 64-bit words
as the languages need. An n-gram has two slots; the AND of both is the set of all languages that contain it, from two look-ups however many languages
there are. For a text the bits of all its n-grams are counted by language, longer n-grams weighing more. A filter
answers yes for a foreign n-gram at the rate of its fill squared; that expected number is taken off the counts. The
language with the highest corrected count is chosen, ties by code point.

The filters are fitted on a bounded sample of labelled rows (``rows_per_language``, chosen by a hash of the id). An
n-gram enters a language's filter if it was seen often enough there, and not far less often than where it is most
frequent, so words that strayed into a text of another language do not count.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setsim.llm.common import chunks_of, crc_fold, lean, table, unit_of

NS = (1, 2, 3, 4)
SLOTS_LOG2 = 20
ROWS_PER_LANGUAGE = 1000
MIN_COUNT = 3
MIN_SHARE = 0.3
#: Characters worked on together.
BATCH_CHARS = 400_000
UNKNOWN = "und"


@cache
def letters() -> np.ndarray:
    """Code point -> lower-case letter, or a space for all else."""
    out = np.full(0x110000, 32, np.uint32)
    for c in range(0x110000):
        x = chr(c)
        if x.isalpha():
            low = x.lower()
            out[c] = ord(low) if len(low) == 1 else c
    return out


def code_points(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """All texts as letters, each followed by a space and the whole preceded by one; starts of the texts."""
    raw = [np.frombuffer((t or "").encode("utf-32-le", "surrogatepass"), np.uint32) for t in texts]
    ends = np.cumsum([len(r) + 1 for r in raw])
    space = np.array([32], np.uint32)
    joined = np.concatenate([space, *(x for r in raw for x in (r, space))])
    return letters()[joined], np.concatenate([[0], ends[:-1]]).astype(np.int64)


def grams(points: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(n, positions, hashes) of the n-grams of words; a word counts with a space on each side, no n-gram spans two."""
    h = np.zeros(len(points), np.uint64)
    space = points == 32
    inner = np.ones(len(points), bool)
    for n in range(1, max(NS) + 1):
        size = len(points) - n + 1
        if size <= 0:
            return
        h = h[:size] * np.uint64(0x9E3779B97F4A7C15) + points[n - 1 :]
        if n > 2:
            inner = inner[:size] & ~space[n - 2 : n - 2 + size]
        else:
            inner = inner[:size]
        if n in NS:
            ok = inner & ~(space[:size] & space[n - 1 :]) if n > 1 else ~space
            at = np.flatnonzero(ok)
            x = h[at] + np.uint64(n)
            x ^= x >> np.uint64(31)
            x *= np.uint64(0xD6E8FEB86659FD93)
            x ^= x >> np.uint64(32)
            yield n, at, x


@dataclass
class Filters:
    languages: list[str]
    slots: np.ndarray  # (slots, words)
    wrong: np.ndarray  # rate of false answers by language

    def masks(self, hashes: np.ndarray) -> np.ndarray:
        low = np.uint64(len(self.slots) - 1)
        return self.slots[hashes & low] & self.slots[(hashes >> np.uint64(32)) & low]

    def counts(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Corrected counts (texts, languages), and which texts have a letter."""
        points, starts = code_points(texts)
        out = np.zeros((len(texts), max(1, len(self.languages))))
        some = np.zeros(len(texts), bool)
        edges = np.append(starts, len(points) - 1)
        for n, at, hashes in grams(points):
            cuts = np.searchsorted(at, edges)
            total = np.diff(cuts)
            some |= total > 0
            masks = self.masks(hashes)
            for i in range(len(self.languages)):
                bits = np.concatenate([[0], np.cumsum((masks[:, i // 64] >> np.uint64(i % 64)) & np.uint64(1), dtype=np.int64)])
                hits = bits[cuts[1:]] - bits[cuts[:-1]]
                out[:, i] += n * (hits - self.wrong[i] * total) / (1 - self.wrong[i])
        return np.maximum(out, 0), some

    def predict(self, texts: list[str | None]) -> list[tuple[str, float]]:
        counts, some = self.counts(texts)
        if not self.languages:
            return [(UNKNOWN, 0.0)] * len(texts)
        best = counts.argmax(axis=1)
        share = counts[np.arange(len(texts)), best] / np.maximum(counts.sum(axis=1), 1e-12)
        return [(self.languages[b], float(min(1.0, s))) if ok else (UNKNOWN, 0.0) for b, s, ok in zip(best.tolist(), share.tolist(), some.tolist())]


def fit(samples: dict[str, list[str]], slots_log2: int = SLOTS_LOG2) -> Filters:
    """Filters from sample texts by language (in code point order)."""
    names = sorted(samples)
    seen = []
    for name in names:
        parts: dict[int, list] = {n: [] for n in NS}
        for texts in chunks_of(samples[name], len, BATCH_CHARS):
            for n, _, hashes in grams(code_points(texts)[0]):
                parts[n].append(np.unique(hashes, return_counts=True))
        merged = {}
        for n, found in parts.items():
            keys = np.concatenate([k for k, _ in found]) if found else np.zeros(0, np.uint64)
            counts = np.concatenate([c for _, c in found]) if found else np.zeros(0, np.int64)
            keys, where = np.unique(keys, return_inverse=True)
            merged[n] = keys, np.bincount(where, counts, len(keys)) if len(keys) else np.zeros(0)
        seen.append(merged)
    slots = np.zeros((1 << slots_log2, max(1, -(-len(names) // 64))), np.uint64)
    low = np.uint64(len(slots) - 1)
    for n in NS:
        keys = np.unique(np.concatenate([m[n][0] for m in seen])) if seen else np.zeros(0, np.uint64)
        top, found = np.zeros(len(keys)), []
        for m in seen:
            at, rates = np.searchsorted(keys, m[n][0]), m[n][1] / max(1, m[n][1].sum())
            top[at] = np.maximum(top[at], rates)
            found.append((at, rates))
        for i, (m, (at, rates)) in enumerate(zip(seen, found)):
            mine = m[n][0][(m[n][1] >= MIN_COUNT) & (rates >= MIN_SHARE * top[at])]
            for h in (mine & low, (mine >> np.uint64(32)) & low):
                np.bitwise_or.at(slots[:, i // 64], h, np.uint64(1) << np.uint64(i % 64))
    fill = np.array([((slots[:, i // 64] >> np.uint64(i % 64)) & np.uint64(1)).mean() for i in range(len(names))])
    return Filters(names, slots, np.minimum(fill**2, 0.99))


def sample(docs: DataFrame, rows_per_language: int) -> dict[str, list[str]]:
    """Texts by language, about rows_per_language each; rows are chosen by a hash of their id, whole texts are used."""
    labelled = docs.where(F.col("lang").isNotNull())
    known = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not known:
        return {}
    rate = F.create_map(*(F.lit(x) for k, n in known.items() for x in (k, min(1.0, rows_per_language / n))))
    unit = unit_of("doc_id", 8)
    out: dict[str, list[str]] = {k: [] for k in known}
    for r in labelled.where(F.col("text").isNotNull() & (unit < rate[F.col("lang")])).select("lang", "text").collect():
        out[r["lang"]].append(r["text"])
    return {k: v for k, v in out.items() if v}


def identify(docs: DataFrame, filters: Filters) -> DataFrame:
    """doc_id, lang_pred, score. Null texts and texts without a letter are 'und' with score 0; all others get a learned
    language, even if no n-gram is known (then the first by code point, score 0). Further columns are ignored."""
    schema = pa.schema([("doc_id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = []
            for texts in chunks_of(batch.column(1).to_pylist(), lambda t: len(t or ""), BATCH_CHARS):
                found += filters.predict(texts)
            names, scores = zip(*found) if found else ((), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(names, pa.string()), pa.array(scores, pa.float64())], schema=schema)

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(lean(run), "doc_id long, lang_pred string, score double")


def op8_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    held_out = crc_fold(F.col("doc_id")) == 1
    filters = fit(sample(docs.where(~held_out), ROWS_PER_LANGUAGE))
    found = identify(docs, filters)
    return found.select("doc_id", held_out.alias("held_out"), "lang_pred", "score")
