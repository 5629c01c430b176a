"""Toxicity by a weighted finite-state pattern grammar over clauses.

Small transducers each read a clause's token classes (insult, threat, target, negation, reported speech, other):
one keeps whether a negation is still in scope, one whether the clause reports another's speech, one whether a target
(a person spoken to or about) stands near. They are composed into one automaton, whose states are the triples of
theirs and whose transitions say which pattern an insult or threat completes. A clause yields counts of patterns;
a text's score is a logistic function of its patterns' weights, fitted on labelled rows with the order plain <=
targeted and negated or reported <= plain kept.

Insults are learned: whole words, and word beginnings (for languages that compound), whose document rate among toxic
rows is many times that among others. An Aho-Corasick automaton finds them in whole texts; only clauses that hold one
are tokenised and run through the grammar. Fitting uses at most ``MAX_TOXIC`` and ``MAX_CLEAN`` labelled rows, chosen
by a hash of the id; everything else covers all rows.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setsim.llm.common import crc_fold, lean, pieces, table, unit_of

MAX_TOXIC, MAX_CLEAN = 2000, 4000
THRESHOLD = 0.7
LEAST_RATIO = 2.0  # log of how many times as frequent an insult must be among toxic texts
FOLDS = 4
SCOPE = 3  # tokens that a negation, report or target reaches

#: Seed words of the grammar's classes in four languages.
THREATS = {"kill", "hurt", "beat", "destroy", "punish", "stab", "shoot", "tuer", "frapper", "töten", "schlagen", "matar", "golpear"}
TARGETS = {"you", "your", "he", "she", "they", "them", "him", "her", "tu", "toi", "vous", "il", "du", "dich", "ihr", "sie", "usted", "tú", "ellos"}
NEGATIONS = {"not", "no", "never", "without", "pas", "jamais", "sans", "nicht", "kein", "keine", "nie", "nunca", "sin", "ni"}
REPORTS = {"said", "says", "wrote", "quoted", "called", "dit", "écrit", "sagte", "schrieb", "dijo", "escribió"}
#: Insults known beforehand; they stay unless the labelled rows speak against them.
INSULTS = {"idiot", "moron", "stupid", "scum", "loser", "fool", "jerk", "trash", "clown", "pathetic", "worthless", "disgusting", "dumb", "vermin"}
KNOWN_WEIGHT = 3.0

WORD = re.compile(r"\w+")
CLAUSE_END = re.compile(r"[.,;:!?\n|]")
OTHER, INSULT, THREAT, TARGET, NEGATION, REPORT = range(6)
PATTERNS = ("plain", "targeted", "negated", "reported", "threat")


def _countdown(trigger: int):
    """A transducer that outputs whether a trigger was read within the last SCOPE tokens."""
    return SCOPE + 1, lambda state, symbol: SCOPE if symbol == trigger else max(0, state - 1)


def compose() -> tuple[np.ndarray, np.ndarray]:
    """Next state and output (0: none, else 1 + pattern) of the composed grammar, by state and class."""
    size, negation = _countdown(NEGATION)
    _, report = _countdown(REPORT)
    _, target = _countdown(TARGET)
    states = size**3
    step, out = np.zeros((states, 6), np.int32), np.zeros((states, 6), np.int8)
    for s in range(states):
        a, b, c = s // size**2, s // size % size, s % size
        for x in range(6):
            step[s, x] = (negation(a, x) * size + report(b, x)) * size + target(c, x)
        out[s, INSULT] = 1 + (2 if a else 3 if b else 1 if c else 0)
        out[s, THREAT] = 1 + 4 if c and not a and not b else 0
    return step, out


STEP, OUT = compose()


def targets_ahead(classes: list[int]) -> list[bool]:
    """The target transducer read from right to left, which makes the grammar a bimachine."""
    out, left = [], 0
    for x in reversed(classes):
        out.append(left > 0)
        left = SCOPE if x == TARGET else max(0, left - 1)
    return out[::-1]


@dataclass
class Model:
    whole: dict[str, float] = field(default_factory=lambda: dict.fromkeys(INSULTS, KNOWN_WEIGHT))
    stems: dict[str, float] = field(default_factory=dict)
    weights: np.ndarray = field(default_factory=lambda: np.array([-4.0, 2.0, 2.5, 1.0, 0.5, 2.0, 2.0]))

    def automaton(self):
        out = ahocorasick.Automaton()
        for w in [*self.whole, *self.stems, *THREATS]:
            out.add_word(w, len(w))
        if len(out):
            out.make_automaton()
        return out

    def kind(self, word: str) -> tuple[int, float]:
        """Class of a word and how much it weighs (about 1 for a common insult)."""
        w = self.whole.get(word) or max((r for p, r in self.by_first.get(word[:1], ()) if word.startswith(p)), default=0)
        if w:
            return INSULT, min(w / KNOWN_WEIGHT, 1.5)
        return THREAT if word in THREATS else TARGET if word in TARGETS else NEGATION if word in NEGATIONS else REPORT if word in REPORTS else OTHER, 1.0

    def ready(self) -> Model:
        self.by_first: dict[str, list[tuple[str, float]]] = {}
        for p, r in self.stems.items():
            self.by_first.setdefault(p[0], []).append((p, r))
        self.ac = self.automaton()
        return self

    def patterns(self, text: str | None) -> np.ndarray:
        """log(1 + summed weight) of each pattern, and the share of words that complete one (times ten)."""
        counts = np.zeros(len(PATTERNS))
        low = (text or "").lower()
        if not low or not len(self.ac):
            return np.zeros(len(PATTERNS) + 1)
        done = -1
        for end, size in self.ac.iter(low):
            start = end - size + 1
            if start < done or (start and (low[start - 1].isalnum() or low[start - 1] == "_")):
                continue
            # the clause around the hit, read once
            a = max((low.rfind(c, max(done, 0), start) for c in ".,;:!?\n|"), default=-1) + 1
            a = max(a, done, 0)
            m = CLAUSE_END.search(low, end)
            b = done = m.start() if m else len(low)
            state, clause = 0, [self.kind(w.group()) for w in WORD.finditer(low, a, b)]
            for (x, weight), ahead in zip(clause, targets_ahead([x for x, _ in clause])):
                # a target ahead counts like one behind; the target's countdown is the state's last digit
                y = OUT[state + (ahead and state % (SCOPE + 1) == 0), x]
                if y:
                    counts[y - 1] += weight
                state = STEP[state, x]
        return np.append(np.log1p(counts), 10 * counts.sum() / (1 + low.count(" ") + low.count("\n")))

    def score(self, text: str | None) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.weights[0] + self.patterns(text) @ self.weights[1:], -30, 30))))


Counts = tuple[int, Counter, Counter]


def count_texts(texts: list[str], words: set[str] | None = None, starts: set[str] | None = None) -> Counts:
    """Texts, and how many of them have each word and each word beginning of 4 to 8 letters (of those given)."""
    seen, begun = Counter(), Counter()
    for t in texts:
        ws = set(WORD.findall(t.lower()))
        ps = {w[:k] for w in ws for k in range(4, 9) if len(w) >= k}
        seen.update(ws if words is None else ws & words)
        begun.update(ps if starts is None else ps & starts)
    return len(texts), seen, begun


def less(a: Counts, b: Counts) -> Counts:
    return a[0] - b[0], a[1] - b[1], a[2] - b[2]


def learn_insults(toxic: Counts, clean: Counts) -> tuple[dict[str, float], dict[str, float]]:
    """Words and word beginnings many times as frequent among toxic texts, with smoothed log ratios."""
    (n1, seen, starts), (n0, other, other_starts) = toxic, clean
    often = {w for w, n in seen.items() if n >= 3} | INSULTS
    starts = {p: n for p, n in starts.items() if n >= 4}

    def ratio(a: int, b: int) -> float:
        return math.log((a + 0.5) / (n1 + 1)) - math.log((b + 2.0) / (n0 + 4))

    whole = {w: r for w in often if (r := ratio(seen[w], other[w])) >= LEAST_RATIO}
    for w in INSULTS:
        if seen[w] + other[w] < 20 or ratio(seen[w], other[w]) > 1:
            whole[w] = max(KNOWN_WEIGHT, whole.get(w, 0.0))
    alone: dict[str, float] = {}  # beginnings that only one word has, with what is known of that word
    for w, r in whole.items():
        for k in range(4, 9):
            if starts.get(w[:k]) == seen[w]:
                alone[w[:k]] = max(r, alone.get(w[:k], 0.0))
    stems: dict[str, float] = {}
    for p in sorted(starts, key=lambda p: (len(p), p)):
        r = ratio(starts[p], other_starts[p])
        if r < LEAST_RATIO:
            continue
        # a longer beginning, or one that only one word has, must say more than what is known already
        up = max((stems[p[:k]] for k in range(4, len(p)) if p[:k] in stems), default=0.0)
        if r >= up + 0.5 and r > alone.get(p, 0.0):
            stems[p] = r
    return whole, stems


def logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, penalty: float = 1.0) -> np.ndarray:
    """Weighted ridge logistic regression by Newton steps; the first column is the intercept."""
    beta = np.zeros(x.shape[1])
    ridge = np.full(x.shape[1], penalty)
    ridge[0] = 1e-3
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        grad = x.T @ (weight * (p - y)) + ridge * beta
        hess = (x * (weight * p * (1 - p) + 1e-9)[:, None]).T @ x + np.diag(ridge)
        move = np.linalg.solve(hess, grad)
        beta -= move
        if np.abs(move).max() < 1e-8:
            break
    return beta


def fit(rows: list[tuple[str, int]], prior: float | None = None) -> Model:
    """A model from (text, label) rows; the default grammar if either label is missing. prior: share of label 1."""
    toxic, clean = ([t or "" for t, y in rows if y == k] for k in (1, 0))
    if not toxic or not clean:
        return Model().ready()
    # words learned without a fold are weighed on that fold; in the end they are learned on all
    parts = [(toxic[k::FOLDS], clean[k::FOLDS]) for k in range(FOLDS)]
    ones = [count_texts(t) for t, _ in parts]
    one = sum((c[0] for c in ones)), sum((c[1] for c in ones), Counter()), sum((c[2] for c in ones), Counter())
    words, starts = {w for w, n in one[1].items() if n >= 3} | INSULTS, {p for p, n in one[2].items() if n >= 4}
    nones = [count_texts(c, words, starts) for _, c in parts]
    none = sum((c[0] for c in nones)), sum((c[1] for c in nones), Counter()), sum((c[2] for c in nones), Counter())
    model, held = Model(), []
    for k in range(FOLDS):
        if ones[k][0] < one[0] and nones[k][0] < none[0]:
            part = Model(*learn_insults(less(one, ones[k]), less(none, nones[k]))).ready()
            held += [([1.0, *part.patterns(t)], y) for texts, y in zip(parts[k], (1, 0)) for t in texts]
    if len({y for _, y in held}) == 2:
        x, y = np.array([x for x, _ in held]), np.array([y for _, y in held])
        share = y.mean()
        prior = share if prior is None else prior
        beta = logistic(x, y, np.where(y == 1, prior / share, (1 - prior) / (1 - share)))
        beta[2] = max(beta[2], beta[1])
        beta[3:5] = np.minimum(beta[3:5], max(beta[1], 0.0))
        model.weights = beta
    model.whole, model.stems = learn_insults(one, none)
    return model.ready()


def train(docs: DataFrame, labels: DataFrame) -> Model:
    """Fit on labelled rows outside the held-out fold. A document labelled more than once counts as its highest label."""
    known = (
        labels.where(F.col("toxic").isin(0, 1) & (crc_fold(F.col("doc_id")) != 1))
        .groupBy("doc_id")
        .agg(F.max("toxic").alias("toxic"))
    )
    counts = {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    if len(counts) < 2:
        return Model().ready()
    rate = F.when(F.col("toxic") == 1, min(1.0, MAX_TOXIC / counts[1])).otherwise(min(1.0, MAX_CLEAN / counts[0]))
    unit = unit_of("doc_id", 7)
    chosen = F.broadcast(known.where(unit < rate))  # bounded by MAX_TOXIC + MAX_CLEAN, but for chance
    rows = docs.select("doc_id", "text").join(chosen, "doc_id").select("doc_id", "text", "toxic").collect()
    rows.sort(key=lambda r: r["doc_id"])
    return fit([(r["text"], r["toxic"]) for r in rows], counts[1] / sum(counts.values()))


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, score, predicted. Null and empty texts get the score of a text without patterns. Other columns of docs
    are ignored, repeated rows repeat."""
    bare = model.whole, model.stems, model.weights
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64()), ("predicted", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ready = Model(*bare).ready()
        for batch in pieces(batches):
            scores = [ready.score(t) for t in batch.column(1).to_pylist()]
            labels = [int(s >= THRESHOLD) for s in scores]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64()), pa.array(labels, pa.int32())], schema=schema)

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(lean(run), "doc_id long, score double, predicted int")


def keep_clean(docs: DataFrame, model: Model) -> DataFrame:
    """The rows of docs that are not predicted toxic, all columns, without a shuffle."""
    bare, at = (model.whole, model.stems, model.weights), docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ready = Model(*bare).ready()
        for batch in pieces(batches):
            yield batch.filter(pa.array([ready.score(t) < THRESHOLD for t in batch.column(at).to_pylist()], pa.bool_()))

    return docs.mapInArrow(lean(run), docs.schema)


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    model = train(docs, table(spark, sf_dir, "labels", "doc_id", "toxic"))
    held_out = crc_fold(F.col("doc_id")) == 1
    return score(docs, model).select("doc_id", held_out.alias("held_out"), "score", "predicted")
