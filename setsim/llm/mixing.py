"""Mixing overlapping sources to target weights by minimum-cost flow over membership patterns.

Documents are aggregated to patterns: the sets of sources they belong to. Each pattern offers its words once, twice
and so on up to the repetition limit; the k-th repetition of a word costs k (k - 1) / 2, so cost is convex and a
pattern is repeated again only after cheaper words are used up. Words flow from patterns to the quotas of sources
they belong to; the flow fills as much of the quotas as can be filled, at least cost. A pattern that is granted r
times its words takes all its documents floor(r) times, and the documents first in a seeded order once more, up to
what is left, then the one other document whose size comes nearest to the words still missing. The order is 24 bits of
md5(seed:doc_id); its cut is found by three histograms of 256 bins a pattern, so neither a sort nor one pattern's
documents ever meet in one task. The driver sees one row a pattern. Patterns that share no source with others are
granted in closed form; the flow is solved for each connected group of overlapping patterns, of at most MAX_OVERLAPPING.
"""

from __future__ import annotations

from collections.abc import Sequence
from fractions import Fraction
from heapq import heappop, heappush

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from setsim.llm.common import broadcast_if_small, stage, table

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
REPEATS = 3
SEED = "mix-1"
#: Most patterns of a connected group for the flow, which the driver solves; more are refused.
MAX_OVERLAPPING = 2_000


def words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_weights(sources: Sequence[str | None], cycle: Sequence[int] = WEIGHTS) -> dict[str | None, int]:
    """Weights in turn, sources by code point, null last."""
    named = sorted((s for s in sources if s is not None), key=lambda s: s.encode("utf-8", "surrogatepass"))
    order = [*named, *([None] if None in sources else [])]
    return {s: cycle[i % len(cycle)] for i, s in enumerate(order)}


def targets(sizes: dict, weights: dict, total: int | None = None, limit: int = REPEATS) -> dict[str | None, Fraction]:
    """Shares of total by weight; a share over limit times its source's size is cut to that and the excess reshared."""
    total = sum(sizes.values()) if total is None else total
    out, free = {}, set(sizes)
    while free:
        left = Fraction(total) - sum(out.values())
        rate = left / sum(weights[s] for s in free)
        over = {s for s in free if weights[s] * rate > limit * sizes[s]}
        if not over:
            return out | {s: weights[s] * rate for s in free}
        out |= {s: Fraction(limit * sizes[s]) for s in over}
        free -= over
    return out


class Flow:
    """Minimum-cost maximum flow by shortest augmenting paths with potentials; integer capacities and costs."""

    def __init__(self, nodes: int):
        self.out: list[list[int]] = [[] for _ in range(nodes)]
        self.to, self.room, self.cost = [], [], []

    def arc(self, a: int, b: int, room: int, cost: int = 0) -> int:
        for x, y, r, c in ((a, b, room, cost), (b, a, 0, -cost)):
            self.out[x].append(len(self.to))
            self.to.append(y)
            self.room.append(r)
            self.cost.append(c)
        return len(self.to) - 2

    def run(self, source: int, sink: int) -> int:
        n, sent = len(self.out), 0
        height = [0] * n
        while True:
            dist, by = [None] * n, [-1] * n
            dist[source] = 0
            heap = [(0, source)]
            while heap:
                d, x = heappop(heap)
                if d > dist[x]:
                    continue
                for e in self.out[x]:
                    y = self.to[e]
                    if self.room[e] and (dist[y] is None or d + self.cost[e] + height[x] - height[y] < dist[y]):
                        dist[y] = d + self.cost[e] + height[x] - height[y]
                        by[y] = e
                        heappush(heap, (dist[y], y))
            if dist[sink] is None:
                return sent
            far = max(d for d in dist if d is not None)
            height = [h + (far if d is None else d) for h, d in zip(height, dist)]
            path, x = [], sink
            while x != source:
                path.append(by[x])
                x = self.to[by[x] ^ 1]
            more = min(self.room[e] for e in path)
            for e in path:
                self.room[e] -= more
                self.room[e ^ 1] += more
            sent += more


def route(patterns: dict[tuple, int], quotas: dict, limit: int = REPEATS) -> dict[tuple, dict]:
    """Words that each pattern (a tuple of sources, with its words) gives to each of its sources."""
    keys = [p for p in patterns if patterns[p] and any(s in quotas for s in p)]
    group: dict = {s: s for s in quotas}

    def top(s):
        while group[s] != s:
            group[s] = group[group[s]]
            s = group[s]
        return s

    for p in keys:
        known = [s for s in p if s in quotas]
        for s in known[1:]:
            group[top(s)] = top(known[0])
    connected: dict = {}
    for p in keys:
        connected.setdefault(top(next(s for s in p if s in quotas)), []).append(p)
    out: dict[tuple, dict] = {}
    for members in connected.values():
        known = [s for s in members[0] if s in quotas]
        if len(members) == 1 and len(known) == 1:
            out[members[0]] = {known[0]: min(quotas[known[0]], limit * patterns[members[0]])}
        elif len(members) > MAX_OVERLAPPING:
            raise ValueError(f"{len(members)} overlapping membership patterns; merge sources, or mix them apart")
        else:
            out |= _flow(members, patterns, quotas, limit)
    return out


def _flow(keys: list[tuple], patterns: dict[tuple, int], quotas: dict, limit: int) -> dict[tuple, dict]:
    names = list(dict.fromkeys(s for p in keys for s in p if s in quotas))
    flow = Flow(len(keys) + len(names) + 2)
    source, sink = len(flow.out) - 2, len(flow.out) - 1
    place = {s: len(keys) + i for i, s in enumerate(names)}
    for s in names:
        flow.arc(place[s], sink, quotas[s])
    used = {}
    for i, p in enumerate(keys):
        for k in range(1, limit + 1):
            flow.arc(source, i, patterns[p], k * (k - 1) // 2)
        for s in p:
            if s in quotas:
                used[p, s] = flow.arc(i, place[s], limit * patterns[p])
    flow.run(source, sink)
    return {p: {s: flow.room[used[p, s] ^ 1] for s in p if (p, s) in used} for p in keys}


def _key(memberships: Column) -> Column:
    """A pattern as text: sorted distinct members as JSON; a null member is kept."""
    return F.to_json(F.struct(F.array_sort(F.array_distinct(memberships)).alias("s")), {"ignoreNullFields": "false"})


def _rank(doc_id: Column, seed: str) -> Column:
    text = F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("null")))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 6), 16, 10).cast("long")


def _cuts(sized: DataFrame, start: DataFrame, patterns: int) -> DataFrame:
    """start (pattern, base, left: words to take once more) with the 24-bit rank below which documents are taken once
    more (cut) and the words then still missing (left), by histograms of the ranks, eight bits at a time."""
    state = start.select("pattern", "base", "left", F.lit(0).cast("long").alias("cut"), F.lit(0).cast("long").alias("open"))
    rows = sized.where(F.col("size") > 0).select("pattern", "rank", "size")
    for level in range(3):
        shift = 16 - 8 * level
        small = state.select("pattern", "left", "open").where("open IS NOT NULL")
        inside = rows.join(broadcast_if_small(small, patterns, 100), "pattern").where(F.shiftright("rank", shift + 8) == F.col("open"))
        bins = inside.groupBy("pattern", "left", F.shiftright("rank", shift).alias("bin")).agg(F.sum("size").alias("n"))
        upto = bins.withColumn("upto", F.sum("n").over(Window.partitionBy("pattern").orderBy("bin")))
        full = F.col("upto") <= F.col("left")
        step = upto.groupBy("pattern").agg(
            F.max(F.when(full, F.col("upto"))).alias("used"), F.max(F.when(full, F.col("bin"))).alias("full"), F.min(F.when(~full, F.col("bin"))).alias("next")
        )
        state = stage(
            state.join(step, "pattern", "left").select(
                "pattern",
                "base",
                (F.col("left") - F.coalesce("used", F.lit(0))).alias("left"),
                F.coalesce((F.col("full") + 1) * (1 << shift), "cut").alias("cut"),
                F.col("next").alias("open"),
            ),
            "mixing-cuts",
        )
    return state


def _last(sized: DataFrame, state: DataFrame, patterns: int) -> DataFrame:
    """pattern, last: where words are missing, the untaken document whose size comes nearest to them, if that helps."""
    apart = F.abs(F.col("size") - F.col("left"))
    need = state.where("left > 0").select("pattern", "cut", "left")
    found = (
        sized.join(broadcast_if_small(need, patterns, 100), "pattern")
        .where((F.col("rank") >= F.col("cut")) & (apart < F.col("left")))
        .groupBy("pattern")
        .agg(F.min(F.struct(apart.alias("apart"), "rank", "doc_id")).alias("best"))
    )
    return found.select("pattern", F.col("best.doc_id").alias("last"))


def plan(sized: DataFrame, weights: dict | None = None, limit: int = REPEATS) -> tuple[dict, dict, dict, DataFrame]:
    """Source sizes, targets, the key of every pattern, and the plan: pattern, base (repeats), cut, last (document).
    sized: see there."""
    patterns, keys, sizes = {}, {}, {}
    for r in sized.groupBy("pattern", "members").agg(F.sum("size").alias("n")).collect():
        members = tuple(r["members"])
        patterns[members], keys[members] = r["n"], r["pattern"]
        for s in members:
            sizes[s] = sizes.get(s, 0) + r["n"]
    total = sum(patterns.values())
    wanted = targets(sizes, weights or source_weights(list(sizes)), total, limit)
    granted = route(patterns, {s: int(t + Fraction(1, 2)) for s, t in wanted.items()}, limit)
    grants = {p: sum(granted.get(p, {}).values()) for p in patterns}
    rows = [(keys[p], grants[p] // n if n else 0, grants[p] % n if n else 0) for p, n in patterns.items()]
    start = sized.sparkSession.createDataFrame(rows, "pattern string, base long, left long")
    state = _cuts(sized, start, len(rows))
    last = _last(sized, state, len(rows))
    return sizes, wanted, keys, stage(state.join(last, "pattern", "left").select("pattern", "base", "cut", "last"), "mixing-plan")


def _repeats(limit: int) -> Column:
    """How often a row with its pattern's plan is taken."""
    more = (F.col("rank") < F.col("cut")) | F.coalesce(F.col("doc_id") == F.col("last"), F.lit(False))
    return F.least(F.coalesce(F.col("base") + more.cast("long"), F.lit(0)), F.lit(limit))


def sized(docs: DataFrame, memberships: Column, seed: str = SEED) -> DataFrame:
    members = F.array_sort(F.array_distinct(memberships))
    return docs.select(F.col("doc_id").cast("long"), members.alias("members"), _key(memberships).alias("pattern"), words(F.col("text")).alias("size"), _rank(F.col("doc_id"), seed).alias("rank"))


def mix(docs: DataFrame, memberships: Column | None = None, weights: dict | None = None, limit: int = REPEATS, seed: str = SEED, column: str = "repeats") -> DataFrame:
    """docs with a column that says how often the mix takes the document (0 .. limit); it takes the place of an input
    column of that name.

    memberships: an array of source names, by default the one source of the row. Null text has no words; documents
    without words are taken as often as their pattern's rank says, which costs nothing. Repeated rows and rows without
    an id share a rank; an empty table gives no row. Rows come back in place, without a shuffle: the plan is a small
    table by pattern, broadcast if it is small.
    """
    memberships = F.array(F.col("source")) if memberships is None else memberships
    _, _, keys, plans = plan(stage(sized(docs, memberships, seed), "mixing-sizes"), weights, limit)
    row = F.struct(*(F.col(c) for c in docs.columns)).alias("row")
    keyed = docs.select(row, F.col("doc_id").cast("long").alias("doc_id"), _key(memberships).alias("pattern"), _rank(F.col("doc_id"), seed).alias("rank"))
    joined = keyed.join(broadcast_if_small(plans, len(keys), 200), "pattern", "left")
    return joined.select(*(F.col(f"row.`{c}`").alias(c) for c in docs.columns if c != column), _repeats(limit).alias(column))


def op10_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "source")
    rows = stage(sized(docs, F.array("source")), "mixing-sizes")
    sizes, wanted, keys, plans = plan(rows)
    about = spark.createDataFrame([(k, sizes[m[0]], float(wanted[m[0]])) for m, k in keys.items()], "pattern string, source_size long, target double")
    joined = rows.join(broadcast_if_small(plans.join(about, "pattern"), len(keys), 200), "pattern")
    return joined.select("doc_id", "size", "source_size", "target", (F.col("size") * _repeats(REPEATS)).alias("taken"))


#: The same rows in SQL: one source a document, so the flow grants every source its rounded target.
OP10_SQL = """
WITH d AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS BIGINT) AS size,
         CAST('0x' || substr(md5('mix-1:' || doc_id), 1, 6) AS BIGINT) AS rank
  FROM documents
), s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS n, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS i FROM d GROUP BY source
), w AS (
  SELECT source, n, CASE i % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w FROM s
), r AS (
  SELECT *, row_number() OVER o AS k,
         CAST(sum(3 * n) OVER o AS BIGINT) AS cut_n,
         CAST((SELECT sum(n) FROM w) AS BIGINT) AS total,
         CAST((SELECT sum(w) FROM w) AS BIGINT) - CAST(sum(w) OVER o AS BIGINT) AS w_left,
         lead(3.0 * n / w) OVER (ORDER BY 3.0 * n / w, source) AS next_ratio
  FROM w WINDOW o AS (ORDER BY 3.0 * n / w, source ROWS UNBOUNDED PRECEDING)
), c AS (
  SELECT coalesce(min(k), 0) AS k FROM (
    SELECT 0 AS k FROM w HAVING (SELECT sum(n) * 1.0 / sum(w) FROM w) <= min(3.0 * n / w)
    UNION ALL
    SELECT k FROM r WHERE w_left > 0 AND (total - cut_n) * 1.0 / w_left <= next_ratio)
), t AS (
  SELECT source, n, CASE WHEN k <= (SELECT k FROM c) THEN CAST(3 * n AS DOUBLE)
    ELSE CAST(w * (total - coalesce((SELECT max(cut_n) FROM r WHERE k <= (SELECT k FROM c)), 0)) AS DOUBLE)
       / coalesce((SELECT min(w_left) FROM r WHERE k <= (SELECT k FROM c)), (SELECT sum(w) FROM w)) END AS target
  FROM r
), g AS (
  SELECT *, CAST(floor(target + 0.5) AS BIGINT) AS quota FROM t
), b AS (
  SELECT d.source, d.rank, CAST(sum(d.size) AS BIGINT) AS size FROM d GROUP BY ALL
), f AS (
  SELECT b.source, b.rank, b.size, CAST(sum(b.size) OVER (PARTITION BY b.source ORDER BY b.rank) AS BIGINT) AS upto FROM b
), x AS (
  SELECT f.source, f.rank, f.upto <= g.quota % nullif(g.n, 0) AS more, CASE WHEN f.upto <= g.quota % nullif(g.n, 0) THEN f.upto END AS used
  FROM f JOIN g ON f.source IS NOT DISTINCT FROM g.source
), m AS (
  SELECT source, coalesce(max(used), 0) AS used FROM x GROUP BY source
), y AS (
  SELECT d.doc_id, d.size, d.rank, g.source, g.n, g.target, coalesce(g.quota // nullif(g.n, 0), 0) AS base,
         coalesce(x.more, false) AS more, g.quota % nullif(g.n, 0) - m.used AS need
  FROM d JOIN g ON d.source IS NOT DISTINCT FROM g.source JOIN m ON d.source IS NOT DISTINCT FROM m.source
  LEFT JOIN x ON d.source IS NOT DISTINCT FROM x.source AND d.rank = x.rank
), z AS (
  SELECT *, row_number() OVER (PARTITION BY source ORDER BY (NOT more AND abs(size - need) < need) DESC, abs(size - need), rank, doc_id) = 1
    AND NOT more AND abs(size - need) < need AS last
  FROM y
)
SELECT doc_id, size, n AS source_size, target,
       CAST(size * (base + CASE WHEN more OR coalesce(last, false) THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM z
"""
