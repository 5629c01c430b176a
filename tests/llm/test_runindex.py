"""The run-length index of operator 1 against suffix sorting, and the exchange by blocks and at two sizes."""

import random

import numpy as np
import pandas as pd
import pytest

from setsim.llm import exchange as ex
from setsim.llm import phrases, runindex


def contexts(seed):
    """Contexts around few anchors over a small alphabet, so that many windows recur; some near a document's edge."""
    rnd = np.random.default_rng(seed)
    n, side = 300, runindex.SIDE
    base = rnd.integers(97, 99, (12, 2 * side)).astype(np.uint8)
    rows = np.zeros((n, 2 * side + 2), np.uint8)
    rows[:, : 2 * side] = base[rnd.integers(0, 12, n)]
    for i in range(n):
        rows[i, rnd.integers(0, 2 * side, rnd.integers(0, 4))] = 120
        left, right = rnd.choice([side, side, side, 3]), rnd.choice([side, side, side, 7])
        rows[i, left:side], rows[i, side + right : 2 * side] = 0, 0
        rows[i, -2:] = left, right
    return rnd.integers(0, 4, n).astype(np.uint64), rows, rnd.integers(0, 40, n)


@pytest.mark.parametrize("seed", range(4))
def test_index_answers_what_a_suffix_array_does(seed):
    anchor, rows, ids = contexts(seed)
    side = runindex.SIDE
    index = runindex.RunIndex(anchor, rows, ids)
    assert all(len(x.starts) <= index.row_of.max() + 1 for x in index.levels())
    for t, hit in index.long_matches(ids):
        # the suffixes t bytes left of the anchor, sorted; equal neighbours of full length are one interval
        text = []
        for a, r in zip(anchor, rows):
            ok = r[-2] >= t and r[-1] >= side - t
            text.append((bytes(r[:t][::-1]), int(a), bytes(r[side : 2 * side - t])) if ok else None)
        order = sorted((i for i in range(len(ids)) if text[i]), key=lambda i: text[i])
        first = {}
        for i in order:
            first[text[i]] = min(first.get(text[i], ids[i]), ids[i])
        assert hit.tolist() == [text[i] is not None and first[text[i]] < ids[i] for i in range(len(ids))]


def test_transform_is_the_suffix_order():
    anchor, rows, ids = contexts(9)
    index = runindex.RunIndex(anchor, rows, ids)
    at = np.arange(index.row_of.max() + 1)
    for t, level in enumerate(index.levels()):
        key = {}
        for a, r, row in zip(anchor, rows, index.row_of):
            key[row] = ([256 if r[-2] <= i else int(r[i]) for i in range(t)][::-1], int(a), bytes(r[runindex.SIDE : 2 * runindex.SIDE]))
        by_row = sorted(range(len(at)), key=lambda c: at[c])
        assert all(key[x] <= key[y] for x, y in zip(by_row, by_row[1:]))
        run = np.searchsorted(level.starts, at, side="right") - 1
        at = level.next[run] + (at - level.starts[run])


@pytest.fixture
def small_blocks(monkeypatch):
    monkeypatch.setattr(ex, "BLOCK", 61)
    monkeypatch.setattr(ex, "LONG_WORD", 20)


def lane_frame():
    rnd = random.Random(4)
    words = ["".join(rnd.choice("ab") for _ in range(rnd.randint(1, 30))) for _ in range(40)]
    texts = [" ".join(rnd.choice(words) for _ in range(rnd.randint(0, 200))) for _ in range(12)]
    return pd.DataFrame({"doc_id": range(12), "lane": 0, "text": texts})


def test_blocks_change_nothing(small_blocks):
    """Anchors and hashes found block by block are those of the whole lane."""
    lane, _ = runindex.lane_bytes(lane_frame())
    blocked = ex.find_anchors(lane, 50, 24)
    claims = ex.WindowClaims(lane, blocked.windows(np.ones(len(blocked.hashes), bool)), 50)
    words = phrases.Lane(lane_frame())
    ex.BLOCK = (1 << 18) - 256
    whole = ex.find_anchors(lane, 50, 24)
    assert all(np.array_equal(getattr(blocked, c), getattr(whole, c)) for c in ("at", "low", "high", "hashes", "which", "many"))
    assert np.array_equal(claims.hashes, ex.WindowClaims(lane, claims.starts, 50).hashes)
    n = np.diff(lane.edges)
    assert len(claims.starts) == np.maximum(n - 49, 0).sum()
    again = phrases.Lane(lane_frame())
    assert np.array_equal(words.symbols.values, again.symbols.values) and np.array_equal(words.anchors.at, again.anchors.at)


def test_exchanged_rows_grow_in_proportion():
    """Rows of the exchange (lanes times buckets) at sizes from 1 GB to 4 TB, for both operators' anchors."""
    for anchors_a_byte in (1 / 14, 1 / 30):
        rows = []
        for total in (10**9, 10**10, 10**11, 10**12, 4 * 10**12):
            p = ex.layout(total, total * anchors_a_byte)
            rows.append(p.lanes * (1 << p.bits) / total)
            assert total / p.lanes <= ex.LANE_BYTES[1] * 1.01
        assert max(rows) <= 4.1 * min(rows)  # bits are whole


def test_hot_anchors_go_by_windows(spark, monkeypatch):
    """A line of all documents between ever new text: its anchors are in all lanes, and the answer stays exact."""
    monkeypatch.setattr(ex, "LANE_BYTES", (1, 200))
    monkeypatch.setattr(ex, "HOT_LANES", 8)
    rnd = random.Random(8)
    line = "=" * 30 + " chapter of the book " + "=" * 30
    texts = ["".join(rnd.choice("abcdefgh") for _ in range(60)) + line + "".join(rnd.choice("abcdefgh") for _ in range(60)) for _ in range(120)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    plan = ex.layout(ex.text_bytes(docs), 1000)
    assert plan.lanes > 8
    seen, want = set(), []
    for i, t in enumerate(texts):
        gone = np.zeros(len(t), bool)
        for at in range(len(t) - 49):
            if t[at : at + 50] in seen:
                gone[at : at + 50] = True
        seen |= {t[at : at + 50] for at in range(len(t) - 49)}
        want.append((i, int(gone.sum())))
    got = sorted((r["doc_id"], r["n_removed"]) for r in runindex.remove_repeats(docs).collect())
    assert got == want and want[-1][1] >= len(line)
