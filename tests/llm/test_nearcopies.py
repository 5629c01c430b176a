import random

import corpus_pipeline
from setsim.llm import exchange, nearcopies


def shingle_set(text):
    words = (text or "").lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def brute(rows):
    """Smallest id of the class of every document, from all pairs."""
    label, sets = {i: i for i, _ in rows}, [(i, shingle_set(t)) for i, t in rows]
    links = [(a, b) for k, (a, x) in enumerate(sets) for b, y in sets[:k] if x == y or 5 * len(x & y) >= 4 * len(x | y)]
    moved = True
    while moved:
        moved = False
        for a, b in links:
            low = min(label[a], label[b])
            moved |= (label[a], label[b]) != (low, low)
            label[a] = label[b] = low
    return label


def planted():
    """Texts with near copies at jaccard 0.75 to 0.97, a chain and a star of them, equal and wordless ones."""
    rng = random.Random(7)
    texts = []
    common = [f"licence{i}" for i in range(30)]
    for k in range(60):
        base = [f"w{rng.randrange(50_000)}" for _ in range(rng.choice([6, 12, 40, 120, 400]))] + (common if k % 3 == 0 else [])
        texts.append(" ".join(base))
        for _ in range(4 if k % 10 else 15):
            copy = list(base)
            for _ in range(rng.randint(1, max(1, len(base) // 40))):
                copy[rng.randrange(len(copy))] = f"x{rng.randrange(50_000)}"
            texts.append(" ".join(copy))
            if k % 7 == 0:
                base = copy
    texts += [texts[0], "", None, "  ", "one two", "ONE two", "one two three"]
    rng.shuffle(texts)
    return [(i, t) for i, t in enumerate(texts)]


def test_planted_near_copies_meet_brute_force(spark, sf):
    rows = planted()
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute(rows)
    sets = dict((i, shingle_set(t)) for i, t in rows)
    shares = [len(sets[i] & sets[r]) / len(sets[i] | sets[r]) for i, r in want.items() if i != r and sets[i] != sets[r]]
    assert sum(0.8 <= s < 0.95 for s in shares) > 30
    assert {r["doc_id"]: r["component_id"] for r in nearcopies.classes(docs).collect()} == want
    kept = {r["doc_id"] for r in corpus_pipeline.drop_copies(spark, docs, sf).collect()}
    assert kept == {i for i, r in want.items() if i == r}


def test_null_ids_stay_and_no_rows_give_none(spark):
    docs = spark.createDataFrame([(1, "a b c d e f"), (None, "a b c d e f"), (2, "a b c d e f")], "doc_id long, text string")
    assert sorted((r["doc_id"] is None, r["doc_id"]) for r in nearcopies.keep_first(docs).collect()) == [(False, 1), (True, None)]
    assert nearcopies.classes(docs.where("doc_id = 9")).count() == 0


def test_documents_between_a_pair_in_all_its_meetings_hide_no_link(spark):
    # most copies of one text differ in too much from each other and are alike only to a few that lie among them
    rng = random.Random(3)
    base = [f"w{rng.randrange(50_000)}" for _ in range(400)]
    rows = []
    for i in range(120):
        words = list(base)
        for at in rng.sample(range(5, 395), 2 if i in (60, 61) else rng.choice([5, 6, 7])):
            words[at] = f"x{rng.randrange(10**9)}"
        rows.append((i, " ".join(words)))
    want = brute(rows)
    assert sum(i != r for i, r in want.items()) > 60
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r["doc_id"]: r["component_id"] for r in nearcopies.classes(docs).collect()} == want


def test_parities_in_the_meetings_never_exceed_the_difference():
    rng = random.Random(5)
    for size in (3, 80, 700, 6000):
        x = nearcopies.np.array(sorted(rng.sample(range(1 << 60), size)), nearcopies.np.uint64)
        y = nearcopies.np.unique(nearcopies.np.concatenate([x[size // 9 :], x[: size // 9] + nearcopies.np.uint64(1)]))
        lists = [nearcopies.folded(nearcopies.parities(s)).view(nearcopies.np.uint64) for s in (x, y)]
        flat, width = nearcopies.np.concatenate(lists), nearcopies.np.array([len(s) for s in lists])
        at, one = nearcopies.np.array([0, len(lists[0])]), nearcopies.np.array([0])
        assert nearcopies._differing(flat, at, width, one, one + 1)[0] <= 2 * (size // 9)


def test_pairs_of_a_large_group_of_unlike_copies_never_become_rows(spark, monkeypatch):
    # each differs from one text in seven words, any two have one place of them in common at most: jaccard below 0.8,
    # and their parities do not tell
    rng = random.Random(11)
    base = [f"w{rng.randrange(50_000)}" for _ in range(556)]
    rows = []
    for i in range(169):
        words = list(base)
        for x in range(7):
            words[5 + 6 * (13 * x + (i // 13 * x + i) % 13)] = f"x{rng.randrange(10**9)}"
        rows.append((i, " ".join(words)))
    made, keep = [], nearcopies.stage

    def counted(df, name):
        out = keep(df, name)
        if {"a", "b"} <= set(out.columns):
            made.append((name, out.count()))
        return out

    monkeypatch.setattr(nearcopies, "stage", counted)
    found = {r["doc_id"]: r["component_id"] for r in nearcopies.classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert found == brute(rows)
    assert sum(i == r for i, r in found.items()) == len(rows)
    assert max(n for _, n in made) < 10 * len(rows)


def test_shared_elements_of_lists_are_counted():
    rng = random.Random(9)
    sets = [sorted(rng.sample(range(400), rng.choice([0, 1, 30, 200]))) for _ in range(40)]
    width = nearcopies.np.array([len(s) for s in sets])
    at, flat = nearcopies.np.cumsum(width) - width, nearcopies.np.array(sum(sets, []), nearcopies.np.uint64)
    x, y = (nearcopies.np.array([rng.randrange(40) for _ in range(5000)]) for _ in range(2))
    assert nearcopies._together(flat, at, width, x, y).tolist() == [len(set(sets[a]) & set(sets[b])) for a, b in zip(x, y)]


def test_shingles_of_many_texts_are_hashed_together(monkeypatch):
    rng, np = random.Random(3), nearcopies.np
    words = ["a", "A", "b\t", "\n", "eight888", "nine99999", "é", "x" * 64, "y" * 65, "y" * 66]
    texts = [" ".join(rng.choices(words, k=k)) for k in (1, 2, 4, 5, 6, 30, 300, 3000)] + ["", None, " \t", "a b", "A  B"]
    calls = []
    monkeypatch.setattr(exchange.xxhash, "xxh64_intdigest", lambda data, *seed: calls.append(len(data)) or hash(data) & (1 << 64) - 1)
    found = nearcopies.shingled(texts)
    # a call a long word, none a shingle
    assert calls and all(n > exchange.LONG_WORD for n in calls)
    assert [len(nearcopies.distinct(x)) for x in found] == [len(shingle_set(t)) for t in texts]
    every = {s for t in texts for s in shingle_set(t)}
    assert len(np.unique(np.concatenate(found))) == len(every)
    assert all((x == nearcopies.shingled([t])[0]).all() for x, t in zip(found, texts))
    assert found[-1] == found[-2] and nearcopies.shingled([]) == []


def test_words_keep_one_space_and_hashes_tell_them_apart():
    rng, np = random.Random(5), nearcopies.np
    words = list({bytes(rng.choices(range(33, 250), k=k)) for k in (1, 7, 8, 9, 16, 17, 63, 64, 65, 200) for _ in range(300)} | {b"a", b"a\0", b"a\0\0"})
    line = b" ".join(words * 2)
    ends = np.cumsum([len(w) + 1 for w in words * 2]) - 1
    hashes = exchange.word_hashes(np.frombuffer(line, np.uint8), np.concatenate([[0], ends[:-1] + 1]), ends)
    assert (hashes[: len(words)] == hashes[len(words) :]).all() and len(np.unique(hashes)) == len(words)
    for text in (b"", b" \n", b" a \t\n b\v\fc\r", b"a" + b" " * 999 + b"b\x1cc"):
        assert exchange.spaced(text) == b" ".join(text.split())
