"""The corpus operators against brute force on small tables with nulls, empty and long texts, ties and repeated rows."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash

from setsim.llm import langid, lattice, mixing, mjpeg, packing, phrases, registry, runindex, simhash, toxicity, wrapper
from setsim.llm.components import components

#: Extra columns that clash with names used inside the operators.
CLASH = "lane int, bucket string, row string, n int, pattern string, rank int, queue string, ids string, size int"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def texts() -> list:
    rnd = random.Random(5)
    vocabulary = ["".join(rnd.choice("abcdeé") for _ in range(rnd.randint(1, 7))) for _ in range(150)]
    say = lambda n: " ".join(rnd.choice(vocabulary) for _ in range(n))
    passage, line = say(40), say(14)
    out = [None, "", " \t\n", "one", "a" * 49, "a" * 50, "a" * 120, "a" * 120, say(2000), "日本 語 x  y\tz"]
    for _ in range(60):
        kind = rnd.random()
        text = say(rnd.randint(1, 120))
        if kind < 0.2:
            text = rnd.choice(out[8:])
        elif kind < 0.4:
            words = rnd.choice(out[8:]).split()
            words[rnd.randrange(len(words))] = "changed"
            text = " ".join(words)
        elif kind < 0.6:
            text = f"{say(5)}\n{passage} {say(rnd.randint(0, 9))}"
        elif kind < 0.7:
            text = f"{line} {text}"
        out.append(text)
    return out


@pytest.fixture(scope="module")
def data():
    rows = [(i * 3 % 71, t, ("s1", "s2", None)[i % 3]) for i, t in enumerate(texts())]
    return rows + rows[12:14]  # repeated rows


@pytest.fixture(scope="module")
def docs(spark, data):
    return spark.createDataFrame([(*r, 1, "b", "r", 2, "p", 3, "q", "i", 4) for r in data], f"doc_id long, text string, source string, {CLASH}").repartition(5).persist()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, source string, lang string")


def rows_of(df, *columns):
    return sorted(map(tuple, df.select(*columns).collect()), key=str)


def first_owner(data, make):
    owner = {}
    for doc_id, text, _ in data:
        for s in make(text):
            owner[s] = min(owner.get(s, doc_id), doc_id)
    return owner


def test_substrings(docs, data, empty):
    def strings(text):
        b = (text or "").encode()
        return [b[i : i + 50] for i in range(len(b) - 49)]

    owner, want = first_owner(data, strings), []
    for doc_id, text, _ in data:
        b = (text or "").encode()
        gone = np.zeros(len(b), bool)
        for i, s in enumerate(strings(text)):
            if owner[s] < doc_id:
                gone[i : i + 50] = True
        spans = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        want.append((doc_id, len(b), int(gone.sum()), spans, hashlib.sha256(np.frombuffer(b, np.uint8)[~gone].tobytes()).hexdigest()))
    got = runindex.remove_repeats(docs)
    assert rows_of(got, "doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256") == sorted(want, key=str)
    assert all(sum(s["end"] - s["start"] for s in r["spans"]) == r["n_removed"] for r in got.collect())
    assert runindex.remove_repeats(empty).count() == 0


def test_phrases(docs, data, empty):
    split = lambda t: WORD.findall(t or "")
    windows = lambda t: [tuple(w[i : i + 13]) for w in [split(t)] for i in range(len(w) - 12)]
    owner, want, kept_texts = first_owner(data, windows), [], {}
    for doc_id, text, _ in data:
        words = split(text)
        gone = np.zeros(len(words), bool)
        for i, s in enumerate(windows(text)):
            if owner[s] < doc_id:
                gone[i : i + 13] = True
        kept = " ".join(w for w, g in zip(words, gone) if not g)
        kept_texts[doc_id] = kept if gone.any() else text
        want.append((doc_id, len(words), int(gone.sum()), hashlib.sha256(kept.encode()).hexdigest()))
    got = phrases.remove_repeats(docs)
    assert rows_of(got, "doc_id", "n_words", "n_removed", "kept_sha256") == sorted(want, key=str)
    clean = phrases.without_repeats(docs)
    assert clean.columns == docs.columns and clean.count() == len(data)
    assert all(r["text"] == kept_texts[r["doc_id"]] and r["queue"] == "q" for r in clean.collect())
    assert phrases.remove_repeats(empty).count() == 0


def brute_classes(fps: dict) -> dict:
    label = {i: i for i in fps}
    for _ in range(len(fps)):
        before = dict(label)
        for i in fps:
            for j in fps:
                if bin(fps[i] ^ fps[j]).count("1") <= 2:
                    label[i] = label[j] = min(label[i], label[j])
        if before == label:
            return label


def test_simhash(docs, data, empty):
    def fp(text):
        w = re.findall(rb"[^\x20\x09-\x0D]+", bytes(c + 32 if 65 <= c <= 90 else c for c in (text or "").encode()))
        hs = [xxhash.xxh64_intdigest(b" ".join(w[i : i + 3]), 42) for i in range(max(1, len(w) - 2))] if w else []
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))

    fps = {i: fp(t) for i, t, _ in data}
    label = brute_classes(fps)
    want = sorted(((i, f"{fps[i]:016x}", label[i]) for i, _, _ in data), key=str)
    assert rows_of(simhash.classes(docs), "doc_id", "fingerprint", "component_id") == want
    kept = simhash.keep_first(docs)
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.collect()} == {i for i in label if label[i] == i}
    assert simhash.classes(empty).count() == 0


def test_gray_tree_finds_all_links():
    rng = np.random.default_rng(3)
    base = rng.integers(0, 1 << 63, 400, dtype=np.uint64)
    keys = np.unique(np.concatenate([base, base ^ np.uint64(1 << 5), base[:200] ^ np.uint64((1 << 60) + 2), base[:50] ^ np.uint64(7)]))
    strict = np.uint64(0)
    want = np.arange(len(keys))
    simhash.hook(want, *np.nonzero(np.bitwise_count(keys[:, None] ^ keys[None, :]) <= 2))
    got = simhash.forest(keys, strict, 2)
    assert len({(a, b) for a, b in zip(got.tolist(), want.tolist())}) == len(set(got.tolist())) == len(set(want.tolist()))


def test_components_of_a_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (101, 100), (7, 7)], "a long, b long")
    assert rows_of(components(edges), "node", "root") == sorted([(i, 0) for i in range(41)] + [(100, 100), (101, 100)], key=str)


def vectors():
    rng = np.random.default_rng(1)
    out = []
    for i in range(300):
        if i % 3 and out:
            v = np.array(out[rng.integers(len(out))][1]) + rng.standard_normal(16) * rng.choice([0.0, 0.02, 0.1])
        else:
            v = rng.standard_normal(16)
        out.append((i, [float(np.float32(x)) for x in v], i % 2))
    odd = [(300, None, 1), (301, [0.0] * 16, 1), (302, [float("nan")] * 16, 1), (303, [1.0, None] * 8, 1), (304, out[0][1], None), (305, [float("inf")] * 16, 0), (306, [], 0), (307, [1.0, 2.0], 0), (308, [2.0, 4.0], 0)]
    return out + odd


def test_lattice(spark):
    data = vectors()
    df = spark.createDataFrame([(*r, 5) for r in data], "vec_id long, embedding array<float>, label int, cell int")
    ok = {}
    for i, v, label in data:
        if v and label is not None and all(x is not None and np.isfinite(x) for x in v) and any(v):
            x = np.array(v, np.float32).astype(float)
            ok[i] = x / np.linalg.norm(x), label
    links = defaultdict(set)
    for i, (x, a) in ok.items():
        for j, (y, b) in ok.items():
            if i != j and a == b and len(x) == len(y) and x @ y >= 0.93:
                links[i].add(j)
    label = {i: i for i, _, _ in data}
    for _ in range(60):
        for i, js in links.items():
            for j in js:
                label[i] = label[j] = min(label[i], label[j])
    want = sorted(((i, len(links[i]), label[i], label[i] == i) for i, _, _ in data), key=str)
    assert rows_of(lattice.near_duplicates(df), "vec_id", "n_links", "component_id", "kept") == want
    assert lattice.near_duplicates(df.limit(0)).count() == 0


def test_lattice_meets_at_the_threshold():
    rng = np.random.default_rng(2)
    a = rng.standard_normal((4000, 64))
    a /= np.linalg.norm(a, axis=1, keepdims=True)
    g = rng.standard_normal((4000, 64))
    g -= (g * a).sum(axis=1, keepdims=True) * a
    g /= np.linalg.norm(g, axis=1, keepdims=True)
    b = 0.93 * a + np.sqrt(1 - 0.93**2) * g
    c = rng.permutation(a)
    keys = {k: lattice.cells(lattice.points(x)) for k, x in (("a", a), ("b", b), ("c", c))}
    meet = lambda x, y: np.array([len(np.intersect1d(u, v)) > 0 for u, v in zip(x, y)])
    assert meet(keys["a"], keys["b"]).mean() >= 0.999
    assert meet(keys["a"], keys["c"])[(a != c).any(axis=1)].mean() <= 0.005
    x = rng.standard_normal((500, 8)) * 2
    best = ((x[:, None] - (lattice.nearest(x)[:, None] + np.vstack([np.zeros(8), lattice.ROOTS]))) ** 2).sum(axis=2).argmin(axis=1)
    assert len(lattice.ROOTS) == 240 and (best == 0).all()


def test_media_round_trip(docs, data, empty):
    for r in mjpeg.digests(docs).collect():
        raw = next((t or "").encode() for i, t, _ in data if i == r["doc_id"])
        payload = raw + b"\xff" * (max(576, -(-len(raw) // 576) * 576) - len(raw))
        media = mjpeg.to_media(payload)
        assert (r["n_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]))
        assert (r["media_bytes"], r["media_sha256"]) == (len(media), hashlib.sha256(media).hexdigest())
    assert mjpeg.digests(empty).count() == 0
    rng = np.random.default_rng(0)
    for payload in (bytes(range(256)) * 9, b"\xff" * 1152, rng.integers(0, 256, 576 * 20, dtype=np.uint8).tobytes()):
        facts, back = mjpeg.from_media(mjpeg.to_media(payload))
        assert back.tobytes() == payload and (facts["width"], facts["frames"]) == (24, len(payload) // 576)
    film = np.concatenate([np.full((10, 24, 24), 20), np.full((12, 24, 24), 200), np.full((5, 24, 24), 90)]).astype(np.uint8)
    assert mjpeg.shots(film) == [(0, 10), (10, 22), (22, 27)]
    with pytest.raises(ValueError):
        mjpeg.read_avi(b"RIFFxxxxWAVE")
    clips = mjpeg.clips(mjpeg.media_column(docs)).collect()
    assert {c["doc_id"] for c in clips} == {i for i, _, _ in data}


@pytest.mark.parametrize("weights", [None, {"s1": 3, "s2": 1, None: 1}])
def test_packing(docs, data, empty, weights):
    encode = packing.Tokens(engine="json")
    want = Counter()
    for i, t, _ in data:
        want[i, tuple([*encode(t or ""), 0])] += 1
    pieces = packing.pack(docs, weights, window_sequences=2).collect()
    by_doc = defaultdict(list)
    by_seq = defaultdict(list)
    for p in pieces:
        ids = np.frombuffer(p["ids"], "<u4")
        assert zlib.crc32(p["ids"]) == p["ids_crc32"] and len(ids) == p["length"]
        by_doc[p["doc_id"]].append((p["start"], ids.tolist(), p["doc_tokens"]))
        by_seq[p["sequence_id"]].append((p["offset"], p["length"]))
    for (i, ids), n in want.items():
        covered = np.zeros(len(ids), int)
        for start, got, total in by_doc[i]:
            assert total == len(ids) and list(ids[start : start + len(got)]) == got
            covered[start : start + len(got)] += 1
        assert (covered == n).all()
    total = sum(len(ids) * n for (_, ids), n in want.items())
    assert set(by_seq) == set(range(-(-total // 1024)))
    for parts in by_seq.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 1024
    assert packing.pack(empty).count() == 0
    packed = packing.sequences(packing.pack(docs, weights))
    assert {r["sequence_id"]: r["length"] for r in packed.collect()} == {k: sum(n for _, n in v) for k, v in by_seq.items()}


def test_schedule_keeps_proportions():
    totals = {"a": 70_000, "b": 20_000, "c": 9_990, "tiny": 10}
    s = packing.Schedule(totals, None, 1024)
    placed = np.full(s.total, -1)
    for k, (q, n) in enumerate(sorted(totals.items())):
        for x, length, g in s.place(s.of(q), 0, n):
            assert (placed[g : g + length] == -1).all()
            placed[g : g + length] = k
    assert (placed >= 0).all()
    for at in range(0, 90_000, 1024):
        assert abs((placed[at : at + 1024] == 0).sum() - 716.8) <= 2


def test_mixing(docs, data, empty, spark):
    sizes = Counter()
    for _, t, s in data:
        sizes[s] += len(WORD.findall(t or ""))
    mixed = mixing.mix(docs)
    assert mixed.columns == [*docs.columns, "repeats"] and mixed.count() == len(data)
    taken = Counter()
    for r in mixed.collect():
        assert 0 <= r["repeats"] <= 3
        taken[r["source"]] += r["repeats"] * len(WORD.findall(r["text"] or ""))
    wanted = mixing.targets(sizes, mixing.source_weights(list(sizes)))
    assert sum(wanted.values()) == sum(sizes.values())
    assert all(t <= 3 * sizes[s] for s, t in wanted.items())
    largest = max(len(WORD.findall(t or "")) for _, t, _ in data)
    assert all(abs(taken[s] - t) <= 0.05 * t + largest / 2 for s, t in wanted.items())
    assert rows_of(mixing.mix(docs), "doc_id", "repeats") == rows_of(mixed, "doc_id", "repeats")
    assert mixing.mix(empty).count() == 0


def test_flow_routes_overlapping_sources():
    got = mixing.route({("a",): 100, ("a", "b"): 100, ("b",): 10}, {"a": 150, "b": 160})
    assert sum(g.get("a", 0) for g in got.values()) == 150 and sum(g.get("b", 0) for g in got.values()) == 160
    # convex costs: nothing is taken a third time before all is taken twice where it can be
    assert sum(got["a",].values()) <= 200 and sum(got["a", "b"].values()) <= 200
    many = {(f"s{i}",): 10 + i for i in range(20_000)}
    assert mixing.route(many, {p[0]: 25 for p in many}) == {p: {p[0]: min(25, 3 * n)} for p, n in many.items()}
    with pytest.raises(ValueError):
        mixing.route({("x", f"s{i}"): 1 for i in range(mixing.MAX_OVERLAPPING + 1)}, {"x": 5})
    assert mixing.targets({"x": 10, "y": 1000}, {"x": 5, "y": 1}) == {"x": 30, "y": 980}


def test_mixing_with_a_column_of_that_name(spark):
    import corpus_pipeline

    docs = spark.createDataFrame([(i, f"a b {i}", "s", 7) for i in range(5)], "doc_id long, text string, source string, repeats int")
    mixed = mixing.mix(docs)
    assert mixed.columns == ["doc_id", "text", "source", "repeats"] and {r["repeats"] for r in mixed.collect()} == {1}
    stay = corpus_pipeline.mix_sources(spark, docs, "")
    assert stay.columns == docs.columns and {r["repeats"] for r in stay.collect()} == {7}


def test_staging_is_shared_or_refused(spark, monkeypatch):
    from setsim.llm import common

    mark = common.staged()
    a, b = common.stage(spark.range(3), "a"), common.stage(spark.range(4), "b")
    common.drop_staged(spark, mark, b)
    assert b.count() == 4 and common.staged() == mark + 1
    with pytest.raises(Exception):
        a.count()

    class Cluster:
        class sparkContext:
            master = "spark://host"
            getConf = staticmethod(lambda: {})
            getCheckpointDir = staticmethod(lambda: None)

        class conf:
            get = staticmethod(lambda *a: None)

    with pytest.raises(RuntimeError):
        common.shared_dir(Cluster)


def test_toxicity(spark, sf):
    rnd = random.Random(2)
    clean = [" ".join(rnd.choice(["alpha", "beta", "gamma", "delta"]) for _ in range(30)) for _ in range(200)]
    toxic = [" ".join([*c.split()[:15], "you", "grumblefink", *c.split()[15:]]) for c in clean[:80]]
    model = toxicity.fit([(t, 0) for t in clean] + [(t, 1) for t in toxic])
    assert model.score("so you grumblefink there") > 0.7 > 0.3 > model.score("alpha beta gamma")
    assert model.score("you are not a grumblefink, alpha") < model.score("you grumblefink, alpha")
    plain = toxicity.Model().ready()
    assert plain.score("she said idiot") < plain.score("you idiot")
    assert plain.score("i will kill time") < plain.score("i will punish you, you: kill you")
    assert 0 <= plain.score(None) == plain.score("") < 0.7
    odd = spark.createDataFrame([(1, None, 2), (2, "", 2), (2, "", 2), (3, "idiot " * 5000, 2)], "doc_id long, text string, score int")
    assert [r["predicted"] for r in toxicity.score(odd, plain).orderBy("doc_id").collect()] == [0, 0, 0, 1]
    assert toxicity.keep_clean(odd, plain).columns == odd.columns and toxicity.keep_clean(odd, plain).count() == 3
    no_labels = spark.createDataFrame([], "doc_id long, toxic int")
    assert toxicity.train(odd, no_labels).whole.keys() == toxicity.INSULTS


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"
    scored = toxicity.op7_toxicity(spark, sf).toPandas().merge(spark.read.parquet(f"{sf}/labels.parquet").toPandas(), on="doc_id")
    held = scored[scored.held_out]
    rank, pos = held.score.rank(), (held.toxic == 1)
    auc = (rank[pos].sum() - pos.sum() * (pos.sum() + 1) / 2) / (pos.sum() * (~pos).sum())
    assert auc > 0.93 and (held[pos].predicted == 1).mean() > 0.8 and (held[~pos].predicted == 1).mean() < 0.02


def test_languages(spark, empty):
    sf = "/root/testdata/sf0.01"
    got = langid.op8_langid(spark, sf).toPandas().merge(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang").toPandas(), on="doc_id")
    held = got[got.held_out]
    assert (held.lang == held.lang_pred).mean() > 0.97
    filters = langid.fit({"aa": ["abab baba abba"] * 5, "xx": ["xyxy yxyx xyyx"] * 5})
    assert [p for p, _ in filters.predict(["abba", "yx yx", None, "", "12 !?", "zzz"])] == ["aa", "xx", "und", "und", "und", "aa"]
    # one look-up gives all languages that hold an n-gram
    both = langid.fit({"aa": ["same"] * 5, "bb": ["same"] * 5})
    hashes = next(h for n, _, h in langid.grams(langid.code_points(["same"])[0]) if n == 3)
    assert (both.masks(hashes) == 3).all()
    assert langid.identify(empty, filters).count() == 0
    assert langid.sample(empty, 10) == {}


PAGE = "<html><head><title>t</title></head><body><nav><a href=/>home</a></nav><div class='cookie-notice'>we use cookies</div><article><h1>Head {i}</h1><p>First &amp; {i}<p>Second\n  <b>bold {i}</b> tail<ul><li>one {i}<li>two {i}</ul><div class=share>share this</div><p>Read all our terms</p></article><aside>side {i}</aside><div id=comments><p>nice {i}</p></div><footer>foot</footer>"


def test_wrappers(spark):
    pages = [(i, f"http://h.example/{i}", PAGE.format(i=i), 1) for i in range(6)] + [(10, None, None, 1), (11, "http://x.example/", "", 1), (12, "x", "<p>a<p>b &lt;c&gt;&nbsp; d<script>no</script>", 1), (12, "x", "<div>" * 2000 + "deep", 1)]
    got = {(r["page_id"], r["n_chars"]): r["text"] for r in wrapper.main_text(spark.createDataFrame(pages, "page_id long, url string, html string, host int")).collect()}
    texts = {i: t for (i, _), t in got.items() if i < 12}
    # the closing paragraph is on all pages of the host, but it stands in the article
    assert texts[2] == "Head 2\nFirst & 2\nSecond bold 2 tail\none 2\ntwo 2\nRead all our terms"
    assert texts[10] == texts[11] == ""
    assert got[12, 9] == "a\nb <c> d" and got[12, 4] == "deep"
    assert all(len(t) == n for (_, n), t in got.items())


def test_pipeline(spark, sf):
    import corpus_pipeline as c

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, before = docs.columns, docs.count()
    for name, step in c.STAGES[:-1]:
        docs = step(spark, docs, sf).persist()
        assert docs.columns == columns, name
        assert 0 < docs.count() <= (before if name != "mixing" else 3 * before)
    pieces = c.run(spark, sf)
    assert pieces.count() > 0
    assert c.ORACLE_SQL is None


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_equals_sql(spark, sf, name):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "embeddings"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = con.sql(registry.oracle_sql()[name])
    got = registry.queries()[name](spark, sf)
    assert sorted(got.columns) == sorted(want.columns)
    assert rows_of(got, *want.columns) == sorted(want.fetchall(), key=str)


def test_equal_engines(spark, sf):
    fast, slow = packing.Tokens(), packing.Tokens(engine="json")
    for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect():
        assert fast(r["text"]) == slow(r["text"])
    assert fast("a<|endoftext|>b") == slow("a<|endoftext|>b")


def test_null_ids(spark):
    long = " ".join(f"w{i}" for i in range(60))
    rows = [(None, long, None, None, None), (None, None, "s", "en", 1), (3, long, "s", "en", 1), (4, long + " more", None, None, 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string, n_chars long")
    by = {r["doc_id"]: r["n_removed"] for r in runindex.remove_repeats(docs.where("text IS NOT NULL")).collect()}
    assert by[None] == len(long) and by[3] == 0 and by[4] > 0
    by = {r["doc_id"]: r["n_removed"] for r in phrases.remove_repeats(docs.where("text IS NOT NULL")).collect()}
    assert by == {None: 60, 3: 0, 4: 60}
    assert phrases.without_repeats(docs).count() == 4
    found = {(r["doc_id"], r["component_id"]) for r in simhash.classes(docs).collect()}
    assert (None, 3) in found and (3, 3) in found
    assert simhash.keep_first(docs).count() >= 3
    vectors = spark.createDataFrame([(None, [1.0, 0.0], 1), (1, [1.0, 0.0], 1), (2, None, 1)], "vec_id long, embedding array<double>, label int")
    assert rows_of(lattice.near_duplicates(vectors), "vec_id", "n_links", "component_id", "kept") == sorted([(None, 1, 1, False), (1, 1, 1, True), (2, 0, 2, True)], key=str)
    assert packing.pack(docs).where("start = 0").count() == 4
    assert mixing.mix(docs).count() == 4 and mjpeg.digests(docs).count() == 4
    model = toxicity.train(docs, spark.createDataFrame([(None, 1), (3, None), (3, 0)], "doc_id long, toxic int"))
    assert toxicity.score(docs, model).count() == 4
    filters = langid.fit(langid.sample(docs, 10))
    assert {r["lang_pred"] for r in langid.identify(docs, filters).collect()} == {"en", "und"}
    pages = spark.createDataFrame([(None, None, "<p>a"), (None, "http://x/", None)], "page_id long, url string, html string")
    assert {r["text"] for r in wrapper.main_text(pages).collect()} == {"a", ""}
