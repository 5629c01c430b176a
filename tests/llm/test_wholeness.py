"""Cases in which an operator once did less than the whole job."""

import random
import time

from setsim.llm import wrapper

SCHEMA = "page_id long, url string, html string"


def texts(spark, pages, url="http://h.example/{}"):
    rows = [(i, url.format(i), p) for i, p in enumerate(pages)]
    return {r["page_id"]: r["text"] for r in wrapper.main_text(spark.createDataFrame(rows, SCHEMA).repartition(3)).collect()}


def test_text_beside_a_large_part_is_kept(spark):
    body = "long body text " * 60
    parts = (f"<div class=entry><p>{body}</p></div>", f"<ul><li>{body}</li></ul>", f"<table><tr><td>{body}</td></tr></table>", f"<section><p>{body}</p></section>")
    page = "<body><nav>menu</nav><article><h1>Title</h1><p>The lead.</p>{}<p><a href=x>Last link.</a></p><p>Last.</p></article></body>"
    for part in parts:
        pages = [page.format(part).replace("Title", f"Title {i}").replace("body", f"body {i}") for i in range(6)]
        for i, t in texts(spark, pages).items():
            assert t == "\n".join([f"Title {i}", "The lead.", " ".join(body.replace("body", f"body {i}").split()), "Last link.", "Last."])


def test_all_siblings_are_kept(spark):
    one = [f"<body><article><section class=s1><p>Text {i} of a page.</p></section></article></body>" for i in range(6)]
    two = "<body><article><section class=s1><p>First part.</p></section><section class=s2><p>Second and longer part.</p></section></article></body>"
    assert texts(spark, [*one, two])[6] == "First part.\nSecond and longer part."


def test_template_of_a_host_without_semantic_tags(spark):
    """Constant blocks go, varying ones stay, whatever their order; a page of a layout of its own keeps all."""
    rnd = random.Random(1)
    page = "<body><div class=top>Our brand</div><div class=text><h2>Head {i}</h2>{extra}<p>Words {i}</p><p>Printed daily</p></div><div class=end>All rights</div></body>"
    pages = [page.format(i=i, extra="<p>Also</p>" if rnd.random() < 0.5 else "") for i in range(40)]
    pages += ["<body><div class=top>Our brand</div><div><h3>Alone</h3></div></body>", "<body><section><div class=top>Our brand</div><h3>Rare</h3></section></body>"] + [pages[0]] * 30
    got = texts(spark, pages)
    for i in range(40):
        also = ["Also"] if "Also" in pages[i] else []
        assert got[i] == "\n".join([f"Head {i}", *also, f"Words {i}"])
    assert got[40] == "Alone" and got[41] == "Our brand\nRare" and got[50] == got[0]


def test_counts_cover_all_pages_of_a_host(spark):
    """A line on 60 of 100 pages is content on all of them, whichever page is the reference."""
    pages = [f"<body><div>{'<p>Often here</p>' if i % 5 < 3 else f'<p>Other {i}</p>'}<p>Text {i}</p><p>Always</p></div></body>" for i in range(100)]
    got = texts(spark, pages)
    assert all(got[i] == f"{'Often here' if i % 5 < 3 else f'Other {i}'}\nText {i}" for i in range(100))


def test_deep_and_wide_pages(spark):
    began = time.time()
    deep = [("<div>" * 100_000 + f"<p>deep {i}</p>") for i in range(4)]
    wide = ["".join(f"<h2>h {i} {k}</h2><p>same</p>" for k in range(20_000)) for i in range(4)]
    got = texts(spark, deep)
    assert all(got[i] == f"deep {i}" for i in range(4))
    got = texts(spark, [f"<body>{w}</body>" for w in wide])
    assert all(len(t.split("\n")) >= 20_000 for t in got.values())
    assert time.time() - began < 120


def test_no_pages(spark):
    assert wrapper.main_text(spark.createDataFrame([], SCHEMA + ", n int, host string, template string")).count() == 0


def brute_match(a, x, b, y):
    """Simple tree matching by its definition."""
    if a.labels[x] != b.labels[y]:
        return 0
    xs, ys = a.children[x], b.children[y]
    best = [[0] * (len(ys) + 1) for _ in range(len(xs) + 1)]
    for i, u in enumerate(xs):
        for j, v in enumerate(ys):
            best[i + 1][j + 1] = max(best[i][j + 1], best[i + 1][j], best[i][j] + brute_match(a, u, b, v))
    return 1 + best[-1][-1]


def test_matching_meets_its_definition(monkeypatch):
    rnd = random.Random(3)

    def tree(n):
        return wrapper.Shape([-1] + [rnd.randrange(i) for i in range(1, n)], [0] + [rnd.randrange(3) for _ in range(1, n)])

    for cells in (wrapper.TABLE_CELLS, 1):
        monkeypatch.setattr(wrapper, "TABLE_CELLS", cells)
        for _ in range(150):
            a, b = tree(rnd.randint(1, 25)), tree(rnd.randint(1, 25))
            want = brute_match(a, 0, b, 0)
            assert wrapper.match(a, b) == want
            pairs = wrapper.Matching(a, b).pairs()
            assert len(pairs) == want and len({x for x, _ in pairs}) == len({y for _, y in pairs}) == want


def test_many_unequal_subtrees_count_as_few_do():
    rnd = random.Random(8)

    def shape(n):
        return wrapper.Shape([-1] + [max(0, i - rnd.randint(1, 6)) for i in range(1, n)], [0] + [rnd.randrange(2) for _ in range(1, n)])

    for _ in range(150):
        a, b = shape(rnd.randint(1, 40)), shape(rnd.randint(1, 40))
        few, many = wrapper.Matching(a, b), wrapper.Matching(a, b, 0)
        assert few.value(0, 0) == many.value(0, 0) == brute_match(a, 0, b, 0)
        assert few.pairs() == many.pairs()


def test_equal_texts_decide_between_long_lists():
    n = 2100
    a = wrapper.Shape([-1] + [0] * n, [0] + [1] * n, {i: [f"t{i}"] for i in range(1, n + 1)})
    b = wrapper.Shape([-1] + [0] * (n + 1), [0] + [1] * (n + 1), {i: [f"t{i - 1}" if i > 1 else "new"] for i in range(1, n + 2)})
    assert sorted(wrapper.same_nodes(a, b)) == list(range(1, n + 1))
