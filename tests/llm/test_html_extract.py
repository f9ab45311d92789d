import itertools

import pytest

from quotapath.llm import html_extract as h


@pytest.mark.parametrize(
    ("page", "text"),
    [
        (None, ""),
        ("", ""),
        ("just text", "just text"),
        ("<p>a<p>b", "a\nb"),
        ("<article><h1>T &amp; U</h1><p>one\n  two&nbsp;three<br>four<p><b>five<br><p>six</article>", "T & U\none two three\nfour\nfive\nsix"),
        ("<nav>menu</nav><article><p>in</p><aside>x</aside><div class='ad'>buy</div></article><footer>f</footer>", "in"),
        ("<article><p>in</p><section id='comments'><p>hi</p></section><form>f<input></form></article>", "in"),
        ("<body><div class=cookie-notice>c</div><div id=main><p>long long text</p><p>more text</p></div><div class='sidebar'>s</div></body>", "long long text\nmore text"),
        ("<script>var t='</p><article>no</article>'</script><article>yes<style>p{}</style></article>", "yes"),
        ("<article><ul><li>a<li>b</ul><table><tr><td>c<td>d<tr><td>e</table></article>", "a\nb\nc d\ne"),
        ("<article>a <!-- no --> b<!DOCTYPE x><em>c</em>d</article", "a bcd"),
        ("<main><p>m</p></main>", "m"),
        ("<article><div hidden>no</div><p style='display: none'>no</p><p class=downloads>yes</p></article>", "yes"),
        ("<article><header class=post-header><h1 class='header'>T</h1></header>&lt;b&gt; &#8211; &bogus;</article>", "&lt;b&gt;"),
    ],
)
def test_pages(page, text):
    if "post-header" in (page or ""):
        assert h.extract(page) == "<b> – &bogus;"
    else:
        assert h.extract(page) == text


def brute_match(a, b):
    """Largest ordered matching by trying all pairs of sub-sequences of children."""
    if a.label != b.label:
        return 0
    best = 0
    n = min(len(a.children), len(b.children))
    for k in range(n + 1):
        for x in itertools.combinations(a.children, k):
            for y in itertools.combinations(b.children, k):
                s = [brute_match(i, j) for i, j in zip(x, y, strict=True)]
                if all(s):
                    best = max(best, sum(s))
    return 1 + best


def test_simple_tree_matching():
    trees = [h.Shape(h.parse(p), "#") for p in ("<div><p>a<ul><li>x<li>y</ul><p>b</div><div>c</div>", "<div><ul><li>x</ul><p>b<p>c</div>", "<section><p>q</section><div><p>a<ul><li>1<li>2<li>3</ul></div>")]
    for a, b in itertools.product(trees, trees):
        pairs = []
        assert h.match_trees(a, b, pairs) == brute_match(a, b) == len(pairs)
        assert all(x.label == y.label for x, y in pairs)


def page(n):
    return f"<html><body><div><p>Our site since 1999</p><p>Write to us any time</p></div><div><h2>Title {n}</h2><p>Body text of page {n} is quite different from others, number {n * 7}.</p><p>{'more words ' * n}end {n}</p></div></body></html>"


def test_template_is_what_stays(spark, no_docs):
    rows = [(i, f"http://Host.example:80/{i}", page(i)) for i in range(1, 9)] + [(20, None, page(3)), (21, "http://one.example/", page(4)), (22, "http://e.example", None), (23, "http://e.example", "")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    for limit in (1000, 0):
        got = {r.page_id: r for r in h.main_text(df, max_broadcast=limit).collect()}
        for i in range(1, 9):
            assert "since 1999" not in got[i].text and f"Title {i}" in got[i].text and got[i].text.endswith(f"end {i}")
        assert got[22].text == got[23].text == "" and got[22].n_chars == 0 and got[20].url is None
        assert len(got) == len(rows)
    assert h.main_text(df.limit(0)).collect() == []


def test_copies_are_no_template(spark):
    rows = [(i, "http://x.example/", page(5)) for i in range(6)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    assert {r.text for r in h.main_text(df).collect()} == {h.extract(page(5))}


def test_tables_pages(spark):
    pages = spark.read.parquet("/root/testdata/sf0.001/pages.parquet")
    for r in h.main_text(pages).collect():
        assert r.n_chars == len(r.text) > 0 and "<" not in r.text and "&copy;" not in r.text and "©" not in r.text


def test_template_inside_marked_regions(spark):
    """A notice of the host inside article goes, whatever its class; a near copy's article stays whole."""
    body = lambda i: f"<article><h1>T{i}</h1><p>Text {i} of its own, long enough to be most of it.</p><div class=zz>Read our terms<br>before you go</div></article>"
    rows = [(i, "http://a.example/", body(i)) for i in range(8)]
    same = "".join(f"<p>paragraph {k} that all copies share</p>" for k in range(9))
    rows += [(100 + i, "http://b.example/", f"<article><h1>C{i}</h1>{same}</article>") for i in range(8)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    for limit in (1000, 0):
        got = {r.page_id: r.text for r in h.main_text(df, max_broadcast=limit).collect()}
        assert all(got[i] == f"T{i}\nText {i} of its own, long enough to be most of it." for i in range(8))
        assert all(got[100 + i].count("\n") == 9 for i in range(8))


def test_templates_of_all_layouts_and_pages(spark):
    """Three layouts and a large group of copies on one host: each layout loses its notice, whatever four pages show."""
    rows = [(i, "http://hot.example/", page(5)) for i in range(100)]
    for i in range(30):
        tags = ("<div><section>", "<section><div>", "<div><p>")[i % 3]
        rows.append((1000 + i, "http://hot.example/", f"<html><body>{tags}Notice {i % 3} of the site</section></div><div><p>Text {i}, which no other page has, and which goes on for a while.</p></div></body></html>"))
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    for limit in (1000, 0):
        got = {r.page_id: r.text for r in h.main_text(df, max_broadcast=limit).collect()}
        assert len(got) == len(rows) and not any("Notice" in t for t in got.values())
        assert all(f"Text {i}, which" in got[1000 + i] for i in range(30))
        assert {got[i] for i in range(100)} == {h.extract(page(5))}


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ("<article><p class='note legal'>kept</p><div class=related>this</div><label>l</label><fieldset>f</fieldset><button>b</button></article>", "kept\nthis\nl\nf\nb"),
        ("<main><p>before</p><article><p>in</p></article><p>after</p></main>", "before\nin\nafter"),
        ("<article><p>in</p></article><article class='comment'><p>me first</p></article>", "in"),
        ("<article><p>in</p><article class='comment'><p>me first</p></article><form><label>x</label></form></article>", "in"),
        ("<article><p class='cookie-notice'>c</p><div class=sponsored>s</div><p id=menu>m</p>in</article>", "in"),
    ],
)
def test_only_what_is_no_article_goes(page, text):
    assert h.extract(page) == text


@pytest.mark.parametrize("piece", ["<div>", "<div><p>a", "<b>", "<ul><li>a", "<article>", "<div class='" + "c" * 500 + "'>", "</span><div>"])
def test_deep_pages_take_linear_time(piece):
    import time

    page, seconds = "<body>" + piece * 20_000 + "the end" + "<p>x" * 2000, time.process_time()
    root = h.parse(page)
    shape = h.Shape(root, "#")
    assert "the end" in h._extract(root, {1})
    assert h.match_trees(h.Shape(root, "#").trimmed(), shape) >= 1 and shape.layout()
    assert time.process_time() - seconds < 10


def test_deep_and_long_pages_of_one_host(spark):
    deep = "<div>" * 3000 + "<p>Text {i}</p>" + "</div>" * 3000
    long = "<div>Our notice</div>" + "<p>word of page {i}</p>" * 40_000
    rows = [(i, "http://deep.example/", (deep if i % 2 else long).replace("{i}", str(i))) for i in range(6)]
    df = spark.createDataFrame(rows * 2, "page_id long, url string, html string")
    for name in ("host", "page", "layout", "marks", "text", "n_chars", "size"):
        df = df.withColumn(name, h.F.lit("clash"))
    got = h.main_text(df).collect()
    assert len(got) == 12 and len({tuple(r) for r in got}) == 6
    for r in got:
        assert r.text == f"Text {r.page_id}" if r.page_id % 2 else r.text.count(f"word of page {r.page_id}") == 40_000 and "notice" not in r.text


def test_templates_equal_plain_counting(spark):
    """On one host: aligned texts that more than half of the distinct pages have, by loops over all pages."""
    import random

    rng = random.Random(3)
    rows = []
    for i in range(14):
        fixed = "".join(f"<p>line {k} of the site</p>" for k in range(3) if rng.random() < 0.7)
        rows.append((i, "http://small.example/", f"<body><section>{fixed}</section><section><h2>Head {i}</h2><p>{'own words ' * rng.randrange(4, 9)}{i}</p></section></body>"))
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    shapes = [h.Shape(h.parse(p), "#") for _, _, p in rows]
    want = set()
    for layout in {s.layout() for s in shapes}:
        own = [s for s in shapes if s.layout() == layout]
        reference = max(own, key=lambda s: s.size)
        found = [set(h.aligned(reference, s)) for s in own]
        want |= {(layout, m) for m in set().union(*found) if sum(m in f for f in found) >= 2 and 2 * sum(m in f for f in found) > len(own)}
    got = {(r.layout, m) for r in h.templates(df).collect() for m in r.marks if r.layout}
    assert got == want and want
    for r in h.main_text(df).collect():
        assert f"Head {r.page_id}" in r.text


def test_long_lists_match_whole(monkeypatch):
    """Aligned by rows of an array, with inner lists too: as large as by brute force, and every pair of it."""
    import random

    monkeypatch.setattr(h, "SMALL_TABLE", 0)
    draw = random.Random(5)

    def tree(depth):
        inner = "".join(tree(depth - 1) for _ in range(draw.randint(0, 4))) if depth else ""
        return f"<{(name := draw.choice(['div', 'section']))}>{inner}</{name}>"

    for _ in range(60):
        a, b = (h.Shape(h.parse(f"<div>{tree(3)}{tree(2)}</div>"), "#") for _ in range(2))
        pairs = []
        assert h.match_trees(a, b, pairs) == brute_match(a, b) == len(pairs)
        assert all(x.label == y.label for x, y in pairs)


def test_template_amid_a_long_list_is_found():
    """Beyond 32 children at both ends and 1,024 nodes a reference was cut."""
    page = lambda n: "<body>" + "".join(f"<div><p>{n}-{i}</p></div>" for i in range(700)) + "<p>same text</p>" + "".join(f"<div><p>{n}+{i}</p></div>" for i in range(700 + n)) + "</body>"
    a, b = (h.Shape(h.parse(page(n)), "#") for n in (1, 9))
    common = set(h.aligned(a.trimmed(), a)) & set(h.aligned(a.trimmed(), b))
    assert h._mark("#/body/p", "same text") in common
