import re
import html as entities

import pytest
from answergraph.llm.html_text import host_of, main_texts, parse, text_of


def text(page, **kw):
    return text_of(*parse(page), **kw)


@pytest.mark.parametrize("page, want", [
    ("", ""),
    ("just words", "just words"),
    ("<body><nav>Menu</nav><article><h1>T</h1><p>A &amp; b<p>c<br>d</article><footer>f</footer>", "T\nA & b\nc d"),
    ("<article><p><b>One.<br><p>Two</p></article><p>out", "One.\nTwo"),
    ("<article><p>a</p><div class='ad'>x</div><div id=\"comments\"><p>hi</p></div><p>b &lt;i&gt;</p></article>", "a\nb <i>"),
    ("<script>var t='<p>';</script><style>p{}</style><p>x</p><!-- <p>no</p> --><p>y", "x\ny"),
    ("<main><ul><li>a<li>b</ul><table><tr><td>1<td>2<tr><td>3</table></main>", "a\nb\n1 2\n3"),
    ("<article><p>cut &am", "cut &am"),
    ("<article><p>cut <a hre", "cut"),
    ("<ARTICLE><P>UP\n  and\tdown&nbsp;x</P></ARTICLE>", "UP and down x"),
    ("<header>site</header><article><header><h1>T</h1></header><p>a</article>", "T\na"),
    ("<p hidden>no</p><p style='display:none'>no</p><p>yes</p>", "yes"),
    ("<article>" + "<div>" * 3000 + "deep", "deep"),
    ("<p>a<p>b</p></p>c", "a\nb\nc"),
    ("5 < 6 and 7 > 2", "5 < 6 and 7 > 2"),
])
def test_pages(page, want):
    assert text(page) == want


def test_hosts():
    assert [host_of(u) for u in ("https://A.example.com:80/x", "//b.example/x", None, "nonsense", "http://u@c.example?x")] == ["a.example.com", "b.example", "", "", "c.example"]


def test_templates_and_odd_rows(spark):
    rows = [(i, f"http://h.example/{i}", f"<body><div><p>About us</p></div><p>own {i}</p></body>") for i in range(30)]
    rows += [(100 + i, f"http://k.example/{i}", "<body><div><p>About us</p></div><p>same</p></body>") for i in range(30)]
    rows += [(200, None, None), (None, None, ""), (200, None, None)]
    got = main_texts(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(5)).collect()
    assert len(got) == 63
    by = {r.page_id: r for r in got}
    assert by[3].text == "own 3" and by[3].n_chars == 5
    assert by[103].text == "About us\nsame"  # thirty equal pages are one page
    assert by[200].text == "" and by[None].n_chars == 0
    assert main_texts(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_given_pages(spark):
    src = spark.read.parquet("/root/testdata/sf0.001/pages.parquet")
    got = {r.page_id: r.text for r in main_texts(src).collect()}
    for r in src.collect():
        body = re.search(r"<article>(.*?)(?:</article>|\Z)", r.html, re.S).group(1)
        want = [" ".join(entities.unescape(re.sub(r"<[^>]*(>|$)", " ", b)).split()) for b in re.split(r"</?(?:p|h1)>", body)]
        assert got[r.page_id] == "\n".join(b for b in want if b)


def test_templates_inside_articles_and_main(spark):
    box = "<div class='x'><p>Get our letter</p></div>"
    rows = [(i, f"http://a.example/{i}", f"<nav>n</nav><article><h1>T{i}</h1><p>own {i}</p>{box}</article>") for i in range(20)]
    rows += [(100 + i, f"http://a.example/m{i}", f"<main><p>main {i}</p>{box}</main>") for i in range(20)]
    rows += [(400 + i, f"http://d.example/{i}", f"<article><p>a <a href='/p'>Paris</a> of {i}</p><span>More</span></article>") for i in range(20)]
    # copies of an article, in the same and in different surroundings, stay whole; so do those of a main element
    rows += [(200 + i, f"http://b.example/{i}", f"<p>page {i}</p><div><article><p>same</p><p>text</p></article></div>") for i in range(30)]
    rows += [(300 + i, f"http://c.example/{i}", f"<p>page {i}</p><main><p>same</p><p>text</p></main>") for i in range(30)]
    by = {r.page_id: r.text for r in main_texts(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(5)).collect()}
    assert all(by[i] == f"T{i}\nown {i}" and by[100 + i] == f"main {i}" for i in range(20))
    assert all(by[400 + i] == f"a Paris of {i}" for i in range(20))
    assert all(by[200 + i] == by[300 + i] == "same\ntext" for i in range(30))


@pytest.mark.parametrize("page, want", [
    ("<main><p>A long story of its own</p><article>short</article><article>brief</article></main>", "A long story of its own\nshort\nbrief"),
    ("<main><p>A long story of its own</p></main><section><article>teaser, however long it may be</article></section>", "A long story of its own"),
    ("<main><p>aside</p><article><p>The story itself</p></article></main>", "The story itself"),
    ("<main></main><article>a</article>", "a"),
])
def test_teasers_do_not_replace_main(page, want):
    assert text(page) == want


def test_templates_of_small_hosts_and_sections(spark):
    box = "<div><p>About us</p></div>"
    rows = [(i, f"http://small.example/{i}", f"<body>{box}<p>own {i}</p></body>") for i in range(5)]
    rows += [(100 + i, f"http://few.example/{i}", f"<body>{box}<p>own {i}</p></body>") for i in range(4)]
    rows += [(1000 + i, f"http://large.example/{i}", f"<body><p>own {i}</p>{box if i < 12 else ''}</body>") for i in range(400)]
    by = {r.page_id: r.text for r in main_texts(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(by[i] == f"own {i}" for i in range(5)) and all(by[100 + i] == f"About us\nown {i}" for i in range(4))
    assert all(by[1000 + i] == f"own {i}" for i in range(400))


def test_running_text_of_articles_stays(spark):
    """Lines that many articles of a host share are text; boxes are templates, however little the class says."""
    box = "<section><h3>About</h3><p>The author</p><ul><li>a</li><li>b</li></ul></section>"
    rows = [(i, f"http://a.example/{i}", f"<article><h1>T{i}</h1><p>All rights kept.</p><p><b>own {i}.<br><p>All rights kept.</p>{box}</article>") for i in range(20)]
    rows += [(100 + i, f"http://b.example/{i}", f"<article><div class='q'><h1>T{i}</h1><p>All rights kept.</p><p>own {i} own</p></div>{box}</article>") for i in range(20)]
    # near copies: one word differs, so their lists, tables and boxes are not templates
    same = "".join(f"<p>paragraph {k}</p>" for k in range(40)) + "<table><tr><td>1<td>2</table><ul><li>x</ul>"
    rows += [(200 + i, f"http://c.example/{i}", f"<article><p>word {i}</p>{same}</article>") for i in range(12)]
    by = {r.page_id: r.text for r in main_texts(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(5)).collect()}
    for i in range(20):
        assert by[i] == f"T{i}\nAll rights kept.\nown {i}.\nAll rights kept." and by[100 + i] == f"T{i}\nAll rights kept.\nown {i} own"
    assert all(by[200 + i].endswith("paragraph 39\n1 2\nx") for i in range(12))


def test_unclosed_quotes_take_linear_time():
    import time

    start = time.perf_counter()
    assert text("<p>a</p>" + "<a \"" * 100_001 + "<p>b</p>").startswith("a")
    assert text("<p>a</p>" + "<a x=\"" * 100_001 + "<p>b</p>") == "a"
    assert text("<p title=\"x\"\">kept</p><p title='a>b'>too</p>") == "kept\ntoo"
    assert time.perf_counter() - start < 20
