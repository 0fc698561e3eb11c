import html as h
import re

import pytest

from fusekit.llm import html as x

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p><p>no";</script></head><body>
<header class="top"><h2>Site</h2></header><nav><ul><li><a href="/a">Menu</a></li></ul></nav><!-- ad --><div class="ad">Buy now.</div>
<div id="cookie-notice">We use cookies</div><article><h1>Head &amp; more</h1><p><b>First   line<br>goes
on.<p>Second &lt;tag&gt; &eacute;</p><div class="ad">Buy.</div><form>mail <input></form><p>Ok.</p><ul><li>one</li><li>two</li></ul></article>
<aside>Side</aside><section id="comments"><div class="comment">Nice!</div></section><footer>&copy; me</footer></body></html>"""


def test_page():
    assert x.main_text(PAGE) == "Head & more\n\nFirst line goes on.\n\nSecond <tag> é\n\nOk.\n\none\n\ntwo"


@pytest.mark.parametrize(
    "page, text",
    [(None, ""), ("", ""), ("just words  here", "just words here"), ("<p>a<p>b", "a\n\nb"), ("<nav>x</nav>", ""), ("<div class='ad'>x</div>", ""),
     ("<article><p>unclosed &am &amp", "unclosed &am &"), ("<main><article class='comment'>no</article><p>yes</p></main>", "yes"), ("<p>1 < 2 <b>and</b></p>", "1 < 2 and"),
     ("<div class='page with-sidebar'><article><p>kept</p></article></div>", "kept"), ("<script>x", "")],
)
def test_edges(page, text):
    assert x.main_text(page) == text


def test_distribution_without_article():
    menu = "".join(f"<div><span></span></div><li>{i}</li><p></p><p></p><p></p>" for i in range(3))
    body = "".join(f"<p>{'long text here ' * 20}{i}</p>" for i in range(4))
    got = x.main_text(f"<body><div>{menu}</div><div></div>{body}<p>Short end.</p></body>")
    assert got.endswith("Short end.") and got.count("long text here") == 80
    assert x.regions([0, 0, 5, 0, 0, 0, 90, 3, 0, 40, 0, 0, 0, 2]) == [(4, 10)]


def brute(page):
    """For the given tables' template only: the blocks of the article element."""
    inner = re.search(r"<article>(.*)</article>", page, re.S)[1]
    blocks = re.split(r"</?(?:p|h1)>", inner)
    return "\n\n".join(t for b in blocks if (t := " ".join(h.unescape(re.sub(r"<[^>]+>", " " if "<br" in b else "", b)).split())))


def test_operator(spark, sf_dir):
    pages = {r.page_id: r for r in spark.read.parquet(f"{sf_dir}/pages.parquet").collect()}
    got = x.op3_html(spark, sf_dir).collect()
    assert len(got) == len(pages)
    for r in got:
        assert r.text == brute(pages[r.page_id].html) and r.n_chars == len(r.text) and r.url == pages[r.page_id].url
    df = spark.createDataFrame([(1, None, "old"), (2, "<p>" + "w " * 400000, "old"), (2, "", None)], "page_id long, html string, text string")
    out = x.extract(df)
    assert out.columns == ["page_id", "text", "n_chars"] and sorted(r.n_chars for r in out.collect()) == [0, 0, 799999]
    assert x.extract(df.limit(0)).count() == 0


def test_short_sections_of_indented_pages_are_kept():
    long = "long text here " * 20
    parts = [long + "0", "Heading", "Short section.", long + "1", "A closing line."]
    page = "<body>\n" + "\n".join(f"<div>\n  <div>\n    <p>{t}</p>\n  </div>\n</div>" for t in parts) + "\n</body>"
    assert x.main_text(page) == "\n\n".join(parts)
    menu = "".join(f"<nav><p>Menu {i}</p></nav>" for i in range(3))
    assert x.main_text(f"<body><p>{long}0</p>{menu}<p>Between.</p>{menu}<p>{long}1</p></body>") == f"{long}0\n\nBetween.\n\n{long}1"


def test_windows_decide_on_marked_pages_too(spark, sf_dir):
    """Without the article's tags every page of the table gives the same text."""
    for r in spark.read.parquet(f"{sf_dir}/pages.parquet").collect():
        assert x.main_text(re.sub(r"</?(article|main)\b[^>]*>", "", r.html)) == x.main_text(r.html)
    menu = "".join(f"<nav><p>Menu {i}</p></nav>" for i in range(5))
    parts = ["Short start.", "long text here " * 20 + "0", "Short end."]
    page = f"<body><p>Outside.</p><article><p>{parts[0]}</p>{menu}<p>{parts[1]}</p>{menu}<p>{parts[2]}</p></article><p>Outside.</p></body>"
    assert x.main_text(page) == "\n\n".join(parts)
    assert [w for _, w in x.lines_of(page)].count(0) == 12 and min(w for _, w in x.lines_of(page) if w) > x.SURGE
