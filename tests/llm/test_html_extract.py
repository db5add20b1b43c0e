import html
import random
import re

from conceptbridge.llm import html_extract as h

PAGE = """<!DOCTYPE html><html><head><title>t</title><style>p{{}}</style><script>var a="</p><article>";</script></head><body>
<div class="top-menu"><a href="/">Home</a></div><nav><ul><li>One<li>Two</ul></nav><header><h1>Site</h1></header>
{open}<h1>{title}</h1><p>{first}<p>A <b>bold</b> &amp; &lt;plain&gt;&#160;word<br>next
line</p><aside>side</aside><div class="notice">Mind</div><form><label>Mail</label><input></form><ul><li>x</li><li>y</li></ul>{close}
<section id="comments"><p>First!</p></section><div role="complementary">Also</div><footer>&copy; us</footer></body></html>"""
REST = "\nA bold & <plain> word next line\nx\ny"


def test_marked_article():
    for pair in (("<article>", "</article>"), ('<div role="main">', "</div>"), ("<main>", "</main>")):
        page = PAGE.format(open=pair[0], close=pair[1], title="T &eacute;", first="one  two")
        assert h.main_text(page) == "T é\none two" + REST


def test_odd_pages():
    for page, want in (("", ""), ("plain", "plain"), ("a < b & c", "a < b & c"), ("<p>x<!-- y", "x"), ("<p>x<script>y", "x"), ("<b>a</b>b", "ab"), ("<p>a</p>b<p>c", "a\nb\nc"), ("<article></article>", ""), ("<p title='a>b'>c", "c"), ("<ARTICLE><P>Up</P></ARTICLE>", "Up"), ("<article><p>" + "w " * 200000 + "</article>", ("w " * 200000).strip())):
        assert h.main_text(page) == want, page


def test_given_pages(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r.page_id: r for r in h.extract(pages).collect()}
    assert len(got) == pages.count()
    for r in pages.collect():
        body = re.search(r"<article>(.*)</article>", r.html, re.S)[1]
        blocks = [re.sub(r"\s+", " ", html.unescape(re.sub(r"<[^>]*>", "", b))).strip() for b in re.split(r"</?(?:p|h1)>", body)]
        assert got[r.page_id].text == "\n".join(b for b in blocks if b) and got[r.page_id].url == r.url
        assert got[r.page_id].n_chars == len(got[r.page_id].text)


def site(rng, n, host):
    """Pages without any telling tag or class; only the template tells the article."""
    word = lambda: "".join(rng.choice("abcdef") for _ in range(5))
    rows, want = [], []
    for k in range(n):
        ps = [" ".join(word() for _ in range(rng.randint(20, 60))) for _ in range(rng.randint(1, 4))]
        page = "<html><body><div class=a><p>Welcome to our site of things</p></div><div class=b>" + "".join(f"<p>{p}</p>" for p in ps) + f"</div><div class=c><p>Read more {word()}</p></div><div class=d><p>All rights kept</p></div></body></html>"
        rows.append((k, f"http://{host}/{k}", page))
        want.append("\n".join(ps))
    return rows, want


def test_template_of_a_host(spark):
    rows, want = site(random.Random(3), 12, "x.example")
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    assert [r.text for r in h.extract(df).orderBy("page_id").collect()] == want


def test_copies_keep_their_article(spark):
    page = PAGE.format(open="<article>", close="</article>", title="T", first="same on all pages of the host")
    df = spark.createDataFrame([(k, "http://h/x", page) for k in range(9)], "page_id long, url string, html string")
    assert {r.text for r in h.extract(df).collect()} == {"T\nsame on all pages of the host" + REST}


def test_nulls_and_empty_table(spark):
    df = spark.createDataFrame([(1, None, None, 5), (None, "http://h/", "<p>a", 6), (1, None, None, 5)], "page_id long, url string, html string, host int")
    assert sorted((tuple(r) for r in h.extract(df).collect()), key=str) == sorted([(1, None, "", 0), (None, "http://h/", "a", 1), (1, None, "", 0)], key=str)
    assert h.extract(df.limit(0)).count() == 0


def test_template_of_marked_articles(spark):
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdef") for _ in range(5))
    rows, want = [], []
    for k in range(12):
        ps = [" ".join(word() for _ in range(rng.randint(20, 60))) for _ in range(rng.randint(1, 4))]
        page = "<html><body><nav>Home</nav><article><h1>" + word() + "</h1>" + "".join(f"<p>{p}</p>" for p in ps) + "<p>Get our letter</p><div class=z><p>All rights kept</p></div></article><div class=e>x</div></body></html>"
        rows.append((k, f"http://y.example/{k}", page))
        want.append("\n".join([re.search("<h1>(.*)</h1>", page)[1], *ps]))
    near = "<html><body><article><h1>T</h1>" + "".join(f"<p>{' '.join(word() for _ in range(30))}</p>" for _ in range(5)) + "<p>{}</p></article><footer>f</footer></body></html>"
    for k in range(12, 20):
        rows.append((k, f"http://z.example/{k}", near.format(word())))
        want.append("\n".join(x for x in re.findall("<(?:p|h1)>(.*?)</", rows[-1][2])))
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    assert [r.text for r in h.extract(df).orderBy("page_id").collect()] == want


def test_given_pages_without_their_marks_and_with_every_row_twice(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet").union(spark.read.parquet("/root/testdata/sf0.01/pages.parquet").where("page_id < 200"))
    marked = {(r.page_id, r.text) for r in h.extract(pages).collect()}
    twice = pages.union(pages)
    assert {(r.page_id, r.text) for r in h.extract(twice).collect()} == marked
    plain = spark.createDataFrame([(r.page_id, r.url, r.html.replace("<article>", "<div>").replace("</article>", "</div>")) for r in pages.collect()], "page_id long, url string, html string")
    found = {(r.page_id, r.text) for r in h.extract(plain).collect()}
    assert len(found & marked) >= 0.97 * len(marked)  # a host of short articles has no tag with more than half of its text


def test_names_inside_an_article():
    page = "<article><p class='share-price'>one</p><div class='price-alert'><p>two</p></div><div class='notice'><p>gone</p></div><p class='notice'>three</p><section id='comments'><p>First!</p></section></article>"
    assert h.main_text(page) == "one\ntwo\nthree"


def test_short_lead_of_an_unmarked_page():
    assert h.main_text("<div class=x><p>Lead</p></div><div class=y><p>" + "long " * 50 + "</p></div>").startswith("Lead\nlong")


def test_a_mark_that_the_template_contradicts(spark):
    rng = random.Random(7)
    word = lambda: "".join(rng.choice("abcdef") for _ in range(5))
    rows, want = [], []
    for k in range(10):
        body = " ".join(word() for _ in range(80))
        rows.append((k, f"http://t.example/{k}", f"<html><body><div class=w><article><p>Teaser {word()}</p></article><article><p>Teaser {word()}</p></article></div><div class=story><h1>{word()}</h1><p>{body}</p></div></body></html>"))
        want.append("\n".join([re.search("<h1>(.*)</h1>", rows[-1][2])[1], body]))
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    assert [r.text for r in h.extract(df).orderBy("page_id").collect()] == want
