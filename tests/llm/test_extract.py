"""Main text of small pages, and of the whole table against what its template holds."""

import random
import re
import time
from html import unescape
from html.parser import HTMLParser

from meetpoint.llm import extract

PAGE = """<!DOCTYPE html><html><head><title>T &amp; t</title><style>p{}</style><script>var a="</p><article>";</script></head>
<body><header class="top"><h1>Site</h1></header><nav><ul><li><a href="/a">Menu</a></ul></nav><div class="cookie-notice">We use cookies</div>
<div id="main-content" class="content post-12"><h1>Title  of&nbsp;it</h1><p>First <b>bold</b>er &lt;p&gt; &eacute;&#33; para
graph with some more words in it, to be long enough.<p>Second one &copy <br>line, which also has words, commas and more of them.<!-- no --><script>x()</script>
<div class="ad">Buy</div><aside>side</aside><form><p>Sign up</p></form><table><tr><td>c1<td>c2</table></div>
<section id="comments"><p>Reader says a very long comment, with commas, and so on and on and on, to weigh much.</p></section><div class="sidebar"><p>Other</p></div><footer>(c) x</footer></body></html>"""
WANT = "Title of it First bolder <p> é! para graph with some more words in it, to be long enough. Second one © line, which also has words, commas and more of them. c1 c2"


def test_page(spark):
    rows = [(1, "http://h.example/a", PAGE), (2, "http://h.example/b", PAGE.replace("post-12", "post-99")), (3, None, PAGE), (4, "http://h.example/c", None), (5, "x", ""), (6, "http://q/", "just  text &amp; no tag"), (7, "http://h.example/d", "<p>a<p>b < c</p><script>" + "x" * 10), (8, "http://h.example/e", "<div " * 3000), (9, "http://h.example/f", "<p>z</p>" * 3000)]
    got = {r.page_id: r for r in extract.extract(spark.createDataFrame([(*r, "h", [0]) for r in rows], "page_id long, url string, html string, host string, paths array<int>")).collect()}
    assert len(got) == len(rows)
    assert got[1].text == got[2].text == got[3].text == WANT
    assert (got[4].text, got[4].n_chars, got[5].text) == ("", 0, "")
    assert got[6].text == "just text & no tag" and got[7].text == "a b < c" and got[9].text == " ".join(["z"] * 3000)
    assert all(r.n_chars == len(r.text) for r in got.values())


def test_consensus(spark):
    """A page whose own best container is another one follows its host."""
    body = "<html><body><div class=story><p>{}</p></div><div class=extra><p>{}</p></div></body></html>"
    long, short = "a long text, with words and words and words, of the real article. " * 5, "a few words only, of what else the site has to offer here."
    rows = [(i, "http://s/", body.format(long, short)) for i in range(9)] + [(9, "http://s/", body.format(short, long))]
    got = {r.page_id: r.text for r in extract.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[0] == long.strip() and got[9] == short


def test_table(spark, sf):
    d = spark.read.parquet(f"{sf}/pages.parquet")
    want = {}
    for r in d.collect():
        m = re.search(r"<article>(.*?)</article>", r.html or "", re.S)
        want[r.page_id] = " ".join(unescape(re.sub(r"<[^>]*>", "", re.sub(r"</?(?:p|h1|br)>", " ", m[1]))).split()) if m else ""
    assert {r.page_id: r.text for r in extract.extract(d).collect()} == want
    assert extract.extract(d.limit(0)).count() == 0


def test_nested_sections(spark):
    """Title, lead and a second section outside the inner container stay, however long that one is; another article doesn't come along."""
    para = "a long paragraph of the article, with words and words and words in it, {} of them, to be as long as one paragraph is, and then some more words to have enough of them for its points. " * 2
    rows, want = [], {}
    wraps = ["<article>{}</article>", "<main>{}</main>", "<div class='post-content'>{}</div>", "<main><div class=x><article>{}</article></div><article><p>Another article, which has its own text, of some words.</p></article></main>"]
    for w, wrap in enumerate(wraps):
        for n in (1, 2, 3, 6, 12, 40):
            for inner in ("<div class=body>{}</div>", "<section>{}</section>", "<div class=a><div class='entry-text'>{}</div></div>"):
                paras = [para.format(i, i) for i in range(n)]
                inside = "<h1>The title</h1><p>The lead, of a few words.</p>" + inner.format("".join(f"<p>{x}</p>" for x in paras)) + "<section class=more><p>And more.</p></section>"
                i = len(rows)
                rows.append((i, f"http://h{w}-{n}-{len(inner)}/", f"<html><body><nav><a href=/>Home</a></nav>{wrap.format(inside)}<div class=sidebar>side</div></body></html>"))
                want[i] = " ".join(f"The title The lead, of a few words. {' '.join(paras)} And more.".split())
    got = {r.page_id: r.text for r in extract.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == want


def test_odd_quotes():
    """Quotes that no equals sign precedes are letters, also where the next one is far off."""
    long = "Hello there, this is a paragraph of the article, with commas, and with words enough."
    for tag in ("<p class=o'brien>", '<p class=5" id=x>', "<p 'x>", '<p "a" b>', "<p title='a > b' class=c>", '<p title = "it\'s > so">', "<p class=\"a'b\">", "<p x=a=\"b>"):
        for close in ("it's fine", 'say "yes"', "plain"):
            p = extract.Page(f"<html><body><article>{tag}{long}</p><p>{close}</p></article></body></html>")
            assert p.text({p.best()}) == f"{long} {close}", (tag, close)


def test_names_within_articles():
    """Headings never go by their names, paragraphs only by a class that is one such word, holders by names made of such words."""
    kept = ["<h2 class='section-header'>K</h2>", "<p class='related-work'>K</p>", "<p class='share-price'>K</p>", "<div class='related-work'><p>K</p></div>", "<div class='search-engine-history'>K</div>", "<h3 class=header>K</h3>", "<div class='legal-theory'>K</div>", "<span class='tagsoup'>K</span>"]
    lost = ["<div class='cookie-notice'>L</div>", "<div class='site-header'>L</div>", "<p class=ad>L</p>", "<div class='ad-slot-2'>L</div>", "<ul class='social_share'><li>L</ul>", "<div id=comments>L</div>", "<div class='post-comments x'>L</div>", "<section class='related-articles related'>L</section>", "<div hidden>L</div>"]
    text = "A paragraph of the article, with commas, and words enough to be it. " * 3
    p = extract.Page(f"<html><body><article><p>{text}</p>{''.join(kept)}{''.join(lost)}</article></body></html>")
    assert p.text({p.best()}) == " ".join([text.strip(), *"K" * len(kept)])


def test_time_is_linear():
    """Unmatched end tags, deep nesting and line breaks within open inline tags, 100,000 of each."""
    n, began = 100_000, time.time()
    for html in ("<div>" * n + "</b>" * n, "<b><div>" + "<i>" * n + "</b>" * n, "<div>x" * n, "<i>" * n + "<br>y" * n, "<article>z" * n, "<span>" * n + "<p>a</p>" * 9, "<li>" * n, "<p class=o'brien " * n):
        p = extract.Page(html)
        p.text({p.best()})
        p.at_paths([p.path(min(3, len(p.tag) - 1)) or "x"])
    assert time.time() - began < 60


def test_against_a_parser():
    """On well-formed random trees nothing is lost and nothing dropped comes through, as a parser of its own has it."""
    rng = random.Random(3)

    def made(depth):
        tag = rng.choice(["div", "section", "p", "ul", "b", "i", "span", "nav", "aside", "h2", "blockquote"]) if depth else "article"
        inner = "".join(made(depth + 1) if depth < 5 and rng.random() < 0.5 and tag not in ("p", "h2", "b", "i", "span") else f" w{rng.randint(0, 999)} " for _ in range(rng.randint(1, 5)))
        quote = rng.choice(["", " class='a b'", ' title="x > y"', " data-x=o'brien", " class=story"])
        return f"<{tag}{quote}>{inner}</{tag}>"

    class Plain(HTMLParser):
        def __init__(self):
            super().__init__()
            self.off, self.out = 0, []

        def handle_starttag(self, tag, attrs):
            self.off += tag in ("nav", "aside")

        def handle_endtag(self, tag):
            self.off -= tag in ("nav", "aside")

        def handle_data(self, data):
            self.out += [] if self.off else [data]

    for _ in range(300):
        html = f"<html><body>{made(0)}</body></html>"
        plain = Plain()
        plain.feed(html)
        assert extract.Page(html).text({0}) == " ".join("".join(plain.out).split()), html
