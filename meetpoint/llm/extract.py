"""Main text of web pages by consensus host paths.

Each page's containers are scored by their text, links and names; the best one, or the article, main or content container
that encloses it as one text, votes, for the page's host, for its generalised path of tags and classes.  Votes are counted in Spark.  Pages are then read again and the nodes on their
host's winning path are taken, or the page's own best container where the path is absent.  Menus, headers, footers, side
bars, notices, adverts, forms and readers' comments inside are left out.

Defined cases: a null or empty html gives an empty text; a page without a url has a host of its own kind, '' ; an html
without tags is one block; an unclosed comment or script goes to the end; rows that repeat give their row each; an empty
table gives an empty one; other columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from functools import lru_cache
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meetpoint.llm.common import cut, table

#: Quotes count right after an equals sign only; elsewhere they are letters of an attribute.
ATTRS = r"""(?:[^>=]++|=\s*+(?:"[^"]*+"|'[^']*+'|[^\s>"'][^\s>]*+)?+)*+"""
TOKEN = re.compile(rf"""<!--.*?(?:-->|\Z)|<[!?][^>]*+>?|<(/?)([a-zA-Z][^\s/>]*+)({ATTRS})>|<(/?)([a-zA-Z][^\s/>]*+)([^>]*+)(?:>|\Z)""", re.S)
ATTR = re.compile(r"""([^\s"'<>/=]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?""")
#: Element kinds of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
BLOCK = frozenset("address article aside blockquote body br center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split())
#: A start tag of the second kind ends an open element of the first.
ENDED_BY = {
    "p": BLOCK - {"br", "option", "body", "html", "td", "th", "tr", "tbody", "thead", "tfoot"},
    "li": frozenset(["li"]), "dt": frozenset(["dt", "dd"]), "dd": frozenset(["dt", "dd"]), "option": frozenset(["option", "optgroup"]),
    "td": frozenset(["td", "th", "tr", "tbody", "tfoot"]), "th": frozenset(["td", "th", "tr", "tbody", "tfoot"]), "tr": frozenset(["tr", "tbody", "tfoot"]), "head": frozenset(["body"]),
}
STOPS = BLOCK | {"head"}
CONTAINERS = frozenset("article main section div td body center blockquote details figure".split())
#: Never part of the text.
DROPPED = frozenset("script style noscript template nav header footer aside form button input select textarea option iframe object embed svg canvas audio video map menu dialog head title label fieldset noembed noframes xmp".split())
#: Words of class names that stand for what is not article, and words that may stand beside them.
NEGATIVE = frozenset("ad ads advert adverts advertisement advertising adsense adbox adslot banner sponsor sponsored sponsors promo promos promoted promotion nav navbar navigation menu menus menubar breadcrumb breadcrumbs header masthead topbar footer foot bottombar sidebar aside rail widget widgets cookie cookies consent gdpr notice notices alert popup modal overlay newsletter subscribe subscription signup login search share sharing social related recommended recommendation recommendations comment comments commentlist respond reply replies disqus discussion form pagination pager tags toolbar skip copyright legal disclaimer hidden".split())
NEUTRAL = frozenset("a all area article author bar bars block blog body bottom box btn button buttons c center col column comment container content cta div entry footer global group holder icon icons inner item items js l layout left line link links list main mid middle mobile module nav new news outer page panel part post primary right row s sec secondary section side site slot small sticky sub tertiary the to top unit user view w web wide wrap wrapper".split())
#: Elements that hold others: a name made of the words above drops them. A paragraph or a stretch of text goes only if
#: one of its classes is a single negative word, a heading never.
HOLDERS = frozenset("div section ul ol dl table tbody tr td center details figure nav form fieldset".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
POSITIVE = re.compile(r"(?:^|[-_ ])(?:article|content|main|post|entry|story|text|body|page|blog)(?:$|[-_ 0-9])")
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
#: Names of what holds a whole text; the best container rises to one that encloses it.
CONTENT = re.compile(r"(?:^|[-_ ])(?:article|content|main|post|entry|story)(?:$|[-_ 0-9])")
#: What a container adds is boilerplate if links have this share of it.
LINKED = 0.5
#: A path wins if it has this share of its host's votes.
SHARE = 0.15
BROADCAST_HOSTS = 50_000
SALTS = 64


@lru_cache(50_000)
def _negative(name: str, holder: bool) -> bool:
    if not holder:
        return name in NEGATIVE
    words = [w for w in re.split(r"[-_\d]+", name) if w]
    return any(w in NEGATIVE for w in words) and all(w in NEGATIVE or w in NEUTRAL for w in words)


class Page:
    """A flat tree: for each node its tag, names, parent and whether it is dropped; texts as (node, string) in page order."""

    def __init__(self, html: str):
        self.tag, self.name, self.up, self.off = ["#"], [""], [-1], [False]
        self.texts: list[tuple[int, str]] = []
        # the open nodes; of them, the places of those of each tag, and of those that end or stop others
        self.stack, self.open, self.blocks, at, n = [0], defaultdict(list), [], 0, len(html)
        while at < n:
            m = TOKEN.search(html, at)
            if m is None:
                self.texts.append((self.stack[-1], html[at:]))
                break
            if m.start() > at:
                self.texts.append((self.stack[-1], html[at : m.start()]))
            at = m.end()
            end, tag, attrs = (m[1], m[2], m[3]) if m[2] else (m[4], m[5], m[6])
            if not tag:
                continue
            tag = tag.lower()
            if end:
                self._end(tag)
            else:
                node = self._start(tag, attrs)
                if tag in RAW and not attrs.endswith("/"):
                    shut = re.compile(f"</{tag}(?=[\\s/>])", re.I).search(html, at)
                    to = shut.start() if shut else n
                    self.texts.append((node, html[at:to]))
                    at = to

    def _pop(self, to: int) -> None:
        while len(self.stack) > to:
            tag = self.tag[self.stack.pop()]
            self.open[tag].pop()
            if tag in STOPS:
                self.blocks.pop()

    def _start(self, tag: str, attrs: str) -> int:
        if tag in BLOCK:
            for k in reversed(self.blocks):
                own = self.tag[self.stack[k]]
                if tag in ENDED_BY.get(own, ()):
                    self._pop(k)
                    break
                if own in BLOCK and own not in ("p", "li", "dt", "dd", "td", "th", "tr") or own in ("ul", "ol", "dl", "table"):
                    break
        name, off = "", tag in DROPPED
        if attrs and attrs != "/":
            got: dict[str, str] = {}
            for k, a, b, c in ATTR.findall(attrs):
                got.setdefault(k.lower(), a or b or c)
            name = got.get("class", "").lower()
            if tag not in ("html", "body", "article", "main"):
                holder = tag in HOLDERS
                off = off or tag not in HEADINGS and any(_negative(x, holder) for x in [*name.split(), *got.get("id", "").lower().split()])
                off = off or "hidden" in got or got.get("aria-hidden") == "true" or got.get("role", "").lower() in ROLES or "display:none" in got.get("style", "").replace(" ", "").lower()
        node = len(self.tag)
        self.tag.append(tag)
        self.name.append(name)
        self.up.append(self.stack[-1])
        self.off.append(off or self.off[self.stack[-1]])
        if tag in BLOCK:
            self.texts.append((node, " "))
        if tag not in VOID and (tag in BLOCK or not (attrs or "").endswith("/")):  # on a block a slash means nothing
            self.open[tag].append(len(self.stack))
            if tag in STOPS:
                self.blocks.append(len(self.stack))
            self.stack.append(node)
        return node

    def _end(self, tag: str) -> None:
        if not self.open[tag]:
            return
        k = self.open[tag][-1]
        if tag not in BLOCK and any(self.tag[self.stack[i]] in BLOCK for i in self.blocks[-1:] if i > k):
            return
        if tag in BLOCK:
            self.texts.append((self.up[self.stack[k]], " "))
        self._pop(k)

    def label(self, node: int) -> str:
        """Tag and lasting classes: numbers are one, classes that look made up are none."""
        names = sorted({re.sub(r"\d+", "#", c) for c in self.name[node].split() if not re.search(r"\d.*[a-z].*\d|[a-z]\d[a-z]\d|[0-9a-f]{8}", c)})
        return ".".join([self.tag[node], *names])

    def path(self, node: int) -> str:
        """Labels from the root."""
        out = []
        while node > 0:
            out.append(self.label(node))
            node = self.up[node]
        return " > ".join(reversed(out))

    def at_paths(self, paths: list[str]) -> dict[str, set[int]]:
        """The nodes at each of the paths, that aren't dropped: a walk of the tree along the paths' common beginnings."""
        steps: dict[tuple[int, str], int] = {}
        ends: dict[int, str] = {}
        for p in paths:
            state = 0
            for x in p.split(" > "):
                state = steps.setdefault((state, x), len(steps) + 1)
            ends[state] = p
        state_of, found = {0: 0}, defaultdict(set)
        for i in range(1, len(self.tag)):
            if self.up[i] in state_of and not self.off[i] and (state := steps.get((state_of[self.up[i]], self.label(i)))):
                state_of[i] = state
                if state in ends:
                    found[ends[state]].add(i)
        return found

    def best(self) -> int:
        """The container with the highest score, or what encloses it as one text; 0, the whole page, if none has text."""
        size, links = Counter(), Counter()
        anchor = [False] * len(self.tag)
        block = list(range(len(self.tag)))
        for i in range(1, len(self.tag)):
            anchor[i] = self.tag[i] == "a" or anchor[self.up[i]]
            if self.tag[i] not in BLOCK:
                block[i] = block[self.up[i]]
        for node, t in self.texts:
            if not self.off[node] and (n := len(t.strip())):
                size[block[node]] += n
                if anchor[node]:
                    links[block[node]] += n
        holder = [0] * len(self.tag)  # the container at or above a node
        whole, linked, articles = ([0] * len(self.tag) for _ in range(3))
        for i in range(1, len(self.tag)):
            holder[i] = i if self.tag[i] in CONTAINERS else holder[self.up[i]]
            whole[i], linked[i], articles[i] = size[i], links[i], int(self.tag[i] == "article" and not self.off[i])
        for i in range(len(self.tag) - 1, 0, -1):  # parents come before children
            for of in (whole, linked, articles):
                of[self.up[i]] += of[i]
        score: Counter = Counter()
        for b, n in size.items():
            node, share = holder[b], 1.0
            points = 1 + min(n / 100, 3) if n >= 25 else n / 25
            while node > 0 and share > 1e-9:
                score[node] += points * share
                share *= 0.5
                node = holder[self.up[node]]
        for node in score:
            score[node] += {"article": 8, "main": 6, "body": -3}.get(self.tag[node], 0) + (2.5 if self.name[node] and POSITIVE.search(self.name[node]) else 0)
            score[node] *= 1 - linked[node] / max(1, whole[node])
        return self._risen(max(score, key=lambda k: (score[k], -k), default=0), whole, linked, articles)

    def _risen(self, top: int, whole: list[int], linked: list[int], articles: list[int]) -> int:
        """The outermost article, main or content container about top, as long as what each adds is text of its own, not links or other articles."""
        k, own, between = self.up[top], self.tag[top] == "article", 0
        while k > 0:
            article = self.tag[k] == "article"
            if article or self.tag[k] == "main" or not own and self.tag[k] in CONTAINERS and self.tag[k] != "body" and CONTENT.search(self.name[k]):
                if whole[k] > whole[top]:
                    if linked[k] - linked[top] >= LINKED * (whole[k] - whole[top]) or own and articles[k] - article - articles[top] - between > 0:
                        break
                    top, between, article = k, 0, False
                own = own or self.tag[k] == "article"
            between += article
            k = self.up[k]
        return top

    def text(self, nodes: set[int]) -> str:
        """The blocks under nodes (0: all), in page order."""
        inside = [False] * len(self.tag)
        for i in range(len(self.tag)):
            inside[i] = i in nodes or (i > 0 and inside[self.up[i]])
        raw = "".join([t for node, t in self.texts if inside[node] and not self.off[node]])
        return " ".join(unescape(raw).split())


def _votes(batches):
    for b in batches:
        count: Counter = Counter()
        for host, html in zip(b.column("host").to_pylist(), b.column("html"), strict=True):
            p = Page(html.as_py())
            node = p.best()
            if node:
                count[host, p.path(node)] += 1
        keys = list(count)
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.string()), pa.array([count[k] for k in keys], pa.int64())], ["host", "path", "votes"])


def _texts(batches):
    for b in batches:
        out = []
        for html, paths in zip(b.column("html"), b.column("paths").to_pylist(), strict=True):
            p = Page(html.as_py())
            nodes: set[int] = set()
            if paths:
                own = p.at_paths(paths)
                nodes = next((own[w] for w in paths if w in own), set())
            text = p.text(nodes) if nodes else ""
            out.append(text or p.text({p.best()}))
        yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(out, pa.string())], ["page_id", "url", "text"])


def host_of(url):
    return F.coalesce(F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1)), F.lit(""))


def winning_paths(pages: DataFrame) -> DataFrame:
    """(host, paths): of each host the paths with SHARE of the votes, most votes first. pages: (host, html)."""
    votes = pages.where("html <> ''").select("host", "html").mapInArrow(_votes, "host string, path string, votes long").groupBy("host", "path").agg(F.sum("votes").alias("votes"))
    votes = votes.withColumn("share", F.col("votes") / F.sum("votes").over(Window.partitionBy("host"))).where(F.col("share") >= SHARE)
    return votes.groupBy("host").agg(F.expr("transform(array_sort(collect_list(struct(-votes as v, path))), x -> x.path)").alias("paths"))


def extract(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) for each row of pages."""
    p = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html")).withColumn("host", host_of(F.col("url")))
    won = cut(winning_paths(p), "host-paths")
    if won.count() <= BROADCAST_HOSTS:
        p = p.join(F.broadcast(won), "host", "left")
    else:  # a hot host's pages are dealt by salt
        p = p.withColumn("salt", F.pmod(F.xxhash64("page_id"), F.lit(SALTS)).cast("int")).join(won.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))), ["host", "salt"], "left")
    return p.select("page_id", "url", "html", "paths").mapInArrow(_texts, "page_id long, url string, text string").withColumn("n_chars", F.length("text").cast("long"))


def op1(spark, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
