"""Main text of web pages by gradient-boosted trees over DOM nodes.

A page is parsed into its block nodes; loose text between blocks is a node of its own. Each node has features of its tag,
attribute tokens, depth, siblings, and of the text, links and density of its subtree and its ancestors. The trees give each node
log-odds of being article; decoding chooses the most likely labels of the whole page under one rule, that nothing
below a dropped node is kept, by one pass from the leaves up and one down. The trees are fitted here to pages that a generator
draws with known articles (`sample_pages`).
"""

from __future__ import annotations

import functools
import html as entities
import random
import re
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .boosting import Trees
from .common import table

# Elements of HTML by how they are read.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
RAW = {"script", "style", "textarea", "title", "xmp", "iframe", "noembed", "noframes"}
UNSEEN = {"head", "noscript", "template", "select", "button", "svg", "math", "object", "audio", "video", "canvas", "datalist", "dialog"}
IN_HEAD = {"base", "basefont", "bgsound", "head", "html", "link", "meta", "noframes", "noscript", "script", "style", "template", "title"}
INLINE = {
    "a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "ins", "kbd", "label", "mark", "output", "q", "ruby", "rt", "rp",
    "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "picture", "map", "nobr", "html", "wbr", "img", "input",
}
ENDS_P = {
    "address", "article", "aside", "blockquote", "center", "details", "dir", "div", "dl", "fieldset", "figcaption", "figure", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6",
    "header", "hgroup", "hr", "main", "menu", "nav", "ol", "p", "pre", "section", "summary", "table", "ul",
}
ALIKE = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
FENCE = {"ul", "ol", "menu", "dl", "table", "body", "td", "th", "div", "article", "section", "main"}
TAGS = (("p",), ("div",), ("section",), ("article", "main"), ("nav", "menu"), ("header",), ("footer",), ("aside",), ("ul", "ol", "dl"), ("li", "dt", "dd"), ("form", "fieldset"), ("table", "tr", "td", "th", "tbody"), ("h1",), ("h2", "h3", "h4", "h5", "h6"), ("blockquote", "pre", "figure", "figcaption"), ("body",), ("#text",))
GOOD = {"article", "content", "post", "entry", "main", "story", "body", "text", "maincontent", "articlebody", "hentry", "prose", "read", "page"}
BAD = {
    "nav", "menu", "navbar", "navigation", "sidebar", "side", "aside", "footer", "foot", "header", "head", "masthead", "topbar", "banner", "ad", "ads", "advert", "advertisement", "adsense", "sponsor", "sponsored", "promo",
    "promotion", "comment", "comments", "reply", "replies", "respond", "discussion", "disqus", "share", "social", "related", "recommended", "recommend", "cookie", "cookies", "consent", "gdpr", "notice", "alert", "popup", "modal", "overlay",
    "newsletter", "subscribe", "subscription", "signup", "login", "form", "search", "breadcrumb", "breadcrumbs", "crumbs", "pagination", "pager", "tags", "meta", "widget", "toolbar", "copyright", "legal", "skip", "hidden", "contentinfo", "complementary",
}
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>=]|=\s*(?:\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z)|[^\s>\"'][^\s>]*)?)*)(?:>|\Z)", re.S)
_ATTR = re.compile(r"(?:class|id|role|itemprop)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_PART = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")
_SPACE = re.compile(r"[ \t\n\r\f\v  -     　\u0085 ]+")


class Page:
    """The block nodes of a page in order: parents come before their children."""

    def __init__(self, source: str):
        self.tag, self.parent, self.good, self.bad = ["body"], [-1], [0], [0]
        self.runs: list[tuple[int, str]] = []  # a node and a block of its text, in page order
        self.links: dict[int, int] = {}
        self._parse(source)

    def _node(self, tag: str, parent: int, attrs: str = "") -> int:
        good = bad = 0
        for m in _ATTR.finditer(attrs):
            for t in {x.lower() for x in _PART.findall(m[1] or m[2] or m[3] or "")}:
                good, bad = good + (t in GOOD), bad + (t in BAD)
        self.tag.append(tag)
        self.parent.append(parent)
        self.good.append(good)
        self.bad.append(bad)
        return len(self.tag) - 1

    def _parse(self, source: str) -> None:
        stack: list[tuple[str, int]] = [("body", 0)]
        unseen, anchors, piece, linked, at = 0, 0, [], 0, 0
        opened: dict[str, int] = {}

        def flush() -> None:
            nonlocal linked
            text = _SPACE.sub(" ", "".join(piece)).strip()
            if text:
                node = stack[-1][1]
                self.runs.append((node, text))
                self.links[node] = self.links.get(node, 0) + linked
            piece.clear()
            linked = 0

        def say(raw: str) -> None:
            nonlocal linked
            if stack[-1][0] == "head" and raw.strip(" \t\n\r\f"):
                leave_head()
            if not unseen and raw:
                text = entities.unescape(raw)
                piece.append(text)
                if anchors:
                    linked += len(text)

        def close(n: int) -> None:
            nonlocal unseen
            while len(stack) > n:
                name, _ = stack.pop()
                opened[name] -= 1
                unseen -= name in UNSEEN

        def leave_head() -> None:
            flush()
            close(next(i for i, (name, _) in enumerate(stack) if name == "head"))

        end = len(source)
        while at < end:
            m = _TOKEN.search(source, at)
            if not m:
                say(source[at:])
                break
            say(source[at : m.start()])
            at = m.end()
            if m[2] is None:
                continue
            name = m[2].lower()
            if m[1]:
                if name == "a":
                    anchors = max(0, anchors - 1)
                if name in INLINE:
                    continue
                if name == "br":
                    piece.append("\n")
                elif opened.get(name):
                    flush()
                    i = len(stack) - 1
                    while stack[i][0] != name:
                        i -= 1
                    close(i)
                elif name == "p":
                    flush()
                continue
            if opened.get("head") and (name == "body" or stack[-1][0] == "head" and name not in IN_HEAD):
                leave_head()  # its end tag may be left out
            if name in RAW and not m[3].endswith("/"):
                stop = re.compile(rf"</{re.escape(name)}(?=[\s/>])", re.I).search(source, at)
                if name not in ("textarea", "title"):
                    piece.append("")
                at = stop.start() if stop else end
                continue
            if name == "a":
                anchors = 1
            if name == "br" or name == "hr":
                if name == "hr":
                    flush()
                else:
                    piece.append("\n")
                continue
            if name in INLINE or name in VOID or name == "body":
                continue
            flush()
            if name in ENDS_P and opened.get("p"):
                i = len(stack) - 1
                while stack[i][0] != "p":
                    i -= 1
                close(i)
            if name in ALIKE:
                i = len(stack) - 1
                while i and stack[i][0] not in FENCE - ALIKE[name]:
                    i -= 1
                j = next((k for k in range(i + 1, len(stack)) if stack[k][0] in ALIKE[name]), None)
                if j is not None and not (name in ("td", "th") and stack[j][0] == "tr"):
                    close(j)
            node = self._node(name, stack[-1][1], m[3]) if not unseen else stack[-1][1]
            stack.append((name, node))
            opened[name] = opened.get(name, 0) + 1
            unseen += name in UNSEEN
            anchors = 0 if name in FENCE else anchors
        flush()
        self._loose()

    def _loose(self) -> None:
        """Text of nodes that also have block children moves to a node of its own."""
        inner, moved = set(self.parent), []
        for node, text in self.runs:
            if node in inner:
                fresh = self._node("#text", node)
                self.links[fresh] = 0
                node = fresh
            moved.append((node, text))
        self.runs = moved

    def features(self) -> np.ndarray:
        n = len(self.tag)
        parent = np.array(self.parent)
        own, stops, words = np.zeros(n), np.zeros(n), np.zeros(n)
        before, said, last = np.zeros(n), 0, np.zeros(n)
        for node, text in self.runs:
            own[node] += len(text)
            stops[node] += sum(text.count(c) for c in ".!?,;")
            words[node] += text.count(" ") + 1
        links = np.zeros(n)
        for node, k in self.links.items():
            links[node] = min(k, own[node])
        seen: set[int] = set()
        for node, text in self.runs:
            while node >= 0 and node not in seen:
                seen.add(node)
                before[node] = said
                node = self.parent[node]
            said += len(text)
            last[node] = said
        total = {k: v.copy() for k, v in (("own", own), ("stops", stops), ("words", words), ("links", links), ("count", np.ones(n)))}
        paragraphs = np.array([t == "p" for t in self.tag], dtype=float)
        below_p = paragraphs.copy()
        kids, depth, index, alike = np.zeros(n), np.zeros(n), np.zeros(n), np.zeros(n)
        up_good, up_bad, up_tag, same = np.zeros(n), np.zeros(n), np.zeros(n), {}
        kept_tags = {"article": 1, "main": 1, "nav": -1, "footer": -1, "aside": -1, "form": -1, "header": -0.5, "menu": -1}
        for i in range(n - 1, 0, -1):
            p = parent[i]
            for v in total.values():
                v[p] += v[i]
            below_p[p] += below_p[i]
        for i in range(1, n):
            p = parent[i]
            index[i] = kids[p]
            kids[p] += 1
            depth[i] = depth[p] + 1
            up_good[i], up_bad[i] = up_good[p] + self.good[p], up_bad[p] + self.bad[p]
            up_tag[i] = min(up_tag[p], kept_tags.get(self.tag[p], 0)) if up_tag[p] < 0 or kept_tags.get(self.tag[p], 0) < 0 else max(up_tag[p], kept_tags.get(self.tag[p], 0))
            same[p, self.tag[i]] = same.get((p, self.tag[i]), 0) + 1
        for i in range(1, n):
            alike[i] = same[parent[i], self.tag[i]]
        page = max(1.0, total["own"][0])
        size = total["own"]
        nearby = np.maximum(parent, 0)
        base = [
            np.array(self.good, float), np.array(self.bad, float), up_good, up_bad, up_tag, depth, kids, index, kids[nearby], alike, np.log1p(own), np.log1p(size), size / page, before / page,
            total["links"] / np.maximum(1, size), total["stops"] / np.maximum(1, total["words"]), size / np.maximum(1, total["words"]), np.log1p(size / total["count"]), np.log1p(below_p), np.log1p(size[nearby]),
            (total["links"] / np.maximum(1, size))[nearby], size / np.maximum(1, size[nearby]),
        ]
        kinds = [np.array([t in group for t in self.tag], float) for group in TAGS]
        over = [k[nearby] * (parent >= 0) for k in kinds[:9]]
        return np.stack([*base, *kinds, *over], 1)

    def decode(self, logit: np.ndarray) -> np.ndarray:
        """The most likely labels in which all ancestors of a kept node are kept."""
        n = len(self.tag)
        weight = np.ones(n)
        for node, text in self.runs:
            weight[node] += min(5.0, np.log1p(len(text)) / 2)
        s = logit * weight
        keep, drop = s.copy(), -s
        for i in range(n - 1, 0, -1):
            p = self.parent[i]
            keep[p] += max(keep[i], drop[i])
            drop[p] += drop[i]
        chosen = np.zeros(n, dtype=bool)
        chosen[0] = True
        for i in range(1, n):
            chosen[i] = chosen[self.parent[i]] and keep[i] > drop[i]
        return chosen


def main_text(source: str | None, trees: Trees) -> str:
    page = Page(source or "")
    if not page.runs:
        return ""
    chosen = page.decode(trees.logit(page.features()))
    return " ".join(text for node, text in page.runs if chosen[node])


# --- pages with known articles ---------------------------------------------------------------------------------------


def _prose(rng: random.Random, n: int) -> str:
    ends = "abdefghiklmnoprstu"
    words = ["".join(rng.choice(ends) for _ in range(rng.randint(2, 9))) for _ in range(n)]
    for i in range(n):
        if i == n - 1 or rng.random() < 0.1:
            words[i] += "."
        elif rng.random() < 0.08:
            words[i] += ","
        if rng.random() < 0.04:
            words[i] = f"<{(t := rng.choice(('b', 'i', 'em', 'a', 'span')))}{' href="/x"' if t == 'a' else ''}>{words[i]}</{t}>"
    return " ".join(words)


def sample_page(rng: random.Random) -> str:
    """A page; the nodes of its article carry the attribute data-keep."""
    mark, name = " data-keep", lambda *xs: (f' class="{rng.choice(xs)}"' if rng.random() < 0.75 else f' id="{rng.choice(xs)}"')
    maybe = lambda p, x: x() if rng.random() < p else ""
    links = lambda k: "<ul>" + "".join(f'<li><a href="/{i}">{_prose(rng, rng.randint(1, 4))}</a></li>' for i in range(k)) + "</ul>"
    para = lambda m="": f"<p{m}>{_prose(rng, rng.choice((1, 3, 8, 20, 45, 90)))}</p>"

    def ad() -> str:
        return f"<{(t := rng.choice(('div', 'aside', 'section', 'ins')))}{name('ad', 'ads', 'advert', 'ad-slot', 'sponsored', 'promo-box', 'banner-ad')}>{rng.choice((_prose(rng, rng.randint(2, 25)), para()))}</{t}>"

    def nav() -> str:
        return rng.choice((lambda: f"<nav>{links(rng.randint(2, 9))}</nav>", lambda: f"<div{name('nav', 'menu', 'main-menu', 'navbar', 'breadcrumbs')}>{links(rng.randint(2, 9))}</div>", lambda: f"<ul{name('nav', 'menu', 'site-nav')}>{links(rng.randint(2, 7))[4:]}"))()

    def notice() -> str:
        return f"<div{name('cookie-notice', 'notice', 'cookie-banner', 'alert', 'consent', 'popup')}>{rng.choice((para(), _prose(rng, 12)))}</div>"

    def aside() -> str:
        body = "".join(rng.choice((para, lambda: links(4), lambda: f"<h3>{_prose(rng, 3)}</h3>", ad))() for _ in range(rng.randint(1, 4)))
        return rng.choice((f"<aside>{body}</aside>", f"<div{name('sidebar', 'side-bar', 'widget', 'related', 'recommended')}>{body}</div>", f"<aside{name('sidebar', 'related-posts')}>{body}</aside>"))

    def form() -> str:
        return f"<form{rng.choice(('', name('newsletter', 'signup', 'search-form', 'login', 'subscribe')))}><label>{_prose(rng, 3)}</label><input type=text>{maybe(0.5, para)}<button>{_prose(rng, 1)}</button></form>"

    def comments() -> str:
        one = lambda: rng.choice((f"<div{name('comment', 'reply', 'comment-body')}><b>{_prose(rng, 1)}</b>{para()}</div>", f"<li{name('comment')}>{para()}</li>", para()))
        return f"<{(t := rng.choice(('section', 'div', 'ol')))}{name('comments', 'comment-list', 'discussion', 'respond', 'replies')}><h3>{_prose(rng, 2)}</h3>{''.join(one() for _ in range(rng.randint(1, 6)))}{maybe(0.4, form)}</{t}>"

    def article() -> str:
        t, inner = rng.choice((("article", ""), ("article", ""), ("article", name("post", "story", "entry")), ("main", ""), ("div", name("content", "article-body", "post-content", "entry", "story", "main-content", "text")), ("section", name("article", "content", "post")), ("div", ""))), []
        for i in range(rng.choice((1, 2, 4, 7, 12))):
            kind = rng.random()
            inner.append(
                para(mark) if kind < 0.62
                else f"<p{mark}><b>{_prose(rng, 9)}<br>{para(mark)}" if kind < 0.72
                else f"<h2{mark}>{_prose(rng, 4)}</h2>" if kind < 0.79
                else f"<ul{mark}>{''.join(f'<li{mark}>{_prose(rng, rng.randint(2, 15))}</li>' for _ in range(rng.randint(2, 5)))}</ul>" if kind < 0.84
                else f"<blockquote{mark}>{rng.choice((para(mark), _prose(rng, 14)))}</blockquote>" if kind < 0.89
                else f"<table{mark}><tr{mark}><td{mark}>{_prose(rng, 3)}</td><td{mark}>{_prose(rng, 2)}</td></tr></table>" if kind < 0.91
                else f"<div{mark}>{rng.choice((para(mark), _prose(rng, 20)))}</div>" if kind < 0.95
                else rng.choice((ad, ad, aside, form, lambda: f"<div{name('share', 'social', 'related', 'tags', 'meta')}>{links(3)}</div>"))()
            )
        title = rng.choice((f"<h1{mark}>{_prose(rng, rng.randint(3, 11))}</h1>", f"<h1{mark}>{_prose(rng, 6)}</h1>", ""))
        loose = rng.choice(("", "", "", _prose(rng, 30)))
        return f"<{t[0]}{t[1]}{mark}>{title}{loose}{''.join(inner)}{maybe(0.15, ad)}{maybe(0.12, comments)}</{t[0]}>"

    text = article()
    for _ in range(rng.randint(0, 2)):
        beside = [maybe(0.4, aside), text, maybe(0.3, aside), maybe(0.3, comments)]
        text = f"<div{rng.choice(('', name('wrapper', 'container', 'page', 'layout', 'row')))}{mark}>{''.join(beside)}</div>"
    head = rng.choice((f"<header>{_prose(rng, 3)}{maybe(0.5, nav)}</header>", f"<div{name('header', 'masthead', 'topbar')}><h1>{_prose(rng, 2)}</h1>{maybe(0.6, nav)}</div>", ""))
    foot = rng.choice((f"<footer>&copy; {_prose(rng, rng.randint(2, 14))}</footer>", f"<div{name('footer', 'site-footer', 'copyright')}>{rng.choice((para(), links(3)))}</div>", ""))
    parts = [head, maybe(0.6, nav), maybe(0.3, notice), maybe(0.5, ad), text, maybe(0.3, comments), maybe(0.25, aside), maybe(0.25, form), maybe(0.25, ad), foot]
    page = f"<!DOCTYPE html><html><head><title>{_prose(rng, 5)}</title><style>p{{}}</style></head><body{mark}>{''.join(parts)}</body></html>"
    page = page[: rng.randint(len(page) * 3 // 5, len(page))] if rng.random() < 0.12 else page
    quirk = random.Random(page).random()  # none of these changes what the page says
    if quirk < 0.1:
        page = page.replace("</head>", "", 1)
    elif quirk < 0.2:
        page = page.replace(f"<p{mark}>", f"<p don't{mark}>", 1).replace(f"<td{mark}>", f'<td width=5"{mark}>', 1)
    return page


def labelled(source: str) -> tuple[Page, np.ndarray]:
    """A sample page and which of its nodes are article; loose text belongs to its parent."""
    found: list[bool] = [True]

    class Marked(Page):
        def _node(self, tag, parent, attrs=""):
            found.append(" data-keep" in attrs if tag != "#text" else found[parent])
            return super()._node(tag, parent, attrs)

    page = Marked(source)
    return page, np.array(found)


@functools.cache
def trained(pages: int = 900, seed: int = 3) -> Trees:
    """Trees fitted to sampled pages; the same ones for the same arguments."""
    rng, xs, ys = random.Random(seed), [], []
    for _ in range(pages):
        page, y = labelled(sample_page(rng))
        xs.append(page.features())
        ys.append(y)
    return Trees().fit(np.concatenate(xs), np.concatenate(ys).astype(float))


def extract(pages: DataFrame, keep: list[str]) -> DataFrame:
    """The columns `keep` and text, the main text of html (empty if there is none, or html is null). One row for each row of pages."""
    trees = trained()

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            out = [main_text(h.as_py(), trees) for h in batch.column("html")]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array(out, pa.string())], names=[*keep, "text"])

    wanted = pages.select(*keep, "html")
    return wanted.mapInArrow(run, wanted.select(*keep, F.lit("").alias("text")).schema)


def op4_html_text(spark, sf_dir: str) -> DataFrame:
    found = extract(table(spark, sf_dir, "pages"), ["page_id", "url"])
    return found.select("page_id", "url", "text", F.char_length("text").cast("long").alias("n_chars"))
