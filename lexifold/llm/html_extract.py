"""Main-text extraction by gradient-boosted trees over the nodes of a page's tree.

A page is read into a tree of block elements.  Each node has features: its tag, tokens of its
class and id, depth, place and number of its siblings, text, link and tag density of its
subtree, and its share of the parent's and the page's text.  A gradient-boosted ensemble, fitted
on pages that :func:`training_pages` makes up with known main text, gives each node the odds of
being part of it.

Decoding is hierarchical: a node can be kept only inside kept ancestors.  The labelling of the
whole tree with the largest likelihood under that rule is found bottom-up in one pass, so that no
kept node hangs below a dropped one and no ancestor contradicts its descendants.

The text of kept nodes is cut into blocks: a block is what stands between two borders of block
elements.  Character references are decoded, white space in a block becomes one blank, and blocks
are joined by a line feed.  Scripts, styles, forms' controls and the head never give text, nor do
the notes of formulas that browsers do not show; formulas themselves do.

Edge cases: null, empty and unparsable pages give an empty text; markup that is not closed ends
with its parent, also if its text is left out; the head ends where its tags are left out;
repeated rows give equal texts; pages of any length are read whole; an empty table gives no rows; of the
table only page_id, url and html are read, whatever its other columns are called.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Element names by role, as the HTML standard and common practice use them.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
SKIPPED = frozenset("head script style noscript template svg object canvas audio video iframe button select textarea option datalist title annotation annotation-xml".split())
#: What may stand in the head; anything else, and text, ends it.
HEAD = frozenset("head title base link meta script style noscript noframes template".split())
#: Skipped elements that hold blocks of their own, and those that hold none.
HOLDERS = frozenset("noscript template object canvas audio video".split())
INLINE = frozenset("svg button select option datalist annotation annotation-xml".split())
#: Elements that end a drawing they are opened in, outside its parts for text.
ENDS_SVG = frozenset("b big blockquote body br center code dd div dl dt em embed h1 h2 h3 h4 h5 h6 head hr i img li listing menu meta nobr ol p pre ruby s small span strong strike sub sup table tt u ul var".split())
SVG_TEXT = frozenset("foreignobject desc".split())
BLOCK = frozenset("html body div p article section main nav aside header footer form fieldset ul ol li dl dt dd table thead tbody tfoot tr td th caption h1 h2 h3 h4 h5 h6 blockquote pre figure figcaption details summary address hgroup center dialog menu search".split())
CLOSES_P = BLOCK - frozenset("html body td th tr thead tbody tfoot caption".split())
SAME = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
SCOPE = frozenset("ul ol dl table article section main nav aside header footer form div body html blockquote".split())
MAIN_TAGS = frozenset("article main".split())
BOILER_TAGS = frozenset("nav aside header footer form menu dialog search".split())
MAIN_TOKENS = frozenset("article content post entry story body text main page hentry maincontent articlebody".split())
BOILER_TOKENS = frozenset("nav navbar menu header footer sidebar aside ad ads advert advertisement banner sponsor sponsored promo cookie consent notice alert comment comments reply respond disqus share sharing social related recommended breadcrumb breadcrumbs widget popup modal subscribe newsletter login signup pagination pager toolbar masthead copyright legal search tags meta byline overlay".split())

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*+(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*+)", re.S)
_STOP = re.compile("[>\"']")
_ATTR = re.compile(r"(?:^|\s)(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_HIDDEN = re.compile(r"(?:^|\s)hidden(?=[\s=/]|$)|display\s*:\s*none", re.I)
_WORDS = re.compile(r"[a-z]+")

class _Ends:
    """Where tags end: at the first ``>`` outside the quotes of a value.

    A quote that does not follow ``=`` opens nothing, and one that is never closed is a sign like others.  Calls come in
    order of place and each sign is passed once, so that a page takes time in proportion to its length.
    """

    def __init__(self, source: str):
        self.source = source
        self.gone: set[str] = set()

    def after(self, at: int) -> tuple[int, int]:
        """End of the attributes that begin at a place, and the place behind the tag."""
        start = at
        while True:
            m = _STOP.search(self.source, at)
            if not m:
                return len(self.source), len(self.source)
            if m[0] == ">":
                return m.start(), m.end()
            at = m.end()
            k = m.start()
            while k > start and self.source[k - 1] in " \t\n\f\r":
                k -= 1
            if k > start and self.source[k - 1] == "=" and m[0] not in self.gone:
                close = self.source.find(m[0], at)
                if close < 0:
                    self.gone.add(m[0])
                else:
                    at = start = close + 1


class _Skips:
    """The open elements whose text is skipped, with the places of each name among them."""

    def __init__(self) -> None:
        self.names: list[str] = []
        self.places: dict[str, list[int]] = {}

    def __len__(self) -> int:
        return len(self.names)

    def __contains__(self, name: str) -> bool:
        return bool(self.places.get(name))

    def last(self, *names: str) -> int:
        """Place of the innermost element of one of the names; -1 if there is none."""
        return max((self.places[x][-1] for x in names if self.places.get(x)), default=-1)

    def push(self, name: str) -> None:
        self.places.setdefault(name, []).append(len(self.names))
        self.names.append(name)

    def cut(self, upto: int = 0) -> None:
        """End all elements from a place on."""
        while len(self.names) > upto:
            self.places[self.names.pop()].pop()


FEATURES = ("role", "level", "main_tokens", "boiler_tokens", "depth", "siblings", "place", "same_tag", "own_text", "text", "links", "tags", "punctuation", "paragraphs", "items", "share_parent", "share_page", "near_text", "in_main", "in_boiler", "start", "hidden")


class Tree:
    """Block elements of a page in document order, and its text in pieces between block borders."""

    def __init__(self, source: str):
        self.tag: list[str] = ["#"]
        self.parent: list[int] = [-1]
        self.main: list[int] = [0]
        self.boiler: list[int] = [0]
        self.hidden: list[int] = [0]
        self.tags: list[int] = [0]
        self.link: list[int] = [0]
        self.pieces: list[tuple[int, str]] = []
        self._read(source)

    def _read(self, source: str) -> None:
        stack, held, skip, anchors = [0], [], _Skips(), 0
        at, loose = 0, False
        ends = _Ends(source)
        opened: dict[str, int] = {}
        last: dict[str, int] = {}

        def flush() -> None:
            if held:
                text = " ".join(html.unescape("".join(held)).split())
                held.clear()
                if text:
                    self.pieces.append((stack[-1], text))

        def close(upto: int) -> None:
            flush()
            for k in stack[upto:]:
                opened[self.tag[k]] -= 1
            del stack[upto:]

        def within(name: str) -> bool:
            """Whether an end tag closes a block that is open."""
            if not opened.get(name):
                return False
            for k in range(len(stack) - 1, 0, -1):
                if self.tag[stack[k]] == name:
                    return True
                if name in SAME and self.tag[stack[k]] in SCOPE:
                    break
            return False

        def ends_later(name: str) -> bool:
            if name not in last:
                last[name] = max((x.start() for x in re.finditer(f"</{re.escape(name)}(?=[\\s/>])", source, re.I)), default=-1)
            return last[name] >= at

        def unclosed(name: str) -> bool:
            """Whether no end tag comes, or the next element of the name comes first."""
            if name == "svg":
                return not ends_later(name)
            tag = re.compile(f"<(/?){re.escape(name)}(?=[\\s/>])", re.I).search(source, at)
            return not (tag and tag[1])

        while at < len(source):
            m = _TOKEN.search(source, at)
            text = source[at : m.start()] if m else source[at:]
            if skip.names == ["head"] and text.strip():
                skip.cut()
            if text and not skip:
                held.append(text)
                if anchors:
                    self.link[stack[-1]] += len(text)
            if not m:
                break
            name = m[2]
            if name is None:
                at = m.end()
                continue
            stop, at = ends.after(m.end())
            rest = source[m.end() : stop]
            name = name.lower()
            if m[1]:
                if skip:
                    if name in skip:
                        skip.cut(skip.last(name))
                        continue
                    if name not in BLOCK or not within(name) or any(x in skip and ends_later(x) for x in HOLDERS):
                        continue
                    skip.cut()
                if name == "a":
                    anchors = max(0, anchors - 1)
                elif name in BLOCK:
                    for k in range(len(stack) - 1, 0, -1) if opened.get(name) else ():
                        if self.tag[stack[k]] == name:
                            close(k)
                            break
                        if name in SAME and self.tag[stack[k]] in SCOPE:
                            break
                    else:
                        flush()
                continue
            if skip:
                if name == "head" and "head" in skip:
                    continue
                if (skip.names == ["head"] and name not in HEAD) or (loose and name in BLOCK):
                    skip.cut()
                if name in ENDS_SVG and "svg" in skip and skip.last(*SVG_TEXT) < skip.last("svg"):
                    skip.cut(skip.last("svg"))
                if name in ("button", "select") and name in skip:
                    skip.cut(skip.last(name))
            if name in RAW and not rest.endswith("/"):
                end = re.compile(f"</{re.escape(name)}\\b[^>]*>?", re.I).search(source, at)
                at = end.end() if end else len(source)
                continue
            if name in VOID:
                self.tags[stack[-1]] += 1
                if name == "br" and not skip:
                    held.append(" ")
                elif name == "hr" and not skip:
                    flush()
                continue
            if skip or name in SKIPPED:
                if skip and name in BLOCK and "head" in skip and name == "body":
                    skip.cut()
                else:
                    if not rest.endswith("/"):
                        loose = name in INLINE and unclosed(name) if not skip else loose
                        skip.push(name)
                    continue
            self.tags[stack[-1]] += 1
            if name == "a":
                anchors = 1
            elif name in BLOCK:
                if name in CLOSES_P and self.tag[stack[-1]] == "p":
                    close(len(stack) - 1)
                if name in SAME:
                    for k in range(len(stack) - 1, 0, -1):
                        if self.tag[stack[k]] in SAME[name]:
                            close(k)
                            break
                        if self.tag[stack[k]] in SCOPE:
                            break
                flush()
                anchors = 0
                self._node(name, stack[-1], rest)
                stack.append(len(self.tag) - 1)
                opened[name] = opened.get(name, 0) + 1
        flush()

    def _node(self, name: str, parent: int, attributes: str) -> None:
        tokens = _WORDS.findall(" ".join("".join(x) for x in _ATTR.findall(attributes)).lower()) if "=" in attributes else []
        self.tag.append(name)
        self.parent.append(parent)
        self.main.append(sum(t in MAIN_TOKENS for t in tokens))
        self.boiler.append(sum(t in BOILER_TOKENS for t in tokens))
        self.hidden.append(int(bool(attributes and _HIDDEN.search(attributes))))
        self.tags.append(0)
        self.link.append(0)

    def features(self) -> np.ndarray:
        n = len(self.tag)
        parent = np.array(self.parent)
        own, commas, first = np.zeros(n), np.zeros(n), np.full(n, np.inf)
        so_far = 0
        for node, text in self.pieces:
            own[node] += len(text)
            commas[node] += sum(map(text.count, ",.;!?"))
            first[node] = min(first[node], so_far)
            so_far += len(text)
        text, link, tags = own.copy(), np.array(self.link, float), np.array(self.tags, float)
        paragraphs = np.array([t in ("p", "pre", "blockquote") for t in self.tag], float)
        items = np.array([t in ("li", "td", "dt", "dd") for t in self.tag], float)
        depth, place, count, same = np.zeros(n), np.zeros(n), np.zeros(n), np.zeros(n)
        twins: dict[tuple[int, str], int] = {}
        in_main, in_boiler = np.zeros(n), np.zeros(n)
        for i in range(1, n):
            p, t = self.parent[i], self.tag[i]
            depth[i] = depth[p] + 1
            place[i] = count[p]
            count[p] += 1
            twins[p, t] = twins.get((p, t), 0) + 1
            in_main[i] = in_main[p] + (t in MAIN_TAGS or self.main[i] > 0)
            in_boiler[i] = in_boiler[p] + (t in BOILER_TAGS or self.boiler[i] > 0)
        for i in range(n - 1, 0, -1):
            p = self.parent[i]
            for x in (text, link, tags, paragraphs, items, commas):
                x[p] += x[i]
            first[p] = min(first[p], first[i])
            same[i] = twins[p, self.tag[i]]
        siblings = count[np.maximum(parent, 0)]
        whole = max(text[0], 1)
        around = text[np.maximum(parent, 0)]
        role = np.array([2 if t in MAIN_TAGS else -2 if t in BOILER_TAGS else 1 if t in ("p", "pre", "blockquote", "figure", "figcaption") else -1 if t in ("ul", "ol", "li", "dl", "table") else 3 if t in ("h1", "h2", "h3", "h4", "h5", "h6") else 4 if t in ("html", "body", "#") else 0 for t in self.tag], float)
        level = np.array([int(t[1]) if t in ("h1", "h2", "h3", "h4", "h5", "h6") else 0 for t in self.tag], float)
        return np.stack(
            [
                role, level, np.array(self.main, float), np.array(self.boiler, float), depth, siblings, place / np.maximum(siblings, 1), same,
                np.log1p(own), np.log1p(text), link / np.maximum(text, 1), tags / np.maximum(text, 1), commas / np.maximum(text, 1), np.log1p(paragraphs), np.log1p(items),
                text / np.maximum(around, 1), text / whole, np.log1p(np.maximum(around - text, 0) / np.maximum(siblings - 1, 1)), in_main, in_boiler, np.minimum(first, whole) / whole, np.array(self.hidden, float),
            ],
            axis=1,
        )

    def decode(self, odds: np.ndarray) -> list[bool]:
        """The most likely set of kept nodes that is closed under taking parents."""
        n = len(self.tag)
        gain = odds.copy()
        for i in range(n - 1, 0, -1):
            if gain[i] > 0:
                gain[self.parent[i]] += gain[i]
        kept = [False] * n
        kept[0] = True
        for i in range(1, n):
            kept[i] = kept[self.parent[i]] and gain[i] > 0
        return kept

    def text(self, kept: list[bool]) -> str:
        return "\n".join(t for node, t in self.pieces if kept[node])


class Trees:
    """Gradient-boosted regression trees on the logistic loss, over binned features."""

    def __init__(self, x: np.ndarray, y: np.ndarray, rounds: int = 60, depth: int = 4, rate: float = 0.2, bins: int = 24):
        self.edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1])) for f in range(x.shape[1])]
        binned = self._bin(x)
        self.depth, self.rate = depth, rate
        share = y.mean()
        self.base = float(np.log(share / (1 - share)))
        score = np.full(len(y), self.base)
        self.feature, self.cut, self.leaf = [], [], []
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-score))
            feature, cut, leaf, where = self._grow(binned, y - p, p * (1 - p))
            self.feature.append(feature)
            self.cut.append(cut)
            self.leaf.append(leaf)
            score += rate * leaf[where]

    def _bin(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, f], "left") for f, e in enumerate(self.edges)], axis=1).astype(np.int64)

    def _grow(self, x: np.ndarray, g: np.ndarray, h: np.ndarray):
        wide = max(len(e) for e in self.edges) + 1
        feature, cut = np.zeros(2**self.depth - 1, np.int64), np.full(2**self.depth - 1, wide, np.int64)
        where = np.zeros(len(x), np.int64)
        for d in range(self.depth):
            nodes = 2**d
            best = np.full(nodes, 1e-6)
            for f in range(x.shape[1]):
                at = where * wide + x[:, f]
                gs = np.bincount(at, g, nodes * wide).reshape(nodes, wide).cumsum(axis=1)
                hs = np.bincount(at, h, nodes * wide).reshape(nodes, wide).cumsum(axis=1)
                gt, ht = gs[:, -1:], hs[:, -1:]
                gain = gs**2 / (hs + 1) + (gt - gs) ** 2 / (ht - hs + 1) - gt**2 / (ht + 1)
                top = gain.argmax(axis=1)
                value = gain[np.arange(nodes), top]
                better = value > best
                best[better] = value[better]
                own = nodes - 1 + np.flatnonzero(better)
                feature[own], cut[own] = f, top[better]
            node = nodes - 1 + where
            where = where * 2 + (x[np.arange(len(x)), feature[node]] > cut[node])
        leaves = 2**self.depth
        gl, hl = np.bincount(where, g, leaves), np.bincount(where, h, leaves)
        return feature, cut, gl / (hl + 1), where

    def odds(self, x: np.ndarray) -> np.ndarray:
        binned = self._bin(x)
        rows = np.arange(len(x))
        out = np.full(len(x), self.base)
        for feature, cut, leaf in zip(self.feature, self.cut, self.leaf, strict=True):
            node = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                node = 2 * node + 1 + (binned[rows, feature[node]] > cut[node])
            out += self.rate * leaf[node - (2**self.depth - 1)]
        return out


def training_pages(n: int = 1000, seed: int = 11) -> list[str]:
    """Made-up pages of many layouts.  Elements of the main text carry the attribute data-main."""
    rng = np.random.default_rng(seed)
    syllables = "ba co di fu ge ha ki lo mu ne pi ra so tu ve wi xo ya zu éa ör ñi sch ing".split()

    def pick(*options):
        return options[rng.integers(len(options))]

    def chance(p: float) -> bool:
        return bool(rng.random() < p)

    def words(low: int, high: int) -> str:
        out = ["".join(syllables[k] for k in rng.integers(0, len(syllables), rng.integers(1, 4))) for _ in range(rng.integers(low, high + 1))]
        if chance(0.1):
            out = [w.upper() + "!!" for w in out]
        elif chance(0.1):
            out = [w + pick("***", "$$$", "&amp;&amp;", " |") for w in out]
        return " ".join(out).capitalize() + pick(".", "", "!", "?")

    def links(low: int, high: int, tag: str = "li") -> str:
        return "".join(f'<{tag}><a href="/{k}">{words(1, 3)}</a></{tag}>' for k in range(rng.integers(low, high + 1)))

    def named(*names: str) -> str:
        return pick(f'class="{pick(*names)}"', f'id="{pick(*names)}"', f'class="{pick(*names)} box-{rng.integers(9)}"')

    def boiler() -> str:
        kind = rng.integers(14)
        if kind == 0:
            return f"<nav{pick('', ' ' + named('menu', 'navbar', 'top-nav'))}><ul>{links(2, 9)}</ul></nav>"
        if kind == 1:
            return f"<div {named('ad', 'ads', 'advert', 'banner-ad', 'sponsor')}>{pick(words(1, 30), '<p>' + words(3, 30) + '</p>')}</div>"
        if kind == 2:
            return f"<aside{pick('', ' ' + named('sidebar', 'right-column'))}><h3>{words(1, 4)}</h3>{pick('<ul>' + links(2, 7) + '</ul>', '<p>' + words(5, 60) + '</p>')}</aside>"
        if kind == 3:
            return f"<div {named('sidebar', 'widget', 'related', 'share', 'social', 'promo')}><h4>{words(1, 3)}</h4><p>{words(4, 50)}</p><ul>{links(0, 5)}</ul></div>"
        if kind == 4:
            return f"<div {named('cookie-notice', 'cookie-banner', 'consent', 'notice', 'alert')}><p>{words(6, 40)}</p></div>"
        if kind == 5:
            return f"<form {pick('', named('search', 'login', 'newsletter', 'subscribe'))}><p>{words(2, 12)}</p><label>{words(1, 3)}</label><input type=text></form>"
        if kind == 6:
            note = "".join(f'<{t}{pick("", " " + named("comment", "reply"))}><p><b>{words(1, 2)}</b> {words(5, 80)}</p></{t}>' for t in [pick("div", "li", "article")] * int(rng.integers(1, 7)))
            return pick(f'<section {named("comments", "comment-list", "responses-comments")}><h2>{words(1, 3)}</h2>{note}</section>', f'<div {named("comments", "disqus", "respond")}><h3>{words(1, 3)}</h3>{note}</div>')
        if kind == 7:
            return f"<footer{pick('', ' ' + named('footer', 'site-footer'))}>&copy; {words(2, 20)}{pick('', '<p>' + words(3, 30) + '</p>', '<ul>' + links(1, 5) + '</ul>')}</footer>"
        if kind == 8:
            return f"<header{pick('', ' ' + named('header', 'masthead', 'site-header'))}><h1>{words(1, 4)}</h1>{pick('', '<p>' + words(2, 12) + '</p>')}</header>"
        if kind == 9:
            return f"<div {named('menu', 'breadcrumb', 'breadcrumbs', 'pagination', 'toolbar')}>{links(2, 8, pick('span', 'div', 'li'))}</div>"
        if kind == 10:
            return f"<div {named('footer', 'copyright', 'legal', 'page-footer')}><p>{words(3, 40)}</p></div>"
        if kind == 11:
            return f"<ul {named('menu', 'tags', 'share-links')}>{links(2, 8)}</ul>"
        if kind == 12:
            # what readers wrote, under names that no list knows
            name, t = words(1, 2).lower().strip(".!?").replace(" ", "-"), pick("div", "li", "section")
            note = "".join(f'<{t} class="{pick(name + "-item", "item", "box")}">{pick("<p>", "<p><b>" + words(1, 2) + "</b> ", "<b>" + words(1, 2) + "</b><p>")}{words(5, 60)}</p></{t}>' for _ in range(rng.integers(2, 7)))
            return f'<{pick("div", "section")} class="{name}"><{pick("h3", "h4")}>{words(1, 4)}</h3>{note}</div>'
        return f"<div {named('popup', 'modal', 'newsletter-signup', 'overlay')}><h3>{words(1, 5)}</h3><p>{words(4, 30)}</p></div>"

    def body() -> str:
        parts = [f"<{h} data-main>{words(1, 10)}</{h}>" for h in ("h1",) if chance(0.8)]
        for _ in range(int(pick(1, 1, 2, 3, 5, 8, 14))):
            kind = rng.random()
            if kind < 0.74:
                text = words(*pick((1, 4), (4, 25), (20, 90)))
                parts.append(f"<p data-main>{pick('', '<b>')}{text}{pick('</p>', '</p>', '', '<br>')}")
            elif kind < 0.82:
                parts.append(f"<h2 data-main>{words(1, 7)}</h2>")
            elif kind < 0.89:
                parts.append("<ul data-main>" + "".join(f"<li data-main>{words(2, 15)}</li>" for _ in range(rng.integers(1, 6))) + "</ul>")
            elif kind < 0.93:
                parts.append(f"<blockquote data-main><p data-main>{words(5, 40)}</p></blockquote>")
            elif kind < 0.96:
                parts.append(f"<table data-main><tr data-main><td data-main>{words(1, 6)}</td><td data-main>{words(1, 6)}</td></tr></table>")
            elif kind < 0.98:
                parts.append(f"<div data-main>{words(5, 40)}</div>")
            else:
                parts.append(f'<pre data-main>{words(3, 20)}</pre>')
            if chance(0.05):
                parts.append(boiler())
        return "".join(parts)

    pages = []
    for _ in range(n):
        inner = body()
        shell = rng.integers(7)
        if shell <= 2:
            main = f"<article data-main>{inner}</article>"
        elif shell == 3:
            main = f"<main data-main>{pick(inner, '<article data-main>' + inner + '</article>')}</main>"
        elif shell == 4:
            main = f'<div data-main {named("content", "post", "entry-content", "article-body", "story", "main-content")}>{inner}</div>'
        elif shell == 5:
            main = f'<div data-main {named("content", "main")}><div data-main {named("post", "entry", "text")}>{inner}</div>{boiler()}</div>'
        else:
            main = f"<section data-main>{inner}</section>"
        before, after = "".join(boiler() for _ in range(rng.integers(0, 4))), "".join(boiler() for _ in range(rng.integers(0, 4)))
        if chance(0.35):
            main = f'<div data-main {named("wrapper", "container", "page", "layout")}>{before}{main}{after}</div>'
            before = after = ""
        end = pick("</body></html>", "</body></html>", "")
        pages.append(f"<!DOCTYPE html><html data-main><head><title>{words(1, 5)}</title></head><body data-main>{before}{main}{after}{end}")
    return pages


@lru_cache(maxsize=1)
def fitted() -> Trees:
    """The ensemble; fitted once per process, always alike."""
    x, y = [], []
    for page in training_pages():
        tree = _Labelled(page)
        x.append(tree.features()[1:])
        y.append(np.array(tree.label[1:], float))
    return Trees(np.concatenate(x), np.concatenate(y))


class _Labelled(Tree):
    def __init__(self, source: str):
        self.label = [1]
        super().__init__(source)

    def _node(self, name: str, parent: int, attributes: str) -> None:
        self.label.append(int("data-main" in attributes))
        super()._node(name, parent, attributes.replace("data-main", ""))


def extract(sources: list[str | None], model: Trees) -> list[str]:
    """The main text of each page."""
    trees = [Tree(s or "") for s in sources]
    table = [t.features() for t in trees]
    odds = model.odds(np.concatenate(table)) if table else np.zeros(0)
    out, at = [], 0
    for t, x in zip(trees, table, strict=True):
        out.append(t.text(t.decode(odds[at : at + len(x)])))
        at += len(x)
    return out


def _extract(batches: Iterator[pa.RecordBatch], model) -> Iterator[pa.RecordBatch]:
    model = model.value
    for batch in batches:
        for at in range(0, batch.num_rows, 64):
            part = batch.slice(at, 64)
            text = extract(part.column("html").to_pylist(), model)
            yield pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def pages(table: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for every row of ``table``."""
    model = table.sparkSession.sparkContext.broadcast(fitted())
    rows = table.select("page_id", F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return rows.mapInArrow(lambda b: _extract(b, model), f"page_id {dict(table.dtypes)['page_id']}, url string, text string, n_chars long")
