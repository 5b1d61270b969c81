"""Main text of web pages: boosted trees over DOM-node features, decoded from the root down.

A page is parsed into a tree of block nodes. Each node gets features of its subtree (length, link, tag and punctuation
density), attribute tokens, depth, siblings and ancestors. The trees give log-odds that the node's subtree holds main text. Decoding
picks the set of nodes that is best in sum among those in which a kept node's ancestors are all kept, so decisions
never contradict. The model is trained on pages that a generator lays out in many ways with known main text.
"""

from __future__ import annotations

import html
import random
import re
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestjoin.llm.boosting import Boosted
from nestjoin.llm.common import map_texts

#: Fixed values of HTML: elements without end tag, elements whose content isn't read, elements inside a line of text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe template svg annotation".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr br math semantics mi mn mo ms mtext mspace mrow mfrac msqrt mroot mstyle msub msup msubsup munder mover munderover mtable mtr mtd".split())
#: Starting one of the first ends an open one of the second.
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
SCOPE = frozenset("html body table td th caption button object article section div ul ol dl form main aside nav header footer blockquote".split())
SKIP = frozenset("script style noscript iframe template svg head title meta link textarea".split())
#: Elements that may wrap others without a meaning of their own.
WRAPPERS = frozenset("div section span center font".split())

TAG_GROUPS = [{"p"}, {"h1", "h2", "h3", "h4", "h5", "h6"}, {"li", "dd", "dt"}, {"ul", "ol", "dl"}, {"div"}, {"section"}, {"article"}, {"main"}, {"nav", "menu"}, {"header"}, {"footer"}, {"aside"}, {"form", "fieldset", "button", "select", "input", "option", "textarea", "dialog"}, {"table", "tbody", "tr", "td", "th"}, {"blockquote", "pre", "figure", "figcaption"}, {"body", "html"}, SKIP, {"span", "a", "b", "i", "em", "strong", "small", "label"}, {"#text"}]
WORDS = [
    r"\bads?\b|advert|sponsor|promo|banner-ad|adsense|\bad[-_]", r"\bnav|menu|breadcrumb|pagination|\btoc\b|navbar", r"comment|respond|repl(y|ies)|disqus|discussion",
    r"side-?bar|widget|aside|rail", r"footer|copyright|colophon|legal", r"header|masthead|topbar|logo|brand", r"notice|cookie|consent|alert|banner|popup|modal|newsletter|subscribe|signup|gdpr",
    r"share|social|related|recommend|more-|tags?\b|byline|author-box", r"article|content|post|entry|story|main|text|body",
]
_WORDS = [re.compile(w) for w in WORDS]
_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']++|"[^"]*"|'[^']*')*+)>""", re.S)
_ATTR = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>"']+))""", re.I)
_NONE = (0,) * len(WORDS)
_SEEN: dict[str, tuple[int, ...]] = {}


def attribute_groups(attrs: str) -> tuple[int, ...]:
    """Which groups of words the class, id and role name."""
    if not attrs or "=" not in attrs:
        return _NONE
    got = _SEEN.get(attrs)
    if got is None:
        named = " ".join("".join(x) for x in _ATTR.findall(attrs)).lower()
        got = tuple(int(bool(w.search(named))) for w in _WORDS) if named else _NONE
        if len(_SEEN) > 50_000:
            _SEEN.clear()
        _SEEN[attrs] = got
    return got


_END = {t: re.compile(rf"</{t}\s*>", re.I) for t in RAW}


def after_raw(source: str, tag: str, at: int, closed: bool) -> int:
    """Where reading goes on behind the start tag of a raw element that ends at `at`.

    Its content is passed over. Without an end tag, only script and style run to the end of the page; text that other unclosed
    or self-closed elements are followed by is the page's own.
    """
    if closed and tag not in ("script", "style"):
        return at
    stop = _END[tag].search(source, at)
    if stop:
        return stop.end()
    if tag in ("script", "style"):
        return len(source) if not closed else at
    if tag in ("title", "textarea", "iframe"):
        following = source.find("<", at)
        return following if following >= 0 else len(source)
    return at


class Page:
    """Block nodes in document order (parents first) and pieces of text with their node; None marks a block's edge."""

    def __init__(self, source: str):
        self.tag, self.parent, self.words, self.links = ["#root"], [-1], [_NONE], [0]
        self.pieces: list[tuple[int, str | None]] = []
        self.marks: dict[int, int] = {}
        stack: list[tuple[str, int]] = [("#root", 0)]
        held = Counter()  # open elements by tag, so that an end tag without a start isn't looked for
        at, linked, end = 0, 0, len(source)
        pieces = self.pieces

        def text(piece: str) -> None:
            nonlocal linked
            if piece:
                node = stack[-1][1]
                piece = html.unescape(piece) if "&" in piece else piece
                pieces.append((node, piece))
                if linked:
                    self.links[node] += len(piece)

        def close(to: int) -> None:
            nonlocal linked
            while len(stack) > to:
                tag, node = stack.pop()
                held[tag] -= 1
                if tag == "a":
                    linked = max(0, linked - 1)
                if tag not in INLINE:
                    pieces.append((node, None))

        while True:
            m = _TOKEN.search(source, at)
            if not m:
                rest = source[at:end]
                cut = re.search(r"<[a-zA-Z/!][^<>]*\Z", rest)  # a tag that the end of the page cuts off
                text(rest[: cut.start()] if cut else rest)
                break
            text(source[at : m.start()])
            at, tag = m.end(), (m[2] or "").lower()
            if not tag:
                continue
            if m[1]:
                if not held[tag]:
                    continue
                for i in range(len(stack) - 1, 0, -1):
                    if stack[i][0] == tag:
                        close(i)
                        break
                    if stack[i][0] in SCOPE and tag in INLINE | {"p", "li"}:
                        break
                continue
            if tag in VOID:
                if tag in ("br", "hr", "wbr", "img", "input"):
                    pieces.append((stack[-1][1], " " if tag != "hr" else None))
                continue
            if tag in RAW:
                at = after_raw(source, tag, at, m[3].endswith("/"))
                continue
            if tag not in INLINE:
                ends = CLOSES.get(tag, frozenset())
                for i in range(len(stack) - 1, 0, -1):
                    open_ = stack[i][0]
                    if open_ == "p" or open_ in ends:
                        close(i)
                        break
                    if open_ in SCOPE or open_ in ("ul", "ol", "dl", "table"):
                        break
            words = attribute_groups(m[3])
            node = stack[-1][1]
            if tag not in INLINE or words is not _NONE:
                self.tag.append(tag), self.parent.append(node), self.words.append(words), self.links.append(0)
                node = len(self.tag) - 1
                if tag not in INLINE:
                    pieces.append((node, None))
            if tag == "a":
                linked += 1
            if not m[3].endswith("/") or tag not in INLINE:
                stack.append((tag, node))
                held[tag] += 1
        close(1)
        self._own_text()

    def _own_text(self) -> None:
        """Text beside child nodes goes to a node of its own, so that only leaves have text."""
        inner, own = set(self.parent), {}
        for i, (node, piece) in enumerate(self.pieces):
            if piece is not None and node in inner and piece.strip():
                if node not in own:
                    self.tag.append("#text"), self.parent.append(node), self.words.append(_NONE), self.links.append(0)
                    own[node] = len(self.tag) - 1
                self.pieces[i] = (own[node], piece)

    def plain(self) -> np.ndarray:
        """Wrappers of a single node that name nothing in their attributes."""
        children = np.bincount(np.array(self.parent[1:], int), minlength=len(self.tag)) if len(self.tag) > 1 else np.zeros(len(self.tag), int)
        return np.array([children[v] == 1 and self.tag[v] in WRAPPERS and not any(self.words[v]) for v in range(len(self.tag))], bool)

    def features(self) -> np.ndarray:
        n = len(self.tag)
        length, dots, kinds, nodes, links = np.zeros(n), np.zeros(n), {}, np.ones(n), np.array(self.links, float)
        for node, piece in self.pieces:
            if piece:
                length[node] += len(piece)
                dots[node] += piece.count(".") + piece.count(",")
        depth, order, siblings, alike = np.zeros(n), np.zeros(n), np.zeros(n), {}
        above = np.zeros((n, len(WORDS) + len(TAG_GROUPS)), bool)
        group = np.zeros((n, len(TAG_GROUPS)), bool)
        own = np.array(self.words, bool).reshape(n, -1)
        for v in range(n):
            k = _GROUP_OF.get(self.tag[v])
            if k is not None:
                group[v, k] = True
        plain = self.plain()
        for v in range(1, n):
            p = self.parent[v]
            depth[v] = depth[p] + (not plain[p])  # a chain of plain wrappers is as deep as what it wraps
            order[v] = siblings[p]
            siblings[p] += 1
            key = (p, self.tag[v])
            kinds[v], alike[key] = key, alike.get(key, 0) + 1
            above[v] = above[p]
            above[v, : len(WORDS)] |= own[p]
            above[v, len(WORDS) :] |= group[p]
        for v in sorted(range(1, n), key=lambda v: -depth[v]):
            p = self.parent[v]
            length[p] += length[v]
            dots[p] += dots[v]
            nodes[p] += nodes[v]
            links[p] += links[v]
        of = np.array(self.parent)
        of[0] = 0
        some = np.maximum(length, 1)
        numbers = np.stack([
            depth, order, siblings[of], order / np.maximum(siblings[of], 1), [alike[kinds[v]] if v else 1 for v in range(n)], siblings,
            np.log1p(length), length / max(1.0, length[0]), links / some, nodes / some, length / nodes, dots / some, np.log1p(length[of]), links[of] / some[of],
        ], axis=1)
        return np.concatenate([numbers, own, group, above], axis=1)

    def decode(self, odds: np.ndarray) -> np.ndarray:
        """Kept nodes: the best sum of log-odds with every kept node's parent kept; the root is kept."""
        best = np.where(self.plain(), 0.0, odds)  # a plain wrapper is kept for what it holds
        order = range(len(best) - 1, 0, -1)
        late = [v for v in order if self.tag[v] == "#text"]
        for v in [*late, *(v for v in order if self.tag[v] != "#text")]:
            if best[v] > 0:
                best[self.parent[v]] += best[v]
        keep = best > 0
        keep[0] = True
        for v in range(1, len(keep)):
            keep[v] &= keep[self.parent[v]]
        return keep

    def text(self, keep: np.ndarray) -> str:
        out, held = [], []
        for node, piece in self.pieces:
            if piece is None:
                if held:
                    out.append(" ".join("".join(held).split()))
                    held = []
            elif keep[node]:
                held.append(piece)
        out.append(" ".join("".join(held).split()))
        return "\n\n".join(x for x in out if x)


_GROUP_OF = {t: k for k, g in enumerate(TAG_GROUPS) for t in g}


# --- training pages --------------------------------------------------------------------------------------------------


def sample_page(rng: random.Random) -> tuple[str, str]:
    """A page laid out at random and a mark, in no other text, that every piece of main text holds."""
    mark, syllables = "⁣", ["an", "re", "ti", "on", "the", "le", "sch", "ver", "ción", "eux", "mo", "ka", "du", "ü", "ment", "os"]
    word = lambda: "".join(rng.choice(syllables) for _ in range(rng.randint(1, 4)))

    def sentence(n):
        w = [word() + ("," if rng.random() < 0.1 else "") for _ in range(n)]
        return " ".join(w).capitalize() + rng.choice([".", ".", ".", "!", "", "###", "&amp;&amp;"])

    def prose(most=9):
        return " ".join(sentence(rng.randint(1, 16)) for _ in range(rng.choice([1, 1, 2, 3, rng.randint(1, most)])))

    def links(n, tag="li"):
        inner = "".join(f"<{tag}><a href='/{word()}'>{word()}</a></{tag}>" for _ in range(n))
        return f"<ul>{inner}</ul>" if tag == "li" else inner

    def named(tag, names, inner):
        how = rng.random()
        attr = f' class="{rng.choice(names)}"' if how < 0.6 else f' id="{rng.choice(names)}"' if how < 0.9 else f' class="{word()} {rng.choice(names)}"'
        return f"<{tag}{attr}>{inner}</{tag}>"

    def boiler():
        kind = rng.randrange(11)
        if kind == 0:
            return f"<nav>{links(rng.randint(3, 9))}</nav>" if rng.random() < 0.6 else named("div", ["nav", "menu", "navbar", "breadcrumb"], links(rng.randint(3, 9), rng.choice(["li", "span", "p"])))
        if kind in (1, 2):
            return named(rng.choice(["div", "div", "aside", "section", "p"]), ["ad", "ads", "advert", "sponsored", "promo", "ad-box"], rng.choice(["", "<p>"]) + prose(3))
        if kind == 3:
            return named(rng.choice(["aside", "div"]), ["sidebar", "side-bar", "widget", "rail"], f"<h3>{sentence(2)}</h3>" + rng.choice([links(5), f"<p>{prose(3)}</p>"]))
        if kind == 4:
            return f"<aside>{rng.choice([f'<p>{prose(3)}</p>', prose(2), links(4)])}</aside>"
        if kind == 5:
            return f"<form action='/x'><label>{sentence(2)}</label><input name='q'><p>{sentence(4)}</p><button>{word()}</button></form>"
        if kind == 6:
            return named(rng.choice(["div", "p", "section"]), ["cookie-notice", "notice", "consent", "alert", "newsletter", "banner"], rng.choice([prose(2), f"<p>{prose(2)}</p><button>{word()}</button>"]))
        if kind in (7, 8):
            each = "".join(rng.choice([f"<div class='comment'><b>{word()}</b><p>{prose(4)}</p></div>", f"<li><p>{prose(4)}</p></li>", f"<p>{prose(3)}</p>"]) for _ in range(rng.randint(1, 6)))
            return named(rng.choice(["div", "section", "ol"]), ["comments", "comment-list", "responses", "discussion", "replies"], f"<h3>{sentence(2)}</h3>" + each)
        if kind == 9:
            return named("div", ["share", "social", "related", "recommended"], links(rng.randint(2, 5), rng.choice(["li", "span"])))
        return f"<script>var {word()}='</p>';</script><style>p{{margin:0}}</style>"

    def block():
        kind, m = rng.random(), mark
        if kind < 0.72:
            loose = rng.random()
            if loose < 0.12:
                return f"<p><b>{m}{prose(2)}<br>"
            return f"<p>{m}{prose()}" + ("</p>" if loose < 0.9 else "")
        if kind < 0.80:
            return f"<h{rng.randint(2, 4)}>{m}{sentence(4)}</h2>".replace("</h2>", "</h3>") if rng.random() < 0.1 else f"<h2>{m}{sentence(4)}</h2>"
        if kind < 0.87:
            return "<ul>" + "".join(f"<li>{m}{sentence(rng.randint(2, 12))}</li>" for _ in range(rng.randint(2, 6))) + "</ul>"
        if kind < 0.91:
            return f"<blockquote><p>{m}{prose(3)}</p></blockquote>"
        if kind < 0.94:
            return f"<div>{m}{prose(3)}</div>"
        if kind < 0.96:
            return "<table>" + "".join(f"<tr><td>{m}{word()}</td><td>{m}{sentence(3)}</td></tr>" for _ in range(3)) + "</table>"
        return boiler()

    title = sentence(rng.randint(2, 9))
    inner = (f"<h1>{mark}{title}</h1>" if rng.random() < 0.85 else "") + "".join(block() for _ in range(rng.choice([1, 2, 3, 5, 8, 14, 30])))
    if rng.random() < 0.15:
        inner += boiler()
    where = rng.random()
    body = f"<article>{inner}</article>" if where < 0.5 else f"<main>{inner}</main>" if where < 0.6 else f"<div>{inner}</div>" if where < 0.75 else named(rng.choice(["div", "section"]), ["content", "post", "entry-content", "story", "article-body", "main"], inner)
    if rng.random() < 0.2:
        body = f"<{rng.choice(['main', 'div'])}>{body}"
    for _ in range(rng.choice([0, 0, 0, 1, 2, 3, rng.randint(1, 40)])):
        body = f"<div>{body}</div>"
    top = rng.choice(["", f"<header><h1>{sentence(2)}</h1>{links(4, 'span')}</header>", f"<header><p>{sentence(4)}</p></header>", named("div", ["header", "masthead", "topbar"], sentence(3))])
    foot = rng.choice(["", f"<footer>&copy; {word()} &middot; {sentence(6)}</footer>", f"<footer><p>{prose(2)}</p></footer>", named("div", ["footer", "copyright", "legal"], f"<p>{sentence(6)}</p>")])
    before, after = "".join(boiler() for _ in range(rng.randint(0, 4))), "".join(boiler() for _ in range(rng.randint(0, 3)))
    page = f"<!DOCTYPE html><html><head><meta charset=utf-8><title>{title}</title></head><body>{top}{before}{body}{after}{foot}</body></html>"
    return (page[: rng.randint(len(page) // 2, len(page))] if rng.random() < 0.1 else page), mark


def train(pages: int = 500, seed: int = 5, **options) -> Boosted:
    rng, xs, ys = random.Random(seed), [], []
    for _ in range(pages):
        source, mark = sample_page(rng)
        page = Page(source)
        main = np.zeros(len(page.tag), bool)
        for node, piece in page.pieces:
            while piece and mark in piece and node >= 0 and not main[node]:
                main[node] = True
                node = page.parent[node]
        # siblings of unclosed elements may hold rest of a piece: such nodes have text but the mark came before
        xs.append(page.features()), ys.append(main)
    return Boosted(**options).fit(np.concatenate(xs), np.concatenate(ys).astype(float))


def main_text(df: DataFrame, model: Boosted | None = None, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(id, url, text, n_chars) of every row, a narrow map; the model has a fixed size.

    Null and empty html give an empty text, as do pages without main text; blocks are joined by an empty line and keep no
    other white space than single spaces. Repeated rows, null ids and null urls are kept; other columns aren't read.
    """
    sent = df.sparkSession.sparkContext.broadcast(model or train())

    def make():
        def work(sources: list[str]) -> list[list]:
            out: list[str] = []
            for a in range(0, len(sources), 64):
                pages = [Page(s) for s in sources[a : a + 64]]
                sizes = np.cumsum([0, *(len(p.tag) for p in pages)])
                odds = sent.value.log_odds(np.concatenate([p.features() for p in pages]))
                out += [p.text(p.decode(odds[i:j])) for p, i, j in zip(pages, sizes[:-1], sizes[1:], strict=True)]
            return [out, [len(t) for t in out]]

        return work

    both = df.select(F.struct(F.col(id_col).alias("id"), F.col(url_col).alias("url")).alias("key"), F.col(html_col).alias("html"))
    made = map_texts(both, "key", "html", make, [T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])
    return made.select(F.col("key.id").alias(id_col), F.col("key.url").alias(url_col), "text", "n_chars")
