"""Operator 5: main text of web pages by a tree-structured graphical model.

A page is read into a tree of block elements whose leaves are runs of text. Each node is content or not; a node's own potential comes from its tag, from words in its
class, id and role (and in those of the elements around it), and from measures of its text, and a parent-child potential from the kind of the child. Sum-product messages, one sweep up the tree and one down, give
every node's marginal and, for training, the gradient of the log-likelihood of labelled pages. A leaf is kept where its marginal of being content is a half or more.

The tables hold no labelled pages, so the model is trained on ``labelled_pages``: a few hundred pages written by rule, with menus, headers, footers, sidebars, notices,
adverts, forms and reader comments around and inside an article, under varying tags and names. Training takes a few seconds, once for a session; pages are then handled one by one, without a
shuffle.

Text: scripts, styles, comments, templates, titles and the head are no text; what noscript, svg, math, iframe and object hold is judged like any other. Character references are decoded, white space inside a block becomes one space, blocks are joined by an
empty line, in page order. Nothing else is dropped or cut.

Odd input: null, empty and text-free pages give an empty string; unclosed and stray tags are closed or ignored as browsers do, near enough; elements nested more than ``DEEPEST`` deep hang on the one at that depth; a tag cut off by the end of the page is dropped;
reading takes time in proportion to the page, whatever it holds; repeated rows are
each returned; other columns are ignored.
"""

from __future__ import annotations

import html
import random
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import ship

NAME = re.compile(r"[a-zA-Z][^\s/>]*")
NEXT = re.compile(r">|=\s*([\"'])")
TEMPLATE = re.compile(r"<(/?)template(?:\s[^>]*)?>", re.I)
DEEPEST = 512  # elements nested deeper hang on the one at this depth, as in browsers
NAMES = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
RAW = {"script", "style", "template", "title", "head"}
NEVER_ENDS = {"script", "style", "title"}  # without a closing tag, they hold the rest of the page
VOID = {"br", "hr", "img", "input", "meta", "link", "area", "base", "col", "embed", "source", "track", "wbr", "param"}
# Elements that begin and end a block of text.
BLOCK = set("address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre search section select summary table tbody td textarea tfoot th thead tr ul".split())
CLOSES_P = BLOCK - {"body", "html", "option", "optgroup", "td", "th", "tr", "tbody", "thead", "tfoot", "caption", "button", "legend"}
SELF = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
STOPS = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"tr", "table"}, "th": {"tr", "table"}, "option": {"select"}}
KINDS = [{"article", "main"}, {"section", "div", "center"}, {"p", "pre", "blockquote"}, {"h1", "h2"}, {"h3", "h4", "h5", "h6"}, {"ul", "ol", "menu", "dl"}, {"li", "dt", "dd"}, {"nav", "search"}, {"header", "hgroup"}, {"footer", "address"}, {"aside", "dialog", "details"}, {"form", "fieldset", "select", "option", "button", "textarea", "legend", "optgroup"}, {"table", "tbody", "thead", "tfoot", "tr", "td", "th", "caption"}, {"figure", "figcaption"}, {"body", "html"}]
KIND = {t: i for i, ts in enumerate(KINDS) for t in ts}
LEAF, OTHER = len(KINDS), len(KINDS) + 1
HINTS = [
    r"article|content|post(?!er)|entry|story|body|main|text|prose",
    r"nav|menu|crumb|toc\b|tabs|pager|pagination",
    r"header|masthead|top-?bar|branding|logo|banner",
    r"foot|copyright|legal|colophon|bottom",
    r"side|aside|rail|related|recommend|widget|trending|popular|more-",
    r"\bads?\b|\bads?[-_]|[-_]ads?\b|advert|sponsor|promo|outbrain|taboola|dfp",
    r"cookie|notice|consent|popup|modal|overlay|gdpr|alert|banner|paywall|disclaimer",
    r"comment|repl(?:y|ies)|discuss|respond|disqus|feedback",
    r"share|social|follow|like-|tweet",
    r"form|login|signup|subscri|newsletter|search|register",
    r"meta\b|tags?\b|byline|author-?box|bio",
]
HINT = [re.compile(h, re.I) for h in HINTS]
N_UNARY = (OTHER + 1) + 3 * len(HINTS) + 12


class Scanner:
    """The tokens of a page in one pass: (text before the tag, '/' or '', tag, attributes, does the tag close itself). Every search starts where the last one ended, and one that
    found nothing is not made again, so the time is in proportion to the page whatever it holds."""

    def __init__(self, source: str):
        self.source, self.at = source, 0
        self.last = source.rfind(">")
        self.gone: set[str] = set()  # what does not occur from here on
        self.pairs: dict[int, int] | None = None

    def find(self, what: str, at: int) -> int:
        if what in self.gone:
            return -1
        k = self.source.find(what, at)
        if k < 0:
            self.gone.add(what)
        return k

    def tag_end(self, at: int) -> int:
        """Where the tag's closing angle stands; quotes after an equals sign hide it, unless they never close."""
        while m := NEXT.search(self.source, at):
            if m[1] is None:
                return m.start()
            k = self.find(m[1], m.end())
            if k < 0:
                return self.source.find(">", m.end())
            at = k + 1
            if at > self.last:
                return -1
        return -1

    def raw_end(self, tag: str) -> int | None:
        """Where the text after an opening tag at last ends, past its closing tag. Templates may hold templates."""
        if tag in self.gone:
            return None
        if tag == "template":
            if self.pairs is None:
                self.pairs, open_ = {}, []
                for m in TEMPLATE.finditer(self.source, self.at):
                    if not m[1]:
                        open_.append(m.end())
                    elif open_:
                        self.pairs[open_.pop()] = m.end()
                    else:
                        self.pairs[self.at] = m.end()
            return self.pairs.get(self.at)
        stop = (re.compile(r"</head\s*>|(?=<body)", re.I) if tag == "head" else re.compile(rf"</{tag}(?:\s[^>]*)?>", re.I)).search(self.source, self.at)
        if stop is None:
            self.gone.add(tag)
            return None
        return stop.end()

    def __iter__(self):
        source, size, begin = self.source, len(self.source), 0
        look = 0
        while True:
            k = source.find("<", look)
            if k < 0:
                break
            mark = source[k + 1 : k + 2]
            if source.startswith("<!--", k):
                end = self.find("-->", k + 4)
                yield source[begin:k], None, "", "", False
                begin = look = end + 3 if end >= 0 else size
                continue
            slash = mark == "/"
            m = NAME.match(source, k + 1 + slash) if k < self.last else None
            if m is None:
                if mark and mark in "!?/" and (slash or k < self.last):  # a declaration, or what browsers take for a comment
                    end = source.find(">", k) if k < self.last else -1
                    if end >= 0:
                        yield source[begin:k], None, "", "", False
                        begin = look = end + 1
                        continue
                if k > self.last and mark and (mark in "!?/" or mark.isalpha()) and self.find("<", k + 1) < 0:
                    yield source[begin:k], None, "", "", False  # cut off by the end of the page
                    begin = size
                    break
                look = k + 1
                continue
            end = self.tag_end(m.end())
            if end < 0:
                look = k + 1
                if self.last < look:
                    continue
                end = source.find(">", m.end())
                if end < 0:
                    continue
            attributes = source[m.end() : end]
            text, begin = source[begin:k], end + 1
            self.at = begin
            yield text, "/" if slash else "", m[0].lower(), attributes, attributes.endswith("/")
            begin = look = self.at
        if begin < size:
            yield source[begin:], None, "", "", False


class Page:
    """Nodes in page order (parents first), their features, and the text of the leaves."""

    __slots__ = ("parent", "kind", "rows", "text", "leaf", "depth")

    def __init__(self, source: str):
        self.parent, self.kind, self.text, self.leaf, self.depth = [], [], [], [], []
        hints, links, words = [], [], []
        stack: list[tuple[str, int]] = []  # tag, node (or that of the nearest block)
        where: dict[str, list[int]] = {}  # the places of each open tag in the stack
        held: list[str] = []
        linked = 0

        def node(kind, found):
            parent = stack[-1][1] if stack else -1
            self.parent.append(parent)
            self.kind.append(kind)
            self.depth.append(self.depth[parent] + 1 if parent >= 0 else 0)
            hints.append(found)
            self.text.append("")
            links.append(0)
            words.append(0)
            return len(self.parent) - 1

        def flush():
            nonlocal linked
            if held:
                text = " ".join(html.unescape("".join(held)).split())
                held.clear()
                if text:
                    i = node(LEAF, ())
                    self.text[i] = text
                    self.leaf.append(i)
                    words[i] = text.count(" ") + 1
                    links[i] = min(words[i], linked)
            linked = 0

        def opened(tag, at):
            where.setdefault(tag, []).append(len(stack))
            stack.append((tag, at))

        def closed(k):
            while len(stack) > k:
                where[stack.pop()[0]].pop()

        def top(tags):
            return max((where[t][-1] for t in tags if where.get(t)), default=0)

        opened("html", node(KIND["html"], ()))
        scanner = Scanner(source)
        for here, end, tag, attributes, itself in scanner:
            if here:
                held.append(here)
                if where.get("a"):
                    linked += len(here.split())
            if end is None:
                continue
            if end:
                k = top((tag,))
                if k:
                    if any(t in BLOCK for t, _ in stack[k:]):
                        flush()
                    closed(k)
                elif tag in BLOCK:
                    flush()
                continue
            if tag in RAW and not itself:
                stop = scanner.raw_end(tag)
                if stop is not None:
                    scanner.at = stop
                elif tag in NEVER_ENDS:
                    scanner.at = len(source)
                held.append(" ")
                continue
            if tag in VOID:
                if tag == "hr":
                    flush()
                else:
                    held.append(" " if tag == "br" else "")
                continue
            if tag in ("html", "body"):
                flush()
                continue
            if tag not in BLOCK:
                if not (itself and (where.get("svg") or where.get("math"))):
                    opened(tag, stack[-1][1])
                continue
            flush()
            if tag in CLOSES_P:
                k = top(("p", "button", "td", "th", "table"))
                if k and stack[k][0] == "p":
                    closed(k)
            if tag in SELF:
                k = top(SELF[tag])
                if k > top(STOPS[tag]):
                    closed(k)
            if self.depth[stack[-1][1]] >= DEEPEST:
                opened(tag, stack[-1][1])
                continue
            names = " ".join(x for g in NAMES.findall(attributes) for x in g if x) if attributes else ""
            found = tuple(i for i, h in enumerate(HINT) if h.search(names)) if names else ()
            opened(tag, node(KIND.get(tag, OTHER), found))
        flush()
        self._features(hints, links, words)

    def _features(self, hints, links, words):
        n = len(self.parent)
        x = np.zeros((n, N_UNARY), np.float32)
        kind = np.array(self.kind)
        x[np.arange(n), kind] = 1
        h0 = OTHER + 1
        above = [0] * n  # the hints of all elements around a node, as bits
        for i in range(n):
            p = self.parent[i]
            if p >= 0:
                above[i] = above[p]
            for h in hints[i]:
                x[i, h0 + h] = 1
                above[i] |= 1 << h
            if self.kind[i] == LEAF:
                for h in hints[p]:
                    x[i, h0 + len(HINTS) + h] = 1
                if above[i]:
                    for h in range(len(HINTS)):
                        x[i, h0 + 2 * len(HINTS) + h] = above[i] >> h & 1
        total, link = np.array(words, np.float64), np.array(links, np.float64)
        for i in range(n - 1, 0, -1):
            total[self.parent[i]] += total[i]
            link[self.parent[i]] += link[i]
        c = h0 + 3 * len(HINTS)
        leaf = kind == LEAF
        x[:, c] = np.log1p(total) / 4 * ~leaf
        x[:, c + 1] = np.log1p(total) / 4 * leaf
        share = link / np.maximum(total, 1)
        x[:, c + 2] = share * ~leaf
        x[:, c + 3] = share * leaf
        x[:, c + 4] = (total < 4) & leaf
        x[:, c + 5] = (total > 25) & leaf
        for i in self.leaf:
            t = self.text[i]
            x[i, c + 6] = t[-1] in ".!?:;\"”»…"
            x[i, c + 7] = "©" in t
            x[i, c + 8] = self.kind[self.parent[i]] in (2, 3, 4)
            x[i, c + 9] = self.kind[self.parent[i]] in (7, 8, 9, 10, 11)
        x[:, c + 10] = (total[0] > 0) * total / max(1.0, total[0])
        x[:, c + 11] = 1
        self.rows = x
        self.parent, self.depth = np.array(self.parent), np.array(self.depth)
        self.kind = kind


def forest(pages: list[Page]):
    """The nodes of several pages as one forest."""
    base = np.cumsum([0, *(len(p.parent) for p in pages)])
    parent = np.concatenate([np.where(p.parent >= 0, p.parent + b, -1) for p, b in zip(pages, base, strict=False)])
    return np.concatenate([p.rows for p in pages]), parent, np.concatenate([p.kind for p in pages]), np.concatenate([p.depth for p in pages]), base


def marginals(unary: np.ndarray, pair: np.ndarray, parent: np.ndarray, depth: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """Sum-product on a forest: unary (n, 2) and pair (n, 2, 2; parent's state, own state) log-potentials to node marginals (n, 2), edge
    marginals (n, 2, 2) and the log-partition."""
    n = len(parent)
    up = unary.astype(np.float64).copy()  # unary and messages from below
    message = np.zeros((n, 2))
    order = np.argsort(depth, kind="stable")
    levels = np.split(order, np.flatnonzero(np.diff(depth[order])) + 1)
    for at in reversed(levels):
        at = at[parent[at] >= 0]
        if len(at):
            message[at] = np.logaddexp.reduce(pair[at] + up[at][:, None, :], axis=2)
            np.add.at(up, parent[at], message[at])
    roots = parent < 0
    z = np.logaddexp.reduce(up[roots], axis=1).sum()
    down = np.zeros((n, 2))
    edge = np.zeros((n, 2, 2))
    for at in levels:
        at = at[parent[at] >= 0]
        if len(at):
            p = parent[at]
            rest = up[p] + down[p] - message[at]
            joint = rest[:, :, None] + pair[at] + up[at][:, None, :]
            edge[at] = np.exp(joint - np.logaddexp.reduce(joint.reshape(-1, 4), axis=1)[:, None, None])
            down[at] = np.logaddexp.reduce(rest[:, :, None] + pair[at], axis=1)
    node = up + down
    return np.exp(node - np.logaddexp.reduce(node, axis=1)[:, None]), edge, z


def potentials(model: dict, x: np.ndarray, kind: np.ndarray):
    unary = np.zeros((len(x), 2))
    unary[:, 1] = x @ model["w"]
    return unary, model["p"][kind]


def fit(pages: list[tuple[Page, np.ndarray]], steps: int = 120, rate: float = 0.15, ridge: float = 2e-3) -> dict:
    """Maximum likelihood of the labels of all nodes, by gradients that belief propagation gives exactly."""
    x, parent, kind, depth, _ = forest([p for p, _ in pages])
    y = np.concatenate([l for _, l in pages]).astype(int)
    model = {"w": np.zeros(N_UNARY), "p": np.zeros((OTHER + 1, 2, 2))}
    child = parent >= 0
    seen_edge = np.zeros((OTHER + 1, 2, 2))
    np.add.at(seen_edge, (kind[child], y[parent[child]], y[child]), 1)
    m = {k: np.zeros_like(v) for k, v in model.items()}
    v = {k: np.zeros_like(a) for k, a in model.items()}
    n = len(y)
    for t in range(1, steps + 1):
        node, edge, _ = marginals(*potentials(model, x, kind), parent, depth)
        grad = {"w": x.T @ (y - node[:, 1]) / n * 20, "p": np.zeros_like(model["p"])}
        np.add.at(grad["p"], kind[child], -edge[child])
        grad["p"] = (grad["p"] + seen_edge) / n * 20
        for k in model:
            g = grad[k] - ridge * model[k]
            m[k] = 0.9 * m[k] + 0.1 * g
            v[k] = 0.99 * v[k] + 0.01 * g * g
            model[k] = model[k] + rate * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.99**t)) + 1e-6)
    return model


def labelled_pages(n: int = 400, seed: int = 11) -> list[tuple[str, set[str]]]:
    """Pages written by rule, and the block texts of each that are content."""
    r = random.Random(seed)
    syllable = "an be co de en fi ge ho in ja ke lo ma ne on pa que ri so ti un ver wa xi yo zu é ß ñ ing tion ment".split()

    stop = ["."]
    odd = [""]  # some pages have marks after every word

    def word():
        return "".join(r.choice(syllable) for _ in range(r.randint(1, 4))) + r.choice(odd)

    def phrase(a, b):
        return " ".join(word() for _ in range(r.randint(a, b))).capitalize()

    def prose(a, b):
        return " ".join(phrase(1, 18) + r.choice(stop) for _ in range(r.randint(a, b)))

    def links(k, tag="li"):
        inner = "".join(f"<{tag}><a href='/{word()}'>{phrase(1, 3)}</a></{tag}>" for _ in range(k))
        return f"<ul>{inner}</ul>" if tag == "li" else inner

    out = []
    for _ in range(n):
        good: set[str] = set()
        stop[:] = r.choice([[".", ".", ".", "!", "?"]] * 5 + [["", ""]])
        odd[:] = r.choice([[""]] * 6 + [[" |"], ["%%%", "***", "###", "$$$"], ["!!"]])

        def keep(text):
            good.add(" ".join(text.split()))
            return text

        def named(tag, names, inner, plain=0.15):
            attr = "" if r.random() < plain else f' {r.choice(["class", "class", "id"])}="{r.choice(names)}{r.choice(["", "", " wide", "-1"])}"'
            return f"<{tag}{attr}>{inner}</{tag}>"

        def advert():
            return named(r.choice(["div", "div", "aside"]), ["ad", "ads", "advert", "ad-slot", "sponsored", "promo"], r.choice([prose(1, 2), f"<p>{prose(1, 2)}</p>", f"<a href='/x'>{phrase(2, 8)}</a>"]), 0)

        def body():
            parts = []
            title = phrase(2, 12) + r.choice(["", "."])
            head = f"<h1>{keep(title)}</h1>"
            parts.append(f"<header>{head}</header>" if r.random() < 0.2 else head)
            if r.random() < 0.3:
                parts.append(f"<p><b>{title}<br>")
            if r.random() < 0.15:  # an article of short lines, some of them again and again
                lines = [r.choice([phrase(1, 3), phrase(1, 3) + ".", phrase(4, 16), prose(1, 1)]) for _ in range(r.randint(1, 4))]
                tag = r.choice(["p", "p", "p", "li", "div"])
                parts += [f"<{tag}>{keep(r.choice(lines))}</{tag}>" for _ in range(r.randint(4, 24))]
            for _ in range(r.choice([0, 1, 2, 3, 5, 8, 12])):
                u = r.random()
                if u < 0.72:
                    p = prose(1, r.choice([1, 1, 3, 6]))
                    if r.random() < 0.15:
                        p = p.replace(" ", f" <a href='/k'>{word()}</a> ", 1)
                    keep(re.sub("<[^>]*>", "", p))
                    parts.append(f"<p>{p}" + ("</p>" if r.random() < 0.9 else ""))
                elif u < 0.8:
                    parts.append(f"<h{r.randint(2, 3)}>{keep(phrase(1, 6))}</h2>" if r.random() < 0.2 else f"<h2>{keep(phrase(1, 6))}</h2>")
                elif u < 0.86:
                    parts.append("<ul>" + "".join(f"<li>{keep(phrase(2, 12))}</li>" for _ in range(r.randint(2, 5))) + "</ul>")
                elif u < 0.9:
                    parts.append(f"<blockquote>{keep(prose(1, 2))}</blockquote>")
                elif u < 0.93:
                    parts.append("<table><tr>" + "".join(f"<td>{keep(phrase(1, 4))}</td>" for _ in range(3)) + "</tr></table>")
                elif u < 0.95:
                    parts.append(f"<div>{keep(prose(1, 3))}</div>")
                elif u < 0.98:
                    parts.append(advert())
                else:
                    parts.append(named("div", ["share", "social-share", "related", "newsletter-box"], links(3)))
            return "".join(parts)

        before = [named("nav", ["nav", "menu", "main-menu"], links(r.randint(3, 8)), 0.6)] if r.random() < 0.8 else []
        if r.random() < 0.4:
            before.append(named("header", ["header", "site-header", "masthead"], f"<div>{phrase(1, 4)}</div>" + (links(4) if r.random() < 0.5 else f"<p>{phrase(2, 7)}</p>"), 0.5))
        if r.random() < 0.2:
            before.append(named("div", ["header", "top-bar", "nav", "menu", "breadcrumbs"], r.choice([links(4), links(4, "span"), phrase(1, 6)]), 0))
        if r.random() < 0.5:
            before.append(advert())
        if r.random() < 0.35:
            before.append(named("div", ["cookie-notice", "cookie-banner", "notice", "consent", "alert"], f"<p>{prose(1, 3)}</p><button>{phrase(1, 2)}</button>" if r.random() < 0.6 else prose(1, 2), 0))
        inner = body()
        u = r.random()
        mid = f"<article>{inner}</article>" if u < 0.5 else named("main", ["content"], inner, 0.7) if u < 0.65 else named("div", ["content", "article-body", "post", "entry-content", "main", "story"], inner, 0)
        after = []
        if r.random() < 0.4:
            after.append(named(r.choice(["aside", "aside", "div"]), ["sidebar", "side", "related", "widget"], r.choice([links(5), f"<h3>{phrase(1, 3)}</h3>" + links(4), f"<h3>{phrase(1, 3)}</h3><p>{prose(1, 3)}</p>", prose(1, 2)]), 0.0))
        if r.random() < 0.35:
            after.append(named(r.choice(["section", "div", "ol"]), ["comments", "comment-list", "discussion", "replies"], r.choice(["", f"<h{r.randint(2, 4)}>{phrase(1, 3)}</h2>"]) + "".join(r.choice([f"<div class='comment'><b>{word()}</b><p>{prose(1, 4)}</p></div>", f"<p>{prose(1, 3)}</p>", f"<li class='comment'>{prose(1, 3)}</li>"]) for _ in range(r.randint(1, 5))), 0))
        if r.random() < 0.3:
            after.append(f"<form action='/s'><label>{phrase(1, 3)}</label><input name='q'>" + (f"<p>{prose(1, 1)}</p>" if r.random() < 0.4 else "") + f"<textarea>{phrase(0, 4)}</textarea><button>{phrase(1, 2)}</button></form>")
        if r.random() < 0.3:
            mid = mid.replace("</article>", "".join(after) + "</article>", 1) if r.random() < 0.4 else f"<div>{mid}{''.join(after)}</div>"
            after = []
        foot = [named("footer", ["footer", "site-footer"], r.choice([f"&copy; {word()}.com &middot; {prose(1, 3)}", links(4) + f"<p>&copy; {phrase(1, 4)}</p>", f"<p>{prose(1, 2)}</p>"]), 0.7)] if r.random() < 0.85 else [named("div", ["footer", "copyright"], f"&copy; {phrase(2, 6)}", 0)]
        r.shuffle(before)
        out.append((f"<!DOCTYPE html><html><head><title>{phrase(2, 5)}</title><script>track(1);</script></head><body>" + "".join(before) + mid + "".join(after + foot) + ("</body></html>" if r.random() < 0.9 else ""), good))
    return out


def node_labels(page: Page, good: set[str]) -> np.ndarray:
    """A leaf is content if its text is; an element if it holds more content than other text."""
    y = np.zeros(len(page.parent))
    for i in page.leaf:
        w = len(page.text[i])
        y[i] = w if page.text[i] in good else -w
    leaf = y.copy()
    for i in range(len(y) - 1, 0, -1):
        y[page.parent[i]] += y[i]
    y[page.leaf] = leaf[page.leaf]
    return (y > 0).astype(int)


_model: list[dict] = []


def model() -> dict:
    if not _model:
        _model.append(fit([(p, node_labels(p, g)) for p, g in ((Page(s), g) for s, g in labelled_pages())]))
    return _model[0]


def extract(sources: list[str | None], trained: dict) -> list[str]:
    """The main text of each page."""
    pages = [Page(s or "") for s in sources]
    if not pages:
        return []
    x, parent, kind, depth, base = forest(pages)
    node, _, _ = marginals(*potentials(trained, x, kind), parent, depth)
    return ["\n\n".join(p.text[i] for i in p.leaf if node[b + i, 1] >= 0.5) for p, b in zip(pages, base, strict=False)]


def main_text(spark: SparkSession, pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    ship(spark)
    held = spark.sparkContext.broadcast(model())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 100):
                p = b.slice(lo, 100)
                text = extract(p.column(2).to_pylist(), held.value)
                yield pa.record_batch([p.column(0), p.column(1), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return pages.selectExpr("cast(page_id as long) as page_id", "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")
