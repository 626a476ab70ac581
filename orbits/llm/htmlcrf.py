"""Main text of web pages by a linear-chain conditional random field over leaf blocks.

A page is cut into leaf blocks: runs of text between block-level tags, each with
the chain of elements above it. A block has indicator features of its tag, its
ancestors' tags and class words, and its text; the field gives every sequence of
keep and drop labels a score from those and from neighbouring labels. It is
trained by conditional likelihood on pages that this module writes itself, whose
blocks carry their labels, and decoded by Viterbi's algorithm.
"""

from __future__ import annotations

import functools
import html
import random
import re
import sys
from collections import Counter

import numpy as np
import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

cloudpickle.register_pickle_by_value(sys.modules[__name__])

TRAINING_PAGES = 1_200

# Elements that end a run of text, and elements whose content is no text of the page.
BLOCK = frozenset(
    "address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html label legend li main menu nav ol optgroup option p pre search section select summary table tbody td tfoot th thead title tr ul".split()
)
RAW = frozenset("script style template noscript iframe svg math object canvas textarea noembed noframes xmp plaintext audio video map".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Words of class and id values that a feature is kept for; others are ignored.
HINTS = (
    "ad ads advert advertisement sponsor sponsored promo banner nav menu navbar breadcrumb breadcrumbs footer foot header head masthead top sidebar side aside rail widget cookie cookies consent gdpr notice alert popup modal overlay newsletter subscribe signup login search form comment comments respond reply discussion disqus share social related recommended more tags meta author byline date pagination pager copyright legal toolbar skip hidden content article post entry main story body text page blog news maincontent paragraph prose lead".split()
)
_HINTS = frozenset(HINTS)
_SHELL = frozenset("content article post entry main story prose".split())
_SHUT = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
_FENCE = {"li": {"ul", "ol", "menu", "dir"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table"}, "th": {"table"}, "option": {"select"}}
_CLOSES_P = BLOCK - {"button", "label", "option", "optgroup", "select", "html", "head", "body", "title", "td", "th", "tr", "caption"}
_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*+(?:>|\Z)|</?([a-zA-Z][^\s/>]*+)((?:[^>"']++|"[^"]*+"|'[^']*+')*+)>|</?([a-zA-Z][^\s/>]*+)([^>]*+)(?:>|\Z)|[^<]++|<""", re.S)
_ATTR = re.compile(r"""(?:^|[\s"'/])(class|id|role|style|hidden|aria-hidden)(?=[\s=/>]|$)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s>]+))?""", re.I)
_END = {name: re.compile(rf"</{name}(?=[\s/>])[^>]*>", re.I) for name in RAW}
#: What marks the elements of the article in pages written for training.
KEPT = 'data-keep="1"'
_SPLIT = re.compile(r"[^a-zA-Z]+|(?<=[a-z])(?=[A-Z])")


class Node:
    """An open element: its name, class words and attributes, and the features of the chain that it ends. Features of
    chains come from fixed lists, so that a chain of any depth has a bounded number of them."""

    __slots__ = ("name", "hints", "attrs", "above", "inside")

    def __init__(self, name: str, hints: tuple[str, ...], attrs: str, parent: Node | None):
        self.name, self.hints, self.attrs = name, hints, attrs
        held = parent.above if parent else frozenset()
        own = {f"in={name}", *(f"cls={h}" for h in hints)}
        if parent and parent.inside:
            own |= {f"deep={name}", *(f"deepcls={h}" for h in hints)}
        self.above = held if own <= held else held | own
        self.inside = bool(parent and parent.inside) or name in ("article", "main") or not _SHELL.isdisjoint(hints)


class Block:
    """A leaf block: its text, the characters of it inside links, and the innermost element around it, if any."""

    __slots__ = ("text", "linked", "node")

    def __init__(self, text: str, linked: int, node: Node | None):
        self.text, self.linked, self.node = text, linked, node

    @property
    def tag(self) -> str:
        return self.node.name if self.node else ""


def _hints(attrs: str) -> tuple[str, ...]:
    found = []
    for key, value in _ATTR.findall(attrs):
        value, key = value.strip("\"'"), key.lower()
        if key == "hidden" or key == "aria-hidden" and value.lower() == "true" or key == "style" and "display:none" in value.replace(" ", "").lower():
            found.append("hidden")
        elif key in ("class", "id", "role"):
            found += [w for w in map(str.lower, _SPLIT.split(value)) if w in _HINTS]
    return tuple(sorted(set(found)))


def blocks(page: str | None) -> list[Block]:
    """The leaf blocks of a page in order, in one pass over it."""
    page, out, stack, parts, linked, links, at = page or "", [], [], [], 0, 0, 0
    open_ones: Counter = Counter()

    def flush() -> None:
        nonlocal parts, linked
        if parts:
            text = " ".join(html.unescape("".join(parts)).split())
            if text:
                out.append(Block(text, linked, stack[-1] if stack else None))
        parts, linked = [], 0

    def cut(keep: int) -> None:
        while len(stack) > keep:
            open_ones[stack.pop().name] -= 1

    n = len(page)
    while at < n:
        m = _TOKEN.match(page, at)
        at = m.end()
        piece = m[0]
        name = m[1] or m[3]
        if not name:
            if piece[0] != "<" or len(piece) == 1:
                parts.append(piece)
                if links:
                    linked += len(piece)
            continue
        name, attrs, closing = name.lower(), (m[2] if m[1] else m[4]) or "", piece[1] == "/"
        if name in RAW and not closing:
            if not attrs.endswith("/") or name not in ("svg", "math"):
                end = _END[name].search(page, at)
                at = end.end() if end else n
            continue
        if name == "a":
            links = 0 if closing else 1
            continue
        if name == "br":
            parts.append(" ")
            continue
        if name not in BLOCK:
            continue
        flush()
        links = 0
        if closing:
            if open_ones[name]:
                while stack[-1].name != name:
                    cut(len(stack) - 1)
                cut(len(stack) - 1)
        else:
            shut = _SHUT.get(name, frozenset()) | ({"p"} if name in _CLOSES_P else frozenset())
            fence, k = _FENCE.get(name, frozenset()), len(stack) - 1
            while k >= 0 and any(open_ones[x] for x in shut):
                above = stack[k].name
                if above in fence or name == "p" and above != "p":
                    break
                if above in shut:
                    cut(k)
                    if name not in ("tr", "td", "th"):
                        break
                elif name not in _SHUT:
                    break
                k -= 1
            if name not in VOID:
                stack.append(Node(name, _hints(attrs) if attrs else (), attrs, stack[-1] if stack else None))
                open_ones[name] += 1
    flush()
    return out


def _step(value: float, marks: tuple) -> int:
    return sum(value >= x for x in marks)


def path_features(node: Node | None) -> list[str]:
    """Features of the chain of elements above a block."""
    if node is None:
        return ["tag=", "outside"]
    return sorted({f"tag={node.name}", *node.above, *(f"own={h}" for h in node.hints), *(() if node.inside else ("outside",))})


def text_features(b: Block) -> list[str]:
    """Features of a block's own text."""
    n = len(b.text)
    density = _step(min(1.0, b.linked / n), (0.01, 0.3, 0.7))
    length = _step(n, (15, 30, 60, 120, 250, 600))
    end = b.text[-1]
    out = [f"len={length}", f"link={density}", "stop" if end in ".!?:;…\"”)" else "nostop", f"len={length},link={density}"]
    if "©" in b.text or "copyright" in b.text[:200].lower():
        out.append("rights")
    if "|" in b.text or "·" in b.text or "»" in b.text:
        out.append("bars")
    return out


def _places(page: list[Block]) -> list[tuple[str, str]]:
    """Features of where a block stands: before or after the first heading, and as a paragraph or not."""
    head = next((k for k, b in enumerate(page) if b.tag == "h1"), None)
    found = ("nohead" if head is None else "before" if k < head else "after" for k in range(len(page)))
    return [(x, f"{x},{'p' if b.tag == 'p' else 'x'}") for x, b in zip(found, page, strict=True)]


def page_features(page: list[Block]) -> list[list[str]]:
    known: dict[int, list[str]] = {}
    for b in page:
        if id(b.node) not in known:
            known[id(b.node)] = path_features(b.node)
    return [[*known[id(b.node)], *text_features(b), *place] for b, place in zip(page, _places(page), strict=True)]


class Field:
    """Weights in favour of keeping a block, and scores of neighbouring labels (drop 0, keep 1)."""

    def __init__(self, weight: dict[str, float], pair: list[list[float]], start: list[float]):
        self.weight, self.pair, self.start = weight, pair, start

    def decode(self, page: list[Block]) -> list[bool]:
        """The likeliest labels, by Viterbi's algorithm."""
        get, known, back = self.weight.get, {}, []
        (dd, dk), (kd, kk) = self.pair
        d, k = 0.0, 0.0
        for at, (b, place) in enumerate(zip(page, _places(page), strict=True)):
            if id(b.node) not in known:
                known[id(b.node)] = sum(get(f, 0.0) for f in path_features(b.node))
            u = known[id(b.node)] + sum(get(f, 0.0) for f in (*text_features(b), *place))
            if at == 0:
                d, k = self.start[0], self.start[1] + u
                continue
            from_d, from_k = d + dk > k + kk, d + dd >= k + kd
            back.append((from_k, from_d))
            d, k = (d + dd if from_k else k + kd), (d + dk if from_d else k + kk) + u
        label, out = k > d, []
        for drop_from_drop, keep_from_drop in reversed(back):
            out.append(label)
            label = not (keep_from_drop if label else drop_from_drop)
        out.append(label)
        return out[::-1] if page else []

    def extract(self, page: str | None) -> str:
        found = blocks(page)
        return "\n".join(b.text for b, keep in zip(found, self.decode(found), strict=True) if keep)


def train(pages: list[tuple[list[list[str]], list[bool]]], rounds: int = 300, decay: float = 1e-4) -> Field:
    """Fits a field to pages of (features of each block, labels) by the gradient of the conditional likelihood; the
    sums over label sequences run forward and backward for all pages at once."""
    names = sorted({f for page, _ in pages for block in page for f in block})
    where, long, many = {f: k for k, f in enumerate(names)}, max(len(p) for p, _ in pages), len(pages)
    y, live = np.zeros((many, long), int), np.zeros((many, long), bool)
    for p, (page, labels) in enumerate(pages):
        y[p, : len(page)], live[p, : len(page)] = labels, True
    total = int(live.sum())
    kinds: dict[tuple[int, ...], int] = {}  # many blocks have the same features: sums run over distinct rows
    kind = np.array([kinds.setdefault(tuple(sorted(where[f] for f in block)), len(kinds)) for page, _ in pages for block in page])
    flat = np.zeros((len(kinds), len(names)), np.float32)
    for row, found in zip(flat, kinds, strict=True):
        row[list(found)] = 1
    w, pair, start = np.zeros(len(names)), np.zeros((2, 2)), np.zeros(2)
    seen_pair, seen_start = np.zeros((2, 2)), np.bincount(y[:, 0], minlength=2)
    both = live[:, 1:]
    np.add.at(seen_pair, (y[:, :-1][both], y[:, 1:][both]), 1)
    moments = [[np.zeros_like(v), np.zeros_like(v)] for v in (w, pair, start)]
    on, met = np.ascontiguousarray(live.T), np.ascontiguousarray(both.T)[:, :, None]
    ahead, behind, onward, scale = np.empty((long, many, 2)), np.empty((long, many, 2)), np.empty((long, many, 2)), np.empty((long, many, 1))
    for r in range(1, rounds + 1):
        u = np.zeros((many, long))
        u[live] = (flat @ w.astype(np.float32))[kind]
        emit = np.exp(np.stack([np.minimum(0, -u.T), np.minimum(0, u.T)], axis=-1))  # relative to the likelier label
        step, first = np.exp(pair - pair.max()), np.exp(start - start.max()) * emit[0]
        scale[0] = first.sum(axis=1, keepdims=True)
        ahead[0] = first / scale[0]
        for t in range(1, long):
            new = (ahead[t - 1] @ step) * emit[t]
            scale[t] = np.where(on[t, :, None], new.sum(axis=1, keepdims=True), 1)
            ahead[t] = np.where(on[t, :, None], new / scale[t], ahead[t - 1])
        behind[-1] = 1
        for t in range(long - 2, -1, -1):
            onward[t + 1] = emit[t + 1] * behind[t + 1] / scale[t + 1]
            behind[t] = np.where(on[t + 1, :, None], onward[t + 1] @ step.T, 1)
        keep = (ahead[:, :, 1] * behind[:, :, 1]).T * live
        slope_w = np.bincount(kind, (y - keep)[live], len(kinds)).astype(np.float32) @ flat / total - decay * w
        slope_pair = (seen_pair - step * np.einsum("tpa,tpb->ab", ahead[:-1] * met, onward[1:])) / total - decay * pair
        slope_start = (seen_start - (ahead[0] * behind[0]).sum(axis=0)) / total - decay * start
        for v, g, m in zip((w, pair, start), (slope_w, slope_pair, slope_start), moments, strict=True):
            m[0][...] = 0.9 * m[0] + 0.1 * g
            m[1][...] = 0.99 * m[1] + 0.01 * g**2
            v += 0.1 * (m[0] / (1 - 0.9**r)) / (np.sqrt(m[1] / (1 - 0.99**r)) + 1e-8)
    return Field({f: float(w[k]) for f, k in where.items()}, pair.tolist(), start.tolist())


class Writer:
    """Writes pages whose blocks carry their labels (data-keep on the elements of the article)."""

    def __init__(self, seed: int):
        self.r = random.Random(seed)

    def words(self, low: int, high: int) -> str:
        r = self.r
        return " ".join("".join(r.choices("aeioustnrlmdpcghbfkvéüñ", k=r.randint(1, 9))) for _ in range(r.randint(low, high)))

    def sentence(self, low: int = 4, high: int = 25) -> str:
        return self.words(low, high).capitalize() + self.r.choice("....!?")

    def odd(self) -> str:
        """Text that is none of the usual prose: lists between bars, shouting, marks after words."""
        r, found = self.r, self.words(3, 40)
        return r.choice([found.replace(" ", " | "), found.upper().replace(" ", "!! "), found.replace(" ", "%%% "), found, " ".join([found.split()[0]] * 20)])

    def prose(self, low: int = 1, high: int = 6) -> str:
        r, out = self.r, []
        if r.random() < 0.05:
            return self.odd()
        for _ in range(r.randint(low, high)):
            s = self.sentence()
            kind = r.random()
            s = f'<a href="/x">{s}</a>' if kind < 0.04 else f"<b>{s}</b>" if kind < 0.1 else f"{s}<br>" if kind < 0.14 else s
            out.append(s)
        return " ".join(out)

    def links(self, low: int = 3, high: int = 8) -> str:
        return "".join(f'<li><a href="/{self.r.random()}">{self.words(1, 4)}</a></li>' for _ in range(self.r.randint(low, high)))

    def menu(self) -> str:
        r, name = self.r, self.r.choice(["nav", "menu", "main-menu", "navbar", "top-nav", "breadcrumbs"])
        body = f"<ul>{self.links()}</ul>" if r.random() < 0.7 else " | ".join(f'<a href="#">{self.words(1, 3)}</a>' for _ in range(r.randint(2, 7)))
        return r.choice([f"<nav>{body}</nav>", f'<div class="{name}">{body}</div>', f'<nav class="{name}">{body}</nav>', f'<ul id="{name}">{self.links()}</ul>', f'<div role="navigation" class="{name}">{body}</div>'])

    def advert(self) -> str:
        r, name = self.r, self.r.choice(["ad", "ads", "advert", "ad-banner", "sponsored", "promo", "advertisement", "ad-slot ad-top"])
        body = r.choice([self.sentence(), f"<p>{self.prose(1, 3)}</p>", f'<a href="/buy">{self.words(2, 8)}</a>'])
        return r.choice([f'<div class="{name}">{body}</div>', f'<aside class="{name}">{body}</aside>', f'<div id="{name}"><div>{body}</div></div>', f'<section class="{name}">{body}</section>'])

    def notice(self) -> str:
        r, name = self.r, self.r.choice(["cookie", "cookie-notice", "consent", "gdpr-banner", "notice", "alert", "popup", "cookie-banner", "newsletter-popup"])
        body = f"<p>{self.prose(1, 4)}</p>" + r.choice(["", f"<button>{self.words(1, 2)}</button>"])
        return r.choice([f'<div class="{name}">{body}</div>', f'<div id="{name}" role="dialog">{self.prose(1, 3)} <button>{self.words(1, 2)}</button></div>', f'<section class="{name}">{body}</section>', f'<aside class="{name}">{body}</aside>', f'<dialog class="{name}">{body}</dialog>'])

    def top(self) -> str:
        r, body = self.r, self.r.choice([f"<h1>{self.words(1, 4)}</h1>", f"<div>{self.words(1, 4)}</div>", f"<p>{self.sentence(3, 10)}</p>", f'<a href="/">{self.words(1, 3)}</a><p>{self.words(2, 8)}</p>', ""])
        body += self.menu() if r.random() < 0.6 else ""
        return r.choice([f"<header>{body}</header>", f'<div id="header">{body}</div>', f'<header class="site-header">{body}</header>', f'<div class="masthead">{body}</div>', f'<div class="top-bar">{body}</div>'])

    def bottom(self) -> str:
        r = self.r
        body = r.choice(["", f"<ul>{self.links(2, 6)}</ul>", f"<p>{self.prose(1, 3)}</p>", f'<div><a href="#">{self.words(1, 2)}</a> <a href="#">{self.words(1, 2)}</a></div>'])
        body += r.choice([f"&copy; {self.words(1, 3)} &middot; {self.sentence()}", f"<p>Copyright {self.words(2, 6)}</p>", f"<small>&copy; 2020 {self.words(1, 4)}</small>", f"<p>{self.sentence()}</p>"])
        return r.choice([f"<footer>{body}</footer>", f'<div id="footer">{body}</div>', f'<footer class="site-footer">{body}</footer>', f'<div class="footer">{body}</div>'])

    def side(self) -> str:
        r = self.r
        body = r.choice(["<h3>", "<h2>", "<div>", "<p>"]) + self.words(1, 5) + r.choice([f"</h3><ul>{self.links()}</ul>", f"</h2><p>{self.prose(1, 3)}</p>", f"</div><p>{self.prose(1, 2)}</p><ul>{self.links()}</ul>"])
        name = r.choice(["sidebar", "side", "right-rail", "widget", "related", "recommended", "sidebar-widget", "share social"])
        return r.choice([f"<aside>{body}</aside>", f'<div class="{name}">{body}</div>', f'<aside class="{name}">{body}</aside>', f'<section class="{name}">{body}</section>', f'<div id="{name}">{body}</div>'])

    def form(self) -> str:
        r = self.r
        body = f"<label>{self.words(1, 3)}</label><input name=q>" + r.choice(["", f"<p>{self.prose(1, 2)}</p>", f"<select><option>{self.words(1, 2)}<option>{self.words(1, 2)}</select>"]) + f"<button>{self.words(1, 2)}</button>"
        return r.choice([f"<form>{body}</form>", f'<form class="search">{body}</form>', f'<div class="newsletter"><h3>{self.words(2, 5)}</h3><form>{body}</form></div>', f'<form id="login"><fieldset><legend>{self.words(1, 3)}</legend>{body}</fieldset></form>'])

    def comments(self) -> str:
        r = self.r
        each = [f'<div class="comment"><div class="author">{self.words(1, 2)}</div><p>{self.prose(1, 4)}</p></div>', f'<li class="comment"><p>{self.prose(1, 4)}</p><a href="#">{self.words(1, 1)}</a></li>', f"<article><header>{self.words(1, 3)}</header><p>{self.prose(1, 3)}</p></article>", f"<p>{self.prose(1, 3)}</p>"]
        body = r.choice(["", f"<h2>{self.words(1, 4)}</h2>", f"<h3>{r.randint(1, 99)} {self.words(1, 2)}</h3>"]) + "".join(r.choices(each, k=r.randint(1, 5)))
        return r.choice([f'<div class="comments">{body}</div>', f'<section id="comments">{body}</section>', f'<section class="comments">{body}</section>', f'<div id="disqus">{body}</div>', f'<div id="respond" class="discussion">{body}</div>', f'<ol class="comment-list">{body}</ol>'])

    def article(self, open_tags: bool) -> str:
        r, k = self.r, ' data-keep="1"'
        end = lambda tag: "" if open_tags and tag in ("p", "li") and r.random() < 0.7 else f"</{tag}>"
        out = []
        if r.random() < 0.85:
            head = f"<h1{k}>{self.words(2, 12) if r.random() < 0.8 else self.odd()}</h1>"
            if r.random() < 0.15:
                head = f"<header>{head}</header>"
            out.append(head)
        for _ in range(r.choice([1, 2, 3, 5, 8, 12, 20])):
            kind = r.random()
            if kind < 0.68:
                out.append(f"<p{k}>{self.prose(1, r.choice([1, 2, 6, 12]))}{end('p')}")
            elif kind < 0.72:  # a list of links is part of the article, too, where nothing calls it a menu
                tag = r.choice(["ul", "ol"])
                out.append(f"<{tag}>" + "".join(f'<li{k}><a href="/{r.random()}">{self.words(1, 5)}</a></li>' for _ in range(r.randint(2, 5))) + f"</{tag}>")
            elif kind < 0.8:
                out.append(f"<h{(n := r.randint(2, 4))}{k}>{self.words(1, 8)}</h{n}>")
            elif kind < 0.86:
                tag = r.choice(["ul", "ol"])
                out.append(f"<{tag}>" + "".join(f"<li{k}>{self.prose(1, 2) if r.random() < 0.6 else self.words(1, 6)}{end('li')}" for _ in range(r.randint(2, 5))) + f"</{tag}>")
            elif kind < 0.9:
                out.append(f"<blockquote{k}>{self.prose(1, 3)}</blockquote>" if r.random() < 0.5 else f"<blockquote><p{k}>{self.prose(1, 3)}</p></blockquote>")
            elif kind < 0.92:
                out.append(f"<pre{k}>{self.words(4, 30)}</pre>")
            elif kind < 0.94:
                out.append("<table>" + "".join("<tr>" + "".join(f"<td{k}>{self.words(1, 5)}</td>" for _ in range(3)) + "</tr>" for _ in range(r.randint(1, 4))) + "</table>")
            elif kind < 0.96:
                out.append(f"<figure><img src=x><figcaption{k}>{self.sentence()}</figcaption></figure>")
            else:
                out.append(f"<div{k}>{self.prose(1, 4)}</div>")
        for maker in (self.advert, self.side, self.form, self.menu):
            if r.random() < 0.2:
                out.insert(r.randint(1, len(out)), maker())
        return "".join(out)

    def bare(self) -> str:
        """Paragraphs without anything around them."""
        shell = self.r.choice(["{}", "<html><body>{}</body></html>", "<body>{}", "<div>{}</div>"])
        return shell.format("".join(f'<p data-keep="1">{self.prose()}</p>' for _ in range(self.r.randint(1, 4))))

    def page(self) -> str:
        r = self.r
        some = lambda chance, maker: maker() if r.random() < chance else ""
        body = self.article(r.random() < 0.3)
        if r.random() < 0.15:
            body += self.comments()
        shell = r.choice([
            "<article>{}</article>", "<article>{}</article>", "<article>{}</article>", "<main><article>{}</article></main>", '<div class="wrap"><article class="post">{}</article></div>',
            "<main>{}</main>", '<main id="content">{}</main>', '<div class="content">{}</div>', '<div id="main-content">{}</div>', '<div class="post-body">{}</div>', '<section class="story">{}</section>',
            '<div class="entry-content">{}</div>', '<div role="main" class="article">{}</div>', "<section><article>{}</article></section>", '<div class="x1"><div class="x2">{}</div></div>', "{}",
        ])
        before = [some(0.4, self.notice), some(0.5, self.top), some(0.6, self.menu), some(0.4, self.advert), some(0.1, self.form)]
        after = [some(0.35, self.comments), some(0.3, self.side), some(0.2, self.form), some(0.2, self.advert), some(0.15, self.notice)]
        if r.random() < 0.2:
            before.append(self.side())
        r.shuffle(after)
        if r.random() < 0.3:
            r.shuffle(before)
        title = f"<title>{self.words(2, 10)}</title>"
        return f"<!DOCTYPE html><html><head>{title}<style>p{{}}</style></head><body>{''.join(before)}{shell.format(body)}{''.join(after)}{some(0.85, self.bottom)}</body></html>"


def labelled_pages(count: int = TRAINING_PAGES, seed: int = 11) -> list[tuple[list[list[str]], list[bool]]]:
    """Features and labels of pages written for training."""
    writer, out = Writer(seed), []
    for k in range(count):
        found = blocks(writer.bare() if k % 24 == 5 else writer.page())
        if k % 48 == 11:  # no tags at all
            found = blocks(writer.prose(1, 8))
        if found:
            out.append((page_features(found), [b.node is None or KEPT in b.node.attrs for b in found]))
    writer = Writer(seed + 1)
    for k in range(count // 24):  # a few words are a page, too, where no tag says that they are anything else
        found = blocks(writer.words(1, 8) if k % 2 else writer.sentence(1, 8))
        out.append((page_features(found), [True] * len(found)))
    return out


@functools.lru_cache(maxsize=4)
def trained(count: int = TRAINING_PAGES) -> Field:
    """The field that pages are read with: trained once in a driver, the same in all."""
    return train(labelled_pages(count))


def main_texts(pages: DataFrame, field: Field | None = None) -> DataFrame:
    """One row per page: page_id, url, text, n_chars (code points).

    A null or empty page has an empty text; a page of prose without tags is its own text. Pages of any length and depth
    are read in one pass. Repeated rows and ids each keep a row. Extra columns are ignored; an empty table gives no
    rows."""
    field = field or trained()

    def extract(pages: pd.Series) -> pd.Series:
        return pd.Series([field.extract(p) for p in pages], dtype="object")

    text = F.pandas_udf(extract, "string")
    return pages.select("page_id", "url", text("html").alias("text")).withColumn("n_chars", F.char_length("text").cast("long"))
