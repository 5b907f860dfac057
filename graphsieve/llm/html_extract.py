"""Main text of web pages by gradient-boosted trees over DOM nodes.

A page is parsed into block nodes and the text runs between them (inline elements belong to their block).
Each node gets features: its tag, tokens of its class, id and role attributes, the same of its ancestors,
depth, text, link and tag density of its subtree, and statistics of its siblings.  Boosted trees give the
chance that a node holds main text.  Decoding is over the tree: the best labelling in which nothing below a
dropped node is kept, so ancestors and descendants never contradict each other.

The trees are trained here, on pages made by rule with known main text (``sample_page``); nothing of the
corpus is sampled.  Null, empty and text-free pages give an empty text; repeated rows are read each for itself;
tags may be unclosed or unknown; other columns are ignored.
"""

from __future__ import annotations

import html
import random
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from graphsieve.llm.util import arrow_map

#: HTML element names by role.
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav noscript ol p pre search section summary table tbody td tfoot th thead title tr ul ins".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
SILENT = frozenset("script style template noscript iframe object svg math canvas select button textarea option head title".split())
RAW = frozenset("script style textarea title iframe noscript template svg math".split())
CLOSES = {
    "li": ("li",), "dd": ("dd", "dt"), "dt": ("dd", "dt"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",),
    "thead": ("tr", "td", "th"), "tbody": ("thead", "tbody", "tr", "td", "th"), "tfoot": ("tbody", "tr", "td", "th"),
}
STOPS = {"li": ("ul", "ol", "menu"), "dd": ("dl",), "dt": ("dl",), "tr": ("table",), "td": ("table", "tr"), "th": ("table", "tr"), "thead": ("table",), "tbody": ("table",), "tfoot": ("table",), "option": ("select",)}
#: Attribute tokens that speak for or against main text.
TOKENS = {
    "advert": "ad ads adv advert advertisement advertising adslot adsbygoogle banner sponsor sponsored promo promotion promoted",
    "menu": "nav navbar navigation menu breadcrumb breadcrumbs toolbar topbar tabs pagination pager skip toc links",
    "side": "sidebar side aside widget widgets related recommended popular trending rail tags",
    "edge": "header masthead site footer foot copyright colophon legal bottom top",
    "notice": "cookie cookies consent notice alert gdpr popup modal overlay subscribe newsletter signup login paywall message",
    "talk": "comment comments commentlist disqus reply replies respond discussion reviews",
    "share": "share sharing social follow meta byline author search form",
    "main": "article content main post entry story body text page prose hentry articlebody postcontent entrycontent",
}
_TOKEN_OF = {t: i for i, words in enumerate(TOKENS.values()) for t in words.split()}
_TAGS = ("nav", "header", "footer", "aside", "article", "main", "section", "div", "p", "li", "ul", "form", "heading", "table", "figure", "quote", "body", "#text", "other")
_GROUP = {"ol": "ul", "menu": "nav", "h1": "heading", "h2": "heading", "h3": "heading", "h4": "heading", "h5": "heading", "h6": "heading", "td": "table", "th": "table", "tr": "table", "tbody": "table", "blockquote": "quote", "pre": "p", "figcaption": "figure", "fieldset": "form", "dl": "ul", "dd": "li", "dt": "li", "ins": "div", "html": "body"}
_TAG_NO = {t: i for i, t in enumerate(_TAGS)}

_PIECE = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^'\">])*)>", re.S)
_ATTR = re.compile(r"""(class|id|role|itemprop|hidden|style)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)
_WORDS = re.compile(r"[a-z]+", re.I)
_SPACE = re.compile(r"\s+")


class Node:
    __slots__ = ("tag", "parent", "depth", "tokens", "kids", "text", "links", "own_tags", "hidden", "order")

    def __init__(self, tag: str, parent: int, depth: int, tokens: int = 0, hidden: bool = False):
        self.tag, self.parent, self.depth, self.tokens, self.hidden = tag, parent, depth, tokens, hidden
        self.kids: list[int] = []
        self.text, self.links, self.own_tags = "", 0, 0


def _attributes(text: str) -> tuple[int, bool]:
    tokens, hidden = 0, False
    for m in _ATTR.finditer(text):
        name, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if name == "hidden" or (name == "style" and re.search(r"display\s*:\s*none", value, re.I)):
            hidden = True
        elif name != "style":
            parts = re.sub(r"([a-z])([A-Z])", r"\1 \2", value)
            for w in _WORDS.findall(parts):
                at = _TOKEN_OF.get(w.lower())
                if at is not None:
                    tokens |= 1 << at
    return tokens, hidden


def parse(page: str) -> list[Node]:
    """Block nodes and text runs (tag ``#text``) in page order, parents first; node 0 is the root."""
    nodes = [Node("html", -1, 0)]
    stack: list[tuple[str, int]] = [("html", 0)]  # open elements with their block node; inline ones share it
    buf: list[str] = []
    links, in_link = 0, 0
    silent = 0

    def flush():
        nonlocal links
        if buf:
            words = _SPACE.sub(" ", html.unescape("".join(buf))).strip()
            if words:
                at = stack[-1][1]
                run = Node("#text", at, nodes[at].depth + 1)
                run.text, run.links = words, min(links, len(words))
                nodes[at].kids.append(len(nodes))
                nodes.append(run)
            buf.clear()
        links = 0

    def close(to: int):
        nonlocal silent, in_link
        if any(t in BLOCKS for t, _ in stack[to:]):
            flush()
        for t, _ in stack[to:]:
            silent -= t in SILENT
            in_link -= t == "a"
        del stack[to:]

    at, n = 0, len(page)
    while at < n:
        m = _PIECE.search(page, at)
        piece = page[at : m.start()] if m else page[at:]
        if piece and not silent:
            buf.append(piece)
            if in_link:
                links += len(piece)
        if not m:
            break
        at = m.end()
        tag = (m[2] or "").lower()
        if not tag:
            continue
        if m[1]:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i][0] == tag:
                    close(i)
                    break
                if stack[i][0] in ("td", "th", "table", "body") and tag not in BLOCKS:
                    break
            if tag in ("br", "p") and not silent:
                buf.append(" ")
            continue
        if tag in VOID:
            if tag == "hr":
                flush()
            elif tag in ("br", "wbr", "img") and not silent and tag != "wbr":
                buf.append(" ")
            nodes[stack[-1][1]].own_tags += 1
            continue
        if tag in RAW:
            end = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(page, at)
            at = end.end() if end else n
            continue
        if tag == "html" or (tag == "body" and any(t == "body" for t, _ in stack)):
            continue
        if tag in BLOCKS:
            for i in range(len(stack) - 1, 0, -1):  # an open paragraph ends before a block
                if stack[i][0] == "p":
                    close(i)
                    break
                if stack[i][0] in BLOCKS:
                    break
            for i in range(len(stack) - 1, 0, -1):
                t = stack[i][0]
                if t in STOPS.get(tag, ()):
                    break
                if t in CLOSES.get(tag, ()):
                    close(i)
                    if tag not in ("tr", "thead", "tbody", "tfoot"):
                        break
            flush()
            parent = stack[-1][1]
            tokens, hidden = _attributes(m[3]) if m[3] else (0, False)
            nodes[parent].kids.append(len(nodes))
            node = Node(tag, parent, nodes[parent].depth + 1, tokens, hidden)
            stack.append((tag, len(nodes)))
            nodes.append(node)
        else:
            stack.append((tag, stack[-1][1]))
            nodes[stack[-1][1]].own_tags += 1
            in_link += tag == "a"
        silent += tag in SILENT
        if m[3].endswith("/") and tag not in BLOCKS:
            close(len(stack) - 1)
    close(1)
    flush()
    return nodes


N_TOKENS = len(TOKENS)
FEATURES = len(_TAGS) + 3 * N_TOKENS + 6 + 19


def features(nodes: list[Node]) -> np.ndarray:
    """One row for each node."""
    n = len(nodes)
    x = np.zeros((n, FEATURES), dtype=np.float32)
    chars, linked, tags, stops, paras, leaves = (np.zeros(n) for _ in range(6))
    for i in range(n - 1, -1, -1):
        d = nodes[i]
        if d.tag == "#text":
            chars[i] += len(d.text)
            linked[i] += d.links
            stops[i] += d.text.count(".") + d.text.count(",")
            leaves[i] += 1
        tags[i] += 1 + d.own_tags
        paras[i] += d.tag == "p"
        p = d.parent
        if p >= 0:
            chars[p] += chars[i]
            linked[p] += linked[i]
            tags[p] += tags[i]
            stops[p] += stops[i]
            paras[p] += paras[i]
            leaves[p] += leaves[i]
    page = max(1.0, chars[0])
    place = [0] * n  # among the siblings
    for d in nodes:
        for j, kid in enumerate(d.kids):
            place[kid] = j
    above = [0] * n  # attribute tokens of the ancestors
    above_tag = [0] * n
    nt, t0 = N_TOKENS, len(_TAGS)
    seen = 0.0
    for i, d in enumerate(nodes):
        p = d.parent
        group = _TAG_NO[_GROUP.get(d.tag, d.tag)] if _GROUP.get(d.tag, d.tag) in _TAG_NO else _TAG_NO["other"]
        if p >= 0:
            above[i] = above[p] | nodes[p].tokens
            q = _GROUP.get(nodes[p].tag, nodes[p].tag)
            above_tag[i] = above_tag[p] | ({"nav": 1, "header": 2, "footer": 2, "aside": 4, "article": 8, "main": 16, "form": 32}.get(q, 0))
        row = x[i]
        row[group] = 1
        for k in range(nt):
            row[t0 + k] = d.tokens >> k & 1
            row[t0 + nt + k] = above[i] >> k & 1
        kin = nodes[p].tokens if p >= 0 else 0
        for k in range(nt):
            row[t0 + 2 * nt + k] = kin >> k & 1
        at = t0 + 3 * nt
        for k in range(6):
            row[at + k] = above_tag[i] >> k & 1
        at += 6
        sib = nodes[p].kids if p >= 0 else [i]
        rest = max(1.0, chars[p]) if p >= 0 else page
        c = chars[i]
        row[at : at + 19] = (
            d.depth,
            np.log1p(c),
            c / page,
            linked[i] / max(1.0, c),
            tags[i] / max(1.0, c) * 100,
            stops[i] / max(1.0, c) * 100,
            np.log1p(paras[i]),
            c / max(1.0, leaves[i]),
            len(d.kids),
            len(sib),
            place[i] / len(sib),
            c / rest,
            (rest - c) / max(1, len(sib) - 1) if len(sib) > 1 else 0.0,
            linked[p] / rest if p >= 0 else 0.0,
            stops[p] / rest * 100 if p >= 0 else 0.0,
            np.log1p(paras[p]) if p >= 0 else 0.0,
            seen / page,
            np.log1p(page),
            float(d.hidden),
        )
        if d.tag == "#text":
            seen += len(d.text)
    return x


class Forest:
    """Boosted regression trees on logistic loss, grown by histograms of quantile bins."""

    def __init__(self, trees: int = 40, depth: int = 4, rate: float = 0.25, bins: int = 32, least: float = 4.0):
        self.trees, self.depth, self.rate, self.bins, self.least = trees, depth, rate, bins, least

    def fit(self, x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> "Forest":
        self.edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, self.bins + 1)[1:-1])) for j in range(x.shape[1])]
        b = np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(self.edges)], axis=1)
        nodes = 2**self.depth - 1
        self.feature, self.cut, self.value = np.zeros((self.trees, nodes), np.int32), np.full((self.trees, nodes), np.inf, np.float32), np.zeros((self.trees, nodes + 1), np.float32)
        score = np.zeros(len(y))
        for t in range(self.trees):
            p = 1 / (1 + np.exp(-score))
            g, h = (y - p) * weight, p * (1 - p) * weight + 1e-6
            at = np.zeros(len(y), np.int64)
            for level in range(self.depth):
                k, base = 2**level, 2**level - 1
                best, pick = np.full(k, 1e-3), [None] * k
                for j, e in enumerate(self.edges):
                    m = len(e) + 1
                    if m == 1:
                        continue
                    cell = at * m + b[:, j]
                    gs, hs = (np.bincount(cell, v, k * m).reshape(k, m).cumsum(axis=1) for v in (g, h))
                    gt, ht = gs[:, -1:], hs[:, -1:]
                    gain = gs**2 / (hs + 1) + (gt - gs) ** 2 / (ht - hs + 1) - gt**2 / (ht + 1)
                    gain[(hs < self.least) | (ht - hs < self.least)] = 0
                    q = gain[:, :-1].argmax(axis=1)
                    top = gain[np.arange(k), q]
                    for i in np.nonzero(top > best)[0]:
                        best[i], pick[i] = top[i], (j, q[i])
                nxt = at * 2
                for i, found in enumerate(pick):
                    if found:
                        j, q = found
                        self.feature[t, base + i], self.cut[t, base + i] = j, self.edges[j][q]
                        rows = at == i
                        nxt[rows] += b[rows, j] > q
                at = nxt
            gs, hs = np.bincount(at, g, nodes + 1), np.bincount(at, h, nodes + 1)
            self.value[t] = self.rate * gs / (hs + 1)
            score += self.value[t][at]
        return self

    def predict(self, x: np.ndarray) -> np.ndarray:
        score, rows = np.zeros(len(x)), np.arange(len(x))
        for t in range(self.trees):
            at = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                at = 2 * at + 1 + (x[rows, self.feature[t, at]] > self.cut[t, at])
            score += self.value[t][at - (2**self.depth - 1)]
        return 1 / (1 + np.exp(-score))


def decode(nodes: list[Node], chance: np.ndarray) -> list[bool]:
    """The best labelling in which nothing below a dropped node is kept."""
    n = len(nodes)
    p = np.clip(chance, 1e-4, 1 - 1e-4)
    keep, drop = np.log(p).tolist(), np.log(1 - p).tolist()
    inside = [0.0] * n  # best of the children if this node is kept
    for i in range(n - 1, 0, -1):
        keep[i] += inside[i]
        q = nodes[i].parent
        inside[q] += max(keep[i], drop[i])
        drop[q] += drop[i]
    state = [True] * n
    for i in range(1, n):
        state[i] = state[nodes[i].parent] and keep[i] >= drop[i]
    return state


def main_text(nodes: list[Node], chance: np.ndarray) -> str:
    state = decode(nodes, chance)
    return "\n".join(d.text for d, s in zip(nodes, state) if s and d.tag == "#text")


# ---- training pages, made by rule ----
def _words(rng: random.Random, n: int) -> str:
    parts = "an be co du er fi go hu in ka lo me no or pi qua re si to um ve wi xo ya zen".split()
    out = ["".join(rng.choice(parts) for _ in range(rng.randrange(1, 4))) for _ in range(n)]
    for i in range(rng.randrange(4, 12), n, rng.randrange(5, 14)):
        out[i] += rng.choice(".,.,.;?")
    return " ".join(out).capitalize() + rng.choice(["", ".", "."])


def sample_page(seed: int) -> tuple[str, set[str]]:
    """A page and its main text blocks; blocks of main text carry a mark word each."""
    rng = random.Random(seed)
    kept: set[str] = set()

    def prose(n=None, good=True, noise=0.1):
        text = _words(rng, n or rng.choice([1, 2, 5, 12, 30, 60, 120]))
        if rng.random() < noise:
            text = " ".join(w + rng.choice(["***", "###", "!!", "%%%"]) for w in text.split())
        text += f" q{rng.randrange(10**9)}"
        if good:
            kept.add(text)
        return html.escape(text)

    def attr(*names):
        if rng.random() < 0.12:
            return ""
        value = rng.choice(names) + rng.choice(["", "", "-box", " wide", "-1", "__inner"])
        return f' {rng.choice(["class", "class", "id"])}="{value}"'

    def links(n):
        return "".join(f'<li><a href="/{k}">{prose(rng.randrange(1, 4), False, 0)}</a></li>' for k in range(n))

    def para(good=True):
        r = rng.random()
        if r < 0.08:
            return f"<p><b>{prose(good=good)}<br>" + ("</b></p>" if rng.random() < 0.5 else "")
        if r < 0.16:
            return f'<p>{prose(good=good)}' + ("</p>" if rng.random() < 0.5 else "")
        return f"<p>{prose(good=good)}</p>"

    def piece():
        r = rng.random()
        if r < 0.74:
            return para()
        if r < 0.8:
            return f"<h{rng.randrange(2, 5)}>{prose(rng.randrange(1, 8))}</h2>".replace("</h2>", "</h2>")
        if r < 0.86:
            return "<ul>" + "".join(f"<li>{prose(rng.randrange(2, 14))}</li>" for _ in range(rng.randrange(2, 6))) + "</ul>"
        if r < 0.9:
            return f"<blockquote>{para()}</blockquote>"
        if r < 0.93:
            return "<table>" + "".join(f"<tr><td>{prose(2)}</td><td>{prose(3)}</td></tr>" for _ in range(3)) + "</table>"
        if r < 0.97:
            return f'<div{attr("ad", "ads", "advert", "promo", "sponsored")}>{prose(rng.randrange(3, 25), False)}</div>' if rng.random() < 0.9 else f"<figure><figcaption>{prose(6)}</figcaption></figure>"
        return f'<aside{attr("related", "widget", "newsletter")}><p>{prose(12, False)}</p></aside>'

    def junk(where):
        kind = rng.choice(["nav", "ad", "side", "notice", "form", "head" if where == "top" else "foot", "script"] + (["talk", "talk"] if where == "bottom" else []))
        if kind == "nav":
            body = f"<ul>{links(rng.randrange(2, 9))}</ul>"
            return f"<nav>{body}</nav>" if rng.random() < 0.6 else f'<div class="{rng.choice(["nav", "menu", "navbar", "breadcrumb"])}">{body}</div>'
        if kind == "ad":
            return f'<div class="{rng.choice(["ad", "ads", "banner", "promo", "sponsored", "advert"])}">{prose(rng.randrange(2, 30), False)}</div>'
        if kind == "side":
            tag = rng.choice(["aside", "div"])
            return f'<{tag} class="{rng.choice(["sidebar", "widget", "related", "rail"])}"><h3>{prose(2, False)}</h3><ul>{links(4)}</ul><p>{prose(rng.randrange(3, 40), False)}</p></{tag}>'
        if kind == "notice":
            return f'<div class="{rng.choice(["cookie-notice", "consent", "newsletter", "popup", "alert", "subscribe"])}"><p>{prose(rng.randrange(4, 30), False)}</p><button>ok</button></div>'
        if kind == "form":
            return f'<form action="/s"><label>{prose(2, False)}</label><input name="q"><select><option>a<option>b</select><button>go</button></form>'
        if kind == "head":
            return f'<header{attr("header", "masthead", "site-header", "top")}><p>{prose(rng.randrange(1, 12), False)}</p></header>' if rng.random() < 0.6 else f'<div class="{rng.choice(["header", "masthead", "site-header", "topbar"])}">{prose(rng.randrange(1, 8), False)}</div>'
        if kind == "foot":
            return f"<footer>&copy; {prose(rng.randrange(1, 16), False)}</footer>" if rng.random() < 0.7 else f'<div class="{rng.choice(["footer", "site-footer", "copyright", "legal"])}"><p>{prose(rng.randrange(2, 20), False)}</p></div>'
        if kind == "talk":
            each = "".join(f'<{rng.choice(["div", "li", "article"])} class="{rng.choice(["comment", "comment-body", "reply"])}"><p>{prose(rng.randrange(3, 60), False)}</p></div>'.replace("<li", "<div").replace("<article", "<div") for _ in range(rng.randrange(1, 6)))
            tag = rng.choice(["section", "div"])
            return f'<{tag} {rng.choice(["id", "class"])}="{rng.choice(["comments", "comment-list", "disqus_thread", "discussion"])}"><h2>{prose(2, False)}</h2>{each}</{tag}>'
        return "<script>var a='</p>';if(a<b){}</script><style>p{margin:0}</style>"

    title = f"<h1>{prose(rng.randrange(2, 12))}</h1>" if rng.random() < 0.85 else ""
    n = rng.choice([1, 2, 3, 5, 8, 14])
    inner = title + "".join(piece() if i else para() for i in range(n))
    wrap = rng.choice(["article", "article", "article", "main", "div", "div", "section", "both"])
    if wrap == "div":
        inner = f'<div {rng.choice(["class", "id"])}="{rng.choice(["content", "main-content", "post", "entry-content", "article-body", "story", "page-text"])}">{inner}</div>'
    elif wrap == "both":
        inner = f'<main><article{attr("post", "story")}>{inner}</article></main>'
    elif wrap == "section":
        inner = f'<section class="{rng.choice(["content", "main", "article"])}">{inner}</section>'
    else:
        inner = f"<{wrap}>{inner}</{wrap}>"
    top = "".join(junk("top") for _ in range(rng.randrange(0, 4)))
    bottom = "".join(junk("bottom") for _ in range(rng.randrange(0, 4)))
    body = top + "<!-- x -->" + inner + bottom
    if rng.random() < 0.3:
        body = f'<div class="{rng.choice(["wrapper", "container", "page", "site"])}">{body}</div>'
    close = "</body></html>" if rng.random() < 0.9 else ""
    return f"<!DOCTYPE html><html><head><title>{prose(4, False)}</title></head><body>{body}{close}", kept


def unnamed(page: str, rng: random.Random) -> str:
    """The page with class names and ids that say nothing, and half the time without the elements that name the main part."""
    name = lambda: "".join(rng.choice("bcdfghklmnpqrstvwxz") for _ in range(rng.randrange(2, 8)))
    page = re.sub(r'(class|id)="[^"]*"', lambda m: f'{m[1]}="{name()}"', page)
    return re.sub(r"<(/?)(?:article|main|section)\b", r"<\1div", page) if rng.random() < 0.5 else page


@lru_cache(maxsize=1)
def trained(pages: int = 700, seed: int = 11) -> Forest:
    """Trees fit on ``pages`` made pages, every second one ``unnamed``, so that structure decides where names do not.  A node is
    positive if its subtree holds main text."""
    xs, ys, ws = [], [], []
    for k in range(pages):
        page, kept = sample_page(seed * 100_003 + k)
        nodes = parse(unnamed(page, random.Random(k)) if k % 2 else page)
        y = np.zeros(len(nodes))
        for i in range(len(nodes) - 1, -1, -1):
            if nodes[i].tag == "#text" and nodes[i].text in kept:
                y[i] = 1
            if y[i] and nodes[i].parent >= 0:
                y[nodes[i].parent] = 1
        xs.append(features(nodes))
        ys.append(y)
        ws.append(np.ones(len(nodes)))
    return Forest().fit(np.concatenate(xs), np.concatenate(ys), np.concatenate(ws))


def extract_batch(model: Forest, pages: list[str | None]) -> list[str]:
    trees = [parse(p) if p else [] for p in pages]
    x = [features(t) for t in trees if t]
    chance = model.predict(np.concatenate(x)) if x else np.zeros(0)
    out, at = [], 0
    for t in trees:
        out.append(main_text(t, chance[at : at + len(t)]) if t else "")
        at += len(t)
    return out


EXTRACTED = T.StructType([T.StructField("page_id", T.LongType()), T.StructField("url", T.StringType()), T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])


def extract_main_text(pages: DataFrame, model: Forest | None = None) -> DataFrame:
    """``(page_id, url, text, n_chars)`` of every page."""
    model = model or trained()

    def run(batch: pa.RecordBatch) -> dict:
        texts = extract_batch(model, batch.column(2).to_pylist())
        return {"page_id": batch.column(0), "url": batch.column(1), "text": texts, "n_chars": [len(t) for t in texts]}

    return arrow_map(pages.selectExpr("cast(page_id as long) page_id", "cast(url as string) url", "html"), run, EXTRACTED, 8 << 20)
