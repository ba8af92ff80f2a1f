"""Main-text extraction with a tree-structured graphical model over the elements of a page.

Each element has a hidden label (content or not), a unary potential from its own features, and a potential with its
parent's label. Messages go up from the leaves and down from the root (sum-product), which gives every element's exact
marginal. Weights are fitted by gradient steps on the likelihood of labelled pages: observed minus expected counts.

Defined cases: a null or empty html gives an empty text; text outside any element belongs to the root; unclosed and stray
tags follow the usual repair (a block closes an open paragraph, an end tag closes what is open inside it, and an end tag
that nothing opened is ignored; a button or selection ends at the next block, and an element that is not shown and never
closed holds nothing); a null page_id or url is carried along; repeated rows are extracted each.
"""

from __future__ import annotations

import html as _html
import json
import math
import pkgutil
import random
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import spread

# Element names by their role in HTML.
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style textarea title iframe xmp".split())  # what stands inside is no markup
_PHRASE = frozenset("button select".split())  # no block stands inside
_SKIP = frozenset("script style title noscript template svg math iframe object select button textarea head option xmp".split())
_INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split())
_CLOSES_P = frozenset("address article aside blockquote body details dialog div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html main menu nav ol p pre section table ul".split())
_ITEM = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("tr", "table"), "th": ("tr", "table"), "option": ("select",)}
_GOOD_TAGS = "article main section p h1 h2 h3 h4 h5 h6 blockquote pre table tr td th ul ol li dl dt dd figure figcaption div body html".split()
_BAD_TAGS = "nav footer header aside form menu dialog fieldset button".split()
_BAD_WORDS = "nav navbar navigation menu breadcrumb breadcrumbs header masthead banner footer foot sidebar side aside rail widget ad ads advert adverts advertisement sponsor sponsored promo promotion cookie cookies consent notice notices alert gdpr popup modal newsletter subscribe signup login comment comments reply replies respond disqus reader share sharing social related recommended tags pagination pager skip form search toolbar toc copyright legal meta".split()
_GOOD_WORDS = "article content main post entry body story text page paragraph prose single container wrapper row col".split()

_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/<>]*)((?:[^<>\"']++|\"[^\"]*+\"|'[^']*+')*+)>", re.S)
_ATTR = re.compile(r"""(class|id|role|aria-label|hidden|style)\s*(?:=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
_PART = re.compile(r"[a-z]+")


WEIGHTS = "main_text_weights.json"


class Node:
    __slots__ = ("tag", "parent", "kids", "attrs", "own", "links", "words", "label")

    def __init__(self, tag: str, parent: int, attrs: str) -> None:
        self.tag, self.parent, self.attrs = tag, parent, attrs
        self.kids: list[int] = []
        self.own, self.links = 0, 0  # characters of text directly inside, and of these in links
        self.words: list[str] = []
        self.label = None


def parse(page: str) -> tuple[list[Node], list[tuple[int, str | None]]]:
    """Block elements in page order (parents first), and the text pieces: (element, text), None where a block may end."""
    nodes, pieces = [Node("#root", -1, "")], []
    stack: list[tuple[str, int]] = [("#root", 0)]  # open elements; inline ones share their block's node
    opened: dict[str, list[int]] = {}  # places in the stack of the open elements of each name
    block_at, skip_at = [0], []  # places of open blocks, and of open elements whose text is not shown
    at, end = 0, len(page)
    last_close: dict[str, int] = {}

    def top(tag: str) -> int:
        return opened[tag][-1] if opened.get(tag) else 0

    def shut(depth: int) -> None:
        while len(stack) > depth:
            tag, _ = stack.pop()
            if tag:  # an inline element that ended before the blocks inside it is a blank
                opened[tag].pop()
            if block_at[-1] == len(stack):
                block_at.pop()
            if skip_at and skip_at[-1] == len(stack):
                skip_at.pop()

    def push(tag: str, k: int, block: bool) -> None:
        opened.setdefault(tag, []).append(len(stack))
        if block:
            block_at.append(len(stack))
        stack.append((tag, k))

    def closes_later(tag: str) -> bool:
        if tag not in last_close:
            last_close[tag] = max((m.start() for m in re.finditer(rf"</{re.escape(tag)}\b", page, re.I)), default=-1)
        return last_close[tag] > at

    while at <= end:
        m = _TAG.search(page, at)
        stop = m.start() if m else end
        if stop > at and not skip_at:
            text = page[at:stop]
            k = stack[-1][1]
            pieces.append((k, text))
            n = len(text.strip())
            nodes[k].own += n
            if opened.get("a"):
                nodes[k].links += n
        if not m:
            break
        at = m.end()
        tag = m[2]
        if not tag:
            continue
        tag = tag.lower()
        if m[1]:
            depth = top(tag)
            if not depth:
                continue
            if tag in _INLINE and block_at[-1] > depth:  # blocks inside are still open: only the inline element ends
                opened[tag].pop()
                stack[depth] = ("", stack[depth][1])
            else:
                closed_block = block_at[-1] >= depth
                shut(depth)
                if closed_block:
                    pieces.append((stack[-1][1], None))
            continue
        if tag in _VOID:
            if tag == "br":
                pieces.append((stack[-1][1], " "))
            elif tag == "hr":
                pieces.append((stack[-1][1], None))
            continue
        if tag in _CLOSES_P:
            for kind in ("option", "button", "select", "p"):
                if top(kind) and (kind != "p" or not skip_at):
                    shut(top(kind))
        elif tag in _PHRASE and top(tag):
            shut(top(tag))
        elif tag in _ITEM and not skip_at:
            same = max(map(top, {"dt": ("dt", "dd"), "dd": ("dt", "dd"), "td": ("td", "th"), "th": ("td", "th")}.get(tag, (tag,))))
            if same and same > max(map(top, _ITEM[tag])):
                shut(same)
        empty = m[3].endswith("/") or tag in _SKIP and tag not in ("head", "option", "script", "style", *_PHRASE) and not closes_later(tag)
        if skip_at or tag in _INLINE and "hidden" not in m[3]:
            if not (skip_at and empty) and tag not in _RAW:
                push(tag, stack[-1][1], tag not in _INLINE)
        elif tag in _SKIP and tag != "head":  # nothing that is not shown takes part in the model
            pieces.append((stack[-1][1], None))
            if not empty and tag not in _RAW:
                push(tag, stack[-1][1], True)
                skip_at.append(len(stack) - 1)
        else:
            up = stack[-1][1]
            nodes.append(Node(tag, up, m[3]))
            k = len(nodes) - 1
            nodes[up].kids.append(k)
            pieces.append((k, None))
            if not empty:
                push(tag, k, True)
        if tag in _RAW and not empty:
            close = re.compile(rf"</{re.escape(tag)}\b[^>]*>", re.I).search(page, at)
            at = close.end() if close else end
    return nodes, pieces


def _features(nodes: list[Node]) -> list[list[str]]:
    """Names of the active features of each element."""
    total = [n.own for n in nodes]
    link = [n.links for n in nodes]
    for k in range(len(nodes) - 1, 0, -1):
        total[nodes[k].parent] += total[k]
        link[nodes[k].parent] += link[k]
    out = []
    for k, n in enumerate(nodes):
        f = ["bias", "tag=" + (n.tag if n.tag in _KNOWN else "skip" if n.tag in _SKIP else "other")]
        if n.attrs:
            words: set[str] = set()
            for name, value in _ATTR.findall(n.attrs):
                name = name.lower()
                if name == "hidden" and not value or name == "style" and re.search(r"display\s*:\s*none", value):
                    f.append("hidden")
                elif name in ("class", "id", "role", "aria-label"):
                    words.update(_PART.findall(re.sub(r"(?<=[a-z])(?=[A-Z])", " ", value).lower()))
            if words & _BAD_SET:
                f.append("bad word")
            elif words & _GOOD_SET:
                f.append("good word")
        share = link[k] / max(total[k], 1)
        f.append("links=" + ("none" if link[k] == 0 else "few" if share < 0.3 else "half" if share < 0.7 else "most"))
        f.append("own=" + ("none" if n.own == 0 else "short" if n.own < 40 else "some" if n.own < 160 else "long"))
        out.append(f)
    return out


_KNOWN = frozenset(_GOOD_TAGS + _BAD_TAGS)
_BAD_SET, _GOOD_SET = frozenset(_BAD_WORDS), frozenset(_GOOD_WORDS)


def _edge_kind(n: Node) -> int:
    """Potentials with the parent differ for elements that often turn away from it."""
    return 0 if n.tag in _BAD_TAGS else 1 if n.tag in ("div", "section", "ul", "ol", "table", "dl") else 2


class Model:
    """unary: feature -> weight for 'content'; edge[kind][parent's label][own label]."""

    def __init__(self) -> None:
        self.unary: dict[str, float] = {}
        self.edge = np.zeros((3, 2, 2))

    def beliefs(self, nodes: list[Node], features: list[list[str]]) -> tuple[list[float], list]:
        """P(content) of each element, and of each pair with the parent: a 2 x 2 table."""
        n = len(nodes)
        get = self.unary.get
        table = np.exp(self.edge).tolist()
        edge = [table[_edge_kind(x)] for x in nodes]
        own = [(1.0, math.exp(max(-30.0, min(30.0, sum(get(f, 0.0) for f in fs))))) for fs in features]
        below = [list(x) for x in own]  # own potential times the messages of all children
        up: list = [None] * n
        for k in range(n - 1, 0, -1):  # upward pass; children have higher numbers than parents
            e, b = edge[k], below[k]
            m0, m1 = e[0][0] * b[0] + e[0][1] * b[1], e[1][0] * b[0] + e[1][1] * b[1]
            s = m0 + m1
            m0, m1 = m0 / s, m1 / s
            up[k] = (m0, m1)
            p = below[nodes[k].parent]
            p[0] *= m0
            p[1] *= m1
            s = p[0] + p[1]
            p[0], p[1] = p[0] / s, p[1] / s
        belief, pairs = [0.0] * n, [None] * n
        full: list = [None] * n
        full[0] = below[0]
        belief[0] = full[0][1] / (full[0][0] + full[0][1])
        for k in range(1, n):  # downward pass
            q, m, e, b = full[nodes[k].parent], up[k], edge[k], below[k]
            d0, d1 = q[0] / max(m[0], 1e-300), q[1] / max(m[1], 1e-300)
            t = (d0 * e[0][0] * b[0], d0 * e[0][1] * b[1], d1 * e[1][0] * b[0], d1 * e[1][1] * b[1])
            s = sum(t)
            pairs[k] = tuple(x / s for x in t)
            belief[k] = pairs[k][1] + pairs[k][3]
            full[k] = (1 - belief[k], belief[k])
        return belief, pairs


def fit(pages: list[tuple[list[Node], list[int]]], rounds: int = 60, rate: float = 0.5, decay: float = 1e-3) -> Model:
    """Gradient steps on the log-likelihood of labelled pages: (elements, label of each)."""
    model = Model()
    prepared = [(n, _features(n), y) for n, y in pages]
    scale = {}  # adaptive steps
    edge_scale = np.full((3, 2, 2), 1e-6)
    for _ in range(rounds):
        grad: dict[str, float] = {}
        edge = np.zeros((3, 2, 2))
        for nodes, features, y in prepared:
            belief, pairs = model.beliefs(nodes, features)
            for k, fs in enumerate(features):
                d = y[k] - belief[k]
                for f in fs:
                    grad[f] = grad.get(f, 0.0) + d
                if k:
                    kind = _edge_kind(nodes[k])
                    edge[kind, y[nodes[k].parent], y[k]] += 1
                    edge[kind] -= np.reshape(pairs[k], (2, 2))
        for f, g in grad.items():
            g = g / len(prepared) - decay * model.unary.get(f, 0.0)
            scale[f] = scale.get(f, 1e-6) + g * g
            model.unary[f] = model.unary.get(f, 0.0) + rate * g / math.sqrt(scale[f])
        g = edge / len(prepared) - decay * model.edge
        edge_scale += g * g
        model.edge += rate * g / np.sqrt(edge_scale)
    return model


def labelled_pages(n: int = 200, seed: int = 5) -> list[tuple[list[Node], list[int]]]:
    """Made pages whose article parts carry a mark that is read as the label and then taken away."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("aeioubcdlmnrst") for _ in range(r.randint(2, 9)))
    words = lambda a, b: " ".join(word() for _ in range(r.randint(a, b)))
    links = lambda: "".join(f'<li><a href="/{word()}">{words(1, 2)}</a></li>' for _ in range(r.randint(3, 9)))
    named = lambda tag, names, inner: f'<{tag} {r.choice(("class", "id"))}="{r.choice(names)}">{inner}</{tag}>'
    menu = lambda: r.choice([f"<nav><ul>{links()}</ul></nav>", named("div", ["nav", "menu", "navbar main-menu", "site-navigation"], f"<ul>{links()}</ul>"), f"<ul role='navigation'>{links()}</ul>"])
    head = lambda: r.choice([f"<header><h1>{words(1, 4)}</h1><p>{words(2, 8)}</p></header>", named("div", ["header", "site-header", "masthead", "banner"], f"<h2>{words(1, 4)}</h2>"), ""])
    foot = lambda: r.choice([f"<footer>{words(3, 20)}</footer>", f"<footer><p>{words(3, 9)}</p><ul>{links()}</ul></footer>", named("div", ["footer", "site-footer", "copyright"], f"<p>{words(3, 15)}</p>")])
    side = lambda: r.choice([f"<aside><h3>{words(1, 3)}</h3><p>{words(5, 40)}</p></aside>", named("div", ["sidebar", "widget", "side-rail", "related"], f"<h3>{words(1, 3)}</h3><ul>{links()}</ul><p>{words(4, 30)}</p>"), ""])
    advert = lambda: r.choice([named("div", ["ad", "ads top", "advert", "advertisement", "sponsored", "promo"], r.choice([words(3, 15), f"<p>{words(4, 20)}</p>"])), ""])
    notice = lambda: r.choice([named("div", ["cookie-notice", "notice", "consent", "gdpr-banner", "alert"], f"<p>{words(5, 30)}</p><button>ok</button>"), ""])
    form = lambda: r.choice([f"<form><label>{words(1, 3)}</label><input name=q><p>{words(2, 12)}</p></form>", named("div", ["newsletter", "subscribe", "login-form", "search"], f"<p>{words(3, 12)}</p>"), ""])
    notes = lambda: r.choice([named(r.choice(["div", "section"]), ["comments", "comment-list", "reader-comments", "replies", "disqus"], f"<h3>{words(1, 3)}</h3>" + "".join(named("div", ["comment", "reply"], f"<p>{words(3, 60)}</p>") for _ in range(r.randint(1, 4)))), ""])

    def block() -> str:
        return r.choice([
            f"<p>{words(1, 90)}</p>", f"<p>{words(1, 90)}</p>", f"<p>{words(10, 90)}", f"<p>{words(3, 30)} <a href='/x'>{words(1, 4)}</a> {words(3, 30)}</p>", f"<h2>{words(1, 6)}</h2>",
            f"<ul><li>{words(2, 15)}</li><li>{words(2, 15)}</li></ul>", f"<blockquote><p>{words(4, 30)}</p></blockquote>", f"<table><tr><td>{words(1, 5)}</td><td>{words(1, 5)}</td></tr></table>", f"<pre>{words(3, 20)}</pre>", f"<div>{words(8, 60)}</div>",
        ])

    out = []
    for _ in range(n):
        body = f"<h1>{words(1, 9)}</h1>" * (r.random() < 0.8) + "".join(block() for _ in range(r.choice([1, 2, 3, 6, 14])))
        if r.random() < 0.2:  # long runs of short paragraphs
            body += "".join(f"<p>{words(1, r.choice([1, 4, 9]))}</p>" for _ in range(r.choice([10, 30, 120])))
        inside = r.choice([advert, side, form, notes, lambda: "", lambda: ""])()
        open_, close = r.choice([("<article data-y>", "</article>"), ("<main data-y>", "</main>"), ('<div class="content" data-y>', "</div>"), ('<div id="post-body" data-y>', "</div>"), ('<section class="entry" data-y>', "</section>"), ("<main><article data-y>", "</article></main>"), ("<div data-y>", "</div>")])
        before = [head(), menu(), advert(), notice(), form() if r.random() < 0.3 else ""]
        after = [side(), notes(), advert(), form() if r.random() < 0.3 else "", foot()]
        for part in (before, after):
            part[:-1] = r.sample(part[:-1], len(part) - 1)
        text = f"<html><head><title>{words(1, 5)}</title></head><body>{''.join(before)}{open_}{body}{inside.replace('>', ' data-n>', 1) if inside else ''}{close}{''.join(after)}"
        nodes, _ = parse(text + "</body></html>" * (r.random() < 0.9))
        y = []
        for x in nodes:
            mine = 1 if "data-y" in x.attrs else 0 if "data-n" in x.attrs or x.parent < 0 or x.tag in _SKIP else y[x.parent]
            y.append(mine)
        for x in nodes:
            x.attrs = x.attrs.replace("data-y", "").replace("data-n", "")
        out.append((nodes, y))
    return out


@lru_cache
def default_model() -> Model:
    """The model fitted on `labelled_pages()`, as `save_model` left it beside this file."""
    given = json.loads(pkgutil.get_data(__package__, WEIGHTS))
    model = Model()
    model.unary, model.edge = given["unary"], np.array(given["edge"])
    return model


def save_model(model: Model, path: str) -> None:
    with open(path, "w") as f:
        json.dump({"unary": {k: round(v, 6) for k, v in sorted(model.unary.items())}, "edge": model.edge.round(6).tolist()}, f, indent=1)


def extract(page: str | None, model: Model, threshold: float = 0.5) -> str:
    if not page:
        return ""
    nodes, pieces = parse(page)
    belief, _ = model.beliefs(nodes, _features(nodes))
    blocks, held = [], []
    for k, text in pieces:
        if text is None:
            if held:
                blocks.append("".join(held))
                held = []
        elif belief[k] > threshold and nodes[k].tag not in _SKIP:
            held.append(text)
    blocks.append("".join(held))
    clean = (" ".join(_html.unescape(b).split()) for b in blocks)
    return "\n\n".join(b for b in clean if b)


def extract_main_text(pages: DataFrame, model: Model | None = None, threshold: float = 0.5) -> DataFrame:
    """page_id, url, text, n_chars."""
    d = spread(pages.select("page_id", "url", "html"))
    shared = d.sparkSession.sparkContext.broadcast(model or default_model())  # some hundred weights

    def run(batches):
        for b in batches:
            text = [extract(x, shared.value, threshold) for x in b.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(text, pa.string())], names=["page_id", "url", "text"])

    kinds = ", ".join(f"{c} {d.schema[c].dataType.simpleString()}" for c in ("page_id", "url"))
    return d.mapInArrow(run, f"{kinds}, text string").withColumn("n_chars", F.length("text").cast("long"))
