"""Main text of web pages by a tree-structured graphical model.

A page is parsed into its element tree.  Every element has a hidden label, content or boilerplate, a
node potential from features of the element (tag, words of its class and id, text, links, place) and an
edge potential with its parent (a 2 x 2 table for each kind of child).  Sum-product messages go up
from the leaves and down again; the marginals decide which elements' own text is content.  Parameters
are trained by gradient ascent on the likelihood of labelled pages, with the same messages.

Labelled pages: callers may give their own (html, set of content texts); by default :func:`labelled_pages` makes
``TRAINING_PAGES`` pages (the bound of the training sample) of varied layouts, with and without
semantic tags, whose labels are known by construction.  Words in them are random letters, so no
text is learned, only structure.

Text: scripts, styles, templates, head, form controls and comments carry none.  Character references are
decoded, white space inside a block becomes one space, blocks are joined by one space in page order.

Edge cases: null or empty html gives empty text; markup may be cut off anywhere; tags may be unclosed
or nested up to any depth, and end tags may come without a start (the parser's time is linear in the page); bytes that
are no tag are text; equal rows give equal rows; other columns pass through, those named text or n_chars are replaced; an empty table gives an empty result.
"""

from __future__ import annotations

import random
import re
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache
from html import unescape

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from distsky.llm.shared import as_bytes, in_portions
from distsky.sources.ship import ship

TRAINING_PAGES = 400
STEPS = 150
#: fixed values of the HTML standard
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title iframe noembed noframes xmp".split())
SILENT = frozenset("script style template head title noscript iframe object svg math canvas audio video select option textarea button input label noembed noframes datalist map xmp".split())
BLOCK = frozenset("address article aside blockquote body br caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary table tbody td tfoot th thead tr ul".split())
_CLOSES_P = BLOCK - frozenset("br td th tr tbody thead tfoot caption html body".split())
_SELF_CLOSING = {"li": ("li", ("ul", "ol", "menu", "dir")), "dt": ("dt dd", ("dl",)), "dd": ("dt dd", ("dl",)), "tr": ("tr td th", ("table", "tbody", "thead", "tfoot")), "td": ("td th", ("tr", "table")), "th": ("td th", ("tr", "table")), "tbody": ("tbody thead tfoot tr td th", ("table",)), "option": ("option", ("select",))}
_TAG = re.compile(r"<(?:(/?)([a-zA-Z][^\s/>]*)((?>[^>\"']+|\"[^\"]*\"|'[^']*')*+)>|!--(?:.*?)(?:-->|\Z)|[!?/][^>]*(?:>|\Z)|(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z))", re.DOTALL)
_ATTRIBUTE = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(?:\"([^\"]*)\"?|'([^']*)'?|([^\s>\"']+)))?")
_NOT_SHOWN = re.compile(r"(?:^|;)\s*display\s*:\s*none|(?:^|;)\s*visibility\s*:\s*hidden", re.IGNORECASE)
_BARRIER = frozenset("td th table article body".split())
_WHITE = re.compile(r"\s+")

KINDS = ("article", "main", "section", "div", "p", "heading", "list", "item", "table", "cell", "quote", "inline", "link", "nav", "header", "footer", "aside", "form", "silent", "root", "other")
_KIND_OF = {
    "article": "article", "main": "main", "section": "section", "div": "div", "p": "p", "pre": "quote", "blockquote": "quote", "figure": "quote", "figcaption": "quote",
    "h1": "heading", "h2": "heading", "h3": "heading", "h4": "heading", "h5": "heading", "h6": "heading", "ul": "list", "ol": "list", "dl": "list", "menu": "list",
    "li": "item", "dt": "item", "dd": "item", "table": "table", "tbody": "table", "thead": "table", "tr": "table", "td": "cell", "th": "cell", "a": "link", "nav": "nav", "header": "header",
    "footer": "footer", "aside": "aside", "form": "form", "fieldset": "form", "dialog": "form", "body": "root", "html": "root",
    **dict.fromkeys("b strong i em u s small span font code kbd sub sup mark abbr cite q time del ins tt big".split(), "inline"),
}
#: words of class, id and role by what they hint at
HINTS = (
    ("menu", r"nav|menu|breadcrumb|crumbs|toolbar|topbar|tabs|pagination|pager|sitemap|skip"),
    ("header", r"header|masthead|site-?title|logo|branding"),
    ("footer", r"foot|copyright|legal|colophon|imprint"),
    ("side", r"side|rail|widget|related|recommend|popular|trending|more-|tags?\b|toc\b|author-?box|byline|complementary"),
    ("notice", r"cookie|consent|notice|banner|alert|popup|modal|overlay|gdpr|subscribe|newsletter|signup|promo"),
    ("advert", r"\bads?\b|\bads?[-_]|[-_]ads?\b|advert|sponsor|adsense|dfp|adslot"),
    ("comment", r"comment|reply|replies|disqus|discussion|respond|feedback|reader"),
    ("share", r"share|social|follow|print|rating"),
    ("form", r"form|search|login|contact|input"),
    ("content", r"content|article|post|entry|story|body|text|main|page-?body|prose"),
)
_HINTS = [re.compile(p, re.IGNORECASE) for _, p in HINTS]
N_FEATURES = len(KINDS) + 2 * len(HINTS) + 10


@dataclass(slots=True)
class Node:
    tag: str
    parent: int
    names: str = ""
    hidden: bool = False
    pieces: list[str] = field(default_factory=list)


@lru_cache(4096)
def _hints_of(names: str) -> tuple[bool, ...]:
    return tuple(bool(h.search(names)) for h in _HINTS)


@lru_cache(2048)
def _attributes(raw: str) -> tuple[str, bool]:
    """(values of class, id and role; whether the element is hidden), told by the attributes' names."""
    names, hidden = [], False
    for name, a, b, c in _ATTRIBUTE.findall(raw):
        name, value = name.lower(), a or b or c
        if name in ("class", "id", "role"):
            names.append(value)
        elif name == "hidden" or (name == "aria-hidden" and value.lower() == "true") or (name == "style" and _NOT_SHOWN.search(value)):
            hidden = True
    return " ".join(names), hidden


def parse(page: str) -> tuple[list[Node], list[tuple[int, str]]]:
    """(elements in page order, text events): an event is (element, text), or (-1, "") at the edge of a block."""
    nodes, events, stack = [Node("html", -1)], [], [0]
    at, end, find = 0, len(page), _TAG.search
    # depths at which each tag, any block and any barrier is open: no end tag ever walks the stack
    depths: dict[str, list[int]] = {}
    blocks: list[int] = []
    barriers: list[int] = []

    def push(i: int) -> None:
        tag = nodes[i].tag
        depths.setdefault(tag, []).append(len(stack))
        if tag in BLOCK:
            blocks.append(len(stack))
        if tag in _BARRIER:
            barriers.append(len(stack))
        stack.append(i)

    def close_to(depth: int) -> None:
        while len(stack) > depth:
            tag = nodes[stack.pop()].tag
            depths[tag].pop()
            if tag in BLOCK:
                blocks.pop()
                events.append((-1, ""))
            if tag in _BARRIER:
                barriers.pop()

    def deepest(tags: tuple[str, ...]) -> int:
        return max((depths[t][-1] for t in tags if depths.get(t)), default=0)

    def text(raw: str) -> None:
        if raw:
            clean = unescape(raw) if "&" in raw else raw
            nodes[stack[-1]].pieces.append(clean)
            events.append((stack[-1], clean))

    while at < end:
        m = find(page, at)
        if m is None:
            text(page[at:])
            break
        text(page[at : m.start()])
        at = m.end()
        name = m[2] or m[5]
        if not name:
            continue
        tag, closing, attributes = name.lower(), bool(m[1] or m[4]), m[3] or m[6] or ""
        if closing:
            if not depths.get(tag):
                if tag == "p":
                    events.append((-1, ""))
            elif tag in BLOCK or not barriers or barriers[-1] <= depths[tag][-1]:  # an inline end tag does not leave a barrier
                close_to(depths[tag][-1])
            continue
        if tag in _CLOSES_P and blocks and nodes[stack[blocks[-1]]].tag == "p":
            close_to(blocks[-1])
        if tag in _SELF_CLOSING:
            same, until = _SELF_CLOSING[tag]
            same, limit = tuple(same.split()), deepest(until)
            if deepest(same) > limit:
                if tag in ("tr", "tbody"):  # rows and cells that are open below the table
                    close_to(min(depths[t][bisect_right(depths[t], limit)] for t in same if depths.get(t) and depths[t][-1] > limit))
                else:
                    close_to(deepest(same))
        if tag in BLOCK:
            events.append((-1, ""))
        if tag in ("br", "hr") or tag == "html":
            continue
        names, hidden = (_attributes if len(attributes) < 400 else _attributes.__wrapped__)(attributes) if attributes else ("", False)
        nodes.append(Node(tag, stack[-1], names, hidden))
        if tag in VOID or attributes.endswith("/") and tag in ("path", "circle", "rect", "use"):
            continue
        push(len(nodes) - 1)
        if tag in RAW:
            closer = re.compile(rf"</{tag}(?=[\s/>])[^>]*>?", re.IGNORECASE).search(page, at)
            body = page[at : closer.start()] if closer else page[at:]
            at = closer.end() if closer else end
            if tag not in SILENT:
                text(body)
            close_to(len(stack) - 1)
    return nodes, events


def features(nodes: list[Node]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(features: n x N_FEATURES, parent, kind, depth)."""
    n = len(nodes)
    x = np.zeros((n, N_FEATURES), np.float32)
    parent = np.fromiter((v.parent for v in nodes), np.int64, n)
    kind, silent = np.zeros(n, np.int64), [False] * n
    words, own_words, links, stops = np.zeros(n), np.zeros(n), np.zeros(n), np.zeros(n)
    depth = np.zeros(n, np.int64)
    k, h = len(KINDS), len(HINTS)
    inherited: list[tuple[bool, ...]] = []
    for i, v in enumerate(nodes):
        silent[i] = v.tag in SILENT or v.hidden or (i > 0 and silent[v.parent])
        kind[i] = KINDS.index("silent") if silent[i] else KINDS.index(_KIND_OF.get(v.tag, "other"))
        x[i, kind[i]] = 1
        hints = _hints_of(v.names) if v.names else (False,) * h
        above = inherited[v.parent] if i else (False,) * h
        x[i, k : k + h] = hints
        x[i, k + h : k + 2 * h] = above
        inherited.append(tuple(a or b for a, b in zip(hints, above, strict=True)))
        if i:
            depth[i] = depth[v.parent] + 1
        if v.pieces and not silent[i]:
            joined = " ".join(v.pieces)
            own_words[i] = joined.count(" ") + 1 if not joined.isspace() else 0
            stops[i] = joined.count(". ") + joined.count(", ") + joined.endswith(".")
    words[:] = own_words
    in_link = np.zeros(n, bool)
    for i, v in enumerate(nodes):
        in_link[i] = v.tag == "a" or (i > 0 and in_link[v.parent])
    links[:] = np.where(in_link, own_words, 0)
    for i in range(n - 1, 0, -1):
        p = nodes[i].parent
        words[p] += words[i]
        links[p] += links[i]
        stops[p] += stops[i]
    total = max(1.0, words[0])
    b = k + 2 * h
    x[:, b] = np.log1p(words) / 5
    x[:, b + 1] = np.log1p(own_words) / 5
    x[:, b + 2] = links / np.maximum(words, 1)
    x[:, b + 3] = stops / np.maximum(words, 1)
    x[:, b + 4] = words / total
    x[:, b + 5] = np.arange(n) / n
    x[:, b + 6] = words == 0
    x[:, b + 7] = words < 8
    x[:, b + 8] = np.minimum(depth, 12) / 12
    x[:, b + 9] = 1
    return x, parent, kind, depth


@dataclass
class Model:
    node: np.ndarray  # N_FEATURES: log odds of content
    edge: np.ndarray  # kinds x 2 x 2: child kind, parent label, child label


def _levels(depth: np.ndarray) -> list[np.ndarray]:
    order = np.argsort(depth, kind="stable")
    return np.split(order, np.flatnonzero(np.diff(depth[order])) + 1)


def sum_product(unary: np.ndarray, parent: np.ndarray, edge: np.ndarray, depth: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """Messages over a forest, level by level.  ``unary``: n x 2 log potentials, ``edge``: n x 2 x 2 (parent label,
    child label) log potentials of the edge to the parent (parents come first; roots have -1).
    Returns node marginals (n x 2), edge marginals (n x 2 x 2) and the log partition function."""
    levels = _levels(depth)
    inside, up = unary.copy(), np.zeros_like(unary)
    log_z = 0.0
    for rows in reversed(levels):
        below = edge[rows] + inside[rows][:, None, :]
        up[rows] = np.logaddexp(below[..., 0], below[..., 1])
        has = parent[rows] >= 0
        if has.any():
            np.add.at(inside, parent[rows[has]], up[rows[has]])
        else:
            log_z = float(np.logaddexp(inside[rows, 0], inside[rows, 1]).sum())
    outside = np.zeros_like(unary)
    node, pair = np.zeros_like(unary), np.zeros_like(edge)
    for rows in levels:
        has = parent[rows] >= 0
        if has.any():
            kids = rows[has]
            above = outside[parent[kids]] + inside[parent[kids]] - up[kids]  # the parent without this child's message
            joint = above[:, :, None] + edge[kids]
            outside[kids] = np.logaddexp(joint[:, 0], joint[:, 1])
            joint = joint + inside[kids][:, None, :]
            joint = joint - joint.reshape(len(kids), 4).max(axis=1)[:, None, None]
            joint = np.exp(joint)
            pair[kids] = joint / joint.sum(axis=(1, 2), keepdims=True)
        both = inside[rows] + outside[rows]
        both = np.exp(both - both.max(axis=1, keepdims=True))
        node[rows] = both / both.sum(axis=1, keepdims=True)
    return node, pair, log_z


def _forest(parts: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]) -> tuple[np.ndarray, ...]:
    base = np.cumsum([0, *(len(p[1]) for p in parts)])[:-1]
    parent = np.concatenate([np.where(p[1] >= 0, p[1] + b, -1) for p, b in zip(parts, base, strict=True)])
    return np.concatenate([p[0] for p in parts]), parent, np.concatenate([p[2] for p in parts]), np.concatenate([p[3] for p in parts])


def marginals(model: Model, x: np.ndarray, parent: np.ndarray, kind: np.ndarray, depth: np.ndarray) -> np.ndarray:
    """Probability of content of each element."""
    score = x @ model.node
    unary = np.stack([np.zeros_like(score), score], axis=1).astype(np.float64)
    return sum_product(unary, parent, model.edge[kind], depth)[0][:, 1]


def train(pages: list[tuple[str, set[str]]], steps: int = STEPS, rate: float = 0.15, decay: float = 1e-3) -> Model:
    """Fit on labelled pages: (html, the content text pieces, stripped).  An element is content if one of its pieces
    is, or if it has none and most of the text below it is."""
    parsed = [parse(page) for page, _ in pages]
    x, parent, kind, depth = _forest([features(nodes) for nodes, _ in parsed])
    label = np.concatenate([_labels(nodes, truth) for (nodes, _), (_, truth) in zip(parsed, pages, strict=True)])
    model = Model(np.zeros(x.shape[1]), np.zeros((len(KINDS), 2, 2)))
    hit = np.zeros((len(label), 2))
    hit[np.arange(len(label)), label] = 1
    seen_node, kids = x.T @ label, np.flatnonzero(parent >= 0)
    seen_edge = np.zeros_like(model.edge)
    np.add.at(seen_edge, (kind[kids], label[parent[kids]], label[kids]), 1)
    moments = [(np.zeros_like(w), np.zeros_like(w)) for w in (model.node, model.edge)]
    for step in range(1, steps + 1):
        score = x @ model.node
        node, pair, _ = sum_product(np.stack([np.zeros_like(score), score], axis=1), parent, model.edge[kind], depth)
        expected = np.zeros_like(model.edge)
        np.add.at(expected, kind[kids], pair[kids])
        grads = ((seen_node - x.T @ node[:, 1]) / len(pages) - decay * model.node, (seen_edge - expected) / len(pages) - decay * model.edge)
        for w, g, (m, v) in zip((model.node, model.edge), grads, moments, strict=True):  # steps of adapted size
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            w += rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
    return model


def _labels(nodes: list[Node], truth: set[str]) -> np.ndarray:
    good, all_ = np.zeros(len(nodes)), np.zeros(len(nodes))
    own = np.full(len(nodes), -1)
    for i, v in enumerate(nodes):
        pieces = [p.strip() for p in v.pieces if p.strip()]
        if pieces:
            own[i] = any(p in truth for p in pieces)
            all_[i] += sum(map(len, pieces))
            good[i] += sum(len(p) for p in pieces if p in truth)
    for i in range(len(nodes) - 1, 0, -1):
        all_[nodes[i].parent] += all_[i]
        good[nodes[i].parent] += good[i]
    return np.where(own >= 0, own, 2 * good > all_).astype(np.int64)


def labelled_pages(count: int = TRAINING_PAGES, seed: int = 7) -> list[tuple[str, set[str]]]:
    """Pages of many layouts with their content pieces.  A layout varies the tags and names of the article and of
    menus, headers, footers, sidebars, notices, adverts, forms and reader comments around it."""
    rng = random.Random(seed)
    pages = []
    for _ in range(count):
        truth: set[str] = set()

        def words(low: int, high: int) -> str:
            line = " ".join("".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=rng.randint(2, 9))) + rng.choice(["", "", "", "", ","]) for _ in range(rng.randint(low, high)))
            return line.strip(",").capitalize() + rng.choice([".", ".", ""])

        def good(low: int, high: int) -> str:
            line = words(low, high)
            truth.add(line)
            return line

        def wrapped(options: list[str], body: str) -> str:
            tag = rng.choice(options)
            return f"<{tag}>{body}</{tag.split()[0]}>"

        def links(low: int, high: int) -> str:
            some = [f'<a href="/x">{words(1, 4)}</a>' for _ in range(rng.randint(low, high))]
            return rng.choice([lambda: "<ul>" + "".join(f"<li>{s}</li>" for s in some) + "</ul>", lambda: " ".join(some), lambda: "".join(f"<div>{s}</div>" for s in some)])()

        def article() -> str:
            out = [f"<h1>{good(1, 12)}</h1>"] if rng.random() < 0.85 else [f"<p>{good(2, 30)}</p>"]
            for _ in range(rng.choice([0, 1, 1, 1, 2, 3, 5, 8, 12])):
                r = rng.random()
                if r < 0.6:
                    out.append(f"<p>{good(*rng.choice([(1, 6), (3, 80), (3, 80), (20, 120)]))}</p>")
                elif r < 0.7:
                    out.append(f"<p><b>{good(1, 40)}<br>" + ("</b></p>" if rng.random() < 0.5 else ""))
                elif r < 0.76:
                    out.append(f"<p>{good(3, 20)} <a href='#'>{good(1, 4)}</a> {good(2, 20)} <em>{good(1, 3)}</em> {good(1, 9)}</p>")
                elif r < 0.82:
                    out.append(f"<h2>{good(1, 8)}</h2>")
                elif r < 0.88:
                    out.append("<ul>" + "".join(f"<li>{good(2, 15)}</li>" for _ in range(rng.randint(2, 5))) + "</ul>")
                elif r < 0.92:
                    out.append(f"<blockquote><p>{good(5, 30)}</p></blockquote>")
                elif r < 0.96:
                    out.append("<table>" + "".join(f"<tr><td>{good(1, 5)}</td><td>{good(1, 5)}</td></tr>" for _ in range(2)) + "</table>")
                else:
                    out.append(f"<pre>{good(3, 20)}</pre>")
            if rng.random() < 0.15:
                out.insert(rng.randint(0, len(out)), wrapped(['div class="ad"', 'div class="advert"', 'aside class="promo"', 'div class="share-buttons"'], words(2, 20)))
            for _ in range(rng.choice([0, 0, 0, 1, 1, 3])):  # what is never shown says nothing about the text around it
                out.insert(rng.randint(0, len(out)), wrapped(["p hidden", 'div style="display:none"', 'p aria-hidden="true"', "script", "style", "noscript"], words(1, 12)))
            return "".join(out)

        semantic = rng.random() < 0.6
        menu = wrapped(["nav", 'nav class="menu"'] if semantic else ['div class="nav"', 'div id="menu"', 'ul class="navbar"', 'div class="breadcrumbs"'], links(3, 8))
        head = wrapped(["header"] if semantic else ['div id="header"', 'div class="masthead"'], rng.choice([f"<h2>{words(1, 4)}</h2>", f"<p>{words(2, 12)}</p>", links(1, 3)]))
        side = wrapped(["aside", 'aside class="sidebar"'] if semantic else ['div class="sidebar"', 'div id="side"', 'div class="widget related"'], f"<h3>{words(1, 3)}</h3>" + rng.choice([links(2, 6), f"<p>{words(5, 40)}</p>"]))
        ad = wrapped(['div class="ad"', 'div class="ads"', 'div id="ad-top"', 'div class="sponsored"', 'section class="advert"', "aside class=promo"], rng.choice([words(3, 50), f"<p>{words(3, 50)}</p>"]))
        note = wrapped(['div class="cookie-notice"', 'div id="consent"', 'div class="banner"', 'div role="alert" class="notice"', 'section class="newsletter"'], f"<p>{words(5, 30)}</p>" + rng.choice(["", "<button>Ok</button>"]))
        form = wrapped(["form", 'form class="search"', 'form id="login"', 'form action="/subscribe"'], f"<label>{words(1, 4)}</label><input name=q>" + rng.choice(["", f"<p>{words(3, 15)}</p>", "<select><option>One<option>Two</select>"]))
        talk = wrapped(['section id="comments"', 'div class="comments"', 'div class="comment-list"', 'ol class="replies"', 'section class="discussion"'], f"<h3>{words(1, 3)}</h3>" + "".join(wrapped(['div class="comment"', "article", "li", "article class=comment"], f"<p>{words(4, 50)}</p>") for _ in range(rng.randint(1, 5))))
        foot = wrapped(["footer"] if semantic else ['div id="footer"', 'div class="footer"', 'div class="copyright"'], rng.choice([f"&copy; {words(2, 20)}", f"<p>{words(3, 30)}</p>", links(2, 6)]))
        box = wrapped(["article", "article", 'article class="post"', "main", 'main id="content"'] if semantic else ['div class="content"', 'div id="main"', 'div class="post-body"', 'div class="entry"', 'td class="story"', "div"], article())
        before = [p for p, q in ((menu, 0.8), (head, 0.5), (ad, 0.5), (note, 0.3), (form, 0.25), (side, 0.2)) if rng.random() < q]
        after = [p for p, q in ((talk, 0.35), (side, 0.3), (ad, 0.2), (note, 0.15), (form, 0.15), (foot, 0.85)) if rng.random() < q]
        if rng.random() < 0.12:  # an article on its own
            before, after = [], []
        rng.shuffle(before)
        body = "".join(before) + box + "".join(after)
        if rng.random() < 0.3:
            body = wrapped(['div id="page"', 'div class="wrapper"', 'div class="container"'], body)
        page = f"<!DOCTYPE html><html><head><title>{words(2, 8)}</title><style>p{{margin:0}}</style><script>var a='</p>';</script></head><body>{body}</body></html>"
        pages.append((page[: rng.randint(len(page) * 9 // 10, len(page))] if rng.random() < 0.1 else page, truth))
    return pages


@lru_cache
def default_model() -> Model:
    return train(labelled_pages())


def _joined(events: list[tuple[int, str]], wanted: np.ndarray) -> str:
    parts: list[str] = []
    for node, piece in events:
        if node < 0:
            parts.append(" ")
        elif wanted[node]:
            parts.append(piece)
    return _WHITE.sub(" ", "".join(parts)).strip()


def extract_batch(pages: list[str], model: Model) -> list[str]:
    """The main text of each page; the pages' trees are one forest for the messages."""
    parsed = [parse(p) for p in pages]
    if not parsed:
        return []
    parts = [features(nodes) for nodes, _ in parsed]
    x, parent, kind, depth = _forest(parts)
    content = (marginals(model, x, parent, kind, depth) > 0.5) & (kind != KINDS.index("silent"))
    out, base = [], 0
    for (nodes, events), _ in zip(parsed, parts, strict=True):
        out.append(_joined(events, content[base : base + len(nodes)]))
        base += len(nodes)
    return out


def extract(df: DataFrame, html: str = "html", model: Model | None = None) -> DataFrame:
    """``df`` without ``html``, with text and n_chars (which replace columns of these names)."""
    from pyspark.sql.pandas.types import to_arrow_schema

    ship(df.sparkSession)
    model = model or default_model()
    kept = [c for c in df.columns if c not in (html, "text", "n_chars")]
    schema = T.StructType([*[df.schema[c] for c in kept], T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])
    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in in_portions(batches, html, 500_000):
            texts = extract_batch([(p or b"").decode("utf-8", "replace") for p in as_bytes(part.column(len(kept)))], model)
            yield pa.RecordBatch.from_arrays([*[part.column(i) for i in range(len(kept))], pa.array(texts, pa.string()), pa.array(list(map(len, texts)), pa.int64())], schema=arrow)

    return df.select(*kept, html).mapInArrow(run, schema)
