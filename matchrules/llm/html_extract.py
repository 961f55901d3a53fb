"""HTML extraction: a tree-structured graphical model over the DOM, solved by sum-product message passing.

Every block element and every run of text in a block is a variable, content or not. Its unary potential comes from its tag,
the words of its class, id and role, its text length and link share; edges carry potentials of parent and
child by the child's tag. Messages go up to the root and down again, and runs of text whose content marginal is over one
half form the main text. Potentials are smoothed counts over labelled pages; `labelled_pages` makes a fixed set of them by
rule, in which containers of known kind are marked, and users may add their own marked pages.

Defined cases: null or empty html gives the empty text; text outside any element hangs on the root, and is all main text if
there is no element; unclosed, misnested and
unknown tags are taken as browsers do in the common cases; repeated rows are extracted once each; a null page id stays null.
"""

from __future__ import annotations

import math
import random
import re
from collections import Counter, defaultdict
from collections.abc import Container, Iterator
from dataclasses import dataclass, field
from functools import lru_cache
from html import unescape

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*+>|[^>]*>)", re.S)
_ATTRIBUTE = re.compile(r"""([^\s"'>/=]+)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s>]+))?""")
_NAME_WORD = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")
#: Element names by the way the parser treats them.
_INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark meter nobr output q rp rt ruby s samp small span strike strong sub sup time tt u var wbr"
    " math maction menclose merror mfrac mi mmultiscripts mn mo mover mpadded mprescripts mroot mrow ms mspace msqrt mstyle msub msubsup msup mtable mtd mtext mtr munder munderover semantics".split())
#: Sources of a formula beside its shown form.
_UNSEEN_INLINE = frozenset(("annotation", "annotation-xml"))
_VOID = frozenset("area base basefont br col embed frame hr img input keygen link meta param source track wbr".split())
_RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
_UNSEEN = frozenset("head script style textarea title template noscript svg select iframe object canvas video audio datalist".split())
_CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section summary table ul".split())
_CLOSES = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "tbody": ("thead", "tbody", "tr", "td", "th"), "tfoot": ("thead", "tbody", "tr", "td", "th"), "option": ("option",), "body": ("head",)}
#: Elements that say nothing of what they hold.
_GENERIC = frozenset("#text div section center table tbody tr td p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd blockquote pre figure figcaption hgroup details summary address fieldset".split())
_WALL = frozenset(("table", "ul", "ol", "dl", "div", "section", "article", "select", "menu"))


@dataclass
class Tree:
    """Nodes in page order; node 0 is the root."""

    tag: list[str] = field(default_factory=lambda: ["#root"])
    parent: list[int] = field(default_factory=lambda: [-1])
    words: list[tuple[str, ...]] = field(default_factory=lambda: [()])
    text: list[str] = field(default_factory=lambda: [""])
    linked: list[int] = field(default_factory=lambda: [0])
    mark: list[int | None] = field(default_factory=lambda: [None])

    def add(self, tag: str, parent: int, words: tuple[str, ...] = (), text: str = "", linked: int = 0, mark: int | None = None) -> int:
        for column, value in ((self.tag, tag), (self.parent, parent), (self.words, words), (self.text, text), (self.linked, linked), (self.mark, self.mark[parent] if mark is None else mark)):
            column.append(value)
        return len(self.tag) - 1


@lru_cache(4096)
def _attributes(raw: str) -> tuple[tuple[str, ...], int | None, bool]:
    """Words of class, id, role and label; the training mark; whether the element is hidden."""
    words: list[str] = []
    mark, hidden = None, False
    for name, value in _ATTRIBUTE.findall(raw):
        name, value = name.lower(), value.strip("\"'")
        if name == "data-main":
            mark = int(value == "1")
        elif name == "hidden":
            hidden = True
        elif name in ("class", "id", "role", "aria-label"):
            words += [w.lower() for w in _NAME_WORD.findall(value)]
    return tuple(sorted({w[:-1] if len(w) > 3 and w.endswith("s") else w for w in words})), mark, hidden


def parse(html: str) -> Tree:
    """The tree of block elements and text runs; elements whose text is never shown are left out."""
    tree = Tree()
    stack: list[tuple[str, int, bool, int]] = [("#root", 0, False, 0)]  # name, node, unseen, links open outside
    parts: list[str] = []
    links = linked = 0

    def flush() -> None:
        nonlocal linked
        if parts:
            text = " ".join("".join(parts).split())
            if text and not stack[-1][2]:
                tree.add("#text", stack[-1][1], (), text, min(linked, len(text)))
            parts.clear()
        linked = 0

    def words_in(piece: str) -> None:
        nonlocal linked
        if piece and not stack[-1][2]:
            plain = unescape(piece) if "&" in piece else piece
            parts.append(plain)
            if links:
                linked += len(plain.strip())

    def close(names: tuple[str, ...], walls: frozenset[str]) -> None:
        nonlocal links
        for k in range(len(stack) - 1, 0, -1):
            if stack[k][0] in names:
                flush()
                links = stack[k][3]
                del stack[k:]
                return
            if stack[k][0] in walls:
                return

    at = 0
    while m := _TOKEN.search(html, at):
        words_in(html[at : m.start()])
        at = m.end()
        if m[2] is None:
            continue
        name, ending = m[2].lower(), bool(m[1])
        if name in _UNSEEN_INLINE and not ending:
            end = re.compile(rf"</{re.escape(name)}\b[^>]*>|\Z", re.I).search(html, at)
            at = end.end() if end else len(html)
            continue
        if name in _INLINE or name in _UNSEEN_INLINE:
            if name == "a":
                links = max(0, links + (-1 if ending else 1))
            continue
        if name == "br":
            parts.append(" ")
            continue
        if ending:
            close((name,), frozenset())
            if name == "p":
                flush()
            continue
        if name in _CLOSES_P:
            close(("p",), _WALL)
        if name in _CLOSES:
            close(_CLOSES[name], _WALL - {"select"})
        flush()
        if name in _VOID:
            continue
        words, mark, hidden = _attributes(m[3])
        unseen = stack[-1][2] or name in _UNSEEN or hidden
        if name in _RAW and not m[3].endswith("/>"):
            end = re.compile(rf"</{re.escape(name)}\b[^>]*>|\Z", re.I).search(html, at)
            at = end.end() if end else len(html)
            continue
        stack.append((name, stack[-1][1] if unseen else tree.add(name, stack[-1][1], words, mark=mark), unseen, links))
    words_in(html[at:])
    flush()
    return tree


def _observations(tree: Tree, known: Container[str] | None = None) -> list[tuple[str, ...]]:
    """Discrete observations of every node: kind, words of its names, length, link share, number of parts, and of text
    whether its surroundings say anything; ``known`` holds the observations of words that do (word:...), all do without it."""
    n = len(tree.tag)
    chars, linked, runs = [0] * n, list(tree.linked), [0] * n
    for v in range(n - 1, -1, -1):
        if tree.tag[v] == "#text":
            chars[v], runs[v] = len(tree.text[v]), 1
        if (p := tree.parent[v]) >= 0:
            chars[p] += chars[v]
            linked[p] += linked[v]
            runs[p] += runs[v]
    plain = [True] * n  # nothing on the way from the body has a name or a tag that says what it is
    for v in range(1, n):
        plain[v] = plain[tree.parent[v]] and (tree.tag[v] in ("html", "body") or tree.tag[v] in _GENERIC and not any(known is None or f"word:{w}" in known for w in tree.words[v]))
    out = []
    for v in range(n):
        c = chars[v]
        share = linked[v] / c if c else 0.0
        if tree.tag[v] != "#text" and runs[v] == 1:  # its one run of text says the same again
            out.append((f"tag:{tree.tag[v]}", *[f"word:{w}" for w in tree.words[v]]))
            continue
        kind = "t" if tree.tag[v] == "#text" else "e"
        out.append((
            f"tag:{tree.tag[v]}", *[f"word:{w}" for w in tree.words[v]], f"{kind}len:{min(int(math.log2(c + 1)) // 2, 6)}",
            f"{kind}link:{0 if share == 0 else 1 + int(share * 2.99)}", f"{kind}runs:{min(int(math.log2(runs[v] + 1)), 4)}", *([f"plain:{plain[v]}"] if kind == "t" else ()),
        ))
    return out


#: States of a node: no main text in it, main text through and through (but for what its parts say), a frame around main text.
ASIDE, MAIN, FRAME = range(3)
#: How much the observations of length and links count, which repeat each other, against tag and names.
_FAINT = 0.4


def _shared(tree: Tree, alike: int = 8) -> dict[int, float]:
    """Weights of the text runs in blocks (two levels up) that hold more than ``alike`` runs."""
    block = {v: tree.parent[max(tree.parent[v], 0)] for v, t in enumerate(tree.tag) if t == "#text"}
    sizes = Counter(block.values())
    return {v: alike / sizes[b] for v, b in block.items() if sizes[b] > alike}


@dataclass
class ContentModel:
    """Potentials: of observations by state (logs), of child states by parent state and child tag, and of the root."""

    unary: dict[str, tuple[float, ...]]
    edges: dict[str, tuple[tuple[float, ...], ...]]
    root: tuple[float, ...]

    def marginals(self, tree: Tree) -> list[float]:
        """Probability of MAIN of every node, by messages up to the root and down again (rescaled at each step)."""
        n = len(tree.tag)
        up: list[list[float]] = []
        shared = _shared(tree)
        for seen in _observations(tree, self.unary):
            a = b = c = 0.0
            for o in seen:
                if x := self.unary.get(o):
                    a, b, c = a + x[0], b + x[1], c + x[2]
            if len(up) in shared:  # runs of one block are alike, so they count as a few
                w = shared[len(up)]
                a, b, c = a * w, b * w, c * w
            top = max(a, b, c)
            up.append([math.exp(max(x - top, -300.0)) for x in (a, b, c)])
        default = self.edges["*"]
        tables = [self.edges.get(t, default) for t in tree.tag]
        sent: list[tuple[float, ...]] = [(1.0, 1.0, 1.0)] * n
        for v in range(n - 1, 0, -1):
            a, b, c = up[v]
            (e, f, g) = tables[v]
            m = (e[0] * a + e[1] * b + e[2] * c, f[0] * a + f[1] * b + f[2] * c, g[0] * a + g[1] * b + g[2] * c)
            top = max(m)
            sent[v] = m = (m[0] / top + 1e-200, m[1] / top + 1e-200, m[2] / top + 1e-200)
            up[tree.parent[v]] = _scaled([x * y for x, y in zip(up[tree.parent[v]], m, strict=True)])
        down: list[list[float]] = [list(self.root)] * n
        out = [0.0] * n
        for v in range(n):
            if v:
                p = tree.parent[v]
                r = _scaled([d * u / m for d, u, m in zip(down[p], up[p], sent[v], strict=True)])
                e = tables[v]
                down[v] = [r[0] * e[0][k] + r[1] * e[1][k] + r[2] * e[2][k] for k in (0, 1, 2)]
            belief = [d * u for d, u in zip(down[v], up[v], strict=True)]
            out[v] = belief[MAIN] / (sum(belief) or 1.0)
        return out

    def extract(self, html: str | None) -> str:
        if not html:
            return ""
        tree = parse(html)
        if all(tag in ("#root", "#text") for tag in tree.tag):  # a text without any element
            return " ".join(t for t in tree.text if t)
        found = self.marginals(tree)
        return " ".join(t for t, tag, p in zip(tree.text, tree.tag, found, strict=True) if tag == "#text" and p > 0.5)


def _scaled(x: list[float]) -> list[float]:
    top = max(x) or 1.0
    return [y / top for y in x]


def states_of(tree: Tree) -> list[int]:
    """True states of a marked page."""
    n = len(tree.tag)
    holds = [tree.tag[v] == "#text" and tree.mark[v] == 1 for v in range(n)]
    for v in range(n - 1, 0, -1):
        if holds[v]:
            holds[tree.parent[v]] = True
    return [(MAIN if tree.mark[v] == 1 else FRAME) if holds[v] else ASIDE for v in range(n)]


def train(pages: list[str], smooth: float = 0.5) -> ContentModel:
    """Count potentials over marked pages: a run of text is main text if its nearest mark says so."""
    seen = [Counter(), Counter(), Counter()]
    total = [0, 0, 0]
    edges: dict[str, Counter] = defaultdict(Counter)
    root = Counter()
    trees = [parse(html) for html in pages]
    names = Counter(f"word:{w}" for tree in trees for words in tree.words for w in words)
    known = {w for w, n in names.items() if n >= 3}
    for tree in trees:
        state = states_of(tree)
        root[state[0]] += 1
        for v, obs in enumerate(_observations(tree, known)):
            total[state[v]] += 1
            seen[state[v]].update(obs)
            if v:
                for key in (tree.tag[v], "*"):
                    edges[key][state[tree.parent[v]], state[v]] += 1
    unary = {}
    for o in set().union(*seen):
        if o.startswith("word:") and o not in known:
            continue
        weight = 1.0 if o.startswith(("word:", "tag:")) else _FAINT
        unary[o] = tuple(weight * math.log((seen[s][o] + smooth) / (total[s] + 2 * smooth)) for s in range(3))
    tables = {}
    whole = edges["*"]
    for key, c in edges.items():
        rows = []
        for p in range(3):
            base = [(whole[p, s] + smooth) / (sum(whole[p, x] for x in range(3)) + 3 * smooth) for s in range(3)]
            rows.append(tuple((c[p, s] + 4 * base[s]) / (sum(c[p, x] for x in range(3)) + 4) for s in range(3)))
        tables[key] = tuple(rows)
    # a tag's share of each state is in the edges already, so tags leave the unary potentials of all but the root
    unary = {o: x for o, x in unary.items() if not o.startswith("tag:")}
    return ContentModel(unary, tables, tuple((root[s] + smooth) / (len(pages) + 3 * smooth) for s in range(3)))


#: Names by which page builders call regions; each page draws from them.
_SIDE_NAMES = (
    "sidebar", "side-bar", "widget", "menu", "main-menu", "navbar", "nav", "navigation", "breadcrumbs", "topbar", "masthead", "site-header", "header", "footer", "site-footer", "bottom", "ad", "ads", "advert", "advertisement", "ad-slot", "banner", "sponsored", "sponsor",
    "promo", "promotion", "cookie-notice", "cookie-banner", "consent", "notice", "alert", "newsletter", "subscribe", "signup", "login", "search", "search-form", "share", "social", "related", "recommended", "popular", "trending", "tags", "pagination", "pager", "copyright", "legal", "toolbar", "skip-link", "popup", "modal", "overlay",
)
_COMMENT_NAMES = ("comments", "comment-list", "comment", "reader-comments", "discussion", "responses", "reply", "disqus", "replies", "feedback")
_MAIN_NAMES = ("content", "main", "main-content", "post", "post-body", "entry", "entry-content", "article", "article-body", "story", "story-body", "text", "body-text", "page-content", "prose")


def _sentence(r: random.Random, words: int) -> str:
    out = ["".join(r.choice("bcdfghlmnprstvz") + r.choice("aeiouäéó") for _ in range(r.randint(1, 4))) for _ in range(words)]
    return (" ".join(out)).capitalize() + r.choice((".", ".", ".", "?", "!", ""))


def _prose(r: random.Random, sentences: int) -> str:
    return " ".join(_sentence(r, r.randint(2, 14)) for _ in range(sentences))


def _link_list(r: random.Random) -> str:
    items = "".join(f'<li><a href="/{k}">{_sentence(r, r.randint(1, 3))}</a></li>' for k in range(r.randint(2, 8)))
    return r.choice((f"<ul>{items}</ul>", f"<ol>{items}</ol>", re.sub("</?li>", " ", items), f"<div>{re.sub('li>', 'span>', items)}</div>"))


def _aside(r: random.Random) -> str:
    """One region that isn't main text."""
    kind = r.randrange(10)
    text = _prose(r, r.randint(1, 3))
    if r.random() < 0.06:  # nothing but its links or its shortness tells
        return f'<div data-main="0">{r.choice((_link_list(r), _link_list(r), f"&copy; {_sentence(r, 2)}", _sentence(r, 1)))}</div>'
    if kind == 0:
        return f'<nav data-main="0">{_link_list(r)}</nav>'
    if kind == 1:
        return f'<footer data-main="0">{r.choice(("", "&copy; "))}{text}</footer>'
    if kind == 2:
        return f'<header data-main="0">{r.choice(("<h1>{}</h1>", "<div>{}</div>", "<p>{}</p>", "{}")).format(_sentence(r, 3))}{_link_list(r) if r.random() < 0.6 else ""}</header>'
    if kind == 3:
        return f'<aside data-main="0">{r.choice((text, f"<h3>{_sentence(r, 2)}</h3><p>{text}</p>", _link_list(r)))}</aside>'
    if kind == 4:
        return f'<form data-main="0" action="/f"><label>{_sentence(r, 2)}</label><input name="q"><p>{text}</p></form>'
    if kind in (5, 6):
        items = "".join(r.choice(("<li>{}</li>", "<div class='comment'><p>{}</p></div>", "<p>{}</p>", "<article class='comment'><p>{}</p></article>")).format(_prose(r, r.randint(1, 4))) for _ in range(r.randint(1, 5)))
        return f'<{(t := r.choice(("div", "div", "div", "section", "ol", "ul")))} data-main="0" {r.choice(("class", "id"))}="{r.choice(_COMMENT_NAMES)}">{r.choice(("", "<h3>Bafo</h3>", "<h2>Lira</h2>"))}{items}</{t}>'
    name = r.choice(_SIDE_NAMES)
    inner = r.choice((text, f"<p>{text}</p>", _link_list(r), f"<span>{text}</span><a href='#'>{_sentence(r, 1)}</a>", f"<h4>{_sentence(r, 2)}</h4>{_link_list(r)}", f"<p>{_prose(r, 4)}</p>"))
    return f'<{(t := r.choice(("div", "div", "div", "div", "section", "p", "ul")))} data-main="0" {r.choice(("class", "id", "role"))}="{name}">{inner}</{t}>'


def _main(r: random.Random) -> str:
    parts = [r.choice((f"<h1>{_sentence(r, 5)}</h1>", f"<header><h1>{_sentence(r, 4)}</h1></header>", f"<h2>{_sentence(r, 4)}</h2>", f"<h1>{_sentence(r, 6)}</h1>", ""))]
    short = r.random() < 0.2
    for _ in range(r.choice((1, 2, 3, 4, 5, 6, 8, 12, 20, 40))):
        text = _prose(r, 1 if short else r.choice((1, 1, 2, 4, 8)))
        if r.random() < 0.25:
            text = text.replace(" ", f' <a href="/x">{_sentence(r, 2)}</a> ', 1)
        parts.append(r.choice(("<p>{}</p>", "<p>{}</p>", "<p>{}</p>", "<p>{}", "<p><b>{}<br>", "<div>{}</div>", "<h2>{}</h2>", "<blockquote>{}</blockquote>", "<ul><li>{}</li><li>Rosa li.</li></ul>", "<pre>{}</pre>", "<table><tr><td>{}</td><td>mo</td></tr></table>", "<section><p>{}</p></section>")).format(text))
        if r.random() < 0.12:
            parts.append(_aside(r))
    kind = r.random()
    if kind < 0.15:  # right in the body, or in whatever stands around
        return "".join(_marked(x) for x in parts)
    inner = "".join(parts)
    if r.random() < 0.3:
        inner = f'<div class="{r.choice(_MAIN_NAMES)}">{inner}</div>'
    if kind < 0.5:
        return f'<article data-main="1">{inner}</article>'
    if kind < 0.65:
        return f'<main data-main="1">{inner}</main>'
    if kind < 0.8:
        return f'<{(t := r.choice(("div", "div", "section")))} data-main="1" {r.choice(("class", "id"))}="{r.choice(_MAIN_NAMES)}">{inner}</{t}>'
    if kind < 0.88:
        return f'<{(t := r.choice(("div", "section")))} data-main="1" {r.choice(("class", "id"))}="{_sentence(r, 1).strip(".?!").lower()}">{inner}</{t}>'
    if kind < 0.91:
        return f'<table data-main="1"><tr><td>{inner}</td></tr></table>'
    t = r.choice(("div", "div", "section", "center"))
    inner = r.choice((inner, inner, f"<div>{inner}</div>", f"<section>{inner}</section>", f"<div><div>{inner}</div></div>"))
    return f'<{t} data-main="1">{inner}</{t}>'


def _marked(part: str) -> str:
    """A part with the mark of main text on its own element, unless that has one."""
    return part if "data-main" in part.partition(">")[0] else re.sub(r"^<(\w+)", r'<\1 data-main="1"', part)


def labelled_pages(pages: int = 1200, seed: int = 4) -> list[str]:
    """Marked training pages: a head, regions around one main text, in the orders and wrappings in which pages have them."""
    r = random.Random(seed)
    out = [f'<body data-main="1">{_prose(r, r.randint(1, 6))}' for _ in range(pages // 60)]  # text without any block
    for _ in range(pages):
        before, after = ("".join(_aside(r) for _ in range(r.randint(0, 4))) for _ in range(2))
        body = f"{before}{_main(r)}{after}"
        wrapped = r.random()
        if wrapped < 0.25:
            body = f'<div class="{r.choice(("wrapper", "wrap", "container", "page", "layout", "row", "inner"))}">{body}</div>'
        elif wrapped < 0.4:
            body = f"<div>{body}</div>"
        out.append(f'<!DOCTYPE html><html><head><title>x</title><script>var a="</p>";</script></head><body data-main="0">{body}' + r.choice(("</body></html>", "")))
    return out


@lru_cache(1)
def default_model() -> ContentModel:
    return train(labelled_pages())


def extract_pages(pages: DataFrame, model: ContentModel | None = None, keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """Columns ``keep``, the main text and its number of code points for every row of ``pages``."""
    model = model or default_model()

    @F.pandas_udf("string")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for pages_ in batches:
            yield pd.Series([model.extract(h) if isinstance(h, str) else "" for h in pages_])

    found = pages.select(*keep, run(F.col("html").cast("string")).alias("text_"))
    return found.select(*keep, F.col("text_").alias("text"), F.length("text_").cast("long").alias("n_chars"))
