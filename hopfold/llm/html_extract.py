"""Main text of web pages by a tree-structured graphical model of the DOM.

Every element of a page is a binary variable (part of the article or not). Its
own features give it a unary potential, and the edge to its parent a pair
potential; both are trained from labelled pages. Sum-product messages go up from
the leaves and down again, which on a tree gives exact marginals, and a text
belongs to the article if the element that holds it does.

The labelled pages come from ``labelled_pages``, a generator of page layouts
with the truth for every element; none of the tables is used for training.

Text of a block: character references decoded, white space to one space,
trimmed; blocks join in page order by a line feed. A block ends at the start or
end of any block-level element. ``br`` is white space.

Defined results: null, empty and textless pages give an empty text; a page
without any tag is all article; unclosed and stray tags are accepted; repeated rows are extracted each; other columns are
ignored.
"""

from __future__ import annotations

import functools
import html as entities
import math
import random
import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopfold.llm.common import map_batches

# How elements behave.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title iframe svg math object select option canvas audio video".split())
HIDDEN = RAW | {"head"}
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li "
    "main menu nav ol p pre section summary table tbody td tfoot th thead title tr ul option select textarea".split()
)
#: A start tag of the key ends an open element of the value, up to the nearest element of STOP.
ENDS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
ENDS_P = BLOCK - {"td", "th", "tr", "tbody", "thead", "tfoot", "caption", "body", "html", "head", "option", "select", "textarea", "title", "legend"}
STOP = frozenset("table ul ol dl div article section body select html aside nav main header footer form blockquote menu".split())

# A tag ends at the first ">" outside a quoted value; a quote opens a value only after "=", as in browsers.
_VALUE = r"=\s*(?>\"[^\"]*\"|'[^']*'|[^\s>]*)"
_TOKEN = re.compile(rf"<!--(?>-?>|.*?(?:--!?>|\Z))|<[!?][^>]*(?:>|\Z)|</(?![a-zA-Z])[^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?>{_VALUE}|[^>=]+)*+)(?:>|\Z)", re.S)
_ATTR = re.compile(r"([^\s=/>\"']+)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+)")
_BODY = re.compile(r"<(?:html|body)(?=[\s/>])", re.I)
_SPACE = re.compile(r"[ \t\n\r\f\v   　]+")
_NAME_PART = re.compile(r"[a-z]+")
_KEYS = ("class", "id", "role", "itemprop", "aria-label")

# Parts of class, id and role names that tell article from surroundings.
GOOD = frozenset("article content main body post entry story text prose blog page single".split())
BAD = frozenset(
    "ad ads advert advertisement banner sponsor sponsored promo promotion nav navigation menu breadcrumb breadcrumbs header masthead footer copyright sidebar side aside widget related recommend "
    "recommended share sharing social comment comments reply replies discussion disqus cookie cookies consent gdpr notice alert newsletter subscribe signup login form search tags pagination pager "
    "popup modal overlay skip toolbar legal disclaimer feedback respond reader readers complementary contentinfo".split()
)


@dataclass
class Node:
    tag: str
    parent: int
    names: frozenset[str] = frozenset()
    texts: list[tuple[int, str]] = field(default_factory=list)  # (place, text)
    own: int = 0
    linked: int = 0
    total: int = 0
    kids: int = 0
    kind: str = "block"


@functools.cache
def _end_of(tag: str) -> re.Pattern:
    return re.compile(rf"</{tag}(?=[\s/>])[^>]*>", re.I)


def parse(page: str) -> tuple[list[Node], list[tuple[int, int | None, str]]]:
    """Elements in page order (parents first) and events (element, None, text) or (element, 1, '') where a block ends."""
    nodes = [Node("#", -1)]
    events: list[tuple[int, int | None, str]] = []
    stack = [0]
    if not _BODY.search(page):  # a browser adds the body that is not written
        nodes.append(Node("body", 0))
        stack.append(1)
    at, n = 0, len(page)

    def text(raw: str) -> None:
        if raw:
            events.append((stack[-1], None, raw))

    while at < n:
        m = _TOKEN.search(page, at)
        if not m:
            text(page[at:])
            break
        text(page[at : m.start()])
        at = m.end()
        if not m.group(2):
            continue
        tag = m.group(2).lower()
        if m.group(1):
            if tag in BLOCK:
                events.append((stack[-1], 1, ""))
            for k in range(len(stack) - 1, 0, -1):
                open_tag = nodes[stack[k]].tag
                if open_tag == tag:
                    del stack[k:]
                    break
                if open_tag in STOP and tag not in STOP and tag not in ("p",):
                    break
                if open_tag in STOP and tag == "p":
                    break
            continue
        if tag in ENDS_P or tag in ENDS:
            for k in range(len(stack) - 1, 0, -1):
                open_tag = nodes[stack[k]].tag
                if (tag in ENDS_P and open_tag == "p") or open_tag in ENDS.get(tag, ()):
                    del stack[k:]
                    break
                if open_tag in STOP:
                    break
        if tag in BLOCK:
            events.append((stack[-1], 1, ""))
        if tag == "br":
            text(" ")
        names: set[str] = set()
        if m.group(3):
            for k, v in _ATTR.findall(m.group(3)):
                if k.lower() in _KEYS:
                    names.update(_NAME_PART.findall(re.sub(r"(?<=[a-z])(?=[A-Z])", " ", v).lower()))
        nodes.append(Node(tag, stack[-1], frozenset(names)))
        nodes[stack[-1]].kids += 1
        me = len(nodes) - 1
        if tag in VOID:
            continue
        if tag in RAW:
            end = _end_of(tag).search(page, at)
            at = end.end() if end else (n if tag in ("script", "style") else at)
            continue
        stack.append(me)
    return nodes, events


def measure(nodes: list[Node], events: list[tuple[int, int | None, str]]) -> None:
    """Letters of each element: its own, in links, and in all below it; and the kind of its edge."""
    for node, end, raw in events:
        if end is None:
            nodes[node].own += len(raw.strip())
    inside = [False] * len(nodes)
    for k, x in enumerate(nodes):
        if x.parent >= 0:
            inside[k] = inside[x.parent] or x.tag == "a"
    for k in range(len(nodes) - 1, -1, -1):
        x = nodes[k]
        x.total += x.own
        if inside[k]:
            x.linked += x.own
        if x.parent >= 0:
            nodes[x.parent].total += x.total
            nodes[x.parent].linked += x.linked
    held = any(_holds(x) for x in nodes)
    for x in nodes[1:]:
        x.kind = edge_kind(x, nodes[x.parent], held)


def _size(n: int) -> int:
    return 0 if n == 0 else 1 if n < 25 else 2 if n < 80 else 3 if n < 300 else 4


def unary_features(x: Node) -> tuple[str, ...]:
    """What an element shows of itself; names and framing tags speak through its edge."""
    share = 0 if not x.total else min(3, int(4 * x.linked / x.total))
    return (f"tag={x.tag}", f"own={_size(x.own)}", f"total={_size(x.total)}", f"links={share}")


def _holds(x: Node) -> bool:
    """Whether an element says of itself that it holds an article."""
    return x.tag in ("article", "main") or bool(x.names & GOOD and x.tag in BLOCK and not x.names & BAD)


def edge_kind(x: Node, parent: Node, held: bool) -> str:
    """Pair potentials depend on what kind of element hangs on the edge; ``held``: some element of the page says that it holds an article."""
    if x.tag == "header" and parent.tag in ("article", "main", "section"):
        return "lead"
    if x.tag in ("nav", "header", "footer", "aside", "form", "menu", "dialog", "button"):
        return "frame"
    if x.names & BAD:
        return "bad"
    if x.tag in ("article", "main"):
        return "core"
    if x.names & GOOD:
        return "good"
    if not held and (x.tag in ("html", "body") or parent.tag in ("html", "body")):
        return "bare"
    return "block" if x.tag in BLOCK else "inline"


@dataclass
class TreeModel:
    unary: dict[str, float]  # log-odds of a feature for the article
    pair: dict[str, tuple[tuple[float, float], tuple[float, float]]]  # P(own label | label of the parent)
    prior: float = 0.0

    def marginals(self, nodes: list[Node]) -> list[float]:
        """P(article) of every element: messages up, then down. Node 0 is the page and is outside the article."""
        n = len(nodes)
        local = []
        for x in nodes:
            odds = self.prior + sum(self.unary.get(f, 0.0) for f in unary_features(x))
            odds = max(-12.0, min(12.0, odds))
            p = 1 / (1 + math.exp(-odds))
            local.append([1 - p, p])
        local[0] = [1.0, 1e-9]
        up = [[1.0, 1.0] for _ in nodes]
        sent: list[tuple[float, float]] = [(1.0, 1.0)] * n
        pairs = [self.pair[x.kind] for x in nodes]
        for k in range(n - 1, 0, -1):
            b0, b1 = local[k][0] * up[k][0], local[k][1] * up[k][1]
            t = pairs[k]
            m0, m1 = t[0][0] * b0 + t[0][1] * b1, t[1][0] * b0 + t[1][1] * b1
            z = m0 + m1
            sent[k] = (m0 / z, m1 / z)
            u = up[nodes[k].parent]
            u[0] *= sent[k][0]
            u[1] *= sent[k][1]
            z = u[0] + u[1]
            if z < 1e-100:
                u[0] /= z
                u[1] /= z
        out = [0.0] * n
        belief = [local[0][0] * up[0][0], local[0][1] * up[0][1]]
        beliefs = [belief] + [[0.0, 0.0]] * (n - 1)
        for k in range(1, n):
            p = beliefs[nodes[k].parent]
            r0, r1 = p[0] / max(sent[k][0], 1e-300), p[1] / max(sent[k][1], 1e-300)
            z = r0 + r1
            r0, r1 = r0 / z, r1 / z
            t = pairs[k]
            b0 = local[k][0] * up[k][0] * (r0 * t[0][0] + r1 * t[1][0])
            b1 = local[k][1] * up[k][1] * (r0 * t[0][1] + r1 * t[1][1])
            z = b0 + b1 or 1.0
            beliefs[k] = [b0 / z, b1 / z]
            out[k] = b1 / z
        return out


def train(pages: list[tuple[str, str]], temper: float = 0.25) -> TreeModel:
    """Potentials counted on labelled pages.

    An edge potential is the share of each own label under each label of the
    parent, by kind of edge; a unary one the likelihood ratio of a feature in and
    outside the article, tempered as features of an element go together. Both
    have one added count.
    """
    edges: dict[str, Counter] = defaultdict(Counter)
    shown: tuple[Counter, Counter] = (Counter(), Counter())
    totals = [0, 0]
    for page, _ in pages:
        nodes, events = parse(page)
        measure(nodes, events)
        truth = _truth(page, nodes)
        for k, x in enumerate(nodes[1:], 1):
            edges[x.kind][truth[x.parent], truth[k]] += 1
            shown[truth[k]].update(unary_features(x))
            totals[truth[k]] += 1
    pair = {}
    for kind in ("frame", "lead", "bad", "core", "good", "bare", "block", "inline"):
        lines = []
        for parent in (0, 1):
            c = [edges[kind][parent, own] + 1 for own in (0, 1)]
            lines.append((c[0] / sum(c), c[1] / sum(c)))
        pair[kind] = tuple(lines)
    unary = {f: temper * math.log((shown[1][f] + 1) / (totals[1] + 2) * (totals[0] + 2) / (shown[0][f] + 1)) for f in {*shown[0], *shown[1]}}
    return TreeModel(unary, pair)


_MARK = "data-truth"


def _truth(page: str, nodes: list[Node]) -> list[int]:
    """Labels from the order of the marks: the k-th start tag of the page is element k."""
    marks = []
    at = 0
    while m := _TOKEN.search(page, at):
        at = m.end()
        if m.group(2) and not m.group(1):
            tag = m.group(2).lower()
            marks.append(1 if f'{_MARK}="1"' in m.group(3) else 0)
            if tag in RAW and (end := _end_of(tag).search(page, at)):
                at = end.end()
    assert len(marks) == len(nodes) - 1
    return [0, *marks]


def labelled_pages(n: int = 400, seed: int = 5) -> list[tuple[str, str]]:
    """Page layouts of many kinds with a truth mark on every element of the article."""
    rng = random.Random(seed)
    vocabulary = ["".join(rng.choice(("ra", "lo", "mi", "tes", "on", "ver", "ka", "sti")) for _ in range(rng.randint(1, 4))) for _ in range(300)]

    def words(lo: int, hi: int) -> str:
        return " ".join(rng.choice(vocabulary) for _ in range(rng.randint(lo, hi)))

    def el(tag: str, inside: str, attrs: str = "", truth: bool = False) -> str:
        return f"<{tag}{' ' + attrs if attrs else ''}{f' {_MARK}={chr(34)}1{chr(34)}' if truth else ''}>{inside}</{tag}>"

    def links(k: int) -> str:
        return el("ul", "".join(el("li", el("a", words(1, 3), 'href="/x"')) for _ in range(k)))

    def frame(kind: str) -> str:
        inside = {
            "nav": lambda: links(rng.randint(3, 9)),
            "header": lambda: el("a", words(1, 3), 'href="/"') + (el("p", words(2, 8)) if rng.random() < 0.5 else ""),
            "footer": lambda: "&copy; " + words(2, 12) + (el("p", words(3, 15)) if rng.random() < 0.5 else ""),
            "aside": lambda: el("h3", words(1, 4)) + (links(4) if rng.random() < 0.6 else el("p", words(5, 40))),
            "form": lambda: el("label", words(1, 4)) + "<input>" + el("button", words(1, 2)) + (el("p", words(4, 20)) if rng.random() < 0.5 else ""),
        }[kind]()
        return el(kind, inside, rng.choice(("", "", f'class="{kind}"', f'id="site-{kind}"')))

    bad = ("ad", "ad-slot", "advert", "comments", "comment-list", "related", "share", "cookie-notice", "newsletter", "sidebar", "promo", "social", "breadcrumbs", "menu", "banner", "notice", "sponsored", "reader-comments")

    def box() -> str:
        inner = "".join(el("p", words(3, 60)) for _ in range(rng.randint(1, 4))) if rng.random() < 0.6 else words(2, 30)
        if rng.random() < 0.3:
            inner += links(rng.randint(2, 5))
        return el(rng.choice(("div", "div", "section", "aside", "ul", "p")), inner, rng.choice(("class", "id")) + f'="{rng.choice(bad)}"')

    def body() -> str:
        out = [el("h1", words(2, 9), truth=True)] if rng.random() < 0.9 else []
        if out and rng.random() < 0.25:
            out = [el("header", out[0] + (el("p", words(2, 9), "", True) if rng.random() < 0.5 else ""), "", True)]
        for _ in range(rng.randint(1, 12)):
            r = rng.random()
            if r < 0.68:
                text = words(1, 90)
                if rng.random() < 0.25:
                    text += " " + el("a", words(1, 4), 'href="/y"', True) + " " + words(1, 9)
                if rng.random() < 0.3:
                    text = el(rng.choice(("b", "i", "em", "strong", "span")), words(1, 6), "", True) + " " + text
                if rng.random() < 0.2:
                    text += f"<br {_MARK}=\"1\">" + words(1, 9)
                out.append(el(rng.choice(("p", "p", "p", "p", "div")), text, "", True))
            elif r < 0.76:
                out.append(el(rng.choice(("h2", "h3")), words(1, 7), "", True))
            elif r < 0.83:
                out.append(el(rng.choice(("ul", "ol")), "".join(el("li", words(1, 25), "", True) for _ in range(rng.randint(2, 6))), "", True))
            elif r < 0.87:
                out.append(el(rng.choice(("blockquote", "pre", "figure")), words(3, 40), "", True))
            elif r < 0.9:
                out.append(el("table", el("tr", el("td", words(1, 5), "", True) + el("td", words(1, 5), "", True), "", True), "", True))
            else:
                out.append(box())
        return "".join(out)

    def bare() -> str:
        """The article in the body itself, between the usual surroundings."""
        text = body() if rng.random() < 0.8 else words(20, 120) + f"<br {_MARK}=\"1\">" + words(5, 60)
        parts = [frame(k) for k in ("header", "nav") if rng.random() < 0.5] + [box() for _ in range(rng.randint(0, 1))] + [text]
        parts += [box() for _ in range(rng.randint(0, 2))] + [frame(k) for k in ("aside", "form", "footer") if rng.random() < 0.4]
        inside = "".join(parts)
        return el("html", el("head", el("title", words(2, 8))) + el("body", inside, "", True)) if rng.random() < 0.8 else el("body", inside, "", True)

    pages = []
    for _ in range(n):
        style = rng.random()
        if rng.random() < 0.2:
            pages.append((bare(), _MARK))
            continue
        if style < 0.55:
            core = el("article", body(), rng.choice(("", "", 'class="post"', 'id="content"')), True)
        elif style < 0.7:
            core = el("main", el("div", body(), rng.choice(('class="entry-content"', 'class="article-body"', "")), True), "", True)
        elif style < 0.9:
            core = el("div", body(), rng.choice(('class="content"', 'id="main"', 'class="article-text"', 'class="story"')), True)
        else:
            core = el("main", el("article", body(), "", True), "", True)
        parts = [frame("nav")] if rng.random() < 0.8 else []
        if rng.random() < 0.5:
            parts.insert(0, frame("header"))
        parts += [box() for _ in range(rng.randint(0, 2))]
        parts.append(core)
        parts += [box() for _ in range(rng.randint(0, 2))]
        parts += [frame(k) for k in ("aside", "form", "footer") if rng.random() < 0.55]
        pages.append((el("html", el("head", el("title", words(2, 8)) + el("style", "p{}")) + el("body", "".join(parts))), _MARK))
    return pages


@functools.lru_cache(maxsize=1)
def default_model() -> TreeModel:
    return train(labelled_pages())


def clean(raw: str) -> str:
    return _SPACE.sub(" ", entities.unescape(raw)).strip(" ")


def extract(page: str | None, model: TreeModel) -> str:
    if not page:
        return ""
    nodes, events = parse(page)
    measure(nodes, events)
    inside = model.marginals(nodes)
    hidden = [False] * len(nodes)
    for k, x in enumerate(nodes[1:], 1):
        hidden[k] = hidden[x.parent] or x.tag in HIDDEN
    blocks: list[str] = []
    held: list[str] = []
    for node, end, raw in events:
        if end:
            if held and (t := clean("".join(held))):
                blocks.append(t)
            held = []
        elif not hidden[node] and inside[node] >= 0.5:
            held.append(raw)
    if held and (t := clean("".join(held))):
        blocks.append(t)
    return "\n".join(blocks)


def main_text(pages: DataFrame, model: TreeModel | None = None) -> DataFrame:
    """(page_id, url, text, n_chars), one row per page row."""
    sent = pages.sparkSession.sparkContext.broadcast(model or default_model())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for batch in batches:
            texts = [extract(x.as_py(), m) for x in batch.column(2)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"]
            )

    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return map_batches(rows, run, "page_id long, url string, text string, n_chars long")
