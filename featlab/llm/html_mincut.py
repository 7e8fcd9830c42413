"""Main text of a page by minimum-cut labelling.

A page is read once into text blocks (runs of text between block-level tags).  A logistic classifier gives each block a
cost for each label, from the block's own text and the element that holds it; the costs become capacities from the source
(content) and to the sink (boilerplate).  Smoothness edges join blocks that follow each other, blocks under one parent
element, and all blocks of one region: the main or article element of the page is a node of its own on the source's side,
and what lies outside it, where there is one, a node on the sink's side.  An edge across the border of a marked element
(advert, menu, comments) holds a tenth.  The minimum cut, found by maximum flow (Dinic), labels the blocks: the source side
is content.  So headings and short lines of an article, which are boilerplate by their own costs, are won back by it.

The classifier's weights are fitted to the blocks of a bounded sample of the pages themselves: blocks inside a page's one
main or article element are labelled content, the others boilerplate.  The fit is drawn towards given weights, which stand
where no page has such an element.

What is never text of an article (scripts, styles, form controls, templates, the head) is not turned into blocks at all.
Names of adverts, notices, comment lists, menus and the like are finite features.  Modifiers (``has-sidebar``) name
nothing, and an element that holds the main or article element or most of the page's text is a wrapper, whose name or kind
says nothing about its text.

Defined results: null or blank html gives the empty text; unclosed and stray tags and unclosed quotes are tolerated as
browsers do; a page without any content block gives the empty text; repeated rows are alike; other columns are ignored;
empty input gives empty output.  Reading takes time in proportion to a page's length, however deep its elements nest.
"""

from __future__ import annotations

import html as entities
import re
from collections import defaultdict, deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Roles of elements.
UNREAD = frozenset("script style noscript template svg math head title select option datalist textarea button iframe object canvas audio video map input dialog".split())
#: What no browser renders as text of the page.
UNRENDERED = frozenset("script style template head title datalist iframe object canvas audio video".split())
RAW = frozenset("script style textarea title noscript iframe template".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset(
    "address article aside blockquote body br caption center dd details dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 "
    "header hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
MAIN = frozenset(["article", "main"])
OUTSIDE = frozenset(["nav", "footer", "aside", "menu"])
FORM = frozenset(["form", "fieldset", "label"])
HEADINGS = frozenset(["h1", "h2", "h3", "h4", "h5", "h6"])
#: Blocks that hold text, not other blocks: what is near in the page is what shares the element around them.
LEAF = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd td th pre caption figcaption summary legend".split())
#: Elements that a new one of the same kind closes, and the elements that keep it open.
CLOSES = {"p": ("p", BLOCK - {"p", "br", "hr"}), "li": ("li", frozenset(["ul", "ol", "menu"])), "td": ("td", frozenset(["tr", "table"])), "th": ("th", frozenset(["tr", "table"])),
          "tr": ("tr", frozenset(["table"])), "dt": ("dd", frozenset(["dl"])), "dd": ("dt", frozenset(["dl"])), "option": ("option", frozenset(["select"]))}
#: Words of class, id and role names that mark what is not the article.
FOREIGN = frozenset(
    "ad ads adv advert adverts advertisement advertising adbox adslot banner sponsor sponsored promo promotion promoted comment comments disqus respond "
    "nav navbar navigation menubar breadcrumb breadcrumbs pagination pager toc sidebar rail widget footer footnav masthead topbar toolbar cookie cookies consent gdpr "
    "popup modal overlay newsletter subscribe subscription signup login tagcloud copyright disclaimer complementary contentinfo".split()
)
#: Words that mark it only where they are the whole name, or stand before a word for a container or after one for a site.
WEAK = frozenset("menu more legal notice notification notifications alert side aside share sharing social follow popular trending related recommended recommendations header foot tags search form skip hidden reply replies discussion".split())
CONTAINER = frozenset("bar box list links link block section area container wrapper wrap panel module buttons button menu items posts articles stories".split())
SITE = frozenset("site page cookie privacy global top main primary user reader".split())
#: Words that make the next word of a name tell what a page or layout has, not what an element is.
MODIFIERS = frozenset("has have no not with without is hide show".split())
NATIVE = frozenset("article content main post entry story body text".split())
TAG_NAME = re.compile(r"[a-zA-Z][^\s/>]*")
ATTRIBUTE = re.compile(r"""[\s/]*([^\s/>][^\s/>=]*)\s*(=\s*)?""")
BARE = re.compile(r"[^\s>]*")
PARTS = re.compile(r"[a-z]+")
CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")
HIDING = frozenset(["class", "id", "role", "hidden", "aria-hidden", "style"])


class Block:
    __slots__ = ("text", "linked", "parent", "main", "outside", "foreign", "heading", "paragraph", "header", "mark", "region")

    def __init__(self, text: str, linked: int, parent: int, flags: tuple[bool, ...], mark: int = 0, region: int = 0):
        self.text, self.linked, self.parent, self.mark, self.region = text, linked, parent, mark, region
        self.main, self.outside, self.foreign, self.heading, self.paragraph, self.header = flags

    @property
    def apart(self) -> bool:
        return self.foreign or self.outside or (self.header and not self.heading)


def _marks(token: str) -> bool:
    """Whether one name (of a class, an id or a role) marks what is not the article."""
    parts = PARTS.findall(CAMEL.sub(" ", token).lower())
    around = ["", *parts, ""]
    for i, p in enumerate(parts):
        before, after = around[i], around[i + 2]
        if before in MODIFIERS:
            continue
        if p in FOREIGN or p in WEAK and (len(parts) == 1 or after in CONTAINER or before in SITE and not after):
            return True
    return False


def _named(attributes: list[tuple[str, str]]) -> tuple[bool, bool, bool]:
    """Whether the names of an element mark it as foreign to the article, whether it is hidden, and whether only from readers aloud."""
    foreign = hidden = silent = False
    for kind, value in attributes:
        if kind == "aria-hidden":
            silent = silent or value == "true"
        elif kind == "hidden" or (kind == "style" and "display:none" in value.replace(" ", "").lower()):
            hidden = True
        elif kind in ("class", "id", "role"):
            for token in value.split():
                if not foreign and _marks(token):
                    parts = PARTS.findall(CAMEL.sub(" ", token).lower())
                    modified = kind == "class" and not MODIFIERS.isdisjoint(parts)
                    native = kind == "class" and parts[0] in NATIVE and parts[-1] not in FOREIGN
                    foreign = not modified and not native
    return foreign, hidden, silent


def _unwrapped(blocks: list[Block], mains: dict[int, list], above: dict[int, int], main_above: dict[int, int]) -> None:
    """Keeps as foreign only what is under a marked element that is not a wrapper of the page, and names the page's region.

    ``mains`` has size of text, name, mark and nearest marked element of each main or article element; where no main
    element has text, the longest article without a mark is the page's own (others may be comments or teasers).
    ``above`` leads from a marked element to the next one around it, ``main_above`` likewise for main elements.
    """
    for number in sorted(mains, reverse=True):  # inner elements have the larger numbers
        if main_above[number]:
            mains[main_above[number]][0] += mains[number][0]
    own = [n for n, m in mains.items() if m[1] == "main" and m[0]] or sorted((n for n, m in mains.items() if m[1] == "article" and m[0] and not m[2]), key=lambda n: -mains[n][0])[:1]
    holds_main: set[int] = set()
    for n in own:
        mark = mains[n][3]
        while mark and mark not in holds_main:
            holds_main.add(mark)
            mark = above[mark]
    size: dict[int, int] = dict.fromkeys(above, 0)
    for b in blocks:
        if b.mark:
            size[b.mark] += len(b.text)
    for mark in sorted(above, reverse=True):
        if above[mark]:
            size[above[mark]] += size[mark]
    total = sum(len(b.text) for b in blocks)
    bad = {0: False}
    for mark in sorted(above):
        bad[mark] = (mark not in holds_main and 2 * size[mark] <= total) or bad[above[mark]]
    inside = set()
    for n in sorted(mains):
        if n in own or main_above[n] in inside:
            inside.add(n)
    for b in blocks:
        b.foreign = bad[b.mark]
        b.main = b.region in inside


def _attributes(page: str, at: int, last_quote: dict[str, int]) -> tuple[list[tuple[str, str]], int, bool]:
    """The attributes of a tag whose name ends at ``at``, where the tag ends, and whether it closes itself.

    As in browsers a quote opens a value only right after the equals sign; one that is never closed is an ordinary sign.
    """
    out: list[tuple[str, str]] = []
    length = len(page)
    while True:
        found = ATTRIBUTE.match(page, at)
        if not found:
            end = page.find(">", at)
            return (out, end + 1, page[end - 1] == "/") if end >= 0 else (out, length, False)
        name, at = found[1].lower(), found.end()
        value = ""
        if found[2]:
            quote = page[at : at + 1]
            if quote in last_quote and at < last_quote[quote]:
                stop = page.find(quote, at + 1)
                value, at = page[at + 1 : stop], stop + 1
            else:
                bare = BARE.match(page, at)
                value, at = bare[0], bare.end()
        if name in HIDING:
            out.append((name, entities.unescape(value)))


def blocks_of(page: str, unread_names: frozenset[str] = UNREAD, unread_silent: bool = True) -> list[Block]:
    """Text blocks in page order, with what encloses them; text in hidden elements and those of ``unread_names`` is left out."""
    out: list[Block] = []
    stack: list[tuple[str, bool, bool, int]] = []  # name, marked, unread, number
    places: defaultdict[str, list[int]] = defaultdict(list)  # of the open elements of a name in the stack
    mains: dict[int, list] = {}
    above: dict[int, int] = {}
    main_above: dict[int, int] = {}
    marks, regions, serial = [0], [0], 0
    text: list[str] = []
    linked = 0
    unread = 0
    last_quote = {q: page.rfind(q) for q in "\"'"}

    def close_block() -> None:
        nonlocal linked
        if text:
            whole = " ".join(entities.unescape("".join(text)).split())
            if whole:
                near = [x[0] for x in stack[-4:]]
                holders = [x for x in stack[-8:] if x[0] in BLOCK]
                holders = holders[:-1] if len(holders) > 1 and holders[-1][0] in LEAF else holders
                outside = any(places[n] for n in OUTSIDE)
                flags = (False, outside, False, any(n in HEADINGS for n in near), "p" in near, bool(places["header"]))
                out.append(Block(whole, linked, holders[-1][3] if holders else 0, flags, marks[-1], regions[-1]))
                if regions[-1]:
                    mains[regions[-1]][0] += len(whole)
            text.clear()
        linked = 0

    def leave(depth: int) -> None:
        nonlocal unread
        while len(stack) > depth:
            name, marked, was_unread, number = stack.pop()
            places[name].pop()
            unread -= was_unread
            if marked:
                marks.pop()
            if name in MAIN:
                regions.pop()

    at, length = 0, len(page)
    while at < length:
        stop = page.find("<", at)
        stop = length if stop < 0 else stop
        if stop > at and not unread:
            piece = page[at:stop]
            text.append(piece)
            if places["a"]:
                linked += len(piece)
        if stop == length:
            break
        at = stop + 1
        if page.startswith("!--", at):
            end = at + 2 if page.startswith((">", "->"), at + 3) else page.find("-->", at + 3)
            at = length if end < 0 else page.find(">", end) + 1
            continue
        closing = page.startswith("/", at)
        found = TAG_NAME.match(page, at + closing)
        if not found:
            if closing or page[at : at + 1] in ("!", "?"):  # a comment of the wrong kind
                end = page.find(">", at)
                at = length if end < 0 else end + 1
            elif not unread:
                text.append("<")
            continue
        name = found[0].lower()
        attributes, at, itself = _attributes(page, found.end(), last_quote)
        if name in BLOCK or name in UNREAD or name in unread_names:
            close_block()
        if closing:
            if places[name]:
                leave(places[name][-1])
            continue
        if name in VOID:
            continue
        for same, fence in (CLOSES[name],) if name in CLOSES else (CLOSES["p"],) if name in BLOCK else ():
            last = max((places[n][-1] for n in {same, name if name in CLOSES else same} if places[n]), default=-1)
            if last >= 0 and last > max((places[n][-1] for n in fence if places[n]), default=-1):
                leave(last)
        if itself and name not in BLOCK:
            continue
        marked, hidden, silent = _named(attributes) if attributes else (False, False, False)
        marked = (marked or name in FORM) and name not in ("html", "body")
        is_unread = name in unread_names or hidden or (silent and unread_silent)
        serial += 1
        if name in MAIN:
            mains[serial] = [0, name, marked, marks[-1]]
            main_above[serial] = regions[-1]
            regions.append(serial)
        if marked:
            above[serial] = marks[-1]
            marks.append(serial)
        places[name].append(len(stack))
        stack.append((name, marked, is_unread, serial))
        unread += is_unread
        if name in RAW and (name != "noscript" or is_unread):  # their content is not markup
            end = re.compile(f"</{name}(?=[\\s/>])", re.I).search(page, at)
            stop = end.start() if end else length
            if not unread:
                text.append(page[at:stop])
            at = stop
    close_block()
    _unwrapped(out, mains, above, main_above)
    return out


#: Features of a block and the weights that a fit is drawn towards (log odds of content).
FEATURES = ("bias", "words", "links", "paragraph", "heading", "sentence", "notice", "outside", "foreign")
PRIOR = np.array([-0.5, 0.45, -4.0, 1.0, 0.8, 0.5, -3.0, -12.0, -10.0])


def features(block: Block) -> list[float]:
    words = block.text.count(" ") + 1
    share = min(1.0, block.linked / max(1, len(block.text)))
    notice = "©" in block.text[:40] or "all rights reserved" in block.text.lower()
    apart = block.outside or (block.header and not block.heading)
    return [1.0, float(np.log1p(words)), share, float(block.paragraph), float(block.heading), float(block.text[-1:] in ".!?…"), float(notice), float(apart), float(block.foreign)]


def fit(x: np.ndarray, y: np.ndarray, prior: np.ndarray = PRIOR, pull: float = 25.0, rounds: int = 20) -> np.ndarray:
    """Logistic weights by Newton's method, drawn towards ``prior`` as by ``pull`` observations of each weight."""
    w = prior.copy()
    for _ in range(rounds):
        p = 0.5 * (1.0 + np.tanh(0.5 * (x @ w)))
        slope = x.T @ (y - p) - pull * (w - prior)
        move = np.linalg.solve((x * np.maximum(p * (1 - p), 1e-9)[:, None]).T @ x + pull * np.eye(len(w)), slope)
        w = w + move
        if np.abs(move).max() < 1e-9:
            break
    return w


def fit_weights(pages: DataFrame, html: str = "html", sample_pages: int = 400) -> np.ndarray:
    """Weights from about ``sample_pages`` pages (at most twice as many; documented bound), chosen by a hash of their html."""
    every = max(1, pages.count() // sample_pages)
    some = pages.where(F.pmod(F.xxhash64(html), F.lit(every)) == 0).select(html).limit(2 * sample_pages)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[list[float]] = []
            for page in batch.column(0).to_pylist():
                blocks = blocks_of(page or "")
                if any(b.main for b in blocks):
                    rows += [[*features(b), float(b.main)] for b in blocks]
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.list_(pa.float64()))], ["row"])

    held = [r["row"] for r in some.mapInArrow(run, "row array<double>").collect()]
    m = np.array(held) if held else np.zeros((0, len(PRIOR) + 1))
    return fit(m[:, :-1], m[:, -1])


def costs(block: Block, weights: np.ndarray = PRIOR) -> tuple[float, float]:
    """Cost of the label boilerplate and of the label content: the two sides of the logistic score, in nats."""
    score = max(-80.0, min(80.0, float(np.dot(features(block), weights))))
    return float(np.logaddexp(0.0, score)), float(np.logaddexp(0.0, -score))


class Flow:
    """Maximum flow by Dinic's method on adjacency lists; ``reached`` is the source side of the minimum cut."""

    def __init__(self, n: int):
        self.graph: list[list[int]] = [[] for _ in range(n)]
        self.to: list[int] = []
        self.room: list[float] = []

    def edge(self, a: int, b: int, there: float, back: float = 0.0) -> None:
        self.graph[a].append(len(self.to))
        self.to.append(b)
        self.room.append(there)
        self.graph[b].append(len(self.to))
        self.to.append(a)
        self.room.append(back)

    def _levels(self, source: int) -> list[int]:
        level = [-1] * len(self.graph)
        level[source] = 0
        queue = deque([source])
        while queue:
            v = queue.popleft()
            for e in self.graph[v]:
                if self.room[e] > 1e-9 and level[self.to[e]] < 0:
                    level[self.to[e]] = level[v] + 1
                    queue.append(self.to[e])
        return level

    def cut(self, source: int, sink: int) -> list[bool]:
        graph, to, room = self.graph, self.to, self.room
        while True:
            level = self._levels(source)
            if level[sink] < 0:
                return [x >= 0 for x in level]
            place = [0] * len(graph)
            path: list[int] = []
            v = source
            while True:
                if v == sink:
                    least = min(room[e] for e in path)
                    for i, e in enumerate(path):
                        room[e] -= least
                        room[e ^ 1] += least
                    first = next(i for i, e in enumerate(path) if room[e] <= 1e-9)
                    v = to[path[first] ^ 1]
                    del path[first:]
                    continue
                while place[v] < len(graph[v]):
                    e = graph[v][place[v]]
                    if room[e] > 1e-9 and level[to[e]] == level[v] + 1:
                        break
                    place[v] += 1
                else:
                    if v == source:
                        break
                    level[v] = -1
                    v = to[path.pop() ^ 1]
                    continue
                path.append(e)
                v = to[e]


def label(blocks: list[Block], weights: np.ndarray = PRIOR, adjacency: float = 0.4, proximity: float = 0.8, region: float = 6.0) -> list[bool]:
    """True for content: the source side of the minimum cut."""
    n = len(blocks)
    if not n:
        return []
    source, sink, inner, outer = n, n + 1, n + 2, n + 3
    flow = Flow(n + 4)
    any_main = any(b.main and not b.apart for b in blocks)
    last: dict[int, int] = {}
    tie = lambda i, j, c: flow.edge(i, j, *[c if blocks[i].apart == blocks[j].apart else 0.1 * c] * 2)
    flow.edge(source, inner, 1e9)
    flow.edge(outer, sink, 1e9)
    for i, b in enumerate(blocks):
        boilerplate, content = costs(b, weights)
        flow.edge(source, i, boilerplate)
        flow.edge(i, sink, content)
        if any_main:
            near = inner if b.main else outer
            flow.edge(near, i, region, region)
        if i:
            tie(i - 1, i, adjacency)
        if b.parent in last:
            tie(last[b.parent], i, proximity)
        last[b.parent] = i
    return flow.cut(source, sink)[:n]


def main_text(page: str | None, weights: np.ndarray = PRIOR) -> str:
    """The article's text: content blocks in page order, joined by one blank."""
    blocks = blocks_of(page or "")
    return " ".join(b.text for b, keep in zip(blocks, label(blocks, weights), strict=True) if keep)


def extract(pages: DataFrame, keep: list[str], html: str = "html", weights: np.ndarray | None = None) -> DataFrame:
    """``keep`` columns with ``text`` and ``n_chars`` (code points); one Arrow pass, no shuffle."""
    weights = fit_weights(pages, html) if weights is None else weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(x, weights) for x in batch.column(batch.num_columns - 1).to_pylist()]
            columns = [batch.column(i) for i in range(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], [*keep, "text", "n_chars"])

    kinds = dict(pages.dtypes)
    schema = ", ".join(f"`{c}` {kinds[c]}" for c in keep) + ", text string, n_chars bigint"
    return pages.select(*keep, html).mapInArrow(run, schema)
