"""Main text of web pages by minimum-cut labelling of text blocks.

A page becomes a sequence of blocks: runs of text between block-level tags,
inline markup removed.  Two things give each block a cost for being called
content and one for being called boilerplate: a logistic classifier over what
the block itself is like (length, links, punctuation, heading, item, wording,
place on the page), and fixed weights for what stands above it in the tree
(region tags, class and id names).  Those costs are the terminal capacities of a
flow network; neighbouring blocks and blocks of one parent are joined by edges
whose capacities grow with DOM proximity.  The minimum cut is the labelling of
least total cost.  A block whose terminal difference exceeds the sum of its edges
keeps its side in every minimum cut and is settled first; augmenting paths
settle the rest exactly.

Names and region tags weigh, they do not veto: a name counts only where its
element does not hold the page's article, its first main heading or nearly all
of its text, so that a layout class of a wrapper or a form round the whole page
costs nothing.  Scripts, styles, forms inside the page, comments of the markup
and the head are not text.

The classifier is trained here, on blocks of the pages themselves that region
tags settle (``seeds``): main regions against navigation, footers and the like.
Its features are none of those tags and names, so it carries over to pages
without them; the bound on the pages it sees is ``PAGES``.

Defined cases: null or empty html gives an empty text; a page without any block
likewise; unclosed and stray tags are tolerated (script, style, title and the
other elements of plain text run to the end of the page without an end tag, as
in browsers; options, buttons, selects and the like end with the next block or
the element round them); a tag that the page's end cuts off is dropped, as in
browsers; time and memory grow in proportion to the page, however long or deeply
nested it is; equal costs (ties) leave a block out; repeated rows repeat; an
empty table gives an empty result; extra columns are ignored, whatever their
names.
"""

from __future__ import annotations

import html as entities
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import fraction_below, table

PAGES = 2_000
#: An element with more than this share of a page's text is a wrapper of the page.
WHOLE = 0.8

# Names of the markup.
_RAW = {"script", "style", "noscript", "template", "textarea", "title", "iframe", "svg", "math", "object", "select", "option", "button", "canvas", "audio", "video", "xmp", "noembed", "noframes"}
# elements of plain text, which the first end tag ends, and elements that cannot hold themselves
_PLAIN = {"script", "style", "textarea", "title", "iframe", "xmp", "noembed", "noframes"}
_SINGLE = {"option", "select", "button", "noscript"}
_INLINE = {"a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "img", "ins", "kbd", "label", "mark", "q", "rp", "rt", "ruby", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr", "input"}
_VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
_MAIN = {"article", "main"}
_APART = {"nav", "footer", "aside", "header", "form", "menu", "dialog", "figcaption"}
_ENDS_P = {"p", "div", "ul", "ol", "li", "table", "article", "section", "nav", "aside", "header", "footer", "h1", "h2", "h3", "h4", "h5", "h6", "form", "main", "blockquote", "pre", "dl", "figure", "hr"}
_HEADINGS = {"h1", "h2", "h3", "h4", "h5", "h6"}
_BAD_NAME = re.compile(r"(?i)(^|[\s_-])(ad|ads|advert\w*|adv|banner|sponsor\w*|promo\w*|nav\w*|menu\w*|footer|header|masthead|sidebar\w*|side|widget\w*|cookie\w*|consent|notice\w*|gdpr|popup|modal|newsletter|subscribe\w*|signup|share|sharing|social|related|recommended|breadcrumb\w*|comment\w*|replies|reply|disqus|toolbar|pagination|pager|tags?|toc|copyright|legal|login|search)([\s_-]|$)")
_GOOD_NAME = re.compile(r"(?i)(^|[\s_-])(article\w*|post|entry|content|story|body|main|text)([\s_-]|$)")
_ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "form", "dialog", "alert", "menu"}
# wording of legal lines, of asides to the reader, and of headings over what readers write or other pages
_LEGAL = re.compile(r"(?i)©|\(c\)\s*(19|20)\d\d|\bcopyright\b|\ball rights reserved\b|\bprivacy policy\b|\bterms of (use|service)\b|\bcookie(s| policy)\b|\bsubscribe\b|\bnewsletter\b|\bsign (up|in)\b|\blog ?in\b|\badvertisement\b|\bsponsored\b|\bshare (this|on)\b|\bfollow us\b")
_READERS = re.compile(r"(?i)^\s*(\d+\s+)?(reader )?(comments?|replies|responses|discussion|leave a (reply|comment)|related( (posts|articles|stories))?|recommended|read more|more (from|stories|articles)\b.*|you (may|might) also like)\s*(\(\d+\))?\s*:?\s*$")
_SAID = re.compile(r"(?i)^\s*\S+(\s\S+)?\s+(says|said|wrote|commented|replied)\s*(on [^:]{0,40}|at [^:]{0,40}|\d[^:]{0,40})?:|^\s*(posted|comment(ed)?|reply|replied) by\b")

_TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)")
_STOP = re.compile(r"[>\"']")
_ENDS = {t: re.compile(rf"</{t}(?=[\s/>])", re.I | re.A) for t in _PLAIN}
_BOTH = {t: re.compile(rf"<(?:/{t}(?=[\s/>])|({t})(?=[\s/>]))", re.I | re.A) for t in _RAW - _PLAIN}
_NAMES = re.compile(r"""(?:^|\s)(class|id|role|hidden|style|aria-hidden|aria-label|itemprop)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]*)))?""", re.S | re.I)
_HIDDEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden")
_SPACE = re.compile(r"\s+")

#: What the classifier sees of a block.
FEATURES = ("bias", "length", "links", "stops", "heading", "item", "legal", "readers", "said", "short_line", "ends")
#: Log odds of what stands above a block: a main region, one apart, a bad name, a good name.
ABOVE = np.array([5.0, -10.0, -10.0, 1.0])
#: Most that the classifier says against what stands above a block.
OWN = 4.0


class Block:
    __slots__ = ("text", "parent", "depth", "shared", "linked", "tag", "main", "apart", "bad", "good", "under")

    def __init__(self, text, parent, depth, shared, linked, tag, under):
        self.text, self.parent, self.depth, self.shared, self.linked, self.tag, self.under = text, parent, depth, shared, linked, tag, under
        self.main = self.apart = self.bad = self.good = 0


class _Elements:
    """Marked elements (with a region tag or a telling name) as a tree of their own."""

    def __init__(self):
        self.up, self.main, self.apart, self.bad, self.good, self.held, self.form, self.of_main = [-1], [0], [0], [0], [0], [0], [False], [False]

    def add(self, up, main, apart, bad, good, form) -> int:
        self.up.append(up), self.main.append(main), self.apart.append(apart), self.bad.append(bad), self.good.append(good)
        self.held.append(0), self.form.append(form), self.of_main.append(False)
        return len(self.up) - 1


class _Scanner:
    """Tags of a page, in time linear in its length."""

    def __init__(self, page: str):
        self.page, self.n, self.plain = page, len(page), False
        self.last = {c: page.rfind(c) for c in "\"'>"}

    def end(self, at: int) -> int:
        """Offset of the '>' that ends the tag whose attributes start at ``at``, or -1."""
        page, start = self.page, at
        if at > self.last[">"]:
            return -1
        while not self.plain:
            m = _STOP.search(page, at)
            if not m:
                self.plain = True  # an open quote swallows the rest: from here on quotes mean nothing
                break
            c, at = m.group(), m.end()
            if c == ">":
                return at - 1
            if at <= self.last[c]:
                at = page.find(c, at) + 1
        return page.find(">", start)

    def next(self, at: int):
        """(start, end, slash, tag, attributes) of the next piece of markup; tag '' for comments and the like, None at the page's end."""
        page = self.page
        while True:
            lo = page.find("<", at)
            if lo < 0:
                return None
            if page.startswith("<!--", lo):
                hi = page.find("-->", lo + 4)
                return lo, (self.n if hi < 0 else hi + 3), "", "", ""
            if page.startswith("<![CDATA[", lo) and (hi := page.find("]]>", lo)) >= 0:
                return lo, hi + 3, "", "![CDATA[", page[lo + 9 : hi]
            if page.startswith(("<!", "<?"), lo):
                hi = page.find(">", lo) if lo < self.last[">"] else -1
                return lo, (self.n if hi < 0 else hi + 1), "", "", ""
            m = _TAG.match(page, lo)
            if not m:
                at = lo + 1
                continue
            hi = self.end(m.end())
            if hi < 0:
                return lo, self.n, "", "", ""
            return lo, hi + 1, m.group(1), m.group(2).lower(), page[m.end() : hi]


def _matched(page: str, tag: str) -> dict[int, int]:
    """Offset of the end tag by the offset of the start tag, for the elements ``tag`` that have one."""
    out, open_, scan = {}, [], _Scanner(page)
    for m in _BOTH[tag].finditer(page):
        if not m.group(1):
            if open_:
                out[open_.pop()] = m.start()
            continue
        hi = scan.end(m.end())
        if hi >= 0 and not page[m.end() : hi].rstrip().endswith("/"):
            if tag in _SINGLE:
                open_.clear()
            open_.append(m.start())
    return out


class _Stack:
    """Open elements; where each tag and each kind of element is open is known without a search."""

    def __init__(self):
        self.rows: list[tuple] = []  # tag, number, marked element, dropped
        self.of: dict[str, list[int]] = {}
        self.blocks: list[int] = []  # places of the elements that are not inline
        self.walls: list[int] = []  # of those, the ones that are not raw
        self.raw: list[int] = []
        self.low = 0  # least number of open blocks since it was last set

    def push(self, row: tuple) -> None:
        k, tag = len(self.rows), row[0]
        self.rows.append(row)
        self.of.setdefault(tag, []).append(k)
        if tag not in _INLINE:
            self.blocks.append(k)
            if tag not in _RAW:
                self.walls.append(k)
        if tag in _RAW:
            self.raw.append(k)

    def close_to(self, k: int) -> None:
        while len(self.rows) > k:
            tag = self.rows.pop()[0]
            self.of[tag].pop()
            for kind in (self.blocks, self.walls, self.raw):
                if kind and kind[-1] == len(self.rows):
                    kind.pop()
        self.low = min(self.low, len(self.blocks))

    def top(self, tag: str) -> int:
        """Place of the innermost open ``tag``, or -1."""
        at = self.of.get(tag)
        return at[-1] if at else -1

    def bare(self, k: int, tags) -> bool:
        """None of ``tags`` is open at place ``k`` or inside it."""
        return all(self.top(t) < k for t in tags)


def blocks(page: str) -> list[Block]:
    """Text blocks of a page in order."""
    out: list[Block] = []
    stack, marked, scan = _Stack(), _Elements(), _Scanner(page)
    buffer: list[str] = []
    linked, at, number = 0, 0, 0

    def last() -> tuple:
        return stack.rows[-1] if stack.rows else ("", 0, 0, False)

    def flush() -> None:
        nonlocal linked
        text = _SPACE.sub(" ", entities.unescape("".join(buffer))).strip() if buffer else ""
        if text:
            own = stack.rows[stack.blocks[-1]] if stack.blocks else ("", 0, 0, False)
            up = stack.rows[stack.blocks[-2]][1] if len(stack.blocks) > 1 else 0
            out.append(Block(text, up, len(stack.blocks), min(stack.low, len(stack.blocks)), min(linked, len(text)), own[0], last()[2]))
            stack.low = len(stack.blocks)
        buffer.clear()
        linked = 0

    def add(text: str) -> None:
        nonlocal linked
        if text and not last()[3]:
            buffer.append(text)
            if stack.of.get("a"):
                linked += len(text.strip())

    n = len(page)
    ends: dict[str, dict[int, int]] = {}
    while True:
        m = scan.next(at)
        if not m:
            add(page[at:])
            break
        start, stop, slash, tag, attributes = m
        add(page[at:start])
        at = stop
        if not tag:
            continue
        if tag == "![CDATA[":
            add(attributes)
            continue
        if slash:
            k = stack.top(tag)
            if tag not in _INLINE:
                flush()
            if k >= 0 and not (tag in _INLINE and stack.walls and stack.walls[-1] > k):
                stack.close_to(k)
            continue
        closed = attributes.rstrip().endswith("/")
        if tag in _RAW:
            if tag not in ("script", "style", "template", "noscript"):
                flush()
            if not closed:
                if tag in _PLAIN:
                    found = _ENDS[tag].search(page, at)
                    end = found.start() if found else n
                else:
                    if tag not in ends:
                        ends[tag] = _matched(page, tag)
                    end = ends[tag].get(start, -1)
                    if tag in _SINGLE and stack.of.get(tag):
                        stack.close_to(stack.of[tag][0])
                if end < 0:  # no end tag: dropped up to the next block or the end of the element round it
                    flush()
                    if not stack.raw:
                        stack.push((tag, 0, last()[2], True))
                else:
                    at = page.find(">", end) + 1 or n
            continue
        if tag == "br":
            buffer.append(" ")
            continue
        if tag not in _INLINE:
            flush()
            if (tag not in _VOID or tag == "hr") and stack.raw:
                # drawings and formulas have tags of their own, which are not blocks of text
                k = next((i for i in stack.raw if tag in _ENDS_P or stack.rows[i][0] not in ("svg", "math")), -1)
                if k >= 0:
                    stack.close_to(k)
            if tag in _ENDS_P and (k := stack.top("p")) >= 0 and stack.bare(k, ("table", "button", "object")):
                stack.close_to(k)
            if tag in ("li", "dt", "dd", "tr", "td", "th", "option") and (k := stack.top(tag)) >= 0 and stack.bare(k, ("ul", "ol", "dl", "table")):
                stack.close_to(k)
        if tag in _VOID or closed and tag in _INLINE:
            continue
        number += 1
        _, _, under, dropped = last()
        main, bad, good = int(tag in _MAIN), 0, 0
        apart = int(tag in _APART and not (tag in ("header", "figcaption") and any(stack.of.get(t) for t in _MAIN)))
        dropped = dropped or tag == "head"
        if attributes.strip():
            for name, *values in _NAMES.findall(attributes):
                name, value = name.lower(), next((v for v in values if v), "")
                if name in ("class", "id", "aria-label"):
                    bad = bad or int(bool(_BAD_NAME.search(value)))
                    good = good or int(bool(_GOOD_NAME.search(value)) and not _BAD_NAME.search(value))
                elif name == "role":
                    apart += value in _ROLES
                    main += value in ("main", "article")
                elif name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and _HIDDEN.search(value):
                    dropped = True
        if tag == "body":
            dropped, bad, good = False, 0, 0
        if main or apart or bad or good:
            under = marked.add(under, main, apart, bad, good, tag == "form")
        stack.push((tag, number, under, dropped))
    flush()
    return _placed(out, marked)


def _placed(found: list[Block], marked: _Elements) -> list[Block]:
    """``found`` with what stands above each block, without the blocks of forms inside the page."""
    n = len(marked.up)
    for b in found:
        marked.held[b.under] += len(b.text)
    total = sum(marked.held)
    for i in range(n - 1, 0, -1):
        marked.held[marked.up[i]] += marked.held[i]
        marked.of_main[marked.up[i]] |= marked.of_main[i] or marked.main[i] > 0 and not marked.bad[i] and marked.held[i] > 0.3 * total
    first = next((b.under for b in found if b.tag == "h1"), 0)
    wraps = [False] * n
    while first > 0:
        wraps[first], first = True, marked.up[first]
    sums = [(0, 0, 0, 0, False)] * n
    for i in range(1, n):
        main, apart, bad, good, form = sums[marked.up[i]]
        whole = marked.of_main[i] or marked.held[i] > WHOLE * total or wraps[i] and not marked.apart[i] and marked.held[i] > 0.5 * total
        main += marked.main[i]
        good += marked.good[i]
        if not whole:
            apart, bad, form = apart + marked.apart[i], bad + marked.bad[i], form or marked.form[i]
        sums[i] = (main, apart, bad, good, form)
    out, low = [], None
    for b in found:
        b.main, b.apart, b.bad, b.good, form = sums[b.under]
        low = b.shared if low is None else min(low, b.shared)
        if not form:
            b.shared, low = low, None
            out.append(b)
    return out


def describe(found: list[Block]) -> np.ndarray:
    out = np.empty((len(found), len(FEATURES)))
    # a heading over readers' comments or other pages holds until the next heading of its rank
    readers, rank = 0, "h9"
    longest = max((len(b.text) for b in found), default=1)
    for i, b in enumerate(found):
        n, text = len(b.text), b.text
        label = n < 60 and bool(_READERS.match(text))
        if b.tag in _HEADINGS and (not readers or b.tag <= rank):
            readers, rank = int(label), b.tag
        elif label and not readers:
            readers, rank = 1, "h3"
        out[i] = (
            1, min(np.log1p(n), 6) / 3 - 1, b.linked / n, min(sum(map(text.count, ".,;!?")), 10) / 10, b.tag in ("h1", "h2", "h3"), b.tag == "li",
            n < 400 and bool(_LEGAL.search(text)), readers, bool(_SAID.match(text)), n < 25, text[-1] in ".!?:;\"”’)",
        )
    return out


def above(found: list[Block], seen: np.ndarray) -> np.ndarray:
    """Log odds of every block from its region tags and names.

    A main region speaks less for links and for what readers write (``seen``: the blocks' features).
    """
    out = np.array([(min(b.main, 1), min(b.apart, 2), min(b.bad, 2), min(b.good, 1)) for b in found], float).reshape(-1, 4)
    out[:, 0] *= 1 - seen[:, [FEATURES.index(f) for f in ("links", "readers", "said")]].max(1, initial=0)
    return out @ ABOVE


def minimum_cut(content: np.ndarray, boilerplate: np.ndarray, edges: list[tuple[int, int, float]]) -> np.ndarray:
    """True for blocks on the content side; calling i content costs ``content[i]``, else ``boilerplate[i]``.

    An edge (i, j, c) costs c when its ends differ.
    """
    n = len(content)
    need = boilerplate - content  # > 0: content is the cheaper call
    near: list[list[tuple[int, float]]] = [[] for _ in range(n)]
    for i, j, c in edges:
        near[i].append((j, c))
        near[j].append((i, c))
    side = [0] * n  # 1 content, -1 boilerplate, 0 open
    need = need.tolist()
    load = [sum(c for _, c in x) for x in near]
    todo = list(range(n))
    while todo:
        i = todo.pop()
        if side[i] or abs(need[i]) < load[i]:
            continue
        side[i] = 1 if need[i] > 0 else -1
        for j, c in near[i]:
            if not side[j]:
                need[j] += c * side[i]
                load[j] -= c
                todo.append(j)
    open_ = [i for i in range(n) if not side[i]]
    if open_:
        for i, s in zip(open_, _flow(open_, need, near, side)):
            side[i] = s
    return np.array(side) > 0


def _flow(open_: list[int], need: list[float], near, side) -> list[int]:
    """Sides of the open blocks by shortest augmenting paths."""
    index = {i: k + 2 for k, i in enumerate(open_)}
    cap: list[dict[int, float]] = [{} for _ in range(len(open_) + 2)]  # 0 source (content), 1 sink
    for i in open_:
        k = index[i]
        a, b = (0, k) if need[i] > 0 else (k, 1)
        cap[a][b] = cap[a].get(b, 0) + abs(need[i])
        cap[b].setdefault(a, 0.0)
        for j, c in near[i]:
            if not side[j]:
                cap[k][index[j]] = cap[k].get(index[j], 0.0) + c
                cap[index[j]].setdefault(k, 0.0)
    while True:
        came, queue = {0: 0}, [0]
        for a in queue:
            for b, c in cap[a].items():
                if c > 1e-9 and b not in came:
                    came[b] = a
                    queue.append(b)
            if 1 in came:
                break
        if 1 not in came:
            return [1 if index[i] in came else -1 for i in open_]
        path, b = [], 1
        while b:
            path.append((came[b], b))
            b = came[b]
        flow = min(cap[a][b] for a, b in path)
        for a, b in path:
            cap[a][b] -= flow
            cap[b][a] += flow

def smoothness(found: list[Block], strength: float = 0.6) -> list[tuple[int, int, float]]:
    """Edges between neighbours, stronger the more of the tree they share, and between blocks of one parent."""
    edges, last = [], {}
    for i, b in enumerate(found):
        if i:
            edges.append((i - 1, i, strength * (b.shared + 1) / (max(found[i - 1].depth, b.depth) + 1)))
        if (j := last.get(b.parent, i - 1)) < i - 1:
            edges.append((j, i, strength / 2))
        last[b.parent] = i
    return edges


def seeds(found: list[Block]) -> list[int]:
    """1 for blocks that region tags and names settle as content, 0 as boilerplate, -1 for the rest; the classifier sees neither."""
    return [0 if b.apart or b.bad else 1 if b.main else -1 for b in found]


def train(rows: np.ndarray, labels: np.ndarray, steps: int = 200, decay: float = 0.01, counts: np.ndarray | None = None) -> np.ndarray:
    """Logistic regression by Newton-scaled gradient steps; prior weights where data say nothing.

    Row i counts ``counts[i]`` times.
    """
    prior = np.array([-0.5, 0.8, -4.0, 1.0, 0.5, -0.5, -4.0, -5.0, -3.0, -0.5, 0.8])
    w = prior.copy()
    if not len(rows):
        return w
    counts = np.ones(len(rows)) if counts is None else counts
    n, mean = counts.sum(), np.average(labels, weights=counts)
    weight = counts * np.where(labels > 0, 0.5 / max(mean, 1e-6), 0.5 / max(1 - mean, 1e-6))
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(rows @ w, -30, 30)))
        g = rows.T @ (weight * (p - labels)) / n + decay * (w - prior)
        h = (rows.T * (weight * p * (1 - p))) @ rows / n + decay * np.eye(len(w))
        step = np.linalg.solve(h, g)
        w -= step
        if np.abs(step).max() < 1e-6:
            break
    return w


def fit(pages: DataFrame, bound: int = PAGES) -> np.ndarray:
    """Classifier weights from the seed blocks of about ``bound`` pages."""
    n = pages.count()
    some = pages.filter(fraction_below(F.col("page_id"), bound / max(n, 1))).select(F.col("html").cast("string"))

    def run(batches):
        for b in batches:
            for x in b.column(0):
                found = blocks(x.as_py() or "")
                known = [(f, s) for f, s in zip(describe(found), seeds(found)) if s >= 0]
                # equal rows are summed up, so that little reaches the driver
                kinds: dict = {}
                for f, s in known:
                    k = (*np.round(f, 1), s)
                    kinds[k] = kinds.get(k, 0) + 1
                if kinds:
                    yield pa.record_batch([pa.array([list(map(float, k)) for k in kinds], pa.list_(pa.float64())), pa.array(list(kinds.values()), pa.int64())], ["row", "n"])

    rows = some.mapInArrow(run, "row array<double>, n long").groupBy("row").agg(F.sum("n").alias("n")).collect()
    if not rows:
        return train(np.zeros((0, len(FEATURES))), np.zeros(0))
    x, n = np.array([r["row"] for r in rows]), np.array([r["n"] for r in rows])
    return train(x[:, :-1], x[:, -1], counts=n)


def main_text(page: str | None, weights: np.ndarray) -> str:
    found = blocks(page) if page else []
    if not found:
        return ""
    seen = describe(found)
    score = np.clip(seen @ weights, -OWN, OWN) + above(found, seen)
    content = minimum_cut(np.logaddexp(0, -score), np.logaddexp(0, score), smoothness(found))
    return "\n".join(b.text for b, c in zip(found, content) if c)


def extract(pages: DataFrame, weights: np.ndarray) -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    held = weights.tolist()

    def run(batches):
        w = np.array(held)
        for b in batches:
            texts = [main_text(x.as_py(), w) for x in b.column(2)]
            yield pa.record_batch([b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], ["page_id", "url", "text", "n_chars"])

    kinds = {c: pages.schema[c].dataType.simpleString() for c in ("page_id", "url")}
    return pages.select("page_id", "url", F.col("html").cast("string")).mapInArrow(run, f"page_id {kinds['page_id']}, url {kinds['url']}, text string, n_chars long")


def op2(spark, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    return extract(pages, fit(pages))
