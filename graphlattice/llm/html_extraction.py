"""Main-text extraction from HTML by wrapper induction.

For each host up to ``REFERENCES`` pages of different content are taken, by a hash of their html, and their
DOM trees are aligned pairwise by simple tree matching (the matching that keeps parents and the order of
siblings and has most nodes).  Matched nodes with the same text on all pages are template, nodes whose text
varies are slots.  The wrapper of a host is the path of tags and class names under which most of the varying
text of the pages lies, once menus, headers, footers, sidebars, notices, adverts, forms, scripts, styles and
reader comments are set aside, and the short constant phrases (not paragraphs, headings or list items) found
inside it.  The path ends above an element that holds varying paragraphs or headings of its own, so that no
title beside the body is lost.  All pages of the host are read through that wrapper, whole, whatever article
or main elements they have.  A page where the wrapper's path is missing or empty, or whose host has only one
page, falls back to its own article or main element, or else to the densest element; so does a host where the
path leads no deeper than the body, if its article or main elements hold most of the varying text.

Defined results: a null or empty html gives an empty text; broken markup (unclosed or stray tags) is
repaired as browsers do for the common cases; a null url is a host of its own; repeated pages give repeated
rows; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import html as entities
import json
import re
import sys
from collections import Counter
from functools import lru_cache
from urllib.parse import urlsplit
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphlattice.shipping import ship

from .shared import cut

REFERENCES = 6
#: With more hosts than this the wrappers are joined by a shuffle instead of being sent to all executors.
BROADCAST_HOSTS = 100_000
#: Nesting of elements that the tree walks must bear; Python frames of plain functions live on the heap.
DEEPEST = 1_000_000

# Element names of HTML, and words that name what is not main text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe template svg math select object canvas video audio".split())
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
CLOSES_P = BLOCK - {"td", "th", "tr", "tbody", "thead", "tfoot", "html", "body"}
NOT_MAIN = frozenset("nav header footer aside form script style head title noscript button template iframe svg textarea select menu dialog object".split())
# words of class names and ids that name what is not main text, and words that say nothing beside them
ASIDE = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notification alert popup modal overlay newsletter subscribe signup nav navbar navigation menu menubar breadcrumb breadcrumbs sidebar rail widget related recommended share sharing social comment comments commentlist respond disqus replies footer foot copyright header masthead topbar pagination pager toolbar search login".split()
)
NEUTRAL = frozenset(
    "area bar block body bottom box button buttons center class col column container content fixed form global grid group head icon icons id inner item items js left light link links list main mobile module outer page panel post posts primary right row secondary section sections side site skip slot small stories sticky text title top unit user users wide wrap wrapper".split()
)
NOT_MAIN_ROLE = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
TEXTUAL = frozenset("p h1 h2 h3 h4 h5 h6 li blockquote pre td th dd dt b i em strong a br figcaption".split())

PROSE = frozenset("p h1 h2 h3 h4 h5 h6 li blockquote pre td th dd dt figcaption".split())

_TOKEN = re.compile(r"<!--.*?(?:-->|$)|<!\[CDATA\[.*?(?:\]\]>|$)|<[!?][^>]*(?:>|$)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|$)|[^<]+|<", re.S)
_ATTRIBUTE = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?", re.S)


class Node:
    __slots__ = ("tag", "names", "main", "children", "text", "parent", "place", "mark", "prose", "held", "path", "tagged")

    def __init__(self, tag: str, names: str = "", main: bool = True, parent: Node | None = None):
        self.tag, self.names, self.main, self.parent = tag, names, main, parent
        self.children: list[Node | str] = []
        self.text: str | None = None  # filled by text_of()
        # a hash of the tags from the top down to here; the other attributes are filled by survey()
        self.place: int = crc32(tag.encode(), parent.place) if parent is not None else 0


def _names(tag: str, raw: str) -> tuple[str, bool]:
    """A node's class and id, and whether it may hold main text."""
    if not raw or raw.isspace():
        return "", tag not in NOT_MAIN
    names, main = [], tag not in NOT_MAIN
    for m in _ATTRIBUTE.finditer(raw):
        key = m[1].lower()
        value = m[2] or m[3] or m[4] or ""
        if key in ("class", "id"):
            names.append(value)
        elif key == "role" and value.lower() in NOT_MAIN_ROLE or key == "hidden" or key == "aria-hidden" and value.lower() == "true":
            main = False
        elif key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
            main = False
    joined = " ".join(names)
    if main and joined and tag not in ("html", "body", "article", "main") and any(_aside(token) for token in joined.split()):
        main = False
    return joined, main


_PART = re.compile(r"[A-Z]+(?![a-z])|[A-Z]?[a-z]+")


@lru_cache(maxsize=100_000)
def _aside(token: str) -> bool:
    """Whether a class or id names what is not main text: a word of ASIDE, alone or beside words that say nothing.  A word
    of another kind beside it (related-work, share-prices) makes it the name of something else."""
    parts = [p.lower() for p in _PART.findall(token)]
    return any(p in ASIDE for p in parts) and all(p in ASIDE or p in NEUTRAL for p in parts)


def parse(page: str) -> Node:
    root = Node("#root")
    at, here, n = 0, root, len(page)
    opened: Counter[str] = Counter()  # how often a tag was opened: an end tag of one that never was closes nothing
    while at < n:
        m = _TOKEN.match(page, at)
        at = m.end()
        tag = m[2]
        if tag is None:
            piece = m[0]
            if piece[0] != "<" or piece == "<":
                here.children.append(entities.unescape(piece) if "&" in piece else piece)
            continue
        tag = tag.lower()
        if m[1]:
            if not opened[tag]:
                continue
            up = here
            while up is not root and up.tag != tag:
                if up.tag in ("article", "main", "body", "table") and tag not in BLOCK:
                    up = root  # a stray inline end tag closes nothing outside
                    break
                up = up.parent
            if up is not root:
                here = up.parent
                opened[tag] -= 1
            continue
        if tag in CLOSES_P:
            up = here
            while up is not root and up.tag not in BLOCK:
                up = up.parent
            if up.tag == "p":
                here = up.parent
        if tag in ("li", "tr", "td", "th", "dd", "dt", "option"):
            up, stop = here, {"li": ("ul", "ol", "menu"), "tr": ("table",), "td": ("tr", "table"), "th": ("tr", "table")}.get(tag, ("dl", "select"))
            while up is not root and up.tag != tag and up.tag not in stop:
                up = up.parent
            if up.tag == tag:
                here = up.parent
        names, main = _names(tag, m[3])
        node = Node(tag, names, main, here)
        here.children.append(node)
        if tag in VOID or m[3].endswith("/") and tag in ("svg", "math"):
            continue
        if tag in RAW:
            end = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(page, at)
            node.children.append(page[at : end.start() if end else n])
            node.main = False
            at = end.end() if end else n
            continue
        opened[tag] += 1
        here = node
    return root


def _pieces(node: Node, out: list[str], skip: frozenset[tuple[int, str]], places: frozenset[int] = frozenset()) -> None:
    """Text of a node with a line feed (\\x00) at block edges; set-aside nodes and template phrases are left out."""
    for c in node.children:
        if isinstance(c, str):
            out.append(c)
        elif c.main:
            if skip and c.place in places and c.tag not in TEXTUAL and (c.place, text_of(c)) in skip and _phrase(c):
                continue
            if c.tag == "br":
                out.append(" ")
            elif c.tag in BLOCK:
                out.append("\x00")
                _pieces(c, out, skip, places)
                out.append("\x00")
            else:
                _pieces(c, out, skip, places)


def _phrase(node: Node) -> bool:
    """Whether an element is no part of running text and holds no paragraph, heading, list item or cell."""
    return node.tag not in TEXTUAL and not _holds_prose(node)


def _holds_prose(node: Node) -> bool:
    return any(c.tag in PROSE or _holds_prose(c) for c in elements(node))


def text_of(node: Node, skip: frozenset[tuple[int, str]] = frozenset()) -> str:
    if node.text is not None and not skip:
        return node.text
    out: list[str] = []
    _pieces(node, out, skip, frozenset(place for place, _ in skip))
    blocks = (" ".join(b.split()) for b in "".join(x.replace("\x00", " ") if len(x) > 1 else x for x in out).split("\x00"))
    text = " ".join(b for b in blocks if b)
    if not skip:
        node.text = text
    return text


def elements(node: Node) -> list[Node]:
    return [c for c in node.children if not isinstance(c, str)]


class _Matcher:
    """Simple tree matching of whole trees.

    The size of a matching depends on the tags alone, so it is worked out once per two shapes of subtrees.  Among
    the largest matchings of two lists of siblings one with most identical subtrees is taken.
    """

    def __init__(self):
        self.shapes: dict[tuple, int] = {}
        self.tags: list[str] = []
        self.below: list[tuple[int, ...]] = []
        self.contents: dict[tuple, int] = {}
        self.sizes: dict[tuple[int, int], int] = {}

    def read(self, root: Node) -> dict[Node, tuple[int, int]]:
        """(shape, content) of every element; equal subtrees have equal numbers."""
        order = [root]
        for node in order:
            order += elements(node)
        out: dict[Node, tuple[int, int]] = {}
        for node in reversed(order):
            below = tuple(out[c][0] for c in elements(node))
            key = (node.tag, below)
            shape = self.shapes.setdefault(key, len(self.shapes))
            if shape == len(self.tags):
                self.tags.append(node.tag)
                self.below.append(below)
            held = tuple(" ".join(c.split()) if isinstance(c, str) else out[c][1] for c in node.children)
            out[node] = shape, self.contents.setdefault((node.tag, node.names, held), len(self.contents))
        return out

    def size(self, a: int, b: int) -> int:
        """Nodes in the largest matching of two shapes."""
        if self.tags[a] != self.tags[b]:
            return 0
        if (a, b) not in self.sizes:
            left, right = self.below[a], self.below[b]
            self.sizes[a, b] = 1 + (int(self._last_row(left, right, self._gains(left, right))[-1]) if left and right else 0)
        return self.sizes[a, b]

    def _gains(self, left, right) -> dict[int, np.ndarray]:
        """For each shape on the left, what a match with each position on the right adds."""
        kinds, at = np.unique(np.array(right), return_inverse=True)
        return {x: np.array([self.size(x, int(y)) for y in kinds], dtype=np.int64)[at] for x in set(left)}

    @staticmethod
    def _next(row: np.ndarray, gain: np.ndarray) -> np.ndarray:
        out = row.copy()
        np.maximum(row[1:], row[:-1] + gain, out=out[1:])
        return np.maximum.accumulate(out)

    def _last_row(self, left, right, gains) -> np.ndarray:
        row = np.zeros(len(right) + 1, dtype=np.int64)
        for x in left:
            row = self._next(row, gains[x])
        return row

    def align(self, left: list[tuple[int, int]], right: list[tuple[int, int]]) -> list[tuple[int, int]]:
        """Positions matched in two lists of siblings, ascending."""
        gains = self._gains([x for x, _ in left], [y for y, _ in right])
        unit = min(len(left), len(right)) + 1
        content = np.array([c for _, c in right])
        gain = lambda i, j, k: gains[left[i][0]][j:k] * unit + ((content[j:k] == left[i][1]) & (gains[left[i][0]][j:k] > 0))
        out: list[tuple[int, int]] = []
        todo = [(0, len(left), 0, len(right))]
        while todo:
            i, k, j, m = todo.pop()
            if i == k or j == m:
                continue
            if k - i == 1:
                g = gain(i, j, m)
                best = int(g.argmax())
                if g[best] > 0:
                    out.append((i, j + best))
                continue
            # halves of the left list share out the right one where their best scores add up to most: memory stays linear
            half = (i + k) // 2
            fore = np.zeros(m - j + 1, dtype=np.int64)
            for x in range(i, half):
                fore = self._next(fore, gain(x, j, m))
            back = np.zeros(m - j + 1, dtype=np.int64)
            for x in range(k - 1, half - 1, -1):
                back = self._next(back, gain(x, j, m)[::-1])
            cut_at = j + int((fore + back[::-1]).argmax())
            todo += [(i, half, j, cut_at), (half, k, cut_at, m)]
        return sorted(out)


def match_trees(a: Node, b: Node) -> list[tuple[Node, Node]]:
    """Pairs of nodes of the largest matching that keeps tags, parents and the order of siblings, from the top."""
    if a.tag != b.tag:
        return []
    matcher = _Matcher()
    one, two = matcher.read(a), matcher.read(b)
    pairs, todo = [], [(a, b)]
    while todo:
        x, y = todo.pop()
        pairs.append((x, y))
        left, right = elements(x), elements(y)
        if left and right:
            found = matcher.align([one[c] for c in left], [two[c] for c in right])
            todo += [(left[i], right[j]) for i, j in reversed(found)]
    return pairs


_NUMBER = re.compile(r"\d+")


def _step(node: Node) -> tuple[str, str]:
    """An element as a step of a path: its tag and its names, whatever numbers these carry."""
    return node.tag, _NUMBER.sub("#", " ".join(node.names.split()))


_PRIME, _BASE = (1 << 61) - 1, 1_000_003_001
_SPACES = re.compile(r"\s+")


def survey(root: Node, paths: dict[tuple[int, tuple[str, str]], int]) -> None:
    """Fill in, for all elements: ``mark``, a hash and the length of the main text (white space of a piece as one space);
    ``prose``, whether it holds a paragraph, heading, list item or cell; ``held``, whether it and all above it may hold main text;
    ``tagged``, whether an article or main element lies above; ``path``, the number of its steps from the top.  Every element
    is looked at once, however deep it lies."""
    order = [root]
    root.held, root.path, root.tagged = root.main, 0, False
    for node in order:
        for c in elements(node):
            c.held, c.tagged = c.main and node.held, node.tagged or node.tag in ("article", "main")
            c.path = paths.setdefault((node.path, _step(c)), len(paths) + 1)
            order.append(c)
    for node in reversed(order):
        h, n, node.prose = 0, 0, False
        for c in node.children:
            if isinstance(c, str):
                piece = _SPACES.sub(" ", c)
                if not piece or piece == " " and not n:
                    continue
                own, size = hash(piece) % _PRIME, len(piece)
            else:
                node.prose = node.prose or c.prose or c.tag in PROSE
                if not c.main or not c.mark[1]:
                    continue
                own, size = c.mark
            h, n = (h * pow(_BASE, size, _PRIME) + own) % _PRIME, n + size
        node.mark = h, n


def induce(pages: list[str]) -> dict:
    """The wrapper of a host from a few of its pages: {"path": ..., "steps": [...], "article": ..., "constant": [...]}.

    The steps are tags and names; a name is null where the pages' matched elements differ in it.  A constant is the
    place, as a hash of tags, and the text of an element that is the same on all the pages.
    """
    pages = list(dict.fromkeys(p for p in pages if p))
    if len(pages) < 2:
        return {}
    sys.setrecursionlimit(max(sys.getrecursionlimit(), DEEPEST))
    trees = [parse(p) for p in pages]
    paths: dict[tuple[int, tuple[str, str]], int] = {}
    for tree in trees:
        survey(tree, paths)
    varying: Counter[int] = Counter()
    loose: set[tuple[str, str]] = set()
    tagged = 0
    constant: Counter[Node] = Counter()
    for k in range(1, len(trees)):
        seen = set()
        for x, y in match_trees(trees[0], trees[k]):
            one, two = _step(x), _step(y)
            if one != two:
                loose.add(one)
            if not x.held or x.tag == "#root":
                continue
            if x.mark == y.mark and x.mark[1]:
                if x.tag not in TEXTUAL and not x.prose:
                    seen.add(x)
            elif x.mark[1] or y.mark[1]:
                mass = min(x.mark[1], y.mark[1]) + 1
                varying[x.path] += mass
                if x.tag in ("article", "main") and not x.tagged:
                    tagged += mass
        constant.update(seen)
    if not varying:
        return {}
    total = max(varying.values())
    step_of = {number: key for key, number in paths.items()}
    below: dict[int, list[int]] = {}
    for p in varying:
        below.setdefault(step_of[p][0], []).append(p)
    # down to the deepest path that still holds nearly all of the varying text, never past paragraphs beside it
    path, steps = 0, []
    while True:
        onward = below.get(path, ())
        step = max(onward, key=lambda p: varying[p], default=None)
        if step is None or varying[step] < 0.9 * total or step_of[step][1][0] in TEXTUAL or any(step_of[p][1][0] in PROSE for p in onward):
            break
        path = step
        steps.append(step_of[step][1])
    if not steps:
        return {}
    everywhere = {x for x, n in constant.items() if n == len(trees) - 1}
    # what lies in a constant element goes with it, but the path may lead into one
    outer = [x for x in everywhere if x.parent not in everywhere or x.path == path]
    return {
        "path": "/".join(tag for tag, _ in steps),
        "steps": [[tag, None if (tag, names) in loose else names] for tag, names in steps],
        "article": steps[-1][0] in ("html", "body") and 2 * tagged >= total,
        "constant": sorted({(x.place, text_of(x)) for x in outer if text_of(x)}),
    }


def _walk(root: Node):
    todo = [root]
    while todo:
        node = todo.pop()
        yield node
        todo += [c for c in reversed(node.children) if not isinstance(c, str) and c.main]


def _by_path(root: Node, steps: list) -> list[Node]:
    level = [root]
    for tag, names in steps:
        level = [c for node in level for c in node.children if not isinstance(c, str) and c.tag == tag and c.main and (names is None or _step(c)[1] == names)]
    return level


def extract(page: str | None, wrapper: dict | None = None) -> str:
    """The main text of one page."""
    if not page:
        return ""
    sys.setrecursionlimit(max(sys.getrecursionlimit(), DEEPEST))
    root = parse(page)
    skip = frozenset((place, text) for place, text in (wrapper or {}).get("constant", ()))
    if wrapper and wrapper.get("steps") and not wrapper.get("article"):
        slots = [n for n in _by_path(root, wrapper["steps"]) if (n.place, text_of(n)) not in skip]
        text = " ".join(t for t in (text_of(n, skip) for n in slots) if t)
        if text:
            return text
    # no wrapper for this page: its own article or main element
    nodes = [n for n in _walk(root) if n.tag == "article"] or [n for n in _walk(root) if n.tag == "main"]
    inside = set(nodes)
    nodes = [n for n in nodes if not _under(n, inside)]
    if not nodes:
        nodes = [_densest(root)]
    return " ".join(t for t in (text_of(n, skip) for n in nodes) if t)


def _under(node: Node, others: set[Node]) -> bool:
    while node.parent is not None:
        node = node.parent
        if node in others:
            return True
    return False


def _densest(root: Node) -> Node:
    """The deepest element that holds at least nine tenths of the page's main text."""
    survey(root, {})
    here, total = root, root.mark[1]
    while total:
        step = next((c for c in elements(here) if c.main and c.tag not in TEXTUAL and c.mark[1] >= 0.9 * total), None)
        if step is None:
            break
        here = step
    return here


def host_of(url: str | None) -> str:
    try:
        return (urlsplit(url or "").hostname or "").lower()
    except ValueError:
        return ""


_HOST = r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)"


def induce_wrappers(pages: DataFrame, references: int = REFERENCES) -> DataFrame:
    """(host, wrapper as JSON), a row per host.

    A host's pages fall into ``references`` classes by hash, and each class gives the page with the smallest
    hash; the choice is combined before the shuffle, so a hot host sends a few pages per task.
    """
    ship(pages.sparkSession)
    spread = F.xxhash64(F.col("html"))
    chosen = (
        pages.where(F.length("html") > 0)
        .select(F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), _HOST, 1)).alias("host"), F.pmod(spread, F.lit(references)).alias("k"), spread.alias("h"), "html")
        .groupBy("host", "k")
        .agg(F.min_by("html", "h").alias("html"))
        .groupBy("host")
        .agg(F.array_sort(F.collect_list("html")).alias("pages"))
    )

    def run(batches):
        for batch in batches:
            made = [json.dumps(induce(p)) for p in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(made, pa.string())], names=["host", "wrapper"])

    return chosen.mapInArrow(run, "host string, wrapper string")


def extract_pages(pages: DataFrame, references: int = REFERENCES, broadcast_hosts: int = BROADCAST_HOSTS) -> DataFrame:
    """Per page: page_id, url, text, n_chars."""
    ship(pages.sparkSession)
    wrappers = cut(induce_wrappers(pages, references), "html-wrappers")
    few = wrappers.count() <= broadcast_hosts
    host = F.lower(F.regexp_extract(F.coalesce(pages["url"], F.lit("")), _HOST, 1))
    rows = pages.select("page_id", "url", "html", host.alias("page_host"))
    rows = rows.join(F.broadcast(wrappers) if few else wrappers, rows["page_host"] == wrappers["host"], "left").select("page_id", "url", "html", "wrapper")

    def run(batches):
        known: dict[str, dict] = {}
        for batch in batches:
            texts = []
            for page, wrapper in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                if wrapper is not None and wrapper not in known:
                    known[wrapper] = json.loads(wrapper)
                texts.append(extract(page, known.get(wrapper)))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"]
            )

    schema = pages.select("page_id", "url").withColumn("text", F.lit("")).withColumn("n_chars", F.lit(0).cast("long")).schema
    return rows.mapInArrow(run, schema)
