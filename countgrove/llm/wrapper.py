"""Main text of web pages by wrapper induction.

Each page becomes a tree of block elements (inline markup dissolves into runs of text). Pages of a host are grouped by
layout: the shape of their structural elements, whatever text blocks these hold. Every page is
aligned with its layout's reference page by simple tree matching, and for every node of the reference two things are learned over the
layout's distinct contents (copies count once): the texts met there, and how many characters outside links. Texts are counted by their
path of elements too, for nodes that the reference lacks. What stands at one node or path on at least four in five contents of a layout
(of five or more) is template, the rest are slots. Layouts of fewer contents are held against the host's commonest layout, over all contents of the host.

The slots decide where the article is: from the root the *region* goes down to the container that holds four fifths of the varying text
outside links, as long as no varying heading stays outside and no article element is left. A page's text is what the slots of its region
hold, in page order. Only where a wrapper shows no region, or a page lacks it, does a fall-back decide: article or main elements, else all
text but lists of links.

Marks take part by rule: elements that HTML itself sets apart (nav, aside, footer, form, hidden ones) never count. Class and id words
(`NO_ARTICLE`) set apart containers outside article and main elements; text blocks never go by their own class, and inside an article only
containers that are wholly named as adverts or reader comments do (`IN_ARTICLE`): these vary from page to page, which alignment cannot
tell from content. `words=frozenset()` turns both lists off. Constant nodes of an article go only if they are the lesser part of it;
elsewhere, only if some text is left.

Wrappers (the reference's elements without its text, its constant texts and masses) reach the tasks as one broadcast up to a checked number
of bytes, and by a salted join of pages and wrappers beyond it; the list of copies is broadcast up to a checked number. Counts are added up before they are shuffled.

Defined results: null and empty pages give an empty text and 0 characters; pages without a host form a group of
their own; broken, cut or unclosed markup is closed where the next block or the end requires it; repeated rows
get equal results; an empty table gives an empty table.
"""

from __future__ import annotations

import functools
import hashlib
import html
import re
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import keep, ship

MOST_BYTES = 32 << 20  # of wrappers broadcast to all tasks
SALTS = 32
WHOLE_MATRIX = 4_000_000  # cells kept at once to align two rows of children
MOST_COPIES = 1_000_000
LEAST_PAGES = 5
DEEPEST = 100  # deeper elements hang on their ancestor at this depth
#: Elements by their part in a page, from the public HTML standard.
BLOCKS = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav noscript ol optgroup option p pre search section select summary table tbody td tfoot th thead tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
SKIPPED = frozenset("script style head title template noscript svg math iframe object textarea button select datalist audio video canvas map".split())
RAW = ("script", "style", "title", "textarea", "noscript", "iframe", "template", "svg", "math", "select", "button", "object", "canvas", "audio", "video")
CLOSES_P = BLOCKS - frozenset("caption dd dt html body li legend optgroup option summary tbody td tfoot th thead tr".split())
ENDS = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "tbody": ("tbody", "thead", "tr", "td", "th"), "tfoot": ("tbody", "thead", "tr", "td", "th"), "option": ("option",)}
KEEPS_OPEN = frozenset("table ul ol dl select article section main div body html".split())
ASIDE = frozenset("nav footer aside form menu dialog search fieldset".split())
ROLES = frozenset("navigation banner contentinfo complementary search form alert dialog alertdialog menu menubar".split())
_WORDS = "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner nav navbar navigation menu menubar breadcrumb breadcrumbs masthead topbar footer bottombar sidebar side aside widget widgets cookie cookies consent gdpr notice notices alert popup modal overlay comment comments disqus reply replies respond discussion share sharing social related recommended recommendations newsletter subscribe subscription signup signin login search form pagination pager toolbar skip copyright legal disclaimer toc"
NO_ARTICLE = frozenset(_WORDS.split())
#: Whole class names or ids that set a container apart even within an article.
IN_ARTICLE = frozenset("ad ads advert adverts advertisement comments comment-list commentlist reader-comments disqus_thread".split())
#: Elements that class words never set apart: they are text, whatever their class.
TEXT_BLOCKS = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd pre blockquote td th figcaption caption article main body html".split())
HEADINGS = frozenset("h1 h2 hgroup".split())
#: Containers that the region of a layout may be narrowed to.
CONTAINERS = frozenset("html body main article section div center table tbody tr td".split())
#: A 'header' named together with one of these belongs to the article.
OF_ARTICLE = frozenset("article post entry story content title".split())
#: Elements that make a page's layout; what they hold besides is text, of any length.
STRUCTURE = frozenset("#root address article aside body center dialog div fieldset footer form frameset header hgroup html main menu nav search section table tbody td tfoot th thead tr".split())
#: A quote opens a value only after an equals sign; elsewhere it is an ordinary character.
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>=]+|=\s*\"[^\"]*\"|=\s*'[^']*'|=)*)(?:>|\Z)|<[!?][^>]*(?:>|\Z)", re.S)
_MARK = re.compile(r"\b(class|id|role|hidden|aria-label|style)\s*(?:=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+))?", re.I)
_NAME = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|\d+")


class Node:
    """A block element, or (tag '#') a run of text; `link` counts the run's characters within links."""

    __slots__ = ("tag", "text", "link", "nodes", "off", "main", "at", "shape", "size")

    def __init__(self, tag: str, text: str = "", link: int = 0, off: bool = False, main: bool = False):
        self.tag, self.text, self.link, self.off, self.main = tag, text, link, off, main
        self.nodes: list[Node] = []
        self.at = -1
        self.shape = self.size = 0


def _marks(tag: str, attrs: str, in_main: bool, words: frozenset[str]) -> tuple[bool, bool]:
    """(no article, article) by element and attributes."""
    off, main = tag in ASIDE or (tag == "header" and not in_main), tag in ("article", "main")
    if not attrs or attrs.isspace():
        return off, main
    for m in _MARK.finditer(attrs):
        name, value = m[1].lower(), (m[2] or "").strip("\"'")
        if name == "hidden" or (name == "style" and re.search(r"display\s*:\s*none", value, re.I)):
            off = True
        elif name == "role":
            off, main = off or value.lower() in ROLES, main or value.lower() in ("main", "article")
        elif name in ("class", "id") and words and tag not in TEXT_BLOCKS:
            if in_main:
                off = off or not IN_ARTICLE.isdisjoint(value.lower().split())
            else:
                own = {w.lower() for w in _NAME.findall(value)}
                off = off or bool(own & words) or ("header" in own and not own & OF_ARTICLE)
    return off, main


@functools.cache
def _end_of(tag: str) -> re.Pattern:
    return re.compile(f"</{tag}", re.I | re.A)


def parse(page: str, words: frozenset[str] = NO_ARTICLE) -> Node:
    """The page's block tree."""
    root = Node("#root")
    stack, run, links, linked = [root], [], 0, 0
    at, n, unclosed = 0, len(page), set()

    def flush() -> None:
        nonlocal linked
        if run:
            text = " ".join(html.unescape("".join(run)).split())
            if text:
                stack[min(len(stack) - 1, DEEPEST)].nodes.append(Node("#", text, linked, stack[-1].off, stack[-1].main))
            run.clear()
        linked = 0

    def close(to: int) -> None:
        flush()
        del stack[to:]

    while at < n:
        m = _TOKEN.search(page, at)
        piece = page[at : m.start()] if m else page[at:]
        if piece:
            run.append(piece)
            if links:
                linked += len(piece)
        if not m:
            break
        at = m.end()
        if not m[2]:
            continue
        tag = m[2].lower()
        if m[1]:
            if tag in BLOCKS:
                for i in range(len(stack) - 1, 0, -1):
                    if stack[i].tag == tag:
                        close(i)
                        break
                else:
                    flush()
                links = 0
            elif tag == "a":
                links = max(0, links - 1)
            continue
        if tag in SKIPPED:
            if tag != "head" and not m[3].endswith("/") and tag not in unclosed:
                if end := _end_of(tag).search(page, at):
                    k = page.find(">", end.end())
                    at = n if k < 0 else k + 1
                elif tag in ("script", "style", "textarea"):
                    at = n
                else:
                    unclosed.add(tag)
            run.append(" ")
            continue
        if tag in BLOCKS:
            flush()
            if tag in CLOSES_P:
                for i in range(len(stack) - 1, 0, -1):
                    if stack[i].tag == "p":
                        del stack[i:]
                        break
                    if stack[i].tag in KEEPS_OPEN:
                        break
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag in ENDS.get(tag, ()):
                    del stack[i:]
                    break
                if stack[i].tag in KEEPS_OPEN:
                    break
            if tag in VOID:
                continue
            top = stack[-1]
            off, main = _marks(tag, m[3], top.main, words)
            node = Node(tag, "", 0, top.off or off, top.main or main)
            stack[min(len(stack) - 1, DEEPEST)].nodes.append(node)
            stack.append(node)
            links = 0
        elif tag == "a":
            links += 1
        elif tag in VOID:
            run.append(" ")
    flush()
    return root


def numbered(root: Node) -> list[Node]:
    """The tree's nodes in page order; each is told its place and its shape (equal for subtrees of equal tags)."""
    out, todo = [], [root]
    while todo:
        node = todo.pop()
        node.at = len(out)
        out.append(node)
        todo.extend(reversed(node.nodes))
    for node in reversed(out):
        node.shape = hash((node.tag, *(c.shape for c in node.nodes)))
        node.size = 1 + sum(c.size for c in node.nodes)
    return out


def match(a: Node, b: Node, pairs: list[tuple[Node, Node]] | None = None) -> int:
    """Simple tree matching: the greatest number of matched nodes, in order and level by level; fills in who met whom.

    Both trees must be numbered. Equal subtrees match whole, and pairs of shapes are worked out once. Memory is bounded
    for rows of children of any length.
    """
    if a.tag != b.tag:
        return 0
    known: dict[tuple[int, int], int] = {}
    if pairs is not None:
        todo = [(a, b)]
        while todo:
            p, q = todo.pop()
            pairs.append((p, q))
            if p.nodes and q.nodes:
                todo.extend(zip(p.nodes, q.nodes) if p.shape == q.shape else _row_pairs(p.nodes, q.nodes, known))
    return _weight(a, b, known)


def _weight(a: Node, b: Node, known: dict[tuple[int, int], int]) -> int:
    if a.tag != b.tag:
        return 0
    if a.shape == b.shape:
        return a.size
    found = known.get((a.shape, b.shape))
    if found is None:
        same, x, y = _trim(a.nodes, b.nodes)
        found = known[a.shape, b.shape] = 1 + sum(p.size for p, _ in same) + (int(_last(*_shapes(x, y, known))[-1]) if x and y else 0)
    return found


def _trim(x: list[Node], y: list[Node]) -> tuple[list[tuple[Node, Node]], list[Node], list[Node]]:
    """Children of equal shape at either end, which match at once (no other partner gives them more), and what is left."""
    i, most = 0, min(len(x), len(y))
    while i < most and x[i].shape == y[i].shape:
        i += 1
    j = 0
    while j < most - i and x[-1 - j].shape == y[-1 - j].shape:
        j += 1
    return [*zip(x[:i], y[:i]), *zip(x[len(x) - j :], y[len(y) - j :])], x[i : len(x) - j], y[i : len(y) - j]


def _shapes(x: list[Node], y: list[Node], known: dict[tuple[int, int], int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Both rows as numbers of their distinct shapes, and the weights of pairs of these."""
    xs, ys = {p.shape: p for p in x}, {q.shape: q for q in y}
    weights = np.array([[_weight(p, q, known) for q in ys.values()] for p in xs.values()], np.int32)
    at_x, at_y = {s: i for i, s in enumerate(xs)}, {s: i for i, s in enumerate(ys)}
    return np.array([at_x[p.shape] for p in x]), np.array([at_y[q.shape] for q in y]), weights


def _rows(x: np.ndarray, y: np.ndarray, weights: np.ndarray) -> Iterator[np.ndarray]:
    """For each prefix of x: the greatest weight against each prefix of y."""
    row = np.zeros(len(y) + 1, np.int32)
    yield row
    spread = weights[:, y]
    for i in x:
        step = row.copy()
        np.maximum(step[1:], row[:-1] + spread[i], out=step[1:])
        row = np.maximum.accumulate(step)
        yield row


def _last(x: np.ndarray, y: np.ndarray, weights: np.ndarray) -> np.ndarray:
    for row in _rows(x, y, weights):  # noqa: B007
        pass
    return row


def _row_pairs(x: list[Node], y: list[Node], known: dict[tuple[int, int], int]) -> list[tuple[Node, Node]]:
    """Who meets whom in a greatest alignment of two rows of children."""
    out, x, y = _trim(x, y)
    if not x or not y:
        return out
    xs, ys, weights = _shapes(x, y, known)
    todo = [(0, len(x), 0, len(y))]
    while todo:
        a, b, c, d = todo.pop()
        if a == b or c == d:
            continue
        if (b - a) * (d - c) > WHOLE_MATRIX and b - a > 1:  # halve one row, and cut the other where the halves' sum is greatest
            mid = (a + b) // 2
            cut = c + int(np.argmax(_last(xs[a:mid], ys[c:d], weights) + _last(xs[mid:b][::-1], ys[c:d][::-1], weights)[::-1]))
            todo += [(a, mid, c, cut), (mid, b, cut, d)]
            continue
        score = np.stack(list(_rows(xs[a:b], ys[c:d], weights)))
        i, j = b - a, d - c
        while i and j:
            w = weights[xs[a + i - 1], ys[c + j - 1]]
            if w and score[i, j] == score[i - 1, j - 1] + w:
                i, j = i - 1, j - 1
                out.append((x[a + i], y[c + j]))
            elif score[i, j] == score[i - 1, j]:
                i -= 1
            else:
                j -= 1
    return out


def text_key(text: str) -> int:
    return int.from_bytes(hashlib.blake2b(text.encode("utf-8", "replace"), digest_size=8).digest(), "little", signed=True)


def layout(root: Node) -> int:
    """Key of the shape of the page's structural elements: neighbours of equal shape count once, articles are not entered."""
    nodes, todo = [], [root]
    while todo:
        node = todo.pop()
        nodes.append(node)
        if node.tag not in ("article", "main"):
            todo.extend(n for n in node.nodes if n.tag in STRUCTURE)
    shapes: dict[int, int] = {}
    for node in reversed(nodes):
        inner = [shapes[id(n)] for n in node.nodes if id(n) in shapes]
        shapes[id(node)] = text_key(f"{node.tag} {[x for i, x in enumerate(inner) if not i or x != inner[i - 1]]}")
    return shapes[id(root)]


def path_keys(root: Node) -> dict[int, int]:
    """For each run of a numbered page, by its place: the key of its path of elements, below all places of nodes."""
    out, todo = {}, [(root, "")]
    known: dict[str, int] = {}
    while todo:
        node, path = todo.pop()
        if node.tag == "#":
            if path not in known:
                known[path] = -1 - (text_key(path) & ((1 << 62) - 1))
            out[node.at] = known[path]
        else:
            path = f"{path}/{node.tag}"
            todo.extend((n, path) for n in node.nodes)
    return out


def skeleton(root: Node) -> str:
    """The elements of a numbered page without its text, as one string."""
    out, todo = [], [(root, False)]
    while todo:
        node, done = todo.pop()
        if done:
            out.append(")")
        else:
            out.append(node.tag)
            if node.nodes:
                out.append("(")
                todo.append((node, True))
                todo.extend((n, False) for n in reversed(node.nodes))
            else:
                out.append(" ")
    return "".join(out)


def from_skeleton(text: str) -> Node:
    root = Node("#root")
    stack = [root]
    for tag, mark in re.findall(r"([^ ()]*)([ ()])", text):
        if mark == ")":
            stack.pop()
        else:
            node = Node(tag)
            stack[-1].nodes.append(node)
            if mark == "(":
                stack.append(node)
    return root.nodes[0] if root.nodes else root


class Wrapper:
    """A layout's reference tree, the texts that are constant at its nodes and at paths of elements, and its region.

    `constant` holds (node, text key), `mass` (node, varying characters outside links that were met at the node itself).
    """

    def __init__(self, reference: str | None, constant: Iterable[tuple[int, int]] = (), mass: Iterable[tuple[int, int]] = ()):
        self.root = from_skeleton(reference or "")
        self.nodes = numbered(self.root)
        self.constant = set(constant)
        self.region = self._region(dict(mass)) if mass else None

    def _region(self, mass: dict[int, int]) -> int | None:
        """The place of the container that holds the varying text; None where none stands out."""
        total, heads = [0] * len(self.nodes), [0] * len(self.nodes)
        for node in reversed(self.nodes):
            total[node.at] = max(0, mass.get(node.at, 0)) + sum(total[n.at] for n in node.nodes)
            heads[node.at] = total[node.at] if node.tag in HEADINGS else sum(heads[n.at] for n in node.nodes)
        at = self.root
        while at.tag != "article":
            best = max((n for n in at.nodes if n.tag in CONTAINERS), key=lambda n: total[n.at], default=None)
            if best is None or total[best.at] * 5 < total[at.at] * 4 or total[best.at] == 0 or heads[best.at] < heads[at.at]:
                break
            at = best
        return at.at if total[at.at] and at is not self.root else None

    def places(self, page: Node) -> dict[int, int]:
        """Places in the page (numbered) of nodes that meet the reference, with those they meet."""
        pairs: list[tuple[Node, Node]] = []
        match(self.root, page, pairs)
        return {b.at: a.at for a, b in pairs}

    def slots(self, nodes: list[Node], places: dict[int, int]) -> list[tuple[int, Node]]:
        """(node, run) of each of the numbered page's runs, under its place in the reference, if any, and its path."""
        paths = path_keys(nodes[0])
        runs = [n for n in nodes if n.tag == "#"]
        return [(places[n.at], n) for n in runs if n.at in places] + [(paths[n.at], n) for n in runs]

    def masses(self, nodes: list[Node], places: dict[int, int]) -> dict[int, int]:
        """Characters outside links, by the reference's node where they stand or the nearest one above; marked parts do not count."""
        out: dict[int, int] = {}
        todo = [(nodes[0], 0)]
        while todo:
            node, above = todo.pop()
            above = places.get(node.at, above)
            if node.tag == "#":
                if not node.off:
                    out[above] = out.get(above, 0) + max(0, len(node.text) - node.link)
            else:
                todo.extend((n, above) for n in node.nodes)
        return out

    def template(self, nodes: list[Node], places: dict[int, int]) -> set[int]:
        """Places in the page (numbered) of runs that are template."""
        if not self.constant:
            return set()
        return {n.at for node, n in self.slots(nodes, places) if (node, text_key(n.text)) in self.constant}


def extract(page: str | None, wrapper: Wrapper, words: frozenset[str] = NO_ARTICLE) -> str:
    """Main text of a page."""
    return _main_text(parse(page, words), wrapper) if page else ""


def _main_text(root: Node, wrapper: Wrapper) -> str:
    nodes = numbered(root)
    places = wrapper.places(root) if wrapper.constant or wrapper.region is not None else {}
    fixed = wrapper.template(nodes, places)
    runs = [n for n in nodes if n.tag == "#" and not n.off]
    spot = next((n for n in nodes if places.get(n.at) == wrapper.region), None) if wrapper.region is not None else None
    region = [n for n in runs if spot.at < n.at < spot.at + spot.size] if spot else []
    inner = [n for n in (region or runs) if n.main]
    if region and inner and len(inner) < len(region) and 2 * _size(inner) < _size(region):
        inner = []  # article elements for some lesser part of the region
    if inner:
        kept = [n for n in inner if n.at not in fixed]
        if _size(kept) * 2 < _size(inner):
            kept = inner
    else:
        text = _without_link_lists(nodes, region or runs)
        kept = [n for n in text if n.at not in fixed] or text
    return "\n".join(n.text for n in kept)


def _size(runs: list[Node]) -> int:
    return sum(len(n.text) for n in runs)


def _without_link_lists(nodes: list[Node], runs: list[Node]) -> list[Node]:
    """Runs, less those that are mostly links in a container that is mostly links."""
    wanted = {n.at for n in runs}
    out: set[int] = set()
    todo: list[tuple[Node, Node]] = [(nodes[0], nodes[0])]
    share: dict[int, list[int]] = {}
    homes: dict[int, int] = {}
    while todo:
        node, home = todo.pop()
        if node.tag == "#":
            if node.at in wanted:
                both = share.setdefault(home.at, [0, 0])
                both[0] += node.link
                both[1] += len(node.text)
                homes[node.at] = home.at
        else:
            home = home if node.tag in TEXT_BLOCKS and node.tag not in ("td", "th", "body", "html", "article", "main") else node
            todo.extend((n, home) for n in node.nodes)
    for n in runs:
        if 2 * n.link > len(n.text) and 2 * share[homes[n.at]][0] > share[homes[n.at]][1]:
            out.add(n.at)
    return [n for n in runs if n.at not in out]


def _describe(words: frozenset[str], batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The pages with their layouts and the keys of their texts; null for empty ones."""
    for batch in batches:
        layouts, contents = [], []
        for page in batch.column("html"):
            root = parse(page.as_py(), words) if page.is_valid and page.as_py() else None
            layouts.append(layout(root) if root else None)
            contents.append(text_key("\n".join(n.text for n in numbered(root) if n.tag == "#")) if root else None)
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(layouts, pa.int64()), pa.array(contents, pa.int64())], [*batch.schema.names, "layout", "content"])


def _skeletons(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = [skeleton(parse(t.as_py())) for t in batch.column("html")]
        yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("host", "layout", "contents")), pa.array(texts, pa.string())], ["host", "layout", "contents", "reference"])


Place = tuple[str, int | None]


class _Known:
    """Wrappers by host and layout, made when first met: from a broadcast table, or from the rows themselves."""

    def __init__(self, table: dict[Place, tuple] | None):
        self.table, self.made = table, {}

    def __call__(self, place: Place, row: dict[str, pa.Scalar]) -> Wrapper | None:
        if place not in self.made:
            if len(self.made) >= 200:
                self.made.clear()
            if self.table is not None:
                parts = self.table.get(place)
            else:
                parts = tuple(row[c].as_py() if c in row else None for c in ("reference", "constant", "mass"))
                parts = None if parts[0] is None else parts
            pairs = [[(x["node"], x["value"]) for x in side or []] for side in parts[1:]] if parts else []
            self.made[place] = Wrapper(parts[0], *pairs) if parts else None
        return self.made[place]


def _count(table, words: frozenset[str], batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(host, layout, node, text key, pages, chars) of the pages, added up; a text counts once a page at each node.

    Rows with a null text hold the characters outside links met at a node, as `pages`.
    """
    seen: dict[tuple, list[int]] = {}
    known = _Known(table.value if table is not None else None)

    def out() -> pa.RecordBatch:
        keys = list(seen)
        kinds = (pa.string(), pa.int64(), pa.int64(), pa.int64())
        both = [pa.array([v[i] for v in seen.values()], pa.int64()) for i in (0, 1)]
        batch = pa.RecordBatch.from_arrays([*(pa.array([k[i] for k in keys], kind) for i, kind in enumerate(kinds)), *both], ["host", "layout", "node", "text", "pages", "chars"])
        seen.clear()
        return batch

    for batch in batches:
        for i in range(batch.num_rows):
            row = {name: batch.column(name)[i] for name in batch.schema.names}
            place = row["host"].as_py(), row["layout"].as_py()
            wrapper = known(place, row)
            if wrapper is None:
                continue
            nodes = numbered(parse(row["html"].as_py(), words))
            places = wrapper.places(nodes[0])
            for k, n in {(*place, node, text_key(n.text)): n for node, n in wrapper.slots(nodes, places)}.items():
                seen.setdefault(k, [0, max(0, len(n.text) - n.link) * (not n.off)])[0] += 1
            for node, chars in wrapper.masses(nodes, places).items():
                seen.setdefault((*place, node, None), [0, 0])[0] += chars
        if len(seen) > 50_000:
            yield out()
    yield out()


_NO_WRAPPER = Wrapper(None, [])


def _extract(table, words: frozenset[str], batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    known = _Known(table.value if table is not None else None)
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part, texts = batch.slice(at, 256), []
            for i in range(part.num_rows):
                row = {name: part.column(name)[i] for name in part.schema.names}
                wrapper = known((row["host"].as_py(), row["layout"].as_py()), row)
                texts.append(extract(row["html"].as_py(), wrapper or _NO_WRAPPER, words))
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["key", "url", "text", "n_chars"])


def host_of(url: str):
    return F.lower(F.coalesce(F.regexp_extract(F.col(url), r"^[A-Za-z][A-Za-z0-9+.\-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1), F.lit("")))


def _with_wrappers(spark, rows: DataFrame, wrappers: DataFrame, most_bytes: int):
    """(rows, broadcast table or None): the wrappers as a broadcast of checked size, else joined to the rows under salted keys."""
    wide = [c for c in ("constant", "mass") if c in wrappers.columns]
    size = wrappers.agg(F.sum(F.lit(200) + F.length("reference") + sum((F.coalesce(F.size(c), F.lit(0)) * 40 for c in wide), F.lit(0)))).first()[0] or 0
    if size <= most_bytes:
        table = {(r["host"], r["layout"]): tuple(r[c] for c in ("reference", *wide)) for r in wrappers.collect()}
        return rows, spark.sparkContext.broadcast(table)
    right = wrappers.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))).withColumn("place", F.coalesce("layout", F.lit(0)))
    right = right.withColumn("rest", F.col("layout").isNull()).drop("layout")
    left = rows.withColumn("salt", F.pmod(F.xxhash64("html"), F.lit(SALTS)).cast("int")).withColumn("place", F.coalesce("layout", F.lit(0))).withColumn("rest", F.col("layout").isNull())
    return left.join(right, ["host", "place", "rest", "salt"], "left").select(*rows.columns, "reference", *wide), None


def main_texts(
    pages: DataFrame,
    id_col: str = "page_id",
    url_col: str = "url",
    html_col: str = "html",
    most_bytes: int = MOST_BYTES,
    least_pages: int = LEAST_PAGES,
    most_copies: int = MOST_COPIES,
    words: frozenset[str] = NO_ARTICLE,
) -> DataFrame:
    """One row per page: id, url, text and n_chars (code points)."""
    spark = pages.sparkSession
    ship(spark)
    plain = pages.select(pages[id_col].alias("key"), pages[url_col].cast("string").alias("url"), pages[html_col].cast("string").alias("html")).withColumn("host", host_of("url"))
    kind = plain.schema["key"].dataType.simpleString()
    told = plain.mapInArrow(functools.partial(_describe, words), f"key {kind}, url string, html string, host string, layout bigint, content bigint")
    told = keep(told.withColumn("at", F.monotonically_increasing_id()), "wrapper-pages")
    filled = told.where("layout is not null")
    contents = filled.groupBy("host", "layout", "content").agg(F.min("at").alias("first"), F.count("*").alias("n"))
    layouts = contents.groupBy("host", "layout").agg(F.count("*").alias("contents"), F.min(F.struct("content", "first"))["first"].alias("at"))
    layouts = keep(layouts, "wrapper-layouts")
    # a layout of its own where enough contents have it; the rest of a host (layout null) goes with its commonest
    own = layouts.where(F.col("contents") >= least_pages)
    rest = layouts.groupBy("host").agg(F.max(F.struct("contents", "layout", "at")).alias("most"), F.sum("contents").alias("contents"), F.min("contents").alias("least")).where(F.col("least") < least_pages)
    places = own.unionByName(rest.select("host", F.lit(None).cast("bigint").alias("layout"), "contents", F.col("most.at").alias("at")))
    found = told.select("at", "html").join(places, "at").select("host", "layout", "contents", "html")
    references = keep(found.mapInArrow(_skeletons, "host string, layout bigint, contents bigint, reference string"), "wrapper-references")
    same = lambda x, y: (x["host"] == y["host"]) & x["layout"].eqNullSafe(y["layout"])
    copies = filled.select("host", "layout", "content", "at").join(contents.where("n > 1"), ["host", "layout", "content"]).where("at <> first").select("at")
    copies = keep(copies, "wrapper-copies")
    distinct = filled.join(F.broadcast(copies) if copies.count() <= most_copies else copies, "at", "left_anti").select("host", "layout", "html")
    owned = references.where("layout is not null")
    short = references.where("layout is null").select("host")
    # a page is counted for its layout, and again for the rest of a host that has rare layouts (null)
    for_rest = distinct.join(short, "host", "left_semi").withColumn("layout", F.lit(None).cast("bigint"))
    rows, table = _with_wrappers(spark, distinct.unionByName(for_rest), references.select("host", "layout", "reference"), most_bytes)
    counted = rows.mapInArrow(functools.partial(_count, table, words), "host string, layout bigint, node bigint, text bigint, pages bigint, chars bigint")
    counted = counted.groupBy("host", "layout", "node", "text").agg(F.sum("pages").alias("pages"), F.max("chars").alias("chars"))
    counted = keep(counted.where(F.col("text").isNull() | (F.col("pages") * 5 >= least_pages * 4)), "wrapper-counts")
    sizes = references.select("host", "layout", "contents").where(F.col("contents") >= least_pages)
    told_of = counted.join(sizes, same(counted, sizes)).select(counted["host"], counted["layout"], "contents", "node", "text", "pages", "chars")
    fixed = F.col("text").isNotNull() & (F.col("pages") * 5 >= F.col("contents") * 4)
    value = F.when(F.col("text").isNull(), F.col("pages")).when(fixed, -F.col("pages") * F.col("chars"))
    mass = told_of.where("node >= 0").groupBy("host", "layout", "node").agg(F.sum(value).alias("value")).where("value > 0")
    mass = mass.groupBy("host", "layout").agg(F.collect_list(F.struct("node", "value")).alias("mass"))
    constant = told_of.where(fixed).groupBy("host", "layout").agg(F.collect_list(F.struct("node", F.col("text").alias("value"))).alias("constant"))
    wrappers = references.join(constant, same(references, constant), "left").select(references["host"], references["layout"], "reference", "constant")
    wrappers = keep(wrappers.join(mass, same(wrappers, mass), "left").select(wrappers["host"], wrappers["layout"], "reference", "constant", "mass"), "wrapper-texts")
    has_own = owned.select("host", "layout", F.lit(True).alias("own"))
    told = told.select("key", "url", "host", "layout", "html").join(has_own, ["host", "layout"], "left").withColumn("layout", F.when(F.col("own"), F.col("layout")))
    rows, table = _with_wrappers(spark, told.select("key", "url", "host", "layout", "html"), wrappers, most_bytes)
    return rows.mapInArrow(functools.partial(_extract, table, words), f"key {kind}, url string, text string, n_chars bigint").withColumnRenamed("key", id_col).withColumnRenamed("url", url_col)
