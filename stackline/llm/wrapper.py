"""Main text of web pages by wrapper induction.

Each page becomes a tree of block elements. A run of equal siblings is folded into one node, as a list or a
series of paragraphs is one slot whose members repeat. The trees of all pages of a host are merged into one
wrapper by simple tree matching: at each pair of nodes with equal labels the sequences of children are aligned
so that the number of matched nodes is greatest, matched nodes merge, others are inserted where they stand.

All distinct pages of a host (copies of a page are one page) are then aligned with its wrapper, and it is counted
on how many of them each text stands in each slot. The wrapper decides from these counts:

* a text that stands in its slot on more than half of the pages is template, the slot's other texts are not;
* a slot that draws its texts from a small pool (menus or adverts in rotation) is template: it has at most
  ``POOL`` times the distinct texts that the host's main slot has for as many occurrences. The commonest text of
  either slot is left out here, as a pool repeats all its texts, but a group of near copies one title;
* every other slot varies. The region is the parent of the slot with most varying text, widened to each ancestor
  that holds at least ``WIDEN`` times as much; varying slots in it are content, those outside are not.

The number of distinct texts grows slower than that of pages in every slot, and a layout that only some pages of a
host have is no less theirs. So the last two rules compare slots by what ``SCALE`` pages of each hold on average over
all ways to choose them, which follows from the counts exactly; no pages are chosen.

Names only break ties. Within the region an element or class that says menu, header, footer, sidebar, notice,
advert, form or comment sets its node apart, unless the node holds more than half of the varying text. Outside, a
heading or paragraph that no such name covers is content too. If an article or main element holds more than half of
the varying text, only what stands in such elements counts. Names of inline elements are never looked at. A host
of fewer than ``LEAST_PAGES`` distinct pages has no template and no region; there names decide alone.

The distinct trees of a host are merged per salt, then per host, as they stream through in the order of their
content; counts are sums over tasks and never stand in a wrapper as a whole. A wrapper is bounded: a node of more
than ``WIDE`` kinds of children folds them by tag, and what is nested deeper than ``DEEP`` stands beside its
ancestor of that depth; no text is lost by either.

Defined cases: null or empty html gives an empty text; a null url is a host of its own; ties in an alignment go to
the earlier sibling; a tag that never closes is text if no ``>`` follows at all, else it ends at the first one; repeated
rows are extracted one by one; an empty table gives an empty result. Only page_id, url and html are read.
"""

from __future__ import annotations

import html as entities
import json
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import astuple, dataclass, field
from functools import lru_cache
from hashlib import blake2b

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stackline.llm.joins import spread_join
from stackline.llm.words import slices
from stackline.runtime import materialize, require_columns

LEAST_PAGES = 3
POOL_PAGES = 5  # pages from which on a small pool of texts can be told from chance
POOL = 0.75
WIDEN = 1.25
SCALE = 24  # pages for which slots of differently many pages are compared
SALTS = 32
WIDE, DEEP = 64, 48

# Fixed values of HTML.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}
RAW = {"script", "style", "textarea", "title", "noscript", "template", "iframe", "svg", "math", "object", "select", "xmp"}
BLOCKS = {
    "address", "article", "aside", "blockquote", "body", "button", "caption", "center", "dd", "details", "dialog", "dir", "div", "dl",
    "dt", "fieldset", "figcaption", "figure", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6", "head", "header", "hgroup", "html",
    "legend", "li", "main", "menu", "nav", "ol", "p", "pre", "search", "section", "summary", "table", "tbody", "td", "tfoot", "th",
    "thead", "tr", "ul",
}
CLOSED_BY = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}}
LISTS = {"ul", "ol", "dl", "table"}


@dataclass(frozen=True)
class Names:
    """What names say; they break ties between varying slots. An empty one leaves all to the wrapper."""

    #: Elements that are not content.
    apart: frozenset = frozenset({"nav", "header", "footer", "aside", "form", "menu", "button", "dialog", "fieldset", "head", "search", "dir"})
    #: Words of classes, ids and roles that are not content.
    words: frozenset = frozenset({
        "ad", "ads", "adv", "advert", "advertisement", "adverts", "banner", "breadcrumb", "breadcrumbs", "comment", "comments", "consent",
        "cookie", "cookies", "disqus", "footer", "gdpr", "header", "menu", "modal", "nav", "navbar", "navigation", "newsletter", "notice",
        "pager", "pagination", "popup", "promo", "related", "reply", "share", "sharing", "sidebar", "social", "sponsor", "sponsored",
        "subscribe", "toolbar", "widget",
    })
    #: Those that speak of readers: however much they wrote, it is not the main text.
    readers: frozenset = frozenset({"comment", "comments", "disqus", "reply"})
    #: Words that turn a class into one about the layout around it.
    layout: frozenset = frozenset({"with", "has", "no", "without", "is", "not", "fixed", "sticky", "enabled", "disabled", "open", "closed", "hoc"})
    main: frozenset = frozenset({"article", "main"})
    #: Elements of running text, content wherever they stand.
    prose: frozenset = frozenset({"h1", "hgroup", "p", "blockquote", "pre"})

    def of(self, tag: str, tokens: list[list[str]]) -> tuple[bool, bool, bool]:
        """(set apart, by readers, main element) of an element with these class words, token by token."""
        said = {w for token in tokens if self.layout.isdisjoint(token) for w in (token[0], token[-1])}
        by_words = tag not in ("html", "body") and not self.words.isdisjoint(said)
        return tag in self.apart or by_words, not self.readers.isdisjoint(said), tag in self.main or ["main"] in tokens


NAMES = Names()
NO_NAMES = Names(*[frozenset()] * 6)

_NAME = r"<(/?)([A-Za-z][^\s/>]*+)"
_TAG = re.compile(_NAME + r"((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>")
_PLAIN = re.compile(_NAME + r"([^>]*+)>")
_NOTES = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_WORD = re.compile(r"[a-z]+")


class Node:
    __slots__ = ("label", "children", "text")

    def __init__(self, label: str) -> None:
        self.label = label  # tag, then the words of its class, id and role, one token after the other
        self.children: list[Node] = []
        self.text: list[int] = []  # numbers of the page's texts that stand directly in this node

    @property
    def tag(self) -> str:
        return self.label.split(".", 1)[0]


def tags(page: str) -> Iterator[tuple[int, int, str | None, bool, str]]:
    """``(begin, end, name, closing, attributes)`` of each tag, name None for comments and declarations.

    One pass: a tag whose quotes do not close makes quotes plain characters from there on, so no
    stretch of the page is searched in vain more than once.
    """
    at, rule = 0, _TAG
    while (at := page.find("<", at)) >= 0:
        after = page[at + 1 : at + 2]
        if page.startswith("<!--", at):
            end = page.find("-->", at + 4)
            end = len(page) if end < 0 else end + 3
            yield at, end, None, False, ""
            at = end
        elif after in ("!", "?"):
            end = page.find(">", at)
            if end < 0:
                return
            yield at, end + 1, None, False, ""
            at = end + 1
        elif after == "/" or (after.isascii() and after.isalpha()):
            m = rule.match(page, at)
            if m is None and rule is _TAG and page.find(">", at) >= 0 and _PLAIN.match(page, at):
                rule = _PLAIN
                m = rule.match(page, at)
            if m is None:
                if page.find(">", at) < 0:
                    return
                at += 1
                continue
            name = m[2].lower()
            at = m.end()
            yield m.start(), at, name, bool(m[1]), m[3]
            if name in RAW and not m[1]:
                stop = _raw_end(name).search(page, at)
                end = stop.end() if stop else len(page)
                yield at, end, None, False, ""
                at = end
        else:
            at += 1


def _raw_end(name: str) -> re.Pattern:
    return re.compile(f"</{name}\\s*>", re.I)


def parse(page: str) -> tuple[Node, list[str]]:
    """Tree of block elements, and the page's texts in order, white space settled and empty ones left out."""
    top = Node("#")
    stack, open_tags = [top], Counter()
    texts: list[str] = []
    run: list[str] = []

    def end_run() -> None:
        if run:
            text = " ".join(entities.unescape("".join(run)).split())
            run.clear()
            if text:
                stack[-1].text.append(len(texts))
                texts.append(text)

    def close(names: set[str], up_to: set[str] = frozenset()) -> None:
        """Close the innermost open element of these names, unless one of ``up_to`` stands around it nearer."""
        if not any(open_tags[n] for n in names):
            return
        for k in range(len(stack) - 1, 0, -1):
            tag = stack[k].tag
            if tag in names:
                for node in stack[k:]:
                    open_tags[node.tag] -= 1
                del stack[k:]
                return
            if tag in up_to:
                return

    read = 0
    for begin, end, name, closing, attributes in tags(page):
        if begin > read:
            run.append(page[read:begin])
        read = end
        if name is None:
            continue
        if closing:
            if name in BLOCKS:
                end_run()
                close({name})
            continue
        if name == "br" or name == "hr" or name in RAW:
            run.append(" ")
            continue
        if name not in BLOCKS:
            continue
        end_run()
        if name in CLOSED_BY:
            close(CLOSED_BY[name], LISTS)
        elif stack[-1].tag == "p":
            open_tags["p"] -= 1
            stack.pop()
        tokens = sorted({" ".join(_WORD.findall(t)) for g in _NOTES.findall(attributes) for t in "".join(g).lower().split()} - {""}) if attributes else []
        node = Node(".".join([name, *tokens]))
        stack[-1].children.append(node)
        stack.append(node)
        open_tags[name] += 1
    run.append(page[read:])
    end_run()
    return top, texts


def _folded(children: list[Node], coarse: bool) -> list[Node]:
    """Runs of equal siblings as one; where ``coarse``, all children of a tag as one."""
    kept: list[Node] = []
    at: dict[str, Node] = {}
    for c in children:
        if coarse:
            c.label = c.tag
            same = at.setdefault(c.label, c)
        else:
            same = kept[-1] if kept and kept[-1].label == c.label else c
        if same is c:
            kept.append(c)
        else:
            same.children += c.children
            same.text += c.text
    return kept


# A wrapper node is [label, wide?, standing, children]; standing is [[page hash, mark, mark, ...], ...] by page hash, and
# empty where Spark counts. A mark is a text's hash and its length, as one number below 2 ** 63.
_LENGTH = 1 << 31


def mark(text: str) -> int:
    return zlib.crc32(text.encode("utf-8", "surrogatepass")) * _LENGTH + len(text)


def page_hash(marks: list[int]) -> int:
    return int.from_bytes(blake2b(b"".join(m.to_bytes(8, "big") for m in marks), digest_size=8).digest(), "big", signed=True)


def skeleton(top: Node, texts: list[str], wide: int = WIDE, deep: int = DEEP) -> tuple[list, list[list[int]]]:
    """The page as a wrapper of its own, and the numbers of the texts of each node in document order."""
    line = [(top, 0)]
    while line:  # fold from the top; what is too deep stands beside its ancestor
        node, depth = line.pop()
        if depth == deep:
            flat, below = [], list(reversed(node.children))
            while below:
                c = below.pop()
                flat.append(c)
                below += reversed(c.children)
                c.children = []
            node.children = flat
        kept = _folded(node.children, False)
        if len(kept) > wide:
            kept = _folded(kept, True)
        node.children = kept
        if depth < deep:
            line += [(c, depth + 1) for c in kept]
    marks = [mark(t) for t in texts]
    page = page_hash(marks)
    standing: list[list[int]] = []

    def of(node: Node) -> list:
        standing.append(node.text)
        here = [[page, *(marks[i] for i in node.text)]] if node.text else []
        return [node.label, int(len(node.children) > wide), here, [of(c) for c in node.children]]

    return of(top), standing


def coarsened(node: list, wide: int = WIDE) -> list:
    """The node with its children folded by tag; their order is that of first standing."""
    by_tag: dict[str, list] = {}
    for c in node[3]:
        tag = c[0].split(".", 1)[0]
        plain = [tag, *c[1:]]
        by_tag[tag] = merge(by_tag[tag], plain, wide) if tag in by_tag else plain
    return [node[0], 1, node[2], list(by_tag.values())]


def match(a: list, b: list, known: dict | None = None) -> tuple[int, list[tuple[int, int]]]:
    """Simple tree matching of two nodes of equal label: matched nodes, and the children that pair up."""
    known = {} if known is None else known
    key = (id(a), id(b))
    if key in known:
        return known[key]
    x, y = a[3], b[3]
    labels = [c[0] for c in x]
    if not x or not y:
        found = (1, [])
    elif labels == [c[0] for c in y] and len(set(labels)) == len(x):
        found = (1 + sum(match(c, d, known)[0] for c, d in zip(x, y, strict=True)), [(i, i) for i in range(len(x))])
    else:
        gain = [[match(c, d, known)[0] if c[0] == d[0] else 0 for d in y] for c in x]
        best = [[0] * (len(y) + 1) for _ in range(len(x) + 1)]
        for i in range(1, len(x) + 1):
            for j in range(1, len(y) + 1):
                here = best[i - 1][j - 1] + gain[i - 1][j - 1] if gain[i - 1][j - 1] else 0
                best[i][j] = max(best[i - 1][j], best[i][j - 1], here)
        i, j, pairs = len(x), len(y), []
        while i and j:
            if best[i][j] == best[i - 1][j]:
                i -= 1
            elif best[i][j] == best[i][j - 1]:
                j -= 1
            else:
                i, j = i - 1, j - 1
                pairs.append((i, j))
        found = (1 + best[len(x)][len(y)], pairs[::-1])
    known[key] = found
    return found


def _level(a: list, b: list, wide: int = WIDE) -> tuple[list, list]:
    """Both nodes with children of one kind: if either is folded by tag, so is the other."""
    if a[1] == b[1]:
        return a, b
    return (a, coarsened(b, wide)) if a[1] else (coarsened(a, wide), b)


def merge(a: list, b: list, wide: int = WIDE) -> list:
    """The wrapper of both: children in the order of their alignment, what stands in them united."""
    a, b = _level(a, b, wide)
    x, y = a[3], b[3]
    children, i, j = [], 0, 0
    for p, q in [*match(a, b)[1], (len(x), len(y))]:
        children += x[i:p] + y[j:q]
        if p < len(x) and q < len(y):
            children.append(merge(x[p], y[q], wide))
        i, j = p + 1, q + 1
    both = {s[0]: s for s in (*b[2], *a[2])}
    out = [a[0], a[1], [both[k] for k in sorted(both)], children]
    return coarsened(out, wide) if len(children) > wide and not out[1] else out


def align(wrapper: list, page: list) -> list[list | None]:
    """For each page node (in document order) the wrapper node it matches, if any."""
    found: list[list | None] = []
    known: dict = {}

    def walk(w: list | None, p: list) -> None:
        found.append(w)
        of: dict[int, list] = {}
        if w is not None:
            if w[1] and not p[1]:
                tags_ = {c[0]: c for c in w[3]}
                of = {j: tags_[t] for j, c in enumerate(p[3]) if (t := c[0].split(".", 1)[0]) in tags_}
            else:
                of = {j: w[3][i] for i, j in match(w, p, known)[1]}
        for j, c in enumerate(p[3]):
            walk(of.get(j), c)

    walk(wrapper, page)
    return found


@dataclass
class Slot:
    """What a wrapper says of one of its nodes."""

    content: bool = False
    recurring: frozenset = field(default_factory=frozenset)


@dataclass
class Tally:
    """What stands in a slot: its pages, and on ``SCALE`` of them (or all, if fewer) the mean numbers of the rest."""

    pages: int = 0
    often: float = 0  # occurrences of texts
    texts: float = 0  # distinct texts
    chars: float = 0  # characters of distinct texts
    varying: float = 0  # the same without the recurring ones
    common: tuple[float, float] = (0, 0)  # how much of ``often`` and of ``texts`` is the commonest text
    recurring: list = field(default_factory=list)  # marks of the texts on more than half of all pages

    def add(self, on: int, texts: int, chars: int, often: int, least: int) -> None:
        """``texts`` distinct texts, each ``on`` so many pages, that occur ``often``; in ascending order of ``on``."""
        share, occurring = met(self.pages, on), often * min(SCALE, self.pages) / self.pages
        self.often += occurring
        self.texts += texts * share
        self.common = occurring / texts, share
        self.chars += chars * share
        if on < recurs(self.pages, least):
            self.varying += chars * share

    def spread(self) -> tuple[float, float]:
        """``often`` and ``texts`` but for the commonest text."""
        return self.often - self.common[0], self.texts - self.common[1]


def recurs(pages: int, least: int) -> int:
    """The number of pages from which on a text recurs."""
    return max(least, pages // 2 + 1)


@lru_cache(1 << 16)
def met(pages: int, on: int) -> float:
    """The part of all choices of ``SCALE`` pages (or all, if fewer) that has one of the ``on`` pages with a text."""
    missed, chosen = 1.0, min(SCALE, pages)
    for i in range(chosen):
        missed *= max(0, pages - on - i) / (pages - i)
    return 1 - missed


def tally(standing: list[list[int]], least: int) -> Tally:
    """Of a node that has its pages with it."""
    found = Tally(len(standing))
    on = Counter(m for s in standing for m in set(s[1:]))
    often = Counter(m for s in standing for m in s[1:])
    by_count: dict[int, list[int]] = {}
    for m, k in on.items():
        by_count.setdefault(k, []).append(m)
    for k, marks in sorted(by_count.items()):
        found.add(k, len(marks), sum(m % _LENGTH for m in marks), sum(often[m] for m in marks), least)
        if k >= recurs(found.pages, least):
            found.recurring += marks
    return found


def judge(wrapper: list, names: Names = NAMES, least: int = LEAST_PAGES, tallies: dict[int, Tally] | None = None) -> dict[int, Slot]:
    """``id`` of each wrapper node -> its slot; tallies are by number in document order, else taken from the nodes."""
    nodes, up, line = [], [], [(wrapper, -1)]
    while line:
        node, parent = line.pop()
        up.append(parent)
        line += [(c, len(nodes)) for c in reversed(node[3])]
        nodes.append(node)
    stands = [tally(n[2], least) if tallies is None else tallies.get(i) or Tally() for i, n in enumerate(nodes)]
    first = max(range(len(nodes)), key=lambda i: stands[i].chars)
    enough = stands[first].pages >= least
    main_often, main_texts = stands[first].spread()
    variety = main_texts / max(1, main_often)
    mass, recurring = [0] * len(nodes), []
    template = [False] * len(nodes)
    for i, t in enumerate(stands):
        recurring.append(frozenset(t.recurring) if enough else frozenset())
        often, texts = t.spread()
        template[i] = enough and i != first and t.pages >= POOL_PAGES and texts <= POOL * variety * often
        mass[i] = 0 if template[i] else t.varying if enough else t.chars
    for i in range(len(nodes) - 1, 0, -1):
        mass[up[i]] += mass[i]
    total = mass[0]
    region = 0
    if enough:
        region = around = max(up[first], 0)
        while around > 0:
            around = up[around]
            if mass[around] >= WIDEN * mass[region]:
                region = around
    apart, inside, main = [False] * len(nodes), [False] * len(nodes), False
    within = [False] * len(nodes)
    for i, n in enumerate(nodes):
        tag, *tokens = n[0].split(".")
        within[i] = i == region or (i > 0 and within[up[i]])
        said, by_readers, is_main = names.of(tag, [t.split(" ") for t in tokens])
        if said and 2 * mass[i] > total and not (by_readers and mass[i] < total):
            said = False
        apart[i] = said or (i > 0 and apart[up[i]])
        inside[i] = not apart[i] and (is_main or (i > 0 and inside[up[i]]))
        main = main or (inside[i] and 2 * mass[i] > total)
        within[i] = within[i] or tag in names.prose
    return {
        id(n): Slot(within[i] and not template[i] and not apart[i] and (inside[i] or not main), recurring[i]) for i, n in enumerate(nodes)
    }


def shape(s: list) -> str:
    return f"{s[0]}({','.join(map(shape, s[3]))})" if s[3] else s[0]


class Extractor:
    """Texts of pages by their host's wrapper; alignments of equal shapes are kept."""

    def __init__(self, names: Names = NAMES, least_pages: int = LEAST_PAGES) -> None:
        self.names, self.least = names, least_pages
        self.wrappers: dict[str, tuple[list, dict[int, Slot]]] = {}
        self.aligned: dict[tuple[str, str], list[Slot]] = {}

    def text(self, page: str | None, wrapper_json: str | None) -> str:
        if not page:
            return ""
        top, texts = parse(page)
        own, standing = skeleton(top, texts)
        if wrapper_json is None:
            judged = judge(own, self.names, self.least)
            slots = [judged[id(n)] for n in _in_order(own)]
        else:
            slots = self._slots(wrapper_json, own)
        kept: list[int] = []
        for slot, numbers in zip(slots, standing, strict=True):
            if slot.content:
                kept += [i for i in numbers if mark(texts[i]) not in slot.recurring] if slot.recurring else numbers
        return " ".join(texts[i] for i in sorted(kept))

    def _slots(self, wrapper_json: str, own: list) -> list[Slot]:
        if wrapper_json not in self.wrappers:
            if len(self.wrappers) > 200:
                self.wrappers.clear()
                self.aligned.clear()
            w, tallies = json.loads(wrapper_json)
            self.wrappers[wrapper_json] = (w, judge(w, self.names, self.least, {n: Tally(*t) for n, *t in tallies}))
        w, judged = self.wrappers[wrapper_json]
        key = (wrapper_json, shape(own))
        if key not in self.aligned:
            if len(self.aligned) > 5000:
                self.aligned.clear()
            own_judged = None
            slots = []
            for node, met in zip(_in_order(own), align(w, own), strict=True):
                if met is None:  # the page's own names and masses speak for a node that no wrapper node matches
                    own_judged = own_judged or judge(own, self.names, self.least)
                slots.append(judged[id(met)] if met is not None else own_judged[id(node)])
            self.aligned[key] = slots
        return self.aligned[key]


def _in_order(node: list) -> Iterator[list]:
    line = [node]
    while line:
        n = line.pop()
        yield n
        line += reversed(n[3])


_WRAPPERS = "host string, wrapper string, pages long"


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.string(), pa.string(), pa.int64())
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)], names=["host", "wrapper", "pages"])


def _merged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Merge the wrappers of each host as they stream through, hosts together."""
    host, held, pages = None, None, 0
    for batch in batches:
        out = []
        for h, w, n in zip(*(batch.column(c).to_pylist() for c in ("host", "wrapper", "pages")), strict=True):
            if h == host:
                held, pages = merge(held, json.loads(w)), pages + n
            else:
                if host is not None:
                    out.append((host, json.dumps(held), pages))
                host, held, pages = h, json.loads(w), n
        if out:
            yield _batch(out)
    if host is not None:
        yield _batch([(host, json.dumps(held), pages)])


def bare(node: list) -> list:
    """The node without what stands in it."""
    return [node[0], node[1], [], [bare(c) for c in node[3]]]


def distinct_pages(pages: DataFrame) -> DataFrame:
    """``(host, page, tree, at, marks, copies)``: each distinct page's tree, and its texts' nodes (by number) and marks.

    Pages of the same texts have the same ``page``; their different trees have a row each.
    """

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            rows = []
            for host, page in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if not page.as_py():
                    continue
                top, texts = parse(page.as_py())
                own, standing = skeleton(top, texts)
                at = [0] * len(texts)
                for n, numbers in enumerate(standing):
                    for i in numbers:
                        at[i] = n
                marks = [mark(t) for t in texts]
                rows.append((host, page_hash(marks), json.dumps(bare(own)), at, marks))
            kinds = (pa.string(), pa.int64(), pa.string(), pa.list_(pa.int32()), pa.list_(pa.int64()))
            columns = [pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)]
            yield pa.RecordBatch.from_arrays(columns, names=["host", "page", "tree", "at", "marks"])

    rows = pages.select(host_of().alias("host"), "html").mapInArrow(read, "host string, page long, tree string, at array<int>, marks array<long>")
    return rows.groupBy("host", "page", "tree", "at", "marks").agg(F.count(F.lit(1)).alias("copies"))


def induce(distinct: DataFrame) -> DataFrame:
    """``(host, wrapper, pages)``: one wrapper per host from the trees of all its pages."""
    trees = distinct.groupBy("host", F.col("tree").alias("wrapper")).agg(F.sum("copies").alias("pages"))
    salt = F.pmod(F.xxhash64("wrapper"), F.lit(SALTS))
    order = ["host", F.xxhash64("wrapper"), "wrapper"]
    # Trees of a host come together per salt; a task holds one wrapper at a time, whatever salts it has been dealt.
    salted = trees.repartition("host", salt).sortWithinPartitions(*order).mapInArrow(_merged, _WRAPPERS)
    return salted.repartition("host").sortWithinPartitions(*order).mapInArrow(_merged, _WRAPPERS)


def stand(distinct: DataFrame, wrappers: DataFrame) -> DataFrame:
    """``(host, slot, mark, pages, often)``: on how many distinct pages a text stands in a slot; mark -1 for any text at all."""
    joined = spread_join(distinct.select("host", "page", "tree", "at", "marks"), wrappers, "host", "pages", by="page")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        loaded: dict[str, tuple[list, dict[int, int]]] = {}
        aligned: dict[tuple[str, str], list[int]] = {}

        def slots(wrapper: str, tree: str) -> list[int]:
            if wrapper not in loaded:
                if len(loaded) > 200:
                    loaded.clear()
                w = json.loads(wrapper)
                loaded[wrapper] = (w, {id(n): i for i, n in enumerate(_in_order(w))})
            w, number = loaded[wrapper]
            return [-1 if n is None else number[id(n)] for n in align(w, json.loads(tree))]

        for batch in slices(batches):
            hosts, slot, marks, pages, often = [], [], [], [], []
            for host, page, tree, at, texts, wrapper in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                key = (wrapper, tree)
                if key not in aligned:
                    if len(aligned) > 5000:
                        aligned.clear()
                    aligned[key] = slots(wrapper, tree)
                to = aligned[key]
                here = Counter((to[n], m) for n, m in zip(at, texts, strict=True) if to[n] >= 0)
                here |= Counter({(n, -1): 1 for n, _ in here})
                hosts += [host] * len(here)
                slot += [n for n, _ in here]
                marks += [m for _, m in here]
                pages += [page] * len(here)
                often += here.values()
            columns = [pa.array(hosts, pa.string()), pa.array(slot, pa.int32()), *(pa.array(c, pa.int64()) for c in (marks, pages, often))]
            yield pa.RecordBatch.from_arrays(columns, names=["host", "slot", "mark", "page", "often"])

    rows = joined.select("host", "page", "tree", "at", "marks", "wrapper").mapInArrow(run, "host string, slot int, mark long, page long, often long")
    once = rows.groupBy("host", "slot", "mark", "page").agg(F.max("often").alias("often"))  # a page of several trees
    return once.groupBy("host", "slot", "mark").agg(F.count(F.lit(1)).alias("pages"), F.sum("often").alias("often"))


def tallied(standing: DataFrame) -> DataFrame:
    """``(host, tallies)`` of all counts: per host a list of its slots' numbers and tallies."""
    place = F.concat_ws(" ", "slot", "host")
    of_slot = standing.groupBy(place.alias("place")).agg(F.max(F.when(F.col("mark") < 0, F.col("pages"))).alias("pages"), F.count(F.lit(1)).alias("held"))
    marked = standing.filter("mark >= 0").withColumnRenamed("pages", "on_pages").withColumn("place", place)
    texts = spread_join(marked, materialize(of_slot, "slots"), "place", "held", by="mark")
    chars = F.pmod("mark", F.lit(_LENGTH))
    key = ["host", "slot", "pages", "on_pages"]
    by_count = texts.groupBy(*key).agg(F.count(F.lit(1)).alias("texts"), F.sum(chars).alias("chars"), F.sum("often").alias("often"))
    recurring = texts.filter(F.col("on_pages") >= F.greatest(F.lit(LEAST_PAGES), F.floor(F.col("pages") / 2) + 1))
    rows = by_count.withColumn("mark", F.lit(-1).cast("long")).unionByName(recurring.select(*key, "mark"), allowMissingColumns=True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        host, held = None, {}

        def out() -> pa.RecordBatch:
            rows = [[n, *astuple(t)] for n, t in held.items()]
            return pa.RecordBatch.from_arrays([pa.array([host], pa.string()), pa.array([json.dumps(rows)], pa.string())], names=["host", "tallies"])

        for batch in batches:
            for h, slot, pages, on, texts, chars, often, m in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if h != host:
                    if held:
                        yield out()
                    host, held = h, {}
                t = held.setdefault(slot, Tally(pages))
                if m < 0:
                    t.add(on, texts, chars, often, LEAST_PAGES)
                else:
                    t.recurring.append(m)
        if held:
            yield out()

    order = ["host", "slot", "on_pages", "mark"]
    return rows.repartition("host").sortWithinPartitions(*order).select(*key, "texts", "chars", "often", "mark").mapInArrow(run, "host string, tallies string")


def wrappers_of(pages: DataFrame) -> DataFrame:
    """``(host, pages, wrapper)``: each host's wrapper with its tallies, as ``Extractor`` takes it."""
    distinct = materialize(distinct_pages(pages), "distinct")
    wrappers = materialize(induce(distinct), "wrappers")
    tallies = tallied(materialize(stand(distinct, wrappers), "standing"))
    whole = F.concat(F.lit("["), "wrapper", F.lit(", "), F.coalesce("tallies", F.lit("[]")), F.lit("]")).alias("wrapper")
    return materialize(wrappers.join(tallies, "host", "left").select("host", "pages", whole), "tallied")


def host_of():
    return F.coalesce(F.lower(F.regexp_extract("url", r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)), F.lit(""))


def extract(pages: DataFrame, names: Names = NAMES) -> DataFrame:
    """``(page_id, url, text, n_chars)`` for every row."""
    require_columns(pages, ["page_id", "url", "html"])
    joined = spread_join(pages.select("page_id", "url", "html", host_of().alias("host")), wrappers_of(pages), "host", "pages", by="url", how="left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        extractor = Extractor(names)
        for batch in slices(batches):
            got = [extractor.text(h.as_py(), w.as_py()) for h, w in zip(batch.column(2), batch.column(3), strict=True)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(got, pa.string()), pa.array([len(g) for g in got], pa.int64())],
                names=["page_id", "url", "text", "n_chars"],
            )

    kind = pages.schema["page_id"].dataType.simpleString()
    return joined.select("page_id", "url", "html", "wrapper").mapInArrow(run, f"page_id {kind}, url string, text string, n_chars bigint")
