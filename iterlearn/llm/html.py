"""Main-text extraction from raw HTML by tag-path ratios.

A tolerant scanner turns a page into text blocks, each with the path of tags (and first class or id)
from the root to its block element; inline tags do not break a block. For every path two ratios
are formed: letters of text per node and punctuation marks per node (linked text counts a
quarter). They are smoothed over the paths in page order and saturated, and fused with the ratio of
the path's containers: text that lies directly in a container, per path and per container, an
ancestor's counting a fifth less for each level between. A path is content if its fused value
reaches ``cut`` of the page's peak. Paths of equal blocks share one decision, so a short paragraph
stays with its fellows, and a title or list item with the container around it.

Names are evidence and never decide alone: a factor lowers the ratios of paths below navigation,
footer, aside, form and like elements or roles, below elements named like boilerplate (less so when
the name is only a part of a compound), and raises them inside ``article`` and ``main``. A page whose
whole text lies in an element of such a name is still extracted, since only the comparison counts.
What is no text at all (scripts, styles, controls, hidden elements) is never read.

Edge cases: null and empty pages give an empty text; unclosed, stray and cut-off tags are repaired
by implied end tags; pages of any length and depth are read whole, in memory linear in the page
(a path is a number, interned by its parent and label).
"""

from __future__ import annotations

import html as entities
import math

import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import blocks, ship_package, worker

#: Element groups of the HTML standard that the scanner needs.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe xmp noframes noembed template".split())
BLOCK = frozenset("address article aside blockquote body canvas center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol p pre search section summary table tbody td tfoot th thead tr ul option optgroup select".split())
ENDS_P = BLOCK - frozenset("html head body td th tr tbody thead tfoot option optgroup legend summary select".split())
INSIDE_P = ("table", "td", "th", "li", "div", "article", "section", "blockquote")
#: Elements without text of the page, by tag.
NO_TEXT = frozenset("script style noscript template iframe svg button select option textarea input object embed canvas dialog head title audio video map".split())
#: Names of sections that seldom hold article text, by tag, role and class or id word.
WEAK_TAGS = frozenset("nav footer aside form menu search fieldset label".split())
WEAK_ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog alert form menu menubar toolbar".split())
WEAK_WORDS = frozenset("ad ads adv advert adverts advertisement advertising adsense adbox adslot banner sponsor sponsored sponsors promo promotion promoted menu nav navbar navigation navigate topnav sidebar sidebars sidenav widget widgets footer foot colophon masthead topbar breadcrumb breadcrumbs crumbs cookie cookies consent gdpr notice notices notification alert popup modal overlay newsletter subscribe subscription signup login signin share sharing social related recommended recommendations comment comments commentlist discussion disqus respond reply replies pagination pager paginator toolbar skip legal copyright paywall teaser".split())
#: Evidence: factors on the ratios of all paths below.
BY_TAG, BY_NAME, BY_PART, INSIDE = 0.04, 0.06, 0.3, 3.0
_TOKEN = regex.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?\]\]>|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^>\"']|[\"'](?![^>]*[\"']))*)(?:>|\Z)", regex.S)
_ATTR = regex.compile(r"""([^\s=/"'<>]+)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'<>]+))?""")
_SPACE = regex.compile(r"\s+")
_PUNCT = regex.compile(r"[.,;:!?…。，、！？；：»«\"'()-]")
_NAME = regex.compile(r"[A-Z]?[a-z]+|[A-Z]+|\d+")
_DIGITS = regex.compile(r"\d+")
_HIDDEN = regex.compile(r"display\s*:\s*none|visibility\s*:\s*hidden")


class _Node:
    """An open element: its tag, its block path, and what its names tell."""

    __slots__ = ("tag", "path", "void", "weak", "inside")

    def __init__(self, tag: str, path: int, void: bool, weak: float, inside: bool):
        self.tag, self.path, self.void, self.weak, self.inside = tag, path, void, weak, inside


class _Block:
    __slots__ = ("path", "text", "linked")

    def __init__(self, path: int):
        self.path, self.text, self.linked = path, [], 0


class Paths:
    """Tag paths as numbers; a path knows its parent, its depth and the evidence of its names."""

    def __init__(self):
        self.known, self.parent, self.depth, self.factor, self.count = {}, [0], [0], [1.0], [1]

    def child(self, parent: int, label: str, factor: float) -> int:
        key = (parent, label, factor)
        k = self.known.get(key)
        if k is None:
            k = self.known[key] = len(self.parent)
            self.parent.append(parent)
            self.depth.append(self.depth[parent] + 1)
            self.factor.append(factor)
            self.count.append(0)
        self.count[k] += 1
        return k


def _attributes(raw: str) -> dict[str, str]:
    return {k.lower(): v.strip("\"'") for k, v in _ATTR.findall(raw)} if raw.strip(" /") else {}


def _evidence(tag: str, a: dict[str, str], inside: bool) -> float:
    """Factor of an element's own names: 1 without evidence against it."""
    if tag in WEAK_TAGS or (tag == "header" and not inside) or a.get("role", "").lower() in WEAK_ROLES:
        return BY_TAG
    names = f"{a.get('class', '')} {a.get('id', '')}".strip()
    if not names or tag in ("html", "body"):
        return 1.0
    whole = set(names.lower().split())
    if whole & WEAK_WORDS or ("header" in whole and not inside):
        return BY_NAME
    parts = {w.lower() for w in _NAME.findall(names)}
    first = {w.lower() for n in names.split() for w in _NAME.findall(n)[:1] + _NAME.findall(n)[-1:]}
    return BY_NAME if len(parts) == 2 and parts & WEAK_WORDS else BY_PART if (parts | first) & WEAK_WORDS else 1.0


def text_blocks(page: str) -> tuple[list[_Block], Paths]:
    """Blocks of a page in order, and its tag paths."""
    paths = Paths()
    root = _Node("#root", 0, False, 1.0, False)
    stack, out, at = [root], [], 0
    opened: dict[str, list[int]] = {}  # places in the stack by tag
    blocks_at = [0]
    links = 0
    current: _Block | None = None

    def close() -> None:
        nonlocal current
        current = None

    def put(text: str) -> None:
        nonlocal current
        top = stack[-1]
        if not text or top.void:
            return
        around = stack[blocks_at[-1]]
        if top is not around and top.weak <= BY_NAME < around.weak:
            return  # an advert or a share link inside a paragraph
        if current is None:
            if not text.strip():
                return
            current = _Block(around.path)
            out.append(current)
        current.text.append(text)
        if links:
            current.linked += len(text.strip())

    def pop_to(names, stop=()) -> None:
        nonlocal links
        k = max((opened[t][-1] for t in names if opened.get(t)), default=0)
        wall = blocks_at[-1] if stop is BLOCK else max((opened[t][-1] for t in stop if opened.get(t)), default=0)
        if not k or wall > k:
            return
        for n in reversed(stack[k:]):
            opened[n.tag].pop()
            links -= n.tag == "a"
        while blocks_at[-1] >= k:
            blocks_at.pop()
        del stack[k:]

    for m in _TOKEN.finditer(page):
        if m.start() < at:
            continue
        put(page[at : m.start()])
        at = m.end()
        tag = m[2]
        if tag is None:
            if m[0].startswith("<![CDATA["):
                put(m[0][9:-3])
            continue
        tag = tag.lower()
        if m[1]:
            if tag in BLOCK:
                close()
                pop_to((tag,), ("table",) if tag not in ("table", "body", "html", "article", "main", "div", "section") else ())
            else:
                pop_to((tag,), BLOCK)
            if tag == "br":
                put(" ")
            continue
        if tag in BLOCK:
            close()
            if tag in ENDS_P:
                pop_to(("p",), INSIDE_P)
            if tag == "li":
                pop_to(("li",), ("ul", "ol", "menu"))
            elif tag in ("dt", "dd"):
                pop_to(("dt", "dd"), ("dl",))
            elif tag in ("td", "th"):
                pop_to(("td", "th"), ("table", "tr"))
            elif tag == "tr":
                pop_to(("tr",), ("table",))
            elif tag in ("tbody", "thead", "tfoot"):
                pop_to(("tbody", "thead", "tfoot"), ("table",))
            elif tag == "option":
                pop_to(("option",), ("select",))
            elif tag == "body":
                pop_to(("head",), ("html",))
        if tag in VOID:
            if tag in ("br", "img"):
                put(" ")
            if tag == "hr":
                close()
            continue
        up, a = stack[-1], _attributes(m[3] or "")
        if tag in RAW:
            end = regex.compile(rf"</{tag}\s*>", regex.I).search(page, at)
            at = end.end() if end else len(page)
            continue
        void = up.void or tag in NO_TEXT or "hidden" in a or a.get("aria-hidden") == "true" or bool(_HIDDEN.search(a.get("style", "")))
        weak = min(up.weak, _evidence(tag, a, up.inside))
        inside = up.inside or tag in ("article", "main") or a.get("role") in ("main", "article") or a.get("itemprop") == "articleBody"
        path = up.path
        if tag in BLOCK:
            blocks_at.append(len(stack))
            name = (a.get("class", "").split() or [a.get("id", "").strip()])[0]
            label = f"{tag}.{_DIGITS.sub('', name)}"
            path = paths.child(path, label, weak * (INSIDE if inside else 1.0))
        opened.setdefault(tag, []).append(len(stack))
        stack.append(_Node(tag, path, void, weak, inside))
        links += tag == "a"
    put(page[at:] if not page[at:].startswith("<") else "")
    return out, paths


def path_values(found: list[tuple[_Block, str]], paths: Paths, smooth: int = 1, evidence: bool = True) -> dict[int, float]:
    """Fused value of every path that holds text, in order of first sight."""
    own: dict[int, list[float]] = {}
    held: dict[int, float] = {}
    for b, t in found:
        size = max(len(t) - 0.75 * b.linked, 0.25 * len(t))
        share = size / len(t)
        row = own.setdefault(b.path, [0, 0, 0])
        row[0] += 1
        row[1] += size
        row[2] += len(_PUNCT.findall(t)) * share
        home = paths.parent[b.path]
        held[home] = held.get(home, 0.0) + size * (min(paths.factor[b.path], 1.0) if evidence else 1.0)
    near = {0: held.get(0, 0.0)}  # containers: geometric mean of text per path and per container, ancestors less by a fifth a level
    order = list(own)

    def container(p: int) -> float:
        chain = []
        while p not in near:
            chain.append(p)
            p = paths.parent[p]
        for q in reversed(chain):
            near[q] = max(held.get(q, 0.0) / math.sqrt(max(paths.count[q], 1)), 0.8 * near[paths.parent[q]])
        return near[chain[0] if chain else p]

    size = _smoothed([own[p][1] / own[p][0] for p in order], smooth)
    marks = _smoothed([own[p][2] / own[p][0] for p in order], smooth)
    out = {}
    for p, s, k in zip(order, size, marks, strict=True):
        ratio = s * math.sqrt(1 + k)
        around = container(paths.parent[p])
        out[p] = (ratio / (ratio + 60)) ** 0.5 * around * (paths.factor[p] if evidence else 1.0)
    return out


def extract(page: str | None, smooth: int = 1, cut: float = 0.1, evidence: bool = True) -> str:
    """Main text: blocks of the accepted paths joined by one newline."""
    if not page:
        return ""
    scanned, paths = text_blocks(page)
    found = []
    for b in scanned:
        text = _SPACE.sub(" ", entities.unescape("".join(b.text))).strip()
        if text:
            found.append((b, text))
    if not found:
        return ""
    value = path_values(found, paths, smooth, evidence)
    limit = cut * max(value.values())
    return "\n".join([t for b, t in found if value[b.path] >= limit])


def _smoothed(x: list[float], k: int) -> list[float]:
    """Mean with ``k`` neighbours on either side, never below half the own value."""
    return [max(0.5 * v, sum(x[max(0, i - k) : i + k + 1]) / len(x[max(0, i - k) : i + k + 1])) for i, v in enumerate(x)]


def main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """``(page_id, url, text)`` for every row."""
    ship_package(pages.sparkSession)

    def run(batches):
        import pyarrow as pa

        for whole in batches:
            for batch in blocks(whole, 4 << 20, 2):
                texts = [extract(h) for h in batch.column(2).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1).cast(pa.string()), pa.array(texts, pa.string())], names=["page_id", "url", "text"])

    return pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html")).mapInArrow(worker(run), "page_id long, url string, text string")
