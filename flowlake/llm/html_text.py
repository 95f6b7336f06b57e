"""Main text of web pages by tag-path ratios (operator 7).

A page is read once as tags and text. Text length and punctuation are summed per tag path from the root, both ratios
(per text node) are smoothed over the paths in page order and fused by their product. The nodes of all paths over the
threshold are content, with the inline elements in them. Beside them stands all that the elements around the heaviest
path hold (every article, main or block named like one with text of it, else the widest block below the body): headings
and short lists. Class, id and role names that mark what is no content are evidence only: such a path stays around
the content from half the best path's ratio on, or from four times it for names of comments, advertisements and
controls; elsewhere from four times it, but never where an article is marked. What is no content by its element (nav, aside, form ...) or hidden stays out.

Null pages, pages without markup and pages cut off anywhere are read like browsers do: a null gives an empty text,
open elements end with the page. Extra columns are left out; repeated rows give repeated results.
"""

from __future__ import annotations

import html as entities
import math
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

# Element names by role.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title iframe noembed noframes xmp svg math".split())
NOT_TEXT = frozenset("head nav header footer aside form select button dialog menu object canvas audio video".split()) | RAW
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark q ruby rb rt rp s samp small span strike strong sub sup time tt u var wbr".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split())
SAME_CLOSES = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table", "tbody", "thead", "tfoot"), "td": ("tr", "table"), "th": ("tr", "table"), "option": ("select",)}
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Parts of class, id and role names that mark what is no content.
NO_CONTENT_NAME = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|adsense|banner|promo\w*|sponsor\w*|menu|nav|navbar|navigation|breadcrumbs?|sidebar|side|header|masthead|footer|cookies?|consent|gdpr|notice|notification|alert|popup|modal|overlay|comments?|commentlist|replies|reply|respond|disqus|share|sharing|social|related|recommended|newsletter|subscribe|signup|login|search|widget|toolbar|pagination|pager|complementary|contentinfo|dialog)(?:$|[\s_-])",
    re.I,
)
PUNCTUATION = re.compile(r"[.,;:!?…。、，！？]")
#: Those of them that need the higher ratio.
_STRONG = re.compile(r"(?:^|[\s_-])(?:ads?|advert\w*|adsense|sponsor\w*|menu|nav|navbar|navigation|breadcrumbs?|footer|cookies?|consent|gdpr|popup|modal|comments?|commentlist|replies|reply|respond|disqus|share|sharing|newsletter|subscribe|signup|login|toolbar|pagination|pager|contentinfo)(?:$|[\s_-])", re.I)
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^'\">])*)(?:>|\Z)", re.S)
_NAME = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_HIDDEN = re.compile(r"(?:^|\s)hidden(?:[\s=/]|$)|aria-hidden\s*=\s*[\"']?true|display\s*:\s*none", re.I)
#: Widest spread, in paths, of the smoothing.
SPREAD = 1


class Element:
    __slots__ = ("name", "path", "dead", "doubt", "parent", "label", "depth")

    def __init__(self, name: str, parent: Element | None, label: str, dead: bool, doubt: int, paths: dict[tuple[int, str, str], int]):
        self.name, self.parent, self.label = name, parent, label
        # A path is a number for its parent's path with a step more, so that deep pages cost no longer names.
        self.path = paths.setdefault((parent.path if parent else -1, name, label), len(paths))
        self.depth = parent.depth + 1 if parent else 0
        self.dead = dead or (parent is not None and parent.dead)
        # 1 or 2 below a name that marks what is no content.
        self.doubt = max(doubt, parent.doubt) if parent else doubt


def read(page: str) -> list[tuple[Element, str, bool]]:
    """Text nodes in page order: element, decoded text, and whether a block ends before it."""
    paths: dict[tuple[int, str, str], int] = {}
    root = Element("", None, "", False, 0, paths)
    stack, out, at, broken = [root], [], 0, True
    n = len(page)

    def text(a: int, b: int) -> None:
        nonlocal broken
        if a < b:
            out.append((stack[-1], entities.unescape(page[a:b]), broken))
            broken = False

    while at < n:
        m = _TOKEN.search(page, at)
        if not m:
            text(at, n)
            break
        text(at, m.start())
        at = m.end()
        name = m[2]
        if name is None:
            if m[0].startswith("<![CDATA["):
                continue
            continue
        name = name.lower()
        if name not in INLINE:
            broken = True
        if m[1]:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].name == name:
                    del stack[k:]
                    break
                if stack[k].name in ("td", "th", "table") and name in INLINE:
                    break
            continue
        attributes = m[3]
        if name in CLOSES_P:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].name == "p":
                    del stack[k:]
                    break
                if stack[k].name not in INLINE:
                    break
        if name in HEADINGS and stack[-1].name in HEADINGS:
            stack.pop()
        if name in SAME_CLOSES:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].name == name or (name, stack[k].name) in (("dt", "dd"), ("dd", "dt"), ("td", "th"), ("th", "td")):
                    del stack[k:]
                    break
                if stack[k].name in SAME_CLOSES[name]:
                    break
        if name == "body":
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].name == "head":
                    del stack[k:]
                    break
        label = ""
        if attributes and not attributes.isspace():
            label = " ".join(next((x for x in g if x), "") for g in _NAME.findall(attributes))
        dead = name in NOT_TEXT or bool(attributes and _HIDDEN.search(attributes))
        doubt = 0
        if label and name not in ("html", "body", "article", "main") and NO_CONTENT_NAME.search(label):
            doubt = 2 if _STRONG.search(label) else 1
        if name in VOID or (attributes.endswith("/") and name in ("svg", "math")):
            continue
        if name in RAW:
            end = re.compile(rf"</{name}\s*(?:>|\Z)", re.I).search(page, at)
            at = end.end() if end else n
            broken = broken or name not in INLINE
            continue
        stack.append(Element(name, stack[-1], label, dead, doubt, paths))
    return out


def _sums(nodes: list[tuple[Element, str, bool]], doubtful: bool) -> tuple[dict[int, float], dict[int, float]]:
    """Text length of each path, and its ratios fused without smoothing."""
    length: dict[int, float] = {}
    marks: dict[int, float] = {}
    count: dict[int, int] = {}
    for e, t, _ in nodes:
        if not e.dead and bool(e.doubt) == doubtful and (s := len(t.strip())):
            length[e.path] = length.get(e.path, 0) + s
            marks[e.path] = marks.get(e.path, 0) + len(PUNCTUATION.findall(t))
            count[e.path] = count.get(e.path, 0) + 1
    return {p: length[p] / count[p] for p in length}, {p: marks[p] / count[p] for p in length}


def weigh(nodes: list[tuple[Element, str, bool]]) -> tuple[dict[int, float], set[int]]:
    """Weights (fused, smoothed ratios times length) of all paths without doubt, and those paths over the threshold (the ratios' spread)."""
    sizes, points = _sums(nodes, False)
    paths = list(sizes)
    if not paths:
        return {}, set()
    total: dict[int, int] = {}
    for e, t, _ in nodes:
        if e.path in sizes:
            total[e.path] = total.get(e.path, 0) + len(t.strip())
    kernel = {k: math.exp(-k * k / 2) for k in range(-SPREAD, SPREAD + 1)}

    def smooth(values: list[float]) -> list[float]:
        out = []
        for i in range(len(values)):
            got = [(w, values[i + k]) for k, w in kernel.items() if 0 <= i + k < len(values)]
            out.append(sum(w * v for w, v in got) / sum(w for w, _ in got))
        return out

    fused = [t * (1 + m) for t, m in zip(smooth(list(sizes.values())), smooth(list(points.values())), strict=True)]
    mean = sum(fused) / len(fused)
    spread = math.sqrt(sum((f - mean) ** 2 for f in fused) / len(fused))
    least = min(spread, max(fused))
    return {p: f * total[p] for p, f in zip(paths, fused, strict=True)}, {p for p, f in zip(paths, fused, strict=True) if f >= least}


def holders(nodes: list[tuple[Element, str, bool]], best: int) -> tuple[list[Element], bool]:
    """The elements around the text of the best path, and whether their names mark them."""
    inside: dict[int, tuple[float, Element]] = {}
    total = 0
    for e, t, _ in nodes:
        if e.path == best and t.strip():
            total += len(t.strip())
            up = e
            while up.parent is not None and up.name not in ("html", "body"):
                up = up.parent
                got = inside.get(id(up), (0.0, up))
                inside[id(up)] = (got[0] + len(t.strip()), up)
    around = [e for _, e in sorted(inside.values(), key=lambda x: -x[0])]
    if not around:
        return [next(e for e, t, _ in nodes if e.path == best and t.strip())], False
    for wanted in ("article", "main"):
        if some := [e for e in around if e.name == wanted]:
            return some, True
    if some := [e for e in around if re.search(r"(?:^|[\s_-])(?:article|content|post|entry|story|main)(?:$|[\s_-])", e.label, re.I)]:
        return some, True
    wide = [e for e in around if e.name not in ("", "html", "body") and inside[id(e)][0] > 0.5 * total]
    if wide:  # the widest block: the one whose parent is the body
        return [min(wide, key=lambda e: e.depth)], False
    return [next((e for e in around if e.name == "body"), around[0])], False


def main_text(page: str | None) -> str:
    nodes = read(page or "")
    weights, content = weigh(nodes)
    around, marked, good = [], False, 0.0
    if weights:
        around, marked = holders(nodes, max(weights, key=weights.get))
        sizes, points = _sums(nodes, False)
        good = max(sizes[p] * (1 + points[p]) for p in sizes)
    sizes, points = _sums(nodes, True)
    doubtful = {p: sizes[p] * (1 + points[p]) for p in sizes}
    held = {id(e) for e in around}
    blocks, now = [], []
    member: dict[int, bool] = {}
    within: dict[int, bool] = {}

    def held_by(e: Element) -> bool:
        """Whether e or an element around it is held; what is found out holds for all on the way."""
        way, up = [], e
        while up is not None and id(up) not in within and id(up) not in held:
            way.append(id(up))
            up = up.parent
        found = up is not None and (id(up) in held or within[id(up)])
        within.update(dict.fromkeys(way, found))
        return found

    def judge(e: Element) -> bool:
        if e.dead:
            return False
        link, block, inner = False, e, held_by(e)
        while block.name in INLINE and block.parent is not None:
            link = link or block.name == "a"
            block = block.parent
        if e.doubt:
            # Inline elements go with their block.
            ratio = max(doubtful.get(block.path, 0.0), 0.0 if link else doubtful.get(e.path, 0.0))
            if not inner and marked:
                return False
            return ratio > 0 and ratio >= good * (0.5 if inner and e.doubt == 1 else 4)
        return inner or block.path in content or (not link and e.path in content)

    for e, t, starts in nodes:
        if starts and now:
            blocks.append("".join(now))
            now = []
        if id(e) not in member:
            member[id(e)] = judge(e)
        if member[id(e)]:
            now.append(t)
    blocks.append("".join(now))
    return " ".join(s for b in blocks if (s := " ".join(b.split())))


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, 500):
            b = batch.slice(at, 500)
            texts = [main_text(h) for h in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=["page_id", "url", "text", "n_chars"])


def extract(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) of every row of pages (page_id, url, html)."""
    return pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.col("html").cast("string")).mapInArrow(_extract, "page_id long, url string, text string, n_chars long")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
