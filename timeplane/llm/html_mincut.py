"""Main text of web pages by minimum-cut labelling of their blocks.

A page is read into blocks: runs of text between block-level tags, each with its place in the tree. Every block gets a
score for "content" against "boilerplate"; a positive score is the capacity of the edge from the source, a negative one
that of the edge to the sink. Neighbours in page order are tied by edges whose capacity falls with their distance in the
tree, and blocks under one parent by more. The side of the source after a maximum flow is the text: a short line among
paragraphs follows them, whatever its own score.

A score is the sum of two parts. The first is a prior for the region that tags or class words name (``REGION_SCORES``),
nothing where none is named. The second, from -``REACH`` to ``REACH``, comes from a naive Bayes classifier over what a
block looks like: size, share of links, punctuation, digits, tag, depth, place on the page, number of like siblings, its
neighbours, and words of class and id attributes. It is learned from a sample of ``train_pages`` pages, picked by a hash
of the id, in which blocks under the elements for articles, menus, footers, forms and asides serve as labelled rows; these
elements are no features.

Defined results: a null or empty page, and a page without content blocks, give an empty text; pages may be of any
length and need not be well formed; where a skipped element has no end tag only its start tag is dropped, but a script,
style or textarea without one reaches to the end of the page; repeated rows are read each on its own; a block that could be on either side
of a smallest cut is boilerplate; other columns are not looked at; an empty table gives no rows.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter, deque
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from timeplane.llm.workers import lean, small_batches

# Attributes may hold ">" inside quotes; where a quote is never closed, a tag ends at the first ">".
TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|textarea)(?=[\s/>])[^>]*>.*?(?:</\1(?=[\s/>])[^>]*>|\Z)"
    r"""|<(/?)([a-zA-Z][^\s>/]*)(?=[\s>/])(?:((?:"[^"]*"|'[^']*'|[^'">]++)*+)>|([^>]*)>)|<[!?][^>]*>""",
    re.S | re.I,
)
MARKS = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.I)

# Names of HTML elements and of usual page regions.
VOID = {"br", "img", "hr", "input", "meta", "link", "area", "base", "col", "embed", "source", "track", "wbr", "param"}
INLINE = {"a", "abbr", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "img", "ins", "kbd", "label", "mark", "meter", "q", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr"}
SKIPPED = {"noscript", "template", "svg", "iframe", "object", "select", "title"}
REGIONS = {"article": "article", "main": "article", "nav": "menu", "menu": "menu", "footer": "footer", "header": "header", "aside": "aside", "form": "form", "button": "form", "fieldset": "form", "dialog": "notice"}
WORDS = [
    ("comments", re.compile(r"comment|disqus|repl(y|ies)|discussion", re.I)),
    ("ad", re.compile(r"(^|[\s_-])(ads?|adverts?|advertisement|banner|sponsor(ed)?|promo)([\s_-]|$)", re.I)),
    ("menu", re.compile(r"(^|[\s_-])(nav|navigation|navbar|menu|breadcrumbs?|toc)([\s_-]|$)", re.I)),
    ("notice", re.compile(r"cookie|consent|gdpr|notice|popup|modal|newsletter|subscribe|alert", re.I)),
    ("aside", re.compile(r"(^|[\s_-])(sidebar|aside|related|widget|share|social|recommended|complementary)([\s_-]|$)", re.I)),
    ("footer", re.compile(r"(^|[\s_-])(footer|copyright|contentinfo)([\s_-]|$)", re.I)),
    ("header", re.compile(r"(^|[\s_-])(header|masthead|topbar)([\s_-]|$)", re.I)),
    ("form", re.compile(r"(^|[\s_-])(form|search|login|signup)([\s_-]|$)", re.I)),
    ("article", re.compile(r"(^|[\s_-])(article|post|entry|content|story|main|articlebody)([\s_-]|$)", re.I)),
]
REGION_SCORES = {"article": 5.0, "none": 0.0, "menu": -6.0, "footer": -6.0, "header": -6.0, "aside": -6.0, "form": -6.0, "notice": -6.0, "ad": -6.0, "comments": -6.0}
TIE = 1.5
REACH = 4.0


@dataclass
class Block:
    text: str
    region: str
    tag: str
    links: int
    path: tuple[int, ...]
    marks: tuple[str, ...]
    #: What an element says about the block: True in an article, False in a menu, footer and the like, else None.
    label: bool | None

    def look(self) -> list[str]:
        n, words = len(self.text), self.text.count(" ") + 1
        stops = sum(self.text.count(c) for c in ".!?;:,")
        digits = sum(c.isdigit() for c in self.text)
        return [
            f"tag:{self.tag}", f"links:{self.linked()}", f"size:{min(n.bit_length(), 12)}", f"stops:{min(8 * stops // words, 8)}",
            f"digits:{min(8 * digits // n, 4)}", f"depth:{min(len(self.path), 12)}", *(f"mark:{m}" for m in self.marks),
        ]

    def linked(self) -> int:
        return 4 * self.links // max(len(self.text), 1)


def features(found: list[Block]) -> list[list[str]]:
    """For each block of a page."""
    alike: Counter = Counter((b.path[:-1], b.tag) for b in found)
    around = [None, *found, None]
    out = []
    for i, b in enumerate(found):
        beside = [f"{side}:{x.linked()},{min(len(x.text).bit_length() // 2, 5)}" if x else f"{side}:none" for side, x in (("before", around[i]), ("after", around[i + 2]))]
        out.append([*b.look(), *beside, f"alike:{min(alike[b.path[:-1], b.tag].bit_length(), 5)}", f"place:{4 * i // len(found)}"])
    return out


@dataclass(frozen=True)
class Region:
    name: str = "none"
    by_tag: bool = False


def _region(tag: str, attributes: str, above: Region) -> tuple[Region, tuple[str, ...]]:
    """The region inside an element, and the words of its class, id and role."""
    marks = tuple(w.lower() for a, b, c in MARKS.findall(attributes) for w in (a or b or c).split()) if attributes else ()
    own = REGIONS.get(tag)
    if own == "header" and above.name == "article":
        return above, marks  # the heading of the article
    if own is None and marks:
        text = " ".join(marks)
        named = next((name for name, words in WORDS if words.search(text)), None)
        return (Region(named) if named and above.name in ("none", "article") else above), marks
    if own is None or above.name == "comments" or above.by_tag and above.name != "article":
        return above, marks
    if above.name not in ("none", "article") and own != "article":
        return above, marks
    return Region(own, True), marks  # an element for articles overrules what class words around it seem to say


def _inside(m: re.Match) -> str:
    """What stands in a tag behind its name."""
    return m[4] if m[4] is not None else m[5] or ""


def _skipped_ends(tokens: list[re.Match]) -> dict[int, int]:
    """Tokens that open an element without content, by the token that closes it; those never closed are left out."""
    ends: dict[int, int] = {}
    opened: dict[str, list[int]] = {}
    for k, m in enumerate(tokens):
        tag = m[3].lower() if m[3] else ""
        if tag in SKIPPED:
            if not m[2]:
                if tag != "svg" or not _inside(m).endswith("/"):
                    opened.setdefault(tag, []).append(k)
            elif opened.get(tag):
                ends[opened[tag].pop()] = k
    return ends


def blocks(page: str | None) -> list[Block]:
    out: list[Block] = []
    stack: list[tuple[str, Region, int, tuple[str, ...], bool]] = [("html", Region(), 0, (), False)]
    parts: list[str] = []
    linked = 0
    serial = 0
    page = page or ""

    def flush() -> None:
        nonlocal linked
        if parts:
            text = " ".join(html.unescape("".join(parts)).split())
            parts.clear()
            if text:
                block = next((x for x in reversed(stack) if x[0] not in INLINE), stack[0])
                marks = tuple(dict.fromkeys(m for x in stack for m in x[3]))
                region = stack[-1][1]
                label = region.name == "article" if region.by_tag else None
                out.append(Block(text, region.name, block[0], min(linked, len(text)), tuple(x[2] for x in stack if x[0] not in INLINE), marks, label))
        linked = 0

    at = 0
    tokens = list(TOKEN.finditer(page))
    ends = _skipped_ends(tokens)
    last = -1
    for k, m in enumerate(tokens):
        if k <= last:
            continue
        if m.start() > at:
            said = page[at : m.start()]
            parts.append(said)
            if stack[-1][4]:
                linked += len(said.strip())
        at = m.end()
        tag = m[3]
        if not tag:
            continue
        tag = tag.lower()
        if tag in SKIPPED:
            last = ends.get(k, k)
            at = tokens[last].end()
            continue
        if tag == "head":
            # All that may stand in a head is void or skipped: other text and elements end it, with its end tag or without.
            flush()
            continue
        if tag in VOID:
            if tag == "br":
                parts.append(" ")
            elif tag == "hr":
                flush()
            continue
        inline = tag in INLINE
        if m[2]:
            depth = next((d for d in range(len(stack) - 1, 0, -1) if stack[d][0] == tag), 0)
            if depth:
                if not inline:
                    flush()
                del stack[depth:]
            continue
        if not inline:
            flush()
            if tag in ("p", "li", "dt", "dd", "tr", "td", "th", "option") or stack[-1][0] in INLINE:
                closes = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr",), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}.get(tag, ("p",))
                for depth in range(len(stack) - 1, 0, -1):
                    if stack[depth][0] in closes:
                        del stack[depth:]
                        break
                    if stack[depth][0] not in INLINE and stack[depth][0] != "p":
                        break
        if _inside(m).endswith("/"):
            continue
        region, marks = _region(tag, _inside(m), stack[-1][1])
        serial += 1
        stack.append((tag, region, serial, marks, stack[-1][4] or tag == "a"))
    rest = page[at:]
    if rest and not re.fullmatch(r"<[a-zA-Z/!][^>]*", rest):
        parts.append(rest)
    flush()
    return out


def max_flow_source_side(n: int, source: list[float], sink: list[float], ties: list[tuple[int, int, float]]) -> list[bool]:
    """Which of n nodes stay with the source in the smallest minimum cut (shortest augmenting paths, level by level)."""
    s, t = n, n + 1
    head: list[list[int]] = [[] for _ in range(n + 2)]
    to: list[int] = []
    room: list[float] = []

    def edge(u: int, v: int, a: float, b: float) -> None:
        head[u].append(len(to))
        to.append(v), room.append(a)
        head[v].append(len(to))
        to.append(u), room.append(b)

    for i in range(n):
        if source[i] > 0:
            edge(s, i, source[i], 0.0)
        if sink[i] > 0:
            edge(i, t, sink[i], 0.0)
    for u, v, c in ties:
        edge(u, v, c, c)
    least = 1e-9
    while True:
        level = [-1] * (n + 2)
        level[s] = 0
        queue = deque([s])
        while queue:
            u = queue.popleft()
            for e in head[u]:
                if room[e] > least and level[to[e]] < 0:
                    level[to[e]] = level[u] + 1
                    queue.append(to[e])
        if level[t] < 0:
            return [level[i] >= 0 for i in range(n)]
        next_edge = [0] * (n + 2)
        path: list[int] = []
        u = s
        while True:
            if u == t:
                flow = min(room[e] for e in path)
                for e in path:
                    room[e] -= flow
                    room[e ^ 1] += flow
                cut = next(k for k, e in enumerate(path) if room[e] <= least)
                u = to[path[cut] ^ 1]
                del path[cut:]
                continue
            while next_edge[u] < len(head[u]):
                e = head[u][next_edge[u]]
                if room[e] > least and level[to[e]] == level[u] + 1:
                    break
                next_edge[u] += 1
            if next_edge[u] < len(head[u]):
                e = head[u][next_edge[u]]
                path.append(e)
                u = to[e]
            elif u == s:
                break
            else:
                e = path.pop()
                u = to[e ^ 1]
                next_edge[u] += 1


def _distance(a: tuple[int, ...], b: tuple[int, ...]) -> int:
    common = 0
    for x, y in zip(a, b, strict=False):
        if x != y:
            break
        common += 1
    return len(a) + len(b) - 2 * common


def block_scores(found: list[Block], odds: dict[str, float], prior: float) -> list[float]:
    learned = [prior + sum(odds.get(f, 0.0) for f in fs) for fs in features(found)]
    return [REGION_SCORES[b.region] + max(-REACH, min(REACH, x)) for b, x in zip(found, learned, strict=True)]


def block_ties(found: list[Block]) -> list[tuple[int, int, float]]:
    """Neighbours in page order, by their distance in the tree, and each block with the last one before it under the same
    parent; blocks that are both are tied twice."""
    ties = [(i, i + 1, TIE / max(1, _distance(found[i].path, found[i + 1].path) - 1)) for i in range(len(found) - 1)]
    last: dict[tuple[int, ...], int] = {}
    for i, b in enumerate(found):
        if b.path[:-1] in last:
            ties.append((last[b.path[:-1]], i, TIE / 2))
        last[b.path[:-1]] = i
    return ties


def labelled_blocks(page: str | None, odds: dict[str, float], prior: float) -> list[tuple[Block, float, bool]]:
    """The blocks of a page, their scores, and the side the cut puts them on."""
    found = blocks(page)
    scores = block_scores(found, odds, prior)
    kept = max_flow_source_side(len(found), [max(x, 0.0) for x in scores], [max(-x, 0.0) for x in scores], block_ties(found)) if found else []
    return list(zip(found, scores, kept, strict=True))


def content_text(page: str | None, odds: dict[str, float], prior: float) -> str:
    return " ".join(b.text for b, _, kept in labelled_blocks(page, odds, prior) if kept)


def _count_features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        seen: Counter = Counter()
        for page in batch.column(0).to_pylist():
            found = blocks(page)
            for b, fs in zip(found, features(found), strict=True):
                if b.label is not None:
                    seen["", b.label] += 1
                    seen.update((f, b.label) for f in fs)
        if seen:
            rows = [(f, label, n) for (f, label), n in seen.items()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (pa.string(), pa.bool_(), pa.int64()), strict=True)], ["feature", "label", "n"])


def learn(pages: DataFrame, train_pages: int = 2000) -> tuple[dict[str, float], float]:
    """Log odds by feature and the prior. ``train_pages`` bounds the sample, and with it the features that the driver gets."""
    total = pages.count()
    cells = 1 << 20
    share = min(cells, max(1, -(-train_pages * cells // max(total, 1))))
    sample = pages.filter(F.pmod(F.xxhash64("page_id"), F.lit(cells)) < share).select("html")
    counts = sample.mapInArrow(_count_features, "feature string, label boolean, n long").groupBy("feature").agg(F.sum(F.when(F.col("label"), F.col("n")).otherwise(0)).alias("yes"), F.sum(F.when(F.col("label"), 0).otherwise(F.col("n"))).alias("no"))
    rows = counts.collect()
    all_yes, all_no = next(((r["yes"], r["no"]) for r in rows if r["feature"] == ""), (0, 0))
    odds = {r["feature"]: math.log((r["yes"] + 1) / (all_yes + 2)) - math.log((r["no"] + 1) / (all_no + 2)) for r in rows if r["feature"]}
    return odds, math.log((all_yes + 1) / (all_no + 1))


def _extract(odds: dict[str, float], prior: float):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [content_text(page, odds, prior) for page in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return run


def extract(pages: DataFrame, id_col: str = "page_id", **bounds) -> DataFrame:
    """page_id, url, text, n_chars for every page."""
    small_batches(pages.sparkSession)
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), "url", "html")
    odds, prior = learn(rows, **bounds)
    return rows.mapInArrow(_extract(odds, prior), "page_id long, url string, text string, n_chars long")
