"""Main text of web pages by composite text density."""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.llm.shared import bound_batches

# How HTML elements behave, and names that mark what is not the article.
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 head header hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead title tr ul".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
NOT_ARTICLE = frozenset(
    "head title script style noscript template iframe nav aside footer form button select textarea option dialog menu svg canvas object audio video map".split()
)
NOT_ARTICLE_NAMES = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner sidebar aside menu nav navbar navigation topnav "
    "breadcrumb breadcrumbs header masthead footer comment comments commentlist respond reply replies discussion disqus cookie cookies consent "
    "gdpr notice popup modal overlay newsletter subscribe subscription signup login share sharing social related recommended widget search "
    "toolbar pagination pager alert skip".split()
)
# Of these names, those that also stand in the classes of what holds an article (a page with a sidebar, a story to be shared),
# and words beside a name that say what a page has or may do, not what the element is.
MILD_NAMES = frozenset(
    "ad ads advert adverts advertisement advertising promo promotion banner sidebar aside menu nav navbar navigation header masthead "
    "share sharing social related recommended widget search toolbar pagination pager skip sponsor sponsored".split()
)
STATES = frozenset("has no with without is not enabled disabled active open closed show hide hidden count ready loaded able free".split())
NOT_ARTICLE_ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog form alert menu menubar toolbar".split())
CONTAINERS = frozenset(("article", "main"))
ENDS_PARAGRAPH = BLOCKS - {"html", "body", "head", "title", "td", "th", "tr", "tbody", "thead", "tfoot", "caption"}
# An element of the key ends an open one of the value, up to the element that holds both.
ENDS = {
    "li": (("li",), ("ul", "ol", "menu")),
    "dt": (("dt", "dd"), ("dl",)),
    "dd": (("dt", "dd"), ("dl",)),
    "tr": (("tr", "td", "th"), ("table",)),
    "td": (("td", "th"), ("tr", "table")),
    "th": (("td", "th"), ("tr", "table")),
    "option": (("option",), ("select",)),
}

TOKEN = re.compile(r"""<(?:!--(?:[\s\S]*?--!?>|[\s\S]*\Z)|[!?][^>]*+>|(/?)([a-zA-Z][^\s/>]*+)((?:"[^"]*+"|'[^']*+'|[^'">])*+)>)""")
NAMES = re.compile(r"""(?:^|[\s"'/])(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
PARTS = re.compile(r"[a-z]+")
CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")


#: A mildly named element that holds at least this share of a page's text is not left out.
MOST = 0.6


def _marked(attributes: str) -> int:
    """2 if the class, id or role says that the element is not part of an article, 1 if it says so by a mild name among other words, 0 if not."""
    names, others = set(), False
    for name, *values in NAMES.findall(attributes):
        value = next(filter(None, values), "")
        if name.lower() == "role":
            if value.strip().lower() in NOT_ARTICLE_ROLES:
                return 2
            continue
        for token in value.split():
            parts = PARTS.findall(CAMEL.sub(" ", token).lower())
            if STATES.isdisjoint(parts):
                names |= NOT_ARTICLE_NAMES.intersection(parts)
            others |= not NOT_ARTICLE_NAMES.issuperset(parts)
    return (1 if others and names <= MILD_NAMES else 2) if names else 0


class Page:
    """Elements in page order; those of a subtree have consecutive numbers.

    ``events`` holds (element, text), and (element, None) where a block starts or ends.
    """

    def __init__(self, html: str):
        self.tag, self.parent, self.marked, self.last = ["#root"], [-1], [0], [0]
        self.events: list[tuple[int, str | None]] = []
        self._read(html)

    def _read(self, html: str) -> None:
        tag, parent, marked, last, events = self.tag, self.parent, self.marked, self.last, self.events
        stack = [0]
        standing: dict[str, int] = {}  # how many elements of a name are open

        def close(depth: int) -> None:
            for node in stack[depth:]:
                last[node] = len(tag) - 1
                standing[tag[node]] -= 1
            block = any(tag[n] in BLOCKS for n in stack[depth:])
            del stack[depth:]
            if block:
                events.append((stack[-1], None))

        def open_within(wanted, border) -> int | None:
            if not any(standing.get(w) for w in wanted):
                return None
            for depth in range(len(stack) - 1, 0, -1):
                if tag[stack[depth]] in wanted:
                    return depth
                if tag[stack[depth]] in border:
                    return None
            return None

        at, search = 0, TOKEN.search
        while True:
            m = search(html, at)
            text = html[at : m.start()] if m else html[at:]
            if text:
                events.append((stack[-1], unescape(text) if "&" in text else text))
            if not m:
                break
            at = m.end()
            if not m[2]:
                continue
            name = m[2].lower()
            if m[1]:
                depth = open_within((name,), ())
                if depth:
                    close(depth)
                continue
            if name in ENDS_PARAGRAPH and (depth := open_within(("p",), ("td", "th", "table", "button"))):
                close(depth)
            if name in ENDS and (depth := open_within(*ENDS[name])):
                inner = open_within(ENDS[name][0], ENDS[name][1])
                while inner:
                    depth, before = inner, len(stack)
                    close(depth)
                    inner = open_within(*ENDS[name]) if len(stack) < before else None
            node = len(tag)
            tag.append(name)
            parent.append(stack[-1])
            marked.append(_marked(m[3]) if m[3] else 0)
            last.append(node)
            if name in BLOCKS:
                events.append((node, None))
            elif name == "br":
                events.append((stack[-1], " "))
            if name in VOID:
                continue
            if m[3].endswith("/") and name in ("svg", "path", "g"):
                continue
            if name in RAW:
                end = re.compile(rf"</{name}[\s/>]", re.I).search(html, at)
                if name in ("title", "textarea") and end:
                    events.append((node, unescape(html[at : end.start()])))
                if not end:
                    break
                at = html.find(">", end.start()) + 1 or len(html)
                events.append((stack[-1], None) if name in BLOCKS else (stack[-1], ""))
                continue
            stack.append(node)
            standing[name] = standing.get(name, 0) + 1
        close(1)
        last[0] = len(tag) - 1

    def left_out(self) -> list[bool]:
        """For each element: true if it, or one around it, is not part of an article.

        Names leave an element out, but not one that holds an article's heading or container, nor, if the name is a mild one, one
        that holds most of the text that tags alone leave.
        """
        tag, parent, n = self.tag, self.parent, len(self.tag)
        by_tag = [False] * n
        for node in range(1, n):
            by_tag[node] = by_tag[parent[node]] or tag[node] in NOT_ARTICLE
        held = [0] * n
        for node, text in self.events:
            if text and not by_tag[node]:
                held[node] += len("".join(text.split()))
        holds = [False] * n
        for node in range(n - 1, 0, -1):
            held[parent[node]] += held[node]
            if (tag[node] in CONTAINERS and not self.marked[node]) or tag[node] == "h1" or holds[node]:
                holds[parent[node]] = True
        inside = [False] * n
        out = [False] * n
        for node in range(1, n):
            name, above = tag[node], parent[node]
            inside[node] = inside[above] or name in CONTAINERS
            wraps = holds[node] or (self.marked[node] == 1 and held[node] >= MOST * held[0])
            out[node] = (
                out[above]
                or name in NOT_ARTICLE
                or (name == "header" and not (inside[above] and holds[node]))
                or (self.marked[node] > 0 and name not in ("html", "body", "main") and not (wraps and name != "header"))
            )
        return out


def main_text(html: str | None) -> str:
    """The article of a page, its blocks joined by newlines; empty for null or a page without text.

    Every element gets a composite density: its characters per tag, raised or
    lowered by its share of link characters and link tags against those of the
    page. The element whose children's densities have the largest sum leads to
    the article; the smallest density on its path from the body is the
    threshold for other subtrees. Where an ``article`` or ``main`` element holds the
    leading element, that whole element is the article.
    """
    if not html:
        return ""
    page = Page(html)
    tag, parent, last = page.tag, page.parent, page.last
    n, out = len(tag), page.left_out()
    chars, tags, link_chars, link_tags = [0] * n, [1] * n, [0] * n, [0] * n
    is_link = [False] * n
    for node in range(1, n):
        is_link[node] = is_link[parent[node]] or tag[node] == "a"
    for node, text in page.events:
        if text and not out[node] and (size := len("".join(text.split()))):
            chars[node] += size
            link_chars[node] += size * is_link[node]
    for node in range(n - 1, 0, -1):
        if not out[node]:
            above = parent[node]
            chars[above] += chars[node]
            link_chars[above] += link_chars[node]
            tags[above] += tags[node]
            link_tags[above] += link_tags[node] + (tag[node] == "a")
    if not chars[0]:
        return ""
    page_share = link_chars[0] / chars[0]
    density, total = [0.0] * n, [0.0] * n
    # Inline elements are part of their block: only blocks lead, and only blocks count to the sum of the block around them.
    is_block = [tag[node] in BLOCKS or node == 0 for node in range(n)]
    around = [0] * n
    for node in range(1, n):
        around[node] = parent[node] if is_block[parent[node]] else around[parent[node]]
    for node in range(n - 1, -1, -1):
        if chars[node] and not out[node]:
            c, lc, t, lt = chars[node], max(link_chars[node], 1), tags[node], max(link_tags[node], 1)
            base = math.log(c / max(c - link_chars[node], 1) * link_chars[node] + page_share * c + math.e)
            density[node] = c / t * math.log(max(c / lc * t / lt, 1.0)) / max(math.log(base + 1e-9), 1.0)
            if node and is_block[node]:
                total[around[node]] += density[node]
    best = max((node for node in range(n) if chars[node] and not out[node] and is_block[node]), key=lambda node: (total[node], density[node], -node))
    holder, node = None, best
    while node >= 0:
        if tag[node] in CONTAINERS:
            holder = node
        node = parent[node]
    chosen = [False] * n
    if holder is not None:
        spans = [holder]
    else:
        body = next((x for x in range(n) if tag[x] == "body"), 0)
        threshold, node = density[best], best
        while node >= 0:
            threshold = min(threshold, density[node])
            if node == body:
                break
            node = parent[node]
        spans, node = [], 0
        while node < n:
            if node != 0 and tag[node] not in ("html", "body") and not out[node] and (density[node] >= threshold or node == best or (tag[node] == "h1" and chars[node])) and not node < best <= last[node]:
                spans.append(node)
                node = last[node] + 1
            else:
                node += 1
        if not spans or best in (0, body):
            spans = [best]
    for top in spans:
        for node in range(top, last[top] + 1):
            chosen[node] = not out[node]
    lines, part = [], []
    for node, text in page.events:
        if text is None:
            if part and (line := " ".join("".join(part).split())):
                lines.append(line)
            part = []
        elif chosen[node]:
            part.append(text)
    if part and (line := " ".join("".join(part).split())):
        lines.append(line)
    return "\n".join(lines)


def extract_main_text(pages: DataFrame) -> DataFrame:
    """``page_id, url, text, n_chars`` for every row of ``pages(page_id, url, html, ...)``.

    Each page is worked on alone, whole, in the partition that read it. Null
    and empty html give an empty text; repeated rows a row each; other columns
    are not read.
    """

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [main_text(x.as_py()).encode("utf-8", "replace").decode() for x in b.column(2)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string())], names=["page_id", "url", "text"])

    bound_batches(pages.sparkSession)
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return rows.mapInArrow(extract, "page_id long, url string, text string").withColumn("n_chars", F.length("text").cast("long"))


def op9_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_main_text(spark.read.parquet(f"{sf_dir}/pages.parquet"))
