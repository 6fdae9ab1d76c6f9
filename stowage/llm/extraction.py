"""Main text of web pages by minimum-cut labelling.

A page becomes blocks; a linear classifier's costs are the terminal capacities,
neighbouring and DOM-close blocks are joined by smoothness edges, and the
minimum cut separates content from boilerplate. Costs are bounded log-odds, so
that a block's neighbours can outvote what it tells by itself. Null or empty pages
give an empty text; null ids and URLs pass through; repeated rows give repeated
rows; an empty table gives none; other columns are left out.
"""

from __future__ import annotations

import html as html_lib
import math
import re
from collections import deque
from collections.abc import Iterator
from functools import lru_cache

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)"
    r"|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)",
    re.S,
)
#: Element classes of HTML.
RAW = frozenset("script style noscript template textarea iframe object svg math canvas audio video select option button title".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements that hold one block rather than several.
LEAF = frozenset("p li h1 h2 h3 h4 h5 h6 dt dd td th".split())
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
#: The classifier's weights, as log-odds of content; a block's context is what its ancestors tell, within bounds.
CONTAINER = {"article": 1.5, "main": 1.0, "nav": -4.0, "footer": -4.0, "aside": -4.0, "form": -4.0, "menu": -4.0, "dialog": -4.0, "fieldset": -4.0, "head": -8.0, "header": -2.5}
ROLE = {"navigation": -4.0, "banner": -2.5, "contentinfo": -4.0, "complementary": -4.0, "search": -4.0, "dialog": -4.0, "alert": -4.0, "main": 1.0, "article": 1.5}
#: Words of class names and ids. A name of furniture words (and plain structure words) tells much, one among other words little.
FURNITURE = frozenset(
    "ad ads advert adverts advertisement advertising banner sponsor sponsored promo promos promotion cookie cookies consent gdpr notice notices alert alerts popup modal overlay nav navbar navigation menu menus breadcrumb breadcrumbs sidebar side widget widgets footer foot masthead topbar toolbar social share sharing shares related recommended recommendations comment comments commentlist replies reply respond disqus discussion subscribe newsletter signup login search pagination pager tags copyright legal skip skiplink hidden".split()
)
STRUCTURE = frozenset("area bar block box button buttons col column container content group holder inner item items link links list outer page panel posts row section site slot top bottom left right unit wrap wrapper zone global main".split())
ARTICLE = frozenset("article articles content main post entry story body text".split())
ALL_FURNITURE, SOME_FURNITURE, SOME_ARTICLE, HIDDEN, INNER_HEADER = -4.0, -1.0, 1.0, -8.0, -0.3
MOST_CONTEXT, LEAST_CONTEXT = 2.5, -6.0
LENGTH, MOST_LENGTH, SENTENCE, NO_SENTENCE, HEADING, PARAGRAPH, LINK, BIAS = 0.5, 1.8, 0.6, -0.4, 0.6, 0.5, -3.0, -0.2
#: Smoothness: of neighbours in page order, and of neighbours below a shared ancestor, halved with each level up.
ADJACENT, SHARED, LEVELS = 0.3, 0.8, 3
_ATTR = re.compile(r"([a-zA-Z-]+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))")
_HIDDEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden", re.I)
_HIDDEN_WORD = re.compile(r"(?:^|\s)hidden(?:$|[\s=])")
_PARTS = re.compile(r"[a-z]+|[A-Z]+(?![a-z])|[A-Z][a-z]*")
_ENDS = re.compile(r"[.!?…。！？؟।:;][\"'”’»)\]]*$")


@lru_cache(maxsize=4096)
def _named(names: str) -> float:
    """What class names and ids tell: the strongest of them counts."""
    told = [0.0]
    for name in names.split():
        parts = {p.lower() for p in _PARTS.findall(name)}
        if parts & FURNITURE:
            told.append(ALL_FURNITURE if parts <= FURNITURE | STRUCTURE else SOME_FURNITURE)
        elif parts & ARTICLE:
            told.append(SOME_ARTICLE)
    return min(told) or max(told)


def _weight(tag: str, attrs: str, inside: bool) -> float:
    """What an element tells of all blocks inside it; ``inside`` an article or main element a header is part of the text."""
    w = INNER_HEADER if tag == "header" and inside else CONTAINER.get(tag, 0.0)
    if attrs:
        found = {k.lower(): a or b or c for k, a, b, c in _ATTR.findall(attrs)}
        if tag not in ("body", "html"):
            w += _named(f"{found.get('class', '')} {found.get('id', '')}")
        w += ROLE.get(found.get("role", "").lower(), 0.0)
        if _HIDDEN.search(found.get("style", "")) or found.get("aria-hidden") == "true" or _HIDDEN_WORD.search(attrs):
            w += HIDDEN
    return w


def blocks(page: str) -> list[dict]:
    """Text blocks in page order: text, link share, context weight, tag, and the numbers of the containers above, innermost first."""
    out: list[dict] = []
    stack: list[tuple[str, float, int]] = [("", 0.0, 0)]  # tag, weight with ancestors, element number
    parts: list[str] = []
    linked, in_link, number = 0, 0, 0

    def text(raw: str) -> None:
        nonlocal linked
        if raw:
            parts.append(raw)
            if in_link:
                linked += len(raw.strip())

    def flush() -> None:
        nonlocal linked
        if parts:
            whole = " ".join(html_lib.unescape("".join(parts)).split())
            if whole:
                tag = next((t for t, _, _ in reversed(stack) if t in BLOCK), "")
                above = [n for t, _, n in reversed(stack) if t in BLOCK and t not in LEAF and t not in ("html", "body")]
                out.append({"text": whole, "link": min(1.0, linked / len(whole)), "context": min(MOST_CONTEXT, max(LEAST_CONTEXT, stack[-1][1])), "tag": tag, "above": above[:LEVELS]})
            parts.clear()
        linked = 0

    pos, size = 0, len(page)
    while pos < size:
        m = _TOKEN.search(page, pos)
        if m is None:
            rest = page[pos:]
            cut = rest.rfind("<")
            text(rest if cut < 0 or not re.match(r"<[/!?a-zA-Z]", rest[cut:]) else rest[:cut])
            break
        text(page[pos : m.start()])
        pos = m.end()
        tag = (m.group(2) or "").lower()
        if not tag:
            continue
        if m.group(1):  # an end tag closes up to its element, if that is open
            if tag == "a" and in_link:
                in_link -= 1
            if tag in BLOCK:
                flush()
            for i in range(len(stack) - 1, 0, -1):
                if stack[i][0] == tag:
                    del stack[i:]
                    break
                if tag not in BLOCK and stack[i][0] in BLOCK:
                    break
            continue
        if tag in RAW:
            end = re.compile(rf"</{tag}\s*>", re.I).search(page, pos)
            if tag in ("script", "style", "textarea", "title", "iframe", "noscript") or end:
                pos = end.end() if end else (size if tag in ("script", "style", "textarea", "title") else pos)
            parts.append(" ")
            continue
        if tag in VOID:
            if tag == "hr":
                flush()
            elif tag == "br":
                parts.append(" ")
            continue
        if tag in BLOCK:
            flush()
            if tag in ("p", "li", "td", "tr", "dd", "dt"):  # an open one ends here, unless a list or table is in between
                for i in range(len(stack) - 1, 0, -1):
                    if stack[i][0] == tag:
                        del stack[i:]
                        break
                    if stack[i][0] in BLOCK and stack[i][0] not in ("p", "li", "td", "dd", "dt"):
                        break
        if tag == "a":
            in_link = 1
        if not m.group(3).endswith("/"):
            number += 1
            inside = any(t in ("article", "main") for t, _, _ in stack)
            stack.append((tag, stack[-1][1] + _weight(tag, m.group(3), inside), number))
    flush()
    return out


def unary(block: dict) -> float:
    """Log-odds that a block is content: the cost of calling it boilerplate less that of calling it content."""
    text = block["text"]
    w = BIAS + min(MOST_LENGTH, LENGTH * math.log1p(len(text) / 20)) + LINK * block["link"] + block["context"]
    w += PARAGRAPH * (block["tag"] in ("p", "blockquote", "pre"))
    return w + (HEADING if block["tag"] in ("h1", "h2", "h3") else SENTENCE if _ENDS.search(text) else NO_SENTENCE)


def edges(found: list[dict]) -> list[tuple[int, int, float]]:
    """Neighbours in page order; and, below each of the nearest containers, the last block before, less with each level up and with the blocks between."""
    out, last = [], {}
    for i, b in enumerate(found):
        if i:
            out.append((i - 1, i, ADJACENT))
        for level, element in enumerate(b["above"]):
            j = last.get(element)
            if j is not None:
                out.append((j, i, SHARED / (1 << level) / (i - j)))
            last[element] = i
    return out


def min_cut(costs: list[float], links: list[tuple[int, int, float]]) -> list[bool]:
    """Labels of least total cost: true where a node stays on the source's (content's) side.

    Nodes whose own cost outweighs all their open edges are settled first, which
    never changes the optimum; what remains goes through augmenting paths.
    """
    n = len(costs)
    costs = list(costs)
    near: list[dict[int, float]] = [{} for _ in range(n)]
    for a, b, w in links:
        near[a][b] = near[a].get(b, 0.0) + w
        near[b][a] = near[b].get(a, 0.0) + w
    label: list[bool | None] = [None] * n
    todo = deque(range(n))
    while todo:
        i = todo.popleft()
        if label[i] is None and abs(costs[i]) >= sum(near[i].values()):
            label[i] = costs[i] > 0
            for j, w in near[i].items():
                costs[j] += w if label[i] else -w
                near[j].pop(i, None)
                todo.append(j)
            near[i] = {}
    rest = [i for i in range(n) if label[i] is None]
    if rest:
        side = _flow(rest, costs, near)
        for i in rest:
            label[i] = i in side
    return [bool(x) for x in label]


def _flow(nodes: list[int], costs: list[float], near: list[dict[int, float]]) -> set[int]:
    """Shortest augmenting paths from the source (-1) to the sink (-2); the source's side of the cut."""
    left: dict[int, dict[int, float]] = {i: dict(near[i]) for i in nodes} | {-1: {}, -2: {}}
    for i in nodes:
        if costs[i] > 0:
            left[-1][i], left[i][-1] = costs[i], 0.0
        else:
            left[i][-2], left[-2][i] = -costs[i], 0.0
    while True:
        came, todo = {-1: -1}, deque([-1])
        while todo and -2 not in came:
            a = todo.popleft()
            for b, c in left[a].items():
                if c > 1e-12 and b not in came:
                    came[b] = a
                    todo.append(b)
        if -2 not in came:
            return set(came) - {-1}
        path, b = [], -2
        while b != -1:
            path.append((came[b], b))
            b = came[b]
        pushed = min(left[a][b] for a, b in path)
        for a, b in path:
            left[a][b] -= pushed
            left[b][a] = left[b].get(a, 0.0) + pushed


def main_text(page: str | None) -> str:
    if not page:
        return ""
    found = blocks(page)
    keep = min_cut([unary(b) for b in found], edges(found)) if found else []
    return "\n".join(b["text"] for b, k in zip(found, keep) if k)


def extracted(html: Column | str) -> Column:
    """The main text of a column of pages."""

    @F.pandas_udf("string")
    def texts(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for pages in parts:
            yield pd.Series([main_text(h) for h in pages], dtype=object)

    return texts(html)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars of every row of ``pages`` (page_id, url, html and any others)."""
    return pages.select("page_id", "url", extracted(F.col("html")).alias("text")).withColumn("n_chars", F.length("text").cast("long"))
