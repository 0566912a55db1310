"""Main text of web pages by a minimum cut.

A page becomes a sequence of text blocks. A linear classifier over a block's wording (length, links, sentence ends, headings, lists) gives log odds; what its
elements are called adds a prior of like size. Their sum gives the two costs, the capacities to the terminals (content, boilerplate). Smoothness edges join
blocks that follow each other, the stronger the nearer they stand in the document tree, and blocks of one parent. The minimum cut is the cheapest labelling:
a short paragraph that would be refused alone is kept by its neighbours, and a sentence between menus goes with them.

The classifier is fitted for each table on a bounded sample of its pages: blocks inside article or main elements stand for content, those inside menus, footers, asides,
forms and adverts for boilerplate. It is drawn towards ``PRIOR`` weights, which also serve where a sample says nothing. Maximum flow by blocking flows decides; on
pages of very many blocks, those whose own cost outweighs all their edges are settled first (they lie on that side of every minimum cut).

Nulls: null or empty html gives the text '' and n_chars 0. Ids and urls may be null or repeat; rows stay rows. A page cut off inside a tag, comment or
script loses just that; a button, select, svg and the like without an end tag ends before the next block; very long pages are read whole. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import re
from collections import deque
from dataclasses import dataclass
from html import unescape

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import frugal, table

TAG = re.compile(r"""<(/?)([a-zA-Z][^\s/>]*)((?>[^>"']+|"[^"]*"|'[^']*')*)>|<!--.*?(?:-->|$)|<[!?/][^>]*>""", re.S)
LOOSE = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)([^>]*)>")
NAMES = re.compile(r"""(?:^|\s)(?:class|id|role|aria-label)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
HIDDEN = re.compile(r"""(?:^|\s)(?:hidden(?=\s|=|/|$)|aria-hidden\s*=\s*["']?true|style\s*=\s*["'][^"']*(?:display\s*:\s*none|visibility\s*:\s*hidden))""", re.I)

# fixed values: element classes
RAW = {"script", "style", "textarea", "iframe", "title", "xmp"}
DROPPED = {"noscript", "template", "svg", "object", "select", "button", "canvas", "audio", "video", "annotation", "annotation-xml", "mphantom"}
INLINE = set("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
INLINE |= set("math menclose merror mfrac mi mmultiscripts mn mo mover mpadded mprescripts mroot mrow ms mspace msqrt mstyle msub msubsup msup mtable mtext munder munderover semantics".split())
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
CLOSES_P = set("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
# a dropped element without an end tag ends before the next of these
AFTER = re.compile(rf"""</a(?=[\s/>])|</?(?:{"|".join(sorted(CLOSES_P | set("body html caption dd dt li tbody td tfoot th thead tr".split())))})(?=[\s/>])""", re.I)
BODY_NAMES = re.compile(r"(?:^|[\s_-])(?:article|post|story|entry|main|content)(?:[\s_-]*(?:body|text|content|main|article))?(?:$|[\s_-])", re.I)
STICKY_NAMES = re.compile(
    r"(?:^|[\s_-])(?:comments?|commentlist|replies|reply|respond|disqus|ads?|adsense|adslot|adbox|advert\w*|banner|sponsor\w*|promo\w*|sidebar|aside|widget|related|recommend\w*|cookies?|consent|gdpr|notice|alert|popup|modal|overlay|newsletter|subscribe|signup|share|sharing|social)(?:$|[\s_-])",
    re.I,
)
CHROME_NAMES = re.compile(r"(?:^|[\s_-])(?:nav\w*|menu\w*|breadcrumbs?|topbar|toolbar|masthead|header|footer|copyright|legal|pagination|pager|login|search|skip|tags|meta|banner|contentinfo|complementary)(?:$|[\s_-])", re.I)

#: Prior of an element's name, in nats; what stands inside adverts, comments and the like can't be lifted by wording and neighbours together.
STICKY, CHROME, ARTICLE, BODY = -16.0, -7.0, 1.0, 0.8
#: Smoothness between blocks that follow each other as siblings, and between blocks of one parent; share of the former where a container's edge lies between.
ADJACENT, SIBLING, ACROSS = 2.5, 2.0, 0.2
#: Weights of the features of ``wording`` (the first is the intercept) that the fit is drawn to, the strength of that pull, and the bound of a block's log odds.
PRIOR, RIDGE, MOST = np.array([-1.2, 5.0, 0.3, 1.0, 1.5, -4.0, -2.0, -3.0, -0.5, 0.5]), 20.0, 5.0
#: Bound of the pages that the classifier is fitted on, and of the blocks of one page.
SAMPLE_PAGES, BLOCKS_PER_PAGE = 300, 200
#: Pages of more blocks have blocks whose own cost outweighs their edges settled before the flow; the labels are the same, as both are the minimum cut.
WHOLE = 2000
END_OF_SENTENCE = re.compile(r"[.!?…:;。]['\")»”]?$")
LEGAL = re.compile(r"©|\ball rights reserved\b|\bcookies?\b.{0,60}\b(?:accept|agree|use)\b|\b(?:sign up|log ?in|subscribe|read more|click here)\b", re.I)


@dataclass
class Block:
    text: str
    names: float  # prior of the elements around it
    wording: tuple[float, ...]
    parent: int
    apart: int  # steps through the tree from the block before


def _mark(name: str, attrs: str, outer: float, sticky: bool) -> tuple[float, bool]:
    """Structural evidence that an element hands to what stands in it, and whether inner elements can't lift it."""
    if sticky:
        return outer, True
    names = " ".join(x for m in NAMES.finditer(attrs) for x in m.groups() if x) if "=" in attrs else ""
    if (names and STICKY_NAMES.search(names)) or name in ("aside", "dialog") or (attrs and HIDDEN.search(attrs)):
        return STICKY, True
    if name in ("article", "main"):
        return ARTICLE, False
    if name == "header":
        return (outer - 1.0, False) if outer >= ARTICLE else (CHROME, False)
    if name in ("nav", "footer", "menu", "form", "fieldset"):
        return CHROME, name in ("nav", "menu")
    if names:
        if CHROME_NAMES.search(names):
            return CHROME, False
        if BODY_NAMES.search(names) and outer > CHROME:
            return max(outer, BODY), False
    return outer, False


def ends_of(html: str, name: str) -> dict[int, int]:
    """Start of an element's start tag -> end of its own end tag. Elements nest, but a button or select ends where the next one starts; comments and scripts are passed over."""
    found: dict[int, int] = {}
    opened: list[int] = []
    for m in re.finditer(rf"<!--.*?(?:-->|\Z)|<(script|style)(?=[\s/>]).*?(?:</\1(?=[\s/>])|\Z)|<(/?){re.escape(name)}(?=[\s/>])[^>]*>", html, re.I | re.S):
        if m[2] is None:
            continue
        if m[2]:
            if opened:
                found[opened.pop()] = m.end()
        elif not m[0].endswith("/>"):
            if name in ("button", "select"):
                opened.clear()
            opened.append(m.start())
    return found


def blocks_of(html: str) -> list[Block]:
    out: list[Block] = []
    stack: list[tuple[str, float, bool, int]] = [("", 0.0, False, 0)]
    held: list[str] = []
    linked = in_link = serial = low = last = 0
    heading = ""
    at, n = 0, len(html)
    ends: dict[str, dict[int, int]] = {}

    def flush() -> None:
        nonlocal linked, held, low, last
        if held:
            text = " ".join("".join(held).split())
            if text:
                depth = len(stack)
                out.append(Block(text, stack[-1][1], wording(text, linked, heading, stack[-1][0]), stack[-1][3], max(1, last + depth - 2 * min(low, depth))))
                last = low = depth
            held = []
        linked = 0

    while at < n:
        lt = html.find("<", at)
        if lt < 0:
            lt = n
        if lt > at:
            piece = html[at:lt]
            if "&" in piece:
                piece = unescape(piece)
            held.append(piece)
            if in_link:
                linked += len(piece.strip())
            at = lt
            continue
        m = TAG.match(html, at) or LOOSE.match(html, at)
        if m is None:
            if at + 1 < n and (html[at + 1].isalpha() or html[at + 1] in "!/?"):
                break  # a tag that never ends
            held.append("<")
            at += 1
            continue
        at = m.end()
        name = m[2]
        if name is None:
            continue
        name, closing = name.lower(), bool(m[1])
        if name in RAW:
            if not closing and not m[3].endswith("/"):
                end = re.compile(rf"</{re.escape(name)}(?=[\s/>])[^>]*>", re.I).search(html, at)
                at = end.end() if end else n
                held.append(" ")
            continue
        if name in DROPPED:
            if not closing and not m[3].endswith("/"):
                if name not in ends:
                    ends[name] = ends_of(html, name)
                end = ends[name].get(lt)
                if end is None:
                    after = AFTER.search(html, at)
                    end = after.start() if after else n
                at = end
                if name != "svg":
                    held.append(" ")
            continue
        if name == "head":  # what stands in it is raw or void; the first other tag or text belongs to the body
            continue
        if name == "a":
            in_link = 0 if closing else 1
            continue
        if name in INLINE:
            continue
        if name in ("br", "mtr", "mtd"):
            held.append(" ")
            continue
        if name == "input":
            continue
        # a block boundary
        flush()
        if closing:
            heading = ""
            for k in range(len(stack) - 1, 0, -1):
                if stack[k][0] == name:
                    del stack[k:]
                    low = min(low, k)
                    break
            continue
        heading = name if name in ("h1", "h2", "h3", "h4", "h5", "h6") else ""
        if name in VOID or m[3].endswith("/"):
            continue
        if (name in CLOSES_P and stack[-1][0] == "p") or (stack[-1][0] == name and name in ("li", "td", "th", "tr", "dt", "dd", "option")):
            stack.pop()
            low = min(low, len(stack))
        serial += 1
        evidence, sticky = _mark(name, m[3], stack[-1][1], stack[-1][2])
        # paragraphs share their container as parent; containers are parents of their own
        stack.append((name, evidence, sticky, stack[-1][3] if name in ("p", "h1", "h2", "h3", "h4", "h5", "h6", "li", "td", "th", "tr", "pre", "dt", "dd") else serial))
    flush()
    return out


def wording(text: str, linked: int, heading: str, element: str = "") -> tuple[float, ...]:
    """Features of a block's own wording; the first is constant."""
    words = text.count(" ") + 1
    share = min(linked / len(text), 1.0)
    return (
        1.0, min(words, 60) / 60, np.log1p(words).item() / 4, float(END_OF_SENTENCE.search(text) is not None), float(bool(heading)), share, float(share > 0.9),
        float(words < 40 and LEGAL.search(text) is not None), float(element in ("li", "td", "th", "dt", "dd", "option")), min(text.count(",") / words, 0.3) / 0.3,
    )


def fit(pages: list[str]) -> np.ndarray:
    """Weights from whole pages: ridge logistic regression towards ``PRIOR`` by Newton steps; both labels weigh the same. Without examples of both, ``PRIOR``."""
    rows, labels = [], []
    for html in pages:
        for b in blocks_of(html)[:BLOCKS_PER_PAGE]:
            if b.names >= ARTICLE or b.names <= CHROME:
                rows.append(b.wording)
                labels.append(b.names > 0)
    x, y = np.array(rows).reshape(len(rows), len(PRIOR)), np.array(labels, float)
    if not 0 < y.sum() < len(y):
        return PRIOR
    weight = np.where(y == 1, 0.5 / y.mean(), 0.5 / (1 - y.mean()))
    w = PRIOR.copy()
    for _ in range(20):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (weight * p * (1 - p))[:, None]).T @ x + RIDGE * np.eye(len(w))
        w = w + np.linalg.solve(h, x.T @ (weight * (y - p)) - RIDGE * (w - PRIOR))
    return w


def costs(blocks: list[Block], weights: np.ndarray) -> list[float]:
    """Capacity of each block to the content side, or (negative) to the other."""
    if not blocks:
        return []
    odds = np.clip(np.array([b.wording for b in blocks]) @ weights, -MOST, MOST)
    return [float(x) + b.names for x, b in zip(odds, blocks)]


def edges_of(blocks: list[Block], adjacent: float = ADJACENT, sibling: float = SIBLING) -> list[dict[int, float]]:
    """Smoothness edges: to the next block by nearness in the tree, to the next block of the same parent."""
    edges: list[dict[int, float]] = [{} for _ in blocks]

    def join(i: int, j: int, w: float) -> None:
        if w > 0:
            edges[i][j] = edges[i].get(j, 0.0) + w
            edges[j][i] = edges[j].get(i, 0.0) + w

    last: dict[int, int] = {}
    for i, b in enumerate(blocks):
        if i:
            near = 1.0 if b.parent == blocks[i - 1].parent else ACROSS
            join(i - 1, i, adjacent * near * (2 / max(b.apart, 2)) ** 2)
        if b.parent in last:
            join(last[b.parent], i, sibling)
        last[b.parent] = i
    return edges


def smooth(net: list[float], edges: list[dict[int, float]], whole: int = WHOLE) -> list[bool]:
    """Labels of the minimum cut: True is content. A tie goes to boilerplate. Neither argument is changed."""
    n = len(net)
    if n <= whole:
        return min_cut(net, edges) if n else []
    net, edges = list(net), [dict(e) for e in edges]
    label: list[bool | None] = [None] * n
    queue = deque(range(n))
    while queue:
        i = queue.popleft()
        if label[i] is not None or abs(net[i]) < sum(edges[i].values()) or (not net[i] and edges[i]):
            continue
        label[i] = net[i] > 0
        for j, w in edges[i].items():
            net[j] += w if label[i] else -w
            del edges[j][i]
            queue.append(j)
        edges[i] = {}
    rest = [i for i in range(n) if label[i] is None]
    if rest:
        place = {i: k for k, i in enumerate(rest)}
        sides = min_cut([net[i] for i in rest], [{place[j]: w for j, w in edges[i].items()} for i in rest])
        for i, side in zip(rest, sides):
            label[i] = side
    return [bool(x) for x in label]


def min_cut(net: list[float], edges: list[dict[int, float]]) -> list[bool]:
    """Source side of a minimum cut: node i has capacity net[i] from the source, or -net[i] to the sink. Maximum flow by blocking flows on levels."""
    n = len(net)
    s, t = n, n + 1
    cap: list[dict[int, float]] = [dict(e) for e in edges] + [{}, {}]
    for i, x in enumerate(net):
        if x > 0:
            cap[s][i], cap[i][s] = x, 0.0
        elif x < 0:
            cap[i][t], cap[t][i] = -x, 0.0
    eps = 1e-9
    while True:
        level = {s: 0}
        queue = deque([s])
        while queue:
            u = queue.popleft()
            for v, c in cap[u].items():
                if c > eps and v not in level:
                    level[v] = level[u] + 1
                    queue.append(v)
        if t not in level:
            return [i in level for i in range(n)]
        ways = {u: list(cap[u]) for u in level}
        cursor = dict.fromkeys(level, 0)
        path = [s]
        while path:
            u = path[-1]
            if u == t:
                hops = list(zip(path, path[1:]))
                push = min(cap[a][b] for a, b in hops)
                for a, b in hops:
                    cap[a][b] -= push
                    cap[b][a] += push
                del path[next(k for k, (a, b) in enumerate(hops) if cap[a][b] <= eps) + 1 :]
                continue
            while cursor[u] < len(ways[u]):
                v = ways[u][cursor[u]]
                if cap[u][v] > eps and level.get(v) == level[u] + 1:
                    path.append(v)
                    break
                cursor[u] += 1
            else:
                path.pop()
                if path:
                    cursor[path[-1]] += 1


def main_text(html: str | None, weights: np.ndarray = PRIOR, adjacent: float = ADJACENT, sibling: float = SIBLING) -> str:
    blocks = blocks_of(html or "")
    return "\n".join(b.text for b, keep in zip(blocks, smooth(costs(blocks, weights), edges_of(blocks, adjacent, sibling))) if keep)


def sample_pages(pages: DataFrame, html_col: str = "html", most: int = SAMPLE_PAGES) -> list[str]:
    """At most ``most`` pages, by a digest of their html; copies of a page count once."""
    held = pages.where(F.col(html_col).isNotNull()).select(F.col(html_col).alias("html"))
    rate = min(1.0, 2.0 * most / max(held.count(), 1))
    drawn = held.withColumn("u", F.xxhash64("html")).where(F.pmod("u", F.lit(1 << 30)) < int(rate * (1 << 30)))
    return [r["html"] for r in drawn.dropDuplicates(["u"]).orderBy("u").limit(most).collect()]


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", sample: int = SAMPLE_PAGES) -> DataFrame:
    """id, url, text and n_chars of every page."""
    weights = fit(sample_pages(pages, html_col, sample))
    rows = pages.select(F.col(id_col).alias("id"), F.col(url_col).alias("url"), F.coalesce(F.col(html_col), F.lit("")).alias("html"))
    kind = rows.schema["id"].dataType.simpleString()

    def mapper(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                texts = [main_text(h, weights) for h in part.column("html").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("id"), part.column("url"), pa.array(texts, pa.string())], ["id", "url", "text"])

    out = rows.mapInArrow(frugal(mapper), f"id {kind}, url string, text string")
    return out.select(F.col("id").alias(id_col), F.col("url").alias(url_col), "text", F.length("text").cast("long").alias("n_chars"))


def op2_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
