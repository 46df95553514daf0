"""Main-text extraction: gradient-boosted trees over DOM nodes, decoded hierarchically.

A page is parsed into elements and text blocks. Each gets features (subtree density of text and links, attribute tokens, depth, sibling
statistics); boosted trees, trained here on a bounded sample of pages whose nodes a rule-based teacher labels, give each node's
log-odds of belonging to the article; a dynamic programme over the tree picks the best choice in which nothing is kept under a node
that is left out.

Defined results: a null or empty page has an empty text; unclosed and stray tags are repaired as browsers do for paragraphs, list
items and table cells; character references are decoded once; a page without any kept block has an empty text. Pages are worked on
one by one, whole.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from .common import ship, small_batches, unit_hash

ship(__name__)

#: At most about so many pages are read to train the trees.
TRAINING_PAGES = 2_000
# HTML's void elements, raw-text elements, and elements that part blocks.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset(("script", "style", "textarea", "title", "noscript", "template", "iframe", "svg", "select"))
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead title tr ul".split()
)
CLOSES = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
STOPS = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("table", "tr"), "th": ("table", "tr"), "option": ("select",)}
PARTS = frozenset("nav header footer aside form script style head noscript template iframe button select textarea svg menu dialog".split())
MAIN = frozenset(("article", "main"))
BAD = re.compile(r"(?:^|[-_ ])(?:ads?|adverts?|advertisement|banner|promo|sponsor(?:ed)?|nav(?:bar|igation)?|menu|breadcrumbs?|side(?:bar)?|footer|header|masthead|cookies?|consent|notice|popup|modal|newsletter|subscribe|social|share|sharing|related|recommend(?:ed|ations)?|comments?|replies|respond|disqus|login|signup|search|pagination|pager|widget|toolbar|copyright|legal)(?:$|[-_ ])", re.I)
GOOD = re.compile(r"(?:^|[-_ ])(?:article|content|main|post|entry|story|body|text)(?:$|[-_ ])", re.I)
ATTR = re.compile(r"""(?:^|\s)(class|id|role|hidden|aria-hidden)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)
TOKEN = re.compile(r"""<!--.*?(?:-->|$)|<!\[CDATA\[.*?(?:\]\]>|$)|<[!?][^>]*(?:>|$)|<(/?)([a-zA-Z][^\s/>]*)((?:[^"'>]|"[^"]*"|'[^']*')*)(?:>|$)""", re.S)
TAGS = ("p", "div", "li", "a", "section", "article", "nav", "footer", "header", "aside", "h", "table", "form", "span")
TAG_AT = {t: i + 1 for i, t in enumerate(TAGS)} | {f"h{i}": TAGS.index("h") + 1 for i in range(1, 7)} | {"main": TAGS.index("article") + 1, "ul": TAGS.index("li") + 1, "ol": TAGS.index("li") + 1, "td": TAGS.index("table") + 1}


def parse(page: str) -> tuple[list[list], list[tuple[int, str]]]:
    """Nodes [parent, tag, attribute verdict, depth], the last of them text blocks (tag ""), and each block's (node, text)."""
    nodes: list[list] = [[-1, "", 0, 0]]
    stack = [0]
    blocks: list[tuple[int, str]] = []
    held: list[str] = []
    owner = 0
    at = 0

    def flush():
        nonlocal held
        if held:
            raw = "".join(held)
            text = " ".join((html.unescape(raw) if "&" in raw else raw).split())
            if text:
                nodes.append([owner, "#", 0, nodes[owner][3] + 1])
                blocks.append((len(nodes) - 1, text))
            held = []

    def shut(k: int):
        nonlocal stack
        if any(nodes[x][1] in BLOCK for x in stack[k:]):
            flush()
        del stack[k:]

    n = len(page)
    while at < n:
        lt = page.find("<", at)
        if lt < 0:
            lt = n
        m = TOKEN.match(page, lt) if lt < n else None
        while lt < n and m is None:  # a bare "<" is text
            lt = page.find("<", lt + 1)
            if lt < 0:
                lt = n
            m = TOKEN.match(page, lt) if lt < n else None
        if lt > at:
            piece = page[at:lt]
            if held or not piece.isspace():
                if not held:
                    # the nearest block around owns the text
                    owner = next((x for x in reversed(stack) if nodes[x][1] in BLOCK or nodes[x][2] < 0 or nodes[x][1] in PARTS), 0)
                held.append(piece)
        if m is None:
            break
        at = m.end()
        tag = m[2]
        if tag is None:
            continue
        tag = tag.lower()
        if m[1]:
            for k in range(len(stack) - 1, 0, -1):
                if nodes[stack[k]][1] == tag:
                    shut(k)
                    break
            else:
                if tag == "p" or tag in BLOCK:
                    flush()
            continue
        if tag == "br":
            if held:
                held.append(" ")
            continue
        if tag in BLOCK:
            flush()
            for k in range(len(stack) - 1, 0, -1):  # a block ends an open paragraph
                if nodes[stack[k]][1] == "p":
                    shut(k)
                    break
                if nodes[stack[k]][1] in BLOCK:
                    break
        if tag in CLOSES:
            for k in range(len(stack) - 1, 0, -1):
                t = nodes[stack[k]][1]
                if t in STOPS[tag]:
                    break
                if t in CLOSES[tag]:
                    shut(k)
                    break
        if tag in VOID:
            continue
        verdict = 0
        if m[3]:
            for a in ATTR.finditer(m[3]):
                name, value = a[1].lower(), a[2] or a[3] or a[4] or ""
                if name == "hidden" or name == "aria-hidden" and value == "true" or BAD.search(value) or name == "role" and value in ("navigation", "banner", "contentinfo", "complementary", "search", "dialog", "alert"):
                    verdict = -1
                elif verdict == 0 and (GOOD.search(value) or name == "role" and value in ("main", "article")):
                    verdict = 1
        if m[3].endswith("/") and tag not in BLOCK and tag not in RAW:
            continue
        if verdict < 0 or tag in PARTS:
            flush()
        nodes.append([stack[-1], tag, verdict, nodes[stack[-1]][3] + 1])
        if tag in RAW and tag not in ("title", "select"):
            end = re.compile(rf"</{tag}\s*>", re.I).search(page, at)
            at = end.end() if end else n
            continue
        stack.append(len(nodes) - 1)
    flush()
    return nodes, blocks


def measure(nodes: list[list], blocks: list[tuple[int, str]]) -> np.ndarray:
    """Features of each node."""
    n = len(nodes)
    parent = [x[0] for x in nodes]
    text, link, count, leaf, stops = [0] * n, [0] * n, [1] * n, [0] * n, [0] * n
    below_link = [False] * n
    bad, good = [0] * n, [0] * n
    kids, same = [0] * n, {}
    for i in range(1, n):
        p, tag, v, _ = nodes[i]
        below_link[i] = below_link[p] or tag == "a"
        bad[i] = bad[p] + (v < 0 or tag in PARTS)
        good[i] = good[p] + (v > 0 or tag in MAIN)
        kids[p] += 1
        same[p, tag] = same.get((p, tag), 0) + 1
    for i, t in blocks:
        text[i] = len(t)
        leaf[i] = 1
        stops[i] = t.count(".") + t.count(",")
    # a link's text stands in a block of its parent: its length comes from the anchors below the block's owner
    for i in range(n - 1, 0, -1):
        p = parent[i]
        if below_link[i] and leaf[i]:
            link[i] = text[i]
        text[p] += text[i]
        link[p] += link[i] + (nodes[i][1] == "a")
        count[p] += count[i]
        leaf[p] += leaf[i]
        stops[p] += stops[i]
    whole = max(1, text[0])
    out = np.empty((n, 18), dtype=np.float32)
    for i in range(n):
        p, tag, v, depth = nodes[i]
        q = max(p, 0)
        out[i] = (
            depth,
            TAG_AT.get(tag if tag != "#" else nodes[q][1], 0),
            tag == "#",
            text[i],
            text[i] / whole,
            text[i] / count[i],
            link[i] / max(1, leaf[i]),
            stops[i] / max(1, text[i]),
            v,
            bad[i],
            good[i],
            kids[q],
            same.get((q, tag), 1) / max(1, kids[q]),
            text[i] / max(1, text[q]),
            kids[i],
            tag in PARTS,
            tag in MAIN,
            i / n,
        )
    return out


def teach(nodes: list[list]) -> np.ndarray:
    """The teacher's labels: 1 in the article or around it, 0 elsewhere, -1 no label (pages that don't say where it is)."""
    n = len(nodes)
    off, on = [False] * n, [False] * n
    for i in range(1, n):
        p, tag, v, _ = nodes[i]
        off[i] = off[p] or tag in PARTS or v < 0
        on[i] = on[p] or tag in MAIN or v > 0
    if not any(a and not b for a, b in zip(on, off, strict=True)):
        return np.array([0 if x else -1 for x in off], dtype=np.int8)
    y = np.array([a and not b for a, b in zip(on, off, strict=True)], dtype=np.int8)
    for i in range(n - 1, 0, -1):
        if y[i]:
            y[nodes[i][0]] = 1
    return y


class BoostedTrees:
    """Logistic gradient boosting with histogram trees of fixed depth."""

    def __init__(self, trees: int = 24, depth: int = 3, rate: float = 0.3, bins: int = 32):
        self.trees, self.depth, self.rate, self.bins = trees, depth, rate, bins
        self.cuts: list[np.ndarray] = []
        self.fitted: list[tuple[list[int], list[int], list[float]]] = []
        self.start = 0.0

    def _binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(self.cuts)], axis=1).astype(np.uint8)

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        self.cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, self.bins)[1:-1])) for j in range(x.shape[1])]
        b = self._binned(x)
        self.start = float(np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3)))
        score = np.full(len(y), self.start)
        inner = (1 << self.depth) - 1
        for _ in range(self.trees):
            p = 1 / (1 + np.exp(-score))
            g, h = y - p, p * (1 - p)
            node = np.zeros(len(y), dtype=np.int64)
            feature, cut = [0] * inner, [255] * inner
            for v in range(inner):
                rows = np.flatnonzero(node == v)
                best = 1e-6
                if len(rows) >= 20:
                    gs, hs = g[rows].sum(), h[rows].sum()
                    for j in range(b.shape[1]):
                        gl = np.cumsum(np.bincount(b[rows, j], g[rows], minlength=self.bins))
                        hl = np.cumsum(np.bincount(b[rows, j], h[rows], minlength=self.bins))
                        gain = gl**2 / (hl + 1) + (gs - gl) ** 2 / (hs - hl + 1) - gs**2 / (hs + 1)
                        k = int(gain[:-1].argmax())
                        if gain[k] > best:
                            best, feature[v], cut[v] = float(gain[k]), j, k
                node[rows] = 2 * v + 1 + (b[rows, feature[v]] > cut[v])
            leaf = node - inner
            size = 1 << self.depth
            value = self.rate * np.bincount(leaf, g, minlength=size) / (np.bincount(leaf, h, minlength=size) + 1)
            score += value[leaf]
            self.fitted.append((feature, cut, value.tolist()))
        return self

    def log_odds(self, x: np.ndarray) -> np.ndarray:
        if not self.fitted:
            return np.where(x[:, 9] > 0, -1.0, np.where(x[:, 3] > 0, 1.0, -0.1))
        b = self._binned(x)
        at = np.arange(len(x))
        out = np.full(len(x), self.start)
        for feature, cut, value in self.fitted:
            f, c, v = np.array(feature), np.array(cut), np.array(value)
            node = np.zeros(len(x), dtype=np.int64)
            for _ in range(self.depth):
                node = 2 * node + 1 + (b[at, f[node]] > c[node])
            out += v[node - len(f)]
        return out


def decode(nodes: list[list], odds: list[float]) -> list[bool]:
    """The kept nodes: the largest sum of log-odds in which every kept node's ancestors are kept."""
    n = len(nodes)
    best = list(odds)
    for i in range(n - 1, 0, -1):
        if best[i] > 0:
            best[nodes[i][0]] += best[i]
    keep = [False] * n
    keep[0] = True
    for i in range(1, n):
        keep[i] = keep[nodes[i][0]] and best[i] > 0
    return keep


def train(pages: DataFrame, key: str = "page_id", column: str = "html", sample: int = TRAINING_PAGES) -> BoostedTrees:
    """Boosted trees from the teacher's labels on a bounded, hash-chosen sample of pages."""
    small_batches(pages.sparkSession)
    d = pages.select(F.col(key).alias("k"), F.col(column).alias("h"))
    n = pages.count()
    if n > sample:
        d = d.where(unit_hash(F.col("k"), F.lit("html")) < sample / n)

    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for h in b["h"]:
                if not h or len(h) > 200_000:  # training only: a very long page would outweigh the others
                    continue
                nodes, blocks = parse(h)
                y = teach(nodes)
                x = measure(nodes, blocks)
                at = np.flatnonzero(y >= 0)[:400]
                if len(at):
                    yield pd.DataFrame({"x": list(x[at].astype(np.float64)), "y": y[at].astype("int32")})

    got = d.select("h").mapInPandas(rows, "x array<double>, y int").orderBy("x", "y").toPandas()
    model = BoostedTrees()
    if len(got) and 0 < got["y"].mean() < 1:
        model.fit(np.array(got["x"].tolist(), dtype=np.float32), got["y"].to_numpy(dtype=np.float64))
    return model


def main_text(page: str, model: BoostedTrees) -> str:
    nodes, blocks = parse(page)
    if not blocks:
        return ""
    return _assemble(nodes, blocks, model.log_odds(measure(nodes, blocks)))


def _assemble(nodes, blocks, odds) -> str:
    keep = decode(nodes, odds.tolist())
    return "\n".join(t for i, t in blocks if keep[i])


def extract(pages: DataFrame, model: BoostedTrees, column: str = "html", keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """``keep``, ``text`` and ``n_chars`` of each page."""
    shared = pages.sparkSession.sparkContext.broadcast(vars(model))  # a few kB of plain values

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m = BoostedTrees()
        vars(m).update(shared.value)
        for b in batches:
            out = [""] * len(b)
            group: list[tuple[int, list, list, np.ndarray]] = []

            def done(group, out):
                if group:
                    odds = m.log_odds(np.concatenate([g[3] for g in group]))
                    at = 0
                    for i, nodes, blocks, x in group:
                        out[i] = _assemble(nodes, blocks, odds[at : at + len(x)])
                        at += len(x)

            size = 0
            for i, h in enumerate(b.pop("__html")):
                if h:
                    nodes, blocks = parse(h)
                    if blocks:
                        group.append((i, nodes, blocks, measure(nodes, blocks)))
                        size += len(nodes)
                if size > 20_000:  # the trees score many pages at once
                    done(group, out)
                    group, size = [], 0
            done(group, out)
            b["text"], b["n_chars"] = out, [len(t) for t in out]
            yield b

    fields = [pages.schema[k] for k in keep]
    return pages.select(*keep, F.col(column).alias("__html")).mapInPandas(run, StructType([*fields, StructField("text", StringType()), StructField("n_chars", LongType())]))


def query(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return extract(pages, train(pages))
