"""Main text of web pages: boosted trees over DOM nodes, decoded over the tree.

A page is parsed into a tree of block-level nodes.  Each node gets features: depth, its own and its
subtree's text, link, tag and punctuation densities, its place and share among siblings, neighbours' text,
and which attribute tokens and tags it and its ancestors carry.  Boosted trees give the probability that a
node holds main text.  Hierarchical decoding then chooses the most likely labelling in which a node that is
dropped drops its whole subtree, so no kept node lies below a dropped one.

The trees are fitted here, on labelled pages that :mod:`edgeloom.llm.html_samples` writes (a fixed seed and
number); no page of the data is used for fitting.

Edge cases: null and empty html, and pages without text, give the empty text; unclosed and stray tags,
unclosed comments and quotes are read as far as they make sense; repeated rows are extracted alike; null
ids and urls are carried through; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache
from html import unescape

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from . import boosting

# Element classes of HTML.
INLINE = frozenset("a abbr acronym b bdi bdo big br button cite code data del dfn em font i img input ins kbd label map mark meter output picture progress q ruby rp rt s samp small span strike strong sub sup svg time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe object canvas noframes xmp".split())
CLOSES = {"li": ("li", {"ul", "ol", "menu"}), "dt": ("dt dd", {"dl"}), "dd": ("dt dd", {"dl"}), "tr": ("tr td th", {"table"}), "td": ("td th", {"tr", "table"}), "th": ("td th", {"tr", "table"}), "option": ("option", {"select"})}

# Words in class, id and role attributes, by what they hint at.
TOKENS = (
    "article content post entry main body story text prose",
    "nav navbar navigation menu topnav breadcrumb breadcrumbs tabs navmenu",
    "header masthead branding logo topbar",
    "footer foot bottom copyright colophon legal",
    "sidebar side aside widget widgets rail complementary",
    "ad ads advert adverts advertisement advertising adbox banner promo promotion sponsor sponsored adsense",
    "comment comments reply replies discussion disqus respond feedback thread",
    "cookie cookies consent notice notices alert popup modal overlay gdpr toast warning message",
    "form search login signup subscribe newsletter register signin",
    "share sharing social related recommended recommendations popular trending tags follow more",
    "byline author meta date caption credit",
    "hidden invisible collapsed print",
)
TAGS = ("nav menu", "header", "footer", "aside", "article main", "form fieldset select", "p", "h1 h2 h3 h4 h5 h6", "ul ol li dl dt dd", "table tr td th tbody thead", "blockquote pre figure figcaption", "div section", "dialog details summary")
_TOKEN_BIT = {w: 1 << i for i, words in enumerate(TOKENS) for w in words.split()}
_TAG_BIT = {w: 1 << (len(TOKENS) + i) for i, words in enumerate(TAGS) for w in words.split()}
BITS = len(TOKENS) + len(TAGS)

_TAG = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)"
    r"|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>"
    r"|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)",
    re.S,
)
_ATTRIBUTE = re.compile(r"\b(class|id|role|style|hidden|aria-hidden)\s*(?:=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?", re.I)
_WORD = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])")
_RAW_END = {t: re.compile(rf"</{t}(?=[\s/>])[^>]*(?:>|\Z)", re.I) for t in RAW}
KEPT_MARK, DROPPED_MARK = "<!--+-->", "<!--/-->"


@lru_cache(maxsize=50_000)
def attribute_mask(attributes: str) -> int:
    mask = 0
    for name, value in _ATTRIBUTE.findall(attributes):
        name, value = name.lower(), value.strip("\"'")
        if name == "style":
            mask |= _TOKEN_BIT["hidden"] * bool(re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I))
        elif name in ("hidden", "aria-hidden"):
            mask |= _TOKEN_BIT["hidden"] * (value.lower() != "false")
        else:
            for word in _WORD.findall(value):
                mask |= _TOKEN_BIT.get(word.lower(), 0)
    return mask


@dataclass
class Page:
    """Block-level nodes in document order; node 0 is the page.  Blocks: (node, text)."""

    parent: list[int] = field(default_factory=lambda: [-1])
    tag: list[str] = field(default_factory=lambda: ["#page"])
    mask: list[int] = field(default_factory=lambda: [0])
    end: list[int] = field(default_factory=lambda: [0])
    inline: list[int] = field(default_factory=lambda: [0])
    links: list[int] = field(default_factory=lambda: [0])
    blocks: list[tuple[int, str]] = field(default_factory=list)
    main: list[bool] = field(default_factory=list)  # of blocks, where the page has marks


def parse(html: str) -> Page:
    page = Page()
    parent, tags, masks, ends, inline, links = page.parent, page.tag, page.mask, page.end, page.inline, page.links
    stack, open_, buffer = [0], Counter(), []
    in_link = in_head = marked = False
    pos, size = 0, len(html)

    def flush() -> None:
        if buffer:
            text = " ".join("".join(buffer).split())
            if text:
                page.blocks.append((stack[-1], text))
                page.main.append(marked)
            buffer.clear()

    def close(upto: int) -> None:
        while len(stack) > upto:
            node = stack.pop()
            ends[node] = len(parent)
            open_[tags[node]] -= 1

    while pos < size:
        m = _TAG.search(html, pos)
        at = m.start() if m else size
        if at > pos and not in_head:
            text = html[pos:at]
            if "&" in text:
                text = unescape(text)
            buffer.append(text)
            if in_link:
                links[stack[-1]] += len(text)
        if not m:
            break
        pos = m.end()
        name = m[2] or m[5]
        if not name:
            token = m[0]
            if token == KEPT_MARK or token == DROPPED_MARK:
                flush()
                marked = token == KEPT_MARK
            elif token.startswith("<![CDATA["):
                buffer.append(token[9:].removesuffix("]]>"))
            continue
        name = name.lower()
        if m[1] or m[4]:
            if name == "head":
                in_head = False
            elif name == "a":
                in_link = False
            elif name in INLINE:
                pass
            elif open_[name]:
                flush()
                k = len(stack) - 1
                while tags[stack[k]] != name:
                    k -= 1
                close(k)
                in_link = False
            elif name in ("p", "html", "body"):
                flush()
            continue
        if name in RAW:
            stop = _RAW_END[name].search(html, pos)
            pos = stop.end() if stop else size
            if name not in ("title",):
                inline[stack[-1]] += 1
            continue
        if name == "head":
            in_head = True
            continue
        if in_head and name in ("meta", "link", "base"):
            continue
        in_head = False
        if name == "br":
            buffer.append(" ")
            continue
        if name in INLINE:
            inline[stack[-1]] += 1
            if name == "a":
                in_link = True
            continue
        if name in ("html", "body"):
            masks[0] |= attribute_mask(m[3] or m[6] or "") if name == "body" else 0
            continue
        flush()
        if name in VOID:
            continue
        if tags[stack[-1]] == "p":
            close(len(stack) - 1)
        if name in CLOSES and len(stack) > 1:
            names, limit = CLOSES[name]
            if any(open_[x] for x in names.split()):
                k, hit = len(stack) - 1, 0
                while k > 0 and tags[stack[k]] not in limit:
                    if tags[stack[k]] in names.split():
                        hit = k
                    k -= 1
                if hit:
                    close(hit)
        attributes = m[3] or m[6] or ""
        node = len(parent)
        parent.append(stack[-1])
        tags.append(name)
        masks.append(_TAG_BIT.get(name, 0) | (attribute_mask(attributes) if "=" in attributes or "hidden" in attributes else 0))
        ends.append(0)
        inline.append(0)
        links.append(0)
        stack.append(node)
        open_[name] += 1
    flush()
    close(0)
    return page


_PUNCTUATION = re.compile(r"[.,;:!?]")


def features(pages: list[Page]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(features of all nodes of all pages, parent of each node or -1, end of each node's subtree)."""
    sizes = np.array([len(p.parent) for p in pages])
    base = np.concatenate(([0], np.cumsum(sizes)))
    n = int(base[-1])
    page_of = np.repeat(np.arange(len(pages)), sizes)
    cat = lambda f: np.array([x for p in pages for x in f(p)], np.int64)
    parent = cat(lambda p: p.parent)
    parent = np.where(parent >= 0, parent + base[page_of], -1)
    end = cat(lambda p: p.end) + base[page_of]
    mask, inline, links = cat(lambda p: p.mask), cat(lambda p: p.inline), cat(lambda p: p.links)
    owner = np.array([b + node for p, b in zip(pages, base) for node, _ in p.blocks], np.int64)
    length = np.array([len(t) for p in pages for _, t in p.blocks], np.float64)
    stops = np.array([len(_PUNCTUATION.findall(t)) for p in pages for _, t in p.blocks], np.float64)
    own = np.bincount(owner, length, n)
    dots, blocks = np.bincount(owner, stops, n), np.bincount(owner, minlength=n).astype(np.float64)
    first = np.arange(n)

    def subtree(x: np.ndarray) -> np.ndarray:
        total = np.concatenate(([0.0], np.cumsum(x)))
        return total[end] - total[first]

    text, linked, tags, punct, nblocks = subtree(own), subtree(links), subtree(inline + 1.0), subtree(dots), subtree(blocks)
    depth, above = np.zeros(n), mask.copy()
    children, index, same, tag_no = np.zeros(n), np.zeros(n), np.zeros(n), cat(lambda p: [hash_tag(t) for t in p.tag])
    before, after = np.zeros(n), np.zeros(n)
    last: dict[int, int] = {}
    same_count: Counter = Counter()
    up = parent.tolist()
    for i, q in enumerate(up):  # parents come before children
        if q < 0:
            continue
        depth[i] = depth[q] + 1
        above[i] |= above[q]
        index[i] = children[q]
        children[q] += 1
        k = last.get(q)
        if k is not None:
            before[i], after[k] = text[k], text[i]
        last[q] = i
        same_count[q, int(tag_no[i])] += 1
    for i, q in enumerate(up):
        if q >= 0:
            same[i] = same_count[q, int(tag_no[i])]
    root = base[page_of]
    whole = np.maximum(1, text[root])
    up_ = np.where(parent >= 0, parent, np.arange(n))
    running = np.cumsum(own) - own
    siblings = np.maximum(1, children[up_])
    columns = [
        depth, np.log1p(own), np.log1p(text), linked / np.maximum(1, text), tags / (text / 100 + 1), punct / np.maximum(1, text / 50), text / np.maximum(1, nblocks), np.log1p(children),
        index / siblings, np.log1p(siblings), text / np.maximum(1, text[up_]), text / whole, (running - running[root]) / whole, np.log1p(before), np.log1p(after), same / siblings, own / np.maximum(1, text),
    ]
    bits = np.arange(BITS)
    return np.concatenate([np.stack(columns, 1), (mask[:, None] >> bits) & 1, (above[:, None] >> bits) & 1], axis=1), parent, end


@lru_cache(maxsize=10_000)
def hash_tag(tag: str) -> int:
    return int.from_bytes(tag.encode()[:7], "big")


def decode(probability: np.ndarray, parent: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Most likely labels in which no node is kept below a dropped one (roots are always kept)."""
    p = np.clip(probability, 1e-6, 1 - 1e-6)
    keep, drop = (-np.log(p)).tolist(), -np.log1p(-p)
    total = np.concatenate(([0.0], np.cumsum(drop)))
    gone = (total[end] - total[np.arange(len(p))]).tolist()
    up = parent.tolist()
    for i in range(len(up) - 1, -1, -1):  # children come after parents: keep[i] is complete here
        if up[i] >= 0:
            keep[up[i]] += keep[i] if keep[i] <= gone[i] else gone[i]
    kept = np.zeros(len(up), bool)
    for i, q in enumerate(up):
        kept[i] = q < 0 or (kept[q] and keep[i] <= gone[i])
    return kept


@lru_cache(maxsize=1)
def model(pages: int = 400, seed: int = 5) -> boosting.Trees:
    """Trees fitted on ``pages`` written pages; the label of a node is whether its subtree holds main text."""
    from .html_samples import write_page

    rng = np.random.default_rng(seed)
    parsed = [parse(write_page(rng)) for _ in range(pages)]
    x, parent, end = features(parsed)
    own, base = np.zeros(len(x)), 0
    for p in parsed:
        for (node, _), main in zip(p.blocks, p.main):
            own[base + node] += main
        base += len(p.parent)
    total = np.concatenate(([0.0], np.cumsum(own)))
    return boosting.fit(x, (total[end] - total[np.arange(len(x))] > 0).astype(np.float64))


def main_texts(htmls: list[str | None], trees: boosting.Trees) -> list[str]:
    pages = [parse(h if isinstance(h, str) else "") for h in htmls]
    x, parent, end = features(pages)
    kept = decode(trees.probability(x), parent, end)
    out, base = [], 0
    for p in pages:
        out.append("\n\n".join(t for node, t in p.blocks if kept[base + node]))
        base += len(p.parent)
    return out


def extract(pages: DataFrame, trees: boosting.Trees | None = None) -> DataFrame:
    """Per page: page_id, url, text (main text), n_chars."""
    held = pages.sparkSession.sparkContext.broadcast(trees or model())  # a fixed number of small arrays

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for at in range(0, len(batch), 128):
                part = batch.iloc[at : at + 128]
                texts = main_texts(list(part["html"]), held.value)
                yield pd.DataFrame({"page_id": part["page_id"].astype("Int64"), "url": part["url"], "text": texts, "n_chars": [len(t) for t in texts]})

    return pages.select("page_id", "url", "html").mapInPandas(run, "page_id long, url string, text string, n_chars long")
