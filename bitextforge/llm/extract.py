"""Main text of web pages by tag-path ratios.

A page is read into blocks of text, each with its root-to-leaf path of open elements. Per path (over the
whole page) text length, block count, punctuation and linked text are added up: length per block and
punctuation per block are the two ratios. Each ratio is smoothed along the page by a Gaussian window and
both are fused by their product. What markup says of a path enters the fused value as a factor: the unlinked
share of its text, and ``PENALTY`` where an element or a class, id or role names something that
customarily is not the article. A path is content when its mean fused value passes a threshold set from the
spread of the values. The article is the smallest section that holds nearly all of the chosen text, or the
``article`` or ``main`` element around it; within it a path needs ``WITHIN`` of the threshold only, so that headings and short lists of it stay. Only what
is never shown (scripts, styles, the head, hidden elements) is left out beforehand.

Null, empty and tag-free input is defined: no text, or the text itself; unclosed and misnested elements
close with their parents; a page in which all text is links has none; repeated rows are read each; other
columns are ignored. Reading is linear in the length of a page.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_batch, ddl, table, texts

#: Fixed lists of the markup language and of customary names.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var del ruby rt rp".split())
RAW = frozenset("script style noscript template iframe textarea svg math object select xmp".split())
UNSEEN = frozenset("head title canvas audio video".split()) | RAW
SECTIONS = frozenset("article main section div body html".split())
DOUBTED = frozenset("nav footer aside form button dialog menu fieldset".split())
NAMES = frozenset("ad ads banner banners breadcrumb breadcrumbs comment comments commentlist disqus cookie cookies consent footer footers header headers masthead menu menus nav navbar navigation newsletter notice notices pagination pager popup popups modal promo promos promotion related recommend recommended recommendations share sharing sidebar sidebars side social sponsor sponsored sponsors subscribe subscription toolbar widget widgets reply replies respond disclaimer copyright signup login search advert adverts advertisement advertising".split())
LAYOUT = frozenset("with has no without is not".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar toolbar".split())
CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
SIBLINGS = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
FENCES = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("tr", "table"), "th": ("tr", "table"), "option": ("select",)}

_MARK = re.compile(r"<!--.*?(?:-->|\Z)|<(?:!|\?)[^>]*+(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>=]++|=\s*+(?:\"[^\"]*+\"|'[^']*+')?+)*+)(?:>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"(?<![\w-])(class|id|role|hidden|aria-hidden)(?:\s*+=\s*+(?:\"([^\"]*+)\"|'([^']*+)'|([^\s>\"']++)))?+", re.I)
_PARTS = re.compile(r"[-_]|(?<=[a-z])(?=[A-Z])")
_PUNCTUATION = re.compile(r"[.,;:!?。，？！、…]")
SIGMA, LAMBDA, COVER, WITHIN, PENALTY = 1.0, 0.5, 0.9, 0.1, 1e-3


class Node:
    __slots__ = ("tag", "parent", "number", "path", "unseen", "doubted", "linked")

    def __init__(self, tag: str, parent: Node | None, number: int, path: int, unseen: bool = False, doubted: bool = False):
        self.tag, self.parent, self.number, self.path = tag, parent, number, path
        self.unseen = unseen or bool(parent and parent.unseen)
        self.doubted = doubted or bool(parent and parent.doubted)
        self.linked = tag == "a" or bool(parent and parent.linked)


def _named(value: str) -> bool:
    """Whether a class or id list has a name whose parts speak of something beside the article."""
    for name in value.split():
        parts = [p.lower() for p in _PARTS.split(name)]
        if parts[0] not in LAYOUT and any(p in NAMES for p in parts):
            return True
    return False


def _judged(tag: str, attributes: str, in_article: bool) -> tuple[bool, bool]:
    """Whether an element is never shown, and whether its markup speaks against it."""
    unseen, doubted = tag in UNSEEN, tag in DOUBTED or tag == "header" and not in_article
    if attributes and not attributes.isspace():
        for m in _ATTRIBUTE.finditer(attributes):
            name, value = m[1].lower(), m[2] or m[3] or m[4] or ""
            unseen |= name == "hidden" or name == "aria-hidden" and value.lower() == "true"
            if tag not in ("html", "body", "article", "main"):
                doubted |= name in ("class", "id") and _named(value) or name == "role" and value.lower() in ROLES
    return unseen, doubted


def leaves(page: str) -> tuple[list[tuple[Node, int, str]], list[Node]]:
    """(element, block number, decoded text) of every text leaf in page order, and all elements, parents first."""
    root = Node("", None, 0, 0)
    stack, nodes, paths, opened = [root], [root], {}, Counter()
    out, block, at, i, n = [], 0, 0, 0, len(page)

    def cut(k: int) -> None:
        opened.subtract(x.tag for x in stack[k:])
        del stack[k:]

    while at < n:
        i = page.find("<", at)
        m = None
        while i >= 0 and not (m := _MARK.match(page, i)):
            i = page.find("<", i + 1)
        text = page[at : i if m else n]
        if text:
            out.append((stack[-1], block, html.unescape(text)))
        if not m:
            break
        at = m.end() if m.end() > i else i + 1
        if m[2] is None:
            continue
        tag, closing = m[2].lower(), bool(m[1])
        if tag == "br":
            out.append((stack[-1], block, " "))
            continue
        if tag not in INLINE:
            block += 1
        if closing:
            for k in range(len(stack) - 1, 0, -1) if opened[tag] else ():
                if stack[k].tag == tag:
                    cut(k)
                    break
                if tag in INLINE and stack[k].tag not in INLINE:
                    break
            continue
        if tag in CLOSES_P:
            k = next((k for k in range(len(stack) - 1, 0, -1) if stack[k].tag == "p" or stack[k].tag not in INLINE), 0)
            if k and stack[k].tag == "p":
                cut(k)
        for k in range(len(stack) - 1, 0, -1) if tag in SIBLINGS else ():
            if stack[k].tag in FENCES[tag]:
                break
            if stack[k].tag in SIBLINGS[tag]:
                cut(k)
                break
        if tag in VOID:
            continue
        if tag in RAW:
            end = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(page, at)
            at = end.end() if end else n
            continue
        if m[0].endswith("/>") and tag not in INLINE and tag not in ("div", "p"):
            continue
        up = stack[-1]
        node = Node(tag, up, len(nodes), paths.setdefault((up.path, tag), len(paths) + 1), *_judged(tag, m[3], opened["article"] > 0 or opened["main"] > 0))
        nodes.append(node)
        stack.append(node)
        opened[tag] += 1
    return out, nodes


def _smooth(values: list[float], sigma: float) -> list[float]:
    reach = math.ceil(2 * sigma)
    kernel = [math.exp(-(d * d) / (2 * sigma * sigma)) for d in range(-reach, reach + 1)]
    out = []
    for i in range(len(values)):
        lo, hi = max(0, i - reach), min(len(values), i + reach + 1)
        ks = kernel[lo - i + reach : hi - i + reach]
        out.append(sum(k * v for k, v in zip(ks, values[lo:hi])) / sum(ks))
    return out


def fused_ratios(paths: list[int], lengths: list[int], marks: list[int], linked: list[int], doubted: list[bool], sigma: float = SIGMA, penalty: float = PENALTY) -> list[float]:
    """The fused value of each block: smoothed length and punctuation ratios of its path, times what its markup says."""
    sums: dict[int, list[int]] = {}
    for p, *values in zip(paths, lengths, marks, linked):
        s = sums.setdefault(p, [0, 0, 0, 0])
        for k, v in enumerate((*values, 1)):
            s[k] += v
    length = _smooth([sums[p][0] / sums[p][3] for p in paths], sigma)
    commas = _smooth([sums[p][1] / sums[p][3] for p in paths], sigma)
    return [a * (1 + b) * (1 - sums[p][2] / sums[p][0]) * (penalty if d else 1.0) for p, a, b, d in zip(paths, length, commas, doubted)]


def content_paths(paths: list[int], fused: list[float], strictness: float = LAMBDA) -> tuple[dict[int, float], float]:
    """Mean fused value of each path, and the threshold: a share of the spread, the mean at most."""
    mean = sum(fused) / len(fused)
    threshold = min(mean, strictness * math.sqrt(sum((f - mean) ** 2 for f in fused) / len(fused)))
    value: dict[int, list[float]] = {}
    for p, f in zip(paths, fused):
        value.setdefault(p, []).append(f)
    return {p: sum(v) / len(v) for p, v in value.items()}, threshold


def main_text(page: str, sigma: float = SIGMA, strictness: float = LAMBDA, cover: float = COVER, within: float = WITHIN, penalty: float = PENALTY) -> str:
    blocks: list[list] = []  # element of the block, block number, pieces, linked characters
    found, nodes = leaves(page)
    for node, number, text in found:
        if node.unseen:
            continue
        holder = node
        while holder.tag in INLINE and holder.parent:
            holder = holder.parent
        if not blocks or blocks[-1][1] != number:
            blocks.append([holder, number, [], 0])
        blocks[-1][2].append(text)
        blocks[-1][3] += len("".join(text.split())) if node.linked else 0
    leafs = [(node, t, min(linked, len(t))) for node, _, parts, linked in blocks if (t := " ".join("".join(parts).split()))]
    if not leafs:
        return ""
    # The doubt is part of the path: a named box and a plain one of the same tags are told apart.
    paths = [2 * node.path + node.doubted for node, _, _ in leafs]
    whole = [x if x < len("".join(t.split())) else len(t) for _, t, x in leafs]  # all of it linked, blanks included
    fused = fused_ratios(paths, [len(t) for _, t, _ in leafs], [len(_PUNCTUATION.findall(t)) for _, t, _ in leafs], whole, [node.doubted for node, _, _ in leafs], sigma, penalty)
    value, threshold = content_paths(paths, fused, strictness)
    chosen = [value[p] >= threshold and (value[p] > 0 or strictness <= 0) for p in paths]
    held = [0] * len(nodes)
    for (node, t, _), c in zip(leafs, chosen):
        held[node.number] += len(t) if c else 0
    for node in reversed(nodes[1:]):
        held[node.parent.number] += held[node.number]
    inside, article = [False] * len(nodes), nodes[0]
    for node in nodes:  # parents first: the last that holds enough along one line of descent is the smallest
        if held[node.number] >= cover * held[0] and (node.parent is None or node.parent is article):
            article = node
    while article.parent and article.tag not in SECTIONS:
        article = article.parent
    named = article
    while named.parent and named.tag not in ("article", "main"):
        named = named.parent
    article = named if named.parent else article
    for node in nodes:
        inside[node.number] = node is article or bool(node.parent) and inside[node.parent.number]
    narrow = article.tag not in ("", "html", "body")
    return " ".join(t for (node, t, _), p, c in zip(leafs, paths, chosen) if inside[node.number] and (c or narrow and value[p] > 0 and value[p] >= within * threshold))


TEXTS = {"page_id": pa.int64(), "url": pa.string(), "text": pa.string(), "n_chars": pa.int64()}


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, main text and its length in code points."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [main_text(t.decode()) for t in texts(b, "html")]
            yield arrow_batch({"page_id": b.column(0), "url": b.column(1), "text": got, "n_chars": [len(t) for t in got]}, TEXTS)

    return pages.select(F.col("page_id").cast("bigint").alias("page_id"), F.col("url").cast("string").alias("url"), "html").mapInArrow(run, ddl(TEXTS))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
