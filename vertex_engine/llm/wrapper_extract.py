"""Main text of web pages by wrappers: union-free regular expressions inferred for each host.

Pages of a host are aligned one after the other. A page is a stream of tags and texts, nested where tags balance; the
wrapper so far and the next page are aligned level by level. Where both have the same tag and classes they match; a div
or section without class that holds blocks is another place than one that holds text alone. Runs, also of groups of tags,
fold into a repeated group; what only one side has becomes optional; texts that differ become slots. A wrapper also sums up
how much text and link text each place holds. Wrappers merge, so every task folds the pages it reads and a host's few
partial wrappers are merged after the shuffle, in two steps: no host's pages meet in one task.

From its wrapper a host gets the place that holds most of the text in slots, and the texts that are constant at their
places. Landmarks (article or main) break ties: between places that hold each other, and where no place below the body
holds most. A page alone on its host is read at its landmarks. A page is read at that place without constant texts, and
without menus, headers, footers, sidebars, notices, adverts, forms and comments in it.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache
from hashlib import blake2b
from html import unescape

import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, materialise, small_batches, table

# Kinds of HTML elements.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = "script|style|noscript|template|textarea|iframe|svg|math|object|title"
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
DROPPED = frozenset("nav footer aside form button select option dialog menu head input fieldset audio video canvas".split())
LANDMARKS = frozenset("article main".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
CLOSES = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
BLOCKS_THAT_END_P = frozenset("address article aside blockquote div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
PLAIN = frozenset("div section".split())
SCOPES = frozenset("table ul ol dl article section div body main aside nav td th".split())
NOISE = frozenset("ad ads advert adverts advertisement advertising adsbygoogle sponsor sponsored sponsors promo promotion banner cookie cookies consent gdpr notice notices alert sidebar menu nav navbar navigation breadcrumb breadcrumbs share sharing social related recommended recommendations comment comments respond disqus footer newsletter subscribe subscription signup popup modal overlay pagination pager widget toolbar masthead skip paywall".split())
NOISE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar toolbar".split())

_TOKEN = re.compile(rf"(?is)<!--.*?(?:-->|\Z)|<[!?][^>]*>|<({RAW})\b(?:\"[^\"]*\"|'[^']*'|[^>\"'])*>.*?(?:</\1\s*>|\Z)|<(/?)([a-z][a-z0-9:-]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*)>|([^<]+|<)")
_ATTR = re.compile(r"(?is)([a-z-]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")


@dataclass
class Node:
    tag: str
    key: str = ""
    noise: bool = False
    children: list = field(default_factory=list)


def parse(html: str) -> Node:
    """A tree of a page's tags, with texts as strings. Tags that aren't closed end where HTML lets them end, or with what holds them. What is nested deeper than 400 levels stands side by side in the 400th, with all its texts."""
    root = Node("#page", "#page")
    stack = [root]
    for m in _TOKEN.finditer(html):
        text, name = m[5], m[3]
        if text is not None:
            stack[-1].children.append(text)
        elif name is None:
            continue
        elif m[2]:
            name = name.lower()
            for depth in range(len(stack) - 1, 0, -1):
                if stack[depth].tag == name:
                    del stack[depth:]
                    break
                if name in INLINE and stack[depth].tag not in INLINE:
                    break
        else:
            name = name.lower()
            node = _node(name, m[4])
            ends = CLOSES.get(name, set()) | ({"p"} if name in BLOCKS_THAT_END_P else set())
            for depth in range(len(stack) - 1, 0, -1) if ends else ():
                if stack[depth].tag in ends:
                    del stack[depth:]
                elif stack[depth].tag in SCOPES:
                    break
            stack[-1].children.append(node)
            if name not in INLINE and not node.noise:
                above = next(n for n in reversed(stack) if n.tag not in INLINE or n.noise)
                if above.key in PLAIN:
                    above.key += ".+"
            if name not in VOID and not m[4].rstrip().endswith("/"):
                if len(stack) < 400:
                    stack.append(node)
    return root


def _node(name: str, attributes: str) -> Node:
    if not attributes.strip():
        return Node(name, name, name in DROPPED)
    a = {x[1].lower(): x[2] or x[3] or x[4] or "" for x in _ATTR.finditer(attributes)}
    words = sorted(set(re.split(r"[\s_-]+", f"{a.get('class', '')} {a.get('id', '')}".lower())) - {""})
    noise = name in DROPPED or not NOISE.isdisjoint(words) or a.get("role", "").lower() in NOISE_ROLES or "hidden" in a or a.get("aria-hidden") == "true"
    # A page has one html and body, and classes with digits name single pages: neither tells places apart.
    classes = sorted(set(a.get("class", "").lower().split())) if name not in ("html", "body") else []
    return Node(name, ".".join([name, *(c for c in classes if not re.search("[0-9]", c))]), noise)


# --- wrappers


def print_of(text: str) -> str:
    """Stands for a whole text, white space made single: its hash and length."""
    return f"{blake2b(text.encode('utf-8', 'surrogatepass'), digest_size=8).hexdigest()}.{len(text)}"


@dataclass
class Wrapper:
    """A place in a host's pages: its tag and classes, pages that have it, text and link text below it, and prints of those of its own texts that all these pages have."""

    key: str
    pages: int = 1
    text: int = 0
    links: int = 0
    constants: frozenset = frozenset()
    repeated: bool = False
    noise: bool = False
    children: list[Wrapper] = field(default_factory=list)

    def pack(self) -> list:
        return [self.key, self.pages, self.text, self.links, sorted(self.constants), self.repeated, self.noise, [c.pack() for c in self.children]]

    @staticmethod
    def unpack(x: list) -> Wrapper:
        return Wrapper(*x[:4], frozenset(x[4]), *x[5:7], [Wrapper.unpack(c) for c in x[7]])

    def own(self) -> int:
        """Characters of its own texts."""
        return self.text - sum(c.text for c in self.children)

    def expression(self) -> str:
        """The regular expression: (...)+ repeats, (...)? is optional, * is a slot, and a constant text is its print."""
        known = sum(int(c.split(".")[1]) for c in self.constants) * self.pages
        own = "".join(f'"{c}"' for c in sorted(self.constants)) + ("*" if self.own() > known else "")
        inner = own + "".join(c.expression() + ("?" if c.pages < self.pages and not c.repeated else "") for c in self.children)
        body = inner if self.key == "()" else f"<{self.key}>{inner}</{self.key.split('.')[0]}>"
        return f"({body})+" if self.repeated else f"({body})"


def wrapper_of(node: Node) -> Wrapper:
    """The wrapper of a single page: inline tags are part of the text."""
    own, held, links, below = [], [], 0, []

    def flush() -> None:
        if text := " ".join("".join(held).split()):
            own.append(text)
        held.clear()

    def inside(n: Node, linked: bool) -> None:
        nonlocal links
        for c in n.children:
            if isinstance(c, str):
                held.append(c)
                links += len(" ".join(c.split())) * linked
            elif c.tag in INLINE and not c.noise:
                if c.tag == "br":
                    held.append(" ")
                inside(c, linked or c.tag == "a")
            else:
                flush()
                below.append(wrapper_of(c))

    inside(node, False)
    flush()
    return Wrapper(node.key, 1, sum(map(len, own)) + sum(c.text for c in below), links + sum(c.links for c in below), frozenset(map(print_of, own)), False, node.noise, fold(below))


def fold(items: list[Wrapper]) -> list[Wrapper]:
    """Runs of one place become one repeated place, runs of groups of any length a repeated group; shorter groups are folded first."""
    out: list[Wrapper] = []
    for w in items:
        if out and out[-1].key == w.key and w.key != "()":
            out[-1] = merge(out[-1], w, repeat=True)
        else:
            out.append(w)
    period = 1
    while 2 * (period := period + 1) <= len(out):
        i = 0
        while i + 2 * period <= len(out):
            if out[i].key != out[i + period].key:
                i += 1
                continue
            keys = [w.key for w in out[i : i + period]]
            n = 1
            while [w.key for w in out[i + n * period : i + (n + 1) * period]] == keys:
                n += 1
            if n > 1:
                group = [Wrapper("()", 1, sum(w.text for w in out[i + k * period : i + (k + 1) * period]), 0, frozenset(), False, False, out[i + k * period : i + (k + 1) * period]) for k in range(n)]
                one = group[0]
                for g in group[1:]:
                    one = merge(one, g, repeat=True)
                one.repeated = True
                out[i : i + n * period] = [one]
            i += 1
    return out


def merge(a: Wrapper, b: Wrapper, repeat: bool = False) -> Wrapper:
    """The wrapper that fits what a or b fits. With repeat, both stand in the same pages, which have the texts of either."""
    return Wrapper(a.key, max(a.pages, b.pages) if repeat else a.pages + b.pages, a.text + b.text, a.links + b.links, a.constants | b.constants if repeat else a.constants & b.constants, a.repeated or b.repeated or repeat, a.noise or b.noise, align(a.children, b.children, repeat))


def align(a: list[Wrapper], b: list[Wrapper], repeat: bool = False) -> list[Wrapper]:
    """Two levels merged along their longest common subsequence of places; what only one has stays, as an optional place."""
    if [w.key for w in a] == [w.key for w in b]:
        return [merge(x, y, repeat) for x, y in zip(a, b, strict=True)]
    n, m = len(a), len(b)
    best = [[0] * (m + 1) for _ in range(n + 1)]
    for i in range(n - 1, -1, -1):
        for j in range(m - 1, -1, -1):
            best[i][j] = best[i + 1][j + 1] + 1 if a[i].key == b[j].key else max(best[i + 1][j], best[i][j + 1])
    out, i, j = [], 0, 0
    while i < n or j < m:
        if i < n and j < m and a[i].key == b[j].key:
            out.append(merge(a[i], b[j], repeat))
            i, j = i + 1, j + 1
        elif j == m or i < n and best[i + 1][j] >= best[i][j + 1]:
            out.append(a[i])
            i += 1
        else:
            out.append(b[j])
            j += 1
    return out


def main_place(w: Wrapper) -> list[str]:
    """The keys from the page down to where most of the text in slots is, link text counted against it. Of landmarks on the way the innermost ends it."""
    least = w.pages / 2

    def score(x: Wrapper) -> float:
        if x.noise or x.key.split(".")[0] in ("head", "header"):
            return 0.0
        own = x.own() - 2 * max(0, x.links - sum(c.links for c in x.children))
        if x.pages > 2 and x.pages >= least:
            own -= sum(int(c.split(".")[1]) for c in x.constants) * x.pages
        return max(0, own) + sum(score(c) for c in x.children)

    path = []
    while True:
        path.append(w.key)
        total = score(w)
        child = max(w.children, key=score, default=None)
        if child is None or child.key.split(".")[0] in HEADINGS | {"p", "li", "td", "pre", "blockquote"} or child.repeated or child.key == "()" or score(child) < 0.7 * total or total == 0:
            marks = [k for k, key in enumerate(path) if key.split(".")[0] in LANDMARKS]
            return path[: marks[-1] + 1] if marks else path
        w = child


def constant_texts(w: Wrapper) -> dict[str, list[str]]:
    """Prints of constant texts by the keys down to their place. A place tells with three pages and half of the host's pages."""
    least, out = w.pages / 2, {}

    def walk(x: Wrapper, path: tuple) -> None:
        path = path if x.key == "()" else (*path, x.key)
        if x.noise:
            return
        if x.constants and x.pages > 2 and x.pages >= least:
            out.setdefault(" ".join(path), set()).update(x.constants)
        for c in x.children:
            walk(c, path)

    walk(w, ())
    return {k: sorted(v) for k, v in out.items()}


# --- reading a page


def _landmarks(node: Node, tag: str) -> list[Node]:
    """The outermost elements with this tag that aren't noise nor within noise."""
    out = []
    for c in node.children:
        if isinstance(c, Node) and not c.noise:
            out += [c] if c.tag == tag else _landmarks(c, tag)
    return out


def _follow(node: Node, path: list[str]) -> Node | None:
    """The outermost node that path leads to; inline tags on the way don't count, as in wrappers."""

    def find(n: Node, key: str) -> Node | None:
        for c in n.children:
            if isinstance(c, Node):
                if c.key == key and (c.tag not in INLINE or c.noise):
                    return c
                if c.tag in INLINE and not c.noise and (below := find(c, key)):
                    return below
        return None

    for key in path[1:]:
        node = find(node, key)
        if node is None:
            return None
    return node


def _paths(page: Node) -> dict[int, tuple]:
    """The keys down to each place of a page, by the node's id."""
    out = {}

    def walk(n: Node, path: tuple) -> None:
        for c in n.children:
            if isinstance(c, Node):
                below = path if c.tag in INLINE and not c.noise else (*path, c.key)
                out[id(c)] = below
                walk(c, below)

    out[id(page)] = (page.key,)
    walk(page, out[id(page)])
    return out


def blocks_of(region: Node, above: tuple = (), constants: dict[str, list[str]] | None = None) -> list[str]:
    """The texts of a region's blocks, character references decoded and white space made single.

    Without texts that are constants at their places; a constant heading stays if a text that isn't constant follows
    it. above are the keys down to the region.
    """
    out, held, known = [], [], constants or {}

    def flush(path: tuple, heading: bool) -> None:
        raw = " ".join("".join(held).split())
        held.clear()
        if text := " ".join(unescape(raw).split()):
            same = known.get(" ".join(path)) if known else None
            out.append((text, heading, bool(same) and print_of(raw) in same))

    def walk(node: Node, path: tuple, titles_only: bool, heading: bool) -> None:
        for c in node.children:
            if isinstance(c, str):
                if not titles_only:
                    held.append(c)
            elif c.noise:
                flush(path, heading)
            elif c.tag in INLINE:
                if c.tag == "br":
                    held.append(" ")
                walk(c, path, titles_only, heading)
            else:
                flush(path, heading)
                below = (*path, c.key)
                walk(c, below, (titles_only or c.tag == "header") and c.tag not in HEADINGS, heading or c.tag in HEADINGS)
                flush(below, heading or c.tag in HEADINGS)

    above = above or (region.key,)
    walk(region, above, False, region.tag in HEADINGS)
    flush(above, region.tag in HEADINGS)
    kept, follows = [], False
    for text, heading, constant in reversed(out):
        follows = not constant or heading and follows
        if follows:
            kept.append(text)
    return kept[::-1]


def extract(html: str, path: list[str] | None = None, constants: dict[str, list[str]] | None = None) -> str:
    """The main text of a page. path is where its host's wrapper has it; without one, or where the page lacks it or it is the body or more, landmarks tell, and then the page's own wrapper.

    A page that constants leave no text (its host's pages are all alike) keeps what it has.
    """
    page = parse(html)
    place = _follow(page, path) if path else None
    regions = [place] if place and place.tag not in ("#page", "html", "body") else [a for m in _landmarks(page, "main") for a in _landmarks(m, "article")] or _landmarks(page, "article") or _landmarks(page, "main")
    if not regions:
        regions = [place or _follow(page, main_place(wrapper_of(page))) or page]
    if constants:
        above = _paths(page)
        if texts := [t for r in regions for t in blocks_of(r, above[id(r)], constants)]:
            return "\n\n".join(texts)
    return "\n\n".join(t for r in regions for t in blocks_of(r))


# --- on Spark

_WRAPPER = "host string, part long, pages long, wrapper string"


def _fold_pages(batches: Iterator[pd.DataFrame], most: int = 2000) -> Iterator[pd.DataFrame]:
    part, held = TaskContext.get().partitionId(), {}

    def flush() -> pd.DataFrame:
        out = pd.DataFrame([(h, part, w.pages, json.dumps(w.pack())) for h, w in held.items()], columns=["host", "part", "pages", "wrapper"])
        held.clear()
        return out

    for b in batches:
        for host, html in zip(b["host"], b["html"], strict=True):
            w = wrapper_of(parse(html))
            held[host] = merge(held[host], w) if host in held else w
            if len(held) >= most:
                yield flush()
    yield flush()


def _merge_rows(pdf: pd.DataFrame) -> pd.DataFrame:
    rows = pdf.sort_values(["pages", "wrapper"], ascending=[False, True])
    merged = None
    for x in rows["wrapper"]:
        w = Wrapper.unpack(json.loads(x))
        merged = w if merged is None else merge(merged, w)
    return pd.DataFrame({"host": [rows["host"].iloc[0]], "part": [0], "pages": [merged.pages], "wrapper": [json.dumps(merged.pack())]})


def infer_wrappers(pages: DataFrame, host: str = "host", html: str = "html") -> DataFrame:
    """A wrapper for each host of all its pages: host, pages, wrapper (JSON, see Wrapper.pack)."""
    rows = pages.select(F.col(host).alias("host"), F.col(html).alias("html"))
    partial = rows.mapInPandas(_fold_pages, _WRAPPER).withColumn("salt", F.col("part") % 64)
    partial = partial.groupBy("host", "salt").applyInPandas(_merge_rows, _WRAPPER)
    return partial.groupBy("host").applyInPandas(_merge_rows, _WRAPPER).select("host", "pages", "wrapper")


@lru_cache(maxsize=64)
def _place(packed: str | None) -> tuple:
    return tuple(json.loads(packed)) if packed else (None, None)


def extract_pages(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html", most_hosts: int = 200_000, most_chars: int = 32 << 20) -> DataFrame:
    """key, url, text and n_chars of every page.

    Null and empty pages, and such without text, have the empty text. Pages without host are one host's. A page
    without tags is its own main text. Rows that repeat each give a row. The table of hosts of several pages, with
    places and constants, is broadcast up to ``most_hosts`` rows and ``most_chars`` characters; beyond, it is joined.
    """
    host = ascii_lower(F.regexp_extract(F.coalesce(F.col(url), F.lit("")), r"://([^/?#]*)", 1))
    rows = pages.select(F.col(key).alias("key"), F.col(url).alias("url"), F.coalesce(F.col(html), F.lit("")).alias("html"), host.alias("host"))

    def places(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            found = [Wrapper.unpack(json.loads(w)) for w in b["wrapper"]]
            yield pd.DataFrame({"host": b["host"], "place": [json.dumps([main_place(w), constant_texts(w)]) for w in found]})

    known = materialise(infer_wrappers(rows).where("pages > 1").mapInPandas(places, "host string, place string"), "places")
    size = known.agg(F.count("*").alias("hosts"), F.coalesce(F.sum(F.length("place")), F.lit(0)).alias("chars")).first()
    joined = rows.join(F.broadcast(known) if size.hosts <= most_hosts and size.chars <= most_chars else known.hint("merge"), "host", "left").select("key", "url", "html", "place")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            texts = [extract(h, *_place(p)) for h, p in zip(b["html"], b["place"], strict=True)]
            yield pd.DataFrame({"key": b["key"], "url": b["url"], "text": texts, "n_chars": [len(t) for t in texts]})

    out = joined.mapInPandas(run, f"key {pages.schema[key].dataType.simpleString()}, url string, text string, n_chars long")
    return out.withColumnRenamed("key", key)


def query(spark, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return extract_pages(table(spark, sf_dir, "pages"))
