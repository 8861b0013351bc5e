"""Main-text extraction by the distribution of text over line blocks.

Markup is stripped to lines (one per block element), each with its text, how much of it is link text
and how many container borders stand before it; borders are blank lines of the curve, as are lines of
links.  Sums of text length over a sliding window of lines give the curve; where it surges above the
threshold a stretch of main text stands, from the curve's last rise out of nothing to its next dive to
nothing, and all lines between are kept but for short outer blocks.  Elements whose role is stated by
tag, role or class (navigation, adverts, forms, comments, ...) are stripped with the markup; nothing
else is taken from tags: article and main elements count as borders like any other container.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Element names of the markup language by their role.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title iframe svg math canvas object select".split())
DROPPED = frozenset("nav header footer aside form button fieldset dialog menu head audio video map datalist".split()) | RAW
INLINE = frozenset(
    "a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split()
)
CONTAINERS = frozenset("article main section div center body".split())
MAIN = frozenset("article main h1".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
PARAGRAPH_ENDS = frozenset(
    "address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split()
)

# Words in class or id that name a part beside the article.
BESIDE = frozenset(
    """nav navbar navigation menu menubar breadcrumb breadcrumbs header masthead topbar footer sidebar side aside rail widget widgets ad ads
    advert adverts advertisement advertising banner sponsor sponsored promo promotion cookie cookies consent gdpr notice notices alert popup
    modal overlay newsletter subscribe subscription signup login search form share sharing social related recommended recommendations comment
    comments commentlist disqus respond reply replies discussion pagination pager legal copyright disclaimer toolbar contentinfo
    complementary dialog""".split()
)
BARE = frozenset("has with no without".split())
TOKEN = re.compile(r"<!--.*?(?:-->|$)|<!\[CDATA\[.*?(?:\]\]>|$)|<[!?][^>]*(?:>|$)|<(/?)([A-Za-z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^'\">])*)(?:>|$)", re.S)
ATTRIBUTE = re.compile(r"([^\s=\"'/>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.S)
ASIDE_ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog alert menu menubar toolbar form".split())


@dataclass(frozen=True)
class BlockSpec:
    window: int = 3
    """Lines in a sliding window."""
    surge: int = 40
    """Characters of a window that open a stretch of main text."""
    link_share: float = 0.6
    """A line with at least this share of link text counts as empty."""
    edge: int = 160
    edge_share: float = 0.3
    """An outer block of a stretch goes if it has no heading, fewer than ``edge`` characters and less
    than this share of the greatest block's."""


@dataclass(frozen=True)
class Line:
    text: str
    linked: int
    """Characters of link text."""
    borders: int
    """Container borders since the line before; a stripped element counts as many."""
    heading: bool


STRIPPED = 9  # borders that a stripped element stands for


def _set_aside(name: str, attributes: str, by_class: bool) -> int:
    """0: stays; 1: stripped for its tag or role; 2: for its class or id."""
    if name in DROPPED:
        return 1
    if not attributes or name in ("body", "html"):
        return 0
    beside = 0
    for key, a, b, c in ATTRIBUTE.findall(attributes):
        key, value = key.lower(), a or b or c
        if key == "hidden" or (key == "aria-hidden" and value == "true"):
            return 1
        if key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
            return 1
        if key == "role" and value.lower() in ASIDE_ROLES:
            return 1
        if by_class and key in ("class", "id") and any(map(_names_beside, value.split())):
            beside = 2
    return beside


def _names_beside(word: str) -> bool:
    parts = re.sub(r"([a-z])([A-Z])", r"\1-\2", word).lower().replace("_", "-").split("-")
    return parts[0] not in BARE and not BESIDE.isdisjoint(parts)


def lines_of(page: str) -> list[Line]:
    """Every line of text that is not stripped, in page order.

    Names of class and id are believed unless they would strip most of the text and with it a main
    element or heading, as those of a wrapper around everything do.
    """
    lines, lost = _parse(page, True)
    return _parse(page, False)[0] if lost > sum(len(x.text) - x.linked for x in lines) else lines


def _parse(page: str, by_class: bool) -> tuple[list[Line], int]:
    """Lines, and characters (links left out) that were stripped for a class or id alone.

    The latter are 0 where no main element and no heading was among what was stripped.
    """
    out: list[Line] = []
    open_: list[tuple[str, int]] = []
    text: list[str] = []
    state = {"linked": 0, "aside": 0, "named": 0, "anchor": 0, "borders": 0, "heading": 0, "lost": 0, "main": 0}

    def flush() -> None:
        line = " ".join("".join(text).split())
        if line:
            out.append(Line(line, state["linked"], state["borders"], state["heading"] > 0))
            state["borders"] = 0
        text.clear()
        state["linked"] = 0

    def say(raw: str) -> None:
        if not raw:
            return
        if state["aside"]:
            if state["named"] == state["aside"] and not state["anchor"]:
                state["lost"] += len(raw.strip())
            return
        plain = html.unescape(raw) if "&" in raw else raw
        text.append(plain)
        if state["anchor"]:
            state["linked"] += len(plain.strip())

    def turn(name: str, aside: int, step: int) -> None:
        state["aside"] += step * (aside > 0)
        state["named"] += step * (aside == 2)
        state["anchor"] += step * (name == "a")
        state["heading"] += step * (name in HEADINGS)
        state["borders"] += STRIPPED if aside else name in CONTAINERS

    def close() -> str:
        name, aside = open_.pop()
        turn(name, aside, -1)
        return name

    at, end = 0, len(page)
    while at < end:
        m = TOKEN.search(page, at)
        if m is None:
            say(page[at:])
            break
        say(page[at : m.start()])
        at = m.end()
        name = (m[2] or "").lower()
        if not name:
            if m[0].startswith("<![CDATA["):
                say(html.escape(m[0][9:].removesuffix("]]>")))
            continue
        if name not in INLINE:
            flush()
        if m[1]:
            if any(n == name for n, _ in open_):
                while close() != name:
                    pass
            continue
        if name in VOID or m[3].endswith("/") and name not in RAW:
            continue
        if name in RAW:
            ending = re.compile(rf"</{re.escape(name)}\b[^>]*(?:>|$)", re.I).search(page, at)
            at = ending.end() if ending else end
            continue
        if name in PARAGRAPH_ENDS or name in ("li", "dt", "dd", "tr", "td", "th", "option"):
            same = {"p"} if name in PARAGRAPH_ENDS else {name, "p"}
            for depth in range(len(open_) - 1, -1, -1):
                n = open_[depth][0]
                if n in same:
                    while len(open_) > depth:
                        close()
                    break
                if n not in INLINE and n != "p":
                    break
        aside = _set_aside(name, m[3], by_class)
        open_.append((name, aside))
        turn(name, aside, 1)
        state["main"] += state["named"] > 0 and state["named"] == state["aside"] and name in MAIN
    flush()
    return out, state["lost"] if state["main"] else 0


def _curve(lines: list[Line], spec: BlockSpec) -> tuple[list[int], list[int]]:
    """Weights with the number of their line; blank lines have weight 0 and number -1."""
    weight, number = [], []
    for i, x in enumerate(lines):
        blanks = min(x.borders, spec.window) if i else 0
        weight += [0] * blanks + [0 if x.linked and x.linked >= len(x.text) * spec.link_share else len(x.text)]
        number += [-1] * blanks + [i]
    return weight, number


def stretches(lines: list[Line], spec: BlockSpec = BlockSpec()) -> list[range]:
    """Line ranges of main text: around each surge of the curve, between dives to nothing."""
    weight, number = _curve(lines, spec)
    sums = [sum(weight[i : i + spec.window]) for i in range(len(weight))]
    out, i = [], 0
    while i < len(sums):
        if sums[i] < spec.surge:
            i += 1
            continue
        start = i  # surge: enough text ahead
        while start and sums[start - 1]:
            start -= 1  # back to where the curve left the ground
        while i < len(sums) and sums[i]:
            i += 1  # until a whole window holds nothing: the dive
        told = [number[j] for j in range(start, i) if weight[j]]
        out.append(range(told[0], told[-1] + 1))
    return out


def _without_edges(lines: list[Line], found: range, spec: BlockSpec) -> range:
    """``found`` without the short outer blocks that a border cuts off from much greater ones."""
    cuts = [found.start, *(j for j in found[1:] if lines[j].borders), found.stop]
    blocks = [range(i, j) for i, j in zip(cuts, cuts[1:], strict=False)]
    size = [sum(len(lines[j].text) for j in b) for b in blocks]
    least = min(spec.edge, spec.edge_share * max(size))
    edge = [n < least and not any(lines[j].heading for j in b) for n, b in zip(size, blocks, strict=True)]
    first, last = edge.index(False), len(edge) - 1 - edge[::-1].index(False)
    return range(blocks[first].start, blocks[last].stop)


def main_text(page: str | None, spec: BlockSpec = BlockSpec()) -> str:
    """Blocks of the article, white space made single, joined by one newline."""
    lines = lines_of(page or "")
    kept = [lines[j].text for found in stretches(lines, spec) for j in _without_edges(lines, found, spec)]
    if not kept:  # no surge: a page of few words
        weight, number = _curve(lines, spec)
        kept = [lines[j].text for w, j in zip(weight, number, strict=True) if w]
    return "\n".join(kept)


def extract(pages: DataFrame, html_col: str = "html", out: str = "text", spec: BlockSpec = BlockSpec()) -> DataFrame:
    """``pages`` with a column ``out``; null or empty markup gives the empty string.

    A column of that name is replaced; all others stay.  Rows are independent: repeated rows give
    repeated results, an empty table an empty one.  A very long page is one value, read whole.
    """

    @F.pandas_udf("string")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for batch in batches:
            yield pd.Series([main_text(x if isinstance(x, str) else "", spec) for x in batch], dtype=object)

    return pages.withColumn(out, run(F.col(html_col)))


def op5_htmltext(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    return extract(pages).select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))
