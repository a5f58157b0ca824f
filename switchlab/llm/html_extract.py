"""Main text of web pages by two-pass block rules (operator 8).

A page is cut into blocks at block-level tags. The first pass looks at each
block's length, stop-word density and link density: mostly links is poor, a long
block with many stop words good, a shorter one near good, a long one with hardly
any stop word poor, and one of a few words undecided. Where a block stands is one
more input: an element that never holds main text (navigation, footer, form) or
whose name says so (every part of a class or id is a word for such parts, as in
``cookie-notice``, but not in ``side-effects``) is out, whatever its density; a
name that may be either (related, search, share) only asks for a good block. In
an article or main element near good blocks are in, too. The second pass gives
undecided blocks the label of the nearest decided neighbours, those of the same
article first, by one sweep from either end; where both sides are as near and
differ, a heading goes with what follows, another block is out, or in within an
article. A page where no block is good
takes its near good ones.

One Arrow pass, no exchange; each page is handled alone and whole, in time that
is linear in its length. Defined cases: null html is empty (empty text); broken
markup ends at the page's end; nesting may be of any depth; repeated rows give
repeated results; other columns are ignored; an empty table gives no row.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# fixed values: frequent function words of four languages
STOP_WORDS = frozenset(
    """the of and to in a is that for it as was with be by on not he his but at are this have from or had an they which
    el la de que y en un una los las se del por con no su para es al lo como más o pero sus le ha me si sin sobre este
    der die und in den von zu das mit sich des auf für ist im dem nicht ein eine als auch es an werden aus er hat dass sie
    le la les et des un une du est que dans qui par pour au il sur pas plus ne ce avec sont son se""".split()
)
BLOCKS = frozenset("address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hr html legend li link main menu nav ol option p pre section select summary table tbody td tfoot th thead title tr ul br".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
OUT_TAGS = frozenset("nav footer aside form menu dialog head button select fieldset".split())
# fixed values: parts of names. OUT tells a part that is never main text, MAYBE one that often is not, NEUTRAL says nothing
OUT_PARTS = frozenset("ad ads advert adverts advertisement advertising adsense sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices popup modal overlay menu nav navbar navigation breadcrumb breadcrumbs sidebar footer comment comments commentlist replies reply respond disqus newsletter subscribe subscription login signup register toolbar pagination pager skip alert warning disclaimer".split())
MAYBE_PARTS = frozenset("side widget widgets share sharing social related recommended search".split())
NEUTRAL_PARTS = frozenset("top bottom left right header main site page box block bar list item items area wrap wrapper container content section inner outer form link links post posts article articles user reader buttons button text title more col column row panel group module global primary secondary sticky fixed mobile desktop icon icons tags the to us".split())
HEAD_PARTS = frozenset("header masthead topbar".split())
ARTICLE_PARTS = frozenset("article main content post entry story".split())
_ARTICLE = re.compile(r"<(?:article|main)\b", re.I)
_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)"
    r"|<(?P<raw>script|style|noscript|template|textarea|svg|iframe|canvas)\b[^>]*>.*?(?:</(?P=raw)\s*>|\Z)"
    r"|<(?P<end>/?)(?P<tag>[a-zA-Z][a-zA-Z0-9:-]*)(?P<attrs>(?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>"
    r"|<(?P<end2>/?)(?P<tag2>[a-zA-Z][a-zA-Z0-9:-]*)[^>]*>"
    r"|<[!?/][^>]*>"
    r"|(?P<text>[^<]+|<)",
    re.S | re.I,
)
_NAME = re.compile(r"(?:^|\s)(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_PART = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])")

HERE, MAYBE, OUTSIDE = 0, 1, 2  # what place tells


@dataclass
class Block:
    text: str
    linked: int
    place: int
    article: int  # number of the innermost article or main element, 0 outside
    heading: bool = False
    label: str = ""


@dataclass(frozen=True)
class BlockRules:
    links: float = 0.5
    short: int = 10  # words
    long: int = 25
    stop: float = 0.3
    least: float = 0.1


def names_in(attrs: str | None) -> list[frozenset[str]]:
    """The parts of each name in an element's class, id and role."""
    found = " ".join("".join(x) for x in _NAME.findall(attrs or "")).split()
    return [frozenset(x.lower() for x in _PART.findall(name)) for name in found]


def place_of(names: list[frozenset[str]]) -> int:
    """OUTSIDE if all parts of a name are such words and one tells it, MAYBE if one may tell it."""
    place = HERE
    for parts in names:
        if parts and parts <= OUT_PARTS | MAYBE_PARTS | NEUTRAL_PARTS:
            place = max(place, OUTSIDE if parts & OUT_PARTS else MAYBE if parts & MAYBE_PARTS else HERE)
    return place


def blocks(page: str | None) -> list[Block]:
    out: list[Block] = []
    stack: list[tuple[str, int, int]] = [("", HERE, 0)]  # tag, place, article
    open_at: dict[str, list[int]] = {}  # levels of each open tag
    text: list[str] = []
    linked = links = articles = 0
    named = not _ARTICLE.search(page or "")  # without such an element, names tell the article
    own = HERE  # what the block's own tag is named as

    def close() -> None:
        nonlocal linked, own
        if text:
            whole = " ".join(html.unescape("".join(text)).split())
            if whole:
                out.append(Block(whole, linked, max(stack[-1][1], own), stack[-1][2], stack[-1][0] in HEADINGS))
            text.clear()
        linked, own = 0, HERE

    for m in _TOKEN.finditer(page or ""):
        if (t := m["text"]) is not None:
            text.append(t)
            if links:
                linked += len(t.strip())
            continue
        tag = (m["tag"] or m["tag2"] or "").lower()
        if not tag:
            if m["raw"] and m["raw"].lower() != "svg":
                text.append(" ") if text else None
            continue
        if tag == "a":
            links = max(0, links + (-1 if m["end"] or m["end2"] else 1))
            continue
        if tag not in BLOCKS:
            continue
        if tag == "br":
            text.append(" ")
            continue
        close()
        if tag in VOID:
            continue
        if m["end"] or m["end2"]:
            if open_at.get(tag):
                for gone in range(len(stack) - open_at[tag][-1]):
                    open_at[stack.pop()[0]].pop()
                links = 0
            continue
        names = names_in(m["attrs"])
        if tag in ("p", "option", "dd", "dt") or tag in ("li", "tr", "td", "th") and not m["attrs"]:
            own = place_of(names)
            continue  # often left unclosed: a block, but no level
        _, place, article = stack[-1]
        said = place_of(names) if tag not in ("html", "body", "article", "main") else HERE
        if tag in ("article", "main") or named and not article and said == HERE and any(parts & ARTICLE_PARTS and parts <= ARTICLE_PARTS | NEUTRAL_PARTS for parts in names):
            articles += 1
            article = articles
        place = OUTSIDE if tag in OUT_TAGS else max(place, said)
        if not article and (tag == "header" or tag not in ("html", "body") and any(parts & HEAD_PARTS and parts <= HEAD_PARTS | NEUTRAL_PARTS for parts in names)):
            place = OUTSIDE
        open_at.setdefault(tag, []).append(len(stack))
        stack.append((tag, place, article))
    close()
    return out


def density(b: Block, rules: BlockRules) -> str:
    """good, near, poor or short, by length, stop words and links alone."""
    words = b.text.lower().split()
    if b.linked > rules.links * len(b.text):
        return "poor"
    if len(words) < rules.short:
        return "short"
    stop = sum(w.strip(".,;:!?\"'()") in STOP_WORDS for w in words) / len(words)
    if stop < rules.least:
        return "sparse"
    return "good" if len(words) >= rules.long and stop >= rules.stop / 2 or stop >= rules.stop and len(words) >= 2 * rules.short else "near"


def first_pass(b: Block, rules: BlockRules) -> tuple[str, str]:
    """The label, empty if undecided, and what its density says."""
    kind = density(b, rules)
    if b.place == OUTSIDE or kind == "poor":
        return "out", kind
    if b.place == MAYBE and not b.article:
        return ("in" if kind == "good" else "out"), kind
    if kind == "good":
        return "in", kind
    if kind == "short" or b.place == MAYBE:
        return "", kind
    if b.article:
        return "in", kind
    return ("" if kind == "near" else "out"), kind


def label(found: list[Block], rules: BlockRules = BlockRules()) -> list[Block]:
    """Both passes; every block gets ``in`` or ``out``."""
    first = [first_pass(b, rules) for b in found]
    if not any(x == "in" for x, _ in first):
        first = [("in" if not x and kind == "near" else x, kind) for x, kind in first]
    n = len(found)

    def sweep(order: range) -> list[tuple[int, str]]:
        """For each block the distance and label of the last decided one in this direction."""
        last: dict[int, tuple[int, str]] = {}  # by article; 0 holds all blocks
        near = [(n + 1, "")] * n
        for i in order:
            b, (x, _) = found[i], first[i]
            at, told = last.get(b.article, (-1, ""))
            if told:
                near[i] = abs(i - at), told
            if x:
                last[0] = i, x
                if b.article and b.place != OUTSIDE:
                    last[b.article] = i, x
        return near

    for b, (x, _), left, right in zip(found, first, sweep(range(n)), sweep(range(n - 1, -1, -1)), strict=True):
        unsure = "in" if b.article else "out"
        tie = right[1] if b.heading else unsure
        b.label = x or (tie if left[0] == right[0] and left[1] != right[1] else min(left, right)[1] or unsure)
    return found


def main_text(page: str | None, rules: BlockRules = BlockRules()) -> str:
    return " ".join(b.text for b in label(blocks(page), rules) if b.label == "in")


def extract(pages: DataFrame, rules: BlockRules = BlockRules()) -> DataFrame:
    """page_id, url, text, n_chars of every row of ``pages`` (page_id, url, html)."""
    kinds = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(0, b.num_rows, 256):
                piece = b.slice(k, 256)
                texts = [main_text(h, rules) for h in piece.column("html").to_pylist()]
                yield pa.RecordBatch.from_arrays([piece.column("page_id"), piece.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], schema=kinds)

    return pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")
