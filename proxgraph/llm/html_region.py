"""Main text of pages by the maximum-scoring contiguous region.

A page is read once into tokens: words and tags. Words count for the region and tags against it, by weights that are
log ratios learnt from labelled pages; a linear scan finds the contiguous run of blocks of the greatest sum. Elements
that never hold the article (menus, footers, forms, scripts, notices, comments of readers ...) lie outside every region:
they are cut out of it wherever they stand. Words in class or id only make an element one of these if it is no main
element, holds none and no main heading inside one, and has at most half of the page's words; words of layout (header, menu,
sidebar ...) not inside a main element and not beside a word that names the article.

Labelled pages are those with exactly one ``article`` or ``main`` element: tokens in it are content, all others, those of
the elements cut out too, are not. The learnt weights depend on the kind of token (word; tag of text flow, lists, boxes, or
another), on whether it is in a link, and on where it stands: in such an element, on a page that has one but outside it, or on
a page without, for which the labelled pages count as if the element's tag were not there. On a page with such an element
each of its blocks scores above 0, so the region holds the element whole.

A fit reads the labelled ones among about ``sample`` pages, picked by a digest of id and address.

Text: character references decoded, white space inside a block made one space and trimmed, blocks in page order joined
by one line feed.

Edge cases: null and empty pages, and pages without words, give the empty text; unclosed tags and elements, stray ``<`` and
quotes, and comments that never end are read as browsers do, to the end of the page; very long and badly nested pages
are read in linear time; null ids and urls pass through; repeated rows give equal rows; an empty table gives no rows; other
columns, whatever their names, are not read.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from proxgraph.llm.shared import slices, texts_of

#: Elements whose text is never shown, or is raw.
RAW = frozenset("script style noscript template textarea title iframe object annotation annotation-xml metadata desc noembed noframes xmp".split())
#: Elements that never hold the article's text.
ASIDE = frozenset("nav footer aside form header menu dialog button select option fieldset head figure-ad".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
#: Words in class or id that mark adverts, notices, comments and the like, inside an article too.
MARKS = frozenset(
    "ad ads advert adverts advertisement advertising adbox sponsor sponsored promo promotion cookie cookies consent gdpr notice notification alert popup modal newsletter subscribe subscription "
    "signup login comment comments reply replies disqus discussion share sharing social related recommended".split()
)
#: Words in class or id that mark parts of a page's layout, and words that name the article beside them.
LAYOUT = frozenset("banner nav navbar navigation menu breadcrumb breadcrumbs sidebar side footer foot header masthead widget toolbar pagination pager skip search form tags".split())
NAMES = frozenset("article post entry story content body text main".split())
MAIN = frozenset(["article", "main"])
BLOCK = frozenset(
    "address article aside blockquote body br caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li "
    "main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead title tr ul".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Quotes hold a value only after an equals sign; elsewhere they are signs like others.
TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)"
    r"|<(/?)([a-zA-Z][^\s/>]*)((?:[^>=]|=\s*(?:\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z))?)*+)(?:>|\Z)|([^<]+|<)",
    re.S,
)
ATTRIBUTE = re.compile(r"([^\s=/\"'>]+)\s*=\s*(?:\"([^\"]*)\"?|'([^']*)'?|([^\s>]+))|([^\s=/\"'>]+)")
SPACE = re.compile(r"\s+")
#: Elements that a new one of the same kind closes.
CLOSES = {"p": ("p",), "li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
#: Elements that end the search for one to close.
BOUND = ("article", "main", "section", "div", "table", "ul", "ol", "dl", "body", "nav", "footer", "header", "aside", "form", "blockquote")
#: Kinds of tags; any other is a ``tag``.
KINDS = {n: k for k, names in {"flow": "p br h1 h2 h3 h4 h5 h6 blockquote pre figure figcaption hr", "list": "ul ol li dl dt dd menu", "box": "div section table tbody thead tr td th form aside nav header footer"}.items() for n in names.split()}
#: Counts from pages laid out like the common cases; the starting point that labelled pages add to.
PRIOR = {("word", "in", 0): (40, 4), ("word", "out", 0): (2, 40), ("word", "none", 0): (30, 6), ("word", "in", 1): (20, 10), ("word", "out", 1): (2, 40), ("word", "none", 1): (4, 20), ("tag", "in", 0): (10, 12), ("tag", "out", 0): (1, 40), ("tag", "none", 0): (8, 12), ("tag", "in", 1): (5, 8), ("tag", "out", 1): (1, 30), ("tag", "none", 1): (4, 20)}
PRIOR |= {(kind, place, link): (c, 20) if place == "none" else PRIOR["tag", place, link] for kind, c in (("flow", 16), ("list", 4), ("box", 8)) for place in ("in", "out", "none") for link in (0, 1)}
#: Pages that a fit reads, about.
SAMPLE = 20_000


def _is_aside(name: str, attributes: str, inside: bool) -> tuple[bool, bool]:
    """Whether an element is an aside for certain, and whether its class or id only says so."""
    if name in ASIDE:
        return True, False
    if name in ("html", "body", "main") or not attributes:
        return False, False
    marked = False
    for m in ATTRIBUTE.finditer(attributes):
        key = (m[1] or m[5] or "").lower()
        value = (m[2] or m[3] or m[4] or "").lower()
        if key == "hidden" or (key == "aria-hidden" and value == "true") or (key == "role" and value in ROLES):
            return True, False
        if key in ("class", "id") and name not in MAIN:
            for part in value.split():
                words = set(re.split(r"[^a-z]+", part))
                marked |= bool(words & MARKS) or bool(words & LAYOUT and not inside and not words & NAMES and part != "side-by-side")
        if key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value):
            return True, False
    return False, marked


class _Open:
    """Elements in force, with the places of each name, so that no search walks over the others."""

    def __init__(self):
        self.items: list[tuple[str, bool, int]] = []  # (name, aside, mark in force outside it)
        self.at: dict[str, list[int]] = {}

    def last(self, *names: str) -> int:
        return max((self.at[n][-1] for n in names if self.at.get(n)), default=-1)

    def push(self, name: str, aside: bool, mark: int) -> None:
        self.at.setdefault(name, []).append(len(self.items))
        self.items.append((name, aside, mark))

    def pop(self) -> tuple[str, bool, int]:
        item = self.items.pop()
        self.at[item[0]].pop()
        return item


def blocks_of(page: str, cut_out: bool = True) -> list[tuple[str, Counter, bool]]:
    """(text, counts of token kinds, inside a main element) of each block in page order; aside elements are left out, or with
    ``cut_out`` false stand as blocks outside.

    A tag is counted with the block that it opens or closes into.
    """
    open_ = _Open()
    aside = inside = links = mark = 0
    # Marks are elements that their class or id names an aside; mark 0 is the page. Which are cut is known at the page's end.
    parents, words, spared = [0], [0], [True]
    # (text, or none for a tag; words, or -1 at a block's end; kind of tag; in a link or inside; mark, or -1 in an aside)
    seen: list[tuple[str | None, int, str, int, int]] = []

    def flush() -> None:
        seen.append((None, -1, "", inside > 0 and not aside, -1 if aside else mark))

    def close(at: int) -> None:
        nonlocal aside, inside, links, mark
        while len(open_.items) > at:
            name, was_aside, mark = open_.pop()
            aside -= was_aside
            inside -= name in MAIN and not aside
            links -= name == "a"

    at, size = 0, len(page)
    while at < size:
        m = TOKEN.match(page, at)
        at = m.end()
        if m[4] is not None:
            if not aside or not cut_out:
                piece = html.unescape(m[4])
                n = len(piece.split())
                if not aside:
                    words[mark] += n
                seen.append((piece, n, "word", 1 if links else 0, -1 if aside else mark))
            continue
        if m[2] is None:
            continue
        name = m[2].lower()
        kind = KINDS.get(name, "tag")
        if m[1]:  # end tag: closes up to its element, if that is open
            if name in BLOCK:
                flush()
            found = open_.last(name)
            if found >= 0 and (name in ("body", "html", "main", "article", "section", "div") or found > open_.last(*MAIN)):
                close(found)
            if not aside or not cut_out:
                seen.append((None, 0, kind, 1 if links else 0, -1 if aside else mark))
            continue
        if name in RAW:
            if not m[3].rstrip().endswith("/"):
                end = re.compile(rf"</{re.escape(name)}\b[^>]*(?:>|\Z)", re.I).search(page, at)
                at = end.end() if end else size
            continue
        if name in BLOCK:
            flush()
        if name in CLOSES:
            found = open_.last(*CLOSES[name])
            if found > open_.last(*BOUND):
                close(found)
        if not aside or not cut_out:
            seen.append((None, 0, kind, 1 if links else 0, -1 if aside else mark))
        if name in VOID or m[3].rstrip().endswith("/"):
            continue
        certain, marked = _is_aside(name, m[3], inside > 0)
        if name == "header" and inside:  # the article's own heading
            certain = marked = False
        if name == "body" and aside:  # an unclosed head ends here
            close(0)
        inside += name in MAIN and not aside
        open_.push(name, certain, mark)
        aside += certain
        links += name == "a"
        if marked and not aside:
            parents.append(mark)
            words.append(0)
            spared.append(False)
            mark = len(parents) - 1
        if not aside and (name in MAIN or (name == "h1" and inside)):
            spared[mark] = True
    flush()
    for i in range(len(parents) - 1, 0, -1):
        words[parents[i]] += words[i]
        spared[parents[i]] |= spared[i]
    cut = [False]
    for i in range(1, len(parents)):
        cut.append(cut[parents[i]] or not (spared[i] or 2 * words[i] > words[0]))
    cut.append(True)  # asides, at -1

    out: list[tuple[str, Counter, bool]] = []
    text: list[str] = []
    tags = Counter()
    for piece, n, kind, flag, at in seen:
        if n < 0:
            joined = SPACE.sub(" ", "".join(text)).strip()
            text.clear()
            if joined:
                out.append((joined, tags, bool(flag) and (cut_out or not cut[at])))
                tags = Counter()
        elif cut[at] and cut_out:
            continue
        elif piece is None:
            tags[kind, flag] += 1
        else:
            text.append(piece)
            if n:
                tags["word", flag] += n
    return out


def _places(blocks: list[tuple[str, Counter, bool]]) -> list[str]:
    some = any(b[2] for b in blocks)
    return ["in" if b[2] else "out" if some else "none" for b in blocks]


def weights_from(counts: dict[tuple[str, str, int], tuple[int, int]]) -> dict[tuple[str, str, int], float]:
    """Log ratio of content to other tokens of each kind and place, with the starting counts; words are bounded above 0 off labelled places and tags below 0."""
    out = {}
    for key, (c0, o0) in PRIOR.items():
        c, o = counts.get(key, (0, 0))
        # Labelled counts are scaled to at most a hundred times the starting ones, so that both keep a say.
        scale = min(1.0, 100.0 * (c0 + o0) / max(1, c + o))
        value = math.log((c * scale + c0) / (o * scale + o0))
        out[key] = value if key[0] == "word" else min(value, -0.05)
    return out


def region(blocks: list[tuple[str, Counter, bool]], weights: dict[tuple[str, str, int], float]) -> tuple[int, int]:
    """[first, last) of the contiguous run of blocks with the greatest sum; of equal sums the earliest and longest."""
    best, best_at, total, first = 0.0, (0, 0), 0.0, 0
    for i, (place, (_, tokens, _)) in enumerate(zip(_places(blocks), blocks, strict=True)):
        # The tags before a block's words stand before it: a run may begin after them.
        words = sum(n * weights[kind, place, link] for (kind, link), n in tokens.items() if kind == "word")
        tags = sum(n * weights[kind, place, link] for (kind, link), n in tokens.items() if kind != "word")
        if place == "in":  # a short block of many tags, such as a heading, still belongs to its element
            words = max(words, 0.01 - tags)
        if total + tags <= 0:
            total, first, tags = 0.0, i, 0.0
        total += tags + words
        if total > best:
            best, best_at = total, (first, i + 1)
    return best_at


def extract(page: str | None, weights: dict[tuple[str, str, int], float]) -> str:
    blocks = blocks_of(page or "")
    a, b = region(blocks, weights)
    return "\n".join(t for t, _, _ in blocks[a:b])


def _count_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total: Counter = Counter()
    for batch in slices(batches, "html"):
        for page in texts_of(batch.column("html")):
            if len(re.findall(r"<(?:article|main)[\s>]", page, re.I)) == 1:
                blocks = blocks_of(page, cut_out=False)
                if any(b[2] for b in blocks):
                    for _, tokens, inside in blocks:
                        for (kind, link), n in tokens.items():
                            total[kind, link, inside] += n
    keys = list(total)
    yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.int32()), pa.array([k[2] for k in keys], pa.bool_()), pa.array([total[k] for k in keys], pa.int64())], names=["kind", "link", "inside", "n"])


def learn(pages: DataFrame, sample: int = SAMPLE) -> dict[tuple[str, str, int], float]:
    """Weights from the labelled ones among about ``sample`` pages; the aggregation returns at most twenty rows."""
    space = 1 << 30
    share = min(1.0, sample / max(1, pages.count()))
    some = pages if share == 1.0 else pages.where(F.pmod(F.xxhash64("page_id", "url"), F.lit(space)) < int(share * space))
    found = some.select("html").mapInArrow(_count_batches, "kind string, link int, inside boolean, n long").groupBy("kind", "link", "inside").agg(F.sum("n").alias("n")).collect()
    n = {(r.kind, r.link, r.inside): r.n for r in found}
    counts = {}
    for kind, _, link in PRIOR:
        inside, outside = n.get((kind, link, True), 0), n.get((kind, link, False), 0)
        counts |= {(kind, "in", link): (inside, 0), (kind, "out", link): (0, outside), (kind, "none", link): (inside, outside)}
    return weights_from(counts)


def _extract_batches(batches: Iterator[pa.RecordBatch], weights: dict) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, "html"):
        out = [extract(p, weights) for p in texts_of(batch.column("html"))]
        yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(out, pa.string()), pa.array([len(t) for t in out], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def main_text(pages: DataFrame, weights: dict | None = None) -> DataFrame:
    """Per page: page_id, url, text, n_chars."""
    weights = learn(pages) if weights is None else weights
    slim = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), "html")
    return slim.mapInArrow(lambda b: _extract_batches(b, weights), "page_id long, url string, text string, n_chars long")
