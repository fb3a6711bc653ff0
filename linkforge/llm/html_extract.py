"""HTML extraction by tag-path ratios.

A page is read once by a tag scanner that keeps the path of open elements (an element whose class, id or role has a doubtful
word is a path of its own). For every path the text's length and its punctuation are summed and divided by how often the path
occurs; the two ratios are smoothed over the paths in page order, fused by multiplication, and paths over the threshold (the
smaller of the mean and a share of the largest fused ratio) are content. So the ratios decide
- where the main text is: in the `article` or `main` elements that hold most of the content paths' text, or else in the deepest
  element under which nearly all of it lies;
- what of it goes: a doubtful element in there (`tags`, `share`, `legal`, ..) whose path is not content, with all it holds.
Headings and short paragraphs can't be told from menu entries by ratios, so the rest of that element is taken whole. Elements
that say what they are leave without being weighed: by tag (script, style, nav, footer, form, ..) or by a plain word in class, id
or role (menu, advert, cookie, comments, ..).

Blocks are the runs of text between block-level tags; character references are decoded, white space in a block
becomes one space, ends are trimmed, and blocks are joined by \\n.

Defined results: null or empty html gives an empty text, as does a page without content. Tags that are never
closed end with the element around them; a page cut off at any place is read up to there. Where no path has
punctuation, the ratios say nothing: the named element is taken, if there is one. Equal rows give equal
rows. An empty table gives an empty result. Other columns are not read.
"""

from __future__ import annotations

import html as html_module
import re
from collections.abc import Iterator
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The kinds of elements.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template iframe object svg math canvas textarea title xmp".split())
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html "
    "legend li main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead tr ul caption search".split()
)
LEFT_OUT = frozenset("head nav aside footer form menu button select dialog header".split()) | RAW
#: Tags that an opening tag closes, up to the nearest of the second set.
IMPLIED = {
    **{t: (frozenset({"p"}), frozenset("article section div td th li blockquote body main aside".split())) for t in BLOCK - {"html", "body"}},
    "li": (frozenset({"li", "p"}), frozenset({"ul", "ol", "menu"})),
    "dt": (frozenset({"dt", "dd", "p"}), frozenset({"dl"})),
    "dd": (frozenset({"dt", "dd", "p"}), frozenset({"dl"})),
    "tr": (frozenset({"tr", "td", "th", "p"}), frozenset({"table", "tbody", "thead", "tfoot"})),
    "td": (frozenset({"td", "th", "p"}), frozenset({"tr", "table"})),
    "th": (frozenset({"td", "th", "p"}), frozenset({"tr", "table"})),
    "option": (frozenset({"option"}), frozenset({"select"})),
}
def _words(text: str) -> re.Pattern[str]:
    return re.compile(rf"(?:^|[\s_-])(?:{'|'.join(text.split())})(?=$|[\s_-])", re.I)


#: Words of class, id or role that say what isn't the article.
_PLAIN = _words(
    "ads? adverts? advertisements? advertising adsense adbox sponsor(?:ed)? promo(?:tion)?s? nav navbar navigation navbox menu menubar breadcrumbs? masthead topbar footer "
    "sidebar complementary contentinfo comments? commentlist disqus notices? cookies? consent gdpr popup modal alertdialog newsletter pagination pager"
)
#: Words that may as well be the article's own: the ratios decide.
_DOUBTFUL = _words(
    "banner side aside header search respond replies reply discussion overlay alert subscribe subscription signup login share sharing social related recommend(?:ed|ations)? widgets? "
    "toolbar tags copyright legal disclaimer form"
)
_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z))*)(?:>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"(?:^|\s)(class|id|role|hidden|aria-hidden)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?(?=\s|/|$)", re.I)
_PUNCTUATION = re.compile(r"[.,;:!?。，、；：！？…]")
_SPACE = re.compile(r"\s+")


class Chunk(NamedTuple):
    """A run of text: its tag path, the numbers of its open elements, its block's number, the text."""

    path: tuple[str, ...]
    elements: tuple[int, ...]
    block: int
    text: str


def _mark(attributes: str) -> str:
    """'out' for an element that says it isn't the article, '?' for one that may not be, else ''."""
    found = ""
    for name, a, b, c in _ATTRIBUTE.findall(attributes):
        value = a or b or c
        name = name.lower()
        if name == "hidden" or name == "aria-hidden" and value == "true":
            return "out"
        if name in ("class", "id", "role"):
            if _PLAIN.search(value):
                return "out"
            if _DOUBTFUL.search(value):
                found = "?"
    return found


def scan(page: str) -> tuple[list[Chunk], list[str]]:
    """(chunks of text that no element leaves out, the tag of each element by number)."""
    chunks: list[Chunk] = []
    tags: list[str] = []
    stack: list[tuple[str, int, bool]] = []  # tag, number, whether it is left out
    block, at, n = 0, 0, len(page)
    path: tuple[str, ...] = ()
    elements: tuple[int, ...] = ()

    def take(raw: str) -> None:
        if raw and not (stack and stack[-1][2]):
            chunks.append(Chunk(path, elements, block, html_module.unescape(raw)))

    while at < n:
        m = _TAG.search(page, at)
        if m is None:
            take(page[at:])
            break
        take(page[at : m.start()])
        at = m.end()
        if m[2] is None:
            if m[0].startswith("<![CDATA["):
                take(m[0][9:].removesuffix("]]>"))
            continue
        tag = m[2].lower()
        if tag in BLOCK or tag == "br":
            block += 1
        if m[1]:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == tag:
                    del stack[k:]
                    break
                if stack[k][0] in ("article", "main", "body", "td", "table") and tag not in ("body", "html", "article", "main", "table", "section", "div"):
                    break  # a stray end tag doesn't close what is around
        elif tag not in VOID:
            closes, within = IMPLIED.get(tag, (frozenset(), frozenset()))
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] in within:
                    break
                if stack[k][0] in closes:
                    del stack[k:]
            if m[3].endswith("/") and tag not in BLOCK and tag not in RAW:
                pass  # closed at once
            elif tag in RAW:
                end = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*>", re.I).search(page, at)
                at = end.end() if end else n
                continue
            else:
                structural = tag in ("html", "body", "article", "main")
                # a header within the article holds its title
                own = tag in LEFT_OUT and not (tag == "header" and any(t in ("article", "main") for t, _, _ in stack))
                mark = "" if structural else _mark(m[3])
                out = bool(stack and stack[-1][2]) or own or mark == "out"
                stack.append((tag, len(tags), out))
                tags.append(tag + mark.removeprefix("out"))
        path = tuple(tags[k] for _, k, _ in stack)
        elements = tuple(k for _, k, _ in stack)
    return chunks, tags


def path_ratios(chunks: list[Chunk], reach: int = 1) -> dict[tuple[str, ...], float]:
    """The fused ratio of every path, in page order: text length and punctuation an occurrence, smoothed and multiplied."""
    paths: dict[tuple[str, ...], list[int]] = {}
    for c in chunks:
        size = len(c.text.strip())
        if size:
            p = paths.setdefault(c.path, [0, 0, 0])
            p[0] += size
            p[1] += len(_PUNCTUATION.findall(c.text))
            p[2] += 1
    names = list(paths)
    length, signs = [paths[p][0] / paths[p][2] for p in names], [paths[p][1] / paths[p][2] for p in names]
    weights = [1.0 / (1 + abs(k)) for k in range(-reach, reach + 1)]

    def smooth(x: list[float]) -> list[float]:
        out = []
        for i in range(len(x)):
            near = [(x[i + k], weights[k + reach]) for k in range(-reach, reach + 1) if 0 <= i + k < len(x)]
            out.append(sum(v * w for v, w in near) / sum(w for _, w in near))
        return out

    return {p: a * b for p, a, b in zip(names, smooth(length), smooth(signs), strict=True)}


def content_paths(ratios: dict[tuple[str, ...], float]) -> set[tuple[str, ...]]:
    if not ratios:
        return set()
    threshold = min(sum(ratios.values()) / len(ratios), 0.25 * max(ratios.values()))
    return {p for p, r in ratios.items() if r >= threshold}


def _container(chunks: list[Chunk], tags: list[str], content: set[tuple[str, ...]]) -> set[int]:
    """The numbers of the elements whose text is the main text, -1 for the page."""
    sizes: dict[int, int] = {}
    total, inside = 0, {"article": 0, "main": 0}
    for c in chunks:
        if c.path in content:
            size = len(c.text.strip())
            total += size
            for name in inside:
                inside[name] += size if name in c.path else 0
            for e in c.elements:
                sizes[e] = sizes.get(e, 0) + size
    if not total:
        return set()
    for name, size in inside.items():
        if 2 * size > total:
            return {e for e in sizes if tags[e] == name}
    # elements are numbered as they open: the last that holds nearly all is the deepest
    deep = [e for e, s in sizes.items() if s >= 0.9 * total]
    return {max(deep)} if deep else {-1}


def extract(page: str | None) -> str:
    """The main text of a page."""
    if not page:
        return ""
    chunks, tags = scan(page)
    content = content_paths(path_ratios(chunks))
    if any(c.path in content and _PUNCTUATION.search(c.text) for c in chunks):
        kept = _container(chunks, tags, content)
    else:  # the ratios say nothing
        kept = {k for k, t in enumerate(tags) if t == "article"} or {k for k, t in enumerate(tags) if t == "main"}
        content = {c.path for c in chunks}
    blocks: dict[int, list[str]] = {}
    for c in chunks:
        if (-1 in kept or not kept.isdisjoint(c.elements)) and (c.path in content or not any(t.endswith("?") for t in c.path)):
            blocks.setdefault(c.block, []).append(c.text)
    lines = (_SPACE.sub(" ", "".join(b)).strip() for b in blocks.values())
    return "\n".join(x for x in lines if x)


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part = batch.slice(at, 256)
            text = [extract(x) for x in part.column(2).to_pylist()]
            yield pa.record_batch([part.column(0), part.column(1), pa.array(text, pa.string()), pa.array([len(x) for x in text], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def extract_pages(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) of every row of (page_id, url, html)."""
    picked = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return picked.mapInArrow(_extract, "page_id long, url string, text string, n_chars long")
