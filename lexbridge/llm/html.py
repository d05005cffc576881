"""Main text of web pages by line-block distribution.

Markup is stripped into lines, one per block, and a line's weight is the length of its text.  Markup only marks lines:
lines of boilerplate (by element, role or class word), lines that are mostly links, and lines outside the article or
main element where a page has one weigh nothing.  Weights are summed over a sliding window of ``WINDOW`` lines.  Text
starts where the sum surges to ``SURGE`` characters or more, reaches back to where it began to rise, and ends where it
dives to zero; the lines between that weigh something are kept.  If no window has that many, the heaviest stretch is.
Stretches that never surge are captions, bylines and the like between boilerplate, and go.

Defined results: null or empty html gives the empty text; markup that ends in the middle of a tag or an element is read
as far as it goes; a page whose class words mark all of its text is read without them; nothing is cut off or dropped by
length; repeated rows are read alike; an empty table gives an empty one; other columns are ignored.
"""

from __future__ import annotations

import html
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexbridge.storage import small_batches

WINDOW, SURGE = 3, 86
_RAW = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<(script|style|textarea|title)(?![\w:-])[^>]*(?<!/)>.*?(?:</\1\s*>|\Z)", re.S | re.I)
_UNREAD = re.compile(r"<(noscript|template|svg|iframe|object|select)(?![\w:-])[^>]*(?<!/)>", re.I)
_TAG = re.compile(r"<(/?)([a-zA-Z][\w:-]*)((?:[^<>\"']|\"[^\"]*\"|'[^']*')*)>|<[!?/][^>]*(?:>|\Z)|<(?=[a-zA-Z])[^<>]*\Z")
_ATTR = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
# Elements that end a line, elements that are never main text, and class or role words that mark such.
_BLOCK = frozenset("address article aside blockquote body canvas caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead tr ul".split())
_BOILERPLATE = frozenset("nav footer aside form button dialog menu label input fieldset".split())
_MARKED = frozenset("ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner nav navbar navigation menu sidebar side footer header masthead breadcrumb breadcrumbs comment comments disqus respond replies cookie cookies consent notice notices alert share sharing social related recommended subscribe newsletter signup login popup modal overlay widget search pagination pager toolbar skip contentinfo complementary".split())
_CONTENT = frozenset("article post entry story page content main text section title".split())  # their own header is content
_NOT = frozenset("no not without has with is".split())  # words that speak of a box that is elsewhere or absent
_HOLDS = _BLOCK - {"p", "hr"}  # elements whose end is needed to know where boilerplate ends
_INLINE = frozenset("span a b i em strong small font u s label button".split())


def _marked(attributes: str) -> bool:
    """Whether a class, id or role says boilerplate: one of the fixed words, by itself or as a part of a longer name."""
    for m in _ATTR.finditer(attributes):
        for name in (m[2] or m[3] or m[4] or "").split():
            parts = [p.lower() for p in re.findall(r"[A-Z]?[a-z]+|[A-Z]+", name)]
            found = _MARKED.intersection(parts)
            if found and not _NOT.intersection(parts[:1]) and not (found == {"header"} and _CONTENT.intersection(parts)):
                return True
    return False


def _without_unread(page: str) -> str:
    """``page`` without embedded elements; one that has no end tag ends where its parent ends."""
    out, at = [], 0
    while m := _UNREAD.search(page, at):
        opened: list[str] = []
        end = len(page)
        for t in _TAG.finditer(page, m.end()):
            name = (t[2] or "").lower()
            if name and not t[1]:
                opened.append(name)
            elif name == m[1].lower():
                end = t.end()
                break
            elif name and name not in opened:
                end = t.start()
                break
            elif name:
                del opened[len(opened) - 1 - opened[::-1].index(name) :]
        out += [page[at : m.start()], " "]
        at = end
    return "".join(out) + page[at:]


def lines_of(page: str, classes: bool = True) -> list[tuple[str, int, bool]]:
    """(text, characters of link text, whether inside a main element) of each block; a box of boilerplate is blank lines.

    ``classes`` says whether class words mark boilerplate.  A box inside the main element is one blank line, so that it
    does not by itself part the text around it; elsewhere it is as many as the window has.
    """
    page = _without_unread(_RAW.sub(" ", page))
    out: list[tuple[str, int, bool]] = []
    stack: list[str] = []
    hidden = main = link = 0  # stack heights where boilerplate and the main element began; characters of links
    in_link = within = False
    parts: list[str] = []

    def end_line() -> None:
        nonlocal link
        if parts and (text := " ".join("".join(parts).split())):
            out.append((text, link, main > 0))
        parts.clear()
        link = 0

    def blank(closes: bool = False) -> None:
        if not within and not (main and closes):
            out.extend([("", 0, main > 0)] * (1 if main else WINDOW))

    at = 0
    for m in _TAG.finditer(page):
        if m.start() > at and not hidden:
            text = html.unescape(page[at : m.start()])
            parts.append(text)
            link += len(text.strip()) * in_link
        at = m.end()
        if not (name := (m[2] or "").lower()):
            continue
        closing = bool(m[1])
        if name in _BLOCK:
            if not hidden:
                end_line()
        elif name == "br":
            parts.append(" ")
        if name == "a":
            in_link = not closing
        if name not in _HOLDS and not (name in _INLINE or name in _BOILERPLATE):
            continue
        if closing:
            if name in stack:
                while stack:
                    top = stack.pop()
                    if hidden > len(stack):
                        hidden = 0
                        blank(closes=True)
                    if main > len(stack):
                        main = 0
                    if top == name:
                        break
            continue
        if (m[3] or "").rstrip().endswith("/") or name in ("input", "hr"):
            continue
        if name in ("li", "td", "th", "tr", "dd", "dt", "option") and stack and stack[-1] == name and not hidden:
            stack.pop()
        stack.append(name)
        if not hidden:
            marked = classes and _marked(m[3] or "")
            if name in _BOILERPLATE or (name == "header" and not main) or (name not in ("body", "html", "article", "main") and marked) or (name == "article" and main and marked):
                within = name in _INLINE and bool(parts)  # a button in a paragraph does not end it
                if not within:
                    end_line()
                hidden = len(stack)
                blank()
            elif name in ("article", "main") and not main:
                main = len(stack)
    if not hidden and at < len(page):
        parts.append(html.unescape(page[at:]))
    end_line()
    return out


def weights(lines: list[tuple[str, int, bool]]) -> np.ndarray:
    """Characters of each line, 0 for lines that are marked as no main text."""
    inside = any(main and text for text, _, main in lines)
    return np.array([len(text) if (main if inside else link <= 0.5 * len(text)) else 0 for text, link, main in lines], np.int64)


def stretches(weight: np.ndarray, window: int = WINDOW, surge: int = SURGE) -> list[tuple[int, int]]:
    """(first line, line after the last) of each stretch to keep: from where window sums rise, through a surge, to the dive."""
    if not weight.any():
        return []
    total = np.convolve(np.concatenate([weight, np.zeros(window, np.int64)]), np.ones(window, np.int64))[window - 1 : window - 1 + len(weight)]
    edge = np.flatnonzero(np.diff(np.concatenate([[0], (total > 0).astype(np.int8), [0]])))
    runs = list(zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True))
    return [(a, b) for a, b in runs if total[a:b].max() >= surge] or [max(runs, key=lambda r: int(weight[r[0] : r[1]].sum()))]


def main_text(page: str | None) -> str:
    for classes in (True, False):
        lines = lines_of(page or "", classes)
        weight = weights(lines)
        if weight.any():
            break
    return "\n\n".join(lines[i][0] for a, b in stretches(weight) for i in range(a, b) if weight[i])


def extract(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) of every row of (page_id, url, html)."""

    def read(batches):
        for batch in batches:
            texts = [main_text(x.as_py()) for x in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    small_batches(pages.sparkSession)
    found = pages.select("page_id", F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    kind = dict(found.dtypes)["page_id"]
    return found.mapInArrow(read, f"page_id {kind}, url string, text string, n_chars long")
