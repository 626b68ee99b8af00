"""Main text of web pages by line-block distribution.

A page becomes lines: one for each block of markup, without tags, scripts, styles and forms. A line weighs its characters, or nothing
where its element marks it as page furniture (menus, headers, footers, sidebars, adverts, notices, comments) or where links make up most of it; inside an article
element links do not count against it, and it weighs `SURGE` more, so that a short paragraph there is a surge of its own.
The weights summed over a sliding window of lines give the distribution along the page. It surges where the sum leaves zero and dives where it is back at zero, so furniture of
fewer than `WINDOW` lines does not end a run. A run is kept if its peak reaches `SURGE` characters or a share of the highest peak, whichever is less; its lines with weight are
the text. This holds for every page; elements and names are weights only, and what stands outside of an article is judged by its sums as on a page without one.

Defined results: null, empty or furniture-only html gives the empty text; unclosed, cut and stray tags are read as browsers read
them, near enough; character references are decoded, also without their semicolon; nested furniture hides what it holds; a page of any length is read once, from left to right.
"""

from __future__ import annotations

import html as markup
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.llm.common import freed, table, texts_of

#: Lines in a sliding window.
WINDOW = 3
#: Characters, and share of the highest peak, of which a run's peak must reach the lesser.
SURGE, PEAK_SHARE = 80, 0.2
#: Share of a line's characters inside links beyond which it counts as a menu, outside of an article.
LINK_SHARE = 0.6

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|noscript|template|iframe|svg|textarea|select)\b[^>]*>.*?(?:</\1\s*>|\Z)|<![^>]*>|<\?[^>]*>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<(?=/?[a-zA-Z!])[^<]*\Z|[^<]+|<",
    re.S | re.I,
)
_NAMED = re.compile(r"(?:^|\s)(?:class|id|role|aria-label|itemprop)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_SPACE = re.compile(r"[\s​﻿]+")

_INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr br".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_FURNITURE = frozenset("head title nav header footer aside form button menu dialog object audio video canvas label fieldset".split())
_ARTICLE = frozenset(("article", "main"))
#: Elements whose start ends an open element of the same kind.
_SELF_CLOSING = {"p": ("p",), "li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "td": ("td", "th"), "th": ("td", "th"), "tr": ("tr",), "option": ("option",)}
_MARKS = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|advertisements?|sponsor\w*|promo\w*|banner\w*|nav\w*|menu\w*|breadcrumbs?|sidebar\w*|side|widgets?|footer\w*|header|masthead|topbar|toolbar|cookies?\w*|consent|gdpr|notice\w*|alert\w*|popup\w*|modal\w*|overlay|newsletter|subscribe\w*|signup|login|social|share\w*|sharing|related|recommend\w*|comments?\w*|comment-?list|replies|reply|respond|disqus|pagination|pager|tags|tagcloud|copyright|legal|disclaimer|search\w*|navigation|contentinfo|complementary)(?:$|[\s_-])",
    re.I,
)


#: Names that tell what a page has, not what an element is, and names that are furniture only outside of an article.
_ABOUT_PAGE = re.compile(r"(?:has|with|without|no|not|is)[-_]", re.I)
_IN_ARTICLE = re.compile(r"(?:^|[\s_-])(?:header|tags|legal|side|login|menu\w*)(?:$|[\s_-])", re.I)


def is_furniture(attributes: str, in_article: bool) -> bool:
    """Whether class, id or role mark an element as page furniture."""
    for found in _NAMED.findall(attributes):
        for name in "".join(found).split():
            if _MARKS.search(name) and not _ABOUT_PAGE.match(name) and not (in_article and _IN_ARTICLE.search(name)):
                return True
    return False


def page_lines(html: str) -> list[tuple[str, int]]:
    """Lines as (text, weight); furniture is a line without text or weight."""
    open_tags: list[tuple[str, bool, bool]] = []  # name, hides what it holds, is an article
    hidden = articles = links = 0
    lines: list[tuple[str, int]] = []
    parts: list[str] = []
    linked = 0
    furniture = False  # whether the line has text that is hidden

    def end_line():
        nonlocal linked, furniture
        text = _SPACE.sub(" ", markup.unescape("".join(parts))).strip() if parts else ""
        if text:
            menu = not articles and linked > LINK_SHARE * len(text)
            lines.append((text, 0 if menu else len(text) + SURGE * (articles > 0)))
        elif furniture:
            lines.append(("", 0))
        parts.clear()
        furniture = False
        linked = 0

    def close(name: str) -> None:
        nonlocal hidden, articles, links
        for k in range(len(open_tags) - 1, -1, -1):
            if open_tags[k][0] == name:
                for tag, hides, is_article in open_tags[k:]:
                    hidden -= hides
                    articles -= is_article
                    links -= tag == "a"
                del open_tags[k:]
                return
            if open_tags[k][0] in ("article", "main", "body", "table") and name in ("p", "li", "td", "th", "tr", "dt", "dd", "b", "i", "span", "a", "div"):
                return

    for m in _TOKEN.finditer(html):
        name = m[3]
        if name is None:
            token = m[0]
            if token[0] != "<" or token == "<":
                if hidden:
                    furniture = furniture or not token.isspace()
                    continue
                parts.append(token)
                if links:
                    linked += len(token)
            continue
        name = name.lower()
        if name == "br":
            parts.append("\n")
            continue
        if name not in _INLINE:
            end_line()
        if m[2]:
            close(name)
            continue
        attributes = m[4]
        if name in _VOID or attributes.endswith("/") and name in ("path", "use", "circle"):
            continue
        for other in _SELF_CLOSING.get(name, ()):
            for k in range(len(open_tags) - 1, -1, -1):
                if open_tags[k][0] == other:
                    close(other)
                    break
                if open_tags[k][0] not in _INLINE:
                    break
        marked = False
        if attributes and name not in ("html", "body", "article", "main", "h1"):
            marked = is_furniture(attributes, articles > 0) or bool(re.search(r"(?:^|\s)hidden(?:\s|=|$)|display\s*:\s*none", attributes))
        hides = marked or name in _FURNITURE and not (name == "header" and articles)
        is_article = name in _ARTICLE and not hidden
        hidden += hides
        articles += is_article
        links += name == "a"
        open_tags.append((name, hides, is_article))
    end_line()
    return lines


def main_text(html: str, window: int = WINDOW) -> str:
    """Text between surge and dive points, one block a line."""
    lines = page_lines(html)
    weights = [w for _, w in lines]
    if not any(weights):
        return ""
    runs: list[tuple[int, int, int]] = []  # first line, line after the last, peak of the window sums
    start, peak, total = None, 0, 0
    for i, w in enumerate([*weights, *[0] * window]):
        total += w - (weights[i - window] if i >= window else 0)
        if total:
            if start is None:
                start, peak = i, 0  # a surge
            peak = max(peak, total)
        elif start is not None:
            runs.append((start, min(i, len(lines)), peak))  # a dive
            start = None
    least = min(SURGE, PEAK_SHARE * max(p for _, _, p in runs))
    return "\n".join(lines[i][0] for a, b, p in runs if p >= least for i in range(a, b) if weights[i])


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """One row per page: id, url, text, n_chars."""

    def run(batches):
        for batch in batches:
            texts = [main_text(h) for h in texts_of(batch.column(2))]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["id", "url", "text", "n_chars"])

    kind = pages.schema[id_col].dataType.simpleString()
    rows = pages.select(F.col(id_col).alias("id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("binary").alias("html"))
    return rows.mapInArrow(freed(run), f"id {kind}, url string, text string, n_chars long").withColumnRenamed("id", id_col)


def op5_line_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main text of every page."""
    return extract(table(spark, sf_dir, "pages"))
