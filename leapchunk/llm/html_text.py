"""Operator 7: main text of web pages by line-block distribution.

Markup is stripped into lines, one per block element, in page order. Lines inside page furniture (menus, headers, footers,
sidebars, notices, adverts, forms, comments) are left out. A line's weight is the length of its text outside
links. A window slides over the lines and sums weights. Text begins where the sums surge and ends where they dive, on every page, and
each stretch that surges is text. Where a page marks its article, the marks only set how high a surge must be and check the stretches:
lines outside the article are dropped from them.

Character references are decoded; white space inside a line becomes one space. A null or empty page, or one
without text, gives an empty text. Unclosed tags and cut-off pages are read as far as they go. Pages are
read whole. Repeated rows each get a row. Only the three named columns are read.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

# Element names of HTML, and words in class, id or role that name page furniture.
RAW = frozenset("script style noscript template textarea title svg math iframe object canvas select option audio video head".split())
FURNITURE = frozenset("nav footer aside form button menu dialog fieldset label".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd mark q s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements that close an open element of the same kind when they begin.
SELF_CLOSING = frozenset("p li td th tr dt dd option".split())
ARTICLE = re.compile(r"(?:^|[-_\s])(?:article|post|entry|story|main)[-_]?(?:body|content|text)(?:$|[-_\s])|articleBody|(?:^|\s)(?:main-)?content(?:$|\s)", re.I)
NAMED = re.compile(
    r"(?:^|[-_\s])(?:ads?|advert\w*|banner|sponsor\w*|promo\w*|nav\w*|menu\w*|breadcrumbs?|header|masthead|footer|foot|sidebar|side|aside|widgets?|related|recommend\w*|share|sharing|social|"
    r"cookies?|consent|gdpr|notices?|alert|popup|modal|overlay|newsletter|subscribe|subscription|signup|login|search|comments?|comment-?list|respond|replies|reply|disqus|pagination|pager|tags|copyright|disclaimer)(?:$|[-_\s])",
    re.I,
)
# A tag in one pass: quantifiers never give back, and a quote opens a value only after "=", so that no page takes more than linear time.
TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*+)((?:[^>\"'=]++|=\s*+(?:\"[^\"]*+\"|'[^']*+')?+|[\"'])*+)>")
ATTRIBUTE = re.compile(r"([^\s=\"'/]++)(?:\s*+=\s*+(?:\"([^\"]*+)\"|'([^']*+)'|([^\s\"']++)))?+")
READ = frozenset("class id role itemprop hidden aria-hidden style".split())
RAW_END = {n: re.compile(rf"</{n}\s*>", re.I) for n in RAW}
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar toolbar alertdialog".split())
#: Lines of a block of the distribution.
WINDOW = 3
#: A stretch surges over this share of the page's greatest block.
LEAST_SHARE = 0.1


def attributes(raw: str) -> dict[str, str]:
    """The attributes that are read; of several of one name the first."""
    out: dict[str, str] = {}
    for m in ATTRIBUTE.finditer(raw):
        if (name := m[1].lower()) in READ:
            out.setdefault(name, m[2] or m[3] or m[4] or "")
    return out


def tokens(page: str) -> Iterator[tuple[str, str, str]]:
    """("text", text, ""), ("open", name, attributes), ("empty", name, "") and ("close", name, "") in page order.

    Comments and declarations are passed over, raw elements up to their end tags. What a page breaks off in the middle of is dropped.
    """
    at, n = 0, len(page)
    while at < n:
        lt = page.find("<", at)
        while 0 <= lt < n - 1 and not (page[lt + 1].isascii() and page[lt + 1].isalpha() or page[lt + 1] in "/!?"):
            lt = page.find("<", lt + 1)
        if lt < 0 or lt == n - 1:
            yield "text", page[at:], ""
            return
        if lt > at:
            yield "text", page[at:lt], ""
        for opening, closing in (("<!--", "-->"), ("<![CDATA[", "]]>"), ("<!", ">"), ("<?", ">")):
            if page.startswith(opening, lt):
                end = page.find(closing, lt + len(opening))
                at = n if end < 0 else end + len(closing)
                break
        else:
            m = TAG.match(page, lt)
            if m is None and page[lt + 1] == "/" and not page[lt + 2 : lt + 3].isalpha():
                # an end tag without a name is a comment
                end = page.find(">", lt)
                at = n if end < 0 else end + 1
                continue
            if m is None:
                return
            at, name = m.end(), m[2].lower()
            if m[1]:
                yield "close", name, ""
            elif m[3].endswith("/") or name in VOID:
                yield "empty", name, ""
            elif name in RAW and name != "head":
                end = RAW_END[name].search(page, at)
                at = end.end() if end else n
            else:
                yield "open", name, m[3]


def lines_of(page: str) -> list[tuple[str, int, bool, bool]]:
    """(text, weight, furniture, in article) of each line."""
    out: list[tuple[str, int, bool, bool]] = []
    stack: list[tuple[str, bool, bool]] = []  # name, furniture, article
    text: list[str] = []
    linked = bad = art = 0
    in_link = 0

    def flush() -> None:
        nonlocal linked
        if text:
            line = " ".join(html.unescape("".join(text)).split())
            if line:
                out.append((line, max(0, len(line) - linked), bad > 0, art > 0))
            text.clear()
        linked = 0

    def close(upto: int) -> None:
        nonlocal bad, art, in_link
        for name, f, a in stack[upto:]:
            bad, art, in_link = bad - f, art - a, in_link - (name == "a")
        del stack[upto:]

    for kind, name, raw in tokens(page):
        if kind == "text":
            text.append(name)
            if in_link:
                linked += len(name)
            continue
        if name not in INLINE:
            flush()
        if kind == "empty":
            continue
        if kind == "close":
            found = next((k for k in range(len(stack) - 1, -1, -1) if stack[k][0] == name), None)
            if found is not None and (name not in INLINE or all(x[0] in INLINE for x in stack[found:])):
                close(found)
            continue
        if name in SELF_CLOSING:
            k = len(stack) - 1
            while k >= 0 and stack[k][0] in INLINE:
                k -= 1
            if k >= 0 and stack[k][0] == name:
                close(k)
        a = attributes(raw)
        style = a.get("style", "").replace(" ", "").lower()
        named = f"{a.get('class', '')} {a.get('id', '')}".strip()
        article = name in ("article", "main") or bool(named and ARTICLE.search(named)) or a.get("role", "").lower() == "main" or "articleBody" in a.get("itemprop", "")
        hidden = "hidden" in a or a.get("aria-hidden", "").lower() == "true" or "display:none" in style
        f = name in FURNITURE or hidden or a.get("role", "").lower() in ROLES or (not article and name not in ("body", "html", "p") and bool(named and NAMED.search(named))) or (name == "header" and not art)
        stack.append((name, f, article))
        bad, art, in_link = bad + f, art + article, in_link + (name == "a")
    flush()
    return out


def line_weights(lines: list[tuple[str, int, bool, bool]]) -> tuple[list[int], int, int]:
    """(weight of each line, sum over which a block surges, sum at which a stretch dives).

    A line weighs the length of its text outside links, in an article that the page marks of all its text. A block surges over a share of the
    page's greatest one; where the page marks its article, at most over what the least block with a marked line has, so that no part of it is too short.
    """
    weights = [len(text) if marked else w for text, w, _, marked in lines]
    sums = block_sums(weights)
    surge = int(LEAST_SHARE * max(sums, default=0))
    return weights, min([surge, *(s - 1 for s, x in zip(sums, lines) if x[3])]), 0


def block_sums(weights: list[int], window: int = WINDOW) -> list[int]:
    """The line-block distribution: at each line the sum over it and the following ``window - 1``."""
    return [sum(weights[k : k + window]) for k in range(len(weights))]


def surge_and_dive(weights: list[int], surge: int, dive: int = 0, window: int = WINDOW) -> list[tuple[int, int]]:
    """Stretches (first line, last line exclusive) of the distribution that hold the text, apart and in order.

    A stretch is a run of blocks whose sums stay above ``dive`` and somewhere pass ``surge``, without lines at its ends that
    weigh no more than ``dive``. So a few lines without weight inside the text (links, say) do not end it.
    """
    sums, out, k, n = block_sums(weights, window), [], 0, len(weights)
    while k < n:
        if sums[k] <= dive:
            k += 1
            continue
        start, top = k, 0
        while k < n and sums[k] > dive:
            top = max(top, sums[k])
            k += 1
        # the last blocks of the run reach over the lines after it, which weigh nothing
        stop = k
        while start < stop and weights[start] <= dive:
            start += 1
        while stop > start and weights[stop - 1] <= dive:
            stop -= 1
        if top > surge and start < stop:
            out.append((start, stop))
    return out


def extract(page: str | None) -> str:
    """The lines between surge and dive, furniture left out before blocks are summed; of a page that marks its article only marked ones."""
    lines = [x for x in lines_of(page or "") if not x[2]]
    marked = any(x[3] for x in lines)
    return "\n".join(x[0] for start, stop in surge_and_dive(*line_weights(lines)) for x in lines[start:stop] if x[3] >= marked)


def extract_pages(pages: DataFrame, id_col: str = "page_id", html_col: str = "html", url_col: str = "url") -> DataFrame:
    """(id, url, text, n_chars) of every page; a narrow stage."""
    types = dict(pages.dtypes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [extract(x) for x in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64())], [id_col, url_col, "text", "n_chars"])

    return pages.select(id_col, url_col, html_col).mapInArrow(run, f"{id_col} {types[id_col]}, {url_col} {types[url_col]}, text string, n_chars bigint")
