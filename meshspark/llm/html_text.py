"""Main text of HTML pages by line-block distribution.

Markup is stripped into lines, one per block of text; parts that are boilerplate by their tag, role or class go. Where such a part
stood between containers it leaves blank lines, inside of one it leaves nothing. Over the line lengths runs a sliding window, on
every page: a run of lines ends where its sum dives to nought, and a run in which the sum surges over SURGE stays with all its
lines, short ones too. Lines that are mostly links count for nothing in the sums.
"""

from __future__ import annotations

import html
import re
from collections import Counter

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshspark.llm.common import kernel, table

#: Lines in the sliding window (and blank lines that a dropped part leaves), and the sum from which text surges.
SPAN, SURGE = 3, 60
#: Share of characters in links over which a line counts as a menu entry.
LINK_SHARE = 0.6
# Elements by what their text is.
DROPPED = frozenset("nav header footer aside form script style noscript template iframe object svg canvas select button dialog menu head title textarea option audio video map math".split())
RAW = frozenset("script style noscript template textarea title iframe svg".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark nobr q ruby rp rt s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
# elements that hold one passage each: what is around them is the container of their text
PASSAGE = frozenset("p h1 h2 h3 h4 h5 h6 hgroup li dt dd ul ol dl blockquote pre address figure figcaption center".split()) | INLINE
BOILERPLATE = frozenset("ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner sidebar side-bar menu nav navbar navigation breadcrumb breadcrumbs footer header masthead cookie cookies consent notice gdpr newsletter subscribe signup login comment comments disqus respond replies related recommended share sharing social widget popup modal overlay toolbar pagination pager copyright".split())
ROLES = frozenset("navigation banner contentinfo complementary search form alert dialog menu menubar toolbar".split())

# Every "<" before a letter is a tag, up to a ">" outside of quoted values or the end: what matched isn't read again, so pages of any form
# take time in proportion to their size. A value whose quote never closes ends at the next ">".
_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*+(?:>|\Z)|<(/?)([A-Za-z][^\s/>]*+)((?:[^>=]|=\s*+\"[^\"]*+\"|=\s*+'[^']*+'|=)*+)(?:>|\Z)", re.S)
_ATTR = re.compile(r"\b(class|id|role|hidden|aria-hidden)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?", re.I)
_WORD = re.compile(r"[a-z]+(?:-[a-z]+)*")
# closing one of these closes what was left open inside it
_IMPLIED = {"p": frozenset("p address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol pre section table ul".split()), "li": frozenset(("li",)), "option": frozenset(("option",)), "td": frozenset(("td", "th", "tr")), "th": frozenset(("td", "th", "tr")), "tr": frozenset(("tr",)), "dt": frozenset(("dt", "dd")), "dd": frozenset(("dt", "dd"))}


def is_boilerplate(tag: str, attrs: str) -> bool:
    if tag in DROPPED:
        return True
    if not attrs or tag in ("html", "body"):
        return False
    for name, a, b, c in _ATTR.findall(attrs):
        name, value = name.lower(), (a or b or c).lower()
        if name == "hidden" or name == "aria-hidden" and value == "true":
            return True
        if name == "role" and value in ROLES:
            return True
        if name in ("class", "id"):
            for word in _WORD.findall(value.replace("_", "-")):
                if word in BOILERPLATE or not BOILERPLATE.isdisjoint(word.split("-")):
                    return True
    return False


def lines_of(page: str) -> list[tuple[str, int]]:
    """(text, characters in links) of every block, and SPAN blank lines for a part dropped between containers.

    A part dropped inside an open container leaves no blank lines; inside html or body, or outside of all, that holds
    only where the texts on both sides stand in it directly. Scripts and the like are nothing that a page shows, and leave none.
    """
    out: list[tuple[str, int, int]] = []  # with the number of the container, for a gap with -1 as its links
    held: list[str] = []
    stack: list[tuple[str, bool, int]] = []  # open elements, whether each is where dropping began, container of their text
    dropping = links = opened = inner = 0  # inner: open elements but html and body
    in_link = False
    open_names: Counter = Counter()

    def flush() -> None:
        nonlocal links
        text = " ".join(html.unescape("".join(held)).split()) if held else ""
        if text:
            out.append((text, links, stack[-1][2] if stack else 0))
        held.clear()
        links = 0

    def close(upto: int) -> None:
        nonlocal dropping, in_link, inner
        while len(stack) > upto:
            name, began, _ = stack.pop()
            open_names[name] -= 1
            inner -= name not in ("html", "body")
            dropping -= began
            in_link = in_link and name != "a"

    at, end = 0, len(page)
    while at < end:
        m = _TAG.search(page, at)
        piece = page[at : m.start() if m else end]
        if piece and not dropping:
            held.append(piece)
            if in_link:
                links += len(piece)
        if m is None:
            break
        at = m.end()
        if m[2] is None:  # comment, declaration
            if m.start() == at:
                at += 1
            continue
        tag, closing = m[2].lower(), bool(m[1])
        if tag not in INLINE:
            if tag == "br":
                held.append(" ")
            else:
                flush()
        if closing:
            if open_names[tag]:
                close(next(i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == tag))
            continue
        if tag in VOID or m[3].endswith("/") and tag not in DROPPED:
            continue
        if stack and tag in _IMPLIED.get(stack[-1][0], ()):
            close(len(stack) - 1)
        began = not dropping and is_boilerplate(tag, m[3])
        if began:
            flush()
            if tag not in RAW and not inner:
                out.append(("", -1, stack[-1][2] if stack else 0))
        if tag in RAW:
            stop = re.compile(rf"</{re.escape(tag)}\b", re.I).search(page, at)
            at = (page.find(">", stop.end()) + 1 or end) if stop else end
            continue
        opened += 1
        open_names[tag] += 1
        inner += tag not in ("html", "body")
        stack.append((tag, began, (stack[-1][2] if stack else 0) if tag in PASSAGE else opened))
        dropping += began
        in_link = in_link or tag == "a"
    flush()
    lines: list[tuple[str, int]] = []
    last = gap = None  # containers of the line before, and of the gap since it
    for text, n, container in out:
        if n < 0:
            gap = container
            continue
        if gap is not None and not last == gap == container:
            lines += [("", 0)] * SPAN
        lines.append((text, n))
        last, gap = container, None
    return lines


def between(lines: list[tuple[str, int]], span: int = SPAN, surge: int = SURGE) -> list[str]:
    """The runs of lines, first to last with text of its own, that a dive of the window ends and a surge is in.

    If the window never reaches the surge, the run of lines with the most text is all there is to keep.
    """
    size = [0 if links > LINK_SHARE * len(text) else len(text) for text, links in lines]
    n = len(size)
    total = [0]
    for x in size:
        total.append(total[-1] + x)
    window = [total[min(n, i + span)] - total[i] for i in range(n)]
    runs: list[tuple[int, int]] = []
    i = 0
    while i < n:
        if not size[i]:
            i += 1
            continue
        stop = i
        while stop < n and window[stop]:
            stop += 1
        runs.append((i, stop))
        i = stop
    kept = [r for r in runs if max(window[r[0] : r[1]]) >= surge] or [max(runs, key=lambda r: total[r[1]] - total[r[0]])] if runs else []
    return [text for start, stop in kept for text, _ in lines[start:stop] if text]


def main_text(page: str | None) -> str:
    """The main text, blocks joined by one space. A null, empty or text-free page gives an empty string."""
    return " ".join(between(lines_of(page or "")))


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """One row per input row: id, url, text, n_chars (code points).

    Every page is read for itself and whole: rows that repeat are extracted each, null ids and urls pass through, a null, empty or
    text-free page gives an empty text, an empty table no rows. The time for a page is in proportion to its size, whatever is in it.
    """
    kind = pages.schema[id_col].dataType.simpleString()

    def rows(keys: list, texts: list) -> dict:
        text = [main_text(t) for t in texts]
        return {"k": [k["id"] for k in keys], "url": [k["url"] for k in keys], "text": text, "n_chars": [len(t) for t in text]}

    both = pages.select(F.struct(F.col(id_col).alias("id"), F.col(url_col).cast("string").alias("url")).alias("k"), F.col(html_col).alias("t"))
    return kernel(both, rows, f"k {kind}, url string, text string, n_chars long", "k", "t").withColumnRenamed("k", id_col)


def op6_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
