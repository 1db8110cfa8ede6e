"""Main text of web pages by the distribution of line blocks.

Markup is stripped to lines, one for each block of text in page order; the borders of sections leave
blank lines, those of lists, tables, quotes and figures do not.  Lines inside menus, footers, forms, notices,
comments and the like, and lines that are mostly links, weigh nothing; others weigh their length.  A window of
three lines slides over the page.  Where its sum surges over a threshold a stretch of main text begins, and it
ends where the sum dives to zero.  All lines from the first surge to the last dive that are no boilerplate are
kept, be they in a stretch or between two.

Lines inside ``article`` or ``main`` have the threshold as a bonus on their weight, so they surge however short.
Stretches there stand for the page if they hold at least half of the weight of all; else all stretches count.

Defined results: null or empty html gives an empty text; a page without a surge gives an empty text;
an unclosed element ends with its parent or the page; an unclosed boilerplate element hides nothing.  Where a quoted
attribute stays open to the end of the page, tags from there on end at their first ``>``.  Each row is a page of its own, so
repeated rows repeat, and an empty table gives an empty one.  Columns of the input that have a new column's name
need ``prefix``, else ``extract`` raises.  The scan is linear in the page.
"""

from __future__ import annotations

import html as html_lib
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

#: Lines in a window, and the sum of text lengths that counts as a surge.
WINDOW, SURGE = 3, 86
#: Share of linked text from which a line counts as a menu.
LINKED = 0.5
BLANKS = WINDOW
#: Added to the weight of a line inside a marked article.
BONUS = SURGE

_OPEN = re.compile(r"</?([a-zA-Z][a-zA-Z0-9:-]*)")
_CLOSING = re.compile(r"</([a-zA-Z][a-zA-Z0-9:-]*)")
_BODY = re.compile("<body", re.I | re.A)
_VALUE = re.compile(r"""=\s*(["'])|>""")
_ATTR = re.compile(r"""([a-zA-Z-]+)\s*(?:=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
_PART = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])|\d+")
#: Elements whose content is no text.
RAW = frozenset("script style noscript template iframe object svg math canvas audio video head title select textarea".split())
#: Elements that hold no main text.
BOILERPLATE = frozenset("nav header footer aside form menu dialog button fieldset".split())
#: Words in a class or id, and values of role, that say the same.
MARKS = frozenset("ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner sidebar comment comments disqus reply replies cookie cookies consent gdpr notice notices alert popup modal overlay share sharing social related recommended breadcrumb breadcrumbs menu nav navbar navigation navigate footer header masthead newsletter subscribe signup login widget pagination pager toolbar copyright".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar toolbar".split())
SECTION = frozenset("html body article main section div aside nav header footer form table ul ol dl blockquote figure fieldset details".split())
#: Sections that are part of a running text.
CONTENT = frozenset("ul ol dl table blockquote figure details".split())
BLOCK = SECTION | frozenset("p h1 h2 h3 h4 h5 h6 li dt dd tr caption pre address hr br figcaption summary option legend center td th".split())
ARTICLE = frozenset(("article", "main"))
_VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
_IMPLIED = {"p": BLOCK - {"br"}, "li": frozenset(("li",)), "td": frozenset(("td", "th", "tr")), "dd": frozenset(("dt", "dd"))}


class Line:
    __slots__ = ("text", "linked", "plain", "inside")

    def __init__(self, text: str, linked: int, plain: bool, inside: bool):
        self.text, self.linked, self.plain, self.inside = text, linked, plain, inside


def is_boilerplate(tag: str, attrs: str, inside: bool) -> bool:
    if tag in BOILERPLATE and not (tag == "header" and inside):
        return True
    if not attrs or tag in ("html", "body"):
        return False
    found = {k.lower(): a or b or c for k, a, b, c in _ATTR.findall(attrs)}
    if "hidden" in found or found.get("aria-hidden") == "true" or re.search(r"display\s*:\s*none", found.get("style", "")):
        return True
    if found.get("role", "").lower() in ROLES:
        return True
    named = {p.lower() for p in _PART.findall(found.get("class", "") + " " + found.get("id", ""))}
    return not named.isdisjoint(MARKS if tag not in ARTICLE else {"comment", "comments", "reply", "ad", "related"})


class Markup:
    """Tags of a page, found in one pass; offsets are those of the page itself."""

    def __init__(self, page: str):
        self.page, self.broken = page, False
        self.last_end = page.rfind(">")
        self.last_quote = {q: page.rfind(q) for q in "\"'"}
        #: where the last closing tag of each name begins
        self.last_close = {m[1].lower(): m.start() for m in _CLOSING.finditer(page)}

    def closes(self, tag: str, at: int) -> bool:
        return self.last_close.get(tag, -1) >= at

    def closing(self, tag: str, at: int) -> int:
        """Where the next closing tag of this name begins, or -1."""
        if not self.closes(tag, at):
            return -1
        return re.compile(rf"</{re.escape(tag)}(?![a-zA-Z0-9:-])", re.I | re.A).search(self.page, at).start()

    def end_of(self, at: int) -> int:
        """The ``>`` that ends a tag whose name ends at ``at``; quoted values may hold that sign."""
        first = self.page.find(">", at)
        while not self.broken:
            m = _VALUE.search(self.page, at)
            if not m:
                self.broken = True
            elif not m[1]:
                return m.start()
            elif self.last_quote[m[1]] < m.end():
                self.broken = True
            else:
                at = self.page.find(m[1], m.end()) + 1
        return first

    def next(self, at: int) -> tuple[int, int, str, bool, str] | None:
        """(start, end, name, closing, attributes) of the next tag; comments and declarations have no name."""
        page = self.page
        while True:
            start = page.find("<", at)
            if start < 0:
                return None
            if page.startswith("<!--", start):
                end = page.find("-->", start + 4)
                return start, end + 3 if end >= 0 else len(page), "", False, ""
            if page.startswith("<![CDATA[", start):
                return start, start + 9, "", False, ""
            if self.last_end <= start:
                return None
            if page[start + 1] in "!?":
                return start, page.find(">", start) + 1, "", False, ""
            m = _OPEN.match(page, start)
            if m:
                end = self.end_of(m.end())
                return start, end + 1, m[1].lower(), page[start + 1] == "/", page[m.end() : end]
            at = start + 1


def lines_of(page: str) -> list[Line]:
    """Blocks of text in page order; blank lines stand at the borders of sections."""
    lines: list[Line] = []
    parts: list[str] = []
    linked = at = links = articles = 0
    hidden: list[str] = []  # the boilerplate element that is open, and elements of its name inside it
    markup, size = Markup(page), len(page)

    def flush() -> None:
        nonlocal linked
        if parts:
            text = " ".join(html_lib.unescape("".join(parts)).split())
            if text:
                lines.append(Line(text, linked, not hidden, articles > 0))
            parts.clear()
            linked = 0

    while at < size:
        found = markup.next(at)
        end = found[0] if found else size
        if end > at:
            text = page[at:end].replace("]]>", "")
            parts.append(text)
            if links:
                linked += len(text.strip())
        if not found:
            break
        _, at, tag, closing, attrs = found
        if not tag:
            continue
        if tag in RAW:
            if not closing and not attrs.endswith("/"):
                close = markup.closing(tag, at)
                if close < 0 and tag == "head":
                    body = _BODY.search(page, at)
                    at = body.start() if body else at
                elif close >= 0:
                    after = page.find(">", close)
                    at = after + 1 if after >= 0 else size
                elif tag in ("script", "style"):
                    at = size
            continue
        if tag == "a":
            links = max(0, links + (-1 if closing else 1))
            continue
        if tag not in BLOCK:
            if not closing and not hidden and attrs and tag not in _VOID and is_boilerplate(tag, attrs, articles > 0) and markup.closes(tag, at):
                flush()
                hidden.append(tag)
            elif hidden and tag == hidden[0]:
                if closing:
                    flush()
                    hidden.pop()
                elif tag not in _VOID:
                    hidden.append(tag)
            continue
        flush()
        if tag in SECTION - CONTENT:
            lines += [Line("", 0, False, articles > 0)] * BLANKS
        if hidden:
            if tag == hidden[0]:
                if closing:
                    hidden.pop()
                elif tag not in _IMPLIED:
                    hidden.append(tag)
            if len(hidden) == 1 and not closing and tag in _IMPLIED.get(hidden[0], ()):
                hidden.pop()
        elif not closing and tag not in _VOID and is_boilerplate(tag, attrs, articles > 0) and (tag in _IMPLIED or markup.closes(tag, at)):
            hidden.append(tag)
        if tag in ARTICLE and not hidden:
            articles = max(0, articles + (-1 if closing else 1))
    flush()
    return lines


def weights(lines: list[Line]) -> list[int]:
    found = []
    for x in lines:
        own = len(x.text) - x.linked if x.linked < LINKED * max(1, len(x.text)) else 0
        found.append(own + (BONUS if x.inside and x.text else 0) if x.plain else 0)
    return found


def stretches(weight: list[int], window: int = WINDOW, surge: int = SURGE) -> list[tuple[int, int]]:
    """Line ranges [first, end) between a surge and the dive after it."""
    n = len(weight)
    total = [0]
    for w in weight:
        total.append(total[-1] + w)
    found, at = [], 0
    while at < n:
        if total[min(n, at + window)] - total[at] < surge or not weight[at]:
            at += 1
            continue
        first, end = at, at
        while end < n and total[min(n, end + window)] - total[end] > 0:
            end += 1
        found.append((first, end))
        at = end
    return found


def region(lines: list[Line], weight: list[int]) -> tuple[int, int]:
    """Line range from the first surge to the last dive."""
    found = stretches(weight)
    heavy = [sum(weight[first:end]) for first, end in found]
    marked = [lines[first].inside for first, _ in found]  # borders of an article are blank, so no stretch crosses them
    if 2 * sum(w for w, m in zip(heavy, marked) if m) >= sum(heavy):
        found = [s for s, m in zip(found, marked) if m]
    return (found[0][0], found[-1][1]) if found else (0, 0)


def main_text(page: str) -> str:
    lines = lines_of(page)
    weight = weights(lines)
    first, end = region(lines, weight)
    return "\n".join(lines[i].text for i in range(first, end) if weight[i])


def extract(pages: DataFrame, html_col: str = "html", prefix: str = "") -> DataFrame:
    """Replaces the html column by text and n_chars (its code points); other columns pass through."""
    others = [c for c in pages.columns if c != html_col]
    if {prefix + "text", prefix + "n_chars"} & set(others):
        raise ValueError("a column has the name of a new one; give a prefix")
    schema = T.StructType([pages.schema[c] for c in others] + [T.StructField(prefix + "text", T.StringType()), T.StructField(prefix + "n_chars", T.LongType())])

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                part = batch.slice(at, 500)
                made = [main_text(h or "") for h in part.column(html_col).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(c) for c in others] + [pa.array(made, pa.string()), pa.array(list(map(len, made)), pa.int64())], names=schema.names)

    return pages.mapInArrow(run, schema)


def query(pages: DataFrame) -> DataFrame:
    return extract(pages.select("page_id", "url", "html"))
