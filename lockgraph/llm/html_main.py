"""Main text of pages by line-block distribution.

Markup is stripped into lines, one per block of the page.  A line weighs its text
outside links, thinned by its tags.  Structure is evidence that shifts weights: a
line in a menu, footer, form or the like, or outside the article where a page
marks one, weighs less than nothing, one inside a marked article more than its
text.  Sums over a sliding window of lines give the page's curve; a surge is
where it rises over a share of its own peak, a dive where a line pulls it down or
nothing follows, and the text kept is that between them.  Lines so kept that lie
under a listed class or id (adverts, reader comments ...) are dropped at last,
and counted.

Defined cases: a null or empty page has empty text; a page that is cut off loses
an unfinished tag alone; a raw element without its end tag ends at the next block;
a quote that is not closed does not hide what follows its tag; plain text without
markup is one block; repeated rows are alike; nothing is cut from a kept block,
however long; time is linear in the page; other columns are passed over.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator
from typing import NamedTuple

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Lines of a window; the share of the curve's peak, and at most so many characters, that a surge exceeds.
WINDOW, SURGE_SHARE, SURGE_CHARS = 3, 0.1, 25
#: What a tag inside a line takes off its weight, in characters.
TAG_CHARS = 2
#: HTML element names by role, and words of class and id that name a part beside the article.
RAW = ("script", "style", "noscript", "template", "svg", "iframe", "textarea", "select", "object", "head", "title")
BESIDE = ("nav", "footer", "aside", "form", "dialog", "menu", "button")
INLINE = ("a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "del", "dfn", "em", "font", "i", "ins",
          "kbd", "label", "mark", "q", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt",
          "u", "var", "wbr", "img", "data", "ruby", "rt", "rp")
#: Elements whose end tag may be left out: by start tag, what it ends and what bounds the search.
_ROWS, _CELLS = ("thead", "tbody", "tfoot"), ("td", "th")
ENDS = {
    "li": (("li",), ("ul", "ol", "section", "article", "main", "table")), "dt": (("dt", "dd"), ("dl",)), "dd": (("dt", "dd"), ("dl",)),
    "td": (_CELLS, ("table",)), "th": (_CELLS, ("table",)), "tr": (("tr", *_CELLS), ("table",)),
    **{n: ((*_ROWS, "tr", *_CELLS), ("table",)) for n in _ROWS},
}
#: Start tags that end an open paragraph.
ENDS_P = ("address", "article", "aside", "blockquote", "center", "dd", "details", "dialog", "dir", "div", "dl", "dt", "fieldset",
          "figcaption", "figure", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6", "header", "hgroup", "hr", "li", "main",
          "menu", "nav", "ol", "p", "pre", "section", "summary", "table", "ul")
VOID = ("area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr")
ASIDE_WORDS = ("ad", "ads", "advert", "adverts", "advertisement", "advertising", "sponsor", "sponsored", "promo", "banner",
               "nav", "navbar", "navigation", "menu", "breadcrumb", "breadcrumbs", "header", "masthead", "topbar", "footer",
               "sidebar", "aside", "widget", "related", "recommended", "cookie", "cookies", "consent", "gdpr", "notice",
               "notices", "disclaimer", "popup", "modal", "overlay", "newsletter", "subscribe", "signup", "login", "share",
               "sharing", "social", "comment", "comments", "disqus", "replies", "respond", "copyright", "pagination", "toolbar")
#: Joined to one of these, some of them name such a part still ("comment-list"); "post-header" or "related-work" does not.
PLAIN_WORDS = ("site", "top", "bottom", "left", "right", "box", "block", "list", "area", "bar", "links", "buttons", "slot",
               "unit", "reader", "user", "container", "wrapper", "thread", "main")
ASIDE_ROLES = ("navigation", "banner", "contentinfo", "complementary", "search", "form", "dialog", "alert", "menu", "menubar")
#: Elements that are followed until they end, besides those with a sign.
KEPT_OPEN = ("article", "main", "head", "body", "section", "div", "ul", "ol", "dl", "table", "p", *ENDS)


#: A quoted value ends at a quote that a space, a slash or the tag's end follows; any other quote is a plain character.
TAG = re.compile(r"""<(/?)([a-zA-Z][^\s/><]*+)((?>[^>"']+|"[^"]*+"(?=[\s/>])|'[^']*+'(?=[\s/>])|["'])*+)>""")
ATTRIBUTE = re.compile(r"""([^\s"'>/=]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
BLOCK = re.compile(rf"</?(?:{'|'.join(ENDS_P)}|body|html)[\s/>]", re.I)
WHITE = re.compile(r"\s+")
#: Numbers of characters beyond the last one there is.
HUGE = re.compile(r"&#(?:0*+[1-9][0-9]{7,}|[xX]0*+[1-9a-fA-F][0-9a-fA-F]{6,});?")
ZEROS = re.compile(r"&#([xX]?)0{8,}(?=[0-9a-fA-F])")
IN_HEAD = ("title", "meta", "link", "base", "script", "style", "noscript", "template", "head")


class Line(NamedTuple):
    text: str
    own: int  #: characters outside links
    tags: int  #: inline tags inside
    evidence: int  #: 1 in a marked article, -1 in a part beside it, else 0
    listed: bool  #: under a listed class or id


def _named_aside(value: str) -> bool:
    """Is a class or id one of a part beside the article?  Whole tokens count: "no-sidebar" is no sidebar."""
    for token in value.split():
        if token in ASIDE_WORDS:
            return True
        words = re.split(r"[-_]+", token)
        if len(words) > 1 and all(w in PLAIN_WORDS or w in ASIDE_WORDS and w not in ("header", "notice") for w in words):
            if not all(w in PLAIN_WORDS for w in words):
                return True
    return False


def _signs(name: str, attributes: str, in_article: bool) -> tuple[bool, bool]:
    """(structure says beside the article, class or id says so)."""
    beside = name in BESIDE or name == "header" and not in_article
    listed = False
    if attributes:
        for m in ATTRIBUTE.finditer(attributes):
            key, value = m[1].lower(), (m[2] or m[3] or m[4] or "").lower()
            if key == "hidden" and name != "input" or key == "role" and value.strip() in ASIDE_ROLES:
                beside = True
            elif key in ("class", "id") and name not in ("body", "html", "main") and (in_article or name != "article"):
                listed = listed or _named_aside(value)
    return beside, listed


def _events(page: str) -> Iterator[tuple[str, str, str]]:
    """("", "", text) and (name, "/" or "", attributes), raw elements as their start tag alone; one pass."""
    at, size, last = 0, len(page), page.rfind(">")
    endless: set[str] = set()  # raw elements with no end tag any more
    sound = True  # quotes are closed so far
    while at < size:
        lt = page.find("<", at)
        if lt < 0:
            yield "", "", page[at:]
            return
        if lt > at:
            yield "", "", page[at:lt]
        nxt = page[lt + 1 : lt + 2]
        if page.startswith("<!--", lt):
            end = page.find("-->", lt + 4) if "comment" not in endless else -1
            if end < 0:
                endless.add("comment")
                end = page.find(">", lt)
                at = size if end < 0 else end + 1
            else:
                at = end + 3
        elif nxt in ("!", "?"):
            at = size if lt > last else page.find(">", lt) + 1
        elif nxt.isascii() and nxt.isalpha() or nxt == "/" and page[lt + 2 : lt + 3].isalpha():
            if lt > last:
                return  # cut off inside a tag
            m = TAG.match(page, lt) if sound else None
            if m:
                closing, name, attributes, at = m[1], m[2].lower(), m[3], m.end()
            else:  # a quote that swallows every tag's end: from here on the sign alone ends tags
                sound = False
                at = page.find(">", lt) + 1
                m = re.match(r"</?([a-zA-Z][^\s/><]*)", page[lt:at])
                closing, name, attributes = "/" if nxt == "/" else "", m[1].lower(), ""
            yield name, closing, attributes
            if not closing and name in RAW and name != "head" and not attributes.endswith("/"):
                end = None if name in endless else re.compile(rf"</{name}\s*>", re.I).search(page, at)
                if end:
                    at = end.end()
                else:
                    endless.add(name)
                    block = BLOCK.search(page, at)
                    at = block.start() if block else size
        else:
            yield "", "", "<"
            at = lt + 1


def lines(page: str) -> list[Line]:
    """Blocks of the page in order."""
    out: list[Line] = []
    text: list[str] = []
    linked = tags = 0
    stack: list[tuple[str, bool, bool]] = []  # open elements that matter: name, beside, listed
    open_names: Counter[str] = Counter()
    besides = listeds = 0
    link_depth = -1  # the stack's depth where a link was opened, -1 outside links

    def end_block() -> None:
        nonlocal linked, tags
        if text:
            block = WHITE.sub(" ", html.unescape(ZEROS.sub(r"&#\1", HUGE.sub("\ufffd", "".join(text))))).strip()
            if block:
                evidence = -1 if besides else int(open_names["article"] + open_names["main"] > 0)
                out.append(Line(block, max(0, len(block) - linked), tags, evidence, listeds > 0))
            text.clear()
        linked = tags = 0

    def leave(upto: int) -> None:
        nonlocal besides, listeds, link_depth
        while len(stack) > upto:
            name, beside, listed = stack.pop()
            besides -= beside
            listeds -= listed
            open_names[name] -= 1
        if link_depth > len(stack):
            link_depth = -1

    def end_open(names: tuple[str, ...], bounds: tuple[str, ...]) -> None:
        """Leave the outermost open one of ``names`` inside the innermost of ``bounds``."""
        if not any(open_names[n] for n in names):
            return
        upto = len(stack)
        for i in range(len(stack) - 1, -1, -1):
            if stack[i][0] in names:
                upto = i
            elif stack[i][0] in bounds:
                break
        leave(upto)

    for name, closing, attributes in _events(page):
        if not name:
            if not open_names["head"]:
                text.append(attributes)
                if link_depth >= 0:
                    linked += len(attributes)
            continue
        if open_names["head"] and name not in IN_HEAD:
            leave(0)
        if name in RAW and name != "head":
            end_block()
            continue
        if name == "a":
            link_depth = -1 if closing else len(stack)
        in_article = open_names["article"] + open_names["main"] > 0
        beside = listed = False
        if not closing and name not in VOID and not attributes.endswith("/"):
            beside, listed = _signs(name, attributes, in_article)
        if name in INLINE and not (beside or listed) and not open_names[name]:
            tags += 1
            continue
        end_block()
        if not closing and stack:
            if name in ENDS_P:
                end_open(("p",), ("table", "button", *_CELLS))
            if name in ENDS:
                end_open(*ENDS[name])
        if name in VOID:
            continue
        if closing:
            if open_names[name]:
                for i in range(len(stack) - 1, -1, -1):
                    if stack[i][0] == name:
                        leave(i)
                        break
        elif not attributes.endswith("/"):
            if name == "body":
                leave(0)
            if name in KEPT_OPEN or beside or listed:
                stack.append((name, beside, listed))
                open_names[name] += 1
                besides += beside
                listeds += listed
    end_block()
    return out


def line_weights(blocks: list[Line]) -> list[float]:
    """The lines' weights: text thinned by tags, shifted by the evidence of the page's structure."""
    density = [b.own * b.own / (len(b.text) + TAG_CHARS * b.tags) for b in blocks]
    marked = any(b.evidence > 0 for b in blocks)
    most = max(density, default=0.0)
    if marked:  # the article's own mark counts as much as the page's longest text
        return [len(b.text) + most if b.evidence > 0 else -float(len(b.text)) for b in blocks]
    return [-float(len(b.text)) if b.evidence < 0 else d for b, d in zip(blocks, density, strict=True)]


def surges(weights: list[float], window: int = WINDOW) -> list[tuple[int, int]]:
    """Ranges of lines from each surge of the window sums to the dive after it.

    A dive of fewer lines than the window is bridged: what follows it needs no
    surge of its own, but its lines stay out.
    """
    n = len(weights)
    risen = [max(w, 0.0) for w in weights]
    sums = [sum(risen[i : i + window]) for i in range(n)]
    least = min(SURGE_CHARS, SURGE_SHARE * max(sums, default=0.0))
    found: list[tuple[int, int]] = []
    start, since = None, window  # lines since the last one of a range
    for i, w in enumerate(weights):
        if w > 0 and (since < window or sums[i] > least) or w == 0 and start is not None and sums[i] > 0:
            start, since = i if start is None else start, 0
            continue
        since += 1
        if start is not None:
            found.append((start, i))
            start = None
    if start is not None:
        found.append((start, n))
    return found


def read_page(page: str | None) -> tuple[str, int]:
    """The article of a page, its blocks in order, joined by a space; and how many blocks the class list dropped."""
    blocks = lines(page or "")
    chosen = [b for lo, hi in surges(line_weights(blocks)) for b in blocks[lo:hi]]
    return " ".join(b.text for b in chosen if not b.listed), sum(b.listed for b in chosen)


def main_text(page: str | None) -> str:
    return read_page(page)[0]


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars, n_listed (blocks dropped for their class or id) for every page; moves no row."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            texts, listed = zip(*(read_page(h.as_py()) for h in batch.column(2)), strict=True) if batch.num_rows else ((), ())
            counts = [pa.array([len(t) for t in texts], pa.int64()), pa.array(listed, pa.int64())]
            names = ["page_id", "url", "text", "n_chars", "n_listed"]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), *counts], names)

    own = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.col("html").cast("string"))
    return own.mapInArrow(run, "page_id long, url string, text string, n_chars long, n_listed long")
