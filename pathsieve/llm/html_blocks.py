"""Main text of web pages by the distribution of text over line blocks.

Markup is read once into lines, a line being the text between two block-level tags. Lines inside scripts, forms, menus,
headers, footers, sidebars, adverts, notices, reader comments and the like have length 0, and so have lines that are mostly
links. Lengths are summed over a sliding window of WINDOW lines. The surge is where the sum first passes the threshold (SURGE
characters, or half of the largest sum on pages that have less), the dive where the window has run empty for the last
time: what an advert or a list interrupts in between is resumed, however short. Between the two, lines of length 0 are
left out but for link lines in runs shorter than WINDOW, which are part of the text and not a list of links.

Where a page marks articles, each of them has a distribution of its own, and so has the text outside them all. An article in
which the sum passes the threshold is text from end to end, links and short lines included; one in which it doesn't (a teaser,
a card) is not. If none passes it and the text outside has a sum OUTWEIGHS times theirs, the marks mean something else and
the page is read as one without marks. A ``main`` counts as the article where no article in the page has a surge.

Line breaks and white space inside a block become one space, character references are decoded after the markup is
gone, and blocks are joined by one line feed. Null and empty pages, and pages without text, give the empty string;
unclosed tags are repaired as browsers do for paragraphs and list items, an unclosed region ends with its parent, an attribute
whose quote isn't closed ends with its tag, and a ``<`` that begins no tag is text. Repeated rows give repeated rows; very
long pages are read in one pass, in time proportional to their length; further columns are ignored; no rows give no rows.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.session import ship

WINDOW, SURGE, LINK_SHARE, OUTWEIGHS = 3, 80, 0.6, 10
OUT = "page_id long, url string, text string, n_chars long"

# Fixed word lists: element names by their role, and the words that mark regions which aren't the article.
RAW = {"script", "style", "noscript", "template", "iframe", "textarea", "title", "svg", "xmp", "noframes"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
DROPPED = {"head", "nav", "header", "footer", "aside", "form", "menu", "dialog", "button", "select", "object", "canvas", "audio", "video", "map"}
INLINE = {
    "a", "abbr", "acronym", "b", "bdi", "bdo", "big", "br", "cite", "code", "data", "del", "dfn", "em", "font", "i", "img", "ins", "kbd", "label",
    "mark", "q", "rp", "rt", "ruby", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr",
}
SELF_CLOSING = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
ASIDE_WORDS = {
    "ad", "ads", "advert", "adverts", "advertisement", "advertising", "sponsor", "sponsored", "promo", "promotion", "banner", "cookie", "cookies",
    "consent", "gdpr", "notice", "notices", "alert", "newsletter", "subscribe", "signup", "comment", "comments", "disqus", "respond", "replies",
    "popup", "modal", "overlay", "share", "sharing", "social",
}
PLACE_WORDS = {"sidebar", "menu", "nav", "navbar", "navigation", "breadcrumb", "breadcrumbs", "header", "masthead", "footer", "related", "widget", "toolbar", "pagination", "pager", "form", "search", "login"}
BOX_WORDS = {
    "area", "bar", "block", "body", "bottom", "box", "button", "buttons", "card", "container", "content", "inner", "item", "left", "link", "links", "list", "main",
    "outer", "panel", "right", "row", "section", "slot", "space", "thread", "top", "unit", "wrap", "wrapper",
}
ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "alert", "alertdialog", "dialog", "form", "menu", "menubar", "toolbar"}
KEPT_WHOLE = {"html", "body", "main", "h1", "h2", "h3", "h4", "h5", "h6"}

# A tag's attributes: plain characters, or quoted values. A value that holds "<" must be closed on its line before white space or
# the tag's end. Failing that, the tag ends at its first ">". Nothing taken is given back, so each character is read few times.
_PLAIN = r"""(?:[^"'<>]++|"[^"<]*+"|'[^'<]*+'|"[^"\n]*+"(?=[\s/>])|'[^'\n]*+'(?=[\s/>]))*+"""
_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[(?P<text>.*?)(?:\]\]>|\Z)|<[!?][^>]*+>?"
    rf"|<(?P<close>/?)(?P<tag>[a-zA-Z][^\s/<>]*+)(?:(?P<attrs>{_PLAIN})>|(?P<loose>[^<>]*+)>)", re.S)
_CUT = re.compile(r"</?[a-zA-Z][^<>]*\Z")
_ATTRIBUTE = re.compile(r"""([^\s"'>/=]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
_RAW_END = {t: re.compile(rf"</{t}\s*>", re.I) for t in RAW}
_WORDS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])|[0-9]+")


def _names_aside(name: str) -> bool:
    """Whether a class or id says so: by its last word, or by its first if the others only say what kind of box it is."""
    words = [w.lower() for w in _WORDS.findall(name)]
    if not words or {"has", "with", "no", "free", "without"}.intersection(words):
        return False
    plain = [w for w in words if not w.isdigit()] or words
    return plain[-1] in ASIDE_WORDS | PLACE_WORDS or plain[0] in ASIDE_WORDS | PLACE_WORDS and all(w in BOX_WORDS for w in plain[1:])


def _set_aside(tag: str, attributes: str) -> bool:
    """Whether an element opens a region that isn't the article's text."""
    if tag in DROPPED:
        return True
    if tag in KEPT_WHOLE or not attributes:
        return False
    for name, *values in _ATTRIBUTE.findall(attributes):
        value, name = "".join(values), name.lower()
        if name == "hidden" or name == "aria-hidden" and value.lower() == "true" or name == "role" and value.lower() in ROLES:
            return True
        if name in ("class", "id") and any(map(_names_aside, value.split())):
            return True
    return False


def lines_of(page: str) -> list[tuple[str, bool, int, int, bool]]:
    """(text, is set aside, number of its article or 0, of its main or 0, is mostly links) of every non-empty line, in order."""
    out: list[tuple[str, bool, int, int, bool]] = []
    stack: list[tuple[str, bool]] = []
    held: list[str] = []
    state = {"aside": 0, "article": 0, "main": 0, "links": 0, "linked": 0, "off": False, "in": (0, 0), "marks": 0, "article_at": 0, "main_at": 0}

    def say(text: str) -> None:
        if text and not text.isspace() and not held:
            state["off"], state["linked"] = state["aside"] > 0, 0
            state["in"] = (state["article_at"] if state["article"] else 0, state["main_at"] if state["main"] else 0)
        if text:
            if held or not text.isspace():
                held.append(text)
                state["linked"] += len(text) * (state["links"] > 0)

    def flush() -> None:
        if held:
            text = " ".join(html.unescape("".join(held)).split())
            if text:
                out.append((text, state["off"], *state["in"], state["linked"] > LINK_SHARE * sum(map(len, held))))
            held.clear()

    def pop_to(at: int) -> None:
        for tag, aside in stack[at:]:
            state["aside"] -= aside
            if tag in ("article", "main"):
                state[tag] -= 1
            state["links"] -= tag == "a"
        del stack[at:]

    def nearest(tags: set[str], stop: set[str] = frozenset()) -> int:
        for k in range(len(stack) - 1, -1, -1):
            if stack[k][0] in tags:
                return k
            if stack[k][0] in stop:
                return -1
        return -1

    pos = 0
    while m := _TOKEN.search(page, pos):
        say(page[pos : m.start()])
        pos = m.end()
        if m["text"]:
            say(html.escape(m["text"], quote=False))
        if not m["tag"]:
            continue
        tag, closing, attributes = m["tag"].lower(), bool(m["close"]), m["attrs"] if m["attrs"] is not None else m["loose"]
        if tag in RAW and not closing:
            end = _RAW_END[tag].search(page, pos)
            pos = end.end() if end else len(page)
            continue
        if tag in INLINE:
            if tag == "br":
                say(" ")
        aside = not closing and _set_aside(tag, attributes)
        if tag not in INLINE or aside:
            flush()
        if closing:
            if tag in ("p", "br") and nearest({tag}) < 0:
                continue
            at = nearest({tag}, set() if tag not in INLINE else {"article", "main", "body", "div", "section", "p", "li", "td"})
            if at >= 0:
                if stack[at][1]:
                    flush()
                pop_to(at)
        elif tag not in VOID and not attributes.rstrip().endswith("/"):
            if tag not in INLINE:
                loose = SELF_CLOSING.get(tag, {"p"} if tag not in ("html", "body") else set())
                at = nearest(loose, {"div", "section", "article", "main", "ul", "ol", "dl", "table", "blockquote", "body", "nav", "aside", "form", "header", "footer"})
                if at >= 0:
                    pop_to(at)
            stack.append((tag, aside))
            state["aside"] += aside
            if tag in ("article", "main"):
                if not state[tag]:  # an article inside another is part of it
                    state["marks"] += 1
                    state[f"{tag}_at"] = state["marks"]
                state[tag] += 1
            state["links"] += tag == "a"
    say(_CUT.sub("", page[pos:]))
    flush()
    return out


def sums_of(sizes: list[int]) -> list[int]:
    """The text in the window that begins at each line."""
    return [sum(sizes[i : i + WINDOW]) for i in range(len(sizes))]


def main_text(page: str | None) -> str:
    lines = lines_of(page or "")
    sizes = [0 if aside or linked else len(text) for text, aside, _, _, linked in lines]
    if not any(sizes):
        # Nothing but links: a marked article keeps them, elsewhere they are menus.
        return "\n".join(text for text, aside, article, main, _ in lines if (article or main) and not aside)
    for mark in (2, 3):  # articles, then mains
        marks = [line[mark] for line in lines]
        if any(marks):
            peaks = {at: max(sums_of([size for size, own in zip(sizes, marks) if own == at])) for at in set(marks)}
            best = max(peak for at, peak in peaks.items() if at)
            surge = min(SURGE, best / 2)
            if best and not (best < SURGE and peaks.get(0, 0) > OUTWEIGHS * best):
                return "\n".join(line[0] for line, at in zip(lines, marks) if at and peaks[at] > surge and not line[1])
    sums = sums_of(sizes)
    surge = min(SURGE, max(sums) / 2)
    start = next(i for i, total in enumerate(sums) if total > surge)
    start = next(i for i in range(start, len(sizes)) if sizes[i])
    dive = max(i for i, size in enumerate(sizes) if size)
    kept: list[str] = []
    run: list[str] = []  # of link lines
    for (text, aside, *_), size in zip(lines[start : dive + 1], sizes[start : dive + 1]):
        if size:
            kept += [*(run if len(run) < WINDOW else []), text]
            run = []
        elif not aside:
            run.append(text)
    return "\n".join(kept)


def extract(pages: DataFrame) -> DataFrame:
    """Per row of ``pages``: page_id, url, text, n_chars."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(x) for x in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())],
                ["page_id", "url", "text", "n_chars"],
            )

    ship(pages.sparkSession)
    return pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.col("html").cast("string")).mapInArrow(run, OUT)
