"""Main text of web pages by tree scoring.

A page becomes a tree of elements. Each text block passes points for its length and commas to its nearest ancestors,
less the farther up; an element's sum is discounted by the share of its text that stands in links. The best container
and those of its siblings that look like part of the same article are kept, and their blocks are the text, in page
order. Reading is linear in the page: every search goes on where the last one ended, and elements nested more than
``DEPTH`` deep become siblings, which moves no text.

Defined cases: null and empty pages, and pages without a text block, give an empty text; broken markup is repaired
(unclosed and stray tags end as browsers end blocks; a quote that is never closed is no quote; ``<`` without any ``>``
after it is text, a tag that the page's end cuts off goes; a script, style or the like that is never closed ends at
the next block); repeated rows, and rows with a null id or url, are extracted one by one; other columns are ignored;
an empty table gives an empty result.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from . import common

DEPTH = 256
#: Ancestors that a block passes points to.
LEVELS = 6
_SPACE = re.compile(r"\s+")
_NAME = re.compile(r"[A-Za-z][^\s/<>]*+")
_GAP = re.compile(r"[\s/]*+")
_KEY = re.compile(r"[^\s/>][^\s/>=]*+")
_EQUALS = re.compile(r"\s*+=\s*+")
_PLAIN = re.compile(r"[^\s>]*+")
_ZEROS = re.compile(r"&#([xX]?)0+(?=[0-9A-Fa-f])")
_HUGE = re.compile(r"&#(?:[0-9]{8,}|[xX][0-9A-Fa-f]{8,});?")

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements whose contents are no markup, or no text of the page.
RAW = frozenset("script style noscript template textarea title iframe".split())
BLOCK = frozenset(
    "address article aside blockquote body dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 "
    "header hgroup hr html li main menu nav ol p pre search section summary table tbody td tfoot th thead tr ul".split()
)
DROPPED = frozenset("nav footer aside button dialog menu head label fieldset search select".split())
#: Names of the parts that are left out, as words of a class, id or role; after one of OPPOSITE they say nothing.
PARTS = frozenset(
    "menu menus nav navbar navigation breadcrumb breadcrumbs header footer contentinfo sidebar sidebars complementary notice notices alert cookie cookies consent "
    "ad ads advert adverts advertisement advertisements advertising sponsor sponsored sponsors banner promo promotion form login search newsletter subscribe "
    "comment comments reply replies discussion share sharing related".split()
)
OPPOSITE = frozenset("has no with without".split())
CONTENT = frozenset("article articles content main text story post".split())
_WORD = re.compile(r"[a-z0-9]+")
#: Start tags that end an open element of these names.
CLOSES = {"li": ("li",), "dd": ("dd", "dt"), "dt": ("dd", "dt"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th")}
SCOPE = frozenset("ul ol dl table div section article body main td".split())
SHOWN, IN_FORM, HIDDEN = 0, 1, 2
_NEXT_BLOCK = re.compile(rf"</?(?:{'|'.join(sorted(BLOCK))})(?=[\s/>])", re.I)
_ENDS = {tag: re.compile(rf"</{tag}(?=[\s/>])[^>]*+>?", re.I) for tag in RAW}


class Element:
    __slots__ = ("tag", "names", "parent", "block", "at", "state", "in_article", "text", "links", "points", "met", "kept")

    def __init__(self, tag: str, names: list[str], above: Element | None) -> None:
        self.tag, self.names = tag, names
        self.parent = above.block if above else None  # the block around it
        self.block = self if tag in BLOCK or above is None else above.block
        self.at, self.state, self.in_article = 0, SHOWN, False
        self.text, self.links, self.points, self.met, self.kept = 0, 0, 0.0, False, False


class Reader:
    """Finds in a page, each kind remembered, so that going on from a later place costs nothing twice."""

    def __init__(self, page: str) -> None:
        self.page, self.next, self.quotes = page, {}, True

    def find(self, what: str, at: int) -> int:
        """As str.find, for places that rise by and large."""
        known = self.next.get(what)
        if known is None or 0 <= known[1] < at or at < known[0]:
            known = self.next[what] = (at, self.page.find(what, at))
        return known[1]

    def attributes(self, at: int) -> tuple[int, list[str]]:
        """(place after the tag's >, values of class, id and role). A > must follow somewhere."""
        page, begin, names = self.page, at, []
        while True:
            at = _GAP.match(page, at).end()
            if at >= len(page):
                # Quotes have led past the last >: from here on none is read as one.
                self.quotes = False
                return self.page.index(">", begin) + 1, []
            if page[at] == ">":
                return at + 1, names
            key = _KEY.match(page, at)
            at = key.end()
            equals = _EQUALS.match(page, at)
            if not equals:
                continue
            at = equals.end()
            end = self.find(page[at], at + 1) if self.quotes and at < len(page) and page[at] in "\"'" else -1
            if end >= 0:
                value, at = page[at + 1 : end], end + 1
            else:
                plain = _PLAIN.match(page, at)
                value, at = plain[0], plain.end()
            if key[0].lower() in ("class", "id", "role"):
                names += value.lower().split()


def _is_part(names: list[str]) -> bool:
    for name in names:
        words = _WORD.findall(name)
        if words and words[0] not in OPPOSITE and not PARTS.isdisjoint(words):
            return True
    return False


def _state(tag: str, names: list[str], above: Element, in_article: bool) -> int:
    if tag in ("article", "main") and above.state == IN_FORM:  # a form around a whole page
        return SHOWN
    if above.state == HIDDEN or tag in DROPPED or tag == "header" and not in_article:
        return HIDDEN
    if names and tag not in ("body", "html", "article", "main") and _is_part(names):
        return HIDDEN
    return IN_FORM if tag == "form" else above.state


def _decode(text: str) -> str:
    if "&" not in text:
        return text
    return html.unescape(_HUGE.sub("�", _ZEROS.sub(r"&#\1", text)) if "&#" in text else text)


def parse(page: str) -> tuple[list[Element], list[tuple[Element, str, int]]]:
    """(block elements, the root first; blocks): a block is (its element, text, characters in links) in a shown part."""
    root = Element("html", [], None)
    stack, elements, blocks = [root], [root], []
    owner, parts, linked, links = root, [], 0, 0
    open_ = Counter()
    reader, at, n = Reader(page), 0, len(page)

    def end_block() -> None:
        nonlocal owner, linked
        text = _SPACE.sub(" ", "".join(parts)).strip()
        if text:
            blocks.append((owner, text, linked))
        parts.clear()
        owner, linked = stack[-1].block, 0

    def add(text: str) -> None:
        nonlocal linked
        if stack[-1].state == SHOWN:
            text = _decode(text)
            parts.append(text)
            if links:
                linked += len(text.strip())

    def pop_to(k: int) -> None:
        nonlocal links
        flat = any(e.block is e for e in stack[k:])
        for e in stack[k:]:
            open_[e.tag] -= 1
            links -= e.tag == "a"
        del stack[k:]
        if flat:
            end_block()

    def close_open(tags: tuple[str, ...], keep: frozenset[str]) -> None:
        """Ends the nearest open block of these tags, unless one of ``keep`` is around it first."""
        if any(open_[t] for t in tags):
            e = stack[-1].block
            while e.at:
                if e.tag in tags:
                    pop_to(e.at)
                    return
                if e.tag in keep:
                    return
                e = e.parent

    while at < n:
        lt = page.find("<", at)
        if lt != at:
            add(page[at : lt if lt >= 0 else n])
        if lt < 0:
            break
        closing = page.startswith("/", lt + 1)
        name = _NAME.match(page, lt + 1 + closing)
        if name is None:
            if page.startswith("<!--", lt):
                end = reader.find("-->", lt + 2)
                at = end + 3 if end >= 0 else n
            elif page.startswith(("<!", "<?"), lt):
                end = reader.find(">", lt)
                at = end + 1 if end >= 0 else n
            else:
                add("<")
                at = lt + 1
            continue
        if reader.find(">", lt) < 0:
            if page.find("<", lt + 1) < 0:
                break
            add("<")
            at = lt + 1
            continue
        tag = name[0].lower()
        at, names = reader.attributes(name.end())
        if closing:
            if open_[tag]:
                for k in range(len(stack) - 1, 0, -1):
                    if stack[k].tag == tag:
                        pop_to(k)
                        break
                    if stack[k].tag in SCOPE and tag not in BLOCK:
                        break
            continue
        if tag in RAW:
            if not page.endswith("/>", 0, at):
                # Where no end follows, later ones of the kind have none either.
                stop = None if reader.next.get(tag) == -1 else _ENDS[tag].search(page, at)
                if stop is None:
                    reader.next[tag] = -1
                    follows = _NEXT_BLOCK.search(page, at)
                    at = follows.start() if follows else n
                else:
                    at = stop.end()
            continue
        if tag in VOID:
            if tag == "hr":
                end_block()
            elif tag == "br":
                add(" ")
            continue
        if tag in BLOCK:
            if open_["select"] and stack[-1].tag in ("select", "option", "optgroup"):
                pop_to(max(k for k, e in enumerate(stack) if e.tag == "select"))
            if tag in CLOSES:
                close_open(CLOSES[tag], SCOPE.difference(CLOSES[tag]))
            if stack[-1].block.tag == "p":
                pop_to(stack[-1].block.at)
        above = stack[-1]
        e = Element(tag, names, above)
        e.in_article = above.in_article or tag in ("article", "main")
        e.state = _state(tag, names, above, above.in_article)
        if tag in BLOCK:
            elements.append(e)
            if len(stack) >= DEPTH:
                pop_to(len(stack) - 1)
            e.at = len(stack)
            stack.append(e)
            end_block()
        elif len(stack) < DEPTH or e.state != above.state:
            stack.append(e)
        else:
            continue
        open_[tag] += 1
        links += tag == "a"
    end_block()
    for e in elements:
        e.block = None  # itself: without this cycle a tree goes as soon as it has been read
    return elements, blocks


_FACTOR = {"article": 3.0, "main": 2.0, "body": 0.7, "html": 0.5, "ul": 0.5, "ol": 0.5, "table": 0.7, "tr": 0.7}
#: Blocks whose points begin at the element around them.
_INNER = frozenset("p pre li td h1 h2 h3 h4 h5 h6 blockquote dd dt".split())


def _score(e: Element) -> float:
    s = e.points * (1 - min(1.0, e.links / max(1, e.text))) * _FACTOR.get(e.tag, 1.0)
    return s * (1.5 if any(w in CONTENT for name in e.names for w in _WORD.findall(name)) else 1.0)


def main_text(page: str | None) -> str:
    if not page:
        return ""
    elements, blocks = parse(page)
    if not blocks:
        return ""
    for owner, text, linked in blocks:
        points = (1 + text.count(",") + text.count("，") + min(len(text) / 100, 3)) * (1 - min(1.0, linked / len(text)))
        e = owner.parent if owner.tag in _INNER and owner.parent else owner
        for up in range(LEVELS):
            if e is None:
                break
            e.met = True
            e.points += points / max(1, 2 * up)
            e = e.parent
        owner.text += len(text)
        owner.links += linked
    for e in reversed(elements):  # children come after their parents
        if e.parent is not None:
            e.parent.text += e.text
            e.parent.links += e.links
    best = max((e for e in elements if e.met), key=_score)
    best.kept = True
    if best.parent is not None and best.tag not in ("article", "main", "body"):
        least = max(10.0, 0.2 * _score(best))
        for e in elements:
            if e.parent is best.parent and (e.met and _score(e) >= least or e.tag in ("p", "h1", "h2", "h3") and e.text and e.links / e.text < 0.25):
                e.kept = True
    for e in elements:
        e.kept = e.kept or e.parent is not None and e.parent.kept
    return "\n\n".join(text for owner, text, _ in blocks if owner.kept)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for each page row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.slices(batches, "html"):
            texts = [main_text(p) for p in batch.column(2).to_pylist()]
            yield pa.record_batch([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], ["page_id", "url", "text", "n_chars"])

    return pages.select("page_id", "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")


def op8_html(spark, sf_dir: str) -> DataFrame:
    return extract(common.table(spark, sf_dir, "pages"))


QUERIES = {"op8_html": op8_html}
ORACLES: dict[str, str] = {}
