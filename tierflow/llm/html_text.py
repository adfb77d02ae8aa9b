"""Main text of web pages by the distribution of line blocks.

Markup is stripped into lines, one per block element. Lines of page furniture
(navigation, adverts, forms and the like, known by element or role) are left out.
A line weighs the characters of its text outside links, a first heading those in
links too. Where a page marks an article or main element with text, the lines in
it weigh at least ``LINE`` and all others nothing. Weights are summed over every
block of successive lines. Text surges where a block's sum reaches the threshold,
a bounded share of the highest sum, and dives where sums fall below it again. Of these
stretches, those that carry a fair share of the heaviest one's weight are main
text, with the lines between them. One pass reads the page.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BLOCK_LINES = 3  # lines a block sums
SURGE, SURGE_CHARS = 0.1, 40  # of the highest sum, and this much at most: where text begins and ends
SHARE = 0.1  # of the heaviest stretch's weight
LINE = 20  # least weight of a line that is marked as text

_ATTRIBUTES = re.compile(r"""(?:[^>"'=]++|=\s*+(?:"[^"]*+"|'[^']*+')?+|["'])*+""")
_NAME = re.compile(r"/?([a-zA-Z][a-zA-Z0-9:-]*+)")
# Elements that go with all they hold, and those that end an open head
_DROPPED = frozenset("script style noscript template svg math iframe object select textarea canvas audio video".split())
_BODY = frozenset("body address article aside blockquote center details dialog div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
_ROLE = re.compile(r"(?<![\w-])(class|id|role|aria-label)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+))", re.I)
_HIDDEN = re.compile(r"(?:^|\s)hidden(?:[\s=/]|$)|aria-hidden\s*=\s*[\"']?true|display\s*:\s*none|visibility\s*:\s*hidden", re.I)

# Elements that break lines, elements and role words of page furniture
_BREAKS = frozenset("address article aside blockquote body button caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html label legend li main menu nav ol option p pre search section summary table tbody td tfoot th thead title tr ul".split())
_NESTED = _BREAKS - frozenset("p li dt dd option hr h1 h2 h3 h4 h5 h6 tr td th thead tbody tfoot".split())
_FURNITURE = frozenset("nav aside footer form menu button dialog search fieldset".split())
_ROLES = frozenset(
    "ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner nav navbar navigation menu menubar breadcrumb breadcrumbs sidebar aside footer "
    "header masthead topbar cookie cookies consent gdpr notice notification alert popup modal overlay newsletter subscribe subscription signup login search share sharing social related recommended "
    "comment comments commentlist disqus respond reply replies widget pagination pager toolbar copyright disclaimer complementary contentinfo skip".split()
)
# Words that may stand beside a role word in a name, as in site-footer or ad-container
_BESIDE = frozenset("area bar block bottom box col column container content footer form global group holder inner item items js left link links list main menu outer page panel post posts primary right secondary section site slot story stories the top unit wrap wrapper".split())
# The same beside a header, which otherwise is that of a post or section
_HEADERS = frozenset(("header", "masthead"))
_ABOVE = frozenset("bar container global inner js main outer primary site the top wrap wrapper".split())
# Roles whose articles are not the page's own
_FOREIGN = frozenset("comment comments commentlist disqus respond reply replies related recommended".split())
_KEPT_HEADS = frozenset(("article", "main"))
_HEADINGS = frozenset("h1 h2 h3 h4 h5 h6 hgroup".split())
_PARTS = re.compile(r"[^\W\d_]+")
FIRM, FOREIGN, LOOSE = 3, 2, 1  # furniture whatever it holds; unless main is in it; unless it turns out to hold the page


def _role(attrs: str, inside: bool) -> int:
    """What the names of an element make it: whole names count, alone or beside words of layout."""
    found = 0
    for m in _ROLE.finditer(attrs):
        value = re.sub(r"(?<=[a-z])(?=[A-Z])", "-", m[2] or m[3] or m[4] or "").lower()
        for name in [value] if m[1].lower() == "aria-label" else value.split():
            words = _PARTS.findall(name)
            roles = [w for w in words if w in _ROLES and not (inside and w in _HEADERS)]
            beside = _ABOVE if set(roles) <= _HEADERS else _BESIDE
            if roles and all(w in _ROLES or w in beside for w in words):
                found = max(found, LOOSE if _FOREIGN.isdisjoint(roles) else FOREIGN)
    return found


def _furniture(tag: str, attrs: str, inside: bool) -> int:
    if attrs and tag not in ("html", "body") and _HIDDEN.search(attrs):
        return FIRM
    if tag in ("nav", "aside", "footer"):
        return FOREIGN
    if tag in _FURNITURE or (tag == "header" and not inside):
        return LOOSE
    if tag in ("html", "body", "main") or tag in _HEADINGS or not attrs:
        return 0
    return _role(attrs, inside)


class _Element:
    """An open element: its furniture and the loose furniture around it, which is judged when all is read."""

    __slots__ = ("tag", "dead", "around", "inside")

    def __init__(self, tag: str, dead: int, around: int, inside: bool):
        self.tag, self.dead, self.around, self.inside = tag, dead, around, inside


class _Loose:
    """A loose element: what it holds, and the next one around it (-1: none)."""

    __slots__ = ("up", "weight", "marked", "lines")

    def __init__(self, up: int):
        self.up, self.weight, self.marked, self.lines = up, 0, False, 0


def tokens(page: str) -> Iterator[tuple[str, str, bool, str]]:
    """(text before, tag or "", closing, attributes) in page order, without comments, dropped elements and the head; one pass."""
    at, n, head, low = 0, len(page), 0, None
    text: list[str] = []
    last = page.rfind(">")
    while True:
        i = page.find("<", at)
        if i < 0 or i > last and not page.startswith("<!--", i):
            break
        if head != 1:
            text.append(page[at:i])
        m = _NAME.match(page, i + 1)
        if not m:
            if page.startswith("<!--", i) or page.startswith("<![CDATA[", i):
                end = "-->" if page[i + 2] == "-" else "]]>"
                at = page.find(end, i)
                at = n if at < 0 else at + len(end)
                text.append(" ")
            elif page[i + 1 : i + 2] in ("!", "?", "/"):
                at = page.find(">", i) + 1
            else:  # a bare sign
                text.append("<")
                at = i + 1
            continue
        tag, closing = m[1].lower(), page[i + 1] == "/"
        end = _ATTRIBUTES.match(page, m.end()).end()
        if page[end : end + 1] != ">":  # a quote swallows the rest of the page: the tag ends without it
            end = page.find(">", m.end())
            if end < 0:
                break
        attributes, at = page[m.end() : end], end + 1
        if tag in _DROPPED:
            if not closing and not attributes.endswith("/"):
                low = page.lower() if low is None else low
                if len(low) != n:  # lower case of other length: letters are compared as they are
                    low = page
                at = low.find(f"</{tag}", at)
                at = n if at < 0 else at
                end = page.find(">", at)
                at = n if end < 0 else end + 1
            text.append(" ")
            continue
        if tag == "head" and not closing and not head:
            head = 1
            continue
        if head == 1:
            if not (tag == "head" and closing) and tag not in _BODY:
                continue
            head = 2
        yield "".join(text), tag, closing, attributes
        text.clear()
    if head != 1:
        text.append(page[at:])
    yield "".join(text), "", False, ""


def lines_of(page: str) -> list[tuple[str, int, bool, bool]]:
    """(text, weight, furniture, inside an article or main element) of each line."""
    out: list[tuple[str, int, int, int, bool]] = []
    stack: list[_Element] = []
    opened: dict[str, int] = {}
    root = _Element("", 0, -1, False)
    held: list[_Loose] = []
    loose: _Element | None = None  # an element that the next block ends, when it is furniture itself
    links, titled, parts, weight = 0, False, [], 0

    def end_line() -> None:
        nonlocal parts, weight
        text = " ".join("".join(parts).split())
        if text:
            here = loose or (stack[-1] if stack else root)
            out.append((text, weight, here.dead, here.around, here.inside))
            if here.around >= 0:
                held[here.around].weight += weight
                held[here.around].lines += 1
        parts, weight = [], 0

    for raw, tag, closing, attributes in tokens(page):
        if raw:
            text = html.unescape(raw)
            parts.append(text)
            if not links or titled:
                weight += len("".join(text.split()))
        if tag == "br":
            parts.append(" ")
        elif tag == "a":
            links = 0 if closing else 1
        elif tag in _BREAKS:
            end_line()
            loose, titled = None, tag == "h1" and not closing
            if closing:
                if tag in _NESTED:
                    while opened.get(tag):
                        top = stack.pop().tag
                        opened[top] -= 1
                        if top == tag:
                            break
                    links = 0
            else:
                up = stack[-1] if stack else root
                own = _furniture(tag, attributes, up.inside)
                dead, around, inside = up.dead, up.around, up.inside
                if own <= LOOSE and tag in _KEPT_HEADS:  # what is marked as text is no furniture of its wrappers
                    if dead < (FIRM if tag == "main" else FOREIGN):
                        dead = 0
                    if not dead:
                        if around >= 0:
                            held[around].marked = True
                        around, inside = -1, True
                elif not dead and tag == "h1" and around >= 0:
                    held[around].marked = True
                if own > LOOSE:
                    dead = max(dead, own)
                elif own:
                    held.append(_Loose(around))
                    around = len(held) - 1
                if tag in _NESTED and not attributes.endswith("/"):
                    stack.append(_Element(tag, dead, around, inside))
                    opened[tag] = opened.get(tag, 0) + 1
                elif own:
                    loose = _Element(tag, dead, around, inside)
    end_line()
    # a loose element is a wrapper where it holds most of the text, with a first heading, or all of it in several lines
    total = sum(w for _, w, dead, _, _ in out if not dead)
    free = sum(w for _, w, dead, around, _ in out if not dead and around < 0)
    for x in reversed(held):  # an element's place comes after that of the one around it
        if x.up >= 0:
            up = held[x.up]
            up.weight, up.marked, up.lines = up.weight + x.weight, up.marked or x.marked, up.lines + x.lines
    wraps: list[bool] = []
    for x in held:
        wraps.append(2 * x.weight > total and (x.marked or (x.lines > 1 and not free)) and (x.up < 0 or wraps[x.up]))
    return [(text, w, bool(dead) or not (around < 0 or wraps[around]), inside) for text, w, dead, around, inside in out]


def stretches(weights: list[int], block: int = BLOCK_LINES, surge: float = SURGE) -> list[tuple[int, int, int]]:
    """(weight, first line, last line) between every surge and its dive."""
    n = len(weights)
    total = [0]
    for w in weights:
        total.append(total[-1] + w)
    sums = [total[min(i + block, n)] - total[i] for i in range(n)]  # of the block that begins here
    least = max(1, min(surge * max(sums, default=0), SURGE_CHARS))
    out, i = [], 0
    while i < n:
        if sums[i] < least:
            i += 1
            continue
        first = i
        while i < n and sums[i] >= least:
            i += 1
        last = min(i + block - 2, n - 1)
        while not weights[first]:  # a block's weightless edges are none of its text
            first += 1
        while not weights[last]:
            last -= 1
        if out and first <= out[-1][2]:
            first = out.pop()[1]
        out.append((total[last + 1] - total[first], first, last))
    return out


def main_text(page: str | None, block: int = BLOCK_LINES, surge: float = SURGE, share: float = SHARE) -> str:
    """Blocks of the main text, joined by two newlines; empty for null, empty and textless pages."""
    if not page:
        return ""
    lines = [x for x in lines_of(page) if not x[2]]
    marked = any(inside and weight for _, weight, _, inside in lines)
    weights = [(max(weight, LINE) if inside else 0) if marked else weight for _, weight, _, inside in lines]
    if marked:  # of marked text, every line counts
        surge = share = 0
    found = stretches(weights, block, surge)
    least = share * max((x[0] for x in found), default=0)
    kept = [(a, b) for weight, a, b in found if weight >= least]
    if not kept:
        return ""
    return "\n\n".join(lines[j][0] for j in range(kept[0][0], kept[-1][1] + 1) if weights[j] or not marked)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars (code points) per row of ``pages`` (page_id, url, html; other columns are ignored).

    Null and empty pages have the empty text. Repeated rows are extracted each. No rows give no rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(x) for x in batch.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")
