"""Main text of web pages by the distribution of text over line blocks.

Markup is stripped to lines: each block-level element starts one. Elements that never hold an article (scripts, forms,
navigation, and whatever their class or id calls a menu, advert, notice, comment ...) leave a run of empty lines
instead of text, and so do the ends of page sections; none is left between two lines of one container (an <article>, <main> or a
<div> of several lines). Text lengths are summed over sliding windows of ``WINDOW`` lines; a surge is where
a sum rises from zero, the dive where it is back at zero; the lines between the two are one passage. The longest passage
is the article. If it lies in <article> or <main>, all text in such elements belongs to it; otherwise the passages do that
hold a line of the innermost container of half its text, whatever their length. Passages elsewhere are kept if they are at least
``SHARE`` as long as the article (without such an element, as the longest passage). An <article> whose class or id says
comment, related ... counts only if it holds the longest passage.

Defined results: a null or empty page, or one without text, gives an empty text; broken markup is read as far as it goes
(an unclosed script or comment runs to the end); character references are decoded, in-block white space becomes one
space; repeated rows are extracted row by row.
"""

from __future__ import annotations

import html
import re
from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import extended, free_name, others

WINDOW = 3
SHARE = 0.3
# fixed values: HTML element names by their role
RAW = frozenset("script style noscript template textarea title svg math iframe object select option canvas audio video head".split())
OUT = frozenset("nav footer aside form button menu dialog fieldset label input".split())
BLOCK = frozenset("p div h1 h2 h3 h4 h5 h6 li ul ol dl dt dd table tr td th thead tbody tfoot caption pre blockquote figure figcaption address hr section article main header body html hgroup details summary center".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
PAGE_PART = frozenset("article main header section".split())
# fixed values: words in class, id or role that mark what isn't the article, wherever they stand in a name ...
MARKS = frozenset("ads adv advert advertisement advertising banner sponsor sponsored promo promotion menu nav navbar navigation breadcrumb breadcrumbs sidebar footer masthead cookie cookies popup modal overlay newsletter subscribe signup login comments replies disqus widget toolbar pagination pager copyright disclaimer".split())
# ... and if the rest of the name says no more than where
WEAK_MARKS = frozenset("ad aside consent notice notification alert form search comment reply discussion share sharing social related recommended".split())
WHERE = frozenset("site page main left right top bottom inner outer box block wrapper wrap container area list item items link links section global header content article articles post posts story stories wp bar panel icon icons title heading group row col column gdpr eu policy primary secondary mobile desktop inline sticky fixed user reader".split())
START = re.compile(r"<(?:(!--)|([!?])|(/?)([a-zA-Z][^\s/<>]*))")
ATTRIBUTES = re.compile(r"((?:[^\"'>]++|\"[^\"]*+\"|'[^']*+')*+)>")
NAMES = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
ENDS = {n: re.compile(f"</{n}", re.I | re.A) for n in RAW}
GAP = WINDOW


def _marked(attrs: str) -> bool:
    for m in NAMES.finditer(attrs):
        for name in (m[1] or m[2] or m[3] or "").lower().split():
            parts = {x for x in re.split(r"[^a-z]+", name) if len(x) > 1}
            if parts & MARKS or parts & WEAK_MARKS and parts <= WEAK_MARKS | WHERE:
                return True
    return False


def tags(page: str):
    """(start, end, closing, name, attributes) of each tag, declaration (no name) and comment (no name), in one pass. A tag whose quotes
    are never closed ends at its first ``>``, as do all tags after it; one without any is text."""
    at, last, broken = 0, page.rfind(">"), False
    while m := START.search(page, at):
        at, name, attrs = m.end(), (m[4] or "").lower(), ""
        if m[1] or m[2]:
            end = page.find("-->" if m[1] else ">", at)
            at = len(page) if end < 0 else end + (3 if m[1] else 1)
        elif at > last:
            continue
        else:
            whole = None if broken else ATTRIBUTES.match(page, at)
            broken = broken or not whole
            end = whole.end(1) if whole else page.find(">", at)
            attrs, at = page[at:end], end + 1
        at = yield m.start(), at, m[3] == "/", name, attrs


class Lines:
    """Lines of a page in order: ``text``, whether ``inside`` <article> or <main>, and the innermost container (<div>, <article> or
    <main>; 0 is the page). Of each container: ``parent``, and whether it is or lies in an article ``marked`` as none."""

    def __init__(self):
        self.text: list[str] = []
        self.inside: list[bool] = []
        self.container: list[int] = []
        self.parent, self.marked = [0], [False]

    def add(self, text: str, inside: bool, container: int) -> None:
        self.text.append(text)
        self.inside.append(inside)
        self.container.append(container)

    def totals(self, weights) -> list[int]:
        """Per container: the sum of (line, weight) in it and in those inside it."""
        out = [0] * len(self.parent)
        for i, w in weights:
            out[self.container[i]] += w
        for c in range(len(out) - 1, 0, -1):  # numbers rise inwards
            out[self.parent[c]] += out[c]
        return out

    def within(self, box: int) -> list[bool]:
        """Per container: whether it is ``box`` or lies in it."""
        out = [c == box for c in range(len(self.parent))]
        for c in range(1, len(out)):
            out[c] = out[c] or out[self.parent[c]]
        return out


def line_blocks(page: str) -> Lines:
    lines = Lines()
    part: list[str] = []
    path: list[tuple[str, int]] = []  # open containers: name, number
    skip: list[str] = []  # open elements from the skipped one inwards
    open_, skipped = Counter(), Counter()  # their names
    inside, at = 0, 0

    def flush(empty: int = 0) -> None:
        t = " ".join(html.unescape("".join(part)).split())
        part.clear()
        here = path[-1][1] if path else 0
        if t:
            lines.add(t, inside > 0, here)
        for _ in range(empty):
            lines.add("", inside > 0, here)

    def nest(name: str, closing: bool, attrs: str) -> None:
        if not closing:
            up = path[-1][1] if path else 0
            lines.parent.append(up)
            lines.marked.append(lines.marked[up] or name == "article" and bool(attrs) and _marked(attrs))
            path.append((name, len(lines.parent) - 1))
            open_[name] += 1
        elif open_[name]:
            while True:
                last = path.pop()[0]
                open_[last] -= 1
                if last == name:
                    break

    found = tags(page)
    tag = next(found, None)
    while tag:
        start, end, closing, name, attrs = tag
        if not skip:
            part.append(page[at:start])
        at = end
        if name and skip:
            if name in VOID or attrs.endswith("/"):
                pass
            elif not closing:
                if name not in ("p", "li", "td", "tr", "th", "dt", "dd", "b", "i"):  # those often stay open
                    skip.append(name)
                    skipped[name] += 1
            elif skipped[name]:
                while True:
                    last = skip.pop()
                    skipped[last] -= 1
                    if last == name:
                        break
            elif name in ("body", "html", "article", "main"):  # the skipped element was never closed
                skip.clear()
                skipped.clear()
            if skip or not closing:
                name = ""
            else:
                if name in BLOCK or name in OUT:
                    flush()
                if name not in ("article", "main"):
                    name = ""
        if not name:
            pass
        elif not closing and name in RAW:
            end = ENDS[name].search(page, at)
            at = len(page) if not end else (page.find(">", end.end()) + 1 or len(page))
            flush(GAP) if name in ("script", "style", "head", "title") else part.append(" ")
        elif not closing and name not in VOID and (name in OUT or name == "header" and not inside or name not in ("html", "body", "article", "main") and attrs and _marked(attrs)):
            flush(GAP)
            skip.append(name)
            skipped[name] += 1
        elif name in PAGE_PART:
            flush(GAP if name in ("article", "main") or not inside else 0)
            if name in ("article", "main"):
                inside = max(0, inside + (-1 if closing else 1))
                nest(name, closing, attrs)
        elif name in BLOCK:
            flush()
            if name == "div":
                nest(name, closing, attrs)
        elif name == "br":
            part.append(" ")
        try:
            tag = found.send(at)
        except StopIteration:
            tag = None
    if not skip:
        part.append(page[at:])
    flush()
    return _joined(lines)


def _joined(lines: Lines) -> Lines:
    """``lines`` with the containers of several lines only, and without the empty lines between two lines of one container."""
    held = lines.totals((i, 1) for i, t in enumerate(lines.text) if t)
    near = list(range(len(lines.parent)))  # the innermost container of several lines
    for c in range(1, len(near)):
        if held[c] < 2:
            near[c] = near[lines.parent[c]]
    out, gap, last = Lines(), [], None
    out.parent, out.marked = lines.parent, lines.marked
    for i, t in enumerate(lines.text):
        c = lines.container[i]
        if not t:
            gap.append(i)
            continue
        here = (lines.inside[i], lines.marked[c], near[c])
        if last != here:
            for k in gap:
                out.add("", lines.inside[k], lines.container[k])
        gap, last = [], here
        out.add(t, here[0], c)
    return out


def main_text(page: str | None) -> str:
    if not page:
        return ""
    lines = line_blocks(page)
    size = [len(x) for x in lines.text]
    passages, start = [], None
    window = sum(size[:WINDOW])
    for i in range(len(size) + 1):  # window over lines i .. i + WINDOW - 1
        if start is None and window:
            start = i  # surge
        elif start is not None and not window:
            passages.append((start, i))  # dive
            start = None
        window += (size[i + WINDOW] if i + WINDOW < len(size) else 0) - (size[i] if i < len(size) else 0)
    if start is not None:
        passages.append((start, len(size)))
    if not passages:
        return ""
    marked = [lines.marked[c] for c in lines.container]
    total = [sum(size[a:b]) for a, b in passages]
    most = max(total)
    best = range(*passages[total.index(most)])
    remarks = any(marked[i] for i in best if size[i])  # the longest passage lies in an article marked as none
    if any(lines.inside[i] for i in best if size[i]):
        own = {i for i, x in enumerate(lines.inside) if x and (remarks or not marked[i])}
        most = sum(size[i] for i in own)
    else:
        held = lines.totals((i, 1) for i, n in enumerate(size) if n)
        weight = lines.totals((i, size[i]) for i in best)
        box = max((c for c, n in enumerate(weight) if c and held[c] > 1 and 2 * n >= most), default=0)
        in_box = lines.within(box)
        shares = lambda i: in_box[lines.container[i]] if box else not lines.inside[i]
        own = {i for p in passages if any(size[i] and shares(i) for i in range(*p)) for i in range(*p) if not marked[i]}
    for p, n in zip(passages, total):
        if n >= SHARE * most:
            own.update(i for i in range(*p) if remarks or not marked[i])
    return "\n".join(x for i, x in enumerate(lines.text) if x and i in own)


def extract(pages: DataFrame, html_col: str = "html", out: str = "text") -> DataFrame:
    """``pages`` without ``html_col``, with the extracted text in ``out`` (never null); a column that is named so already gives way."""

    def run(batches):
        for b in batches:
            *own, pages = b.columns
            yield pa.record_batch([*own, pa.array([main_text(h) for h in pages.to_pylist()], pa.string())], names=[*b.schema.names[:-1], out])

    kept = others(pages, html_col, out)
    return pages.select(*kept, F.col(html_col).alias(free_name(pages))).mapInArrow(run, extended(pages.select(*kept).schema, f"{out} string"))
