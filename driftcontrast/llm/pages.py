"""Main text of web pages by minimum-cut labelling.

A page is parsed into blocks: runs of text between block-level tags. A small linear classifier gives each block the cost
to be called content and the cost to be called boilerplate, from the elements it lies in (their names and the words of
their class, id and role), its share of linked text, its length and its punctuation. Those costs are its capacities to
the two terminals. Smoothness edges join neighbouring blocks, and blocks that follow each other in one container. The
minimum cut is the cheapest labelling, and content blocks are joined in page order.

Weights are fixed values set by hand: no page is labelled, so none are learned. Null or empty html gives an empty text.
Text in scripts, styles, templates and other parts that are never shown is no block. Markup may be broken: end tags
without a beginning are ignored, elements left open end with what holds them (a head with the first thing that it cannot
hold), and an entity cut off stays as it is. Pages are read in linear time. Names on html and body are no evidence, and on
article and main only whole names are.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from driftcontrast.llm.common import add_columns, field, table
from driftcontrast.llm.mincut import Cut

OPEN = re.compile(r"<([a-zA-Z][a-zA-Z0-9:-]*)")
#: A quoted value of an attribute; without its end if the text ends first.
VALUE = re.compile(r"=\s*(?:\"[^\"]*(\"|\Z)|'[^']*('|\Z))")
NAMES = re.compile(r"\b(?:class|id|role|itemprop)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.IGNORECASE)
SPACE = re.compile(r"\s+")
STOP = re.compile(r"[.!?…](?:\s|$)")

# Elements that part blocks, elements without an end, and the classifier's weights.
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html"
    " legend li main menu nav ol option p pre search section summary table tbody td tfoot th thead tr ul caption button label select head".split()
)
#: Elements whose text is never shown, up to their end tag; and those that hold no markup, so that they run on without one.
HIDDEN = frozenset("script style noscript template iframe textarea canvas title".split())
RAW = frozenset("script style textarea title".split())
END = {name: re.compile(rf"</{name}(?=[\s/>])[^>]*>?", re.IGNORECASE) for name in HIDDEN}
#: What a head may hold: anything else ends it, as its end tag may be left out.
IN_HEAD = frozenset("base link meta noscript script style template title".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CLOSES = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
#: An end of these is not looked for beyond them.
SCOPE = frozenset("article aside body div footer form header html li main nav section table td ul ol".split())

ELEMENT = {
    "article": 3.0, "main": 2.5, "p": 0.6, "h1": 0.6, "h2": 0.4, "h3": 0.4, "blockquote": 0.5, "pre": 0.5, "figcaption": -0.3, "li": -0.3,
    "nav": -8.0, "footer": -8.0, "aside": -7.0, "header": -6.0, "form": -8.0, "menu": -7.0, "dialog": -7.0, "button": -8.0, "label": -4.0,
    "head": -20.0, "search": -7.0, "select": -8.0, "option": -8.0, "fieldset": -5.0, "legend": -3.0,
}
GOOD_NAMES = frozenset("article articlebody content entry main post story text body".split())
BAD_NAMES = frozenset(
    "ad ads advert advertisement adverts banner banners breadcrumb breadcrumbs byline comment comments consent contentinfo cookie cookies copyright dialog disqus"
    " footer form gdpr header hidden legal links login masthead menu menubar modal nav navbar navigation newsletter notice notices overlay pager"
    " pagination popup promo promoted promotion recommended related replies reply respond search share sharing sidebar signup skip social sponsor sponsored"
    " subscribe tags teaser toolbar topbar widget widgets alert complementary aside discussion feedback outbrain taboola".split()
)
MODIFIERS = ("has-", "no-", "with-", "without-", "is-", "not-", "has_", "no_", "with_", "without_", "is_", "not_")
WEIGHT_GOOD, WEIGHT_BAD = 1.5, -7.0
WEIGHT_LINKS, WEIGHT_LONG, WEIGHT_STOP, BASE = -3.0, 0.25, 0.4, -0.4
#: Smoothness: between neighbours, and more where they follow each other in one container.
NEAR, SAME = 0.25, 0.75

_known: dict[tuple[str, str], tuple[float, float]] = {}


def evidence(name: str, attributes: str) -> tuple[float, float]:
    """What an element says for and against all text in it."""
    own = ELEMENT.get(name, 0.0)
    good, bad = max(own, 0.0), min(own, 0.0)
    if attributes and name not in ("html", "body"):
        names = {w for m in NAMES.finditer(attributes) for w in (m[1] or m[2] or m[3] or "").lower().split()}
        if name in ("article", "main"):
            words = names
        else:
            # A name that tells what its element has, or has not, is no name of the element itself.
            words = {w for x in names if not x.startswith(MODIFIERS) for w in re.split(r"[^a-z]+", x)}
        if words & BAD_NAMES:
            bad += WEIGHT_BAD
        elif words & GOOD_NAMES:
            good += WEIGHT_GOOD
    return good, bad


class Block:
    __slots__ = ("bad", "good", "linked", "parent", "text")

    def __init__(self, text: str, linked: int, good: float, bad: float, parent: int):
        self.text, self.linked, self.good, self.bad, self.parent = text, linked, good, bad, parent

    def content(self) -> float:
        """How much more likely content than boilerplate."""
        n = len(self.text)
        score = BASE + (self.bad + 0.2 * self.good if self.bad else self.good)
        score += WEIGHT_LONG * min(4.0, n / 60) + WEIGHT_STOP * bool(STOP.search(self.text))
        return score + WEIGHT_LINKS * min(1.0, self.linked / n)


def tokens(html: str) -> Iterator[tuple[str, str, str]]:
    """(kind, name or text, attributes) of a page in order; kind: text, open, close or alone. Time is linear in the page.

    Comments, declarations and hidden elements are left out. What never ends runs to the end of the page where it can hold
    no markup, and is text or no tag at all elsewhere.
    """
    at, n, last = 0, len(html), html.rfind(">")
    endless: set[str] = set()
    while at < n:
        i = html.find("<", at)
        if i < 0:
            yield "text", html[at:], ""
            return
        if i > at:
            yield "text", html[at:i], ""
        if html.startswith("<!--", i):
            k = html.find("-->", i + 4)
            at = n if k < 0 else k + 3
            continue
        sign = html[i + 1 : i + 2]
        if sign in ("!", "?", "/"):
            m = OPEN.match("<" + html[i + 2 : i + 66]) if sign == "/" else None
            at = n if i > last else html.find(">", i) + 1
            if m:
                yield "close", m[1].lower(), ""
            continue
        m = OPEN.match(html, i)
        if not m or m.end() > last:
            yield "text", "<", ""
            at = i + 1
            continue
        name, begin = m[1].lower(), m.end()
        k = html.find(">", begin)
        # A sign inside a quoted value does not end the tag, if the value and the tag end at all.
        start = begin
        while (quote := next((v for v in VALUE.finditer(html, start, k) if not (v[1] or v[2])), None)) is not None:
            mark = quote[0].lstrip("= \t\r\n\f")[0]
            close = html.find(mark, k)
            if close < 0 or close > last:
                break
            start, k = close + 1, html.find(">", close)
        attributes = html[begin:k]
        at = k + 1
        if name in HIDDEN and not attributes.endswith("/"):
            end = END[name].search(html, at) if name not in endless else None
            if end:
                at = end.end()
                yield "alone", name, ""
            elif name in RAW:
                return
            else:
                endless.add(name)
            continue
        yield ("alone" if name in VOID or attributes.endswith("/") else "open"), name, attributes


class Element:
    __slots__ = ("bad", "container", "good", "name")

    def __init__(self, name: str, good: float, bad: float, container: int):
        self.name, self.good, self.bad, self.container = name, good, bad, container


def parse(html: str) -> list[Block]:
    """The blocks of a page that are ever shown, in order. parent: the number of the element that holds the block.

    Each scope knows how many elements of a name are open in it, so an end tag without a beginning costs nothing.
    """
    blocks: list[Block] = []
    stack = [Element("", 0.0, 0.0, 0)]
    scopes: list[dict[str, int]] = [{}]
    everywhere: dict[str, int] = {}
    count, links, linked = 0, 0, 0
    words: list[str] = []

    def flush() -> None:
        nonlocal linked
        if words:
            text = SPACE.sub(" ", entities.unescape("".join(words))).strip()
            if text:
                blocks.append(Block(text, linked, stack[-1].good, stack[-1].bad, stack[-1].container))
            words.clear()
        linked = 0

    def leave() -> str:
        nonlocal links
        name = stack.pop().name
        everywhere[name] -= 1
        if name in SCOPE:
            scopes.pop()
        scopes[-1][name] -= 1
        links -= name == "a"
        return name

    def close(names: set[str]) -> None:
        """Ends the innermost element of these names, if the innermost scope holds one."""
        if any(scopes[-1].get(x) for x in names):
            while leave() not in names:
                pass

    for kind, name, attributes in tokens(html):
        if kind == "text":
            if stack[-1].name == "head" and not name.isspace():
                flush()
                leave()
            words.append(name)
            if links:
                linked += len(name)
            continue
        if name == "br":
            words.append(" ")
            continue
        if name in BLOCK:
            flush()
        if kind == "close":
            if name in SCOPE:
                if everywhere.get(name):
                    while leave() != name:
                        pass
            else:
                close({name})
            continue
        if stack[-1].name == "head" and name not in IN_HEAD:
            flush()
            leave()
        if kind == "alone":
            continue
        if name in CLOSES:
            close(CLOSES[name])
        key = (name, attributes) if len(attributes) < 80 and name != "a" else None
        said = _known.get(key) if key else None
        if said is None:
            said = evidence(name, attributes)
            if key and len(_known) < 5000:
                _known[key] = said
        count += 1
        top = stack[-1]
        # The container is the nearest element that may hold several blocks.
        holds = name in BLOCK and name not in ("p", "h1", "h2", "h3", "h4", "h5", "h6", "li")
        stack.append(Element(name, top.good + said[0], top.bad + said[1], count if holds else top.container))
        scopes[-1][name] = scopes[-1].get(name, 0) + 1
        everywhere[name] = everywhere.get(name, 0) + 1
        if name in SCOPE:
            scopes.append({})
        links += name == "a"
    flush()
    return blocks


def labels(blocks: list[Block]) -> list[bool]:
    """Which blocks are content: the minimum cut."""
    score = [b.content() for b in blocks]
    if all(s > 0 for s in score) or not any(s > 0 for s in score):
        return [s > 0 for s in score]
    cut = Cut(len(blocks))
    last: dict[int, int] = {}
    for i, (b, s) in enumerate(zip(blocks, score, strict=True)):
        cut.terminals(i, max(s, 0.0), max(-s, 0.0))
        before = last.get(b.parent)
        if i:
            weight = NEAR + SAME * (before == i - 1)
            cut.arc(i - 1, i, weight, weight)
        if before is not None and before != i - 1:
            cut.arc(before, i, SAME, SAME)
        last[b.parent] = i
    return cut.source_side()


def main_text(html: str | None) -> str:
    blocks = parse(html or "")
    return "\n".join(b.text for b, keep in zip(blocks, labels(blocks), strict=True) if keep)


def with_main_text(pages: DataFrame, drop: tuple[str, ...] = ()) -> DataFrame:
    """pages with text and n_chars."""

    def work(batch: pa.RecordBatch) -> list:
        texts = [main_text(h) for h in batch.column("html").to_pylist()]
        return [texts, [len(t) for t in texts]]

    return add_columns(pages, lambda: work, [field("text", "string"), field("n_chars", "long")], by="html", drop=drop)


def op5_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    return with_main_text(pages, drop=("html",)).select("page_id", "url", "text", "n_chars")
