"""Main text of web pages by wrappers that are inferred from the pages of each host."""

from __future__ import annotations

import html
import json
import re
from collections.abc import Iterator
from dataclasses import dataclass, field
from hashlib import blake2b

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .support import Scratch

# Element names of the HTML standard, by what they do to text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
RAW = frozenset("script style textarea title xmp noembed noframes".split())
TEXTLESS = frozenset("head script style noscript template iframe object embed svg canvas audio video select option textarea input title xmp noembed noframes math map".split())
BESIDE = frozenset("nav footer aside form button dialog menu".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section table ul".split())
#: A start tag of the first kind ends an open element of the second.
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "tbody": {"tr", "td", "th", "thead", "tbody"}, "tfoot": {"tr", "td", "th", "tbody"}}
#: Such words in a class, id or role mark what is not the article.
ASIDE = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|adbox|adslot|banner\w*|sponsor\w*|promo\w*|comments?|commentlist|comment\w*|respond|repl(?:y|ies)|disqus\w*|nav|navbar|navigation|menu\w*|breadcrumbs?|"
    r"sidebars?|side|footer|header|masthead|cookies?|consent|gdpr|notices?|alerts?|newsletters?|subscri\w+|signup|login|share|sharing|social\w*|related|recommended|widgets?|popups?|modals?|overlay|toolbar|pagination|pager|skip|hidden|contentinfo|complementary|search)(?:$|[\s_-])",
    re.I,
)
_ATTRIBUTE = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?")
_NAME = re.compile(r"/?([a-zA-Z][^\s/>]*)")
_STOP = re.compile(r">|=\s*([\"'])")
_SPACE = re.compile(r"\s+")
#: Elements nested deeper stand beside each other at this depth, as in browsers.
DEEPEST = 200
#: From so many runs of alike children on, all children are one repeated group; so do alignments with more cells.
RUNS, CELLS = 24, 4_096
#: So many different texts at a host must have been seen before an equal text on all its pages counts as template.
DISTINCT = 3
#: Least share of an element's own text in the element inside it that the article is looked for in.
SHARE = 0.6


@dataclass
class Element:
    name: str
    sign: str  # name, with its class if it has one; digits in it count as one
    kind: str = ""  # "", "never", "aside", "header", "main"
    items: list = field(default_factory=list)  # elements and strings


def _element(name: str, raw: str) -> Element:
    attributes = {k.lower(): html.unescape(v.strip("\"'")) for k, v in _ATTRIBUTE.findall(raw)} if raw and not raw.isspace() else {}
    marks = " ".join(attributes.get(k, "") for k in ("class", "id", "role"))
    kind = ""
    if name in TEXTLESS or "hidden" in attributes or attributes.get("aria-hidden") == "true" or re.search(r"display\s*:\s*none", attributes.get("style", "")):
        kind = "never"
    elif name in BESIDE:
        kind = "aside"
    elif name == "main" or name == "article" or attributes.get("role") == "main":
        kind = "main" if not ASIDE.search(marks) else "aside"
    elif name == "header":
        kind = "header"
    elif name not in ("html", "body") and marks.strip() and ASIDE.search(marks):
        kind = "aside"
    return Element(name, f"{name}.{re.sub('[0-9]+', '0', attributes['class'])}" if attributes.get("class") else name, kind)


def _tags(page: str) -> Iterator[tuple[str, str, str]]:
    """(kind, name, rest) in page order: text, start, end, and raw for what a raw element holds. Every sign is looked at a bounded number of times.

    A quoted value may hold '>'. Where the page ends inside a quote, quotes don't count from there on; a '<' that begins
    no tag, or whose tag never ends, is text.
    """
    at, n, quotes = 0, len(page), True
    raw_ends: dict[str, int] = {}
    while at < n:
        if page[at] != "<":
            end = page.find("<", at)
            end = n if end < 0 else end
            yield "text", "", page[at:end]
            at = end
            continue
        for begin, stop in (("<!--", "-->"), ("<![CDATA[", "]]>"), ("<!", ">"), ("<?", ">")):
            if page.startswith(begin, at):
                end = page.find(stop, at + len(begin))
                if begin == "<![CDATA[":
                    yield "text", "cdata", page[at + len(begin) : n if end < 0 else end]
                at = n if end < 0 else end + len(stop)
                break
        else:
            m = _NAME.match(page, at + 1)
            end = -1
            if m:
                end, look = -1, m.end()
                while quotes and (s := _STOP.search(page, look)):
                    if s[1] is None:
                        end = s.start()
                        break
                    close = page.find(s[1], s.end())
                    if close < 0:
                        break
                    look = close + 1
                if end < 0:
                    quotes = False
                    end = page.find(">", m.end())
            if end < 0:
                yield "text", "", "<"
                at += 1
                if m:  # no tag ends from here on
                    yield "text", "", page[at:]
                    return
                continue
            name = m[1].lower()
            if page[at + 1] == "/":
                yield "end", name, ""
                at = end + 1
                continue
            yield "start", name, page[m.end() : end]
            at = end + 1
            if name in RAW:
                if raw_ends.get(name, 0) >= 0:
                    close = re.compile(rf"</{name}[\s/>]", re.I).search(page, at)
                    raw_ends[name] = close.start() if close else -1
                stop = raw_ends[name] if raw_ends[name] >= 0 else n
                yield "text", "raw", page[at:stop]
                at = stop


def parse(page: str) -> Element:
    """The page's tree; missing end tags are put in as browsers do, white space is kept."""
    root = Element("", "")
    stack, opened = [root], {}  # opened: how many open elements have a name
    hold = lambda: stack[min(len(stack) - 1, DEEPEST)]

    def put(text: str) -> None:
        top = stack[-1]
        if len(stack) - 1 <= DEEPEST:
            top.items.append(text)
        else:  # too deep: in page order at the deepest place
            hold().items.append(Element("span", "span", top.kind, [text]))

    def close(i: int) -> None:
        for e in stack[i:]:
            opened[e.name] -= 1
        if len(stack) - 1 > DEEPEST:
            hold().items.append(Element("br", "br"))
        del stack[i:]

    for kind, name, rest in _tags(page):
        if kind == "text":
            put(rest if name else html.unescape(rest) if "&" in rest else rest)
        elif kind == "end":
            if name == "br":
                hold().items.append(Element("br", "br"))
            if not opened.get(name):
                continue
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].name == name:
                    close(i)
                    break
                if name in INLINE and stack[i].name not in INLINE:
                    break
        else:
            ends = SIBLINGS.get(name, frozenset())
            if (name in CLOSES_P and opened.get("p")) or any(opened.get(x) for x in ends):
                for i in range(len(stack) - 1, 0, -1):
                    if stack[i].name in ends or (stack[i].name == "p" and name in CLOSES_P):
                        close(i)
                        break
                    if stack[i].name not in INLINE and stack[i].name != "p" and not (ends and stack[i].name in ("td", "th", "tr")):
                        break
            new = _element(name, rest)
            if len(stack) > DEEPEST and stack[-1].kind in ("never", "aside"):
                new.kind = stack[-1].kind
            elif len(stack) > DEEPEST and new.kind not in ("never", "aside"):
                new.kind = ""
            if len(stack) - 1 < DEEPEST or name in VOID:
                hold().items.append(new)
            elif len(stack) - 1 >= DEEPEST:
                hold().items.append(Element("br", "br") if name not in INLINE else "")
            if name not in VOID:
                stack.append(new)
                opened[name] = opened.get(name, 0) + 1
    return root


# --- wrappers --------------------------------------------------------------------------------------------------
# A wrapper is a union-free expression as nested lists, a node for each place of a page. The fields of a node:
SIGN, KIND, OPTIONAL, REPEATED, LOOP, TEXT, CHARS, LINKS, CHILDREN = range(9)
# TEXT is None for no text, a digest for one text on all pages, "*" for a slot. CHARS and LINKS count the signs that
# stand there on all pages, and those in links. With LOOP the children are one repeated group of optional parts.


def _digest(text: str) -> str:
    return blake2b(text.encode("utf-8", "replace"), digest_size=6).hexdigest()


def _own_text(e: Element) -> tuple[str, int]:
    """The text of a block itself, inline elements in it included, and how much of it is links."""
    out, links = [], 0
    for x in e.items:
        if isinstance(x, str):
            out.append(x)
        elif x.name in INLINE and x.kind != "never":
            text, inner = _own_text(x)
            out.append(text)
            links += len(text) if x.name == "a" else inner
    return "".join(out), links


def _blocks(e: Element) -> Iterator[Element]:
    """The blocks right inside a block; those that stand in inline elements count as its own."""
    for x in e.items:
        if not isinstance(x, str) and x.kind != "never":
            if x.name not in INLINE:
                yield x
            else:
                yield from _blocks(x)


def shape(e: Element, names: bool = True) -> list:
    """The tree as an expression: runs of alike siblings become one repeated group. Without `names` no element is left out by its name."""
    text, links = _own_text(e)
    text = _SPACE.sub(" ", text).strip()
    children: list = []
    if not (names and e.kind == "aside"):
        for x in _blocks(e):
            if x.name == "br":
                continue
            own = shape(x, names)
            if children and children[-1][SIGN] == own[SIGN]:
                children[-1] = merge(children[-1], own, True)
                children[-1][REPEATED] = True
            else:
                children.append(own)
    made = [e.sign, e.kind if names else "", False, False, False, _digest(text) if text else None, len(text), links, children]
    return _fold_runs(made, True) if len(children) > RUNS else made


def _fold_runs(w: list, one_page: bool) -> list:
    """All children as one repeated group: one node a sign, in the order in which signs come first."""
    if not w[LOOP]:
        by_sign: dict[str, list] = {}
        for c in w[CHILDREN]:
            by_sign[c[SIGN]] = merge(by_sign[c[SIGN]], c, one_page) if c[SIGN] in by_sign else c
        w = [*w[:LOOP], True, *w[LOOP + 1 : CHILDREN], list(by_sign.values())]
    return w


def merge(a: list, b: list, one_page: bool = False) -> list:
    """The least expression of this kind that covers both: mismatches become slots, optional or repeated groups.

    On one page the texts of a repeated group are one text, so a group that is the same on all pages shows as such.
    """
    if one_page:
        text = _digest((a[TEXT] or "") + (b[TEXT] or "")) if a[TEXT] or b[TEXT] else None
    else:
        text = a[TEXT] if a[TEXT] == b[TEXT] else "*"
    made = [a[SIGN], a[KIND] or b[KIND], a[OPTIONAL] or b[OPTIONAL], a[REPEATED] or b[REPEATED], False, text, a[CHARS] + b[CHARS], a[LINKS] + b[LINKS], []]
    if a[LOOP] or b[LOOP] or len(a[CHILDREN]) * len(b[CHILDREN]) > CELLS:
        a, b = _fold_runs(a, one_page), _fold_runs(b, one_page)
        both = {c[SIGN]: c for c in a[CHILDREN]}
        for c in b[CHILDREN]:
            both[c[SIGN]] = merge(both[c[SIGN]], c, one_page) if c[SIGN] in both else c
        made[LOOP], made[CHILDREN] = True, list(both.values())
        return made
    for x, y in _pairs([c[SIGN] for c in a[CHILDREN]], [c[SIGN] for c in b[CHILDREN]]):
        node = merge(a[CHILDREN][x], b[CHILDREN][y], one_page) if x is not None and y is not None else list(a[CHILDREN][x] if y is None else b[CHILDREN][y])
        node[OPTIONAL] = node[OPTIONAL] or x is None or y is None
        if made[CHILDREN] and made[CHILDREN][-1][SIGN] == node[SIGN]:  # two alike in a row are one repeated group
            node = merge(made[CHILDREN].pop(), node, one_page)
            node[REPEATED] = True
        made[CHILDREN].append(node)
    return _fold_runs(made, one_page) if len(made[CHILDREN]) > 2 * RUNS else made


def _pairs(x: list[str], y: list[str]) -> list[tuple[int | None, int | None]]:
    """Places of two sequences in one order, equal ones paired along a longest common subsequence."""
    if x == y:
        return [(i, i) for i in range(len(x))]
    n, m = len(x), len(y)
    longest = [[0] * (m + 1) for _ in range(n + 1)]
    for i in range(n - 1, -1, -1):
        for j in range(m - 1, -1, -1):
            longest[i][j] = longest[i + 1][j + 1] + 1 if x[i] == y[j] else max(longest[i + 1][j], longest[i][j + 1])
    out, i, j = [], 0, 0
    while i < n or j < m:
        if i < n and j < m and x[i] == y[j]:
            out.append((i, j))
            i, j = i + 1, j + 1
        elif j == m or (i < n and longest[i + 1][j] >= longest[i][j + 1]):
            out.append((i, None))
            i += 1
        else:
            out.append((None, j))
            j += 1
    return out


def expression(w: list) -> str:
    """The wrapper as readable text."""
    inner = " ".join(expression(c) for c in w[CHILDREN])
    if w[LOOP]:
        inner = f"({inner})+"
    inner = " ".join(x for x in ("#text" if w[TEXT] == "*" else f"'{w[TEXT]}'" if w[TEXT] else "", inner) if x)
    return (f"{w[SIGN]}({inner})" if inner else w[SIGN]) + ("+" if w[REPEATED] else "") + ("?" if w[OPTIONAL] else "")


# --- rules -----------------------------------------------------------------------------------------------------

KEEP, DROP, REGION = "k", "d", "r"


def _content(w: list, fixed: bool, held: dict[int, int]) -> int:
    """Signs of a subtree that may be article text: in slots, and not mostly links; with `fixed`, one text on all pages is template."""
    own = 0
    if w[KIND] not in ("aside", "header"):
        if w[TEXT] is not None and not (fixed and w[TEXT] != "*") and 2 * w[LINKS] < w[CHARS]:
            own = w[CHARS] - w[LINKS]
        own += sum(_content(c, fixed, held) for c in w[CHILDREN])
    held[id(w)] = own
    return own


def _named(w: list, name: str) -> list[list]:
    """Outermost nodes of kind main and of that element name ('' for any)."""
    out, left = [], list(w[CHILDREN])
    while left:
        c = left.pop(0)
        if c[KIND] == "main" and (not name or c[SIGN].split(".")[0] == name):
            out.append(c)
        elif c[KIND] != "aside":
            left = c[CHILDREN] + left
    return out


def _has_heading(w: list, held: dict[int, int]) -> bool:
    left = [w]
    while left:
        c = left.pop()
        if c[SIGN].split(".")[0] in HEADINGS and held.get(id(c)):
            return True
        left += c[CHILDREN]
    return False


def locate(w: list, fixed: bool) -> list:
    """The rule of a wrapper: a copy of its signs with what to do at each place.

    The article's region: those nodes marked as article (or else as main) that hold most of the varying text; in a wrapper
    without such marks the innermost container that holds SHARE of its parent's, unless a heading stands beside it.
    Inside the region, places with one text on all pages are left out as template, as are repeated groups of links where
    nothing marks the region.
    """
    held: dict[int, int] = {}
    _content(w, fixed, held)
    marked = [c for name in ("article", "") for c in _named(w, name) if held[id(c)]]
    if marked:
        first = [c for c in marked if c[SIGN].split(".")[0] == marked[0][SIGN].split(".")[0]]
        alone = [c for c in first if not c[REPEATED]]
        most = max(held[id(c)] for c in first)
        regions = [c for c in first if not c[REPEATED] or not alone or held[id(c)] == most]
    else:
        at = w
        while True:
            inner = [c for c in at[CHILDREN] if c[KIND] not in ("aside", "header")]
            best = max(inner, key=lambda c: held[id(c)], default=None)
            if best is None or best[REPEATED] or best[TEXT] is not None or not best[CHILDREN] or held[id(best)] < SHARE * held[id(at)] or not held[id(best)]:
                break
            if any(_has_heading(c, held) for c in inner if c is not best):
                break
            at = best
        regions = [at]
    chosen = {id(c) for c in regions}

    def rule(c: list, inside: bool) -> list:
        role = KEEP
        if id(c) in chosen:
            role, inside = REGION, True
        elif c[KIND] == "aside" or (c[KIND] == "header" and not marked):
            role = DROP
        elif inside and fixed and c[TEXT] not in (None, "*") and not c[OPTIONAL]:
            role = DROP if not c[CHILDREN] else "t"  # its own text only
        elif inside and not marked and c[REPEATED] and not c[CHILDREN] and c[LINKS] * 10 >= c[CHARS] * 9 > 0:
            role = DROP
        return [c[SIGN], role, c[LOOP], [rule(x, inside) for x in c[CHILDREN]] if role != DROP else []]

    return rule(w, False)


def apply(tree: Element, rule: list | None) -> str | None:
    """Text of the region that the rule names, blocks joined by one space; None if the page has no such place.

    The page's outline is aligned with the rule node by node, as when the wrapper was made.
    """
    out: list[str] = []
    found = False

    def walk(e: Element, r: list | None, inside: bool) -> None:
        nonlocal found
        if r is not None and r[1] == REGION:
            inside = found = True
        runs: list[tuple[str, list[Element]]] = []
        for x in _blocks(e):
            if x.name != "br":
                if runs and runs[-1][0] == x.sign:
                    runs[-1][1].append(x)
                else:
                    runs.append((x.sign, [x]))
        of: dict[int, list] = {}
        if r is not None and r[3]:
            if r[2] or len(runs) * len(r[3]) > CELLS:
                by_sign = {c[0]: c for c in r[3]}
                of = {id(x): by_sign[s] for s, members in runs if s in by_sign for x in members}
            else:
                for i, j in _pairs([s for s, _ in runs], [c[0] for c in r[3]]):
                    if i is not None and j is not None:
                        of |= {id(x): r[3][j] for x in runs[i][1]}
        emit(e, r, inside, of)

    def emit(e: Element, r: list | None, inside: bool, of: dict[int, list]) -> None:
        for x in e.items:
            if isinstance(x, str):
                if inside and (r is None or r[1] != "t"):
                    out.append(x)
            elif x.kind == "never" or (x.kind == "aside" and x.name in INLINE):
                out.append("" if x.name in INLINE else " ")
            elif x.name in INLINE:
                emit(x, r, inside, of)
            else:
                own = of.get(id(x))
                out.append(" ")
                if own is None and x.kind == "aside" or own is not None and own[1] == DROP:
                    continue
                walk(x, own, inside)
                out.append(" ")

    walk(tree, rule, False)
    return _SPACE.sub(" ", "".join(out)).strip() if found else None


def main_text(tree: Element, rule: list | None = None, names: bool = True) -> str:
    """The text by the host's rule; by the page's own outline where there is none or it names no place of this page."""
    text = apply(tree, rule) if rule is not None else None
    return text if text is not None else apply(tree, locate(shape(tree, names), False)) or ""


# --- over hosts ------------------------------------------------------------------------------------------------


def host(url: Column) -> Column:
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1)), F.lit(""))


def _texts(seen: list[str], new: list[str]) -> list[str]:
    return sorted({*seen, *new})[:DISTINCT]


def _gather(rows: Iterator[tuple[str, list, int, list[str]]], most: int = 5_000) -> Iterator[pa.RecordBatch]:
    """Merge wrappers of equal hosts as they come; at most `most` hosts are held."""
    held: dict[str, list] = {}

    def out() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays(
            [pa.array(list(held), pa.string()), pa.array([json.dumps(v[0]) for v in held.values()], pa.string()), pa.array([v[1] for v in held.values()], pa.int64()), pa.array([json.dumps(v[2]) for v in held.values()], pa.string())],
            ["host", "wrapper", "pages", "texts"],
        )

    for name, w, pages, texts in rows:
        if name in held:
            own = held[name]
            held[name] = [merge(own[0], w), own[1] + pages, _texts(own[2], texts)]
        else:
            if len(held) >= most:
                yield out()
                held.clear()
            held[name] = [w, pages, texts]
    if held:
        yield out()


WRAPPERS = "host string, wrapper string, pages long, texts string"


def _induce(names: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows():
            for batch in batches:
                for name, page in zip(batch.column("host").to_pylist(), batch.column("html").to_pylist(), strict=True):
                    w = shape(parse(page or ""), names)
                    yield name, w, 1, [_digest("".join(_slots(w)))]

        return _gather(rows())

    return run


def _slots(w: list) -> Iterator[str]:
    """The digests of a page's texts, for telling pages apart."""
    left = [w]
    while left:
        c = left.pop()
        if c[TEXT] and c[KIND] != "aside":
            yield c[TEXT]
        left += c[CHILDREN]


def _combine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    def rows():
        for batch in batches:
            for name, w, pages, texts in zip(*(batch.column(c).to_pylist() for c in ("host", "wrapper", "pages", "texts")), strict=True):
                yield name, json.loads(w), pages, json.loads(texts)

    return _gather(rows())


def wrappers(pages: DataFrame, names: bool = True) -> DataFrame:
    """host, wrapper, pages, texts: one expression a host that covers all its pages.

    Every page takes part. Each task first merges the pages of a host that it holds; partial wrappers, as small as a
    page's outline, meet by host and a number, then by host, so a hot host is no larger for a task than its outline.
    """
    partial = pages.select(host(F.col("url")).alias("host"), "html").mapInArrow(_induce(names), WRAPPERS)
    some = partial.withColumn("part", F.pmod(F.xxhash64("wrapper"), F.lit(16))).repartition("host", "part").drop("part").mapInArrow(_combine, WRAPPERS)
    return some.repartition("host").mapInArrow(_combine, WRAPPERS)


def _extract(names: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rules: dict[str, list] = {}
        for batch in batches:
            texts = []
            for page, rule in zip(batch.column("html").to_pylist(), batch.column("rule").to_pylist(), strict=True):
                if rule is not None and rule not in rules:
                    if len(rules) > 2_000:
                        rules.clear()
                    rules[rule] = json.loads(rule)
                texts.append(main_text(parse(page or ""), rules.get(rule), names))
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return run


def _rules(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rules = [json.dumps(locate(json.loads(w), len(json.loads(seen)) >= DISTINCT)) for w, seen in zip(batch.column("wrapper").to_pylist(), batch.column("texts").to_pylist(), strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column("host"), pa.array(rules, pa.string())], ["host", "rule"])


def extract(pages: DataFrame, scratch: Scratch | None = None, names: bool = True, by_host: bool = True) -> DataFrame:
    """page_id, url, text, n_chars; one row per row of pages, whatever other columns it has.

    Wrapper induction: the outlines of a host's pages are aligned, mismatches become optional or repeated groups and text
    slots. The wrapper then says where the article is (locate): in the marked or else the dominating container of varying
    text; menus, headers, footers, sidebars, notices, adverts, forms, scripts and reader comments are left out by
    element and by class, id or role, and places that hold one text on all pages of a host with DISTINCT different
    texts or more, as template. Pages that the host's wrapper does not fit are read by their own outline. Without
    `names` neither element names nor classes are looked at; without `by_host` every page stands alone.

    Null html gives an empty text; a null or strange url is a page of the host "". Repeated rows give equal texts, an
    empty table no rows. Very long and deeply nested pages are read whole, in time that grows with their length; elements
    nested over DEEPEST deep count as siblings there.
    """
    scratch = scratch or Scratch(pages.sparkSession, "html")
    named = pages.select("page_id", "url", "html", host(F.col("url")).alias("host"))
    if by_host:
        rules = scratch.keep(wrappers(pages, names).mapInArrow(_rules, "host string, rule string"), "rules")
        named = named.join(rules, "host", "left")
    else:
        named = named.withColumn("rule", F.lit(None).cast("string"))
    return named.select("page_id", "url", "html", "rule").mapInArrow(_extract(names), "page_id long, url string, text string, n_chars long")
