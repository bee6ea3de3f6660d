"""Main-text extraction by wrapper induction over the pages of a host.

A page is parsed into a tree of block elements whose leaves are runs of text.
Neighbouring siblings of one label are one repeated node, so pages of a layout
have one shape however many paragraphs they hold. The trees of a host are
aligned by simple tree matching and merged into its wrapper: a leaf whose text
is the same on every page that has it is template, the others are slots. Slots
inside menus, headers, footers, sidebars, notices, adverts, forms and comments,
told by element, role or class, are not content; of the rest, those inside the
article elements count, or else those in the container that holds most of the text.
Articles and containers are chosen for each shape of page among the nodes it has,
by their mean lengths in the wrapper, so that every layout of a host keeps its own.

Induction goes up in steps: tasks merge equal shapes as they read, a salted
group merges the shapes of a host, and a last group the few partial wrappers, so
a host with a third of all pages is no hot spot. Wrappers reach the pages by a
broadcast if they take no more than BROADCAST_BYTES, else by a join.

Defined results: null html gives empty text; a null url is a host of its own
(""); a page without content blocks has empty text; a host's text is only taken for
template if at least MIN_PAGES pages have it and their main texts differ;
repeated rows are pages of their own; elements nested over MAX_DEPTH deep are taken
for siblings; a quote that is never closed ends with its tag; other columns are ignored.
"""

from __future__ import annotations

import html as entities
import json
import re
from collections.abc import Iterator
from functools import lru_cache
from hashlib import blake2b

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import materialize
from .url_filter import host_of

MIN_PAGES = 3
BROADCAST_BYTES = 32 << 20
SALTS = 32
#: A container is entered while it holds this share of its parent's text.
DOMINANT = 0.8
#: Elements nested deeper are laid side by side at this depth, as browsers do.
MAX_DEPTH = 200

#: Fixed values of the HTML standard and common naming habits.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript xmp iframe noembed noframes".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark nobr q rp rt ruby s samp small span strike strong sub sup time tt u var wbr br input".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section table ul li dd dt".split())
SIBLINGS = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "thead": ("tbody", "thead", "tfoot"), "tbody": ("tbody", "thead", "tfoot"), "tfoot": ("tbody", "thead", "tfoot")}
SCOPES = frozenset("table ul ol dl select html body article section div td th".split())
ZONE_TAGS = frozenset("head nav footer aside form script style noscript template iframe svg canvas button select textarea dialog menu object audio video map title fieldset".split())
ZONE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alertdialog alert menu menubar toolbar".split())
ZONE_WORDS = frozenset(
    "ad ads adbox adslot advert adverts advertisement advertising banner breadcrumb breadcrumbs comment comments consent cookie cookies copyright discussion disqus footer gdpr "
    "login masthead menu modal nav navbar navigation newsletter notice notices overlay pager pagination popup promo promoted promotion recommended related replies reply respond "
    "search share sharing sidebar signup social sponsor sponsored subscribe subscription toolbar topbar widget".split())
MAIN_WORDS = frozenset("article articlebody".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())

_MARKUP = re.compile(r"""<!--.*?(?:-->|$)|<(/?)([A-Za-z][^\s/>]*)((?:=\s*+(?:"[^"]*+"|'[^']*+'|[^\s"'>][^\s>]*+)|[^>])*+)>|<[!?/][^>]*>""", re.S)
_ATTRIBUTE = re.compile(r"""([^\s=/"'>]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?""")
_WORD = re.compile(r"[a-z]+")
_DIGITS = re.compile(r"\d+")


class Node:
    """A block element, or a leaf of text (label "#")."""

    __slots__ = ("label", "children", "text")

    def __init__(self, label: str):
        self.label, self.children, self.text = label, [], []


@lru_cache(maxsize=4096)
def _label(tag: str, attributes: str) -> str:
    """tag|flags|class words: flags hold z for a zone that is no content, m for an article, h for a header."""
    found = {}
    for name, *values in _ATTRIBUTE.findall(attributes):
        found.setdefault(name.lower(), next((v for v in values if v), ""))
    named = f"{found.get('class', '')} {found.get('id', '')}".lower()
    spelled = re.sub(r"([a-z])([A-Z])", r"\1 \2", f"{found.get('class', '')} {found.get('id', '')}").lower()
    words = set(_WORD.findall(spelled)) | set(_WORD.findall(named))
    role = found.get("role", "").lower()
    hidden = "hidden" in found or found.get("aria-hidden", "").lower() == "true" or "display:none" in found.get("style", "").replace(" ", "").lower()
    flags = ""
    if tag not in ("html", "body", "article", "main"):
        if tag in ZONE_TAGS or role in ZONE_ROLES or words & ZONE_WORDS or hidden:
            flags += "z"
        elif tag == "header" or "header" in words and tag == "div":
            flags += "h"
    if tag in ("article", "main") or role in ("main", "article") or found.get("itemprop", "").lower() == "articlebody":
        flags += "" if "z" in flags else "m"
    if "m" in flags:
        named = found.get("class", "").lower()  # an article's id often names its page
    return f"{tag}|{flags}|{_DIGITS.sub('0', ' '.join(sorted(set(named.split()))))}"


def parse(page: str) -> Node:
    """The block tree of a page; inline elements only carry text, and a zone is kept as an element even if inline."""
    root = Node("#root||")
    stack: list[tuple[str, Node]] = [("#root", root)]
    at, end = 0, len(page)

    def write(raw: str) -> None:
        if not raw:
            return
        node = stack[-1][1]
        if not node.children or node.children[-1].label != "#":
            if not raw.strip():
                return
            node.children.append(Node("#"))
        node.children[-1].text.append(raw)

    def close(tag: str, scopes: frozenset = frozenset()) -> None:
        for i in range(len(stack) - 1, 0, -1):
            if stack[i][0] == tag:
                del stack[i:]
                return
            if stack[i][0] in scopes:
                return

    while at < end:
        m = _MARKUP.search(page, at)
        if m is None:
            write(page[at:])
            break
        write(page[at:m.start()])
        at = m.end()
        if m[2] is None:
            continue
        tag = m[2].lower()
        if m[1]:
            if tag == "p" and not any(t == "p" for t, _ in stack):
                continue
            close(tag, frozenset() if tag in SCOPES else SCOPES - {tag})
            continue
        if tag == "br":
            write(" ")
            continue
        label = _label(tag, m[3])
        zone = "z" in label.split("|")[1]
        if tag in RAW:
            stop = re.compile(rf"</{tag}\s*>", re.I).search(page, at)
            at = stop.end() if stop else end
            continue
        if tag in VOID or (m[3].endswith("/") and zone and tag == "svg"):
            if tag not in INLINE:
                stack[-1][1].children.append(Node(label))
            continue
        if tag in CLOSES_P:
            close("p", SCOPES - {"p"})
        for other in SIBLINGS.get(tag, ()):
            close(other, frozenset({"table", "ul", "ol", "dl", "select", "menu"}) if tag != "tr" else frozenset({"table"}))
        if tag in INLINE and not zone:
            # Unclosed inline elements never hold blocks apart: they share their block's node.
            stack.append((tag, stack[-1][1]))
            continue
        node = Node(label)
        stack[min(len(stack), MAX_DEPTH) - 1][1].children.append(node)
        stack.append((tag, node))
    return root


class Merged:
    """A node of a wrapper: pages that have it, characters of its text, and the least and largest digest of its text and of its pages' main text."""

    __slots__ = ("label", "n", "chars", "lo", "hi", "main_lo", "main_hi", "children")

    def __init__(self, label: str, n: int = 1, chars: int = 0, lo: int = 0, hi: int = 0, main_lo: int = 0, main_hi: int = 0, children: list[Merged] | None = None):
        self.label, self.n, self.chars, self.lo, self.hi, self.main_lo, self.main_hi = label, n, chars, lo, hi, main_lo, main_hi
        self.children = children or []

    def dump(self) -> list:
        return [self.label, self.n, self.chars, self.lo, self.hi, self.main_lo, self.main_hi, [c.dump() for c in self.children]]

    @staticmethod
    def load(x: list) -> Merged:
        return Merged(*x[:7], [Merged.load(c) for c in x[7]])

    def shape(self) -> tuple:
        return (self.label, tuple(c.shape() for c in self.children))


def collapse(siblings: list[Node]) -> list[tuple[str, list[Node]]]:
    """Neighbours of one label, together."""
    out: list[tuple[str, list[Node]]] = []
    for node in siblings:
        if out and out[-1][0] == node.label:
            out[-1][1].append(node)
        else:
            out.append((node.label, [node]))
    return out


def clean(parts: list[str]) -> str:
    return " ".join(entities.unescape("".join(parts)).split())


def digest(data: bytes) -> int:
    """Seven bytes, and no linear code: equal edits of two texts must not cancel out."""
    return int.from_bytes(blake2b(data, digest_size=7).digest(), "little")


def summarise(same: list[Node]) -> Merged:
    """One page's repeated node."""
    label = same[0].label
    if label == "#":
        texts = [clean(x.text) for x in same]
        d = digest("\n".join(texts).encode("utf-8", "surrogatepass"))
        return Merged("#", 1, sum(map(len, texts)), d, d)
    if len(same) == 1:
        return Merged(label, children=[summarise(g) for _, g in collapse(same[0].children)])
    parts: dict[tuple, Merged] = {}
    for x in same:
        one = Merged(label, children=[summarise(g) for _, g in collapse(x.children)])
        key = one.shape()
        parts[key] = chained(parts[key], one) if key in parts else one
    out = None
    for one in parts.values():
        out = one if out is None else merge(out, one, within=True)
    return out


def chained(a: Merged, b: Merged) -> Merged:
    """Two parts of one page with equal shapes: their texts follow one another."""
    a.chars += b.chars
    if a.label == "#":
        a.lo = a.hi = digest(b"%d %d" % (a.lo, b.lo))
    for x, y in zip(a.children, b.children, strict=True):
        chained(x, y)
    return a


def size(a: Merged) -> int:
    return 1 + sum(size(c) for c in a.children)


def matching(a: Merged, b: Merged, memo: dict) -> int:
    """Simple tree matching: the most nodes that can be paired in order with equal labels and paired parents."""
    if a.label != b.label:
        return 0
    key = (id(a), id(b))
    if key not in memo:
        memo[key] = 1 + table(a.children, b.children, memo)[-1][-1]
    return memo[key]


def table(xs: list[Merged], ys: list[Merged], memo: dict) -> list[list[int]]:
    out = [[0] * (len(ys) + 1) for _ in range(len(xs) + 1)]
    for i, x in enumerate(xs, 1):
        for j, y in enumerate(ys, 1):
            out[i][j] = max(out[i - 1][j], out[i][j - 1], out[i - 1][j - 1] + matching(x, y, memo))
    return out


def align(xs: list[Merged], ys: list[Merged], memo: dict) -> list[tuple[Merged | None, Merged | None]]:
    """The best pairing of two lists in order; what has no partner stands alone."""
    if len(xs) == len(ys) and all(x.label == y.label for x, y in zip(xs, ys, strict=True)):
        return list(zip(xs, ys, strict=True))
    t, i, j, out = table(xs, ys, memo), len(xs), len(ys), []
    while i or j:
        if i and j and (m := matching(xs[i - 1], ys[j - 1], memo)) and t[i][j] == t[i - 1][j - 1] + m:
            i, j = i - 1, j - 1
            out.append((xs[i], ys[j]))
        elif i and t[i][j] == t[i - 1][j]:
            i -= 1
            out.append((xs[i], None))
        else:
            j -= 1
            out.append((None, ys[j]))
    return out[::-1]


def merge(a: Merged, b: Merged, within: bool = False, memo: dict | None = None) -> Merged:
    """The union of two aligned trees; within one page, texts follow one another and pages aren't added."""
    memo = {} if memo is None else memo
    children = [merge(x, y, within, memo) if x is not None and y is not None else (x if x is not None else y) for x, y in align(a.children, b.children, memo)]
    if within:
        lo = hi = digest(b"%d %d" % (a.lo, b.lo))
        return Merged(a.label, 1, a.chars + b.chars, lo, hi, a.main_lo, a.main_hi, children)
    return Merged(a.label, a.n + b.n, a.chars + b.chars, min(a.lo, b.lo), max(a.hi, b.hi), min(a.main_lo, b.main_lo), max(a.main_hi, b.main_hi), children)


def page_tree(root: Node) -> Merged:
    """One page as a wrapper of its own, marked with the digest of its longest text outside of zones."""
    tree = summarise([root])
    best = [0, 0]

    def longest(node: Merged) -> None:
        if "|z" in node.label:
            return
        if node.label == "#" and node.chars > best[0]:
            best[:] = [node.chars, node.lo]
        for c in node.children:
            longest(c)

    def mark(node: Merged) -> None:
        node.main_lo = node.main_hi = best[1]
        for c in node.children:
            mark(c)

    longest(tree)
    mark(tree)
    return tree


def template(node: Merged) -> bool:
    return node.n >= MIN_PAGES and node.lo == node.hi and node.main_lo != node.main_hi


Slots = list[tuple[Merged, tuple[Merged, ...]]]


def slots_of(wrapper: Merged) -> Slots:
    """The leaves of a wrapper that may be content, with their paths."""
    slots: Slots = []

    def walk(node: Merged, path: tuple[Merged, ...], header: bool) -> None:
        parts = node.label.split("|")
        flags = parts[1] if len(parts) > 1 else ""
        if "z" in flags:
            return
        inside = any("m" in p.label.split("|")[1] for p in path)
        if "h" in flags:
            header = True
        if parts[0] in HEADINGS and inside:
            header = False
        if node.label == "#":
            if not header and not template(node):
                slots.append((node, path))
            return
        for c in node.children:
            walk(c, (*path, node), header)

    walk(wrapper, (), False)
    return slots


def content(wrapper: Merged, slots: Slots, present: set[int]) -> set[int]:
    """Which nodes of a wrapper, by id(), are leaves of content of a page that has the nodes `present`."""
    slots = [(node, path) for node, path in slots if id(node) in present]
    mean = lambda node: node.chars / node.n
    # Articles of one label under one parent are parts of one text.
    articles: dict[tuple[int, str], tuple[set[int], float]] = {}
    for node, path in slots:
        # The innermost article that is no part of another's text, by the outermost mark of its own kind.
        own = next((p for p in path if p.label.startswith("article|")), None) or next((p for p in path if "m" in p.label.split("|")[1]), None)
        if own is not None:
            at = next(i for i, p in enumerate(path) if p is own)
            key = (id(path[at - 1]) if at else 0, own.label)
            parts, held = articles.get(key, (set(), 0.0))
            articles[key] = (parts | {id(own)}, held + mean(node))
    if articles:
        parts = max(articles.values(), key=lambda x: x[1])[0]
        return {id(n) for n, path in slots if any(id(p) in parts for p in path)}
    share: dict[int, float] = {}
    for node, path in slots:
        for p in path:
            share[id(p)] = share.get(id(p), 0.0) + mean(node)
    top = wrapper
    while True:
        children = [c for c in top.children if id(c) in present]
        inner = max((c for c in children if c.label != "#" and c.label.split("|")[0] not in (*HEADINGS, "p")), key=lambda c: share.get(id(c), 0), default=None)
        if inner is None or share.get(id(inner), 0) < DOMINANT * share.get(id(top), 0) or not share.get(id(top), 0):
            break
        at = next(i for i, c in enumerate(children) if c is inner)
        if at and children[at - 1].label.split("|")[0] in HEADINGS:
            break  # the heading right before belongs to it
        top = inner
    return {id(n) for n, path in slots if any(p is top for p in path)}


def chosen(wrapper: Merged, page: Merged, slots: Slots) -> tuple:
    """For a page's tree aligned with its wrapper: for each node (keep, children)."""
    memo: dict = {}
    present: set[int] = set()

    def down(w: Merged, p: Merged) -> tuple:
        present.add(id(w))
        pairs = {id(y): x for x, y in align(w.children, p.children, memo) if y is not None and x is not None}
        return (id(w), tuple(down(pairs[id(c)], c) if id(c) in pairs else (0, ()) for c in p.children))

    found = down(wrapper, page)
    keep = content(wrapper, slots, present)
    flagged = lambda x: (x[0] in keep, tuple(flagged(c) for c in x[1]))
    return flagged(found)


def gather(nodes: list[Node], tree: Merged, choice: tuple, out: list[tuple[int, str]], order: dict[int, int]) -> None:
    """Texts of the kept leaves of one page with their places."""
    if choice[0]:
        out.extend((order[id(n)], clean(n.text)) for n in nodes)
        return
    for node in nodes:
        at = 0
        for label, same in collapse(node.children):
            while at < len(tree.children) and tree.children[at].label != label:
                at += 1
            if at == len(tree.children):
                return
            gather(same, tree.children[at], choice[1][at], out, order)
            at += 1


def extract(page: str, wrapper_of) -> str:
    """The main text of a page; wrapper_of gives a wrapper for the page's own tree."""
    root = parse(page)
    tree = page_tree(root)
    order: dict[int, int] = {}
    todo = [root]
    while todo:
        node = todo.pop()
        order[id(node)] = len(order)
        todo.extend(reversed(node.children))
    out: list[tuple[int, str]] = []
    gather([root], tree, wrapper_of(tree), out, order)
    return "\n".join(t for _, t in sorted(out, key=lambda x: x[0]) if t)


def induce(pages: DataFrame) -> DataFrame:
    """(host, wrapper as JSON) of every host."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple, Merged] = {}
        for batch in batches:
            for host, page in zip(batch.column("host").to_pylist(), batch.column("html").to_pylist(), strict=True):
                tree = page_tree(parse(page or ""))
                key = (host, tree.shape())
                held[key] = merge(held[key], tree) if key in held else tree
                if len(held) >= 20_000:
                    yield rows(held)
                    held = {}
        yield rows(held)

    def rows(held: dict[tuple, Merged]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([h for h, _ in held], pa.string()), pa.array([json.dumps(t.dump()) for t in held.values()], pa.string())], ["host", "tree"])

    def union(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = None
        for batch in batches:
            for x in batch.column("tree").to_pylist():
                one = Merged.load(json.loads(x))
                out = one if out is None else merge(out, one)
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.string()), pa.array([json.dumps(out.dump())], pa.string())], ["host", "tree"])

    parts = pages.select("host", "html").mapInArrow(kernel, "host string, tree string")
    salted = parts.withColumn("salt", F.pmod(F.xxhash64("tree"), F.lit(SALTS)))
    partial = salted.groupBy("host", "salt").applyInArrow(union, "host string, tree string")
    return partial.groupBy("host").applyInArrow(union, "host string, tree string")


def main_texts(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every row."""
    rows = pages.select("page_id", "url", F.coalesce(host_of(F.col("url")), F.lit("")).alias("host"), "html")
    wrappers = materialize(induce(rows), "wrappers")
    total = wrappers.agg(F.sum(F.length("tree") + F.length("host"))).first()[0] or 0
    joined = rows.join(F.broadcast(wrappers) if total <= BROADCAST_BYTES else wrappers, "host", "left")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wrappers: dict[str, tuple[Merged, Slots]] = {}
        choices: dict[tuple, tuple] = {}
        for batch in batches:
            texts = []
            for page, told in zip(batch.column("html").to_pylist(), batch.column("tree").to_pylist(), strict=True):
                if not page:
                    texts.append("")
                    continue
                if told not in wrappers:
                    if len(wrappers) >= 1_000:
                        wrappers.clear()
                        choices.clear()
                    w = Merged.load(json.loads(told))
                    wrappers[told] = (w, slots_of(w))
                w, slots = wrappers[told]

                def choice(tree: Merged, w: Merged = w, slots: Slots = slots) -> tuple:
                    key = (id(w), tree.shape())
                    if key not in choices:
                        choices[key] = chosen(w, tree, slots)
                    return choices[key]

                texts.append(extract(page, choice))
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return joined.select("page_id", "url", "html", "tree").mapInArrow(kernel, "page_id long, url string, text string, n_chars long")
