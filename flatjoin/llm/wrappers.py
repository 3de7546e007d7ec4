"""HTML extraction with wrappers inferred per host as union-free regular expressions.

A few distinct pages of each host (``SAMPLE_PAGES``, a documented bound, picked by hash) are parsed
and aligned one after the other. The wrapper is a regular expression over tags without unions:
sequences, optional groups ``(...)?``, repeated groups ``(...)+`` and text slots ``#``.
Neighbouring siblings of one kind fold to a repeated group, what only one side has becomes
optional, texts that differ become slots and texts that all pages share stay constant.

The wrapper then says which parts hold the article. The region is the element with most of the
slot text outside links and chrome, up to the ``article`` or ``main`` around it; inside it, lists
of links and parts that are chrome by element kind, role or hiding are marked, and so are parts
whose every class or id word names chrome, unless they hold nearly all of the host's text. Without
an ``article`` or ``main`` the constant texts of three pages or more are template, too.

Every page is read whole and matched to its host's wrapper, element by element; text comes from the
region, outside marked parts and unchanged constants. Elements that the wrapper has not seen
are judged by themselves. Column ``matched`` tells whether the page met its wrapper's region;
if not, its own ``article``, ``main`` or body is read by the same rules.

Blocks are the runs of text between block elements; white space inside a block becomes one
space, ``br`` counts as white space, blocks are joined by a line feed.

Defined cases: null or empty html gives an empty text; a null url is a host of its own; a
host of one page has a wrapper of that page; ties of the hash go by page id; repeated rows stay;
an empty table gives an empty table; other columns are ignored; siblings beyond ``ALIGN_CELLS``
pairs are aligned in order, not by the longest common subsequence; elements nested deeper than
``MAX_DEPTH`` are judged by their own kind.
"""

from __future__ import annotations

import html as entities
import json
import re
from bisect import bisect_left
from dataclasses import dataclass, field
from functools import lru_cache

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import written

SAMPLE_PAGES = 6
SALTS = 64
BROADCAST_BYTES = 32 << 20
SAMPLE_ROW_BYTES = 512  # of a sampled page's host and id, with what holds them
MAX_DEPTH = 60
PAGE_DEPTH = 400
ALIGN_CELLS = 250_000
SCHEMA = "page_id bigint, url string, text string, n_chars bigint, container string, matched boolean"
WRAPPER_SCHEMA = "host string, pages int, container string, wrapper string, rules string"

# Element kinds of HTML and names that mark boilerplate.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe noembed noframes xmp".split())
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
INLINE_BLOCKS = frozenset("p li td dd dt h1 h2 h3 h4 h5 h6 pre blockquote".split())
ENDS_P = BLOCK - {"html", "body", "td", "th", "tr", "tbody", "thead", "tfoot", "caption"}
DROPPED = frozenset("head nav footer aside form script style noscript template iframe button select option svg canvas object video audio dialog menu textarea title".split())
#: A class or id names chrome only when all its words are of these two kinds, one of the first at least.
CHROME_WORDS = frozenset(
    "ad ads advert adverts advertisement advertising banner sponsor sponsored promo promotion cookie cookies consent gdpr notice notices newsletter "
    "subscribe popup modal overlay sidebar menu nav navbar navigation breadcrumb breadcrumbs footer masthead topbar header comment comments disqus "
    "replies related recommended share sharing social login signup search searchbox pagination pager toolbar skip".split()
)
NEUTRAL_WORDS = frozenset("site page top bottom left right side main box bar list block section area wrap wrapper container form widget links link icons inner outer".split())
ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar toolbar form".split())
TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:"[^"]*"|'[^']*'|[^'">])*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)>""", re.DOTALL)
ATTRIBUTE = re.compile(r"""([^\s=/"'>]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?""")


def tokens(page: str):
    """('open'|'close', name, attributes) and ('text', text, None), raw elements without content."""
    at = 0
    raw_end = None
    while True:
        m = TAG.search(page, at)
        if m is None:
            if at < len(page):
                yield "text", page[at:], None
            return
        if m.start() > at:
            yield "text", page[at : m.start()], None
        at = m.end()
        name = m.group(2) or m.group(5)
        if name is None:
            continue
        name = name.lower()
        if m.group(1) or m.group(4):
            yield "close", name, None
            continue
        attributes = m.group(3) if m.group(2) else m.group(6)
        yield "open", name, attributes or ""
        if name in RAW:
            raw_end = re.compile(rf"</{re.escape(name)}\b[^>]*>", re.IGNORECASE).search(page, at)
            yield "close", name, None
            at = raw_end.end() if raw_end else len(page)


def attributes(source: str) -> dict[str, str]:
    return {m[1].lower(): m[2] or m[3] or m[4] or "" for m in ATTRIBUTE.finditer(source)} if source.strip(" /") else {}


def key_of(name: str, attrs: dict[str, str]) -> str:
    """Name of a container kind: the element with its id or first class."""
    if attrs.get("id"):
        return f"{name}#{attrs['id']}"
    kind = attrs.get("class", "").split()
    return f"{name}.{kind[0]}" if kind else name


def chrome(name: str, attrs: dict[str, str], inside: bool) -> bool:
    """Whether an element is no article text by its kind, role or hiding; ``inside``: an article."""
    if name in DROPPED or (name == "header" and not inside):
        return True
    if not attrs:
        return False
    if attrs.get("role", "").lower() in ROLES or "hidden" in attrs or attrs.get("aria-hidden") == "true":
        return True
    return bool(re.search(r"display\s*:\s*none", attrs.get("style", "")))


def suspect(name: str, attrs: dict[str, str]) -> bool:
    """Whether a class or the id is made of words for chrome alone."""
    if not attrs or name in ("html", "body", "article", "main"):
        return False
    for label in (*attrs.get("class", "").split(), attrs.get("id", "")):
        words = [w for w in re.split(r"[_\-\d]+|(?<=[a-z])(?=[A-Z])", label) if w]
        words = [w.lower() for w in words]
        if words and all(w in CHROME_WORDS or w in NEUTRAL_WORDS for w in words) and any(w in CHROME_WORDS for w in words):
            return True
    return False


def _close_paragraph(stack: list) -> None:
    """An open paragraph ends where a block begins."""
    for k in range(len(stack) - 1, -1, -1):
        if stack[k][0] == "p":
            del stack[k:]
            return
        if stack[k][0] in BLOCK:
            return


def squeezed(text: str) -> str:
    return " ".join(entities.unescape(text).split())


@dataclass
class Element:
    """Part of a page: children are elements, texts, and None for a white space or block edge."""

    name: str
    key: str
    chrome: bool = False
    suspect: bool = False
    children: list = field(default_factory=list)


SPACER = ("br",)


def tree(page: str, depth: int = PAGE_DEPTH) -> Element:
    """A page's elements. A chrome element that never ends does not swallow an article."""
    stream = list(tokens(page))
    balance: dict[str, int] = {}
    for kind, name, _ in stream:
        if kind != "text":
            balance[name] = balance.get(name, 0) + (1 if kind == "open" else -1)
    root = Element("page", "page")
    stack: list[tuple[str, Element]] = [("page", root)]
    deeper: list[str] = []
    for kind, name, source in stream:
        here = stack[-1][1]
        if kind == "text":
            here.children.append(name)
            continue
        if name == "br":
            here.children.append(SPACER)
            continue
        if kind == "open":
            if name in ENDS_P and not deeper:
                _close_paragraph(stack)
            if name in ("article", "main"):
                open_chrome = next((k for k, (n, e) in enumerate(stack) if e.chrome and balance.get(n, 0) > 0), None)
                if open_chrome is not None:
                    del stack[open_chrome:]
            here = stack[-1][1]
            if len(stack) >= depth or name in VOID:
                if name in BLOCK:
                    here.children.append(None)
                if name not in VOID:
                    deeper.append(name)
                continue
            attrs = attributes(source)
            own = Element(name, key_of(name, attrs), chrome(name, attrs, any(n in ("article", "main") for n, _ in stack)), suspect(name, attrs))
            here.children.append(own)
            stack.append((name, own))
        elif name in deeper:
            here.children.append(None)
            while deeper.pop() != name:
                pass
        else:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k][0] == name:
                    del stack[k:]
                    deeper.clear()
                    break
    return root


def _find(root: Element, test) -> Element | None:
    stack = [root]
    while stack:
        e = stack.pop()
        if test(e):
            return e
        stack += [c for c in reversed(e.children) if isinstance(c, Element) and not c.chrome]
    return None


def extract_blocks(page: str, rules: Rule | None) -> tuple[list[str], str, bool]:
    """Blocks of article text in page order, the region's key, and whether the wrapper gave it."""
    root = tree(page)
    blocks: list[str] = []
    held: list[str] = []

    def flush():
        text = squeezed("".join(held))
        if text:
            blocks.append(text)
        held.clear()

    def read(top: Element, rule: Rule | None):
        """Text below ``top``; ``rule`` is its part of the wrapper, if it has one."""
        stack: list = [(iter(list(_paired(top, rule))), top)]
        flush()
        while stack:
            step = next(stack[-1][0], None)
            if step is None:
                if stack.pop()[1].name in BLOCK:
                    flush()
                continue
            child, own = step
            if child is None:
                flush()
            elif child is SPACER:
                held.append(" ")
            elif isinstance(child, str):
                if own is None or own.text is None or squeezed(child) != own.text:
                    held.append(child)
            elif own.dropped if own is not None else child.chrome or child.suspect:
                if child.name in BLOCK:
                    flush()
            else:
                if child.name in BLOCK:
                    flush()
                stack.append((iter(list(_paired(child, own))), child))
        flush()

    found = _regions(root, rules) if rules is not None else []
    for element, rule in found:
        read(element, rule)
    if found:
        return blocks, found[0][0].key, True
    own = _find(root, lambda e: e.name == "article") or _find(root, lambda e: e.name == "main")
    read(own or root, None)
    return blocks, own.name if own else "body", False


# --- wrapper inference: rules of a matched page -------------------------------------------


@dataclass
class Rule:
    """What a wrapper says of one element or text."""

    key: str
    text: str | None = None  # a template text to leave out
    dropped: bool = False
    region: bool = False
    children: list[Rule] = field(default_factory=list)

    def packed(self) -> list:
        return [self.key, self.text, int(self.dropped), int(self.region), [c.packed() for c in self.children]]

    @staticmethod
    def unpacked(x: list) -> Rule:
        return Rule(x[0], x[1], bool(x[2]), bool(x[3]), [Rule.unpacked(c) for c in x[4]])


def _paired(element: Element, rule: Rule | None):
    """Children with their parts of the wrapper: each takes the next part of its kind, a repeated
    part as often as it comes; one pass, whatever the number of siblings."""
    if rule is None or not rule.children:
        for c in element.children:
            yield c, None
        return
    places: dict[str, list[int]] = {}
    for i, r in enumerate(rule.children):
        places.setdefault(r.key, []).append(i)
    at = 0
    for c in element.children:
        if c is None or c is SPACER or isinstance(c, str) and not c.strip():
            yield c, None
            continue
        own = places.get("#" if isinstance(c, str) else c.key)
        if own is None:
            yield c, None
            continue
        k = bisect_left(own, at)
        k = k if k < len(own) else len(own) - 1
        r = rule.children[own[k]]
        if isinstance(c, str) and r.text is not None:
            # Template texts move with optional parts: any of the same words is meant.
            same = next((rule.children[i] for i in own if rule.children[i].text == squeezed(c)), None)
            r = same or Rule("#")
        at = max(at, own[k])
        yield c, r


def _regions(root: Element, rules: Rule) -> list[tuple[Element, Rule]]:
    """Elements that match the wrapper's region, in page order."""
    out: list = []
    stack: list[tuple[Element, Rule]] = [(root, rules)]
    while stack:
        element, rule = stack.pop()
        if rule.region:
            out.append((element, rule))
            continue
        inner = [(c, r) for c, r in _paired(element, rule) if isinstance(c, Element) and r is not None and not r.dropped]
        stack += reversed(inner)
    return out


# --- wrapper inference -------------------------------------------------------------------


@dataclass
class Node:
    """Part of a wrapper: an element, a text, a repeated group or an optional part."""

    kind: str  # element, text
    key: str
    text: str | None = None  # constant text; None: a slot
    weight: int = 0  # characters of text seen here
    chrome: bool = False
    suspect: bool = False
    repeated: bool = False
    optional: bool = False
    count: int = 1  # elements folded into this one
    children: list[Node] = field(default_factory=list)

    @property
    def name(self) -> str:
        return re.split("[#.]", self.key)[0]

    def pattern(self) -> str:
        if self.kind == "text":
            own = "#" if self.text is None else self.text
        else:
            own = f"<{self.key}>" + "".join(c.pattern() for c in self.children) + f"</{self.name}>"
        if self.repeated:
            own = f"({own})+"
        return f"({own})?" if self.optional else own


def parse(page: str) -> Node:
    """A page as a wrapper of itself."""

    def of(element: Element) -> Node:
        out = Node("element", element.key, chrome=element.chrome, suspect=element.suspect)
        for c in element.children:
            if isinstance(c, str):
                text = squeezed(c)
                if text:
                    out.children.append(Node("text", "#", text, len(text)))
            elif isinstance(c, Element):
                out.children.append(of(c))
        return out

    return of(tree(page, MAX_DEPTH))


def merged(a: Node, b: Node) -> Node:
    """The least general node of both."""
    out = Node(a.kind, a.key, a.text if a.text == b.text else None, a.weight + b.weight, a.chrome and b.chrome, a.suspect and b.suspect, a.repeated or b.repeated, a.optional or b.optional, a.count + b.count)
    if a.kind == "element":
        out.children = aligned(a.children, b.children)
    return out


def folded(children: list[Node]) -> list[Node]:
    """Neighbours of one kind as one repeated part; patterns of two kinds likewise."""
    out: list[Node] = []
    for c in children:
        own = Node(c.kind, c.key, c.text, c.weight, c.chrome, c.suspect, c.repeated, c.optional, c.count, folded(c.children))
        if out and out[-1].key == own.key and own.kind == "element":
            out[-1] = merged(out[-1], own)
            out[-1].repeated = True
        else:
            out.append(own)
    k = 0
    while k + 3 < len(out):
        if out[k].key == out[k + 2].key and out[k + 1].key == out[k + 3].key and out[k].kind == "element":
            out[k : k + 4] = [merged(out[k], out[k + 2]), merged(out[k + 1], out[k + 3])]
            out[k].repeated = out[k + 1].repeated = True
        else:
            k += 1
    return out


def aligned(a: list[Node], b: list[Node]) -> list[Node]:
    """Longest common subsequence by kind; what one side lacks becomes optional."""
    n, m = len(a), len(b)
    if n * m > ALIGN_CELLS:
        return _aligned_in_order(a, b)
    best = [[0] * (m + 1) for _ in range(n + 1)]
    for i in range(n - 1, -1, -1):
        for j in range(m - 1, -1, -1):
            best[i][j] = best[i + 1][j + 1] + 1 if a[i].key == b[j].key else max(best[i + 1][j], best[i][j + 1])
    out: list[Node] = []
    i = j = 0
    while i < n or j < m:
        if i < n and j < m and a[i].key == b[j].key:
            out.append(merged(a[i], b[j]))
            i, j = i + 1, j + 1
        elif j == m or i < n and best[i + 1][j] >= best[i][j + 1]:
            a[i].optional = True
            out.append(a[i])
            i += 1
        else:
            b[j].optional = True
            out.append(b[j])
            j += 1
    return out


def _aligned_in_order(a: list[Node], b: list[Node]) -> list[Node]:
    """Long lists: each of ``b`` meets the next of its kind in ``a``; linear."""
    places: dict[str, list[int]] = {}
    for i, x in enumerate(a):
        places.setdefault(x.key, []).append(i)
    out: list[Node] = []
    at = 0
    for y in b:
        own = places.get(y.key, [])
        k = bisect_left(own, at)
        if k < len(own):
            for x in a[at : own[k]]:
                x.optional = True
                out.append(x)
            out.append(merged(a[own[k]], y))
            at = own[k] + 1
        else:
            y.optional = True
            out.append(y)
    for x in a[at:]:
        x.optional = True
        out.append(x)
    return out


def infer(pages: list[str]) -> tuple[str, Rule, str]:
    """(region's key, rules, pattern) of pages of one host; pages that are copies count once."""
    wrapper, seen = None, list(dict.fromkeys(pages))
    for page in seen:
        own = parse(page)
        own.children = folded(own.children)
        wrapper = own if wrapper is None else merged(wrapper, own)
    if wrapper is None:
        return "", Rule("page"), ""
    region, path = _region(wrapper, len(seen) < 3)
    return region.key, _ruled(wrapper, region, path, len(seen)), wrapper.pattern()


def _slot_text(node: Node, every: bool, links: bool = False) -> int:
    """Characters of slots (of all texts with ``every``), outside links and chrome."""
    if node.chrome or node.name == "a" and not links:
        return 0
    if node.kind == "text":
        return node.weight if every or node.text is None else 0
    return sum(_slot_text(c, every, links) for c in node.children)


def _region(wrapper: Node, every: bool) -> tuple[Node, list[Node]]:
    """The element with most slot text, and the path to it.

    From the root down, as long as one child has most of the text; then up to an article or main
    on the path, which holds the title too.
    """
    every = every or not _slot_text(wrapper, False)
    total = _slot_text(wrapper, every)
    path = [wrapper]
    while total:
        inner = max((c for c in path[-1].children if c.kind == "element" and not c.chrome), key=lambda c: _slot_text(c, every) * (0.25 if c.suspect else 1), default=None)
        if inner is None or _slot_text(inner, every) < 0.6 * total or inner.name not in BLOCK - INLINE_BLOCKS:
            break
        path.append(inner)
    for k, node in enumerate(path):
        if node.name in ("article", "main"):
            return node, path[: k + 1]
    # An article of little text beside much of something else is still the article.
    for name in ("article", "main"):
        found = _path_to(wrapper, name, [])
        if found and _slot_text(found[-1], every) >= 0.2 * total:
            return found[-1], found
    return path[-1], path


def _path_to(node: Node, name: str, path: list[Node]) -> list[Node] | None:
    path = [*path, node]
    if node.name == name:
        return path
    for c in node.children:
        if c.kind == "element" and not c.chrome:
            found = _path_to(c, name, path)
            if found:
                return found
    return None


def _links(node: Node) -> tuple[int, int]:
    """Texts' characters inside links, and links."""
    if node.kind == "text":
        return 0, 0
    if node.name == "a":
        return _slot_text(node, True, True), node.count
    parts = [_links(c) for c in node.children]
    return sum(x for x, _ in parts), sum(n for _, n in parts)


def _ruled(wrapper: Node, region: Node, path: list[Node], pages: int) -> Rule:
    """The wrapper as rules: which parts a page's text is not taken from."""
    every = pages < 3
    total = max(1, _slot_text(region, True))
    template = pages >= 3 and not any(n.name in ("article", "main") for n in path)
    on_path = {id(n) for n in path}

    def of(node: Node, inside: bool, fixed: bool, sure: bool) -> Rule:
        inside = inside or node is region
        sure = sure and not node.optional
        out = Rule(node.key, region=node is region)
        if node.kind == "text":
            out.text = node.text if inside and template and fixed and sure else None
            return out
        # A block is template as a whole or not at all.
        fixed = not _slot_text(node, False, True) if node.name in BLOCK else fixed
        if id(node) not in on_path:
            out.dropped = node.chrome or node.suspect and _slot_text(node, True) < 0.8 * total
            if inside and not out.dropped and node.name in ("ul", "ol", "div", "section", "table"):
                linked, n = _links(node)
                out.dropped = n >= 3 and linked >= 0.95 * max(1, _slot_text(node, True, True))
        if not out.dropped:
            out.children = [of(c, inside, fixed, sure) for c in node.children]
        return out

    return of(wrapper, False, False, True)


def page_host(url):
    """The url's host in lower case; empty where there is none."""
    rest = F.regexp_extract(F.coalesce(url.cast("string"), F.lit("")), r"(?s)^.*?://([^/?#]*)", 1)
    return F.lower(rest)


def infer_wrappers(pages: DataFrame, sample: int = SAMPLE_PAGES, salts: int = SALTS) -> DataFrame:
    """One wrapper for each host, from a bounded sample of its pages."""
    rows = pages.select(
        page_host(F.col("url")).alias("host"), F.col("page_id").cast("bigint").alias("page_id"), F.xxhash64("page_id", "url").alias("_h")
    ).where("page_id is not null")
    # A hot host is thinned in salted parts first, so no task sees all its pages.
    part = Window.partitionBy("host", "_salt").orderBy("_h", "page_id")
    thin = rows.withColumn("_salt", F.pmod(F.xxhash64("_h"), F.lit(salts))).withColumn("_r", F.row_number().over(part)).where(F.col("_r") <= sample)
    whole = Window.partitionBy("host").orderBy("_h", "page_id")
    picked = thin.withColumn("_r", F.row_number().over(whole)).where(F.col("_r") <= sample).select("host", "page_id", "_r")
    picked = written(picked, "sample")
    # A few short rows for each host: sent to the pages where they are few enough, else joined by host.
    few = picked.count() * SAMPLE_ROW_BYTES <= BROADCAST_BYTES
    bodies = pages.select(F.col("page_id").cast("bigint").alias("page_id"), F.col("html").cast("string").alias("html"), page_host(F.col("url")).alias("host"))
    bodies = bodies.join(F.broadcast(picked) if few else picked.hint("shuffle_hash"), ["host", "page_id"])

    def learn(table):
        import pyarrow as pa

        order = sorted(range(table.num_rows), key=lambda i: table.column("_r")[i].as_py())
        chosen = [table.column("html")[i].as_py() or "" for i in order[:sample]]
        container, rules, pattern = infer(chosen)
        return pa.table(
            {
                "host": pa.array([table.column("host")[0].as_py()]),
                "pages": pa.array([len(chosen)], pa.int32()),
                "container": pa.array([container]),
                "wrapper": pa.array([pattern]),
                "rules": pa.array([json.dumps(rules.packed(), ensure_ascii=False)]),
            }
        )

    return bodies.select("host", "html", "_r").groupBy("host").applyInArrow(learn, WRAPPER_SCHEMA)


def extract(pages: DataFrame, wrappers: DataFrame | None = None, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """Main text of every page by its host's wrapper."""
    if wrappers is None:
        wrappers = written(infer_wrappers(pages), "wrappers")
    known = wrappers.select("host", "rules")
    size = known.agg(F.sum(F.octet_length("host") + F.octet_length("rules") + 64).alias("n")).first()["n"]
    if (size or 0) <= broadcast_bytes:  # measured; larger tables join by their hosts, and AQE splits hot ones
        known = F.broadcast(known)
    rows = pages.select(
        F.col("page_id").cast("bigint").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"), page_host(F.col("url")).alias("host")
    )
    rows = rows.join(known, "host", "left").select("page_id", "url", "html", "rules")

    def read(frames):
        import pyarrow as pa

        @lru_cache(maxsize=256)
        def rules_of(packed: str) -> Rule:
            return Rule.unpacked(json.loads(packed))

        for batch in frames:
            texts, used, met = [], [], []
            for page, packed in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                blocks, own, matched = extract_blocks(page or "", rules_of(packed) if packed else None)
                texts.append("\n".join(blocks))
                used.append(own)
                met.append(matched)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), pa.array(used, pa.string()),
                    pa.array(met, pa.bool_()),
                ],
                names=[x.split()[0] for x in SCHEMA.split(", ")],
            )

    return rows.mapInArrow(read, SCHEMA)
