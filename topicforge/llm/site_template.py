"""Main text of web pages: removal of a site's template, then structural rules.

A page is parsed into a tree, and the subtree of every block element of the whole
page is hashed, before any rule: by its text, and, outside the article, also by its
shape (kinds, names and place; equal neighbours fold into one), since a menu or an
advert often changes its words from page to page.  Spark counts in how many pages
of a host each hash occurs, copies of a page counting once, and subtrees that recur
across many pages are deleted.  Inside the article, which a common shape must not
cost anything, only equal texts count, and those in at least half of the host's
pages.  Of what is left, elements that are furniture by their kind or name (menus,
headers, footers, sidebars, notices, adverts, forms, scripts, styles, comments) go
by rule, and so does what lies outside an article, if the page has one.  The rest
is emitted block by block.

A page is held as its elements with one pointer to their parents, a subtree as a
digest of its children's digests, so memory and time follow a page's length and not
its depth.

Defined results: null html is empty and gives an empty text; a null or odd url
has the empty host; repeated rows count as one page and each give a row; an
empty table gives an empty table; further columns are ignored.
"""

from __future__ import annotations

import html as entities
import json
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topicforge.plans.lineage import cut

# Kinds of elements of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe xmp noembed noframes".split())
FURNITURE = frozenset(
    "head nav footer aside form script style noscript template svg iframe button select textarea option label dialog menu object canvas audio video math".split()
)
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 "
    "header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul caption".split()
)
CLOSES = {  # a start tag of the key ends open elements of these kinds, up to the scope of the second set
    "li": (frozenset(["li"]), frozenset(["ul", "ol", "menu"])),
    "dt": (frozenset(["dt", "dd"]), frozenset(["dl"])),
    "dd": (frozenset(["dt", "dd"]), frozenset(["dl"])),
    "tr": (frozenset(["tr", "td", "th"]), frozenset(["table", "tbody", "thead", "tfoot"])),
    "td": (frozenset(["td", "th"]), frozenset(["tr", "table"])),
    "th": (frozenset(["td", "th"]), frozenset(["tr", "table"])),
}
FURNITURE_NAME = re.compile(
    r"(?:^|[\s_-])(?:ad|ads|advert\w*|adsense|sponsor\w*|promo\w*|banner|cookie\w*|consent|gdpr|notice|nav\w*|menu\w*|breadcrumbs?|sidebar\w*|side|"
    r"footer|foot|header|masthead|comments?|replies|disqus|respond|share|sharing|social|related|recommended|newsletter|subscribe|signup|login|popup|modal|"
    r"overlay|toolbar|pagination|pager|search|skip|widget\w*)(?=$|[\s_-])",
    re.I,
)
FURNITURE_ROLE = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar alertdialog toolbar".split())

TAG = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<(/?)([A-Za-z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>|<(/?)([A-Za-z][^\s/>]*)([^>]*)(?:>|\Z)|<[!?/][^>]*(?:>|\Z)", re.S
)
ATTRIBUTE = re.compile(r"""([^\s=/"']+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))|([^\s=/"']+)""")


@dataclass(slots=True)
class Element:
    """`at`: its number in page order; `up`: that of its parent."""

    tag: str
    at: int
    up: int
    names: str = ""
    furniture: bool = False
    children: list = field(default_factory=list)


def parse_html(source: str) -> list[Element]:
    """A tree of elements and texts, as its elements in page order, the root first; forgiving about tags that are missing, crossed or cut off."""
    root = Element("#root", 0, 0)
    nodes = [root]
    stack = [root]
    at = 0
    while True:
        opens = source.find("<", at)
        text = source[at:opens] if opens >= 0 else source[at:]
        if text:
            stack[-1].children.append(text)
        if opens < 0:
            return nodes
        m = TAG.match(source, opens)
        if not m:  # a bare "<"
            stack[-1].children.append("<")
            at = opens + 1
            continue
        at = m.end()
        name = (m[2] or m[5] or "").lower()
        if not name:
            continue
        if m[1] or m[4]:
            _close(stack, name)
            continue
        given = m[3] or m[6] or ""
        _make_room(stack, name)
        element = Element(name, len(nodes), stack[-1].at, *_named(name, given, stack))
        nodes.append(element)
        stack[-1].children.append(element)
        if name in RAW:
            end = re.compile(rf"</{re.escape(name)}\b[^>]*(?:>|\Z)", re.I).search(source, at)
            element.children.append(source[at : end.start() if end else len(source)])
            at = end.end() if end else len(source)
        elif name not in VOID and not given.endswith("/"):
            stack.append(element)


def _named(tag: str, given: str, stack: list[Element]) -> tuple[str, bool]:
    names = role = ""
    hidden = False
    if given.strip():
        for m in ATTRIBUTE.finditer(given):
            key = (m[1] or m[5] or "").lower()
            value = m[2] or m[3] or m[4] or ""
            if key in ("class", "id"):
                names += f" {value}"
            elif key == "role":
                role = value.lower().strip()
            elif key == "hidden" or key == "aria-hidden" and value == "true" or key == "style" and re.search(r"display\s*:\s*none", value, re.I):
                hidden = True
    furniture = tag in FURNITURE or role in FURNITURE_ROLE or hidden
    if tag == "header":
        furniture = furniture or not any(e.tag == "article" for e in stack)
    if tag not in ("html", "body", "main", "article") and names and FURNITURE_NAME.search(names):
        furniture = True
    return names.strip(), furniture


def _make_room(stack: list[Element], name: str) -> None:
    """Ends what the start of `name` ends: an open paragraph before a block, an item before the next item."""
    if name in CLOSES:
        ended, scope = CLOSES[name]
        for i in range(len(stack) - 1, 0, -1):
            if stack[i].tag in scope:
                break
            if stack[i].tag in ended:
                del stack[i:]
    if name in BLOCK:
        for i in range(len(stack) - 1, 0, -1):
            if stack[i].tag == "p":
                del stack[i:]
                break
            if stack[i].tag in BLOCK:
                break


def _close(stack: list[Element], name: str) -> None:
    for i in range(len(stack) - 1, 0, -1):
        if stack[i].tag == name:
            del stack[i:]
            return
        if name not in BLOCK and stack[i].tag in BLOCK:
            return


def _find(root: Element, tags: tuple[str, ...]) -> list[Element]:
    """The outermost elements of these kinds that are not within furniture."""
    out, todo = [], [root]
    while todo:
        e = todo.pop()
        if e.tag in tags and not e.furniture:
            out.append(e)
        elif not e.furniture:
            todo.extend(c for c in reversed(e.children) if isinstance(c, Element))
    return out


def content_roots(nodes: list[Element]) -> list[Element]:
    return _find(nodes[0], ("article",)) or _find(nodes[0], ("main",)) or [nodes[0]]


def clean(text: str) -> str:
    return " ".join((entities.unescape(text) if "&" in text else text).split())


# ---- subtrees ---------------------------------------------------------------------

OUTER_TEXT, INNER_TEXT, OUTER_SHAPE = range(3)
_SILENT = frozenset([*RAW, "head", "template", "svg"])
_WHOLE = frozenset(["#root", "html", "body"])
_NUMBER = re.compile(r"\d+")


def subtrees(nodes: list[Element]) -> tuple[int, dict[tuple[int, int], list[int]]]:
    """(digest of the page, elements by kind and digest of its block subtrees).

    A subtree whose text is all that of a larger one is told by the larger one, and
    so is, outside the article, a block of one line that another block holds: its
    shape tells of it.
    """
    digest = xxhash.xxh64_digest
    n = len(nodes)
    heads = [f"{e.tag}\x1f{_NUMBER.sub('0', e.names) if e.names else ''}".encode("utf-8", "surrogatepass") for e in nodes]
    text, shape, size, sole = [b""] * n, [b""] * n, [0] * n, [-1] * n
    for e in reversed(nodes):
        if e.tag in _SILENT:
            continue
        parts, shapes, kids, chars = [], [], 0, 0
        for c in e.children:
            if isinstance(c, str):
                if not (s := " ".join(c.split())):
                    continue
                part, form = digest(s.encode("utf-8", "surrogatepass")), b"#"
                chars += len(s)
                kids += 2
            elif text[c.at]:
                part, form = text[c.at], shape[c.at] if c.tag in BLOCK else b"#"
                chars += size[c.at]
                sole[e.at] = c.at
                kids += 1
            else:
                continue
            parts.append(part)
            if not shapes or shapes[-1] != form:
                shapes.append(form)
        if parts:
            size[e.at] = chars
            text[e.at] = digest(heads[e.at] + b"\x1e" + b"".join(parts))
            shape[e.at] = digest(heads[e.at] + b"\x1e" + b"\x1d".join(shapes))
        if kids != 1:
            sole[e.at] = -1
    roots = content_roots(nodes)
    inside, above = np.zeros(n, bool), np.zeros(n, bool)
    for r in roots:
        inside[r.at] = True
        at = r.at
        while not above[at]:  # ends at the root, or where another article's way up went
            above[at] = True
            if not at:
                break
            at = nodes[at].up
    place, told = [b""] * n, [False] * n
    out: dict[tuple[int, int], list[int]] = {}
    for e in nodes[1:]:
        place[e.at] = digest(place[e.up] + heads[e.at])
        inside[e.at] |= inside[e.up]
        if not text[e.at] or e.tag not in BLOCK or e.tag in _WHOLE or above[e.at]:
            continue
        within = bool(inside[e.at])
        told[e.at] = True
        kind = INNER_TEXT if within else OUTER_TEXT
        line = shape[e.at] == digest(heads[e.at] + b"\x1e#")
        if not (told[e.up] and (sole[e.up] == e.at or line and not within)):
            out.setdefault((kind, _number(text[e.at])), []).append(e.at)
        if not within and 2 * size[e.at] <= size[0]:
            out.setdefault((OUTER_SHAPE, _number(digest(place[e.at] + shape[e.at]))), []).append(e.at)
    return _number(text[0]), out


def _number(digest: bytes) -> int:
    return int.from_bytes(digest, "big", signed=True) if digest else 0


# ---- blocks -----------------------------------------------------------------------


def runs(top: Element, left_out) -> Iterator[tuple[str, int]]:
    """(text as in the page, element) of each run of text that no block interrupts; children that `left_out` names are passed over."""
    run: list[str] = []
    path: list[list] = [[top, 0]]  # the walk keeps its own stack: pages may nest deeper than Python recurses
    while path:
        e, k = path[-1]
        if k < len(e.children):
            path[-1][1] = k + 1
            c = e.children[k]
            if isinstance(c, str):
                run.append(c)
            elif c.tag in _SILENT or left_out(c):
                continue
            elif c.tag in VOID:
                run.append(" ")
            else:
                if c.tag in BLOCK and run:
                    yield "".join(run), e.at
                    run.clear()
                path.append([c, 0])
            continue
        path.pop()
        if run and (e.tag in BLOCK or not path):
            yield "".join(run), e.at
            run.clear()


def blocks_of(nodes: list[Element]) -> tuple[list[tuple[str, int]], list[int]]:
    """(text, element) of each block that no rule takes, in page order; the elements of the blocks that a rule takes."""
    roots = content_roots(nodes)
    own = {r.at for r in roots}
    furniture: list[Element] = []

    def is_furniture(c: Element) -> bool:
        if c.furniture:
            furniture.append(c)
        return c.furniture

    kept = [(text, at) for r in roots for raw, at in runs(r, is_furniture) if (text := clean(raw))]
    ruled = [] if 0 in own else [at for raw, at in runs(nodes[0], lambda c: c.at in own) if raw.strip()]
    ruled += [at for top in furniture for raw, at in runs(top, lambda c: False) if raw.strip()]
    return kept, ruled


# ---- a site's templates -------------------------------------------------------------


def _pages(pages: DataFrame, page_id: str, url: str, html: str) -> DataFrame:
    host = F.lower(F.coalesce(F.regexp_extract(F.col(url), r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1), F.lit("")))
    return pages.select(
        F.xxhash64(F.col(page_id), F.col(url), F.col(html)).alias("key"), F.col(page_id).cast("long").alias("page_id"), F.col(url).cast("string").alias("url"),
        F.xxhash64(host).alias("site"), F.coalesce(F.col(html).cast("string"), F.lit("")).alias("html"),
    )


SEEN = "key long, site long, page long, nodes array<long>, at array<int>"


def page_subtrees(rows: DataFrame) -> DataFrame:
    """SEEN of each page: its digest, and digest (the last two bits are the kind) and element of each of its subtrees, side by side."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pages, nodes, at, first = [], [], [], [0]
            for source in batch.column(2):
                page, found = subtrees(parse_html(source.as_py()))
                pages.append(page)
                for (kind, node), own in found.items():
                    nodes.extend([node & ~3 | kind] * len(own))
                    at.extend(own)
                first.append(len(at))
            lists = [pa.ListArray.from_arrays(pa.array(first, pa.int32()), pa.array(v, t)) for v, t in ((nodes, pa.int64()), (at, pa.int32()))]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(pages, pa.int64()), *lists], ["key", "site", "page", "nodes", "at"])

    return rows.select("key", "site", "html").mapInArrow(read, SEEN)


def site_templates(seen: DataFrame, min_pages: int = 10, share: float = 0.5) -> DataFrame:
    """(site, node, pages): subtrees that recur in their host, which goes by its hash.

    A subtree of the article does in `share` of the host's pages, and in min_pages;
    any other in as many, or in min_pages and twice the square root of the host's pages.
    """
    once = seen.groupBy("site", "page").agg(F.first(F.array_distinct("nodes")).alias("nodes"))  # of copies any, they have the same subtrees
    counted = once.select("site", F.explode("nodes").alias("node")).groupBy("site", "node").agg(F.count(F.lit(1)).alias("pages"))
    counted = counted.filter(F.col("pages") >= min_pages)
    sites = once.groupBy("site").agg(F.count(F.lit(1)).alias("of"))
    part = F.col("of") * share
    bound = F.when(F.col("node").bitwiseAND(F.lit(3)) == INNER_TEXT, part).otherwise(F.least(part, F.lit(float(min_pages)) + 2 * F.sqrt("of")))
    return counted.join(sites, "site").filter(F.col("pages") >= bound).select("site", "node", "pages")


def extract_main_text(
    pages: DataFrame, page_id: str = "page_id", url: str = "url", html: str = "html", min_pages: int = 10, share: float = 0.5, salts: int = 16
) -> DataFrame:
    """page_id, url, text, n_blocks (that are left), n_template (that went with a template), n_rules (that went by a rule)."""
    rows = _pages(pages, page_id, url, html)
    # the digests are few bytes a page and kept; the texts are not, they come from a second parse below
    seen = cut(page_subtrees(rows))
    templates = cut(site_templates(seen, min_pages, share))
    # a template of a large host recurs in very many pages: both sides are salted, the templates' being small
    salted = templates.select("site", "node", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"))
    pairs = seen.select("key", "site", F.explode(F.arrays_zip("nodes", "at")).alias("n"))
    nodes = pairs.select("key", "site", F.col("n.nodes").alias("node"), F.col("n.at").alias("at"), F.pmod("key", F.lit(salts)).cast("int").alias("salt"))
    gone = nodes.join(salted, ["site", "node", "salt"]).groupBy("key").agg(F.collect_set("at").alias("gone"))

    def pack(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        squeeze = zstandard.ZstdCompressor(level=3)
        for pdf in batches:
            payload = []
            for source in pdf.pop("html"):
                parsed = parse_html(source)
                page = (*blocks_of(parsed), [e.at - e.up for e in parsed])
                payload.append(squeeze.compress(json.dumps(page, ensure_ascii=False).encode("utf-8", "surrogatepass")))
            yield pdf.assign(payload=payload)

    packed = rows.select("key", "page_id", "url", "html").mapInPandas(pack, "key long, page_id long, url string, payload binary")
    joined = packed.join(gone.hint("shuffle_hash"), "key", "left")

    def render(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        unpack = zstandard.ZstdDecompressor()
        for pdf in batches:
            texts, counts = [], []
            for payload, gone in zip(pdf["payload"], pdf["gone"], strict=True):
                blocks, ruled, up = json.loads(unpack.decompress(payload).decode("utf-8", "surrogatepass"))
                out = np.zeros(len(up), bool)
                if gone is not None:
                    out[list(gone)] = True
                    for at, back in enumerate(up):  # parents come before their children
                        out[at] |= out[at - back]
                kept = [t for t, at in blocks if not out[at]]
                texts.append("\n\n".join(kept).encode("utf-8", "replace").decode())
                by_rule = sum(not out[at] for at in ruled)
                counts.append((len(kept), len(blocks) + len(ruled) - len(kept) - by_rule, by_rule))
            done = pd.DataFrame(counts, columns=["n_blocks", "n_template", "n_rules"], index=pdf.index)
            yield pd.concat([pdf[["page_id", "url"]].assign(text=texts), done], axis=1)

    return joined.select("page_id", "url", "payload", "gone").mapInPandas(render, "page_id long, url string, text string, n_blocks int, n_template int, n_rules int")
