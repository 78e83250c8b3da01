"""Main text of web pages by wrapper induction over pages of one host.

Every page is parsed to a tree of blocks. One page of each host is its reference; the trees of
the host's other pages are aligned with it by simple tree matching, and over all of them the
reference leaves are counted that meet an equal leaf although other parts of the page differ.
Leaves that are constant on most pages are template and are dropped; varying slots are content
candidates. Candidates in navigation, header, footer, sidebar, notice, advert, form and comment
blocks, known by element, role or name, are not content. What is left inside the page's articles
or main element, or else under the block with the most running text, is the main text.

Scale. References and templates are small rows per host (tags and leaf hashes, no text), joined
to the pages by host: Spark broadcasts them while they are below its threshold and otherwise
sorts, merges and splits hot hosts. Every page is parsed and aligned once; its content candidates
are written with the reference leaf that each equals, and the template is taken out of these.
The counts are map-side combined, so no host is gathered.

Defined results: null or empty html, or no content, gives the empty string; a null url is the
host of all pages without one; unclosed elements end with the page; repeated rows give repeated
rows.
"""

from __future__ import annotations

import html as htmllib
import re
from collections.abc import Iterator
from functools import lru_cache
from math import isqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import ship_code, written
from .textbatch import KEPT, worker_task

#: Aligned pages that differ from the reference, and the share of them with an equal leaf, for a template leaf;
#: the leaf has to be equal on ``LEAST_PAGES`` of them at least.
LEAST_PAGES = 2
TEMPLATE_SHARE = 0.5

TOKEN = re.compile(r"<!--.*?(?:-->|$)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^<>\"']|\"[^\"]*\"|'[^']*')*)/?>|<[!?][^>]*>", re.S)
ATTRIBUTE = re.compile(r"([a-zA-Z:-]+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))")
RAW = {"script", "style", "textarea", "title", "noscript", "iframe", "template", "svg", "math", "object", "xmp", "noembed", "noframes"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
BLOCK = {
    "address", "article", "aside", "blockquote", "body", "caption", "center", "dd", "details", "dialog", "dir", "div", "dl", "dt", "fieldset", "figcaption", "figure", "footer",
    "form", "h1", "h2", "h3", "h4", "h5", "h6", "head", "header", "hgroup", "hr", "html", "legend", "li", "main", "menu", "nav", "ol", "option", "p", "pre", "search", "section",
    "select", "summary", "table", "tbody", "td", "tfoot", "th", "thead", "tr", "ul", "button", "label",
}
#: Elements that an opening tag of the key closes, if open above the nearest boundary.
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
BOUNDARY = {"ul", "ol", "menu", "dl", "table", "select"}
NOT_CONTENT = {"head", "nav", "footer", "aside", "form", "button", "select", "menu", "dialog", "fieldset", "label", "search"}
NAME = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|sponsor\w*|promo\w*|banner|nav\w*|menu\w*|breadcrumbs?|sidebar\w*|side|footer|header|masthead|cookies?|consent|notice\w*|alert|popup|modal|overlay|comment\w*|disqus\w*|respon[ds]\w*|repl(?:y|ies)|social|shar(?:e|ing)\w*|related|recommend\w*|newsletter|subscri\w*|login|signup|search\w*|pag(?:er|ination)|toolbar|widget\w*|skip\w*|copyright|legal|tags?|byline)(?:$|[\s_-])",
    re.I,
)
ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "form", "alert", "dialog", "menu", "menubar"}
HEADING = {"h1", "h2", "h3", "h4", "h5", "h6"}
#: White space that is not one plain space already.
WHITE = re.compile(r"[ \t\n\r\f\v ]{2,}|[\t\n\r\f\v ]")


class Block:
    """A block element, or a text leaf (tag ``#``)."""

    __slots__ = ("tag", "name", "banned", "children", "text", "links", "size")

    def __init__(self, tag: str, name: str = "", banned: bool = False, text: str = "", links: int = 0):
        self.tag, self.name, self.banned, self.text, self.links = tag, name, banned, text, links
        self.children: list[Block] = []
        self.size = 1


def parse(page: str | None) -> Block:
    """Tree of the blocks of a page; a leaf is the text between two block borders."""
    root = Block("#root")
    open_ = [root]
    text: list[str] = []
    anchors, linked = 0, 0
    source = page or ""
    at, n = 0, len(source)

    def leaf() -> None:
        nonlocal linked
        if text:
            flat = WHITE.sub(" ", htmllib.unescape("".join(text))).strip()
            if flat:
                open_[-1].children.append(Block("#", text=flat, links=min(linked, len(flat))))
            text.clear()
        linked = 0

    def close(tags: set[str], stop: set[str]) -> None:
        for k in range(len(open_) - 1, 0, -1):
            if open_[k].tag in tags:
                leaf()
                del open_[k:]
                return
            if open_[k].tag in stop:
                return

    while at < n:
        lt = source.find("<", at)
        if lt < 0:
            lt = n
        if lt > at:
            text.append(source[at:lt])
            if anchors:
                linked += lt - at
        if lt == n:
            break
        m = TOKEN.match(source, lt)
        if not m:
            text.append("<")
            at = lt + 1
            continue
        at = m.end()
        tag = (m[2] or "").lower()
        if not tag:
            continue
        if m[1]:
            if tag == "a":
                anchors = max(0, anchors - 1)
            elif tag in BLOCK:
                close({tag}, set() if tag in ("body", "html") else {"td", "th"} if tag not in ("table", "tr", "tbody", "thead", "tfoot", "td", "th") else set())
                anchors = 0 if tag in ("nav", "ul", "body") else anchors
                leaf()
            continue
        if tag in RAW:
            end = re.compile(rf"</{tag}\s*>", re.I).search(source, at)
            at = end.end() if end else n
            continue
        if tag == "br":
            text.append(" ")
        elif tag == "a":
            anchors += 1
        if tag not in BLOCK:
            continue
        leaf()
        if tag not in ("option", "label", "button"):
            close({"p"}, BOUNDARY | {"td", "th", "button"}) if open_[-1].tag in ("p",) or any(b.tag == "p" for b in open_[-3:]) else None
        if tag in CLOSES:
            close(CLOSES[tag], BOUNDARY)
        if tag in HEADING and open_[-1].tag in HEADING:
            open_.pop()
        if tag in VOID:
            continue
        name, banned = "", tag in NOT_CONTENT
        if m[3].strip():
            found = {a[0].lower(): a[1] or a[2] or a[3] for a in ATTRIBUTE.findall(m[3])}
            name = found.get("class", "")
            known = " ".join((name, found.get("id", "")))
            banned = banned or found.get("role", "").lower() in ROLES or (tag not in ("body", "html", "article", "main") and bool(NAME.search(known))) or "hidden" in re.findall(r"[\w-]+", ATTRIBUTE.sub("", m[3])) or found.get("aria-hidden") == "true"
        if tag == "header" and not any(b.tag in ("article", "main") for b in open_):
            banned = True
        block = Block(tag, name, banned)
        open_[-1].children.append(block)
        open_.append(block)
    leaf()
    return root


def leaves(root: Block) -> list[Block]:
    """Text leaves in page order."""
    out, stack = [], [root]
    while stack:
        b = stack.pop()
        if b.tag == "#":
            out.append(b)
        stack.extend(reversed(b.children))
    return out


def fingerprint(text: str) -> int:
    """63-bit hash of a text."""
    import xxhash

    return xxhash.xxh3_64_intdigest(text.encode("utf-8", "surrogatepass")) >> 1


def skeleton(root: Block) -> list[str]:
    """Tree without text: ``depth tag name`` of blocks in page order, ``depth # hash`` of leaves."""
    out, stack = [], [(c, 0) for c in reversed(root.children)]
    while stack:
        b, depth = stack.pop()
        out.append(f"{depth} # {fingerprint(b.text)}" if b.tag == "#" else f"{depth} {b.tag} {b.name}")
        stack.extend((c, depth + 1) for c in reversed(b.children))
    return out


class Node:
    """Node of an alignment: label, children, leaf number and leaf hash; of its subtree the digest, the shape (digest without leaf hashes), the nodes and the leaves."""

    __slots__ = ("label", "children", "leaf", "hash", "digest", "shape", "size", "first", "last")

    def __init__(self, label: str, leaf: int = -1, value: int = 0):
        self.label, self.leaf, self.hash = label, leaf, value
        self.children: list[Node] = []
        self.digest = self.shape = 0
        self.size = 1
        self.first = self.last = 0


def nodes(lines: list[str]) -> Node:
    """Alignment tree of a skeleton, with digest, shape and size of every subtree."""
    root = Node("#root")
    path, order = [root], [root]
    count = 0
    for line in lines:
        depth, tag, rest = line.split(" ", 2)
        del path[int(depth) + 1 :]
        if tag == "#":
            node = Node("#", count, int(rest))
            count += 1
        else:
            node = Node(f"{tag} {rest}")
        node.first = node.last = count - (tag == "#")
        path[-1].children.append(node)
        path.append(node)
        order.append(node)
    for node in reversed(order):
        node.digest = hash((node.label, node.hash, *[c.digest for c in node.children]))
        node.shape = hash((node.label, *[c.shape for c in node.children]))
        node.size = 1 + sum([c.size for c in node.children])
        node.last = node.leaf + 1 if node.leaf >= 0 else max([node.first, *(c.last for c in node.children)])
    return root


#: (shape, shape) -> nodes in the largest matching; pages of a site share their shapes. Emptied at ``MOST_SHAPES`` pairs.
SHAPES: dict[tuple[int, int], int] = {}
MOST_SHAPES = 500_000


def differing(xs: list[int], ys: list[int]) -> tuple[int, int]:
    """Equal entries at both beginnings and, behind these, at both ends. A largest matching pairs equal subtrees there."""
    most, a = min(len(xs), len(ys)), 0
    while a < most and xs[a] == ys[a]:
        a += 1
    z = 0
    while z < most - a and xs[-1 - z] == ys[-1 - z]:
        z += 1
    return a, z


def weights(xs: list[Node], ys: list[Node], memo: dict) -> tuple[list[int], np.ndarray, list[tuple[Node, Node]]]:
    """Row of each x, a table (row, y) of the nodes that the two subtrees match in, and the pairs of shapes that are missing in ``memo``."""
    rows: dict[int, int] = {}
    at = [rows.setdefault(x.shape, len(rows)) for x in xs]
    columns: dict[int, int] = {}
    to = [columns.setdefault(y.shape, len(columns)) for y in ys]
    ones, twos = {x.shape: x for x in xs}, {y.shape: y for y in ys}
    missing = []
    table = []
    for k, x in ones.items():
        line = []
        for q, y in twos.items():
            w = 0
            if k == q:
                w = x.size
            elif x.label == y.label:
                w = 1 if not x.children or not y.children else memo.get((k, q))
                if w is None:
                    missing.append((x, y))
            line.append(w)
        table.append(line)
    return at, None if missing else np.array(table, np.int64).reshape(len(rows), len(columns))[:, to], missing


def below(row: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Next row of the table of largest matchings of two lists of subtrees."""
    out = np.zeros_like(row)
    np.maximum(row[1:], row[:-1] + weight, out=out[1:])
    return np.maximum.accumulate(out, out=out)


def scores(a: Node, b: Node, memo: dict) -> int:
    """Nodes in the largest simple tree matching of a and b, and of every pair of shapes that it needs in ``memo``; without recursion, in linear space."""
    if a.label != b.label:
        return 0
    if a.shape == b.shape or not a.children or not b.children:
        return a.size if a.shape == b.shape else 1
    stack = [(a, b)]
    while stack:
        x, y = stack[-1]
        if (x.shape, y.shape) in memo:
            stack.pop()
            continue
        one, two = x.children, y.children
        head, tail = differing([c.shape for c in one], [c.shape for c in two])
        xs, ys = one[head : len(one) - tail], two[head : len(two) - tail]
        at, table, missing = weights(xs, ys, memo)
        if missing:
            stack.extend(missing)
            continue
        row = np.zeros(len(ys) + 1, np.int64)
        for k in at if ys else ():
            row = below(row, table[k])
        memo[(x.shape, y.shape)] = 1 + sum([c.size for c in one[:head]]) + sum([c.size for c in one[len(one) - tail :]]) + int(row[-1])
        stack.pop()
    return memo[(a.shape, b.shape)]


def match(a: Node, b: Node, memo: dict | None = None) -> int:
    """Nodes in the largest simple tree matching of a and b."""
    return scores(a, b, {} if memo is None else memo)


def paired(xs: list[Node], ys: list[Node], memo: dict) -> list[tuple[Node, Node]]:
    """Pairs of children in a largest matching; of its table only every ``step``-th row is kept."""
    at, table, missing = weights(xs, ys, memo)
    if missing:
        for u, v in missing:
            scores(u, v, memo)
        at, table, _ = weights(xs, ys, memo)
    step = max(64, isqrt(len(xs)))
    kept = [np.zeros(len(ys) + 1, np.int64)]
    for i in range((len(xs) - 1) // step * step):
        row = below(kept[-1] if i % step == 0 else row, table[at[i]])
        if (i + 1) % step == 0:
            kept.append(row)
    out: list[tuple[Node, Node]] = []
    i, j = len(xs), len(ys)
    while i and j:
        begin = (i - 1) // step * step
        rows = [kept[begin // step]]
        for k in range(begin, i):
            rows.append(below(rows[-1], table[at[k]]))
        while i > begin and j:
            here, above = rows[i - begin], rows[i - begin - 1]
            if here[j] == above[j]:
                i -= 1
            elif here[j] == here[j - 1]:
                j -= 1
            else:
                i, j = i - 1, j - 1
                out.append((xs[i], ys[j]))
    return out


def aligned(a: Node, b: Node) -> list[tuple[int, int, bool]]:
    """(leaf of a, leaf of b, equal text) of every pair of leaves in a largest matching."""
    if len(SHAPES) > MOST_SHAPES:
        SHAPES.clear()
    out, stack = [], [(a, b)]
    while stack:
        x, y = stack.pop()
        if x.label != y.label:
            continue
        if x.digest == y.digest:
            out.extend((x.first + k, y.first + k, True) for k in range(x.last - x.first))
            continue
        if x.leaf >= 0 and y.leaf >= 0:
            out.append((x.leaf, y.leaf, x.hash == y.hash))
            continue
        one, two = x.children, y.children
        head, tail = differing([c.digest for c in one], [c.digest for c in two])
        stack.extend(zip(one[:head], two[:head]))
        stack.extend(zip(one[len(one) - tail :], two[len(two) - tail :]))
        xs, ys = one[head : len(one) - tail], two[head : len(two) - tail]
        if len(xs) == len(ys) == 1:
            stack.append((xs[0], ys[0]))
        elif xs and ys:
            stack.extend(paired(xs, ys, SHAPES))
    return out


@lru_cache(maxsize=256)
def _reference(lines: tuple[str, ...]) -> Node:
    return nodes(list(lines))


def _forget() -> None:
    _reference.cache_clear()
    SHAPES.clear()


KEPT["htmltext"] = _forget


def equal_leaves(root: Block, reference: tuple[str, ...]) -> tuple[list[int], dict[int, int]]:
    """Reference leaves that meet an equal leaf of the page, and the page's leaf for each; empty if nothing differs."""
    pairs = aligned(_reference(reference), nodes(skeleton(root)))
    same = {x: y for x, y, equal in pairs if equal}
    return (sorted(same) if len(same) < len(pairs) else []), same


def content(root: Block, template: set[int]) -> str:
    """Main text: content leaves outside the template, joined by line breaks."""
    return "\n".join(text for at, text in candidates(root) if at not in template)


def candidates(root: Block) -> list[tuple[int, str]]:
    """Number and text of the content leaves, template or not."""
    order = {id(b): i for i, b in enumerate(leaves(root))}

    def good(b: Block) -> list[Block]:
        out, stack = [], [b]
        while stack:
            x = stack.pop()
            if x.banned:
                continue
            if x.tag == "#":
                out.append(x)
            stack.extend(reversed(x.children))
        return out

    def named(b: Block) -> list[Block]:
        out, stack = [], [b]
        while stack:
            x = stack.pop()
            if x.banned:
                continue
            if x.tag in ("article", "main") and holds(x):
                out.append(x)
            else:
                stack.extend(reversed(x.children))
        return out

    size = lambda found: sum(len(x.text) for x in found)
    areas = named(root)
    if areas:
        inner = [y for a in areas for y in (named_inside(a, good) or [a])]
        picked = [x for a in inner for x in good(a)]
    else:
        picked = densest(root, good, size)
    return [(order[id(x)], x.text) for x in picked]


def holds(b: Block) -> bool:
    """Whether a block has a content leaf."""
    stack = [b]
    while stack:
        x = stack.pop()
        if not x.banned:
            if x.tag == "#":
                return True
            stack.extend(reversed(x.children))
    return False


def named_inside(area: Block, good) -> list[Block]:
    """Articles inside a main element."""
    out, stack = [], list(reversed(area.children)) if area.tag == "main" else []
    while stack:
        x = stack.pop()
        if x.banned:
            continue
        if x.tag == "article" and holds(x):
            out.append(x)
        else:
            stack.extend(reversed(x.children))
    return out


def densest(root: Block, good, size) -> list[Block]:
    """Leaves under the smallest block that holds most running text; link lists don't count as such."""
    order, stack = [], [root]
    while stack:
        b = stack.pop()
        order.append(b)
        stack.extend(b.children)
    running: dict[int, int] = {}
    for b in reversed(order):
        running[id(b)] = 0 if b.banned else (len(b.text) - 2 * b.links if b.tag == "#" else 0) + sum(running[id(c)] for c in b.children)
    here = root
    while True:
        total = running[id(here)]
        children = [c for c in here.children if not c.banned and c.tag != "#"]
        heavy = max(children, key=lambda c: running[id(c)], default=None)
        if heavy is None or heavy.tag in ("p", "li", "ul", "ol", "table", *HEADING) or running[id(heavy)] < 0.7 * total:
            return [x for x in good(here) if x.links <= 0.5 * len(x.text)]
        here = heavy


def host_of(url: str = "url"):
    """Host of a url column; the empty string for none."""
    return F.lower(F.regexp_extract(F.coalesce(F.col(url), F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1))


def references(pages: DataFrame) -> DataFrame:
    """host and skeleton of one page of each host, the least by a hash of its id and address."""
    draw = F.struct(F.xxhash64("page_id", "url").alias("draw"), F.col("page_id").alias("page_id"), F.col("url").alias("url"))
    chosen = written(pages.where("html is not null").select(host_of().alias("host"), draw.alias("d")).groupBy("host").agg(F.min("d").alias("d")).select("host", "d.page_id", "d.url"), "reference-pages")
    picked = pages.select("page_id", "url", "html").join(chosen, (pages["page_id"].eqNullSafe(chosen["page_id"])) & (pages["url"].eqNullSafe(chosen["url"]))).select("host", "html")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lines = [skeleton(parse(h)) for h in batch.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("host"), pa.array(lines, pa.list_(pa.string()))], ["host", "reference"])

    return written(picked.mapInArrow(worker_task("htmltext", run), "host string, reference array<string>").groupBy("host").agg(F.min("reference").alias("reference")), "references")


def read_once(pages: DataFrame, known: DataFrame, keep: list[str]) -> DataFrame:
    """Kept columns, ``_host``, content leaves ``_parts`` with the reference leaf that each equals (-1: none) as ``_slots``, and the reference leaves that meet an equal one, ``_same``: every page is parsed and aligned once."""

    def one(page: str | None, reference: list[str] | None) -> tuple[list[str], list[int], list[int]]:
        root = parse(page)
        same, met = equal_leaves(root, tuple(reference)) if page is not None and reference is not None else ([], {})
        slot = {y: x for x, y in met.items()}
        found = candidates(root)
        return [text for _, text in found], [slot.get(at, -1) for at, _ in found], same

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                parts, slots, same = zip(*(one(*row) for row in zip(part.column("html").to_pylist(), part.column("_reference").to_pylist())))
                made = [pa.array(parts, pa.list_(pa.string())), *(pa.array(x, pa.list_(pa.int32())) for x in (slots, same))]
                yield pa.RecordBatch.from_arrays([part.column(c) for c in (*keep, "_host")] + made, [*keep, "_host", "_parts", "_slots", "_same"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pages.select(*keep).schema)
    source = pages.select(*keep, "html", host_of().alias("_host")).join(known.select(F.col("host").alias("_host"), F.col("reference").alias("_reference")), "_host", "left")
    return written(source.mapInArrow(worker_task("htmltext", run), f"{schema}, _host string, _parts array<string>, _slots array<int>, _same array<int>"), "read-pages")


def templates(read: DataFrame) -> DataFrame:
    """_host, and the reference leaves that are constant over the host's pages."""
    # leaf -1 counts the host's pages that differ from the reference somewhere
    counts = read.where(F.size("_same") > 0).select("_host", F.explode(F.concat(F.array(F.lit(-1)), "_same")).alias("leaf")).groupBy("_host", "leaf").agg(F.count(F.lit(1)).alias("n"))
    counts = written(counts, "leaf-counts")
    pages_ = counts.where("leaf = -1").select("_host", F.col("n").alias("pages"))
    constant = counts.where("leaf >= 0").join(pages_, "_host").where((F.col("pages") >= LEAST_PAGES) & (F.col("n") >= F.greatest(F.lit(LEAST_PAGES), TEMPLATE_SHARE * F.col("pages"))))
    return written(constant.groupBy("_host").agg(F.array_sort(F.collect_list("leaf")).alias("_template")), "templates")


def extract(pages: DataFrame, keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """Kept columns, main text and its length of every page."""
    ship_code(pages.sparkSession)
    read = read_once(pages, references(pages), list(keep))
    rows = read.drop("_same").join(templates(read), "_host", "left")
    text = F.expr("array_join(CASE WHEN _template IS NULL THEN _parts ELSE filter(_parts, (x, i) -> NOT array_contains(_template, _slots[i])) END, '\\n')")
    return rows.select(*keep, text.alias("text")).withColumn("n_chars", F.length("text").cast("bigint"))


def op6_html_extraction(spark, sf_dir: str) -> DataFrame:
    """Main text of every page."""
    return extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))
