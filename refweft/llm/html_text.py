"""Main-text extraction by wrapper induction over pages of one host.

Each page becomes a DOM tree and, from it, a skeleton: elements labelled by tag
and class, runs of equal siblings folded into one node, the text of each member
as a hash with its length.  A skeleton of the host's most common layout is the
pivot; simple tree matching aligns all others to it, and every page votes for the
texts at each pivot node.  A text that nearly all pages have at a node is
template; what varies is the node's content, measured in characters.

The wrapper of the host is the pivot with those measures.  The content region is
found by going down from the root as long as one child has nearly all varying
text that is not link text; names and tags of known roles only weigh in.  A page
is aligned to its wrapper, and its region less the template is its main text.
Pages of a host without a wrapper, and pages that lack the region, are measured
by their own text.
"""

from __future__ import annotations

import html
import itertools
import json
import re
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from refweft.llm.store import materialise

# Element and class names of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea iframe canvas title select".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark math mfrac mi mn mo mrow msqrt msub msup mtext q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
SIDE_TAGS = frozenset("nav footer aside form button dialog menu head".split())
SIDE_NAMES = frozenset(
    "ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion nav navbar navigation menu menubar breadcrumb breadcrumbs sidebar rail footer comment comments disqus respond reply replies discussion reactions cookie cookies consent gdpr newsletter subscribe subscription signup login related recommended share sharing social popup modal overlay pagination pager".split()
)
PAGE_NAMES = frozenset("header masthead topbar banner notice notices alert legal copyright disclaimer search skip toolbar widget".split())  # side roles outside the marked element only
ENTRY = frozenset("entry post article story content".split())
CONTENT_TAILS = frozenset("header title heading headline lead intro body content text summary policy".split())
CONTAINERS = frozenset("div section ul ol article main aside figure table tbody td span a center fieldset details".split())
SIDE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())
MAIN = frozenset(("article", "main"))
CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
SAME = {"li": ("li", ("ul", "ol", "menu")), "dt": ("dt dd", ("dl",)), "dd": ("dt dd", ("dl",)), "tr": ("tr td th", ("table",)), "td": ("td th", ("tr", "table")), "th": ("td th", ("tr", "table")), "option": ("option", ("select",))}

_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:"[^"]*"|'[^']*'|[^'">])*)>|<[!?][^>]*(?:>|\Z)|</?[a-zA-Z][^>]*\Z""", re.S)
_ATTRIBUTE = re.compile(r"""(class|id|role|hidden|aria-hidden|style)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
_NAME = re.compile(r"[a-z]+")
DEEPEST = 64  # levels of a skeleton; the text of deeper ones is read, but not told apart
DOMINANT, MARKED = 0.8, 4
TEXT_LEVEL = frozenset("p h1 h2 h3 h4 h5 h6 li pre blockquote td th dd dt figcaption address tr".split())


class Node:
    __slots__ = ("tag", "attrs", "parent", "kids", "inside", "side", "hold")

    def __init__(self, tag: str, attrs: str, parent: Node | None):
        self.tag, self.parent, self.kids, self.hold = tag, parent, [], False
        self.attrs = {k.lower(): v.strip("\"'").lower() for k, v in _ATTRIBUTE.findall(attrs)} if attrs else {}
        self.inside = parent is not None and (parent.inside or (parent.tag in MAIN and not parent.side))
        self.side = (
            tag in SIDE_TAGS
            or (tag == "header" and not self.inside and not ENTRY & set(_NAME.findall(self.attrs.get("class", ""))))
            or (bool(self.attrs) and (self._named() or self._hidden() or self.attrs.get("role") in SIDE_ROLES))
        )

    def _named(self) -> bool:
        """Whether a class or id names a side role: the whole name, or head or tail of a container's compound name."""
        if self.tag in ("html", "body", "main") or (self.tag in INLINE and self.tag not in ("a", "span")):
            return False
        names = SIDE_NAMES if self.inside else SIDE_NAMES | PAGE_NAMES
        for name in f"{self.attrs.get('class', '')} {self.attrs.get('id', '')}".split():
            parts = _NAME.findall(name)
            if name in names or (self.tag in CONTAINERS and len(parts) > 1 and parts[-1] not in CONTENT_TAILS and (parts[0] in names or parts[-1] in names)):
                return True
        return False

    def _hidden(self) -> bool:
        return "hidden" in self.attrs or self.attrs.get("aria-hidden") == "true" or "display:none" in self.attrs.get("style", "").replace(" ", "")


def parse(text: str) -> Node:
    """The DOM tree of a page; any input gives one."""
    root = at = Node("#root", "", None)
    end, length = 0, len(text)
    while end < length:
        m = _TOKEN.search(text, end)
        stop = m.start() if m else length
        if stop > end:
            at.kids.append(html.unescape(text[end:stop]))
        if not m:
            break
        end = m.end()
        if m[2] is None:
            continue
        tag = m[2].lower()
        if m[1]:
            up = at
            while up.parent and up.tag != tag:
                up = up.parent
            if up.parent:
                at = up.parent
            continue
        if tag in RAW:
            if not m[3].endswith("/"):
                close = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(text, end)
                end = close.end() if close else length
            continue
        if tag in CLOSES_P:
            up = at
            while up.parent and (up.tag in INLINE or up.tag == "p"):
                if up.tag == "p":
                    at = up.parent
                    break
                up = up.parent
        if tag in SAME:
            closes, bounds = SAME[tag][0].split(), SAME[tag][1]
            up, hit = at, None
            while up.parent and up.tag not in bounds:
                if up.tag in closes:
                    hit = up
                up = up.parent
            if hit:
                at = hit.parent
        node = Node(tag, m[3], at)
        at.kids.append(node)
        if tag in MAIN and not node.side and not node.inside:
            up = node.parent
            while up and not up.hold:
                up.hold = True
                up = up.parent
        if tag not in VOID and not m[3].endswith("/"):
            at = node
    return root


def skeleton(root: Node) -> tuple[list, list[list[Node]]]:
    """Nested [label, texts, kids, side, marked] and, by node number in preorder, the DOM nodes behind each.

    ``texts`` has (hash, length) of each member's own text, links left out of the length.
    """
    owners: list[list[Node]] = []

    def text_of(node: Node) -> tuple[int, int] | None:
        parts, links, todo = [], 0, [(x, False) for x in reversed(node.kids)]
        while todo:
            x, link = todo.pop()
            if isinstance(x, str):
                parts.append(x)
                links += len(x.strip()) if link else 0
            elif x.tag in INLINE and not x.side:
                todo += [(k, link or x.tag == "a") for k in reversed(x.kids)]
        text = " ".join("".join(parts).split())
        return (zlib.crc32(text.encode("utf-8", "replace")), max(0, len(text) - links)) if text else None

    def blocks(node: Node) -> Iterator[Node]:
        for x in node.kids:
            if not isinstance(x, str):
                if x.tag in INLINE:
                    yield from blocks(x) if x.kids and depth_of(x) < DEEPEST else ()
                else:
                    yield x

    def depth_of(node: Node) -> int:
        n = 0
        while node.parent and n <= DEEPEST:
            node, n = node.parent, n + 1
        return n

    def build(nodes: list[Node], depth: int) -> list:
        owners.append(nodes)
        texts = [t for n in nodes if (t := text_of(n))]
        out = [f"{nodes[0].tag}.{nodes[0].attrs.get('class', '')}", texts, [], int(nodes[0].side and not nodes[0].hold), int(nodes[0].tag in MAIN and not nodes[0].side)]
        if depth < DEEPEST:
            for _, run in itertools.groupby((y for n in nodes for y in blocks(n)), key=lambda x: (x.tag, x.attrs.get("class"), x.side)):
                run = list(run)
                # two equal containers may have two roles; from three on they are a list
                for part in [run] if run[0].tag in TEXT_LEVEL or len(run) > 2 else [[x] for x in run]:
                    out[2].append(build(part, depth + 1))
        return out

    return build([root], 0), owners


def layout(tree: list) -> str:
    """The labels of a skeleton without its texts."""
    return f"{tree[0]}({','.join(map(layout, tree[2]))})"


def preorder(tree: list) -> list[list]:
    return [tree, *(x for k in tree[2] for x in preorder(k))]


def region_of(tree: list, mass: list[float]) -> int:
    """Number of the node that holds the content.

    From the root, go down to the child with at least ``DOMINANT`` of the mass
    below a node, where side roles count nothing and a marked element
    ``MARKED`` times; stop at a marked element, or where no container dominates.
    """
    below: dict[int, float] = {}

    def weigh(x: list, at: int) -> tuple[float, int]:
        if x[3]:
            below[at] = 0.0
            return 0.0, at + _sizes(x)
        total, nxt = mass[at], at + 1
        for k in x[2]:
            got, nxt = weigh(k, nxt)
            total += got
        below[at] = total * (MARKED if x[4] else 1)
        return below[at], nxt

    weigh(tree, 0)
    x, at = tree, 0
    while not x[4]:
        best, place, nxt = None, 0, at + 1
        for k in x[2]:
            if not k[3] and (best is None or below[nxt] > below[place]):
                best, place = k, nxt
            nxt += _sizes(k)
        if best is None or not below[place] or below[place] < DOMINANT * below[at] or best[0].split(".")[0] in TEXT_LEVEL:
            break
        x, at = best, place
    return at


def _sizes(tree: list) -> int:
    return 1 + sum(map(_sizes, tree[2]))


def align(a: list, b: list) -> tuple[int, list[tuple[int, int]]]:
    """Simple tree matching: size of the largest order-preserving top-down match, and its pairs.

    A pair is (number in a, number in b), numbers in preorder.
    """

    def match(x: list, y: list, i: int, j: int) -> tuple[int, list]:
        if x[0] != y[0]:
            return 0, []
        pair = [(i, j)]
        p, q = x[2], y[2]
        if not p or not q:
            return 1, pair
        at_p, at_q = [i + 1], [j + 1]
        for k in p[:-1]:
            at_p.append(at_p[-1] + _sizes(k))
        for k in q[:-1]:
            at_q.append(at_q[-1] + _sizes(k))
        # equal labels at both ends match greedily when the lists are the same: the usual case on one host
        if [k[0] for k in p] == [k[0] for k in q]:
            found = [match(u, v, m, n) for u, v, m, n in zip(p, q, at_p, at_q, strict=True)]
            return 1 + sum(f[0] for f in found), pair + [z for f in found for z in f[1]]
        table = [[(0, None)] * (len(q) + 1) for _ in range(len(p) + 1)]
        for r in range(len(p)):
            for s in range(len(q)):
                best = max(table[r][s + 1][0], table[r + 1][s][0])
                got = match(p[r], q[s], at_p[r], at_q[s]) if p[r][0] == q[s][0] else (0, [])
                if got[0] and table[r][s][0] + got[0] >= best:
                    table[r + 1][s + 1] = (table[r][s][0] + got[0], got[1])
                else:
                    table[r + 1][s + 1] = (best, None)
        r, s, pairs = len(p), len(q), []
        while r and s:
            if table[r][s][1] is not None:
                pairs += table[r][s][1]
                r, s = r - 1, s - 1
            elif table[r - 1][s][0] >= table[r][s - 1][0]:
                r -= 1
            else:
                s -= 1
        return 1 + table[len(p)][len(q)][0], pair + pairs

    return match(a, b, 0, 0)


def main_text(nodes: list[Node], template: dict[int, set[int]]) -> str:
    """Blocks of the content below ``nodes``, joined by two line ends.

    Elements with a side role are left out unless they hold the marked element;
    so are blocks whose own text is among the template texts of their parent run
    (``template`` by ``id`` of the block).
    """
    blocks: list[str] = []
    buffer: list[str] = []
    drop: set[int] | None = None

    def flush():
        if buffer:
            text = " ".join("".join(buffer).split())
            if text and not (drop and zlib.crc32(text.encode("utf-8", "replace")) in drop):
                blocks.append(text)
            buffer.clear()

    todo: list = [(x, True) for x in reversed(nodes)]
    while todo:
        x, start = todo.pop()
        if isinstance(x, tuple):
            flush()
            drop = x[0]
        elif isinstance(x, str):
            buffer.append(x)
        elif x.tag == "br":
            buffer.append(" ")
        elif x.side and not x.hold and not start:
            if x.tag not in INLINE:
                flush()
        else:
            if x.tag not in INLINE:
                flush()
                todo.append(((drop,), False))
                drop = template.get(id(x))
            todo += [(k, False) for k in reversed(x.kids)]
    flush()
    return "\n\n".join(blocks)


class Wrapper:
    """A host's pivot with the varying characters and template texts of each node."""

    def __init__(self, packed: str):
        pivot, facts = json.loads(packed)
        self.pivot = pivot
        mass, self.template = [0.0] * _sizes(pivot), {}
        for node, varying, texts in facts:
            mass[node] = varying
            if texts:
                self.template[node] = set(texts)
        self.region = region_of(pivot, mass)


def extract(page: str, wrapper: Wrapper | None) -> str:
    """Main text of one page, given its host's wrapper if there is one."""
    root = parse(page)
    own, owners = skeleton(root)
    if wrapper:
        pairs = align(wrapper.pivot, own)[1]
        if region := next((j for i, j in pairs if i == wrapper.region), None):
            template = {id(node): wrapper.template[i] for i, j in pairs if i in wrapper.template for node in owners[j]}
            return main_text(owners[region], template)
    mass = [sum(n for _, n in x[1]) for x in preorder(own)]
    return main_text(owners[region_of(own, mass)], {})


def host_of(url: Column) -> Column:
    return F.lower(F.coalesce(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1), F.lit("")))


def _skeletons(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for i in range(0, batch.num_rows, 500):
            part = batch.slice(i, 500)
            trees = [skeleton(parse(x or ""))[0] for x in part.column(1).to_pylist()]
            rows = [json.dumps(t, separators=(",", ":")) for t in trees]
            shapes = [layout(t) for t in trees]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(rows, pa.string()), pa.array(shapes, pa.string())], names=["host", "skeleton", "layout"])


def _votes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per host and pivot node: pages that have it (text 0), and pages that have each text there."""
    counts: dict[tuple[str, int, int, int], int] = {}
    pivots: dict[str, list] = {}

    def rows():
        keys = list(counts)
        out = pa.RecordBatch.from_arrays(
            [pa.array([k[0] for k in keys], pa.string()), *(pa.array([k[i] for k in keys], pa.int64()) for i in (1, 2, 3)), pa.array(list(counts.values()), pa.int64())], names=["host", "node", "text", "size", "pages"]
        )
        counts.clear()
        pivots.clear()
        return out

    for batch in batches:
        for host, own, pivot in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if host not in pivots:
                pivots[host] = json.loads(pivot)
            tree = json.loads(own)
            nodes = preorder(tree)
            for i, j in align(pivots[host], tree)[1]:
                for text, size in {(-1, 0), *map(tuple, nodes[j][1])}:
                    counts[host, i, text, size] = counts.get((host, i, text, size), 0) + 1
            if len(counts) > 200_000:
                yield rows()
    yield rows()


def induce(pages: DataFrame, min_pages: int = 2, min_template: int = 3, min_share: float = 0.8) -> DataFrame:
    """``(host, wrapper)`` for hosts of at least ``min_pages`` different pages; each different page votes once.

    A text is template at a node if at least ``min_template`` pages have the node
    and ``min_share`` of them the text.  Where templates would take over three
    quarters of a host's characters, its pages are too alike to tell; nothing is.
    """
    found = pages.select(host_of(F.col("url")).alias("host"), "html").mapInArrow(_skeletons, "host string, skeleton string, layout string")
    found = materialise(found.dropDuplicates(["host", "skeleton"]), "skeletons")
    shapes = found.groupBy("host", F.xxhash64("layout").alias("shape")).agg(F.count("*").alias("n"), F.min("skeleton").alias("pivot"))
    pivots = shapes.groupBy("host").agg(F.max(F.struct("n", "shape", "pivot")).alias("p"), F.sum("n").alias("n")).where(F.col("n") >= min_pages).select("host", F.col("p.pivot").alias("pivot"))
    pivots = materialise(pivots, "pivots")
    votes = found.join(pivots, "host").select("host", "skeleton", "pivot").mapInArrow(_votes, "host string, node long, text long, size long, pages long")
    votes = materialise(votes.groupBy("host", "node", "text", "size").agg(F.sum("pages").alias("pages")), "votes")
    have = votes.where("text = -1").select("host", "node", F.col("pages").alias("of"))
    texts = votes.where("text >= 0").join(have, ["host", "node"])
    common = (F.col("of") >= min_template) & (F.col("pages") >= min_share * F.col("of"))
    facts = texts.groupBy("host", "node").agg(
        F.sum(F.when(~common, F.col("pages") * F.col("size")).otherwise(0)).alias("varying"),
        F.sum(F.when(common, F.col("pages") * F.col("size")).otherwise(0)).alias("constant"),
        F.collect_set(F.when(common, F.col("text"))).alias("template"),
    )
    alike = facts.groupBy("host").agg((F.sum("constant") <= 3 * F.sum("varying")).alias("differ"))
    mass = F.when(F.col("differ"), F.col("varying")).otherwise(F.col("varying") + F.col("constant"))
    texts = F.when(F.col("differ"), F.col("template")).otherwise(F.array().cast("array<long>"))
    fact = F.concat(F.lit("["), F.col("node").cast("string"), F.lit(","), mass.cast("string"), F.lit(","), F.to_json(texts), F.lit("]"))
    facts = facts.join(alike, "host").groupBy("host").agg(F.array_join(F.sort_array(F.collect_list(fact)), ",").alias("facts"))
    rows = pivots.join(facts, "host").select("host", F.concat(F.lit("["), "pivot", F.lit(",["), "facts", F.lit("]]")).alias("wrapper"))
    return materialise(rows, "wrappers")


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    known: dict[str, Wrapper] = {}
    for batch in batches:
        for i in range(0, batch.num_rows, 500):
            part = batch.slice(i, 500)
            texts = []
            for page, packed in zip(part.column(2).to_pylist(), part.column(3).to_pylist(), strict=True):
                if packed and packed not in known:
                    if len(known) >= 64:
                        known.clear()
                    known[packed] = Wrapper(packed)
                texts.append(extract(page or "", known.get(packed)))
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def extract_pages(pages: DataFrame) -> DataFrame:
    """One row per row of ``pages``: page_id, url, text, n_chars.

    Null or empty html gives an empty text; a null url, or one without a host,
    belongs to the host ""; null and repeated page_ids are ordinary rows; an
    empty table gives no rows; other columns are not read.  A hot host is no hot
    task: votes are summed before they meet, and the join to wrappers may split.
    """
    wrappers = induce(pages)
    rows = pages.select("page_id", "url", "html", host_of(F.col("url")).alias("host")).join(wrappers, "host", "left")
    return rows.select("page_id", "url", "html", "wrapper").mapInArrow(_extract, "page_id long, url string, text string, n_chars long")
