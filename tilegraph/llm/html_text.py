"""Main-text extraction by wrapper induction.

A slot is a text block at a path of block tags. Simple tree matching pairs only
nodes whose ancestors are paired too, so paired blocks always have the same path;
counting (path, text) over all pages of a host thus finds every constant that
aligning any of its pages would, wherever the block moves among its siblings. A
slot text is template if at least half of the pages of its host, or of a layout
(the way to the container of the text) of that host, carry it. Pages with the
same own text count once. Each page is then read from its own container, chosen
with the template texts left out. ``induce`` aligns a handful of pages in memory.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from functools import lru_cache
from hashlib import blake2b

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MOST_BROADCAST_SLOTS = 200_000

#: A quote opens a value only behind an equals sign, and a bracket outside a value ends the attempt, so no text is scanned again and again.
_TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*>?|<(/?)([a-zA-Z][^\s/<>"']*+)((?:[^<>=]++|=\s*+"[^"]*+"|=\s*+'[^']*+'|=)*+)>""", re.S)
_ATTR = re.compile(r"""(?:^|\s)(class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
_WORD = re.compile(r"[a-z]+")

# Element groups.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title iframe noframes xmp".split())
BLOCK = frozenset(
    "html body div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table thead tbody tfoot tr td th caption section article main header footer aside nav "
    "form fieldset blockquote pre figure figcaption address details summary hr center".split()
)
LEAF = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd pre blockquote td th figcaption caption".split())
CLOSES_P = BLOCK - {"html", "body", "li", "dt", "dd", "tr", "td", "th", "thead", "tbody", "tfoot", "caption", "summary"}
OUT_TAGS = frozenset("nav footer aside form script style noscript template textarea title iframe noframes head button select svg object canvas menu dialog".split())
OUT_NAMES = frozenset(
    "ad ads adv advert adverts advertisement advertising sponsor sponsored banner sidebar menu nav navbar navigation breadcrumb breadcrumbs footer header masthead "
    "comment comments disqus cookie cookies consent notice notices alert promo promotion share sharing social related recommended subscribe newsletter popup modal toolbar "
    "widget pagination pager login signup".split()
)


class Node:
    __slots__ = ("tag", "names", "kids", "_text", "_elements")

    def __init__(self, tag: str, names: frozenset[str] = frozenset()):
        self.tag, self.names, self.kids, self._text, self._elements = tag, names, [], None, None

    @property
    def out(self) -> bool:
        """Not part of an article by its element or its class, id or role."""
        return self.tag in OUT_TAGS or (self.tag not in ("html", "body", "article", "main") and bool(self.names & OUT_NAMES))


class _Open:
    """The open elements of a page, with the places of each tag and of block elements among them."""

    def __init__(self, root: Node):
        self.stack, self.at, self.blocks = [root], {root.tag: [0]}, [0]

    def push(self, node: Node):
        self.at.setdefault(node.tag, []).append(len(self.stack))
        if node.tag in BLOCK:
            self.blocks.append(len(self.stack))
        self.stack.append(node)

    def last(self, tags) -> int:
        return max((self.at[t][-1] for t in tags if self.at.get(t)), default=0)

    def cut(self, place: int):
        while len(self.stack) > place:
            node = self.stack.pop()
            self.at[node.tag].pop()
            if node.tag in BLOCK:
                self.blocks.pop()

    def end(self, tag: str):
        """Close the last element of the tag; an inline one only inside its block."""
        place = self.last((tag,))
        if place and (tag in BLOCK or place > self.blocks[-1]):
            self.cut(place)

    def close_to(self, tags, stop):
        place = self.last(tags)
        if place and place >= self.last(stop):
            self.cut(place)


def parse(page: str | None) -> Node:
    """A forgiving tree: unclosed elements end with their parent, stray ends are ignored."""
    root = Node("html")
    opened, at, n = _Open(root), 0, len(page or "")
    while at < n:
        m = _TAG.search(page, at)
        if m is None:
            _add_text(opened.stack[-1], page[at:])
            break
        if m.start() > at:
            _add_text(opened.stack[-1], page[at : m.start()])
        at = m.end()
        if m[2] is None:
            continue
        tag = m[2].lower()
        if m[1]:
            opened.end(tag)
            continue
        if tag in ("html", "body") and opened.at.get(tag):
            continue
        _imply_ends(opened, tag)
        node = Node(tag, _names(m[3]) if m[3] else frozenset())
        opened.stack[-1].kids.append(node)
        if tag in VOID or m[3].endswith("/") and tag not in BLOCK:
            continue
        if tag in RAW:
            close = re.compile(rf"</{tag}(?=[\s/>])[^<>]*+>?", re.I).search(page, at)
            at = close.end() if close else n
            continue
        opened.push(node)
    return root


def _names(attributes: str) -> frozenset[str]:
    return frozenset(w for m in _ATTR.finditer(attributes) for w in _WORD.findall(m[2].lower()))


def _add_text(node: Node, raw: str):
    node.kids.append(html.unescape(raw) if "&" in raw else raw)


def _imply_ends(opened: _Open, tag: str):
    if tag in CLOSES_P:
        opened.close_to(("p",), ("div", "li", "td", "th", "article", "section", "main", "blockquote", "body", "table"))
    if tag == "li":
        opened.close_to(("li",), ("ul", "ol"))
    elif tag in ("dt", "dd"):
        opened.close_to(("dt", "dd"), ("dl",))
    elif tag in ("td", "th"):
        opened.close_to(("td", "th"), ("tr", "table"))
    elif tag == "tr":
        opened.close_to(("tr",), ("table", "tbody", "thead", "tfoot"))
    elif tag == "body":
        opened.close_to(("head",), ())


def blocks(node: Node, skip=lambda n: n.out) -> list[str]:
    """Texts of the blocks below ``node`` in page order, white space made single."""
    return [text for _, text in slots(node, 0, skip)]


@lru_cache(maxsize=1 << 16)
def below(path: int, tag: str) -> int:
    """Path of a block element inside a block of the given path; the root's path is 0."""
    return _hash(f"{path} {tag}")


def slots(node: Node, above: int, skip=lambda n: n.out) -> list[tuple[int, str]]:
    """(path of block tags, text) of the blocks below ``node``, whose own path is ``above``."""
    done, run, path = [], [], [above]

    def flush():
        text = " ".join("".join(run).split())
        if text:
            done.append((path[-1], text))
        run.clear()

    todo = [iter(node.kids)]
    ends = [False]
    while todo:
        kid = next(todo[-1], None)
        if kid is None:
            todo.pop()
            if ends.pop():
                flush()
                path.pop()
        elif isinstance(kid, str):
            run.append(kid)
        elif skip(kid):
            if kid.tag in BLOCK:
                flush()
        elif kid.tag == "br":
            run.append(" ")
        else:
            if kid.tag in BLOCK:
                flush()
                path.append(below(path[-1], kid.tag))
            todo.append(iter(kid.kids))
            ends.append(kid.tag in BLOCK)
    flush()
    return done


def elements(node: Node) -> list[Node]:
    """Block elements nearest below ``node``, inline ones looked through."""
    if node._elements is None:
        found, todo = [], [iter(node.kids)]
        while todo:
            kid = next(todo[-1], None)
            if kid is None:
                todo.pop()
            elif isinstance(kid, Node):
                if kid.tag in BLOCK or kid.out:
                    found.append(kid)
                else:
                    todo.append(iter(kid.kids))
        node._elements = found
    return node._elements


def text_of(node: Node) -> str:
    if node._text is None:
        node._text = "\n".join(blocks(node, lambda n: n.tag in RAW))
    return node._text


def _kids(node: Node) -> list[Node]:
    return [] if node.tag in LEAF else elements(node)


def tree_matching(a: Node, b: Node) -> tuple[int, list[tuple[Node, Node]]]:
    """Size of the largest order-keeping matching of two trees, and its node pairs.

    Pairs of children are met before their parents, with a stack of their own, so
    the depth of a page is no limit.
    """
    if a.tag != b.tag:
        return 0, []
    size: dict[tuple[int, int], int] = {}
    chosen: dict[tuple[int, int], list[tuple[Node, Node]]] = {}
    todo = [(a, b, False)]
    while todo:
        p, q, ready = todo.pop()
        x, y = _kids(p), _kids(q)
        if not ready:
            todo.append((p, q, True))
            todo += [(u, v, False) for u in x for v in y if u.tag == v.tag]
            continue
        best = [[0] * (len(y) + 1) for _ in range(len(x) + 1)]
        for i, u in enumerate(x, 1):
            for j, v in enumerate(y, 1):
                best[i][j] = max(best[i - 1][j], best[i][j - 1], best[i - 1][j - 1] + size.get((id(u), id(v)), 0))
        size[id(p), id(q)] = best[len(x)][len(y)] + 1
        i, j, pairs = len(x), len(y), []
        while i and j:
            inner = size.get((id(x[i - 1]), id(y[j - 1])), 0)
            if inner and best[i][j] == best[i - 1][j - 1] + inner:
                i, j = i - 1, j - 1
                pairs.append((x[i], y[j]))
            elif best[i][j] == best[i - 1][j]:
                i -= 1
            else:
                j -= 1
        chosen[id(p), id(q)] = pairs[::-1]
    out, todo = [], [(a, b)]
    while todo:
        p, q = todo.pop()
        out.append((p, q))
        todo += chosen[id(p), id(q)][::-1]
    return size[id(a), id(b)], out


def _masses(root: Node, constant=frozenset()) -> dict[int, int]:
    """Characters of each element that are neither out nor constant, children before parents."""
    mass: dict[int, int] = {}
    todo = [(root, False)]
    while todo:
        n, ready = todo.pop()
        if n.out or id(n) in constant:
            mass[id(n)] = 0
        elif n.tag in LEAF:
            mass[id(n)] = sum(map(len, blocks(n)))
        elif ready:
            mass[id(n)] = sum(mass[id(k)] for k in elements(n)) + sum(len(k.strip()) for k in n.kids if isinstance(k, str))
        else:
            todo.append((n, True))
            todo += [(k, False) for k in elements(n)]
    return mass


def container(root: Node, constant=frozenset()) -> Node:
    """The element around the text that is neither out nor constant."""
    article = _landmark(root)
    if article is not None:
        return article
    mass, at = _masses(root, constant), root
    while True:
        kids = [k for k in elements(at) if not k.out and k.tag not in LEAF]
        total = mass[id(at)]
        top = max(kids, key=lambda k: mass[id(k)], default=None)
        if top is None or mass[id(top)] < 0.9 * total or not total:
            return at
        if any(k.tag in ("h1", "h2") for k in elements(at)) and not any(k.tag in ("h1", "h2") for k in elements(top)):
            return at
        at = top


def content_path(root: Node, constant=frozenset()) -> list[tuple[str, list[str]]]:
    """Steps (tag, names) to the container."""
    node = container(root, constant)
    if node is not root and node is _landmark(root):
        return [("landmark", [])]
    return [(n.tag, sorted(n.names)) for n in _way(root, node)]


def _landmark(root: Node) -> Node | None:
    """The article or main element with the most text, outermost first."""
    best, size = None, 0
    todo = [root]
    while todo:
        n = todo.pop()
        for k in elements(n):
            if k.out:
                continue
            if k.tag in ("article", "main") or "main" in k.names and k.tag in ("div", "section"):
                here = sum(map(len, blocks(k)))
                if here > size:
                    best, size = k, here
            else:
                todo.append(k)
    return best


def induce(pages: list[str | None]) -> dict:
    """The wrapper of some pages of one host: {"path": steps, "constant": texts}."""
    trees = [parse(p) for p in pages]
    seed = trees[0]
    same: dict[int, list] = {}
    for other in trees[1:]:
        for a, b in tree_matching(seed, other)[1]:
            if a.tag in LEAF or not elements(a):
                same.setdefault(id(a), [a, 0, 0])
                same[id(a)][1] += 1
                same[id(a)][2] += text_of(a) == text_of(b)
    fixed = [a for a, n, eq in same.values() if n == len(trees) - 1 and eq == n] if len(trees) >= 3 else []
    path = content_path(seed, frozenset(id(a) for a in fixed))
    return {"path": path, "constant": sorted({text_of(a) for a in fixed if text_of(a)})}


def extract(page: str | None, wrapper: dict | None = None) -> str:
    """Main text of one page, blocks joined by one line feed; empty if there is none."""
    root = parse(page)
    node, constant = None, set()
    if wrapper is not None:
        node, constant = _follow(root, wrapper["path"]) if wrapper["path"] else None, set(wrapper["constant"])
    if node is None:
        node = container(root)
    return "\n".join(b for b in blocks(node, _left_out(node)) if b not in constant)


def _left_out(node: Node):
    """What is skipped below the container ``node``: an article keeps its own header."""
    inside = node.tag in ("article", "main")
    return lambda n: n.out and not (inside and n.tag == "header")


def _hash(*parts: str) -> int:
    return int.from_bytes(blake2b("\0".join(parts).encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little", signed=True)


def _way(root: Node, node: Node) -> list[Node]:
    """The elements from below ``root`` down to ``node``."""
    todo = [(root, None)]
    while todo:
        at, before = todo.pop()
        if at is node:
            way = []
            while before is not None:
                way.append(at)
                at, before = before
            return way[::-1]
        todo += [(k, (at, before)) for k in elements(at)]
    return []


def _path(way: list[Node]) -> int:
    path = 0
    for n in way:
        if n.tag in BLOCK:
            path = below(path, n.tag)
    return path


def _keyed(found) -> list[int]:
    return [_hash(str(path), text) for path, text in found]


def profile(page: str | None) -> tuple[int, int, list[int]] | None:
    """(layout, key of the page's own text, distinct keys of its slots); None where the page has no text."""
    root = parse(page)
    node = container(root)
    way = _way(root, node)
    inside = slots(node, _path(way), _left_out(node))
    keys = set(_keyed(inside)) | set(_keyed(slots(root, 0)))
    if not keys:
        return None
    return layout_of(way), _hash(*(text for _, text in inside)), sorted(keys)


def layout_of(way: list[Node]) -> int:
    return _hash(*(" ".join((n.tag, *sorted(n.names))) for n in way))


def _constant_nodes(root: Node, template) -> set[int]:
    """Elements without elements in them, all of whose blocks are template."""
    found, todo = set(), [(root, 0)]
    while todo:
        at, path = todo.pop()
        for k in elements(at):
            own = below(path, k.tag) if k.tag in BLOCK else path
            if k.tag in LEAF or not elements(k):
                keys = _keyed(slots(k, own))
                if keys and all(x in template for x in keys):
                    found.add(id(k))
            else:
                todo.append((k, own))
    return found


def read_page(page: str | None, learnt: dict[int | None, tuple[frozenset[int], frozenset[int]]] | None) -> str:
    """Main text of one page without the template texts of its host.

    ``learnt`` gives for each layout, and under None for the whole host, the keys
    seen on at least three pages and those seen on two. Two pages may be near
    copies, so the latter go only if that leaves at least half of the text.
    """
    if not learnt:
        return extract(page)
    root = parse(page)
    own = layout_of(_way(root, container(root)))
    groups = [learnt[x] for x in (None, own) if x in learnt]
    strong = frozenset().union(*(g[0] for g in groups))
    weak = frozenset().union(*(g[1] for g in groups)) - strong
    constant = _constant_nodes(root, strong | weak) if strong or weak else frozenset()
    node = container(root, constant)
    found = slots(node, _path(_way(root, node)), _left_out(node))
    kept = [(k, text) for k, (_, text) in zip(_keyed(found), found, strict=True) if k not in strong]
    without = [text for k, text in kept if k not in weak]
    if 2 * sum(map(len, without)) < sum(len(text) for _, text in kept):
        without = [text for _, text in kept]
    return "\n".join(without)


def _follow(root: Node, path) -> Node | None:
    at, mass = root, None
    for tag, names in path:
        if tag == "landmark":
            return _landmark(root)
        fits = [k for k in elements(at) if k.tag == tag and not k.out]
        if not fits:
            return None
        if len(fits) > 1:
            mass = mass or _masses(root)
            fits = [max(fits, key=lambda k: (len(k.names & set(names)) - len(k.names ^ set(names)), mass[id(k)]))]
        at = fits[0]
    return at


def host_column():
    """Lower-case host and port of a URL; empty where there is none."""
    return F.coalesce(F.lower(F.regexp_extract("url", r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)), F.lit(""))


def _profiles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        rows = [(i, h, *p) for i, h, page in zip(*(c.to_pylist() for c in b.columns), strict=True) if (p := profile(page)) is not None]
        columns = list(zip(*rows, strict=True)) or [()] * 5
        types = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.list_(pa.int64()))
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["page_id", "host", "layout", "own", "slots"])


def templates(pages: DataFrame) -> DataFrame:
    """(host, learnt array of (layout, strong, weak)), counted over all pages with text.

    ``layout`` is null for the whole host. Pages with the same own text are one.
    """
    keyed = pages.select(F.col("page_id").cast("long").alias("page_id"), host_column().alias("host"), "html").where("html <> ''")
    each = keyed.mapInArrow(_profiles, "page_id long, host string, layout long, own long, slots array<long>")
    each = each.groupBy("host", "own").agg(F.min(F.struct("page_id", "layout", "slots")).alias("p")).select("host", "p.layout", "p.slots")
    # One element a group: the host (null) and the layout; slot null counts the group's pages.
    groups = each.select("host", F.explode(F.array(F.lit(None).cast("long"), "layout")).alias("layout"), "slots")
    counts = groups.select("host", "layout", F.explode(F.concat(F.array(F.lit(None).cast("long")), "slots")).alias("slot")).groupBy("host", "layout", "slot").count().where("count > 1")
    pages_of = counts.where("slot is null").select(F.col("host").alias("of"), F.col("layout").alias("in"), F.col("count").alias("n"))
    texts = counts.where("slot is not null")
    texts = texts.join(pages_of, (texts.host == pages_of.of) & texts.layout.eqNullSafe(pages_of["in"])).where("2 * count >= n")
    texts = texts.groupBy("host", "layout").agg(
        F.collect_set(F.when(F.col("count") > 2, F.col("slot"))).alias("strong"), F.collect_set(F.when(F.col("count") == 2, F.col("slot"))).alias("weak")
    )
    return texts.groupBy("host").agg(F.collect_list(F.struct("layout", "strong", "weak")).alias("learnt"))


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    known: dict[str, dict] = {}
    for b in batches:
        texts = []
        learnt = b.column(4)
        for i, (page, host) in enumerate(zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True)):
            if host not in known:
                if len(known) > 1000:
                    known.clear()
                known[host] = {g["layout"]: (frozenset(g["strong"]), frozenset(g["weak"])) for g in learnt[i].as_py() or ()}
            texts.append(read_page(page, known[host]))
        yield pa.RecordBatch.from_arrays(
            [b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=["page_id", "url", "text", "n_chars"]
        )


def main_texts(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) of every row of ``pages(page_id, url, html)``.

    Null or empty html gives an empty text. Pages of any depth and length, with
    unclosed elements, tags or quotes, are read in time that grows with their
    length. A null url, or one without a host, belongs to the host "". Repeated rows are read each; further columns are
    ignored; an empty table gives an empty result.
    """
    learnt = templates(pages).withColumnRenamed("host", "of").persist()
    size = learnt.agg(F.sum(F.expr("1 + aggregate(learnt, 0, (a, g) -> a + size(g.strong) + size(g.weak))")).alias("n")).first()["n"] or 0
    if size <= MOST_BROADCAST_SLOTS:
        learnt = F.broadcast(learnt)
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", host_column().alias("host"))
    return rows.join(learnt, rows.host == learnt.of, "left").select("page_id", "url", "html", "host", "learnt").mapInArrow(
        _read, "page_id long, url string, text string, n_chars long"
    )


def op4_html_text(spark, sf_dir: str) -> DataFrame:
    return main_texts(spark.read.parquet(f"{sf_dir}/pages.parquet"))
