"""Main text of web pages by consensus paths of each host.

Each page's containers are scored by the paragraph text near them, less links. Every container votes for its generalised
tag-class path (class names sorted, digits replaced, positions dropped); votes are summed by host in Spark, a page's best
container counting one and the rest their share of it. The host's winning path then re-extracts each of its pages;
a page that lacks it uses its own best container.

Boilerplate, which is left out: elements of `SKIPPED` tags, hidden ones and those with a role of `ROLES`; and block elements
(not text ones such as p, span or h1, nor html, body, article and main) with a class or id whose parts are all words of
`BOILERPLATE`, as "sidebar" or "cookie-banner" but not "with-sidebar". The latter stay where they hold over half of the
page's text, links counting a tenth.

Defined results: null or empty html gives an empty text; a null url has the empty host, whose pages vote together;
broken markup is closed the way browsers close it (implied ends of p, li, td and the like); white space is what
str.split takes for it; a `<` whose tag has no end is text; pages of any length are parsed whole, in time that grows with
their length (a path is held as a 64-bit key, so that deep nesting costs no more); repeated rows give repeated results and
repeated votes; equal votes of a host go to the greater key; extra columns are not read; an empty table gives an empty result.
"""

from __future__ import annotations

import html
import re
from bisect import bisect_left, bisect_right

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored
from .url_filter import url_parts

TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)", re.S)
REST = re.compile(r"(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+>", re.S)
ATTRIBUTE = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?")
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript xmp iframe noembed noframes".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark q ruby rp rt s samp small span strike strong sub sup time tt u var wbr".split())
SKIPPED = frozenset("head script style noscript template nav header footer aside form button select textarea title iframe svg math menu dialog object canvas option xmp noembed noframes input video audio".split())
CONTAINERS = frozenset("article main section div td body center blockquote".split())
PARAGRAPHS = frozenset("p pre blockquote li h1 h2 h3 h4 h5 h6 dd dt td th figcaption".split())
WRITTEN = frozenset("p pre h1 h2 h3 h4 h5 h6 dt dd figcaption".split())
BOILERPLATE = frozenset(
    "ad ads advert adverts advertisement sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices alert sidebar menu nav navbar navigation breadcrumb breadcrumbs header masthead footer comment comments reply replies respond "
    "disqus share sharing social related recommended newsletter subscribe signup popup modal overlay widget toolbar pagination pager skip".split()
)
ROLES = frozenset("navigation banner contentinfo complementary search form menu menubar toolbar dialog alert alertdialog".split())
_CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "thead": {"tr", "td", "th"}, "tbody": {"thead", "tr", "td", "th"}, "tfoot": {"tbody", "tr", "td", "th"}}
_WALLS = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table"}, "th": {"table"}, "thead": {"table"}, "tbody": {"table"}, "tfoot": {"table"}, "option": {"select"}}
#: Votes of a page's best container.
SHARE = 1_000_000
_PARTS = re.compile(r"[a-z]+")
_CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")


class Node:
    __slots__ = ("tag", "parent", "kids", "skip", "named", "mark", "key", "score", "weight")

    def __init__(self, tag: str, parent: Node | None, skip: bool, mark: str):
        self.tag, self.parent, self.kids, self.skip, self.mark = tag, parent, [], skip, mark
        self.named, self.score, self.weight = False, 0.0, 0.0
        self.key = 0 if parent is None else _path_key(parent.key, mark)


def _path_key(above: int, mark: str) -> int:
    """64 bits that stand for a generalised path: those of the path above, and a mark."""
    return xxhash.xxh64_intdigest(mark, above & 0xFFFFFFFFFFFFFFFF)


class _Open:
    """The open elements, with the places of each tag, so that what a tag closes is found without walking up."""

    def __init__(self, root: Node):
        self.nodes, self.of, self.hard = [root], {}, [0]

    def push(self, node: Node) -> None:
        self.of.setdefault(node.tag, []).append(len(self.nodes))
        if node.tag != "p" and node.tag not in INLINE:
            self.hard.append(len(self.nodes))
        self.nodes.append(node)

    def cut(self, place: int) -> None:
        """Close all elements from a place on."""
        while len(self.nodes) > place:
            self.of[self.nodes.pop().tag].pop()
        while self.hard[-1] >= place:
            self.hard.pop()

    def close(self, tag: str) -> None:
        if self.of.get(tag):
            self.cut(self.of[tag][-1])

    def imply(self, tag: str) -> None:
        """Close what the start of a block ends: an open p, and for items, cells and the like their forerunners within the
        nearest list or table."""
        closes = _CLOSES.get(tag, ())
        wall = max((self.of[w][-1] for w in _WALLS.get(tag, ()) if self.of.get(w)), default=0) if closes else self.hard[-1]
        first = [places[k] for t in ("p", *closes) if (places := self.of.get(t)) and (k := bisect_right(places, wall)) < len(places)]
        if first:
            self.cut(min(first))


class _Ends:
    """Where tags end: by a pattern, and once a tag has no end, by a table of all ends made from the back in one pass."""

    def __init__(self, source: str):
        self.source, self.table = source, None

    def end(self, at: int) -> int:
        """The place after the `>` that ends a tag whose name ends at `at`, quoted ones aside; 0 where there is none."""
        if self.table is None:
            if found := REST.match(self.source, at):
                return found.end()
            self._make()
        places, ends = self.table
        k = bisect_left(places, at)
        return ends[k] if k < len(places) else 0

    def _make(self) -> None:
        places = [m.start() for m in re.finditer("[>\"']", self.source)]
        ends, after = [0] * len(places), {}
        for k in range(len(places) - 1, -1, -1):
            mark = self.source[places[k]]
            if mark == ">":
                ends[k] = places[k] + 1
            else:
                if mark in after and after[mark] + 1 < len(places):
                    ends[k] = ends[after[mark] + 1]
                after[mark] = k
        self.table = places, ends


def _skips(tag: str, attributes: dict[str, str]) -> bool:
    if tag in SKIPPED or "hidden" in attributes or attributes.get("aria-hidden") == "true" or attributes.get("role", "").lower() in ROLES:
        return True
    if "display:none" in attributes.get("style", "").replace(" ", "").lower():
        return True
    return False


def _named(tag: str, attributes: dict[str, str]) -> bool:
    """Whether a class or the id of a block element is made of boilerplate words alone."""
    if tag in INLINE or tag in WRITTEN or tag in ("html", "body", "article", "main"):
        return False
    names = (attributes.get("class", "") + " " + attributes.get("id", "")).split()
    return any((parts := _PARTS.findall(_CAMEL.sub(" ", n).lower())) and all(p in BOILERPLATE for p in parts) for n in names)


def _settled(root: Node) -> Node:
    """The tree with named elements skipped, but those that hold over half of the page's text."""
    order: list[tuple[Node, bool]] = []
    stack = [(root, False)]
    while stack:
        node, link = stack.pop()
        link = link or node.tag == "a"
        order.append((node, link))
        stack.extend((k, link) for k in node.kids if isinstance(k, Node) and not k.skip)
    for node, link in reversed(order):
        node.weight += sum(len(k.strip()) for k in node.kids if isinstance(k, str)) * (0.1 if link else 1.0)
        if node.parent is not None:
            node.parent.weight += node.weight
    for node, _ in order:
        node.skip = node.named and node.weight * 2 <= root.weight
    stack = [root]
    while stack:
        node = stack.pop()
        for k in node.kids:
            if isinstance(k, Node):
                k.skip = k.skip or node.skip
                stack.append(k)
    return root


def parse(source: str) -> Node:
    """The tree of a page; kids are nodes and decoded strings in order. Time grows with the page's length, whatever it holds."""
    root = Node("", None, False, "")
    stack, ends, last = _Open(root), _Ends(source), source.rfind(">")
    named, at, text, size = False, 0, 0, len(source)
    closers: dict[str, re.Pattern] = {}

    def flush(end: int) -> None:
        if end > text:
            stack.nodes[-1].kids.append(source[text:end])

    while (start := source.find("<", at)) >= 0:
        if source.startswith("<!--", start):
            flush(start)
            close = source.find("-->", start + 4)
            at = text = close + 3 if close >= 0 else size
            continue
        if start > last:
            break
        if source.startswith(("<!", "<?"), start):
            flush(start)
            at = text = source.find(">", start) + 1
            continue
        found = TAG.match(source, start)
        over = ends.end(found.end()) if found else 0
        if not over:
            at = start + 1
            continue
        flush(start)
        at = text = over
        tag, rest = found[2].lower(), source[found.end() : over - 1]
        if found[1]:
            stack.close(tag)
            continue
        if tag not in INLINE and tag not in VOID:
            stack.imply(tag)
        here = stack.nodes[-1]
        attributes = {k.lower(): v.strip("\"'") for k, v in ATTRIBUTE.findall(rest)} if rest.strip(" /\n\t") else {}
        names = sorted(set(re.sub(r"\d+", "#", attributes["class"].lower()).split())) if attributes.get("class") else ()
        node = Node(tag, here, here.skip or _skips(tag, attributes), ".".join((tag, *names)))
        if not node.skip and attributes and _named(tag, attributes):
            node.named = named = True
        here.kids.append(node)
        if tag in VOID or rest.endswith("/") and tag not in CONTAINERS and tag not in PARAGRAPHS and tag not in INLINE:
            continue
        if tag in RAW:
            if tag not in closers:
                closers[tag] = re.compile(rf"</{re.escape(tag)}[\s/>]", re.I)
            close = closers[tag].search(source, at)
            at = text = (source.find(">", close.start()) + 1 or size) if close else size
            continue
        if tag == "plaintext":
            at = text = size
            break
        stack.push(node)
    flush(size)
    return _settled(root) if named else root


def path_of(node: Node) -> str:
    parts = []
    while node.parent is not None:
        parts.append(node.mark)
        node = node.parent
    return "/".join(reversed(parts))


def scored_containers(root: Node) -> list[tuple[Node, float]]:
    """Containers with a score, best first. A paragraph gives its text to its nearest container, and half to the next."""
    found: dict[int, Node] = {}
    stack: list[tuple[Node, Node | None, Node | None, bool]] = [(root, None, None, False)]
    while stack:
        node, holder, above, link = stack.pop()
        link = link or node.tag == "a"
        if node.tag in CONTAINERS:
            holder, above = node, holder
        for kid in node.kids:
            if isinstance(kid, Node):
                if not kid.skip:
                    stack.append((kid, holder, above, link))
            elif holder is not None and (n := len(kid.strip())):
                weight = n * (0.1 if link else 1.0)
                found[id(holder)] = holder
                holder.score += weight
                if above is not None:
                    found[id(above)] = above
                    above.score += weight / 2
    for node in found.values():
        node.score *= 1.5 if node.tag in ("article", "main") else 1.0
    return sorted(((n, n.score) for n in found.values()), key=lambda x: -x[1])


def block_texts(node: Node) -> list[str]:
    """Texts of the blocks below a node in page order: white space joined, references decoded, boilerplate left out."""
    blocks: list[str] = []
    open_parts: list[str] = []

    def close():
        if text := " ".join(html.unescape("".join(open_parts)).split()):
            blocks.append(text)
        open_parts.clear()

    stack: list[Node | str | None] = [node]
    first = True
    while stack:
        item = stack.pop()
        if item is None:
            close()
        elif isinstance(item, str):
            open_parts.append(item)
        elif item.skip and not first:
            continue
        elif item.tag in ("br", "hr", "img"):
            open_parts.append(" ")
        else:
            block = item.tag not in INLINE
            if block:
                close()
                stack.append(None)
            stack.extend(reversed(item.kids))
        first = False
    close()
    return blocks


def key_of(path: str) -> int:
    """The key of a generalised path such as html/body/div.post."""
    key = 0
    for mark in path.split("/"):
        key = _path_key(key, mark)
    return key


def at_key(root: Node, key: int) -> list[Node]:
    """Outermost nodes with a path's key, in page order."""
    out, stack = [], [root]
    while stack:
        node = stack.pop()
        if node.key == key and node.parent is not None:
            out.append(node)
        else:
            stack.extend(k for k in reversed(node.kids) if isinstance(k, Node) and not k.skip)
    return out


def main_nodes(source: str | None, key: int | None = None) -> list[Node]:
    """The nodes that hold the main text: those at the host's path, else the page's own best container, else the root."""
    root = parse(source or "")
    nodes = at_key(root, key) if key is not None else []
    if any(block_texts(n) for n in nodes):
        return nodes
    best = scored_containers(root)
    return [best[0][0] if best else root]


def main_text(source: str | None, path: str | None = None) -> str:
    return "\n".join(b for n in main_nodes(source, key_of(path) if path else None) for b in block_texts(n))


def _signed(key: int) -> int:
    return key - (1 << 64) if key >> 63 else key


def _votes(batches):
    for batch in batches:
        totals: dict[tuple[str, int], int] = {}
        for host, source in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            best = scored_containers(parse(source or ""))
            for node, score in best:
                if best[0][1] > 0:
                    key = (host, _signed(node.key))
                    totals[key] = totals.get(key, 0) + round(score / best[0][1] * SHARE)
        cols = zip(*((h, p, v) for (h, p), v in totals.items()), strict=True) if totals else ([],) * 3
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(cols, (pa.string(), pa.int64(), pa.int64()), strict=True)], names=["host", "path_key", "votes"])


def host_paths(pages: DataFrame) -> DataFrame:
    """(host, path_key): the winning generalised path of each host, ties by key."""
    host, _ = url_parts(F.col("url"))
    votes = pages.select(F.coalesce(host, F.lit("")).alias("host"), "html").mapInArrow(_votes, "host string, path_key long, votes long")
    totals = votes.groupBy("host", "path_key").agg(F.sum("votes").alias("votes"))
    return totals.groupBy("host").agg(F.max(F.struct("votes", "path_key")).alias("best")).select("host", F.col("best.path_key").alias("path_key"))


def _extracted(batches):
    for batch in batches:
        texts, paths = [], []
        for source, key in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
            nodes = main_nodes(source, None if key is None else key & 0xFFFFFFFFFFFFFFFF)
            texts.append("\n".join(b for n in nodes for b in block_texts(n)))
            paths.append(path_of(nodes[0]))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64()), pa.array(paths, pa.string())], names=["page_id", "url", "text", "n_chars", "path"])


def extracted(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars, path) of every row; path is the generalised path of the container that was taken."""
    winners = stored(host_paths(pages), "host-paths")
    host, _ = url_parts(F.col("url"))
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", F.coalesce(host, F.lit("")).alias("host"))
    return rows.join(winners, "host", "left").select("page_id", "url", "html", "path_key").mapInArrow(_extracted, "page_id long, url string, text string, n_chars long, path string")


def op3_html_text(spark, sf_dir: str) -> DataFrame:
    return extracted(spark.read.parquet(f"{sf_dir}/pages.parquet"))
