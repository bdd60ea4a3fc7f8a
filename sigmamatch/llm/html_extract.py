"""Main text of web pages by paths that the pages of a host agree on.

A page is read once into blocks of text, each under its open elements.  Furniture (menus, headers,
footers, asides, forms, adverts, notices, comments) holds no text.  A page's candidate is found from
the outside in: a container is left for an inner one if only links stay outside, or if the inner one
is marked as the article (by element, role or name), the outer one isn't, and it holds most of the
text.  The page votes for the candidate's generalised path (tags and classes without digits, from
the root); votes are summed per host in Spark, and pages are read again and cut out by the path that
won on their host: all containers on it but those that are mostly links.  A page without that path
is cut out by its own candidate.

A path is a chained 128-bit hash, so nodes are made, counted and compared in constant time each,
however deep a page is nested; nothing recurses.

Defined results: null or empty html, or a page without text, gives an empty string; a page whose
url has no host votes in the group of its empty host; repeated rows repeat; an empty table gives an
empty result; other columns are not read.  Whole pages are read, nothing is cut or capped.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import near, stored

TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*+>?|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>"']++|"[^"]*+"|'[^']*+')*+)>|<(/?)([a-zA-Z][^\s/>]*+)([^>]*+)>""", re.S)
ATTR = re.compile(r"""\b(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)

# Elements of HTML by what they do here.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe xmp noembed noframes".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
FURNITURE = frozenset("nav header footer aside form script style textarea noscript template iframe svg math button select option dialog menu head title object canvas audio video fieldset".split())
CONTAINERS = frozenset("article main section div td body html center blockquote".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split())
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "thead": {"tr", "td", "th", "thead", "tbody"}, "tbody": {"tr", "td", "th", "thead", "tbody"}}
STOPS = frozenset("table ul ol dl select article section div body html td th".split())
FURNITURE_NAMES = re.compile(
    r"(?:^|[\s_-])(?:ad|ads|adv|advert|adverts|advertisement|advertising|banner|sponsor|sponsored|promo|promotion|cookie|cookies|consent|gdpr|notice|notices|alert|popup|modal|overlay|newsletter|subscribe|signup|sidebar|side-bar|menu|menubar|nav|navbar|navigation|navigations|breadcrumb|breadcrumbs|header|masthead|footer|foot|comment|comments|commentlist|disqus|replies|reply|respond|share|sharing|social|related|recommended|recommendations|widget|pagination|pager|toolbar|skip|login|search)(?=$|[\s_-])",
    re.I,
)
FURNITURE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar".split())
ARTICLE_NAMES = re.compile(r"(?:^|[\s_-])(?:article|post|entry|content|story|main|body-text|articlebody|text)(?=$|[\s_-])", re.I)


#: A container is taken for teasers if links make up this share of its text.
LINKED = 0.5


class Node:
    __slots__ = ("tag", "label", "parent", "block", "around", "furniture", "linked", "marked", "text", "link", "key", "inside")

    def __init__(self, tag: str, attrs: str, parent: Node | None) -> None:
        self.tag, self.parent, self.text, self.link, self.inside = tag, parent, 0, 0, False
        self.label, name, role = tag, "", ""
        if attrs and "=" in attrs:
            for k, *values in ATTR.findall(attrs):
                value = values[0] or values[1] or values[2]
                k = k.lower()
                if k == "role":
                    role = value.lower()
                else:
                    name += " " + value
                    if k == "class":
                        self.label = tag + "".join("." + c for c in sorted({re.sub(r"\d+", "", x) for x in value.lower().split()}) if c)
        #: The innermost block element here, whose text this is.
        self.block = parent.block if parent is not None and tag in INLINE else self
        #: The innermost container that holds it.
        self.around = None if parent is None else parent if parent.tag in CONTAINERS and not parent.furniture else parent.around
        self.linked = tag == "a" or (parent is not None and parent.linked)
        self.furniture = (parent is not None and parent.furniture) or tag in FURNITURE or role in FURNITURE_ROLES or bool(name and tag not in ("body", "html", "article", "main") and FURNITURE_NAMES.search(name))
        self.marked = 2 if tag in ("article", "main") or role in ("main", "article") else 1 if name and tag not in ("body", "html") and ARTICLE_NAMES.search(name) else 0
        self.key = xxhash.xxh3_128_digest((parent.key if parent is not None else b"") + self.label.encode("utf-8", "surrogatepass"))

    def where(self) -> str:
        """The path in words."""
        labels, node = [], self
        while node is not None:
            labels.append(node.label)
            node = node.parent
        return ">".join(reversed(labels))

    @property
    def own(self) -> int:
        """Text outside links."""
        return self.text - self.link


def read_page(page: str) -> tuple[list[tuple[Node, str]], list[Node]]:
    """(innermost block element, raw text) in page order, without furniture; and all elements, parents first."""
    root = Node("#", "", None)
    stack, out, nodes, open_ = [root], [], [root], Counter()
    holder, pieces, links, at = root, [], 0, 0
    end, find = len(page), TOKEN.search

    def flush() -> None:
        nonlocal pieces, links
        if pieces:
            raw = "".join(pieces)
            n = len(raw.strip())
            if n:
                out.append((holder, raw))
                holder.text += n
                holder.link += min(n, links)
            pieces, links = [], 0

    def close_to(depth: int) -> None:
        nonlocal holder
        if stack[-1].block is not stack[depth - 1].block:
            flush()
        for n in stack[depth:]:
            open_[n.tag] -= 1
        del stack[depth:]
        holder = stack[-1].block

    while at < end:
        m = find(page, at)
        stop = m.start() if m else end
        if stop > at and not stack[-1].furniture:
            piece = page[at:stop]
            pieces.append(piece)
            if stack[-1].linked:
                links += len(piece)
        if not m:
            break
        at = m.end()
        tag = m[2] or m[5]
        if not tag:
            continue
        tag = tag.lower()
        if m[1] or m[4]:
            if open_[tag] > 0:
                depth = len(stack) - 1
                while stack[depth].tag != tag:
                    depth -= 1
                close_to(depth)
            elif tag not in INLINE:
                flush()
            continue
        if tag in RAW:
            close = re.compile(r"</" + re.escape(tag) + r"(?=[\s/>])[^>]*>?", re.I).search(page, at)
            at = close.end() if close else end
            continue
        if tag == "br" or tag == "hr":
            flush()
            continue
        if tag in VOID:
            continue
        shut = {"p"} if tag in CLOSES_P else SIBLINGS.get(tag)
        if shut and any(open_[t] > 0 for t in shut):
            for depth in range(len(stack) - 1, 0, -1):
                if stack[depth].tag in shut:
                    close_to(depth)
                    if tag not in ("tr", "thead", "tbody"):
                        break
                elif stack[depth].tag in STOPS and tag not in ("tr", "thead", "tbody"):
                    break
                elif stack[depth].tag == "table":
                    break
        attrs = m[3] or m[6] or ""
        if attrs.endswith("/") and tag not in INLINE and tag not in CONTAINERS:
            continue
        node = Node(tag, attrs, stack[-1])
        nodes.append(node)
        if tag not in INLINE:
            flush()
            holder = node
        stack.append(node)
        open_[tag] += 1
    flush()
    for node in reversed(nodes):  # children before parents
        if node.parent is not None and node.text:
            node.parent.text += node.text
            node.parent.link += node.link
    return out, nodes


def _container(node: Node) -> bool:
    return node.tag in CONTAINERS and not node.furniture and node.text > 0


def best(nodes: list[Node]) -> Node | None:
    """The page's candidate, from the outside in."""
    top: Node | None = None
    for node in nodes:  # parents come before what they hold
        if not _container(node) or not node.own:
            continue
        if top is None:
            top = node
            continue
        if node.around is not top:
            continue  # only containers directly inside the candidate are asked
        if node.own == top.own or (node.marked > top.marked or (node.marked and not top.marked)) and 2 * node.own > top.own:
            top = node
    if top is None or top.marked:
        return top
    # the article may be under containers that hold less than most of the text each
    marked = [n for n in nodes if n.marked == 2 and _container(n) and n.link < LINKED * n.text]
    return max(marked, key=lambda n: n.own, default=top)


def cut(found: list[tuple[Node, str]], nodes: list[Node], path: bytes | None) -> str:
    chosen = [n for n in nodes if n.key == path and _container(n) and n.link < LINKED * n.text] if path else []
    if not chosen:
        top = best(nodes)
        chosen = [top] if top else []
    if not chosen:
        parts = [raw for _, raw in found]
    else:
        for n in chosen:
            n.inside = True
        for n in nodes:
            n.inside = n.inside or (n.parent is not None and n.parent.inside)
        parts = [raw for node, raw in found if node.inside]
    return " ".join(t for t in (" ".join((html.unescape(raw) if "&" in raw else raw).split()) for raw in parts) if t)


def host_of(url: str | None) -> str:
    m = re.match(r"\s*(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]+)", url or "")
    return m[1].lower() if m else ""


def host_paths(pages: DataFrame) -> DataFrame:
    """(host, path, shown): the hash of the path with the most votes, ties to the least, and the path in words."""

    def vote(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            votes: dict[tuple[str, bytes], int] = {}
            shown: dict[tuple[str, bytes], str] = {}
            for url, page in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                top = best(read_page(page.as_py() or "")[1])
                if top is not None:
                    key = host_of(url), top.key
                    votes[key] = votes.get(key, 0) + 1
                    if key not in shown:
                        shown[key] = top.where()
            yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in votes], pa.string()), pa.array([k[1] for k in votes], pa.binary()), pa.array(shown.values(), pa.string()), pa.array(votes.values(), pa.int64())], names=["host", "path", "shown", "votes"])

    votes = pages.select("url", "html").mapInArrow(vote, "host string, path binary, shown string, votes long")
    summed = votes.groupBy("host", "path").agg(F.sum("votes").alias("votes"), F.min("shown").alias("shown"))
    first = summed.groupBy("host").agg(F.min(F.struct((-F.col("votes")).alias("v"), "path", "shown")).alias("b"))
    return first.select("host", "b.path", "b.shown")


def extract(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars), one row per page."""
    slim = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.col("html").cast("string"))
    paths = stored(host_paths(slim).select("host", "path"), "host-paths")
    host = F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), r"^\s*(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]+)", 1))

    def take(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = []
            for page, path in zip(batch.column(2), batch.column(3).to_pylist(), strict=True):
                texts.append(cut(*read_page(page.as_py() or ""), path))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=["page_id", "url", "text", "n_chars"])

    full = near(slim.withColumn("host", host), paths, "host", "left").select("page_id", "url", "html", "path")
    return full.mapInArrow(take, "page_id long, url string, text string, n_chars long")
