"""HTML extraction by site template removal.

Every element's subtree is hashed (tag, attributes, text and child hashes); Spark counts on how many
different pages of a host each hash occurs, and subtrees that recur across many pages of that host are
deleted. Elements that are boilerplate by tag, role or class (menus, headers, footers, sidebars,
notices, adverts, forms, reader comments) go as well, since their text may differ from page to page. A class
counts only if all of its parts are such words (`share-buttons`, not `ad-hoc` or `social-science`); an id
counts by the same rule outside the article alone, and headings go by neither. A form that holds the article, or
most of the page's text, is only a wrapper: its controls go, its content stays.
What is left of the article (or main part, or else body) comes out as one line per block.

A hash is a host's template if it occurs on at least `least_pages` different pages, and on as many as the lesser of
half of the host's pages and four times their square root: the sections of a large host have templates of
their own. Within an article it must be on four times `least_pages` and on 90 % of the pages. Pages whose markup
is the same as a whole count as one page. Hashes are counted with partial aggregation, so a host with a third
of all pages is spread over all tasks. The templates go to executors as a broadcast only up to
BROADCAST_HASHES rows, else by a join on host and salt.

Defined cases: null or empty html gives an empty text; a null url is a host of its own; unclosed and
stray tags are tolerated; repeated rows are extracted once each; extra columns are ignored; an empty
table gives no rows."""

from __future__ import annotations

import hashlib
import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from chunkspark.session import materialise

BROADCAST_HASHES = 200_000
SALTS = 64

#: Fixed values of HTML: elements without content, with raw text, and those that interrupt a line.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form"
    " h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
#: Elements that never hold main text.
DROP = frozenset("script style noscript template head title nav aside footer form button select option textarea input svg canvas iframe object menu dialog datalist".split())
ROLES = frozenset("navigation banner contentinfo complementary search dialog alert menu menubar form".split())
#: Words in a class or id that mark boilerplate.
MARKS = frozenset(
    "ad ads adv advert adverts advertisement advertising banner sponsor sponsored promo breadcrumb breadcrumbs comment comments cookie cookies consent"
    " disqus footer header masthead menu nav navbar navigation newsletter notice notices pager pagination popup related share sharing sidebar social"
    " subscribe subscription toolbar widget gdpr modal overlay login signup skip reply replies respond".split()
)
#: Words that may stand beside one of MARKS in a class or id.
PARTS = frozenset(
    "area bar block bottom box button buttons container content desktop field fixed group global holder icons inner item items left links list main"
    " menu message mobile module outer page panel primary right row secondary section site slot small sticky tools top unit wrap wrapper".split()
)
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
_CLOSED_BY = {
    "p": BLOCK - {"html", "head", "body"},
    "li": {"li"},
    "dt": {"dt", "dd"},
    "dd": {"dt", "dd"},
    "tr": {"tr", "tbody", "tfoot"},
    "td": {"td", "th", "tr", "tbody", "tfoot"},
    "th": {"td", "th", "tr", "tbody", "tfoot"},
    "option": {"option", "optgroup"},
}
_FENCE = frozenset({"ul", "ol", "dl", "table", "article", "section", "div", "main", "body", "nav", "aside", "td", "th", "blockquote"})
_TOKEN = re.compile(r"<(?:!--(?P<note>.*?)(?:-->|\Z)|(?P<odd>[!?][^>]*)(?:>|\Z)|(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*)(?P<attrs>(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+|[^>]*)(?:>|\Z))", re.S)
_ATTR = re.compile(r"([a-zA-Z-]+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))")
_VALUE = re.compile(r"=\s*(?:\"[^\"]*\"|'[^']*'|[^\s\"'>]+)")
_PARTS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])|[0-9]+")


class Node:
    __slots__ = ("tag", "attrs", "items", "hash")

    def __init__(self, tag: str, attrs: str = ""):
        self.tag, self.attrs, self.items, self.hash = tag, attrs, [], 0


def parse(page: str) -> Node:
    """A tolerant tree: strings and nodes in page order."""
    root = Node("#root")
    stack, at, size = [root], 0, len(page)
    while at < size:
        m = _TOKEN.search(page, at)
        if m is None:
            stack[-1].items.append(page[at:])
            break
        if m.start() > at:
            stack[-1].items.append(page[at : m.start()])
        at = m.end()
        if m["tag"] is None:
            continue
        tag = m["tag"].lower()
        if m["end"]:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == tag:
                    del stack[i:]
                    break
                if stack[i].tag in _FENCE and tag not in BLOCK:
                    break
            continue
        while len(stack) > 1:  # end tags that may be left out
            for i in range(len(stack) - 1, 0, -1):
                if tag in _CLOSED_BY.get(stack[i].tag, ()):
                    del stack[i:]
                    break
                if stack[i].tag in _FENCE:
                    i = 0
                    break
            else:
                i = 0
            if i == 0:
                break
        node = Node(tag, m["attrs"].strip())
        stack[-1].items.append(node)
        if tag in RAW:
            close = re.compile(rf"</{tag}\b[^>]*>", re.I).search(page, at)
            node.items.append(page[at : close.start() if close else size])
            at = close.end() if close else size
        elif tag not in VOID and not node.attrs.endswith("/"):
            stack.append(node)
    return root


def _walk(root: Node) -> list[Node]:
    """Nodes in page order; each before those below it."""
    out, todo = [], [root]
    while todo:
        node = todo.pop()
        out.append(node)
        todo.extend(x for x in reversed(node.items) if isinstance(x, Node))
    return out


def hash_subtrees(root: Node) -> list[Node]:
    """Set every node's hash, children first; returns the nodes that hold text."""
    nodes = _walk(root)
    full = {}
    for node in reversed(nodes):
        h = hashlib.blake2b(f"{node.tag}\0{node.attrs}".encode(), digest_size=8)
        held = False
        for x in node.items:
            if isinstance(x, Node):
                h.update(x.hash.to_bytes(8, "little", signed=True))
                held |= full[id(x)]
            elif words := x.split():
                h.update(" ".join(words).encode("utf-8", "surrogatepass"))
                held = True
            h.update(b"\1")
        node.hash = int.from_bytes(h.digest(), "little", signed=True)
        full[id(node)] = held
    return [n for n in nodes if full[id(n)] and n.tag not in ("#root", "html", "body", "head") and n.tag not in RAW]


def _boilerplate(value: str) -> bool:
    """Whether a class or id has a name made of MARKS and PARTS alone."""
    for name in value.split():
        parts = [w.lower() for w in _PARTS.findall(name) if not w.isdigit()]
        if any(w in MARKS for w in parts) and all(w in MARKS or w in PARTS for w in parts):
            return True
    return False


def marked(node: Node, inside: bool, wraps: frozenset[int] | set[int] = frozenset()) -> bool:
    """Whether an element is boilerplate by tag, role, class or id. inside: within the article. wraps:
    identities of forms that hold the page's text."""
    if id(node) in wraps:
        return False
    if node.tag in DROP or (node.tag == "header" and not inside):
        return True
    if not node.attrs:
        return False
    named = node.tag not in ("article", "main", "body", "html") and node.tag not in HEADINGS
    for name, a, b, c in _ATTR.findall(node.attrs):
        name, value = name.lower(), a or b or c
        if name == "role" and value.lower() in ROLES:
            return True
        if named and (name == "class" or name == "id" and not inside) and _boilerplate(value):
            return True
        if name == "class" and node.tag == "article" and {"comment", "reply"} & set(value.lower().split()):
            return True
        if name == "aria-hidden" and value.lower() == "true":
            return True
    return bool(re.search(r"(?:^|\s)hidden(?:\s|=|/|$)", _VALUE.sub("=", node.attrs), re.I))


def wrappers(root: Node) -> set[int]:
    """Identities of forms that hold an article or main part, or at least half of the text of a page without one."""
    nodes = _walk(root)
    if not any(n.tag == "form" for n in nodes):
        return set()
    size, holds = {}, {}
    for node in reversed(nodes):
        own = 0 if node.tag in RAW or node.tag in DROP and node.tag != "form" else 1
        size[id(node)] = own * sum(size[id(x)] if isinstance(x, Node) else len(x.strip()) for x in node.items)
        holds[id(node)] = node.tag in ("article", "main") or any(isinstance(x, Node) and holds[id(x)] for x in node.items)
    least = None if holds[id(root)] else size[id(root)]
    return {id(n) for n in nodes if n.tag == "form" and (holds[id(n)] or least and 2 * size[id(n)] >= least)}


def text_of(root: Node, template: frozenset[int] | set[int] = frozenset()) -> str:
    """The main text, one line per block."""
    tops, todo, wraps = [], [root], wrappers(root)
    while todo:
        node = todo.pop()
        if node.tag in ("article", "main") and not marked(node, False):
            tops.append(node)
            continue
        if node is root or not marked(node, False, wraps):
            todo.extend(x for x in reversed(node.items) if isinstance(x, Node))
    for starts, inside in ((tops, True), ([root], False)):
        lines, line = [], []

        def flush(lines=lines, line=line) -> None:
            if words := " ".join(html.unescape("".join(line)).split()):
                lines.append(words)
            line.clear()

        for top in starts:
            todo = [top]
            while todo:
                x = todo.pop()
                if x is None:
                    flush()
                elif isinstance(x, str):
                    line.append(x)
                elif x is top or not (x.hash in template or marked(x, inside, wraps)):
                    if x.tag in BLOCK:
                        flush()
                        todo.append(None)
                    elif x.tag == "br":
                        line.append(" ")
                    todo.extend(reversed(x.items))
                elif x.tag in BLOCK:
                    flush()
            flush()
        if lines:
            return "\n".join(lines)
    return ""


def host(url: Column) -> Column:
    return F.coalesce(F.lower(F.regexp_extract(url.cast("string"), r"^[A-Za-z][\w+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1)), F.lit(""))


def _inside(root: Node) -> set[int]:
    """Identities of the nodes within the article or main part."""
    out: set[int] = set()
    for node in _walk(root):
        if node.tag in ("article", "main") or id(node) in out:
            out.update(id(x) for x in node.items if isinstance(x, Node))
    return out


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        hosts, hashes, pages, inner = [], [], [], []
        for site, page in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            root = parse(page or "")
            nodes = hash_subtrees(root)
            within = _inside(root)
            own = {n.hash: id(n) in within for n in nodes}
            hosts += [site] * (len(own) + 1)
            hashes += [*own, None]
            pages += [root.hash] * (len(own) + 1)
            inner += [*own.values(), None]
        yield pa.RecordBatch.from_arrays([pa.array(hosts, pa.string()), pa.array(hashes, pa.int64()), pa.array(pages, pa.int64()), pa.array(inner, pa.bool_())], ["host", "hash", "page", "inner"])


def templates(pages: DataFrame, least_pages: int = 5, share: float = 0.5) -> DataFrame:
    """(host, hashes): subtree hashes that recur on many different pages of the host. Within an article
    they must be on nearly all pages: passages may be quoted, templates rule."""
    seen = pages.select(host(F.col("url")).alias("host"), F.col("html").cast("string").alias("html"))
    found = materialise(seen.mapInArrow(_counted, "host string, hash long, page long, inner boolean"), "subtrees")
    sizes = found.filter("hash is null").select("host", "page").distinct().groupBy("host").agg(F.count("*").alias("n"))
    found = found.filter("hash is not null")
    least = F.when(F.col("inner"), F.greatest(F.lit(4 * least_pages), F.ceil(F.col("n") * 0.9))).otherwise(F.greatest(F.lit(least_pages), F.ceil(F.least(F.col("n") * share, 4 * F.sqrt("n")))))
    many = found.groupBy("host", "hash").agg(F.count("*").alias("seen"), F.max("inner").alias("inner")).filter(F.col("seen") >= least_pages).join(sizes, "host").filter(F.col("seen") >= least)
    apart = found.select("host", "hash", "page").join(many, ["host", "hash"]).select("host", "hash", "page", "n", "inner").distinct()
    kept = apart.groupBy("host", "hash", "n", "inner").agg(F.count("*").alias("apart")).filter(F.col("apart") >= least)
    return kept.groupBy("host").agg(F.collect_set("hash").alias("hashes"))


def extract(pages: DataFrame, least_pages: int = 5, share: float = 0.5) -> DataFrame:
    """(page_id, url, text) per row of pages."""
    found = materialise(templates(pages, least_pages, share), "templates")
    held = found.agg(F.sum(F.size("hashes"))).first()[0] or 0
    rows = pages.select("page_id", "url", F.col("html").cast("string").alias("html"), host(F.col("url")).alias("host"))
    if 0 < held <= BROADCAST_HASHES:
        rows = rows.join(F.broadcast(found), "host", "left")
    elif held:  # a host's pages are dealt over SALTS tasks
        salted = found.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        rows = rows.withColumn("salt", F.pmod(F.xxhash64("page_id", "html"), F.lit(SALTS)).cast("int")).join(salted, ["host", "salt"], "left")
    else:
        rows = rows.withColumn("hashes", F.lit(None).cast("array<long>"))
    rows = rows.select("page_id", "url", "html", "hashes")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for page, hashes in zip(batch.column(2), batch.column(3), strict=True):
                root = parse(page.as_py() or "")
                drop = hashes.as_py()
                if drop:
                    hash_subtrees(root)
                out.append(text_of(root, set(drop or ())))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.string())], ["page_id", "url", "text"])

    kind = pages.schema
    return rows.mapInArrow(run, f"page_id {kind['page_id'].dataType.simpleString()}, url {kind['url'].dataType.simpleString()}, text string")
