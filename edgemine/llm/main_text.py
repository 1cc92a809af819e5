"""Main text of web pages with a site style tree.

Pages of one host are merged: every branch (by its path of tags and classes) keeps how many
pages have it, how much text it holds, and the distributions of the layouts of its children and
of its contents over those pages.  A branch's importance is the larger of the two entropies,
scaled to 0..1 by the number of its occurrences.  The tree decides twice.  The main branch of a
host (of two pages or more) is the deepest one, once on a page and with blocks of its own, whose text times importance
is at least :data:`MAIN_SHARE` of all text of the host: menus, adverts and notices beside it fall away
whatever their tags and classes.  Within it, branches of low importance (the same thing on page
after page) are removed, as are elements that are no article text by their kind.

Every branch can be removed, paragraphs included; single headings go only with their branch.
An article that a whole host repeats stays: a branch with paragraphs that holds more than half of
its page's text is kept, and if it is itself the same on page after page, with all that lies in it.
A page without its host's main branch, or of a host without one, is read from its article elements.
Statistics are counts, added before the shuffle, of what is distinct within each page.

Defined cases: null html or html without text gives an empty text; tags left open close with
the page; repeated pages and ids are judged one by one; a null url shares one nameless host;
very long pages are parsed whole, a page at a time; extra columns are not carried, whatever their
names; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import html as entities
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgemine.session import dropped as forget
from edgemine.session import written

#: Pages of a host that must share a container before it can count as site style, and the importance below which it does.
LEAST_PAGES, LEAST_IMPORTANCE = 5, 0.2
#: Share of a host's text that its main branch holds at least.
MAIN_SHARE = 0.5
#: Hosts with removed branches up to this many are broadcast; beyond it the join is salted.
BROADCAST_HOSTS, SALTS = 50_000, 16
#: Elements without end tags, elements that are no article text, elements that end a run of text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title svg iframe".split())
OUT = frozenset("head nav header footer aside form menu dialog button select fieldset object".split())
INLINE = frozenset("a abbr b bdi bdo big cite code del dfn em font i ins kbd label mark q s samp small span strike strong sub sup tt u var wbr".split())
BODY = frozenset("p h1 h2 h3 h4 h5 h6 pre blockquote".split())
#: Elements that are never removed as site style by themselves.
STAYING = frozenset("html body article main h1 h2 h3 h4 h5 h6".split())
NOISE = re.compile(
    r"(?:^|[-_\s])(?:ads?|advert\w*|sponsor\w*|promo\w*|banner|sidebar|side-bar|menu|nav\w*|breadcrumb\w*|cookie\w*|consent|notice\w*|gdpr|popup|modal|overlay|newsletter|subscribe|signup|login|search\w*|share|sharing|social\w*|related|recommend\w*|comments?|disqus|reply|replies|respond|header|footer|masthead|toolbar|pagination|pager|widget\w*|skip\w*|toc)(?:$|[-_\s\d])",
    re.I,
)
NOISE_ROLE = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar".split())
_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:"[^"]*"|'[^']*'|[^'">])*)>|<[!?][^>]*>""", re.S)
_NAMED = re.compile(r"""(?:^|\s)(class|id|role|hidden)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)


class _Node:
    __slots__ = ("tag", "path", "noise", "main", "children", "parts", "own", "size", "digest")

    def __init__(self, tag, path, noise, main):
        self.tag, self.path, self.noise, self.main = tag, path, noise, main
        self.children, self.parts, self.own = [], [], tag in BODY
        self.size, self.digest = 0, ""


def _noisy(tag: str, attributes: str) -> tuple[bool, str]:
    if tag in OUT:
        return True, ""
    if not attributes or "=" not in attributes and "hidden" not in attributes.lower():
        return False, ""
    found = {}
    for m in _NAMED.finditer(attributes):
        found.setdefault(m[1].lower(), m[2] or m[3] or m[4] or "")
    named = found.get("class", "")
    if tag in ("body", "html", "main", "article"):
        return False, named
    return bool(NOISE.search(f"{named} {found.get('id', '')}")) or found.get("role", "").lower() in NOISE_ROLE or "hidden" in found, named


def _walk(page: str):
    """(text, tag name or '', closing, attributes) in page order, raw elements left out."""
    at, low = 0, None
    n = len(page)
    while at < n:
        m = _TOKEN.search(page, at)
        if m is None:
            yield page[at:], None, False, ""
            return
        if m.start() > at:
            yield page[at : m.start()], None, False, ""
        at = m.end()
        tag = m[2]
        if tag is None:
            continue
        tag = tag.lower()
        if tag in RAW:
            if not m[1] and not m[3].endswith("/"):
                low = low if low is not None else page.lower()
                end = low.find(f"</{tag}", at)
                if end < 0:
                    if tag in ("script", "style"):
                        return
                    continue
                close = page.find(">", end)
                at = n if close < 0 else close + 1
            continue
        yield "", tag, bool(m[1]), m[3]


def parsed(page: str) -> _Node:
    """The tree of a page; text pieces lie in ``parts`` between child nodes."""
    root = _Node("", "", False, False)
    stack = [root]
    for text, tag, closing, attributes in _walk(page):
        top = stack[-1]
        if tag is None:
            top.parts.append(text)
            continue
        if closing:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == tag:
                    del stack[k:]
                    break
                if tag in INLINE and stack[k].tag not in INLINE:
                    break
            continue
        if tag in VOID:
            if tag not in ("wbr", "img"):
                top.parts.append(" ")
            continue
        if tag not in INLINE:  # blocks end open paragraphs and what is left open in them
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == "p":
                    del stack[k:]
                    break
                if stack[k].tag not in INLINE:
                    break
            if tag in ("li", "dt", "dd", "tr", "td", "th", "option"):
                for k in range(len(stack) - 1, 0, -1):
                    if stack[k].tag == tag:
                        del stack[k:]
                        break
                    if stack[k].tag in ("ul", "ol", "dl", "table", "div", "article", "section") or tag in ("td", "th") and stack[k].tag == "tr":
                        break
            if tag in ("article", "main"):  # an article does not lie in a menu: that was left open
                for k in range(1, len(stack)):
                    if stack[k].noise:
                        del stack[k:]
                        break
        top = stack[-1]
        noise, named = _noisy(tag, attributes)
        path = top.path
        if tag not in INLINE:  # a hash of the path, so that deep pages stay small
            path = hashlib.blake2b(f"{path}/{tag}.{named}".encode("utf-8", "surrogatepass"), digest_size=8).hexdigest()
        node = _Node(tag, path, noise, tag in ("article", "main"))
        if tag in BODY:
            for up in reversed(stack):
                if up.own:
                    break
                up.own = True
        top.children.append(node)
        top.parts.append(node)
        if not attributes.endswith("/"):
            stack.append(node)
    return root


def _measured(root: _Node) -> list[_Node]:
    """Every node outside menus and the like, with the length of its text and a digest of its content."""
    order = [root]
    for node in order:
        order.extend(c for c in node.children if not c.noise)
    for node in reversed(order):
        pieces = []
        for part in node.parts:
            if not isinstance(part, str):
                if part.size:
                    node.size += part.size
                    pieces.append(f"<{part.digest}>")
            elif words := (entities.unescape(part) if "&" in part else part).split():
                node.size += sum(map(len, words))
                pieces.append(" ".join(words).replace("<", "<<"))
        node.digest = hashlib.blake2b("\n".join(pieces).encode("utf-8", "surrogatepass"), digest_size=8).hexdigest()
    return order


def _text(node: _Node, dropped: frozenset, total: int, out: list[str]) -> None:
    """Appends the text of ``node`` without the ``dropped`` paths; ``total`` is the length of the page's text."""
    most = lambda x: x.own and 2 * x.size > total
    todo = [(iter(node.parts), frozenset() if node.path in dropped and most(node) else dropped)]
    tails = [""]
    while todo:
        parts, styles = todo[-1]
        for part in parts:
            if isinstance(part, str):
                out.append(entities.unescape(part) if "&" in part else part)
                continue
            inner = styles
            if not part.noise and part.path in styles and part.tag not in INLINE:
                inner = frozenset() if most(part) else styles if part.tag in STAYING else None
            if part.noise or inner is None:
                out.append(" ")
                continue
            edge = "" if part.tag in INLINE else " "
            out.append(edge)
            todo.append((iter(part.parts), inner))
            tails.append(edge)
            break
        else:
            todo.pop()
            out.append(tails.pop())


def _mains(root: _Node) -> list[_Node]:
    """The outermost article elements (else main elements) outside menus and the like."""
    for tag in ("article", "main"):
        found, todo = [], [root]
        while todo:
            node = todo.pop()
            for child in reversed(node.children):
                if child.noise:
                    continue
                todo.append(child) if child.tag != tag else None
            for child in node.children:
                if child.tag == tag and not child.noise:
                    found.append(child)
        if found:
            return found
    return [root]


def _at(root: _Node, path: str) -> list[_Node]:
    """The outermost nodes of a path outside menus and the like."""
    found, todo = [], [root]
    while todo:
        for child in todo.pop().children:
            if child.noise:
                continue
            if child.path == path and child.tag not in INLINE:
                found.append(child)
            else:
                todo.append(child)
    return found


def main_text(page: str | None, dropped: frozenset = frozenset(), main: str | None = None) -> str:
    """Article text of a page; ``dropped`` are paths of branches that are site style, ``main`` is the path of the host's main branch."""
    if not page:
        return ""
    out: list[str] = []
    root = parsed(page)
    nodes = (main and _at(root, main)) or _mains(root)
    if dropped:
        _measured(root)
    total = sum(node.size for node in nodes)
    for node in nodes:
        _text(node, dropped, total, out)
        out.append(" ")
    return " ".join("".join(out).split())


def containers(page: str | None):
    """(path, layout, content, pages, size, most, depth, blocks) of every branch, once for each distinct layout and content of a path.

    The first row of a path carries 1 page, the path's text length and how often the page has it; further rows 0.
    """
    if not page:
        return
    rows: dict[str, dict] = {}
    size, most, depth, blocks = {}, {}, {"": 0}, {}
    for node in _measured(parsed(page)):
        inside = depth.get(node.path, 0)
        for child in node.children:
            if not child.noise and child.tag not in INLINE:
                depth.setdefault(child.path, inside + 1)
        if not node.path or node.tag in INLINE:
            continue
        layout = hashlib.blake2b(" ".join(c.tag for c in node.children).encode("utf-8", "surrogatepass"), digest_size=8).hexdigest()
        rows.setdefault(node.path, {})[layout, node.digest] = None
        size[node.path] = size.get(node.path, 0) + node.size
        most[node.path] = most.get(node.path, 0) + 1
        blocks[node.path] = blocks.get(node.path, 0) or int(any(c.tag not in INLINE and not c.noise for c in node.children))
    for path, kinds in rows.items():
        first = 1
        for layout, content in kinds:
            yield path, layout, content, first, size[path] * first, most[path] * first, depth[path], blocks[path]
            first = 0


_NAMES = ["host", "path", "layout", "content", "page", "size", "most", "depth", "blocks"]


def site_styles(pages: DataFrame) -> DataFrame:
    """``(host, path, pages, importance, size, most, depth, blocks)`` of the branches of ``pages(host, html)``, which are parsed once."""

    def emit(batches):
        for batch in batches:
            rows = [(h, *c) for h, page in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for c in containers(page)]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.string() if k < 4 else pa.int64()) for k in range(len(_NAMES))], names=_NAMES)

    seen = pages.select("host", "html").mapInArrow(emit, ", ".join(f"{n} {'string' if k < 4 else 'long'}" for k, n in enumerate(_NAMES)))
    sums = [F.sum("page").alias("page"), F.sum("size").alias("size"), F.max("most").alias("most"), F.max("depth").alias("depth"), F.max("blocks").alias("blocks")]
    joint = seen.groupBy("host", "path", "layout", "content").agg(F.count(F.lit(1)).alias("n"), *sums)
    each = joint.select("host", "path", "n", "page", "size", "most", "depth", "blocks", F.posexplode(F.array("layout", "content")).alias("kind", "value"))
    counts = each.groupBy("host", "path", "kind", "value").agg(F.sum("n").alias("n"), *sums)
    m = F.sum("n")
    entropy = F.when(m > 1, (F.log(m) - F.sum(F.col("n") * F.log("n")) / m) / F.log(m)).otherwise(1.0)
    per = counts.groupBy("host", "path", "kind").agg(entropy.alias("entropy"), *sums)
    rest = [F.max(c).alias(c) for c in ("size", "most", "depth", "blocks")]
    return per.groupBy("host", "path").agg(F.max("page").alias("pages"), F.max("entropy").alias("importance"), *rest)


def main_branches(styles: DataFrame) -> DataFrame:
    """``(host, main)``: the path of each host's main branch, where it has one."""
    totals = styles.where("depth = 1").groupBy("host").agg(F.sum("size").alias("total"))
    likely = styles.where("most = 1 and blocks = 1 and pages > 1").join(totals, "host").where(F.col("importance") * F.col("size") >= MAIN_SHARE * F.col("total"))
    return likely.groupBy("host").agg(F.max(F.struct("depth", "path")).alias("m")).select("host", F.col("m.path").alias("main"))


def extracted(pages: DataFrame, url: str = "url") -> DataFrame:
    """``(page_id, url, text)`` for every row of ``pages(page_id, url, html)``."""
    host = F.coalesce(F.lower(F.regexp_extract(F.col(url), r"://([^/?#]*)", 1)), F.lit(""))
    rows = pages.select("page_id", F.col(url).alias("url"), F.col("html").cast("string"), host.alias("host"))
    tree = written(site_styles(rows), "site-tree")
    low = tree.where((F.col("pages") >= LEAST_PAGES) & (F.col("importance") < LEAST_IMPORTANCE)).groupBy("host").agg(F.collect_set("path").alias("dropped"))
    styles = written(low.join(main_branches(tree), "host", "full_outer"), "site-styles")
    forget(tree)
    keys = ["host"]
    if styles.count() <= BROADCAST_HOSTS:
        styles = F.broadcast(styles)
    else:
        rows = rows.withColumn("salt", F.pmod(F.xxhash64("page_id", "html"), F.lit(SALTS)))
        styles = styles.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
        keys.append("salt")
    met = rows.join(styles, keys, "left").select("page_id", "url", "html", "dropped", "main")

    def cut(batches):
        for batch in batches:
            texts = [main_text(page, frozenset(dropped or ()), main) for page, dropped, main in zip(*(batch.column(k).to_pylist() for k in (2, 3, 4)), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string())], names=["page_id", "url", "text"])

    types = dict(pages.dtypes)
    return met.mapInArrow(cut, f"page_id {types['page_id']}, url string, text string")
