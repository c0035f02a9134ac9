"""Main text of web pages by composite text density.

The page is read into a tree; elements that are never article text (menus, scripts, notices ...) are
taken out. What only a class, id or role marks as such is taken out unless it holds the largest part of the body's
unlinked text; only names of which every word is known count. For each node its characters and tags, and those inside links, give a link-adjusted
number of characters per tag; a node's density sum adds up the densities of its children. The node with the
largest sum is the core, and the least density on the path from body to the core is the threshold.

An article element around the core is returned whole, with other articles that reach the threshold; else a main element. Without either, the outermost
node below body on the path to the core is returned, and blocks below the threshold are left out: beside the core those under it, but for headings; in the core only
those groups under it whose characters are mostly in links.
"""

from __future__ import annotations

import html
import math
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import extended, tidy

#: Fixed values of HTML: elements without content, with raw text, and those that begin a block.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes noscript template".split())
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup "
    "hr html legend li main menu nav ol option optgroup p pre section select summary table tbody td tfoot th thead tr ul".split()
)
#: Elements that are no article text wherever they are.
DROPPED = frozenset(
    "nav header footer aside form script style noscript template head title textarea button select option input iframe object embed svg canvas dialog menu audio video map "
    "xmp noembed noframes label fieldset".split()
)
#: Words that, as a whole name in a class, id or role, mark menus, notices, adverts, comments and the like.
NOISE = frozenset(
    "ad ads adv advert adverts advertisement advertisements advertising sponsor sponsors sponsored sponsorship promo promos promotion promoted banner banners cookie cookies consent gdpr "
    "notice notices popup popups modal newsletter subscribe subscription sidebar sidebars widget widgets nav navbar navigation menu menus breadcrumb breadcrumbs header masthead footer foot copyright "
    "comment comments commentlist comments-list respond disqus reply replies share sharing social toolbar pagination pager login signup signin skip alert alerts complementary contentinfo".split()
)
#: Words that also name subjects: they mark such parts outside of article and main elements only.
SUBJECTS = frozenset("legal disclaimer related recommend recommended recommendation recommendations tags search header foot alert alerts promotion respond reply replies subscription".split())
#: Words that say no more than that there is a part.
PARTS = frozenset(
    "area bar block body bottom box button buttons card cell container content count form frame group icon icons inner item items left link links list message module outer overlay panel part "
    "placeholder posts right row section side site slot stories top unit wrap wrapper the main page primary secondary global thread".split()
)
_NAME = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])|\d+(?:x\d+)?|[^\W\d_a-zA-Z]+")
_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)", re.S)
#: From the end of a tag's name: blanks, or one attribute. An unquoted value runs to a blank or the tag's end, whatever is in it.
_BLANK = re.compile(r"[\s/]+")
_ATTR = re.compile(r"([^\s/>][^\s/>=]*)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"'][^\s>]*)|([\"'])|(?=>)))?")
_SPACE = re.compile(r"\s+")
#: What an opening tag closes, up to the nearest of the second set.
_CLOSES = {
    "li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}),
    "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select"}), "tbody": ({"tbody", "thead", "tr", "td", "th"}, {"table"}), "thead": ({"tbody", "tr", "td", "th"}, {"table"}),
    "tfoot": ({"tbody", "thead", "tr", "td", "th"}, {"table"}),
}
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6 hgroup".split())
#: Blocks that group others, which links can fill.
GROUPS = frozenset("div section ul ol dl table center".split())
_ENDS_P = BLOCK - {"body", "html", "caption", "legend", "optgroup", "option", "td", "th", "tr", "tbody", "thead", "tfoot"}


class Node:
    __slots__ = ("tag", "parent", "kids", "noise", "suspect", "within", "chars", "tags", "link_chars", "link_tags", "density", "total")

    def __init__(self, tag: str, parent: Node | None, noise: bool = False, suspect: bool = False) -> None:
        self.tag, self.parent, self.noise, self.suspect = tag, parent, noise, suspect
        self.kids: list[Node | str] = []
        self.within = tag in ("article", "main") or parent is not None and parent.within
        self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.density = self.total = 0.0


def _attributes(page: str, at: int) -> tuple[int, list[tuple[str, str]], bool]:
    """Where the tag ends whose name ended at ``at``, its attributes, and whether it closes itself.

    The value of a quote that is never closed ends at the next tag end.
    """
    found, n, closed = [], len(page), False
    while at < n:
        c = page[at]
        if c == ">":
            return at + 1, found, closed
        m = _BLANK.match(page, at)
        if m:
            closed, at = m.group()[-1] == "/", m.end()
            continue
        closed = False
        m = _ATTR.match(page, at)
        if m[5]:
            end = page.find(">", m.end())
            end = n if end < 0 else end
            found.append((m[1].lower(), page[m.end() : end]))
            at = end
        else:
            found.append((m[1].lower(), m[2] or m[3] or m[4] or ""))
            at = m.end()
    return n, found, closed


def _named(value: str) -> tuple[bool, bool]:
    """Whether a class, id or role names a noise part, and whether it does outside of articles.

    Each name is split at hyphens, underscores and capitals; all its words must be of the lists, so a name that goes on to
    say something else (share-price, no-sidebar, related-work) marks nothing.
    """
    noise = outside = False
    for name in value.split():
        words = [w.lower() for w in _NAME.findall(name)]
        words = [w for w in words if w not in PARTS and not w[0].isdigit()]
        if words and all(w in NOISE or w in SUBJECTS for w in words):
            outside = True
            noise = noise or any(w in NOISE and w not in SUBJECTS for w in words)
    return noise, outside


def _is_noise(tag: str, attributes: list[tuple[str, str]], in_article: bool) -> tuple[bool, bool]:
    """Whether an element is no article text, and whether words of its class, id or role make that likely."""
    if tag in DROPPED:
        return True, False
    if not attributes or tag in ("html", "body", "article", "main"):
        suspect = tag == "article" and any(a in ("class", "id", "role") and _named(v)[0] for a, v in attributes)
        return False, suspect
    suspect = False
    for name, value in attributes:
        if name == "hidden" or name == "aria-hidden" and value.lower() == "true" or name == "style" and re.search(r"display\s*:\s*none", value, re.I):
            return True, False
        if name in ("class", "id", "role"):
            noise, outside = _named(value)
            suspect = suspect or noise or outside and not in_article
    return False, suspect


def tree(page: str) -> Node:
    """The page as nodes and texts; any input gives a tree."""
    root = now = Node("#root", None)
    at, n, raw_end = 0, len(page), {}
    while at < n:
        m = _TAG.search(page, at)
        if m is None:
            now.kids.append(page[at:])
            break
        if m.start() > at:
            now.kids.append(page[at : m.start()])
        at = m.end() if m.end() > m.start() else m.start() + 1
        tag = m[2]
        if tag is None:
            if m.group().startswith("<![CDATA["):
                now.kids.append(m.group()[9:].removesuffix("]]>"))
            continue
        tag = tag.lower()
        at, attributes, closed = _attributes(page, at)
        if m[1]:
            up = now
            while up is not root and up.tag != tag:
                up = up.parent
            if up is not root and not (tag not in BLOCK and any(x.tag in ("article", "main", "body") for x in _between(now, up))):
                now = up.parent
            continue
        if tag in ("html", "body") and now is not root and any(x.tag == tag for x in _between(now, root)):
            continue
        if tag in _ENDS_P:
            now = _close(now, {"p"}, BLOCK - {"p"})
        if tag in _CLOSES:
            now = _close(now, *_CLOSES[tag])
        node = Node(tag, now, *_is_noise(tag, attributes, now.within))
        now.kids.append(node)
        if tag in VOID:
            continue
        if tag in RAW:
            pattern = raw_end.get(tag) or raw_end.setdefault(tag, re.compile(rf"</{tag}\s*>", re.I))
            end = pattern.search(page, at)
            node.kids.append(page[at : end.start() if end else n])
            at = end.end() if end else n
            continue
        if not closed or tag in BLOCK:
            now = node
    _settle(root)
    return root


def _settle(root: Node) -> None:
    """Makes noise of all suspects but those around the part of the page with most unlinked text.

    A part is a suspect without the suspects in it, or what is in no suspect.
    """
    size: dict[Node | None, int] = {None: 0}
    todo: list[tuple[Node, Node | None, bool]] = [(root, None, False)]
    while todo:
        x, part, linked = todo.pop()
        for k in x.kids:
            if type(k) is str:
                if not linked:
                    size[part] = size.get(part, 0) + len(_SPACE.sub("", k))
            elif not k.noise:
                todo.append((k, k if k.suspect else part, linked or k.tag == "a"))
                k.noise = k.suspect
    x = max(size, key=size.get)
    while x is not None:
        x.noise = x.noise and not x.suspect
        x = x.parent


def _between(low: Node, high: Node) -> list[Node]:
    out = []
    while low is not high:
        out.append(low)
        low = low.parent
    return out


def _close(now: Node, tags: set[str], stop: set[str] | frozenset[str]) -> Node:
    up = now
    found = None
    while up.parent is not None and up.tag not in stop:
        if up.tag in tags:
            found = up
        up = up.parent
    return found.parent if found else now


def _ordered(root: Node) -> list[Node]:
    """All nodes that are no noise, parents first."""
    out, todo = [], [root]
    while todo:
        x = todo.pop()
        out.append(x)
        todo.extend(k for k in reversed(x.kids) if type(k) is Node and not k.noise)
    return out


def densities(root: Node) -> list[Node]:
    """Sets characters, tags, composite density and density sum of every node."""
    nodes = _ordered(root)
    for x in reversed(nodes):
        x.chars = x.tags = x.link_chars = x.link_tags = 0
        for k in x.kids:
            if type(k) is str:
                x.chars += len(_SPACE.sub("", k))
            elif not k.noise:
                x.chars += k.chars
                x.tags += k.tags + 1
                x.link_chars += k.chars if k.tag == "a" else k.link_chars
                x.link_tags += k.tags + 1 if k.tag == "a" else k.link_tags
    body = next((x for x in nodes if x.tag == "body"), root)
    share = body.link_chars / body.chars if body.chars else 0.0
    for x in nodes:
        if not x.chars:
            continue
        tags, link_chars, link_tags = max(1, x.tags), max(1, x.link_chars), max(1, x.link_tags)
        plain = max(1, x.chars - x.link_chars)
        base = math.log(x.chars / plain * x.link_chars + share * x.chars + math.e)
        ratio = x.chars / link_chars * tags / link_tags
        x.density = x.chars / tags * max(0.0, math.log(max(ratio, 1e-9)) / base)
    for x in nodes:
        x.total = sum(k.density for k in x.kids if type(k) is Node and not k.noise)
    return nodes


def main_nodes(root: Node) -> list[Node]:
    """The nodes that hold the main text, in page order."""
    nodes = densities(root)
    body = next((x for x in nodes if x.tag == "body"), root)
    articles = [x for x in nodes if x.tag in ("article", "main") and x.chars]
    core = max(nodes, key=lambda x: x.total)
    if articles and not any(x.tag in ("article", "main") for x in [*_between(core, root), root]):
        core = max(articles, key=lambda x: x.total)
    path = [x for x in _between(core, root) if x is not body][::-1]
    least = min(x.density for x in [body, *path])
    around = next((x for x in path if x.tag == "article"), None)
    if around is not None:
        # An article is returned whole, with those beside it that the threshold and their links allow.
        outer = [x for x in articles if x.tag == "article" and not any(y.tag == "article" for y in _between(x.parent, root))]
        return [x for x in outer if x is around or x.density >= least and 2 * x.link_chars <= x.chars]
    around = [x for x in path if x.tag == "main"]
    if around:
        return [around[-1]]
    found = next((x for x in path if x.tag not in ("html", "#root")), core)
    _leave_out(found, core, nodes, least)
    return [found]


def _leave_out(found: Node, core: Node, nodes: list[Node], least: float) -> None:
    """Marks as noise the blocks below ``found`` that the threshold ``least`` rules out."""
    opened = set()
    for x in [core, *(x for x in nodes if x.tag == "h1" and x.chars)]:
        while x is not None and x not in opened:
            opened.add(x)
            x = x.parent
    todo = [(found, found is core)]
    while todo:
        x, inside = todo.pop()
        for k in x.kids:
            if type(k) is str or k.noise:
                continue
            if inside:
                k.noise = k.tag in GROUPS and k.density < least and 2 * k.link_chars > k.chars and k not in opened
                if not k.noise:
                    todo.append((k, True))
            elif k in opened:
                todo.append((k, k is core))
            else:
                k.noise = k.tag in BLOCK and k.tag not in HEADINGS and k.density < least


def blocks(node: Node) -> Iterator[str]:
    """Texts of the blocks below a node, noise left out, white space made single."""
    held: list[str] = []

    def flush() -> Iterator[str]:
        if held:
            text = _SPACE.sub(" ", html.unescape("".join(held))).strip()
            held.clear()
            if text:
                yield text

    todo: list[tuple[Node | str, bool]] = [(node, False)]
    while todo:
        x, closing = todo.pop()
        if type(x) is str:
            held.append(x)
        elif closing:
            yield from flush()
        elif x.tag == "br":
            held.append("\n")
        elif not x.noise or x is node:
            if x.tag in BLOCK or x is node:
                yield from flush()
                todo.append((x, True))
            todo.extend((k, False) for k in reversed(x.kids))
    yield from flush()


def extract(page: str | None) -> str:
    """Main text of a page; empty where there is none."""
    if not page:
        return ""
    return "\n".join(b for node in main_nodes(tree(page)) for b in blocks(node))


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        found = [extract(p) for p in b.column(b.num_columns - 1).to_pylist()]
        extra = [pa.array(found, pa.string()), pa.array([len(x) for x in found], pa.int64())]
        yield pa.RecordBatch.from_arrays([*b.columns[:-1], *extra], names=[*b.schema.names[:-1], "text", "n_chars"])


def extract_pages(pages: DataFrame, html_column: str = "html", keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """Columns ``keep``, text, n_chars of every row, in one pass without a shuffle.

    Null and empty pages have the empty text; a page without markup is its own text. Rows are independent: repeated rows
    give repeated results, an empty table none. Only the columns ``keep`` and the page are read, so other names cannot clash.
    """
    rows = pages.select(*keep, F.col(html_column).cast("string").alias("__sf_html"))
    return rows.mapInArrow(tidy(_extract), extended(rows, 1, "text string, n_chars long"))


def op6_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_pages(spark.read.parquet(f"{sf_dir}/pages.parquet"))
