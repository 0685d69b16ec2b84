"""Main text of web pages by composite text density.

Each page becomes a tree of elements (one pass over its tags; scripts, styles and comments never become nodes). Every node gets

    density = C / T * log(C / LC * T / LT, base ln(C / nLC * LC + LC_page / C_page * C + e))

from its characters C, tags T, characters and tags in links LC, LT and characters out of links nLC (zero counts as one). What a page marks as
something else than its article by element or by the words of class, id and role (menus, page headers and footers, side bars, notices,
adverts, forms, reader comments) counts as links, so marks lower a density, and densities decide. The node with the largest sum of its
children's densities is found; the least density on its path to the body is the threshold. The content is the smallest subtree that
holds the best-sum subtree of every part that reaches the threshold, without the parts in it that don't: those that are marked, and
containers (not paragraphs, nor what an article element holds) of links or between other containers. If marks leave no density, words of
class, id and role are passed over.

Cases: null and empty html give an empty text; pages without markup are one block; unclosed and misnested tags follow the rules of HTML for
implied ends; a tag, comment or script that never ends takes the rest of the page; nothing limits the size or the depth of a page, and
the work is linear in both; repeated pages are extracted each; other columns are ignored.
"""

from __future__ import annotations

import html as entities
import math
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from focalrules.llm.common import batches_of

# The element classes of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol optgroup option p pre search section summary table caption tbody td tfoot th thead tr ul".split())
RAW = frozenset("script style textarea title noscript iframe noframes xmp template".split())
ENDS_P = BLOCK - frozenset("body html td th tr tbody thead tfoot caption option optgroup".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
NOT_ARTICLE = frozenset("nav footer aside form script style noscript iframe template button select input textarea label dialog head svg canvas object audio video menu search title".split())
ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog alert form menu menubar toolbar".split())
#: Words in class or id that name something else than the article.
OTHER = frozenset("ad ads advert adverts advertisement advertising adsense banner sponsor sponsored promo promotion nav navbar navigation menu menus topmenu submenu breadcrumb breadcrumbs footer foot sidebar aside rail cookie cookies consent gdpr notice notices notification popup modal overlay newsletter subscribe subscription signup login share sharing social comment comments commentlist disqus respond replies reply related recommended recommendations widget widgets toolbar pagination pager search form masthead topbar skip".split())
#: Words that name the article, which overrule those.
ARTICLE = frozenset("article articlebody content main mainbody maincontent post postbody entry story storybody body text".split())
CONTAINERS = frozenset("div section table ul ol dl center details figure".split())
#: An open element of the first kind ends at the start of one of the second, unless one of the third is between.
IMPLIED = {
    "li": (frozenset(["li"]), frozenset("ul ol menu".split())),
    "dt": (frozenset("dt dd".split()), frozenset(["dl"])),
    "dd": (frozenset("dt dd".split()), frozenset(["dl"])),
    "tr": (frozenset("tr td th".split()), frozenset(["table"])),
    "td": (frozenset("td th".split()), frozenset("tr table".split())),
    "th": (frozenset("td th".split()), frozenset("tr table".split())),
    "option": (frozenset(["option"]), frozenset(["select"])),
}
_NAME = re.compile(r"[a-zA-Z][^\s/>]*")
_STOP = re.compile("[>\"']")
_ATTRIBUTE = re.compile(r"""(?:^|\s)(class|id|role|hidden|aria-hidden)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?""", re.I)
_WORDS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")
_SPACE = re.compile(r"[ \t\n\r\f\v ]+")


class Node:
    __slots__ = ("name", "parent", "parts", "depth", "block", "mark", "article", "linked", "chars", "tags", "link_chars", "link_tags", "density", "total")

    def __init__(self, name: str, parent: Node | None, mark: str = "", article: bool = False):
        self.name, self.parent, self.mark, self.parts = name, parent, mark, []
        self.depth = 0 if parent is None else parent.depth + 1
        self.block: Node = self if parent is None or name in BLOCK else parent.block  # the nearest block, this one included
        self.article = article  # is or is inside an article or main element
        self.linked = False
        self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.density = self.total = 0.0


def _mark(name: str, attributes: str, inside_article: bool) -> str:
    """What marks an element as other than the article: 'element', 'words' (of its attributes) or nothing."""
    if name in NOT_ARTICLE or name == "header" and not inside_article:
        return "element"
    if not attributes or name in ("body", "html", "article", "main"):
        return ""
    words: set[str] = set()
    for key, *values in _ATTRIBUTE.findall(attributes):
        value, key = "".join(values), key.lower()
        if key == "hidden" or key == "aria-hidden" and value.lower() == "true":
            return "element"
        if key == "role" and value.lower() in ROLES:
            return "words"
        if key in ("class", "id"):
            words.update(x.lower() for x in _WORDS.findall(value))
    return "words" if words & OTHER and not words & ARTICLE else ""


class _Scanner:
    """Tags and texts of a page in order, in one pass: a tag's end is looked for outside its quoted values."""

    def __init__(self, page: str):
        self.page, self.at = page, 0
        self.ends = {x: page.rfind(x) for x in ">\"'"}

    def _end_of_tag(self, at: int) -> int:
        """Where the tag's > is, or -1."""
        while at <= self.ends[">"]:
            stop = _STOP.search(self.page, at)
            if stop[0] == ">":
                return stop.start()
            quoted = self.page[max(0, stop.start() - 64) : stop.start()].rstrip()[-1:] == "="
            at = stop.end()
            if quoted and at <= self.ends[stop[0]]:
                at = self.page.find(stop[0], at) + 1
        return -1

    def __iter__(self):
        """(text, None, None) or (None, name, attributes); names of end tags begin with /."""
        page, size = self.page, len(self.page)
        while self.at < size:
            here = page.find("<", self.at)
            while 0 <= here < size - 1 and not (page[here + 1] in "!?/" or page[here + 1].isascii() and page[here + 1].isalpha()):
                here = page.find("<", here + 1)
            if here < 0 or here == size - 1:
                yield page[self.at :], None, None
                return
            if here > self.at:
                yield page[self.at : here], None, None
            after = here + 1
            if page.startswith("!--", after):
                end = page.find("-->", after + 3)
                self.at = size if end < 0 else end + 3
                continue
            closing = page[after] == "/"
            name = _NAME.match(page, after + closing)
            if name is None:
                end = page.find(">", after)
                self.at = size if end < 0 else end + 1
                continue
            end = self._end_of_tag(name.end())
            self.at = size if end < 0 else end + 1
            if end >= 0:
                yield None, "/" * closing + name[0].lower(), page[name.end() : end]

    def skip(self, name: str) -> None:
        """On to the end tag of that name."""
        end = re.compile(f"</{name}", re.I).search(self.page, self.at)
        self.at = len(self.page) if end is None else end.start()


def parse(page: str) -> Node:
    """The tree of a page: parts of a node are nodes and strings (references decoded)."""
    root = here = Node("html", None)
    opened: dict[str, list[Node]] = {}

    def close(node: Node) -> None:
        nonlocal here
        while here is not node:
            opened[here.name].pop()
            here = here.parent
        opened[node.name].pop()
        here = node.parent

    deepest = lambda names: max((opened[x][-1].depth for x in names if opened.get(x)), default=0)
    scanner = _Scanner(page)
    for text, name, attributes in scanner:
        if text is not None:
            here.parts.append(entities.unescape(text))
            continue
        if name[0] == "/":
            name = name[1:]
            node = opened[name][-1] if opened.get(name) else None
            if node is not None and (name != "p" and name in BLOCK or node.depth >= here.block.depth):  # an inline end doesn't close blocks
                close(node)
            continue
        if name == "html" or name == "body" and here is not root:
            continue
        if name in ENDS_P and here.block.name == "p":
            close(here.block)
        if name in IMPLIED:
            ends, stops = IMPLIED[name]
            last, stop = None, deepest(stops)
            for x in ends:
                nodes = opened.get(x, [])
                for node in reversed(nodes):
                    if node.depth <= stop:
                        break
                    if last is None or node.depth < last.depth:
                        last = node
            if last is not None:
                close(last)
        node = Node(name, here, _mark(name, attributes, here.article), here.article or name in ("article", "main"))
        here.parts.append(node)
        if name in VOID or attributes.endswith("/") and name in ("svg", "path", "use"):
            continue
        if name in RAW:
            scanner.skip(name)
        opened.setdefault(name, []).append(node)
        here = node
    return root


def _measure(root: Node, marks: tuple[str, ...]) -> list[Node]:
    """Counts and densities of all nodes, children first. Nodes with one of the marks count as links."""
    order, todo = [], [root]
    while todo:
        node = todo.pop()
        order.append(node)
        node.linked = node.name == "a" or node.mark in marks or node.parent is not None and node.parent.linked
        node.chars = node.tags = node.link_chars = node.link_tags = 0
        node.total = 0.0
        for part in node.parts:
            if isinstance(part, str):
                n = len("".join(part.split()))
                node.chars += n
                node.link_chars += n * node.linked
            else:
                todo.append(part)
    order.reverse()
    for node in order:
        if node.parent is not None:
            up = node.parent
            up.chars += node.chars
            up.link_chars += node.link_chars
            up.tags += node.tags + 1
            up.link_tags += node.link_tags + node.linked
    share = root.link_chars / max(root.chars, 1)
    for node in order:
        c, t, lc, lt = node.chars, max(node.tags, 1), max(node.link_chars, 1), max(node.link_tags, 1)
        node.density = 0.0
        if c * t > lc * lt:
            base = math.log(c / max(c - node.link_chars, 1) * lc + share * c + math.e)
            node.density = c / t * math.log(c / lc * t / lt) / max(math.log(base), 0.1)
        if node.parent is not None:
            node.parent.total += node.density
    return order


def content(root: Node) -> tuple[Node, float, set[int]]:
    """The subtree that holds the content, the threshold, and the ids of the nodes that hold a part that reaches it."""
    order = _measure(root, ("element", "words"))
    best = max(reversed(order), key=lambda x: x.total)
    if best.total <= 0:
        order = _measure(root, ("element",))
        best = max(reversed(order), key=lambda x: x.total)
    if best.total <= 0:
        return root, 1e-9, {id(x) for x in order if x.density > 0}
    path, node = {id(best)}, best
    threshold = best.density
    while node.parent is not None:
        threshold = min(threshold, node.density)
        node = node.parent
        path.add(id(node))
    threshold = max(threshold, 1e-9)
    strongest: dict[int, Node] = {}  # a node's best-sum descendant or itself
    for node in order:
        mine = strongest.get(id(node))
        if mine is None or node.total >= mine.total:
            mine = strongest[id(node)] = node
        if node.parent is not None and (id(node.parent) not in strongest or strongest[id(node.parent)].total < mine.total):
            strongest[id(node.parent)] = mine
    kept, todo = {id(best)}, [root]
    while todo:
        node = todo.pop()
        for part in node.parts:
            if not isinstance(part, str) and part is not best:
                if part.density < threshold or id(part) in path:
                    todo.append(part)
                else:
                    kept.add(id(strongest[id(part)]))
    holding: dict[int, int] = {}  # number of kept nodes in each subtree
    common = root
    for node in order:  # children first, so the first to hold all is the smallest
        n = holding[id(node)] = holding.get(id(node), 0) + (id(node) in kept)
        if n == len(kept):
            common = node
            break
        if node.parent is not None and n:
            holding[id(node.parent)] = holding.get(id(node.parent), 0) + n
    holds = {x for x, n in holding.items() if n}
    node = common
    while node is not None:
        holds.add(id(node))
        node = node.parent
    return _with_heading(common.block), threshold, holds


def _with_heading(node: Node) -> Node:
    """An article's heading often stands beside the dense part: take the parent that adds headings and short blocks only."""
    while node.parent is not None and node.parent.name not in ("body", "html"):
        up = node.parent
        if up.name in ("article", "main") or up.total == node.density or all(isinstance(x, str) or x is node or x.density == 0 or x.name in HEADINGS or x.name in ("hgroup", "header", "p") for x in up.parts):
            node = up
        else:
            break
    return node


def _is_left_out(node: Node, threshold: float, holds: set[int], among_parts: bool) -> bool:
    """Whether a part of the content doesn't belong to it: its density is under the threshold, and it is marked or a strip of links or between parts."""
    if node.density >= threshold or id(node) in holds:
        return False
    if node.mark and node.linked:
        return True
    if node.article or node.name not in CONTAINERS:
        return False
    return among_parts or node.link_tags >= 3 and node.link_chars >= 0.8 * node.chars


def blocks(node: Node, threshold: float = 0.0, holds: frozenset | set = frozenset()) -> list[str]:
    """The text of each block below a node in page order, white space collapsed; blocks without text and parts that are left out are absent."""
    out: list[str] = []
    line: list[str] = []

    def end():
        text = _SPACE.sub(" ", "".join(line)).strip(" ")
        if text:
            out.append(text)
        line.clear()

    has_parts = lambda x: any(not isinstance(y, str) and id(y) in holds and y.name in CONTAINERS and any(not isinstance(z, str) and z.name in BLOCK for z in y.parts) for y in x.parts)
    todo: list = [(None, iter((node,)), False)]
    while todo:
        owner, parts, among_parts = todo[-1]
        part = next(parts, None)
        if part is None:
            todo.pop()
            if owner is not None and owner.name in BLOCK:
                end()
        elif isinstance(part, str):
            line.append(part)
        elif part.name == "br":
            line.append(" ")
        elif not _is_left_out(part, threshold, holds, among_parts):
            if part.name in BLOCK:
                end()
            todo.append((part, iter(part.parts), has_parts(part)))
    end()
    return out


def main_text(page: str | None) -> str:
    """The article's blocks, joined by line breaks."""
    if not page:
        return ""
    return "\n".join(blocks(*content(parse(page))))


def extract_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """id_col, url_col, text, n_chars (code points) for every row."""

    def run(batches):
        for batch in batches:
            for part in batches_of(batch, 128):
                texts = [main_text(x) for x in part.column(2).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64())], names=["id", "url", "text", "n_chars"])

    rows = pages.select(F.col(id_col).alias("id"), F.col(url_col).alias("url"), F.col(html_col).alias("html"))
    kind = rows.schema["id"].dataType.simpleString()
    return rows.mapInArrow(run, f"id {kind}, url string, text string, n_chars long").withColumnsRenamed({"id": id_col, "url": url_col})
