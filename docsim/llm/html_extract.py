"""Main text of web pages by tree scoring.

A page is read into a tree of elements. Each block of running text earns points, one and one more for each comma and for
each hundred characters up to three, and passes them to its parent in full, to its grandparent by half, and to
elements further up by a third of that and so on. Containers start from points for what they are and
what their names say. A candidate's points are cut by its link density, the share of its text that stands in
links. The best container is kept together with those elements beside it, and beside what holds it, that score well too or
read like prose.

Elements that are or are named as menus, headers, footers, sidebars, notices, adverts, forms or reader comments go
before points are counted, but not where they wrap the page: what holds most of the prose stays, whatever its name. All
steps take time in proportion to the page.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, text_slices, tidy

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements whose content is never text of the page.
DROPPED = frozenset("script style noscript template svg math canvas object iframe head title select option textarea button datalist audio video map".split())
RAW = frozenset("script style textarea title noscript iframe xmp".split())
#: What may stand in a head; anything else ends it.
METADATA = frozenset("title meta link script style base noscript template".split())
BOILERPLATE = frozenset("nav header footer aside form menu dialog fieldset".split())
BLOCKS = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
#: A block that opens ends an open paragraph; the others end their like.
ENDS_P = BLOCKS - {"body", "html", "tr", "td", "th", "tbody", "thead", "tfoot", "caption", "legend", "summary"}
HOLDS_P = ("table", "td", "th", "button", "object")  # a paragraph outside of these stays open
CLOSES = {"li": (("li",), ("ul", "ol", "menu", "dir")), "dt": (("dt", "dd"), ("dl",)), "dd": (("dt", "dd"), ("dl",)), "tr": (("tr", "td", "th"), ("table",)), "td": (("td", "th"), ("table", "tr")), "th": (("td", "th"), ("table", "tr")), "option": (("option",), ("select",))}
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
START = {"article": 10.0, "main": 8.0, "section": 3.0, "div": 2.0, "td": 1.0, "blockquote": 1.0, "pre": 1.0, "ul": -2.0, "ol": -2.0, "dl": -2.0, "li": -1.0, "body": 0.0}
#: Words in names of classes and ids, by what is not wanted of a page.
NAMED = {
    "menu": "nav navbar navigation menu breadcrumb breadcrumbs pager pagination toolbar skip",
    "header": "header masthead banner topbar",
    "footer": "footer copyright imprint",
    "sidebar": "sidebar aside related recommended widget widgets",
    "notice": "notice notices notification cookie cookies consent gdpr disclaimer popup modal newsletter subscribe",
    "advert": "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion",
    "share": "share sharing social",
    "form": "login signup search form",
    "comments": "comment comments commentlist reply replies respond discussion disqus",
}
KIND_OF = {word: kind for kind, words in NAMED.items() for word in words.split()}
WANTED = frozenset("article content main post entry story text body blog page".split())
#: A name that begins or ends so tells how a page is set up, not what the element is.
STATE_FIRST = frozenset("has have no not with without is hide show enable enabled disable disabled js".split())
STATE_LAST = frozenset("open closed enabled disabled on off active visible hidden".split())
COMMAS = re.compile(r"[,،、，﹐﹑]")
MARK = re.compile(r"<!--(?:-?>|.*?(?:--!?>|\Z))|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*+(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>=]++|=\s*+(?:\"[^\"]*+\"|'[^']*+')?)*+)>", re.S)
ATTRIBUTE = re.compile(r"([^\s=/>]++)(?:\s*+=\s*+(?:\"([^\"]*+)\"|'([^']*+)'|([^\s>]++)))?")
UNSEEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden", re.I)
PARTS = re.compile(r"[A-Z]+(?![a-z])|[A-Z]?[a-z]+")
SPACES = re.compile(r"\s+")
SENTENCE = re.compile(r"[.!?。！？](?:\s|$)")
FORMATTING = frozenset("a b i em strong u s small big font span code tt".split())
PROSE = 60  # characters of a run that count as prose


class Node:
    """An element: children are nodes and strings."""

    __slots__ = ("tag", "parent", "block", "place", "children", "kind", "wanted", "hidden", "names", "score", "text_n", "link_n", "prose", "runs", "own", "is_block")

    def __init__(self, tag: str, parent: Node | None, place: int = 0):
        self.tag, self.parent, self.place, self.children = tag, parent, place, []
        self.is_block = tag in BLOCKS
        self.block = None if parent is None else parent if parent.is_block else parent.block
        self.kind, self.wanted, self.hidden, self.names, self.own, self.score = "", False, False, "", "", None
        self.text_n = self.link_n = self.prose = self.runs = 0


class Tree:
    """The open elements while a page is read; finding one by its tag takes no walk."""

    def __init__(self):
        self.root = Node("html", None)
        self.open: list[Node] = [self.root]
        self.at: dict[str, list[int]] = {"html": [0]}
        self.n = 0

    def last(self, tags: tuple[str, ...]) -> int:
        """The place among open elements of the last with one of these tags, or -1."""
        return max((self.at[t][-1] for t in tags if self.at.get(t)), default=-1)

    def close(self, place: int) -> None:
        """Close everything from ``place`` on, but never the root."""
        while len(self.open) > max(place, 1):
            self.at[self.open.pop().tag].pop()

    def add(self, tag: str, stays: bool) -> Node:
        self.n += 1
        node = Node(tag, self.open[-1], self.n)
        self.open[-1].children.append(node)
        if stays:
            self.at.setdefault(tag, []).append(len(self.open))
            self.open.append(node)
        return node

    def end_head(self) -> None:
        if (head := self.last(("head",))) > 0:
            self.close(head)

    def text(self, text: str, raw: bool = False) -> None:
        if text:
            if self.open[-1].tag == "head" and text.strip():
                self.end_head()
            self.open[-1].children.append(text if raw or "&" not in text else html.unescape(text))


def parse(page: str) -> Node:
    """A tree of any text: unknown, unclosed and stray tags are put up with."""
    tree, at, end, last = Tree(), 0, len(page), page.rfind(">")
    while at < end:
        m = MARK.search(page, at) if at <= last or page.find("<!", at) >= 0 or page.find("<?", at) >= 0 else None
        if m is None:
            tree.text(page[at:])
            break
        if m.start() > at:
            tree.text(page[at : m.start()])
        at = m.end()
        tag = (m[2] or "").lower()
        if not tag:
            if m[0].startswith("<![CDATA["):
                tree.text(m[0][9:].removesuffix("]]>"), raw=True)
        elif m[1]:
            _end(tree, tag)
        else:
            at = _begin(tree, tag, m[3] or "", page, at)
    return tree.root


def _end(tree: Tree, tag: str) -> None:
    up = tree.last((tag,))
    if up <= 0 or tag == "body":
        return
    if tag in BLOCKS or tree.open[up].block is (tree.open[-1] if tree.open[-1].is_block else tree.open[-1].block):
        tree.close(up)


def _begin(tree: Tree, tag: str, attributes: str, page: str, at: int) -> int:
    """Open an element; where reading goes on."""
    if tag == "html" or (tag == "body" and tree.last(("body",)) > 0) or (tag == "head" and tree.n):
        return at
    if tag not in METADATA and tag != "head":
        tree.end_head()
    if tag in ENDS_P and (p := tree.last(("p",))) > tree.last(HOLDS_P):
        tree.close(p)
    if tag in CLOSES:
        like, stop = CLOSES[tag]
        if (own := tree.last(like)) > (wall := tree.last(stop)):
            while (before := tree.last(like)) > wall:
                own = before
                tree.close(own)
    if tag in RAW:
        tree.add(tag, False)
        close = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*>", re.I).search(page, at)
        return close.end() if close else len(page)
    node = tree.add(tag, tag not in VOID and not (attributes.endswith("/") and tag not in BLOCKS and tag not in FORMATTING))
    if attributes.strip("/ "):
        _attributes(node, attributes)
    return at


def _attributes(node: Node, text: str) -> None:
    names = []
    for m in ATTRIBUTE.finditer(text):
        key, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if key in ("class", "id", "role"):
            names.append(value)
        elif key == "hidden" or (key == "aria-hidden" and value.lower() == "true") or (key == "style" and UNSEEN.search(value)):
            node.hidden = True
    node.names = " ".join(names)
    kinds = set()
    for name in node.names.split():
        parts = [p.lower() for p in PARTS.findall(name)]
        if not parts or parts[0] in STATE_FIRST or (len(parts) > 1 and parts[-1] in STATE_LAST):
            continue
        found = [KIND_OF[p] for p in (parts[-1], parts[0]) if p in KIND_OF]
        if found:
            kinds.update(found)
        elif WANTED.intersection(parts):
            node.wanted = True
    node.kind = "comments" if "comments" in kinds else next(iter(sorted(kinds)), "")


def _children_first(root: Node) -> list[Node]:
    order, stack = [], [root]
    while stack:
        n = stack.pop()
        order.append(n)
        stack += [c for c in n.children if not isinstance(c, str)]
    order.reverse()
    return order


def _measure(root: Node) -> list[Node]:
    """All elements, children first, with the length of their text, of what of it stands in links, and of its prose."""
    order = _children_first(root)
    for n in order:
        n.text_n = n.link_n = n.prose = n.runs = 0
        for c in n.children:
            if isinstance(c, str):
                n.text_n += len(c)
            else:
                n.text_n += c.text_n
                n.link_n += c.link_n
                n.prose += c.prose
                n.runs += c.runs
        if n.tag == "a":
            n.link_n = n.text_n
        if n.is_block:
            n.own = _own_runs(n)
            if len(n.own) >= PROSE:
                n.prose += len(n.own) * (n.text_n - n.link_n) // max(n.text_n, 1)
                n.runs += 1
    return order


def _prune(root: Node) -> None:
    """Take out what is not the article, but nothing that wraps the page."""
    stack = [root]
    while stack:
        n = stack.pop()
        n.children = [c for c in n.children if isinstance(c, str) or c.tag not in DROPPED]
        stack += [c for c in n.children if not isinstance(c, str)]
    order = _measure(root)
    marks = [n for n in order if n.tag in ("article", "main") and n.prose and n.kind != "comments"]
    inside = {id(n): 0 for n in order}  # prose in landmarks, counted once
    held: set[int] = set()
    for n in reversed(order):  # parents first
        if n.parent is not None and id(n.parent) in held:
            held.add(id(n))
        elif n in marks:
            held.add(id(n))
            up = n
            while up is not None:
                inside[id(up)] += n.prose
                up = up.block
    whole = inside[id(root)]

    def wraps(n: Node) -> bool:
        if n.kind == "comments":
            return n.tag in ("article", "main", "body") or 2 * inside[id(n)] > whole > 0
        if whole and not inside[id(n)] and id(n) not in held:
            return False
        return 2 * n.prose > root.prose and (n.runs > 1 or n.wanted)

    def unwanted(n: Node, in_article: bool) -> bool:
        if n.tag in ("body", "html"):
            return False
        soft = n.hidden or (n.tag in BOILERPLATE and not (n.tag == "header" and in_article))
        if n.kind == "comments":
            return len(marks) > 1 or not wraps(n)
        named = n.kind and not n.wanted and n.tag not in ("article", "main") and n.tag not in HEADINGS
        return bool(soft or (named and not (n.kind == "header" and in_article))) and not wraps(n)

    todo = [(root, False)]
    while todo:
        n, in_article = todo.pop()
        in_article |= n.tag in ("article", "main")
        n.children = [c for c in n.children if isinstance(c, str) or not unwanted(c, in_article)]
        todo += [(c, in_article) for c in n.children if not isinstance(c, str)]


def _initial(n: Node) -> float:
    s = START.get(n.tag, -3.0 if n.tag in HEADINGS or n.tag in ("th", "address") else 0.0)
    return s + (5.0 if n.wanted else 0.0)


def _own_runs(n: Node) -> str:
    """The text of a block that stands in it directly or in inline elements."""
    if len(n.children) == 1 and isinstance(n.children[0], str):
        return SPACES.sub(" ", n.children[0]).strip()
    parts, stack = [], list(reversed(n.children))
    while stack:
        c = stack.pop()
        if isinstance(c, str):
            parts.append(c)
        elif not c.is_block:
            stack += reversed(c.children)
    return SPACES.sub(" ", " ".join(parts) if len(parts) > 1 else "".join(parts)).strip()


def density(n: Node) -> float:
    return n.link_n / n.text_n if n.text_n else 0.0


def score_tree(order: list[Node]) -> list[Node]:
    """Points to the ancestors of running text; the candidates."""
    found = []
    for n in order:
        if not n.is_block:
            continue
        own = n.own
        if len(own) < 25:
            continue
        points = 1.0 + len(COMMAS.findall(own)) + min(len(own) / 100.0, 3.0)
        points *= 1.0 - density(n)
        up, share = (n.block, 1.0) if n.block is not None and (n.tag in HEADINGS or n.tag in ("p", "li", "td", "pre", "blockquote")) else (n, 1.0)
        for level in range(6):
            if up is None:
                break
            if up.score is None:
                up.score = _initial(up)
                found.append(up)
            up.score += points * share
            share = 0.5 if level == 0 else share / 3
            up = up.block
    for c in found:
        c.score *= 1.0 - density(c)
    return found


def main_nodes(root: Node) -> list[Node]:
    """The best container and what beside it belongs to it, in page order; the whole page where nothing scores."""
    found = score_tree(_measure(root))
    if not found:
        return [root]
    best = max(found, key=lambda n: (n.score, -n.place))
    top, up = best.score, best
    while up is not None:
        if up.tag in ("article", "main") and 2 * up.prose >= root.prose:
            best = up
            break
        up = up.block
    keep, branch, level = [best], best, 1
    while branch.parent is not None:
        keep += [c for c in branch.parent.children if not isinstance(c, str) and c is not branch and _belongs(c, best, top, level)]
        level += branch.parent.is_block
        branch = branch.parent
    return sorted(keep, key=lambda n: n.place)


def _belongs(c: Node, best: Node, top: float, level: int) -> bool:
    """Whether an element beside the best one, or beside what holds it, is part of the article."""
    if not c.text_n or density(c) >= 0.5:
        return False
    if c.score is not None:
        like = 0.2 * top if c.names and c.names == best.names else 0.0
        if c.score + like >= min(max(5.0, (0.2 if level == 1 else 0.5) * top), 0.6 * top):
            return True
    if c.tag in HEADINGS:
        return c.place < best.place and (level == 1 or c.tag == "h1")
    if level > 1 or c.tag != "p":
        return False
    return c.text_n >= PROSE and 4 * c.link_n < c.text_n or c.link_n == 0 and SENTENCE.search(c.own) is not None


def blocks_of(node: Node) -> Iterator[str]:
    """Text of each block in page order; a line break and an inner block end a run."""
    run: list[str] = []
    stack: list = [node]
    while stack:
        c = stack.pop()
        if isinstance(c, str):
            run.append(c)
        elif c is None or c.tag in ("br", "hr"):
            if run:
                text = SPACES.sub(" ", "".join(run)).strip()
                run = []
                if text:
                    yield text
        else:
            if c.is_block:
                stack.append(None)
            stack += reversed(c.children)
            if c.is_block:
                stack.append(None)
    text = SPACES.sub(" ", "".join(run)).strip()
    if text:
        yield text


def extract(page: str | None) -> str:
    """Main text of a page: blocks with a line break between; empty for no page, no text or boilerplate alone."""
    if not page:
        return ""
    root = parse(page.replace("\x00", "�") if "\x00" in page else page)
    _prune(root)
    return "\n".join(b for n in main_nodes(root) for b in blocks_of(n))


def extract_pages(pages: DataFrame, html_col: str = "html") -> DataFrame:
    """``pages`` without ``html_col`` but with ``text`` and ``n_chars``; other columns pass through.

    A null or empty page gives an empty text. Each page is worked on alone and whole; repeated rows repeat.
    """
    rest = pages.drop("n_chars", *(["text"] if html_col != "text" else []))
    names = [c for c in rest.columns if c != html_col]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, html_col):
                texts = [extract(p) for p in part.column(html_col).to_pylist()]
                yield pa.RecordBatch.from_arrays([*(part.column(n) for n in names), pa.array(texts, pa.string())], names=[*names, "text"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rest.schema.fields if f.name != html_col)
    return rest.mapInArrow(tidy(run), (fields + ", " if fields else "") + "text string").withColumn("n_chars", F.char_length("text").cast("long"))


def op1_tree_scored_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main text of every page."""
    return extract_pages(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
