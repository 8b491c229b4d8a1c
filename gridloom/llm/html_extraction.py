"""Main-text extraction by tree scoring.

A tolerant parser builds a tree of elements; scripts, styles, forms, navigation, page headers and
footers, asides and elements whose class or id names adverts, menus, comments, notices and the like
are left out. Each paragraph passes points for its length and its commas to its parent, half of them
to the grandparent and a share to those above; a container's points are discounted by its link
density. The best container is kept, with siblings that score well or read like its paragraphs.

Text: white space inside a block becomes one space, blocks are trimmed and joined by line ends in
page order; character references are decoded. Nothing else is dropped or capped.

Defined results: null and empty pages, and pages without text, give the empty text; repeated rows
give a row each; extra columns are ignored; unclosed and stray tags are repaired as browsers do for
the common cases.
"""

from __future__ import annotations

import re
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from gridloom.llm.common import batch

# fixed values: element classes of HTML
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe xmp noframes noembed".split())
LEFT_OUT = frozenset("head script style noscript template iframe object embed svg math canvas form button select textarea option input label fieldset nav footer aside menu dialog audio video map title".split())
BLOCKS = frozenset(
    "address article aside blockquote body br center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul caption".split()
)
CLOSES_P = BLOCKS - frozenset("br td th tr tbody thead tfoot li dd dt caption legend summary html body".split()) | {"li", "dd", "dt"}
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())

_TAG = re.compile(r"""<(?:(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)>|!--(.*?)(?:-->|\Z)|![^>]*>|\?[^>]*>)""", re.S)
_NAMES = re.compile(r"""\b(class|id|role|hidden|aria-hidden|style)\s*(?:=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?""", re.I)
_WORDS = re.compile(r"[A-Za-z]+|\d+")
#: Name parts that mark what is no article; compared with whole parts of class and id.
BAD_PARTS = frozenset(
    """ad ads advert adverts advertisement advertising adsense sponsor sponsored promo promotion promoted banner banners sidebar side aside rail widget
    nav navbar navigation menu menus breadcrumb breadcrumbs pagination pager footer foot masthead topbar toolbar header
    comment comments disqus respond reply replies discussion cookie cookies consent gdpr notice notices alert popup modal overlay
    newsletter subscribe subscription signup login share sharing social follow related recommended recommendations outbrain taboola
    form search skip skyscraper copyright legal disclaimer tags toc""".split()
)
BAD_ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar form".split())
GOOD_PARTS = frozenset("article body content entry main page post story text blog hentry".split())


class Node:
    __slots__ = ("tag", "parent", "children", "names", "score", "skip")

    def __init__(self, tag: str, parent: Node | None, names: frozenset = frozenset(), skip: bool = False):
        self.tag, self.parent, self.names, self.skip = tag, parent, names, skip
        self.children: list = []
        self.score = 0.0


def _attributes(raw: str) -> tuple[frozenset, bool]:
    """Lower-case parts of class and id, and whether the element is marked as no content."""
    if not raw or raw.isspace():
        return frozenset(), False
    parts: list[str] = []
    out = False
    for m in _NAMES.finditer(raw):
        key, value = m[1].lower(), unescape(m[2] or m[3] or m[4] or "")
        if key in ("class", "id"):
            parts += _WORDS.findall(re.sub(r"([a-z])([A-Z])", r"\1 \2", value))
        elif key == "role":
            out |= value.strip().lower() in BAD_ROLES
        elif key == "hidden":
            out |= True
        elif key == "aria-hidden":
            out |= value.strip().lower() == "true"
        else:
            out |= bool(re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I))
    return frozenset(p.lower() for p in parts), out


def parse(html: str) -> Node:
    root = Node("#root", None)
    at, here, n = 0, root, len(html)
    while at < n:
        m = _TAG.search(html, at)
        if m is None:
            here.children.append(html[at:])
            break
        if m.start() > at:
            here.children.append(html[at : m.start()])
        at = m.end()
        name = m[2]
        if name is None:
            continue
        name = name.lower()
        if m[1]:
            here = _close(here, name, root)
            continue
        here = _make_room(here, name)
        names, out = _attributes(m[3])
        node = Node(name, here, names, out)
        here.children.append(node)
        if name in RAW:
            end = re.compile(rf"</{re.escape(name)}\b[^>]*>", re.I).search(html, at)
            if name == "textarea" or name == "title":
                node.children.append(html[at : end.start() if end else n])
            at = end.end() if end else n
        elif name not in VOID and not m[3].endswith("/"):
            here = node
        elif name not in VOID and name in ("svg", "math", "path"):
            pass
        elif name not in VOID:
            here = node  # a slash does not close an HTML element
    return root


def _close(here: Node, name: str, root: Node) -> Node:
    node = here
    while node is not root and node.tag != name:
        # an inline end tag does not close blocks around it
        if node.tag in ("table", "article", "section", "div", "body") and name not in BLOCKS:
            return here
        node = node.parent
    return here if node is root else node.parent


def _make_room(here: Node, name: str) -> Node:
    """Closes what a start tag closes: an open paragraph before blocks, an item before the next."""
    if name in CLOSES_P or name in HEADINGS:
        node = here
        while node.parent is not None and node.tag not in ("div", "article", "section", "body", "td", "th", "table", "button", "li", "main", "blockquote"):
            if node.tag == "p":
                here = node.parent
                break
            node = node.parent
    stops = {"li": ("ul", "ol", "menu"), "dd": ("dl",), "dt": ("dl",), "tr": ("table",), "td": ("table", "tr"), "th": ("table", "tr"), "option": ("select",)}
    same = {"li": ("li",), "dd": ("dd", "dt"), "dt": ("dd", "dt"), "tr": ("tr",), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
    if name in stops:
        node = here
        while node.parent is not None and node.tag not in stops[name]:
            if node.tag in same[name]:
                return node.parent
            node = node.parent
    if name in HEADINGS and here.tag in HEADINGS:
        return here.parent
    return here


def _is_noise(node: Node, inside_article: bool) -> bool:
    if node.skip or node.tag in LEFT_OUT:
        return True
    if node.tag in ("html", "body", "article", "main", "#root"):
        return False
    if node.tag == "header":
        return not inside_article
    bad = node.names & BAD_PARTS
    if not bad:
        return False
    if inside_article and bad <= {"header", "side", "page"}:
        return False
    return not node.names & GOOD_PARTS or bool(bad & {"comment", "comments", "ad", "ads", "advert", "sidebar", "footer", "nav", "menu", "cookie", "related", "newsletter", "share", "sponsored", "promo"})


def _prune(node: Node, inside: bool = False) -> None:
    stack = [(node, inside)]
    while stack:
        node, inside = stack.pop()
        inside = inside or node.tag in ("article", "main")
        node.children = [c for c in node.children if isinstance(c, str) or not _is_noise(c, inside)]
        stack += [(c, inside) for c in node.children if not isinstance(c, str)]


def _walk(node: Node):
    """Nodes and texts in page order: (item, True on entering / False on leaving)."""
    stack: list = [(node, True)]
    while stack:
        item, entering = stack.pop()
        yield item, entering
        if entering and not isinstance(item, str):
            stack.append((item, False))
            stack += [(c, True) for c in reversed(item.children)]


def block_texts(node: Node) -> list[str]:
    """Trimmed texts of the blocks under a node, in page order."""
    out, part = [], []

    def flush():
        text = " ".join(unescape("".join(part)).split())
        part.clear()
        if text:
            out.append(text)

    for item, entering in _walk(node):
        if isinstance(item, str):
            part.append(item)
        elif item.tag in BLOCKS and item.tag != "br":
            flush()
        elif item.tag == "br" and entering:
            part.append("\n")
    flush()
    return out


def _lengths(root: Node) -> dict[int, tuple[int, int]]:
    """For each node: length of its text, and of its text inside links."""
    total: dict[int, list[int]] = {}
    links = 0
    stack: list[Node] = []
    for item, entering in _walk(root):
        if isinstance(item, str):
            n = len(item) if "&" not in item else len(unescape(item))
            if stack and not item.isspace():
                entry = total[id(stack[-1])]
                entry[0] += n
                entry[1] += n if links else 0
            continue
        if entering:
            total[id(item)] = [0, 0]
            stack.append(item)
            links += item.tag == "a"
        else:
            stack.pop()
            links -= item.tag == "a"
            if stack:
                up, own = total[id(stack[-1])], total[id(item)]
                up[0] += own[0]
                up[1] += own[1]
    return {k: (v[0], v[1]) for k, v in total.items()}


def _own_paragraph(node: Node) -> bool:
    """Paragraph-like: p, pre, blockquote, headings, or a block with text of its own."""
    if node.tag in ("p", "pre", "td", "blockquote", "dd", "li"):
        return True
    return node.tag in ("div", "section", "article", "main", "center", "body") and any(isinstance(c, str) and not c.isspace() for c in node.children)


def score_tree(root: Node) -> tuple[list[Node], dict[int, tuple[int, int]]]:
    lengths = _lengths(root)
    scored: dict[int, Node] = {}

    def give(node: Node | None, points: float) -> None:
        if node is not None and node.tag != "#root":
            if id(node) not in scored:
                scored[id(node)] = node
                node.score = {"article": 10.0, "main": 10.0, "div": 5.0, "section": 5.0, "pre": 3.0, "blockquote": 3.0, "td": 3.0}.get(node.tag, 0.0)
                node.score += 15.0 * bool(node.names & GOOD_PARTS)
            node.score += points

    nodes = [i for i, entering in _walk(root) if entering and not isinstance(i, str)]
    for node in nodes:
        if not _own_paragraph(node) or node.tag == "body":
            continue
        own = "".join(c if isinstance(c, str) else "".join(t for t, e in _walk(c) if e and isinstance(t, str)) for c in node.children if isinstance(c, str) or c.tag not in BLOCKS or c.tag == "br")
        length = len(own)
        if length < 1 or own.isspace():
            continue
        points = min(length / 100, 30.0) + min(1.0, length / 25) + own.count(",") * 0.5
        up, level = node.parent, 0
        while up is not None and level < 5:
            give(up, points / (1, 2, 6, 9, 12)[level])
            up, level = up.parent, level + 1
        if node.tag not in ("p", "pre", "li", "dd", "td", "blockquote"):
            give(node, points)
    return list(scored.values()), lengths


def _density(node: Node, lengths) -> float:
    n, in_links = lengths[id(node)]
    return in_links / n if n else 0.0


def extract(html: str | None) -> str:
    """The main text of a page, blocks joined by line ends."""
    if not html:
        return ""
    root = parse(html)
    _prune(root)
    scored, lengths = score_tree(root)
    if not scored:
        return "\n".join(block_texts(root))
    value = {id(n): n.score * (1 - _density(n, lengths)) for n in scored}
    best = max(scored, key=lambda n: value[id(n)])
    # a single article element around the best container, and nothing else in it, is the container
    node = best
    while node is not None and node.tag != "body":
        if node.tag in ("article", "main"):
            best = node
            break
        node = node.parent
    top = value.get(id(best), 0.0)
    kept = []
    parent = best.parent
    for sibling in parent.children if parent is not None else [best]:
        if sibling is best:
            kept.append(sibling)
        elif isinstance(sibling, str):
            continue
        elif best.tag not in ("body", "html") and value.get(id(sibling), 0.0) >= max(10.0, 0.2 * top) and sibling.tag != "header":
            kept.append(sibling)
        elif sibling.tag == "p" and best.tag not in ("article", "main"):
            n, _ = lengths[id(sibling)]
            if n > 80 and _density(sibling, lengths) < 0.25 or 0 < n and _density(sibling, lengths) == 0 and "." in "".join(block_texts(sibling)):
                kept.append(sibling)
        elif sibling.tag in HEADINGS and best.tag not in ("article", "main"):
            kept.append(sibling)
    return "\n".join(t for k in kept for t in block_texts(k))


def extract_pages(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text and n_chars of every row."""
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])

    def run(batches):
        for b in batches:
            texts = [extract(h) for h in b.column(2).to_pylist()]
            yield batch(schema, page_id=b.column(0), url=b.column(1), text=texts, n_chars=[len(t) for t in texts])

    rows = pages.select(F.col(f"`{id_col}`").cast("long"), F.col(f"`{url_col}`").cast("string"), F.col(f"`{html_col}`").cast("string"))
    return rows.mapInArrow(run, "page_id long, url string, text string, n_chars long")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_pages(spark.read.parquet(f"{sf_dir}/pages.parquet"))
