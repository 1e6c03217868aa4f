"""Main text of web pages by composite text density.

A page is parsed leniently into a tree, in time linear in its length. Menus, headers and footers of the page, sidebars, notices, adverts,
forms, scripts, styles and reader comments are taken off by their tags and roles. Class and id names only advise: a node that they call
furniture stays if it holds most of the page's text and no article lies elsewhere, and words like has-sidebar or no-comments say nothing about their own node. Every node gets its text
length, its tags, and those inside links; the density is characters per tag, lowered by a logarithm
whose base and argument grow with the links' part. The node whose children have the largest sum of densities
is the centre. The least density on the path from the body to the centre is the threshold: other nodes off that path
whose density reaches it give their own largest-sum node. A selected node that lies in an article or main element
brings the whole of it along.

Null or empty html: empty text. An empty table gives no rows; extra columns are ignored. Unclosed and misnested tags are repaired as browsers do, as far as text
is concerned. Repeated rows are extracted one by one; long pages whole.
"""

from __future__ import annotations

import html
import math
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read_table, tidy

#: Element names; fixed values of the HTML standard.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes noscript".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol option p pre search section summary table tbody td tfoot th thead tr ul".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section summary table ul li dd dt".split())
#: What an opening tag closes when it is open, and the elements that such a search doesn't leave.
IMPLIED = {"li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "tbody": ({"thead", "tbody", "tfoot", "tr", "td", "th"}, {"table"}), "tfoot": ({"thead", "tbody", "tr", "td", "th"}, {"table"}), "option": ({"option"}, {"select"})}
#: Furniture by tag, by role, and by words of class and id; fixed values.
FURNITURE = frozenset("nav aside form script style noscript template iframe button select textarea input title head object embed svg canvas dialog menu search".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())
NAMES = re.compile(
    r"(?:^|[\s_-])(?:ad|ads|adv|advert|adverts|advertisement|advertising|sponsor|sponsored|promo|promotion|banner|cookie|cookies|consent|gdpr|notice|notices|alert|popup|modal|newsletter|subscribe|signup|"
    r"nav|navbar|navigation|menu|menus|breadcrumb|breadcrumbs|pagination|pager|sidebar|side|aside|widget|widgets|footer|masthead|topbar|toolbar|share|sharing|social|related|recommended|comment|comments|commentlist|respond|disqus|discussion|replies|login|skip)(?:$|[\s_\d-])",
    re.I,
)
#: Class words that tell of a thing elsewhere, and those of reader comments; fixed values.
ABOUT = re.compile(r"(?:has|no|not|with|without|is|hide|hides|show|shows)[-_]", re.I)
COMMENTS = re.compile(r"(?:^|[_-])(?:comment|comments|commentlist|respond|disqus|discussion|replies)(?:$|[_\d-])", re.I)
_TOKEN = re.compile(r"<!--(?:>|->|.*?(?:--!?>|\Z))|<[!?][^>]*(?:>|\Z)|</([a-zA-Z][^\s/>]*)[^>]*(?:>|\Z)|<([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)(?:>|\Z)|</[^a-zA-Z>][^>]*(?:>|\Z)|</>", re.S)
_ATTRIBUTE = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")


class Node:
    __slots__ = ("name", "parent", "children", "off", "named", "whole", "chars", "tags", "link_chars", "link_tags", "density", "sum")

    def __init__(self, name: str, parent: Node | None, off: bool, named: str = ""):
        self.name, self.parent, self.off, self.named, self.children = name, parent, off, named, []
        #: The outermost article or main around the node, itself included.
        self.whole = parent.whole if parent and parent.whole else self if name in ("article", "main") else None
        self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.density = self.sum = 0.0


def _advice(name: str, attributes: str, inside_article: bool) -> tuple[bool, str]:
    """Whether tag or role say that it is furniture, and what class or id say: nothing, "furniture" or "comments"."""
    if name in FURNITURE or name == "footer" or name == "header" and not inside_article:
        return True, ""
    named = ""
    if attributes and name not in ("html", "body", "article", "main"):
        low = attributes.lower()
        if "class" in low or "id" in low or "role" in low or "hidden" in low:
            for key, a, b, c in _ATTRIBUTE.findall(attributes):
                key, value = key.lower(), a or b or c
                if key == "role" and value.lower() in ROLES or key == "hidden" or key == "aria-hidden" and value.lower() == "true":
                    return True, ""
                if key in ("class", "id"):
                    for token in value.split():
                        if not ABOUT.match(token) and NAMES.search(token):
                            named = "comments" if COMMENTS.search(token) else named or "furniture"
    return False, named


def parse(page: str) -> Node:
    """The tree of a page; strings are the text nodes, with character references decoded."""
    root = Node("#root", None, False)
    stack, at, size = [root], 0, len(page)
    articles = 0

    #: Places of the open elements in the stack, by name.
    places: dict[str, list[int]] = {}

    def push(node: Node) -> None:
        nonlocal articles
        places.setdefault(node.name, []).append(len(stack))
        stack.append(node)
        articles += node.name in ("article", "main")

    def pop_to(depth: int) -> None:
        nonlocal articles
        for n in stack[depth:]:
            places[n.name].pop()
            articles -= n.name in ("article", "main")
        del stack[depth:]

    def innermost(names) -> int:
        return max((places[n][-1] for n in names if places.get(n)), default=0)

    def find(names, stop) -> int:
        k = innermost(names)
        return k if k and k >= innermost(stop) else 0

    while at < size:
        lt = page.find("<", at)
        m = _TOKEN.match(page, lt) if lt >= 0 else None
        while lt >= 0 and not m:  # a less-than sign of the text
            lt = page.find("<", lt + 1)
            m = _TOKEN.match(page, lt) if lt >= 0 else None
        end = lt if lt >= 0 else size
        if end > at:
            text = page[at:end]
            stack[-1].children.append(html.unescape(text) if "&" in text else text)
        if not m:
            break
        at = m.end()
        if m[1]:
            name = m[1].lower()
            if name == "p" and not find({"p"}, {"table", "td", "th"}):
                stack[-1].children.append(Node("p", stack[-1], stack[-1].off))
            elif name in ("br", "body", "html"):
                if name == "br":
                    stack[-1].children.append(Node("br", stack[-1], stack[-1].off))
            elif k := find({name}, set() if name in ("table", "article", "main") or name not in BLOCK else {"td", "th"} - {name} if name not in ("tr", "tbody", "thead", "tfoot", "table") else set()):
                pop_to(k)
            continue
        if not m[2]:
            continue
        name, attributes = m[2].lower(), m[3] or ""
        if name in CLOSES_P and (k := find({"p"}, {"table", "td", "th", "button"})):
            pop_to(k)
        if name in IMPLIED:
            closes, stop = IMPLIED[name]
            while k := find(closes, stop):
                pop_to(k)
        if name[0] == "h" and name[1:].isdigit() and stack[-1].name[0] == "h" and stack[-1].name[1:].isdigit():
            pop_to(len(stack) - 1)
        if name in ("html", "body") and places.get(name):
            continue
        if name == "body":
            pop_to(2 if len(stack) > 1 and stack[1].name == "html" else 1)
        elif stack[-1].name == "head" and name not in ("meta", "title", "link", "style", "script", "base", "noscript", "template"):
            pop_to(len(stack) - 1)
        off, named = _advice(name, attributes, articles > 0)
        node = Node(name, stack[-1], stack[-1].off or off, named)
        stack[-1].children.append(node)
        if name in RAW:
            close = re.compile(rf"</{name}(?=[\s/>])[^>]*>", re.I).search(page, at)
            node.off = True
            at = close.end() if close else size
        elif name not in VOID and not attributes.rstrip().endswith("/") or name in BLOCK and name not in VOID:
            push(node)
    return root


def _settle_names(root: Node) -> None:
    """Takes named furniture off, unless the text contradicts the name: no text of an article or main element lies elsewhere, and the node holds
    200 characters and seven tenths of all text at least (nine tenths, if it is called comments)."""
    order, todo, size, articles = [], [root], {}, {}
    while todo:
        n = todo.pop()
        order.append(n)
        todo += [c for c in n.children if not isinstance(c, str) and not c.off]
    for n in reversed(order):
        inner = [c for c in n.children if not isinstance(c, str) and not c.off]
        size[id(n)] = sum(len(c.strip()) for c in n.children if isinstance(c, str)) + sum(size[id(c)] for c in inner)
        articles[id(n)] = size[id(n)] if n.name in ("article", "main") else sum(articles[id(c)] for c in inner)
    todo = [root]
    while todo:
        n = todo.pop()
        least = max(200, (0.9 if n.named == "comments" else 0.7) * size[id(root)])
        if n.named and (size[id(n)] < least or articles[id(n)] < articles[id(root)]):
            n.off = True
        else:
            todo += [c for c in n.children if not isinstance(c, str) and not c.off]


def _measure(root: Node) -> Node:
    """Counts and densities of all nodes that stay, children first; gives the body."""
    order, todo, body = [], [root], root
    while todo:
        n = todo.pop()
        order.append(n)
        if n.name == "body" and body is root:
            body = n
        todo += [c for c in n.children if not isinstance(c, str) and not c.off]
    for n in reversed(order):
        for c in n.children:
            if isinstance(c, str):
                n.chars += len(c.strip())
            elif not c.off:
                n.chars += c.chars
                n.tags += c.tags + 1
                n.link_chars += c.link_chars
                n.link_tags += c.link_tags
        if n.name == "a":
            n.link_chars, n.link_tags = n.chars, n.tags + 1
    share = body.link_chars / max(1, body.chars)
    for n in order:
        if not n.chars:
            continue
        tags, plain = max(1, n.tags), max(1, n.chars - n.link_chars)
        per_tag = n.chars / tags
        base = math.log(n.chars / plain * n.link_chars + share * n.chars + math.e)
        inside = n.chars / max(1, n.link_chars) * tags / max(1, n.link_tags)
        n.density = per_tag * max(0.0, math.log(max(inside, 1.0)) / base) if base > 0 else per_tag
    for n in order:
        n.sum = sum(c.density for c in n.children if not isinstance(c, str) and not c.off)
        own = sum(len(c.strip()) for c in n.children if isinstance(c, str))
        if own:  # text directly in a node is a child of its own, without tags
            n.sum += n.density * own / max(1, n.chars)
    return body


def _largest(top: Node) -> Node:
    best, todo = top, [top]
    while todo:
        n = todo.pop()
        if n.sum > best.sum:
            best = n
        todo += [c for c in n.children if not isinstance(c, str) and not c.off and c.chars]
    return best


def _content(body: Node) -> list[Node]:
    centre = _largest(body)
    path, n = [], centre
    while n is not None:
        path.append(n)
        n = n.parent
    path = path[: path.index(body) + 1] if body in path else path
    least = min(n.density for n in path)
    on_path, marked, todo = set(map(id, path)), {id(centre.whole or centre)}, [body]
    while todo:
        n = todo.pop()
        for c in n.children:
            if isinstance(c, str) or c.off or id(c) == id(centre):
                continue
            if id(c) not in on_path and c.density >= least and c.name in BLOCK:
                found = _largest(c)
                marked.add(id(found.whole or found))
            else:
                todo.append(c)
    out, todo = [], [body]
    while todo:
        n = todo.pop()
        if id(n) in marked:
            out.append(n)
        else:
            todo += [c for c in reversed(n.children) if not isinstance(c, str) and not c.off]
    return out


def _blocks(top: Node) -> list[str]:
    out, part = [], []

    def close() -> None:
        text = " ".join("".join(part).split())
        part.clear()
        if text:
            out.append(text)

    todo: list = [(top, False)]
    while todo:
        n, done = todo.pop()
        if isinstance(n, str):
            part.append(n)
        elif done or n.name in BLOCK:
            close()
            if not done:
                todo.append((n, True))
                todo += [(c, False) for c in reversed(n.children) if isinstance(c, str) or not c.off]
        elif n.name == "br":
            part.append(" ")
        else:
            todo += [(c, False) for c in reversed(n.children) if isinstance(c, str) or not c.off]
    close()
    return out


def main_text(page: str | None) -> str:
    """The article of a page, blocks joined by an empty line."""
    if not page:
        return ""
    root = parse(page)
    _settle_names(root)
    body = _measure(root)
    if not body.chars:
        return ""
    return "\n\n".join(x for n in _content(body) for x in _blocks(n))


def _extracted(batches):
    for batch in batches:
        texts = [main_text(x) for x in batch.column(2).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])


def extract(pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    kinds = dict(pages.dtypes)
    rows = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).cast("string").alias("html"))
    return rows.mapInArrow(tidy(_extracted), f"page_id {kinds[id_col]}, url {kinds[url_col]}, text string, n_chars bigint")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(read_table(spark, sf_dir, "pages"))
