"""Main text of web pages by tree scoring.

A page becomes a tree; furniture (menus, headers, footers, sidebars, notices,
adverts, forms, scripts, styles, reader comments) leaves it by element, role and
class names.  Each paragraph passes points for its length and its commas to its
ancestors, in full to the parent and less to each further one; an element's
points are discounted by the part of its text that lies in links.  The element of
the most points is the container; siblings that hold points of their own or read
like prose stay with it.  Its text comes out block by block.

Class and id names make furniture of sections, lists and the like; of an element
that holds prose (a paragraph, heading, list item, cell) only a whole name of the
short list ``FURNITURE_PROSE`` does.  Lists of links stay in an article; in other
containers they are menus where no prose stands before them, or none after.

Defined cases: null or empty html and pages without text give the empty text;
unclosed or truncated markup is closed at the end; an incomplete tag at the end
is dropped; rows are independent, so repeated rows agree; other columns are not
read.  Texts are read whole.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^<>\"']|\"[^\"]*\"|'[^']*'|[\"'<])*?)(/?)(?:>|\Z)", re.S)
ATTRIBUTE = re.compile(r"(class|id|role|style|aria-hidden)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))|(?:^|\s)(hidden)(?=[\s=/]|\Z)", re.I)

# fixed values: element names of HTML by what they are here
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe template svg math object".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol p pre section summary table tbody tfoot thead tr ul".split())
FURNITURE = frozenset("nav footer aside form dialog menu button select option input label fieldset head canvas audio video map".split()) | RAW
CLOSES_P = BLOCK - {"body", "html", "caption", "tbody", "tfoot", "thead", "tr", "legend"}
#: An opening element ends these when they are the innermost of their kind.
ENDS = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "tbody": ("tr", "td", "th", "thead", "tbody"), "tfoot": ("tr", "td", "th", "tbody")}
FENCE = frozenset("table ul ol dl td th select body article section div".split())
FURNITURE_ROLE = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar toolbar tablist".split())
# fixed values: parts of class and id names that mark furniture, and those that mark a container
FURNITURE_NAME = re.compile(
    r"(?:^|[-_\s])(?:ads?|advert\w*|adsense|adslot|sponsor\w*|promo\w*|banner|comments?|commentlist|disqus\w*|respond|replies|reader-?comments?|sidebar\w*|side-?bar|menu\w*|nav\w*|breadcrumbs?|footer\w*|site-?header|page-?header|masthead|topbar|toolbar|cookie\w*|consent\w*|gdpr\w*|notice\w*|alerts?|popup\w*|modal\w*|overlay|newsletter\w*|subscri\w*|signup|sign-?up|login|share\w*|sharing|social\w*|related\w*|recommend\w*|widget\w*|pagination|pager|tags?|tagcloud|meta-?nav|skip-?link\w*|search\w*|outbrain|taboola)(?=[-_\s\d]|$)",
    re.I,
)
#: Whole class names that make furniture of an element that holds prose.
FURNITURE_PROSE = frozenset("ad ads advert advertisement adsbygoogle sponsored cookie-notice cookie-banner breadcrumb breadcrumbs pagination skip-link skiplink comment reader-comment".split())
CONTAINER_NAME = re.compile(r"(?:^|[-_\s])(?:article\w*|post|entry\w*|content|main\w*|story\w*|body|text|prose)(?=[-_\s\d]|$)", re.I)
HEADING = frozenset(("h1", "h2", "h3", "h4", "h5", "h6"))
PARAGRAPH = frozenset(("p", "pre", "td", "blockquote", "li", "dd")) | HEADING
PROSE = PARAGRAPH | frozenset("th dt caption figcaption figure summary details address".split())


RAW_END = {name: re.compile(rf"</{name}\b[^>]*>", re.I) for name in RAW}


class Node:
    __slots__ = ("name", "parent", "items", "points", "chars", "linked", "commas", "wants")

    def __init__(self, name: str, parent):
        self.name, self.parent, self.items = name, parent, []
        self.points, self.chars, self.linked, self.commas, self.wants = 0.0, 0, 0, 0, False


def parse(page: str) -> Node:
    """The tree of the page without its furniture: items are texts and nodes."""
    root = Node("html", None)
    at_node, at, end = root, 0, len(page)
    skip: list[str] = []  # open elements of the furniture that is being passed over
    never_closed: set[str] = set()  # raw elements that no later tag ends
    started: Counter[str] = Counter()  # elements of a name so far, closing tags of others have nothing to end
    while at < end:
        m = TOKEN.search(page, at)
        text = page[at : m.start() if m else end]
        if text and not skip:
            at_node.items.append(html.unescape(text) if "&" in text else text)
        if not m:
            break
        at = m.end()
        name = m[2]
        if name is None:
            continue
        name = name.lower()
        if not page.endswith(">", m.start(), at):
            break  # the page ends inside this tag
        if m[1]:
            if skip:
                if name in skip:
                    while skip.pop() != name:
                        pass
                elif name in ("body", "html"):
                    skip.clear()
                elif at_node.name == name and name in ("article", "main"):
                    skip.clear()
                    at_node = at_node.parent or root
                continue
            if not started[name]:
                continue
            node = at_node
            while node.parent is not None and node.name != name:
                if node.name in ("article", "main") and name not in ("body", "html"):
                    node = root
                    break
                node = node.parent
            if node.parent is not None:
                at_node = node.parent
            continue
        if name in RAW and not m[4]:
            close = None if name in never_closed else RAW_END[name].search(page, at)
            if close is None:
                never_closed.add(name)
            at = close.end() if close else end if name in ("script", "style", "textarea", "title") else at
            continue
        if skip:
            if name not in VOID and not m[4]:
                if name in ("article", "main") or (name == "body" and "head" in skip):
                    skip.clear()  # furniture that was never closed ends where the article begins
                else:
                    if name == skip[-1] and name in ("p", "li", "option", "td", "tr"):
                        skip.pop()
                    skip.append(name)
                    continue
            else:
                continue
        if name in VOID:
            if name in BLOCK:
                at_node.items.append(Node(name, at_node))
            elif name in ("br", "wbr"):
                at_node.items.append(" " if name == "br" else "")
            continue
        attributes, hidden, marked = m[3], False, ""
        if attributes and attributes.strip():
            for a in ATTRIBUTE.finditer(attributes):
                key = (a[1] or a[5]).lower()
                value = a[2] or a[3] or a[4] or ""
                if key == "hidden" or (key == "aria-hidden" and value.lower() == "true") or (key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I)):
                    hidden = True
                elif key == "role" and value.lower() in FURNITURE_ROLE:
                    hidden = True
                elif key in ("class", "id"):
                    marked += f" {value}"
        if name in CLOSES_P:
            node = at_node
            while node.parent is not None and node.name not in FENCE and node.name != "p":
                node = node.parent
            if node.name == "p":
                at_node = node.parent
        if name in ENDS:
            node = at_node
            while node.parent is not None and node.name not in ENDS[name] and node.name not in FENCE:
                node = node.parent
            while node.name in ENDS[name] and node.parent is not None:
                at_node = node = node.parent
        furniture = hidden or name in FURNITURE or ((name == "header" or marked.split() == ["header"]) and not _within(at_node, ("article", "main")))
        if not furniture and marked and name not in ("html", "body", "article", "main"):
            if name in PROSE:
                furniture = not FURNITURE_PROSE.isdisjoint(marked.lower().split())
            elif FURNITURE_NAME.search(marked):
                furniture = not (CONTAINER_NAME.search(marked) and name in ("section", "div"))
        if furniture:
            if not m[4]:
                skip.append(name)
            continue
        node = Node(name, at_node)
        started[name] += 1
        node.wants = name in ("article", "main") or bool(marked and CONTAINER_NAME.search(marked))
        at_node.items.append(node)
        if not m[4]:
            at_node = node
    return root


def _within(node: Node, names) -> bool:
    while node is not None:
        if node.name in names:
            return True
        node = node.parent
    return False


def _measure(root: Node) -> list[Node]:
    """Characters, link characters and commas of every element, children first; the elements in that order."""
    order, stack = [], [root]
    while stack:
        node = stack.pop()
        order.append(node)
        stack += [x for x in node.items if not isinstance(x, str)]
    order.reverse()
    for node in order:
        for x in node.items:
            if isinstance(x, str):
                n = len(" ".join(x.split()))
                node.chars += n
                node.commas += x.count(",") + x.count("、") + x.count("，")
            else:
                node.chars += x.chars
                node.linked += x.linked
                node.commas += x.commas
        if node.name == "a":
            node.linked = node.chars
    return order


def _density(node: Node) -> float:
    return node.linked / node.chars if node.chars else 0.0


def container(root: Node) -> list[Node]:
    """The best container and the siblings that stay, in page order."""
    order = _measure(root)
    for node in order:
        own_text = node.name in PARAGRAPH or any(isinstance(x, str) and x.strip() for x in node.items)
        if not own_text or not node.chars:
            continue
        value = 1.0 + node.commas + min(node.chars / 100.0, 3.0) if node.chars >= 25 else 0.2
        value *= 1.0 - _density(node)
        level, up = 0, node.parent if node.name != "body" else node
        while up is not None and level < 5:
            up.points += value / (1 if level == 0 else 2 if level == 1 else 3 * level)
            level, up = level + 1, up.parent
    best, best_points = None, 0.0
    for node in order:
        if node.points <= 0 or node.name not in BLOCK and node.name != "td":
            continue
        points = node.points * (1.0 - _density(node)) * (1.5 if node.wants else 1.0)
        if node.name in ("ul", "ol", "li", "dl", "table", "tr", "p"):
            points *= 0.5
        if points > best_points:
            best, best_points = node, points
    if best is None:
        return [root] if root.chars else []
    # a marked ancestor that adds little but holds it all is the article itself
    up = best.parent
    while up is not None:
        if up.name in ("article", "main") and up.chars:
            best = up
            break
        up = up.parent
    if best.parent is None or best.name in ("article", "main", "body"):
        siblings = [best] if best.parent is None else [x for x in best.parent.items if x is best or (isinstance(x, Node) and x.name == best.name == "article" and x.points >= 0.2 * best.points)]
        return siblings
    kept = []
    for x in best.parent.items:
        if isinstance(x, str):
            continue
        prose = x.name == "p" and ((x.chars > 80 and _density(x) < 0.25) or (0 < x.chars <= 80 and not x.linked))
        heading = x.name in HEADING and x.chars and _density(x) < 0.5
        if x is best or x.points * (1.0 - _density(x)) >= max(10.0, 0.2 * best.points) or prose or heading:
            kept.append(x)
    return kept


def blocks(nodes: list[Node]) -> list[str]:
    """Texts of the blocks in page order, white space made one space; menus at either end are left out."""
    out: list[tuple[str, bool, bool]] = []  # text; of a list of links; prose
    part: list[str] = []
    menu_ends: list[Node] = []
    in_article = any(x.name in ("article", "main") or _within(x, ("article", "main")) for x in nodes)

    def close(prose: bool = True):
        text = " ".join("".join(part).split())
        part.clear()
        if text:
            out.append((text, bool(menu_ends), prose))

    stack: list = [(x, False) for x in reversed(nodes)]
    while stack:
        x, done = stack.pop()
        if isinstance(x, str):
            part.append(x)
            continue
        block = x.name in BLOCK
        if block:
            close(not (done and x.name in HEADING))
        if done:
            if menu_ends and menu_ends[-1] is x:
                menu_ends.pop()
            continue
        if x.name in ("td", "th"):
            part.append(" ")
        stack.append((x, True))
        if not in_article and not menu_ends and x.name in ("ul", "ol", "div", "section", "table") and x not in nodes and _density(x) > 0.7 and sum(1 for _ in _links(x)) > 2:
            menu_ends.append(x)
        if x.name == "header":  # of an article: its headings
            stack += [(y, False) for y in reversed(list(_headings(x)))]
            continue
        stack += [(y, False) for y in reversed(x.items)]
    close()
    prose = [i for i, (_, menu, own) in enumerate(out) if own and not menu]
    first, last = (prose[0], prose[-1]) if prose else (0, len(out))
    return [text for i, (text, menu, _) in enumerate(out) if not menu or first < i < last]


def _links(node: Node) -> Iterator[Node]:
    stack = [node]
    while stack:
        x = stack.pop()
        if x.name == "a":
            yield x
        stack += [y for y in x.items if not isinstance(y, str)]


def _headings(node: Node) -> Iterator[Node]:
    stack = list(reversed(node.items))
    while stack:
        x = stack.pop()
        if isinstance(x, str):
            continue
        if x.name in HEADING:
            yield x
        else:
            stack += reversed(x.items)


def main_text(page: str | None) -> str:
    if not page:
        return ""
    return "\n".join(blocks(container(parse(page))))


def extract(pages: DataFrame, html_col: str = "html", keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """The columns of ``keep``, ``text`` and ``n_chars`` of each row."""
    schema = pages.select(*keep).schema.add("text", "string").add("n_chars", "long")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(x.as_py()) for x in batch.column(len(keep))]
            columns = [batch.column(i) for i in range(len(keep))] + [pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())]
            yield pa.RecordBatch.from_arrays(columns, names=[*keep, "text", "n_chars"])

    return pages.select(*keep, F.col(html_col)).mapInArrow(lean(run), schema)
