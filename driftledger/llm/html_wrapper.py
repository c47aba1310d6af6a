"""Main text of web pages by wrapper induction.

A page is parsed into a tolerant tree; its skeleton keeps block elements only, with runs
of like paragraphs, items or rows merged, and for each sibling a checksum of its text and
the length of what stands outside links. Each layout (the elements down to the body's
children) that makes up a tenth of a host's pages has a reference, the skeleton most
frequent in it; the other pages together form one more group if they make up a tenth.
Every page is aligned to its group's reference by simple tree matching, and for each
reference node the pages that hold a text there are counted, sibling by sibling. Texts
that stay the same on most pages of the group are template; inside an article element
they must do so on most pages of the host, and paragraphs there stay all the same. The
content slot is the deepest reference node that holds most of the text that varies, over
all pages of the group: a page's own slot is the node aligned with it. Tags and classes
only break ties: what looks like page furniture weighs a tenth, and an article element is
entered with less than most of the text. Inside the slot template nodes, and menus,
sidebars, notices, adverts, forms and comments by their tag or class, are left out.

Pages without text, and copies of a page, count for nothing. Hosts with fewer than
``min_pages`` different pages have no wrapper: there the article element is the slot, or
else the heaviest part of the page alone. Cases: null html is empty; null or odd urls
share one nameless host; truncated pages and broken markup are read as far as they go;
repeated rows, also of one page id, give a row each with equal results; an empty table
gives no rows. Nothing is capped: a page of any length or depth is read as a whole, in
time linear in it; only siblings whose keys differ from the reference's are compared all
with all, by the largest matching whatever their number.
"""

from __future__ import annotations

import hashlib
import html as html_lib
import json
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType

from driftledger.llm.shared import broadcast_if, lean, materialize

MIN_PAGES = 3
CONSTANT_SHARE = 0.9
#: Share of the pages' varying text that a node must hold to be entered, and an article element of its parent's.
ENTER, ENTER_ARTICLE = 0.7, 0.2
#: Weight of what looks like page furniture.
FURNITURE = 0.1

_MARKUP = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+'|[\"'])*+)(?:>|\Z)|<[!?][^>]*(?:>|\Z)", re.S)
_ATTR = re.compile(r"(class|id|role|itemprop)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style textarea title noscript template svg iframe".split())
_BLOCK = frozenset(
    "html body head article main section div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table thead tbody tfoot tr td th blockquote pre figure figcaption "
    "header footer nav aside form fieldset address hr details summary dialog center".split()
)
_CLOSES_P = _BLOCK - {"html", "body", "head", "td", "th", "li", "dd", "dt", "tr", "tbody", "thead", "tfoot"}
_SIBLING_END = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
_SCOPE = frozenset(("ul", "ol", "table", "dl", "article", "body", "html", "div", "section", "main", "td", "th"))
_CHROME_TAGS = frozenset("nav footer aside form script style noscript button select dialog menu template iframe svg".split()) | {"head"}
#: Elements that hold one piece of running text; like neighbours of these are one skeleton node.
_TEXT_LEVEL = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd tr td th blockquote pre figure figcaption hr address".split())
# Words that name page furniture, and words that say nothing of what they are put beside.
_FURNITURE_WORDS = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo banner nav navbar navigation menu sidebar aside footer masthead topbar header cookie cookies consent notice alert "
    "popup modal newsletter subscribe share sharing social related recommended breadcrumb breadcrumbs comment comments replies discussion disqus login signup search widget".split()
)
_PLAIN_WORDS = frozenset(
    "site page main top bottom left right primary secondary global container wrapper wrap box bar block area section list links link buttons button icons inner outer item items group slot unit "
    "post posts article articles user reader side form bg fixed sticky mobile desktop the and for".split()
)
_NAME_PARTS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])|[0-9]+")
_CHROME_ROLE = re.compile(r"^(?:navigation|banner|contentinfo|complementary|search|form|dialog|alert)$", re.I)
_MAIN_NAME = re.compile(r"(?:^|[\s_-])(?:article|article-?body|post-?(?:body|content)|entry-?content|main-?content|story)(?:$|[\s_-])", re.I)


class Node:
    __slots__ = ("tag", "name", "role", "children")

    def __init__(self, tag: str, name: str = "", role: str = ""):
        self.tag, self.name, self.role, self.children = tag, name, role, []


class _Open:
    """The open elements, with the places of each tag, so that the nearest of a kind is found at once."""

    def __init__(self, root: Node):
        self.stack = [root]
        self.at: dict[str, list[int]] = {}
        self.scopes: list[int] = []
        self.outer: list[int] = []  # scopes that are no table cells

    def top(self) -> Node:
        return self.stack[-1]

    def push(self, node: Node) -> None:
        k = len(self.stack)
        self.stack.append(node)
        self.at.setdefault(node.tag, []).append(k)
        if node.tag in _SCOPE:
            self.scopes.append(k)
            if node.tag not in ("td", "th"):
                self.outer.append(k)

    def cut(self, k: int) -> None:
        """Close everything from place k on."""
        while len(self.stack) > k:
            self.at[self.stack.pop().tag].pop()
        while self.scopes and self.scopes[-1] >= k:
            self.scopes.pop()
        while self.outer and self.outer[-1] >= k:
            self.outer.pop()

    def close(self, tag: str, bounds: list[int] | None) -> None:
        """Close the nearest element of a tag, unless a bound stands above it."""
        places = self.at.get(tag)
        if places and not (bounds and bounds[-1] > places[-1]):
            self.cut(places[-1])


def parse(page: str) -> Node:
    """Tree of a page; text children are kept as they stand in the source."""
    root = Node("#root")
    opened = _Open(root)
    at, size = 0, len(page)
    while at < size:
        m = _MARKUP.search(page, at)
        if not m:
            opened.top().children.append(page[at:])
            break
        if m.start() > at:
            opened.top().children.append(page[at : m.start()])
        at = m.end()
        tag = m.group(2)
        if tag is None:
            continue
        tag = tag.lower()
        if m.group(1):
            opened.close(tag, None if tag in _BLOCK else opened.scopes)
            continue
        if tag in _CLOSES_P:
            opened.close("p", opened.scopes)
        for ender in _SIBLING_END.get(tag, ()):
            opened.close(ender, opened.outer)
        names = {"class": "", "id": "", "role": "", "itemprop": ""}
        if m.group(3) and not m.group(3).isspace():
            for a in _ATTR.finditer(m.group(3)):
                names[a.group(1).lower()] = a.group(2) or a.group(3) or a.group(4) or ""
        node = Node(tag, f"{names['class']} {names['id']} {names['itemprop']}".strip(), names["role"])
        opened.top().children.append(node)
        if tag in _RAW:
            end = re.compile(rf"</{re.escape(tag)}\b[^>]*(?:>|\Z)", re.I).search(page, at)
            at = end.end() if end else size
        elif tag not in _VOID and not m.group(3).endswith("/"):
            opened.push(node)
    return root


@lru_cache(maxsize=4096)
def names_furniture(name: str, inside: bool) -> bool:
    """Whether a class or id names page furniture: all its parts do, or say nothing. Inside the slot a header may hold the title."""
    for token in name.split():
        parts = {x.lower() for x in _NAME_PARTS.findall(token)}
        telling = parts & _FURNITURE_WORDS - ({"header"} if inside else set())
        if telling and parts <= _FURNITURE_WORDS | _PLAIN_WORDS:
            return True
    return False


def is_chrome(node: Node, inside: bool) -> bool:
    """Whether a node is page furniture by its tag, role or name. ``inside``: within the content slot."""
    if node.tag in _CHROME_TAGS or node.tag in _RAW or node.tag == "header" and not inside:
        return True
    return bool(node.role and _CHROME_ROLE.match(node.role) or node.name and not _MAIN_NAME.search(node.name) and names_furniture(node.name, inside))


def blocks_of(node: Node, out: list[str], dropped: frozenset[int] | set[int], inside: bool = True) -> None:
    """Append the texts of the node's blocks, in page order."""
    run: list[str] = []

    def flush() -> None:
        if run:
            text = " ".join(html_lib.unescape("".join(run)).split())
            if text:
                out.append(text)
            run.clear()

    todo: list = [iter(node.children)]
    ends: list[bool] = [False]
    while todo:
        child = next(todo[-1], None)
        if child is None:
            todo.pop()
            if ends.pop():
                flush()
        elif isinstance(child, str):
            run.append(child)
        elif child.tag == "br":
            run.append(" ")
        elif id(child) not in dropped and not is_chrome(child, inside):
            block = child.tag in _BLOCK
            if block:
                flush()
            todo.append(iter(child.children))
            ends.append(block)
    flush()


# --- skeletons -------------------------------------------------------------------------


class Bone:
    """A skeleton node: a block element, or a run of like text elements, with a checksum of each one's text (0: none).

    ``weight`` is the length of text outside links that belongs to no node below.
    """

    __slots__ = ("key", "nodes", "kids", "marks", "slot", "weight")

    def __init__(self, key: str):
        self.key, self.nodes, self.kids, self.marks, self.slot, self.weight = key, [], [], [], False, []


def _in_order(root: Node) -> list[Node]:
    """Elements of a tree, parents first."""
    order, todo = [], [root]
    while todo:
        node = todo.pop()
        order.append(node)
        todo.extend(c for c in node.children if isinstance(c, Node) and c.tag not in _RAW)
    return order


def text_marks(root: Node) -> dict[int, int]:
    """For each node a checksum of the text in it; 0 where there is none."""
    marks: dict[int, int] = {}
    for node in reversed(_in_order(root)):
        mark = 0
        for child in node.children:
            if isinstance(child, str):
                if not child.isspace():
                    mark = zlib.crc32(child.encode("utf-8", "surrogatepass"), mark)
            elif inner := marks.get(id(child), 0):
                mark = zlib.crc32(inner.to_bytes(4, "big"), mark)
        marks[id(node)] = mark
    return marks


def _slot_kind(node: Node) -> int:
    """0 for an article element, 1 for the main role, 2 for an article-like class, else -1."""
    return 0 if node.tag == "article" else 1 if node.tag == "main" or node.role.lower() == "main" else 2 if node.name and _MAIN_NAME.search(node.name) else -1


def skeleton(root: Node) -> Bone:
    """Block elements of a tree; neighbours with the same key share a node if they are text elements. ``slot``: in an article element."""
    marks = text_marks(root)
    top = Bone("#root")
    top.nodes = [root]
    todo = [(top, False)]
    while todo:
        bone, inside = todo.pop()
        bone.marks = [marks[id(n)] for n in bone.nodes]
        bone.slot = inside or any(_slot_kind(n) >= 0 for n in bone.nodes)
        for node in bone.nodes:
            weight, inner = 0, list(reversed(node.children))
            while inner:
                child = inner.pop()
                if isinstance(child, str):
                    weight += len(child.strip())
                elif child.tag in _RAW or child.tag == "a":
                    continue
                elif child.tag in _BLOCK:
                    name = f"{child.tag}.{child.name}"
                    if not (child.tag in _TEXT_LEVEL and bone.kids and bone.kids[-1].key == name):
                        bone.kids.append(Bone(name))
                    bone.kids[-1].nodes.append(child)
                else:
                    inner.extend(reversed(child.children))
            bone.weight.append(weight)
        todo.extend((k, bone.slot) for k in bone.kids)
    return top


def _bones(bone: Bone) -> list[Bone]:
    """A skeleton's nodes in page order."""
    out, todo = [], [bone]
    while todo:
        x = todo.pop()
        out.append(x)
        todo.extend(reversed(x.kids))
    return out


def flat(bone: Bone) -> str:
    """A skeleton as JSON: its nodes in page order, each with the number of its children, so that depth does not nest."""
    return json.dumps([[x.key, x.marks, len(x.kids), int(x.slot), x.weight] for x in _bones(bone)], separators=(",", ":"))


def _nested(rows: list, make, adopt):
    """Put a flat list of nodes together: ``make(row)`` and ``adopt(parent, child)``."""
    top, todo = None, []
    for row in rows:
        node = make(row)
        if todo:
            adopt(todo[-1][0], node)
            todo[-1][1] -= 1
        else:
            top = node
        todo.append([node, row[2]])
        while todo and not todo[-1][1]:
            todo.pop()
    return top


def pack(bone: Bone) -> list:
    """A skeleton as a reference: nested [key, marks, children, slot]."""
    return unpack_ref(flat(bone))


def unpack_ref(text: str) -> list:
    return _nested(json.loads(text), lambda r: [r[0], r[1], [], r[3]], lambda parent, child: parent[2].append(child))


def _unpack(text: str) -> Bone:
    def make(row: list) -> Bone:
        bone = Bone(row[0])
        bone.marks, bone.slot, bone.weight = row[1], bool(row[3]), row[4]
        return bone

    return _nested(json.loads(text), make, lambda parent, child: parent.kids.append(child))


def _digest(text: str) -> str:
    return hashlib.blake2b(text.encode("utf-8", "surrogatepass"), digest_size=12).hexdigest()


def shape(bone: Bone, depth: int | None = None) -> str:
    """Names one arrangement of keys, down to a depth."""
    out, todo = [], [(bone, 0)]
    while todo:
        x, d = todo.pop()
        out.append(f"{d} {x.key}")
        if depth is None or d < depth:
            todo.extend((k, d + 1) for k in reversed(x.kids))
    return _digest("\n".join(out))


def layout_of(bone: Bone) -> str:
    return shape(bone, 3)


def _shape_numbers(root, key, kids, known: dict) -> dict[int, int]:
    """A number for the shape of each node below a root; nodes of equal shape, of one tree or two, have the same."""
    nodes, at = [root], 0
    while at < len(nodes):
        nodes.extend(kids(nodes[at]))
        at += 1
    out: dict[int, int] = {}
    for node in reversed(nodes):
        out[id(node)] = known.setdefault((key(node), tuple(out[id(k)] for k in kids(node))), len(known))
    return out


def align(ref: list, bone: Bone) -> list[tuple[list, Bone]]:
    """Simple tree matching: the largest order-keeping set of matched node pairs, roots first.

    Children with the same keys in the same order are matched as they stand. No call nests,
    so depth is no matter: a match asks for others by yielding them. Pairs of equal shapes
    have one size, found once; a row of the table of sizes is made at a time, and of past
    rows only the step that leads on is kept, in two bits a cell.
    """
    known: dict = {}
    of_left = _shape_numbers(ref, lambda x: x[0], lambda x: x[2], known)
    of_right = _shape_numbers(bone, lambda y: y.key, lambda y: y.kids, known)
    sizes: dict[tuple[int, int], int] = {}

    def match(a: list, b: Bone):
        if a[0] != b.key:
            return 0, []
        left, right = a[2], b.kids
        size, parts = 1, []
        if [x[0] for x in left] == [y.key for y in right]:
            for x, y in zip(left, right):
                got = yield x, y
                size += got[0]
                parts.append(got[1])
            return size, [(a, b), parts]
        n, m = len(left), len(right)
        where: dict[str, list[int]] = {}
        for j, y in enumerate(right):
            where.setdefault(y.key, []).append(j)
        matched, down = [None] * n, [None] * n
        below = np.zeros(m + 1, np.int64)
        for i in range(n - 1, -1, -1):
            x, row = left[i], np.zeros(m, np.int64)
            for j in where.get(x[0], ()):
                y, row[j] = right[j], 1
                if x[2] and y.kids:
                    pair = of_left[id(x)], of_right[id(y)]
                    if pair not in sizes:
                        sizes[pair] = (yield x, y)[0]
                    row[j] = sizes[pair]
            best = np.zeros(m + 1, np.int64)
            best[:m] = np.maximum.accumulate(np.maximum(below[:m], below[1:] + row)[::-1])[::-1]
            matched[i], down[i] = np.packbits((row > 0) & (best[:m] == below[1:] + row)), np.packbits(best[:m] == below[:m])
            below = best
        i = j = 0
        while i < n and j < m:
            bit = 128 >> (j & 7)
            if matched[i][j >> 3] & bit:
                got = yield left[i], right[j]
                size += got[0]
                parts.append(got[1])
                i, j = i + 1, j + 1
            elif down[i][j >> 3] & bit:
                i += 1
            else:
                j += 1
        return size, [(a, b), parts]

    calls, result = [match(ref, bone)], None
    while calls:
        try:
            calls.append(match(*calls[-1].send(result)))
            result = None
        except StopIteration as end:
            calls.pop()
            result = end.value
    out, todo = [], [result[1]] if result[0] else []
    while todo:
        part = todo.pop()
        if part:
            out.append(part[0])
            todo.extend(reversed(part[1]))
    return out


def _numbered(ref: list) -> list[list]:
    """The reference's nodes in page order."""
    out, todo = [], [ref]
    while todo:
        node = todo.pop()
        out.append(node)
        todo.extend(reversed(node[2]))
    return out


def compare(ref: list, page: Bone) -> list[tuple[int, int, int, int]]:
    """(reference node, text checksum, whether in an article element, length outside links) of each text at a matched node."""
    number = {id(n): i for i, n in enumerate(_numbered(ref))}
    sums: dict[tuple[int, int, int], int] = {}
    for a, b in align(ref, page):
        for mark, weight in zip(b.marks, b.weight):
            if mark:
                key = (number[id(a)], mark, a[3])
                sums[key] = sums.get(key, 0) + weight
    return [(*k, v) for k, v in sums.items()]


def _key_kind(key: str) -> int:
    """-1 for what looks like page furniture, 1 for an article element, else 0."""
    tag, _, name = key.partition(".")
    node = Node(tag, name)
    return 1 if _slot_kind(node) >= 0 else -1 if is_chrome(node, False) else 0


def choose_slot(ref: list, varying: dict[int, int]) -> int | None:
    """Number of the reference node that is the content slot, from the text that varies at each node, summed over pages.

    From the root on the heaviest child is entered while it holds most of all text, and an
    article element also with less. Nodes of running text are never entered, nor is a node
    left behind whose heading varies beside the child. None if nothing varies.
    """
    nodes = _numbered(ref)
    number = {id(n): i for i, n in enumerate(nodes)}
    total = [0.0] * len(nodes)
    for i in range(len(nodes) - 1, -1, -1):
        own = varying.get(i, 0) + sum(total[number[id(k)]] for k in nodes[i][2])
        total[i] = own * (FURNITURE if i and _key_kind(nodes[i][0]) < 0 else 1)
    at = 0
    if not total[0]:
        return None
    while _key_kind(nodes[at][0]) < 1:
        kids = [number[id(k)] for k in nodes[at][2] if k[0].partition(".")[0] not in _TEXT_LEVEL - {"td", "tr"}]
        articles = [k for k in kids if _key_kind(nodes[k][0]) == 1 and total[k] >= ENTER_ARTICLE * total[at]]
        heavy = max(articles or kids, key=lambda k: total[k], default=None)
        headings = [number[id(k)] for k in nodes[at][2] if k[0][:2] in ("h1", "h2") and k[0][2] == "."]
        if heavy is None or not articles and (total[heavy] < ENTER * total[0] or any(total[h] for h in headings)):
            break
        at = heavy
    return at


# --- extraction ------------------------------------------------------------------------


def _articles(root: Node) -> list[Node]:
    """Outermost article elements, else elements of the main role, else of an article-like class."""
    groups: tuple[list[Node], list[Node], list[Node]] = ([], [], [])
    todo = [root]
    while todo:
        node = todo.pop()
        kind = _slot_kind(node)
        if kind >= 0:
            groups[kind].append(node)
            if kind == 0:
                continue
        if not is_chrome(node, False):
            todo.extend(c for c in reversed(node.children) if isinstance(c, Node))
    return groups[0] or groups[1][:1] or groups[2][:1]


#: A group's layout ("" for pages of no frequent layout), reference skeleton, template texts by reference node, and slot.
Wrapper = tuple[str, list, dict[int, set[int]], int | None]


def main_text(page: str | None, wrappers: list[Wrapper] | None) -> str:
    """Text of a page under its host's wrappers: its layout's, or all of them where it has none."""
    if not page:
        return ""
    root = parse(page)
    constant: set[int] = set()
    slots: list[Node] = []
    if wrappers:
        bones = skeleton(root)
        layout = layout_of(bones)
        for _, ref, template, slot in [w for w in wrappers if w[0] == layout] or wrappers:
            number = {id(n): i for i, n in enumerate(_numbered(ref))}
            for node, bone in align(ref, bones):
                if number[id(node)] == slot and not slots:
                    slots = bone.nodes
                if same := template.get(number[id(node)]):
                    # a paragraph in an article element is text, however often it comes
                    constant.update(id(n) for n, mark in zip(bone.nodes, bone.marks) if mark in same and not (bone.slot and n.tag in _TEXT_LEVEL))
    if slots and not any(_slot_kind(s) >= 0 for s in slots):
        slots = [a for s in slots for a in _articles(s)] or slots  # the comparison stopped short of an article element
    if not slots or all(id(s) in constant for s in slots):
        slots = _articles(root)
    if id(root) in constant or slots and all(id(s) in constant for s in slots):
        constant.clear()  # the pages of this host are alike: sameness tells nothing
    if not slots:
        slots = [_heaviest(root, constant)]
    out: list[str] = []
    for slot in slots:
        blocks_of(slot, out, constant)
    return "\n".join(out)


def _heaviest(root: Node, constant: set[int]) -> Node:
    """Descend to the deepest node that holds most of the page's varying text outside links; every node is weighed once."""
    weight: dict[int, int] = {}
    chrome: set[int] = set()
    for node in reversed(_in_order(root)):
        weight[id(node)] = sum(
            len(c.strip()) if isinstance(c, str) else 0 if c.tag in _RAW or c.tag == "a" or id(c) in constant or id(c) in chrome else weight[id(c)] for c in node.children
        )
        if is_chrome(node, False):
            chrome.add(id(node))
    node = root
    while True:
        kids = [c for c in node.children if isinstance(c, Node) and c.tag in ("html", "body", "div", "section", "center", "table", "tbody", "tr", "td") and id(c) not in constant and id(c) not in chrome]
        heavy = max(kids, key=lambda c: weight[id(c)], default=None)
        if heavy is None or not weight[id(heavy)] or weight[id(heavy)] < ENTER * weight[id(root)]:
            return node
        node = heavy


def host_of(url: Column) -> Column:
    return F.lower(F.coalesce(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1), F.lit("")))


def _skeletons(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for start in range(0, batch.num_rows, 500):
            part, rows = batch.slice(start, 500), []
            for host, page in zip(part.column("host").to_pylist(), part.column("html").to_pylist()):
                bones = skeleton(parse(page or ""))
                if bones.marks[0]:
                    text = flat(bones)
                    rows.append((host, layout_of(bones), shape(bones), len(_bones(bones)), _digest(text), text))
            names = ["host", "layout", "shape", "n_nodes", "page", "bones"]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.int64() if k == 3 else pa.string()) for k in range(6)], names)


_COMPARED = "host string, group string, node int, mark long, slot int, weight long"


def _compared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    known: dict[str, list] = {}
    for batch in batches:
        for start in range(0, batch.num_rows, 200):
            part = batch.slice(start, 200)
            rows = []
            for host, group, ref, bones in zip(*(part.column(c).to_pylist() for c in ("host", "group", "ref", "bones"))):
                if ref not in known:
                    if len(known) > 1000:
                        known.clear()
                    known[ref] = unpack_ref(ref)
                rows += [(host, group, *found) for found in compare(known[ref], _unpack(bones))]
            kinds = (pa.string(), pa.string(), pa.int32(), pa.int64(), pa.int32(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)], [c.split()[0] for c in _COMPARED.split(", ")])


@F.pandas_udf(IntegerType())
def _slots(ref: pd.Series, varying: pd.Series) -> pd.Series:
    return pd.Series([choose_slot(unpack_ref(r), {int(x["node"]): int(x["weight"]) for x in v}) for r, v in zip(ref, varying)], dtype="Int32")


def induce(pages: DataFrame, *, min_pages: int = MIN_PAGES, share: float = CONSTANT_SHARE) -> DataFrame:
    """(host, wrappers): for each host the layouts' reference skeletons, template texts and slots, as JSON."""
    rows = pages.select(host_of(F.col("url")).alias("host"), "html")
    schema = "host string, layout string, shape string, n_nodes long, page string, bones string"
    bones = materialize(rows.mapInArrow(lean(_skeletons), schema).dropDuplicates(["host", "page"]), "bones")
    enough = (F.col("n") >= min_pages) & (F.col("n") >= F.col("host_n") * (1 - share))
    layouts = bones.groupBy("host", "layout").agg(F.count(F.lit(1)).alias("n"))
    hosts = materialize(layouts.groupBy("host").agg(F.sum("n").alias("host_n")).where(F.col("host_n") >= min_pages), "hosts")
    hosts = broadcast_if(hosts, hosts.count(), 64)
    frequent = materialize(layouts.join(hosts, "host").where(enough).select("host", "layout", F.col("layout").alias("group")), "layouts")
    frequent = broadcast_if(frequent, frequent.count(), 128)
    grouped = bones.join(hosts, "host").join(frequent, ["host", "layout"], "left").withColumn("group", F.coalesce("group", F.lit("")))
    best = (
        grouped.groupBy("host", "host_n", "group", "shape").agg(F.count(F.lit(1)).alias("n"), F.struct(F.count(F.lit(1)), F.max("n_nodes"), F.min("page")).alias("r"))
        .groupBy("host", "host_n", "group").agg(F.sum("n").alias("n"), F.max("r").getField("col3").alias("page")).where(enough)
    )
    refs = materialize(bones.select("host", "page", F.col("bones").alias("ref")).join(materialize(best, "best"), ["host", "page"]), "references")
    size = refs.agg(F.count(F.lit(1)), F.coalesce(F.max(F.length("ref")), F.lit(0))).first()
    limits = broadcast_if(refs.select("host", "group", "n", "host_n"), size[0], 96)
    same = F.col("same") >= F.greatest(F.lit(min_pages), F.when(F.col("slot") == 1, F.col("host_n")).otherwise(F.col("n")) * share)
    counted = (
        grouped.select("host", "group", "bones").join(broadcast_if(refs.select("host", "group", "ref"), *size), ["host", "group"]).mapInArrow(lean(_compared), _COMPARED)
        .groupBy("host", "group", "node", "mark", "slot").agg(F.count(F.lit(1)).alias("same"), F.sum("weight").alias("weight"))
        .join(limits, ["host", "group"]).withColumn("fixed", same)
    )
    # by node: its template texts (a page has few kinds of them), and the weight of all others
    nodes = materialize(
        counted.groupBy("host", "group", "node").agg(F.collect_list(F.when(F.col("fixed"), F.col("mark"))).alias("marks"), F.sum(F.when(F.col("fixed"), 0).otherwise(F.col("weight"))).alias("weight")), "nodes"
    )
    packed = nodes.groupBy("host", "group").agg(F.array_sort(F.collect_list(F.struct("node", F.array_sort("marks").alias("marks"), "weight"))).alias("t"))
    chosen = refs.join(packed, ["host", "group"]).withColumn("slot", _slots("ref", F.transform("t", lambda x: F.struct(x["node"].alias("node"), x["weight"].alias("weight")))))
    template = F.filter("t", lambda x: F.size(x["marks"]) > 0)
    wrappers = chosen.groupBy("host").agg(
        F.to_json(F.array_sort(F.collect_list(F.struct("group", "ref", "slot", F.transform(template, lambda x: x["node"]).alias("nodes"), F.transform(template, lambda x: x["marks"]).alias("marks"))))).alias("wrappers")
    )
    return materialize(wrappers, "wrappers")


def read_wrappers(text: str) -> list[Wrapper]:
    return [(w["group"], unpack_ref(w["ref"]), {node: set(marks) for node, marks in zip(w["nodes"], w["marks"])}, w.get("slot")) for w in json.loads(text)]


def _extracted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    known: dict[str, list[Wrapper]] = {}
    for batch in batches:
        for start in range(0, batch.num_rows, 500):
            part = batch.slice(start, 500)
            texts = []
            for page, wrappers in zip(*(part.column(c).to_pylist() for c in ("html", "wrappers"))):
                if wrappers is not None and wrappers not in known:
                    if len(known) > 1000:
                        known.clear()
                    known[wrappers] = read_wrappers(wrappers)
                texts.append(main_text(page, known[wrappers] if wrappers is not None else None))
            yield pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], ["page_id", "url", "text", "n_chars"])


def extract(pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", min_pages: int = MIN_PAGES, share: float = CONSTANT_SHARE) -> DataFrame:
    """Main text of every page."""
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"))
    wrappers = induce(rows, min_pages=min_pages, share=share)
    size = wrappers.agg(F.count(F.lit(1)), F.coalesce(F.max(F.length("wrappers")), F.lit(0))).first()
    joined = rows.withColumn("__host", host_of(F.col("url"))).join(broadcast_if(wrappers.withColumnRenamed("host", "__host"), *size), "__host", "left")
    return joined.select("page_id", "url", "html", "wrappers").mapInArrow(lean(_extracted), "page_id long, url string, text string, n_chars long")
