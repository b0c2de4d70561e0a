"""HTML extraction by wrapper induction.

Pages of one host share one or several templates.  Every distinct page is parsed into a DOM tree and reduced to
its layout: the tree of its containers (``div``, ``article``, ``td`` and the like), where a run of at least RUN equal
neighbours is one repeated node; paragraphs, headings and lists are the text of their container.  Simple tree matching, a
top-down dynamic programme over ordered children that maximises the weight of paired nodes, aligns the layouts of a
host: alike layouts are one template, whose tree grows by the nodes that a layout adds.  Over all distinct pages of a
template the text of every aligned node is counted: a node with the same text on SHARE of its pages is template, the others
are varying slots.  The wrapper is the region of the content: from the root down, as long as one node that is there
once a page holds DOMINANT of the varying text outside links and page furniture.  Every page is then read whole through the
wrapper of its layout, and all text of the region is content, whether it varies or not.

Menus, headers, footers, sidebars, notices, adverts, forms, scripts, styles and reader comments inside the region are left
out by element and, for containers, by role, class and id.  Pages without a wrapper (of no host, of templates with fewer
than LEAST distinct pages, or of a layout without the region) are read by their own marks: ``article`` or ``main`` elements if there
are any, else the whole page.

Text: character references decoded, white space inside a block as one blank, blocks trimmed and joined by a
line feed in page order, nothing else dropped or cut.  A line break element is white space of its block.

Defined cases: null, empty and textless pages give ''; unclosed and wrongly nested tags are repaired in the manner of
browsers, however deep; repeated rows are extracted each; an empty table gives no rows; further columns are left out.
"""

from __future__ import annotations

import hashlib
import html as entities
import pickle
import re
import sys
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .scratch import Workspace

#: The fewest distinct pages of a template that has a wrapper, and the share of pages with equal text that makes a node template.
LEAST, SHARE = 4, 0.8
#: Least share of the nodes of two layouts that pair in one template.
ALIKE = 0.8
#: Share of a node's varying text that leads from it to one of its children.
DOMINANT = 0.6
#: Equal neighbours that are one repeated node.
RUN = 3
#: Pages whose facts are in memory at once.
SLICE = 500
HOST = r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]*)"

# Element names of HTML by their role here.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
RAW = {"script", "style", "textarea", "title", "xmp", "noscript", "iframe", "noembed", "noframes"}
BLOCK = set("""address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer
form h1 h2 h3 h4 h5 h6 header hgroup html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul hr""".split())
OUTSIDE = set("""head script style noscript template iframe object embed nav header footer aside form button select option textarea
input label fieldset svg canvas audio video map menu dialog title""".split())
CONTAINERS = set("html body div section article main nav header footer aside form center fieldset details dialog td".split())
#: Elements whose class, id or role can say that they are no part of the article.
WORDED = CONTAINERS - {"html", "body", "article", "main"} | {"ul", "ol", "dl", "table", "figure", "address", "hgroup"}
#: Containers of page furniture, into which no content region leads.
FURNITURE = {"nav", "header", "footer", "aside", "dialog"}
HEADINGS = set("h1 h2 h3 h4 h5 h6".split())
CLOSES_P = BLOCK - {"td", "th", "tr", "tbody", "thead", "tfoot", "caption", "body", "html"}
#: Words of class, id and role names that mark what is not the article.
OUTSIDE_WORDS = set("""ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner cookie cookies consent gdpr
notice notices alert popup modal overlay newsletter subscribe subscription signup login nav navbar navigation menu menubar breadcrumb
breadcrumbs sidebar aside widget related recommended share sharing social comment comments disqus reply replies respond
footer header masthead topbar toolbar pagination pager skip tags complementary contentinfo search""".split())
_TOKEN = re.compile(r"<!--(?P<note>.*?)(?:-->|\Z)|<(?P<odd>[!?][^>]*)(?:>|\Z)|</(?P<end>[a-zA-Z][^\s>/]*)[^>]*(?:>|\Z)"
                    r"|<(?P<tag>[a-zA-Z][^\s>/]*)(?P<attrs>(?:[^>\"']|\"[^\"]*\"|'[^']*'|[\"'])*?)(?P<shut>/?)(?:>|\Z)|(?P<text>[^<]+|<)", re.S)
_ATTR = re.compile(r"(?:^|\s)(class|id|role|hidden|aria-hidden)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I | re.S)
_WORD = re.compile(r"[a-z]+")
_CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")
_SPACE = re.compile(r"\s+")


class Node:
    """Element of a DOM tree; children are nodes and texts."""

    __slots__ = ("tag", "marks", "kids")

    def __init__(self, tag: str, marks: str = ""):
        self.tag, self.marks, self.kids = tag, marks, []


def parse(page: str) -> Node:
    """DOM tree of a page, unclosed and misplaced tags repaired."""
    root = Node("#page")
    stack, at, size = [root], 0, len(page)
    while at < size:
        m = _TOKEN.match(page, at)
        at = m.end()
        if (text := m["text"]) is not None:
            stack[-1].kids.append(entities.unescape(text) if "&" in text else text)
        elif (tag := m["tag"]) is not None:
            tag = tag.lower()
            if tag in CLOSES_P:
                _close(stack, "p", {"#page", "article", "section", "div", "td", "th", "table", "li", "blockquote", "button", "main", "aside", "nav", "header", "footer"})
            if tag == "li":
                _close(stack, "li", {"ul", "ol", "menu", "#page"})
            elif tag in ("td", "th"):
                _close(stack, "td", {"tr", "table", "#page"}) or _close(stack, "th", {"tr", "table", "#page"})
            elif tag == "tr":
                _close(stack, "tr", {"table", "#page"})
            elif tag in ("dt", "dd"):
                _close(stack, "dt", {"dl", "#page"}) or _close(stack, "dd", {"dl", "#page"})
            elif tag == "option":
                _close(stack, "option", {"select", "#page"})
            node = Node(tag, m["attrs"] or "")
            stack[-1].kids.append(node)
            if tag in RAW and not m["shut"]:
                end = re.compile(rf"</{re.escape(tag)}\s*[^>]*(?:>|\Z)", re.I).search(page, at)
                node.kids.append(page[at: end.start() if end else size])
                at = end.end() if end else size
            elif tag not in VOID and not m["shut"]:
                stack.append(node)
        elif (end := m["end"]) is not None:
            end = end.lower()
            # inline tags do not close blocks; a block's end closes what is open inside it
            stop = {"#page"} if end in BLOCK else BLOCK | {"#page"}
            _close(stack, end, stop - {end})
    return root


def _close(stack: list[Node], tag: str, stop: set[str]) -> bool:
    """Close the nearest open ``tag`` unless an element of ``stop`` is nearer."""
    for k in range(len(stack) - 1, 0, -1):
        if stack[k].tag == tag:
            del stack[k:]
            return True
        if stack[k].tag in stop:
            return False
    return False


def outside(node: Node, in_article: bool) -> bool:
    """Whether an element is no part of the article by its name, role or class."""
    if node.tag in OUTSIDE:
        return not (node.tag == "header" and in_article)
    if node.marks:
        for m in _ATTR.finditer(node.marks):
            name, value = m[1].lower(), m[2] or m[3] or m[4] or ""
            if name == "hidden" or name == "aria-hidden" and value == "true":
                return True
            if name in ("class", "id", "role") and node.tag in WORDED \
                    and OUTSIDE_WORDS & set(_WORD.findall(_CAMEL.sub(" ", value).lower())):
                return True
    return False


def blocks(root: Node, region: list[Node] | None = None) -> list[str]:
    """Texts of the article's blocks in page order: of the region's nodes, or of what the page itself marks."""
    tops = _articles(root) if region is None else region
    out: list[str] = []
    line: list[str] = []

    def flush() -> None:
        text = _SPACE.sub(" ", "".join(line)).strip()
        line.clear()
        if text:
            out.append(text)

    def walk(node: Node, in_article: bool) -> None:
        # iterative, so that deep pages need no deep stack
        todo: list = [(node, in_article, iter(node.kids))]
        while todo:
            node, in_article, kids = todo[-1]
            for kid in kids:
                if isinstance(kid, str):
                    line.append(kid)
                    continue
                if kid.tag == "br":
                    line.append(" ")
                    continue
                if kid.tag in BLOCK:
                    flush()
                if outside(kid, in_article):
                    continue
                todo.append((kid, in_article or kid.tag in ("article", "main"), iter(kid.kids)))
                break
            else:
                todo.pop()
                if node.tag in BLOCK:
                    flush()

    for top in tops or [root]:
        walk(top, bool(tops) and top.tag not in ("#page", "html", "body"))
        flush()
    return out


def _articles(root: Node) -> list[Node]:
    """Outermost article elements outside menus and the like, else main elements."""
    for wanted in ("article", "main"):
        found, todo = [], [root]
        while todo:
            node = todo.pop()
            if node.tag == wanted:
                found.append(node)
                continue
            todo += [kid for kid in reversed(node.kids) if isinstance(kid, Node) and not outside(kid, False)]
        if found:
            return found
    return []


# --- layouts and their alignment -----------------------------------------------------------------

class Layout:
    """Container tree of a page in preorder: ``names`` (tag, classes, kinds of text), ``parents``, and per node the DOM nodes it
    stands for.  Texts and amounts of text outside links belong to the container that directly holds them."""

    __slots__ = ("names", "parents", "nodes", "texts", "masses")

    def __init__(self) -> None:
        self.names: list[tuple] = []
        self.parents: list[int] = []
        self.nodes: list[list[Node]] = []
        self.texts: list[str] = []
        self.masses: list[int] = []

    @property
    def signature(self) -> int:
        return _long("\0".join(f"{p} {len(nodes) >= RUN} {n}" for n, p, nodes in zip(self.names, self.parents, self.nodes)))


def _classes(node: Node) -> tuple:
    if "class" not in node.marks:
        return ()
    return tuple(sorted({w for m in _ATTR.finditer(node.marks) if m[1].lower() == "class" for w in _WORD.findall((m[2] or m[3] or m[4] or "").lower())}))


class _Part:
    """Container of a page while its layout is made."""

    __slots__ = ("node", "kids", "kinds", "text", "mass", "key")

    def __init__(self, node: Node):
        self.node, self.kids, self.kinds, self.text, self.mass, self.key = node, [], set(), [], 0, 0


def _parts(root: Node) -> list[_Part]:
    """Containers of a page, parents before children, with what they directly hold."""
    every = [_Part(root)]
    todo: list[tuple[Node, _Part, bool]] = [(root, every[0], False)]
    while todo:
        node, part, linked = todo.pop()
        deeper = []
        for kid in node.kids:
            if isinstance(kid, str):
                part.text.append(kid)
                if not linked:
                    part.mass += len(kid) - kid.count(" ")
            elif kid.tag in CONTAINERS:
                inner = _Part(kid)
                part.kids.append(inner)
                every.append(inner)
                deeper.append((kid, inner, False))
            elif kid.tag not in RAW and kid.tag != "head":
                part.kinds.add("h" if kid.tag in HEADINGS else "p" if kid.tag == "p" else "l" if kid.tag in ("ul", "ol", "li") else "")
                deeper.append((kid, part, linked or kid.tag == "a"))
        todo += reversed(deeper)
    return every


def layout(root: Node) -> Layout:
    """The layout of a page."""
    every = _parts(root)
    for part in reversed(every):
        name = (part.node.tag, _classes(part.node), "".join(sorted(part.kinds)))
        part.key = hash((name, tuple(k.key for k in part.kids)))
        part.kinds = name
    out = Layout()
    todo = [([every[0]], -1)]
    while todo:
        group, parent = todo.pop()
        at = len(out.names)
        first = group[0]
        out.names.append(first.kinds)
        out.parents.append(parent)
        out.nodes.append([p.node for p in group])
        out.texts.append(" ".join(" ".join(p.text) for p in group))
        out.masses.append(sum(p.mass for p in group))
        runs: list[list[_Part]] = []
        for kid in first.kids:
            if runs and runs[-1][0].key == kid.key:
                runs[-1].append(kid)
            else:
                runs.append([kid])
        below = [r for run in runs for r in ([run] if len(run) >= RUN else [[k] for k in run])]
        if len(group) > 1:
            # what repeats is one node with all that is below it
            for part in group:
                inside = list(part.kids)
                while inside:
                    kid = inside.pop()
                    out.texts[at] += " " + " ".join(kid.text)
                    out.masses[at] += kid.mass
                    inside += kid.kids
            below = []
        todo += [(r, at) for r in reversed(below)]
    return out


class Tree:
    """Names and ordered children of a layout or of a template."""

    def __init__(self, names: list[tuple], parents: list[int], repeated: list[bool]):
        self.names, self.parents, self.repeated = list(names), list(parents), list(repeated)
        self.kids: list[list[int]] = [[] for _ in names]
        for k, p in enumerate(parents):
            if p >= 0:
                self.kids[p].append(k)

    def adopt(self, name: tuple, parent: int, after: int | None, repeated: bool) -> int:
        """A new node below ``parent``, behind its child ``after`` (None: first)."""
        k = len(self.names)
        self.names.append(name)
        self.parents.append(parent)
        self.repeated.append(repeated)
        self.kids.append([])
        self.kids[parent].insert(0 if after is None else self.kids[parent].index(after) + 1, k)
        return k


def tree_match(a: Tree, b: Tree) -> tuple[float, dict[int, int]]:
    """Simple tree matching: (paired nodes, {node of b: node of a}) of the alignment with the largest weight.

    Nodes pair if their tags are equal and their parents pair; order is kept.  A pair weighs 1, and a little more where
    classes and kinds of text agree too, which settles ties."""
    limit = sys.getrecursionlimit()
    sys.setrecursionlimit(max(limit, 10 * (len(a.names) + len(b.names)) + 1000))
    try:
        known: dict[tuple[int, int], tuple[float, list]] = {}

        def weigh(x: int, y: int) -> tuple[float, list]:
            if a.names[x][0] != b.names[y][0]:
                return 0.0, []
            if (x, y) not in known:
                p, q = a.kids[x], b.kids[y]
                best = [[0.0] * (len(q) + 1) for _ in range(len(p) + 1)]
                for i, u in enumerate(p, 1):
                    for j, v in enumerate(q, 1):
                        best[i][j] = max(best[i - 1][j], best[i][j - 1], best[i - 1][j - 1] + weigh(u, v)[0])
                pairs, i, j = [], len(p), len(q)
                while i and j:
                    if best[i][j] == best[i - 1][j]:
                        i -= 1
                    elif best[i][j] == best[i][j - 1]:
                        j -= 1
                    else:
                        i, j = i - 1, j - 1
                        pairs.append((p[i], q[j]))
                same = 0.05 * (a.names[x][1] == b.names[y][1]) + 0.05 * (a.names[x][2] == b.names[y][2])
                known[x, y] = 1 + same + best[len(p)][len(q)], pairs
            return known[x, y]

        weigh(0, 0)
        found, todo = {}, [(0, 0)] if (0, 0) in known else []
        while todo:
            x, y = todo.pop()
            found[y] = x
            todo += known[x, y][1]
        return len(found), found
    finally:
        sys.setrecursionlimit(limit)


def templates(layouts: list[tuple[int, int, Tree]]) -> tuple[dict[int, tuple[int, list[int]]], list[Tree]]:
    """({signature: (template, template node of every layout node)}, trees) of a host from (pages, signature, tree).

    In order of pages a layout joins the template it is most alike, or begins one; nodes that the template lacks are
    added to its tree, so that every node of every layout has its place."""
    trees: list[Tree] = []
    leading: list[int] = []  # nodes of each template's first layout
    found = {}
    for _, signature, tree in sorted(layouts, key=lambda r: (-r[0], r[1])):
        best, chosen, pairs = 0.0, None, {}
        for k, other in enumerate(trees):
            size = (len(tree.names) + leading[k]) / 2
            if min(len(tree.names), leading[k]) < ALIKE * size:
                continue
            paired, mapping = tree_match(other, tree)
            if paired / size >= max(ALIKE, best):
                best, chosen, pairs = paired / size, k, mapping
        if chosen is None:
            found[signature] = len(trees), list(range(len(tree.names)))
            trees.append(Tree(tree.names, tree.parents, tree.repeated))
            leading.append(len(tree.names))
            continue
        target, place = trees[chosen], [0] * len(tree.names)
        for y in range(len(tree.names)):  # parents before children
            if y in pairs:
                place[y] = pairs[y]
                target.repeated[place[y]] |= tree.repeated[y]
            else:
                p = place[tree.parents[y]]
                before = [place[z] for z in tree.kids[tree.parents[y]] if z < y and target.parents[place[z]] == p]
                place[y] = target.adopt(tree.names[y], p, before[-1] if before else None, tree.repeated[y])
        found[signature] = chosen, place
    return found, trees


def content_region(tree: Tree, varying: dict[int, int]) -> int | None:
    """Node of a template that holds the content, from the amounts of varying text of its nodes; None without any."""
    amount = [0 if name[0] in FURNITURE else varying.get(k, 0) for k, name in enumerate(tree.names)]
    for k in reversed(range(len(tree.names))):  # children come after their parents
        if tree.parents[k] >= 0 and tree.names[k][0] not in FURNITURE:
            amount[tree.parents[k]] += amount[k]
    if not amount[0]:
        return None
    now = 0
    while True:
        once = [k for k in tree.kids[now] if not tree.repeated[k] and tree.names[k][0] not in FURNITURE]
        best = max(once, key=lambda k: amount[k], default=None)
        if best is None or amount[best] < DOMINANT * amount[now]:
            return now
        now = best


def induce(pages: list[str]) -> dict[int, int]:
    """{signature: region's node} of distinct pages of one host: in memory what ``wrappers`` makes of tables."""
    layouts = [layout(parse(p)) for p in set(pages)]
    counted: dict[int, list] = {}
    for x in layouts:
        counted.setdefault(x.signature, [0, x])[0] += 1
    known, trees = templates([(n, sign, _tree(x)) for sign, (n, x) in counted.items()])
    slots: dict[tuple[int, int], dict[str, list[int]]] = {}
    size = dict.fromkeys(range(len(trees)), 0)
    for x in layouts:
        template, place = known[x.signature]
        size[template] += 1
        for k, text in enumerate(x.texts):
            slot = slots.setdefault((template, place[k]), {}).setdefault(_SPACE.sub(" ", text).strip(), [0, 0])
            slot[0] += 1
            slot[1] += x.masses[k]
    varying: dict[int, dict[int, int]] = {}
    for (template, k), by_text in slots.items():
        n, most = sum(c for c, _ in by_text.values()), max(c for c, _ in by_text.values())
        if most < LEAST or most < SHARE * n:
            varying.setdefault(template, {})[k] = sum(m for _, m in by_text.values())
    return _regions(known, trees, varying, {t for t, n in size.items() if n >= LEAST})


def _regions(known: dict, trees: list[Tree], varying: dict[int, dict[int, int]], usable: set[int]) -> dict[int, int]:
    region = {t: content_region(trees[t], varying.get(t, {})) for t in usable}
    return {sign: place.index(region[t]) for sign, (t, place) in known.items() if region.get(t) is not None and region[t] in place}


def _tree(x: Layout) -> Tree:
    return Tree(x.names, x.parents, [len(n) >= RUN for n in x.nodes])


def _hash(text: str, size: int) -> bytes:
    return hashlib.blake2b(text.encode("utf-8", "surrogatepass"), digest_size=size).digest()


def _long(text: str) -> int:
    return int.from_bytes(_hash(text, 8), "big", signed=True)


# --- wrappers of all hosts -----------------------------------------------------------------------

FACTS = "host string, h1 bigint, h2 bigint, signature bigint, layout binary, texts array<bigint>, masses array<bigint>"
LAYOUTS = "host string, signature bigint, template int, place array<int>, tree binary"


def _facts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Layout of every page with hashes and amounts of its nodes' texts."""
    for batch in batches:
        for at in range(0, batch.num_rows, SLICE):
            part = batch.slice(at, SLICE)
            signatures, trees, texts, masses = [], [], [], []
            for page in part.column("html").to_pylist():
                x = layout(parse(page))
                signatures.append(x.signature)
                trees.append(pickle.dumps((x.names, x.parents, [len(n) >= RUN for n in x.nodes])))
                texts.append([_long(_SPACE.sub(" ", t).strip()) for t in x.texts])
                masses.append(x.masses)
            yield pa.RecordBatch.from_arrays(
                [part.column("host"), part.column("h1"), part.column("h2"), pa.array(signatures, pa.int64()), pa.array(trees, pa.binary()),
                 pa.array(texts, pa.list_(pa.int64())), pa.array(masses, pa.list_(pa.int64()))],
                names=["host", "h1", "h2", "signature", "layout", "texts", "masses"])


def _grouper(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Templates of each host; the first row of a template carries its tree."""
    for batch in batches:
        for r in batch.to_pylist():
            known, trees = templates([(k["n"], k["signature"], Tree(*pickle.loads(k["layout"]))) for k in r["layouts"]])
            told: set[int] = set()
            packed = [None if t in told or told.add(t) else pickle.dumps((trees[t].names, trees[t].parents, trees[t].repeated)) for t, _ in known.values()]
            yield pa.RecordBatch.from_arrays(
                [pa.array([r["host"]] * len(known), pa.string()), pa.array(list(known), pa.int64()), pa.array([t for t, _ in known.values()], pa.int32()),
                 pa.array([p for _, p in known.values()], pa.list_(pa.int32())), pa.array(packed, pa.binary())],
                names=["host", "signature", "template", "place", "tree"])


def _binder(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        hosts, made = [], []
        for r in batch.to_pylist():
            trees = {k["template"]: Tree(*pickle.loads(k["tree"])) for k in r["known"] if k["tree"] is not None}
            known = {k["signature"]: (k["template"], k["place"]) for k in r["known"]}
            varying: dict[int, dict[int, int]] = {}
            size: dict[int, int] = {}
            for c in r["slots"]:
                size[c["template"]] = max(size.get(c["template"], 0), c["pages"])
                if c["most"] < LEAST or c["most"] < SHARE * c["pages"]:
                    varying.setdefault(c["template"], {})[c["node"]] = c["mass"]
            regions = _regions(known, [trees[t] for t in range(len(trees))], varying, {t for t, n in size.items() if n >= LEAST})
            if regions:
                hosts.append(r["host"])
                made.append(pickle.dumps(regions))
        yield pa.RecordBatch.from_arrays([pa.array(hosts, pa.string()), pa.array(made, pa.binary())], names=["host", "wrapper"])


def wrappers(space: Workspace, pages: DataFrame) -> DataFrame:
    """(host, wrapper) from all distinct pages of every host.

    Rows are one a page and node at most, counted by (host, template, node, text) before anything is gathered; what one task
    gathers is a host's distinct layouts and template nodes."""
    every = pages.where("host <> '' AND html IS NOT NULL").select("host", F.xxhash64(F.lit(1), "html").alias("h1"), F.xxhash64(F.lit(2), "html").alias("h2"), "html")
    facts = space.put(every.mapInArrow(_facts, FACTS).groupBy("host", "h1", "h2").agg(
        *[F.first(c).alias(c) for c in ("signature", "layout", "texts", "masses")]), "facts")
    kinds = facts.groupBy("host", "signature").agg(F.count(F.lit(1)).alias("n"), F.first("layout").alias("layout"))
    known = space.put(kinds.groupBy("host").agg(F.collect_list(F.struct("n", "signature", "layout")).alias("layouts")).mapInArrow(_grouper, LAYOUTS), "templates")
    zipped = F.explode(F.arrays_zip("place", "texts", "masses")).alias("x")
    nodes = facts.join(known.select("host", "signature", "template", "place"), ["host", "signature"]).select("host", "template", zipped)
    texts = nodes.groupBy("host", "template", F.col("x.place").alias("node"), F.col("x.texts").alias("text")).agg(
        F.count(F.lit(1)).alias("n"), F.sum("x.masses").alias("mass"))
    slots = texts.groupBy("host", "template", "node").agg(F.sum("n").alias("pages"), F.max("n").alias("most"), F.sum("mass").alias("mass"))
    of_host = slots.groupBy("host").agg(F.collect_list(F.struct("template", "node", "pages", "most", "mass")).alias("slots"))
    kept = known.groupBy("host").agg(F.collect_list(F.struct("signature", "template", "place", "tree")).alias("known"))
    made = space.put(of_host.join(kept, "host").select("host", "slots", "known").mapInArrow(_binder, "host string, wrapper binary"), "wrappers")
    space.drop("facts", "templates")
    return made


def _extractor(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    known: dict[str, dict[int, int]] = {}
    for batch in batches:
        found = []
        for host, wrapper, page in zip(*(batch.column(c).to_pylist() for c in ("host", "wrapper", "html"))):
            if not page:
                found.append("")
                continue
            regions: dict[int, int] = {}
            if wrapper is not None:
                if host not in known:
                    if len(known) > 1000:
                        known.clear()
                    known[host] = pickle.loads(wrapper)
                regions = known[host]
            found.append("\n".join(read(page, regions)))
        yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(found, pa.string()),
                                          pa.array([len(t) for t in found], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def read(page: str, regions: dict[int, int]) -> list[str]:
    """Blocks of a page through a host's wrapper."""
    root = parse(page)
    if regions:
        x = layout(root)
        at = regions.get(x.signature)
        if at is not None:
            return blocks(root, x.nodes[at])
    return blocks(root)


def extract(spark: SparkSession, pages: DataFrame) -> DataFrame:
    """pages(page_id, url, html) -> page_id, url, text, n_chars.

    The wrappers are a written table, one short row per host: shipped to the pages while small, joined by
    shuffle beyond that.
    """
    space = Workspace(spark, "html")
    pages = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"),
                         F.lower(F.regexp_extract(F.coalesce(F.col("url").cast("string"), F.lit("")), HOST, 1)).alias("host"))
    made = wrappers(space, pages)
    return pages.join(made, "host", "left").select("host", "wrapper", "page_id", "url", "html").mapInArrow(
        _extractor, "page_id bigint, url string, text string, n_chars bigint")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(spark, spark.read.parquet(f"{sf_dir}/pages.parquet"))
