"""Main text of web pages by wrapper induction over pages of one host.

All pages are aligned by simple tree matching, each with the reference page of its layout on
its host.  Nodes that match in place and hold the same text on most distinct pages are the
template; nodes that match but differ are slots.  Extraction drops the template, inside marked
regions too, and whatever markup names as navigation, advert, form and so on, and reads the
blocks of the main region.
"""

from __future__ import annotations

import html as entities
import re
from collections import Counter
from urllib.parse import urlsplit

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, batch, small_side, stage_table

#: Labels of so many levels make the layout of a page; blocks below so many are folded.
UPPER, DEEPEST = 4, 100
#: Nodes that a page may have to be a layout's reference, unless all have more.
REFERENCE = 128
#: Lists of children whose lengths multiply to more are aligned by rows of an array: whole, with the same size of the matching.
SMALL_TABLE = 64 * 64
#: Reference pages are broadcast up to so many bytes; beyond it they are joined by host.
REFERENCE_BYTES = 16 << 20
#: Longer class attributes are known by their hash.
LONGEST_LABEL = 64
#: Template texts (16 bytes each) that are broadcast at most; beyond it they are joined by host.
MAX_BROADCAST = 1_000_000

#: Names of the markup language.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre section summary table tbody tfoot thead tr ul caption br".split()
)
CLOSES_P = BLOCK - {"br", "html", "body", "option", "optgroup", "tr", "tbody", "thead", "tfoot", "caption"}
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
DROP = frozenset("head script style noscript template title nav footer aside form button select input textarea iframe svg math canvas object audio video dialog menu datalist label fieldset".split())
DROP_INSIDE = DROP - {"button", "dialog", "label", "fieldset"}
DROP_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar note toolbar".split())
ROLES_INSIDE = DROP_ROLES - {"search", "dialog", "toolbar"}
#: Words of classes and ids: inside a marked region those of menus, headers, footers, sidebars, notices, adverts and reader comments.
COMMENT_WORDS = "comment comments commentlist reply replies respond disqus discussion".split()
WORDS_INSIDE = (
    "ad ads adv advert adverts advertisement advertising adsense adslot sponsor sponsored sponsors promo promos promotion nav navbar navigation menu menus breadcrumb breadcrumbs"
    " sidebar sidebars aside widget widgets header footer cookie cookies consent gdpr notice notices alert alerts popup modal overlay newsletter pagination pager"
).split() + COMMENT_WORDS
DROP_WORDS = (
    "banner banners foot masthead topbar subscribe subscription signup login share sharing social related recommended recommendations popular trending toolbar search form copyright"
    " legal disclaimer hidden skip"
).split() + WORDS_INSIDE
#: Elements that an opening tag closes by itself.
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "optgroup": {"option", "optgroup"}}
FENCES = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table"}, "th": {"table"}, "option": {"select"}, "optgroup": {"select"}}

_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<![^>]*(?:>|\Z)|<\?[^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*)(?:>|\Z)", re.S)
_ATTR = re.compile(r"""(?:^|\s)(class|id|role|hidden|aria-hidden|style)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)
_DROP_NAME, _DROP_INSIDE, _COMMENT = (re.compile(rf"(?:^|[\s_-])(?:{'|'.join(words)})(?=$|[\s_-])", re.I) for words in (DROP_WORDS, WORDS_INSIDE, COMMENT_WORDS))
_MARKED, _DIGITS = re.compile(r"/(?:article|main)(?=[./]|$)"), re.compile(r"\d+")
_RAW_END = {name: re.compile(rf"</{name}\s*/?>", re.I) for name in RAW}


class Node:
    __slots__ = ("children", "label", "name", "off", "off_inside")

    def __init__(self, name: str, label: str, off: bool, off_inside: bool):
        #: off: markup says it is no content; off_inside: if it stands in a marked region.  children: nodes and strings.
        self.name, self.label, self.off, self.off_inside, self.children = name, label, off, off_inside, []

    def out(self, inside: bool) -> bool:
        return self.off_inside if inside else self.off or self.name == "header"


def _attributes(name: str, text: str) -> tuple[str, bool, bool]:
    found = {m[0].lower(): m[1] or m[2] or m[3] for m in _ATTR.findall(text)} if text and not text.isspace() else None
    off, inside = name in DROP, name in DROP_INSIDE
    if not found:
        return name, off, inside
    css = found.get("class", "")
    names = f"{css} {found.get('id', '')}"
    if name == "article":
        off = inside = bool(_COMMENT.search(names))
    elif name not in HEADINGS and name not in ("html", "body", "main"):
        role = found.get("role", "").lower()
        off = off or bool(_DROP_NAME.search(names)) or role in DROP_ROLES
        inside = inside or bool(_DROP_INSIDE.search(names)) or role in ROLES_INSIDE
    if "hidden" in found or found.get("aria-hidden", "").lower() == "true" or "display:none" in found.get("style", "").replace(" ", "").lower():
        off = inside = True
    if len(css) > LONGEST_LABEL:
        css = xxhash.xxh3_64_hexdigest(css)
    return f"{name}.{css}" if css else name, off, inside


def parse(page: str | None) -> Node:
    """A tree of elements; unclosed and stray tags never fail, and take no look at what is not open."""
    root = Node("#", "#", False, False)
    stack, page, at = [root], page or "", 0
    search, count = _TAG.search, Counter()

    def close(k: int) -> None:
        for n in stack[k:]:
            count[n.name] -= 1
        del stack[k:]

    while True:
        m = search(page, at)
        if m is None:
            break
        if m.start() > at:
            stack[-1].children.append(page[at : m.start()])
        at = m.end()
        name = m[2]
        if name is None:
            continue
        name = name.lower()
        if m[1]:
            if not count[name]:
                if name in ("p", "br"):
                    stack[-1].children.append(Node(name, name, False, False))
                continue
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].name == name:
                    close(k)
                    break
                if stack[k].name in ("table", "td", "th") and name not in BLOCK:
                    break
            continue
        if name in CLOSES_P and count["p"]:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].name == "p":
                    close(k)
                    break
                if stack[k].name in BLOCK or stack[k].name in ("td", "th", "button", "object"):
                    break
        if (closed := SIBLINGS.get(name)) is not None and any(count[x] for x in closed):
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].name in FENCES[name]:
                    break
                if stack[k].name in closed:
                    close(k)
                    if name not in ("tr", "optgroup"):
                        break
        node = Node(name, *_attributes(name, m[3]))
        stack[-1].children.append(node)
        if name in VOID or m[3].endswith("/") and name in ("svg", "path"):
            continue
        if name in RAW:
            end = _RAW_END[name].search(page, at)
            at = end.end() if end else len(page)
            continue
        stack.append(node)
        count[name] += 1
    if at < len(page):
        stack[-1].children.append(page[at:])
    return root


def clean(pieces: list[str]) -> str:
    text = "".join(pieces)
    if "&" in text:
        text = entities.unescape(text)
    return " ".join(text.split())


def _below(path: str, depth: int, node: Node) -> tuple[str, int]:
    """Path and depth of a child; blocks below DEEPEST levels, and inline elements, have their parent's."""
    return (f"{path}/{node.label}", depth + 1) if node.name in BLOCK and depth < DEEPEST else (path, depth)


def blocks(node: Node, inside: bool = False, path: str | None = None, depth: int = 0) -> list[tuple[str, str]]:
    """(path of labels, text) of the content blocks below ``node`` in page order; ``path`` and ``depth`` are the node's."""
    out: list[tuple[str, str]] = []
    pieces: list[str] = []

    def flush(path: str) -> None:
        if pieces:
            if text := clean(pieces):
                out.append((path, text))
            pieces.clear()

    path = node.label if path is None else path
    work = [(node, path, depth, iter(node.children), inside)]
    while work:
        here, path, depth, rest, within = work[-1]
        for child in rest:
            if isinstance(child, str):
                pieces.append(child)
                continue
            if child.out(within):
                if child.name in BLOCK:
                    flush(path)
                continue
            if child.name in BLOCK:
                flush(path)
            elif child.name in ("td", "th"):
                pieces.append(" ")
            work.append((child, *_below(path, depth, child), iter(child.children), within or child.name in ("article", "main")))
            break
        else:
            work.pop()
            if here.name in BLOCK:
                flush(path)
    flush(path)
    return out


def regions(root: Node) -> list[tuple[Node, str, int]]:
    """The outermost article and main elements that are content, with their paths and depths."""
    found, work = [], [(root, root.label, 0)]
    while work:
        n, path, depth = work.pop()
        if n.off:
            continue
        if n.name in ("article", "main"):
            found.append((n, path, depth))
            continue
        work.extend((c, *_below(path, depth, c)) for c in reversed(n.children) if isinstance(c, Node))
    return found


def _weights(root: Node) -> dict[int, int]:
    """Characters of text that is no link, of every content node: each node is looked at once."""
    order, work = [], [root]
    while work:
        n = work.pop()
        order.append(n)
        work.extend(c for c in n.children if isinstance(c, Node) and not c.out(False))
    found: dict[int, int] = {}
    for n in reversed(order):
        found[id(n)] = 0 if n.name == "a" else sum(len(c) if isinstance(c, str) else found.get(id(c), 0) for c in n.children)
    return found


def densest(root: Node) -> tuple[Node, str, int]:
    """Without a marked region: go down while one block holds nearly all text that is no link."""
    weight, here = _weights(root), (root, root.label, 0)
    while True:
        node, path, depth = here
        best = max((c for c in node.children if isinstance(c, Node) and not c.out(False)), key=lambda c: weight[id(c)], default=None)
        if best is None or best.name not in BLOCK or best.name in ("p", "ul", "ol", "table", "pre", "blockquote") or not weight[id(best)] or weight[id(best)] < 0.8 * weight[id(node)]:
            return here
        here = (best, *_below(path, depth, best))


def _mark(path: str, text: str) -> int:
    """Hash of a text and where it stands; odd inside a marked region."""
    return (xxhash.xxh3_64_intdigest(f"{path}\0{text}") - (1 << 63)) & ~1 | (_MARKED.search(path) is not None)


def extract(page: str | None, template: frozenset[int] | set[int] = frozenset()) -> str:
    """Main text: blocks joined by line ends, without the template's texts."""
    return _extract(parse(page), template)


def _extract(root: Node, template) -> str:
    """A marked region of which the template would take more than half is read whole: its pages are near copies."""
    found, out = regions(root), []
    for n, path, depth in found or [densest(root)]:
        own = left = blocks(n, bool(found), path, depth)
        if template:
            left = [(p, t) for p, t in own if _mark(p, t) not in template]
            if found and 2 * sum(len(t) for _, t in left) < sum(len(t) for _, t in own):
                left = own
        out += [t for _, t in left]
    return "\n".join(out)


class Shape:
    """A tree for matching: label, own texts, children; inline markup is folded into its block.

    Path and texts are those that ``blocks`` gives.  Blocks below DEEPEST levels count as inline.
    """

    __slots__ = ("children", "label", "path", "size", "texts")

    def __init__(self, node: Node, path: str, inside: bool = False, depth: int = 0):
        self.label, self.path, self.children, self.texts = node.label, path, [], []
        pieces: list[str] = []

        def flush() -> None:
            if text := clean(pieces):
                self.texts.append(text)
            pieces.clear()

        inside = inside or node.name in ("article", "main")
        work = list(reversed(node.children))
        while work:
            c = work.pop()
            if isinstance(c, str):
                pieces.append(c)
            elif c.out(inside):
                if c.name in BLOCK:
                    flush()
            elif c.name in BLOCK and depth < DEEPEST:
                flush()
                self.children.append(Shape(c, f"{path}/{c.label}", inside, depth + 1))
            else:
                if c.name in ("td", "th"):
                    pieces.append(" ")
                work.extend(reversed(c.children))
        flush()
        self.size = 1 + sum(c.size for c in self.children)

    def trimmed(self) -> Shape:
        """This shape as a reference: whole, nothing of it is cut."""
        return self

    def layout(self) -> int:
        """Hash of the labels' paths of the upper levels, without digits; never 0."""
        found, level = set(), [self]
        for _ in range(UPPER):
            level = [c for s in level for c in s.children]
            found.update(s.path for s in level)
        return _mark("", _DIGITS.sub("", "\n".join(sorted(found)))) | 1


class _LongLists:
    """Children of two nodes aligned by rows of an array, in memory of the root of the rows times their length.

    Equal children at both ends are matched first: no other partner gives either of them more, so some
    largest matching has these pairs.  ``size`` gives the matching of two nodes.
    """

    def __init__(self, size):
        self.size, self.kinds, self.known, self.totals, self.vectors = size, {}, {}, {}, {}

    def kind(self, s: Shape) -> int:
        """Equal for trees of the same labels in the same places."""
        if (k := self.known.get(id(s))) is None:
            k = self.known[id(s)] = self.kinds.setdefault((s.label, *map(self.kind, s.children)), len(self.kinds))
        return k

    def _cut(self, x: Shape, y: Shape) -> tuple[int, int]:
        a, b = [self.kind(c) for c in x.children], [self.kind(c) for c in y.children]
        short = min(len(a), len(b))
        head = next((i for i in range(short) if a[i] != b[i]), short)
        return head, next((i for i in range(short - head) if a[-1 - i] != b[-1 - i]), short - head)

    def _gains(self, c: Shape, firsts: list[Shape], which: np.ndarray) -> np.ndarray:
        k = self.kind(c)
        if (row := self.vectors.get(k)) is None:
            if len(self.vectors) >= 64:
                self.vectors.clear()
            each = []
            for d in firsts:
                pair = k, self.kind(d)
                if (one := self.totals.get(pair)) is None:
                    one = self.totals[pair] = c.size if pair[0] == pair[1] else self.size(c, d)
                each.append(one)
            row = self.vectors[k] = np.array(each, np.int64)
        return row[which]

    def solve(self, x: Shape, y: Shape, pairs: list | None = None) -> int:
        """Size of a largest matching of the children; ``pairs`` gets it."""
        head, tail = self._cut(x, y)
        n, m = len(x.children) - tail, len(y.children) - tail
        same = [*range(head)], [*range(head)]
        same = same[0] + [*range(n, n + tail)], same[1] + [*range(m, m + tail)]
        total = sum(x.children[i].size for i in same[0])
        if pairs is not None:
            pairs += [(x.children[i], y.children[j]) for i, j in zip(*same, strict=True)]
        rows, cols = x.children[head:n], y.children[head:m]
        if not rows or not cols:
            return total
        _, at, which = np.unique([self.kind(d) for d in cols], return_index=True, return_inverse=True)
        firsts = [cols[i] for i in at.tolist()]
        self.vectors.clear()  # they are of these columns

        def following(last, c):
            row = np.zeros_like(last)
            np.maximum.accumulate(np.maximum(last[1:], last[:-1] + self._gains(c, firsts, which)), out=row[1:])
            return row

        # Sizes of inner lists are asked for first: they use the vectors too.
        for c in {self.kind(c): c for c in rows}.values():
            for d in firsts:
                pair = self.kind(c), self.kind(d)
                if pair not in self.totals:
                    self.totals[pair] = c.size if pair[0] == pair[1] else self.size(c, d)
        self.vectors.clear()
        step = max(1, int(len(rows) ** 0.5))
        last, held = np.zeros(len(cols) + 1, np.int64), []
        for i, c in enumerate(rows):
            if pairs is not None and i % step == 0:
                held.append(last)
            last = following(last, c)
        total += int(last[-1])
        j = len(cols)
        for block in reversed(range(len(held))):
            low = block * step
            table = [held[block]]
            for c in rows[low : low + step]:
                table.append(following(table[-1], c))
            i = len(table) - 1
            while i and j:
                if table[i][j] == table[i - 1][j]:
                    i -= 1
                elif table[i][j] == table[i][j - 1]:
                    j -= 1
                else:
                    i, j = i - 1, j - 1
                    pairs.append((rows[low + i], cols[j]))
        return total


def match_trees(a: Shape, b: Shape, pairs: list[tuple[Shape, Shape]] | None = None) -> int:
    """Size of a largest top-down matching that keeps order and labels; ``pairs`` gets its nodes."""
    memo: dict[tuple[int, int], list[list[int]]] = {}

    def size(x: Shape, y: Shape) -> int:
        if x.label != y.label:
            return 0
        if not x.children or not y.children:
            return 1
        if len(x.children) * len(y.children) > SMALL_TABLE:
            if (known := sizes.get((id(x), id(y)))) is None:
                known = sizes[id(x), id(y)] = 1 + long.solve(x, y)
            return known
        return 1 + table(x, y)[-1][-1]

    sizes: dict[tuple[int, int], int] = {}
    long = _LongLists(size)

    def table(x: Shape, y: Shape) -> list[list[int]]:
        if (known := memo.get((id(x), id(y)))) is not None:
            return known
        last = [0] * (len(y.children) + 1)
        rows = [last]
        for c in x.children:
            row, best, label, leaf = [0], 0, c.label, not c.children
            for j, d in enumerate(y.children):
                if (up := last[j + 1]) > best:
                    best = up
                if label == d.label and (both := last[j] + (1 if leaf or not d.children else size(c, d))) > best:
                    best = both
                row.append(best)
            rows.append(row)
            last = row
        memo[id(x), id(y)] = rows
        return rows

    total = size(a, b)
    if pairs is not None and total:
        work = [(a, b)]
        while work:
            x, y = work.pop()
            pairs.append((x, y))
            if len(x.children) * len(y.children) > SMALL_TABLE:
                long.solve(x, y, work)
            elif x.children and y.children:
                t, i, j = table(x, y), len(x.children), len(y.children)
                while i and j:
                    if t[i][j] == t[i - 1][j]:
                        i -= 1
                    elif t[i][j] == t[i][j - 1]:
                        j -= 1
                    else:
                        i, j = i - 1, j - 1
                        work.append((x.children[i], y.children[j]))
    long.size = None
    memo.clear()  # the two functions above hold each other, and with them the tables
    return total


def aligned(reference: Shape, page: Shape) -> list[int]:
    """Marks of the page's texts at nodes that the reference's match."""
    pairs: list[tuple[Shape, Shape]] = []
    match_trees(reference, page, pairs)
    return sorted({_mark(y.path, t) for _, y in pairs for t in y.texts})


def host_of(url: str | None) -> str:
    try:
        return urlsplit(url or "").hostname or ""
    except ValueError:
        return ""


def _hosts(pages: DataFrame, *columns: str) -> DataFrame:
    host = F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]+)", 1))
    return pages.select(F.col("page_id").cast("long").alias("page_id"), *columns, host.alias("host"))


def _references(keyed: DataFrame, max_broadcast: int) -> DataFrame:
    """``(host, html)``: the page of most nodes (REFERENCE at most, if there is one) of each layout of each host."""

    def make():
        def step(part):
            shapes = [Shape(parse(p), "#") for p in part.column("html").to_pylist()]
            size = [s.size if s.size <= REFERENCE else -s.size for s in shapes]
            return batch(["host", "page", "layout", "size"], [part.column("host"), part.column("page"), pa.array([s.layout() for s in shapes], pa.int64()), pa.array(size, pa.int64())])

        return step

    pages = arrow_map(keyed.select("host", "page", "html"), make, "host string, page long, layout long, size long", text="html")
    rank = F.shiftleft("size", 40).bitwiseOR(F.col("page").bitwiseAND((1 << 40) - 1))  # of equal sizes the larger hash
    ids = pages.groupBy("host", "layout").agg(F.max_by("page", rank).alias("_page")).select(F.col("host").alias("_host"), "_page").distinct()
    ids, _ = small_side(stage_table(ids, "wrapper-pages"), max_broadcast)
    picked = keyed.join(ids, (F.col("page") == F.col("_page")) & (F.col("host") == F.col("_host")), "left_semi")
    return stage_table(picked.select("host", "page", "html").dropDuplicates(["host", "page"]).select("host", "html"), "wrapper-references")


def templates(pages: DataFrame, max_broadcast: int = MAX_BROADCAST) -> DataFrame:
    """``(host, layout, marks array<long>)``: the texts that are the template of a layout, or (layout 0) of the host.

    Every page is matched against its layout's reference, and the texts at matched nodes are counted
    over all distinct pages; pages of the same content count once, as copies say nothing about a
    template.  A text is constant if more than half of them have it, two at least, and three
    inside a marked region.
    """
    keyed = _hosts(pages, "html").withColumn("page", F.xxhash64("html"))
    refs = _references(keyed, max_broadcast)
    shapes_of = lambda htmls: {s.layout(): s for s in (Shape(parse(x), "#") for x in htmls)}
    names, schema = ["host", "layout", "content", "mark"], "host string, layout long, content long, mark long"

    def counted(part, shapes):
        rows, layouts, contents, marks = [], [], [], []
        for i, (page, known) in enumerate(zip(part.column("html").to_pylist(), shapes, strict=True)):
            root = parse(page)
            shape = Shape(root, "#")
            layout = shape.layout()
            found = [0, *(aligned(known[layout], shape) if layout in known else ())]  # 0 counts the page itself
            rows += [i] * len(found)
            layouts += [layout] * len(found)
            contents += [xxhash.xxh3_64_intdigest(_extract(root, ())) - (1 << 63)] * len(found)
            marks += found
        return batch(names, [part.column("host").take(pa.array(rows, pa.int64())), *(pa.array(x, pa.int64()) for x in (layouts, contents, marks))])

    if (refs.agg(F.sum(F.octet_length("html"))).first()[0] or 0) <= REFERENCE_BYTES and max_broadcast:
        own: dict[str, list] = {}
        for r in refs.collect():
            own.setdefault(r.host, []).append(r.html)
        held = pages.sparkSession.sparkContext.broadcast(own)

        def make():
            parsed: dict[str, dict[int, Shape]] = {}

            def step(part):
                hosts = part.column("host").to_pylist()
                for h in set(hosts) - parsed.keys():
                    parsed[h] = shapes_of(held.value.get(h, ()))
                return counted(part, [parsed[h] for h in hosts])

            return step

        found = arrow_map(keyed.select("host", "html"), make, schema, text="html")
    else:
        both = keyed.select("host", "html").join(refs.groupBy("host").agg(F.collect_list("html").alias("refs")), "host", "left")
        found = arrow_map(both, lambda: lambda part: counted(part, [shapes_of(r or ()) for r in part.column("refs").to_pylist()]), schema, text="html")
    # Sums are taken before each exchange, so a hot host is counted where its pages lie.
    own_rows = stage_table(found.distinct(), "page-marks")
    by_layout = own_rows.groupBy("host", "layout", "mark").agg(F.count("*").alias("k"))
    by_host = own_rows.drop("layout").distinct().groupBy("host", "mark").agg(F.count("*").alias("k")).select("host", F.lit(0).cast("long").alias("layout"), "mark", "k")
    counts = stage_table(by_layout.union(by_host).where("k >= 2"), "mark-counts")
    sizes = counts.where("mark = 0").select("host", "layout", F.col("k").alias("n"))
    constant = counts.where("mark <> 0").where(F.col("k") >= 2 + F.col("mark").bitwiseAND(1)).join(sizes, ["host", "layout"]).where("2 * k > n")
    return constant.groupBy("host", "layout").agg(F.collect_set("mark").alias("marks"))


def main_text(pages: DataFrame, max_broadcast: int = MAX_BROADCAST) -> DataFrame:
    """``pages(page_id, url, html)`` -> ``(page_id, url, text, n_chars)``, one row per row.

    Null or empty html, or a page without content: empty text.  Pages without a host share the
    wrapper of the empty host; a host with one distinct page has no template.
    """
    names, schema = ["page_id", "url", "text", "n_chars"], "page_id long, url string, text string, n_chars long"
    found = stage_table(templates(pages, max_broadcast), "templates")
    keyed = _hosts(pages, "url", "html")
    none: frozenset[int] = frozenset()

    def finish(part, known):
        text = []
        for page, marks in zip(part.column("html").to_pylist(), known, strict=True):
            root = parse(page)
            text.append(_extract(root, marks.get(0, none) | marks.get(Shape(root, "#").layout(), none) if marks else none))
        return batch(names, [part.column("page_id"), part.column("url"), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())])

    if found.agg(F.coalesce(F.sum(F.size("marks")), F.lit(0))).first()[0] <= max_broadcast:
        own: dict[str, dict] = {}
        for r in found.collect():
            own.setdefault(r.host, {})[r.layout] = frozenset(r.marks)
        held = pages.sparkSession.sparkContext.broadcast(own)

        def make():
            return lambda part: finish(part, [held.value.get(h) for h in part.column("host").to_pylist()])

        return arrow_map(keyed, make, schema, text="html")
    joined = keyed.join(found.groupBy("host").agg(F.collect_list(F.struct("layout", "marks")).alias("known")), "host", "left")
    return arrow_map(joined, lambda: lambda part: finish(part, [{k["layout"]: frozenset(k["marks"]) for k in own or ()} for own in part.column("known").to_pylist()]), schema, text="html")
