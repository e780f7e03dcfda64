"""Operator 1: main content of pages by wrapper induction over the pages of a host.

The pages of a host are parted by layout, a set of hashed tag paths: layouts, commonest first, join the first part whose first layout
shares ``NEAR`` of the paths, else begin one; a part of a single page joins the most similar larger one.  Every page is
aligned with the scaffold page of its part by simple tree matching, with a bonus where texts agree.  The scaffold has the layout that has most of
the paths that over half of the part's pages have and fewest others, so a null, erroneous or unlike page costs no other page its template.
Over the distinct pages of the part (those of equal texts throughout count once), a scaffold node is constant if at least ``SEEN`` of
them have it and at least ``SAME`` of those share one text there, or a few that take turns, as navigation, advertisements and footers
do: each on two pages and on one in ``FEW`` at least.  If even at the node that repeats least, where the story should be, over ``TWINS`` of the
pages repeat a text, copies of stories are many; then all texts of a node that takes turns must be fewer than half its pages.  A constant
node is template.  All other text, of varying nodes and of nodes that align with none, is content.

Aligning is a step for each page on its own; what is gathered is one row for each host, part, node and distinct text, combined before it is sent, and
for a host its distinct layouts, which ``LEVELS`` and ``SIBLINGS`` keep few.  A host of millions of pages is therefore no larger task than a small one.

Defined results: a page of a host with one page is all content; null and empty html have no nodes and the content ''; pages with a null
id get no alignment and are left out, rows that share an id are aligned each; a null or malformed url is the host ''; unclosed tags end with their parent.
Pages of any length, depth and width are read and aligned whole.  Ties: of equal layouts and equal scaffolds the smallest page id, of
equal alignments the one that leaves out the later child of the scaffold.  Equal pages count once for the template and each get a row.  An empty table gives an
empty result.  Further columns, whatever their names, are not looked at.
"""

from __future__ import annotations

import hashlib
import html as htmllib
import re
import zlib
from collections import Counter, defaultdict
from collections.abc import Generator, Iterator
from functools import lru_cache
from math import isqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.llm import textkern as K
from linkloom.llm.common import broadcast_up_to, cut, table, written

#: Tables of the pairs of two lists of children beyond this size go row by row in numpy, to the same result.
WIDE = 4096
#: A text that no more pairs of subtrees share is left out of their classes there, to the same result.
RARE = 64
#: Weights of pairs of subtrees that are remembered; more are found again.
MEMO = 1 << 20
SAME, SEEN = 0.5, 0.5
#: A text that takes turns is on at least one page in so many, so no more than these can take turns.
FEW = 100
TWINS = 0.25
#: Layouts see elements down to this level, and of a parent's children of one tag so many.
LEVELS, SIBLINGS, NEAR = 5, 6, 0.5
#: Scaffolds of all hosts together are broadcast up to this size, other rows by host up to this number; beyond, pages are shuffled by host.
BROADCAST_BYTES = 64 << 20
BROADCAST_HOSTS = 500_000
PIECE = re.compile(r"<!--.*?(?:-->|$)|<(script|style)\b[^>]*>.*?(?:</\1\s*>|$)|<(/?)([a-zA-Z][a-zA-Z0-9]*)[^>]*?(/?)>|<[!?][^>]*>", re.S | re.I)
UNCLOSED = re.compile(r"<!--(?!.*-->$)|<(script|style)\b(?!.*</\1\s*>$)", re.S | re.I)
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
#: A tag that opens closes these open ones.
CLOSES = {"p": {"p"}, "li": {"li"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "div": {"p"}, "article": {"p"}, "footer": {"p"}, "ul": {"p"}, "nav": {"p"}, "h1": {"p"}, "h2": {"p"}}
SLOT = "array<struct<node:int,text:string>>"


class Node:
    __slots__ = ("tag", "kids", "text", "no", "size")

    def __init__(self, tag: str):
        self.tag, self.kids, self.text, self.no, self.size = tag, [], "", -1, 1


def dom(html: str | None) -> Node:
    """Element tree; a node's text is what stands directly in it, blanks folded.  Nodes are numbered in document order."""
    root = Node("#")
    stack, parts, at = [root], {}, 0
    opened: Counter = Counter()

    def add(raw: str) -> None:
        if raw and not raw.isspace():
            parts.setdefault(id(stack[-1]), (stack[-1], []))[1].append(raw)

    html = html or ""
    last, hidden = html.rfind(">") + 1, False  # what follows the last > holds no whole tag
    for m in PIECE.finditer(html, 0, last):
        hidden = m.end() == last and bool(UNCLOSED.match(m.group()))
        add(html[at : m.start()])
        at = m.end()
        if m.group(1):
            stack[-1].kids.append(Node(m.group(1).lower()))
        elif m.group(3):
            tag = m.group(3).lower()
            if m.group(2):
                while opened[tag]:  # some node on the stack has this tag: it and all inside it end here
                    top = stack.pop().tag
                    opened[top] -= 1
                    if top == tag:
                        break
            else:
                while len(stack) > 1 and stack[-1].tag in CLOSES.get(tag, ()):
                    opened[stack.pop().tag] -= 1
                node = Node(tag)
                stack[-1].kids.append(node)
                if not (m.group(4) or tag in VOID):
                    stack.append(node)
                    opened[tag] += 1
    add("" if hidden else html[at:])
    for node, raws in parts.values():
        node.text = " ".join(htmllib.unescape(" ".join(raws)).split())
    for no, node in enumerate(walk(root)):
        node.no = no
    return root


def walk(root: Node) -> Iterator[Node]:
    stack = [root]
    while stack:
        node = stack.pop()
        yield node
        stack.extend(reversed(node.kids))


class Pairing:
    """Two trees as classes of subtrees that align alike with whatever the other tree has.

    Only nodes whose tag path the other tree has can align, and of texts only those that the other tree has on the same path count; subtrees that agree in
    these are one class.  ``weight`` is the weight of the best alignment of two classes, ``chosen`` the pairs of children, by place, of that alignment.
    """

    def __init__(self, a: Node, b: Node):
        nodes, paths, ids = (list(walk(a)), list(walk(b))), ([], []), {}
        for seen, path in zip(nodes, paths):
            path.extend([0] * len(seen))
            for x in seen:
                for kid in x.kids:
                    path[kid.no] = ids.setdefault((path[x.no], kid.tag), len(ids) + 1)
        both = set(paths[0]) & set(paths[1])
        texts = [{(path[x.no], x.text) for x in seen if x.text} for seen, path in zip(nodes, paths)]
        shared = {key: no for no, key in enumerate(texts[0] & texts[1])}
        self.ids: dict[tuple, int] = {}
        self.path, self.text, self.kids, self.own = [], [], [], []
        self.memo: dict[tuple[int, int], int] = {}
        self.places: dict[tuple[int, int], list] = {}
        self.nodes, self.kind = [], []
        for seen, path in zip(nodes, paths):
            kept, kind = [()] * len(seen), [-1] * len(seen)
            for x in reversed(seen):
                p = path[x.no]
                if p in both:
                    kept[x.no] = own = [kid for kid in x.kids if path[kid.no] in both] if x.kids else ()
                    kind[x.no] = self.intern(p, shared.get((p, x.text), -1) if x.text else -1, tuple([kind[kid.no] for kid in own]))
            self.nodes.append(kept)
            self.kind.append(kind)

    def intern(self, path: int, text: int, kids: tuple[int, ...]) -> int:
        """Class of a path, a shared text or -1, and classes of children; children have smaller classes."""
        c = self.ids.setdefault((path, text, kids), len(self.path))
        if c == len(self.path):
            self.path.append(path)
            self.text.append(text)
            self.kids.append(kids)
            self.own.append(2 + (text >= 0) + sum([self.own[kid] for kid in kids]))
        return c

    def top(self, x: int, y: int) -> int:
        return 2 + (self.text[x] >= 0 and self.text[x] == self.text[y])

    def known(self, x: int, y: int) -> int | None:
        if x == y:
            return self.own[x]
        if not self.kids[x] or not self.kids[y]:
            return self.top(x, y)
        return self.memo.get((x, y))

    def weight(self, x: int, y: int) -> int:
        got = self.known(x, y)
        return self.drive(self._weigh(x, y)) if got is None else got

    def drive(self, steps: Generator):
        """Result of a generator that yields the pairs whose weight it needs; depth costs no stack."""
        stack, got = [steps], None
        while stack:
            try:
                x, y = stack[-1].send(got)
                stack.append(self._weigh(x, y))
                got = None
            except StopIteration as end:
                stack.pop()
                got = end.value
        return got

    def _weigh(self, x: int, y: int) -> Generator:
        """Equal classes at either end of both lists align with each other in some best alignment: nothing else weighs more for either."""
        a, b, total = self.kids[x], self.kids[y], self.top(x, y)
        head = ends(a, b)
        tail = ends(a[head:][::-1], b[head:][::-1])
        m, n = len(a) - tail, len(b) - tail
        total += sum([self.own[c] for c in a[:head] + a[m:]])
        if head < m and head < n:
            total += (yield from self._table(a[head:m], b[head:n])).best()
        if len(self.memo) >= MEMO:
            self.memo.clear()
        self.memo[x, y] = total
        return total

    def chosen(self, x: int, y: int) -> list[tuple[int, int]]:
        """Here only the heads go in advance: ends would align with the first of equals, not the last."""
        if x == y:
            return [(k, k) for k in range(len(self.kids[x]))]
        if (x, y) not in self.places:
            a, b = self.kids[x], self.kids[y]
            head = ends(a, b)
            places = [(k, k) for k in range(head)]
            if head < len(a) and head < len(b):
                best = self.weight(x, y) - self.top(x, y) - sum([self.own[c] for c in a[:head]])
                places += [(head + i, head + j) for i, j in self.drive(self._table(a[head:], b[head:])).trace(best)]
            self.places[x, y] = places
        return self.places[x, y]

    def _table(self, a: tuple[int, ...], b: tuple[int, ...]) -> Generator:
        one, two = sorted(set(a)), sorted(set(b))
        if len(a) * len(b) <= WIDE:
            weights = {}
            for x in one:
                for y in two:
                    if self.path[x] == self.path[y]:
                        got = self.known(x, y)
                        weights[x, y] = (yield x, y) if got is None else got
            return Small(a, b, weights)
        # texts that few pairs share are erased, so that few classes remain; pairs that share one of them are weighed by themselves
        has = [defaultdict(list), defaultdict(list)]
        for own, classes in zip(has, (one, two)):
            for x in classes:
                for text in {self.text[c] for c in self.inside(x)} - {-1}:
                    own[text].append(x)
        meet = {t: len(has[0].get(t, ())) * len(has[1].get(t, ())) for t in has[0].keys() | has[1].keys()}
        rare, apart = {t for t, n in meet.items() if n <= RARE}, defaultdict(dict)
        for t in rare:
            for x in has[0].get(t, ()):
                for y in has[1].get(t, ()):
                    if self.path[x] == self.path[y] and y not in apart[x]:
                        got = self.known(x, y)
                        apart[x][y] = (yield x, y) if got is None else got
        bare = {x: self.erased(x, rare) for x in {*one, *two}}
        rows, columns = sorted({bare[x] for x in one}), sorted({bare[y] for y in two})
        base = np.zeros((len(rows), len(columns)), np.int32)
        for i, x in enumerate(rows):
            for j, y in enumerate(columns):
                if self.path[x] == self.path[y]:
                    got = self.known(x, y)
                    base[i, j] = (yield x, y) if got is None else got
        at = {y: j for j, y in enumerate(columns)}
        row_of = {x: i for i, x in enumerate(rows)}
        return Wide(a, b, base, [row_of[bare[x]] for x in a], [at[bare[y]] for y in b], apart)

    def inside(self, x: int) -> set[int]:
        found, todo = {x}, [x]
        while todo:
            for c in self.kids[todo.pop()]:
                if c not in found:
                    found.add(c)
                    todo.append(c)
        return found

    def erased(self, x: int, texts: set[int]) -> int:
        """Class of x without these texts."""
        to: dict[int, int] = {}
        for c in sorted(self.inside(x)):
            to[c] = self.intern(self.path[c], -1 if self.text[c] in texts else self.text[c], tuple([to[kid] for kid in self.kids[c]]))
        return to[x]


def ends(a: tuple[int, ...], b: tuple[int, ...]) -> int:
    """Length of what two lists begin with alike."""
    return next((k for k, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))


class Small:
    """Table of best weights of the first i and j children."""

    def __init__(self, a: tuple[int, ...], b: tuple[int, ...], weights: dict[tuple[int, int], int]):
        self.m, self.n = len(a), len(b)
        self.rows = [[0] * (self.n + 1)]
        for x in a:
            above, row, left = self.rows[-1], [0], 0
            for j, y in enumerate(b):
                left = max(left, above[j + 1], above[j] + weights.get((x, y), 0))
                row.append(left)
            self.rows.append(row)

    def best(self) -> int:
        return self.rows[-1][-1]

    def trace(self, _: int) -> list[tuple[int, int]]:
        i, j, out = self.m, self.n, []
        while i and j:
            if self.rows[i][j] == self.rows[i - 1][j]:
                i -= 1
            elif self.rows[i][j] == self.rows[i][j - 1]:
                j -= 1
            else:
                i, j = i - 1, j - 1
                out.append((i, j))
        return out[::-1]


class Wide:
    """The same table row by row in numpy, without the cells that no alignment of a given weight can pass.

    What the children before and after a cell can weigh at most bounds each alignment through it.  A run for a weight that is reached has all cells of all best
    alignments right, and others never too high; else less is asked for.  For the trace, some rows are kept and those between made again, in bits.
    """

    def __init__(self, a: tuple[int, ...], b: tuple[int, ...], base: np.ndarray, rows: list[int], columns: list[int], apart: dict[int, dict[int, int]]):
        self.m, self.n, self.base, self.rows, self.columns = len(a), len(b), base, rows, np.array(columns)
        where, most_a, most_b = defaultdict(list), base.max(1)[rows].astype(np.int64), base.max(0)[columns].astype(np.int64)
        for j, y in enumerate(b):
            where[y].append(j)
        own = {}
        for x, ys in apart.items():
            places = sorted((j, w) for y, w in ys.items() for j in where[y])
            if places:
                own[x] = tuple(np.array(c) for c in zip(*places))
                np.maximum.at(most_b, own[x][0], own[x][1])
        self.own = [own.get(x) for x in a]
        for i, got in enumerate(self.own):
            if got:
                most_a[i] = max(most_a[i], got[1].max())
        self.before_a, self.before_b = (np.concatenate([[0], np.cumsum(c)]) for c in (most_a, most_b))

    def row(self, i: int, lo: int, hi: int) -> np.ndarray:
        """Weights of child i with the children from lo to before hi."""
        out = self.base[self.rows[i]][self.columns[lo:hi]]
        if self.own[i]:
            places, weights = self.own[i]
            s, e = np.searchsorted(places, (lo, hi))
            out[places[s:e] - lo] = weights[s:e]
        return out

    def band(self, least: int) -> tuple[list[int], list[int]]:
        """First and last + 1 column of each row that alignments of at least this weight can pass."""
        lo = np.searchsorted(self.before_b, least - (self.before_a[-1] - self.before_a), "left")
        hi = np.searchsorted(self.before_b, self.before_b[-1] - least + self.before_a, "right")
        return np.maximum(lo, 1).tolist(), hi.tolist()

    def fill(self, best: np.ndarray, band: tuple[list[int], list[int]], start: int, stop: int, bits: list | None = None) -> None:
        """Turns row start of the table into row stop; bits gets for each row its first column, and where it equals the cell above and the one to the left."""
        for i in range(start + 1, stop + 1):
            lo, hi = band[0][i], band[1][i]
            if lo < hi:
                new, above = best[lo - 1 : hi - 1] + self.row(i - 1, lo - 1, hi - 1), best[lo:hi]
                np.maximum(new, above, out=new)
                np.maximum.accumulate(new, out=new)
                if bits is not None:
                    bits.append((lo, np.packbits(new == above).tobytes(), np.packbits(np.concatenate([[False], new[1:] == new[:-1]])).tobytes()))
                best[lo:hi] = new
            elif bits is not None:
                bits.append((lo, b"", b""))

    def best(self) -> int:
        most, gap = int(min(self.before_a[-1], self.before_b[-1])), 64
        least = most - gap
        while True:
            best = np.zeros(self.n + 1, np.int32)
            self.fill(best, self.band(least), 0, self.m)
            if best[-1] >= least:
                return int(best[-1])
            gap *= 8
            least = max(int(best[-1]), most - gap)

    def trace(self, least: int) -> list[tuple[int, int]]:
        band, step = self.band(least), 4 * isqrt(self.m)
        best, kept = np.zeros(self.n + 1, np.int32), []
        for start in range(0, self.m, step):
            kept.append(best.copy())
            self.fill(best, band, start, min(self.m, start + step))
        i, j, out = self.m, self.n, []
        while i and j:
            start, bits = (i - 1) // step * step, []
            self.fill(kept.pop(), band, start, i, bits)
            while i > start and j:
                lo, above, left = bits[i - start - 1]
                byte, bit = divmod(j - lo, 8)
                if above[byte] << bit & 128:
                    i -= 1
                elif left[byte] << bit & 128:
                    j -= 1
                else:
                    i, j = i - 1, j - 1
                    out.append((i, j))
        return out[::-1]


def match(a: Node, b: Node) -> tuple[int, list[tuple[int, int]]]:
    """Weight and node pairs of the best top-down, order-keeping alignment of two trees whose roots have one tag.

    A pair weighs 2, and 1 more if both have the same text.  Levels of any width are compared whole; depth costs no stack.
    """
    both = Pairing(a, b)
    (kept_a, kept_b), (kind_a, kind_b) = both.nodes, both.kind
    weight = both.weight(kind_a[a.no], kind_b[b.no])
    pairs, todo = [], [(a, b)]
    while todo:
        x, y = todo.pop()
        pairs.append((x.no, y.no))
        if kept_a[x.no] and kept_b[y.no]:
            own, other = kept_a[x.no], kept_b[y.no]
            todo.extend([(own[i], other[j]) for i, j in reversed(both.chosen(kind_a[x.no], kind_b[y.no]))])
    return weight, pairs


def align(scaffold: Node, page: Node) -> list[tuple[int, str]]:
    """(scaffold node or -1, text) of each node of the page that has text, in document order."""
    where = {b: a for a, b in match(scaffold, page)[1]}
    return [(where.get(x.no, -1), x.text) for x in walk(page) if x.text]


def layout(root: Node) -> list[int]:
    """Hashes of the numbered tag paths of a page, sorted."""
    out, stack = [], [(root, "", 0)]
    while stack:
        node, path, level = stack.pop()
        out.append(zlib.crc32(path.encode()))
        if level < LEVELS:
            count: dict[str, int] = {}
            for kid in node.kids:
                count[kid.tag] = k = count.get(kid.tag, 0) + 1
                if k <= SIBLINGS:
                    stack.append((kid, f"{path}/{kid.tag}.{k}", level + 1))
    return sorted(set(out))


def parts(layouts: list[dict]) -> list[tuple[int, int, int, int]]:
    """(layout, part, scaffold page, scaffold layout) of each layout of a host; layouts have layout, n, page and paths."""
    found: list[tuple[frozenset, list]] = []

    def alike(a: frozenset, b: frozenset) -> float:
        return len(a & b) / len(a | b)

    for x in sorted(layouts, key=lambda x: (-x["n"], x["page"], x["layout"])):
        paths = frozenset(x["paths"])
        own = next((p for p in found if alike(p[0], paths) >= NEAR), None)
        if own is None:
            found.append(own := (paths, []))
        own[1].append((x, paths))
    large = [p for p in found if sum(x["n"] for x, _ in p[1]) > 1]
    if large:
        for p in found:
            if sum(x["n"] for x, _ in p[1]) == 1:
                max(large, key=lambda q: alike(q[0], p[0]))[1].extend(p[1])
    out = []
    for no, (_, own) in enumerate(large or found):
        half, have = sum(x["n"] for x, _ in own) / 2, Counter()
        for x, paths in own:
            for path in paths:
                have[path] += x["n"]
        best = max(own, key=lambda o: (sum(have[path] - half for path in o[1]), o[0]["n"], -o[0]["page"]))[0]
        out += [(x["layout"], no, best["page"], best["layout"]) for x, _ in own]
    return out


@lru_cache(maxsize=64)
def scaffold_dom(html: str | None) -> Node:
    return dom(html)


def with_layout(rows: DataFrame) -> DataFrame:
    """rows (host, page, html) with the hash of each page's layout and its paths."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            paths = [layout(dom(h)) for h in K.column(batch, "html").to_pylist()]
            marks = [int.from_bytes(hashlib.blake2b(repr(p).encode(), digest_size=8).digest(), "big", signed=True) for p in paths]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(marks, pa.int64()), pa.array(paths, pa.list_(pa.int64()))], names=[*batch.schema.names, "layout", "paths"])

    return rows.mapInArrow(run, "host string, page long, html string, layout long, paths array<long>")


def parted(rows: DataFrame) -> DataFrame:
    """(host, layout, part, page, seed) of each layout of each host: page and seed are the id and the layout of the part's scaffold."""
    each = with_layout(rows.select("host", "page", "html")).groupBy("host", "layout").agg(F.count(F.lit(1)).alias("n"), F.min("page").alias("page"), F.first("paths").alias("paths"))
    hosts = each.groupBy("host").agg(F.collect_list(F.struct("layout", "n", "page", "paths")).alias("layouts"))
    kind = pa.list_(pa.struct([("layout", pa.int64()), ("part", pa.int32()), ("page", pa.int64()), ("seed", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [[dict(zip(("layout", "part", "page", "seed"), p)) for p in parts(x)] for x in K.column(batch, "layouts").to_pylist()]
            yield pa.RecordBatch.from_arrays([K.column(batch, "host"), pa.array(found, kind)], names=["host", "found"])

    return hosts.mapInArrow(run, "host string, found array<struct<layout:long,part:int,page:long,seed:long>>").select("host", F.inline("found"))


def aligned(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(host, part, page, slots): the texts of each page by scaffold node."""
    host = F.coalesce(F.lower(F.regexp_extract(F.col(f"`{url_col}`"), "^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]+)", 1)), F.lit(""))
    rows = pages.select(host.alias("host"), F.col(f"`{id_col}`").cast("long").alias("page"), F.col(f"`{html_col}`").cast("string").alias("html")).where("page is not null")
    where = broadcast_up_to(cut(parted(rows)), BROADCAST_HOSTS)
    first = where.select("host", "part", "page", F.col("seed").alias("layout")).distinct()
    seeds = with_layout(rows.join(first.select("host", "page").distinct(), ["host", "page"], "left_semi")).join(first, ["host", "page", "layout"])
    seeds = cut(seeds.groupBy("host", "part").agg(F.min("html").alias("scaffold")))
    size = seeds.agg(F.sum(F.octet_length("scaffold"))).first()[0] or 0
    # beyond: a sort-merge join, whose rows come host by host, so that a scaffold is parsed once a run of pages; a hot host is split as a skewed join
    seeds = F.broadcast(seeds) if size <= BROADCAST_BYTES else seeds.hint("merge")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("node", pa.int32()), ("text", pa.string())]))
        for batch in batches:
            scaffolds = K.column(batch, "scaffold").to_pylist()
            slots = [[{"node": n, "text": t} for n, t in align(scaffold_dom(s), dom(h))] for h, s in zip(K.column(batch, "html").to_pylist(), scaffolds)]
            yield pa.RecordBatch.from_arrays([*(K.column(batch, c) for c in ("host", "part", "page")), pa.array(slots, kind)], names=["host", "part", "page", "slots"])

    marked = with_layout(rows).drop("paths").join(where.select("host", "layout", "part"), ["host", "layout"])
    return marked.join(seeds, ["host", "part"], "left").select("host", "part", "page", "html", "scaffold").mapInArrow(run, f"host string, part int, page long, slots {SLOT}")


def distinct_pages(slots: DataFrame) -> DataFrame:
    """(host, part, slots), one row for the pages of a part whose slots are all alike.  Only slots of such pages are shuffled."""
    slots = slots.select("host", "part", F.xxhash64("slots").alias("sig"), "slots")
    alike = cut(slots.groupBy("host", "part", "sig").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("host", "part", "sig"))
    alike = broadcast_up_to(alike, BROADCAST_HOSTS)
    one = slots.join(alike, ["host", "part", "sig"], "left_semi").dropDuplicates(["host", "part", "sig"])
    return slots.join(alike, ["host", "part", "sig"], "left_anti").unionByName(one).select("host", "part", "slots")


def template(slots: DataFrame, same: float = SAME, seen: float = SEEN, few: int = FEW, twins: float = TWINS) -> DataFrame:
    """(host, part, node, text, pages): the constant nodes of each part of two or more distinct pages, with the hash of the commonest text of each."""
    slots = distinct_pages(slots)
    sizes = broadcast_up_to(cut(slots.groupBy("host", "part").agg(F.count(F.lit(1)).alias("pages"))), BROADCAST_HOSTS)
    each = slots.select("host", "part", F.explode("slots").alias("s")).where("s.node >= 0").groupBy("host", "part", "s.node", F.xxhash64("s.text").alias("text")).agg(F.count(F.lit(1)).alias("n"))
    often = F.sum(F.when((F.col("n") > 1) & (F.col("n") * few >= F.col("pages")), F.col("n")).otherwise(0))
    again = F.sum(F.when(F.col("n") > 1, F.col("n")).otherwise(0)) / F.sum("n")
    nodes = each.join(sizes, ["host", "part"]).groupBy("host", "part", "node", "pages")
    nodes = nodes.agg(F.sum("n").alias("have"), F.count(F.lit(1)).alias("texts"), often.alias("often"), again.alias("again"), F.max("n").alias("most"), F.max_by("text", F.struct("n", "text")).alias("text"))
    nodes = nodes.where(F.col("have") >= seen * F.col("pages")).withColumn("copied", F.min("again").over(Window.partitionBy("host", "part")))
    one = (F.col("most") > 1) & (F.col("most") >= same * F.col("have"))
    turns = (F.col("often") >= same * F.col("have")) & ((F.col("copied") <= twins) | (2 * F.col("texts") < F.col("have")))
    return nodes.where(one | turns).select("host", "part", "node", "text", "pages")


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, host, n_texts, n_template, content) of every page with an id."""
    slots = written(aligned(pages, id_col, url_col, html_col))
    fixed = broadcast_up_to(cut(template(slots).groupBy("host", "part").agg(F.collect_set("node").alias("fixed"))), BROADCAST_HOSTS)
    rows = slots.join(fixed, ["host", "part"], "left")
    varying = F.filter("slots", lambda s: ~F.array_contains("fixed", s["node"]))
    rows = rows.withColumn("varying", F.when(F.col("fixed").isNull(), F.col("slots")).otherwise(varying))
    return rows.select(
        F.col("page").alias("page_id"),
        "host",
        F.size("slots").cast("long").alias("n_texts"),
        (F.size("slots") - F.size("varying")).cast("long").alias("n_template"),
        F.array_join(F.transform("varying", lambda s: s["text"]), "\n").alias("content"),
    )


def op1_wrapper_induction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
