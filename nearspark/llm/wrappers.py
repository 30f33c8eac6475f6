"""Main text of web pages by wrapper induction.

Every page becomes a tree of its blocks, without scripts, forms and the parts that name themselves as menus, footers and the
like. The trees of a host are aligned by simple tree matching and folded, one after the other and then task by task, into one
wrapper: each of its nodes stands for the nodes of the pages that were matched with it, and counts pages, characters,
characters of links, headings, and its most frequent texts. With the finished wrapper all pages are aligned once more, which
gives exact counts. A text that more than half of a host's pages hold at a node is template. What varies is a slot; a slot is
content unless it is a region of links, or one of several regions of the layout and a small one without heading beside the main one.

A page then gives the text of all its content slots in page order. Pages count by their text, so that equal ones count once;
a host of one page has no template, but its regions are judged. Wrapper nodes that fewer than one page in `RARE` holds are
forgotten while trees are folded, which no node of half the pages can be. Lists of children are matched in full, long ones in
linear memory.

Null or empty html gives an empty text, a null url is a host of its own, every row gives one row; repeated rows change nothing.
"""

from __future__ import annotations

import html as entities
import marshal
import re
import zlib
from functools import lru_cache

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import discard, map_text, stored, tidy

# Tag names of HTML by their part in the page.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = "script|style|noscript|template|textarea|title|svg|iframe|object|math"
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr img picture source".split())
SKIP = frozenset("nav header footer aside form dialog menu button select option fieldset canvas audio video head".split())
CLOSES = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
ENDS_P = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
SCOPES = frozenset("ul ol dl table select div section article body html td".split())
ROLES = re.compile(r"\b(navigation|banner|contentinfo|complementary|search|alert|dialog)\b")
NOISE = re.compile(r"(^|[\s_-])(ad|ads|advert\w*|sponsor\w*|promo\w*|banner|cookie\w*|consent|gdpr|notice|alert|newsletter|subscri\w*|popup|modal|overlay|sidebar|side|widget|related|recommend\w*|share|sharing|social|comment\w*|respond|replies|disqus|nav|navbar|navigation|menu|breadcrumb\w*|pagination|pager|footer|header|masthead|toolbar|login|signup|search|hidden|skip\w*|toc)(?=$|[\s_-])", re.I)

#: A tag ends before the next `<`, and nothing is tried twice: markup that never closes is read in linear time.
TOKEN = re.compile(rf"<!--.*?(?:-->|\Z)|<({RAW})\b[^<>]*+>.*?(?:</\1\s*+>|\Z)|<[!?][^<>]*+>|<(/?)([a-zA-Z][^\s/<>]*+)((?:[^<>\"']|\"[^\"]*+\"|'[^']*+')*+)>", re.S | re.I)
ATTR = re.compile(r"\b(class|id|role|hidden|aria-hidden)\b(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]*))?", re.I)


HEADINGS = frozenset("h1 h2 h3".split())
PROSE = frozenset("# h1 h2 h3 h4 h5 h6 p ul ol dl pre blockquote table figure".split())

#: Frequent texts that a wrapper node remembers; nodes on fewer than one page in RARE are forgotten; wrappers merged at once.
VOTES, RARE, FAN = 8, 64, 32


class Linked(str):
    """Text inside a link."""


class Node:
    __slots__ = ("tag", "name", "noise", "kids")

    def __init__(self, tag: str, name: str, noise: bool) -> None:
        self.tag, self.name, self.noise, self.kids = tag, name, noise, []


def _open(tag: str, attrs: str) -> Node:
    found = {k.lower(): v.strip("\"'") for k, v in ATTR.findall(attrs)} if attrs and not attrs.isspace() else {}
    label = f"{found.get('class', '')} {found.get('id', '')}".strip()
    kind = "" if tag in ("html", "body") else label  # pages carry theme classes there
    bad = tag in SKIP or bool(NOISE.search(kind)) or bool(ROLES.search(found.get("role", ""))) or "hidden" in found or found.get("aria-hidden") == "true"
    return Node(tag, f"{tag}.{' '.join(sorted(found.get('class', '').split()))}" if found.get("class") and tag not in ("html", "body") else tag, bad)


def parse(page: str) -> Node:
    """The tree of block elements; inline tags vanish, <br> is white space, text is kept undecoded."""
    root = Node("#", "#", False)
    stack, at, kind = [root], 0, str
    for m in TOKEN.finditer(page):
        if m.start() > at:
            stack[-1].kids.append(kind(page[at : m.start()]))
        at = m.end()
        tag = m[3]
        if tag is None:
            continue
        tag = tag.lower()
        if tag == "br":
            stack[-1].kids.append(" ")
        elif tag in INLINE and not (not m[2] and m[4] and NOISE.search(" ".join(v.strip("\"'") for _, v in ATTR.findall(m[4])))):
            if tag == "a":
                kind = str if m[2] else Linked
            if m[2] and stack[-1].tag == tag:
                stack.pop()
        elif m[2]:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == tag:
                    del stack[i:]
                    break
                if tag == "p" and stack[i].tag in SCOPES:
                    break
        elif tag in VOID:
            if tag == "hr" and stack[-1].tag == "p":
                stack.pop()
        else:
            if tag in ENDS_P or tag in CLOSES:
                ends = CLOSES.get(tag, set()) | ({"p"} if tag in ENDS_P else set())
                for i in range(len(stack) - 1, 0, -1):
                    if stack[i].tag in ends:
                        del stack[i:]
                        break
                    if stack[i].tag in SCOPES:
                        break
            node = _open(tag, m[4])
            stack[-1].kids.append(node)
            if not m[4].endswith("/"):
                stack.append(node)
    if at < len(page):
        stack[-1].kids.append(kind(page[at:]))
    return root


def clean(raw: str) -> str:
    return " ".join((entities.unescape(raw) if "&" in raw else raw).split())


class Slot:
    """A node of a page's tree or of a wrapper. Leaves are texts, by name `#`; votes counts their digests."""

    __slots__ = ("name", "kids", "n", "votes", "chars", "links", "shape", "text", "mark")

    def __init__(self, name: str) -> None:
        self.name, self.kids, self.n, self.votes, self.chars, self.links, self.shape, self.text, self.mark = name, [], 1, {}, 0, 0, 0, None, None

    @property
    def top(self) -> int:
        """The most frequent text of the node's only leaf, or 0."""
        leaf = self if self.name == "#" else self.kids[0] if len(self.kids) == 1 and self.kids[0].name == "#" else None
        return max(leaf.votes, key=leaf.votes.get) if leaf and leaf.votes else 0


def _shaped(slot: Slot) -> Slot:
    slot.shape = xxhash.xxh64_intdigest(f"{slot.name} {[k.shape for k in slot.kids]}") >> 1
    return slot


def _leaf(held: list[str]) -> Slot | None:
    text = clean("".join(held))
    if not text:
        return None
    out = Slot("#")
    out.text, out.chars = text, len(text)
    out.links = min(len(text), sum(len(h.strip()) for h in held if type(h) is Linked))
    out.votes = {(xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass")) >> 1) + 1: 1}
    return _shaped(out)


def tree(page: str) -> Slot:
    """The page's blocks without noise; a block's own text is cut where blocks inside it begin, empty blocks vanish."""
    root = parse(page)
    todo: list[tuple] = [(Slot("#root"), iter(root.kids), [])]
    while True:
        slot, kids, held = todo[-1]
        for kid in kids:
            if isinstance(kid, str):
                held.append(kid)
            elif kid.noise and kid.tag in INLINE:
                held.append(" ")
            else:
                if leaf := _leaf(held) if held else None:
                    slot.kids.append(leaf)
                held.clear()
                if not kid.noise:
                    todo.append((Slot(kid.name), iter(kid.kids), []))
                    break
        else:
            todo.pop()
            if leaf := _leaf(held) if held else None:
                slot.kids.append(leaf)
            slot.chars, slot.links = sum(k.chars for k in slot.kids), sum(k.links for k in slot.kids)
            _shaped(slot)
            if not todo:
                return slot
            if slot.kids:
                todo[-1][0].kids.append(slot)


class Matcher:
    """Simple tree matching: the largest number of nodes that two trees have in common, level by level and in order."""

    def __init__(self) -> None:
        self.known: dict[tuple[int, int], int] = {}

    def size(self, a: Slot, b: Slot) -> int:
        """Matched nodes of the trees under a and b, by names alone; pairs of shapes are worked out once, deepest first."""
        todo = [(a, b)]
        while todo:
            x, y = todo[-1]
            missing = [] if self._easy(x, y) or (x.shape, y.shape) in self.known else self._missing(x.kids, y.kids)
            if missing:
                todo += missing
                continue
            if not self._easy(x, y) and (x.shape, y.shape) not in self.known:
                self.known[x.shape, y.shape] = 1 + self.most(*self.table(x.kids, y.kids))
            todo.pop()
        return self._easy(a, b) or self.known.get((a.shape, b.shape), 0)

    @staticmethod
    def _easy(a: Slot, b: Slot) -> int:
        """1 if one of them has no children; -1, which counts as nothing, if the names differ."""
        return -1 if a.name != b.name else 0 if a.kids and b.kids else 1

    def _missing(self, a: list[Slot], b: list[Slot]) -> list[tuple[Slot, Slot]]:
        own, other = {k.shape: k for k in a if k.kids}, {k.shape: k for k in b if k.kids}
        return [(x, y) for x in own.values() for y in other.values() if x.name == y.name and (x.shape, y.shape) not in self.known]

    def table(self, a: list[Slot], b: list[Slot]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Matched nodes for each pair of different shapes, and the place of each child's shape there."""
        xs, ys = {}, {}
        x = np.array([xs.setdefault(k.shape, len(xs)) for k in a])
        y = np.array([ys.setdefault(k.shape, len(ys)) for k in b])
        own, other = {k.shape: k for k in a}, {k.shape: k for k in b}
        return np.array([[max(0, self._easy(own[i], other[j]) or self.known[i, j]) for j in ys] for i in xs], np.int64), x, y

    def most(self, table: np.ndarray, x: np.ndarray, y: np.ndarray) -> int:
        if table.shape == (1, 1):  # all alike, as paragraphs are
            return min(len(x), len(y)) * int(table[0, 0])
        return int((self.last(table, x, y) if len(x) <= len(y) else self.last(table.T, y, x))[-1])

    @staticmethod
    def last(table, x, y, tx=None, ty=None) -> np.ndarray:
        """The last row of the alignment's sums."""
        row = np.zeros(len(y) + 1, np.int64)
        for i in range(len(x)):
            gain = table[x[i]][y]
            if tx is not None:
                gain = 2 * gain + ((ty == tx[i]) & (gain > 0) & (tx[i] > 0))
            row[1:] = np.maximum.accumulate(np.maximum(row[1:], row[:-1] + gain))
        return row

    def pairs(self, a: list[Slot], b: list[Slot]) -> list[tuple[int, int]]:
        """Matched children, in order; of equally many nodes those with equal texts."""
        if len(a) == 1 and len(b) == 1:
            return [(0, 0)] if a[0].name == b[0].name else []
        low, high = 0, 0
        same = lambda p, q: p.shape == q.shape and p.top == q.top
        while low < min(len(a), len(b)) and same(a[low], b[low]):
            low += 1
        while high < min(len(a), len(b)) - low and same(a[-1 - high], b[-1 - high]):
            high += 1
        out = [(i, i) for i in range(low)]
        p, q = a[low : len(a) - high], b[low : len(b) - high]
        if p and q:
            if len(self.known) > 100_000:
                self.known.clear()
            for x, y in self._missing(p, q):
                self.size(x, y)
            table, x, y = self.table(p, q)
            tx, ty = np.array([k.top for k in p], np.int64), np.array([k.top for k in q], np.int64)
            if len(p) <= len(q):  # rows are the shorter list
                out += [(low + i, low + j) for i, j in self.trace(table, x, y, tx, ty, 0, 0)]
            else:
                out += [(low + i, low + j) for j, i in self.trace(table.T, y, x, ty, tx, 0, 0)]
        return out + [(len(a) - k, len(b) - k) for k in range(high, 0, -1)]

    def trace(self, table, x, y, tx, ty, i0: int, j0: int) -> list[tuple[int, int]]:
        if not len(x) or not len(y):
            return []
        if len(x) * len(y) > 4_000_000 and len(x) > 1:  # halves meet where both directions together gain most
            half = len(x) // 2
            gain = self.last(table, x[:half], y, tx[:half], ty) + self.last(table, x[half:][::-1], y[::-1], tx[half:][::-1], ty[::-1])[::-1]
            j = int(np.argmax(gain))
            return self.trace(table, x[:half], y[:j], tx[:half], ty[:j], i0, j0) + self.trace(table, x[half:], y[j:], tx[half:], ty[j:], i0 + half, j0 + j)
        rows = np.zeros((len(x) + 1, len(y) + 1), np.int64)
        for i in range(len(x)):
            gain = table[x[i]][y]
            gain = 2 * gain + ((ty == tx[i]) & (gain > 0) & (tx[i] > 0))
            rows[i + 1, 1:] = np.maximum.accumulate(np.maximum(rows[i, 1:], rows[i, :-1] + gain))
        out, i, j = [], len(x), len(y)
        while i and j:
            if rows[i, j] == rows[i, j - 1]:
                j -= 1
            elif rows[i, j] == rows[i - 1, j]:
                i -= 1
            else:
                i, j = i - 1, j - 1
                out.append((i0 + i, j0 + j))
        return out[::-1]

    def fold(self, wrapper: Slot, page: Slot) -> None:
        """Take a page's tree, or another wrapper, into the wrapper: matched nodes add up, others are put beside them."""
        todo = [(wrapper, page)]
        order = []
        while todo:
            w, p = todo.pop()
            order.append(w)
            w.n, w.chars, w.links = w.n + p.n, w.chars + p.chars, w.links + p.links
            for d, n in p.votes.items():
                w.votes[d] = w.votes.get(d, 0) + n
            if len(w.votes) > VOTES:  # frequent texts keep the largest counts
                less = sorted(w.votes.values(), reverse=True)[VOTES]
                w.votes = {d: n - less for d, n in w.votes.items() if n > less}
            kids, at = [], 0
            taken = dict((j, i) for i, j in self.pairs(w.kids, p.kids))
            for j, kid in enumerate(p.kids):
                if j in taken:
                    kids += w.kids[at : taken[j] + 1]
                    at = taken[j] + 1
                    todo.append((w.kids[taken[j]], kid))
                else:
                    kids.append(kid)
            w.kids = kids + w.kids[at:]
        for w in reversed(order):
            _shaped(w)

    def forget(self, wrapper: Slot, least: float) -> None:
        todo, order = [wrapper], []
        while todo:
            w = todo.pop()
            order.append(w)
            w.kids = [k for k in w.kids if k.n >= least]
            todo += w.kids
        for w in reversed(order):
            _shaped(w)

    def aligned(self, wrapper: Slot, page: Slot):
        """(wrapper node or None, page node) in page order, parents first."""
        todo = [(wrapper, page)]
        while todo:
            w, p = todo.pop()
            yield w, p
            own = {j: w.kids[i] for i, j in self.pairs(w.kids, p.kids)} if w is not None else {}
            todo += [(own.get(j), kid) for j, kid in reversed(list(enumerate(p.kids)))]


class Induction:
    """Wrapper of a host from its pages' trees, one by one."""

    def __init__(self) -> None:
        self.matcher, self.wrapper, self.pages = Matcher(), None, 0

    def add(self, page: Slot, pages: int = 1) -> None:
        before, self.pages = self.pages, self.pages + pages
        if self.wrapper is None:
            self.wrapper = page
            return
        self.matcher.fold(self.wrapper, page)
        if self.pages // RARE > before // RARE:
            self.matcher.forget(self.wrapper, self.pages / RARE)


def packed(slot: Slot) -> bytes:
    """The tree as a flat list, parents first: trees may be deeper than a recursion."""
    return zlib.compress(marshal.dumps([(s.name, len(s.kids), s.n, s.votes, s.chars, s.links, s.shape, s.mark) for s in numbered(slot)]), 1)


def unpacked(blob: bytes) -> Slot:
    top, todo = Slot(""), []
    for name, kids, n, votes, chars, links, shape, mark in marshal.loads(zlib.decompress(blob)):
        s = Slot(name)
        s.n, s.votes, s.chars, s.links, s.shape, s.mark = n, votes, chars, links, shape, mark
        (todo[-1][0] if todo else top).kids.append(s)
        todo.append([s, kids])
        while todo and len(todo[-1][0].kids) == todo[-1][1]:
            todo.pop()
    return top.kids[0]


def numbered(wrapper: Slot) -> list[Slot]:
    out, todo = [], [wrapper]
    while todo:
        out.append(todo.pop())
        todo += reversed(out[-1].kids)
    return out


def regions(wrapper: Slot) -> set[int]:
    """Places, in numbered(), of the slots that are no content: regions of links, and small ones beside the main region.

    Sums are those of slots alone: template was taken out before. From the root down, a node without text, headings or
    paragraphs of its own is layout and its children are regions; the main one holds a heading or most of the text.
    """
    order = numbered(wrapper)
    place = {id(s): i for i, s in enumerate(order)}
    heads = {}
    for s in reversed(order):
        heads[id(s)] = s.name.partition(".")[0] in HEADINGS and s.chars > 0 or any(heads[id(k)] for k in s.kids)
    gone = {i for i, s in enumerate(order) if s.name != "#" and s.name.partition(".")[0] not in ("p", *HEADINGS) and s.chars and 10 * s.links >= 7 * s.chars and not heads[id(s)]}
    if 0 in gone:
        gone.clear()  # nothing but links: there is no main region to keep apart from them
    at = wrapper
    while True:
        kids = [k for k in at.kids if k.chars and place[id(k)] not in gone]
        if not kids or any(k.name.partition(".")[0] in PROSE for k in kids):
            return gone
        main = max(kids, key=lambda k: (heads[id(k)], k.chars))
        total = sum(k.chars for k in kids)
        if len(kids) > 1:
            if not heads[id(main)] and 5 * main.chars < 3 * total:
                return gone
            gone |= {place[id(k)] for k in kids if k is not main and not heads[id(k)] and 4 * k.chars < main.chars}
            if sum(place[id(k)] not in gone for k in kids) > 1:
                return gone
        at = main


def extract(page: str, wrapper: Slot | None, matcher: Matcher | None = None) -> str:
    """Texts of the page's content slots. In a finished wrapper `mark` is True for a slot without content, and the digests of
    the template at a leaf; pages of a host without wrapper give all their text."""
    out, todo = [], [(wrapper, tree(page))]
    matcher = matcher or Matcher()
    while todo:
        w, p = todo.pop()
        if w is not None and w.mark is True:
            continue
        if p.text is not None and not (w is not None and w.mark and next(iter(p.votes)) in w.mark):
            out.append(p.text)
        own = {j: w.kids[i] for i, j in matcher.pairs(w.kids, p.kids)} if w is not None and p.kids else {}
        todo += [(own.get(j), kid) for j, kid in reversed(list(enumerate(p.kids)))]
    return "\n".join(out)


@lru_cache(256)
def _wrapper(blob: bytes | None) -> tuple[Slot | None, dict[int, int]]:
    """The wrapper, and the place of each of its nodes by identity."""
    wrapper = unpacked(blob) if blob else None
    return wrapper, {id(s): i for i, s in enumerate(numbered(wrapper))} if wrapper else {}


def trees(pages: DataFrame) -> DataFrame:
    """host, tree: one tree for all pages of a host with the same text."""

    def make():
        def kernel(batch):
            hosts, marks, blobs = [], [], []
            for host, page in zip(batch.column("host").to_pylist(), batch.column("html").to_pylist(), strict=True):
                found = tree(page)
                if found.kids:
                    hosts.append(host)
                    marks.append(xxhash.xxh3_128_digest(b"".join(next(iter(s.votes)).to_bytes(8) for s in numbered(found) if s.votes)))
                    blobs.append(packed(found))
            return {"host": hosts, "mark": marks, "tree": blobs}

        return kernel

    found = map_text(pages.select("host", "html"), "host string, mark binary, tree binary", make, "html")
    return stored(found.groupBy("host", "mark").agg(F.min("tree").alias("tree")), "trees")


def _folded(rows) -> pd.DataFrame:
    """One wrapper a host of (host, tree, pages) rows."""
    found: dict[str, Induction] = {}
    for host, blob, n in rows:
        found.setdefault(host, Induction()).add(unpacked(blob), n)
    return pd.DataFrame([(h, packed(i.wrapper), i.pages) for h, i in found.items()], columns=["host", "tree", "pages"])


def induced(held: DataFrame) -> DataFrame:
    """host, tree, pages: the wrapper of every host. Each task folds its trees, then FAN wrappers of a host at a time."""
    schema = "host string, tree binary, pages long"

    def run(batches):
        rows = ((r.host, r.tree, 1) for pdf in batches for r in pdf.itertuples(index=False))
        yield _folded(rows)
        tidy()

    def merge(pdf: pd.DataFrame) -> pd.DataFrame:
        return _folded(pdf.sort_values(["pages", "tree"], ascending=False)[["host", "tree", "pages"]].itertuples(index=False, name=None))

    now = stored(held.select("host", "tree").mapInPandas(run, schema), "wrappers")
    while (now.groupBy("host").count().agg(F.max("count")).first()[0] or 0) > 1:
        part = F.floor((F.row_number().over(Window.partitionBy("host").orderBy("tree")) - 1) / FAN)
        new = stored(now.withColumn("part", part).groupBy("host", "part").applyInPandas(merge, schema), "wrappers")
        discard(now)
        now = new
    return now


def templates(pages: DataFrame) -> DataFrame:
    """host, wrapper: of every host, with its template and the slots that are no content marked."""
    held = trees(pages)
    found = induced(held)
    schema = "host string, place int, digest long, n long, chars long, links long"

    def count(batches):
        matcher, sums = Matcher(), {}
        for pdf in batches:
            for r in pdf.itertuples(index=False):
                wrapper, place = _wrapper(r.wrapper)
                for w, p in matcher.aligned(wrapper, unpacked(r.tree)):
                    if w is not None and p.name == "#":
                        digest = next(iter(p.votes))
                        key = r.host, place[id(w)], digest if digest in w.votes else 0
                        own = sums.setdefault(key, [0, 0, 0])
                        own[0], own[1], own[2] = own[0] + 1, own[1] + p.chars, own[2] + p.links
        yield pd.DataFrame([(*k, *v) for k, v in sums.items()], columns=["host", "place", "digest", "n", "chars", "links"])
        tidy()

    both = held.select("host", "tree").join(found.select("host", F.col("tree").alias("wrapper")), "host")
    sums = both.mapInPandas(count, schema).groupBy("host", "place", "digest").agg(*(F.sum(c).alias(c) for c in ("n", "chars", "links")))
    sums = sums.groupBy("host").agg(F.collect_list(F.struct("place", "digest", "n", "chars", "links")).alias("sums"))

    def finish(batches):
        for pdf in batches:
            out = []
            for r in pdf.itertuples(index=False):
                wrapper = unpacked(r.tree)
                order = numbered(wrapper)
                for s in order:
                    s.chars = s.links = 0
                for x in r.sums:
                    if x["digest"] and 2 * x["n"] > r.pages and r.pages > 1:
                        s = order[x["place"]]
                        s.mark = (s.mark or frozenset()) | {x["digest"]}
                    else:
                        order[x["place"]].chars += x["chars"]
                        order[x["place"]].links += x["links"]
                for s in reversed(order):
                    if s.kids:
                        s.chars, s.links = sum(k.chars for k in s.kids), sum(k.links for k in s.kids)
                for i in regions(wrapper):
                    order[i].mark = True
                for s in order:  # what extraction needs: shapes, and texts that the alignment prefers
                    s.votes = {max(s.votes, key=s.votes.get): 1} if s.votes else {}
                out.append((r.host, packed(wrapper)))
            yield pd.DataFrame(out, columns=["host", "wrapper"])

    out = stored(found.join(sums, "host").mapInPandas(finish, "host string, wrapper binary"), "templates")
    discard(held)
    discard(found)
    return out


def main_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars."""
    host = F.coalesce(F.lower(F.regexp_extract("url", r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)), F.lit(""))
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.coalesce("html", F.lit("")).alias("html"), host.alias("host"))
    joined = rows.join(templates(rows), "host", "left").select("page_id", "url", "html", "wrapper")

    def make():
        matcher = Matcher()

        def kernel(batch):
            found = [extract(p, _wrapper(t)[0], matcher) for p, t in zip(batch.column("html").to_pylist(), batch.column("wrapper").to_pylist(), strict=True)]
            return {"page_id": batch.column("page_id"), "url": batch.column("url"), "text": found, "n_chars": [len(t) for t in found]}

        return kernel

    return map_text(joined, "page_id long, url string, text string, n_chars long", make, "html")
