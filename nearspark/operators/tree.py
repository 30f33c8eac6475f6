"""Ring separators, clusters, covers, and the tree that reduces nearest neighbours to ball location.

Coarse levels are split over all data, all nodes of a level in one pass: a node's members are held against a few centres drawn
by hash, order statistics decide whether a ring separates them, exact counts confirm it, and both sides go on (the ring itself
to both). Nodes of at most `local` points are built and searched inside one task.

A cover node answers by ball location alone. It holds balls of a geometric ladder of radii around the points of its cover; the
smallest radius that reports a ball is found by halving, and says whether the query goes on outside the cover, to one set's
halo, or has its neighbour within the ladder's ratio. Balls are located by a grid in few dimensions, by signatures of bits
for integers under l_1, else by a scan, whose distances are counted.
"""

from __future__ import annotations

import itertools
import math
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.metrics import Metric, l
from ..functions.params import TreeConstants, bits, plan_b, rungs, tree_constants
from .exact import distances, scan
from .grid import offsets


def is_separator(dist: np.ndarray, r: float, alpha1: float, alpha2: float, beta: float) -> bool:
    """dist: distances from the centre to all points. Enough of them within r, and enough beyond beta * r."""
    return bool((dist <= r).sum() >= alpha1 * len(dist) and (dist > beta * r).sum() >= alpha2 * len(dist))


def best_ring(dist: np.ndarray, alpha: float) -> tuple[float, float]:
    """(r, far): the ceil(alpha n)-th smallest and largest distance; a ring of ratio beta exists iff far > beta * r."""
    k = max(2, math.ceil(alpha * len(dist) - 1e-9))  # a ball that holds just its centre would leave a query there without a neighbour
    if 2 * k > len(dist):
        return math.inf, 0.0  # more than half inside and more than half outside cannot be
    order = np.partition(dist, (k - 1, len(dist) - k))
    return float(order[k - 1]), float(order[len(dist) - k])


def find_separator(points: np.ndarray, alpha: float, beta: float, p: float = 2, centres: np.ndarray | None = None) -> tuple[int, float] | None:
    """(centre, r) of the ring with the largest ratio, if that is above beta."""
    best = None
    for i in range(len(points)) if centres is None else centres:
        r, far = best_ring(distances(points, points[i], p), alpha)
        if far > beta * r and (best is None or far * best[1] > best[2] * r):
            best = (int(i), r, far)
    return best and best[:2]


def lean_ring(dist: np.ndarray, alpha: float, beta: float) -> tuple[int, float] | None:
    """(points in the ring, r) of the ring around a centre, with alpha of the points inside and outside, that holds fewest."""
    order = np.sort(dist)
    k = max(2, math.ceil(alpha * len(order) - 1e-9))
    inside = np.searchsorted(order, order[k - 1 : len(order) - k], "right")
    beyond = np.searchsorted(order, beta * order[k - 1 : len(order) - k], "right")
    ok = np.flatnonzero(len(order) - beyond >= k)
    if not len(ok):
        return None
    at = ok[np.argmin((beyond - inside)[ok])]
    return int((beyond - inside)[at]), float(order[k - 1 + at])


def leanest_separator(points: np.ndarray, alpha: float, beta: float, p: float, centres, far=None) -> tuple[int, float] | None:
    """(centre, r) of the separating ring with the fewest points in it: these are stored on both sides."""
    far = far or _far(points, p)
    found = [(*ring, int(i)) for i in centres if (ring := lean_ring(far(i), alpha, beta))]
    return (lambda b: (b[2], b[1]))(min(found)) if found else None


def _far(points: np.ndarray, p: float):
    """far(i): the distances of all points from the i-th."""
    return lambda i: distances(points, points[i], p)


def _table(points: np.ndarray, p: float):
    """The same from a table, for the points of one task."""
    table = np.empty((len(points), len(points)))
    for row, dist in zip(table, scan(points, points, p), strict=True):
        row[:] = dist
    return table.__getitem__


def diameter(points: np.ndarray, p: float = 2) -> float:
    return max((float(distances(points, x, p).max()) for x in points), default=0.0)


def is_cluster(members: np.ndarray, points: np.ndarray, gamma: float, delta: float, p: float = 2) -> tuple[bool, int]:
    """Every ball of radius gamma * diameter around a member holds at most delta of the points: (verdict, fullest ball)."""
    r = gamma * diameter(members, p)
    most = max((int((distances(points, x, p) <= r).sum()) for x in members), default=0)
    return most <= delta * len(points) + 1e-9, most


def grow_cover(points: np.ndarray, working: np.ndarray, b: float, r: float, most: int | None = None, p: float = 2, seeds: list[int] | None = None, far=None) -> list[np.ndarray]:
    """Disjoint index sets: from a seed the set takes in its r-neighbourhood as long as that makes it more than b times
    larger; a finished set leaves the working points. `working`: indices that are to be covered."""
    far, left = far or _far(points, p), np.zeros(len(points), bool)
    left[working] = True
    out, order = [], list(seeds or []) + working.tolist()
    for seed in order:
        if not left[seed]:
            continue
        own = np.array([seed])
        while True:
            near = left & (np.min([far(i) for i in own], axis=0) <= r)
            if near.sum() <= b * len(own):
                break
            own = np.flatnonzero(near)
            if most is not None and len(own) > most:
                break
        out.append(own)
        left[own] = False
    return out


def halo(points: np.ndarray, own: np.ndarray, r: float, p: float = 2, far=None) -> np.ndarray:
    """All points, of the whole set, within r of the given ones."""
    far = far or _far(points, p)
    return np.flatnonzero(np.min([far(i) for i in own], axis=0) <= r)


def is_cover(sets: list[np.ndarray], points: np.ndarray, of: np.ndarray, b: float, c: float, d: float, r: float, p: float = 2) -> dict[str, bool]:
    union = np.concatenate(sets) if sets else np.array([], int)
    return {
        "covers": set(of.tolist()) <= set(union.tolist()),
        "halo": all(len(halo(points, s, r, p)) <= b * len(s) + 1e-9 for s in sets),
        "size": all(len(s) <= c * len(points) + 1e-9 for s in sets),
        "radius": r >= d * diameter(points[union], p) - 1e-12 if len(union) else True,
    }


def decide(points: np.ndarray, alpha: float, beta: float, p: float = 2) -> tuple[str, int, float, np.ndarray]:
    """("ring", centre, r, nothing), or ("cluster", centre, r, the shell between the balanced radii of the centre where they are
    smallest): one of both always exists, and the shell holds at least 1 - 2 alpha of the points."""
    if ring := find_separator(points, alpha, beta, p):
        return "ring", *ring, np.zeros(0, int)
    (r, far), i = min((best_ring(distances(points, x, p), min(0.5, alpha)), i) for i, x in enumerate(points))
    dist = distances(points, points[i], p)
    return "cluster", i, r, np.flatnonzero((dist >= r) & (dist <= max(far, beta * r)))


def split_slack(eps: float) -> float:
    """The slack of the tree and of its balls, equal, that together give eps."""
    return math.sqrt(1 + eps) - 1


class GridBalls:
    """Balls of radius r around points of few dimensions, in every cell that they meet. Cells are keyed by a hash of their
    coordinates; a found ball is checked by its distance."""

    def __init__(self, points: np.ndarray, r: float, eps: float, p: float) -> None:
        self.points, self.p, self.reach = points, p, (1 + eps) * r * (1 + 1e-9)
        d = points.shape[1]
        self.side = eps * r / (1.0 if p == math.inf else d ** (1 / p))
        base, keys, ids = np.floor(points / self.side).astype(np.int64), [], []
        for step in np.array(offsets(d, eps, p), np.int64):
            cell = base + step
            gap = np.maximum(np.maximum(cell * self.side - points, 0), points - (cell + 1) * self.side)
            at = np.flatnonzero(distances(gap, np.zeros(d), p) <= r * (1 + 1e-12))
            keys.append(self.mixed(cell[at]))
            ids.append(at)
        keys, ids = np.concatenate(keys), np.concatenate(ids)
        order = np.lexsort((ids, keys))
        keys, ids = keys[order], ids[order]
        keep = np.ones(len(keys), bool)
        keep[2:] = keys[2:] != keys[:-2]  # one ball a cell is enough, a second for a query that is the first's centre
        self.keys, self.ids = keys[keep], ids[keep]

    @staticmethod
    def mixed(cells: np.ndarray) -> np.ndarray:
        code = np.zeros(len(cells), np.uint64)
        for j in range(cells.shape[1]):
            code = (code ^ cells[:, j].view(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
            code ^= code >> np.uint64(29)
        return code

    def locate(self, q: np.ndarray, skip: int) -> int:
        key = self.mixed(np.floor(q / self.side).astype(np.int64)[None])[0]
        at = int(np.searchsorted(self.keys, key))
        for i in self.ids[at : at + 2][self.keys[at : at + 2] == key].tolist():
            if i != skip and distances(self.points[[i]], q, self.p)[0] <= self.reach:
                return i
        return -1

    @property
    def entries(self) -> int:
        return len(self.ids)


class BitBalls:
    """Balls of radius r around integer points under l_1: points that share the drawn bits of a table, if they are near enough.

    A bit that is drawn twice says no more than once, and tables of the same bits are one table. The keys of a block of tables are
    one product of all bits with random weights of the drawn ones, below 2^53 and so exact. Blocks are made when they are asked for,
    and only small ones are kept.
    """

    BLOCK, KEPT = 64, 1 << 20

    def __init__(self, points: np.ndarray, r: float, eps: float, p: float, seed: int = 17, repeat: int = 4) -> None:
        self.points, self.reach, self.seed = points, (1 + eps) * r, seed
        low, high = points.min(axis=0).astype(np.int64), points.max(axis=0).astype(np.int64)
        pool = np.array([(c, t) for c in range(points.shape[1]) for t in range(low[c] + 1, high[c] + 1)], np.int64).reshape(-1, 2)
        width = max(len(pool), math.ceil((1 + eps) * r) + 1, 2)
        self.plan = plan_b(max(2, len(points)), *bits(max(r, 0.5), (1 + eps) * max(r, 0.5), max(width, 2 * (1 + eps) * r)), 1, math.ceil)
        self.coord, self.level, self.drawn, self.made = pool[:, 0], pool[:, 1], self.plan.l * repeat, {}

    def signs(self, rows: np.ndarray) -> np.ndarray:
        return (rows[:, self.coord] >= self.level).astype(float)

    @cached_property
    def chosen(self) -> np.ndarray:
        """The bits of each table, packed, tables with the same bits once and in the order of their drawing."""
        rng, n, k = np.random.default_rng(self.seed), max(1, len(self.coord)), min(self.plan.k, 4096)
        own = []
        for at in range(0, self.drawn, self.BLOCK):
            mask = np.zeros((min(self.BLOCK, self.drawn - at), n), bool)
            mask[np.arange(len(mask))[:, None], rng.integers(n, size=(len(mask), k))] = True
            own.append(np.packbits(mask, axis=1))
        own = np.concatenate(own)
        return own[np.sort(np.unique(own, axis=0, return_index=True)[1])]

    def blocks(self):
        """(weights of the bits, keys in order, places in that order) of one block of tables after the other."""
        n, room, signs = len(self.coord), len(self.points).bit_length(), None
        for b, at in enumerate(range(0, len(self.chosen), self.BLOCK)):
            if b not in self.made:
                signs = self.signs(self.points) if signs is None else signs
                mask = np.unpackbits(self.chosen[at : at + self.BLOCK], axis=1, count=n).T
                weights = np.random.default_rng((self.seed, b)).integers(1, (1 << min(53, 62 - room)) // (n + 1), mask.shape) * mask.astype(float)
                both = (signs @ weights).T.astype(np.int64) << room | np.arange(len(signs))  # a key and its place are sorted as one number
                both.sort(axis=1)
                block = weights, both >> room, both & ((1 << room) - 1)
                if len(self.chosen) * len(self.points) > self.KEPT:
                    yield block
                    continue
                self.made[b] = block
            yield self.made[b]

    def locate_many(self, qs: np.ndarray, skips: np.ndarray) -> np.ndarray:
        """For each query the first point near enough of the first table that holds one, or -1; two points of a bucket are looked at."""
        found, left, signs = np.full(len(qs), -1), np.arange(len(qs)), self.signs(qs)
        for weights, keys, order in self.blocks():
            asked = (signs[left] @ weights).T.astype(np.int64)
            for key, place, own in zip(keys, order, asked, strict=True):
                first = np.searchsorted(key, own)
                for at in (first, first + 1):
                    same = np.flatnonzero(key[np.minimum(at, len(key) - 1)] == own)
                    same = same[(at[same] < len(key)) & (found[left[same]] < 0)]
                    i, q = place[at[same]], left[same]
                    near = (i != skips[q]) & (np.abs(self.points[i] - qs[q]).sum(axis=1) <= self.reach)
                    found[q[near]] = i[near]
            left = left[found[left] < 0]
            if not len(left):
                break
        return found

    def locate(self, q: np.ndarray, skip: int) -> int:
        return int(self.locate_many(q[None], np.array([skip]))[0])

    @property
    def entries(self) -> int:
        """Places that the tables hold, two a bucket at most."""
        return sum(int(key.size - (key[:, 2:] == key[:, :-2]).sum()) for _, key, _ in self.blocks())


class ScanBalls:
    """Balls of radius r, by looking at all their centres."""

    def __init__(self, points: np.ndarray, r: float, eps: float, p: float) -> None:
        self.points, self.r, self.p, self.entries = points, r, p, len(points)

    def locate(self, q: np.ndarray, skip: int) -> int:
        dist = distances(self.points, q, self.p)
        if 0 <= skip < len(dist):
            dist[skip] = math.inf
        i = int(np.argmin(dist))
        return i if dist[i] <= self.r else -1


#: Ways to locate balls, by name; "grid" for up to three dimensions.
BALLS = {"grid": GridBalls, "bits": BitBalls, "scan": ScanBalls}


@dataclass
class Node:
    kind: str  # ring, cover, leaf
    depth: int
    ids: np.ndarray  # members, as places in the point array
    centre: int = -1
    r: float = 0.0
    sets: list[np.ndarray] = field(default_factory=list)
    kids: list[Node] = field(default_factory=list)
    top: float = 0.0  # largest rung
    every: np.ndarray | None = None  # points of the cover, set by set
    owner: np.ndarray | None = None  # the set of each
    rungs: list = field(default_factory=list)  # balls of radius top / (1 + eps)^i around them


class LocalTree:
    """The tree over one task's points. Children of a cover: one for each set's halo, and last the points outside all sets.

    eps is met by tree and balls together. A node's children may hold 1 + 1 / log n times its points, as the space bound of the
    reduction wants it; where neither a ring nor a cover is that lean, the node is a leaf.
    """

    def __init__(self, points: np.ndarray, eps: float, constants: TreeConstants | None = None, leaf: int = 16, p: float = 2, depth: int = 40, balls: str = "scan") -> None:
        self.points, self.eps, self.p, self.leaf, self.depth = points, eps, p, leaf, depth
        self.own = split_slack(eps)
        self.balls = BALLS[balls]
        self.c = constants or tree_constants(len(points), eps, "practical")
        self.root = self.build(np.arange(len(points)), 0)
        self.probes = self.calls = 0

    @staticmethod
    def room(n: int) -> float:
        return n * (1 + 1 / max(2.0, math.log2(n)))

    def build(self, ids: np.ndarray, depth: int) -> Node:
        pts = self.points[ids]
        if len(ids) <= self.leaf or depth >= self.depth or (pts == pts[0]).all():
            return Node("leaf", depth, ids)
        some = np.arange(len(ids)) if len(ids) <= 256 else np.random.default_rng(depth).choice(len(ids), 256, replace=False)
        far = _table(pts, self.p)
        ring = leanest_separator(pts, self.c.alpha, self.c.beta, self.p, some, far)
        if ring:
            dist = far(ring[0])
            inner, outer = ids[dist <= self.c.beta * ring[1]], ids[dist > ring[1]]
            if max(len(inner), len(outer)) < len(ids) and len(inner) + len(outer) <= self.room(len(ids)):
                del far  # one table at a time
                return Node("ring", depth, ids, int(ids[ring[0]]), ring[1], kids=[self.build(inner, depth + 1), self.build(outer, depth + 1)])
        node, kids = self.cover(ids, pts, depth, some, far)
        del far
        node.kids = [self.build(k, depth + 1) if len(k) else Node("leaf", depth + 1, k) for k in kids]
        return node

    def cover(self, ids: np.ndarray, pts: np.ndarray, depth: int, some: np.ndarray, far) -> tuple[Node, list[np.ndarray]]:
        # the middle shell of the centre with the smallest balanced radius is a cluster; cover it
        rings = [(best_ring(far(i), min(0.5, self.c.alpha)), i) for i in some]
        (r, edge), i = min(rings)
        dist = far(i)
        shell = np.flatnonzero((dist >= r) & (dist <= max(edge, self.c.beta * r)))
        wide = diameter(pts[shell][:256], self.p) if len(shell) else 0.0
        b = min(self.c.b, self.room(len(ids)) / len(ids))
        steps = max(1.0, math.log(len(ids)) / math.log(b))
        radius = self.c.gamma * wide / steps
        if not len(shell) or radius <= 0:
            return Node("leaf", depth, ids), []
        sets = grow_cover(pts, shell, b, radius, p=self.p, far=far)
        halos = [halo(pts, s, radius, self.p, far) for s in sets]
        every = np.concatenate(sets)
        rest = np.setdiff1d(np.arange(len(ids)), every)
        if sum(map(len, halos)) + len(rest) > self.room(len(ids)) or max(map(len, halos)) >= len(ids):
            return Node("leaf", depth, ids), []  # too much would be stored again and again
        node = Node("cover", depth, ids, int(ids[i]), radius, [ids[s] for s in sets])
        node.top = (1 + 1 / self.own) * 2 * float(distances(pts[every], pts[every[0]], self.p).max())  # twice a radius: the diameter at least
        node.every, node.owner = ids[every], np.repeat(np.arange(len(sets)), [len(s) for s in sets])
        low = radius / (1 + self.own)
        for k in range(rungs(low, max(node.top, radius), self.own)):
            node.rungs.append(self.balls(self.points[node.every], low * (1 + self.own) ** k, self.own, self.p))
        node.rungs.reverse()
        return node, [*(ids[h] for h in halos), ids[rest]]

    def search(self, q: np.ndarray, skip: int = -1) -> tuple[int, float]:
        """(place, distance) of a point within (1 + eps) of the nearest; the point at place `skip`, the query's own, is left out."""
        best, node = (-1, math.inf), self.root

        def offer(ids: np.ndarray) -> None:
            nonlocal best
            ids = ids[ids != skip]
            if len(ids):
                dist = distances(self.points[ids], q, self.p)
                i = int(np.argmin(dist))
                self.probes += len(ids)
                if dist[i] < best[1]:
                    best = (int(ids[i]), float(dist[i]))

        while True:
            if node.kind == "leaf":
                offer(node.ids)
                return best
            if node.kind == "ring":
                offer(np.array([node.centre]))
                away = float(distances(self.points[[node.centre]], q, self.p)[0])
                node = node.kids[0] if away <= self.c.beta / 2 * node.r else node.kids[1]
                continue
            at = np.flatnonzero(node.every == skip)
            own = int(at[0]) if len(at) else -1

            def ask(k: int, node=node, own=own) -> int:
                self.calls += 1
                if self.balls is ScanBalls:
                    self.probes += len(node.every)
                return node.rungs[k].locate(q, own)

            found, low, high = ask(0), 0, len(node.rungs) - 1
            if found < 0:  # far from the whole cover: any of its points is as good as its nearest
                offer(node.every[:2])
                node = node.kids[-1]
                continue
            while low < high:  # rung `low` reports a ball
                mid = (low + high + 1) // 2
                if (hit := ask(mid)) >= 0:
                    low, found = mid, hit
                else:
                    high = mid - 1
            offer(node.every[[found]])
            # within the smallest rung the set's halo holds the nearest; else only points outside the cover may be nearer by much
            node = node.kids[int(node.owner[found])] if low == len(node.rungs) - 1 else node.kids[-1]

    def search_many(self, qs: np.ndarray, skips: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """search() of many queries, node by node: (places, distances, probes, calls)."""
        best, least = np.full(len(qs), -1), np.full(len(qs), math.inf)
        probes, calls = np.zeros(len(qs), np.int64), np.zeros(len(qs), np.int64)

        def offer(i: int, ids: np.ndarray, dist: np.ndarray) -> None:
            if (own := ids == skips[i]).any():
                ids, dist = ids[~own], dist[~own]
            if len(ids):
                k = int(np.argmin(dist))
                probes[i] += len(ids)
                if dist[k] < least[i]:
                    best[i], least[i] = ids[k], dist[k]

        todo = [(self.root, np.arange(len(qs)))]
        while todo:
            node, at = todo.pop()
            if not len(at):
                continue
            if node.kind == "leaf":
                for i, dist in zip(at, scan(qs[at], self.points[node.ids], self.p), strict=True):
                    offer(i, node.ids, dist)
                continue
            if node.kind == "ring":
                centre, away = np.array([node.centre]), np.array([d[0] for d in scan(qs[at], self.points[[node.centre]], self.p)], float)
                for i, d in zip(at, away, strict=True):
                    offer(i, centre, np.array([d]))
                near = away <= self.c.beta / 2 * node.r
                todo += [(node.kids[0], at[near]), (node.kids[1], at[~near])]
                continue
            if self.balls is BitBalls:
                goes, called, met = self._descend_many(node, qs[at], skips[at])
                calls[at] += called
                for i, own in zip(at, met, strict=True):
                    offer(i, own, distances(self.points[own], qs[i], self.p))
                todo += [(node.kids[k], at[goes == k]) for k in np.unique(goes).tolist()]
                continue
            goes, scans = np.empty(len(at), np.int64), self.balls is ScanBalls
            for n, (i, dist) in enumerate(zip(at, scan(qs[at], self.points[node.every], self.p) if scans else (None for _ in at), strict=True)):
                goes[n], probed, called, met, seen = self._descend(node, qs[i], int(skips[i]), dist)
                probes[i] += probed
                calls[i] += called
                offer(i, met, seen if scans else distances(self.points[met], qs[i], self.p))
            todo += [(node.kids[k], at[goes == k]) for k in np.unique(goes).tolist()]
        return best, least, probes, calls

    def _descend(self, node: Node, q: np.ndarray, skip: int, dist: np.ndarray | None):
        """(child, probes, calls, points met, their distances if known) of a query at a cover; dist: from its points, if all are looked at."""
        own = np.flatnonzero(node.every == skip)
        if dist is not None:
            dist = dist.astype(float)
            seen = dist.copy()
            dist[own] = math.inf
            nearest = int(np.argmin(dist))
            ask = lambda k: nearest if dist[nearest] <= node.rungs[k].r else -1
        else:
            seen, ask = None, lambda k: node.rungs[k].locate(q, int(own[0]) if len(own) else -1)
        found, low, high, called = ask(0), 0, len(node.rungs) - 1, 1
        if found < 0:
            return len(node.kids) - 1, called * (len(node.every) if dist is not None else 0), called, node.every[:2], seen[:2] if seen is not None else None
        while low < high:
            mid, called = (low + high + 1) // 2, called + 1
            if (hit := ask(mid)) >= 0:
                low, found = mid, hit
            else:
                high = mid - 1
        child = int(node.owner[found]) if low == len(node.rungs) - 1 else len(node.kids) - 1
        return child, called * (len(node.every) if dist is not None else 0), called, node.every[[found]], seen[[found]] if seen is not None else None

    def _descend_many(self, node: Node, qs: np.ndarray, skips: np.ndarray):
        """(children, calls, points met) of queries at a cover that ask for the same rungs together."""
        last, place = len(node.rungs) - 1, {int(i): k for k, i in enumerate(node.every)}
        own = np.array([place.get(int(i), -1) for i in skips])
        found = node.rungs[0].locate_many(qs, own)
        low, high, called = np.zeros(len(qs), np.int64), np.where(found < 0, 0, last), np.ones(len(qs), np.int64)
        while len(open_ := np.flatnonzero(low < high)):
            mid = (low + high + 1) // 2
            called[open_] += 1
            for k in np.unique(mid[open_]).tolist():
                at = open_[mid[open_] == k]
                hit = node.rungs[k].locate_many(qs[at], own[at])
                got = hit >= 0
                low[at[got]], found[at[got]], high[at[~got]] = k, hit[got], k - 1
        inner = (found >= 0) & (low == last)
        return np.where(inner, node.owner[found], len(node.kids) - 1), called, [node.every[:2] if i < 0 else node.every[[i]] for i in found]

    def nodes(self) -> list[Node]:
        out, todo = [], [self.root]
        while todo:
            out.append(todo.pop())
            todo += out[-1].kids
        return out

    def stats(self) -> dict[str, float]:
        nodes = self.nodes()
        kinds = [n.kind for n in nodes]
        stored = sum(len(n.ids) for n in nodes if n.kind == "leaf")
        balls = sum(b.entries for n in nodes for b in n.rungs)
        ratios = [n.top / n.rungs[-1].r if isinstance(n.rungs[-1], ScanBalls) else (1 + self.own) ** (len(n.rungs) - 1) for n in nodes if n.rungs]
        return {
            "nodes": len(nodes),
            "rings": kinds.count("ring"),
            "covers": kinds.count("cover"),
            "depth": max(n.depth for n in nodes),
            "entries": float(stored + balls),
            "stored": stored / max(1, len(self.points)),
            "rungs": max((len(n.rungs) for n in nodes), default=0),
            "ratio": max(ratios, default=1.0),
        }

    def breaches(self) -> dict[str, int]:
        """Nodes that do not meet what the reduction needs of them: rings that are none, covers that miss a point or whose halo
        lacks a point within the radius, rungs too few to span from the radius to the cover's diameter."""
        out = {"ring": 0, "halo": 0, "cover": 0, "span": 0}
        for n in self.nodes():
            if n.kind == "ring":
                out["ring"] += not is_separator(distances(self.points[n.ids], self.points[n.centre], self.p), n.r, min(self.c.alpha, 2 / len(n.ids)), 1 / len(n.ids), self.c.beta)
            if n.kind == "cover":
                held = np.sort(np.concatenate([n.every, n.kids[-1].ids]))
                out["cover"] += not np.array_equal(held, np.sort(n.ids))
                out["halo"] += any(set(n.ids[halo(self.points[n.ids], np.flatnonzero(np.isin(n.ids, s)), n.r, self.p)].tolist()) != set(k.ids.tolist()) for s, k in zip(n.sets, n.kids, strict=False))
                wide = diameter(self.points[n.every[:256]], self.p)
                out["span"] += n.r / (1 + self.own) * (1 + self.own) ** (len(n.rungs) - 1) < (1 + 1 / self.own) * wide * (1 - 1e-9)
        return out


def usual_balls(dim: int, integers: bool, p: float) -> str:
    return "grid" if dim <= 3 else "bits" if integers and p == 1 else "scan"


def ring_quantiles(points: DataFrame, alpha: float, metric: Metric, dim: int, centres: int = 32) -> DataFrame:
    """(centre, r, far): for some centres the order statistics that decide whether a ring separates; one pass, exact ranks.
    Centres are those with the smallest ids, not a random sample; rings() takes all."""
    some = points.select(F.col("id").alias("centre"), F.col("v").alias("cv")).orderBy("centre").limit(centres)
    held = some.agg(F.collect_list(F.struct("centre", "cv")).alias("cs"))
    dist = points.join(F.broadcast(held)).select("v", F.explode("cs").alias("c")).select("c.centre", F.round(metric.column(F.col("v"), F.col("c.cv"), dim), 9).alias("dist"))
    counted = dist.groupBy("centre", "dist").agg(F.count(F.lit(1)).alias("n"))  # pre-aggregated: a centre's ranks come from distinct distances
    from pyspark.sql import Window

    up = Window.partitionBy("centre").orderBy("dist")
    total = Window.partitionBy("centre")
    ranks = counted.withColumns({"cum": F.sum("n").over(up), "total": F.sum("n").over(total)})
    k = F.ceil(F.lit(alpha) * F.col("total") - 1e-9)
    return ranks.groupBy("centre").agg(F.min(F.when(F.col("cum") >= k, F.col("dist"))).alias("r"), F.min(F.when(F.col("cum") >= F.col("total") - k + 1, F.col("dist"))).alias("far"))


def rings(points: DataFrame, alpha: float, p: float = 2) -> DataFrame:
    """(centre, r, far) as ring_quantiles, with every point as a centre: all distances are computed, in blocks of centres dealt
    to tasks. The points travel with the tasks, so their coordinates have to fit in the driver."""
    rows = points.select("id", "v").toPandas()
    held = np.stack(rows["v"].to_numpy()).astype(float) if len(rows) else np.zeros((0, 1))
    del rows
    k = max(1, math.ceil(alpha * len(held) - 1e-9))
    shared = points.sparkSession.sparkContext.broadcast(held)

    def run(batches):
        for pdf in batches:
            out = []
            for centre, v in zip(pdf["id"], pdf["v"], strict=True):
                order = np.partition(distances(shared.value, np.asarray(v, float), p).round(9), (k - 1, len(shared.value) - k))
                out.append((centre, order[k - 1], order[len(order) - k]))
            yield pd.DataFrame(out, columns=["centre", "r", "far"])

    tasks = points.sparkSession.sparkContext.defaultParallelism
    return points.select("id", "v").repartition(tasks).mapInPandas(run, "centre long, r double, far double")


@dataclass(frozen=True)
class Split:
    node: int
    centre_id: int
    centre: tuple[float, ...]
    r: float
    inner: int
    outer: int


@dataclass
class Forest:
    """Members (node, id, v), stored; the rings that lead to them; how many shares each node is dealt to."""

    member: DataFrame
    splits: list[Split]
    shares: dict[int, int]
    constants: TreeConstants
    dim: int
    eps: float
    p: float

    @property
    def share_table(self) -> DataFrame:
        return F.broadcast(self.member.sparkSession.createDataFrame(sorted(self.shares.items()), "node int, shares int"))


def grow(points: DataFrame, dim: int, eps: float, local: int = 4_000, constants: TreeConstants | None = None, p: float = 2, most: int = 256, centres: int = 16) -> Forest:
    """Rings over all nodes of more than `local` points, level by level; `most` bounds the number of rings.

    A level's centres are `centres` of each node by a hash of level and id. A node without a ring stays whole; its members are
    dealt to shares at random, which keeps the answer exact within a share and lets the best over the shares decide.
    """
    c = constants or tree_constants(1 << 20, eps, "practical")
    spark = points.sparkSession
    member = points.select(F.lit(0).alias("node"), "id", F.col("v").cast("array<double>").alias("v")).checkpoint()
    sizes, splits, level, fresh = {0: member.count()}, [], [0], 1
    while todo := [n for n in level if sizes[n] > local][: most - len(splits)]:
        own = member.where(F.col("node").isin(todo))
        order = Window.partitionBy("node").orderBy(F.xxhash64("id", F.lit(fresh)), "id")
        some = own.withColumn("n", F.row_number().over(order)).where(F.col("n") <= centres).select("node", F.col("id").alias("centre"), F.col("v").alias("cv")).collect()
        held = F.broadcast(spark.createDataFrame([(r.node, r.centre, r.cv) for r in some], "node int, centre long, cv array<double>"))  # `centres` rows a node
        dist = own.join(held, "node").select("node", "centre", l(p).column(F.col("v"), F.col("cv"), dim).alias("dist"))
        ranks = [k / 64 for k in range(1, 64)]
        best: dict[int, tuple] = {}
        for r in dist.groupBy("node", "centre").agg(F.percentile_approx("dist", ranks, 1000).alias("q")).collect():
            if ring := lean_ring(np.array(r.q), c.alpha, c.beta):  # ranks stand for the points
                best[r.node] = min(best.get(r.node, (math.inf,)), (ring[0], r.centre, ring[1]))
        vector = {(r.node, r.centre): tuple(map(float, r.cv)) for r in some}
        rows = [(n, vector[n, i], r) for n, (_, i, r) in best.items()]
        if not rows:
            break
        asked = F.broadcast(spark.createDataFrame(rows, "node int, cv array<double>, r double"))
        both = own.join(asked, "node").withColumn("dist", l(p).column(F.col("v"), F.col("cv"), dim))
        inside, outside = F.col("dist") <= c.beta * F.col("r"), F.col("dist") > F.col("r")
        counts = {r.node: r for r in both.groupBy("node").agg(F.count_if(F.col("dist") <= F.col("r")).alias("near"), F.count_if(F.col("dist") > c.beta * F.col("r")).alias("far"), F.count_if(inside).alias("inner"), F.count_if(outside).alias("outer")).collect()}
        names = []
        for n, cv, r in rows:  # exact counts: both sides lose enough, and little is stored twice
            lean = counts[n].inner + counts[n].outer <= LocalTree.room(sizes[n])
            if counts[n].near > 1 and counts[n].far and lean and max(counts[n].inner, counts[n].outer) <= 0.95 * sizes[n]:
                splits.append(Split(n, int(best[n][1]), cv, r, fresh, fresh + 1))
                sizes |= {fresh: counts[n].inner, fresh + 1: counts[n].outer}
                names.append((n, fresh, fresh + 1))
                fresh += 2
        if not names:
            break
        named = both.join(F.broadcast(spark.createDataFrame(names, "node int, a int, b int")), "node")
        moved = named.select(F.explode(F.array_compact(F.array(F.when(inside, F.col("a")), F.when(outside, F.col("b"))))).alias("node"), "id", "v")
        gone = [n for n, _, _ in names]
        member = member.where(~F.col("node").isin(gone)).unionAll(moved).checkpoint()
        level = [x for _, a, b in names for x in (a, b)] + [n for n in level if n not in gone and n not in best]
        level = [n for n in level if n not in todo]
    ends = set(sizes) - {s.node for s in splits}
    return Forest(member, splits, {n: max(1, -(-sizes[n] // local)) for n in ends}, c, dim, eps, p)


def route(queries: DataFrame, splits: list[Split], beta: float, p: float = 2) -> DataFrame:
    """(qid, qv, node, met): one node for each query, by the rings on its way down, and the nearest centre (dist, id) met there.
    The rings, bounded in number, travel with the tasks."""
    rings = {s.node: (s, np.array(s.centre)) for s in splits}

    def run(batches):
        for pdf in batches:
            nodes, met = [], []
            for qid, qv in zip(pdf["qid"], pdf["qv"], strict=True):
                node, best, q = 0, None, np.asarray(qv, float)
                while node in rings:
                    s, centre = rings[node]
                    dist = float(distances(centre[None], q, p)[0])
                    if qid != s.centre_id:
                        best = min(best or (dist, s.centre_id), (dist, s.centre_id))
                    node = s.inner if dist <= beta / 2 * s.r else s.outer
                nodes.append(node)
                met.append(best and {"dist": best[0], "id": best[1]})
            yield pdf.assign(node=np.array(nodes, np.int32), met=met)

    rows = queries.select(F.col("qid").cast("long").alias("qid"), F.col("qv").cast("array<double>").alias("qv"))
    return rows.mapInPandas(run, "qid long, qv array<double>, node int, met struct<dist:double,id:bigint>")


def _dealt(forest: Forest) -> DataFrame:
    return forest.member.join(forest.share_table, "node").withColumn("share", F.pmod(F.xxhash64("id"), F.col("shares")).cast("int")).drop("shares")


def search(queries: DataFrame, points: DataFrame | None, dim: int, eps: float, constants: TreeConstants | None = None, leaf: int = 16, local: int = 4_000, p: float = 2, balls: str | None = None, forest: Forest | None = None) -> DataFrame:
    """(qid, id, dist, probes, calls): a point within (1 + eps) of the nearest other point, by the tree; the distances that were
    computed, and the balls that were asked for. A query meets only the shares of its own node."""
    forest = forest or grow(points, dim, eps, local, constants, p)
    c = forest.constants
    kind = balls or usual_balls(dim, False, p)
    routed = route(queries, forest.splits, c.beta, p)
    asked = routed.drop("met").join(forest.share_table, "node").withColumn("share", F.explode(F.sequence(F.lit(0), F.col("shares") - 1))).drop("shares")

    def run(key, qs: pd.DataFrame, ps: pd.DataFrame) -> pd.DataFrame:
        if not len(qs) or not len(ps):
            return pd.DataFrame({"qid": [], "id": [], "dist": [], "probes": [], "calls": []})
        ids = ps["id"].to_numpy(np.int64)
        order = np.argsort(ids)
        ids, rows = ids[order], np.stack(ps["v"].to_numpy()).astype(float)[order]
        tree = LocalTree(rows, eps, c, leaf, p, balls=kind)
        place = {int(i): k for k, i in enumerate(ids)}
        qids = qs["qid"].to_numpy(np.int64)
        at, dist, probes, calls = tree.search_many(np.stack(qs["qv"].to_numpy()).astype(float), np.array([place.get(int(q), -1) for q in qids]))
        got = at >= 0
        return pd.DataFrame({"qid": qids[got], "id": ids[at[got]], "dist": dist[got], "probes": probes[got], "calls": calls[got]})

    keys = ["node", "share"]
    found = asked.groupBy(*keys).cogroup(_dealt(forest).groupBy(*keys)).applyInPandas(run, "qid long, id long, dist double, probes long, calls long")
    found = found.unionAll(routed.where("met IS NOT NULL").select("qid", "met.id", "met.dist", F.lit(1).cast("long"), F.lit(0).cast("long")))
    best = found.groupBy("qid").agg(F.min(F.struct("dist", "id")).alias("b"), F.sum("probes").alias("probes"), F.sum("calls").alias("calls"))
    return best.select("qid", F.col("b.id").alias("id"), F.col("b.dist").alias("dist"), "probes", "calls")


def _per_tree(forest: Forest, measure, schema: str, leaf: int, balls: str) -> DataFrame:
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id")
        tree = LocalTree(np.stack(pdf["v"].to_numpy()).astype(float), forest_eps, c, leaf, p, balls=balls)
        return pd.DataFrame([{"node": int(pdf["node"].iloc[0]), "share": int(pdf["share"].iloc[0]), "n": len(pdf)} | measure(tree)])

    c, forest_eps, p = forest.constants, forest.eps, forest.p
    return _dealt(forest).groupBy("node", "share").applyInPandas(run, f"node int, share int, n long, {schema}")


def stats(points: DataFrame, dim: int, eps: float, constants: TreeConstants | None = None, leaf: int = 16, local: int = 4_000, p: float = 2, balls: str | None = None) -> DataFrame:
    """(node, share, n, nodes, rings, covers, depth, entries, stored, rungs, ratio) of the trees of all tasks."""
    schema = "nodes long, rings long, covers long, depth long, entries double, stored double, rungs long, ratio double"
    return _per_tree(grow(points, dim, eps, local, constants, p), LocalTree.stats, schema, leaf, balls or usual_balls(dim, False, p))


def breaches(points: DataFrame, dim: int, eps: float, constants: TreeConstants | None = None, leaf: int = 16, local: int = 4_000, p: float = 2, balls: str | None = None) -> DataFrame:
    """(node, share, n, ring, halo, cover, span): nodes of all trees that break the reduction's conditions."""
    return _per_tree(grow(points, dim, eps, local, constants, p), LocalTree.breaches, "ring long, halo long, cover long, span long", leaf, balls or usual_balls(dim, False, p))
