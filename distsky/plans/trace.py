"""Exact-order executor for traces and counts, on points the caller has gathered.

A packed rectangle tree (nodes of at most 50 entries) and the cell graph stand for the stored structures; the
methods pop entries by the least sum of distances and count entry checks, pair checks, nodes and visits."""

from __future__ import annotations

import heapq
import math
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np

from distsky.functions.hull import Point, convex_hull, cross

FANOUT = 50
METHODS = ("branch_and_bound", "index_all_sites", "index", "cell_graph")


def _order(v: np.ndarray) -> np.ndarray:
    """The stable order of whole numbers; in a narrow range they are sorted as short ones, in linear time."""
    if len(v) and (least := v.min()) > v.max() - (1 << 16):
        v = (v - least).astype(np.uint16)
    return np.argsort(v, kind="stable")


def strip_rows(n: int) -> int:
    """Entries of a strip of a level with ``n`` of them."""
    return math.ceil(n / max(1, math.ceil(math.sqrt(n / FANOUT))))


def _level(low: list[np.ndarray], cx: np.ndarray, cy: np.ndarray, sort: Callable[[np.ndarray], np.ndarray]) -> tuple[np.ndarray, list[np.ndarray]]:
    """(boxes, members) of the nodes over entries with these boxes and middles.  Sort-tile packing: vertical strips, then runs inside
    a strip."""
    per, order, starts = strip_rows(len(cx)), sort(cx), []
    for a in range(0, len(order), per):
        strip = order[a : a + per]
        order[a : a + per] = strip[sort(cy[strip])]
        starts += range(a, a + len(strip), FANOUT)
    found = [f.reduceat(c[order], starts).astype(float) for f, c in zip((np.minimum, np.maximum, np.minimum, np.maximum), low, strict=True)]
    return np.stack(found, axis=1), np.split(order, starts[1:])


def above(leaves: np.ndarray) -> tuple[list[np.ndarray], list[list[np.ndarray]]]:
    """(boxes, members) of the levels over the leaves with these boxes."""
    boxes, members, low = [], [], leaves
    while len(low) > 1:
        low, held = _level(list(low.T), (low[:, 0] + low[:, 1]) / 2, (low[:, 2] + low[:, 3]) / 2, lambda v: np.argsort(v, kind="stable"))  # middles are no whole numbers
        boxes.append(low)
        members.append(held)
    return boxes, members


class Short(Exception):
    """An index of a part of the table lacks places that a search asks for."""


@dataclass
class Index:
    """Of all points, or of those that a search can meet: ``tree`` is set to that of the whole table then, and for the cell graph all
    places are there that lie in the box ``known``, out of a table of a larger ``extent``."""

    x: np.ndarray
    y: np.ndarray
    graph: dict[int, list[int]] = field(default_factory=dict)
    known: tuple | None = None
    extent: tuple | None = None

    @staticmethod
    def of(x: np.ndarray, y: np.ndarray) -> Index:
        return Index(x.astype(np.int64), y.astype(np.int64))

    @cached_property
    def tree(self) -> tuple[list[np.ndarray], list]:
        """(boxes, members): for each level from the leaves up n x 4 and what each node holds."""
        low, held = _level([self.x, self.x, self.y, self.y], self.x, self.y, _order)
        boxes, members = above(low)
        return [low, *boxes], [held, *members]

    @cached_property
    def places(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(points in the order of their places, where each place begins in it, the place of each point)."""
        order = _order(self.y)
        order = order[_order(self.x[order])]
        new = np.ones(len(order), bool)
        new[1:] = (np.diff(self.x[order]) != 0) | (np.diff(self.y[order]) != 0)
        of = np.empty(len(order), np.int64)
        of[order] = np.cumsum(new) - 1
        return order, np.append(np.flatnonzero(new), len(order)), of

    def twins(self, k: int) -> list[int]:
        """The points at a place, the first one of the table first."""
        order, starts, _ = self.places
        return order[starts[k] : starts[k + 1]].tolist()

    @cached_property
    def _grid(self) -> tuple[float, int, int, np.ndarray, np.ndarray, np.ndarray, np.ndarray, int, int]:
        """Places by square tiles of some four: side, columns, rows, places by tile, where each tile begins, coordinates, least and
        greatest y."""
        order, starts, _ = self.places
        x, y = self.x[order[starts[:-1]]], self.y[order[starts[:-1]]]
        wide, high = float(x.max() - x.min()) + 1, float(y.max() - y.min()) + 1
        side = max(1.0, math.sqrt(wide * high * 4 / len(x)), max(wide, high) / 4_000)
        columns, rows = math.ceil(wide / side), math.ceil(high / side)
        tile = ((x - x.min()) // side).astype(np.int64) * rows + ((y - y.min()) // side).astype(np.int64)
        by = np.argsort(tile, kind="stable")
        return side, columns, rows, by, np.searchsorted(tile[by], np.arange(columns * rows + 1)), x, y, int(y.min()), int(y.max())

    def neighbours(self, k: int) -> list[int]:
        """Places whose cells share a border with that of place ``k``, built on demand from the tiles around it."""
        if k not in self.graph:
            from distsky.operators.cells import _EPS, cell_of

            side, columns, rows, by, starts, xs, ys, ylo, yhi = self._grid
            (xlo, xhi), x, y = (xs[0], xs[-1]), int(xs[k]), int(ys[k])
            whole = self.extent or (xlo, xhi, ylo, yhi)
            window = (float(whole[0]) - 1, float(whole[1]) + 1, float(whole[2]) - 1, float(whole[3]) + 1)
            sides = self.known or whole
            rim = [(x - sides[0], sides[0] > whole[0]), (sides[1] - x, sides[1] < whole[1]), (y - sides[2], sides[2] > whole[2]), (sides[3] - y, sides[3] < whole[3])]
            i, j, ring = int((x - xlo) // side), int((y - ylo) // side), 2
            while True:
                a, b, c, d = max(0, i - ring), min(columns - 1, i + ring), max(0, j - ring), min(rows - 1, j + ring)
                near = np.concatenate([by[starts[t * rows + c] : starts[t * rows + d + 1]] for t in range(a, b + 1)])
                near = near[near != k]
                # beyond the table's extent there is no place, so such a side bounds nothing
                ends = [(x - xlo - a * side, a > 0), (xlo + (b + 1) * side - x, b < columns - 1), (y - ylo - c * side, c > 0), (ylo + (d + 1) * side - y, d < rows - 1)]
                reach = min((float(gap) for gap, open_ in ends + rim if open_), default=math.inf)
                corners, final = cell_of(float(x), float(y), np.stack([xs[near], ys[near]], axis=1).astype(float), near, window, reach)
                if final or reach == math.inf:
                    break
                if not any(open_ for _, open_ in ends):
                    raise Short
                ring *= 2
            n = len(corners)
            self.graph[k] = sorted({t for m, (u, v, t) in enumerate(corners) if t >= 0 and math.hypot(corners[(m + 1) % n][0] - u, corners[(m + 1) % n][1] - v) > _EPS})
        return self.graph[k]


class _Run:
    def __init__(self, index: Index, dominance: list[Point], key: list[Point], hull: list[Point], box: bool, interior: bool):
        self.i, self.sites, self.keys, self.hull = index, np.array(dominance, float), np.array(key, float), hull
        self.use_box, self.interior = box, interior and len(hull) > 2
        self.box = [-math.inf, math.inf, -math.inf, math.inf]
        self.result: list[int] = []
        # the vectors of the results, a row for each run of equal ones, and how many results came before the run
        self.used, self.vectors, self.before = 0, np.empty((64, len(dominance)), np.int64), np.empty(64, np.int64)
        self.count = {"entry_checks": 0, "pair_checks": 0, "nodes": 0, "visited": 0}
        self.whole = np.array(dominance, np.int64)
        self.last: tuple | None = None  # the vector accepted last
        self.judged: tuple = (None, 0)  # the vector judged last, and how many results it met up to the one that beats it (0: none does)

    def key_of(self, b: np.ndarray) -> np.ndarray:
        """Least sums of distances of rectangles (rows of xlo, xhi, ylo, yhi)."""
        dx = np.maximum(np.maximum(b[:, :1] - self.keys[:, 0], self.keys[:, 0] - b[:, 1:2]), 0)
        dy = np.maximum(np.maximum(b[:, 2:3] - self.keys[:, 1], self.keys[:, 1] - b[:, 3:]), 0)
        return np.hypot(dx, dy).sum(axis=1)

    def vector(self, p: np.ndarray) -> np.ndarray:
        return (self.i.x[p][:, None] - self.whole[:, 0]) ** 2 + (self.i.y[p][:, None] - self.whole[:, 1]) ** 2

    def rectangle(self, p: np.ndarray) -> np.ndarray:
        return np.stack([self.i.x[p], self.i.x[p], self.i.y[p], self.i.y[p]], axis=1).astype(float)

    def inside(self, p: np.ndarray) -> np.ndarray:
        out = np.full(len(p), self.interior)
        if self.interior:
            at = (self.i.x[p], self.i.y[p])
            for a, b in zip(self.hull, self.hull[1:] + self.hull[:1], strict=True):
                out &= cross(a, b, at) >= 0
        return out

    def beaten(self, least: np.ndarray, known: int = 0) -> np.ndarray:
        """Entries (points or rectangles, by their least squared distances) against the results so far, each up to the first
        that beats it.  ``known``: rows of results that are known not to, which are counted but not compared again."""
        self.count["entry_checks"] += len(least)
        out, todo = np.zeros(len(least), bool), np.arange(len(least))
        size = 64
        while known < self.used and len(todo):
            some, left = self.vectors[known : min(self.used, known + size)], least[todo]
            weak = some[:, 0] <= left[:, :1]
            for k in range(1, left.shape[1]):
                weak &= some[:, k] <= left[:, k : k + 1]
            if weak.any():
                strict = np.zeros_like(weak)
                for k in range(left.shape[1]):
                    strict |= some[:, k] < left[:, k : k + 1]
                weak &= strict
                hit = weak.any(axis=1)
                self.count["pair_checks"] += int((self.before[known + weak[hit].argmax(axis=1)] + 1).sum())
                out[todo[hit]] = True
                todo = todo[~hit]
            known, size = known + len(some), min(4096, size * 2)
        self.count["pair_checks"] += len(todo) * len(self.result)
        return out

    def stays(self, v: tuple, known: int) -> bool:
        """No result beats a point that is taken from the heap.  Of points with equal vectors, which come one after the other, the
        first is compared; what beats it, or that nothing does, holds for the others, and is counted for each."""
        if self.judged[0] == v:
            self.count["entry_checks"] += 1
            self.count["pair_checks"] += self.judged[1] or len(self.result)
        else:
            before = self.count["pair_checks"]
            beaten = self.beaten(np.array([v]), known)[0]
            self.judged = (v, self.count["pair_checks"] - before if beaten else 0)
        return not self.judged[1]

    def least(self, b: np.ndarray) -> np.ndarray:
        dx = np.maximum(np.maximum(b[:, :1] - self.sites[:, 0], self.sites[:, 0] - b[:, 1:2]), 0)
        dy = np.maximum(np.maximum(b[:, 2:3] - self.sites[:, 1], self.sites[:, 1] - b[:, 3:]), 0)
        return (dx * dx + dy * dy).astype(np.int64)

    def outside(self, b: np.ndarray) -> np.ndarray:
        if not self.use_box:
            return np.zeros(len(b), bool)
        return (b[:, 1] < self.box[0]) | (b[:, 0] > self.box[1]) | (b[:, 3] < self.box[2]) | (b[:, 2] > self.box[3])

    def accept(self, p: int, vector: tuple) -> None:
        if vector != self.last:
            v, self.last = np.array(vector), vector
            self.judged = self.judged if vector == self.judged[0] else (None, 0)
            if self.used == len(self.before):
                self.vectors, self.before = np.concatenate([self.vectors, np.empty_like(self.vectors)]), np.concatenate([self.before, np.empty_like(self.before)])
            self.vectors[self.used], self.before[self.used] = v, len(self.result)
            self.used += 1
            r = np.sqrt(v.astype(float))
            reach = ((self.sites[:, 0] - r).min(), (self.sites[:, 0] + r).max(), (self.sites[:, 1] - r).min(), (self.sites[:, 1] + r).max())
            self.box = [max(self.box[0], reach[0] - 1e-6), min(self.box[1], reach[1] + 1e-6), max(self.box[2], reach[2] - 1e-6), min(self.box[3], reach[3] + 1e-6)]
        self.result.append(p)


def run(index: Index, sites: list[Point], method: str) -> dict:
    """One search; returns the counts, the number of distances per pair check and the result (positions of points)."""
    hull = convex_hull(sites)
    baseline = method == "branch_and_bound"
    r = _Run(index, sorted(set(sites)) if baseline else hull, hull if method in ("index", "cell_graph") else sites, hull, not baseline, not baseline)
    if method == "cell_graph":
        _graph(r)
    else:
        _tree(r)
    counted, final = dict(r.count), np.array(r.result)
    if method == "cell_graph":
        stay = ~np.concatenate([r.beaten(r.vectors[a : min(r.used, a + 256)]) for a in range(0, r.used, 256)])
        final = final[np.repeat(stay, np.diff(np.append(r.before[: r.used], len(r.result))))]
    return counted | {"results": len(final), "hull": len(hull), "distances": counted["pair_checks"] * 2 * len(r.sites), "result": sorted(final.tolist())}


def _tree(r: _Run) -> None:
    boxes, members = r.i.tree
    top = len(boxes) - 1
    # places in the search order, then what an entry is, and of points what is known: how many rows of results don't beat them (-1: inside)
    heap: list[tuple] = [(float(r.key_of(boxes[top][:1])[0]), (), top, 0, 0)]
    while heap:
        _, vector, level, k, known = heapq.heappop(heap)
        if level < 0:
            r.count["visited"] += 1
            if r.use_box and not (r.box[0] <= r.i.x[k] <= r.box[1] and r.box[2] <= r.i.y[k] <= r.box[3]):
                continue
            if known < 0 or r.stays(vector, known):
                r.accept(k, vector)
            continue
        b = boxes[level][k : k + 1]
        if r.outside(b)[0] or r.beaten(r.least(b))[0]:
            continue
        r.count["nodes"] += 1
        children = members[level][k]
        c = boxes[level - 1][children] if level else r.rectangle(children)
        near = ~r.outside(c)
        children, c = children[near], c[near]
        if level:
            left = ~r.beaten(r.least(c))
            for key, child in zip(r.key_of(c[left]).tolist(), children[left].tolist(), strict=True):
                heapq.heappush(heap, (key, (), level - 1, child, 0))
            continue
        v, inside = r.vector(children), r.inside(children)
        left = inside.copy()
        left[~inside] = ~r.beaten(v[~inside])
        for key, own, child, sure in zip(r.key_of(c[left]).tolist(), v[left].tolist(), children[left].tolist(), inside[left].tolist(), strict=True):
            # ties of the rounded sum are broken by the vector, so a dominator always comes first
            heapq.heappush(heap, (key, tuple(own), -1, child, -1 if sure else r.used))


def _graph(r: _Run) -> None:
    """Best-first walk on the cell graph inside the box (rule "box")."""
    q = r.hull[0]
    gap = (r.i.x - int(q[0])) ** 2 + (r.i.y - int(q[1])) ** 2
    near = np.flatnonzero(gap == gap.min())
    first = int(near[np.lexsort((near, r.key_of(r.rectangle(near))))[0]])
    v = np.sqrt(r.vector(np.array([first]))[0].astype(float))
    r.box = [(r.sites[:, 0] - v).min() - 1e-6, (r.sites[:, 0] + v).max() + 1e-6, (r.sites[:, 1] - v).min() - 1e-6, (r.sites[:, 1] + v).max() + 1e-6]
    order, starts, place = r.i.places

    def entries(p: np.ndarray) -> list[tuple]:
        """Points, each the first of its place, as entries of the heap."""
        return list(zip(r.key_of(r.rectangle(p)).tolist(), map(tuple, r.vector(p).tolist()), p.tolist(), strict=True))

    seen, heap = {int(place[first])}, entries(np.array([first]))
    while heap:
        _, vector, p = heapq.heappop(heap)
        r.count["visited"] += 1
        a = r.rectangle(np.array([p]))
        others = np.array([n for n in r.i.neighbours(int(place[p])) if n not in seen], np.int64)
        if len(others):
            # a neighbour is admitted if its own place or the way to it touches the box
            to = order[starts[others]]
            b = r.rectangle(to)
            way = np.stack([np.minimum(a[:, 0], b[:, 0]), np.maximum(a[:, 1], b[:, 1]), np.minimum(a[:, 2], b[:, 2]), np.maximum(a[:, 3], b[:, 3])], axis=1)
            touch = ~r.outside(way)
            seen.update(others[touch].tolist())
            for entry in entries(to[touch]):
                heapq.heappush(heap, entry)
        if r.outside(a)[0]:
            continue
        at = (int(r.i.x[p]), int(r.i.y[p]))
        inside = r.interior and all(cross(u, v, at) >= 0 for u, v in zip(r.hull, r.hull[1:] + r.hull[:1], strict=True))
        if inside or not r.beaten(np.array([vector]))[0]:
            for twin in r.i.twins(int(place[p])):
                r.accept(twin, vector)
