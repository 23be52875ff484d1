"""Which places of the plane no other place beats at the vertices of a hull, without comparing all pairs.

Whatever beats a place outside of the hull at no vertex is farther than it, so it lies in the dominator box and, as the foot of the
place on the hull is a weighted mean of vertices, no farther from that foot than the place itself.  Most places are beaten by
one that stands near the way to their foot; the others look at the places of the tiles about it."""

from __future__ import annotations

import numpy as np

from distsky.functions.hull import Point
from distsky.operators import merge

#: where on the way from a place to its foot a rival is looked for
_STEPS = (1.0, 0.75, 0.5, 1.2, 0.3)
#: pairs that are compared at once
_PAIRS = 1 << 20


def nondominated(x: np.ndarray, y: np.ndarray, hull: list[Point], asked: np.ndarray | None = None) -> np.ndarray:
    """Which of the places that are ``asked`` (by default all) no other place dominates; equal places all stay."""
    asked = np.ones(len(x), bool) if asked is None else asked
    if len(hull) < 3:  # places on both sides of a line look alike
        return asked & merge.nondominated_mask(vectors(x, y, hull), len(hull))[0] if len(x) else asked
    within = inside(x, y, hull)
    out = np.flatnonzero(asked & ~within)
    if len(out):
        v = vectors(x, y, hull)
        left = _probed(x, y, v, out, *_feet(x[out], y[out], hull))
        # a place that is beaten is beaten by one that is not: those that are out by now are no rivals of the others
        rivals = np.flatnonzero(within | ~asked)
        asked = asked & within
        asked[left[~_beaten(x, y, v, left, np.concatenate([rivals, left]), hull)]] = True
    return asked


def inside(x: np.ndarray, y: np.ndarray, hull: list[Point]) -> np.ndarray:
    """Which places lie in the closed hull (none, if it has no area)."""
    out = np.full(len(x), len(hull) > 2)
    for a, b in zip(hull, hull[1:] + hull[:1], strict=True):
        out &= (y - a[1]) * (b[0] - a[0]) - (x - a[0]) * (b[1] - a[1]) >= 0
    return out


def gaps(x: np.ndarray, y: np.ndarray, hull: list[Point]) -> np.ndarray:
    """Distances of places outside of the hull from it."""
    fx, fy = _feet(x, y, hull)
    return np.hypot(x - fx, y - fy)


def beaten_by(x: np.ndarray, y: np.ndarray, rx: np.ndarray, ry: np.ndarray, hull: list[Point]) -> np.ndarray:
    """Which places outside of the hull any of the rivals dominates."""
    px, py = np.concatenate([x, rx]), np.concatenate([y, ry])
    return _beaten(px, py, vectors(px, py, hull), np.arange(len(x)), np.arange(len(x), len(px)), hull)


def vectors(x: np.ndarray, y: np.ndarray, hull: list[Point]) -> np.ndarray:
    """Squared distances, places x sites."""
    return np.stack([(x - s[0]) ** 2 + (y - s[1]) ** 2 for s in hull], axis=1)


def _feet(x: np.ndarray, y: np.ndarray, hull: list[Point]) -> tuple[np.ndarray, np.ndarray]:
    """The nearest spot of the hull for places outside of it."""
    best, fx, fy = np.full(len(x), np.inf), np.zeros(len(x)), np.zeros(len(x))
    for a, b in zip(hull, hull[1:] + hull[:1], strict=True):
        ux, uy = float(b[0] - a[0]), float(b[1] - a[1])
        t = np.clip(((x - a[0]) * ux + (y - a[1]) * uy) / (ux * ux + uy * uy), 0.0, 1.0)
        px, py = a[0] + t * ux, a[1] + t * uy
        gap = (x - px) ** 2 + (y - py) ** 2
        nearer = gap < best
        best, fx, fy = np.where(nearer, gap, best), np.where(nearer, px, fx), np.where(nearer, py, fy)
    return fx, fy


class _Tiles:
    """Places by square tiles of some two."""

    def __init__(self, x: np.ndarray, y: np.ndarray):
        self.x0, self.y0 = float(x.min()), float(y.min())
        wide, high = float(x.max()) - self.x0 + 1, float(y.max()) - self.y0 + 1
        self.side = max((wide * high * 2 / len(x)) ** 0.5, max(wide, high) / 4_000)
        self.columns, self.rows = int(wide // self.side) + 1, int(high // self.side) + 1
        tile = self.column(x) * self.rows + self.row(y)
        self.order = np.argsort(tile, kind="stable")
        self.starts = np.searchsorted(tile[self.order], np.arange(self.columns * self.rows + 1))

    def column(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.x0) // self.side, 0, self.columns - 1).astype(np.int64)

    def row(self, y: np.ndarray) -> np.ndarray:
        return np.clip((y - self.y0) // self.side, 0, self.rows - 1).astype(np.int64)


def _wins(v: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """For pairs of places: the first dominates the second."""
    todo = np.arange(len(a))
    strict = np.zeros(len(a), bool)
    for k in range(v.shape[1]):
        own, other = v[a[todo], k], v[b[todo], k]
        strict[todo] |= own < other
        todo = todo[own <= other]
    won = np.zeros(len(a), bool)
    won[todo] = strict[todo]
    return won


def _probed(x: np.ndarray, y: np.ndarray, v: np.ndarray, out: np.ndarray, fx: np.ndarray, fy: np.ndarray) -> np.ndarray:
    """The places of ``out`` that no place dominates which stands in a tile on the way to the foot."""
    tiles = _Tiles(x, y)
    for step in _STEPS:
        px, py = x[out] + step * (fx - x[out]), y[out] + step * (fy - y[out])
        tile = tiles.column(px) * tiles.rows + tiles.row(py)
        has = np.flatnonzero(tiles.starts[tile] < tiles.starts[tile + 1])
        stay = np.ones(len(out), bool)
        stay[has[_wins(v, tiles.order[tiles.starts[tile[has]]], out[has])]] = False
        out, fx, fy = out[stay], fx[stay], fy[stay]
    return out


def _beaten(x: np.ndarray, y: np.ndarray, v: np.ndarray, some: np.ndarray, rivals: np.ndarray, hull: list[Point]) -> np.ndarray:
    """Which of ``some`` places any of the rivals dominates: each meets the rivals in the tiles of its dominator box."""
    beaten = np.zeros(len(some), bool)
    if not len(some) or not len(rivals):
        return beaten
    tiles = _Tiles(x[rivals], y[rivals])
    r = np.sqrt(v[some].astype(float))
    sx, sy = (np.array([s[k] for s in hull], float) for k in (0, 1))
    pad = 1e-6 * (1 + r.max(axis=1))
    fx, fy = _feet(x[some], y[some], hull)
    d = np.hypot(x[some] - fx, y[some] - fy)
    xlo, xhi = np.maximum((sx - r).max(axis=1), fx - d) - pad, np.minimum((sx + r).min(axis=1), fx + d) + pad
    ylo, yhi = np.maximum((sy - r).max(axis=1), fy - d) - pad, np.minimum((sy + r).min(axis=1), fy + d) + pad
    first, last, low, high = tiles.column(xlo), tiles.column(xhi), tiles.row(ylo), tiles.row(yhi)
    for part in _runs(last - first + 1, _PAIRS):
        own, at = _spread(part, (last - first + 1)[part])
        column = first[own] + at
        begin, end = tiles.starts[column * tiles.rows + low[own]], tiles.starts[column * tiles.rows + high[own] + 1]
        for run in _runs(end - begin, _PAIRS):
            strip, at = _spread(run, (end - begin)[run])
            open_ = ~beaten[own[strip]]
            strip, at = strip[open_], at[open_]
            beaten[own[strip][_wins(v, rivals[tiles.order[begin[strip] + at]], some[own[strip]])]] = True
    return beaten


def _runs(sizes: np.ndarray, most: int) -> list[np.ndarray]:
    """Positions in runs of at most ``most`` together, or of one."""
    return [p for p in np.split(np.arange(len(sizes)), np.flatnonzero(np.diff(np.cumsum(sizes) // most)) + 1) if len(p)]


def _spread(positions: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each position as often as its size, and the number of each such entry from 0."""
    ends = np.cumsum(sizes)
    return np.repeat(positions, sizes), np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - sizes, sizes)
