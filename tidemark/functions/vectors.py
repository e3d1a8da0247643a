"""Dominance and covers: as columns over arrays, and on the driver."""

from __future__ import annotations

from collections.abc import Iterable, Sequence

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

Vector = tuple[float, ...]


def dominates(x: Sequence[float], y: Sequence[float]) -> bool:
    """x is at least y in every coordinate."""
    return all(a >= b for a, b in zip(x, y))


def dominates_col(x: Column, y: Column) -> Column:
    return F.forall(F.zip_with(x, y, lambda a, b: a >= b), lambda t: t)


def covered_col(cover: Column, x: Column) -> Column:
    """Some vector of the array ``cover`` dominates x."""
    return F.exists(cover, lambda c: dominates_col(c, x))


def covers(cover: Iterable[Vector], xs: Iterable[Vector]) -> bool:
    cover = list(cover)
    return all(any(dominates(c, x) for c in cover) for x in xs)


def maximal(points: Iterable[Vector]) -> list[Vector]:
    """The points that no other dominates."""
    out: list[Vector] = []
    for p in sorted(set(points), reverse=True):
        if not any(dominates(q, p) for q in out):
            out.append(p)
    return out


def minimal(points: Iterable[Vector]) -> list[Vector]:
    """The points that dominate no other."""
    out: list[Vector] = []
    for p in sorted(set(points)):
        if not any(dominates(p, q) for q in out):
            out.append(p)
    return out


def skyline(points: np.ndarray, low: bool) -> np.ndarray:
    """Rows that dominate no other (``low``), or that no other dominates; each distinct row once."""
    x = np.unique(points if low else -points, axis=0)
    if len(x) and x.shape[1] == 1:
        x = x[:1]
    elif len(x) and x.shape[1] == 2:  # by the first coordinate; the second must fall
        before = np.concatenate([[np.inf], np.minimum.accumulate(x[:, 1])[:-1]])
        x = x[x[:, 1] < before]
    elif len(x):
        x = x[np.argsort(x.sum(axis=1), kind="stable")]  # none dominates one that comes before it
        kept = np.empty_like(x)
        n = 0
        for row in x:
            if not (kept[:n] <= row).all(axis=1).any():
                kept[n] = row
                n += 1
        x = kept[:n]
    return x if low else -x


class Cover:
    """A set of vectors that dominates every vector an input may still hold.  ``cut(y)`` removes all that
    dominates y; a point that would get a zero coordinate is left out; only maximal points stay.
    ``limit`` bounds the size by merging points into their coordinate-wise maximum, which keeps the cover
    valid but loose (``loosened`` tells)."""

    def __init__(self, dims: int, limit: int = 4096):
        self.points: list[Vector] = [(1.0,) * dims]
        self.limit, self.loosened, self.cuts = limit, False, 0

    def cut(self, y: Vector) -> None:
        self.cuts += 1
        kept = [c for c in self.points if not dominates(c, y)]
        new = []
        for c in self.points:
            if dominates(c, y):
                for i, v in enumerate(y):
                    if v > 0.0:
                        new.append(c[:i] + (v,) + c[i + 1 :])
        if new or len(kept) != len(self.points):
            # a coordinate already at v cuts nothing there: the point itself comes back
            self.points = maximal(kept + new)
        while len(self.points) > self.limit:
            self.loosened = True
            pts = sorted(self.points)
            self.points = maximal([tuple(map(max, a, b)) for a, b in zip(pts[::2], pts[1::2])] + ([pts[-1]] if len(pts) % 2 else []))

    def cut_all(self, ys: Iterable[Vector]) -> "Cover":
        for y in minimal(ys):
            self.cut(y)
        return self
