"""The feasible-region bound on Spark, for any number of inputs and any monotone scorer.

State after given depths: for each input a cover of what it may still hold (from the Pareto-minimal
vectors of its complete tie groups), the last bound, and whether it is exhausted; for each set of inputs
assumed unseen, the best partial results of the visible rest.  Separable scorers need one maximum for
each; others the Pareto-maximal vectors.  The halting test is monotone in the number of pulls, so exact
depths come from a binary search over the step.
"""

from __future__ import annotations

import itertools
from collections.abc import Callable
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vectors import Cover, skyline
from .corner import Prefixes, depths_at, prefixes, round_robin_step
from .pareto import pareto_max, pareto_min
from .spec import RankJoinSpec

NEVER = float("-inf")
MAX_INPUTS = 8


#: Visible rows, of all inputs together, that the driver takes as vectors; beyond it skylines are distributed.
SMALL = 1 << 16
#: Points of a skyline that the driver takes; larger ones are rounded up to a grid, which is sound but looser.
POINTS, GRID = 4096, 32


class Visible:
    """Visible prefixes of all inputs; ``counts``: how many rows each has, where that is known."""

    def __init__(self, spec: RankJoinSpec, rows: list[DataFrame], exhausted: list[bool], last: list[float], whole_groups: bool = False, counts: list[int] | None = None):
        self.spec, self.rows, self.exhausted, self.last, self.whole = spec, rows, exhausted, last, whole_groups
        self.partial_cache: dict = {}
        self.cover_cache: dict = {}
        self.loosened = False
        self.few = counts is not None and 0 < sum(counts) <= SMALL
        self.held: dict[int, np.ndarray] | None = None

    def vectors(self, i: int) -> np.ndarray | None:
        """The score vectors of input i where all prefixes together are small: one job for all inputs."""
        if not self.few:
            return None
        if self.held is None:
            cols = [self.spec.score_columns(j) for j in range(len(self.rows))]
            parts = [df.select(F.lit(j).alias("i"), F.array(*c).alias("v")) for j, (df, c) in enumerate(zip(self.rows, cols)) if c]
            got = reduce(DataFrame.unionByName, parts).toArrow()
            which = got.column("i").to_numpy()
            values = got.column("v").combine_chunks()
            flat, at = values.flatten().to_numpy(), values.offsets.to_numpy() if len(values) else np.zeros(1, np.int64)
            self.held = {}
            for j, c in enumerate(cols):
                first = at[:-1][which == j] - at[0]
                self.held[j] = flat[first[:, None] + np.arange(len(c))] if c else np.empty((0, 0))
        return self.held[i]

    def _bounded_skyline(self, find, df: DataFrame, cols: list[str]) -> list[tuple]:
        got = find(df, cols).limit(POINTS + 1).collect()
        if len(got) > POINTS:
            self.loosened = True
            got = find(df.select(*(F.least(F.lit(1.0), F.ceil(F.col(c) * GRID) / GRID).alias(c) for c in cols)), cols).collect()  # at most (GRID + 1) ** (e - 1)
        return [tuple(r) for r in got]

    def cover(self, i: int) -> list[tuple]:
        """Cover points of input i; rows that tie with the last bound are not cut yet, unless the prefix
        consists of whole groups (a score level was read)."""
        if i not in self.cover_cache:
            cols = self.spec.score_columns(i)
            cover = Cover(len(cols))
            if cols:
                small = self.vectors(i) if self.whole else None
                df = self.rows[i] if self.whole else self.rows[i].where(F.col(self.spec.bound_column(i)) > F.lit(self.last[i]))
                if small is not None:
                    cover.cut_all(map(tuple, skyline(small, True).tolist()))
                elif len(cols) == 1:
                    low = df.agg(F.min(cols[0])).first()[0]
                    if low is not None:
                        cover.cut((low,))
                else:
                    cover.cut_all(self._bounded_skyline(pareto_min, df, cols))
            self.cover_cache[i] = cover.points
            self.loosened |= cover.loosened
        return self.cover_cache[i]

    def _pieces(self, outside: tuple[int, ...]) -> list[list[int]]:
        """Connected parts of the visible remainder: a cross product is never built."""
        index = {x.name: i for i, x in enumerate(self.spec.inputs)}
        edges = [(index[a[0]], index[b[0]]) for a, b in self.spec.on]
        for t in self.spec.theta:
            used = [i for x, i in index.items() if f"{x}__" in t]
            edges += list(zip(used, used[1:]))
        left, parts = set(outside), []
        while left:
            part, todo = set(), [min(left)]
            while todo:
                i = todo.pop()
                part.add(i)
                todo += [j for e in edges if i in e for j in e if j in left and j not in part]
            left -= part
            parts.append(sorted(part))
        return parts

    def partials(self, outside: tuple[int, ...]) -> list[dict[int, tuple]] | None:
        """Best vectors of the visible join of ``outside``; None if that join is empty."""
        if not outside:
            return [{}]
        out: list[dict[int, tuple]] = [{}]
        for part in self._pieces(outside):
            key = tuple(part)
            if key not in self.partial_cache:
                self.partial_cache[key] = self._best(part)
            best = self.partial_cache[key]
            if best is None:
                return None
            out = [{**a, **b} for a in out for b in best]
        return out

    def _best(self, part: list[int]) -> list[dict[int, tuple]] | None:
        spec = self.spec
        cols = [c for i in part for c in spec.score_columns(i)]
        if len(part) == 1 and cols and (own := self.vectors(part[0])) is not None:
            if not len(own):
                return None
            if spec.scorer.part and spec.scorer.fold:
                at = spec.first_arg(part[0])
                return [{part[0]: max(map(tuple, skyline(own, False).tolist()), key=lambda v: spec.scorer.part(at, v))}]
            return [{part[0]: v} for v in map(tuple, skyline(own, False).tolist())]
        joined = spec.join({i: self.rows[i] for i in part})
        if not cols:
            return [{i: () for i in part}] if joined.limit(1).count() else None
        if spec.scorer.part and spec.scorer.fold:
            # one row attains the best of a separable scorer
            top = joined.select(*cols, F.expr(spec.bound_text(set(part))).alias("_v")).orderBy(F.col("_v").desc()).limit(1).collect()
            vectors = [tuple(r[c] for c in cols) for r in top]
        else:
            vectors = self._bounded_skyline(pareto_max, joined, cols)
        if not vectors:
            return None
        out = []
        for v in vectors:
            at, d = 0, {}
            for i in part:
                n = len(spec.inputs[i].scores)
                d[i] = v[at : at + n]
                at += n
            out.append(d)
        return out

    def score(self, vectors: dict[int, tuple]) -> float:
        return self.spec.scorer.value([s for j, x in enumerate(self.spec.inputs) for s in vectors.get(j, (1.0,) * len(x.scores))])

    def result_bound(self, w: tuple[int, ...]) -> float:
        if any(self.exhausted[j] for j in w):
            return NEVER
        partials = self.partials(tuple(j for j in range(len(self.rows)) if j not in w))
        if partials is None:
            return NEVER
        covers = [self.cover(j) for j in w]
        if self.spec.scorer.part and self.spec.scorer.fold:
            # the best point of each cover is best in every combination
            covers = [[max(c, key=lambda v: self.spec.scorer.part(at, v))] if c and c[0] else c for c, at in zip(covers, map(self.spec.first_arg, w))]
        best = max((self.score({**p, **dict(zip(w, points))}) for points in itertools.product(*covers) for p in partials), default=NEVER)
        return min(best, *(self.last[j] for j in w))

    def bound(self, floor: float = NEVER) -> float:
        """The bound; subsets that cannot exceed ``floor`` are skipped, the rest go by falling order term."""
        n = range(len(self.rows))
        subsets = [w for k in range(1, len(self.rows) + 1) for w in itertools.combinations(n, k)]
        subsets = [w for w in subsets if not any(self.exhausted[j] for j in w)]
        subsets.sort(key=lambda w: -min(self.last[j] for j in w))
        best = NEVER
        for w in subsets:
            if min(self.last[j] for j in w) <= max(best, floor):
                continue
            best = max(best, self.result_bound(w))
        return best


def visible_at(spec: RankJoinSpec, p: Prefixes, ranked: list[DataFrame], depths: list[int]) -> Visible:
    rows, last = [], []
    for i, d in enumerate(depths):
        rows.append(ranked[i].where(F.col("pos") <= d))
        at = ranked[i].where(F.col("pos") == d).select(spec.bound_column(i)).first() if d else None
        last.append(at[0] if at else spec.top())
    return Visible(spec, rows, [d >= n for d, n in zip(depths, p.sizes)], last)


class _Traced:
    """Prefixes as vectors on the driver, for separable scorers: the bound after any number of pulls."""

    def __init__(self, spec: RankJoinSpec, p: Prefixes, ranked: list[DataFrame], limit: list[int], pull: str, admissible: bool):
        self.spec, self.p, self.admissible, n = spec, p, admissible, len(limit)
        self.bounds, self.scores = [], []
        for i in range(n):
            cols = spec.score_columns(i)
            got = ranked[i].select("pos", spec.bound_column(i), *cols).orderBy("pos").toArrow()
            self.bounds.append(got.column(1).to_numpy())
            self.scores.append(np.stack([got.column(2 + k).to_numpy() for k in range(len(cols))], axis=1) if cols else np.empty((len(got), 0)))
        self.steps = self._steps(pull)
        self.frontiers: dict[tuple, tuple[list[int], list[dict]]] = {}
        self.ranked = ranked

    def _steps(self, pull: str) -> list[np.ndarray]:
        """Pull number of each row that is held."""
        sizes = self.p.sizes
        if pull == "round_robin":
            return [np.array([round_robin_step(sizes, i, q) for q in range(1, len(b) + 1)], np.int64) for i, b in enumerate(self.bounds)]
        before = np.concatenate([np.concatenate([[self.spec.top()], b[:-1]])[: len(b)] for b in self.bounds])
        pos = np.concatenate([np.arange(1, len(b) + 1) for b in self.bounds])
        which = np.concatenate([np.full(len(b), i) for i, b in enumerate(self.bounds)])
        rank = np.empty(len(pos), np.int64)
        rank[np.lexsort((which, pos, -before))] = np.arange(1, len(pos) + 1)
        return [rank[which == i] for i in range(len(sizes))]

    def depths(self, step: int) -> list[int]:
        return [int(np.searchsorted(s, step, "right")) for s in self.steps]

    def complete(self) -> int:
        """Pull number at which K results with score >= s are complete."""
        return int(self._visible(list(range(len(self.steps))), lambda joined: joined.where(F.col("score") >= F.lit(self.p.s)), None))

    def _visible(self, part: list[int], narrow, best):
        """Of the join of ``part``: its best vectors by pull number, or (without ``best``) the K-th pull number."""
        spec, names = self.spec, [self.spec.inputs[i].name for i in part]
        rows = {i: self.ranked[i].withColumnRenamed("pos", f"{x}__pos") for i, x in zip(part, names)}
        joined = narrow(spec.join(rows).withColumn("score", F.expr(spec.bound_text(set(part)))))
        spark = spec.inputs[0].df.sparkSession
        for i, x in zip(part, names):
            # the pull numbers of a prefix of at most SMALL rows
            table = spark.createDataFrame(pd.DataFrame({f"{x}__pos": np.arange(1, len(self.steps[i]) + 1), f"{x}__step": self.steps[i]}))
            joined = joined.join(F.broadcast(table), f"{x}__pos")
        steps = [F.col(f"{x}__step") for x in names]
        step = F.greatest(*steps) if len(steps) > 1 else steps[0]
        if best is None:
            return joined.select(step.alias("v")).orderBy("v").limit(spec.k).agg(F.max("v")).first()[0]
        cols = [c for i in part for c in spec.score_columns(i)]
        top = joined.groupBy(step.alias("v")).agg(F.max(F.struct("score", *cols)).alias("b")).orderBy("v").toArrow()
        at, out, high = [], [], NEVER
        for v, b in zip(top.column("v").to_pylist(), top.column("b").to_pylist()):
            if b["score"] > high:
                high = b["score"]
                at.append(v)
                out.append({i: tuple(b[c] for c in spec.score_columns(i)) for i in part})
        return at, out

    def partial(self, pieces: list[list[int]], step: int) -> dict | None:
        out: dict = {}
        for part in pieces:
            if len(part) == 1 and self.scores[part[0]].shape[1]:
                i = part[0]
                d = int(np.searchsorted(self.steps[i], step, "right"))
                if not d:
                    return None
                at = self.spec.first_arg(i)
                # ranked order is by bound, which for some scorers does not tell parts apart
                if (i, "parts") not in self.frontiers:
                    self.frontiers[i, "parts"] = _records([self.spec.scorer.part(at, tuple(v)) for v in self.scores[i].tolist()])
                rows = self.frontiers[i, "parts"]
                out[i] = tuple(self.scores[i][rows[int(np.searchsorted(rows, d - 1, "right")) - 1]].tolist())
                continue
            key = tuple(part)
            if key not in self.frontiers:
                self.frontiers[key] = self._visible(part, lambda joined: joined, True)
            at, best = self.frontiers[key]
            k = int(np.searchsorted(at, step, "right"))
            if not k:
                return None
            out |= best[k - 1]
        return out

    def cover_best(self, i: int, d: int) -> tuple | None:
        """The cover point of input i after d rows with the largest part (replaced, under the admissible
        variant, by the least visible vector that dominates it)."""
        x, at = self.scores[i], self.spec.first_arg(i)
        if not x.shape[1]:
            return ()
        part = lambda v: self.spec.scorer.part(at, v)
        closed = int((self.bounds[i][:d] > self.bounds[i][d - 1]).sum()) if d else 0
        points = Cover(x.shape[1]).cut_all(map(tuple, skyline(x[:closed], True).tolist())).points if closed else [(1.0,) * x.shape[1]]
        if self.admissible:
            ones = (1.0,) * x.shape[1]
            points = [min([*map(tuple, x[:d][(x[:d] >= np.array(c)).all(axis=1)].tolist()), ones], key=part) for c in points]
        return max(points, key=part, default=None)

    def bound(self, step: int, pieces) -> float:
        d, n = self.depths(step), len(self.steps)
        last = [self.bounds[i][d[i] - 1] if d[i] else self.spec.top() for i in range(n)]
        done = [d[i] >= self.p.sizes[i] for i in range(n)]
        best, covers = NEVER, {}
        for size in range(1, n + 1):
            for w in itertools.combinations(range(n), size):
                if any(done[j] for j in w) or min(last[j] for j in w) <= best:
                    continue
                rest = self.partial(pieces(tuple(j for j in range(n) if j not in w)), step)
                for j in w:
                    if j not in covers:
                        covers[j] = self.cover_best(j, d[j])
                if rest is None or any(covers[j] is None for j in w):
                    continue
                vectors = rest | {j: covers[j] for j in w}
                value = self.spec.scorer.value([s for j, x in enumerate(self.spec.inputs) for s in vectors.get(j, (1.0,) * len(x.scores))])
                best = max(best, min(value, *(last[j] for j in w)))
        return best


def _records(values: list[float]) -> np.ndarray:
    """Places at which a sequence rises above all before."""
    out, high = [], NEVER
    for k, v in enumerate(values):
        if v > high:
            out.append(k)
            high = v
    return np.array(out, np.int64)


def feasible_depths(spec: RankJoinSpec, p: Prefixes | None = None, pull: str = "round_robin", admissible: bool = False) -> list[int]:
    """Exact depths with the feasible-region bound, by binary search over the step.  The bound is never above
    the corner bound, so the corner bound's depths under the same pulls cap the search; where that prefix is
    small and the scorer separable, the search runs on its vectors."""
    from .corner import corner_depths
    from .ranked import with_pos

    if len(spec.inputs) > MAX_INPUTS:
        raise ValueError(f"{len(spec.inputs)} inputs: the bound is exponential in them; use the corner bound")
    p = p or prefixes(spec)
    if p.s is None:
        return list(p.sizes)
    limit = corner_depths(spec, pull, p=p)
    ranked = [with_pos(spec.prepared(i), spec.order(i)).where(F.col("pos") <= limit[i]) for i in range(len(limit))]
    if spec.scorer.part and spec.scorer.fold and sum(limit) <= SMALL:
        traced = _Traced(spec, p, ranked, limit, pull, admissible)
        pieces = Visible(spec, [], [], [])._pieces
        low = traced.complete()
        return traced.depths(_first(lambda step: traced.bound(step, pieces) <= p.s, low, max(low, sum(limit))))
    if pull != "round_robin" or admissible:
        raise ValueError("only round-robin with the direct cover term is computed beyond small prefixes")

    def halts(step: int) -> bool:
        depths = depths_at(p.sizes, step)
        view = visible_at(spec, p, ranked, depths)
        names = {i: view.rows[i].drop("pos") for i in range(len(depths))}
        got = spec.scored(spec.join(names)).where(F.col("score") >= F.lit(p.s)).limit(spec.k).count()
        # halting needs the K-th visible score to reach the bound, which is then at most the K-th best score
        return got >= spec.k and view.bound(p.s) <= p.s

    return depths_at(p.sizes, _first(halts, 1, sum(limit)))


def _first(test: Callable[[int], bool], low: int, high: int) -> int:
    while low < high:
        mid = (low + high) // 2
        low, high = (low, mid) if test(mid) else (mid + 1, high)
    return low
