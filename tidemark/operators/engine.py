"""The production form of ranked joins: score levels instead of rows.

Each round lowers a threshold for every input, reads only the rows between the old and the new one, joins
them with what was read before (semi-naive: for each input its new rows with the others' old or new ones),
merges the K best and stops when no unseen result can reach the K-th.  Levels that were read stay in the
buffers of the session's executors, so each is read once.

Thresholds come from the levels of the inputs.  Until K results exist, the rows read grow by a factor a
round, from a first block that no input is without; then the K-th score so far is itself a threshold at
which the corner bound must stop, and it is taken at once where that reads at most ``growth`` times the rows
so far or less than one BLOCK.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .access import TableAccess, scan_metrics
from .baselines import ranked_output
from .feasible import MAX_INPUTS, Visible
from .spec import RankJoinSpec

#: Rows that are cheaper to read than a round is.
BLOCK = 1 << 18
#: Rows of the first round.
FIRST = 4096
#: A side of a round's join that has at most so many rows, by the levels, is broadcast.
SIDE = 1 << 15
#: Answers up to this K come back from the sweep; larger ones are left to a lazy plan.
MAX_HELD = 10_000


@dataclass
class Round:
    thresholds: list[float]
    rows: list[int]
    results: int
    kth: float | None
    bound: float
    bound_name: str
    scanned: dict = field(default_factory=dict)


@dataclass
class Report:
    rounds: list[Round] = field(default_factory=list)
    sizes: list[int] = field(default_factory=list)
    halted: str = ""

    def depth(self) -> list[int]:
        """Rows of each input at or above its last threshold, counted in whole bins of the levels."""
        return self.rounds[-1].rows if self.rounds else [0] * len(self.sizes)

    def text(self) -> str:
        lines = [f"inputs {self.sizes}; halted: {self.halted}"]
        lines += [f"round {i + 1}: bound >= {['%.6g' % t for t in r.thresholds]}, rows {r.rows}, results {r.results}, K-th {r.kth}, {r.bound_name} bound {r.bound:.6g}" for i, r in enumerate(self.rounds)]
        return "\n".join(lines)


class Sweep:
    """What has been read: thresholds, buffered levels, and how the next ones are chosen."""

    def __init__(self, spec: RankJoinSpec, access, pull: str, first: int = 0, growth: float = 4.0):
        if pull not in ("adaptive", "round_robin"):
            raise ValueError(f"pull: {pull}")
        self.spec, self.access, self.levels, self.pull, self.growth = spec, access, access.levels, pull, growth
        n = len(spec.inputs)
        self.n, self.quota = n, first or max(FIRST, 4 * spec.k * n)
        self.theta: list[float | None] = [None] * n
        self.held: list[list[DataFrame]] = [[] for _ in range(n)]

    def propose(self, kth: float | None) -> list[float]:
        """Thresholds of the next round; ``kth``: the K-th score so far."""
        lv, n = self.levels, self.n
        if self.pull == "round_robin":
            quota = max(self.quota, n)
            theta = [lv.at_rank(i, -(-quota // n)) for i in range(n)]
        else:
            theta = [min(lv.common(self.quota), lv.first_meeting())] * n
        if kth is not None:
            rows = self.rows(theta)
            deep = max((lv.rows_at(i, kth) for i in range(n)), default=0) * n if self.pull == "round_robin" else sum(lv.rows_at(i, kth) for i in range(n))
            if deep <= max(self.growth * sum(rows), BLOCK):
                # by equal quotas one bin further, so that the bin that holds the K-th score is read
                theta = [kth] * n if self.pull == "adaptive" else [lv.at_rank(i, deep // n + 1) for i in range(n)]
        old = self.theta
        return [t if o is None else min(t, o) for t, o in zip(theta, old)]

    def rows(self, theta: list[float]) -> list[int]:
        return [self.levels.rows_at(i, t) for i, t in enumerate(theta)]

    def done(self) -> list[bool]:
        return [r >= s for r, s in zip(self.rows(self.theta), self.levels.sizes)]

    def seen(self, i: int, skip_last: bool = False) -> DataFrame | None:
        parts = self.held[i][:-1] if skip_last else self.held[i]
        return reduce(DataFrame.unionByName, parts) if parts else None

    def lower(self, theta: list[float]) -> list[DataFrame]:
        """Reads the levels down to ``theta``; returns the joins that hold all new results, each once."""
        fresh = []
        for i, (new, old) in enumerate(zip(theta, self.theta)):
            fresh.append(old is None or new < old)
            if fresh[-1]:
                self.held[i].append(self.access.between(i, new, old).persist())
        self.theta = list(theta)
        self.quota = max(int(sum(self.rows(theta)) * self.growth), self.quota + 1)
        joins = []
        for i in range(self.n):
            if not fresh[i]:
                continue
            # inputs before i with their old rows, input i with its new ones, those after with all
            parts = {j: self.seen(j, fresh[j]) for j in range(i)}
            if any(p is None for p in parts.values()):
                continue
            joins.append(self.spec.join(self._sided(parts | {i: self.held[i][-1]} | {j: self.seen(j) for j in range(i + 1, self.n)})))
        return joins

    def _sided(self, parts: dict[int, DataFrame]) -> dict[int, DataFrame]:
        """Small prefixes meet the largest one by broadcast, without a shuffle."""
        most = [self.levels.at_most(i, t) for i, t in enumerate(self.theta)]
        largest = max(parts, key=lambda i: most[i])
        return {i: F.broadcast(p) if i != largest and most[i] <= SIDE else p for i, p in parts.items()}

    def live(self) -> list[float]:
        """Thresholds of the inputs that still have unseen rows, whose bounds all lie below."""
        return [t for t, d in zip(self.theta, self.done()) if not d]

    def bound(self, name: str, kth: float | None) -> float:
        """No unseen result scores more (for the corner bound: as much)."""
        corner = max(self.live(), default=float("-inf"))
        if name != "feasible" or kth is None or corner <= kth or self.n > MAX_INPUTS:
            return corner
        view = Visible(self.spec, [self.seen(i) for i in range(self.n)], self.done(), self.theta, True, self.rows(self.theta))
        return min(corner, view.bound(kth))

    def close(self) -> None:
        for parts in self.held:
            for p in parts:
                p.unpersist()


def sweep(spec: RankJoinSpec, pull: str = "adaptive", bound: str = "corner", access=None, first: int = 0, growth: float = 4.0, metrics: bool = False) -> tuple[list, Report]:
    """Runs the rounds; returns the K best rows and the report.  ``access``: a RankedStore, else the tables are
    read.  ``bound='auto'`` starts with the corner bound and changes to the feasible one when the corner bound
    stalls above the K-th score.  ``metrics``: each round tells what its scans read."""
    if bound not in ("corner", "feasible", "auto"):
        raise ValueError(f"bound: {bound}")
    access = access or TableAccess(spec)
    state = Sweep(spec, access, pull, first, growth)
    report = Report(sizes=access.levels.sizes)
    best: list = []
    kth: float | None = None
    active, stalled = ("corner" if bound == "auto" else bound), 0
    try:
        while True:
            # a round under the feasible bound does not take the K-th score for a threshold: less may do
            joins = state.lower(state.propose(kth if active == "corner" else None))
            scanned = {}
            if joins:
                tops = reduce(DataFrame.unionByName, [spec.best(j) for j in joins])
                best += [tuple(r) for r in tops.collect()]  # K rows for each join
                scanned = scan_metrics(tops) if metrics else {}
            best = sorted(set(best), key=lambda r: (-r[-1], r[:-1]))[: spec.k]
            kth = best[-1][-1] if len(best) >= spec.k else None
            live, corner = state.live(), max(state.live(), default=float("-inf"))
            value = state.bound(active, kth)
            report.rounds.append(Round(state.theta, state.rows(state.theta), len(best), kth, value, active, scanned))
            # rows below a threshold lie strictly below it; a cover point may be attained
            if not live:
                report.halted = "all inputs read"
            elif kth is not None and (corner <= kth or value < kth or (value == kth and spec.ties == "any")):
                report.halted = f"{active} bound"
            if report.halted:
                return best, report
            if bound == "auto" and kth is not None and active == "corner":
                stalled += 1
                if stalled >= 2:
                    active, state.pull = "feasible", "round_robin"
    finally:
        state.close()


def _answer(spec: RankJoinSpec, access, best: list, floor: float | None) -> DataFrame:
    spark = spec.inputs[0].df.sparkSession
    parts = {i: access.between(i, floor, None) for i in range(len(spec.inputs))}
    lazy = spec.best(spec.join(parts))
    if len(best) > MAX_HELD:
        return ranked_output(spec, lazy)
    schema = "rank long, " + ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in lazy.schema)
    return spark.createDataFrame([(k + 1, *r) for k, r in enumerate(best)], schema)


def rank_join(spec: RankJoinSpec, pull: str = "adaptive", bound: str = "corner", access=None, **options) -> tuple[DataFrame, Report]:
    """The K best results (rank, ids, score), and the report of the sweep.  With ties='all' every result of
    the K-th score is in the answer, in a lazy plan over the certified prefix (ids, score)."""
    access = access or TableAccess(spec)
    best, report = sweep(spec, pull, bound, access, **options)
    kth = best[-1][-1] if len(best) >= spec.k else None
    if spec.ties == "all":
        parts = {i: access.between(i, kth, None) for i in range(len(spec.inputs))}
        joined = spec.scored(spec.join(parts))
        joined = joined if kth is None else joined.where(F.col("score") >= F.lit(kth))
        return joined.select(*spec.id_columns(), "score"), report
    return _answer(spec, access, best, kth), report


def explain_rank_join(spec: RankJoinSpec, access=None, **options) -> str:
    """The report, and the plan that reads and joins the certified prefix."""
    access = access or TableAccess(spec)
    best, report = sweep(spec, access=access, **options)
    floor = best[-1][-1] if len(best) >= spec.k else None
    plan = spec.best(spec.join({i: access.between(i, floor, None) for i in range(len(spec.inputs))}))
    return report.text() + "\n" + plan._jdf.queryExecution().toString()


class RankJoinIterator:
    """Results in order without K known in advance.  All results of the levels read so far stay in a buffer;
    they are emitted once no unseen result can precede them, and a further level is read only when the
    consumer asks for more than are certain."""

    def __init__(self, spec: RankJoinSpec, pull: str = "adaptive", bound: str = "corner", access=None, first: int = 0):
        self.spec, self.bound_name = spec, bound
        self.access = access or TableAccess(spec)
        self.state = Sweep(spec, self.access, pull, first)
        self.buffer: list[DataFrame] = []
        self.emitted, self.certain, self.kth, self.rounds, self.scans = 0, 0, None, 0, []

    def _buffered(self) -> DataFrame:
        return reduce(DataFrame.unionByName, self.buffer)

    def _advance(self, want: int) -> bool:
        """Reads one more level; False if there is none."""
        if self.rounds and not self.state.live():
            return False
        for j in self.state.lower(self.state.propose(self.kth)):
            self.buffer.append(self.spec.scored(j).select(*self.spec.id_columns(), "score").persist())
        self.rounds += 1
        self.scans.append(self.state.rows(self.state.theta))
        if not self.buffer:
            return True
        rows = self._buffered()
        kth = rows.select("score").orderBy(F.col("score").desc()).limit(want).agg(F.count("*").alias("n"), F.min("score").alias("s")).first()
        self.kth = kth["s"] if kth["n"] >= want else None
        if not self.state.live():
            self.certain = rows.count()
        else:
            # unseen rows lie strictly below a threshold; a result that ties with a cover point may still come
            corner = max(self.state.live())
            t = self.state.bound(self.bound_name, self.kth)
            safe = F.col("score") >= F.lit(corner) if t >= corner else F.col("score") > F.lit(t)
            self.certain = rows.where(safe).count()
        return True

    def next_k(self, k: int) -> list:
        """The next k results (fewer at the end) as rows of ids and score."""
        want = self.emitted + k
        while self.certain < want and self._advance(want):
            pass
        if not self.buffer:
            return []
        order = [F.col("score").desc(), *self.spec.id_columns()]
        got = self._buffered().orderBy(*order).limit(min(want, self.certain)).offset(self.emitted).collect()
        self.emitted += len(got)
        return [tuple(r) for r in got]

    def close(self) -> None:
        for b in self.buffer:
            b.unpersist()
        self.state.close()

    def __iter__(self):
        while rows := self.next_k(16):
            yield from rows


def topk_per_group(spec: RankJoinSpec, group: str, k: int) -> DataFrame:
    """K best results of each value of a join attribute (``input__key``)."""
    from pyspark.sql import Window

    from .baselines import leading_rows

    joined = spec.scored(spec.join({i: leading_rows(spec, i, k, group) for i in range(len(spec.inputs))}))
    cols = spec.id_columns()
    w = Window.partitionBy(group).orderBy(F.col("score").desc(), *cols)
    return joined.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k).select(F.col(group).alias("grp"), "rank", *cols, "score")


def trim_by_key(spec: RankJoinSpec, i: int) -> DataFrame:
    """Input i with only the K best rows of each combination of its join attributes: enough for separable
    scorers, since each kept row is at least as good with every partner."""
    from pyspark.sql import Window

    x = spec.inputs[i]
    if not spec.scorer.part:
        raise ValueError("trimming needs a separable scorer")
    w = Window.partitionBy(*(f"{x.name}__{k}" for k in x.keys)).orderBy(*spec.order(i))
    return spec.prepared(i).withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= spec.k).drop("_r")


def trimmed_topk(spec: RankJoinSpec) -> DataFrame:
    from .baselines import ranked_output

    return ranked_output(spec, spec.best(spec.join({i: trim_by_key(spec, i) for i in range(len(spec.inputs))})))
