"""Where ranked inputs are read from: the tables themselves, or stored ranked layouts.

An access gives each prepared input and its levels, a histogram of score bounds (at most BINS rows an input
reach the driver).  Base scores are checked on the way: nulls, NaN and values outside [0, 1] would make
bounds wrong, so they raise.
"""

from __future__ import annotations

import json
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import write_ranked
from .spec import RankJoinSpec

BINS = 2048


class Levels:
    """Edges (falling) and counts of the bound histogram of each input."""

    def __init__(self, edges: list[list[float]], counts: list[list[int]]):
        self.edges, self.counts = edges, counts
        self.sizes = [sum(c) for c in counts]

    def rows_at(self, i: int, threshold: float) -> int:
        return sum(n for e, n in zip(self.edges[i], self.counts[i]) if e >= threshold)

    def at_most(self, i: int, threshold: float) -> int:
        """Rows of input i at or above a threshold, at most: the bin that the threshold cuts counts whole."""
        total = 0
        for e, n in zip(self.edges[i], self.counts[i]):
            total += n
            if e < threshold:
                break
        return total

    def at_rank(self, i: int, rank: int) -> float:
        """Highest bin edge above which at least ``rank`` rows of input i lie (the last edge, if fewer)."""
        total = 0
        for e, n in zip(self.edges[i], self.counts[i]):
            total += n
            if total >= rank:
                return e
        return self.edges[i][-1] if self.edges[i] else 0.0

    def common(self, rows: int) -> float:
        """One threshold for all inputs with at least ``rows`` rows above it in total."""
        every = sorted(((e, n) for es, ns in zip(self.edges, self.counts) for e, n in zip(es, ns)), reverse=True)
        total = 0
        for e, n in every:
            total += n
            if total >= rows:
                return e
        return every[-1][0] if every else 0.0

    def first_meeting(self) -> float:
        """Below this common threshold no input is without rows, so that results can exist."""
        return min((e[0] if e else 0.0 for e in self.edges), default=0.0)


def _checked(spec: RankJoinSpec, i: int, bad: int) -> None:
    if bad:
        raise ValueError(f"{spec.inputs[i].name}: {bad} rows have a base score that is null, NaN or outside [0, 1]")


def measure(spec: RankJoinSpec, parts: list[DataFrame]) -> Levels:
    """Levels of prepared inputs, in one job; raises where base scores are not in [0, 1]."""
    top, rows = spec.top(), []
    for i, df in enumerate(parts):
        b = F.col(spec.bound_column(i))
        scale = F.lit(top if top > 0 else 1.0)
        bin_ = F.greatest(F.lit(0), F.floor((F.lit(top) - b) / scale * BINS))
        rows.append(df.select(F.lit(i).alias("i"), F.coalesce(bin_, F.lit(0)).alias("bin"), b.alias("b"), spec.violates(i).alias("bad")))
    got = reduce(DataFrame.unionByName, rows).groupBy("i", "bin").agg(F.count("*").alias("n"), F.min("b").alias("low"), F.count_if("bad").alias("bad")).collect()
    edges, counts = [], []
    for i in range(len(parts)):
        _checked(spec, i, sum(r["bad"] for r in got if r["i"] == i))
        mine = sorted(((r["low"], r["n"]) for r in got if r["i"] == i), reverse=True)
        edges.append([x for x, _ in mine])
        counts.append([n for _, n in mine])
    return Levels(edges, counts)


def _within(df: DataFrame, bound: str, low: float | None, high: float | None) -> DataFrame:
    df = df if low is None else df.where(F.col(bound) >= F.lit(low))
    return df if high is None else df.where(F.col(bound) < F.lit(high))


class TableAccess:
    """The inputs as they are: each round filters whole scans."""

    def __init__(self, spec: RankJoinSpec):
        self.parts = [spec.prepared(i) for i in range(len(spec.inputs))]
        self.bounds = [spec.bound_column(i) for i in range(len(spec.inputs))]
        self.levels = measure(spec, self.parts)

    def between(self, i: int, low: float | None, high: float | None) -> DataFrame:
        """Rows of input i with low <= bound < high."""
        return _within(self.parts[i], self.bounds[i], low, high)


class RankedStore:
    """Ranked layouts of all inputs of a spec in one folder: rows by falling bound with the bound stored, so
    that a level is read through file and row-group statistics, and the levels beside them."""

    def __init__(self, spark: SparkSession, spec: RankJoinSpec, folder: str, levels: Levels):
        self.folder, self.levels = folder, levels
        self.bounds = [spec.bound_column(i) for i in range(len(spec.inputs))]
        self.parts = [spark.read.parquet(f"{folder}/input-{i}") for i in range(len(spec.inputs))]

    @classmethod
    def write(cls, spec: RankJoinSpec, folder: str, parts: int | None = None) -> "RankedStore":
        spark = spec.inputs[0].df.sparkSession
        for i in range(len(spec.inputs)):
            write_ranked(spec, i, f"{folder}/input-{i}", parts)
        levels = measure(spec, [spark.read.parquet(f"{folder}/input-{i}") for i in range(len(spec.inputs))])
        rows = [(i, json.dumps([levels.edges[i], levels.counts[i]])) for i in range(len(spec.inputs))]
        spark.createDataFrame(rows, "i int, levels string").coalesce(1).write.mode("overwrite").parquet(f"{folder}/levels")
        return cls(spark, spec, folder, levels)

    @classmethod
    def open(cls, spec: RankJoinSpec, folder: str) -> "RankedStore":
        spark = spec.inputs[0].df.sparkSession
        got = {r["i"]: json.loads(r["levels"]) for r in spark.read.parquet(f"{folder}/levels").collect()}  # a row an input
        return cls(spark, spec, folder, Levels([got[i][0] for i in sorted(got)], [got[i][1] for i in sorted(got)]))

    def between(self, i: int, low: float | None, high: float | None) -> DataFrame:
        """Rows of input i with low <= bound < high; the filter reaches the scan."""
        return _within(self.parts[i], self.bounds[i], low, high)


def scan_metrics(df: DataFrame) -> dict[str, int]:
    """What the file scans of an executed plan did, those that filled its buffers included: rows they put out,
    files and their bytes."""
    out = {"rows": 0, "files": 0, "bytes": 0, "scans": 0}
    identity, known = df.sparkSession._jvm.System.identityHashCode, set()

    def walk(plan) -> None:
        name = plan.getClass().getSimpleName()
        if name == "AdaptiveSparkPlanExec":
            return walk(plan.executedPlan())
        if name.endswith("QueryStageExec"):
            return walk(plan.plan())
        if name == "ReusedExchangeExec":
            return None
        if name == "InMemoryTableScanExec":
            builder = plan.relation().cacheBuilder()
            if identity(builder) not in known:
                known.add(identity(builder))
                walk(builder.cachedPlan())
            return None
        if name == "FileSourceScanExec":
            metrics = plan.metrics()
            out["scans"] += 1
            for key, metric in (("rows", "numOutputRows"), ("files", "numFiles"), ("bytes", "filesSize")):
                got = metrics.get(metric)
                out[key] += got.get().value() if got.isDefined() else 0
        children = plan.children()
        for k in range(children.size()):
            walk(children.apply(k))
        return None

    walk(df._jdf.queryExecution().executedPlan())
    return out
