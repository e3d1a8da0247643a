"""Depths of the corner-bound algorithms in closed relational form.

Let s be the K-th best score.  The buffered K-th score never exceeds s and the corner bound never rises,
so the loop halts at the first step by which both have reached s: the step r at which the K-th result with
score >= s is complete, and the step q by which every input shows a bound <= s or is exhausted.  Pull steps
are ranks: arithmetic for round-robin, a merge by previous bound for adaptive pulling.  Only rows with
bound >= s, and the first below in each input, matter.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .baselines import terminal_score
from .ranked import with_pos
from .spec import RankJoinSpec


@dataclass
class Prefixes:
    spec: RankJoinSpec
    s: float | None
    sizes: list[int]
    above: list[int]  # rows with bound > s
    reach: list[int]  # rows with bound >= s
    ranked: list[DataFrame]  # prepared rows with bound >= s, with pos


def prefixes(spec: RankJoinSpec, s: float | None = None) -> Prefixes:
    s = terminal_score(spec) if s is None else s
    sizes, above, reach, ranked = [], [], [], []
    for i in range(len(spec.inputs)):
        df, b = spec.prepared(i), F.col(spec.bound_column(i))
        low = F.lit(float("-inf") if s is None else s)
        r = df.agg(F.count("*").alias("n"), F.count_if(b > low).alias("gt"), F.count_if(b >= low).alias("ge")).first()
        sizes.append(r["n"])
        above.append(r["gt"])
        reach.append(r["ge"])
        ranked.append(with_pos(df.where(b >= low), spec.order(i)))
    return Prefixes(spec, s, sizes, above, reach, ranked)


def round_robin_step(sizes: list[int], i: int, p: int) -> int:
    """Pull number of row p of input i; exhausted inputs are skipped."""
    return sum(min(n, p) for n in sizes[: i + 1]) + sum(min(n, p - 1) for n in sizes[i + 1 :])


def depths_at(sizes: list[int], step: int) -> list[int]:
    """Rows of each input read by round-robin after ``step`` pulls."""
    out = []
    for i, n in enumerate(sizes):
        low, high = 0, n
        while low < high:
            mid = (low + high + 1) // 2
            low, high = (mid, high) if round_robin_step(sizes, i, mid) <= step else (low, mid - 1)
        out.append(low)
    return out


def _adaptive_steps(p: Prefixes) -> DataFrame:
    """(input, pos, step) of the rows pulled while some bound is still >= s: all inputs merged by
    (bound of the row before, falling; position; input)."""
    spec, parts = p.spec, []
    for i, df in enumerate(p.ranked):
        b = spec.bound_column(i)
        after = df.select((F.col("pos") + 1).alias("pos"), F.col(b).alias("before")).where(F.col("pos") <= p.sizes[i])
        if p.sizes[i]:
            first = df.sparkSession.createDataFrame([(1, spec.top())], "pos long, before double")
            after = first.unionByName(after)
        parts.append(after.withColumn("input", F.lit(i)))
    merged = parts[0]
    for x in parts[1:]:
        merged = merged.unionByName(x)
    return with_pos(merged, [F.col("before").desc(), F.col("pos"), F.col("input")], "step").select("input", "pos", "step")


def _results(p: Prefixes) -> DataFrame:
    """Results with score >= s, with the positions of their rows (``input__pos``)."""
    names = [x.name for x in p.spec.inputs]
    rows = {i: p.ranked[i].withColumnRenamed("pos", f"{names[i]}__pos") for i in range(len(names))}
    return p.spec.scored(p.spec.join(rows)).where(F.col("score") >= F.lit(p.s))


def round_robin_column(p: Prefixes, inputs: list[int]) -> Column:
    """Pull number at which the last of a result's rows (``input__pos``) is read by round-robin."""
    steps = []
    for i in inputs:
        q = F.col(f"{p.spec.inputs[i].name}__pos")
        total = F.lit(0)
        for j, size in enumerate(p.sizes):
            total = total + F.least(F.lit(size), q if j <= i else q - 1)
        steps.append(total)
    return F.greatest(*steps) if len(steps) > 1 else steps[0]


def _kth_step(p: Prefixes, results: DataFrame, step: Column) -> int:
    """Pull number at which K results with score >= s are complete."""
    return results.select(step.alias("v")).orderBy("v").limit(p.spec.k).agg(F.max("v")).first()[0]


def _with_steps(p: Prefixes, order: DataFrame, results: DataFrame) -> tuple[DataFrame, Column]:
    names = [x.name for x in p.spec.inputs]
    for i, x in enumerate(names):
        mine = order.where(F.col("input") == i).select(F.col("pos").alias(f"{x}__pos"), F.col("step").alias(f"{x}__step"))
        results = results.join(mine, f"{x}__pos")
    steps = [F.col(f"{x}__step") for x in names]
    return results, F.greatest(*steps) if len(steps) > 1 else steps[0]


def corner_depths(spec: RankJoinSpec, pull: str = "adaptive", strict: bool = False, p: Prefixes | None = None) -> list[int]:
    """Rows read from each input.  ``strict``: halt only when no unseen result can tie."""
    p = p or prefixes(spec)
    n = len(spec.inputs)
    if p.s is None:
        return list(p.sizes)
    # the first row at which an input's bound has come down to s (below s, if strict), or its last row
    quota = [min((p.reach[i] if strict else p.above[i]) + 1, p.sizes[i]) for i in range(n)]
    if pull == "round_robin":
        q_step = max(round_robin_step(p.sizes, i, quota[i]) for i in range(n) if p.sizes[i])
        return depths_at(p.sizes, max(q_step, _kth_step(p, _results(p), round_robin_column(p, list(range(n))))))
    order = _adaptive_steps(p)
    r = _kth_step(p, *_with_steps(p, order, _results(p)))
    wanted = [(F.col("input") == i) & (F.col("pos") == quota[i]) for i in range(n) if p.sizes[i]]
    cond = wanted[0]
    for w in wanted[1:]:
        cond = cond | w
    q_step = order.where(cond).agg(F.max("step")).first()[0]
    got = {x["input"]: x["n"] for x in order.where(F.col("step") <= max(q_step, r)).groupBy("input").agg(F.count("*").alias("n")).collect()}
    return [got.get(i, 0) for i in range(n)]


def corner_floor(spec: RankJoinSpec, p: Prefixes | None = None) -> list[int]:
    """Least depth of each input that any algorithm with the corner bound can have."""
    p = p or prefixes(spec)
    return [n if p.s is None else min(a + 1, n) for a, n in zip(p.above, p.sizes)]


def classify(spec: RankJoinSpec, p: Prefixes | None = None) -> dict:
    """Class tags: inputs, most scores of an input, threshold ties inside one input and between inputs."""
    p = p or prefixes(spec)
    at = [g - a for g, a in zip(p.reach, p.above)]
    return {"n": len(spec.inputs), "e": max(len(x.scores) for x in spec.inputs), "intra": any(x >= 2 for x in at), "inter": sum(x >= 1 for x in at) >= 2}
