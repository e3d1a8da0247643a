"""What ranked access is compared with."""

from __future__ import annotations

import heapq
import itertools
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .spec import RankJoinSpec


def ranked_output(spec: RankJoinSpec, best: DataFrame) -> DataFrame:
    """Adds rank; ``best`` has at most K rows, so one partition holds them."""
    w = Window.orderBy(F.col("score").desc(), *spec.id_columns())
    return best.select(F.row_number().over(w).cast("long").alias("rank"), *spec.id_columns(), "score")


def leading_rows(spec: RankJoinSpec, i: int, k: int, group: str = "") -> DataFrame:
    """Input i without rows before which k rows of the same join attributes come: such a row is at most as good in
    one score, equal in the others, and later by ids, so in each of its results k other rows can take its place
    and give k results that precede it.  Holds for every monotone scorer, ties included."""
    x = spec.inputs[i]
    used = {c for pair in spec.on for name, c in pair if name == x.name}
    if any(f"{x.name}__" in t for t in spec.theta):
        used |= set(x.keys)
    keys = sorted({f"{x.name}__{c}" for c in used} | ({group} if group.startswith(f"{x.name}__") else set()))
    first, rest = spec.score_columns(i)[:1], spec.score_columns(i)[1:]
    w = Window.partitionBy(*keys, *rest).orderBy(*(F.col(c).desc() for c in first), *(f"{x.name}__{c}" for c in x.ids))
    return spec.prepared(i).withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= k).drop("_r")


def full_join_topk(spec: RankJoinSpec, leading: bool = False) -> DataFrame:
    """Read everything, join, sort, limit.  ``leading``: for join attributes with few values, where all pairs are
    too many, the join is of the rows that can be in an answer."""
    part = (lambda i: leading_rows(spec, i, spec.k)) if leading else spec.prepared
    return ranked_output(spec, spec.best(spec.join({i: part(i) for i in range(len(spec.inputs))})))


def full_join_with_ties(spec: RankJoinSpec) -> DataFrame:
    """All results whose score is among the K best (ties at the K-th place stay): the K-th score first,
    then a filter, so that no window spans all results."""
    joined = spec.scored(spec.join({i: spec.prepared(i) for i in range(len(spec.inputs))}))
    kth = joined.select("score").orderBy(F.col("score").desc()).limit(spec.k).agg(F.min("score").alias("kth"))
    kept = joined.join(F.broadcast(kth), F.col("score") >= F.col("kth"))  # one row
    return kept.select(*spec.id_columns(), "score")


def prune_join(spec: RankJoinSpec, floor: float) -> DataFrame:
    """Any K results give a floor under the K-th best score; only rows whose bound reaches it can be in
    a better result."""
    parts = {i: spec.prepared(i).where(F.col(spec.bound_column(i)) >= F.lit(floor)) for i in range(len(spec.inputs))}
    return ranked_output(spec, spec.best(spec.join(parts)))


def terminal_score(spec: RankJoinSpec) -> float | None:
    """K-th best score by full join; None with fewer than K results."""
    rows = spec.best(spec.join({i: spec.prepared(i) for i in range(len(spec.inputs))})).select("score").collect()
    return rows[-1]["score"] if len(rows) == spec.k else None


def list_merge_topk(spec: RankJoinSpec, key: str) -> DataFrame:
    """All inputs are lists over one unique key; an object missing from a list scores 0 there."""
    frames = []
    for i, x in enumerate(spec.inputs):
        frames.append(spec.prepared(i).select(F.col(f"{x.name}__{key}").alias("object"), *spec.score_columns(i)))
    merged = reduce(lambda a, b: a.join(b, "object", "full"), frames)
    merged = merged.fillna(0.0, [c for i in range(len(spec.inputs)) for c in spec.score_columns(i)])
    merged = merged.withColumn("score", F.expr(spec.bound_text(set(range(len(spec.inputs))))))
    best = merged.select("object", "score").orderBy(F.col("score").desc(), "object").limit(spec.k)
    return best.select(F.row_number().over(Window.orderBy(F.col("score").desc(), "object")).cast("long").alias("rank"), "object", "score")


# ---- on Python rows, for small instances --------------------------------------------------------


def brute_force(inputs, scorer, k, valid) -> list[tuple[float, tuple[int, ...]]]:
    """inputs: lists of (key, scores); valid: keys of a full combination -> bool."""
    out = []
    for combo in itertools.product(*(range(len(r)) for r in inputs)):
        rows = [r[c] for r, c in zip(inputs, combo)]
        if valid([r[0] for r in rows]):
            out.append((scorer.value([s for r in rows for s in r[1]]), combo))
    return sorted(out, key=lambda x: (-x[0], x[1]))[:k]


def best_first(inputs, scorer, k, valid_partial) -> list[tuple[float, tuple[int, ...]]]:
    """Search over partial combinations by falling score bound; ``valid_partial`` tests keys so far."""
    dims = [len(r[0][1]) if r else 0 for r in inputs]
    ones = lambda i: [1.0] * sum(dims[i:])
    heap = [(-scorer.value(ones(0)), ())]
    out = []
    while heap and len(out) < k:
        bound, combo = heapq.heappop(heap)
        if len(combo) == len(inputs):
            out.append((-bound, combo))
            continue
        i = len(combo)
        have = [inputs[j][c] for j, c in enumerate(combo)]
        for c, row in enumerate(inputs[i]):
            rows = [*have, row]
            if valid_partial([r[0] for r in rows]):
                heapq.heappush(heap, (-scorer.value([s for r in rows for s in r[1]] + ones(i + 1)), (*combo, c)))
    return out
