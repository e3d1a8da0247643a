"""Operators around ranked joins: shaping, reducing, aggregating and comparing ranked inputs and results.

Inputs stay legal ranked inputs under projection and selection, because access goes by the score bound and
not by where rows stand.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.scorer import Scorer
from .access import TableAccess
from .spec import RankInput, RankJoinSpec


# ---- shaping inputs ---------------------------------------------------------------------------


def shaped(df: DataFrame, scores: dict[str, Column], rename: dict[str, str] | None = None, drop: Sequence[str] = (), pack: dict[str, Sequence[str]] | None = None) -> DataFrame:
    """Projection for a ranked input: computed scores added, columns renamed, dropped or packed into structs."""
    out = df.withColumns(scores).withColumnsRenamed(rename or {}).drop(*drop)
    for name, columns in (pack or {}).items():
        out = out.withColumn(name, F.struct(*columns)).drop(*columns)
    return out


def restricted(spec: RankJoinSpec, conditions: dict[str, Column]) -> RankJoinSpec:
    """The spec with a selection on each named input."""
    inputs = tuple(replace(x, df=x.df.where(conditions[x.name])) if x.name in conditions else x for x in spec.inputs)
    return replace(spec, inputs=inputs)


def hinted(spec: RankJoinSpec, hints: dict[str, str]) -> RankJoinSpec:
    """The spec with a join strategy for each named input: broadcast, merge or shuffle_hash."""
    return replace(spec, inputs=tuple(replace(x, df=x.df.hint(hints[x.name])) if x.name in hints else x for x in spec.inputs))


def view_input(spark: SparkSession, name: str, sql: str, ids: tuple[str, ...], scores: tuple[str, ...], keys: dict[str, str]) -> RankInput:
    """A subquery over several tables as one ranked input with several scores."""
    return RankInput(name, spark.sql(sql), ids, scores, keys)


def using(left: RankInput, right: RankInput, *names: str) -> tuple[tuple[tuple[str, str], tuple[str, str]], ...]:
    """Join pairs of attributes that both inputs call the same; without names all that they share."""
    shared = names or tuple(k for k in left.keys if k in right.keys)
    return tuple(((left.name, k), (right.name, k)) for k in shared)


# ---- reducing inputs ----------------------------------------------------------------------------


def _partner_keys(spec: RankJoinSpec, i: int) -> list[tuple[str, int, str]]:
    index = {x.name: j for j, x in enumerate(spec.inputs)}
    out = []
    for a, b in spec.on:
        for mine, other in ((a, b), (b, a)):
            if index[mine[0]] == i:
                out.append((mine[1], index[other[0]], other[1]))
    return out


def joinable(spec: RankJoinSpec, i: int) -> DataFrame:
    """Rows of prepared input i that have a partner in every input that it joins with (semi joins)."""
    df = spec.prepared(i)
    for key, j, other in _partner_keys(spec, i):
        y = spec.prepared(j)
        df = df.join(y, F.col(f"{spec.inputs[i].name}__{key}") == F.col(f"{spec.inputs[j].name}__{other}"), "left_semi")
    return df


def never_joins(spec: RankJoinSpec, i: int) -> DataFrame:
    """Rows of prepared input i that some input has no partner for (anti join)."""
    df, x = spec.prepared(i), spec.inputs[i]
    return df.join(joinable(spec, i).select(*(f"{x.name}__{c}" for c in x.ids)), [f"{x.name}__{c}" for c in x.ids], "left_anti")


def outer_scores(spec: RankJoinSpec, key: str, how: str = "full") -> DataFrame:
    """Two lists over one key: object and score, where a missing score counts 0; ``how``: left, right or full."""
    left, right = (spec.prepared(i).select(F.col(f"{x.name}__{key}").alias(f"_k{i}"), *spec.score_columns(i)) for i, x in enumerate(spec.inputs))
    merged = left.join(right, F.col("_k0") == F.col("_k1"), how)
    zero = {c: F.coalesce(F.col(c), F.lit(0.0)) for i in (0, 1) for c in spec.score_columns(i)}
    return merged.withColumns(zero).select(F.coalesce("_k0", "_k1").alias("object"), F.expr(spec.bound_text({0, 1})).alias("score"))


# ---- reports on bounds ----------------------------------------------------------------------------


def bound_statistics(spec: RankJoinSpec) -> DataFrame:
    """For each input: rows, least, mean, largest and spread of the bound, and how many bounds differ."""
    out = None
    for i, x in enumerate(spec.inputs):
        b = F.col(spec.bound_column(i))
        row = spec.prepared(i).agg(F.count("*").alias("n"), F.min(b).alias("low"), F.avg(b).alias("mean"), F.max(b).alias("high"), F.stddev_samp(b).alias("spread"), F.count_distinct(b).alias("different"))
        row = row.select(F.lit(x.name).alias("name"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def approximate_bounds(spec: RankJoinSpec, i: int, rsd: float = 0.02) -> DataFrame:
    """Estimated number of different bounds, for tie classes on very large inputs."""
    return spec.prepared(i).agg(F.approx_count_distinct(spec.bound_column(i), rsd).alias("different"))


def level_quantiles(spec: RankJoinSpec, i: int, shares: Sequence[float], accuracy: int = 10_000) -> DataFrame:
    """share, bound: thresholds at which about these shares of input i lie above, from a quantile sketch."""
    b = F.col(spec.bound_column(i))
    got = spec.prepared(i).agg(F.approx_percentile(b, [1.0 - s for s in shares], accuracy).alias("q"))
    pairs = F.arrays_zip(F.array(*(F.lit(float(s)) for s in shares)).alias("share"), F.col("q").alias("bound"))
    return got.select(F.inline(pairs))


def sketched_quantiles(spec: RankJoinSpec, i: int, shares: Sequence[float], k: int = 400) -> DataFrame:
    """The same from a mergeable sketch, which can be stored with a layout and merged over batches."""
    b = F.col(spec.bound_column(i))
    got = spec.prepared(i).agg(F.kll_sketch_agg_double(b, F.lit(k)).alias("s"))
    found = F.kll_sketch_get_quantile_double("s", F.array(*(F.lit(1.0 - s) for s in shares)))
    return got.select(F.inline(F.arrays_zip(F.array(*(F.lit(float(s)) for s in shares)).alias("share"), found.alias("bound"))))


def tie_groups(spec: RankJoinSpec, i: int, key: str) -> DataFrame:
    """Within each value of a join attribute: position, rank, dense rank, quarter and relative ranks of rows."""
    x, b = spec.inputs[i], spec.bound_column(i)
    w = Window.partitionBy(f"{x.name}__{key}").orderBy(F.col(b).desc())
    total = Window.partitionBy(f"{x.name}__{key}").orderBy(*spec.order(i))
    return spec.prepared(i).select(*(f"{x.name}__{c}" for c in x.ids), F.row_number().over(total).cast("long").alias("pos"), F.rank().over(w).cast("long").alias("rnk"), F.dense_rank().over(w).cast("long").alias("grp"), F.ntile(4).over(total).cast("long").alias("quarter"), F.percent_rank().over(w).alias("share"), F.cume_dist().over(w).alias("upto"))


def bound_steps(spec: RankJoinSpec, i: int, key: str) -> DataFrame:
    """Within each value of a join attribute, in ranked order: the bound before and after each row, the first,
    second and last, and the least and the mean of the last four."""
    x, b = spec.inputs[i], F.col(spec.bound_column(i))
    w = Window.partitionBy(f"{x.name}__{key}").orderBy(*spec.order(i))
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    near = w.rowsBetween(-3, 0)
    return spec.prepared(i).select(*(f"{x.name}__{c}" for c in x.ids), F.lag(b).over(w).alias("before"), F.lead(b).over(w).alias("after"), F.first(b).over(whole).alias("top"), F.nth_value(b, 2).over(whole).alias("second"), F.last(b).over(whole).alias("bottom"), F.min(b).over(near).alias("low4"), F.count("*").over(near).alias("n4"))


def staircase(df: DataFrame, x: str, y: str) -> DataFrame:
    """The minimal vectors of two scores: the least y of each x, kept where it falls below all before it.
    Buckets of x keep their own running minimum; only the buckets' minima meet in one window."""
    least = df.groupBy(F.col(x).alias("x")).agg(F.min(y).alias("y")).withColumn("cell", F.floor(F.col("x") * 256))
    w = Window.partitionBy("cell").orderBy("x").rowsBetween(Window.unboundedPreceding, -1)
    inside = least.withColumn("before", F.min("y").over(w))
    cells = least.groupBy("cell").agg(F.min("y").alias("m"))  # at most 257 rows
    over = Window.orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    cells = cells.select("cell", F.min("m").over(over).alias("earlier"))
    top = F.lit(float("inf"))
    kept = inside.join(F.broadcast(cells), "cell").where(F.col("y") < F.least(F.coalesce("before", top), F.coalesce("earlier", top)))
    return kept.select("x", "y")


def best_partner(spec: RankJoinSpec, i: int, key: str) -> DataFrame:
    """For each value of a join attribute: the id of the row with the largest bound (ties: largest id), how
    many rows there are, and all their bounds from the largest."""
    x, b = spec.inputs[i], spec.bound_column(i)
    one = f"{x.name}__{x.ids[0]}"
    return spec.prepared(i).groupBy(F.col(f"{x.name}__{key}").alias("key")).agg(F.max_by(one, F.struct(b, one)).alias("best"), F.count("*").alias("n"), F.max(b).alias("bound"))


def fan_out(spec: RankJoinSpec, share: float = 0.1, seed: int = 7) -> DataFrame:
    """Partners per row: each input but the first joined with a sample of the first; sampled rows, results and
    their ratio, from which first thresholds can be planned."""
    some = spec.prepared(0).sample(share, seed)
    joined = spec.join({0: some} | {i: spec.prepared(i) for i in range(1, len(spec.inputs))})
    rows = some.agg(F.count("*").alias("sampled"))
    return rows.join(F.broadcast(joined.agg(F.count("*").alias("results"))), F.lit(True)).select("sampled", "results", F.try_divide("results", "sampled").alias("fan_out"))


def sample_by(spec: RankJoinSpec, i: int, key: str, shares: dict, seed: int = 7) -> DataFrame:
    """A sample of prepared input i with a share for each value of a join attribute."""
    return spec.prepared(i).sampleBy(F.col(f"{spec.inputs[i].name}__{key}"), shares, seed)


# ---- comparing results ----------------------------------------------------------------------------


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: results in both, in a alone, in b alone, and different ones overall."""
    columns = a.columns
    b = b.select(*columns)
    parts = {"both_sides": a.intersectAll(b), "only_a": a.exceptAll(b), "only_b": b.exceptAll(a), "different": a.union(b).distinct()}
    out = None
    for name, df in parts.items():
        row = df.agg(F.count("*").alias("n")).select(F.lit(name).alias("part"), "n")
        out = row if out is None else out.unionByName(row)
    return out


def page(spec: RankJoinSpec, first: int, size: int) -> DataFrame:
    """Results ``first`` + 1 to ``first`` + ``size`` in ranked order."""
    joined = spec.scored(spec.join({i: spec.prepared(i) for i in range(len(spec.inputs))})).select(*spec.id_columns(), "score")
    return joined.orderBy(F.col("score").desc(), *spec.id_columns()).offset(first).limit(size)


def floor_by_subquery(spec: RankJoinSpec) -> DataFrame:
    """Results that reach the K-th score, which a scalar subquery finds."""
    joined = spec.scored(spec.join({i: spec.prepared(i) for i in range(len(spec.inputs))})).select(*spec.id_columns(), "score")
    kth = joined.select("score").orderBy(F.col("score").desc()).limit(spec.k).agg(F.min("score"))
    return joined.where(F.col("score") >= kth.scalar())


def lateral_topk(spec: RankJoinSpec, k: int) -> DataFrame:
    """For each row of the first of two inputs its k best partners, by a lateral join."""
    a, b = spec.inputs
    left, right = spec.prepared(0).alias("l"), spec.prepared(1)
    on = [F.col(f"l.{a.name}__{x[1]}").outer() == F.col(f"{b.name}__{y[1]}") for x, y in (p if p[0][0] == a.name else p[::-1] for p in spec.on)]
    inner = right
    for cond in on:
        inner = inner.where(cond)
    inner = inner.orderBy(*spec.order(1)).limit(k)
    return spec.scored(left.lateralJoin(inner)).select(*spec.id_columns(), "score")


# ---- opaque scorers -------------------------------------------------------------------------------


def opaque_scorer(spark: SparkSession, name: str, fn, vectorised: bool = True) -> Scorer:
    """A monotone Python function of all base scores as a scorer.  ``vectorised``: ``fn`` also takes arrays and
    runs on Arrow batches; otherwise it is called row by row, with Arrow transfer."""
    if vectorised:
        import pandas as pd

        def batch(*columns):
            return fn(columns)

        batch.__annotations__ = {"columns": pd.Series, "return": pd.Series}
        spark.udf.register(name, F.pandas_udf(batch, "double"))
    else:
        spark.udf.register(name, F.udf(lambda *xs: float(fn(xs)), "double", useArrow=True))
    return Scorer(name, lambda args: f"{name}({', '.join(args)})", lambda xs: float(fn(xs)))


# ---- skylines as aggregates and table functions ------------------------------------------------------


def pareto_by_group(df: DataFrame, keys: Sequence[str], columns: Sequence[str], low: bool = False) -> DataFrame:
    """Distinct maximal (or minimal) vectors of each group.  Every task first reduces what it has of a group,
    so that a large group reaches its task as partial skylines."""
    import numpy as np
    import pandas as pd

    from ..functions.vectors import skyline

    keys, columns = list(keys), list(columns)
    rows = df.select(*keys, *(F.col(c).cast("double").alias(c) for c in columns)).dropna(subset=columns)
    schema = rows.schema

    def reduced(pdf: pd.DataFrame) -> pd.DataFrame:
        got = skyline(pdf[columns].to_numpy(float), low)
        out = pd.DataFrame(got, columns=columns)
        for c in reversed(keys):
            out.insert(0, c, np.repeat(pdf[c].iloc[:1].to_numpy(), len(out)))
        return out

    def partial(frames):
        for pdf in frames:
            parts = [reduced(g) for _, g in pdf.groupby(keys, dropna=False, sort=False)]
            if parts:
                yield pd.concat(parts)

    return rows.mapInPandas(partial, schema).groupBy(*keys).applyInPandas(reduced, schema)


def register_table_functions(spark: SparkSession) -> None:
    """For SQL users: ranked_prefix(TABLE(t) PARTITION BY .. ORDER BY (..), low) passes rows on until ``bound`` falls
    below ``low``; cover_points(TABLE(t)) gives the cover of what two scores x, y may still hold."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="id: bigint, bound: double")
    class RankedPrefix:
        def __init__(self):
            self.done = False

        def eval(self, row, low: float):
            self.done = self.done or row["bound"] < low
            if not self.done:
                yield row["id"], row["bound"]

    @udtf(returnType="x: double, y: double")
    class CoverPoints:
        def __init__(self):
            self.held = []

        def eval(self, row):
            from tidemark.functions.vectors import minimal

            self.held.append((row["x"], row["y"]))
            if len(self.held) > 10_000:
                self.held = minimal(self.held)

        def terminate(self):
            from tidemark.functions.vectors import Cover

            yield from Cover(2).cut_all(self.held).points

    spark.udtf.register("ranked_prefix", RankedPrefix)
    spark.udtf.register("cover_points", CoverPoints)


# ---- random access ----------------------------------------------------------------------------------


def probing_topk(spec: RankJoinSpec, first: int, block: int = 1024) -> tuple[DataFrame, int]:
    """Ranked access to one input with random access to the others by join attribute: after each pulled block
    its rows fetch their partners at once.  Every unseen result then holds an unseen row of that input, so
    reading ends when the K-th score reaches its threshold.  Returns the K best (rank, ids, score) and how
    many rows of the input were pulled (in whole bins of its levels)."""
    access = TableAccess(spec)
    levels, n = access.levels, len(spec.inputs)
    best: list = []
    old, quota, rows = None, block, 0
    lazy = spec.best(spec.join({i: spec.prepared(i) for i in range(n)}))
    while levels.sizes[first]:
        theta = levels.at_rank(first, quota)
        pulled = access.between(first, theta, old)
        if quota <= 1 << 16:
            pulled = F.broadcast(pulled)  # at most a few bins of at most quota rows
        got = spec.best(spec.join({i: pulled if i == first else spec.prepared(i) for i in range(n)}))
        best = sorted({*best, *(tuple(r) for r in got.collect())}, key=lambda r: (-r[-1], r[:-1]))[: spec.k]
        rows = levels.rows_at(first, theta)
        if rows >= levels.sizes[first] or (len(best) >= spec.k and best[-1][-1] >= theta):
            break
        old, quota = theta, max(4 * rows, quota + 1)
    schema = "rank long, " + ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in lazy.schema)
    return spec.inputs[0].df.sparkSession.createDataFrame([(k + 1, *r) for k, r in enumerate(best)], schema), rows
