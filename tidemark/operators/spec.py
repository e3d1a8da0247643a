"""Instances of the top-K join: inputs, join condition, scorer, K."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.scorer import ONE, Scorer, rescaled


@dataclass(frozen=True)
class RankInput:
    """One ranked input.  ``keys``: alias -> SQL of join attributes; ``scores``: SQL of base scores in
    [0, 1]; ``ids``: columns that identify a row and break ties (together they must be unique)."""

    name: str
    df: DataFrame
    ids: tuple[str, ...]
    scores: tuple[str, ...] = ()
    keys: dict[str, str] = field(default_factory=dict)
    null_as_zero: bool = False


@dataclass(frozen=True)
class RankJoinSpec:
    """``on``: ((input, key), (input, key)) pairs of equal join attributes; ``theta``: further SQL
    predicates over ``input__key`` columns (bands, adjacency, containment).  ``ties``: which results of the
    K-th score are in the answer: any, those of least ids (deterministic), or all."""

    inputs: tuple[RankInput, ...]
    scorer: Scorer
    k: int
    on: tuple[tuple[tuple[str, str], tuple[str, str]], ...] = ()
    theta: tuple[str, ...] = ()
    ties: str = "deterministic"

    def __post_init__(self):
        if self.k < 1:
            raise ValueError("K must be at least 1")
        if self.ties not in ("any", "deterministic", "all"):
            raise ValueError(f"ties: {self.ties}")
        names = [i.name for i in self.inputs]
        if len(set(names)) != len(names):
            raise ValueError("input names must differ")
        known = {(i.name, k) for i in self.inputs for k in i.keys}
        for a, b in self.on:
            if a not in known or b not in known:
                raise ValueError(f"unknown join attribute in {a} = {b}")

    # ---- columns of a prepared input: name__id, name__key, name__b1.., name__bound

    def score_columns(self, i: int) -> list[str]:
        return [f"{self.inputs[i].name}__b{m + 1}" for m in range(len(self.inputs[i].scores))]

    def bound_text(self, present: set[int]) -> str:
        """Score with all base scores of absent inputs set to 1."""
        args = []
        for i, x in enumerate(self.inputs):
            args += self.score_columns(i) if i in present else [ONE] * len(x.scores)
        return self.scorer.text(args)

    def first_arg(self, i: int) -> int:
        return sum(len(x.scores) for x in self.inputs[:i])

    def top(self) -> float:
        """S(1, ..., 1)."""
        return self.scorer.value([1.0] * self.first_arg(len(self.inputs)))

    def bound_column(self, i: int) -> str:
        return f"{self.inputs[i].name}__bound"

    def prepared(self, i: int) -> DataFrame:
        """Input i with only what the join needs, base scores computed once, and its score bound."""
        x = self.inputs[i]
        cols = [F.col(c).alias(f"{x.name}__{c}") for c in x.ids]
        cols += [F.expr(e).alias(f"{x.name}__{k}") for k, e in x.keys.items() if k not in x.ids]
        for m, e in enumerate(x.scores):
            c = F.expr(e).cast("double")
            cols.append((F.coalesce(c, F.lit(0.0)) if x.null_as_zero else c).alias(f"{x.name}__b{m + 1}"))
        df = x.df.select(*cols)
        return df.withColumn(self.bound_column(i), F.expr(self.bound_text({i})))

    def order(self, i: int) -> list[Column]:
        """Ranked access: bound falling, then ids."""
        x = self.inputs[i]
        return [F.col(self.bound_column(i)).desc(), *(F.col(f"{x.name}__{c}") for c in x.ids)]

    def violates(self, i: int) -> Column:
        """True where a base score of prepared input i is null, NaN or outside [0, 1]."""
        bad = F.lit(False)
        for c in self.score_columns(i):
            bad = bad | F.col(c).isNull() | F.isnan(c) | (F.col(c) < 0) | (F.col(c) > 1)
        return F.coalesce(bad, F.lit(True))

    def violations(self, i: int) -> DataFrame:
        """Those rows."""
        return self.prepared(i).where(self.violates(i))

    def join_order(self) -> list[int]:
        """Each next input shares a join attribute with those before it where one does."""
        index = {x.name: i for i, x in enumerate(self.inputs)}
        links = [(index[a[0]], index[b[0]]) for a, b in self.on]
        out, rest = [0], list(range(1, len(self.inputs)))
        while rest:
            near = [i for i in rest if any({i, j} == set(x) for x in links for j in out)]
            out.append((near or rest)[0])
            rest.remove(out[-1])
        return out

    def join(self, parts: dict[int, DataFrame]) -> DataFrame:
        """Join of the given prepared inputs on all conditions among them."""
        seen: list[int] = []
        out = None
        for i in (i for i in self.join_order() if i in parts):
            if out is None:
                out = parts[i]
            else:
                names = {self.inputs[j].name for j in seen}
                me = self.inputs[i].name
                cond = None
                for a, b in self.on:
                    if {a[0], b[0]} <= names | {me} and me in (a[0], b[0]) and a[0] != b[0]:
                        c = F.col(f"{a[0]}__{a[1]}") == F.col(f"{b[0]}__{b[1]}")
                        cond = c if cond is None else cond & c
                for t in self.theta:
                    used = {x.name for x in self.inputs if f"{x.name}__" in t}
                    if me in used and used <= names | {me}:
                        cond = F.expr(t) if cond is None else cond & F.expr(t)
                out = out.join(parts[i], cond) if cond is not None else out.crossJoin(parts[i])
            seen.append(i)
        return out

    def id_columns(self) -> list[str]:
        return [f"{x.name}__{c}" for x in self.inputs for c in x.ids]

    def scored(self, joined: DataFrame) -> DataFrame:
        return joined.withColumn("score", F.expr(self.bound_text(set(range(len(self.inputs))))))

    def best(self, joined: DataFrame, k: int | None = None) -> DataFrame:
        """The K best results, in order: ids of all inputs and score."""
        cols = self.id_columns()
        rows = self.scored(joined).select(*cols, "score")
        return rows.orderBy(F.col("score").desc(), *cols).limit(k or self.k)

    def with_k(self, k: int) -> "RankJoinSpec":
        return replace(self, k=k)


def normalise(spec: RankJoinSpec, maxima: list[list[float]] | None = None) -> tuple[RankJoinSpec, list[float]]:
    """The spec with base scores divided by known maxima and a scorer that multiplies them back, so that bounds
    take each absent score for its maximum; without ``maxima`` they are read from the inputs, one aggregate
    each.  Also returns the maxima, in the scorer's order."""
    if maxima is None:
        maxima = []
        for i in range(len(spec.inputs)):
            cols = spec.score_columns(i)
            row = spec.prepared(i).agg(*(F.max(c) for c in cols)).first() if cols else ()
            maxima.append([1.0 if m is None or m <= 0 else float(m) for m in row])
    inputs = tuple(replace(x, scores=tuple(f"CAST({e} AS DOUBLE) / CAST({m!r} AS DOUBLE)" for e, m in zip(x.scores, ms))) for x, ms in zip(spec.inputs, maxima))
    flat = [m for ms in maxima for m in ms]
    return replace(spec, inputs=inputs, scorer=rescaled(spec.scorer, flat)), flat
