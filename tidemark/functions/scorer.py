"""Monotone scorers.  A scorer writes one arithmetic text that Spark and other SQL engines evaluate in the
same order, and has a Python twin for cover points on the driver.  Arguments are flat: all base scores of
input 1, then of input 2, and so on."""

from __future__ import annotations

import itertools
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ONE = "CAST(1 AS DOUBLE)"


@dataclass(frozen=True)
class Scorer:
    name: str
    text: Callable[[Sequence[str]], str]
    value: Callable[[Sequence[float]], float]
    #: how per-input parts combine ('sum', 'min', 'max', 'product'), or '' if the scorer is not separable
    fold: str = ""
    #: part of one input: (input's first argument index, its scores) -> part
    part: Callable[[int, Sequence[float]], float] | None = None

    def column(self, args: Sequence[str]) -> Column:
        return F.expr(self.text(list(args)))

    def combine(self, parts: Sequence[float]) -> float:
        """Score from per-input parts of a separable scorer."""
        if self.fold == "min":
            return min(parts)
        if self.fold == "max":
            return max(parts)
        total = 1.0 if self.fold == "product" else 0.0
        for p in parts:
            total = total * p if self.fold == "product" else total + p
        return total


def _chain(op: str) -> Callable[[Sequence[str]], str]:
    return lambda args: "(" + f" {op} ".join(args) + ")"


def _add(xs: Sequence[float]) -> float:
    total = xs[0] if xs else 0.0
    for x in xs[1:]:
        total = total + x
    return total


def plain_sum() -> Scorer:
    return Scorer("sum", _chain("+"), _add, "sum", lambda _, xs: _add(xs))


def weighted_sum(weights: Sequence[float]) -> Scorer:
    w = list(weights)
    text = lambda args: "(" + " + ".join(f"CAST({c} AS DOUBLE) * {a}" for c, a in zip(w, args)) + ")"
    return Scorer("weighted_sum", text, lambda xs: _add([c * x for c, x in zip(w, xs)]), "sum", lambda at, xs: _add([w[at + i] * x for i, x in enumerate(xs)]))


def weighted_mean(weights: Sequence[float]) -> Scorer:
    total = sum(weights)
    return weighted_sum([w / total for w in weights])


def min_of() -> Scorer:
    text = lambda args: args[0] if len(args) == 1 else f"least({', '.join(args)})"
    return Scorer("min", text, min, "min", lambda _, xs: min(xs, default=1.0))


def max_of() -> Scorer:
    text = lambda args: args[0] if len(args) == 1 else f"greatest({', '.join(args)})"
    return Scorer("max", text, max, "max", lambda _, xs: max(xs, default=0.0))


def product() -> Scorer:
    def value(xs):
        total = xs[0]
        for x in xs[1:]:
            total = total * x
        return total

    return Scorer("product", _chain("*"), value, "product", lambda _, xs: value(xs) if xs else 1.0)


def _grouped(outer: str, inner: str, groups: Sequence[Sequence[int]], plus_min: bool) -> Scorer:
    word = {"min": "least", "max": "greatest"}
    call = lambda f, xs: xs[0] if len(xs) == 1 else f"{word[f]}({', '.join(xs)})"
    fold = {"min": min, "max": max}

    def text(args):
        head = call(outer, [call(inner, [args[i] for i in g]) for g in groups])
        return f"({head} + {call('min', list(args))})" if plus_min else head

    def value(xs):
        head = fold[outer](fold[inner](xs[i] for i in g) for g in groups)
        return head + min(xs) if plus_min else head

    return Scorer(f"{outer}_of_{inner}", text, value)


def min_of_maxes(groups: Sequence[Sequence[int]], plus_min: bool = False) -> Scorer:
    """Least over groups of the greatest in the group; with ``plus_min`` the least of all scores is added."""
    return _grouped("min", "max", groups, plus_min)


def max_of_mins(groups: Sequence[Sequence[int]]) -> Scorer:
    return _grouped("max", "min", groups, False)


def lexical(weights: Sequence[float]) -> Scorer:
    """Earlier scores dominate: a weighted sum with weights far apart."""
    return weighted_sum(weights)


def custom(name: str, text: Callable[[Sequence[str]], str], value: Callable[[Sequence[float]], float]) -> Scorer:
    return Scorer(name, text, value)


def rescaled(scorer: Scorer, maxima: Sequence[float]) -> Scorer:
    """For inputs whose scores were divided by known maxima: puts the maxima back inside the scorer."""
    m = list(maxima)
    text = lambda args: scorer.text([f"(CAST({c} AS DOUBLE) * {a})" for c, a in zip(m, args)])
    part = (lambda at, xs: scorer.part(at, [m[at + i] * x for i, x in enumerate(xs)])) if scorer.part else None
    return Scorer(f"{scorer.name}_rescaled", text, lambda xs: scorer.value([c * x for c, x in zip(m, xs)]), scorer.fold, part)


def monotone_violations(spark: SparkSession, scorer: Scorer, n: int, steps: int = 4, points: DataFrame | None = None) -> DataFrame:
    """Points (columns x0, x1, ...) where raising one coordinate by a step, to 1 at most, lowers the score; without
    ``points`` a grid of [0,1]^n (a sample: (steps+1)^n points)."""
    axis = [i / steps for i in range(steps + 1)]
    names = [f"x{i}" for i in range(n)]
    grid = points if points is not None else spark.createDataFrame(list(itertools.product(axis, repeat=n)), ", ".join(f"{c} double" for c in names))
    grid = grid.withColumn("score", scorer.column(names))
    raised = None
    for i, c in enumerate(names):
        up = grid.where(F.col(c) < 1).withColumn("axis", F.lit(i)).withColumn("raised", scorer.column([f"least({x} + CAST({1 / steps} AS DOUBLE), {ONE})" if x == c else x for x in names]))
        raised = up if raised is None else raised.unionByName(up)
    return raised.where("raised < score")
