"""Column functions for base scores and join attributes: all built-in expressions, no UDF."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F


def clamp01(c: Column) -> Column:
    """Cut to [0, 1]; null and NaN become 0."""
    return F.when(c.isNull() | F.isnan(c), F.lit(0.0)).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), c)))


def reciprocal(c: Column) -> Column:
    """1 / c; null where c is 0."""
    return F.try_divide(F.lit(1.0), c.cast("double"))


def log_scaled(c: Column, top: float) -> Column:
    """ln(1 + c) as a share of ln(1 + top)."""
    return clamp01(F.log1p(c.cast("double")) / F.log1p(F.lit(float(top))))


def flag(cond: Column) -> Column:
    """1 where the condition holds, else 0 (null too)."""
    return F.when(cond, F.lit(1.0)).otherwise(F.lit(0.0))


def first_known(*cs: Column) -> Column:
    """The first that is not null; 0 if none is."""
    return F.coalesce(*cs, F.lit(0.0))


def recency(ts: Column, newest: str, days: int) -> Column:
    """1 at ``newest`` (a date), falling by whole days to 0 after ``days``."""
    age = F.datediff(F.lit(newest).cast("date"), ts.cast("date"))
    return clamp01(F.lit(1.0) - age / F.lit(float(days)))


def month_of(ts: Column) -> Column:
    return F.date_trunc("month", ts).cast("date")


def host_of(url: Column) -> Column:
    """Between the scheme and the first of / ? #, in lower case; empty without a scheme."""
    return F.lower(F.regexp_extract(url, "://([^/?#]*)", 1))


def language_of(html: Column) -> Column:
    """Value of the first lang attribute; empty without one."""
    return F.regexp_extract(html, 'lang="([a-z]+)"', 1)


def json_number(text: Column, field: str) -> Column:
    """A number in a JSON object; null where the text is none or lacks it."""
    return F.get_json_object(text, f"$.{field}").try_cast("double")


def dot(x: Column, y: Column) -> Column:
    """Inner product, summed from the left in double."""
    pairs = F.zip_with(x, y, lambda a, b: a.cast("double") * b.cast("double"))
    return F.aggregate(pairs, F.lit(0.0), lambda total, p: total + p)


def cosine01(x: Column, y: Column) -> Column:
    """Cosine of two vectors, moved from [-1, 1] to [0, 1]; null if one has no length."""
    length = F.sqrt(dot(x, x)) * F.sqrt(dot(y, y))
    return clamp01((F.lit(1.0) + F.try_divide(dot(x, y), length)) / F.lit(2.0))


def named_scores(names: Sequence[str], values: Sequence[Column]) -> Column:
    """A map from score names to scores, for reports."""
    return F.map_from_arrays(F.array(*(F.lit(n) for n in names)), F.array(*values))


def best_score(values: Column) -> Column:
    """Largest element of an array of scores."""
    return F.array_max(values)
