"""Cost measures over depths."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def sum_depths(depths: list[int]) -> int:
    return sum(depths)


def max_depth(depths: list[int]) -> int:
    return max(depths, default=0)


def block_cost(depths: list[int], z: list[int], c: list[float]) -> float:
    return sum(p * math.ceil(d / s) for d, s, p in zip(depths, z, c))


def ratio_limit(n: int, z: list[int], c: list[float]) -> tuple[float, float]:
    """Ratio and additive constant that hold under block cost when n holds for sums of depths."""
    per = [p / s for s, p in zip(z, c)]
    return n * max(per) / min(per), sum(c)


def depth_table(spark: SparkSession, rows: list[tuple[str, str, list[int], list[int]]]) -> DataFrame:
    """(workload, algo, depths, sizes) -> workload, algo, input, depth, size, fraction."""
    flat = [(w, a, i, d, n, d / n if n else 0.0) for w, a, ds, ns in rows for i, (d, n) in enumerate(zip(ds, ns))]
    return spark.createDataFrame(flat, "workload string, algo string, input int, depth long, size long, fraction double")


def cost_report(table: DataFrame) -> DataFrame:
    """Sum and maximum of depths by workload and algorithm, with all subtotals."""
    return table.cube("workload", "algo").agg(F.sum("depth").alias("sum_depth"), F.max("depth").alias("max_depth"))


def ratio_report(table: DataFrame) -> DataFrame:
    """Cost of each algorithm over the least cost of any on the same workload."""
    by = table.groupBy("workload", "algo").agg(F.sum("depth").alias("cost"))
    least = by.groupBy("workload").agg(F.min("cost").alias("least"))
    return by.join(least, "workload").select("workload", "algo", "cost", (F.col("cost") / F.col("least")).alias("ratio"))


def pivot_report(table: DataFrame, algos: list[str]) -> DataFrame:
    return table.groupBy("workload").pivot("algo", algos).agg(F.sum("depth"))
