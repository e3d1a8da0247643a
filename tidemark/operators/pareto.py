"""Skylines: partial ones in each partition, merged on the driver's side of a small shuffle."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vectors import skyline


def _skyline(df: DataFrame, cols: list[str], low: bool) -> DataFrame:
    fields = ", ".join(f"`{c}` double" for c in cols)

    def part(batches):
        held = np.empty((0, len(cols)))
        for batch in batches:
            rows = np.stack([batch.column(k).to_numpy(zero_copy_only=False) for k in range(len(cols))], axis=1)
            held = skyline(np.concatenate([held, rows]), low)
        yield pa.RecordBatch.from_arrays([pa.array(held[:, k]) for k in range(len(cols))], cols)

    vectors = df.select(*(F.col(c).cast("double").alias(c) for c in cols)).dropna().distinct()
    local = vectors.mapInArrow(part, fields)
    # partial skylines are small beside the data; they merge by eights, so that one task never gets all
    width = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")) // 8
    while width > 1:
        local = local.repartition(width).mapInArrow(part, fields)
        width //= 8
    return local.repartition(1).mapInArrow(part, fields)


def pareto_min(df: DataFrame, cols: list[str]) -> DataFrame:
    """Distinct vectors that dominate no other."""
    return _skyline(df, cols, True)


def pareto_max(df: DataFrame, cols: list[str]) -> DataFrame:
    """Distinct vectors that no other dominates."""
    return _skyline(df, cols, False)


def staircase_cover(df: DataFrame, x: str, y: str) -> list[tuple[float, float]]:
    """Cover of what a two-score input may still hold, from its visible vectors (any order)."""
    from ..functions.vectors import Cover

    low = [tuple(r) for r in pareto_min(df, [x, y]).collect()]
    return Cover(2).cut_all(low).points
