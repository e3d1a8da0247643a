"""Ranked access: positions without a single-partition window."""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.tables import materialise


def with_pos(df: DataFrame, order: list[Column], name: str = "pos") -> DataFrame:
    """1-based rank in a total order: range partitions, sorted; row numbers inside a partition come with
    the partition's number, and offsets from one count for each partition."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = df.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("_mid", F.monotonically_increasing_id())
    rows = materialise(rows, "ranked")
    part = F.shiftright("_mid", 33).cast("int")
    counts = {r["p"]: r["n"] for r in rows.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect()}
    offsets, total = [], 1
    for p in range(max(counts, default=-1) + 1):
        offsets.append(total)
        total += counts.get(p, 0)
    at = F.get(F.from_json(F.lit(json.dumps(offsets)), "array<bigint>"), part)
    return rows.withColumn(name, at + F.col("_mid").bitwiseAND(F.lit((1 << 33) - 1))).drop("_mid")


def closed_groups(df: DataFrame, bound: str, g: float) -> DataFrame:
    """Visible rows whose tie group is complete: bound above the last one seen."""
    return df.where(F.col(bound) > F.lit(g))
