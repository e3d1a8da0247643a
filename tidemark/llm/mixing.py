"""Mixing sources to target weights by pivotal dependent rounding.

Each document of a source has a copy expectation (target / size of the source, at most ``cap``).  The
whole part is taken outright; the fractional parts are rounded dependently: two documents meet, words
move at random from one to the other (in proportion that keeps both expectations) until one of the two
is integral, and the other goes on.  A bucket of documents thus leaves at most one residual; residuals
meet in a reduction tree of fixed fan-in, so no task sees more than one bucket and the words taken of a
source differ from its target by less than one document.

Buckets come from hashes of doc_id and size, draws from hashes of doc_id, not from the partitioning, so
reruns agree.  (Rows equal in both, repeated rows above all, share a bucket.)

Cases: a null or blank text has size 0 and is taken 0 times; a null source is a source of its own, last
in order; repeated rows count each; empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WORD, materialise

FAN_IN = 2048
#: fixed values: weights, repeating over the sources in code-point order
WEIGHTS = (5, 2, 1)
_FIELDS = "uid long, doc_id long, source string, size long, p double, copies long, open boolean"


def targets(sizes: list[tuple[str | None, int]], weights=WEIGHTS, share_percent: int = 150, cap: float = 2.0) -> dict:
    """source -> target words.  The budget is shared by weight; a target above ``cap`` times its
    source's size stops there and the excess is shared again among the others, until none is above."""
    order = sorted(sizes, key=lambda s: (s[0] is None, (s[0] or "").encode("utf-32-be")))
    weight = {s: weights[i % len(weights)] for i, (s, _) in enumerate(order)}
    size = dict(order)
    budget = sum(size.values()) * share_percent / 100
    result, free = {}, list(size)
    while free:
        total = sum(weight[s] for s in free)
        over = [s for s in free if budget * weight[s] / total > cap * size[s]]
        if not over:
            result |= {s: budget * weight[s] / total for s in free}
            break
        for s in over:
            result[s] = cap * size[s]
        budget -= sum(result[s] for s in over)
        free = [s for s in free if s not in result]
    return result


def _unit(doc_id: pd.Series | np.ndarray, salt: int) -> np.ndarray:
    """A number in (0, 1) for each id, from a 64-bit mix."""
    with np.errstate(over="ignore"):
        x = np.asarray(doc_id).astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(salt * 2 + 1) * np.uint64(0xBF58476D1CE4E5B9)
        for _ in range(2):
            x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        x ^= x >> np.uint64(31)
    return (x >> np.uint64(11)).astype(np.float64) / 2.0**53 + 2.0**-54


def pivot(size: np.ndarray, p: np.ndarray, draw: np.ndarray) -> tuple[np.ndarray, int]:
    """Rounds fractional p (0 < p < 1) so that sum(size * p) is kept, but for one residual.
    Returns p, all 0 or 1 but at the index returned (-1: none left)."""
    p = p.astype(np.float64).copy()
    held = -1
    for i in range(len(p)):
        if p[i] <= 0.0 or p[i] >= 1.0:
            continue
        if held < 0:
            held = i
            continue
        a, b = held, i
        wa, wb = p[a] * size[a], p[b] * size[b]  # words that each holds
        to_a = min(size[a] - wa, wb)  # moved to a until a is whole or b is empty
        to_b = min(size[b] - wb, wa)
        if draw[i] * (to_a + to_b) < to_b:  # expectation of each is kept
            if to_a == size[a] - wa:
                p[a], p[b], left = 1.0, (wb - to_a) / size[b], b
            else:
                p[b], p[a], left = 0.0, (wa + to_a) / size[a], a
        elif to_b == size[b] - wb:
            p[b], p[a], left = 1.0, (wa - to_b) / size[a], a
        else:
            p[a], p[b], left = 0.0, (wb + to_b) / size[b], b
        if p[left] < 1e-12 or p[left] > 1 - 1e-12:
            p[left], left = float(round(p[left])), -1
        held = left
    return p, held


def _round_bucket(pdf: pd.DataFrame) -> pd.DataFrame:
    salt = int(pdf["salt"].iloc[0])
    pdf = pdf.sort_values(["doc_id", "uid"], kind="stable").reset_index(drop=True)
    ids = pdf["doc_id"].fillna(-1).to_numpy(np.int64)
    draw = _unit(ids, salt)
    order = np.argsort(_unit(ids, salt + 77), kind="stable")
    p = np.zeros(len(pdf))
    got, held = pivot(pdf["size"].to_numpy(np.float64)[order], pdf["p"].to_numpy()[order], draw[order])
    p[order] = got
    is_open = np.zeros(len(pdf), dtype=bool)
    if held >= 0:
        is_open[order[held]] = True
    pdf["copies"] = pdf["copies"] + np.where(is_open, 0, np.rint(p)).astype(np.int64)
    pdf["p"] = np.where(is_open, p, 0.0)
    pdf["open"] = is_open
    return pdf[["uid", "doc_id", "source", "size", "p", "copies", "open"]]


def mix(docs: DataFrame, weights=WEIGHTS, share_percent: int = 150, cap: float = 2.0, fan_in: int = FAN_IN) -> DataFrame:
    """uid, doc_id, source, size, source_size, target, copies, taken for every row of ``docs``
    (columns doc_id, source and text are read; an existing ``uid`` column is used as row id)."""
    spark = docs.sparkSession
    uid = F.col("uid") if "uid" in docs.columns else F.monotonically_increasing_id()
    rows = docs.select(uid.alias("uid"), F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("size"))
    rows = materialise(rows, "mix-rows")
    sizes = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n"))
    known = [(r["source"], r["source_size"], r["n"]) for r in sizes.collect()]  # one row for each source
    goal = targets([(s, n) for s, n, _ in known], weights, share_percent, cap)
    plan = spark.createDataFrame([(s, n, float(goal[s]), -(-k // fan_in)) for s, n, k in known], "_source string, source_size long, target double, buckets long")

    share = F.when(F.col("source_size") > 0, F.least(F.lit(float(cap)), F.col("target") / F.col("source_size"))).otherwise(F.lit(0.0))
    joined = rows.join(plan, F.col("source").eqNullSafe(F.col("_source"))).drop("_source")
    joined = joined.withColumn("share", F.when(F.col("size") > 0, share).otherwise(F.lit(0.0)))
    start = joined.select("uid", "doc_id", "source", "size", (F.col("share") - F.floor("share")).alias("p"), F.floor("share").cast("long").alias("copies"), F.pmod(F.xxhash64("doc_id", "size"), F.col("buckets")).alias("bucket"))
    done, salt = [], 0
    while True:
        rounded = start.withColumn("salt", F.lit(salt)).groupBy("source", "bucket").applyInPandas(_round_bucket, _FIELDS)
        level = materialise(rounded, "mix-level")
        done.append(level.where("not open"))
        left = level.where("open")
        widest = left.groupBy("source").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
        salt += 1
        if widest <= 1:
            # One residual a source: the last draw.
            u = (F.pmod(F.xxhash64(F.lit("last"), F.col("doc_id")), F.lit(1 << 30)) + F.lit(0.5)) / F.lit(float(1 << 30))
            done.append(left.withColumn("copies", F.col("copies") + F.when(u < F.col("p"), 1).otherwise(0)))
            break
        parts = -(-widest // fan_in)
        start = left.select("uid", "doc_id", "source", "size", "p", "copies", F.pmod(F.xxhash64(F.lit(salt), F.col("doc_id"), F.col("size")), F.lit(parts)).alias("bucket"))
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    out = out.join(plan, F.col("source").eqNullSafe(F.col("_source")))
    return out.select("uid", "doc_id", "source", "size", "source_size", "target", "copies", (F.col("size") * F.col("copies")).alias("taken"))


def mix_documents(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus itself: every document as many times as it is taken, with all its columns."""
    columns = docs.columns
    frozen = materialise(docs.select(F.monotonically_increasing_id().alias("_uid"), F.struct(*columns).alias("_row")), "mix-documents")
    plan = mix(frozen.select(F.col("_uid").alias("uid"), "_row.doc_id", "_row.source", "_row.text"), **options)
    taken = plan.where("copies > 0").select(F.col("uid").alias("_u"), "copies")
    return frozen.join(taken, F.col("_uid") == F.col("_u")).select("_row", F.explode(F.array_repeat(F.lit(0), F.col("copies").cast("int"))).alias("_c")).select("_row.*")
