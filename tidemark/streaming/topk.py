"""Windowed top-K joins over event streams.

Events do not arrive by score, so inside an open window nothing can be certified: results are final when
the watermark closes the window.  What the score bound does before that is to keep state small: of each
window and user no more than the K best rows of a side can be in a result, so no more are kept.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def events_stream(spark: SparkSession, folder: str, schema: T.StructType, files: int = 1) -> DataFrame:
    """File-source replay of an events folder; ``ts`` becomes TIMESTAMP, which watermarks need."""
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def window_topk_batch(events: DataFrame, k: int, window: str = "1 day", slide: str | None = None) -> DataFrame:
    """K best (click, view) pairs of a user in each window, on a finite table: the yardstick."""
    from pyspark.sql import Window

    slot = F.window("ts", window, slide) if slide else F.window("ts", window)
    e = events.withColumn("ts", F.col("ts").cast("timestamp"))
    click = e.where("event_type = 'click'").select(slot.alias("w"), F.col("user_id").alias("u"), F.col("event_id").alias("click"), F.col("value").alias("cv"))
    view = e.where("event_type = 'view'").select(slot.alias("w"), F.col("user_id").alias("u"), F.col("event_id").alias("view"), F.col("value").alias("vv"))
    pairs = _trim(click, "cv", "click", k).join(_trim(view, "vv", "view", k), ["w", "u"]).withColumn("score", F.col("cv") / 500 + F.col("vv") / 500)
    w = Window.partitionBy("w").orderBy(F.col("score").desc(), "click", "view")
    return pairs.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k).select(F.col("w.start").alias("start"), "rank", "u", "click", "view", "score")


def _trim(df: DataFrame, value: str, key: str, k: int) -> DataFrame:
    """At most k rows of a user and window can be in k best pairs."""
    from pyspark.sql import Window

    w = Window.partitionBy("w", "u").orderBy(F.col(value).desc(), key)
    return df.withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= k).drop("_r")


#: Users of a window share so many states: one call of Python takes many users, not one.
BUCKETS = 32
_STATE = "kept binary, close bigint"
_PAIRS = "start timestamp, u bigint, click bigint, view bigint, score double"
_KEPT = np.dtype([("u", "<i8"), ("click", "?"), ("id", "<i8"), ("value", "<f8")])


def _first_k(order: np.ndarray, groups: list[np.ndarray], k: int) -> np.ndarray:
    """Of rows in this order, the first k of each run of equal groups."""
    if not len(order):
        return order
    fresh = np.ones(len(order), bool)
    fresh[1:] = np.logical_or.reduce([g[order][1:] != g[order][:-1] for g in groups])
    first = np.flatnonzero(fresh)
    return order[np.arange(len(order)) - np.repeat(first, np.diff(np.append(first, len(order)))) < k]


def _keep_best(kept: np.ndarray, fresh: pd.DataFrame, k: int) -> np.ndarray:
    """The k largest values of each user and side, equal ones by least id."""
    rows = np.empty(len(fresh), _KEPT)
    for name, column in (("u", "user_id"), ("click", "click"), ("id", "event_id"), ("value", "value")):
        rows[name] = fresh[column].to_numpy()
    rows = np.concatenate([kept, rows])
    return rows[_first_k(np.lexsort((rows["id"], -rows["value"], rows["click"], rows["u"])), [rows["u"], rows["click"]], k)]


def _leading_users(kept: np.ndarray, k: int) -> np.ndarray:
    """The rows of users whose best pair is not below those of k others: no other user is in the k best."""
    first = np.flatnonzero(np.append(True, (kept["u"][1:] != kept["u"][:-1]) | (kept["click"][1:] != kept["click"][:-1]))) if len(kept) else np.empty(0, int)
    view = np.flatnonzero(kept["u"][first][1:] == kept["u"][first][:-1])  # a user's views come before the clicks
    best = kept["value"][first[view + 1]] / 500 + kept["value"][first[view]] / 500
    best = np.where(np.isnan(best), -np.inf, best)  # pairs without a score come last
    if len(best) > k:
        view = view[best >= np.partition(best, -k)[-k]]
    return kept[np.isin(kept["u"], kept["u"][first[view]])]


def _best_pairs(kept: np.ndarray, k: int, per_user: bool = True) -> pd.DataFrame:
    """The k best pairs of each user, or of all users together, equal ones by least ids.  ``kept`` is what
    ``_keep_best`` gives: users together, at most k rows of a user and side, its best one first."""
    if not per_user:
        kept = _leading_users(kept, k)
    (users, at), side = np.unique(kept["u"], return_inverse=True), {}
    for click in (True, False):
        mine = np.flatnonzero(kept["click"] == click)
        user = at[mine]
        nth = np.arange(len(mine)) - np.searchsorted(user, user)
        ids, values = np.zeros((len(users), k), np.int64), np.zeros((len(users), k))
        held = np.zeros((len(users), k), bool)
        ids[user, nth], values[user, nth], held[user, nth] = kept["id"][mine], kept["value"][mine], True
        side[click] = ids, values, held
    u, c, v = np.nonzero(side[True][2][:, :, None] & side[False][2][:, None, :])
    click, view = side[True][0][u, c], side[False][0][u, v]
    score = side[True][1][u, c] / 500 + side[False][1][u, v] / 500
    groups, keys = ([users[u]], [u]) if per_user else ([np.zeros(len(u))], [])
    pick = _first_k(np.lexsort((view, click, -score, *keys)), groups, k)
    return pd.DataFrame({"u": users[u[pick]], "click": click[pick], "view": view[pick], "score": score[pick]})


def _pairs(k: int, per_user: bool):
    def run(key, frames, state):
        """State of a window and a bucket of users: at most k rows a side and user, and when the window closes."""
        start, bucket = key
        if state.hasTimedOut:
            pairs = _best_pairs(np.frombuffer(state.get[0], _KEPT), k, per_user)
            state.remove()
            if len(pairs):
                pairs.insert(0, "start", start)
                yield pairs
            return
        if bucket < 0:
            return
        kept, close = (np.frombuffer(state.get[0], _KEPT), state.get[1]) if state.exists else (np.empty(0, _KEPT), None)
        for df in frames:
            close = int(df["close"].iloc[0])
            kept = _keep_best(kept, df, k)
        state.update((kept.tobytes(), close))
        state.setTimeoutTimestamp(max(close, state.getCurrentWatermarkMs() + 1))

    return run


def window_topk_stream(events: DataFrame, k: int, window: str = "1 day", slide: str | None = None, late: str = "1 hour", per_user: bool = True, buckets: int = BUCKETS) -> DataFrame:
    """Streaming form: the k best pairs of each window and user, put out when the watermark passes the
    window's end.  State is at most 2 k rows for each open window and user.  Without ``per_user``: of each
    window and bucket of users, which ``best_of_windows`` needs no more than."""
    slot = F.window("ts", window, slide) if slide else F.window("ts", window)
    # heartbeats stay: filters move below the watermark, which would then not see them
    e = events.withWatermark("ts", late).where("event_type in ('click', 'view', 'heartbeat')")
    e = e.select("ts", slot.alias("w"), "user_id", "event_id", "event_type", "value")
    # what has no user is in no pair and goes to a bucket without state
    bucket = F.when(F.col("user_id").isNull() | (F.col("event_type") == "heartbeat"), -1).otherwise(F.pmod(F.xxhash64("user_id"), F.lit(buckets))).cast("int")
    e = e.select("ts", F.col("w.start").alias("start"), F.unix_millis("w.end").alias("close"), bucket.alias("bucket"), "user_id", "event_id", (F.col("event_type") == "click").alias("click"), "value")
    return e.groupBy("start", "bucket").applyInPandasWithState(_pairs(k, per_user), _PAIRS, _STATE, "append", "EventTimeTimeout")


def best_of_windows(pairs: DataFrame, k: int) -> DataFrame:
    """K best of each window from the k best of each of its users or buckets."""
    from pyspark.sql import Window

    w = Window.partitionBy("start").orderBy(F.col("score").desc(), "click", "view")
    return pairs.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k).select("start", "rank", "u", "click", "view", "score")


def heartbeat(events: DataFrame, after: str = "10 days") -> DataFrame:
    """One event of no user, so late that its watermark closes every window of ``events``."""
    last = events.agg(F.max("ts").alias("ts"))
    cols = [F.col("ts") + F.expr(f"INTERVAL {after}") if f.name == "ts" else F.lit("heartbeat") if f.name == "event_type" else F.lit(None).cast(f.dataType) for f in events.schema]
    return last.select(*(c.cast(f.dataType).alias(f.name) for c, f in zip(cols, events.schema)))


def replay_files(events: DataFrame, folder: str, files: int = 4, close: bool = True) -> None:
    """The events in ``files`` files of rising time, with a heartbeat in a last one."""
    events.repartitionByRange(files, "ts").sortWithinPartitions("ts").write.mode("append").parquet(folder)
    if close:
        heartbeat(events).coalesce(1).write.mode("append").parquet(folder)


def drain(out: DataFrame, path: str, checkpoint: str, width: int | None = None) -> list[dict]:
    """Runs a stream over all that has arrived into a Parquet folder; returns the progress of its batches.
    ``width``: state partitions of a new checkpoint; each batch opens and commits every one, rows or not."""
    conf, name = out.sparkSession.conf, "spark.sql.shuffle.partitions"
    before = conf.get(name)
    conf.set(name, str(width or before))
    try:
        q = out.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    finally:
        conf.set(name, before)
    q.awaitTermination()
    return list(q.recentProgress)


def state_width(spark: SparkSession) -> int:
    """Partitions for states of a few buckets a window: two for each core, no more than shuffles have."""
    return min(int(spark.conf.get("spark.sql.shuffle.partitions")), max(8, 2 * spark.sparkContext.defaultParallelism))


def dropped_late(progress: list[dict]) -> int:
    """Rows that came past the watermark and were left out, over all batches."""
    import json

    found = [p if isinstance(p, dict) else json.loads(p.json) for p in progress]
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in found for op in p.get("stateOperators", []))


def session_values(events: DataFrame, gap: str = "30 minutes", late: str | None = None) -> DataFrame:
    """Count and total value of a user's sessions."""
    e = events.withWatermark("ts", late) if late else events
    return e.groupBy(F.session_window("ts", gap).alias("s"), F.col("user_id").alias("u")).agg(F.count("*").alias("n"), F.max("value").alias("best")).select(F.col("s.start").alias("start"), F.col("s.end").alias("end"), "u", "n", "best")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def keep_topk(events: DataFrame, users: DataFrame, k: int, path: str, checkpoint: str):
    """Stream-static rank join: each micro-batch joins its events with user scores and merges its k best
    with those so far (a table of at most k rows, written under a new name for each batch)."""
    spark = users.sparkSession

    def merge(batch: DataFrame, number: int) -> None:
        new = batch.join(users, batch["user_id"] == users["user"]).select("event_id", "user", (F.col("value") / 500 + F.col("user_score")).alias("score"))
        old = spark.read.parquet(f"{path}/batch={number - 1}").select("event_id", "user", "score") if number else None
        every = new.unionByName(old) if old is not None else new
        every.orderBy(F.col("score").desc(), "event_id").limit(k).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return events.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def kept_topk(spark: SparkSession, path: str, query) -> DataFrame:
    """What ``keep_topk`` holds after its last batch."""
    return spark.read.parquet(f"{path}/batch={query.lastProgress['batchId']}")
