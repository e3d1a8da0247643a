"""Balanced label propagation [native].

Documents hang on hubs (here: one hub for each text held by several documents).  Each round every hub
takes the shard most of its documents are in, every document wants its hubs' shard, and moves are
admitted under a quota for each target shard (free capacity plus what leaves it).  Afterwards an exact
balancing pass ranks all rows by (shard, hub) over a range partitioning and hands each shard's
overflow, whole hubs first, to shards with room, so that counts differ by at most one.

Hubs larger than half a shard are split into chunks, so a text that a third of all rows share takes
whole shards of its own instead of one task.  Only tables with one row for each shard or partition
reach the driver.

Cases: a null text has size 8, a null crc and no links; an empty table gives an empty result; repeated
rows (even of one id) each get their own slot; other columns are ignored.
"""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise, shuffle_width, split_join


def hubs_of_equal_texts(rows: DataFrame, capacity: int) -> DataFrame:
    """(uid, hub) of rows whose ``digest`` occurs more than once; large groups are split into chunks."""
    counts = materialise(rows.where("digest is not null").groupBy("digest").agg(F.count("*").alias("n")).where("n > 1"), "shard-digests")
    chunk = F.pmod(F.xxhash64("uid"), F.ceil(F.col("n") / F.lit(max(1, capacity // 2))))
    return split_join(rows.select("uid", "digest"), counts, ["digest"], "n").select("uid", F.xxhash64("digest", chunk).alias("hub"))


def propagate(state: DataFrame, links: DataFrame, n_shards: int, n_rows: int, rounds: int = 4, slack: float = 0.05) -> DataFrame:
    """state: (uid, shard); links: (uid, hub), any number of hubs for a row.  Returns (uid, shard)."""
    capacity = n_rows * (1 + slack) / n_shards
    for turn in range(rounds):
        votes = links.join(state, "uid").groupBy("hub", "shard").agg(F.count("*").alias("n"))
        hub_shard = votes.groupBy("hub").agg(F.max_by("shard", F.struct("n", F.xxhash64("hub", "shard"))).alias("to"), F.sum("n").alias("members"))
        ballots = links.join(hub_shard, "hub").groupBy("uid", "to").agg(F.sum("members").alias("n"))
        wants = ballots.groupBy("uid").agg(F.max_by("to", F.struct("n", "to")).alias("to"))
        moves = materialise(state.join(wants, "uid", "left").select("uid", "shard", F.coalesce("to", "shard").alias("to")), "moves")
        flow = moves.groupBy("shard", "to").agg(F.count("*").alias("n")).collect()  # at most n_shards ** 2 rows
        now, leaving, coming = [0] * n_shards, [0] * n_shards, [0] * n_shards
        for r in flow:
            now[r["shard"]] += r["n"]
            if r["shard"] != r["to"]:
                leaving[r["shard"]] += r["n"]
                coming[r["to"]] += r["n"]
        if not sum(coming):
            break
        admit = [min(1.0, max(0.0, capacity - now[s] + 0.9 * leaving[s]) / coming[s]) if coming[s] else 1.0 for s in range(n_shards)]
        share = F.get(F.from_json(F.lit(json.dumps(admit)), "array<double>"), F.col("to"))
        drawn = F.pmod(F.xxhash64(F.lit(turn), F.col("uid")), F.lit(1 << 20)) / F.lit(float(1 << 20))
        state = moves.select("uid", F.when(drawn < share, F.col("to")).otherwise(F.col("shard")).alias("shard"))
    return state


def global_rank(df: DataFrame, order: list[str], name: str) -> DataFrame:
    """Adds ``pos``, the row's 0-based rank in the total order, without a single-partition window: range
    partitions are sorted, row numbers inside them come from ``monotonically_increasing_id``, and the
    partitions' row counts (one number each) give the offsets."""
    spark = df.sparkSession
    ordered = df.repartitionByRange(shuffle_width(spark), *order).sortWithinPartitions(*order)
    ordered = materialise(ordered.withColumn("mid", F.monotonically_increasing_id()), name)
    part = F.shiftright("mid", 33).cast("int")
    counts = {r["part"]: r["n"] for r in ordered.groupBy(part.alias("part")).agg(F.count("*").alias("n")).collect()}
    offsets, total = [], 0
    for p in range(max(counts, default=-1) + 1):
        offsets.append(total)
        total += counts.get(p, 0)
    at = F.get(F.from_json(F.lit(json.dumps(offsets)), "array<bigint>"), part)
    return ordered.withColumn("pos", at + F.col("mid").bitwiseAND(F.lit((1 << 33) - 1))).drop("mid")


def balance(state: DataFrame, n_shards: int, order: list[str]) -> DataFrame:
    """state: any columns with ``shard``; returns it with exact quotas (counts at most one apart) and
    ``slot``, gapless in each shard.  Rows past a shard's quota move, in order, to shards with room."""
    ranked = global_rank(state, ["shard", *order], "ranked")
    counts = {r["shard"]: r["n"] for r in ranked.groupBy("shard").agg(F.count("*").alias("n")).collect()}
    have = [counts.get(s, 0) for s in range(n_shards)]
    n = sum(have)
    # the larger quotas go to the fullest shards
    more = set(sorted(range(n_shards), key=lambda s: (-have[s], s))[: n % n_shards])
    quota = [n // n_shards + (s in more) for s in range(n_shards)]
    start, over, spans, moved, filled = [], [], [], 0, 0
    for s in range(n_shards):
        start.append(sum(have[:s]))
        over.append(moved)
        moved += max(0, have[s] - quota[s])
        if have[s] < quota[s]:
            spans.append({"lo": filled, "hi": filled + quota[s] - have[s], "shard": s, "slot": have[s]})
            filled += quota[s] - have[s]

    def of(values: list[int]) -> Column:
        return F.get(F.from_json(F.lit(json.dumps(values)), "array<bigint>"), F.col("shard"))

    ranked = ranked.withColumn("inside", F.col("pos") - of(start)).withColumn("excess", F.col("inside") - of(quota))
    out = F.col("excess") + of(over)
    room = F.from_json(F.lit(json.dumps(spans)), "array<struct<lo:bigint,hi:bigint,shard:int,slot:bigint>>")
    ranked = ranked.withColumn("dest", F.when(F.col("excess") >= 0, F.get(F.filter(room, lambda x: (x["lo"] <= out) & (out < x["hi"])), 0))).withColumn("out", out)
    return ranked.withColumns({"slot": F.when(F.col("excess") < 0, F.col("inside")).otherwise(F.col("dest.slot") + F.col("out") - F.col("dest.lo")), "shard": F.when(F.col("excess") < 0, F.col("shard")).otherwise(F.col("dest.shard")).cast("int")}).drop("inside", "excess", "dest", "out", "pos")


def shard_documents(docs: DataFrame, n_shards: int = 24, rounds: int = 4) -> DataFrame:
    """doc_id, size, text_crc32, law (``rows``), shard, slot, grown_shard for every document."""
    text = F.col("text")
    rows = docs.select("doc_id", (F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + 8).alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"), F.sha2(text, 256).alias("digest"))
    rows = materialise(rows.withColumn("uid", F.monotonically_increasing_id()), "shard-rows")
    n = rows.count()
    links = materialise(hubs_of_equal_texts(rows, max(2, n // n_shards)), "shard-links")
    start = rows.select("uid", F.pmod(F.xxhash64("doc_id", "uid"), F.lit(n_shards)).cast("int").alias("shard"))
    state = propagate(start, links, n_shards, n, rounds)
    placed = rows.drop("digest").join(state, "uid").join(links, "uid", "left")
    placed = balance(placed, n_shards, ["hub", "doc_id", "uid"])
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), F.col("hub"))


def cut_links(placed: DataFrame) -> DataFrame:
    """One row: links, and those not in their hub's main shard (the measure that the rounds lower)."""
    by = placed.where("hub is not null").groupBy("hub", "shard").agg(F.count("*").alias("n"))
    by = by.groupBy("hub").agg(F.sum("n").alias("n"), F.max("n").alias("kept"))
    return by.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("links"), F.coalesce(F.sum(F.col("n") - F.col("kept")), F.lit(0)).alias("cut"))
