"""Ranked access, the sweep's bounds, the SQL front, incremental results and validation."""

import collections
import itertools
import math
import random
from dataclasses import replace

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from tidemark import queries
from tidemark import workloads as wl
from tidemark.functions import columns as C
from tidemark.functions import scorer as S
from tidemark.functions.vectors import Cover
from tidemark.operators import baselines, corner, engine, feasible, replay
from tidemark.operators import relational as R
from tidemark.operators.access import RankedStore, scan_metrics
from tidemark.operators.spec import RankInput, RankJoinSpec, normalise
from tidemark.plans import sqlfront, trees
from tidemark.sources.tables import fresh_path
from tidemark.streaming import topk

SF = "/root/testdata/sf0.001"


def pair(spark, left, right, k=1, **options):
    make = lambda name, rows: RankInput(name, spark.createDataFrame(rows, "id long, k string, s double"), ("id",), ("s",), {"k": "k"}, **options)
    return RankJoinSpec((make("a", left), make("b", right)), S.plain_sum(), k, ((("a", "k"), ("b", "k")),))


@pytest.mark.parametrize("bad", [1.5, -0.1, float("nan"), None])
def test_scores_outside_the_unit_interval_are_refused(spark, bad):
    spec = pair(spark, [(1, "x", 0.5), (2, "x", bad)], [(1, "x", 0.1)])
    with pytest.raises(ValueError, match="a: 1 rows"):
        engine.rank_join(spec)
    with pytest.raises(ValueError, match="a: 1 rows"):
        RankedStore.write(spec, fresh_path(spark, "refused"))
    assert spec.violations(0).count() == 1 and spec.violations(1).count() == 0


def test_null_scores_may_count_zero_and_null_keys_join_nothing(spark):
    spec = pair(spark, [(1, "x", None), (2, None, 1.0)], [(1, "x", 0.1), (2, None, 1.0)], null_as_zero=True)
    assert [tuple(r) for r in engine.rank_join(spec)[0].collect()] == [(1, 1, 1, 0.1)]
    none = pair(spark, [], [(1, "x", 0.1)])
    assert engine.rank_join(none)[0].count() == 0


@pytest.mark.parametrize("seed", range(5))
def test_every_algorithm_on_random_instances_with_tiny_blocks(spark, monkeypatch, seed):
    """Blocks of a few rows, so that the bounds decide when to stop."""
    monkeypatch.setattr(engine, "FIRST", 4)
    monkeypatch.setattr(engine, "BLOCK", 4)
    rng = random.Random(seed)
    dims = [[1, 1], [1, 2], [2, 1], [1, 1, 2], [2, 2]][seed]
    inputs = [[(rng.randrange(5), tuple(rng.randint(0, 8) / 8 for _ in range(e))) for _ in range(40)] for e in dims]
    spec = wl.inline_spec(spark, inputs, [S.plain_sum(), S.min_of(), S.product(), S.plain_sum(), S.min_of_maxes([[0, 2], [1, 3]])][seed], 3)
    store = RankedStore.write(spec, fresh_path(spark, "tiny"), 2)
    want = [tuple(r) for r in baselines.full_join_topk(spec).collect()]
    for pull in ("adaptive", "round_robin"):
        for bound in ("corner", "feasible", "auto"):
            got, report = engine.rank_join(spec, pull, bound, store)
            assert [tuple(r) for r in got.collect()] == want
            assert report.rounds[-1].bound <= report.rounds[-1].kth and report.halted
    every = replace(spec, ties="all")
    assert sorted(map(tuple, engine.rank_join(every, access=store)[0].collect())) == sorted(tuple(r) for r in baselines.full_join_with_ties(spec).collect())


def test_a_false_bound_gives_false_answers(spark, monkeypatch):
    """The sweep's own rows are the answer, so a bound that is too low shows."""
    monkeypatch.setattr(engine, "FIRST", 2)
    monkeypatch.setattr(engine, "BLOCK", 2)
    # a result of score 1.5 shows in the first block, the best one needs a deep row
    left = [(0, "far", 1.0), (1, "near", 0.5), *((i, "x", 0.4 - i / 1000) for i in range(2, 60))]
    right = [(0, "near", 1.0), *((i, "y", 0.99 - i / 1000) for i in range(1, 60)), (60, "far", 0.9)]
    spec = pair(spark, left, right)
    ask = lambda: [tuple(r) for r in engine.rank_join(spec, "round_robin")[0].collect()]
    assert ask() == [(1, 0, 60, 1.9)]
    monkeypatch.setattr(engine.Sweep, "live", lambda self: [float("-inf")])
    assert ask() == [(1, 1, 0, 1.5)]


def test_store_prunes_and_is_reopened(spark):
    spec = wl.spec(spark, SF, wl.all_workloads()["W2"])
    folder = fresh_path(spark, "store")
    RankedStore.write(spec, folder, 8)
    store = RankedStore.open(spec, folder)
    assert store.levels.sizes == [spec.prepared(i).count() for i in range(2)]
    best, report = engine.sweep(spec, access=store, first=64, metrics=True)
    assert [b[-1] for b in best] == [r["score"] for r in baselines.full_join_topk(spec).collect()]
    top = store.between(1, 2.9, None)
    assert "GreaterThanOrEqual(lineitem__bound,2.9)" in top._jdf.queryExecution().toString()
    top.collect()
    assert 0 < scan_metrics(top)["rows"] < store.levels.sizes[1]
    assert report.rounds[-1].scanned["rows"] < sum(store.levels.sizes)


def test_iterator_reads_each_level_once(spark, monkeypatch):
    monkeypatch.setattr(engine, "FIRST", 16)
    monkeypatch.setattr(engine, "BLOCK", 16)
    spec = wl.spec(spark, SF, wl.all_workloads()["W8"])
    want = [tuple(r) for r in spec.best(spec.join({0: spec.prepared(0), 1: spec.prepared(1)}), 60).collect()]
    for bound in ("corner", "feasible"):
        it = engine.RankJoinIterator(spec, bound=bound)
        got = []
        for k in (1, 4, 10, 25, 20):
            got += it.next_k(k)
        assert got == want
        assert all(a <= b for a, b in zip(map(sum, it.scans), map(sum, it.scans[1:])))
        parts = [p for held in it.state.held for p in held]
        assert sum(p.count() for p in parts) == sum(p.distinct().count() for p in parts) <= 1650
        it.close()
    short = pair(spark, [(1, "x", 0.5)], [(1, "x", 0.1)])
    it = engine.RankJoinIterator(short)
    assert len(it.next_k(5)) == 1 and it.next_k(5) == []


@pytest.mark.parametrize("seed", range(4))
def test_feasible_depths_under_other_pulls_and_cover_terms(spark, seed):
    rng = random.Random(seed)
    dims = [[1, 1], [1, 2], [2, 2], [1, 1, 1]][seed]
    inputs = [[(rng.randrange(3), tuple(rng.randint(0, 5) / 5 for _ in range(e))) for _ in range(rng.randint(4, 10))] for e in dims]
    inst = replay.Instance(inputs, S.plain_sum(), 2, replay.natural)
    spec = wl.inline_spec(spark, inst.inputs, inst.scorer, inst.k)
    p = corner.prefixes(spec)
    if p.s is None:
        return
    for pull in ("round_robin", "adaptive"):
        assert feasible.feasible_depths(spec, p, pull) == replay.replay(inst, pull, "feasible")[1]
        assert feasible.feasible_depths(spec, p, pull, admissible=True) == replay.replay(inst, pull, "admissible")[1]


def test_large_covers_are_loosened_but_sound(spark, monkeypatch):
    monkeypatch.setattr(feasible, "POINTS", 3)
    monkeypatch.setattr(feasible, "SMALL", 0)
    rng = random.Random(2)
    inputs = [[(rng.randrange(4), (rng.random(), rng.random())) for _ in range(60)] for _ in range(2)]
    spec = wl.inline_spec(spark, inputs, S.custom("bent", lambda a: f"least({a[0]} + {a[3]}, {a[1]} + {a[2]})", lambda x: min(x[0] + x[3], x[1] + x[2])), 2)
    want = [tuple(r) for r in baselines.full_join_topk(spec).collect()]
    monkeypatch.setattr(engine, "FIRST", 8)
    assert [tuple(r) for r in engine.rank_join(spec, "round_robin", "feasible")[0].collect()] == want


def test_sql_front(spark):
    split = sqlfront._conditions
    assert split("a.x = b.y AND a.z BETWEEN 3 AND 5 AND b.t LIKE 'x and y'") == ["a.x = b.y", "a.z BETWEEN 3 AND 5", "b.t LIKE 'x and y'"]
    assert split("a.x = 1 OR b.y = 2 AND a.z = 3") == ["a.x = 1 OR b.y = 2 AND a.z = 3"]
    assert split("a.x = b.y AND (a.z = 1 OR b.t = 2)") == ["a.x = b.y", "(a.z = 1 OR b.t = 2)"]
    spark.createDataFrame([(1, "x", 0.5, 4), (2, "x", 0.9, 9), (3, "y", 0.2, 5)], "id long, k string, s double, z int").createOrReplaceTempView("left_rows")
    spark.createDataFrame([(1, "x", 0.5), (2, "y", 1.0)], "id long, k string, s double").createOrReplaceTempView("right_rows")
    ids = {"a": ("id",), "b": ("id",)}
    ask = lambda tail: [tuple(r)[1:] for r in sqlfront.rank_by_sql(spark, f"SELECT * FROM left_rows a, right_rows b WHERE {tail}", ids).collect()]
    assert ask("a.k = b.k AND a.z BETWEEN 3 AND 5 RANK BY a.s + 0.5 * b.s LIMIT 5") == [(1, 1, 0.75), (3, 2, 0.7)]
    assert ask("a.k = b.k AND (a.z > 8 OR b.s > 0.9) RANK BY a.s * b.s LIMIT 5") == [(2, 1, 0.45), (3, 2, 0.2)]
    assert ask("a.z > 8 AND b.id = 1 OR a.id = 3 AND b.id = 2 RANK BY least(a.s, b.s) LIMIT 5") == [(2, 1, 0.5), (3, 2, 0.2)]
    with pytest.raises(ValueError):
        ask("a.k = b.k RANK BY a.s + 1 LIMIT 5")
    with pytest.raises(ValueError):
        sqlfront._twin("__import__('os').getcwd()", 1)


def test_known_maxima_trees_and_random_access(spark):
    spec = wl.spec(spark, SF, wl.all_workloads()["W18a"])
    known, scale = normalise(spec)
    score = lambda s: [round(r["score"], 9) for r in baselines.full_join_topk(s).collect()]
    assert score(known) == score(spec) and all(0 < m <= 1 for m in scale)
    assert sum(corner.corner_depths(known)) <= sum(corner.corner_depths(spec))
    chain = wl.spec(spark, SF, wl.all_workloads()["W19"])
    want = [tuple(r) for r in baselines.full_join_topk(chain).collect()]
    assert [tuple(r) for r in trees.tree_topk(chain, trees.bushy(4)).collect()] == want
    got, rows = R.probing_topk(chain, 2, 64)
    assert [tuple(r) for r in got.collect()] == want and rows <= chain.prepared(2).count()


def test_column_functions_on_odd_values(spark):
    df = spark.createDataFrame([(0, None, None, None, []), (1, 0.0, "no scheme", "{", [1.0]), (2, float("nan"), "HTTP://A.B?x", '{"k": "7"}', [0.0]), (3, -2.0, "", '{"k": {}}', [3.0])], "i int, x double, u string, j string, v array<double>")
    got = df.select("i", C.clamp01(F.col("x")).alias("c"), C.reciprocal(F.col("x")).alias("r"), C.host_of(F.col("u")).alias("h"), C.json_number(F.col("j"), "k").alias("j"), C.cosine01(F.col("v"), F.col("v")).alias("s"), C.first_known(F.col("x")).alias("f")).orderBy("i").collect()
    assert [r["c"] for r in got] == [0.0, 0.0, 0.0, 0.0] and got[1]["r"] is None and got[3]["r"] == -0.5
    assert [r["h"] for r in got] == [None, "", "a.b", ""] and [r["j"] for r in got] == [None, None, 7.0, None]
    assert [r["s"] for r in got] == [0.0, 1.0, 0.0, 1.0] and got[0]["f"] == 0.0


def test_stream_keeps_little_state(spark, tmp_path):
    """A thousand events of one user and day leave at most 2 k of them in state."""
    from tidemark.streaming import topk

    rows = [(i, f"2024-01-01 10:{i % 60:02d}:00", 1, "click" if i % 2 else "view", float(i % 97)) for i in range(1000)]
    e = spark.createDataFrame(rows, "event_id long, t string, user_id long, event_type string, value double").selectExpr("event_id", "CAST(t AS TIMESTAMP) AS ts", "user_id", "event_type", "value")
    topk.replay_files(e, f"{tmp_path}/in", 3)
    out = topk.window_topk_stream(topk.events_stream(spark, f"{tmp_path}/in", e.schema, 100), 2)
    progress = topk.drain(out, f"{tmp_path}/out", f"{tmp_path}/cp")
    got = spark.read.schema(out.schema).parquet(f"{tmp_path}/out").collect()
    top = lambda kind: sorted((-v, i) for i, _, _, k, v in rows if k == kind)[:2]
    want = sorted((-(a[0] + b[0]) / 500, a[1], b[1]) for a in top("click") for b in top("view"))
    assert len(got) == 2 and max(r["score"] for r in got) == pytest.approx(max(w[0] for w in want))
    assert max(op.get("numRowsTotal", 0) for p in progress for op in p["stateOperators"]) <= 2


def test_stream_users_share_states(spark, tmp_path):
    """Five hundred users of a day are held in a bounded number of states, and their pairs are those of the batch."""
    from tidemark.streaming import topk

    rows = [(i, f"2024-01-01 10:{i % 60:02d}:00", i % 500, "click" if i // 500 % 2 else "view", float(i * 37 % 11)) for i in range(4000)]
    e = spark.createDataFrame(rows, "event_id long, t string, user_id long, event_type string, value double").selectExpr("event_id", "CAST(t AS TIMESTAMP) AS ts", "user_id", "event_type", "value")
    topk.replay_files(e, f"{tmp_path}/in", 2)
    out = topk.window_topk_stream(topk.events_stream(spark, f"{tmp_path}/in", e.schema, 1), 2)
    progress = topk.drain(out, f"{tmp_path}/out", f"{tmp_path}/cp")
    pairs = spark.read.schema(out.schema).parquet(f"{tmp_path}/out")
    assert pairs.groupBy("u").count().where("count = 2").count() == 500
    assert sorted(map(tuple, topk.best_of_windows(pairs, 2).collect())) == sorted(map(tuple, topk.window_topk_batch(e, 2).collect()))
    assert max(op.get("numRowsTotal", 0) for p in progress for op in p["stateOperators"]) <= topk.BUCKETS + 1


def test_stream_width_and_output_follow_buckets(spark, tmp_path):
    """States lie in as many partitions as asked for, also after a restart with another width, the session's own
    width stays, and of a window and bucket no more than k pairs come out, which hold the window's best."""
    from tidemark.streaming import topk

    rows = [(i, f"2024-01-0{1 + i % 2} 10:{i % 60:02d}:00", i // 2 % 300, "click" if i // 600 % 2 else "view", float(i * 37 % 11)) for i in range(3600)]
    e = spark.createDataFrame(rows, "event_id long, t string, user_id long, event_type string, value double").selectExpr("event_id", "CAST(t AS TIMESTAMP) AS ts", "user_id", "event_type", "value")
    early = F.col("ts") < "2024-01-02"
    make = lambda: topk.window_topk_stream(topk.events_stream(spark, f"{tmp_path}/in", e.schema, 1), 2, per_user=False)
    topk.replay_files(e.where(early), f"{tmp_path}/in", 2, close=False)
    progress = topk.drain(make(), f"{tmp_path}/out", f"{tmp_path}/cp", 3)
    topk.replay_files(e.where(~early), f"{tmp_path}/in", 2, close=False)
    topk.heartbeat(e).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    out = make()
    progress += topk.drain(out, f"{tmp_path}/out", f"{tmp_path}/cp", 5)
    assert {op["numShufflePartitions"] for p in progress for op in p["stateOperators"]} == {3}
    assert spark.conf.get("spark.sql.shuffle.partitions") == "8" and topk.state_width(spark) == 8
    pairs = spark.read.schema(out.schema).parquet(f"{tmp_path}/out")
    assert pairs.count() <= 2 * 2 * topk.BUCKETS
    assert sorted(map(tuple, topk.best_of_windows(pairs, 2).collect())) == sorted(map(tuple, topk.window_topk_batch(e, 2).collect()))


def test_few_join_values_do_not_pair_all_rows(spark):
    """Results equal the full join's, ties included, and only rows that can be in an answer are joined."""
    from pyspark.sql import Window

    left = spark.range(400).selectExpr("id", "id % 2 AS g", "CAST(id * 7 % 5 AS DOUBLE) / 5 AS x")
    right = spark.range(300).selectExpr("id", "id % 3 AS g", "CAST(id * 11 % 7 AS DOUBLE) / 7 AS x", "CAST(id % 2 AS DOUBLE) AS y")
    a, b = RankInput("a", left, ("id",), ("x",), {"g": "g", "own": "id"}), RankInput("b", right, ("id",), ("x", "y"), {"g": "g"})
    spec = RankJoinSpec((a, b), S.plain_sum(), 6, ((("a", "g"), ("b", "g")),))
    assert [tuple(r) for r in baselines.full_join_topk(spec, leading=True).orderBy("rank").collect()] == [tuple(r) for r in baselines.full_join_topk(spec).orderBy("rank").collect()]
    assert baselines.leading_rows(spec, 0, 6).count() == 12 and baselines.leading_rows(spec, 1, 6).count() == 36
    w = Window.partitionBy("a__g").orderBy(F.col("score").desc(), *spec.id_columns())
    every = spec.scored(spec.join({i: spec.prepared(i) for i in (0, 1)})).withColumn("rank", F.row_number().over(w).cast("long")).where("rank <= 6")
    want = sorted(map(tuple, every.select("a__g", "rank", *spec.id_columns(), "score").collect()))
    assert sorted(map(tuple, engine.topk_per_group(spec, "a__g", 6).collect())) == want


def test_monotone_check_looks_at_a_table(spark):
    got = {r["scorer"]: r["violations"] for r in queries.queries()["monotone_check"](spark, SF).collect()}
    assert got == {"sum": 0, "product": 0, "falling": spark.read.parquet(f"{SF}/lineitem.parquet").where(f"{wl.DISC} < 1").count()}
    falling = S.monotone_violations(spark, queries._FALLING, 2)
    assert falling.count() == 20


def test_introductory_query_reads_tables(spark):
    """The hotels and restaurants are rows of supplier and customer that share a nation."""
    got = queries.queries()["introductory_query"](spark, SF).collect()
    nation = lambda t, k, n: dict(spark.read.parquet(f"{SF}/{t}.parquet").select(k, n).collect())
    s, c = nation("supplier", "s_suppkey", "s_nationkey"), nation("customer", "c_custkey", "c_nationkey")
    assert len(got) == 10 and all(s[r["h__name"]] == c[r["r__name"]] for r in got)


def test_bound_trace_reads_tables(spark):
    """The last best score is the best of all pairs in one nation, and the bound has come down to it only then."""
    got = queries.queries()["bound_trace"](spark, SF).orderBy("step").collect()
    assert got[-1]["kth"] == baselines.full_join_topk(wl.spec(spark, SF, wl.TRACED)).first()["score"]
    assert got[-1]["t"] <= got[-1]["kth"] and all(r["t"] > r["kth"] for r in got[:-1]) and len(got) > 1


def test_growth_family_takes_prices_of_orders(spark, monkeypatch):
    """The filler rows' scores are those of the first orders, and the depths keep the family's law."""
    seen, make = [], wl.growth_family
    monkeypatch.setattr(wl, "growth_family", lambda m, n, scores=None: (seen.append(scores), make(m, n, scores))[1])
    got = {(r["inputs"], r["filler"], r["algo"]): r["sum_depth"] for r in queries.queries()["paper_growth"](spark, SF).collect()}
    prices = [r["o_totalprice"] for r in spark.read.parquet(f"{SF}/orders.parquet").orderBy("o_orderkey").limit(300).collect()]
    assert seen[2] == pytest.approx([0.6 + 0.3 * min(x / 500000, 1) for x in prices])
    assert got == {(n, m, a): v for n in (2, 3) for m in (10, 100, 300) for a, v in (("corner_adaptive", m + 2 + (1 if n == 2 else 6)), ("feasible_rr", 2 if n == 2 else 9))}


def daily_scores(spark, table, ts, *conditions):
    """Scores by day of the month, counted row by row; a condition with False counts against its rows."""
    rows = [r.asDict() for r in spark.read.parquet(f"{SF}/{table}.parquet").collect()]
    days, columns = sorted({r[ts].day for r in rows}), []
    for holds, up in conditions:
        n = collections.Counter(r[ts].day for r in rows if holds(r))
        counts = [n[k] if up else -n[k] for k in days]
        columns.append([math.floor(2**20 * (c - min(counts)) / max(max(counts) - min(counts), 1)) / 2**20 for c in counts])
    return dict(zip(days, zip(*columns)))


def test_three_way_instance_is_counted_on_tables(spark):
    want = [
        daily_scores(spark, "orders", "o_orderdate", (lambda r: r["o_orderpriority"] == "1-URGENT", True)),
        daily_scores(spark, "lineitem", "l_shipdate", (lambda r: r["l_returnflag"] == "R", True)),
        daily_scores(spark, "events", "ts", (lambda r: r["event_type"] == "click", True)),
    ]
    assert [dict(x) for x in wl.daily_rows(spark, SF, "three_way")] == want
    best = max(sum(x[k][0] for x in want) for k in set(want[0]) & set(want[1]) & set(want[2]))
    got = {r["algo"]: r for r in queries.queries()["paper_three_way"](spark, SF).collect()}
    assert set(got) == set(queries._FIVE) and {r["answer"] for r in got.values()} == {round(best, 9)}
    depth = {a: r["d1"] + r["d2"] + r["d3"] for a, r in got.items()}
    assert depth["feasible_rr"] <= depth["admissible_rr"] <= depth["corner_rr"] and len(set(depth.values())) > 2


def region_scores(spark):
    left = daily_scores(spark, "orders", "o_orderdate", (lambda r: r["o_orderpriority"] == "1-URGENT", True), (lambda r: r["o_totalprice"] >= 250000, False))
    return left, daily_scores(spark, "lineitem", "l_shipdate", (lambda r: r["l_returnflag"] == "R", True), (lambda r: r["l_linestatus"] == "F", True))


def test_region_instance_is_counted_on_tables(spark):
    left, right = region_scores(spark)
    right = {k: x for k, x in right.items() if x[1] < 1}
    assert [dict(x) for x in wl.daily_rows(spark, SF, "region_a")] == [left, right]
    got = queries.queries()["paper_region_a"](spark, SF).collect()
    assert len(got) == 5 and {r["answer"] for r in got} == {round(max(sum(left[k] + right[k]) for k in set(left) & set(right)), 9)}


def test_second_region_instance_has_the_day_left_out(spark):
    left, right = region_scores(spark)
    assert [dict(x) for x in wl.daily_rows(spark, SF, "region_b")] == [left, right]
    got = {r["algo"]: r for r in queries.queries()["paper_region_b"](spark, SF).collect()}
    assert {r["answer"] for r in got.values()} == {round(max(sum(left[k] + right[k]) for k in set(left) & set(right)), 9)}
    assert got["feasible_rr"]["d1"] + got["feasible_rr"]["d2"] <= got["corner_rr"]["d1"] + got["corner_rr"]["d2"]


def test_clairvoyant_replays_the_tables_instance(spark):
    """The depths are those of the instance counted on the given tables."""
    depths = lambda name: {r["algo"]: (r["d1"], r["d2"], r["d3"]) for r in queries.queries()[name](spark, SF).collect()}
    got, every = depths("paper_clairvoyant"), depths("paper_three_way")
    assert got == {a: every[a] for a in queries.ALGOS} and all(r["same"] for r in queries.queries()["paper_clairvoyant"](spark, SF).collect())


def test_cover_cuts_take_vectors_of_orders(spark):
    """Of each priority, no cover point dominates a day's vector, and no point could be larger."""
    covers = {}
    for r in queries.queries()["paper_cover_cuts"](spark, SF).collect():
        covers.setdefault(r["instance"], []).append((r["x"], r["y"]))
    rows = spark.read.parquet(f"{SF}/orders.parquet").collect()
    assert set(covers) == {r["o_orderpriority"] for r in rows}
    count = lambda holds: collections.Counter((r["o_orderpriority"], r["o_orderdate"].day) for r in rows if holds(r))
    every = sorted(count(lambda r: True))
    n = [count(lambda r: r["o_totalprice"] >= 250000), count(lambda r: r["o_orderstatus"] == "F")]
    sides = [[n[0][g] for g in every], [-n[1][g] for g in every]]
    vectors = {g: tuple(math.floor(2**20 * (s[i] - min(s)) / (max(s) - min(s))) / 2**20 for s in sides) for i, g in enumerate(every)}
    for name, points in covers.items():
        cut = Cover(2)
        cut.cut_all(v for (p, _), v in vectors.items() if p == name)
        assert sorted(points) == sorted(cut.points)


def test_cover_cut_cases():
    """A start of two points, a zero coordinate, a corner, and a cut along the edge."""
    for start, cut, want in (([(0.4, 1.0), (0.7, 0.8)], (0.3, 0.6), [(0.3, 1.0), (0.7, 0.6)]), ([(1.0, 1.0)], (0.5, 0.0), [(0.5, 1.0)]), ([(1.0, 1.0)], (0.6, 0.6), [(0.6, 1.0), (1.0, 0.6)]), ([(1.0, 1.0)], (1.0, 0.6), [(1.0, 1.0)])):
        c = Cover(2)
        c.points = list(start)
        c.cut(cut)
        assert sorted(c.points) == want


def clauses_of_orders(spark):
    found = {}
    for r in spark.read.parquet(f"{SF}/orders.parquet").collect():
        signs = r["o_totalprice"] >= 250000, r["o_orderpriority"] == "1-URGENT", r["o_orderstatus"] == "F"
        found.setdefault(str(int(r["o_totalprice"] // 200000)), set()).add(tuple(i if s else -i for i, s in enumerate(signs, 1)))
    return found


def test_gadget_formulas_are_of_orders(spark):
    """A gadget may exceed its visible results just where some truth values meet all clauses."""
    found = clauses_of_orders(spark)
    meets = lambda cs: any(all(any((x > 0) == t[abs(x) - 1] for x in c) for c in cs) for t in itertools.product((True, False), repeat=3))
    got = {r["formula"]: (r["above"], r["potential"]) for r in queries.queries()["paper_gadget"](spark, SF).collect()}
    assert got == {f: (True, 1.1) if meets(cs) else (False, 0.6) for f, cs in found.items()} and len({a for a, _ in got.values()}) == 2


def test_gadget_tables_are_of_the_formulas_of_orders(spark):
    """Chains of visible rows give 0.3 twice, and so does the database with its fourth rows."""
    got = sorted(tuple(r) for r in queries.queries()["gadget_tables"](spark, SF).collect())
    assert got == sorted((f, part, 0.6) for f in clauses_of_orders(spark) for part in ("visible", "all"))


def test_best_pairs_of_all_users_look_at_leading_users_only():
    """Against all pairs, ties included; of many users the state's pairs are made from few rows."""
    rng = random.Random(3)
    fresh = lambda n, users, values: pd.DataFrame({"user_id": [rng.randrange(users) for _ in range(n)], "click": [rng.random() < 0.5 for _ in range(n)], "event_id": rng.sample(range(n), n), "value": [10.0 * rng.randrange(values) for _ in range(n)]})
    for _ in range(100):
        k, rows = rng.randint(1, 4), fresh(rng.randint(0, 40), rng.randint(1, 12), 6)
        got = topk._best_pairs(topk._keep_best(np.empty(0, topk._KEPT), rows, k), k, False)
        pairs = [(-(c.value / 500 + v.value / 500), c.event_id, v.event_id, c.user_id) for c in rows[rows.click].itertuples() for v in rows[~rows.click].itertuples() if c.user_id == v.user_id]
        assert [(-r.score, r.click, r.view, r.u) for r in got.itertuples()] == sorted(pairs)[:k]
    kept = topk._keep_best(np.empty(0, topk._KEPT), fresh(3000, 1000, 10**6), 3)
    assert len(topk._leading_users(kept, 3)) <= 18 < len(kept)
    unknown = pd.DataFrame({"user_id": [u for u in range(5) for _ in "cv"], "click": [True, False] * 5, "event_id": range(10), "value": [float("nan")] * 8 + [1.0] * 2})
    got = topk._best_pairs(topk._keep_best(np.empty(0, topk._KEPT), unknown, 3), 3, False)
    assert got["u"].tolist() == [4, 0, 1] and got["score"].isna().tolist() == [False, True, True]


def test_sliding_windows_share_their_users_among_few_states(spark, monkeypatch):
    seen, make = [], topk.window_topk_stream
    monkeypatch.setattr(topk, "window_topk_stream", lambda *a, **o: (seen.append(o["buckets"]), make(*a, **o))[1])
    got = queries.queries()["stream_sliding_topk"](spark, SF)
    want = topk.window_topk_batch(spark.read.parquet(f"{SF}/events.parquet"), 3, "1 day", "12 hours").withColumn("start", F.col("start").cast("string"))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and seen == [8]


def test_queries_have_oracles():
    missing = set(queries.queries()) - set(queries.oracle_sql())
    assert missing <= {"depths_W2_feasible_adaptive", "depths_W7_feasible_adaptive", "depths_W7_admissible_rr"}
