"""The rank-join library against literal replay, brute force and the fixed instances."""

import random

import pytest

from tidemark import workloads as wl
from tidemark.functions import scorer as S
from tidemark.functions.vectors import Cover, covers, dominates, maximal, minimal
from tidemark.operators import baselines, certify, corner, costs, engine, feasible, replay
from tidemark.plans import trees

SF = "/root/testdata/sf0.001"


def random_instance(rng, n, dims, size, keys=4, k=3, steps=5):
    inputs = [[(rng.randrange(keys), tuple(rng.randint(0, steps) / steps for _ in range(e))) for _ in range(rng.randint(1, size))] for e in dims]
    return replay.Instance(inputs, rng.choice([S.plain_sum(), S.min_of(), S.weighted_sum([0.5, 0.3, 0.2, 0.4, 0.1, 0.6][: sum(dims)])]), k, replay.natural)


def test_fixed_instances():
    for data, want in ((wl.THREE_WAY, {("round_robin", "corner"): [6, 5, 5], ("adaptive", "corner"): [6, 3, 3], ("round_robin", "feasible"): [3, 3, 3], ("adaptive", "feasible"): [4, 3, 3]}), (wl.TWO_WAY, {("round_robin", "corner"): [6, 2], ("adaptive", "corner"): [6, 1], ("round_robin", "feasible"): [1, 1], ("adaptive", "admissible"): [1, 1]}), ((wl.REGION_LEFT, wl.REGION_A), {("round_robin", "feasible"): [3, 3], ("round_robin", "admissible"): [4, 5], ("adaptive", "feasible"): [2, 3]}), ((wl.REGION_LEFT, wl.REGION_B), {("round_robin", "admissible"): [4, 4], ("adaptive", "corner"): [2, 6]})):
        inst = replay.Instance([list(x) for x in data], S.plain_sum(), 1, replay.natural)
        for (pull, bound), depths in want.items():
            assert replay.replay(inst, pull, bound)[1] == depths


def test_theorems_on_random_instances():
    """Scores agree with brute force; adaptive never reads deeper than round-robin; the tight bound with
    round-robin stays within the stated ratios; bounds never rise and cover every unseen result."""
    rng = random.Random(7)
    for _ in range(120):
        n = rng.choice([2, 2, 3])
        dims = [rng.choice([1, 2]) for _ in range(n)]
        inst = random_instance(rng, n, dims, 7 if n == 2 else 5)
        want = [s for s, _ in baselines.brute_force(inst.inputs, inst.scorer, inst.k, inst.valid)]
        got = {}
        for pull in ("round_robin", "adaptive", "blocking", "sequence"):
            for bound in ("corner", "feasible", "admissible"):
                scores, depths, trace = replay.replay(inst, pull, bound)
                assert scores == pytest.approx(want)
                got[pull, bound] = depths
                kept = [t for *_, t, kth in trace if kth > replay.NEVER]
                assert all(b <= a + 1e-12 for a, b in zip(kept, kept[1:]))
        if len(want) == inst.k:
            assert all(a <= r for a, r in zip(got["adaptive", "corner"], got["round_robin", "corner"]))
            tight = got["round_robin", "feasible"]
            assert all(max(tight) <= max(d) for d in got.values() if d is not None) and all(sum(tight) <= n * sum(d) for d in got.values())
        assert [s for s, _ in baselines.best_first(inst.inputs, inst.scorer, inst.k, replay.natural)] == pytest.approx(want)


def test_bound_covers_potential_scores():
    rng = random.Random(3)
    grid = [0.0, 0.5, 1.0]
    for _ in range(40):
        inst = random_instance(rng, 2, [1, rng.choice([1, 2])], 5, steps=2)
        state = replay.State(inst)
        while not all(state.exhausted(i) for i in range(2)):
            state.pull(replay.choose(state, "round_robin"))
            unseen = []
            for a, (ka, va) in enumerate(inst.inputs[0]):
                for b, (kb, vb) in enumerate(inst.inputs[1]):
                    if ka == kb and (a >= state.depth[0] or b >= state.depth[1]):
                        unseen.append(inst.score({0: va, 1: vb}))
            assert state.feasible() >= max(unseen, default=replay.NEVER) - 1e-12
            assert state.feasible() <= state.feasible(True) + 1e-12 <= state.corner() + 1e-9 or state.depth[0] == 0 or state.depth[1] == 0
    assert certify.potential_scores(replay.State(inst), grid)


def test_cover_algebra():
    rng = random.Random(1)
    for _ in range(300):
        e = rng.choice([1, 2, 3])
        ys = [tuple(rng.randint(0, 4) / 4 for _ in range(e)) for _ in range(rng.randint(1, 8))]
        a = Cover(e).cut_all(ys)
        b = Cover(e)
        for y in rng.sample(ys, len(ys)):
            b.cut(y)
        assert sorted(a.points) == sorted(b.points)
        assert all(c > 0 for p in a.points for c in p)
        free = [tuple(rng.randint(1, 8) / 8 for _ in range(e)) for _ in range(20)]
        free = [x for x in free if not any(dominates(x, y) for y in ys)]
        assert covers(a.points, free)
        assert len(a.points) <= (len(ys) + 1) ** e and maximal(a.points) == sorted(a.points, reverse=True)
        assert all(any(dominates(y, m) for m in minimal(ys)) for y in ys)
    c = Cover(3, limit=2)
    c.cut_all([(0.1, 0.9, 0.5), (0.9, 0.1, 0.5), (0.5, 0.5, 0.1), (0.3, 0.3, 0.3)])
    assert c.loosened and len(c.points) <= 2


@pytest.mark.parametrize("seed", range(6))
def test_closed_form_depths_equal_replay(spark, seed):
    rng = random.Random(seed)
    n = 2 + seed % 2
    dims = [rng.choice([1, 2]) for _ in range(n)]
    inst = random_instance(rng, n, dims, 12, keys=3, k=rng.choice([1, 3]))
    spec = wl.inline_spec(spark, inst.inputs, inst.scorer, inst.k)
    p = corner.prefixes(spec)
    for pull in ("round_robin", "adaptive"):
        assert corner.corner_depths(spec, pull, p=p) == replay.replay(inst, pull, "corner")[1]
    assert feasible.feasible_depths(spec, p) == replay.replay(inst, "round_robin", "feasible")[1]
    assert all(f <= d for f, d in zip(corner.corner_floor(spec, p), corner.corner_depths(spec, "adaptive", p=p))) or p.s is None


@pytest.mark.parametrize("name", ["W1", "W2", "W4", "W8", "W12"])
@pytest.mark.parametrize("pull,bound", [("adaptive", "corner"), ("round_robin", "feasible"), ("adaptive", "auto")])
def test_sweep_equals_full_join(spark, name, pull, bound):
    spec = wl.spec(spark, SF, wl.all_workloads()[name])
    want = [tuple(r) for r in baselines.full_join_topk(spec).collect()]
    got, report = engine.rank_join(spec, pull, bound)
    assert [tuple(r) for r in got.collect()] == want and report.halted


def test_plans_prune_and_avoid_one_partition(spark):
    spec = wl.spec(spark, SF, wl.all_workloads()["W2"])
    text = engine.explain_rank_join(spec)
    assert "TakeOrderedAndProject" in text and "ReadSchema" in text
    import tempfile

    from tidemark.sources.tables import read_ranked, write_ranked

    path = tempfile.mkdtemp()
    write_ranked(spec, 1, path, 4)
    plan = read_ranked(spark, path, "lineitem__bound", None, 2.5)._jdf.queryExecution().toString()
    assert "GreaterThanOrEqual(lineitem__bound,2.5)" in plan


def test_iterator_and_short_results(spark):
    spec = wl.spec(spark, SF, wl.all_workloads()["W8"])
    it = engine.RankJoinIterator(spec)
    pages = it.next_k(7) + it.next_k(7)
    assert pages == [tuple(r) for r in spec.best(spec.join({0: spec.prepared(0), 1: spec.prepared(1)}), 14).collect()]
    tiny = wl.inline_spec(spark, [[("a", (0.5,))], [("a", (0.2,)), ("b", (0.9,))]], S.plain_sum(), 5)
    assert engine.rank_join(tiny)[0].count() == 1 and corner.corner_depths(tiny) == [1, 2]


def test_trees_never_beat_one_operator_by_more_than_ties():
    rng = random.Random(5)
    for _ in range(40):
        inputs = [sorted([(rng.randrange(4), (rng.random(),)) for _ in range(10)], key=lambda r: -r[1][0]) for _ in range(3)]
        join = trees.TreeJoin(inputs, S.plain_sum(), lambda keys: len(set(keys.values())) == 1)
        got = join.depths(trees.left_deep(3), 2, "adaptive")
        multi = trees.multiway_depths(join, 2, "adaptive")
        assert all(multi[i] <= got[i] for i in range(3))
    assert trees.flatten_tree(trees.bushy(4)) == [0, 1, 2, 3] and trees.right_deep(3) == (0, (1, 2))


def test_flattened_operator_reads_no_more_than_the_tree():
    rng = random.Random(8)
    for _ in range(40):
        inputs = [sorted([(rng.randrange(4), (rng.random(),)) for _ in range(10)], key=lambda r: -r[1][0]) for _ in range(3)]
        join = trees.TreeJoin(inputs, S.plain_sum(), lambda keys: len(set(keys.values())) == 1)
        for tree in (trees.left_deep(3), trees.right_deep(3)):
            want, order = join.depths(tree, 2, "adaptive"), trees.pull_order(join, tree, 2)
            assert {i: order.count(i) for i in range(3)} == want
            assert sum(trees.flattened_depths(join, tree, 2)) <= sum(want.values())


@pytest.mark.parametrize("seed", range(4))
def test_tree_depths_on_whole_inputs_equal_literal_trees(spark, seed):
    """More rows than any prefix cap; few keys in one case and too few results in another."""
    rng = random.Random(seed)
    size, keys, k = [(12, 3, 4), (10, 4, 60), (260, 130, 3), (9, 50, 2)][seed]
    inputs = [sorted([(rng.randrange(keys), (rng.random(),)) for _ in range(size)], key=lambda r: -r[1][0]) for _ in range(3)]
    join = trees.TreeJoin(inputs, S.plain_sum(), lambda held: len(set(held.values())) == 1)
    spec = wl.inline_spec(spark, inputs, S.plain_sum(), k)
    for tree in (trees.left_deep(3), trees.right_deep(3)):
        for pull in ("adaptive", "round_robin") if seed < 2 else ("adaptive",):
            assert trees.tree_depths(spec, tree, pull=pull) == join.depths(tree, k, pull)


@pytest.mark.parametrize("shape", ["left", "right"])
def test_tree_depths_query_equals_oracle(spark, shape):
    import duckdb

    from tidemark import queries

    con = duckdb.connect()
    for t in ("customer", "orders", "lineitem"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    want = sorted(con.sql(queries.oracle_sql()[f"tree_depths_W3_{shape}"]).fetchall())
    assert sorted(tuple(r) for r in queries.queries()[f"tree_depths_W3_{shape}"](spark, SF).collect()) == want


def test_containment_needs_the_whole_passage(spark, tmp_path):
    passage = "a passage of the benchmark " * 5 + "with its own end"
    docs = [(1, f"before {passage} after"), (2, f"only {passage[:70]} the opening"), (3, passage)]
    spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in docs], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(7, passage), (8, passage[:70] + " but another item")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = baselines.full_join_topk(wl.spec(spark, str(tmp_path), wl.all_workloads()["W11"])).collect()
    assert {(r["documents__doc_id"], r["benchmark__item_id"]) for r in got} == {(1, 7), (3, 7)}


def test_gadget_and_costs(spark):
    assert certify.potential_above([(1, 2, 3), (-1, 2, 3), (1, -2, 3)], 3, 0.6)
    assert not certify.potential_above([(a, b, c) for a in (1, -1) for b in (2, -2) for c in (3, -3)], 3, 0.6)
    assert costs.block_cost([101, 5], [100, 10], [2.0, 1.0]) == 5.0
    assert costs.ratio_limit(2, [1, 2], [1.0, 1.0]) == (4.0, 2.0)
    assert S.monotone_violations(spark, S.plain_sum(), 2).count() == 0
    falling = S.custom("falling", lambda a: f"({a[0]} - {a[1]})", lambda x: x[0] - x[1])
    assert S.monotone_violations(spark, falling, 2).count() > 0
