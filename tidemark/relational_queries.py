"""Queries of the operators around ranked joins, by the library's functions, and their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import workloads as wl
from .functions import columns as C
from .functions import scorer as S
from .operators import baselines, engine
from .operators import relational as R
from .operators.spec import RankInput, RankJoinSpec
from .sources.tables import load, register


def _spec(spark, d, name, **o):
    return wl.spec(spark, d, wl.all_workloads()[name], **o)


def _orders(spark, d):
    return load(spark, d, "orders")


def _shape(spark, d):
    scores = {"price": F.col("o_totalprice") / 500000, "urgent": C.flag(F.col("o_orderpriority").startswith("1"))}
    df = R.shaped(_orders(spark, d), scores, {"o_orderkey": "id"}, ["o_orderdate"], {"who": ["o_custkey", "o_orderstatus"]})
    return df.select("id", F.col("who.o_custkey").alias("ck"), F.col("who.o_orderstatus").alias("st"), "price", "urgent")


def _restricted(spark, d):
    spec = R.restricted(_spec(spark, d, "W2"), {"lineitem": F.col("l_returnflag").isin("A", "N") & F.col("l_quantity").between(10, 20) & F.col("l_linestatus").like("O%")})
    return engine.rank_join(spec)[0]


def _hinted(kind):
    def run(spark, d):
        spec = _spec(spark, d, "W8")
        return baselines.full_join_topk(R.hinted(spec, {"customer": kind}))

    return run


def _using(spark, d):
    a = RankInput("customer", load(spark, d, "customer"), ("c_custkey",), (wl.ACCT,), {"nk": "c_nationkey"})
    b = RankInput("supplier", load(spark, d, "supplier"), ("s_suppkey",), ("1 - (s_acctbal + 1000) / 11000",), {"nk": "s_nationkey"})
    return engine.rank_join(RankJoinSpec((a, b), S.plain_sum(), 10, R.using(a, b)))[0]


def _cross(spark, d):
    """No shared attribute: every region with every nation."""
    a = RankInput("region", load(spark, d, "region"), ("r_regionkey",), ("r_regionkey / 4.0D",))
    b = RankInput("nation", load(spark, d, "nation"), ("n_nationkey",), ("n_nationkey / 24.0D",))
    return engine.rank_join(RankJoinSpec((a, b), S.plain_sum(), 12))[0]


def _outer(how):
    def run(spark, d):
        a = RankInput("sized", load(spark, d, "part").where("p_size > 25"), ("p_partkey",), ("p_size / 50",), {"pk": "p_partkey"})
        sold = load(spark, d, "lineitem").where("l_quantity > 45").groupBy("l_partkey").agg(F.max("l_quantity").alias("q"))
        b = RankInput("sold", sold, ("l_partkey",), ("q / 50",), {"pk": "l_partkey"})
        return R.outer_scores(RankJoinSpec((a, b), S.plain_sum(), 10, R.using(a, b)), "pk", how)

    return run


def _quantiles(fn):
    def run(spark, d):
        """Shares above each estimated threshold, counted exactly: within one percent of what was asked for."""
        spec = _spec(spark, d, "W2")
        got = fn(spec, 1, [0.01, 0.1, 0.5]).collect()
        b = F.col("lineitem__bound")
        exact = spec.prepared(1).agg(*(F.avg((b >= F.lit(r["bound"])).cast("double")).alias(str(i)) for i, r in enumerate(got))).first()
        return spark.createDataFrame([(r["share"], abs(exact[i] - r["share"]) <= 0.01) for i, r in enumerate(got)], "share double, near boolean")

    return run


def _approximate(spark, d):
    spec = _spec(spark, d, "W2")
    exact = spec.prepared(1).agg(F.count_distinct("lineitem__bound").alias("n"))
    return R.approximate_bounds(spec, 1).join(F.broadcast(exact), F.lit(True)).select((F.abs(F.col("different") / F.col("n") - 1) < 0.1).alias("near"))


def _fan_out(spark, d):
    """Partners per order from a sample, against the exact ratio; W2 joins every order with its lines."""
    spec = _spec(spark, d, "W2")
    got = R.fan_out(spec, 0.2).first()
    exact = spec.prepared(1).count() / spec.prepared(0).count()
    some = R.sample_by(spec, 1, "ok", {1: 1.0}).count()
    ones = spec.prepared(1).where("lineitem__ok = 1").count()
    return spark.createDataFrame([(abs(got["fan_out"] / exact - 1) < 0.1, some == ones)], "near boolean, stratum_whole boolean")


def _agreement(spark, d):
    a = engine.rank_join(_spec(spark, d, "W4"), "adaptive", "corner")[0].drop("rank")
    b = engine.rank_join(_spec(spark, d, "W4", k=6), "round_robin", "feasible")[0].drop("rank")
    return R.agreement(a, b)


def _view(spark, d):
    register(spark, d, ("customer", "orders", "lineitem"))
    sold = R.view_input(spark, "sold", "SELECT o_orderkey, o_custkey, o_totalprice, max(l_extendedprice) AS p FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey, o_custkey, o_totalprice", ("o_orderkey",), (wl.PRICE, "p / 105000"), {"ck": "o_custkey"})
    who = RankInput("customer", spark.table("customer"), ("c_custkey",), (wl.ACCT,), {"ck": "c_custkey"})
    return engine.rank_join(RankJoinSpec((sold, who), S.plain_sum(), 10, R.using(sold, who)))[0]


def _opaque(vectorised):
    def run(spark, d):
        sc = R.opaque_scorer(spark, f"opaque_{int(vectorised)}", lambda x: x[0] * 0.5 + x[1] * x[2], vectorised)
        return engine.rank_join(_spec(spark, d, "W2", scorer=sc), "round_robin", "corner")[0]

    return run


def _groups(spark, d):
    part = load(spark, d, "part").selectExpr("p_brand AS brand", f"CAST({wl.CHEAP} AS DOUBLE) AS x", f"CAST({wl.SIZE} AS DOUBLE) AS y")
    return R.pareto_by_group(part, ["brand"], ["x", "y"])


def _prefix_function(spark, d):
    R.register_table_functions(spark)
    load(spark, d, "orders").selectExpr("o_orderkey AS id", "o_custkey AS g", "o_totalprice / 500000 + 2 AS bound").createOrReplaceTempView("ranked_rows")
    return spark.sql("SELECT id, bound FROM ranked_prefix(TABLE(ranked_rows) PARTITION BY g ORDER BY (bound DESC, id), 2.5D)")


def _cover_function(spark, d):
    R.register_table_functions(spark)
    load(spark, d, "part").where(f"{wl.CHEAP} + {wl.SIZE} >= 1.0").selectExpr(f"CAST({wl.CHEAP} AS DOUBLE) AS x", f"CAST({wl.SIZE} AS DOUBLE) AS y").createOrReplaceTempView("visible_rows")
    return spark.sql("SELECT x, y FROM cover_points(TABLE(visible_rows) WITH SINGLE PARTITION)")


def _staircase(spark, d):
    part = load(spark, d, "part").selectExpr(f"CAST({wl.CHEAP} AS DOUBLE) AS x", f"CAST({wl.SIZE} AS DOUBLE) AS y")
    return R.staircase(part, "x", "y")


def _strings(spark, d):
    p = load(spark, d, "pages")
    return p.select("page_id", C.host_of(F.col("url")).alias("host"), C.language_of(F.col("html")).alias("lang"), F.round(C.log_scaled(F.length("html"), 1e6), 9).alias("size"), C.flag(F.col("html").contains("<article>")).alias("article"))


def _json(spark, d):
    e = load(spark, d, "events")
    return e.select("event_id", C.json_number(F.col("props"), "k").alias("k"), C.first_known(C.json_number(F.col("props"), "none"), C.json_number(F.col("props"), "k")).alias("known"))


def _dates(spark, d):
    o = _orders(spark, d)
    return o.select("o_orderkey", C.recency(F.col("o_orderdate"), "1998-08-02", 2500).alias("fresh"), C.month_of(F.col("o_orderdate")).cast("string").alias("month"))


def _math(spark, d):
    o = _orders(spark, d)
    return o.select("o_orderkey", C.clamp01(F.col("o_totalprice") / 400000).alias("clamped"), C.reciprocal(F.col("o_totalprice")).alias("inverse"))


def _arrays(spark, d):
    e = load(spark, d, "embeddings")
    scores = C.named_scores(["length", "own"], [C.dot(F.col("embedding"), F.col("embedding")), C.cosine01(F.col("embedding"), F.col("embedding"))])
    return e.select("vec_id", C.best_score(F.transform("embedding", lambda x: x.cast("double"))).alias("best"), scores["length"].alias("length"), F.round(scores["own"], 9).alias("own"))


def _conditional(spark, d):
    c = load(spark, d, "customer")
    return c.select("c_custkey", C.flag(F.col("c_mktsegment") == "BUILDING").alias("flag"), F.coalesce(F.nullif("c_mktsegment", F.lit("BUILDING")), F.lit("none")).alias("other"))


def _files(kind):
    def run(spark, d):
        """A ranked table written in a format and read back with its schema."""
        from .sources.tables import fresh_path, sink, source

        df = load(spark, d, "supplier", ["s_suppkey", "s_nationkey", "s_acctbal"])
        path = fresh_path(spark, f"sink-{kind}")
        sink(df, path, kind)
        return source(spark, path, kind, "s_suppkey bigint, s_nationkey int, s_acctbal double")

    return run


def queries() -> dict:
    joined = lambda name: (lambda fn: (lambda s, d: fn(_spec(s, d, name))))
    return {
        "op_project_struct": _shape,
        "op_select_ranked": _restricted,
        "op_using_join": _using,
        "op_cross_topk": _cross,
        "op_semi_join": lambda s, d: R.joinable(R.restricted(_spec(s, d, "W2"), {"lineitem": F.col("l_quantity") > 49}), 0).select("orders__o_orderkey"),
        "op_anti_join": lambda s, d: R.never_joins(R.restricted(_spec(s, d, "W8"), {"orders": F.col("o_totalprice") > 300000}), 0).select("customer__c_custkey"),
        "op_bound_statistics": lambda s, d: R.bound_statistics(_spec(s, d, "W2")).select("name", "n", "low", "high", F.round("mean", 6).alias("mean"), F.round("spread", 6).alias("spread"), "different"),
        "op_approximate_bounds": _approximate,
        "op_level_quantiles": _quantiles(R.level_quantiles),
        "op_sketched_quantiles": _quantiles(R.sketched_quantiles),
        "op_tie_groups": joined("W4")(lambda spec: R.tie_groups(spec, 0, "pk")),
        "op_rank_windows": joined("W8")(lambda spec: R.tie_groups(spec, 1, "ck")),
        "op_bound_steps": joined("W8")(lambda spec: R.bound_steps(spec, 1, "ck")),
        "op_staircase": _staircase,
        "op_best_partner": joined("W1")(lambda spec: R.best_partner(spec, 0, "nk")),
        "op_fan_out": _fan_out,
        "op_agreement": _agreement,
        "op_page": joined("W2")(lambda spec: R.page(spec, 30, 20)),
        "op_floor_subquery": joined("W7")(R.floor_by_subquery),
        "op_lateral_topk": joined("W8")(lambda spec: R.lateral_topk(spec, 2)),
        "op_view_input": _view,
        "op_pareto_by_group": _groups,
        "op_ranked_prefix_udtf": _prefix_function,
        "op_cover_points_udtf": _cover_function,
        "op_strings": _strings,
        "op_json": _json,
        "op_dates": _dates,
        "op_math": _math,
        "op_arrays": _arrays,
        "op_conditional": _conditional,
        "probing_topk_W2": lambda s, d: R.probing_topk(_spec(s, d, "W2"), 0)[0],
        "probing_topk_W7": lambda s, d: R.probing_topk(_spec(s, d, "W7"), 1)[0],
        **{f"op_hint_{k}": _hinted(k) for k in ("broadcast", "merge", "shuffle_hash")},
        **{f"op_outer_{h}": _outer(h) for h in ("left", "right", "full")},
        **{f"op_scorer_{'pandas' if v else 'arrow'}_udf": _opaque(v) for v in (True, False)},
        **{f"op_sink_{k}": _files(k) for k in ("csv", "json", "orc", "parquet")},
    }


def oracle_sql() -> dict[str, str]:
    W = wl.all_workloads()
    rows = lambda name, i: f"({wl.input_sql(W[name], i)})"
    ids = lambda name: ", ".join(wl.id_columns(W[name]))
    ranked = lambda inner, order, k: f"SELECT row_number() OVER (ORDER BY score DESC, {order}) AS rank, * FROM (SELECT * FROM ({inner}) _a ORDER BY score DESC, {order} LIMIT {k}) _b"
    o: dict[str, str] = {}
    o["op_project_struct"] = "SELECT o_orderkey AS id, o_custkey AS ck, o_orderstatus AS st, o_totalprice / 500000 AS price, CASE WHEN o_orderpriority LIKE '1%' THEN 1e0 ELSE 0e0 END AS urgent FROM orders"
    w2 = W["W2"]
    few = wl.Workload("W2", (w2.sources[0], wl.lineitem(sql="(SELECT * FROM lineitem WHERE l_returnflag IN ('A', 'N') AND l_quantity BETWEEN 10 AND 20 AND l_linestatus LIKE 'O%')")), w2.on, w2.scorer)
    o["op_select_ranked"] = wl.topk_sql(few)
    o["op_using_join"] = ranked(f"SELECT c_custkey AS customer__c_custkey, s_suppkey AS supplier__s_suppkey, (CAST({wl.ACCT} AS DOUBLE) + CAST((1 - (s_acctbal + 1000) / 11000) AS DOUBLE)) AS score FROM customer JOIN supplier ON c_nationkey = s_nationkey", "customer__c_custkey, supplier__s_suppkey", 10)
    o["op_cross_topk"] = ranked("SELECT r_regionkey AS region__r_regionkey, n_nationkey AS nation__n_nationkey, (r_regionkey / 4e0 + n_nationkey / 24e0) AS score FROM region, nation", "region__r_regionkey, nation__n_nationkey", 12)
    o["op_semi_join"] = "SELECT o_orderkey AS orders__o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_quantity > 49)"
    o["op_anti_join"] = "SELECT c_custkey AS customer__c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_custkey IS NOT NULL AND o_totalprice > 300000)"
    o["op_bound_statistics"] = " UNION ALL ".join(f"SELECT '{x.name}' AS name, count(*) AS n, min(b) AS low, max(b) AS high, round(avg(b), 6) AS mean, round(stddev_samp(b), 6) AS spread, count(DISTINCT b) AS different FROM (SELECT {x.name}__bound AS b FROM {rows('W2', i)} _r) _s" for i, x in enumerate(w2.sources))
    o["op_approximate_bounds"] = "SELECT true AS near"
    for n in ("op_level_quantiles", "op_sketched_quantiles"):
        o[n] = "SELECT unnest([0.01e0, 0.1e0, 0.5e0]) AS share, true AS near"

    def windows(name, i, key):
        x = W[name].sources[i]
        b, own = f"{x.name}__bound", ", ".join(f"{x.name}__{c}" for c in x.ids)
        return f"SELECT {own}, row_number() OVER t AS pos, rank() OVER w AS rnk, dense_rank() OVER w AS grp, ntile(4) OVER t AS quarter, percent_rank() OVER w AS share, cume_dist() OVER w AS upto FROM {rows(name, i)} _r WINDOW w AS (PARTITION BY {x.name}__{key} ORDER BY {b} DESC), t AS (PARTITION BY {x.name}__{key} ORDER BY {b} DESC, {own})"

    o["op_tie_groups"], o["op_rank_windows"] = windows("W4", 0, "pk"), windows("W8", 1, "ck")
    t = "PARTITION BY orders__ck ORDER BY orders__bound DESC, orders__o_orderkey"
    whole, near = f"({t} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)", f"({t} ROWS BETWEEN 3 PRECEDING AND CURRENT ROW)"
    o["op_bound_steps"] = f"SELECT orders__o_orderkey, lag(orders__bound) OVER ({t}) AS before, lead(orders__bound) OVER ({t}) AS after, first_value(orders__bound) OVER {whole} AS top, nth_value(orders__bound, 2) OVER {whole} AS second, last_value(orders__bound) OVER {whole} AS bottom, min(orders__bound) OVER {near} AS low4, count(*) OVER {near} AS n4 FROM {rows('W8', 1)} _r"
    part = f"SELECT CAST({wl.CHEAP} AS DOUBLE) AS x, CAST({wl.SIZE} AS DOUBLE) AS y"
    minimal = "SELECT DISTINCT x, y FROM v WHERE NOT EXISTS (SELECT 1 FROM v o WHERE o.x <= v.x AND o.y <= v.y AND (o.x <> v.x OR o.y <> v.y))"
    o["op_staircase"] = f"WITH v AS MATERIALIZED ({part} FROM part) {minimal}"
    o["op_best_partner"] = f"SELECT supplier__nk AS key, max_by(supplier__s_suppkey, (supplier__bound, supplier__s_suppkey)) AS best, count(*) AS n, max(supplier__bound) AS bound FROM {rows('W1', 0)} _r GROUP BY supplier__nk"
    o["op_fan_out"] = "SELECT true AS near, true AS stratum_whole"
    four, some = wl.topk_sql(W["W4"]), wl.topk_sql(W["W4"], 6)
    o["op_agreement"] = f"SELECT 'both_sides' AS part, count(*) AS n FROM ({four}) a WHERE rank <= 6 UNION ALL SELECT 'only_a', count(*) FROM ({four}) a WHERE rank > 6 UNION ALL SELECT 'only_b', count(*) FROM ({some}) b WHERE rank > 10 UNION ALL SELECT 'different', count(*) FROM ({four}) a"
    o["op_page"] = f"SELECT {ids('W2')}, score FROM ({wl.topk_sql(w2, 50)}) t WHERE rank > 30"
    o["op_floor_subquery"] = f"SELECT {ids('W7')}, score FROM ({wl.joined_sql(W['W7'])}) j WHERE score >= (SELECT min(score) FROM ({wl.topk_sql(W['W7'])}) t)"
    o["op_lateral_topk"] = f"SELECT {ids('W8')}, score FROM (SELECT *, row_number() OVER (PARTITION BY customer__c_custkey ORDER BY orders__bound DESC, orders__o_orderkey) AS r FROM ({wl.joined_sql(W['W8'])}) j) t WHERE r <= 2"
    sold = "SELECT o_orderkey, o_custkey, o_totalprice, max(l_extendedprice) AS p FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey, o_custkey, o_totalprice"
    o["op_view_input"] = ranked(f"SELECT o_orderkey AS sold__o_orderkey, c_custkey AS customer__c_custkey, (CAST({wl.PRICE} AS DOUBLE) + CAST((p / 105000) AS DOUBLE) + CAST({wl.ACCT} AS DOUBLE)) AS score FROM ({sold}) s JOIN customer ON o_custkey = c_custkey", "sold__o_orderkey, customer__c_custkey", 10)
    o["op_pareto_by_group"] = f"WITH v AS MATERIALIZED (SELECT DISTINCT p_brand AS brand, CAST({wl.CHEAP} AS DOUBLE) AS x, CAST({wl.SIZE} AS DOUBLE) AS y FROM part) SELECT * FROM v WHERE NOT EXISTS (SELECT 1 FROM v o WHERE o.brand = v.brand AND o.x >= v.x AND o.y >= v.y AND (o.x <> v.x OR o.y <> v.y))"
    o["op_ranked_prefix_udtf"] = "SELECT o_orderkey AS id, o_totalprice / 500000 + 2 AS bound FROM orders WHERE o_totalprice / 500000 + 2 >= 2.5"
    # cover points: each next minimal x with the y before it, both ends, without zero coordinates
    o["op_cover_points_udtf"] = f"WITH v AS MATERIALIZED ({part} FROM part WHERE {wl.CHEAP} + {wl.SIZE} >= 1.0), m AS ({minimal}), c AS (SELECT x, coalesce(lag(y) OVER (ORDER BY x), 1e0) AS y FROM m UNION ALL SELECT 1e0, min(y) FROM m) SELECT DISTINCT x, y FROM c WHERE x > 0 AND y > 0 AND NOT EXISTS (SELECT 1 FROM c o WHERE o.x >= c.x AND o.y >= c.y AND (o.x > c.x OR o.y > c.y))"
    o["op_strings"] = "SELECT page_id, lower(regexp_extract(url, '://([^/?#]*)', 1)) AS host, regexp_extract(html, 'lang=\"([a-z]+)\"', 1) AS lang, round(least(1e0, ln(1 + length(html)) / ln(1000001)), 9) AS size, CASE WHEN contains(html, '<article>') THEN 1e0 ELSE 0e0 END AS article FROM pages"
    o["op_json"] = "SELECT event_id, TRY_CAST(json_extract_string(props, '$.k') AS DOUBLE) AS k, coalesce(TRY_CAST(json_extract_string(props, '$.none') AS DOUBLE), TRY_CAST(json_extract_string(props, '$.k') AS DOUBLE), 0e0) AS known FROM events"
    o["op_dates"] = "SELECT o_orderkey, greatest(0e0, least(1e0, 1e0 - date_diff('day', CAST(o_orderdate AS DATE), DATE '1998-08-02') / 2500e0)) AS fresh, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS month FROM orders"
    o["op_math"] = "SELECT o_orderkey, greatest(0e0, least(1e0, o_totalprice / 400000)) AS clamped, CASE WHEN o_totalprice = 0 THEN NULL ELSE 1e0 / o_totalprice END AS inverse FROM orders"
    o["op_arrays"] = "SELECT vec_id, CAST(list_max(embedding) AS DOUBLE) AS best, list_reduce(list_prepend(CAST(0 AS DOUBLE), list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), lambda a, x: a + x) AS length, 1e0 AS own FROM embeddings"
    o["op_conditional"] = "SELECT c_custkey, CASE WHEN c_mktsegment = 'BUILDING' THEN 1e0 ELSE 0e0 END AS flag, coalesce(nullif(c_mktsegment, 'BUILDING'), 'none') AS other FROM customer"
    o["probing_topk_W2"], o["probing_topk_W7"] = wl.topk_sql(w2), wl.topk_sql(W["W7"])
    for k in ("broadcast", "merge", "shuffle_hash"):
        o[f"op_hint_{k}"] = wl.topk_sql(W["W8"])
    for h in ("left", "right", "full"):
        o[f"op_outer_{h}"] = f"SELECT coalesce(p_partkey, l_partkey) AS object, (coalesce(a, 0e0) + coalesce(b, 0e0)) AS score FROM (SELECT p_partkey, p_size / 50 AS a FROM part WHERE p_size > 25) x {h.upper()} JOIN (SELECT l_partkey, max(l_quantity) / 50 AS b FROM lineitem WHERE l_quantity > 45 GROUP BY l_partkey) y ON p_partkey = l_partkey"
    mixed = S.custom("mixed", lambda a: f"({a[0]} * 0.5e0 + {a[1]} * {a[2]})", lambda x: x[0] * 0.5 + x[1] * x[2])
    o["op_scorer_pandas_udf"] = o["op_scorer_arrow_udf"] = wl.topk_sql(w2, scorer=mixed)
    for k in ("csv", "json", "orc", "parquet"):
        o[f"op_sink_{k}"] = "SELECT s_suppkey, s_nationkey, s_acctbal FROM supplier"
    return o
