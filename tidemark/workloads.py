"""The experiment workloads: fixed small instances, and stand-ins on the given tables.

A workload is written once, as SQL text for each input, and read twice: as DataFrames and as the oracle's
SQL.  ``duck`` replaces an input's source text where the dialects differ."""

from __future__ import annotations

import itertools
from dataclasses import dataclass

from pyspark.sql import SparkSession

from .functions import scorer as S
from .operators.spec import RankInput, RankJoinSpec
from .plans.trees import Tree, leaves
from .sources.tables import load, materialise, register


@dataclass(frozen=True)
class Source:
    name: str
    tables: tuple[str, ...]
    sql: str  # a FROM source: a table, or a subquery in brackets
    ids: tuple[str, ...]
    keys: tuple[tuple[str, str], ...]
    scores: tuple[str, ...]
    duck: str = ""
    freeze: bool = False  # scores are costly: computed once and stored


@dataclass(frozen=True)
class Workload:
    name: str
    sources: tuple[Source, ...]
    on: tuple[tuple[tuple[str, str], tuple[str, str]], ...]
    scorer: S.Scorer
    k: int = 10
    theta: tuple[str, ...] = ()


def dbl(text: str) -> str:
    return f"CAST({text} AS DOUBLE)"


def one(*names: str):
    """Consecutive pairs of (input, key) given as 'input.key'."""
    return tuple((tuple(a.split(".")), tuple(b.split("."))) for a, b in zip(names[::2], names[1::2]))


LINE_IDS = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax")
ACCT = "(c_acctbal + 1000) / 11000"
PRICE, EXT, DISC = "o_totalprice / 500000", "l_extendedprice / 105000", f"l_discount / {dbl('0.1')}"
PRIO = "(5 - CAST(substr(o_orderpriority, 1, 1) AS INT)) / 4"
CHEAP, SIZE, QTY = "(1000 - p_retailprice) / 100", "p_size / 50", "l_quantity / 50"
LENGTH = "least(n_chars / 20000, 1)"


def customer(scores, name="customer", keys=(("ck", "c_custkey"), ("nk", "c_nationkey"))):
    return Source(name, ("customer",), "customer", ("c_custkey",), keys, scores)


def orders(scores=(PRICE,), sql="orders", name="orders"):
    return Source(name, ("orders",), sql, ("o_orderkey",), (("ok", "o_orderkey"), ("ck", "o_custkey"), ("od", "CAST(o_orderdate AS DATE)")), scores)


def lineitem(scores=(EXT, DISC), sql="lineitem", keys=(("ok", "l_orderkey"), ("pk", "l_partkey"), ("sd", "CAST(l_shipdate AS DATE)"))):
    return Source("lineitem", ("lineitem",), sql, LINE_IDS, keys, scores)


def part(scores, name="part"):
    return Source(name, ("part",), "part", ("p_partkey",), (("pk", "p_partkey"),), scores)


def supplier(scores):
    return Source("supplier", ("supplier",), "supplier", ("s_suppkey",), (("nk", "s_nationkey"),), scores)


def clicks(kind, name):
    return Source(name, ("events",), f"(SELECT * FROM events WHERE event_type = '{kind}')", ("event_id",), (("u", "user_id"),), ("least(value / 500, 1)",))


def probe(vec: int, name: str) -> Source:
    target = f"(SELECT embedding FROM embeddings WHERE vec_id = {vec})"
    spark = f"(SELECT vec_id, label, aggregate(zip_with(embedding, target, (x, y) -> CAST(x AS DOUBLE) * CAST(y AS DOUBLE)), CAST(0 AS DOUBLE), (a, x) -> a + x) AS cosine FROM (SELECT *, {target} AS target FROM embeddings))"
    duck = f"(SELECT vec_id, label, list_reduce(list_prepend(CAST(0 AS DOUBLE), list_transform(list_zip(embedding, {target}), lambda t: CAST(t[1] AS DOUBLE) * CAST(t[2] AS DOUBLE))), lambda a, x: a + x) AS cosine FROM embeddings)"
    return Source(name, ("embeddings",), spark, ("vec_id",), (("g", "label"),), ("least(greatest((1 + cosine) / 2, 0), 1)",), duck, True)


SEGMENT = "CASE WHEN c_mktsegment = 'BUILDING' THEN 1 ELSE 0 END"
WEIGHTS = S.weighted_sum([0.4, 0.4, 0.2])


def all_workloads() -> dict[str, Workload]:
    s = S.plain_sum
    ws = [
        Workload("W1", (supplier(("1 - (s_acctbal + 1000) / 11000",)), customer((ACCT, SEGMENT))), one("supplier.nk", "customer.nk"), WEIGHTS),
        Workload("W1b", (supplier((f"{dbl('1')} / (1 + (s_acctbal + 1000))",)), customer((ACCT, SEGMENT))), one("supplier.nk", "customer.nk"), WEIGHTS),
        Workload("W2", (orders(), lineitem()), one("orders.ok", "lineitem.ok"), s()),
        Workload("W3", (customer((ACCT,)), orders(), lineitem()), one("customer.ck", "orders.ck", "orders.ok", "lineitem.ok"), s()),
        Workload("W4", (part((CHEAP, SIZE)), lineitem((DISC, QTY))), one("part.pk", "lineitem.pk"), s()),
        Workload("W5", (Source("documents", ("documents",), "documents", ("doc_id",), (("d", "doc_id"),), (LENGTH,)), Source("labels", ("labels",), "labels", ("doc_id",), (("d", "doc_id"),), ("quality", "1 - toxic"))), one("documents.d", "labels.d"), s()),
        Workload("W6", (probe(0, "near0"), probe(1, "near1")), one("near0.g", "near1.g"), s()),
        Workload("W7", (clicks("click", "clicked"), clicks("view", "viewed")), one("clicked.u", "viewed.u"), s()),
        Workload("W8", (customer((ACCT,)), orders((PRICE, PRIO))), one("customer.ck", "orders.ck"), s()),
        Workload("W9", tuple(Source(n, ("conversations",), f"(SELECT * FROM conversations WHERE role = '{r}')", ("conv_id", "turn"), (("c", "conv_id"), ("t", "turn")), ("least(length(text) / 5000, 1)",)) for n, r in (("asked", "user"), ("answered", "assistant"))), one("asked.c", "answered.c"), s(), theta=("answered__t = asked__t + 1",)),
        Workload("W10", (Source("pages", ("pages",), "pages", ("page_id",), (("g", "regexp_extract(html, 'lang=\"([a-z]+)\"', 1)"),), ("least(length(html) / 100000, 1)",)), Source("documents", ("documents",), "documents", ("doc_id",), (("g", "lang"),), (LENGTH,))), one("pages.g", "documents.g"), s()),
        Workload("W11", (Source("documents", ("documents",), "documents", ("doc_id",), (("x", "text"),), (LENGTH,)), Source("benchmark", ("benchmark",), "benchmark", ("item_id",), (("q", "text"),), ("least(length(text) / 2000, 1)",))), (), s(), theta=("contains(documents__x, benchmark__q)",)),
        Workload("W12", (supplier(("1 - (s_acctbal + 1000) / 11000",)), Source("nation", ("nation",), "nation", ("n_nationkey",), (("nk", "n_nationkey"),), ()), customer((ACCT,))), one("supplier.nk", "nation.nk", "nation.nk", "customer.nk"), s()),
        Workload("W13", (orders(), lineitem()), one("orders.ok", "lineitem.ok"), s(), theta=("lineitem__sd >= orders__od", "lineitem__sd <= orders__od + INTERVAL 30 DAY")),
        Workload("W14", (part((CHEAP,), "cheap"), part((SIZE,), "sized"), Source("sold", ("lineitem",), "(SELECT l_partkey, max(l_discount) AS d FROM lineitem GROUP BY l_partkey)", ("l_partkey",), (("pk", "l_partkey"),), (f"d / {dbl('0.1')}",))), one("cheap.pk", "sized.pk", "sized.pk", "sold.pk"), s()),
        Workload("W18a", (orders(sql="(SELECT * FROM orders WHERE o_totalprice <= 200000)"), lineitem()), one("orders.ok", "lineitem.ok"), s()),
        Workload("W18b", (orders(sql="(SELECT * FROM orders WHERE o_totalprice <= 200000)"), lineitem(sql="(SELECT * FROM lineitem WHERE l_extendedprice <= 60000)")), one("orders.ok", "lineitem.ok"), s()),
        Workload("W19", (customer((ACCT,)), orders(), lineitem(), part((SIZE,))), one("customer.ck", "orders.ck", "orders.ok", "lineitem.ok", "lineitem.pk", "part.pk"), s()),
        Workload("W20", (orders(), lineitem((EXT,))), one("orders.ok", "lineitem.ok"), s()),
        Workload("W21", (orders(), lineitem((EXT, DISC, QTY))), one("orders.ok", "lineitem.ok"), s()),
    ]
    return {w.name: w for w in ws}


#: Two inputs of one score each, whose best result shows after few pulls.
TRACED = Workload("traced", (supplier(("1 - (s_acctbal + 1000) / 11000",)), customer((ACCT,))), one("supplier.nk", "customer.nk"), S.plain_sum(), 1)


def spec(spark: SparkSession, folder: str, w: Workload, k: int | None = None, scorer: S.Scorer | None = None) -> RankJoinSpec:
    inputs = []
    for src in w.sources:
        for t in src.tables:
            load(spark, folder, t).createOrReplaceTempView(t)
        df = spark.sql(f"SELECT * FROM {src.sql}")
        df = materialise(df, "ranked-input") if src.freeze else df
        inputs.append(RankInput(src.name, df, src.ids, src.scores, dict(src.keys)))
    return RankJoinSpec(tuple(inputs), scorer or w.scorer, k or w.k, w.on, w.theta)


# ---- the same as SQL text for the oracle ------------------------------------------------------


def input_sql(w: Workload, i: int, scorer: S.Scorer | None = None) -> str:
    """SELECT of input i: ids, keys, base scores, bound, under the names that the engine uses."""
    src, sc = w.sources[i], scorer or w.scorer
    cols = [f"{c} AS {src.name}__{c}" for c in src.ids]
    cols += [f"{e} AS {src.name}__{k}" for k, e in src.keys if k not in src.ids]
    cols += [f"{dbl(e)} AS {src.name}__b{m + 1}" for m, e in enumerate(src.scores)]
    args = []
    for j, x in enumerate(w.sources):
        args += [f"{x.name}__b{m + 1}" if i == j else S.ONE for m in range(len(x.scores))]
    return f"SELECT *, {sc.text(args)} AS {src.name}__bound FROM (SELECT {', '.join(cols)} FROM {src.duck or src.sql} _t) _u"


def score_sql(w: Workload, scorer: S.Scorer | None = None) -> str:
    return (scorer or w.scorer).text([f"{x.name}__b{m + 1}" for x in w.sources for m in range(len(x.scores))])


def id_columns(w: Workload) -> list[str]:
    return [f"{x.name}__{c}" for x in w.sources for c in x.ids]


def condition_sql(w: Workload) -> str:
    parts = [f"{a[0]}__{a[1]} = {b[0]}__{b[1]}" for a, b in w.on] + list(w.theta)
    return " AND ".join(parts) or "TRUE"


def joined_sql(w: Workload, sources: list[str] | None = None, scorer: S.Scorer | None = None) -> str:
    names = sources or [f"({input_sql(w, i, scorer)})" for i in range(len(w.sources))]
    return f"SELECT *, {score_sql(w, scorer)} AS score FROM {', '.join(f'{n} _i{i}' for i, n in enumerate(names))} WHERE {condition_sql(w)}"


def topk_sql(w: Workload, k: int | None = None, scorer: S.Scorer | None = None) -> str:
    ids = ", ".join(id_columns(w))
    return f"SELECT row_number() OVER (ORDER BY score DESC, {ids}) AS rank, {ids}, score FROM (SELECT * FROM ({joined_sql(w, scorer=scorer)}) _j ORDER BY score DESC, {ids} LIMIT {k or w.k}) _k"


def depths_sql(w: Workload, pull: str, k: int | None = None) -> str:
    """Depths of the corner-bound algorithms by window functions over whole inputs."""
    k, n = k or w.k, len(w.sources)
    ctes, names = [], [x.name for x in w.sources]
    top = w.scorer.value([1.0] * sum(len(x.scores) for x in w.sources))
    for i, x in enumerate(w.sources):
        order = ", ".join([f"{x.name}__bound DESC", *(f"{x.name}__{c}" for c in x.ids)])
        ctes.append(f"i{i} AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY {order}) AS pos{i} FROM ({input_sql(w, i)}) _s)")
    ctes.append("n AS (SELECT " + ", ".join(f"(SELECT count(*) FROM i{i}) AS n{i}" for i in range(n)) + ")")
    if pull == "round_robin":
        step = lambda i, p: " + ".join(f"least(n{j}, {p}{'' if j <= i else ' - 1'})" for j in range(n))
        ctes += [f"s{i} AS (SELECT pos{i} AS pos, {names[i]}__bound AS bound, {step(i, f'pos{i}')} AS step FROM i{i}, n)" for i in range(n)]
    else:
        union = " UNION ALL ".join(f"SELECT {i} AS input, pos{i} AS pos, {names[i]}__bound AS bound, coalesce(lag({names[i]}__bound) OVER (ORDER BY pos{i}), CAST({top} AS DOUBLE)) AS before FROM i{i}" for i in range(n))
        ctes.append(f"m AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY before DESC, pos, input) AS step FROM ({union}) _m)")
        ctes += [f"s{i} AS (SELECT pos, bound, step FROM m WHERE input = {i})" for i in range(n)]
    visible = ", ".join(f"s{i}.step" for i in range(n))
    on = " AND ".join(f"s{i}.pos = j.pos{i}" for i in range(n))
    ctes.append(f"j AS MATERIALIZED ({joined_sql(w, [f'i{i}' for i in range(n)])})")
    ctes.append(f"k AS (SELECT min(score) AS s FROM (SELECT score FROM j ORDER BY score DESC LIMIT {k}) _k)")
    ctes.append(f"r AS (SELECT max(v) AS r FROM (SELECT greatest({visible}) AS v FROM j, k, {', '.join(f's{i}' for i in range(n))} WHERE score >= k.s AND {on} ORDER BY v LIMIT {k}) _v)")
    ctes.append("q AS (SELECT max(q) AS q FROM (" + " UNION ALL ".join(f"SELECT coalesce((SELECT min(step) FROM s{i}, k WHERE bound <= k.s), (SELECT max(step) FROM s{i})) AS q" for i in range(n)) + ") _q)")
    ctes.append("h AS (SELECT greatest(r, q) AS h FROM r, q)")
    out = " UNION ALL ".join(f"SELECT {i} AS input, '{names[i]}' AS name, (SELECT count(*) FROM s{i}, h WHERE step <= h.h) AS depth, (SELECT count(*) FROM s{i}) AS size" for i in range(n))
    return f"WITH {', '.join(ctes)} {out}"


def feasible_depths_sql(w: Workload, limit: int = 2500) -> str:
    """Depths of round-robin pulling with the feasible-region bound, for two inputs of one or two scores under
    a plain sum: the least step, among the first ``limit`` rows of each input, at which K results with the
    K-th score are visible and every subset's bound has come down to it.  A subset's cover value is the best
    corner of the staircase under its complete tie groups."""
    k, names = w.k, [x.name for x in w.sources]
    dims = [len(x.scores) for x in w.sources]
    ctes = []
    for i, x in enumerate(w.sources):
        order = ", ".join([f"{x.name}__bound DESC", *(f"{x.name}__{c}" for c in x.ids)])
        ctes.append(f"i{i} AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY {order}) AS pos{i} FROM ({input_sql(w, i)}) _s)")
    ctes.append("n AS MATERIALIZED (SELECT (SELECT count(*) FROM i0) AS n0, (SELECT count(*) FROM i1) AS n1)")
    ctes.append(f"j AS MATERIALIZED ({joined_sql(w, ['i0', 'i1'])})")
    ctes.append(f"k AS MATERIALIZED (SELECT min(score) AS s FROM (SELECT score FROM j ORDER BY score DESC LIMIT {k}) _k)")
    ctes.append(f"r AS MATERIALIZED (SELECT max(v) AS r FROM (SELECT greatest(least(n0, pos0) + least(n1, pos0 - 1), least(n0, pos1) + least(n1, pos1)) AS v FROM j, k, n WHERE score >= k.s ORDER BY v LIMIT {k}) _v)")
    for i in (0, 1):
        x, e = names[i], dims[i]
        first, second = f"{x}__b1", f"{x}__b2"
        ctes.append(f"p{i} AS MATERIALIZED (SELECT pos{i} AS d, {x}__bound AS g FROM i{i} WHERE pos{i} <= {limit})")
        closed = f"SELECT d, {first} AS x{f', {second} AS y' if e == 2 else ''} FROM p{i} JOIN i{i} ON pos{i} < d AND {x}__bound > g"
        if e == 1:
            ctes.append(f"c{i} AS MATERIALIZED (SELECT d, g, coalesce(m, 1e0) AS c FROM p{i} LEFT JOIN (SELECT d, min(x) AS m FROM ({closed}) _c GROUP BY d) _m USING (d))")
        else:
            ctes.append(f"f{i} AS MATERIALIZED (SELECT d, x, min(y) AS y FROM ({closed}) _c GROUP BY d, x)")
            ctes.append(f"t{i} AS MATERIALIZED (SELECT * FROM (SELECT *, min(y) OVER (PARTITION BY d ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS low FROM f{i}) _t WHERE low IS NULL OR y < low)")
            corners = f"SELECT d, x, coalesce(lag(y) OVER (PARTITION BY d ORDER BY x), 1e0) AS y FROM t{i} UNION ALL SELECT d, 1e0, min(y) FROM t{i} GROUP BY d"
            ctes.append(f"c{i} AS MATERIALIZED (SELECT d, g, CASE WHEN a IS NULL THEN 2e0 ELSE coalesce(m, CAST('-inf' AS DOUBLE)) END AS c FROM p{i} LEFT JOIN (SELECT d, count(*) AS a, max(x + y) FILTER (WHERE x > 0 AND y > 0) AS m FROM ({corners}) _c GROUP BY d) _m USING (d))")
    part = [" + ".join(f"{names[i]}__b{m + 1}" for m in range(dims[i])) for i in (0, 1)]
    ctes.append("b AS MATERIALIZED (SELECT " + ", ".join(f"(SELECT max({part[i]}) FROM i{i} WHERE pos{i} = 1) AS v{i}" for i in (0, 1)) + ")")
    states = " UNION ALL ".join(f"SELECT d AS step_row, least(n0, d) AS d0, least(n1, {q}) AS d1 FROM p0, n WHERE d <= n0 AND {q} >= 1" for q in ("d", "d - 1"))
    states += f" UNION ALL SELECT d, least(n0, d), least(n1, d) FROM p1, n WHERE d <= n1"
    never = "CAST('-inf' AS DOUBLE)"
    top = float(sum(dims))
    each = [f"CASE WHEN d0 >= n0 THEN {never} ELSE least(c0.g, c0.c + v1) END", f"CASE WHEN d1 >= n1 THEN {never} ELSE least(c1.g, v0 + c1.c) END", f"CASE WHEN d0 >= n0 OR d1 >= n1 THEN {never} ELSE least(c0.g, c1.g, c0.c + c1.c) END"]
    ctes.append(f"h AS (SELECT min(d0 + d1) AS h FROM (SELECT DISTINCT d0, d1 FROM ({states}) _u) _s JOIN c0 ON c0.d = d0 JOIN c1 ON c1.d = d1, n, b, k, r WHERE d0 + d1 >= r AND greatest({', '.join(each)}) <= s AND {top} >= s)")
    # round-robin: h pulls are split evenly, the first input first, until one has no more rows
    depth0 = "CASE WHEN (h + 1) // 2 > n0 THEN n0 WHEN h // 2 > n1 THEN h - n1 ELSE (h + 1) // 2 END"
    depth1 = "CASE WHEN h // 2 > n1 THEN n1 WHEN (h + 1) // 2 > n0 THEN h - n0 ELSE h // 2 END"
    return f"WITH {', '.join(ctes)} SELECT 0 AS input, '{names[0]}' AS name, CAST({depth0} AS BIGINT) AS depth, n0 AS size FROM h, n UNION ALL SELECT 1, '{names[1]}', CAST({depth1} AS BIGINT), n1 FROM h, n"


def tree_depths_sql(w: Workload, tree: Tree, pull: str, k: int | None = None) -> str:
    """Depths of the leaves of a tree of corner-bound operators, from the root down, over whole inputs.  A
    subtree's output ends in a sentinel row; a K beyond its rows means that the subtree has read all."""
    names = [x.name for x in w.sources]
    top = w.scorer.value([1.0] * sum(len(x.scores) for x in w.sources))
    ctes: list[str] = []
    out: list[str] = []
    tag = lambda t: "_".join(map(str, leaves(t)))

    def stream(t: Tree) -> None:
        x, own = tag(t), leaves(t)
        if isinstance(t, int):
            rows = f"SELECT *, {names[t]}__bound AS bound_{x} FROM ({input_sql(w, t)}) _s"
        else:
            for c in t:
                stream(c)
            left, right = ({names[i] for i in leaves(c)} for c in t)
            conds = [f"{a[0]}__{a[1]} = {b[0]}__{b[1]}" for a, b in w.on if (a[0] in left and b[0] in right) or (a[0] in right and b[0] in left)]
            for cond in w.theta:
                used = {n for n in names if f"{n}__" in cond}
                if used & left and used & right and used <= left | right:
                    conds.append(cond)
            score = w.scorer.text([f"{s.name}__b{m + 1}" if i in own else S.ONE for i, s in enumerate(w.sources) for m in range(len(s.scores))])
            rows = f"SELECT *, {score} AS bound_{x} FROM v{tag(t[0])}, v{tag(t[1])} WHERE {' AND '.join(conds) or 'TRUE'}"
        ids = ", ".join(f"{names[i]}__{c}" for i in own for c in w.sources[i].ids)
        ctes.append(f"v{x} AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY bound_{x} DESC, {ids}) AS pos_{x} FROM ({rows}) _v)")

    def node(t: tuple, kth: str) -> None:
        x, (a, b) = tag(t), (tag(c) for c in t)
        ends = [f" UNION ALL SELECT count(*) + 1, CAST('-inf' AS DOUBLE) FROM v{tag(c)}" if isinstance(c, tuple) else "" for c in t]
        union = " UNION ALL ".join(f"SELECT {i} AS side, pos, bound, coalesce(lag(bound) OVER (ORDER BY pos), CAST({top} AS DOUBLE)) AS before FROM (SELECT pos_{c} AS pos, bound_{c} AS bound FROM v{c}{end}) _e" for i, (c, end) in enumerate(zip((a, b), ends)))
        # taking turns: rows of both sides by position, then side
        order = "pos, side" if pull == "round_robin" else "before DESC, pos, side"
        ctes.append(f"m{x} AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY {order}) AS step FROM ({union}) _m)")
        ctes.append(f"k{x} AS MATERIALIZED (SELECT {kth} AS k, (SELECT max(bound_{x}) FROM v{x} WHERE pos_{x} = {kth}) AS s)")
        ctes.append(f"r{x} AS (SELECT max(v) AS r FROM (SELECT v, row_number() OVER (ORDER BY v) AS nth FROM (SELECT greatest(p.step, q.step) AS v FROM v{x}, k{x}, m{x} p, m{x} q WHERE bound_{x} >= s AND p.side = 0 AND p.pos = pos_{a} AND q.side = 1 AND q.pos = pos_{b}) _g) _n, k{x} WHERE nth <= k)")
        low = ", ".join(f"coalesce((SELECT min(step) FROM m{x}, k{x} WHERE side = {i} AND bound <= s), (SELECT max(step) FROM m{x} WHERE side = {i}))" for i in (0, 1))
        ctes.append(f"h{x} AS MATERIALIZED (SELECT CASE WHEN s IS NULL THEN (SELECT count(*) FROM m{x}) ELSE greatest(r, {low}) END AS h FROM k{x}, r{x})")
        for i, c in enumerate(t):
            depth = f"(SELECT count(*) FROM m{x}, h{x} WHERE side = {i} AND step <= h)"
            if isinstance(c, int):
                out.append(f"SELECT {c} AS input, {depth} AS depth")
            else:
                ctes.append(f"d{tag(c)} AS MATERIALIZED (SELECT {depth} AS depth)")
                node(c, f"(SELECT depth FROM d{tag(c)})")

    stream(tree)
    node(tree, str(k or w.k))
    return f"WITH {', '.join(ctes)} {' UNION ALL '.join(out)}"


# ---- small instances of whole tables -----------------------------------------------------------


def daily(table: str, ts: str, *conditions: str, by: str = "") -> str:
    """One row for each day of the month (and value of ``by``): how many rows of the table meet a condition
    (after a minus: how few), scaled to [0, 1] in steps of 2**-20, with which sums of a few scores are exact."""
    name = f"{by} AS instance, " if by else ""
    counts = ", ".join(f"{'-' * c.startswith('-')}count(CASE WHEN {c.removeprefix('-')} THEN 1 END) AS c{m + 1}" for m, c in enumerate(conditions))
    rows = f"SELECT {name}day({ts}) AS k, {counts} FROM {table} WHERE {ts} IS NOT NULL{f' AND {by} IS NOT NULL' if by else ''} GROUP BY {f'{by}, ' if by else ''}day({ts})"
    low, high = "min(c{0}) OVER ()", "max(c{0}) OVER ()"
    scores = ", ".join(f"floor({dbl('1048576')} * (c{m} - {low.format(m)}) / greatest({high.format(m)} - {low.format(m)}, 1)) / {dbl('1048576')} AS x{m}" for m in range(1, len(conditions) + 1))
    return f"SELECT {'instance, ' if by else ''}k, {scores} FROM ({rows}) _c"


_SHIPPED = daily("lineitem", "l_shipdate", "l_returnflag = 'R'", "l_linestatus = 'F'")
_REGION = daily("orders", "o_orderdate", "o_orderpriority = '1-URGENT'", "-o_totalprice >= 250000"), 2
#: (query, scores of a row) of each input; region_b has the days that region_a leaves out
DAILY = {
    "three_way": ((daily("orders", "o_orderdate", "o_orderpriority = '1-URGENT'"), 1), (daily("lineitem", "l_shipdate", "l_returnflag = 'R'"), 1), (daily("events", "ts", "event_type = 'click'"), 1)),
    "region_a": (_REGION, (f"SELECT * FROM ({_SHIPPED}) _s WHERE x2 < 1", 2)),
    "region_b": (_REGION, (_SHIPPED, 2)),
}

#: vectors of the days for each order priority: many dear orders, few that are done
CUTS = daily("orders", "o_orderdate", "o_totalprice >= 250000", "-o_orderstatus = 'F'", by="o_orderpriority")

#: a formula for each band of prices; a clause for each combination of properties that its orders have
FORMULA = "CAST(CAST(floor(o_totalprice / 200000) AS INT) AS STRING)"
PROPERTIES = ("o_totalprice >= 250000", "o_orderpriority = '1-URGENT'", "o_orderstatus = 'F'")


def formulas(spark: SparkSession, folder: str) -> dict[str, list[tuple[int, ...]]]:
    """Clauses of each formula: literal i where property i holds, else -i."""
    literals = [f"CASE WHEN {p} THEN {i} ELSE -{i} END AS l{i}" for i, p in enumerate(PROPERTIES, 1)]
    found: dict[str, list[tuple[int, ...]]] = {}
    for r in sorted(load(spark, folder, "orders").where("o_totalprice IS NOT NULL").selectExpr(f"{FORMULA} AS formula", *literals).distinct().collect()):
        found.setdefault(r["formula"], []).append(tuple(r[1:]))
    return found


def formulas_sql() -> str:
    """(formula, n): the number of its clauses; all eight together cannot be satisfied, fewer can."""
    clause = " + ".join(f"CASE WHEN {p} THEN {2**i} ELSE 0 END" for i, p in enumerate(PROPERTIES))
    return f"SELECT {FORMULA} AS formula, count(DISTINCT {clause}) AS n FROM orders WHERE o_totalprice IS NOT NULL GROUP BY 1"


def daily_rows(spark: SparkSession, folder: str, name: str) -> list[list[tuple]]:
    """The inputs of an instance as (key, scores) rows."""
    register(spark, folder, ("orders", "lineitem", "events"))
    return [[(r["k"], tuple(r[f"x{m + 1}"] for m in range(e))) for r in spark.sql(text).collect()] for text, e in DAILY[name]]


def replay_sql(name: str, algos: dict[str, tuple[str, str]]) -> str:
    """The literal loop for one result under a plain sum: bounds of all states (rows read of each input), and the
    walk of each algorithm from the empty state to its halt, as (algo, d0, d1, ..., kth)."""
    inputs = DAILY[name]
    n, top, never, ctes = len(inputs), float(sum(e for _, e in inputs)), "CAST('-inf' AS DOUBLE)", []
    every, cte = range(n), lambda title, text: ctes.append(f"{title} AS MATERIALIZED ({text})")
    for i, (text, e) in enumerate(inputs):
        cte(f"i{i}", f"SELECT *, row_number() OVER (ORDER BY own DESC, k) AS pos FROM (SELECT *, {' + '.join(f'x{m + 1}' for m in range(e))} AS own FROM ({text}) _i) _o")
        cte(f"e{i}", f"SELECT 0 AS d, CAST(NULL AS DOUBLE) AS own UNION ALL SELECT pos, own FROM i{i}")
        closed = f"SELECT e.d, r.* FROM e{i} e JOIN i{i} r ON r.pos < e.d AND r.own > e.own"
        if e == 1:
            cte(f"v{i}", f"SELECT e.d, coalesce(min(c.x1), 1e0) AS f, coalesce(min(c.x1), 1e0) AS a FROM e{i} e LEFT JOIN ({closed}) c ON c.d = e.d GROUP BY e.d")
        else:
            cte(f"t{i}", f"SELECT * FROM (SELECT *, min(y) OVER (PARTITION BY d ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS low FROM (SELECT d, x1 AS x, min(x2) AS y FROM ({closed}) _c GROUP BY d, x1) _m) _t WHERE low IS NULL OR y < low")
            corners = f"SELECT d, x, coalesce(lag(y) OVER (PARTITION BY d ORDER BY x), 1e0) AS y FROM t{i} UNION ALL SELECT d, 1e0, min(y) FROM t{i} GROUP BY d UNION ALL SELECT d, 1e0, 1e0 FROM e{i} WHERE d NOT IN (SELECT d FROM t{i})"
            # the admissible value of a corner: the least visible row, or all ones, that dominates it
            cte(f"o{i}", f"SELECT c.d, c.x + c.y AS f, coalesce(min(r.own), 2e0) AS a FROM ({corners}) c LEFT JOIN i{i} r ON r.pos <= c.d AND r.x1 >= c.x AND r.x2 >= c.y WHERE c.x > 0 AND c.y > 0 GROUP BY c.d, c.x, c.y")
            cte(f"v{i}", f"SELECT e.d, coalesce(max(f), {never}) AS f, coalesce(max(a), {never}) AS a FROM e{i} e LEFT JOIN o{i} o ON o.d = e.d GROUP BY e.d")
        last = f"coalesce(own + {top - e}, {top})"
        cte(f"q{i}", f"SELECT d AS d{i}, {last} AS g{i}, f AS f{i}, a AS a{i}, d = n AS done{i}, CASE WHEN d = n THEN {never} ELSE {last} END AS last{i}, CASE WHEN d > 0 THEN m END AS best{i} FROM e{i} JOIN v{i} USING (d), (SELECT count(*) AS n, max(own) AS m FROM i{i}) _n")
    groups = [w for size in range(2, n + 1) for w in itertools.combinations(every, size)]
    tag = lambda w: "".join(map(str, w))
    for w in groups:
        joined = f"SELECT {', '.join(f'i{i}.pos AS p{i}' for i in w)}, {' + '.join(f'i{i}.own' for i in w)} AS s FROM i{w[0]} {' '.join(f'JOIN i{i} ON i{i}.k = i{w[0]}.k' for i in w[1:])}"
        depths = ", ".join(f"d{i}" for i in w)
        cte(f"b{tag(w)}", f"SELECT {depths}, max(s) AS s{tag(w)} FROM {', '.join(f'q{i}' for i in w)}, ({joined}) _j WHERE {' AND '.join(f'p{i} <= d{i}' for i in w)} GROUP BY {depths}")

    def bound(c):
        parts = []
        for w in (w for size in range(1, n + 1) for w in itertools.combinations(every, size)):
            rest = tuple(i for i in every if i not in w)
            partial = "0e0" if not rest else f"best{rest[0]}" if len(rest) == 1 else f"s{tag(rest)}"
            parts.append(f"CASE WHEN {' OR '.join(f'done{i}' for i in w)} OR {partial} IS NULL THEN {never} ELSE least({', '.join(f'g{i}' for i in w)}, {partial} + {' + '.join(f'{c}{i}' for i in w)}) END")
        return f"greatest({', '.join(parts)})"

    bounds = {"corner": f"greatest({', '.join(f'last{i}' for i in every)})", "feasible": bound("f"), "admissible": bound("a")}
    first = lambda key: "list_sort([" + ", ".join(f"{{'a': {key(i)}, 'b': d{i}, 'c': {i}}}" for i in every) + "])[1].c"
    pulls = {"round_robin": first(lambda i: f"CASE WHEN done{i} THEN 1 ELSE 0 END"), "adaptive": first(lambda i: f"-last{i}")}
    at, kth = ", ".join(f"d{i}" for i in every), f"s{tag(every)}"
    cte("st", f"SELECT * FROM {' CROSS JOIN '.join(f'q{i}' for i in every)} {' '.join(f'LEFT JOIN b{tag(w)} USING ({", ".join(f"d{i}" for i in w)})' for w in groups)}")
    halts = lambda b: f"({' AND '.join(f'done{i}' for i in every)}) OR coalesce({kth} >= {bounds[b]}, false)"
    cte("steps", " UNION ALL ".join(f"SELECT '{algo}' AS algo, {at}, {kth} AS kth, {halts(b)} AS halt, {pulls[p]} AS turn FROM st" for algo, (p, b) in algos.items()))
    moved = ", ".join(f"d{i} + CASE WHEN turn = {i} THEN 1 ELSE 0 END" for i in every)
    ctes.append(f"walk AS (SELECT algo, {', '.join(f'CAST(0 AS BIGINT) AS d{i}' for i in every)} FROM (SELECT unnest([{', '.join(repr(a) for a in algos)}]) AS algo) _a UNION ALL SELECT algo, {moved} FROM walk JOIN steps USING (algo, {at}) WHERE NOT halt)")
    return f"WITH RECURSIVE {', '.join(ctes)} SELECT algo, {', '.join(f'CAST(d{i} AS INT) AS d{i + 1}' for i in every)}, kth FROM walk JOIN steps USING (algo, {at}) WHERE halt"


# ---- fixed instances --------------------------------------------------------------------------

#: fixed values: rows of the worked examples, (key, scores)
THREE_WAY = (
    [("a", (1.0,)), ("x", (0.9,)), ("x", (0.8,)), ("x", (0.7,)), ("x", (0.6,)), ("x", (0.4,))],
    [("y", (1.0,)), ("a", (0.7,)), ("y", (0.4,)), ("y", (0.3,)), ("y", (0.2,)), ("y", (0.1,))],
    [("z", (1.0,)), ("a", (0.8,)), ("z", (0.4,)), ("z", (0.3,)), ("z", (0.2,)), ("z", (0.1,))],
)
TWO_WAY = (THREE_WAY[0], [("a", (0.7, 0.8)), ("q", (0.3, 0.3))])
REGION_LEFT = [("j", (0.7, 0.6)), ("k", (0.4, 0.4)), ("k", (0.3, 0.3)), ("k", (0.1, 0.1))]
REGION_A = [("j", (1.0, 0.6)), ("m", (0.6, 0.6)), ("m", (0.5, 0.5)), ("m", (0.5, 0.45)), ("m", (0.4, 0.4)), ("m", (0.3, 0.3))]
REGION_B = [REGION_A[0], ("m", (0.6, 1.0)), *REGION_A[1:]]


def growth_family(m: int, inputs: int, scores: list[float] | None = None) -> tuple[list, ...]:
    """The counter-example with m filler rows in the first input, whose scores (0.6 to 0.9) may be given."""
    filler = [("x", (s,)) for s in scores or (0.9 - 0.3 * i / max(1, m - 1) for i in range(m))]
    first = [("a", (1.0,)), *filler, ("x", (0.4,)), ("x", (0.3,))][: m + 2]
    if inputs == 2:
        return first, list(TWO_WAY[1])
    tail = lambda k, s: [(k, (1.0,)), ("a", (s,)), *[(k, (0.4 * (1 - i / (m + 6)),)) for i in range(m + 5)]]
    return first, tail("y", 0.7), tail("z", 0.8)


def inline_spec(spark: SparkSession, inputs, scorer: S.Scorer, k: int) -> RankJoinSpec:
    """An instance of (key, scores) rows as DataFrames joined on the key."""
    out = []
    for i, rows in enumerate(inputs):
        e = len(rows[0][1])
        data = [(j, key, *map(float, v)) for j, (key, v) in enumerate(rows)]
        df = spark.createDataFrame(data, "rid long, jk string, " + ", ".join(f"x{m} double" for m in range(e)))
        out.append(RankInput(f"r{i}", df, ("rid",), tuple(f"x{m}" for m in range(e)), {"jk": "jk"}))
    on = tuple(((f"r{i}", "jk"), (f"r{i + 1}", "jk")) for i in range(len(inputs) - 1))
    return RankJoinSpec(tuple(out), scorer, k, on)
