"""Quality rules with risk-controlled thresholds.

Text measures are computed over whole texts.  Labelled documents (quality 1 or 0) then set the cutoffs of
each stratum.  Those labelled bad alone decide in which order cutoffs are tried: a path on which one rule
after the other gets stricter, as long as it catches bad documents that the rules before it miss.  Those
labelled good alone test the path in that order: it is left at the first cutoff at which the exact
(Clopper-Pearson) upper bound of the share of good documents that all cutoffs so far reject together
exceeds ``alpha``.  A fixed order needs no correction along the path, and the path is fixed before any good
document is looked at; across strata the error ``delta`` is divided (Bonferroni).  So with probability
1 - delta, in every stratum the rules together reject at most ``alpha`` of the good documents that pass the
base rule, if labelled documents are independent draws (copies among them weaken that).  A stratum without
enough labels (about 150 good ones, for one stratum) keeps everything that passes the base rule.

Cases: a null or blank text has zero words and fails the base rule; a null stratum is a stratum of its
own; labels without a document are ignored, repeated labels count once each; an empty label table
certifies no cutoff; an empty document table gives an empty result; other columns are carried through.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean, materialise, scratch, texts

#: fixed values: the symbols that count
SYMBOLS = b"#*$%&|<>"
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def measure_text(data: bytes) -> tuple[int, int, int, int, int]:
    """The five measures of one text in UTF-8; ``bytes.split`` splits on exactly the six blanks."""
    words = data.split()
    n = len(words)
    joined = b"".join(words)
    # code points: bytes that do not continue a character
    chars = len(joined) if joined.isascii() else len(joined) - len(joined.translate(None, _LEADS))
    symbols = len(data) - len(data.translate(None, SYMBOLS))
    dups = 0
    if b"\n" in data:
        lines = [x for x in data.split(b"\n") if x.strip()]
        dups = len(lines) - len(set(lines))
    repeated = 0
    if n > 2:
        names: dict[bytes, int] = {}
        ids = np.fromiter((names.setdefault(w, len(names)) for w in words), dtype=np.int64, count=n)
        m = len(names)
        if m ** 3 < 1 << 62:
            key = (ids[:-2] * m + ids[1:-1]) * m + ids[2:]
        else:
            pairs = np.unique(ids[:-1] * m + ids[1:], return_inverse=True)[1].astype(np.int64)
            key = pairs[:-1] * m + ids[2:]
        order = np.argsort(key, kind="stable")
        same = np.diff(key[order]) == 0
        if same.any():
            twice = np.zeros(len(key) + 1, dtype=bool)
            twice[1:-1] |= same
            twice[:-2] |= same
            at = order[twice[:-1]]
            covered = np.zeros(n, dtype=bool)
            covered[at] = covered[at + 1] = covered[at + 2] = True
            repeated = int(covered.sum())
    return n, chars, symbols, dups, repeated


_LEADS = bytes(b for b in range(256) if b & 0xC0 != 0x80)


def _measure_batches(batches):
    for batch in batches:
        got = np.array([measure_text(t or b"") for t in texts(batch)], dtype=np.int64).reshape(batch.num_rows, 5)
        columns = [batch.column(i) for i, f in enumerate(batch.schema) if f.name != "text"] + [pa.array(got[:, i]) for i in range(5)]
        names = [f.name for f in batch.schema if f.name != "text"] + list(MEASURES)
        yield pa.RecordBatch.from_arrays(columns, names)


def text_measures(docs: DataFrame, keep: tuple[str, ...]) -> DataFrame:
    """``keep`` columns and the five measures (long) of column ``text``."""
    rows = docs.select(*keep, "text")
    kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema if f.name != "text")
    return rows.mapInArrow(lean(_measure_batches), f"{kept}, " + ", ".join(f"{m} long" for m in MEASURES))


def with_base(measures: DataFrame) -> DataFrame:
    return measures.withColumn("base_failed", (F.col("n_words") < 50) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 50))


@dataclass(frozen=True)
class Rule:
    """Rejects where ``score`` (SQL over the measures, larger is worse) is at least the cutoff."""

    name: str
    score: str
    grid: tuple[float, ...]  # from lenient to strict


RULES = (
    Rule("symbols", "n_symbols / greatest(n_words, 1)", tuple(2.0 * 0.9**i for i in range(40))),
    Rule("repeats", "n_repeat_words / greatest(n_words, 1)", tuple(0.5 - 0.0125 * i for i in range(39))),
    Rule("duplicate_lines", "50 * n_dup_lines / greatest(n_words, 1)", tuple(10.0 * 0.88**i for i in range(40))),
    Rule("long_words", "word_chars / greatest(n_words, 1)", tuple(40.0 * 0.95**i for i in range(40))),
    Rule("short_words", "-word_chars / greatest(n_words, 1)", tuple(-1.0 - 0.1 * i for i in range(35))),
)


def binomial_upper(k: int, n: int, delta: float) -> float:
    """Exact upper bound of a share after k of n: the p at which P(X <= k) = delta."""
    if k >= n:
        return 1.0
    logs = [math.lgamma(n + 1) - math.lgamma(i + 1) - math.lgamma(n - i + 1) for i in range(k + 1)]

    def at_most(p: float) -> float:
        a, b = math.log(p), math.log1p(-p)
        top = max(c + i * a + (n - i) * b for i, c in enumerate(logs))
        return math.exp(top) * sum(math.exp(c + i * a + (n - i) * b - top) for i, c in enumerate(logs))

    low, high = k / n, 1.0 - 1e-12
    low = max(low, 1e-15)
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (mid, high) if at_most(mid) > delta else (low, mid)
    return high


def plan_paths(bad: dict, rules: tuple[Rule, ...] = RULES, reach: float = 0.99) -> dict:
    """stratum -> [(rule index, step)], the order in which cutoffs are tried, from ``bad``: (stratum, rule
    index, step) -> documents labelled bad whose first rejecting cutoff that is.  The rule that rejects most
    comes first, each from lenient to strict, as far as it rejects ``reach`` of what its whole grid does."""
    paths: dict = {}
    for s in sorted({k[0] for k in bad}, key=str):
        power = {j: sum(bad.get((s, j, i), 0) for i in range(len(r.grid))) for j, r in enumerate(rules)}
        path = []
        for j in sorted((j for j in power if power[j]), key=lambda j: (-power[j], j)):
            got = 0
            for i in range(len(rules[j].grid)):
                if got >= reach * power[j]:
                    break
                got += bad.get((s, j, i), 0)
                path.append((j, i))
        paths[s] = path
    return paths


def prune_path(path: list, caught: dict[int, int], total: int, least: float = 0.01) -> list:
    """The path without rules that catch less than ``least`` of the bad documents that those before them let
    through; ``caught``: place on the path -> bad documents first rejected there."""
    out = []
    for j in dict.fromkeys(j for j, _ in path):
        places = [k for k, (r, _) in enumerate(path) if r == j]
        if sum(caught.get(k, 0) for k in places) >= least * total:
            out += [path[k] for k in places]
    return out


def certify(counts: dict, good: dict, paths: dict, alpha: float, delta: float, rules: tuple[Rule, ...] = RULES) -> dict:
    """counts: (stratum, place on its path) -> good documents first rejected there; good: stratum -> good
    documents.  Returns (stratum, rule) -> cutoff.

    A path is tested in its fixed order and left at the first cutoff whose bound on the share that all
    cutoffs so far reject together exceeds alpha; so one error level serves the whole path, and delta is
    divided by the number of strata only."""
    chosen = {}
    for stratum, n in good.items():
        rejected = 0
        for k, (j, i) in enumerate(paths.get(stratum, ())):
            rejected += counts.get((stratum, k), 0)
            if rejected > alpha * n or binomial_upper(rejected, n, delta / len(good)) > alpha:
                break
            chosen[stratum, rules[j].name] = rules[j].grid[i]
    return chosen


def _first_step(rule: Rule):
    """Index of the most lenient cutoff that rejects the row, or the grid's length."""
    grid = F.array(*[F.lit(float(c)) for c in rule.grid])
    return F.size(F.filter(grid, lambda c: F.expr(rule.score).cast("double") < c))


def _places(rows: DataFrame, paths: dict, rules: tuple[Rule, ...]) -> dict:
    """(stratum, place) -> rows of column ``s`` first rejected at that place of their stratum's path."""
    spark = rows.sparkSession
    table = []
    for s, path in paths.items():
        row: list = [s]
        for j in range(len(rules)):
            places = [k for k, (r, _) in enumerate(path) if r == j]
            row += [places[0] if places else None, [float(rules[j].grid[path[k][1]]) for k in places]]
        table.append(tuple(row))
    schema = "_s string, " + ", ".join(f"_o{j} int, _g{j} array<double>" for j in range(len(rules)))
    # one row for each stratum that has labels
    told = rows.join(F.broadcast(spark.createDataFrame(table, schema)), F.col("s").eqNullSafe(F.col("_s")))
    first = []
    for j, r in enumerate(rules):
        step = F.size(F.filter(f"_g{j}", lambda c: F.expr(r.score).cast("double") < c))  # noqa: B023
        first.append(F.when(step < F.size(f"_g{j}"), F.col(f"_o{j}") + step))
    got = told.select("s", F.least(*first).alias("k") if len(first) > 1 else first[0].alias("k")).where("k is not null").groupBy("s", "k").agg(F.count("*").alias("n"))
    return {(r["s"], r["k"]): r["n"] for r in got.collect()}


def thresholds(measures: DataFrame, labels: DataFrame, stratum: str = "lang", alpha: float = 0.02, delta: float = 0.05, rules: tuple[Rule, ...] = RULES) -> dict:
    """(stratum, rule) -> certified cutoff, over labelled documents that pass the base rule: the order of
    the cutoffs comes from those labelled bad alone, the test from those labelled good."""
    known = labels.where("doc_id is not null and quality in (0, 1)").select(F.col("doc_id").alias("_id"), F.col("quality").cast("int").alias("_q")).distinct()
    held = with_base(measures).where(~F.col("base_failed")).join(known, F.col("doc_id") == F.col("_id"))
    held = materialise(held.select(F.col(stratum).cast("string").alias("s"), F.col("_q").alias("quality"), *MEASURES), "quality-labelled")
    # A stratum below this many good labels cannot certify any cutoff, even with no rejection at all.
    least = int(math.log(1 / delta) / -math.log1p(-alpha))
    sizes = {(r["s"], r["quality"]): r["n"] for r in held.groupBy("s", "quality").agg(F.count("*").alias("n")).collect()}
    good = {s: n for (s, q), n in sizes.items() if q == 1 and n >= least}
    bad = held.where("quality = 0")
    steps = [F.struct(F.lit(j).alias("rule"), _first_step(r).alias("step")) for j, r in enumerate(rules)]
    flat = bad.select("s", F.explode(F.array(*steps)).alias("x")).groupBy("s", "x.rule", "x.step").agg(F.count("*").alias("n"))
    paths = {s: p for s, p in plan_paths({(r["s"], r["rule"], r["step"]): r["n"] for r in flat.collect()}, rules).items() if s in good}
    if not paths:
        return {}
    caught = _places(bad, paths, rules)
    paths = {s: prune_path(p, {k: n for (t, k), n in caught.items() if t == s}, sizes[s, 0]) for s, p in paths.items()}
    return certify(_places(held.where("quality = 1"), paths, rules), good, paths, alpha, delta, rules)


def judge(measures: DataFrame, cutoffs: dict, stratum: str = "lang", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Adds base_failed, reason (the first rule that rejects, else null) and kept."""
    spark = measures.sparkSession
    table: dict = {}
    for (s, name), c in cutoffs.items():
        table.setdefault(s, {})[name] = c
    rows = [(s, *(x.get(r.name) for r in rules)) for s, x in table.items()]
    limits = spark.createDataFrame(rows, "_s string, " + ", ".join(f"_{r.name} double" for r in rules))
    out = with_base(measures).join(limits, F.col(stratum).cast("string").eqNullSafe(F.col("_s")), "left")
    reason = F.when(F.col("base_failed"), "base")
    for r in rules:
        reason = reason.when(F.expr(r.score).cast("double") >= F.col(f"_{r.name}"), r.name)
    return out.withColumn("reason", reason).withColumn("kept", F.col("reason").isNull()).drop("_s", *(f"_{r.name}" for r in rules))


def quality_rules(docs: DataFrame, labels: DataFrame, stratum: str = "lang", alpha: float = 0.02, delta: float = 0.05) -> DataFrame:
    """doc_id, stratum, measures, base_failed, reason, kept for every document."""
    measures = materialise(text_measures(docs, ("doc_id", stratum)), "quality-measures")
    return judge(measures, thresholds(measures, labels, stratum, alpha, delta), stratum)


def filter_documents(docs: DataFrame, labels: DataFrame, stratum: str = "lang", alpha: float = 0.02, delta: float = 0.05) -> DataFrame:
    """The documents that pass, with all their columns.  The texts are scanned twice and never shuffled."""
    columns = docs.columns
    with scratch():
        narrow = materialise(text_measures(docs, ("doc_id", stratum)), "quality-measures")
        cutoffs = thresholds(narrow, labels, stratum, alpha, delta)
    schema = docs.schema

    def batches(it):
        for batch in it:
            got = np.array([measure_text(t or b"") for t in texts(batch)], dtype=np.int64).reshape(batch.num_rows, 5)
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(got[:, i]) for i in range(5))], [*batch.schema.names, *(f"_m_{m}" for m in MEASURES)])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema)
    wide = docs.mapInArrow(lean(batches), fields + ", " + ", ".join(f"_m_{m} long" for m in MEASURES))
    inner = [F.col(f"_m_{m}").alias(m) for m in MEASURES]
    judged = judge(wide.select(F.struct(*columns).alias("_row"), F.col(stratum).alias("_stratum"), *inner), cutoffs, "_stratum")
    return judged.where("kept").select("_row.*")
