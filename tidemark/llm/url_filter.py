"""URL filtering by Bloom filter cascades [native].

A cascade answers "is this key listed?" exactly for every key of a known universe.  Level 0 encodes
the listed keys; level 1 encodes the universe keys that level 0 wrongly accepts; level 2 the listed
keys that level 1 wrongly accepts; and so on until a level has no false positive left.  A probe walks
the levels until one rejects it; the parity of that level is the answer.  Filters are bit arrays held
in the plan as one array literal each, so probing is a projection: no join, no shuffle, no Python.

Cases: a null url, or one without ``://``, has empty host and path and fits no rule; empty tables give
empty results; repeated rows are judged alike; other columns of the input are ignored.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise

#: A level may hold so many bits in the plan; beyond it keys and universe are split by a key hash into
#: several cascades (``build_cascades``), each over its own part of the universe.
MAX_BITS = 1 << 23


@dataclass
class Level:
    bits: int
    words: list[int]
    keys: int


@dataclass
class Cascade:
    """Filters by level; ``hashes`` probes a level."""

    hashes: int
    levels: list[Level] = field(default_factory=list)

    def contains(self, key: Column) -> Column:
        """True where the key is listed, exactly for keys of the universe the cascade was built over."""
        answer = F.lit(len(self.levels) % 2 == 1)
        for depth in range(len(self.levels) - 1, -1, -1):
            answer = F.when(_accepts(self.levels[depth], depth, self.hashes, key), answer).otherwise(F.lit(depth % 2 == 1))
        return answer


@dataclass
class Cascades:
    """One cascade for each part of the keys; a probe walks the cascade of its key's part."""

    parts: list[Cascade]

    def contains(self, key: Column) -> Column:
        if len(self.parts) == 1:
            return self.parts[0].contains(key)
        at, answer = _part(key, len(self.parts)), F.lit(False)
        for i, c in enumerate(self.parts):
            answer = F.when(at == i, c.contains(key)).otherwise(answer)
        return answer


def _part(key: Column, parts: int) -> Column:
    # a hash of its own, so that a part's keys spread over all positions
    return F.pmod(F.xxhash64(F.lit("part"), key), F.lit(parts))


def _level_bits(n: int, other: int, bits_per_key: int, hashes: int) -> int:
    """Bits of a level of n keys; more for each key where the other side is far larger, so that the keys
    wrongly accepted are about as few as the level's own."""
    share = max(n, 1024) / max(other, 1)  # of the other side that may be accepted
    each = float(bits_per_key)
    if share < (1 - math.exp(-hashes / bits_per_key)) ** hashes:
        each = hashes / -math.log1p(-(share ** (1 / hashes)))
    return max(64, -(-math.ceil(n * each) // 64) * 64)


def _positions(key: Column, depth: int, bits: int, hashes: int) -> list[Column]:
    h = F.xxhash64(F.lit(depth), key)
    low, high = h.bitwiseAND(F.lit(0x7FFFFFFF)), F.shiftrightunsigned(h, 33)
    return [(low + high * F.lit(i)) % F.lit(bits) for i in range(hashes)]


def _accepts(level: Level, depth: int, hashes: int, key: Column) -> Column:
    array = F.from_json(F.lit(str(level.words)), "array<bigint>")
    tests = [F.getbit(F.get(array, F.shiftright(p, 6).cast("int")), p.bitwiseAND(F.lit(63)).cast("int")) == 1 for p in _positions(key, depth, level.bits, hashes)]
    every = tests[0]
    for t in tests[1:]:
        every = every & t
    return every


class TooLong(ValueError):
    """A level over MAX_BITS."""


def _encode(keys: DataFrame, depth: int, n: int, bits: int, hashes: int) -> Level:
    if bits > MAX_BITS:
        raise TooLong(f"{n} keys need {bits} bits, over {MAX_BITS}; build_cascades makes one cascade for each part of the keys")
    rows = (
        keys.select(F.explode(F.array(*_positions(F.col("key"), depth, bits, hashes))).alias("p"))
        .groupBy(F.shiftright("p", 6).alias("w"))
        .agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("p").bitwiseAND(F.lit(63)).cast("int"))).alias("v"))
        .collect()  # at most bits / 64 rows, bits checked above
    )
    words = [0] * (bits // 64)
    for r in rows:
        words[r["w"]] = r["v"]
    return Level(bits, words, n)


def build_cascade(universe: DataFrame, listed: DataFrame, bits_per_key: int = 8, hashes: int = 3, max_levels: int = 40) -> Cascade:
    """``universe`` and ``listed``: DataFrames with a string column ``key`` (repeats and nulls are
    ignored).  The one join is made here, while building; probing has none."""
    return _cascade(*_sides(universe, listed), bits_per_key, hashes, max_levels)


def build_cascades(universe: DataFrame, listed: DataFrame, bits_per_key: int = 8, hashes: int = 3, max_levels: int = 40) -> Cascades:
    """As ``build_cascade``, for lists of any length: while a level has over MAX_BITS, keys and universe are
    split by a hash of the key into twice as many parts, each with a cascade of its own."""
    listed, outside = _sides(universe, listed)
    parts = 1
    while True:
        try:
            return Cascades([_cascade(*(x if parts == 1 else x.where(_part(F.col("key"), parts) == i) for x in (listed, outside)), bits_per_key, hashes, max_levels) for i in range(parts)])
        except TooLong:
            if parts > 1 << 16:  # halves no longer get smaller
                raise
            listed, outside = (materialise(x, "url-keys") if parts == 1 else x for x in (listed, outside))
            parts *= 2


def _sides(universe: DataFrame, listed: DataFrame) -> tuple[DataFrame, DataFrame]:
    listed = listed.select("key").where("key is not null").distinct()
    return listed, universe.select("key").where("key is not null").distinct().join(listed, "key", "left_anti")


def _cascade(listed: DataFrame, outside: DataFrame, bits_per_key: int, hashes: int, max_levels: int) -> Cascade:
    cascade = Cascade(hashes)
    current, other = listed, outside
    for depth in range(max_levels):
        n = current.count()
        if not n:
            return cascade
        bits = _level_bits(n, 0 if depth else other.count(), bits_per_key, hashes)
        level = _encode(current, depth, n, bits, hashes)
        cascade.levels.append(level)
        current, other = other.where(_accepts(level, depth, hashes, F.col("key"))), current
    raise RuntimeError("the cascade does not converge; raise bits_per_key")


def split_url(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path of a url; empty where there is no ``://``."""
    pattern = r"(?s)^.*?://([^/?#]*)([^?#]*)"
    host = F.coalesce(F.regexp_extract(url, pattern, 1), F.lit(""))
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.coalesce(F.regexp_extract(url, pattern, 2), F.lit(""))


def host_suffixes(host: Column) -> Column:
    """The host and its parent domains, longest first."""
    labels = F.split(host, r"\.")
    return F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))


def _rule_keys(host: Column, path: Column, lengths: list[int]) -> Column:
    """Every string that a rule fitting this url could have: a parent domain and a path prefix."""
    prefixes = F.filter(F.array(*[F.when(F.length(path) >= n, F.substring(path, 1, n)) for n in lengths]), lambda p: p.isNotNull())
    return F.flatten(F.transform(host_suffixes(host), lambda s: F.transform(prefixes, lambda p: F.concat(s, p))))


def judge_urls(pages: DataFrame, rules: list[tuple[str, str]], listed_hosts: list[str], url_col: str = "url", keep: tuple[str, ...] = ("page_id",)) -> DataFrame:
    """Adds host, path, rule, verdict and listed to ``keep``.

    rules: (verdict, ``host/path``); the longest that fits decides.  Elsewhere the url is blocked when
    its host or a parent domain is among ``listed_hosts`` (``listed`` says so for every row).  Three
    cascades serve: allow rules, block rules, listed hosts, over all candidate keys of the table.
    """
    spark = pages.sparkSession
    host, path = split_url(F.col(url_col))
    rows = pages.select(*keep, host.alias("host"), path.alias("path"))
    lengths = sorted({len(r) - r.index("/") for _, r in rules})
    # The universe: first the distinct (host, path prefix), so that a hot host is one row before it fans out.
    heads = rows.select("host", F.substring("path", 1, max(lengths, default=0)).alias("path")).distinct()
    heads = materialise(heads, "url-heads")
    universe = heads.select(F.explode(_rule_keys(F.col("host"), F.col("path"), lengths)).alias("key")) if lengths else heads.select(F.col("host").alias("key")).limit(0)
    hosts = heads.select("host").distinct().select(F.explode(host_suffixes(F.col("host"))).alias("key"))

    def cascade(keys: list[str], over: DataFrame) -> Cascades:
        listed = F.array(*(F.lit(k) for k in keys)).cast("array<string>")
        return build_cascades(over, spark.range(1).select(F.explode(listed).alias("key")))

    allow = cascade([r for v, r in rules if v == "allow"], universe)
    block = cascade([r for v, r in rules if v == "block"], universe)
    bad = cascade(listed_hosts, hosts)
    hits = F.filter(_rule_keys(F.col("host"), F.col("path"), lengths), lambda k: allow.contains(k) | block.contains(k)) if lengths else F.array().cast("array<string>")
    longest = F.reduce(hits, F.lit(None).cast("string"), lambda best, k: F.when(best.isNull() | (F.length(k) > F.length(best)), k).otherwise(best))
    listed = F.exists(host_suffixes(F.col("host")), lambda s: bad.contains(s))
    out = rows.select(*keep, "host", "path", longest.alias("rule"), listed.alias("listed"))
    return out.withColumn("verdict", F.when(F.col("rule").isNull(), F.when(F.col("listed"), "block").otherwise("allow")).when(allow.contains(F.col("rule")), "allow").otherwise("block"))
