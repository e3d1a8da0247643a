"""Exact similarity join on word n-gram sets by universe partition and pigeonhole.

Documents with equal sets form one class; only classes are joined.  Sizes are cut into bands.  For a
band, two sets that reach the threshold differ in at most H elements, so when a hash cuts the universe
into segments with weights v (1: exact, 2: one deletion) adding up to H + slack, segments of weight
slack or more agree: equal for v = 1, at most one element apart for v = 2.  Each set therefore indexes
the subset in every segment (and for v = 2 the subset without each element).  Weights are allocated for
each band by cost: rows emitted against chance collisions.  Empty subsets are not indexed, as all sets would
meet on them: a set whose empty segments weigh less than the slack agrees with a linking one on another
segment too.  Any other set is indexed by a further partition of the universe as well, and so on.  Of two linking
sets the one that ends first has few empty segments on its last level, which the other takes too, so they
meet there.  Only on the last of LEVELS are empty subsets indexed, by the sets left.

Members of a signature are not expanded into all pairs.  First each is paired with one pivot, the least
class; pairs pass size and parity-sketch bounds (both exact) and are verified on whole sets.  All members
that ever met one pivot form its bundle: two sets that share a signature are in the bundle of that
signature's pivot.  Bundles whose members are not yet connected are dealt out in blocks.  A task marks the
members that the bounds allow to link across components, first by sketches of all, then by finer ones of
those marked; the sets of the members left alone are sent to a last task, which verifies there, joins components as it goes and puts out only the links that joined two, so
that rows grow with the members and not with their pairs.  No component is lost; inside one, pairs that
change nothing stay untested.  ``link_pairs`` and ``link_counts`` test and put out those too.

Signatures travel as packed arrays, one row for each batch and target partition, because a shuffle row
for each would cost more than all else.

Cases: a null or blank text has an empty set, links with nothing and is its own component; a text of
fewer than n words is one element; repeated rows are links of equal sets; empty tables give empty
results; other columns are ignored.  Elements and classes are 64-bit hashes.
"""

from __future__ import annotations

import hashlib
import math
from functools import lru_cache, reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import lean, materialise, scratch, shuffle_width, texts

_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_PRIME = np.uint64(0x9E3779B97F4A7C15)
SKETCH_WORDS = 8
BAND_RATIO = 1.6
#: Partitions of the universe that a set takes at most, and all but few take the first only.
LEVELS = 16
#: Members of one bundle that one task compares with as many others, and elements that it holds for that.
BLOCK = 4096
BLOCK_ELEMENTS = 8_000_000
#: Elements that a round of verification sends, where the sets have no more in all.
ROUND_ELEMENTS = 4_000_000
#: Bits, for each element that a linking set may lack, of the sketches that members pass before their sets are sent.
FINE = 16


def _mix(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * _M1
        x = (x ^ (x >> np.uint64(27))) * _M2
        return x ^ (x >> np.uint64(31))


_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
_BASE = 0x9E3779B97F4A7C15
_CODES = _mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))


@lru_cache(maxsize=1)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2**64."""
    up, down = np.ones(n, np.uint64), np.ones(n, np.uint64)
    up[1:], down[1:] = np.uint64(_BASE), np.uint64(pow(_BASE, -1, 1 << 64))
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


def word_hashes(data: bytes) -> np.ndarray:
    """64-bit polynomial hashes of the blank-separated words, by prefix sums over the bytes."""
    raw = np.frombuffer(data, np.uint8)
    n = len(raw)
    up, down = _powers(1 << max(17, n.bit_length()))
    blank = np.ones(n + 2, bool)
    blank[1:-1] = _BLANK[raw]
    edge = np.flatnonzero(blank[1:] != blank[:-1])
    first, last = edge[::2], edge[1::2]
    total = np.empty(n + 1, np.uint64)
    total[0] = 0
    np.cumsum(_CODES[raw] * up[:n], out=total[1:])
    return _mix((total[last] - total[first]) * down[first])


def shingle_set(text: str | bytes | None, n: int) -> np.ndarray:
    """Sorted distinct hashes of the text's n-word shingles (A-Z lower-cased)."""
    if not text:
        return np.empty(0, np.uint64)
    h = word_hashes((text.encode() if isinstance(text, str) else text).lower())
    k = len(h)
    if not k:
        return np.empty(0, np.uint64)
    with np.errstate(over="ignore"):
        if k < n:
            acc = np.array([k], np.uint64)
            for x in h:
                acc = _mix(acc * _PRIME + x)
            return acc
        acc = h[: k - n + 1].copy()
        for i in range(1, n):
            acc *= _PRIME
            acc += h[i : k - n + 1 + i]
    acc = _mix(acc)
    acc.sort()
    fresh = np.ones(len(acc), bool)
    np.not_equal(acc[1:], acc[:-1], out=fresh[1:])
    return acc[fresh]


def class_of(s: np.ndarray) -> int:
    return int.from_bytes(hashlib.blake2b(s.tobytes(), digest_size=8).digest(), "little", signed=True)


def sketch(s: np.ndarray) -> np.ndarray:
    """Parity of the elements in each of 512 buckets: sets differ in at least as many elements as bits."""
    bits = np.bincount((s >> np.uint64(55)).astype(np.int64), minlength=64 * SKETCH_WORDS) & 1
    return np.packbits(bits.astype(np.uint8), bitorder="little").view(np.int64)


def long_sketch(s: np.ndarray, percent: int, each: int = 4) -> bytes:
    """Parity sketch with about ``each`` bits for each element that a linking set may lack."""
    bits = 1 << max(9, (each * most_apart(len(s), len(s), percent)).bit_length())
    parity = np.bincount((s >> np.uint64(64 - bits.bit_length() + 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(parity.astype(np.uint8), bitorder="little").tobytes()


def sketches_apart(a: bytes, b: bytes) -> int:
    """Bits that differ, after folding the longer sketch to the length of the other."""
    x, y = np.frombuffer(a, np.uint8), np.frombuffer(b, np.uint8)
    if len(x) != len(y):
        if len(x) < len(y):
            x, y = y, x
        bits = np.unpackbits(x, bitorder="little").reshape(len(y) * 8, -1)
        x = np.packbits(np.bitwise_xor.reduce(bits, axis=1), bitorder="little")
    return int(np.bitwise_count(x ^ y).sum())


# ---- the scheme -------------------------------------------------------------------------------


def most_apart(a: int, b: int, percent: int) -> int:
    """Largest symmetric difference of sets of sizes a and b that still link."""
    return (100 - percent) * (a + b) // (100 + percent)


@lru_cache(maxsize=None)
def bands(limit: int) -> tuple[tuple[int, int], ...]:
    out, low = [], 1
    while low <= limit:
        high = max(low + 1, math.ceil(low * BAND_RATIO))
        out.append((low, high))
        low = high
    return tuple(out)


@lru_cache(maxsize=None)
def allocation(low: int, high: int, percent: int) -> tuple[int, int, int]:
    """(v = 1 segments, v = 2 segments, slack) of the band low <= smaller size < high; (0, 0, 0): only
    equal sets can link.  Cost: rows that a set emits, and chance collisions with a set sharing half, on all
    levels that sets of the band are expected to take."""
    a = high - 1
    top = a * 100 // percent
    h = most_apart(a, top, percent)
    if h == 0:
        return 0, 0, 0
    size = (low + high) / 2
    sizes = [low * (top / low) ** (k / 4) for k in range(5)]
    best, slack = None, 2
    while slack <= 2 + h:
        units = h + slack
        for twos in range(0, units // 2 + 1, max(1, units // 64)):
            ones = units - 2 * twos
            m = ones + twos
            t = size / m
            emitted = ones + twos * (1 + t)
            chance = 0.5**t * (ones + twos * (1 + t))
            rounds = sum((1 - p**LEVELS) / (1 - p) for p in (min(thin(n, ones, twos, slack), 0.999) for n in sizes)) / len(sizes)
            cost = rounds * (emitted + 20 * chance)
            if best is None or cost < best[0]:
                best = (cost, ones, twos, slack)
        slack += 1 + slack // 8
    return best[1:]


def thin(n: float, ones: int, twos: int, slack: int) -> float:
    """Estimated share of sets of n elements that could agree with others on (nearly) empty segments alone."""
    m = ones + twos
    none = (1 - 1 / m) ** n
    few = none + n / m * (1 - 1 / m) ** (n - 1)
    spread = math.sqrt(ones * none * (1 - none) + 4 * twos * few * (1 - few))
    over = slack - 0.5 - ones * none - 2 * twos * few
    return math.erfc(over / (spread * math.sqrt(2))) / 2 if spread else float(over < 0)


def schemes_of(n: int, percent: int) -> list[tuple[int, int, int, int]]:
    """(band, ones, twos, slack) for each band in which a set of n elements takes part."""
    out = []
    for i, (low, high) in enumerate(bands(1 << 40)):
        if low > n:
            break
        if n <= (high - 1) * 100 // percent:
            ones, twos, slack = allocation(low, high, percent)
            if ones + twos:
                out.append((i, ones, twos, slack))
    return out


def signatures(s: np.ndarray, percent: int) -> np.ndarray:
    """All signatures of a sorted set of hashes."""
    out = []
    with np.errstate(over="ignore"):
        g = _mix(s + _PRIME)
        for band, ones, twos, slack in schemes_of(len(s), percent):
            for level in range(LEVELS):
                more, weak = _on_level(s, g, level, band, ones, twos, slack)
                out += more
                if weak < slack:
                    break
    return np.unique(np.concatenate(out)) if out else np.empty(0, np.uint64)


def _on_level(s: np.ndarray, g: np.ndarray, level: int, band: int, ones: int, twos: int, slack: int) -> tuple[list[np.ndarray], int]:
    """Signatures by one partition of the universe, and the weight of the segments on which the set may agree
    with others in an empty subset.  Those are signatures on the last level only."""
    m = ones + twos
    e = _mix(s ^ (_M1 * np.uint64(level))) if level else s
    seg = ((e >> np.uint64(32)) * np.uint64(m) >> np.uint64(32)).astype(np.int64)
    if level:
        order = np.argsort(seg, kind="stable")
        seg, g = seg[order], g[order]
    count = np.bincount(seg, minlength=m)
    total = np.zeros(m, np.uint64)
    full = np.flatnonzero(count)
    total[full] = np.add.reduceat(g, np.concatenate([[0], np.cumsum(count[full])[:-1]]))
    salt = _mix(np.arange(m, dtype=np.uint64) + np.uint64((level << 48) + ((band + 1) << 32)))
    weight = np.where(np.arange(m) < ones, 1, 2)
    weak = int(weight[count < weight].sum())
    empty = weak >= slack and level == LEVELS - 1
    out = [_mix(total + salt)[np.ones(m, bool) if empty else count > 0]]
    if twos:
        own = seg >= ones
        if not empty:
            own &= count[seg] > 1
        out.append(_mix(total[seg[own]] - g[own] + salt[seg[own]]))
    return out, weak


# ---- Spark stages -----------------------------------------------------------------------------


def _profile(n: int, percent: int):
    def run(batches):
        for batch in batches:
            sizes, classes, short, long = [], [], [], []
            for t in texts(batch):
                s = shingle_set(t, n)
                sizes.append(len(s))
                classes.append(class_of(s))
                short.append(sketch(s))
                long.append(long_sketch(s, percent))
            sk = np.array(short, np.int64).reshape(len(short), SKETCH_WORDS)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("th"), pa.array(sizes, pa.int64()), pa.array(classes, pa.int64()), *(pa.array(sk[:, i]) for i in range(SKETCH_WORDS)), pa.array(long, pa.binary())],
                ["doc_id", "th", "n", "cls", *(f"s{i}" for i in range(SKETCH_WORDS)), "sketch"],
            )

    return run


def _pack(n: int, percent: int, parts: int):
    def run(batches):
        for batch in batches:
            sigs, owner = [], []
            held = 0
            for t in texts(batch):
                s = shingle_set(t, n)
                if not len(s):
                    continue
                x = signatures(s, percent)
                sigs.append(x)
                owner.append((class_of(s), len(x)))
                held += len(x)
                if held > 500_000:
                    yield _packed(sigs, owner, parts)
                    sigs, owner, held = [], [], 0
            if held:
                yield _packed(sigs, owner, parts)

    return run


def _packed(sigs, owner, parts: int) -> pa.RecordBatch:
    sig = np.concatenate(sigs)
    cls = np.repeat(np.array([c for c, _ in owner], np.int64), [k for _, k in owner])
    q = ((sig >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int64)
    order = np.argsort(q, kind="stable")
    sig, cls, q = sig[order], cls[order], q[order]
    cuts = np.searchsorted(q, np.arange(parts + 1))
    rows = [(p, _narrow(sig[a:b]), cls[a:b].tobytes()) for p, (a, b) in enumerate(zip(cuts[:-1], cuts[1:])) if b > a]
    return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.binary()), pa.array([r[2] for r in rows], pa.binary())], ["q", "sig", "cls"])


def _narrow(sig: np.ndarray) -> bytes:
    """The low six bytes of each; the top ones decided the partition."""
    return np.ascontiguousarray(sig.view(np.uint8).reshape(-1, 8)[:, :6]).tobytes()


def _widen(data: bytes) -> np.ndarray:
    out = np.zeros((len(data) // 6, 8), np.uint8)
    out[:, :6] = np.frombuffer(data, np.uint8).reshape(-1, 6)
    return out.view(np.uint64).ravel()


def _meet(batches):
    """Signatures of a partition -> pairs (a, b) of the pivot and each other member."""
    held: dict[int, list] = {}
    for batch in batches:
        for q, s, c in zip(batch.column("q").to_pylist(), batch.column("sig").to_pylist(), batch.column("cls").to_pylist()):
            held.setdefault(q, []).append((s, c))
    for q in list(held):
        blobs = held.pop(q)
        sig = np.concatenate([_widen(s) for s, _ in blobs])
        cls = np.concatenate([np.frombuffer(c, np.int64) for _, c in blobs])
        order = np.argsort(sig, kind="stable")
        sig, cls = sig[order], cls[order]
        shared = np.zeros(len(sig), bool)
        same = sig[1:] == sig[:-1]
        shared[1:] |= same
        shared[:-1] |= same
        sig, cls = sig[shared], cls[shared]
        if not len(sig):
            continue
        order = np.lexsort((cls, sig))
        sig, cls = sig[order], cls[order]
        fresh = np.concatenate([[True], (sig[1:] != sig[:-1]) | (cls[1:] != cls[:-1])])
        sig, cls = sig[fresh], cls[fresh]
        first = np.flatnonzero(np.concatenate([[True], sig[1:] != sig[:-1]]))
        length = np.diff(np.append(first, len(sig)))
        # one of several signatures with the same members is enough
        with np.errstate(over="ignore"):
            members = np.add.reduceat(_mix(cls.view(np.uint64)), first) + _mix(length.astype(np.uint64))
        pick = np.zeros(len(first), bool)
        pick[np.unique(members, return_index=True)[1]] = True
        pick &= length > 1
        inside = np.repeat(pick, length)
        pivot = np.repeat(cls[first], length)
        star = inside & (cls != pivot)
        pairs = np.unique(np.stack([pivot[star], cls[star]]), axis=1)
        if pairs.shape[1]:
            yield pa.RecordBatch.from_arrays([pa.array(pairs[0]), pa.array(pairs[1])], ["a", "b"])


def _sets(n: int):
    def run(batches):
        for batch in batches:
            # an id that stands on several rows also brings texts of other classes: those go
            sets = ((shingle_set(t, n), c) for t, c in zip(texts(batch), batch.column("cls").to_pylist()))
            mine = [s.tobytes() if class_of(s) == c else None for s, c in sets]
            yield pa.RecordBatch.from_arrays([batch.column("cls"), pa.array(mine, pa.binary())], ["cls", "elements"])

    return run


def _reaches(x: bytes, y: bytes, percent: int) -> bool:
    p, q = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
    both = np.concatenate([p, q])
    both.sort(kind="stable")
    common = int((both[1:] == both[:-1]).sum())
    return 100 * common >= percent * (len(p) + len(q) - common)


def _verify(percent: int):
    def run(batches):
        for batch in batches:
            keep = [_reaches(x, y, percent) for x, y in zip(batch.column("ea").to_pylist(), batch.column("eb").to_pylist())]
            at = pa.array(np.flatnonzero(keep))
            yield pa.RecordBatch.from_arrays([batch.column("a").take(at), batch.column("b").take(at)], ["a", "b"])

    return run


def _bounded(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """Pairs that sizes and sketches allow (no pair that links is dropped): first short sketches, in
    plain columns, then those whose length follows the size of the set."""
    words = [f"s{i}" for i in range(SKETCH_WORDS)]
    left = classes.select(F.col("cls").alias("a"), F.col("n").alias("na"), *(F.col(w).alias(f"a{w}") for w in words))
    right = classes.select(F.col("cls").alias("b"), F.col("n").alias("nb"), *(F.col(w).alias(f"b{w}") for w in words))
    apart: Column = F.lit(0)
    for w in words:
        apart = apart + F.bit_count(F.col(f"a{w}").bitwiseXOR(F.col(f"b{w}")))
    fits = (F.least("na", "nb") * 100 >= F.greatest("na", "nb") * percent) & (apart * (100 + percent) <= (F.col("na") + F.col("nb")) * (100 - percent))
    near = pairs.join(left, "a").join(right, "b").where(fits).select("a", "b", "na", "nb")
    long = near.join(classes.select(F.col("cls").alias("a"), F.col("sketch").alias("ka")), "a").join(classes.select(F.col("cls").alias("b"), F.col("sketch").alias("kb")), "b")
    return long.mapInArrow(lean(_sketched(percent)), "a long, b long")


def _sketched(percent: int):
    def run(batches):
        for batch in batches:
            sizes = zip(batch.column("na").to_pylist(), batch.column("nb").to_pylist())
            keys = zip(batch.column("ka").to_pylist(), batch.column("kb").to_pylist())
            at = pa.array([i for i, ((p, q), (x, y)) in enumerate(zip(sizes, keys)) if sketches_apart(x, y) <= most_apart(p, q, percent)], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("a").take(at), batch.column("b").take(at)], ["a", "b"])

    return run


def _sets_of(docs: DataFrame, classes: DataFrame, needed: DataFrame, n: int) -> DataFrame:
    """(cls, elements) of the classes in ``needed`` (cls), each from its representative's text."""
    reps = classes.join(needed.distinct(), "cls", "left_semi").select(F.col("rep").alias("_rep"), "cls")
    wanted = docs.select(F.col("doc_id").cast("long").alias("_doc"), "text").join(reps, F.col("_doc").eqNullSafe(F.col("_rep"))).select("cls", "text")
    return materialise(wanted.mapInArrow(lean(_sets(n)), "cls long, elements binary").where("elements is not null"), "ngram-sets")


def _linked(docs: DataFrame, pairs: DataFrame, classes: DataFrame, n: int, percent: int) -> DataFrame:
    """Of the pairs of classes, those that reach the threshold on their whole sets."""
    with scratch() as tables:
        pairs = materialise(_bounded(pairs, classes, percent), "ngram-pairs")
        sets = _sets_of(docs, classes, pairs.select(F.col("a").alias("cls")).union(pairs.select("b")), n)
        right = pairs.join(sets.select(F.col("cls").alias("b"), F.col("elements").alias("eb")), "b")
        both = right.join(sets.select(F.col("cls").alias("a"), F.col("elements").alias("ea")), "a")
        links = materialise(both.select("a", "b", "ea", "eb").mapInArrow(lean(_verify(percent)), "a long, b long").distinct(), "ngram-links")
        tables.keep(links)
    return links


def components(edges: DataFrame, spark: SparkSession) -> DataFrame:
    """(cls, label): least class reachable, for the classes on ``edges`` (a, b).  Each round takes the
    least neighbouring label and then the label of that label; tables are written between rounds."""
    both = materialise(edges.select(F.col("a").alias("x"), F.col("b").alias("y")).union(edges.select("b", "a")).distinct(), "cc-edges")
    labels = materialise(both.groupBy(F.col("x").alias("cls")).agg(F.min("y").alias("m")).select("cls", F.least("cls", "m").alias("label")), "cc-labels")
    while True:
        near = both.join(labels.select(F.col("cls").alias("y"), F.col("label").alias("ly")), "y").groupBy("x").agg(F.min("ly").alias("m"))
        step = labels.join(near, labels["cls"] == near["x"]).select("cls", F.least("label", "m").alias("l2"), F.col("label").alias("old"))
        step = materialise(step, "cc-step")
        jump = step.join(step.select(F.col("cls").alias("l2"), F.col("l2").alias("l3")), "l2", "left")
        labels = materialise(jump.select("cls", F.least("l2", F.coalesce("l3", "l2")).alias("label"), "old"), "cc-labels")
        if not labels.where("label <> old").limit(1).count():
            return labels.select("cls", "label")
        labels = labels.select("cls", "label")


def _folded(sketches: list[bytes]) -> np.ndarray:
    """Sketches as rows of words, all folded to the shortest (sizes in a signature are within a band)."""
    least = min(map(len, sketches))
    out = []
    for x in sketches:
        row = np.frombuffer(x, np.uint8)
        if len(row) > least:
            bits = np.unpackbits(row, bitorder="little").reshape(least * 8, -1)
            row = np.packbits(np.bitwise_xor.reduce(bits, axis=1), bitorder="little")
        out.append(row)
    return np.stack(out).view(np.uint64)


def _allowed(block: dict, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs (x, y, bits apart) of one block pair whose labels differ and that sizes and sketches allow."""
    words, n, label = _folded(block["sketch"]), block["n"], block["label"]
    same = block["i"] == block["j"]
    left = np.flatnonzero(block["blk"] == block["i"])
    right = left if same else np.flatnonzero(block["blk"] == block["j"])
    out = []
    if len(left) and len(right):
        # half of the bits of all pairs first, against the loosest limit of the block: few pass
        columns = np.ascontiguousarray(words[right].T)
        half = max(1, words.shape[1] // 2)
        loosest = int(n[left].max() + n[right].max()) * (100 - percent) // (100 + percent)
        step = max(1, (1 << 17) // len(right))
        for a in range(0, len(left), step):
            x, first = left[a : a + step], a if same else 0
            some = np.zeros((len(x), len(right) - first), np.uint32)
            for w in range(half):
                some += np.bitwise_count(words[x, w][:, None] ^ columns[w, first:][None, :])
            at = np.nonzero(some <= loosest)
            p, q, apart = x[at[0]], right[first:][at[1]], some[at].astype(np.int64)
            ok = (label[p] != label[q]) & (np.minimum(n[p], n[q]) * 100 >= np.maximum(n[p], n[q]) * percent)
            if same:
                ok &= p < q
            p, q, apart = p[ok], q[ok], apart[ok]
            for w in range(half, words.shape[1]):
                apart += np.bitwise_count(words[p, w] ^ words[q, w])
            ok = apart * (100 + percent) <= (n[p] + n[q]) * (100 - percent)
            out.append(np.stack([p[ok], q[ok], apart[ok]]))
    found = np.concatenate(out, axis=1) if out else np.empty((3, 0), np.int64)
    return found[0], found[1], found[2]


_KEYS = ("p", "i", "j")
_MEMBERS = "p long, i int, j int, cls long, label long, blk int, n long, sketch binary"


def _blocks(batches):
    """Whole (p, i, j) groups of sorted batches, as tables."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = np.stack([batch.column(c).to_numpy() for c in _KEYS])
        cuts = np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(axis=0)) + 1
        if held and any(held[-1].column(c)[-1] != batch.column(c)[0] for c in _KEYS):
            yield pa.Table.from_batches(held)
            held = []
        at = 0
        for cut in cuts.tolist():
            yield pa.Table.from_batches([*held, batch.slice(at, cut - at)])
            held, at = [], cut
        held.append(batch.slice(at))
    if held:
        yield pa.Table.from_batches(held)


def _block(table: pa.Table) -> dict:
    block = {c: table.column(c).to_numpy() for c in ("cls", "label", "blk", "n")}
    return block | {"sketch": table.column("sketch").to_pylist(), "i": table.column("i")[0].as_py(), "j": table.column("j")[0].as_py()}


def _marked(percent: int):
    """The members of each block that may link with another component."""

    def run(batches):
        for table in _blocks(batches):
            x, y, _ = _allowed(_block(table), percent)
            if len(x):
                yield from table.take(pa.array(np.union1d(x, y))).combine_chunks().to_batches()

    return run


def _fine(percent: int):
    def run(batches):
        for batch in batches:
            fine = [long_sketch(np.frombuffer(x, np.uint64), percent, FINE) for x in batch.column("elements").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("cls"), pa.array(fine, pa.binary())], ["cls", "sketch"])

    return run


def _joined(percent: int, every: bool):
    """Links (a < b) found in each block: every one, or those that join two components."""

    def run(batches):
        for table in _blocks(batches):
            block, sets = _block(table), table.column("elements").to_pylist()
            cls, root = block["cls"], {}

            def find(v):
                while (up := root.get(v, v)) != v:
                    root[v] = root.get(up, up)
                    v = up
                return v

            found = []
            x, y, apart = _allowed(block, percent)
            # the closest first: they join components, so that fewer of the rest need their sets compared
            order = np.lexsort((cls[y], cls[x], apart / np.maximum(block["n"][x] + block["n"][y], 1)))
            for p, q in zip(x[order].tolist(), y[order].tolist()):
                u, v = find(int(block["label"][p])), find(int(block["label"][q]))
                if u != v and _reaches(sets[p], sets[q], percent):
                    found.append((min(cls[p], cls[q]), max(cls[p], cls[q])))
                    if not every:
                        root[v] = u
            if found:
                yield pa.RecordBatch.from_arrays([pa.array([f[k] for f in found], pa.int64()) for k in (0, 1)], ["a", "b"])

    return run


def _meetings(docs: DataFrame, n: int, percent: int) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """Rows, their profile, classes, and pairs (a, b) of a pivot and each class that met it."""
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    profile = materialise(rows.withColumn("th", F.xxhash64("text")).mapInArrow(lean(_profile(n, percent)), "doc_id long, th long, n long, cls long, " + ", ".join(f"s{i} long" for i in range(SKETCH_WORDS)) + ", sketch binary"), "ngram-profile")
    words = [f"s{i}" for i in range(SKETCH_WORDS)]
    classes = profile.where("n > 0").groupBy("cls").agg(F.min("doc_id").alias("rep"), F.first("n").alias("n"), *(F.first(w).alias(w) for w in words), F.first("sketch").alias("sketch"))
    classes = materialise(classes, "ngram-classes")

    parts = 2 * shuffle_width(spark)
    packed = rows.mapInArrow(lean(_pack(n, percent, parts)), "q int, sig binary, cls binary").repartition(shuffle_width(spark), "q")
    stars = materialise(packed.mapInArrow(lean(_meet), "a long, b long").distinct(), "ngram-stars")
    return rows, profile, classes, stars


def _crossed(docs: DataFrame, stars: DataFrame, labels: DataFrame | None, classes: DataFrame, n: int, percent: int, every: bool) -> DataFrame:
    """Links between members of one bundle, of different labels (without ``labels`` each class is its own).
    Blocks are verified in rounds, each of which sends about as many elements as the sets hold once."""
    with scratch() as tables:
        spark = docs.sparkSession
        members = stars.select(F.col("a").alias("p"), F.col("b").alias("cls"))
        members = members.join(labels, "cls", "left") if labels is not None else members.withColumn("label", F.col("cls"))
        members = members.join(classes.select("cls", "n"), "cls").select("p", "cls", F.coalesce("label", "cls").alias("label"), "n")
        members = materialise(members, "ngram-members")
        size = F.greatest(F.ceil(F.count("*") / BLOCK), F.ceil(F.sum("n") / BLOCK_ELEMENTS)).cast("int")
        torn = members.groupBy("p").agg(size.alias("nb"), F.min("label").alias("l"), F.max("label").alias("h")).where("l <> h").select("p", "nb")
        rest = members.join(torn, "p").withColumn("blk", F.pmod(F.xxhash64("cls"), F.col("nb")).cast("int"))
        # sketches come before the rows are dealt out, so that one shuffle less carries the copies
        rest = rest.join(classes.select("cls", "sketch"), "cls")
        others = F.explode(F.sequence(F.lit(0), F.col("nb") - 1))
        rest = rest.select("*", others.alias("o")).select("p", F.least("blk", "o").alias("i"), F.greatest("blk", "o").alias("j"), "cls", "label", "blk", "n", "sketch")
        blocks = rest.repartition(shuffle_width(spark), *_KEYS).sortWithinPartitions(*_KEYS)
        marked = materialise(blocks.mapInArrow(lean(_marked(percent)), _MEMBERS), "ngram-marked")
        sets = _sets_of(docs, classes, marked.select("cls"), n)
        # a member is marked in many blocks: finer sketches of the marked ones go there before any set does
        fine = materialise(sets.mapInArrow(lean(_fine(percent)), "cls long, sketch binary"), "ngram-fine")
        again = marked.drop("sketch").join(fine, "cls").select(*(c.split()[0] for c in _MEMBERS.split(", ")))
        again = again.repartition(shuffle_width(spark), *_KEYS).sortWithinPartitions(*_KEYS)
        marked = materialise(again.mapInArrow(lean(_marked(percent)), _MEMBERS), "ngram-marked")
        sent = marked.groupBy("cls").agg(F.count("*").alias("k"), F.first("n").alias("n")).agg(F.sum(F.col("k") * F.col("n")).alias("all"), F.sum("n").alias("once")).first()
        rounds = max(1, math.ceil((sent["all"] or 0) / max(sent["once"] or 0, ROUND_ELEMENTS)))
        links = []
        for r in range(rounds):
            mine = marked.where(F.pmod(F.xxhash64(*_KEYS), F.lit(rounds)) == r)
            whole = mine.join(sets, "cls").repartition(shuffle_width(spark), *_KEYS).sortWithinPartitions(*_KEYS)
            links.append(materialise(whole.mapInArrow(lean(_joined(percent, every)), "a long, b long").distinct(), "ngram-links"))
        links = materialise(reduce(DataFrame.unionByName, links).distinct(), "ngram-links")
        tables.keep(links)
    return links


def _all_links(docs: DataFrame, n: int, percent: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Profile, classes, and every pair of classes (a < b) that reaches the threshold."""
    rows, profile, classes, stars = _meetings(docs, n, percent)
    links = _linked(rows, stars, classes, n, percent).unionByName(_crossed(rows, stars, None, classes, n, percent, True))
    return profile, classes, materialise(links.distinct(), "ngram-links")


def link_pairs(docs: DataFrame, n: int = 4, percent: int = 85) -> DataFrame:
    """cls_a, cls_b, doc_a, doc_b: every link between different sets, once, by class and by the class's least
    doc_id.  Members of a class link with each other; ``link_documents`` has the class of each document."""
    _, classes, links = _all_links(docs, n, percent)
    rep = lambda c: classes.select(F.col("cls").alias(f"cls_{c}"), F.col("rep").alias(f"doc_{c}"))
    named = links.select(F.col("a").alias("cls_a"), F.col("b").alias("cls_b"))
    return named.join(rep("a"), "cls_a").join(rep("b"), "cls_b").select("cls_a", "cls_b", "doc_a", "doc_b")


def link_counts(docs: DataFrame, n: int = 4, percent: int = 85) -> DataFrame:
    """doc_id, cls, n_links for every row: how many other rows reach the threshold with it."""
    profile, _, links = _all_links(docs, n, percent)
    size = materialise(profile.where("n > 0").groupBy("cls").agg(F.count("*").alias("k")), "ngram-sizes")
    both = links.select("a", "b").union(links.select("b", "a"))
    near = both.join(size.select(F.col("cls").alias("b"), "k"), "b").groupBy(F.col("a").alias("cls")).agg(F.sum("k").alias("near"))
    total = size.join(near, "cls", "left").select("cls", (F.col("k") - 1 + F.coalesce("near", F.lit(0))).alias("n_links"))
    return profile.select("doc_id", "cls").join(total, "cls", "left").select("doc_id", "cls", F.coalesce("n_links", F.lit(0)).alias("n_links"))


def link_documents(docs: DataFrame, n: int = 4, percent: int = 85) -> DataFrame:
    """doc_id, th (hash of the text), n_shingles, cls (equal sets share it), component_id for every document."""
    with scratch() as tables:
        rows, profile, classes, stars = _meetings(docs, n, percent)
        links = _linked(rows, stars, classes, n, percent)
        labels = components(links, docs.sparkSession)
        more = _crossed(rows, stars, labels, classes, n, percent, False)
        if more.limit(1).count():
            labels = components(links.unionByName(more), docs.sparkSession)

        ends = classes.select("cls", "rep").join(labels, "cls", "left").select("cls", "rep", F.coalesce("label", "cls").alias("label"))
        least = ends.groupBy("label").agg(F.min("rep").alias("component_id"))
        ends = materialise(ends.join(least, "label").select("cls", "component_id"), "ngram-ends")
        short = materialise(profile.select("doc_id", "th", F.col("n").alias("n_shingles"), "cls"), "ngram-short")
        tables.keep(ends, short)
    return short.join(ends, "cls", "left").select("doc_id", "th", "n_shingles", "cls", F.coalesce("component_id", "doc_id").alias("component_id"))


def one_of_each(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """The documents without near copies: of each component the one with the least doc_id stays (of rows
    that repeat it, one)."""
    columns = docs.columns
    with scratch() as tables:
        found = materialise(link_documents(docs, n, percent), "ngram-found")
        tables.keep(found)
    doc, th, own = "_ngram_doc", "_ngram_th", "_ngram_own"
    gone = found.where("doc_id <> component_id").select(F.col("doc_id").alias(doc), F.col("th").alias(th)).distinct()
    keyed = docs.withColumn(own, F.xxhash64("text"))
    on = (F.col(own) == F.col(th)) & (F.col("doc_id") == F.col(doc))
    left = keyed.join(gone, on, "left_anti")
    again = found.where("n_shingles > 0 and doc_id = component_id").groupBy("doc_id", "th").agg(F.count("*").alias("k")).where("k > 1")
    again = materialise(again.select(F.col("doc_id").alias(doc), F.col("th").alias(th)), "ngram-again")
    if again.limit(1).count():
        left = left.join(again, on, "left_anti").unionByName(left.join(again, on, "left_semi").dropDuplicates(["doc_id", own]))
    return left.select(*columns)
