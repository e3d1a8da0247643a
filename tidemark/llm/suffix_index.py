"""Exact removal of long repeats with a logarithmic family of suffix arrays.

Only *anchor* suffixes are indexed: every ``min_len``-byte window names as its anchor the leftmost of its
``GRAM``-byte substrings with the least hash, so equal windows name the same anchor at the same offset
(about one suffix in 180 bytes is kept).  An array holds, in byte order of the suffixes' first GRAM bytes,
for every anchor the run of windows that chose it: ``head`` (those bytes), ``f`` (128-bit digest of the
whole run of text, with its place about the anchor), and where it stands.

The family is log-structured and persists in its folder.  A batch of documents gets its own sorted array;
the array is merge-scanned (a sort-merge join of suffix heads) against itself and against every existing
level to find heads that now occur more than once; then arrays of equal rank merge until ranks differ, so a
suffix is rewritten O(log batches) times.  ``SuffixFamily.open`` goes on where an earlier session stopped.

Matches are then settled on whole contents.  Runs equal as a whole are repeats.  Runs that share an anchor but
differ are bisected over window offsets: a block of windows whose union of bytes recurs repeats wholly;
one whose common core is unique has no repeat; others are split again, down to single windows.  All of
this is hash aggregation over (anchor, block, content), and joins on hot anchors are split, so no group of
copies meets in one task.

``shared_report`` adds a column for repeats that are too short to be removed: strings of SHARED bytes at denser
anchors, compared by two 64-bit hashes in parts dealt by the first.

Cases: a null text is empty; texts shorter than ``min_len`` have no window and stay whole; repeated rows
repeat each other; empty tables give empty results; other columns are ignored (``remove_repeats`` keeps
them).  Contents are told apart by 128-bit digests.
"""

from __future__ import annotations

import hashlib
import uuid
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh_dir, lean, materialise, release, remove, scratch, shuffle_width, split_join, texts

GRAM = 48
CHUNK = 1 << 20
#: Sizes of the blocks of window offsets, from the first split to single windows.
LADDER = (48, 8, 1)
_INDEX = "doc_id long, th long, m long, lo long, hi long, head binary, f binary"
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


_BASES = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)


@lru_cache(maxsize=2)
def _powers(n: int, which: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Random byte codes, powers of an odd base and of its inverse modulo 2**64."""
    base = _BASES[which]
    inverse = pow(base, -1, 1 << 64)
    codes = _mix(np.arange(256 * which + 1, 256 * which + 257, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))
    up, down = np.ones(n + 1, np.uint64), np.ones(n + 1, np.uint64)
    up[1:], down[1:] = np.uint64(base), np.uint64(inverse)
    return codes, np.multiply.accumulate(up), np.multiply.accumulate(down)


def _sums(buffer: bytes, which: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Running sums of coded bytes; a difference of two, times the inverse power at its start, is a string's hash."""
    n = len(buffer)
    codes, up, down = _powers(max(n, 2 * CHUNK), which)
    total = np.empty(n + 1, np.uint64)
    total[0] = 0
    np.cumsum(codes[np.frombuffer(buffer, np.uint8)] * up[:n], out=total[1:])
    return total, down


def _sliding_min(key: np.ndarray, w: int) -> np.ndarray:
    """Least of each w consecutive values, by block-wise prefix and suffix minima."""
    n = len(key)
    padded = np.full(-(-n // w) * w, np.iinfo(np.uint64).max, np.uint64)
    padded[:n] = key
    rows = padded.reshape(-1, w)
    before = np.minimum.accumulate(rows, axis=1).ravel()
    after = np.minimum.accumulate(rows[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(after[: n - w + 1], before[w - 1 : n])


def anchor_runs(buffer: bytes, spans: list[tuple[int, int]], min_len: int) -> tuple[np.ndarray, ...]:
    """Runs of windows by anchor in ``buffer``; ``spans`` are the texts in it (windows stay inside).
    Returns (first window, last window, anchor) as positions in the buffer."""
    n, w = len(buffer), min_len - GRAM + 1
    none = tuple(np.empty(0, np.int64) for _ in range(3))
    if n < min_len:
        return none
    with np.errstate(over="ignore"):
        total, down = _sums(buffer)
        grams = _mix((total[GRAM:] - total[:-GRAM]) * down[: n - GRAM + 1])
    low = np.uint64((1 << 24) - 1)
    least = _sliding_min((grams & ~low) | np.arange(len(grams), dtype=np.uint64), w)
    inside = np.zeros(n + 2, np.int8)
    for a, b in spans:
        if b - a >= min_len:
            inside[a] += 1
            inside[b - min_len + 1] -= 1
    at = np.flatnonzero(np.cumsum(inside)[: len(least)])
    if not len(at):
        return none
    anchor = (least[at] & low).astype(np.int64)
    first = np.flatnonzero(np.concatenate([[True], (np.diff(anchor) != 0) | (np.diff(at) != 1)]))
    last = np.append(first[1:], len(at)) - 1
    return at[first], at[last], anchor[first]


def _digest(data: bytes, salt: bytes) -> int:
    return int.from_bytes(hashlib.blake2b(data, digest_size=8, salt=salt).digest(), "little", signed=True)


def _salt(*numbers: int) -> bytes:
    return b"".join(x.to_bytes(4, "little", signed=True) for x in numbers)


def _suffix_batches(min_len: int):
    def scan(batches):
        for batch in batches:
            values = batch.column("text").cast(pa.binary())
            ids, ths = batch.column("doc_id").to_pylist(), batch.column("th").to_pylist()
            i, n = 0, len(values)
            while i < n:
                parts, spans, owners, size = [], [], [], 0
                while i < n and size < CHUNK:
                    data = values[i].as_py() or b""
                    # a text longer than a chunk goes in pieces that overlap by all but one byte of a window
                    for a in range(0, max(1, len(data) - min_len + 1), CHUNK) if len(data) >= min_len else ():
                        piece = data[a : a + CHUNK + min_len - 1]
                        if size + len(piece) > 3 * CHUNK and parts:
                            yield _rows(b"".join(parts), spans, owners, ids, ths, min_len)
                            parts, spans, owners, size = [], [], [], 0
                        parts.append(piece)
                        spans.append((size, size + len(piece)))
                        owners.append((i, a))
                        size += len(piece)
                    i += 1
                if parts:
                    yield _rows(b"".join(parts), spans, owners, ids, ths, min_len)

    return scan


def _rows(buffer, spans, owners, ids, ths, min_len) -> pa.RecordBatch:
    lo, hi, m = anchor_runs(buffer, spans, min_len)
    starts = np.array([a for a, _ in spans], np.int64)
    own = np.searchsorted(starts, lo, side="right") - 1
    shift = np.array([a - s for (_, a), (s, _) in zip(owners, spans)], np.int64)[own]
    which = np.array([i for i, _ in owners])[own]
    salts = {c: _salt(c) for c in np.unique(lo - m).tolist()}
    digest = hashlib.blake2b
    f = b"".join([digest(buffer[a:b], digest_size=16, salt=salts[c]).digest() for a, b, c in zip(lo.tolist(), (hi + min_len).tolist(), (lo - m).tolist())])
    head = np.lib.stride_tricks.sliding_window_view(np.frombuffer(buffer, np.uint8), GRAM)[m].tobytes() if len(m) else b""
    doc, th = (pa.array(x, pa.int64()).take(pa.array(which, pa.int64())) for x in (ids, ths))
    return pa.RecordBatch.from_arrays(
        [doc, th, pa.array(m + shift), pa.array(lo + shift), pa.array(hi + shift), _fixed(head, GRAM), _fixed(f, 16)],
        ["doc_id", "th", "m", "lo", "hi", "head", "f"],
    )


def _fixed(data: bytes, size: int) -> pa.Array:
    """A binary column of values that are all ``size`` bytes long and lie one after the other."""
    ends = np.arange(0, len(data) + 1, size, dtype=np.int32)
    return pa.Array.from_buffers(pa.binary(), len(ends) - 1, [None, pa.py_buffer(ends), pa.py_buffer(data)])


def keyed(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("th"), F.coalesce("text", F.lit("")).alias("text"))


def sparse_suffixes(docs: DataFrame, min_len: int) -> DataFrame:
    """The anchor suffixes of all texts."""
    return keyed(docs).mapInArrow(lean(_suffix_batches(min_len)), _INDEX)


class SuffixFamily:
    """Suffix arrays of ranks 0, 1, 2, ... under ``folder``; an array of rank r covers 2**r batches.  What
    belongs to the family is told by the newest version in its table ``state``, written after its arrays."""

    _STATE = "version long, min_len int, kind string, rank int, path string"

    def __init__(self, spark: SparkSession, min_len: int, folder: str | None = None):
        self.spark, self.min_len, self.version = spark, min_len, 0
        self.folder = folder or fresh_dir(spark, "suffix-family")
        self.levels: list[tuple[int, str]] = []
        self.hits: list[str] = []

    @classmethod
    def open(cls, spark: SparkSession, folder: str) -> "SuffixFamily":
        rows = spark.read.schema(cls._STATE).parquet(f"{folder}/state")
        newest = rows.agg(F.max("version")).first()[0]
        got = rows.where(F.col("version") == newest).collect()  # one row for each level and batch
        family = cls(spark, got[0]["min_len"], folder)
        family.version = newest
        family.levels = sorted(((r["rank"], r["path"]) for r in got if r["kind"] == "level"), reverse=True)
        family.hits = [r["path"] for r in got if r["kind"] == "hits"]
        return family

    def _commit(self) -> None:
        self.version += 1
        rows = [(self.version, self.min_len, "level", r, p) for r, p in self.levels] + [(self.version, self.min_len, "hits", 0, p) for p in self.hits]
        self.spark.createDataFrame(rows, self._STATE).coalesce(1).write.mode("append").parquet(f"{self.folder}/state")

    def _write(self, rows: DataFrame, name: str) -> str:
        path = f"{self.folder}/{name}-{uuid.uuid4().hex}"
        rows.write.parquet(path)
        return path

    def _array(self, rows: DataFrame) -> str:
        order = ("head", "f", "doc_id", "lo")  # the tail splits a head that very many suffixes share
        return self._write(rows.repartitionByRange(shuffle_width(self.spark), *order).sortWithinPartitions(*order), "array")

    def _read(self, path: str) -> DataFrame:
        return self.spark.read.schema(_INDEX).parquet(path)

    def add(self, docs: DataFrame) -> DataFrame:
        """Index a batch of documents; returns the heads that it repeats, inside itself or from a level, with
        how many suffixes have them there."""
        fresh = materialise(sparse_suffixes(docs, self.min_len), "suffix-batch")
        path = self._array(fresh)
        release(fresh)
        counted = lambda p: self._read(p).groupBy("head").agg(F.count("*").alias("n"))
        names = counted(path)
        found = names.where("n > 1")
        for _, level in self.levels:
            found = found.unionByName(names.join(counted(level).withColumnRenamed("n", "k"), "head").select("head", (F.col("n") + F.col("k")).alias("n")))
        self.hits.append(self._write(found.groupBy("head").agg(F.max("n").alias("n")), "hits"))
        rank, old = 0, []
        while self.levels and self.levels[-1][0] == rank:
            old += [self.levels.pop()[1], path]
            path = self._array(self._read(old[-2]).unionByName(self._read(old[-1])))
            rank += 1
        self.levels.append((rank, path))
        self._commit()
        for p in old:
            remove(self.spark, p)
        return self.spark.read.schema("head binary, n long").parquet(self.hits[-1])

    def suffixes(self) -> DataFrame:
        return self.spark.read.schema(_INDEX).parquet(*(p for _, p in self.levels))

    def candidates(self) -> DataFrame:
        """Suffixes whose head occurs more than once in the family."""
        hits = self.spark.read.schema("head binary, n long").parquet(*self.hits).groupBy("head").agg(F.sum("n").alias("n"))
        hits = materialise(hits, "suffix-hits")
        return split_join(self.suffixes(), hits, ["head"], "n", "left_semi")


def _contexts(min_len: int):
    def cut(batches):
        for batch in batches:
            text = batch.column("text").cast(pa.binary())
            out = []
            for i, runs in enumerate(batch.column("runs").to_pylist()):
                data = text[i].as_py()
                out += [(r["kh"], r["f"], r["n"], r["lo"] - r["m"], r["hi"] - r["m"], data[r["lo"] : r["hi"] + min_len]) for r in runs]
            yield pa.RecordBatch.from_arrays([pa.array([x[j] for x in out], t) for j, t in enumerate((pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64(), pa.binary()))], ["kh", "f", "n", "rl", "rh", "ctx"])

    return cut


def _split_blocks(size: int, parent: int | None, min_len: int):
    top = min_len - GRAM  # offsets of windows before their anchor: 0..top after a shift

    def emit(batches):
        for batch in batches:
            rows = []
            for r in batch.to_pylist():
                rl, rh, ctx = r["rl"], r["rh"], r["ctx"]
                left, right = rl + top, rh + top
                state = r["blocks"] or []
                for block, weight in ((b["blk"], b["n"]) for b in state):
                    span = (0, top) if parent is None else (block * parent, min(block * parent + parent - 1, top))
                    for j in range(max(span[0], left) // size, min(span[1], right) // size + 1):
                        ja, jb = j * size, min(j * size + size - 1, top)
                        a, b = max(ja, left), min(jb, right)
                        if a > b or jb < span[0] or ja > span[1]:
                            continue
                        core = ctx[jb - left : ja - left + min_len]
                        union = ctx[a - left : b - left + min_len]
                        rows.append((r["kh"], r["f"], weight, j, _digest(core, _salt(j, size)), _digest(union, _salt(a, b, 1)), a, b))
            yield pa.RecordBatch.from_arrays([pa.array([x[j] for x in rows], pa.binary() if j == 1 else pa.int64()) for j in range(8)], ["kh", "f", "n", "blk", "ch", "u", "a", "b"])

    return emit


def indexed(docs: DataFrame, min_len: int, n_batches: int) -> SuffixFamily:
    """A family of its own for the documents, which arrive in batches."""
    family = SuffixFamily(docs.sparkSession, min_len)
    for i in range(n_batches):
        family.add(docs.where(F.pmod(F.xxhash64("text"), F.lit(n_batches)) == i))
    return family


def repeat_spans(docs: DataFrame, min_len: int = 400, n_batches: int = 3) -> DataFrame:
    """(doc_id, th, spans): of each document with any, the byte ranges (lo, hi) covered by ``min_len``-byte
    strings that also start elsewhere; ranges may overlap.  ``th`` is the 64-bit hash of the text they lie in.
    Nothing but this table is left in the shared folder."""
    with scratch() as tables:
        family = indexed(docs, min_len, n_batches)
        spans = settle(docs, family).groupBy("doc_id", "th").agg(F.collect_list(F.struct("lo", "hi")).alias("spans"))
        out = materialise(spans, "suffix-spans")
        tables.keep(out)
    remove(docs.sparkSession, family.folder)
    return out


def settle(docs: DataFrame, family: SuffixFamily) -> DataFrame:
    """(doc_id, th, lo, hi) of the documents that the family has indexed."""
    min_len = family.min_len
    cands = materialise(family.candidates().withColumn("kh", F.xxhash64("head")).drop("head"), "suffix-candidates")
    place = F.struct("doc_id", "th", "lo", "m", "hi")
    contents = materialise(cands.groupBy("kh", "f").agg(F.count("*").alias("n"), F.min(place).alias("at")), "suffix-contents")
    again = materialise(contents.where("n > 1").select("kh", "f", "n"), "suffix-again")
    whole = split_join(cands, again, ["kh", "f"], "n", "left_semi").select("doc_id", "th", "lo", (F.col("hi") + min_len).alias("hi"))

    mixed = materialise(contents.groupBy("kh").agg(F.count("*").alias("nd"), F.min("n").alias("least")).where("nd > 1 and least = 1").select("kh", "nd"), "suffix-mixed")
    open_ = materialise(split_join(contents, mixed, ["kh"], "nd", "left_semi"), "suffix-open")
    # The texts around undecided anchors, cut out once.
    runs = open_.select("at.*", "kh", "f", "n").groupBy("doc_id", "th").agg(F.collect_list(F.struct("kh", "f", "n", "m", "lo", "hi")).alias("runs"))
    around = keyed(docs).join(runs.withColumnRenamed("doc_id", "_d").withColumnRenamed("th", "_t"), (F.col("th") == F.col("_t")) & F.col("doc_id").eqNullSafe(F.col("_d")))
    ctx = materialise(around.select("text", "runs").mapInArrow(lean(_contexts(min_len)), "kh long, f binary, n long, rl long, rh long, ctx binary"), "suffix-contexts")

    top = min_len - GRAM
    active = open_.select("kh", "f", F.lit(0).cast("long").alias("blk"), "n")
    parent, partial = None, None
    for size in LADDER:
        blocks = active.groupBy("kh", "f").agg(F.collect_set(F.struct("blk", "n")).alias("blocks"))
        rows = ctx.select("kh", "f", "rl", "rh", "ctx").join(blocks, ["kh", "f"])
        rows = materialise(rows.mapInArrow(lean(_split_blocks(size, parent, min_len)), "kh long, f binary, n long, blk long, ch long, u long, a long, b long"), "suffix-blocks")
        same = materialise(rows.groupBy("kh", "blk", "ch", "u").agg(F.sum("n").alias("total"), F.min("f").alias("f")), "suffix-same")
        yes = rows.where("n = 1").join(same.where("total > 1").select("kh", "blk", "ch", "u"), ["kh", "blk", "ch", "u"], "left_semi").select("kh", "f", "a", "b")
        partial = yes if partial is None else partial.unionByName(yes)
        if size > 1:
            core = ["kh", "blk", "ch"]
            again = materialise(same.groupBy(*core).agg(F.count("*").alias("nd"), F.min("total").alias("least")).where("nd > 1 and least = 1").select(*core, "nd"), "suffix-again")
            active = materialise(split_join(same, again, core, "nd", "left_semi").select("kh", "f", "blk", F.col("total").alias("n")), "suffix-active")
        parent = size
    where = open_.where("n = 1").select("kh", "f", "at.doc_id", "at.th", "at.m")
    parts = partial.join(where, ["kh", "f"]).select("doc_id", "th", (F.col("m") + F.col("a") - top).alias("lo"), (F.col("m") + F.col("b") - top + min_len).alias("hi"))
    return whole.unionByName(parts)


def merge_spans(spans) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def _kept(data: bytes, spans: list[tuple[int, int]]) -> bytes:
    parts, at = [], 0
    for a, b in spans:
        parts.append(data[at:a])
        at = b
    parts.append(data[at:])
    return b"".join(parts)


_SPANS, _TH, _DOC = "_suffix_spans", "_suffix_th", "_suffix_doc"


def _with_spans(docs: DataFrame, min_len: int, n_batches: int, row: list[str]) -> DataFrame:
    spans = repeat_spans(docs, min_len, n_batches).select(F.col("doc_id").alias(_DOC), F.col("th").alias(_TH), F.col("spans").alias(_SPANS))
    return docs.join(spans, (F.xxhash64(docs["text"]) == F.col(_TH)) & docs["doc_id"].cast("long").eqNullSafe(F.col(_DOC)), "left").select(*(docs[c] for c in row), _SPANS)


#: Strings of SHARED bytes are compared where they start at an anchor, the leftmost least gram of REACH ones.
SHARED, REACH = 192, 64
#: Any repeat of this length has such a string in it, at the same place.
SURE = SHARED + REACH
_RECORD = np.dtype([("h", "<u8"), ("g", "<u8"), ("pos", "<i4"), ("row", "<u4"), ("open", "u1")])
_REPORT = "n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def shared_anchors(buffer: bytes, spans: list[tuple[int, int]]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Anchors in ``buffer`` that a string of SHARED bytes of the same text follows, the span each lies in, and
    the two 64-bit hashes of that string."""
    n, reach = len(buffer), GRAM + REACH - 1
    none = (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.uint64), np.empty(0, np.uint64))
    if n < SHARED:
        return none
    with np.errstate(over="ignore"):
        total, down = _sums(buffer)
        grams = _mix((total[GRAM:] - total[:-GRAM]) * down[: n - GRAM + 1])
        low = np.uint64((1 << 24) - 1)
        least = _sliding_min((grams & ~low) | np.arange(len(grams), dtype=np.uint64), REACH)
        inside = np.zeros(n + 2, np.int8)
        for a, b in spans:
            if b - a >= SHARED:
                inside[a] += 1
                inside[b - reach + 1] -= 1
        m = (least[np.cumsum(inside)[: len(least)] > 0] & low).astype(np.int64)
        if not len(m):
            return none
        m = m[np.concatenate([[True], m[1:] != m[:-1]])]
        own = np.searchsorted(np.array([a for a, _ in spans], np.int64), m, side="right") - 1
        fits = m + SHARED <= np.array([b for _, b in spans], np.int64)[own]
        m, own = m[fits], own[fits]
        other, back = _sums(buffer, 1)
        h, g = (_mix((t[m + SHARED] - t[m]) * d[m]) for t, d in ((total, down), (other, back)))
    return m, own, h, g


def _records(rows: list[tuple[int, bytes, list[tuple[int, int]]]]) -> np.ndarray:
    """Records of the anchors of (row, text, removed spans); closed are those whose string is removed whole."""
    out, parts, spans, owners, cuts, size = [], [], [], [], [], 0

    def flush():
        m, own, h, g = shared_anchors(b"".join(parts), spans)
        rec = np.empty(len(m), _RECORD)
        lo, hi = (np.array([c[i] for c in cuts], np.int64) for i in (0, 1))
        at = np.searchsorted(lo, m, side="right") - 1
        rec["h"], rec["g"], rec["open"] = h, g, (at < 0) | (m + SHARED > (hi[at] if len(hi) else 0))
        rec["row"] = np.array([i for i, _ in owners], np.uint32)[own]
        rec["pos"] = m + np.array([a - s for (_, a), (s, _) in zip(owners, spans)], np.int64)[own]
        out.append(rec)
        for x in (parts, spans, owners, cuts):
            x.clear()

    for i, data, removed in rows:
        # a text longer than a chunk goes in pieces that overlap by all but one byte of a sure repeat
        for a in range(0, max(1, len(data) - SURE + 1), CHUNK) if len(data) >= SHARED else ():
            piece = data[a : a + CHUNK + SURE - 1]
            parts.append(piece)
            owners.append((i, a))
            cuts += [(max(lo - a, 0) + size, min(hi - a, len(piece)) + size) for lo, hi in removed if lo < a + len(piece) and hi > a]
            spans.append((size, size + len(piece)))
            size += len(piece)
            if size >= CHUNK // 4:
                flush()
                size = 0
    if parts:
        flush()
    rec = np.concatenate(out) if out else np.empty(0, _RECORD)
    if any(len(data) > CHUNK for _, data, _ in rows):  # pieces of one text may share anchors
        rec = rec[np.unique(rec[["row", "pos"]], return_index=True)[1]]
    return rec


def _report_row(data: bytes, merged: list[tuple[int, int]]) -> tuple[int, int, int, str]:
    kept = _kept(data, merged)
    return len(data), len(data) - len(kept), len(merged), hashlib.sha256(kept).hexdigest()


def shared_report(docs: DataFrame, min_len: int = 400, n_batches: int = 3) -> DataFrame:
    """``repeats_report`` and n_shared: the bytes covered by removed strings or by strings of SHARED bytes that
    start at an anchor and also start elsewhere, same document included.  Every repeat of SURE bytes shows."""
    width = shuffle_width(docs.sparkSession)
    kind = dict(docs.dtypes)["doc_id"]
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "uid", "cut", "part", "records"]

    def scan(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            out, todo = [], []
            for i, (data, spans) in enumerate(zip(texts(batch), batch.column(_SPANS).to_pylist())):
                data = data or b""
                merged = merge_spans((s["lo"], s["hi"]) for s in spans or ())
                out.append((*_report_row(data, merged), np.array(merged, "<i8").tobytes()))
                todo.append((i, data, merged))
            n, uid = len(out), batch.column("uid")
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())
            report = [pa.array([x[j] for x in out], t) for j, t in enumerate(kinds)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *report[:4], uid, report[4], pa.nulls(n, pa.int32()), pa.nulls(n, pa.binary())], names)
            rec = _records(todo)
            part = (rec["h"] % np.uint64(width)).astype(np.int32)
            order = np.argsort(part, kind="stable")
            rec, (parts, first) = rec[order], np.unique(part[order], return_index=True)
            blobs, k = [x.tobytes() for x in np.split(rec, first[1:])] if len(rec) else [], len(parts)
            empty = [pa.nulls(k, t) for t in (batch.schema.field("doc_id").type, *kinds[:4])]
            yield pa.RecordBatch.from_arrays([*empty, pa.array([uid[0].as_py()] * k, pa.int64()), pa.nulls(k, pa.binary()), pa.array(parts, pa.int32()), pa.array(blobs, pa.binary())], names)

    def again(batches):
        recs, base = [], []
        for batch in batches:
            for first, blob in zip(batch.column("uid").to_pylist(), batch.column("records")):
                recs.append(np.frombuffer(blob.as_py(), _RECORD))
                base.append(np.full(len(recs[-1]), first, np.int64))
        if not recs:
            return
        rec, uid = np.concatenate(recs), np.concatenate(base)
        recs.clear()
        order = np.lexsort((rec["g"], rec["h"]))
        same = (rec["h"][order][1:] == rec["h"][order][:-1]) & (rec["g"][order][1:] == rec["g"][order][:-1])
        hit = order[np.concatenate([same, [False]]) | np.concatenate([[False], same])]
        hit = hit[rec["open"][hit] == 1]
        for a in range(0, len(hit), 100_000):
            at = hit[a : a + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(uid[at] + rec["row"][at]), pa.array(rec["pos"][at])], ["uid", "pos"])

    def finish(batches):
        for batch in batches:
            total = []
            for removed, cut, pos in zip(batch.column("n_removed").to_pylist(), batch.column("cut").to_pylist(), batch.column("pos").to_pylist()):
                if pos:
                    spans = np.frombuffer(cut, "<i8").reshape(-1, 2).tolist() + [[p, p + SHARED] for p in pos]
                    removed = sum(b - a for a, b in merge_spans(spans))
                total.append(removed)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names[:5]), pa.array(total, pa.int64())], [*names[:5], "n_shared"])

    with scratch() as tables:
        rows = _with_spans(docs.select("doc_id", "text"), min_len, n_batches, ["doc_id", "text"]).withColumn("uid", F.monotonically_increasing_id())
        scanned = materialise(rows.mapInArrow(lean(scan), f"doc_id {kind}, {_REPORT}, uid long, cut binary, part int, records binary"), "suffix-records")
        dealt = scanned.where("part is not null").select("part", "uid", "records").repartition(width, "part")
        hits = dealt.drop("part").mapInArrow(lean(again), "uid long, pos int")
        hits = materialise(hits.groupBy("uid").agg(F.collect_list("pos").alias("pos")), "suffix-shared")
        tables.keep(scanned, hits)
    out = scanned.where("part is null").drop("part", "records").join(hits, "uid", "left")
    return out.mapInArrow(lean(finish), f"doc_id {kind}, {_REPORT}, n_shared long")


def repeats_report(docs: DataFrame, min_len: int = 400, n_batches: int = 3) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for every document."""
    rows = _with_spans(docs.select("doc_id", "text"), min_len, n_batches, ["doc_id", "text"])

    def report(batches):
        for batch in batches:
            out = []
            for data, spans in zip(texts(batch), batch.column(_SPANS).to_pylist()):
                data = data or b""
                out.append(_report_row(data, merge_spans((s["lo"], s["hi"]) for s in spans or ())))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array([x[j] for x in out], pa.int64()) for j in range(3)), pa.array([x[3] for x in out], pa.string())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return rows.mapInArrow(lean(report), f"doc_id {dict(docs.dtypes)['doc_id']}, {_REPORT}")


def remove_repeats(docs: DataFrame, min_len: int = 400, n_batches: int = 3) -> DataFrame:
    """The documents with repeats cut out of ``text`` (a character cut in two is dropped) and, where
    there is such a column, n_chars brought up to date; a document with nothing left goes."""
    columns = docs.columns
    rows = _with_spans(docs, min_len, n_batches, columns)

    def cut(batches):
        for batch in batches:
            out = []
            for data, spans in zip(texts(batch), batch.column(_SPANS).to_pylist()):
                out.append(_kept(data, merge_spans((s["lo"], s["hi"]) for s in spans)).decode("utf-8", "ignore") if spans else None if data is None else data.decode("utf-8"))
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.string()) if c == "text" else batch.column(c) for c in columns], columns)

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    done = rows.mapInArrow(lean(cut), fields)
    if "n_chars" in columns:
        done = done.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(*columns)
    return done.where("text is null or text <> ''")
