"""WARC writing, and a reader that salvages damaged archives.

Writing: payload digests find equal payloads by aggregation (one row a digest reaches the shuffle from
each task); the record with the least page_id is the response and the others become revisit records.
Files are written by executors to a shared folder under names of the attempt's own; the manifest, which
Spark commits with the attempts that count, lists those that belong to the archive, and readers that are
given it open no other.  Each record is a gzip member of its own.

Reading: members and records are checked (gzip CRC, header, Content-Length, block digest).  After a failed
check the reader searches for the next place where a member or a version line is valid, goes on from there,
and logs the skipped bytes as a quarantined gap.  The same search runs on the bytes inside a member, also on
what a cut or corrupt member still gives, so one bad record does not take the others of its member along.
Inside a corrupt member (unlike a cut one) only records with a block digest are kept, as nothing else tells
that their bytes are right.

Cases: a null html is an empty payload; payloads under ``min_bytes`` are never revisits; rows of one page
with different payloads are told apart by the payload; of rows that repeat page and payload one is the
response (that with the least url, if they are its least page), the others revisit that page; a null page_id
counts as the largest (alone with its payload it is a response); empty tables give no archive and an empty
result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
import uuid
import zlib
from dataclasses import dataclass

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh_dir, lean, materialise, shuffle_width, split_join

#: fixed values of the format
VERSION = b"WARC/1.1\r\n"
GZIP = b"\x1f\x8b\x08"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
EPOCH = "1970-01-01T00:00:00Z"
ROTATE = 16 << 20
_RECORDS = "archive string, start long, stop long, record_type string, record_id string, refers_to string, uri string, payload_digest string, payload_bytes long, payload binary"
_GAPS = "archive string, start long, stop long, reason string"


# ---- one record -------------------------------------------------------------------------------


def build_record(page_id, uri: str | None, payload: bytes, refers_to=None) -> bytes:
    """An uncompressed record; with ``refers_to`` a revisit, whose block is the HTTP header only."""
    digest = hashlib.sha256(payload).hexdigest()
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    head = [
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: <urn:page:{page_id}>",
        f"WARC-Date: {EPOCH}",
        f"WARC-Payload-Digest: sha256:{digest}",
        f"WARC-Block-Digest: sha256:{hashlib.sha256(block).hexdigest()}",
        "Content-Type: application/http; msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    if uri:
        head.append("WARC-Target-URI: " + re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", uri))
    if refers_to is not None:
        head += [f"WARC-Profile: {REVISIT_PROFILE}", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    return VERSION + "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def compress(record: bytes, level: int = 1) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(record) + z.flush()


@dataclass
class Record:
    start: int
    stop: int
    headers: dict[str, str]
    block: bytes


@dataclass
class Gap:
    start: int
    stop: int
    reason: str


class Damaged(ValueError):
    pass


def parse_record(data: bytes, at: int = 0) -> tuple[dict[str, str], bytes, int]:
    """Headers, block and end of the record at ``at``; Damaged if any check fails."""
    if not re.compile(rb"WARC/1\.[01]\r\n").match(data, at):
        raise Damaged("no version line")
    end = data.find(b"\r\n\r\n", at)
    if end < 0:
        raise Damaged("headers do not end")
    headers = {}
    for line in data[at:end].split(b"\r\n")[1:]:
        name, colon, value = line.partition(b":")
        if not colon:
            raise Damaged("bad header line")
        headers[name.decode("latin-1").lower()] = value.strip().decode("utf-8", "replace")
    if not headers.get("content-length", "").isdigit():
        raise Damaged("no content length")
    first, n = end + 4, int(headers["content-length"])
    block = data[first : first + n]
    if len(block) < n or data[first + n : first + n + 4] != b"\r\n\r\n":
        raise Damaged("block does not end where its length says")
    want = headers.get("warc-block-digest", "")
    if want.startswith("sha256:") and want[7:] != hashlib.sha256(block).hexdigest():
        raise Damaged("block digest differs")
    return headers, block, first + n + 4


_STEP = 1 << 13
_VERSION_LINE = re.compile(rb"WARC/1\.[01]\r\n")


def _member(data: bytes, at: int) -> tuple[bytes, int, str]:
    """The gzip member at ``at``, its end, and an error or ""; zlib checks CRC and length.  With an error,
    what could be inflated, and where reading ended."""
    z, parts, k = zlib.decompressobj(31), [], at
    view = memoryview(data)
    try:
        while not z.eof and k < len(data):  # in pieces: what follows the member is never copied as a whole
            parts.append(z.decompress(view[k : k + _STEP]))
            k = min(len(data), k + _STEP)
    except zlib.error as e:
        return b"".join(parts) + _last_bytes(view, at, k), min(len(data), k + _STEP), f"gzip: {e}"
    if not z.eof:
        return b"".join(parts), k, "gzip: member is cut off"
    return b"".join(parts), k - len(z.unused_data), ""


def _last_bytes(view: memoryview, at: int, k: int) -> bytes:
    """What the piece at ``k``, in which a member turns out corrupt, gives before that, byte by byte."""
    z, parts = zlib.decompressobj(31), []
    for p in range(at, k, _STEP):
        z.decompress(view[p : p + _STEP])
    try:
        for p in range(k, min(len(view), k + _STEP)):
            parts.append(z.decompress(view[p : p + 1]))
    except zlib.error:
        pass
    return b"".join(parts)


def _inside(inner: bytes, corrupt: bool) -> tuple[list[tuple[dict[str, str], bytes]], list[tuple[int, int, str]]]:
    """Records in a member's bytes that pass their checks, and the ranges of inner bytes that belong to none."""
    found, lost, k = [], [], 0
    bad_from, reason = None, ""
    while k < len(inner):
        try:
            headers, block, stop = parse_record(inner, k)
            if corrupt and not headers.get("warc-block-digest", "").startswith("sha256:"):
                raise Damaged("no block digest in a corrupt member")
        except Damaged as e:
            if bad_from is None:
                bad_from, reason = k, str(e)
            m = _VERSION_LINE.search(inner, k + 1)
            k = m.start() if m else len(inner)
            continue
        if bad_from is not None:
            lost.append((bad_from, k, reason))
            bad_from = None
        found.append((headers, block))
        k = stop
    if bad_from is not None:
        lost.append((bad_from, len(inner), reason))
    return found, lost


def salvage(data: bytes) -> tuple[list[Record], list[Gap]]:
    """All records that pass their checks, and the byte ranges that belong to none; a range inside a member
    is told in the reason, with the member's own range."""
    records: list[Record] = []
    gaps: list[Gap] = []
    at, n = 0, len(data)
    bad_from, reason = None, ""
    start_of = re.compile(rb"\x1f\x8b\x08|WARC/1\.[01]\r\n")
    until, known = 0, []  # records that a broken member gave, whose bytes may also lie there uncompressed
    while at < n:
        try:
            if data.startswith(GZIP, at):
                inner, stop, error = _member(data, at)
                inside, lost = _inside(inner, bool(error) and "cut off" not in error)
                found = [Record(at, stop, headers, block) for headers, block in inside]
                inner_gaps = [Gap(at, stop, f"inner bytes {a} to {b}: {why}") for a, b, why in lost]
                if error and found:
                    records += found
                    gaps += inner_gaps
                    until, known = stop, inside
                if error or not found:
                    raise Damaged(error or (lost[0][2] if lost else "empty member"))
            else:
                headers, block, stop = parse_record(data, at)
                found = [] if at < until and (headers, block) in known else [Record(at, stop, headers, block)]
                inner_gaps = []
        except Damaged as e:
            if bad_from is None:
                bad_from, reason = at, str(e)
            m = start_of.search(data, at + 1)
            at = m.start() if m else n
            continue
        if bad_from is not None:
            gaps.append(Gap(bad_from, at, reason))
            bad_from = None
        records += found
        gaps += inner_gaps
        at = stop
    if bad_from is not None:
        gaps.append(Gap(bad_from, n, reason))
    return records, gaps


def _payload(record: Record) -> tuple[bytes | None, int]:
    """Payload (None for revisits) and its full length, which a revisit's HTTP header still tells."""
    head, _, body = record.block.partition(b"\r\n\r\n")
    m = re.search(rb"(?i)content-length:\s*(\d+)", head)
    if record.headers.get("warc-type") == "revisit":
        return None, int(m[1]) if m else 0
    return body, len(body)


def _name(value: str | None) -> str | None:
    m = re.fullmatch(r"<urn:page:(.*)>", value or "")
    return m[1] if m else None


# ---- tables and archives ----------------------------------------------------------------------


def _payload_key() -> Column:
    return F.unhex(F.sha2(F.coalesce("html", F.lit("")), 256))


def revisits(pages: DataFrame, min_bytes: int = 100) -> tuple[DataFrame, DataFrame]:
    """(page_id, digest, refers_to) of the payloads that another page of lesser id has, and (page_id, digest)
    that stand on several rows."""
    narrow = pages.select("page_id", _payload_key().alias("digest"), F.coalesce(F.octet_length("html"), F.lit(0)).alias("size")).where(F.col("size") >= min_bytes)
    rows = materialise(narrow.groupBy("page_id", "digest").agg(F.count("*").alias("copies")), "warc-payloads")
    first = materialise(rows.groupBy("digest").agg(F.min("page_id").alias("refers_to"), F.count("*").alias("k")).where("k > 1 and refers_to is not null"), "warc-first")
    # one payload may be on very many pages
    back = split_join(rows, first, ["digest"], "k").where("page_id is null or page_id <> refers_to").select("page_id", "digest", "refers_to")
    return back, rows.where("copies > 1").select("page_id", "digest")


def _with_references(pages: DataFrame, min_bytes: int) -> DataFrame:
    """page_id, url, html, refers_to: each row of ``pages`` once."""
    back, again = revisits(pages, min_bytes)
    on = F.col("page_id").eqNullSafe(F.col("_p")) & (F.col("_key") == F.col("_d"))
    key = lambda df: df.withColumnsRenamed({"page_id": "_p", "digest": "_d"})
    rows = pages.select("page_id", "url", "html", _payload_key().alias("_key"))
    joined = rows.join(key(back), on, "left").select("page_id", "url", "html", "_key", "refers_to")
    again = materialise(again, "warc-again")
    if not again.limit(1).count():
        return joined.drop("_key")
    # rows that repeat page and payload, counted by url before any shuffle: the least url of the least page responds
    twice = rows.join(key(again), on, "left_semi").groupBy("page_id", "url", "_key").agg(F.first("html").alias("html"), F.count("*").alias("copies"))
    twice = materialise(twice.join(key(back), on, "left").select("page_id", "url", "html", "_key", "copies", "refers_to"), "warc-twice")
    least = twice.where("refers_to is null and page_id is not null").groupBy("page_id", "_key").agg(F.min(F.struct("url")).alias("least")).select(F.col("page_id").alias("_p"), F.col("_key").alias("_d"), "least")
    twice = twice.join(least, on, "left").withColumn("_n", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))))
    responds = F.col("page_id").isNull() | ((F.col("_n") == 1) & F.col("url").eqNullSafe(F.col("least.url")))
    twice = twice.select("page_id", "url", "html", F.when(F.col("refers_to").isNotNull(), F.col("refers_to")).when(~responds, F.col("page_id")).alias("refers_to"))
    return joined.join(key(again), (F.col("page_id").eqNullSafe(F.col("_p"))) & (F.col("_key") == F.col("_d")), "left_anti").drop("_key").unionByName(twice)


def write_archives(pages: DataFrame, folder: str, min_bytes: int = 100, rotate: int = ROTATE) -> DataFrame:
    """Writes ``pages`` (page_id, url, html) as .warc.gz files under ``folder``, a URI that executors
    reach; returns the manifest (archive, records, bytes)."""
    rows = _with_references(pages, min_bytes)

    def write(batches):
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(folder)
        store.create_dir(root, recursive=True)
        part, turn, held, size, records = TaskContext.get().partitionId(), 0, [], 0, 0
        attempt = uuid.uuid4().hex

        def close():
            nonlocal turn, held, size, records
            path = f"{root}/part-{part:06d}-{turn:04d}-{attempt}.warc.gz"
            with store.open_output_stream(path, compression=None) as out:  # records are members already
                for x in held:
                    out.write(x)
            row = pa.RecordBatch.from_arrays([pa.array([path.rpartition("/")[2]]), pa.array([records], pa.int64()), pa.array([size], pa.int64())], ["archive", "records", "bytes"])
            turn, held, size, records = turn + 1, [], 0, 0
            return row

        for batch in batches:
            html = batch.column("html").cast(pa.large_binary())
            meta = zip(batch.column("page_id").to_pylist(), batch.column("url").to_pylist(), batch.column("refers_to").to_pylist())
            for i, (page, url, ref) in enumerate(meta):
                held.append(compress(build_record(page, url, html[i].as_py() or b"", ref)))
                size += len(held[-1])
                records += 1
                if size >= rotate:
                    yield close()
        if held:
            yield close()

    return materialise(rows.mapInArrow(lean(write), "archive string, records long, bytes long"), "warc-manifest")


def _files(spark: SparkSession, folder: str, manifest: DataFrame | None) -> DataFrame:
    """(archive, content): of the manifest's files, else of all in the folder."""
    if manifest is None:
        return spark.read.format("binaryFile").option("pathGlobFilter", "*.warc.gz").load(folder).select(F.element_at(F.split("path", "/"), -1).alias("archive"), "content")

    def read(batches):
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(folder)
        for batch in batches:
            for name in batch.column("archive").to_pylist():
                with store.open_input_stream(f"{root}/{name}", compression=None) as f:
                    yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([f.read()], pa.binary())], ["archive", "content"])

    # a row for each file of up to ROTATE bytes: dealt out, so that files are read by all tasks
    return manifest.select("archive").repartition(4 * shuffle_width(spark), "archive").mapInArrow(lean(read), "archive string, content binary")


def _scan(with_payload: bool):
    def run(batches):
        for batch in batches:
            names, content = batch.column("archive").to_pylist(), batch.column("content")
            for name, data in zip(names, content):
                rows = []
                for r in salvage(data.as_py())[0]:
                    body, n = _payload(r)
                    digest = r.headers.get("warc-payload-digest", "").removeprefix("sha256:")
                    if body is not None and hashlib.sha256(body).hexdigest() != digest:
                        digest = None
                    rows.append((name, r.start, r.stop, r.headers.get("warc-type"), _name(r.headers.get("warc-record-id")), _name(r.headers.get("warc-refers-to")), r.headers.get("warc-target-uri"), digest, n, body if with_payload else None))
                kinds = (pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], k) for j, k in enumerate(kinds)], [f.split()[0] for f in _RECORDS.split(", ")])

    return run


def read_archives(spark: SparkSession, folder: str, with_payload: bool = True, manifest: DataFrame | None = None) -> DataFrame:
    """The records that pass their checks, of the archives in ``manifest``, else of all under ``folder``."""
    return _files(spark, folder, manifest).mapInArrow(lean(_scan(with_payload)), _RECORDS)


def quarantine(spark: SparkSession, folder: str, manifest: DataFrame | None = None) -> DataFrame:
    """The byte ranges that no record could be read from: archive, start, stop, reason."""

    def run(batches):
        for batch in batches:
            for name, data in zip(batch.column("archive").to_pylist(), batch.column("content")):
                gaps = salvage(data.as_py())[1]
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(gaps), pa.string()), pa.array([g.start for g in gaps], pa.int64()), pa.array([g.stop for g in gaps], pa.int64()), pa.array([g.reason for g in gaps], pa.string())], ["archive", "start", "stop", "reason"])

    return _files(spark, folder, manifest).mapInArrow(lean(run), _GAPS)


def round_trip(pages: DataFrame, min_bytes: int = 100) -> DataFrame:
    """Writes the pages, reads the archives back: page_id, payload_bytes, payload_digest, record_type, refers_to."""
    spark = pages.sparkSession
    folder = fresh_dir(spark, "warc")
    manifest = write_archives(pages, folder, min_bytes)
    kind = dict(pages.dtypes)["page_id"]
    if not manifest.limit(1).count():
        return spark.createDataFrame([], f"page_id {kind}, payload_bytes long, payload_digest string, record_type string, refers_to {kind}")
    got = read_archives(spark, folder, False, manifest)
    return got.select(F.expr(f"try_cast(record_id as {kind})").alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.expr(f"try_cast(refers_to as {kind})").alias("refers_to"))
