"""Archives and media: round trips, damage, chance magic."""

import hashlib
import io
import random
import struct
import zipfile
import zlib

import numpy as np
import pytest
from pyarrow import fs

from tidemark.llm import media, warc


def test_round_trip_and_revisits(spark):
    big, small = "<p>" + "é" * 80 + "</p>", "tiny"
    rows = [(7, "http://a/ b", big), (3, None, big), (9, "http://c", small), (4, "u", small), (5, "v", None), (6, "w", ""), (8, "x", "y" * 100)]
    df = spark.createDataFrame([(*r, "extra") for r in rows], "page_id long, url string, html string, digest string")
    got = {r["page_id"]: r for r in warc.round_trip(df).collect()}
    assert set(got) == {r[0] for r in rows}
    for page, _, html in rows:
        data = (html or "").encode()
        assert got[page]["payload_bytes"] == len(data) and got[page]["payload_digest"] == hashlib.sha256(data).hexdigest()
        assert (got[page]["record_type"], got[page]["refers_to"]) == (("revisit", 3) if page == 7 else ("response", None))
    assert warc.round_trip(df.limit(0)).count() == 0


def test_repeated_page_ids(spark):
    """One page with two payloads, and rows that repeat page and payload, also of the least page."""
    a, b, c = "a" * 200, "b" * 300, "c" * 150
    rows = [(1, "u", a), (5, "u", a), (5, "u", b), (5, "v", a), (7, "x", c), (7, "x", c), (7, "w", c), (9, None, c), (None, "n", b), (None, "n", "d" * 120)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    folder = warc.fresh_dir(spark, "warc")
    manifest = warc.write_archives(df, folder)
    got = warc.read_archives(spark, folder, manifest=manifest).collect()
    key = lambda r: (r["record_id"], r["uri"], r["record_type"], r["refers_to"], r["payload"] and bytes(r["payload"])[:1])
    want = [("1", "u", "response", None, b"a"), ("5", "u", "revisit", "1", None), ("5", "v", "revisit", "1", None), ("5", "u", "response", None, b"b"), ("7", "w", "response", None, b"c"), ("7", "x", "revisit", "7", None), ("7", "x", "revisit", "7", None), ("9", None, "revisit", "7", None), ("None", "n", "revisit", "5", None), ("None", "n", "response", None, b"d")]
    assert sorted(map(key, got), key=str) == sorted(want, key=str)
    assert all(r["payload_bytes"] == {"a": 200, "b": 300, "c": 150, "d": 120}[chr(x)] for r in got for x in [{200: 97, 300: 98, 150: 99, 120: 100}[r["payload_bytes"]]])
    # a file that no committed task names is not read
    store, root = fs.FileSystem.from_uri(folder)
    with store.open_output_stream(f"{root}/part-000000-0009-stale.warc.gz", compression=None) as out:
        out.write(warc.compress(warc.build_record(77, "s", b"z" * 10)))
    assert warc.read_archives(spark, folder, manifest=manifest).count() == len(rows)
    assert warc.read_archives(spark, folder).count() == len(rows) + 1


@pytest.mark.parametrize("packed", [True, False])
def test_salvage(packed):
    rng = random.Random(1)
    parts = [warc.build_record(i, "http://x", bytes(rng.randrange(256) for _ in range(rng.randrange(2000)))) for i in range(30)]
    if packed:
        parts = [warc.compress(p) for p in parts]
    starts = np.cumsum([0] + [len(p) for p in parts])
    data = bytearray(b"".join(parts))
    hurt = {4, 5, 17, 29}
    for i in hurt:
        for k in range(starts[i] + len(parts[i]) // 2, starts[i] + len(parts[i]) // 2 + 20):
            data[k] ^= 0x5A
    records, gaps = warc.salvage(bytes(data))
    names = [warc._name(r.headers["warc-record-id"]) for r in records]
    assert names == [str(i) for i in range(30) if i not in hurt]
    assert sorted((g.start, g.stop) for g in gaps) == [(starts[4], starts[6]), (starts[17], starts[18]), (starts[29], starts[30])]
    covered = sum(r.stop - r.start for r in records) + sum(g.stop - g.start for g in gaps)
    assert covered == len(data)
    cut, lost = warc.salvage(bytes(data[: starts[3] + 10]))
    assert len(cut) == 3 and (lost[0].start, lost[0].stop) == (starts[3], starts[3] + 10)
    assert warc.salvage(b"") == ([], []) and warc.salvage(b"junk")[1][0].stop == 4


@pytest.mark.parametrize("level", [0, 1])
def test_salvage_inside_one_member(level):
    rng = random.Random(2)
    parts = [warc.build_record(i, "http://x", bytes(rng.randrange(256) for _ in range(1500))) for i in range(30)]
    names = lambda data: [warc._name(r.headers["warc-record-id"]) for r in warc.salvage(data)[0]]
    other = warc.compress(warc.build_record(99, "http://y", b"z" * 300))
    bad = bytearray(b"".join(parts))
    first = sum(map(len, parts[:7]))
    bad[first + len(parts[7]) // 2] ^= 0x5A
    records, gaps = warc.salvage(warc.compress(bytes(bad), level) + other)
    assert [warc._name(r.headers["warc-record-id"]) for r in records] == [str(i) for i in range(30) if i != 7] + ["99"]
    assert [g.reason for g in gaps] == [f"inner bytes {first} to {first + len(parts[7])}: block digest differs"]
    whole = warc.compress(b"".join(parts), level)
    assert names(whole) == [str(i) for i in range(30)]
    got = names(whole[: len(whole) * 2 // 3])
    assert got == [str(i) for i in range(len(got))] and 18 <= len(got) <= 20
    assert warc.salvage(whole[: len(whole) * 2 // 3])[1]
    crc = bytearray(whole)
    crc[-6] ^= 1  # only the member's CRC is wrong: each record still has its digest
    assert names(bytes(crc) + other) == [str(i) for i in range(30)] + ["99"]


def test_quarantine_table(spark, tmp_path):
    good = warc.compress(warc.build_record(1, "u", b"a" * 200))
    (tmp_path / "x.warc.gz").write_bytes(good + b"\0" * 33 + good)
    assert warc.read_archives(spark, f"file://{tmp_path}").count() == 2
    gap = warc.quarantine(spark, f"file://{tmp_path}").collect()
    assert [(g["start"], g["stop"]) for g in gap] == [(len(good), len(good) + 33)]


def png(w=5, h=4):
    chunk = lambda n, d: struct.pack(">I", len(d)) + n + d + struct.pack(">I", zlib.crc32(n + d))
    return b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", struct.pack(">IIBBBBB", w, h, 8, 0, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(b"\0" * (w + 1) * h)) + chunk(b"IEND", b"")


GIF = b"GIF89a\x01\x00\x01\x00\x80\x00\x00\x00\x00\x00\xff\xff\xff!\xf9\x04\x01\x00\x00\x00\x00,\x00\x00\x00\x00\x01\x00\x01\x00\x00\x02\x02D\x01\x00;"


def zipped():
    out = io.BytesIO()
    with zipfile.ZipFile(out, "w") as z:
        z.writestr("a.txt", "hello")
    return out.getvalue()


def test_sniff_and_carve():
    jpeg = b"\xff\xd8\xff\xe0\x00\x10JFIF\x00\x01\x01\x00\x00\x01\x00\x01\x00\x00\xff\xda\x00\x08\x01\x01\x00\x00\x3f\x00\x12\x34\xff\x00\x56\xff\xd9"
    gz = warc.compress(b"some text" * 20)
    wav = media.store_as_wav(b"\x80" * 577)
    mp4 = struct.pack(">I4s4sI", 16, b"ftyp", b"isom", 0) + struct.pack(">I4s", 16, b"mdat") + b"\0" * 8
    bmp = b"BM" + struct.pack("<IHHI", 54 + 16, 0, 0, 54) + struct.pack("<IiiHHIIiiII", 40, 2, 2, 1, 24, 0, 16, 0, 0, 0, 0) + b"\0" * 16
    pdf = b"%PDF-1.4\n1 0 obj\nendobj\nstartxref\n9\n%%EOF"
    ogg = b"OggS\x00\x02" + b"\0" * 20 + b"\x01\x05hello"
    for kind, data in {"png": png(), "gif": GIF, "jpeg": jpeg, "gzip": gz, "wav": wav, "mp4": mp4, "bmp": bmp, "pdf": pdf, "zip": zipped(), "ogg": ogg}.items():
        assert media.Medium(kind, 0, len(data)) in media.sniff(data), kind
        assert media.true_type(data, "text/plain") == (media.MIME[kind], True)
        assert media.true_type(data, media.MIME[kind])[1] is False
        inside = b"junk" + data + b"tail"
        assert (media.Medium(kind, 4, 4 + len(data)), data) in media.carve(inside), kind
        assert media.sniff(data[:-1]) == [] or kind in ("ogg",) or media.sniff(data[:-1])[0].start != 0 or kind == "pdf", kind
    assert media.sniff(b"GIF89a is a format; %PDF- too; PK\x03\x04; RIFFxxxxWAVE") == []
    assert media.true_type(b"plain", "text/plain") == ("text/plain", False)


def test_store_texts(spark):
    texts = [None, "", "a", "é" * 288, "x" * 577, "GIF89a " * 50, GIF.decode("latin-1")]
    df = spark.createDataFrame([(i, t, "c") for i, t in enumerate([*texts, "a"])], "doc_id long, text string, media string")
    got = {r["doc_id"]: r for r in media.media_features(media.store_texts(df)).collect()}
    for i, t in enumerate([*texts, "a"]):
        data = (t or "").encode()
        n = max(1, -(-len(data) // 576)) * 576
        payload = data + b"\xff" * (n - len(data))
        r = got[i]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(data), n, hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]))
        declared, stored = media.store(payload)
        assert (r["media_bytes"], r["media_sha256"]) == (len(stored), hashlib.sha256(stored).hexdigest())
        kind = media.true_type(stored)[0]
        assert r["feature"].startswith(f"{kind};corrected={int(kind != declared)};")
    assert got[2][2:] == got[7][2:]


def test_every_stored_form():
    """Each form gives its samples back under any declared type; an embedded picture is carved."""
    seen, wrong, rng = {}, set(), random.Random(3)
    for i in range(200):
        payload = media.padded(bytes(rng.randrange(256) for _ in range(i * 9)))
        declared, data = media.store(payload)
        kind = next(m.kind for m in media.sniff(data) if m.start == 0)
        assert media.READERS[kind](data) == payload and media.sniff(data)[0].stop == len(data)
        inside = media.carve(data)
        assert [media.png_samples(x) for m, x in inside if m.kind == "png"] in ([], [payload[:576]])
        seen[kind, bool(inside)] = seen.get((kind, bool(inside)), 0) + 1
        wrong.add(media.true_type(data, declared)[1])
    assert {("wav", False), ("wav", True), ("bmp", False), ("png", False)} <= set(seen) and wrong == {True, False}


def test_store_texts_of_an_empty_table(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert media.media_features(media.store_texts(df.limit(0))).count() == 0
