"""Media columns: signature sniffing, validation and carving.

An Aho-Corasick automaton finds all magic bytes of a value in one pass; for each hit a format validator
walks the structure (chunk lengths, checksums, end markers) and tells where the medium ends, or that the
hit was chance.  The medium at offset 0 gives the true type, whatever was declared; others inside or
behind it are carved.

``store`` keeps a payload losslessly as 8-bit samples in one of four forms, which its checksum picks: sound
(WAV), sound with an embedded picture of its first samples, an uncompressed picture (BMP) or a compressed
one (PNG).  Half of the values are declared as something else than they are, as crawled media are; reading
goes by the sniffed type alone.

Cases: a null or empty text is padded to one unit; unknown bytes have no type; repeated rows give equal
values; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean

#: fixed values: magic bytes and where in the format they stand
MAGIC = {
    "png": (b"\x89PNG\r\n\x1a\n", 0),
    "gif": (b"GIF8", 0),
    "jpeg": (b"\xff\xd8\xff", 0),
    "wav": (b"WAVE", 8),
    "pdf": (b"%PDF-", 0),
    "zip": (b"PK\x03\x04", 0),
    "gzip": (b"\x1f\x8b\x08", 0),
    "flac": (b"fLaC", 0),
    "ogg": (b"OggS", 0),
    "webp": (b"WEBP", 8),
    "mp4": (b"ftyp", 4),
    "bmp": (b"\x00\x00\x00\x00\x36\x00\x00\x00\x28\x00\x00\x00", 6),
}
MIME = {"png": "image/png", "gif": "image/gif", "jpeg": "image/jpeg", "wav": "audio/wav", "pdf": "application/pdf", "zip": "application/zip", "gzip": "application/gzip", "flac": "audio/flac", "ogg": "audio/ogg", "webp": "image/webp", "mp4": "video/mp4", "bmp": "image/bmp"}


# ---- validators: data, start -> end, or None where the structure does not hold --------------------


def _png(d: bytes, at: int) -> int | None:
    k = at + 8
    first = True
    while k + 12 <= len(d):
        n, name = struct.unpack_from(">I4s", d, k)
        if k + 12 + n > len(d) or (first and (name != b"IHDR" or n != 13)):
            return None
        if zlib.crc32(d[k + 4 : k + 8 + n]) != struct.unpack_from(">I", d, k + 8 + n)[0]:
            return None
        k, first = k + 12 + n, False
        if name == b"IEND":
            return k
    return None


def _gif(d: bytes, at: int) -> int | None:
    if d[at : at + 6] not in (b"GIF87a", b"GIF89a") or at + 13 > len(d):
        return None
    flags = d[at + 10]
    k = at + 13 + (3 << (flags & 7) + 1 if flags & 0x80 else 0)

    def blocks(k: int) -> int | None:
        while k < len(d) and d[k]:
            k += d[k] + 1
        return k + 1 if k < len(d) else None

    while k is not None and k < len(d):
        if d[k] == 0x3B:
            return k + 1
        if d[k] == 0x21:
            k = blocks(k + 2)
        elif d[k] == 0x2C and k + 10 <= len(d):
            local = d[k + 9]
            k = blocks(k + 11 + (3 << (local & 7) + 1 if local & 0x80 else 0))
        else:
            return None
    return None


def _jpeg(d: bytes, at: int) -> int | None:
    k, scan = at + 2, False
    while k + 4 <= len(d):
        if d[k] != 0xFF:
            return None
        mark = d[k + 1]
        if mark == 0xD9:
            return k + 2 if scan else None
        if mark == 0xFF or 0xD0 <= mark <= 0xD7 or mark == 0x01:
            k += 1 if mark == 0xFF else 2
            continue
        n = struct.unpack_from(">H", d, k + 2)[0]
        if n < 2 or mark < 0xC0:
            return None
        k += 2 + n
        if mark == 0xDA:
            scan = True
            while True:
                k = d.find(b"\xff", k)
                if k < 0 or k + 1 >= len(d):
                    return None
                if d[k + 1] and not 0xD0 <= d[k + 1] <= 0xD7:
                    break
                k += 2
            if d[k + 1] == 0xD9:
                return k + 2
    return None


def _riff(kind: bytes, needed: bytes):
    def check(d: bytes, at: int) -> int | None:
        if d[at : at + 4] != b"RIFF" or d[at + 8 : at + 12] != kind:
            return None
        end = at + 8 + struct.unpack_from("<I", d, at + 4)[0]
        if end > len(d):
            return None
        k, seen = at + 12, set()
        while k + 8 <= end:
            name, n = struct.unpack_from("<4sI", d, k)
            seen.add(name[: len(needed)])
            k += 8 + n + n % 2
        return end if k == end and needed in seen else None

    return check


def _bmp(d: bytes, at: int) -> int | None:
    if d[at : at + 2] != b"BM" or at + 54 > len(d):
        return None
    size, width, height, planes, depth = struct.unpack_from("<I", d, at + 2)[0], *struct.unpack_from("<ii", d, at + 18), *struct.unpack_from("<HH", d, at + 26)
    row = (width * depth + 31) // 32 * 4
    return at + size if planes == 1 and depth in (24, 32) and width > 0 and size == 54 + row * abs(height) and at + size <= len(d) else None


def _pdf(d: bytes, at: int) -> int | None:
    if not d[at + 5 : at + 6].isdigit():
        return None
    k = d.find(b"%%EOF", at)
    return k + 5 if k >= 0 and d.rfind(b"startxref", at, k) >= 0 else None


def _zip(d: bytes, at: int) -> int | None:
    k = d.find(b"PK\x05\x06", at)
    while k >= 0 and k + 22 <= len(d):
        size, start, note = struct.unpack_from("<IIH", d, k + 12)
        if at + start + size == k and (not size or d[at + start : at + start + 4] == b"PK\x01\x02") and k + 22 + note <= len(d):
            return k + 22 + note
        k = d.find(b"PK\x05\x06", k + 1)
    return None


def _gzip(d: bytes, at: int) -> int | None:
    z = zlib.decompressobj(31)
    try:
        for k in range(at, len(d), 1 << 16):  # in pieces, so that a bomb is never held as a whole
            piece = d[k : k + (1 << 16)]
            while piece and not z.eof:
                z.decompress(piece, 1 << 20)
                piece = z.unconsumed_tail
            if z.eof:
                return min(len(d), k + (1 << 16)) - len(z.unused_data)
    except zlib.error:
        return None
    return None


def _flac(d: bytes, at: int) -> int | None:
    k = at + 4
    if d[k : k + 1] not in (b"\x00", b"\x80") or d[k + 1 : k + 4] != b"\x00\x00\x22":
        return None
    while k + 4 <= len(d):
        last, n = d[k] & 0x80, int.from_bytes(d[k + 1 : k + 4], "big")
        k += 4 + n
        if last:
            return len(d) if k <= len(d) else None  # frames carry no length: to the end
    return None


def _ogg(d: bytes, at: int) -> int | None:
    k, end = at, None
    while d[k : k + 5] == b"OggS\x00" and k + 27 <= len(d):
        n = d[k + 26]
        stop = k + 27 + n + sum(d[k + 27 : k + 27 + n])
        if stop > len(d):
            break
        k = end = stop
    return end


def _mp4(d: bytes, at: int) -> int | None:
    k, seen = at, set()
    while k + 8 <= len(d):
        n, name = struct.unpack_from(">I4s", d, k)
        if n < 8 or k + n > len(d) or not name.isalnum():
            break
        seen.add(name)
        k += n
    return k if b"ftyp" in seen and (b"moov" in seen or b"mdat" in seen) else None


VALIDATORS = {"png": _png, "gif": _gif, "jpeg": _jpeg, "wav": _riff(b"WAVE", b"fmt "), "webp": _riff(b"WEBP", b"VP8"), "bmp": _bmp, "pdf": _pdf, "zip": _zip, "gzip": _gzip, "flac": _flac, "ogg": _ogg, "mp4": _mp4}


@dataclass(frozen=True)
class Medium:
    kind: str
    start: int
    stop: int


@lru_cache(maxsize=1)
def _automaton():
    import ahocorasick

    a = ahocorasick.Automaton()
    for kind, (magic, offset) in MAGIC.items():
        a.add_word(magic.decode("latin-1"), (kind, len(magic) - 1 + offset))
    a.make_automaton()
    return a


def sniff(data: bytes) -> list[Medium]:
    """All media in ``data`` whose structure holds, by start."""
    found = set()
    for last, (kind, back) in _automaton().iter(data.decode("latin-1")):
        at = last - back
        if at >= 0 and (stop := VALIDATORS[kind](data, at)) is not None:
            found.add(Medium(kind, at, stop))
    return sorted(found, key=lambda m: (m.start, -m.stop, m.kind))


def carve(data: bytes) -> list[tuple[Medium, bytes]]:
    """The media that do not start the value, with their bytes."""
    return [(m, data[m.start : m.stop]) for m in sniff(data) if m.start]


def true_type(data: bytes, declared: str | None = None) -> tuple[str | None, bool]:
    """Type by structure (the declared one where nothing is recognised), and whether it corrects that."""
    for m in sniff(data):
        if m.start == 0:
            return MIME[m.kind], MIME[m.kind] != declared
    return declared, False


def store_as_wav(payload: bytes, rate: int = 8000) -> bytes:
    """8-bit mono PCM; an odd payload gets the format's pad byte, which its length does not count."""
    pad = b"\0" * (len(payload) % 2)
    body = b"WAVE" + struct.pack("<4sIHHIIHH", b"fmt ", 16, 1, 1, rate, rate, 1, 8) + struct.pack("<4sI", b"data", len(payload)) + payload + pad
    return struct.pack("<4sI", b"RIFF", len(body)) + body


def wav_samples(data: bytes) -> bytes:
    """The sample bytes of a WAV value, found through its chunks."""
    k = 12
    while k + 8 <= len(data):
        name, n = struct.unpack_from("<4sI", data, k)
        if name == b"data":
            return data[k + 8 : k + 8 + n]
        k += 8 + n + n % 2
    raise ValueError("no data chunk")


def store_as_bmp(payload: bytes, row: int = 576) -> bytes:
    """24-bit picture, top row first; ``row`` bytes a line, a multiple of 12."""
    height = len(payload) // row
    head = struct.pack("<2sIHHI", b"BM", 54 + len(payload), 0, 0, 54)
    return head + struct.pack("<IiiHHIIiiII", 40, row // 3, -height, 1, 24, 0, len(payload), 0, 0, 0, 0) + payload


def store_as_png(payload: bytes, row: int = 576) -> bytes:
    """8-bit grey picture, a line for each ``row`` bytes."""
    height = len(payload) // row
    lines = np.zeros((height, row + 1), np.uint8)  # each begins with its filter: none
    lines[:, 1:] = np.frombuffer(payload, np.uint8).reshape(height, row)
    chunk = lambda name, data: struct.pack(">I4s", len(data), name) + data + struct.pack(">I", zlib.crc32(name + data))
    head = struct.pack(">IIBBBBB", row, height, 8, 0, 0, 0, 0)
    return MAGIC["png"][0] + chunk(b"IHDR", head) + chunk(b"IDAT", zlib.compress(lines.tobytes(), 1)) + chunk(b"IEND", b"")


def png_samples(data: bytes) -> bytes:
    """The samples of an 8-bit grey PNG with unfiltered lines."""
    k, parts, width = 8, [], 0
    while k + 12 <= len(data):
        n, name = struct.unpack_from(">I4s", data, k)
        if name == b"IHDR":
            width = struct.unpack_from(">I", data, k + 8)[0]
        elif name == b"IDAT":
            parts.append(data[k + 8 : k + 8 + n])
        k += 12 + n
    lines = np.frombuffer(zlib.decompress(b"".join(parts)), np.uint8).reshape(-1, width + 1)
    if lines[:, 0].any():
        raise ValueError("filtered lines")
    return lines[:, 1:].tobytes()


def with_cover(wav: bytes, picture: bytes) -> bytes:
    """A WAV value with a picture in a chunk of its own, before the samples."""
    at = 12 + 8 + struct.unpack_from("<I", wav, 16)[0]  # behind the format chunk
    own = struct.pack("<4sI", b"covr", len(picture)) + picture + b"\0" * (len(picture) % 2)
    return wav[:4] + struct.pack("<I", len(wav) - 8 + len(own)) + wav[8:at] + own + wav[at:]


def store(payload: bytes, unit: int = 576) -> tuple[str, bytes]:
    """(declared type, stored form) of a padded payload; equal payloads, equal values."""
    pick = zlib.crc32(payload)
    if pick % 4 == 0:
        kind, data = "wav", store_as_wav(payload)
    elif pick % 4 == 1:
        kind, data = "wav", with_cover(store_as_wav(payload), store_as_png(payload[:unit], 24))
    elif pick % 4 == 2:
        kind, data = "bmp", store_as_bmp(payload, unit)
    else:
        kind, data = "png", store_as_png(payload, unit)
    wrong = ("application/octet-stream", "text/html", "image/jpeg")[pick // 8 % 3]
    return (wrong if pick // 4 % 2 else MIME[kind]), data


READERS = {"wav": wav_samples, "png": png_samples, "bmp": lambda data: data[54:]}


def padded(data: bytes, unit: int = 576) -> bytes:
    """``data`` and bytes 255 up to a positive multiple of ``unit``."""
    return data + b"\xff" * ((-len(data)) % unit if data else unit)


def store_texts(docs: DataFrame, unit: int = 576) -> DataFrame:
    """doc_id, n_bytes, declared (type), media (binary) for every document: its UTF-8 bytes, padded and stored."""

    def run(batches):
        for batch in batches:
            text = batch.column("text").cast(pa.binary())
            # in slices, so that no output batch is much larger than 16 MB
            i, n = 0, len(text)
            while i < n:
                first, size, sizes, types, media = i, 0, [], [], []
                while i < n and size < 16 << 20:
                    data = text[i].as_py() or b""
                    sizes.append(len(data))
                    declared, value = store(padded(data, unit), unit)
                    types.append(declared)
                    media.append(value)
                    size += len(media[-1])
                    i += 1
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(first, i - first), pa.array(sizes, pa.int64()), pa.array(types, pa.string()), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "declared", "media"])

    kind = dict(docs.dtypes)["doc_id"]
    return docs.select("doc_id", "text").mapInArrow(lean(run), f"doc_id {kind}, n_bytes long, declared string, media binary")


def media_features(stored: DataFrame) -> DataFrame:
    """doc_id, n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature of
    stored values (doc_id, n_bytes, declared, media), each read back from its bytes by its sniffed type."""

    def run(batches):
        for batch in batches:
            out = []
            for declared, value in zip(batch.column("declared").to_pylist(), batch.column("media")):
                data = value.as_py()
                media = sniff(data)
                kind = next((m.kind for m in media if m.start == 0), None)
                corrected = MIME.get(kind, declared)
                payload = READERS[kind](data) if kind in READERS else data
                inside = [m for m in media if m.start]
                x = np.frombuffer(payload, np.uint8)
                feature = f"{corrected};corrected={int(corrected != declared)};samples={len(x)};sum={int(x.sum(dtype=np.int64))};peak={int(x.max())};low={int(x.min())};carved={','.join(f'{m.kind}@{m.start}+{m.stop - m.start}' for m in inside)}"
                out.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(data), hashlib.sha256(data).hexdigest(), feature))
            kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("n_bytes"), *(pa.array([r[j] for r in out], k) for j, k in enumerate(kinds))], ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    kind = dict(stored.dtypes)["doc_id"]
    return stored.mapInArrow(lean(run), f"doc_id {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
