"""Media columns: packing texts as sound, sniffing signatures, carving embedded media.

``to_media`` stores each text's bytes, padded with 255 to a positive multiple of 576, losslessly as 8-bit mono
PCM in a WAV file.  ``sniff`` finds magic bytes with one Aho-Corasick pass over a binary column; a
validator per format confirms header structure and declared lengths, so the true type of the column
replaces a declared one and complete media inside other data are carved out with their offsets.
``from_media`` reads the stored file back: it trusts only what the validators confirm.

Cases: null text is empty and gives one block of 255; null media are ``unknown`` with no payload; truncated or lying headers
fail validation and are not carved; equal bytes give equal rows; extra columns are ignored.
"""
from __future__ import annotations

import functools
import struct
import zlib
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame

from runwise.llm.common import arrow_map, text_chunks

BLOCK = 576
SAMPLE_RATE = 8000
CHUNK = 1 << 22
#: Format, magic bytes, their offset within the file.
MAGIC = [
    ("image/png", b"\x89PNG\r\n\x1a\n", 0), ("image/jpeg", b"\xff\xd8\xff", 0), ("image/gif", b"GIF87a", 0), ("image/gif", b"GIF89a", 0),
    ("audio/wav", b"WAVE", 8), ("image/webp", b"WEBP", 8), ("application/pdf", b"%PDF-", 0), ("application/zip", b"PK\x03\x04", 0),
    ("application/gzip", b"\x1f\x8b\x08", 0), ("image/bmp", b"BM", 0), ("audio/flac", b"fLaC", 0), ("audio/ogg", b"OggS", 0)]


def pack_wav(data: bytes) -> bytes:
    """An 8-bit mono PCM file of the samples."""
    pad = b"\0" * (len(data) & 1)
    head = struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + len(data) + len(pad), b"WAVE", b"fmt ", 16, 1, 1, SAMPLE_RATE, SAMPLE_RATE, 1, 8, b"data", len(data))
    return head + data + pad


def _riff(buf: bytes, at: int, kind: bytes) -> int | None:
    if buf[at:at + 4] != b"RIFF" or buf[at + 8:at + 12] != kind or len(buf) < at + 12:
        return None
    size = 8 + struct.unpack_from("<I", buf, at + 4)[0]
    if at + size > len(buf):
        return None
    p, end, seen = at + 12, at + size, set()
    while p + 8 <= end:
        n = struct.unpack_from("<I", buf, p + 4)[0]
        seen.add(bytes(buf[p:p + 4]))
        p += 8 + n + (n & 1)
    ok = p in (end, end + 1) and ({b"fmt ", b"data"} <= seen if kind == b"WAVE" else bool(seen & {b"VP8 ", b"VP8L", b"VP8X"}))
    return size if ok else None


def _png(buf: bytes, at: int) -> int | None:
    p, first = at + 8, True
    while p + 12 <= len(buf):
        n, kind = struct.unpack_from(">I4s", buf, p)
        if p + 12 + n > len(buf) or (first and (kind != b"IHDR" or n != 13)):
            return None
        if zlib.crc32(buf[p + 4:p + 8 + n]) != struct.unpack_from(">I", buf, p + 8 + n)[0]:
            return None
        p, first = p + 12 + n, False
        if kind == b"IEND":
            return p - at
    return None


def _jpeg(buf: bytes, at: int) -> int | None:
    p = at + 2
    while p + 4 <= len(buf) and buf[p] == 0xFF:
        kind = buf[p + 1]
        if kind == 0xD9:
            return p + 2 - at
        n = struct.unpack_from(">H", buf, p + 2)[0]
        if n < 2:
            return None
        p += 2 + n
        if kind == 0xDA:  # entropy-coded data up to a marker that is neither stuffing nor a restart
            while True:
                p = buf.find(b"\xff", p)
                if p < 0 or p + 1 >= len(buf):
                    return None
                if buf[p + 1] == 0 or 0xD0 <= buf[p + 1] <= 0xD7:
                    p += 2
                else:
                    break
    return None


def _gif(buf: bytes, at: int) -> int | None:
    if at + 13 > len(buf):
        return None
    flags, p = buf[at + 10], at + 13
    p += 3 << ((flags & 7) + 1) if flags & 0x80 else 0

    def blocks(p: int) -> int:
        while 0 <= p < len(buf) and buf[p]:
            p += 1 + buf[p]
        return p + 1 if p < len(buf) else -1

    while 0 <= p < len(buf):
        if buf[p] == 0x3B:
            return p + 1 - at
        if buf[p] == 0x21:
            p = blocks(p + 2)
        elif buf[p] == 0x2C and p + 10 < len(buf):
            f = buf[p + 9]
            p = blocks(p + 11 + (3 << ((f & 7) + 1) if f & 0x80 else 0))
        else:
            return None
    return None


def _bmp(buf: bytes, at: int) -> int | None:
    if at + 26 > len(buf):
        return None
    size, zero, start, head = struct.unpack_from("<IIII", buf, at + 2)
    return size if zero == 0 and head in (12, 40, 52, 56, 108, 124) and 14 + head <= start <= size and at + size <= len(buf) else None


def _pdf(buf: bytes, at: int) -> int | None:
    end = buf.find(b"%%EOF", at)
    return end + 5 - at if end >= 0 and buf[at + 5:at + 6].isdigit() else None


def _zip(buf: bytes, at: int) -> int | None:
    end = buf.find(b"PK\x05\x06", at)
    if end < 0 or end + 22 > len(buf):
        return None
    size, start, note = struct.unpack_from("<IIH", buf, end + 12)
    return end + 22 + note - at if start + size == end - at and end + 22 + note <= len(buf) else None


def _gzip(buf: bytes, at: int) -> int | None:
    d = zlib.decompressobj(31)
    try:
        d.decompress(buf[at:])
    except zlib.error:
        return None
    return len(buf) - at - len(d.unused_data) if d.eof else None


def _flac(buf: bytes, at: int) -> int | None:
    """Metadata blocks by their lengths; frames state no length, so a stream that has any runs to the end of the data."""
    if at + 42 > len(buf) or buf[at + 4] & 0x7F or int.from_bytes(buf[at + 5:at + 8]) != 34:
        return None
    p, last = at + 4, False
    while not last:
        if p + 4 > len(buf):
            return None
        last = bool(buf[p] & 0x80)
        p += 4 + int.from_bytes(buf[p + 1:p + 4])
    sync = p + 2 <= len(buf) and buf[p] == 0xFF and buf[p + 1] & 0xFC == 0xF8
    return len(buf) - at if sync else (p - at if p <= len(buf) else None)


def _ogg(buf: bytes, at: int) -> int | None:
    p = at
    while buf[p:p + 4] == b"OggS" and p + 27 <= len(buf) and p + 27 + buf[p + 26] <= len(buf):
        last, segs = buf[p + 5] & 4, buf[p + 26]
        p += 27 + segs + sum(buf[p + 27:p + 27 + segs])
        if p > len(buf):
            return None
        if last:
            return p - at
    return None


VALIDATE: dict[str, Callable[[bytes, int], int | None]] = {
    "image/png": _png, "image/jpeg": _jpeg, "image/gif": _gif, "audio/wav": lambda b, a: _riff(b, a, b"WAVE"), "image/webp": lambda b, a: _riff(b, a, b"WEBP"),
    "application/pdf": _pdf, "application/zip": _zip, "application/gzip": _gzip, "image/bmp": _bmp, "audio/flac": _flac, "audio/ogg": _ogg}


#: Formats whose end is found by a mark: without one further on, none of them is complete.
END_MARK = {"application/pdf": b"%%EOF", "application/zip": b"PK\x05\x06"}


@functools.cache
def automaton():
    import ahocorasick

    a = ahocorasick.Automaton()
    for kind, magic, shift in MAGIC:
        a.add_word(magic.decode("latin-1"), (kind, len(magic), shift))
    a.make_automaton()
    return a


def sniff(buf: bytes) -> list[tuple[int, int, str]]:
    """(start, length, type) of every complete medium that lies in no other of its kind, outermost first; what lies inside one is listed after it.

    Magic bytes inside a confirmed medium of the same type are part of it, so a format whose end is searched for is validated once a medium
    or, where no end follows, once a buffer.
    """
    out, ends, dead = [], {}, set()
    for end, (kind, n, shift) in automaton().iter(buf.decode("latin-1")):
        at = end - n + 1 - shift
        if at < ends.get(kind, 0) or kind in dead:
            continue
        if kind in END_MARK and buf.find(END_MARK[kind], at) < 0:
            dead.add(kind)
        elif size := VALIDATE[kind](buf, at):
            out.append((at, size, kind))
            ends[kind] = at + size
    return sorted(out, key=lambda x: (x[0], -x[1], x[2]))


def outermost(found: list[tuple[int, int, str]]) -> list[tuple[int, int, str]]:
    """Media that lie in no other carved one; the one that is the whole buffer's own (start 0) is no frame for this."""
    out, end = [], 0
    for at, size, kind in found:
        if at and at >= end:
            out.append((at, size, kind))
            end = at + size
    return out


def true_type(found: list[tuple[int, int, str]]) -> str:
    return next((kind for at, _, kind in found if at == 0), "unknown")


def read_wav(buf: bytes) -> bytes | None:
    """Samples of a confirmed 8-bit mono PCM file, else None."""
    if _riff(buf, 0, b"WAVE") is None:
        return None
    p, plain = 12, False
    while p + 8 <= len(buf):
        kind, n = struct.unpack_from("<4sI", buf, p)
        if kind == b"fmt ":
            plain = struct.unpack_from("<HH", buf, p + 8) == (1, 1) and struct.unpack_from("<H", buf, p + 22)[0] == 8
        elif kind == b"data":
            return bytes(buf[p + 8:p + 8 + n]) if plain else None
        p += 8 + n + (n & 1)
    return None


def to_media(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, declared, media): each text stored as sound; declared is the writer's claim."""

    def work(batch):
        for lo, hi in text_chunks(batch, "text", CHUNK):
            raw = [(t or "").encode() for t in batch.column("text").slice(lo, hi - lo).to_pylist()]
            media = [pack_wav(b + b"\xff" * (-len(b) % BLOCK if b else BLOCK)) for b in raw]
            yield pa.RecordBatch.from_arrays([
                batch.column("doc_id").slice(lo, hi - lo), pa.array([len(b) for b in raw], pa.int64()), pa.array(["application/octet-stream"] * len(raw)), pa.array(media, pa.binary())],
                ["doc_id", "n_bytes", "declared", "media"])

    return arrow_map(docs.select("doc_id", "text"), work, "doc_id long, n_bytes long, declared string, media binary")


def inspect_media(media: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, declared, type, payload, media, embedded) of a media column; embedded lists carved media."""

    def work(batch):
        for lo, hi in text_chunks(batch, "media", CHUNK):
            part = batch.slice(lo, hi - lo)
            bufs = [b or b"" for b in part.column("media").to_pylist()]
            found = [sniff(b) for b in bufs]
            kinds = [true_type(f) for f in found]
            inner = [[{"start": a, "length": n, "type": k, "bytes": b[a:a + n]} for a, n, k in outermost(f)] for b, f in zip(bufs, found, strict=True)]
            yield pa.RecordBatch.from_arrays([
                part.column("doc_id"), part.column("n_bytes"), part.column("declared"), pa.array(kinds, pa.string()),
                pa.array([read_wav(b) if k == "audio/wav" else None for b, k in zip(bufs, kinds, strict=True)], pa.binary()), part.column("media"),
                pa.array(inner, pa.list_(pa.struct([("start", pa.int64()), ("length", pa.int64()), ("type", pa.string()), ("bytes", pa.binary())])))],
                ["doc_id", "n_bytes", "declared", "type", "payload", "media", "embedded"])

    return arrow_map(media, work, "doc_id long, n_bytes long, declared string, type string, payload binary, media binary, embedded array<struct<start:long,length:long,type:string,bytes:binary>>")


def query(docs: DataFrame) -> DataFrame:
    from pyspark.sql import functions as F

    out = inspect_media(to_media(docs))
    size = F.octet_length("payload")
    tail = F.expr("substring(payload, greatest(octet_length(payload) - 31, 1), 32)")
    carved = F.array_join(F.transform("embedded", lambda e: F.concat_ws("@", e["type"], e["start"].cast("string"))), "+")
    return out.select(
        "doc_id", "n_bytes", size.cast("long").alias("payload_bytes"), F.sha2("payload", 256).alias("payload_sha256"), F.crc32(tail).alias("tail_crc32"),
        F.octet_length("media").cast("long").alias("media_bytes"), F.sha2("media", 256).alias("media_sha256"),
        F.concat_ws(";", "type", F.concat(F.lit("declared="), F.col("declared")), F.concat(F.lit("seconds="), F.format_string("%.3f", size / SAMPLE_RATE)),
                    F.concat(F.lit("carved="), carved)).alias("feature"))
