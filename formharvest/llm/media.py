"""Media columns: signature sniffing and carving.

One Aho-Corasick pass over the bytes finds every known magic number; a validator per format then walks
the structure from there (chunks, boxes, blocks, declared sizes, checksums) and returns the object's
length, or rejects the hit. The object at the start of a value gives its true type, which corrects the
declared one; valid objects elsewhere are carved as embedded media (outermost ones, first match first).

Edge cases: a null value has no type and nothing embedded; an empty or unknown value is
``application/octet-stream``; a truncated object isn't valid; equal bytes give equal results; other columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from bisect import bisect_left
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from formharvest.llm._io import ship
from formharvest.llm._text import slices, utf8

UNKNOWN = "application/octet-stream"
BLOCK = 64
RATE = 8000


def _png(b: bytes, at: int) -> int | None:
    i = at + 8
    while i + 12 <= len(b):
        n = int.from_bytes(b[i : i + 4], "big")
        if i + 12 + n > len(b) or zlib.crc32(b[i + 4 : i + 8 + n]) != int.from_bytes(b[i + 8 + n : i + 12 + n], "big"):
            return None
        kind = b[i + 4 : i + 8]
        if i == at + 8 and kind != b"IHDR":
            return None
        i += 12 + n
        if kind == b"IEND":
            return i - at
    return None


def _gif(b: bytes, at: int) -> int | None:
    if at + 13 > len(b):
        return None
    flags, i = b[at + 10], at + 13
    i += 3 << ((flags & 7) + 1) if flags & 128 else 0

    def blocks(i: int) -> int | None:
        while i < len(b):
            if not b[i]:
                return i + 1
            i += 1 + b[i]
        return None

    while i is not None and i < len(b):
        if b[i] == 0x3B:
            return i + 1 - at
        if b[i] == 0x21:
            i = blocks(i + 2)
        elif b[i] == 0x2C and i + 10 <= len(b):
            local = b[i + 9]
            i = blocks(i + 10 + (3 << ((local & 7) + 1) if local & 128 else 0) + 1)
        else:
            return None
    return None


def _jpeg(b: bytes, at: int) -> int | None:
    i, frames = at + 2, 0
    while i + 4 <= len(b):
        if b[i] != 0xFF:
            return None
        marker = b[i + 1]
        if marker == 0xD9:
            return i + 2 - at if frames else None
        if 0xD0 <= marker <= 0xD7 or marker == 0x01:
            i += 2
            continue
        n = int.from_bytes(b[i + 2 : i + 4], "big")
        if n < 2 or i + 2 + n > len(b):
            return None
        frames += marker in (0xC0, 0xC1, 0xC2)
        i += 2 + n
        if marker == 0xDA:
            while i + 1 < len(b) and not (b[i] == 0xFF and b[i + 1] != 0 and not 0xD0 <= b[i + 1] <= 0xD7):
                i = b.find(b"\xff", i + 1 if b[i] == 0xFF else i)
                if i < 0:
                    return None
    return i + 2 - at if frames and b[i : i + 2] == b"\xff\xd9" else None


def _riff(form: bytes) -> Callable[[bytes, int], int | None]:
    def valid(b: bytes, at: int) -> int | None:
        if b[at + 8 : at + 12] != form or at + 12 > len(b):
            return None
        end = at + 8 + int.from_bytes(b[at + 4 : at + 8], "little")
        i = at + 12
        if end > len(b):
            return None
        while i + 8 <= end:
            n = int.from_bytes(b[i + 4 : i + 8], "little")
            i += 8 + n + (n & 1)
        return end - at if i in (end, end + 1) and end > at + 12 else None

    return valid


def _bmp(b: bytes, at: int) -> int | None:
    if at + 30 > len(b):
        return None
    size, zero, offset, header, _, _, planes, bits = struct.unpack_from("<IIIIiiHH", b, at + 2)
    ok = not zero and header in (40, 52, 56, 108, 124) and planes == 1 and bits in (1, 4, 8, 16, 24, 32) and 14 + header <= offset <= size <= len(b) - at
    return size if ok else None


@lru_cache(maxsize=4)
def _places(b: bytes, mark: bytes) -> list[int]:
    """Where a mark stands in a value, found once for all magic numbers of the value."""
    return [m.start() for m in re.finditer(re.escape(mark), b)]


def _from(b: bytes, mark: bytes, at: int) -> int | None:
    """The first place of the mark from ``at`` on."""
    places = _places(b, mark)
    i = bisect_left(places, at)
    return places[i] if i < len(places) else None


def _pdf(b: bytes, at: int) -> int | None:
    if not b[at + 5 : at + 6].isdigit():
        return None
    end, content = _from(b, b"%%EOF", at), _from(b, b" obj", at)
    return end + 5 - at if end is not None and content is not None and content + 4 <= end else None


@lru_cache(maxsize=2)
def _archives(b: bytes) -> dict[int, int]:
    """End record of each archive in a value, by the start that its own offset and size give; the first one counts."""
    out: dict[int, int] = {}
    for end in _places(b, b"PK\x05\x06"):
        if end + 22 <= len(b):
            count, size, offset = struct.unpack_from("<HII", b, end + 10)
            start = end - offset - size
            if count and start >= 0 and b[start + offset : start + offset + 4] == b"PK\x01\x02":
                out.setdefault(start, end)
    return out


def _zip(b: bytes, at: int) -> int | None:
    end = _archives(b).get(at)
    if end is None:
        return None
    length = end + 22 + int.from_bytes(b[end + 20 : end + 22], "little") - at
    return length if at + length <= len(b) else None


def _gzip(b: bytes, at: int) -> int | None:
    engine = zlib.decompressobj(31)
    i = at
    try:
        while i < len(b) and not engine.eof:
            data = b[i : i + 65536]
            i += len(data)
            while data and not engine.eof:
                engine.decompress(data, 1 << 20)
                data = engine.unconsumed_tail
    except zlib.error:
        return None
    return i - len(engine.unused_data) - at if engine.eof else None


def _ogg(b: bytes, at: int) -> int | None:
    i, pages = at, 0
    while b[i : i + 4] == b"OggS" and i + 27 <= len(b):
        n = b[i + 26]
        size = 27 + n + sum(b[i + 27 : i + 27 + n])
        if b[i + 4] or i + size > len(b):
            return None
        last, i, pages = b[i + 5] & 4, i + size, pages + 1
        if last:
            return i - at
    return i - at if pages else None


def _mp4(b: bytes, at: int) -> int | None:
    """``at`` is the place of "ftyp"; the object starts four bytes before."""
    i = at - 4
    if i < 0 or not 16 <= int.from_bytes(b[i : i + 4], "big") <= 256:
        return None
    boxes = 0
    while i + 8 <= len(b):
        n, kind = int.from_bytes(b[i : i + 4], "big"), b[i + 4 : i + 8]
        if n < 8 or not kind.isalnum() or i + n > len(b):
            break
        i, boxes = i + n, boxes + 1
    return i - at + 4 if boxes >= 2 else None


def _flac(b: bytes, at: int) -> int | None:
    if at + 42 > len(b) or b[at + 4] & 127 or int.from_bytes(b[at + 5 : at + 8], "big") != 34:
        return None
    return len(b) - at  # frames have no declared length: to the end of the value


#: magic, media type, place of the magic in the object, validator
FORMATS: tuple[tuple[bytes, str, int, Callable[[bytes, int], int | None]], ...] = (
    (b"\x89PNG\r\n\x1a\n", "image/png", 0, _png),
    (b"GIF87a", "image/gif", 0, _gif),
    (b"GIF89a", "image/gif", 0, _gif),
    (b"\xff\xd8\xff", "image/jpeg", 0, _jpeg),
    (b"RIFF", "audio/wav", 0, _riff(b"WAVE")),
    (b"RIFF", "image/webp", 0, _riff(b"WEBP")),
    (b"RIFF", "video/avi", 0, _riff(b"AVI ")),
    (b"BM", "image/bmp", 0, _bmp),
    (b"%PDF-", "application/pdf", 0, _pdf),
    (b"PK\x03\x04", "application/zip", 0, _zip),
    (b"\x1f\x8b\x08", "application/gzip", 0, _gzip),
    (b"OggS", "audio/ogg", 0, _ogg),
    (b"ftyp", "video/mp4", 4, _mp4),
    (b"fLaC", "audio/flac", 0, _flac),
)

_AUTOMATON: list = []


def automaton():
    if not _AUTOMATON:
        import ahocorasick

        a = ahocorasick.Automaton()
        by_magic: dict[str, list[int]] = {}
        for i, (magic, *_rest) in enumerate(FORMATS):
            by_magic.setdefault(magic.decode("latin-1"), []).append(i)
        for magic, own in by_magic.items():
            a.add_word(magic, (len(magic), own))
        a.make_automaton()
        _AUTOMATON.append(a)
    return _AUTOMATON[0]


def hits(data: bytes) -> list[tuple[int, int]]:
    """(start of the object, format) of every magic number in the bytes."""
    return sorted((last - size + 1 - FORMATS[i][2], i) for last, (size, formats) in automaton().iter(data.decode("latin-1")) for i in formats)


def objects(data: bytes, found: list[tuple[int, int]] | None = None, start: int = 0) -> list[tuple[int, int, str]]:
    """(offset, length, type) of the valid objects from ``start`` on, outermost, in order."""
    out, done = [], start
    for at, i in hits(data) if found is None else found:
        if at < done:
            continue
        _, kind, place, valid = FORMATS[i]
        length = valid(data, at + place)
        if length:
            out.append((at, length, kind))
            done = at + length
    return out


def inner(data: bytes, kind: str) -> tuple[int, int]:
    """(offset, length) of what an audio/wav object carries; the whole object for other types."""
    if kind != "audio/wav":
        return 0, len(data)
    i = 12
    while i + 8 <= len(data):
        n = int.from_bytes(data[i + 4 : i + 8], "little")
        if data[i : i + 4] == b"data":
            return i + 8, n
        i += 8 + n + (n & 1)
    return 0, 0


def sniff_bytes(data: bytes | None, declared: str | None) -> dict:
    """True type, whether it corrects the declared one, the object's length, trailing bytes and embedded objects."""
    if data is None:
        return {"media_type": None, "corrected": False, "length": 0, "trailing": 0, "embedded": []}
    magic = hits(data)
    found = objects(data, magic)
    head = found[0] if found and found[0][0] == 0 else None
    kind = head[2] if head else UNKNOWN
    length = head[1] if head else len(data)
    carved = [x for x in found if x is not head]
    if kind == "audio/wav":  # look inside what it carries, too
        at, size = inner(data[:length], kind)
        own = data[: at + size]
        carved = objects(own, [m for m in magic if at <= m[0] < at + size], at) + carved
    return {"media_type": kind, "corrected": kind != (declared or UNKNOWN), "length": length, "trailing": len(data) - length, "embedded": [{"offset": s, "length": n, "type": k} for s, n, k in carved]}


EMBEDDED = T.ArrayType(T.StructType([T.StructField("offset", T.LongType()), T.StructField("length", T.LongType()), T.StructField("type", T.StringType())]))
SNIFFED = T.StructType([T.StructField("media_type", T.StringType()), T.StructField("corrected", T.BooleanType()), T.StructField("length", T.LongType()), T.StructField("trailing", T.LongType()), T.StructField("embedded", EMBEDDED)])
_ARROW_EMBEDDED = pa.list_(pa.struct([("offset", pa.int64()), ("length", pa.int64()), ("type", pa.string())]))
_ARROW_SNIFFED = [("media_type", pa.string()), ("corrected", pa.bool_()), ("length", pa.int64()), ("trailing", pa.int64()), ("embedded", _ARROW_EMBEDDED)]


def sniff(media: DataFrame, key: str, content: str = "content", declared: str = "declared_type") -> DataFrame:
    """key, media_type, corrected, length, trailing, embedded of each value of a binary column."""
    ship(media.sparkSession)
    source = media.select(F.col(key), F.col(content), F.col(declared).cast("string"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, batch.schema.names[1]):
                rows = [sniff_bytes(b, d) for b, d in zip(part.column(1).to_pylist(), part.column(2).to_pylist(), strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array([r[n] for r in rows], t) for n, t in _ARROW_SNIFFED)], [key, *(n for n, _ in _ARROW_SNIFFED)])

    return source.mapInArrow(run, T.StructType([source.schema[0], *SNIFFED.fields]))


def payload_of(text: str | None) -> bytes:
    """UTF-8 with zeros up to a positive multiple of the block."""
    raw = utf8(text)
    return raw + bytes(-len(raw) % BLOCK or (0 if raw else BLOCK))


def as_wave(payload: bytes) -> bytes:
    """A mono 8-bit PCM file whose samples are the payload."""
    head = b"WAVEfmt " + struct.pack("<IHHIIHH", 16, 1, 1, RATE, RATE, 1, 8) + b"data" + struct.pack("<I", len(payload))
    return b"RIFF" + struct.pack("<I", len(head) + len(payload) + (len(payload) & 1)) + head + payload + bytes(len(payload) & 1)


def store_texts(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, declared_type, content: every text as the samples of an audio object, declared without a type."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                texts = part.column(1).to_pylist()
                content = [as_wave(payload_of(t)) for t in texts]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(utf8(t)) for t in texts], pa.int64()), pa.array([UNKNOWN] * len(texts)), pa.array(content, pa.binary())], ["doc_id", "n_bytes", "declared_type", "content"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n_bytes long, declared_type string, content binary")


FEATURES = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, media_type string, corrected boolean"


def features(stored: DataFrame) -> DataFrame:
    """Reads stored objects back: sniffs, takes out the payload and describes it (see ``FEATURES``)."""
    ship(stored.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "content"):
                rows = []
                for doc, n, declared, content in zip(*(part.column(i).to_pylist() for i in range(4)), strict=True):
                    seen = sniff_bytes(content, declared)
                    at, size = inner(content[: seen["length"]], seen["media_type"])
                    payload = content[at : at + size]
                    share = np.bincount(np.frombuffer(payload, np.uint8), minlength=256) / max(1, size)
                    entropy = float(-(share[share > 0] * np.log2(share[share > 0])).sum())
                    carved = ";".join(f"{e['type']}@{e['offset']}+{e['length']}" for e in seen["embedded"])
                    feature = f"{seen['media_type']}|samples={size}|mean={float(share @ np.arange(256)):.4f}|entropy={entropy:.4f}|embedded={carved}"
                    rows.append((doc, n, size, hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-BLOCK:]), len(content), hashlib.sha256(content).hexdigest(), feature, seen["media_type"], seen["corrected"]))
                types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.bool_()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], [x.split()[0] for x in FEATURES.split(", ")])

    return stored.select("doc_id", "n_bytes", "declared_type", "content").mapInArrow(run, FEATURES)
