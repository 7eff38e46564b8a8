"""Operator 6: what a media column holds, by signature sniffing.

An Aho-Corasick automaton finds the magic bytes of all formats in one pass over a
column's bytes. A format's validator then confirms structure and lengths at each
hit; what it confirms corrects the declared type, and valid media inside other
bytes can be carved out.

For the query, each text is stored as media: one of four containers, chosen by
the payload's checksum, holds the payload as 8-bit samples. The table is written,
read back, sniffed against a declared type that is wrong for some rows, carved
and decoded again.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

UNIT = 64
PNG_MAGIC = b"\x89PNG\r\n\x1a\n"


@dataclass(frozen=True)
class Found:
    kind: str
    offset: int
    size: int
    detail: str


# Validators: the size of a sound file of the format at ``at`` and a short description, or None.


def _png(data: bytes, at: int) -> tuple[int, str] | None:
    p, first = at + 8, True
    detail = ""
    while p + 12 <= len(data):
        size, name = struct.unpack_from(">I4s", data, p)
        if p + 12 + size > len(data) or zlib.crc32(data[p + 4 : p + 8 + size]) != struct.unpack_from(">I", data, p + 8 + size)[0]:
            return None
        if first:
            if name != b"IHDR" or size != 13:
                return None
            width, height, depth, color = struct.unpack_from(">IIBB", data, p + 8)
            if not width or not height:
                return None
            detail, first = f"{width}x{height}x{depth} color {color}", False
        p += 12 + size
        if name == b"IEND":
            return p - at, detail
    return None


def _wav(data: bytes, at: int) -> tuple[int, str] | None:
    if at + 12 > len(data) or data[at + 8 : at + 12] != b"WAVE":
        return None
    end = at + 8 + struct.unpack_from("<I", data, at + 4)[0]
    if end > len(data):
        return None
    p, form, body = at + 12, None, None
    while p + 8 <= end:
        name, size = struct.unpack_from("<4sI", data, p)
        if p + 8 + size > end:
            return None
        if name == b"fmt " and size >= 16:
            form = struct.unpack_from("<HHIIHH", data, p + 8)
        if name == b"data":
            body = size
        p += 8 + size + (size & 1)
    if form is None or body is None or not form[1] or form[5] % 8 or body % (form[1] * form[5] // 8 or 1):
        return None
    return end - at, f"{form[1]} ch {form[2]} Hz {form[5]} bit, {body} bytes"


def _bmp(data: bytes, at: int) -> tuple[int, str] | None:
    if at + 54 > len(data):
        return None
    size, reserved, offset, header, width, height, planes, depth, packing = struct.unpack_from("<IIIIiiHHI", data, at + 2)
    if header < 40 or planes != 1 or depth not in (1, 4, 8, 16, 24, 32) or reserved or packing or width <= 0 or not height:
        return None
    stride = (width * depth + 31) // 32 * 4
    if size > len(data) - at or offset + stride * abs(height) != size or offset < 14 + header:
        return None
    return size, f"{width}x{abs(height)}x{depth}"


def _au(data: bytes, at: int) -> tuple[int, str] | None:
    if at + 24 > len(data):
        return None
    offset, size, coding, rate, channels = struct.unpack_from(">IIIII", data, at + 4)
    if offset < 24 or not 1 <= coding <= 27 or not rate or not channels or at + offset + size > len(data):
        return None
    return offset + size, f"{channels} ch {rate} Hz coding {coding}, {size} bytes"


def _gif(data: bytes, at: int) -> tuple[int, str] | None:
    if data[at + 3 : at + 6] not in (b"87a", b"89a") or at + 13 > len(data):
        return None
    width, height, flags = struct.unpack_from("<HHB", data, at + 6)
    p = at + 13 + (3 << ((flags & 7) + 1) if flags & 128 else 0)

    def blocks(p: int) -> int | None:
        while p < len(data) and data[p]:
            p += 1 + data[p]
        return p + 1 if p < len(data) else None

    while p is not None and p < len(data):
        if data[p] == 0x3B:
            return p + 1 - at, f"{width}x{height}"
        if data[p] == 0x21:
            p = blocks(p + 2)
        elif data[p] == 0x2C and p + 10 < len(data):
            own = data[p + 9]
            p = blocks(p + 10 + (3 << ((own & 7) + 1) if own & 128 else 0) + 1)
        else:
            return None
    return None


def _jpeg(data: bytes, at: int) -> tuple[int, str] | None:
    p, detail = at + 2, ""
    while p + 4 <= len(data):
        if data[p] != 0xFF:
            return None
        mark, size = data[p + 1], struct.unpack_from(">H", data, p + 2)[0]
        if mark in (0xD8, 0x00) or size < 2 or p + 2 + size > len(data):
            return None
        if 0xC0 <= mark <= 0xCF and mark not in (0xC4, 0xC8, 0xCC) and size >= 8:
            height, width = struct.unpack_from(">HH", data, p + 5)
            detail = f"{width}x{height}"
        p += 2 + size
        if mark == 0xDA:  # entropy-coded bytes up to the next marker that isn't stuffing or a restart
            while (p := data.find(b"\xff", p)) >= 0 and p + 1 < len(data):
                if data[p + 1] == 0xD9:
                    return (p + 2 - at, detail) if detail else None
                if data[p + 1] and not 0xD0 <= data[p + 1] <= 0xD7:
                    break
                p += 2
            if p < 0:
                return None
    return None


def _pgm(data: bytes, at: int) -> tuple[int, str] | None:
    fields, p = [], at + 2
    while len(fields) < 3:
        end = p + 1
        while end < len(data) and end - p < 12 and data[end : end + 1].isdigit():
            end += 1
        if data[p : p + 1] not in (b" ", b"\n") or end == p + 1:
            return None
        fields.append(int(data[p + 1 : end]))
        p = end
    width, height, most = fields
    size = p + 1 + width * height * (1 if most < 256 else 2) - at
    if data[p : p + 1] not in (b" ", b"\n") or not width or not height or not 0 < most < 65536 or at + size > len(data):
        return None
    return size, f"{width}x{height} to {most}"


@dataclass(frozen=True)
class Format:
    magic: bytes
    validate: Callable[[bytes, int], tuple[int, str] | None]


#: The formats' magic bytes.
FORMATS = {
    "png": Format(PNG_MAGIC, _png),
    "wav": Format(b"RIFF", _wav),
    "bmp": Format(b"BM", _bmp),
    "au": Format(b".snd", _au),
    "gif": Format(b"GIF8", _gif),
    "jpeg": Format(b"\xff\xd8\xff", _jpeg),
    "pgm": Format(b"P5", _pgm),
}


def automaton() -> ahocorasick.Automaton:
    """All magic bytes, as Latin-1 so that one character is one byte."""
    out = ahocorasick.Automaton()
    for kind, x in FORMATS.items():
        out.add_word(x.magic.decode("latin-1"), (kind, len(x.magic)))
    out.make_automaton()
    return out


_machine: list = []


def sniff(data: bytes | None, nested: bool = False) -> list[Found]:
    """Valid media in the bytes by offset; ``nested`` also looks inside what was found."""
    if not data:
        return []
    if not _machine:
        _machine.append(automaton())
    found, free = [], 0
    for end, (kind, size) in _machine[0].iter(data.decode("latin-1")):
        at = end - size + 1
        if (nested or at >= free) and (sound := FORMATS[kind].validate(data, at)) is not None:
            found.append(Found(kind, at, *sound))
            free = max(free, at + sound[0])
    return found


FOUND = "array<struct<kind:string,offset:long,size:long,detail:string>>"


def sniff_column(df: DataFrame, column: str = "media", declared: str | None = None, nested: bool = False) -> DataFrame:
    """Adds media_type, type_corrected and found to a table with a binary column.

    media_type is the kind of the medium at offset 0, else of the first inside,
    else null (also for null or empty bytes). type_corrected: a declared type
    differs from it. Bytes are read whole, whatever their length; repeated rows
    get equal results, an empty table an empty one. All rows and columns are kept,
    but those named as an added column, which give way.
    """
    names = df.columns
    at, of = names.index(column), names.index(declared) if declared else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            every = [sniff(x, nested) for x in batch.column(at).to_pylist()]
            kinds = [x[0].kind if x else None for x in every]
            said = batch.column(of).to_pylist() if of is not None else [None] * batch.num_rows
            wrong = [k is not None and s is not None and s != k for k, s in zip(kinds, said, strict=True)]
            structs = pa.array([[x.__dict__ for x in xs] for xs in every], pa.list_(pa.struct([("kind", pa.string()), ("offset", pa.int64()), ("size", pa.int64()), ("detail", pa.string())])))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(kinds, pa.string()), pa.array(wrong, pa.bool_()), structs], [f"c{k}" for k in range(len(names) + 3)])

    given = df.toDF(*[f"c{k}" for k in range(len(names))])
    kinds = [f"c{k} {f.dataType.simpleString()}" for k, f in enumerate(df.schema.fields)]
    n, added = len(names), ("media_type", "type_corrected", "found")
    found = given.mapInArrow(run, ", ".join([*kinds, f"c{n} string", f"c{n + 1} boolean", f"c{n + 2} {FOUND}"]))
    kept = [F.col(f"c{k}").alias(name) for k, name in enumerate(names) if name not in added]
    return found.select(*kept, *[F.col(f"c{n + k}").alias(name) for k, name in enumerate(added)])


def carve(df: DataFrame, column: str = "media") -> DataFrame:
    """One row for each medium that sniff_column found, with its bytes in ``carved``."""
    each = df.select("*", F.explode("found").alias("item"))
    part = F.substring(F.col(column), F.col("item.offset").cast("int") + 1, F.col("item.size").cast("int"))
    return each.withColumn("carved", part)


# Containers of 8-bit samples.


def pad(body: bytes) -> bytes:
    """Bytes 0 up to a positive multiple of 64."""
    return body + bytes(UNIT - len(body) % UNIT if len(body) % UNIT or not body else 0)


def _chunk(name: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + name + body + struct.pack(">I", zlib.crc32(name + body))


def encode(payload: bytes, kind: str) -> bytes:
    """The payload as the samples of a file: one channel, or a grey image 64 pixels wide."""
    height = len(payload) // UNIT
    if kind == "wav":
        return struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + len(payload), b"WAVE", b"fmt ", 16, 1, 1, 8000, 8000, 1, 8, b"data", len(payload)) + payload
    if kind == "au":
        return struct.pack(">4sIIIII", b".snd", 24, len(payload), 2, 8000, 1) + payload
    if kind == "bmp":
        palette = b"".join(bytes((n, n, n, 0)) for n in range(256))
        return struct.pack("<2sIIIIiiHHIIiiII", b"BM", 1078 + len(payload), 0, 1078, 40, UNIT, -height, 1, 8, 0, len(payload), 2835, 2835, 256, 0) + palette + payload
    if kind == "png":
        raw = b"".join(b"\0" + payload[n : n + UNIT] for n in range(0, len(payload), UNIT))
        return PNG_MAGIC + _chunk(b"IHDR", struct.pack(">IIBBBBB", UNIT, height, 8, 0, 0, 0, 0)) + _chunk(b"IDAT", zlib.compress(raw, 1)) + _chunk(b"IEND", b"")
    raise ValueError(kind)


def decode(data: bytes, kind: str) -> bytes:
    """The samples of a file that encode made."""
    if kind == "wav":
        return data[44 : 44 + struct.unpack_from("<I", data, 40)[0]]
    if kind == "au":
        return data[24 : 24 + struct.unpack_from(">I", data, 8)[0]]
    if kind == "bmp":
        return data[struct.unpack_from("<I", data, 10)[0] :]
    if kind == "png":
        p, parts = 8, []
        while p < len(data):
            size, name = struct.unpack_from(">I4s", data, p)
            if name == b"IDAT":
                parts.append(data[p + 8 : p + 8 + size])
            p += 12 + size
        raw = zlib.decompress(b"".join(parts))
        return b"".join(raw[n + 1 : n + 1 + UNIT] for n in range(0, len(raw), UNIT + 1))
    raise ValueError(kind)


KINDS = ("wav", "au", "bmp", "png")


#: Before an embedded medium; it holds magic bytes that no validator confirms.
ENVELOPE = b"--part\r\nBM RIFF\x89PNG\r\n\x1a\n GIF89a\r\n\r\n"


def store(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, declared, media: each text (null: empty) as a medium, by a checksum of its payload.

    The declared type is wrong for a fifth of the payloads, and a quarter of the
    media stand behind an envelope, so they have to be carved. Equal texts are
    stored alike; long ones whole; an empty table gives an empty result.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, 512):
                part = batch.slice(start, 512)
                sizes, said, media = [], [], []
                for body in C.binary(part["text"]):
                    payload = pad(body or b"")
                    pick = zlib.crc32(payload)
                    kind = KINDS[pick % len(KINDS)]
                    sizes.append(len(body or b""))
                    said.append(KINDS[(pick + 1) % len(KINDS)] if pick // 4 % 5 == 0 else kind)
                    media.append((ENVELOPE if pick // 20 % 4 == 0 else b"") + encode(payload, kind))
                yield pa.RecordBatch.from_arrays([part["doc_id"], pa.array(sizes, pa.int64()), pa.array(said), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "declared", "media"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, n_bytes long, declared string, media binary")


FEATURES = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, type_corrected boolean"


def features(stored: DataFrame) -> DataFrame:
    """Sniffs, corrects, carves and decodes each stored medium; its feature is what the signature pass found.

    Rows whose medium no validator confirms (none that store() wrote), null
    media among them, get nulls for the payload and the feature 'unknown'.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            out: list[list] = [[] for _ in range(7)]
            for said, data in zip(batch["declared"].to_pylist(), batch["media"].to_pylist(), strict=True):
                found = sniff(data)
                digest = hashlib.sha256(data).hexdigest() if data is not None else None
                if not found or found[0].kind not in KINDS:
                    row = (None, None, None, len(data or b""), digest, "unknown", False)
                else:
                    x = found[0]
                    payload = decode(data[x.offset : x.offset + x.size], x.kind)
                    feature = f"{x.kind}@{x.offset}+{x.size} {x.detail}; declared {said}; media {len(found)}"
                    row = (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-UNIT:]), len(data), digest, feature, x.kind != said)
                for column, value in zip(out, row, strict=True):
                    column.append(value)
            kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.bool_())
            names = [x.split()[0] for x in FEATURES.split(", ")]
            yield pa.RecordBatch.from_arrays([batch["doc_id"], batch["n_bytes"], *[pa.array(v, k) for v, k in zip(out, kinds, strict=True)]], names)

    return stored.select("doc_id", "n_bytes", "declared", "media").mapInArrow(run, FEATURES)


def op6_signature_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents").select("doc_id", "text")
    return features(C.Scratch(spark).keep(store(docs), "media"))
