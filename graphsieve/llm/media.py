"""Media columns: signature sniffing.

An Aho-Corasick automaton over the formats' magic bytes locates every place where a medium may begin; a validator of
the format then walks the structure there and gives its length or refuses.  What stands validated at the first byte
tells the column value's type, whatever was declared; what stands elsewhere is embedded and can be carved.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.llm.common import ids, per_batch, texts

UNIT = 576  # payloads are padded to a multiple of this, and images are this wide
PAD = b"\xff"
INFLATE_STEP = 1 << 16


@dataclass(frozen=True)
class Found:
    kind: str
    start: int
    length: int
    info: str


# fixed values: the formats' signatures
PNG = b"\x89PNG\r\n\x1a\n"
MAGIC = {
    PNG: "image/png",
    b"RIFF": "audio/wav",
    b"BM": "image/bmp",
    b"GIF87a": "image/gif",
    b"GIF89a": "image/gif",
    b"\xff\xd8\xff": "image/jpeg",
    b"\x1f\x8b\x08": "application/gzip",
}


def png_at(b: bytes, at: int) -> tuple[int, str] | None:
    """Chunks with right lengths and checksums, IHDR first and IEND last."""
    pos, info, data = at + 8, None, False
    while pos + 12 <= len(b):
        size, kind = struct.unpack_from(">I4s", b, pos)
        end = pos + 12 + size
        if end > len(b) or zlib.crc32(b[pos + 4 : end - 4]) != struct.unpack_from(">I", b, end - 4)[0]:
            return None
        if info is None:
            if kind != b"IHDR" or size != 13:
                return None
            w, h, depth, colour = struct.unpack_from(">IIBB", b, pos + 8)
            info = f"{w}x{h}x{depth}/{colour}"
        data |= kind == b"IDAT"
        if kind == b"IEND":
            return (end - at, info) if data else None
        pos = end
    return None


def wav_at(b: bytes, at: int) -> tuple[int, str] | None:
    if at + 44 > len(b) or b[at + 8 : at + 12] != b"WAVE":
        return None
    end = at + 8 + struct.unpack_from("<I", b, at + 4)[0]
    if end > len(b):
        return None
    pos, form, data = at + 12, None, None
    while pos + 8 <= end:
        kind, size = struct.unpack_from("<4sI", b, pos)
        if pos + 8 + size > end:
            return None
        if kind == b"fmt " and size >= 16:
            form = struct.unpack_from("<HHIIHH", b, pos + 8)
        if kind == b"data":
            data = size
        pos += 8 + size + size % 2
    if form is None or data is None or not form[1] or form[4] != form[1] * form[5] // 8 or form[3] != form[2] * form[4]:
        return None
    return end - at, f"{form[1]}ch{form[2]}Hz{form[5]}bit/{data}"


def bmp_at(b: bytes, at: int) -> tuple[int, str] | None:
    if at + 54 > len(b):
        return None
    size, zero, first, head, w, h, planes, bits, how = struct.unpack_from("<IIIIiiHHI", b, at + 2)
    if zero or head != 40 or planes != 1 or how or bits not in (1, 4, 8, 24, 32) or w <= 0 or not h or at + size > len(b):
        return None
    return (size, f"{w}x{abs(h)}x{bits}") if first >= 54 and first + (w * bits + 31) // 32 * 4 * abs(h) == size else None


def gif_at(b: bytes, at: int) -> tuple[int, str] | None:
    if at + 13 > len(b):
        return None
    w, h, flags = struct.unpack_from("<HHB", b, at + 6)
    pos = at + 13 + (3 << ((flags & 7) + 1) if flags & 128 else 0)
    seen = False

    def blocks(p: int) -> int:
        while p < len(b) and b[p]:
            p += b[p] + 1
        return p + 1

    while pos < len(b):
        if b[pos] == 0x3B:
            return (pos + 1 - at, f"{w}x{h}") if seen else None
        if b[pos] == 0x21:
            pos = blocks(pos + 2)
        elif b[pos] == 0x2C and pos + 10 <= len(b):
            own = b[pos + 9]
            pos = blocks(pos + 11 + (3 << ((own & 7) + 1) if own & 128 else 0))
            seen = True
        else:
            return None
    return None


def jpeg_at(b: bytes, at: int) -> tuple[int, str] | None:
    pos, info = at + 2, None
    while pos + 4 <= len(b) and b[pos] == 0xFF:
        mark = b[pos + 1]
        size = struct.unpack_from(">H", b, pos + 2)[0]
        if size < 2 or pos + 2 + size > len(b):
            return None
        if 0xC0 <= mark <= 0xCF and mark not in (0xC4, 0xC8, 0xCC) and size >= 8:
            info = "{1}x{0}".format(*struct.unpack_from(">HH", b, pos + 5))
        pos += 2 + size
        if mark == 0xDA:
            if info is None:
                return None
            while (pos := b.find(b"\xff", pos)) >= 0 and pos + 1 < len(b):
                if b[pos + 1] == 0xD9:
                    return pos + 2 - at, info
                if b[pos + 1] and not 0xD0 <= b[pos + 1] <= 0xD7:
                    break  # a marker segment between scans
                pos += 2
            if pos < 0:
                return None
    return None


def gzip_at(b: bytes, at: int) -> tuple[int, str] | None:
    """Inflated in steps of bounded input and output, of which only the length is kept."""
    d, n, pos, rest = zlib.decompressobj(31), 0, at, b""
    try:
        while not d.eof:
            step = rest or b[pos : pos + INFLATE_STEP]
            if not step:
                return None
            pos += 0 if rest else len(step)
            n += len(d.decompress(step, INFLATE_STEP))
            rest = d.unconsumed_tail
    except zlib.error:
        return None
    return pos - at - len(d.unused_data), f"{n}"


VALID = {"image/png": png_at, "audio/wav": wav_at, "image/bmp": bmp_at, "image/gif": gif_at, "image/jpeg": jpeg_at, "application/gzip": gzip_at}


class Sniffer:
    def __init__(self):
        self.automaton = ahocorasick.Automaton()
        for magic, kind in MAGIC.items():
            self.automaton.add_word(magic.decode("latin-1"), (kind, len(magic)))
        self.automaton.make_automaton()

    def scan(self, blob: bytes) -> list[Found]:
        """Every validated medium, outer before inner."""
        out = []
        for last, (kind, n) in self.automaton.iter(blob.decode("latin-1")):
            at = last + 1 - n
            if (ok := VALID[kind](blob, at)) is not None:
                out.append(Found(kind, at, ok[0], ok[1]))
        return sorted(out, key=lambda f: (f.start, -f.length))


def type_of(found: list[Found]) -> str | None:
    return found[0].kind if found and found[0].start == 0 else None


def embedded(found: list[Found]) -> list[Found]:
    return [f for f in found if f.start]


# storing bytes as samples, and reading samples back from a carved span


def as_png(p: bytes) -> bytes:
    part = lambda kind, d: struct.pack(">I", len(d)) + kind + d + struct.pack(">I", zlib.crc32(kind + d))
    lines = np.zeros((len(p) // UNIT, UNIT + 1), np.uint8)  # each row after its filter byte 0
    lines[:, 1:] = np.frombuffer(p, np.uint8).reshape(-1, UNIT)
    return PNG + part(b"IHDR", struct.pack(">IIBBBBB", UNIT, len(p) // UNIT, 8, 0, 0, 0, 0)) + part(b"IDAT", zlib.compress(lines.tobytes(), 1)) + part(b"IEND", b"")


def as_wav(p: bytes) -> bytes:
    return b"RIFF" + struct.pack("<I", 36 + len(p)) + b"WAVEfmt " + struct.pack("<IHHIIHH", 16, 1, 1, 8000, 8000, 1, 8) + b"data" + struct.pack("<I", len(p)) + p


def as_bmp(p: bytes) -> bytes:
    grey = b"".join(bytes((i, i, i, 0)) for i in range(256))
    return b"BM" + struct.pack("<IIIIiiHHIIiiII", 1078 + len(p), 0, 1078, 40, UNIT, -(len(p) // UNIT), 1, 8, 0, len(p), 2835, 2835, 256, 0) + grey + p


def samples(kind: str, m: bytes) -> bytes:
    """The samples of a carved medium of a kind that this module writes."""
    if kind == "audio/wav":
        at = 12
        while m[at : at + 4] != b"data":
            at += 8 + (n := struct.unpack_from("<I", m, at + 4)[0]) + n % 2
        return m[at + 8 : at + 8 + struct.unpack_from("<I", m, at + 4)[0]]
    if kind == "image/bmp":
        first, w, h = struct.unpack_from("<I4xii", m, 10)
        lines = [m[first + y * w : first + (y + 1) * w] for y in range(abs(h))]
        return b"".join(lines if h < 0 else reversed(lines))
    pos, data, w = 8, [], struct.unpack_from(">I", m, 16)[0]
    while pos < len(m):
        size, part = struct.unpack_from(">I4s", m, pos)
        if part == b"IDAT":
            data.append(m[pos + 8 : pos + 8 + size])
        pos += 12 + size
    raw = np.frombuffer(zlib.decompress(b"".join(data)), np.uint8).reshape(-1, w + 1)
    if raw[:, 0].any():
        raise ValueError("a row filter that this reader does not know")
    return raw[:, 1:].tobytes()


STORE = (("image/png", as_png), ("audio/wav", as_wav), ("image/bmp", as_bmp))


def padded(raw: bytes) -> bytes:
    return raw + PAD * ((-len(raw)) % UNIT or (UNIT if not raw else 0))


def store_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, media, declared): each text's bytes as a PNG, WAV or BMP, by its checksum, with a declared type that is often wrong.

    Null text is empty; every row gives a row; other columns are not read.
    """
    fields = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("media", pa.binary()), ("declared", pa.string())])

    def make():
        def step(b: pa.RecordBatch) -> list:
            out: list[list] = [[], [], []]
            for t in texts(b, text_col):
                crc = zlib.crc32(t)
                out[0].append(len(t))
                out[1].append(STORE[crc % 3][1](padded(t)))
                out[2].append(STORE[crc // 3 % 3][0])
            return [b.column(0), *out]

        return step

    return per_batch(docs.select(F.col(id_col).cast("long").alias("doc_id"), text_col), "doc_id long, n_bytes long, media binary, declared string", fields, make)


def sniff_media(df: DataFrame, id_col: str = "doc_id", media_col: str = "media", declared_col: str = "declared") -> DataFrame:
    """(doc_id, media_type, corrected, media array of kind, start, length, info): types by contents and every medium found.

    media_type is null where nothing valid stands at the first byte (null, empty or unknown media); corrected says
    that it differs from the declared type.
    """
    item = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("length", pa.int64()), ("info", pa.string())])
    fields = pa.schema([("doc_id", pa.int64()), ("media_type", pa.string()), ("corrected", pa.bool_()), ("media", pa.list_(item))])

    def make():
        sniffer = Sniffer()

        def step(b: pa.RecordBatch) -> list:
            found = [sniffer.scan(m) for m in texts(b, media_col)]
            kinds = [type_of(f) for f in found]
            return [b.column(0), kinds, [k is not None and k != d for k, d in zip(kinds, ids(b, declared_col), strict=True)], [[{"kind": f.kind, "start": f.start, "length": f.length, "info": f.info} for f in fs] for fs in found]]

        return step

    return per_batch(df.select(F.col(id_col).cast("long").alias("doc_id"), media_col, declared_col), "doc_id long, media_type string, corrected boolean, media array<struct<kind:string,start:long,length:long,info:string>>", fields, make)


def carve_media(df: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """(doc_id, kind, start, bytes): each validated medium cut out, the outer and those embedded in it."""
    fields = pa.schema([("doc_id", pa.int64()), ("kind", pa.string()), ("start", pa.int64()), ("bytes", pa.binary())])

    def make():
        sniffer = Sniffer()

        def step(b: pa.RecordBatch) -> list:
            cut = [(d, f.kind, f.start, m[f.start : f.start + f.length]) for d, m in zip(ids(b, "doc_id"), texts(b, media_col), strict=True) for f in sniffer.scan(m)]
            return [list(c) for c in zip(*cut, strict=True)] if cut else [[], [], [], []]

        return step

    return per_batch(df.select(F.col(id_col).cast("long").alias("doc_id"), media_col), "doc_id long, kind string, start long, bytes binary", fields, make)


def read_features(stored: DataFrame) -> DataFrame:
    """For rows of store_texts: what is read back from the medium found at the first byte, and the features of what was found."""
    fields = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())])

    def make():
        sniffer = Sniffer()

        def step(b: pa.RecordBatch) -> list:
            out: list[list] = [[] for _ in range(6)]
            for m, declared in zip(texts(b, "media"), ids(b, "declared"), strict=True):
                found = sniffer.scan(m)
                outer = found[0]
                payload = samples(outer.kind, m[: outer.length])
                inner = ",".join(f"{f.kind}@{f.start}+{f.length}" for f in embedded(found))
                for col, v in zip(out, (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(m), hashlib.sha256(m).hexdigest(), f"{outer.kind} {outer.info} {'as declared' if outer.kind == declared else f'declared {declared}'} embedded [{inner}]"), strict=True):
                    col.append(v)
            return [b.column(0), b.column(1), *out]

        return step

    return per_batch(stored, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string", fields, make)


def op5_media_sniffing(spark, sf_dir: str) -> DataFrame:
    return read_features(store_texts(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")))
