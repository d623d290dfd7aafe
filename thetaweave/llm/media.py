"""ISO media containers in a binary column.

`pack` stores a payload losslessly as 8-bit samples of an audio track in a movie file
(ftyp, moov with sample tables, mdat).  `describe` walks nested boxes, decodes the sample
tables and returns codec, timescale, duration and the byte ranges of sync samples; it never
decodes the payload.  `unpack` reads the samples back by those tables alone.

Defined results: null or empty text stores 64 zero bytes; equal texts give equal files; a
box whose size passes its parent, or a file without a movie box, raises ValueError.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thetaweave.llm.textkernel import chunks

PAD = 64
SAMPLE_BYTES = 4096
TIMESCALE = 8000
# Fixed values of the container format: box types that hold boxes, and the unity matrix.
PARENTS = (b"moov", b"trak", b"mdia", b"minf", b"stbl", b"dinf", b"edts", b"udta")
MATRIX = struct.pack(">9I", 0x10000, 0, 0, 0, 0x10000, 0, 0, 0, 0x40000000)


def padded(text: bytes) -> bytes:
    return text + bytes(PAD - len(text) % PAD if len(text) % PAD or not text else 0)


def box(kind: bytes, *parts: bytes) -> bytes:
    body = b"".join(parts)
    if len(body) + 8 < 1 << 32:
        return struct.pack(">I4s", len(body) + 8, kind) + body
    return struct.pack(">I4sQ", 1, kind, len(body) + 16) + body


def full(kind: bytes, *parts: bytes, version: int = 0, flags: int = 0) -> bytes:
    return box(kind, struct.pack(">I", version << 24 | flags), *parts)


def pack(payload: bytes, sample_bytes: int = SAMPLE_BYTES) -> bytes:
    """A movie file whose only track holds the payload as unsigned 8-bit mono sound."""
    n = len(payload)
    sizes = [sample_bytes] * (n // sample_bytes) + ([n % sample_bytes] if n % sample_bytes else [])
    count = len(sizes)
    head = box(b"ftyp", b"isom", struct.pack(">I", 0x200), b"isomqt  ")
    entry = box(b"raw ", bytes(6), struct.pack(">HHHIHHHHI", 1, 0, 0, 0, 1, 8, 0, 0, TIMESCALE << 16))
    times = [(count - 1, sample_bytes), (1, sizes[-1])] if count > 1 and sizes[-1] != sample_bytes else [(count, sizes[0])] if count else []
    constant = count > 0 and sizes[-1] == sample_bytes
    stsz = struct.pack(">II", sample_bytes if constant else 0, count) + (b"" if constant else struct.pack(f">{count}I", *sizes))
    sync = range(1, count + 1, 16)
    mdat = box(b"mdat", payload)
    at = len(head) + len(mdat) - n

    def table(offset: int) -> bytes:
        stbl = box(
            b"stbl",
            full(b"stsd", struct.pack(">I", 1), entry),
            full(b"stts", struct.pack(">I", len(times)), *(struct.pack(">II", *t) for t in times)),
            full(b"stss", struct.pack(">I", len(sync)), *(struct.pack(">I", s) for s in sync)),
            full(b"stsc", struct.pack(">I", 1), struct.pack(">III", 1, max(count, 1), 1)),
            full(b"stsz", stsz),
            full(b"co64", struct.pack(">I", 1), struct.pack(">Q", offset)),
        )
        minf = box(b"minf", full(b"smhd", bytes(4)), box(b"dinf", full(b"dref", struct.pack(">I", 1), full(b"url ", flags=1))), stbl)
        mdia = box(b"mdia", full(b"mdhd", struct.pack(">QQIQHH", 0, 0, TIMESCALE, n, 0x55C4, 0), version=1), full(b"hdlr", bytes(4), b"soun", bytes(12), b"sound\0"), minf)
        tkhd = full(b"tkhd", struct.pack(">QQIIQ", 0, 0, 1, 0, n), bytes(8), struct.pack(">hhhh", 0, 0, 0x100, 0), MATRIX, bytes(8), version=1, flags=7)
        mvhd = full(b"mvhd", struct.pack(">QQIQ", 0, 0, TIMESCALE, n), struct.pack(">IH", 0x10000, 0x100), bytes(10), MATRIX, bytes(24), struct.pack(">I", 2), version=1)
        return box(b"moov", mvhd, box(b"trak", tkhd, mdia))

    return head + table(at + len(table(0))) + mdat


def walk(data: bytes, at: int = 0, end: int | None = None, path: tuple = ()):
    """(path, body start, body end) of every box, parents before children."""
    end = len(data) if end is None else end
    while at < end:
        if end - at < 8:
            raise ValueError(f"box header passes its parent at byte {at}")
        size, kind = struct.unpack_from(">I4s", data, at)
        body = at + 8
        if size == 1:
            (size,) = struct.unpack_from(">Q", data, body)
            body += 8
        elif size == 0:
            size = end - at
        if size < body - at or at + size > end:
            raise ValueError(f"box {kind!r} at byte {at} passes its parent")
        yield (*path, kind), body, at + size
        if kind in PARENTS:
            yield from walk(data, body, at + size, (*path, kind))
        at += size


def u32s(data: bytes, at: int, n: int) -> tuple:
    return struct.unpack_from(f">{n}I", data, at)


def describe(data: bytes) -> dict:
    """Codec, timescale, duration, sample sizes and offsets, and sync byte ranges, from the tables only."""
    found = {path[-1]: (a, b) for path, a, b in walk(data)}
    if b"moov" not in found or b"stsz" not in found:
        raise ValueError("no movie box with a sample table")
    a = found[b"mdhd"][0]
    wide = data[a]
    scale, length = struct.unpack_from(">IQ", data, a + 20) if wide else struct.unpack_from(">II", data, a + 12)
    a = found[b"stsd"][0]
    codec = data[a + 12 : a + 16].decode("latin-1")
    a = found[b"stsz"][0]
    each, count = u32s(data, a + 4, 2)
    sizes = [each] * count if each else list(u32s(data, a + 12, count))
    if b"co64" in found:
        a = found[b"co64"][0]
        starts = struct.unpack_from(f">{u32s(data, a + 4, 1)[0]}Q", data, a + 8)
    else:
        a = found[b"stco"][0]
        starts = u32s(data, a + 8, u32s(data, a + 4, 1)[0])
    a = found[b"stsc"][0]
    n = u32s(data, a + 4, 1)[0]
    rules = [u32s(data, a + 8 + 12 * i, 3) for i in range(n)] + [(len(starts) + 1, 0, 0)]
    offsets, k = [], 0
    for (first, per, _), (until, _, _) in zip(rules, rules[1:]):
        for chunk in range(first, until):
            at = starts[chunk - 1]
            for _ in range(per):
                if k < count:
                    offsets.append(at)
                    at += sizes[k]
                    k += 1
    a = found[b"stts"][0]
    n = u32s(data, a + 4, 1)[0]
    ticks = sum(c * d for c, d in (u32s(data, a + 8 + 8 * i, 2) for i in range(n)))
    sync = range(1, count + 1)
    if b"stss" in found:
        a = found[b"stss"][0]
        sync = u32s(data, a + 8, u32s(data, a + 4, 1)[0])
    ranges = [(offsets[i - 1], offsets[i - 1] + sizes[i - 1]) for i in sync]
    return {"codec": codec, "timescale": scale, "duration": length, "ticks": ticks, "sizes": sizes, "offsets": offsets, "keyframes": ranges}


def unpack(data: bytes, info: dict | None = None) -> bytes:
    """The payload, sample by sample."""
    info = info or describe(data)
    view = memoryview(data)
    return b"".join(view[o : o + s] for o, s in zip(info["offsets"], info["sizes"]))


def feature(info: dict) -> str:
    keys = info["keyframes"]
    return f"codec={info['codec'].strip()};scale={info['timescale']};ticks={info['ticks']};samples={len(info['sizes'])};keys={len(keys)};first={keys[0][0] if keys else -1};last={keys[-1][1] if keys else -1}"


COLUMNS = "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def text_to_media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_file: bool = False) -> DataFrame:
    """Each text stored in a container, read back and described; `media` holds the file if asked for.

    One row in, one row out, in place: no shuffle, memory bounded by the longest text.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"`{id_col}` {kind}, {COLUMNS}" + (", media binary, keyframes array<struct<start: long, stop: long>>" if with_file else "")

    def run(batches):
        for batch, texts in chunks(batches, "text"):
            cols: list[list] = [[] for _ in range(9 if with_file else 7)]
            for i in range(texts.n):
                text = texts.raw(i)
                data = pack(padded(text))
                info = describe(data)
                back = unpack(data, info)
                row = [len(text), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-PAD:]), len(data), hashlib.sha256(data).hexdigest(), feature(info)]
                if with_file:
                    row += [data, [{"start": a, "stop": b} for a, b in info["keyframes"]]]
                for c, v in zip(cols, row):
                    c.append(v)
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary(), pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))]
            names = ["n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "media", "keyframes"]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, t) for c, t in zip(cols, kinds))], [id_col, *names[: len(cols)]])

    return docs.select(F.col(id_col), F.col(text_col).alias("text")).mapInArrow(run, schema)
