"""MPEG audio as a media column: written losslessly, resynchronised, verified and indexed.

``encode`` lays bytes into a valid MPEG-1 Layer III stream whose granules are
silent: all space behind the side information is ancillary data, which
decoders skip, and holds the payload. The stream opens with a tag that names
the payload's size and a variable-bitrate table. ``probe`` reads any MPEG
audio stream: it skips and parses tags, finds frames by their headers, gets
back in step after damage, checks checksums, and returns the exact duration
as samples over sample rate with the byte offset of every frame.

Damage never raises: an empty, null or foreign value gives a probe with no
frames. Free-format streams (bitrate 0) are not indexed and count as foreign.
Checksums cover fixed fields in Layers I and III; Layer II frames count as
unchecked, since their protected length depends on tables of allocations.

``store`` makes the media column and ``index`` or ``probe`` read one; the query
writes the column to a table in the shared folder and reads it from there.

Nulls in other columns pass through; equal texts give equal values.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .scratch import cut

# Fixed values of the format: bitrates in kbit/s by (MPEG-1?, layer), sample rates by version, versions and layers by code.
BITRATES = {
    (True, 1): (0, 32, 64, 96, 128, 160, 192, 224, 256, 288, 320, 352, 384, 416, 448),
    (True, 2): (0, 32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384),
    (True, 3): (0, 32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320),
    (False, 1): (0, 32, 48, 56, 64, 80, 96, 112, 128, 144, 160, 176, 192, 224, 256),
    (False, 2): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
    (False, 3): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
}
RATES = {"1": (44100, 48000, 32000), "2": (22050, 24000, 16000), "2.5": (11025, 12000, 8000)}
VERSIONS = {0: "2.5", 2: "2", 3: "1"}
LAYERS = {1: 3, 2: 2, 3: 1}

_SIDE = 17  # side information of a single-channel MPEG-1 Layer III frame
_HEAD = 4 + 2 + _SIDE
_RATE = 48000
_SIZES = [3 * k for k in BITRATES[True, 3]]  # bytes of a frame at 48 kHz


def crc16(data: bytes) -> int:
    crc = 0xFFFF
    for byte in data:
        crc ^= byte << 8
        for _ in range(8):
            crc = ((crc << 1) ^ 0x8005 if crc & 0x8000 else crc << 1) & 0xFFFF
    return crc


_crc_of = lru_cache(1 << 14)(crc16)


class Header:
    """What four header bytes say of a frame."""

    __slots__ = ("version", "layer", "protected", "rate", "kbps", "size", "samples", "channels", "side", "kind")

    def __init__(self, version: str, layer: int, protected: bool, kbps: int, rate: int, padded: int, channels: int):
        first = version == "1"
        self.version, self.layer, self.protected, self.kbps, self.rate, self.channels = version, layer, protected, kbps, rate, channels
        self.samples = 384 if layer == 1 else 1152 if layer == 2 or first else 576
        self.size = (12000 * kbps // rate + padded) * 4 if layer == 1 else self.samples // 8 * 1000 * kbps // rate + padded
        self.side = (17 if channels == 1 else 32) if first else (9 if channels == 1 else 17)
        self.kind = (version, layer, rate)


@lru_cache(1 << 12)
def header(four: bytes) -> Header | None:
    if len(four) < 4 or four[0] != 0xFF or four[1] & 0xE0 != 0xE0:
        return None
    version, layer = VERSIONS.get(four[1] >> 3 & 3), LAYERS.get(four[1] >> 1 & 3)
    kbps, rate = four[2] >> 4, four[2] >> 2 & 3
    if version is None or layer is None or kbps in (0, 15) or rate == 3 or four[3] & 3 == 2:
        return None
    return Header(version, layer, not four[1] & 1, BITRATES[version == "1", layer][kbps], RATES[version][rate], four[2] >> 1 & 1, 1 if four[3] >> 6 == 3 else 2)


def _synchsafe(n: int) -> bytes:
    return bytes((n >> s & 0x7F for s in (21, 14, 7, 0)))


def _plain(four: bytes) -> int:
    return sum((b & 0x7F) << s for b, s in zip(four, (21, 14, 7, 0), strict=True))


def tag(fields: dict[str, str]) -> bytes:
    """An ID3v2.4 tag of user text fields."""
    body = b""
    for k, v in fields.items():
        said = b"\x03" + k.encode() + b"\x00" + v.encode()
        body += b"TXXX" + _synchsafe(len(said)) + b"\x00\x00" + said
    return b"ID3\x04\x00\x00" + _synchsafe(len(body)) + body


@lru_cache(64)
def _frame_head(index: int) -> bytes:
    head = bytes((0xFF, 0xFA, index << 4 | 1 << 2, 0xC0))
    return head + struct.pack(">H", crc16(head[2:] + bytes(_SIDE))) + bytes(_SIDE)


def encode(payload: bytes) -> bytes:
    """A stream that holds the payload; equal payloads give equal streams."""
    most, frames, at = _SIZES[14] - _HEAD, [], 0
    while at < len(payload):
        part = payload[at : at + most]
        index = next(i for i in range(1, 15) if _SIZES[i] - _HEAD >= len(part))
        frames.append(_frame_head(index) + part.ljust(_SIZES[index] - _HEAD, b"\0"))
        at += len(part)
    table_size = _SIZES[5]
    ends, total = [table_size], table_size
    for f in frames:
        total += len(f)
        ends.append(total)
    toc = bytes(min(255, ends[min(len(frames), i * len(frames) // 100)] * 256 // total) for i in range(100))
    table = bytes((0xFF, 0xFB, 5 << 4 | 1 << 2, 0xC0)) + bytes(_SIDE) + b"Xing" + struct.pack(">III", 7, len(frames), total) + toc
    return tag({"payload_bytes": str(len(payload))}) + table.ljust(table_size, b"\0") + b"".join(frames)


def read_tags(data: bytes) -> tuple[dict[str, str], int, int]:
    """Tag fields, and where the audio starts and ends."""
    fields: dict[str, str] = {}
    start, end = 0, len(data)
    codes = {0: "latin-1", 1: "utf-16", 2: "utf-16-be", 3: "utf-8"}
    while data[start : start + 3] == b"ID3" and start + 10 <= end:
        major, flags, size = data[start + 3], data[start + 5], _plain(data[start + 6 : start + 10])
        body = data[start + 10 : start + 10 + size]
        if flags & 0x80 and major < 4:
            body = body.replace(b"\xff\x00", b"\xff")
        start += 10 + size + (10 if flags & 0x10 else 0)
        at, width = 0, 6 if major == 2 else 10
        if flags & 0x40 and major > 2 and len(body) >= 4:  # extended header
            at = _plain(body[:4]) if major == 4 else int.from_bytes(body[:4], "big") + 4
        while at + width <= len(body) and body[at]:
            name = body[at : at + (3 if major == 2 else 4)].decode("latin-1")
            n = int.from_bytes(body[at + 3 : at + 6], "big") if major == 2 else _plain(body[at + 4 : at + 8]) if major == 4 else int.from_bytes(body[at + 4 : at + 8], "big")
            value = body[at + width : at + width + n]
            at += width + n
            if name[0] == "T" and value:
                said = value[1:].decode(codes.get(value[0], "latin-1"), "replace").rstrip("\0")
                key, _, rest = said.partition("\0")
                fields |= {key: rest} if name in ("TXXX", "TXX") else {name: said}
    if end - start >= 128 and data[end - 128 : end - 125] == b"TAG":
        end -= 128
        for k, lo, hi in (("title", 3, 33), ("artist", 33, 63), ("album", 63, 93), ("year", 93, 97)):
            if said := data[end + lo : end + hi].split(b"\0")[0].decode("latin-1").strip():
                fields.setdefault(k, said)
    if end - start >= 32 and data[end - 32 : end - 24] == b"APETAGEX":
        end = max(start, end - struct.unpack("<I", data[end - 20 : end - 16])[0] - (32 if data[end - 9] & 0x80 else 0))
    return fields, min(start, len(data)), end


def read_table(data: bytes, at: int, h: Header) -> dict | None:
    """The variable-bitrate table in the frame at ``at``, if it holds one."""
    for place in (at + 4 + h.side, at + 6 + h.side):
        if data[place : place + 4] in (b"Xing", b"Info"):
            flags, at = int.from_bytes(data[place + 4 : place + 8], "big"), place + 8
            out = {"kind": data[place : place + 4].decode(), "frames": None, "bytes": None, "toc": None}
            for bit, name, n in ((1, "frames", 4), (2, "bytes", 4), (4, "toc", 100)):
                if flags & bit:
                    part = data[at : at + n]
                    out[name] = list(part) if name == "toc" else int.from_bytes(part, "big")
                    at += n
            return out
    place = at + 36
    if data[place : place + 4] == b"VBRI" and len(data) >= place + 26:
        size, frames = struct.unpack(">II", data[place + 10 : place + 18])
        n, scale, width, _ = struct.unpack(">HHHH", data[place + 18 : place + 26])
        steps = [int.from_bytes(data[place + 26 + i * width : place + 26 + (i + 1) * width], "big") * scale for i in range(n)]
        return {"kind": "VBRI", "frames": frames, "bytes": size, "toc": steps}
    return None


def _resync(data: bytes, at: int, end: int, kind) -> int:
    """The next place with two headers in step, or one that ends the stream; -1 if none."""
    while 0 <= (at := data.find(b"\xff", at, end)):
        h = header(data[at : at + 4])
        if h and kind in (None, h.kind) and at + h.size <= end:
            after = header(data[at + h.size : at + h.size + 4])
            if at + h.size == end or after and after.kind == h.kind:
                return at
        at += 1
    return -1


def probe(data: bytes | None) -> dict:
    """Fields of the stream; see FIELDS."""
    data = bytes(data or b"")
    fields, start, end = read_tags(data)
    offsets: list[int] = []
    samples = bad = unchecked = lost = 0
    table, kind, first = None, None, None
    at = _resync(data, start, end, None)
    lost += at > start
    while 0 <= at < end:
        h = header(data[at : at + 4])
        if not h or kind not in (None, h.kind) or at + h.size > end:
            lost += 1
            at = _resync(data, at + 1, end, kind)
            continue
        if first is None:
            first, kind = h, h.kind
            if table := read_table(data, at, h):
                at += h.size
                continue
        if h.protected:
            if h.layer == 2:
                unchecked += 1
            else:
                span = h.side if h.layer == 3 else 16 * h.channels
                bad += _crc_of(data[at + 2 : at + 4] + data[at + 6 : at + 6 + span]) != int.from_bytes(data[at + 4 : at + 6], "big")
        offsets.append(at)
        samples += h.samples
        at += h.size
    return {
        "version": first and first.version, "layer": first and first.layer, "sample_rate": first and first.rate, "channels": first and first.channels,
        "frames": len(offsets), "samples": samples, "duration_us": samples * 1_000_000 // first.rate if first else 0, "table": table and table["kind"],
        "table_frames": table and table["frames"], "bad_checksums": bad, "unchecked": unchecked, "losses": lost, "offsets": offsets, "tags": fields,
    }


def decode(data: bytes, found: dict) -> bytes:
    """The payload that ``encode`` stored, given the stream's probe."""
    size = int(found["tags"].get("payload_bytes", "0"))
    parts = [data[at + _HEAD : at + header(data[at : at + 4]).size] for at in found["offsets"]]
    return b"".join(parts)[:size]


def padded(text: bytes) -> bytes:
    return text.ljust(max(64, -(-len(text) // 64) * 64), b"\0")


_LONG = T.LongType()
FIELDS = T.StructType(
    [T.StructField(n, t) for n, t in (
        ("version", T.StringType()), ("layer", T.IntegerType()), ("sample_rate", T.IntegerType()), ("channels", T.IntegerType()), ("frames", _LONG), ("samples", _LONG), ("duration_us", _LONG),
        ("table", T.StringType()), ("table_frames", _LONG), ("bad_checksums", _LONG), ("unchecked", _LONG), ("losses", _LONG), ("offsets", T.ArrayType(_LONG)), ("tags", T.MapType(T.StringType(), T.StringType())),
    )]
)
_ARROW = pa.struct(
    [("version", pa.string()), ("layer", pa.int32()), ("sample_rate", pa.int32()), ("channels", pa.int32()), ("frames", pa.int64()), ("samples", pa.int64()), ("duration_us", pa.int64()), ("table", pa.string()),
     ("table_frames", pa.int64()), ("bad_checksums", pa.int64()), ("unchecked", pa.int64()), ("losses", pa.int64()), ("offsets", pa.list_(pa.int64())), ("tags", pa.map_(pa.string(), pa.string()))]
)
READ = T.StructType([T.StructField("payload_bytes", _LONG), T.StructField("payload_sha256", T.StringType()), T.StructField("tail_crc32", _LONG), T.StructField("media_bytes", _LONG), T.StructField("media_sha256", T.StringType()), T.StructField("feature", T.StringType())])

#: Rows worked on at once, so that media of a batch never doubles in memory.
SLICE = 256


def _slices(batches, per: int = SLICE):
    for b in batches:
        for at in range(0, b.num_rows, per):
            yield b.slice(at, per)


def with_column(df: DataFrame, of: str, name: str, kind: T.DataType, arrow: pa.DataType, value) -> DataFrame:
    """df and a column made from the values of one column, in a map over slices of batches."""
    at = df.columns.index(of)
    inner = [f"c{i}" for i in range(len(df.columns))]
    schema = T.StructType([*[T.StructField(n, f.dataType) for n, f in zip(inner, df.schema.fields, strict=True)], T.StructField("made", kind)])

    def run(batches):
        for b in _slices(batches):
            made = pa.array([value(x.as_py()) for x in b.column(at)], arrow)
            yield pa.RecordBatch.from_arrays([*b.columns, made], names=[*inner, "made"])

    return df.toDF(*inner).mapInArrow(run, schema).toDF(*df.columns, name)


def store(docs: DataFrame, of: str = "text", name: str = "media") -> DataFrame:
    """docs and a binary column with the padded bytes of ``of`` as a stream."""
    return with_column(docs, of, name, T.BinaryType(), pa.binary(), lambda t: encode(padded((t or "").encode())))


def index(df: DataFrame, media: str = "media", name: str = "audio") -> DataFrame:
    """df and a struct of what its streams hold: tags, frames, exact duration, checks and seek offsets."""
    return with_column(df, media, name, FIELDS, _ARROW, probe)


def _digest(media: bytes) -> dict:
    found = probe(media)
    back = decode(media, found)
    seek = zlib.crc32(struct.pack(f">{len(found['offsets'])}Q", *found["offsets"]))
    feature = ";".join(
        f"{k}={v}" for k, v in (("mpeg", found["version"]), ("layer", found["layer"]), ("rate", found["sample_rate"]), ("channels", found["channels"]), ("frames", found["frames"]), ("samples", found["samples"]), ("us", found["duration_us"]), ("table", f"{found['table']}:{found['table_frames']}"), ("bad", found["bad_checksums"]), ("losses", found["losses"]), ("seek", f"{seek:08x}"))
    )
    return {"payload_bytes": len(back), "payload_sha256": hashlib.sha256(back).hexdigest(), "tail_crc32": zlib.crc32(back[-64:]), "media_bytes": len(media), "media_sha256": hashlib.sha256(media).hexdigest(), "feature": feature}


def op1_mpeg_audio(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    docs = docs.select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"), "text")
    arrow = pa.struct([("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())])
    media = cut(store(docs).drop("text"), "media", compression="zstd")
    out = with_column(media, "media", "read", READ, arrow, _digest)
    return out.select("doc_id", "n_bytes", "read.*")
