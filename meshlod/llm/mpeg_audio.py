"""MPEG audio columns: frames, tags, variable-bitrate tables, checksums, durations, seek offsets.

``parse`` reads any layer III stream: it skips ID3v2 and APE tags, finds the first header that is
followed by another of the same stream, reads a Xing, Info or VBRI table, walks the frames, verifies
their CRC-16 and, where the chain of headers breaks, searches for the next header that holds.
``embed`` makes a valid stream of variable bitrate out of bytes: silent MPEG-2 layer III frames (mono,
16 kHz, 576 samples, CRC-protected, 648 or 720 bytes long) behind a frame with a Xing table, each of
which carries 576 payload bytes in the ancillary zone behind its side information, one byte a sample
slot; ``extract`` gets them back. A null text counts as empty, which is one frame of padding. Null ids
and repeated rows are stored like others, an empty table gives an empty one, and a very long text is
one long stream: a task holds a batch of texts and their streams.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame

from ..config import materialize

# Fixed values of the format: kbit/s and Hz by header code, for layer III.
BITRATES = {1: (0, 32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320), 2: (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160)}
RATES = {1: (44100, 48000, 32000), 2: (22050, 24000, 16000), 2.5: (11025, 12000, 8000)}
UNIT = 576


@dataclass(frozen=True)
class Header:
    version: float
    rate: int
    kbps: int
    size: int
    samples: int
    side: int
    crc: bool

    def same_stream(self, other: "Header") -> bool:
        return (self.version, self.rate, self.side) == (other.version, other.rate, other.side)


@dataclass
class Stream:
    tags: dict[str, str] = field(default_factory=dict)
    table: dict[str, int] = field(default_factory=dict)
    toc: bytes = b""
    offsets: list[int] = field(default_factory=list)
    first: Header | None = None
    samples: int = 0
    bad_crc: int = 0
    skipped: int = 0
    kbps: set[int] = field(default_factory=set)

    @property
    def seconds(self) -> float:
        return self.samples / self.first.rate if self.first else 0.0


def header(data: bytes, at: int) -> Header | None:
    """The layer III header at a place, or None if none can be there."""
    if at + 4 > len(data) or data[at] != 0xFF or data[at + 1] & 0xE0 != 0xE0:
        return None
    b1, b2, b3 = data[at + 1], data[at + 2], data[at + 3]
    version = {0: 2.5, 2: 2, 3: 1}.get(b1 >> 3 & 3)
    if version is None or b1 >> 1 & 3 != 1 or b2 >> 4 in (0, 15) or b2 >> 2 & 3 == 3 or b3 & 3 == 2:
        return None
    kbps, rate = BITRATES[1 if version == 1 else 2][b2 >> 4], RATES[version][b2 >> 2 & 3]
    samples = 1152 if version == 1 else 576
    mono = b3 >> 6 == 3
    side = (17 if mono else 32) if version == 1 else (9 if mono else 17)
    return Header(version, rate, kbps, samples // 8 * kbps * 1000 // rate + (b2 >> 1 & 1), samples, side, not b1 & 1)


def _crc_table() -> list[int]:
    out = []
    for k in range(256):
        c = k << 8
        for _ in range(8):
            c = (c << 1 ^ 0x8005 if c & 0x8000 else c << 1) & 0xFFFF
        out.append(c)
    return out


CRC_TABLE = _crc_table()


def crc16(data: bytes) -> int:
    """The format's checksum: polynomial 0x8005, start value all ones."""
    c = 0xFFFF
    for b in data:
        c = c << 8 & 0xFFFF ^ CRC_TABLE[c >> 8 ^ b]
    return c


def _good_crc(data: bytes, at: int, h: Header) -> bool:
    return not h.crc or struct.unpack_from(">H", data, at + 4)[0] == crc16(data[at + 2 : at + 4] + data[at + 6 : at + 6 + h.side])


def _syncsafe(b: bytes) -> int:
    return b[0] << 21 | b[1] << 14 | b[2] << 7 | b[3]


def _id3(data: bytes, tags: dict[str, str]) -> int:
    """Read an ID3v2 tag; where it ends."""
    if len(data) < 10 or data[:3] != b"ID3" or max(data[6:10]) > 127:
        return 0
    end, at = min(len(data), 10 + _syncsafe(data[6:10])), 10
    while at + 10 <= end and data[at : at + 4].isalnum():
        size = _syncsafe(data[at + 4 : at + 8]) if data[3] == 4 else int.from_bytes(data[at + 4 : at + 8])
        body = data[at + 10 : min(end, at + 10 + size)]
        if data[at : at + 1] == b"T" and body:
            kind = {0: "latin-1", 1: "utf-16", 2: "utf-16-be", 3: "utf-8"}.get(body[0], "latin-1")
            tags[data[at : at + 4].decode()] = body[1:].decode(kind, "replace").rstrip("\0")
        at += 10 + size
    return end


def _table(frame: bytes, h: Header, out: Stream) -> bool:
    """Read a variable-bitrate table; whether the frame is one."""
    at = 4 + 2 * h.crc + h.side
    if (kind := frame[at : at + 4]) in (b"Xing", b"Info") and len(frame) >= at + 8:
        flags = int.from_bytes(frame[at + 4 : at + 8])
        at += 8
        for bit, name, size in ((1, "frames", 4), (2, "bytes", 4), (4, "toc", 100), (8, "quality", 4)):
            if flags & bit and at + size <= len(frame):
                if name == "toc":
                    out.toc = frame[at : at + 100]
                else:
                    out.table[name] = int.from_bytes(frame[at : at + 4])
                at += size
        out.tags["table"] = kind.decode()
        return True
    if frame[36:40] == b"VBRI" and len(frame) >= 62:
        out.table |= {"quality": int.from_bytes(frame[44:46]), "bytes": int.from_bytes(frame[46:50]), "frames": int.from_bytes(frame[50:54])}
        out.tags["table"] = "VBRI"
        return True
    return False


def _trailers(data: bytes, begin: int) -> dict[int, list[tuple[str, int]]]:
    """Where tags behind the audio would begin, if there are any, and what stands there: (kind, place)."""
    out: dict[int, list[tuple[str, int]]] = {}
    end, tail = len(data), []
    if end >= begin + 128 and data[end - 128 : end - 125] == b"TAG":
        tail = [("id3v1", end - 128)]
        out[end - 128] = tail
    for stop, rest in ((end, []), (end - 128, tail)) if tail else ((end, []),):
        if stop >= begin + 32 and data[stop - 32 : stop - 24] == b"APETAGEX":
            headed = data[stop - 9] & 0x80  # a header of the same size in front
            first = stop - int.from_bytes(data[stop - 20 : stop - 16], "little") - (32 if headed else 0)
            if first >= begin and (not headed or data[first : first + 8] == b"APETAGEX"):
                out[first] = [("ape", first), *rest]
    return out


def _id3v1(data: bytes, at: int, tags: dict[str, str]) -> None:
    for name, a, b in (("TIT2", 3, 33), ("TPE1", 33, 63), ("TALB", 63, 93)):
        tags.setdefault(name, data[at + a : at + b].rstrip(b"\0 ").decode("latin-1"))


def parse(data: bytes) -> Stream:
    """Read a stream. Tags at its end count only where the chain of frames ends at their first byte, or
    in what no frame holds, so bytes inside frames are never taken for tags."""
    out = Stream()
    at = _id3(data, out.tags)
    end = len(data)
    trailers = _trailers(data, at)
    chained = False
    while at + 4 <= end:
        h = header(data, at)
        ok = h is not None and h.size >= 4 + 2 * h.crc + h.side and at + h.size <= end and (out.first is None or h.same_stream(out.first))
        if ok and not chained:  # after a break, the next frame or the checksum has to confirm it
            after = header(data, at + h.size) if at + h.size < end else None
            ok = h.same_stream(after) if after else at + h.size in trailers or at + h.size == end or h.crc and _good_crc(data, at, h)
        if not ok:
            found = data.find(b"\xff", at + 1, end)
            found = found if found >= 0 else end
            if tag := min((t for t in trailers if at <= t < found), default=None):
                out.skipped += tag - at
                for kind, place in trailers[tag]:
                    if kind == "id3v1":
                        _id3v1(data, place, out.tags)
                return out
            chained = False
            out.skipped += found - at
            at = found
            continue
        chained = True
        if out.first is None:
            out.first = h
            if _table(data[at : at + h.size], h, out):
                at += h.size
                continue
        out.bad_crc += not _good_crc(data, at, h)
        out.offsets.append(at)
        out.samples += h.samples
        out.kbps.add(h.kbps)
        at += h.size
    out.skipped += max(0, end - at)
    return out


# Two kinds of frames: MPEG-2 layer III, protected, 16 kHz, mono, side information of silence; 144 or 160
# kbit/s. Both have room for a unit; the slower one is the rule, units with an odd sum of bytes get the other.
_HEADS = (bytes([0xFF, 0xF2, 0xD8, 0xC0]), bytes([0xFF, 0xF2, 0xE8, 0xC0]))
_SIDE = bytes(9)
FRAMES = tuple(header(x, 0).size for x in _HEADS)
_LEADS = tuple(x + struct.pack(">H", crc16(x[2:] + _SIDE)) + _SIDE for x in _HEADS)
LEAD = len(_LEADS[0])
TITLE = "payload"


def payload(text: bytes) -> bytes:
    return text + b"\xff" * (-len(text) % UNIT or (0 if text else UNIT))


def embed(data: bytes) -> bytes:
    """A playable stream of variable bitrate that holds ``data``, whose length is a multiple of 576: an
    ID3v2 tag, a frame with the table (number of frames, bytes, 100 places for seeking), then the units."""
    n = len(data) // UNIT
    units = np.frombuffer(data, "u1").reshape(n, UNIT)
    odd = np.zeros(n + 1, bool)
    odd[1:] = np.bitwise_xor.reduce(units, axis=1) & 1
    frames = np.zeros((n + 1, FRAMES[1]), "u1")
    for k in (0, 1):
        frames[odd == k, :LEAD] = np.frombuffer(_LEADS[k], "u1")
    frames[1:, LEAD : LEAD + UNIT] = units
    sizes = np.where(odd, FRAMES[1], FRAMES[0])
    begins = np.cumsum(sizes) - sizes
    size = int(sizes.sum())
    toc = (begins[1 + np.arange(100) * n // 100] * 256 // size).astype("u1").tobytes()
    table = b"Xing" + struct.pack(">III", 7, n, size) + toc
    frames[0, LEAD : LEAD + len(table)] = np.frombuffer(table, "u1")
    text = b"\3" + TITLE.encode()
    tag = b"TIT2" + struct.pack(">I", len(text)) + b"\0\0" + text
    return b"ID3\4\0\0" + struct.pack(">I", len(tag)) + tag + frames[np.arange(FRAMES[1]) < sizes[:, None]].tobytes()


def extract(media: bytes, stream: Stream) -> bytes:
    return b"".join([media[o + LEAD : o + LEAD + UNIT] for o in stream.offsets])


def seek_offsets(stream: Stream, every: int = 16) -> list[int]:
    return stream.offsets[::every]


def index_media(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """Duration and seek table of a column of streams: one narrow pass."""

    def rows(blobs: list) -> dict[str, list]:
        got = [parse(b or b"") for b in blobs]
        return {
            "n_frames": [len(s.offsets) for s in got], "samples": [s.samples for s in got], "sample_rate": [s.first.rate if s.first else None for s in got], "seconds": [s.seconds for s in got],
            "bad_crc": [s.bad_crc for s in got], "skipped_bytes": [s.skipped for s in got], "variable": [len(s.kbps) > 1 for s in got], "title": [s.tags.get("TIT2") for s in got], "offsets": [s.offsets for s in got],
        }

    from pyspark.sql import functions as F

    schema = "n_frames long, samples long, sample_rate int, seconds double, bad_crc long, skipped_bytes long, variable boolean, title string, offsets array<long>"
    return _map_binary(media.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{media_col}`").alias("media")), rows, schema)


def _map_binary(df: DataFrame, fn, schema: str) -> DataFrame:
    import pyarrow as pa
    from pyspark.sql import types as T

    full = T._parse_datatype_string("doc_id long, " + schema)

    def run(batches):
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(full)
        for batch in batches:
            for part in (batch.slice(k, 256) for k in range(0, batch.num_rows, 256)):
                got = fn(part.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([part.column(0)] + [pa.array(got[f.name], f.type) for f in list(arrow)[1:]], schema=arrow)

    return df.mapInArrow(run, full)


def store_documents(docs: DataFrame, **columns: str) -> DataFrame:
    """doc_id, n_bytes and the media column, written as Parquet in the shared folder and read back."""
    from pyspark.sql import functions as F

    from .common import id_text

    # Texts go to Python as binary: the JVM's UTF-8 bytes are what is stored.
    raw = id_text(docs, **columns).select("doc_id", F.coalesce(F.col("text").cast("binary"), F.lit(b"")).alias("raw"))
    media = _map_binary(raw, lambda texts: {"n_bytes": [len(t) for t in texts], "media": [embed(payload(t)) for t in texts]}, "n_bytes long, media binary")
    return materialize(media, "media")


def digests(docs: DataFrame) -> DataFrame:
    """Digests and features of the stored streams, all computed from the bytes read back."""
    from pyspark.sql import functions as F

    stored = store_documents(docs)

    def rows(blobs: list) -> dict[str, list]:
        out: dict[str, list] = {k: [] for k in ("payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "duration_ms", "seek_offsets")}
        for media in blobs:
            s = parse(media)
            data = extract(media, s)
            seek = seek_offsets(s)
            out["payload_bytes"].append(len(data))
            out["payload_sha256"].append(hashlib.sha256(data).hexdigest())
            out["tail_crc32"].append(zlib.crc32(data[-32:]))
            out["media_bytes"].append(len(media))
            out["media_sha256"].append(hashlib.sha256(media).hexdigest())
            crc = zlib.crc32(np.asarray(s.offsets, "<i8").tobytes())
            out["feature"].append(f"rate={s.first.rate};frames={len(s.offsets)};table_frames={s.table.get('frames')};samples={s.samples};bad_crc={s.bad_crc};skipped={s.skipped};offsets_crc32={crc}")
            out["duration_ms"].append(s.samples * 1000 / s.first.rate)
            out["seek_offsets"].append(seek)
        return out

    done = _map_binary(stored.select("doc_id", F.struct("n_bytes", "media").alias("m")), lambda ms: {"n_bytes": [m["n_bytes"] for m in ms]} | rows([m["media"] for m in ms]), "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, duration_ms double, seek_offsets array<long>")
    return done
