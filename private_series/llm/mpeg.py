"""MPEG audio in binary columns: parsing, and a container of frames for any payload.

``parse_mpeg`` reads a stream as players must: it reads an ID3v2 tag (2.2 to 2.4) at the start and an ID3v1 tag at the end, looks for frame
headers, accepts one only if its length leads to another header of the same kind or to the end, resynchronises after
damage, verifies the checksum of protected frames of all three layers, reads the table of a variable-bitrate header (either kind, with encoder
delay and padding where given), and gives exact durations (samples and sample rate, not rounded seconds) and the byte offset of every frame for
seeking.

``store_payload`` puts bytes, 576 a frame, into the main data of MPEG-2 layer III frames, so any column
of texts can be carried, checked and read back without loss.

Edge cases: null bytes parse to null; an empty stream has no frames; bytes that are not MPEG count as skipped; a cut last frame is
left out and counted as skipped; repeated rows are equal; extra columns pass through; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import StructType

from private_series.llm.common import utf8

UNIT, ROWS = 576, 500
#: Fixed values of the format: kilobits a second by (MPEG-1?, layer) and index 1 to 14; hertz by version bits and index.
BITRATES = {
    (True, 1): (32, 64, 96, 128, 160, 192, 224, 256, 288, 320, 352, 384, 416, 448),
    (True, 2): (32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384),
    (True, 3): (32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320),
    (False, 1): (32, 48, 56, 64, 80, 96, 112, 128, 144, 160, 176, 192, 224, 256),
    (False, 2): (8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
    (False, 3): (8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
}
RATES = {3: (44100, 48000, 32000), 2: (22050, 24000, 16000), 0: (11025, 12000, 8000)}


@cache
def _crc_table() -> tuple[int, ...]:
    out = []
    for k in range(256):
        r = k << 8
        for _ in range(8):
            r = (r << 1 ^ (0x8005 if r & 0x8000 else 0)) & 0xFFFF
        out.append(r)
    return tuple(out)


def crc16(data: bytes, r: int = 0xFFFF, bits: int | None = None) -> int:
    """The format's checksum: polynomial x^16 + x^15 + x^2 + 1, all ones at first; of the first ``bits`` bits of data."""
    table, whole = _crc_table(), len(data) if bits is None else bits // 8
    for x in data[:whole]:
        r = (r << 8 & 0xFFFF) ^ table[r >> 8 ^ x]
    for k in range(0 if bits is None else bits % 8):
        top = (r >> 15) ^ (data[whole] >> (7 - k) & 1)
        r = (r << 1 & 0xFFFF) ^ (0x8005 if top else 0)
    return r


@dataclass(frozen=True)
class Header:
    version: int  # bits: 3 MPEG-1, 2 MPEG-2, 0 MPEG-2.5
    layer: int
    protected: bool
    kbps: int
    rate: int
    mono: bool
    length: int
    samples: int
    joint: int = 32  # first subband that both channels share (layers I and II)

    @property
    def bands(self) -> tuple[int, ...]:
        """Bits of the allocation of each subband (layers I and II)."""
        if self.layer == 1:
            return (4,) * 32
        if self.version != 3:
            return (4,) * 4 + (3,) * 7 + (2,) * 19
        each = self.kbps if self.mono else self.kbps // 2
        if each < 56:
            return (4,) * 2 + (3,) * (10 if self.rate == 32000 else 6)
        return (4,) * 11 + (3,) * 12 + (2,) * (7 if each >= 96 and self.rate != 48000 else 4)

    def guarded(self, body: bytes) -> int:
        """Bits behind the checksum that it covers."""
        if self.layer == 3:
            return 8 * self.side
        channels = [1 if self.mono or k >= self.joint else 2 for k in range(len(self.bands))]
        bits = sum(n * c for n, c in zip(self.bands, channels, strict=True))
        if self.layer == 1:
            return bits
        # layer II: two more bits for each channel of a subband that has any bits allocated
        number, at, more = int.from_bytes(body[: (bits + 7) // 8].ljust((bits + 7) // 8, b"\0"), "big"), (bits + 7) // 8 * 8, 0
        for n, c in zip(self.bands, channels, strict=True):
            for _ in range(c):
                at -= n
                if number >> at & ((1 << n) - 1):
                    more += 2 if c == 2 or self.mono else 4
        return bits + more

    @property
    def side(self) -> int:
        """Bytes of side information (layer III)."""
        if self.layer != 3:
            return 0
        return (17 if self.mono else 32) if self.version == 3 else (9 if self.mono else 17)

    @property
    def kind(self) -> tuple:
        return self.version, self.layer, self.rate


@cache
def header(word: int) -> Header | None:
    """Header of the 32-bit word, or None if no frame can begin so."""
    version, layer, rate, index = word >> 19 & 3, 4 - (word >> 17 & 3), word >> 10 & 3, word >> 12 & 15
    if word >> 21 != 0x7FF or version == 1 or layer == 4 or rate == 3 or index in (0, 15) or word & 3 == 2:
        return None
    kbps, hertz, pad = BITRATES[version == 3, layer][index - 1], RATES[version][rate], word >> 9 & 1
    samples = 384 if layer == 1 else 576 if layer == 3 and version != 3 else 1152
    length = (12 * kbps * 1000 // hertz + pad) * 4 if layer == 1 else samples // 8 * kbps * 1000 // hertz + pad
    mode = word >> 6 & 3
    return Header(version, layer, not word >> 16 & 1, kbps, hertz, mode == 3, length, samples, 4 * (1 + (word >> 4 & 3)) if mode == 1 else 32)


@dataclass
class Stream:
    """What a parse finds."""

    tags: dict[str, str] = field(default_factory=dict)
    rate: int = 0
    samples: int = 0
    offsets: list[int] = field(default_factory=list)
    lengths: list[int] = field(default_factory=list)
    checked: int = 0
    damaged: int = 0
    skipped: int = 0
    kbps_min: int = 0
    kbps_max: int = 0
    vbr: dict | None = None

    @property
    def played(self) -> int:
        """Samples without the encoder's delay and padding."""
        vbr = self.vbr or {}
        return max(0, self.samples - vbr.get("delay", 0) - vbr.get("padding", 0))

    def seek(self, sample: int) -> int | None:
        """Offset of the frame that holds a sample; the last frame beyond the end, None without frames."""
        if not self.offsets:
            return None
        return self.offsets[min(len(self.offsets) - 1, sample * len(self.offsets) // self.samples)]


def _syncsafe(b: bytes) -> int:
    return b[0] << 21 | b[1] << 14 | b[2] << 7 | b[3]


_ENCODINGS = ("latin-1", "utf-16", "utf-16-be", "utf-8")
_OLD = (("title", 3, 33), ("artist", 33, 63), ("album", 63, 93), ("year", 93, 97), ("comment", 97, 127))


def _joined(data: bytes) -> bytes:
    """Without the zero bytes that keep tags from looking like frames."""
    return data.replace(b"\xff\x00", b"\xff")


def _tags(data: bytes) -> tuple[dict[str, str], int]:
    """Text frames of an ID3v2 tag (2.2, 2.3 or 2.4) at the start, and its length."""
    if data[:3] != b"ID3" or len(data) < 10 or not 2 <= data[3] <= 4 or max(data[6:10]) > 127:
        return {}, 0
    version, flags, end, out = data[3], data[5], 10 + _syncsafe(data[6:10]), {}
    body = data[10:end]
    if flags & 128 and version < 4:
        body = _joined(body)
    at, wide = 0, 3 if version == 2 else 4
    if flags & 64 and version > 2 and len(body) >= 4:  # extended header
        at = _syncsafe(body[:4]) if version == 4 else 4 + int.from_bytes(body[:4], "big")
    head = 2 * wide + (2 if version > 2 else 0)
    while at + head <= len(body) and body[at]:
        name, raw = body[at : at + wide], body[at + wide : at + 2 * wide]
        n = _syncsafe(raw) if version == 4 else int.from_bytes(raw, "big")
        text, form = body[at + head : at + head + n], body[at + head - 1] if version == 4 else 0
        if form & 1:
            text = text[4:]  # length before unsynchronisation
        if form & 2 or flags & 128 and version == 4:
            text = _joined(text)
        if name[:1] == b"T" and text and not form & 12:  # packed or locked texts stay unread
            out[name.decode("latin-1")] = text[1:].decode(_ENCODINGS[text[0] & 3], "replace").rstrip("\0")
        at += head + n
    return out, end + 10 * bool(flags & 16)


def _old_tags(data: bytes) -> dict[str, str]:
    """Fields of an ID3v1 tag of 128 bytes."""
    out = {f"v1 {name}": data[a:b].split(b"\0")[0].decode("latin-1").rstrip() for name, a, b in _OLD}
    if data[125] == 0 and data[126]:
        out["v1 track"] = str(data[126])
    out["v1 genre"] = str(data[127])
    return {k: v for k, v in out.items() if v}


def _vbr(data: bytes, at: int, h: Header) -> dict | None:
    """The variable-bitrate table in a frame: frames and bytes, with 100 relative seek points (Xing) or the lengths of runs of frames (VBRI)."""
    other = at + 36
    if data[other : other + 4] == b"VBRI":
        n, unit, width, run = (int.from_bytes(data[other + k : other + k + 2], "big") for k in (18, 20, 22, 24))
        toc = [unit * int.from_bytes(data[p : p + width], "big") for p in range(other + 26, min(other + 26 + n * width, len(data)), width)] if width else []
        return {"bytes": int.from_bytes(data[other + 10 : other + 14], "big"), "frames": int.from_bytes(data[other + 14 : other + 18], "big"), "run": run, "runs": toc}
    start = at + 4 + 2 * h.protected + h.side
    if data[start : start + 4] not in (b"Xing", b"Info"):
        return None
    flags, p, out = int.from_bytes(data[start + 4 : start + 8], "big"), start + 8, {}
    for bit, name in ((1, "frames"), (2, "bytes")):
        if flags & bit:
            out[name] = int.from_bytes(data[p : p + 4], "big")
            p += 4
    if flags & 4:
        out["toc"] = data[p : p + 100]
        p += 100
    p += 4 * bool(flags & 8)
    if data[p : p + 3] in (b"LAM", b"Lav") and p + 24 <= at + h.length:  # encoder's name, then delay and padding of 12 bits each
        trim = int.from_bytes(data[p + 21 : p + 24], "big")
        out |= {"delay": trim >> 12, "padding": trim & 0xFFF}
    return out


def parse_mpeg(data: bytes) -> Stream:
    """Tags, frames, checks, exact duration and seek offsets of a stream."""
    out = Stream()
    out.tags, at = _tags(data)
    end = len(data)
    closing = end - 128 if end >= 128 and data[end - 128 : end - 125] == b"TAG" else end  # an ID3v1 tag, if the frames end there
    kind, synced = None, False
    while at + 4 <= end:
        if at == closing:
            out.tags |= _old_tags(data[closing:])
            end = closing
            break
        h = header(int.from_bytes(data[at : at + 4], "big"))
        nxt = at + h.length if h else 0
        good = h is not None and h.length > 4 and nxt <= end and (kind in (None, h.kind))
        if good and not synced and nxt not in (end, closing):  # after a loss a header counts if another follows
            other = header(int.from_bytes(data[nxt : nxt + 4], "big")) if nxt + 4 <= end else None
            good = other is not None and other.kind == h.kind
        if not good:
            found = data.find(b"\xff", at + 1)
            found = found if found >= 0 else end
            step = (closing if at < closing < found else found) - at
            out.skipped, at, synced = out.skipped + step, at + step, False
            continue
        synced = True
        if kind is None:
            kind, out.rate = h.kind, h.rate
        if h.protected:
            stored = int.from_bytes(data[at + 4 : at + 6], "big")
            body = data[at + 6 : nxt]
            bits = min(h.guarded(body), 8 * len(body))
            ok = crc16(body, crc16(data[at + 2 : at + 4]), bits) == stored
            out.checked, out.damaged = out.checked + ok, out.damaged + (not ok)
        table = _vbr(data, at, h) if not out.offsets and out.vbr is None else None
        if table is not None:
            out.vbr = table | {"at": at}
        else:
            out.offsets.append(at)
            out.lengths.append(h.length)
            out.samples += h.samples
            out.kbps_min, out.kbps_max = min(out.kbps_min or h.kbps, h.kbps), max(out.kbps_max, h.kbps)
        at = nxt
    out.skipped += max(0, end - at)
    return out


# A frame of UNIT payload bytes: MPEG-2 layer III, 16 kHz, mono, protected; 144 or 160 kbit/s in turn.
_SIDE = 9


def _frame(kbps_index: int, body: bytes) -> bytes:
    word = 0x7FF << 21 | 2 << 19 | 1 << 17 | kbps_index << 12 | 2 << 10 | 3 << 6
    h = header(word)
    head, side = word.to_bytes(4, "big"), bytes(_SIDE)
    crc = crc16(side, crc16(head[2:]))
    return head + crc.to_bytes(2, "big") + side + body + bytes(h.length - 6 - _SIDE - len(body))


@cache
def _shells() -> tuple[tuple[bytes, bytes], ...]:
    """What stands before and after the payload in the two kinds of frames."""
    out = []
    for index in (13, 14):
        f = _frame(index, b"\x01" * UNIT)
        out.append((f[: 6 + _SIDE], f[6 + _SIDE + UNIT :]))
    return tuple(out)


def padded(payload: bytes) -> bytes:
    """Payload with bytes 255 up to a positive multiple of the unit."""
    return payload + b"\xff" * (UNIT - len(payload) % UNIT if len(payload) % UNIT or not payload else 0)


def store_payload(payload: bytes) -> bytes:
    """An MPEG stream whose frames carry the payload (a positive multiple of the unit)."""
    shells, n = _shells(), len(payload) // UNIT
    frames = []
    for k in range(n):
        before, after = shells[k & 1]
        frames += (before, payload[k * UNIT : (k + 1) * UNIT], after)
    body = b"".join(frames)
    text = b"\x00frame payload"
    tag = b"TIT2" + len(text).to_bytes(4, "big") + b"\0\0" + text
    tag = b"ID3\x03\0\0" + bytes((len(tag) >> s) & 127 for s in (21, 14, 7, 0)) + tag
    pair = sum(len(a) + len(b) + UNIT for a, b in shells)
    one = len(shells[0][0]) + len(shells[0][1]) + UNIT
    ends = lambda k: k // 2 * pair + k % 2 * one
    toc = bytes(min(255, 256 * ends(p * n // 100) // max(1, len(body))) for p in range(100))
    info = _frame(13, b"Xing" + (7).to_bytes(4, "big") + n.to_bytes(4, "big") + len(body).to_bytes(4, "big") + toc)
    return tag + info + body


def read_payload(media: bytes, stream: Stream | None = None) -> bytes:
    """The payload of a stream made by store_payload, from its bytes."""
    stream = stream or parse_mpeg(media)
    return b"".join([media[at + 6 + _SIDE : at + 6 + _SIDE + UNIT] for at in stream.offsets])


def _added(df: DataFrame, columns: str, drop: tuple[str, ...], add) -> DataFrame:
    """df with columns made from rows by ``add(batch, first, last)``, in small batches, for media are large; drop: columns left out."""
    made = StructType.fromDDL(columns)
    new = made.fieldNames()
    kept = [c for c in df.columns if c not in drop and c not in new]
    schema = StructType([df.schema[c] for c in kept] + list(made.fields))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for first in range(0, len(b), ROWS):
                part = b.slice(first, ROWS)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in kept), *add(part)], [*kept, *new])

    return df.mapInArrow(run, schema)


def media_column(docs: DataFrame, text: str = "text", name: str = "media") -> DataFrame:
    """docs with each text (null: empty) stored as an MPEG stream, and n_bytes, its length before padding."""

    def add(b: pa.RecordBatch) -> list[pa.Array]:
        texts = [t or b"" for t in utf8(b.column(text))]
        return [pa.array([len(t) for t in texts], pa.int64()), pa.array([store_payload(padded(t)) for t in texts], pa.binary())]

    return _added(docs, f"n_bytes bigint, {name} binary", (), add)


PROBE = "frames int, samples bigint, played bigint, rate int, kbps_min int, kbps_max int, checked int, damaged int, skipped bigint, vbr_frames bigint, vbr_bytes bigint, tags map<string,string>, offsets array<bigint>"


def _probed(s: Stream) -> dict:
    vbr = s.vbr or {}
    return {
        "frames": len(s.offsets), "samples": s.samples, "played": s.played, "rate": s.rate, "kbps_min": s.kbps_min, "kbps_max": s.kbps_max, "checked": s.checked, "damaged": s.damaged, "skipped": s.skipped,
        "vbr_frames": vbr.get("frames"), "vbr_bytes": vbr.get("bytes"), "tags": list(s.tags.items()), "offsets": s.offsets,
    }


_ARROW = pa.struct([("frames", pa.int32()), ("samples", pa.int64()), ("played", pa.int64()), *((c, pa.int32()) for c in ("rate", "kbps_min", "kbps_max", "checked", "damaged")), *((c, pa.int64()) for c in ("skipped", "vbr_frames", "vbr_bytes")), ("tags", pa.map_(pa.string(), pa.string())), ("offsets", pa.list_(pa.int64()))])


def probe_media(df: DataFrame, media: str = "media", name: str = "mpeg") -> DataFrame:
    """df with what parsing each binary value gives (struct of PROBE; null for null): exact duration is played / rate, offsets are for seeking."""

    def add(b: pa.RecordBatch) -> list[pa.Array]:
        return [pa.array([None if v is None else _probed(parse_mpeg(v)) for v in b.column(media).to_pylist()], _ARROW)]

    return _added(df, f"{name} struct<{', '.join(c.replace(' ', ': ') for c in PROBE.split(', '))}>", (), add)


DIGEST = "payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string, frames int, samples bigint, rate int, offsets array<bigint>"


def media_digest(df: DataFrame, media: str = "media") -> DataFrame:
    """df with the columns of DIGEST in place of the media: the payload read back from each stream, the stream, its duration and seek offsets."""

    def add(b: pa.RecordBatch) -> list[pa.Array]:
        rows = []
        for v in b.column(media).to_pylist():
            if v is None:
                rows.append((None,) * 10)
                continue
            s = parse_mpeg(v)
            payload = read_payload(v, s)
            whole = bool(s.vbr) and s.vbr["frames"] == len(s.offsets) and s.vbr["bytes"] == sum(s.lengths)
            feature = f"frames={len(s.offsets)};samples={s.samples};rate={s.rate};kbps={s.kbps_min}-{s.kbps_max};checked={s.checked};damaged={s.damaged};skipped={s.skipped};table={'ok' if whole else 'bad'}"
            rows.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(v), hashlib.sha256(v).hexdigest(), feature, len(s.offsets), s.samples, s.rate, s.offsets))
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int64(), pa.int32(), pa.list_(pa.int64())]
        return [pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)]

    return _added(df, DIGEST, (media,), add)
