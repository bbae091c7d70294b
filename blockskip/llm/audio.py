"""MPEG audio columns: a frame writer, and a reader that resynchronises on frame headers, parses tags and
variable-bitrate tables, verifies checksums and derives exact durations and frame seek offsets.

``store`` carries bytes losslessly in the ancillary part of silent mono frames (the format's unit of
8 bits), under an ID3v2 tag that holds their number and behind a table frame with a seek table; the last
frame takes the smallest bitrate that holds what is left, so streams are of variable bitrate.

Edge cases: null and empty texts store 64 zero bytes; equal texts give equal media; very long texts
become more frames; repeated rows and null ids are carried; an empty table gives an empty result; other
columns are ignored.  ``probe`` never raises on junk: it skips to the next plausible header and counts
what it skipped.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

UNIT = 64
# Fixed values of the format: bitrates in kbit/s by (version 1?, layer) and index, sample rates of version 1.
BITRATES = {
    (True, 1): (0, 32, 64, 96, 128, 160, 192, 224, 256, 288, 320, 352, 384, 416, 448),
    (True, 2): (0, 32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384),
    (True, 3): (0, 32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320),
    (False, 1): (0, 32, 48, 56, 64, 80, 96, 112, 128, 144, 160, 176, 192, 224, 256),
    (False, 2): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
    (False, 3): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
}
RATES = (44100, 48000, 32000)
OWNER = b"payload-length\x00"
# Fixed values of layer II: bits of each subband's allocation, by table (runs of subbands and their bits).
ALLOCATION = (((11, 4), (12, 3), (4, 2)), ((11, 4), (12, 3), (7, 2)), ((2, 4), (6, 3)), ((2, 4), (10, 3)), ((4, 4), (7, 3), (19, 2)))
_SIDE = 17  # bytes of side information of a mono frame of layer III, version 1


def _crc_table() -> list[int]:
    out = []
    for i in range(256):
        c = i << 8
        for _ in range(8):
            c = (c << 1) ^ (0x8005 if c & 0x8000 else 0)
        out.append(c & 0xFFFF)
    return out


_CRC = _crc_table()


@lru_cache(maxsize=65536)
def frame_crc(protected: bytes) -> int:
    """The format's 16-bit check over the last two header bytes and the side information."""
    c = 0xFFFF
    for b in protected:
        c = ((c << 8) & 0xFFFF) ^ _CRC[(c >> 8) ^ b]
    return c


class Header:
    """What the four header bytes say."""

    __slots__ = ("bitrate", "bound", "channels", "checked", "kind", "layer", "length", "rate", "samples", "side", "version1")


def _bits(data: bytes, at: int, n: int) -> int:
    """``n`` bits from bit ``at`` on."""
    end = at + n
    return int.from_bytes(data[at // 8 : (end + 7) // 8], "big") >> (-end % 8) & ((1 << n) - 1)


def _bit_crc(data: bytes, bits: int) -> int:
    """The check over a number of bits."""
    c = 0xFFFF
    for i in range(bits):
        c = ((c << 1) & 0xFFFF) ^ (0x8005 if (c >> 15) ^ (data[i // 8] >> (7 - i % 8) & 1) else 0)
    return c


def protected_bits(h: Header, body: bytes) -> int:
    """How many bits of a frame's body its check covers: the side information of layer III, the bit allocation of
    layer I, the allocation and scale factor selection of layer II."""
    if h.layer == 3:
        return 8 * h.side
    if h.layer == 1:
        return 4 * (h.channels * min(h.bound, 32) + 32 - min(h.bound, 32))
    each = h.bitrate // h.channels
    if not h.version1:
        table = 4
    elif (h.rate == 48000 and each >= 56) or 56 <= each <= 80:
        table = 0
    elif h.rate != 48000 and each >= 96:
        table = 1
    else:
        table = 2 if h.rate != 32000 and each <= 48 else 3
    at, chosen, subband = 0, 0, 0
    for run, width in ALLOCATION[table]:
        for _ in range(run):
            shared = subband >= h.bound
            for _ in range(1 if shared else h.channels):
                used = at + width <= 8 * len(body) and _bits(body, at, width) > 0
                chosen += used * (h.channels if shared else 1)
                at += width
            subband += 1
    return at + 2 * chosen


def check_holds(h: Header, frame: bytes) -> bool:
    """Whether a checked frame's 16 bits agree with what they protect."""
    if len(frame) < 6:
        return False
    told, body = struct.unpack(">H", frame[4:6])[0], frame[6:]
    if h.layer == 3:
        return len(body) >= h.side and told == frame_crc(frame[2:4] + body[: h.side])
    bits = protected_bits(h, body)
    return bits <= 8 * len(body) and told == _bit_crc(frame[2:4] + body, 16 + bits)


@lru_cache(maxsize=4096)
def header(b: bytes) -> Header | None:
    """The parsed header, or None if these bytes are none (free format counts as none)."""
    if len(b) < 4 or b[0] != 0xFF or b[1] & 0xE0 != 0xE0:
        return None
    version, layer = b[1] >> 3 & 3, 4 - (b[1] >> 1 & 3)
    index, rate = b[2] >> 4, b[2] >> 2 & 3
    if version == 1 or layer == 4 or index in (0, 15) or rate == 3 or b[3] & 3 == 2:
        return None
    h = Header()
    h.version1, h.layer = version == 3, layer
    h.bitrate = BITRATES[h.version1, layer][index]
    h.rate = RATES[rate] // {3: 1, 2: 2, 0: 4}[version]
    pad = b[2] >> 1 & 1
    h.samples = 384 if layer == 1 else 1152 if layer == 2 or h.version1 else 576
    h.length = (12000 * h.bitrate // h.rate + pad) * 4 if layer == 1 else h.samples // 8 * 1000 * h.bitrate // h.rate + pad
    mono = b[3] >> 6 == 3
    h.side = 0 if layer != 3 else (17 if mono else 32) if h.version1 else (9 if mono else 17)
    h.channels = 1 if mono else 2
    h.bound = 4 * ((b[3] >> 4 & 3) + 1) if b[3] >> 6 == 1 else 32
    h.checked = not b[1] & 1
    h.kind = (version, layer, h.rate)
    return h


def _syncsafe(n: int) -> bytes:
    return bytes((n >> s) & 0x7F for s in (21, 14, 7, 0))


def _frame_head(index: int) -> bytes:
    return bytes((0xFF, 0xFA, index << 4 | 1 << 2, 0xC0))


@lru_cache(maxsize=16)
def _opening(index: int) -> tuple[bytes, int]:
    """Header, check and side information of a silent frame of this bitrate, and the bytes that fit behind."""
    head = _frame_head(index)
    open_ = head + struct.pack(">H", frame_crc(head[2:] + bytes(_SIDE))) + bytes(_SIDE)
    return open_, header(head).length - len(open_)


def store(payload: bytes) -> bytes:
    """A variable-bitrate MPEG-1 layer III stream that carries ``payload``."""
    frames, at = [], 0
    top, room = _opening(14)
    while at < len(payload):
        part = payload[at : at + room]
        at += len(part)
        if len(part) == room:
            frames.append(top + part)
        else:
            opening, fits = next(x for x in map(_opening, range(1, 15)) if x[1] >= len(part))
            frames.append(opening + part + bytes(fits - len(part)))
    body = OWNER + struct.pack(">Q", len(payload))
    tag = b"PRIV" + struct.pack(">IH", len(body), 0) + body
    tag = b"ID3\x03\x00\x00" + _syncsafe(len(tag)) + tag
    opening, fits = next(x for x in map(_opening, range(1, 15)) if x[1] >= 120)
    total = len(opening) + fits + sum(map(len, frames))
    places, place = [], len(opening) + fits
    for f in frames:
        places.append(place)
        place += len(f)
    toc = bytes(min(255, 256 * places[len(frames) * k // 100] // total) for k in range(100))
    table = b"Xing" + struct.pack(">III", 7, len(frames), total) + toc
    return tag + opening + table + bytes(fits - len(table)) + b"".join(frames)


def seek_table(frame: bytes, body: int) -> dict | None:
    """The variable-bitrate table that a first frame carries, of either kind; None if it carries none or a broken one.

    ``points`` are 100 shares of the stream in 256ths, or the bytes that each entry spans."""
    if frame[body : body + 4] in (b"Xing", b"Info") and len(frame) >= body + 8:
        flags = struct.unpack(">I", frame[body + 4 : body + 8])[0]
        n = (flags & 1) + (flags >> 1 & 1)
        end = body + 8 + 4 * n
        if len(frame) < end + 100 * (flags >> 2 & 1):
            return None
        fields = list(struct.unpack(f">{n}I", frame[body + 8 : end]))
        points = list(frame[end : end + 100]) if flags & 4 else []
        return {"kind": "shares", "frames": fields[0] if flags & 1 else None, "bytes": fields[-1] if flags & 2 else None, "points": points}
    if frame[36:40] == b"VBRI" and len(frame) >= 62:
        size, frames, entries, scale, width, per = struct.unpack(">IIHHHH", frame[46:62])
        if width not in (1, 2, 3, 4) or len(frame) < 62 + entries * width:
            return None
        points = [scale * int.from_bytes(frame[62 + width * i : 62 + width * (i + 1)], "big") for i in range(entries)]
        return {"kind": "spans", "frames": frames, "bytes": size, "points": points, "per": per}
    return None


def seek_points(table: dict, stop: int) -> list[int]:
    """Byte offsets that a table's entries point to."""
    if table["kind"] == "shares":
        whole = table["bytes"] or stop - table["at"]
        return [table["at"] + p * whole // 256 for p in table["points"]]
    out, at = [], table["at"]
    for span in table["points"]:
        out.append(at)
        at += span
    return out


def probe(media: bytes) -> dict:
    """Parse a stream: tags, table, frames, checks, samples, seek offsets, and the carried bytes if a tag tells their number."""
    n, at, tags, carried = len(media), 0, [], None
    while media[at : at + 3] == b"ID3" and at + 10 <= n:
        size = sum((media[at + 6 + i] & 0x7F) << s for i, s in enumerate((21, 14, 7, 0)))
        end, x = min(n, at + 10 + size), at + 10
        major = media[at + 3]
        while x + 10 <= end and media[x : x + 4].strip(b"\0"):
            long = struct.unpack(">I", media[x + 4 : x + 8])[0]
            if major == 4:
                long = sum((media[x + 4 + i] & 0x7F) << s for i, s in enumerate((21, 14, 7, 0)))
            body = media[x + 10 : min(end, x + 10 + long)]
            tags.append(media[x : x + 4].decode("latin-1"))
            if tags[-1] == "PRIV" and body.startswith(OWNER) and len(body) >= len(OWNER) + 8:
                carried = struct.unpack(">Q", body[len(OWNER) : len(OWNER) + 8])[0]
            x += 10 + long
        at = end
    stop = n - 128 if n - at >= 128 and media[n - 128 : n - 125] == b"TAG" else n
    if stop < n:
        tags.append("TAG")
    offsets, parts, skipped, resyncs, good, bad, samples = [], [], 0, 0, 0, 0, 0
    table, kind, bitrates, rate = None, None, set(), 0
    while at + 4 <= stop:
        h = header(bytes(media[at : at + 4]))
        if h is not None and kind is not None and h.kind != kind:
            h = None
        if h is not None:
            after = at + h.length
            if after > stop or (after + 4 <= stop and header(bytes(media[after : after + 4])) is None and not (kind is not None and after > stop - 4)):
                # a frame whose successor is no frame is trusted only if its check agrees
                if not (after <= stop and h.checked and check_holds(h, bytes(media[at:after]))):
                    h = None
        if h is None:
            nxt = media.find(b"\xff", at + 1, stop)
            nxt = stop if nxt < 0 else nxt
            skipped += nxt - at
            resyncs += 1
            at = nxt
            continue
        kind, rate = h.kind, h.rate
        body = at + 4 + 2 * h.checked + h.side
        if h.checked:
            holds = check_holds(h, bytes(media[at:after]))
            good, bad = good + holds, bad + (not holds)
        found = None if table is not None or offsets else seek_table(bytes(media[at:after]), body - at)
        if found is not None:
            table = found | {"at": at}
        else:
            offsets.append(at)
            samples += h.samples
            bitrates.add(h.bitrate)
            parts.append(media[body : at + h.length])
        at += h.length
    skipped += max(0, stop - at)
    if table is not None:
        table["seeks"] = seek_points(table, stop)
    payload = b"".join(parts)[:carried] if carried is not None else b""
    return {"tags": tags, "table": table, "offsets": offsets, "samples": samples, "rate": rate, "good": good, "bad": bad, "resyncs": resyncs,
            "skipped": skipped, "variable": len(bitrates) > 1, "payload": payload}


def payload_of(text: str | None) -> bytes:
    """The text as UTF-8, filled with zero bytes up to a positive multiple of UNIT."""
    raw = (text or "").encode()
    return raw + bytes(-len(raw) % UNIT if raw else UNIT)


def media_column(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media): each text stored as an MPEG audio stream."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                media = [store(payload_of(t)) for t in part.column("text").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("n_bytes"), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "media"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"), "text")
    return rows.mapInArrow(run, "doc_id long, n_bytes long, media binary")


PROBED = (
    "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, "
    "feature string, duration_samples long, sample_rate long, crc_good long, crc_bad long, resyncs long, seek_offsets array<long>"
)


def probed(media: DataFrame) -> DataFrame:
    """Reads (doc_id, n_bytes, media) back: digests of the carried bytes, the exact duration as a number of
    samples and their rate, outcomes of checks, and the byte offset of each frame."""
    names = [x.split()[0] for x in PROBED.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                rows = []
                for doc, size, media in zip(*(part.column(c).to_pylist() for c in ("doc_id", "n_bytes", "media")), strict=True):
                    p = probe(media)
                    data = p["payload"]
                    seek = zlib.crc32(struct.pack(f"<{len(p['offsets'])}Q", *p["offsets"]))
                    feature = f"rate={p['rate']};samples={p['samples']};frames={len(p['offsets'])};table={(p['table'] or {}).get('frames')};vbr={int(p['variable'])};checks={p['good']}/{p['good'] + p['bad']};tags={','.join(p['tags'])};seek={seek:08x}"
                    rows.append((doc, size, len(data), hashlib.sha256(data).hexdigest(), zlib.crc32(data[-UNIT:]), len(media),
                                 hashlib.sha256(media).hexdigest(), feature, p["samples"], p["rate"], p["good"], p["bad"], p["resyncs"], p["offsets"]))
                kinds = {"payload_sha256": pa.string(), "media_sha256": pa.string(), "feature": pa.string(), "seek_offsets": pa.list_(pa.int64())}
                yield pa.RecordBatch.from_arrays([pa.array(c, kinds.get(k, pa.int64())) for k, c in zip(names, zip(*rows, strict=True), strict=True)], names)

    return media.mapInArrow(run, PROBED)
