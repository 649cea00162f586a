"""MPEG audio media columns: MPEG-1 layer III streams that carry bytes losslessly.

A stored form is a complete stream: a version 2.4 tag, a frame with the table of a
variable-bitrate stream, then frames of digital silence. Their side information says
that no bit belongs to the sound, so all bytes behind it are ancillary data that
decoders skip; they hold the payload. Every frame is protected by a checksum. The
reader knows nothing of the writer: it skips the tag, resynchronises on frame
headers, verifies checksums, compares the table and its seek points with the frames that
it found, and derives exact durations and the byte offset of each frame. Only layer III of
MPEG-1 is read.
"""

from __future__ import annotations

import struct

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tailsieve.llm.common import chunks, documents, saved

# Fixed values of the format: kbit/s by index for MPEG-1 layer III, Hz by index for MPEG-1,
# samples of a layer III frame, bytes of side information of a mono frame.
BITRATES = (0, 32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320)
RATES = (44100, 48000, 32000)
SAMPLES, SIDE = 1152, 17
RATE = 48000
HEAD = 4 + 2 + SIDE


def frame_bytes(bitrate: int, rate: int = RATE, padding: int = 0) -> int:
    return 144_000 * bitrate // rate + padding


def crc16(data: bytes) -> int:
    """The checksum of the format: polynomial 0x8005, start 0xFFFF, most significant bit first."""
    crc = 0xFFFF
    for byte in data:
        crc ^= byte << 8
        for _ in range(8):
            crc = (crc << 1 ^ 0x8005 if crc & 0x8000 else crc << 1) & 0xFFFF
    return crc


_heads: dict[int, bytes] = {}


def silent_head(index: int) -> bytes:
    """Header, checksum and empty side information of a protected mono frame at 48 kHz."""
    if index not in _heads:
        head = bytes((0xFF, 0xFA, index << 4 | 1 << 2, 0xC0))
        _heads[index] = head + struct.pack(">H", crc16(head[2:] + bytes(SIDE))) + bytes(SIDE)
    return _heads[index]


def _syncsafe(n: int) -> bytes:
    return bytes((n >> s) & 0x7F for s in (21, 14, 7, 0))


def _text_frame(key: bytes, body: bytes) -> bytes:
    return key + _syncsafe(len(body)) + b"\0\0" + body


def encode(payload: bytes) -> bytes:
    """The stream of a payload: frames of 320 kbit/s, the last of the least bitrate that holds the rest."""
    sizes = [frame_bytes(b) for b in BITRATES]
    room = sizes[-1] - HEAD
    full, rest = divmod(len(payload), room)
    frames = [silent_head(14) + payload[i * room : (i + 1) * room] for i in range(full)]
    if rest or not full:
        last = next(i for i in range(1, 15) if sizes[i] - HEAD >= rest)
        frames.append(silent_head(last) + payload[full * room :].ljust(sizes[last] - HEAD, b"\0"))
    total = sizes[9] + sum(map(len, frames))
    ends, at = [], sizes[9]
    for f in frames:
        ends.append(at)
        at += len(f)
    seek = bytes(min(255, ends[i * len(frames) // 100] * 256 // total) for i in range(100))
    table = b"Xing" + struct.pack(">III", 7, len(frames), total) + seek
    first = (silent_head(9) + table).ljust(sizes[9], b"\0")
    tags = _text_frame(b"TXXX", b"\3payload_bytes\0" + str(len(payload)).encode()) + _text_frame(b"TSSE", b"\3silent carrier")
    return b"ID3\4\0\0" + _syncsafe(len(tags)) + tags + first + b"".join(frames)


#: Text encodings of tag frames by their first byte (fixed values of the format).
ENCODINGS = ("latin-1", "utf-16", "utf-16-be", "utf-8")


def _number(data: bytes, bits: int) -> int:
    out = 0
    for byte in data:
        out = out << bits | byte & ((1 << bits) - 1)
    return out


def _text(body: bytes) -> str:
    """A text frame's value: its encoding byte, then text; damaged text is read with replacement marks."""
    if not body:
        return ""
    name = ENCODINGS[body[0]] if body[0] < len(ENCODINGS) else "latin-1"
    return body[1:].decode(name, "replace").replace("\ufeff", "").rstrip("\0")


def parse_tag(data: bytes) -> tuple[int, dict[str, str]]:
    """Bytes of the leading tag (versions 2.2 to 2.4) and its text fields.

    Unsynchronisation, extended headers and a footer are undone or skipped; a tag that is cut
    off ends with the data; frames that are not text are passed over.
    """
    if len(data) < 10 or data[:3] != b"ID3" or data[3] not in (2, 3, 4):
        return 0, {}
    version, flags = data[3], data[5]
    size = _number(data[6:10], 7)
    body = data[10 : 10 + size]
    if flags & 0x80 and version < 4:
        body = body.replace(b"\xff\x00", b"\xff")
    at, out = 0, {}
    if flags & 0x40 and version > 2:
        at = _number(body[:4], 7) if version == 4 else 4 + _number(body[:4], 8)
    width, head = (3, 6) if version == 2 else (4, 10)
    while at + head <= len(body) and body[at]:
        key = body[at : at + width].decode("latin-1")
        n = _number(body[at + width : at + 2 * width], 7 if version == 4 else 8)
        part = body[at + head : at + head + n]
        if flags & 0x80 and version == 4:
            part = part.replace(b"\xff\x00", b"\xff")
        if key in ("TXXX", "TXX"):
            name, _, value = _text(part).partition("\0")
            out[name] = value
        elif key[0] == "T":
            out[key] = _text(part)
        at += head + n
    return min(len(data), 10 + size + (10 if flags & 0x10 and version == 4 else 0)), out


def parse_tail(data: bytes, at: int) -> dict[str, str] | None:
    """Fields of a version 1 tag that fills the rest of the data, or None."""
    if len(data) - at != 128 or data[at : at + 3] != b"TAG":
        return None
    cut = lambda a, b: data[at + a : at + b].split(b"\0")[0].decode("latin-1").rstrip()
    return {"title": cut(3, 33), "artist": cut(33, 63), "album": cut(63, 93), "year": cut(93, 97)}


def parse_table(data: bytes, at: int, body: int) -> dict | None:
    """The table of a variable-bitrate stream in the frame at this place: frames, bytes, and seek points, each where there is one."""
    if data[body : body + 4] in (b"Xing", b"Info"):
        flags = _number(data[body + 4 : body + 8], 8)
        p, out = body + 8, {"kind": data[body : body + 4].decode(), "at": at, "frames": None, "bytes": None, "seek": b""}
        for bit, name in ((1, "frames"), (2, "bytes")):
            if flags & bit:
                out[name], p = _number(data[p : p + 4], 8), p + 4
        if flags & 4:
            out["seek"] = data[p : p + 100]
        return out
    if data[at + 36 : at + 40] == b"VBRI":
        return {"kind": "VBRI", "at": at, "bytes": _number(data[at + 46 : at + 50], 8), "frames": _number(data[at + 50 : at + 54], 8), "seek": b""}
    return None


def table_holds(table: dict | None, offsets: list[int], end: int) -> bool:
    """Whether a table says what was found: number of frames, bytes from its own frame on, and every seek point."""
    if not table or table["frames"] not in (None, len(offsets)) or table["bytes"] not in (None, end - table["at"]):
        return False
    if not table["seek"]:
        return True
    total = end - table["at"]
    if len(table["seek"]) != 100 or not offsets:
        return False
    # a writer may round a point down or to the nearest
    return all(abs(x - min(255, (offsets[i * len(offsets) // 100] - table["at"]) * 256 / total)) <= 1 for i, x in enumerate(table["seek"]))


def parse_header(data: bytes, at: int):
    """(frame bytes, Hz, kbit/s, protected, mono) of an MPEG-1 layer III header at this place, or None."""
    if at + 4 > len(data) or data[at] != 0xFF or data[at + 1] & 0xFE != 0xFA:
        return None
    bitrate, rate = data[at + 2] >> 4, data[at + 2] >> 2 & 3
    if not 0 < bitrate < 15 or rate == 3:
        return None
    return frame_bytes(BITRATES[bitrate], RATES[rate], data[at + 2] >> 1 & 1), RATES[rate], BITRATES[bitrate], not data[at + 1] & 1, data[at + 3] >> 6 == 3


def parse(data: bytes) -> dict:
    """What a stream holds: tags, table, frames with their offsets, damage, duration, payload.

    At a place without a valid header, or with a header that neither another header, nor a
    version 1 tag, nor the end follows, the reader moves on by a byte and counts it as skipped.
    Damaged checksums are counted, their frames kept. No input raises an error.
    """
    at, tags = parse_tag(data)
    out = {"tags": tags, "offsets": [], "samples": 0, "rate": 0, "bad_crc": 0, "skipped": 0, "table": None, "tail": None}
    parts, crcs, end = [], {}, len(data)
    out["tail"] = parse_tail(data, len(data) - 128) if len(data) >= 128 else None
    if out["tail"] is not None:
        end -= 128
    while at < end:
        h = parse_header(data, at)
        if not h or at + h[0] > end or (at + h[0] < end and not parse_header(data, at + h[0])):
            step = data.find(b"\xff", at + 1, end)
            step = end if step < 0 else step
            out["skipped"] += step - at
            at = step
            continue
        size, rate, _, protected, mono = h
        side = SIDE if mono else 32
        body = at + 4 + 2 * protected + side
        if protected:
            checked = data[at + 2 : at + 4] + data[at + 6 : at + 6 + side]
            if checked not in crcs:
                crcs[checked] = crc16(checked)
            out["bad_crc"] += crcs[checked] != data[at + 4] << 8 | data[at + 5]
        table = parse_table(data, at, body) if not out["offsets"] and out["table"] is None else None
        if table:
            out["table"] = table
        else:
            out["offsets"].append(at)
            out["samples"] += SAMPLES
            out["rate"] = rate
            parts.append(data[body : at + size])
        at += size
    payload = b"".join(parts)
    wanted = tags.get("payload_bytes", "")
    known = wanted.isascii() and wanted.isdigit() and len(wanted) < 19
    out["payload"] = payload[: int(wanted)] if known else payload
    out["payload_whole"] = not known or len(out["payload"]) == int(wanted)
    out["table_ok"] = table_holds(out["table"], out["offsets"], end)
    return out


def _store(batches):
    import pyarrow as pa

    for batch in chunks(batches):
        texts = batch.column("text").to_pylist()
        media, sizes = [], []
        for x in texts:
            raw = (x or "").encode()
            sizes.append(len(raw))
            media.append(encode(raw.ljust(max(64, -(-len(raw) // 64) * 64), b"\0")))
        yield pa.record_batch([batch.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "media"])


def _read(batches):
    import hashlib
    import zlib

    import numpy as np
    import pyarrow as pa

    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "duration_us", "frames", "seek_offsets", "bad_crc", "skipped", "feature"]
    for batch in chunks(batches, "media"):
        rows = []
        for doc, n, media in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist()):
            m = parse(media)
            p = m["payload"]
            level = np.frombuffer(p, np.uint8)
            agrees = m["table_ok"] and m["payload_whole"]
            micros = m["samples"] * 1_000_000 // m["rate"] if m["rate"] else 0
            feature = f"frames={len(m['offsets'])};samples={m['samples']};hz={m['rate']};us={micros};last_at={m['offsets'][-1] if m['offsets'] else -1};bad_crc={m['bad_crc']};skipped={m['skipped']};table={'ok' if agrees else 'differs'};sum={int(level.sum(dtype=np.int64))};squares={int(np.dot(level.astype(np.int64), level.astype(np.int64)))}"
            rows.append((doc, n, len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]), len(media), hashlib.sha256(media).hexdigest(), micros, len(m["offsets"]), m["offsets"], m["bad_crc"], m["skipped"], feature))
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.int64(), pa.int64(), pa.string()]
        yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows), kinds)] if rows else [pa.array([], t) for t in kinds], names)


def store(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media): each text's bytes, padded with zeros to a positive multiple of 64, as a stream.

    A null text is empty; ids may be null or repeat, every row is stored. Other columns are ignored.
    """
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(_store, "doc_id long, n_bytes long, media binary")


def read_media(media: DataFrame) -> DataFrame:
    """Digests, exact durations (whole microseconds; samples in the feature), frame offsets and damage of stored streams."""
    return media.select("doc_id", "n_bytes", "media").mapInArrow(_read, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, duration_us long, frames long, seek_offsets array<long>, bad_crc long, skipped long, feature string")


def op1_mpeg_audio(spark, sf_dir: str) -> DataFrame:
    return read_media(saved(store(documents(spark, sf_dir)), "media"))
