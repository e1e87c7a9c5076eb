"""Media columns: Ogg pages, packets and logical streams.

A page is a header ("OggS", version, flags, granule position, serial, sequence, checksum,
lacing table) and a body. Packets are rebuilt from lacing values: a packet goes on while its
lacing value is 255 and ends with the first smaller one, across pages if need be. Pages of
several logical streams (serials) are interleaved; each has its own granule positions, from
which times follow at the stream's rate.

Defined results: null or empty text is a payload of 192 spaces; repeated rows give repeated
results; an empty table gives an empty result; damaged media (bad checksum, lost page, cut
file) raises nothing, its faults are counted in the parse.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame

from ..shipping import ship_package
from .common import map_rows

UNIT = 192
RATE = 8000
PACKET = 6144
HEAD = struct.Struct("<4sBBqIIIB")
CONTINUED, FIRST, LAST = 1, 2, 4
SOUND, INDEX = b"\x01pcm8", b"\x01indx"

_FLIP = bytes(int(f"{i:08b}"[::-1], 2) for i in range(256))


def page_checksum(page: bytes) -> int:
    """CRC with polynomial 0x04c11db7, no reflection, start 0: zlib's on bit-reversed bytes, reversed."""
    reflected = zlib.crc32(page.translate(_FLIP), 0xFFFFFFFF) ^ 0xFFFFFFFF
    return int.from_bytes(reflected.to_bytes(4, "little").translate(_FLIP), "big")


def _page(flags: int, granule: int, serial: int, seq: int, lacing: bytes, body: bytes) -> bytes:
    head = HEAD.pack(b"OggS", 0, flags, granule, serial, seq, 0, len(lacing)) + lacing
    crc = page_checksum(head + body)
    return head[:22] + crc.to_bytes(4, "little") + head[26:] + body


def paginate(packets: list[tuple[bytes, int]], serial: int) -> Iterator[tuple[int, bytes]]:
    """(granule, page) of one logical stream; packets are (bytes, granule at their end).

    The first packet has a page of its own. Pages hold up to 255 lacing values; a packet that
    doesn't fit goes on in the next page.
    """
    seq, flags = 0, FIRST
    lacing, body, granule, carried, at = bytearray(), bytearray(), -1, False, 0
    for k, (data, end) in enumerate(packets):
        values = b"\xff" * (len(data) // 255) + bytes([len(data) % 255])
        done = 0
        for i, v in enumerate(values):
            if len(lacing) == 255:
                yield (granule if granule >= 0 else at), _page(flags, granule, serial, seq, bytes(lacing), bytes(body))
                seq, flags = seq + 1, CONTINUED if i else 0
                lacing, body, granule = bytearray(), bytearray(), -1
            lacing.append(v)
            body += data[done : done + v]
            done += v
        granule = at = end
        if k == 0 or k == len(packets) - 1:
            last = LAST if k == len(packets) - 1 else 0
            yield granule, _page(flags | last, granule, serial, seq, bytes(lacing), bytes(body))
            seq, flags = seq + 1, 0
            lacing, body, granule = bytearray(), bytearray(), -1


def write_ogg(payload: bytes, rate: int = RATE, packet: int = PACKET) -> bytes:
    """Two multiplexed streams: the samples, and an index with each packet's length and CRC-32."""
    serial = zlib.crc32(payload)
    cuts = range(0, len(payload), packet)
    sound = [(SOUND + struct.pack("<IQ", rate, len(payload)), 0)] + [(payload[i : i + packet], min(i + packet, len(payload))) for i in cuts]
    index = [(INDEX + struct.pack("<II", rate, len(cuts)), 0)] + [(struct.pack("<II", len(p), zlib.crc32(p)), g) for p, g in sound[1:]]
    a = list(paginate(sound, serial))
    b = list(paginate(index, serial ^ 0xFFFFFFFF))
    rest = sorted([(g, 0, i, p) for i, (g, p) in enumerate(a[1:])] + [(g, 1, i, p) for i, (g, p) in enumerate(b[1:])])
    return b"".join([a[0][1], b[0][1], *(p for *_, p in rest)])


@dataclass
class Stream:
    serial: int
    packets: list[bytes] = field(default_factory=list)
    granules: list[int] = field(default_factory=list)
    pages: int = 0
    lost: int = 0
    ended: bool = False
    _open: bytearray | None = None
    _next: int = 0


@dataclass
class Parsed:
    streams: dict[int, Stream]
    pages: int
    bad_checksums: int
    damaged_bytes: int


def parse_ogg(media: bytes) -> Parsed:
    """Verify, demultiplex and reassemble. A page with a wrong checksum is skipped, as lost."""
    streams: dict[int, Stream] = {}
    at, pages, bad, damaged, size = 0, 0, 0, 0, len(media)
    while at < size:
        if not media.startswith(b"OggS", at) or at + HEAD.size > size:
            nxt = media.find(b"OggS", at + 1)
            damaged += (nxt if nxt >= 0 else size) - at
            at = nxt if nxt >= 0 else size
            continue
        _, version, flags, granule, serial, seq, crc, n = HEAD.unpack_from(media, at)
        lacing = media[at + HEAD.size : at + HEAD.size + n]
        end = at + HEAD.size + n + sum(lacing)
        page = media[at:end]
        if version or len(lacing) < n or end > size or page_checksum(page[:22] + bytes(4) + page[26:]) != crc:
            bad, at, damaged = bad + 1, at + 1, damaged + 1
            continue
        s = streams.setdefault(serial, Stream(serial))
        if seq != s._next:
            s.lost += max(1, seq - s._next)
            s._open = None
        elif not flags & CONTINUED:
            s._open = None
        s._next, s.pages, pages = seq + 1, s.pages + 1, pages + 1
        keep = s._open if flags & CONTINUED else bytearray()
        pos, done = HEAD.size + n, []
        for v in lacing:
            if keep is not None:
                keep += page[pos : pos + v]
            pos += v
            if v < 255:
                if keep is not None:
                    done.append(bytes(keep))
                keep = bytearray()
        s._open = keep if lacing and lacing[-1] == 255 else None
        s.packets += done
        s.granules += [-1] * (len(done) - 1) + [granule] if done else []
        s.ended |= bool(flags & LAST)
        at = end
    return Parsed(streams, pages, bad, damaged)


def packet_ends(s: Stream) -> list[int]:
    """The granule position at the end of each packet; -1 where no later page of the stream states one.

    A page states it for its last packet only; those before count back by their samples. A
    packet of the index stands for as many samples as its length field says.
    """
    index = bool(s.packets) and s.packets[0].startswith(INDEX)
    ends, nxt, back = [0] * len(s.packets), -1, 0
    for i in range(len(s.packets) - 1, -1, -1):
        p = s.packets[i]
        if s.granules[i] >= 0:
            nxt, back = s.granules[i], 0
        ends[i] = nxt - back if nxt >= 0 else -1
        if index and i:
            back += struct.unpack_from("<I", p)[0] if len(p) >= 4 else 0
        elif i or not p.startswith(SOUND):
            back += len(p)
    return ends


def stream_rate(s: Stream) -> int | None:
    """Samples a second by the stream's header; None without a header of ours."""
    head = s.packets[0] if s.packets else b""
    for mark in (SOUND, INDEX):
        if head.startswith(mark) and len(head) >= len(mark) + 4:
            return struct.unpack_from("<I", head, len(mark))[0] or None
    return None


def read_payload(media: bytes) -> tuple[bytes, str]:
    """The payload of the sound stream, and a feature string of the whole file."""
    got = parse_ogg(media)
    payload, rate, ends, checked = b"", RATE, [], 0
    sound = [s for s in got.streams.values() if s.packets and s.packets[0].startswith(SOUND)]
    index = [s for s in got.streams.values() if s.packets and s.packets[0].startswith(INDEX)]
    if sound:
        rate, total = struct.unpack_from("<IQ", sound[0].packets[0], len(SOUND))
        ends = packet_ends(sound[0])
        payload = b"".join(sound[0].packets[1:])[:total]
    if sound and index:
        checked = sum(struct.pack("<II", len(p), zlib.crc32(p)) == q for p, q in zip(sound[0].packets[1:], index[0].packets[1:], strict=False))
    x = np.frombuffer(payload, np.uint8)
    stats = (int(x.sum(dtype=np.int64)), int(x.min()), int(x.max()), int(np.count_nonzero(np.diff((x >= 128).view(np.int8))))) if len(x) else (0, 0, 0, 0)
    feature = (
        f"streams={len(got.streams)};pages={got.pages};packets={sum(len(s.packets) for s in got.streams.values())};bad={got.bad_checksums};"
        f"lost={sum(s.lost for s in got.streams.values())};indexed={checked};rate={rate};end_us={(ends[-1] if ends else 0) * 1_000_000 // rate};"
        f"sum={stats[0]};low={stats[1]};high={stats[2]};crossings={stats[3]}"
    )
    return payload, feature


def padded(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode("utf-8", "surrogatepass")
    return len(raw), raw.ljust(max(UNIT, -(-len(raw) // UNIT) * UNIT), b" ")


def ogg_media(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Texts stored as Ogg files: doc_id, n_bytes, media."""

    def store(ids, texts):
        made = [padded(t) for t in texts]
        return {"doc_id": ids, "n_bytes": [n for n, _ in made], "media": [write_ogg(p) for _, p in made]}

    return map_rows(df, store, "doc_id long, n_bytes long, media binary", id_col, text_col)


def ogg_packets(df: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """One row per packet of a media column, demultiplexed: serial, number, times in microseconds, bytes.

    Times are granule positions over the rate in the stream's header; null where the stream
    has lost its header or no page states a position.
    """
    schema = "doc_id long, serial long, packet_no int, start_us long, end_us long, data binary"
    import pyarrow as pa
    from pyspark.sql import functions as F
    from pyspark.sql.pandas.types import to_arrow_schema

    ship_package(df.sparkSession)
    arrow = to_arrow_schema(df.sparkSession.createDataFrame([], schema).schema)

    def run(batches):
        for batch in batches:
            rows = []
            for doc, media in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for s in parse_ogg(media or b"").streams.values():
                    rate = stream_rate(s)
                    us = [e * 1_000_000 // rate if rate and e >= 0 else None for e in packet_ends(s)]
                    rows += [(doc, s.serial, i, us[i - 1] if i else 0, us[i], p) for i, p in enumerate(s.packets)]
            cols = list(zip(*rows, strict=True)) or [[] for _ in arrow]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, arrow, strict=True)], schema=arrow)

    return df.select(F.col(id_col).cast("long"), F.col(media_col)).mapInArrow(run, schema)


def ogg_digests(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Store each text as Ogg, read the stored bytes back, and digest what was read."""
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"

    def digest(ids, texts):
        out = {k: [] for k in ("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")}
        for doc, text in zip(ids, texts, strict=True):
            n, payload = padded(text)
            media = write_ogg(payload)
            back, feature = read_payload(media)
            row = (doc, n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(media), hashlib.sha256(media).hexdigest(), feature)
            for k, v in zip(out, row, strict=True):
                out[k].append(v)
        return out

    return map_rows(df, digest, schema, id_col, text_col)
