import hashlib
import random
import zlib

from layered_amq.llm import ogg
from tests.llm.edge import empty_frame, odd_frame, odd_rows


def slow_crc(data: bytes) -> int:
    r = 0
    for x in data:
        r ^= x << 24
        for _ in range(8):
            r = (r << 1 ^ 0x04C11DB7) & 0xFFFFFFFF if r & 0x80000000 else r << 1
    return r


def test_checksum_by_definition():
    rng = random.Random(1)
    for n in (0, 1, 7, 100):
        data = bytes(rng.randrange(256) for _ in range(n))
        assert ogg.page_checksum(data) == slow_crc(data)


def test_round_trip_over_sizes():
    rng = random.Random(2)
    for n in (192, 255 * 192, 6144, 6144 + 192, 200_064):
        payload = rng.randbytes(n)
        back, feature = ogg.read_payload(ogg.write_ogg(payload))
        assert back == payload
        assert f"end_us={n * 125}" in feature and "bad=0;lost=0" in feature


def test_lacing_of_full_and_empty_packets():
    packets = [(b"h", 0), (b"", 1), (b"a" * 255, 2), (b"b" * 510, 3), (b"c" * 70_000, 4)]
    media = b"".join(p for _, p in ogg.paginate(packets, 9))
    got = ogg.parse_ogg(media).streams[9]
    assert got.packets == [p for p, _ in packets] and got.ended


def test_damage_is_counted_not_raised():
    media = bytearray(ogg.write_ogg(b"q" * 100_032))
    media[5000] ^= 1
    got = ogg.parse_ogg(bytes(media))
    assert got.bad_checksums >= 1 and sum(s.lost for s in got.streams.values()) >= 1
    assert ogg.parse_ogg(bytes(media[:-50])).bad_checksums >= 1
    assert ogg.parse_ogg(b"not ogg").pages == 0


def test_timestamps_rise(spark):
    df = spark.createDataFrame([(1, "z" * 20_000)], "doc_id long, text string")
    rows = ogg.ogg_packets(ogg.ogg_media(df)).where("start_us is not null").orderBy("serial", "packet_no").collect()
    ends = [r.end_us for r in rows if r.serial == rows[0].serial]
    assert ends == sorted(ends) and max(r.end_us for r in rows) == 20_160 * 125


def test_times_of_both_streams_by_the_rate_in_the_header(spark):
    payload = b"s" * 50_112
    df = spark.createDataFrame([(1, ogg.write_ogg(payload, rate=16_000, packet=1_000)), (2, None), (3, b"")], "doc_id long, media binary")
    rows = ogg.ogg_packets(df).orderBy("serial", "packet_no").collect()
    want = [0] + [min(i * 1_000, len(payload)) * 1_000_000 // 16_000 for i in range(1, 52)]
    for serial in {r.serial for r in rows}:
        own = [r for r in rows if r.serial == serial]
        assert [r.end_us for r in own] == want and [r.start_us for r in own] == [0, *want[:-1]]


def test_digests(spark):
    got = ogg.ogg_digests(odd_frame(spark)).collect()
    assert len(got) == len(odd_rows())
    for r, t in ((r, dict((x[0], x[1]) for x in odd_rows())[r.doc_id]) for r in got):
        raw = (t or "").encode()
        pad = raw.ljust(max(192, -(-len(raw) // 192) * 192), b" ")
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(pad), hashlib.sha256(pad).hexdigest(), zlib.crc32(pad[-16:]))
    assert ogg.ogg_digests(empty_frame(spark)).count() == 0
