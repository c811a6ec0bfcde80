from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pytest

from blockvar.llm import flac
from blockvar.llm.queries import QUERIES


class Writer:
    """A bit writer for hand-made frames."""

    def __init__(self):
        self.bits = ""

    def put(self, value, width):
        self.bits += format(value & (1 << width) - 1, f"0{width}b") if width else ""

    def rice(self, v, k):
        u = (v << 1) ^ (v >> 31) if v >= 0 else -2 * v - 1
        self.bits += "0" * (u >> k) + "1"
        self.put(u, k)

    def bytes(self):
        b = self.bits + "0" * (-len(self.bits) % 8)
        return bytes(int(b[i : i + 8], 2) for i in range(0, len(b), 8))


def framed(body, n, channels=0):
    head = bytes([0xFF, 0xF8, 0x70, channels << 4 | 0x02, 0]) + struct.pack(">H", n - 1)
    frame = head + bytes([flac.crc8(head)]) + body
    return frame + struct.pack(">H", int(flac.crc16_many(np.frombuffer(frame, np.uint8), np.array([0]), np.array([len(frame)]))[0]))


def payloads():
    rng = np.random.default_rng(1)
    wave = (128 + 100 * np.sin(np.arange(64 * 300) / 50)).astype(np.uint8).tobytes()
    return [bytes(64), b"a" * 6400, bytes(range(256)) * 40, bytes(4096 * 3 + 64), rng.integers(0, 256, 12800, dtype=np.uint8).tobytes(), wave, b"the quick brown fox jumps over the lazy dog, " * 64]


def test_round_trip_and_both_decoders_agree():
    media = flac.encode_many(payloads())
    assert flac.decode_many(media) == payloads()
    for m, p in zip(media, payloads(), strict=True):
        assert ((flac.decode_stream(m)[0] + 128).astype(np.uint8).tobytes()) == p
    assert len(media[5]) < len(payloads()[5]) / 3  # smooth signals shrink


def test_seek_reads_from_the_middle():
    media, p = flac.encode_many(payloads()), payloads()
    assert flac.seek(media[2], 5000, 10) == [b - 128 for b in p[2][5000:5010]]
    assert flac.seek(media[4], 4090, 12) == [b - 128 for b in p[4][4090:4102]]


def test_linear_predictor_partitions_escape_and_wasted_bits():
    x = [int(40 * np.sin(i / 9)) * 2 for i in range(64)]
    half = [v >> 1 for v in x]
    w = Writer()
    w.put(0, 1), w.put(32 + 1, 6), w.put(1, 1), w.put(1, 1)  # order 2, one wasted bit
    for v in half[:2]:
        w.put(v, 7)
    w.put(6 - 1, 4), w.put(3, 5)  # precision 6, shift 3
    weights = [14, -7]
    for c in weights:
        w.put(c, 6)
    residual = [half[i] - ((weights[0] * half[i - 1] + weights[1] * half[i - 2]) >> 3) for i in range(2, 64)]
    w.put(0, 2), w.put(1, 4)
    w.put(2, 4)
    for r in residual[:30]:
        w.rice(r, 2)
    w.put(15, 4), w.put(8, 5)
    for r in residual[30:]:
        w.put(r, 8)
    frame = framed(w.bytes(), 64)
    md5 = hashlib.md5(bytes(v & 255 for v in x)).digest()
    stream = flac.stream_head(64, [len(frame)], [64], md5) + frame
    assert flac.decode_stream(stream)[0].tolist() == x
    assert flac.decode_many([stream]) == [bytes((v & 255) ^ 128 for v in x)]


@pytest.mark.parametrize("mode", [1, 8, 9, 10])
def test_stereo(mode):
    left, right = [3, -5, 100, 7] * 16, [2, -6, 90, 9] * 16
    side = [a - b for a, b in zip(left, right, strict=True)]
    first, second = {1: (left, right), 8: (left, side), 9: (side, right), 10: ([(a + b) >> 1 for a, b in zip(left, right, strict=True)], side)}[mode]
    w = Writer()
    for c, values in enumerate((first, second)):
        width = 8 + ({8: 1, 9: 0, 10: 1}.get(mode) == c)
        w.put(2, 8)
        for v in values:
            w.put(v, width)
    frame = framed(w.bytes(), 64, mode)
    stream = flac.stream_head(64, [len(frame)], [64], bytes(16), channels=2) + frame
    assert flac.decode_stream(stream).tolist() == [left, right]


def test_damage_is_found():
    m = bytearray(flac.encode_many(payloads())[6])
    for at in (flac.read_head(bytes(m))["first"] + 3, len(m) - 40, len(m) - 1):
        bad = bytearray(m)
        bad[at] ^= 4
        with pytest.raises(ValueError):
            flac.decode_many([bytes(bad)])


def test_the_encoder_takes_linear_predictors_where_they_are_smaller():
    kinds = set()
    for m in flac.encode_many(payloads()):
        head = flac.read_head(m)
        for _, offset, _ in head["points"]:
            kinds.add(m[flac.read_frame_header(m, head["first"] + offset, head)["body"]] >> 1)
    assert {0, 1, 31 + flac.ORDER} <= kinds and kinds & set(range(8, 13))


def test_streams_do_not_depend_on_what_they_are_coded_with(monkeypatch):
    alone = [flac.encode_many([p])[0] for p in payloads()]
    assert flac.encode_many(payloads()) == alone
    monkeypatch.setattr(flac, "CHUNK", 5000)
    assert flac.encode_many(payloads()) == alone and flac.decode_many(alone) == payloads()


def test_pcm_blocks_are_seekable(spark, odd_docs, tmp_path):
    media = flac.encode_media(odd_docs)
    flac.pcm_blocks(media).write.parquet(str(tmp_path / "pcm"))
    blocks = spark.read.parquet(str(tmp_path / "pcm"))
    want = {r["doc_id"]: flac.padded((r["text"] or "").encode()) for r in odd_docs.select("doc_id", "text").collect()}
    for r in blocks.collect():
        assert r["first_sample"] == r["block"] * flac.BLOCK and bytes(r["pcm"]) == want[r["doc_id"]][r["first_sample"] : r["first_sample"] + r["samples"]] and r["crc32"] == zlib.crc32(r["pcm"])
    some = flac.read_samples(blocks.where("doc_id <> 3 OR doc_id IS NULL"), 20, 90)
    assert {r["doc_id"]: bytes(r["pcm"]) for r in some.collect()} == {i: t[20:110] for i, t in want.items() if i != 3}
    far = flac.read_samples(blocks.where("doc_id = 3").dropDuplicates(["block"]), 8000, 9000)
    assert "first_sample" in far._jdf.queryExecution().toString().split("PushedFilters")[1]
    assert bytes(far.first()["pcm"]) == want[3][8000:17000]


def plain_feature(p):
    x = [b - 128 for b in p]
    return f"samples={len(x)};peak={max(map(abs, x))};energy={sum(v * v for v in x)};crossings={sum((a < 0) != (b < 0) for a, b in zip(x, x[1:], strict=False))}"


def test_query(spark, data, duck):
    got = {r["doc_id"]: r for r in QUERIES["op4_flac"](spark, data).collect()}
    docs = spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "text").collect()
    assert len(got) == len(docs)
    for r in docs:
        raw = (r["text"] or "").encode()
        p, g = flac.padded(raw), got[r["doc_id"]]
        media = flac.encode_many([p])[0]
        assert (g["n_bytes"], g["payload_bytes"], g["payload_sha256"], g["tail_crc32"]) == (len(raw), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
        assert (g["media_bytes"], g["media_sha256"], g["feature"]) == (len(media), hashlib.sha256(media).hexdigest(), plain_feature(p))
    columns = flac.ORACLE_COLUMNS.split(", ")
    assert sorted(duck.sql(flac.ORACLE_SQL).fetchall()) == sorted(tuple(g[c] for c in columns) for g in got.values())


def test_odd_tables(odd_docs):
    rows = flac.decode_media(flac.encode_media(odd_docs)).collect()
    assert len(rows) == 8 and {r["doc_id"] for r in rows} == {None, 1, 2, 3, 4, 5, 2**60 + 1}
    assert next(r for r in rows if r["doc_id"] is None)["payload_bytes"] == 64
    assert flac.media_table(odd_docs.limit(0)).count() == 0
