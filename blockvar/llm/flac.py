"""FLAC media columns: an encoder, a decoder that checks every frame, PCM blocks, and signal features.

Streams are native FLAC: STREAMINFO with the MD5 of the samples, a SEEKTABLE with a point for every frame, and frames
of at most ``BLOCK`` samples. The encoder chooses for each frame among constant, verbatim, fixed and linear-predictor
subframes by their size. The decoder reads all of them, partitioned Rice residuals with escapes, wasted bits, and
left/right/mid-side stereo, and verifies CRC-8, CRC-16 and MD5. Mono frames with one Rice partition are decoded many at a
time, one numpy lane each; all others go bit by bit. Frames are coded and decoded ``CHUNK`` bytes at a time, so a long text
takes no more memory than its stream.

Media are stored as a table; ``pcm_blocks`` writes the decoded samples as blocks with the number of their first sample,
which ``read_samples`` seeks in.

Defined cases: a null or empty text is a payload of 64 zero bytes; repeated texts give equal media; an empty table
gives an empty result; a null id stays null; columns other than those named are ignored.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockvar.llm.common import by_bytes, freeing, id_in, id_out, materialise

BLOCK, RATE, UNIT = 4096, 8000, 64
#: Bytes coded at a time; order of linear predictors and bits of their weights.
CHUNK, ORDER, PRECISION = 2 << 20, 8, 8
#: Fixed values of the format: polynomials of the two checksums and the fixed predictors by order.
CRC8_POLY, CRC16_POLY = 0x07, 0x8005
FIXED = ((), (1,), (2, -1), (3, -3, 1), (4, -6, 4, -1))
_tables: dict[str, np.ndarray] = {}


def _crc_table(poly: int, width: int) -> np.ndarray:
    top, mask = 1 << (width - 1), (1 << width) - 1
    out = []
    for b in range(256):
        c = b << (width - 8)
        for _ in range(8):
            c = ((c << 1) ^ (poly if c & top else 0)) & mask
        out.append(c)
    return np.array(out, np.uint32)


def crc8(data: bytes) -> int:
    if "crc8" not in _tables:
        _tables["crc8"] = [int(x) for x in _crc_table(CRC8_POLY, 8)]
    c, t = 0, _tables["crc8"]
    for b in data:
        c = t[c ^ b]
    return c


def crc16_many(data: np.ndarray, starts: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """CRC-16 of many slices. The checksum is linear, so each byte adds a value that depends on its distance from the end."""
    most = int(lens.max(initial=1))
    if len(_tables.get("crc16", ())) < most:
        base, rows = _crc_table(CRC16_POLY, 16), []
        now = base.copy()
        for _ in range(max(most, 2 * BLOCK + 64)):
            rows.append(now.astype(np.uint16))
            now = ((now << 8) & 0xFFFF) ^ base[now >> 8]
        _tables["crc16"] = np.array(rows)
    total = int(lens.sum())
    first = np.cumsum(lens) - lens
    within = np.arange(total) - np.repeat(first, lens)
    values = _tables["crc16"][np.repeat(lens - 1, lens) - within, data[np.repeat(starts, lens) + within]]
    return np.bitwise_xor.reduceat(values, first) if total else np.zeros(0, np.uint16)


def coded_number(n: int) -> bytes:
    """A frame number in the format's UTF-8-like code."""
    if n < 0x80:
        return bytes([n])
    tail = []
    limit = 0x40
    while True:
        tail.append(0x80 | (n & 0x3F))
        n >>= 6
        limit >>= 1
        if n < limit:
            return bytes([((0xFF << (7 - len(tail))) & 0xFF) | n, *reversed(tail)]) if limit else b""


def frame_header(number: int, n: int) -> bytes:
    head = b"\xff\xf8\x70\x02" + coded_number(number) + struct.pack(">H", n - 1)
    return head + bytes([crc8(head)])


def stream_head(n: int, sizes: list[int], blocks: list[int], md5: bytes, bits: int = 8, channels: int = 1) -> bytes:
    """Everything before the first frame."""
    most = max(blocks, default=BLOCK)
    least = min(blocks[:-1], default=most)
    info = struct.pack(">HH", max(16, least), max(16, most)) + min(sizes, default=0).to_bytes(3, "big") + max(sizes, default=0).to_bytes(3, "big")
    info += (RATE << 44 | (channels - 1) << 41 | (bits - 1) << 36 | n).to_bytes(8, "big") + md5
    points, sample, offset = [], 0, 0
    for size, block in zip(sizes, blocks, strict=True):
        points.append(struct.pack(">QQH", sample, offset, block))
        sample, offset = sample + block, offset + size
    table = b"".join(points)
    return b"fLaC\x00" + len(info).to_bytes(3, "big") + info + b"\x83" + len(table).to_bytes(3, "big") + table


def zigzag(r: np.ndarray) -> np.ndarray:
    return (r << 1) ^ (r >> 31)


def predictors(x: np.ndarray, start: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Weights of a linear predictor for each frame, as integers, and the shift that scales them: autocorrelation, then
    the recursion over the orders, all frames at once."""
    lags = []
    for k in range(ORDER + 1):
        product = x.astype(np.float64)
        product[k:] *= x[: len(x) - k]
        for j in range(k):
            product[start + j] = 0
        lags.append(np.add.reduceat(product, start))
    r = np.array(lags)
    weights, error = np.zeros((ORDER, len(n))), np.maximum(r[0], 1e-9)
    for i in range(ORDER):
        turn = (r[i + 1] - (weights[:i] * r[i:0:-1]).sum(0)) / error
        turn = np.clip(turn, -0.9999, 0.9999)
        weights[:i] = weights[:i] - turn * weights[:i][::-1]
        weights[i] = turn
        error = np.maximum(error * (1 - turn * turn), 1e-9)
    most = np.maximum(np.abs(weights).max(0), 1e-6)
    shift = np.clip(PRECISION - 2 - np.floor(np.log2(most)), 0, 15).astype(np.int64)
    limit = (1 << (PRECISION - 1)) - 1
    return np.clip(np.rint(weights * 2.0**shift), -limit, limit).astype(np.int32), shift


def rice_cost(u: np.ndarray, start: np.ndarray, n: np.ndarray, coded: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The best of three Rice parameters around the one that the mean suggests, and the bits that it takes."""
    mean = np.add.reduceat(u, start, dtype=np.int64) / coded
    guess = np.clip(np.floor(np.log2(np.maximum(mean * 0.6931, 1))), 0, 13).astype(np.int64)
    bits, param = np.full(len(n), np.iinfo(np.int64).max), guess.copy()
    for d in (-1, 0, 1):
        k = np.clip(guess + d, 0, 14)
        cost = np.add.reduceat(u >> np.repeat(k.astype(np.int32), n), start, dtype=np.int64) + coded * (1 + k)
        better = cost < bits
        bits, param = np.where(better, cost, bits), np.where(better, k, param)
    return bits, param


def encode_frames(x: np.ndarray, start: np.ndarray, n: np.ndarray, nth: np.ndarray) -> list[bytes]:
    """Frames of 8-bit samples: each has its start in ``x``, its samples (at least 16) and its number in its stream."""
    residuals, sums = [x], [np.add.reduceat(np.abs(x), start)]
    for order in range(1, 5):
        r = np.empty_like(x)
        r[1:] = np.diff(residuals[-1])
        r[0] = 0
        for k in range(order):
            r[start + k] = 0  # warm-up samples are stored as they are
        sums.append(np.add.reduceat(np.abs(r), start))
        # the next difference needs this order's true value at its first valid sample, which r holds
        residuals.append(r)
    warm = np.argmin(sums, 0)
    r = residuals[0]
    for o in range(1, 5):
        if (warm == o).any():
            r = np.where(np.repeat(warm == o, n), residuals[o], r)
    # differences beyond the first are taken from zeroed warm-ups, so redo their first valid samples exactly
    for o in range(2, 5):
        f = np.flatnonzero(warm == o)
        for k in range(o, 2 * o):
            at = start[f] + k
            r[at] = x[at] - sum(c * x[at - 1 - j] for j, c in enumerate(FIXED[o]))
    u = zigzag(r)
    del residuals, r
    for k in range(4):
        u[start[warm > k] + k] = 0
    coded = n - warm
    bits, param = rice_cost(u, start, n, coded)
    total = 8 + 8 * warm + 10 + bits
    # linear predictors, where they take fewer bits
    weights, shift = predictors(x, start, n)
    guess = np.zeros(len(x), np.int32)
    for j in range(ORDER):
        guess[j + 1 :] += np.repeat(weights[j], n)[j + 1 :] * x[: len(x) - j - 1]
    v = zigzag(x - (guess >> np.repeat(shift.astype(np.int32), n)))
    for k in range(ORDER):
        v[start + k] = 0
    bits2, param2 = rice_cost(v, start, n, n - ORDER)
    extra = 9 + ORDER * PRECISION
    total2 = 8 + 8 * ORDER + extra + 10 + bits2
    linear = total2 < total
    u = np.where(np.repeat(linear, n), v, u)
    warm, param, total = np.where(linear, ORDER, warm), np.where(linear, param2, param), np.where(linear, total2, total)
    coded, extra = n - warm, np.where(linear, extra, 0)
    del v, guess
    constant = np.maximum.reduceat(x, start) == np.minimum.reduceat(x, start)
    rice = ~constant & (total < 8 + 8 * n)

    bodies: list[bytes] = [b""] * len(n)
    low8 = (x & 255).astype(np.uint8)
    for f in np.flatnonzero(~rice):
        bodies[f] = b"\x00" + low8[start[f] : start[f] + 1].tobytes() if constant[f] else b"\x02" + low8[start[f] : start[f] + n[f]].tobytes()
    if rice.any():
        f = np.flatnonzero(rice)
        size = -(-total[f] // 8)
        base = (np.cumsum(size) - size) * 8
        board = np.zeros(int(size.sum()) * 8, np.uint8)

        def put(at: np.ndarray, value: np.ndarray, width: int) -> None:
            for j in range(width):
                board[at + j] = (value >> (width - 1 - j)) & 1

        put(base, np.where(linear[f], 31 + warm[f], 8 + warm[f]) << 1, 8)
        for k in range(ORDER):
            g = warm[f] > k
            put(base[g] + 8 + 8 * k, x[start[f][g] + k] & 255, 8)
        g = linear[f]
        at = base[g] + 8 + 8 * ORDER
        put(at, np.full(len(at), PRECISION - 1), 4)
        put(at + 4, shift[f][g], 5)
        for j in range(ORDER):
            put(at + 9 + j * PRECISION, weights[j][f][g] & ((1 << PRECISION) - 1), PRECISION)
        put(base + 8 + 8 * warm[f] + extra[f] + 6, param[f], 4)  # method 0 and partition order 0 before it
        mask = np.repeat(rice, n)
        for k in range(ORDER):
            mask[start[warm > k] + k] = False
        v, kk = u[mask], np.repeat(param[f].astype(np.int32), coded[f])
        q = v >> kk
        width = q + 1 + kk
        ends = np.cumsum(width, dtype=np.int64)
        firsts = np.cumsum(coded[f]) - coded[f]
        offset = base + 18 + 8 * warm[f] + extra[f] - (ends - width)[firsts]
        stop = ends - width + np.repeat(offset, coded[f]) + q
        board[stop] = 1
        for k in range(1, int(param[f].max()) + 1):  # the k-th lowest bit of each remainder
            on = np.flatnonzero((kk >= k) & ((v >> (k - 1)) & 1 == 1))
            board[stop[on] + 1 + kk[on] - k] = 1
        packed = np.packbits(board)
        for i, a, m in zip(f, base // 8, size, strict=True):
            bodies[i] = packed[a : a + m].tobytes()
    frames = [frame_header(int(i), int(m)) + b for i, m, b in zip(nth, n, bodies, strict=True)]
    size = np.fromiter(map(len, frames), np.int64, len(frames))
    sums16 = crc16_many(np.frombuffer(b"".join(frames), np.uint8), np.cumsum(size) - size, size)
    return [frame + struct.pack(">H", c) for frame, c in zip(frames, sums16, strict=True)]


def encode_many(payloads: list[bytes]) -> list[bytes]:
    """FLAC streams of 8-bit mono payloads of at least 16 bytes, in units of ``UNIT``; byte b is sample b - 128. Frames of
    all payloads are coded together, ``CHUNK`` bytes at a time."""
    blocks = [(d, i, p[i * BLOCK : (i + 1) * BLOCK]) for d, p in enumerate(payloads) for i in range(-(-len(p) // BLOCK))]
    frames: list[list[bytes]] = [[] for _ in payloads]
    a, size = 0, 0
    for k, (_, _, raw) in enumerate(blocks):
        size += len(raw)
        if size >= CHUNK or k + 1 == len(blocks):
            part = blocks[a : k + 1]
            n = np.array([len(b) for _, _, b in part], np.int64)
            x = (np.frombuffer(b"".join(b for _, _, b in part), np.uint8) ^ np.uint8(128)).view(np.int8).astype(np.int32)
            for (d, _, _), frame in zip(part, encode_frames(x, np.cumsum(n) - n, n, np.array([i for _, i, _ in part])), strict=True):
                frames[d].append(frame)
            a, size = k + 1, 0
    out = []
    for p, own in zip(payloads, frames, strict=True):
        lens = [min(BLOCK, len(p) - i * BLOCK) for i in range(len(own))]
        md5 = hashlib.md5((np.frombuffer(p, np.uint8) ^ np.uint8(128)).tobytes()).digest()
        out.append(stream_head(len(p), [len(b) for b in own], lens, md5) + b"".join(own))
    return out


class Bits:
    """A bit reader, most significant bit first."""

    def __init__(self, data: bytes, at: int):
        self.data, self.at = data, at * 8

    def take(self, width: int) -> int:
        if width == 0:
            return 0
        a, b = self.at >> 3, (self.at + width + 7) >> 3
        if b > len(self.data):
            raise ValueError("a frame ends early")
        self.at += width
        return (int.from_bytes(self.data[a:b], "big") >> (8 * b - self.at)) & ((1 << width) - 1)

    def signed(self, width: int) -> int:
        v = self.take(width)
        return v - (1 << width) if width and v >> (width - 1) else v

    def unary(self) -> int:
        n = 0
        while not self.take(1):
            n += 1
        return n


def _residual(b: Bits, n: int, order: int) -> list[int]:
    wide, parts, out = b.take(2), b.take(4), []
    if wide > 1 or n % (1 << parts):
        raise ValueError("reserved residual coding")
    bits = 5 if wide else 4
    for i in range(1 << parts):
        count = (n >> parts) - (order if i == 0 else 0)
        k = b.take(bits)
        if k == (1 << bits) - 1:
            raw = b.take(5)
            out += [b.signed(raw) for _ in range(count)]
        else:
            for _ in range(count):
                v = (b.unary() << k) | b.take(k)
                out.append((v >> 1) ^ -(v & 1))
    return out


def _subframe(b: Bits, n: int, bits: int) -> list[int]:
    if b.take(1):
        raise ValueError("a subframe lacks its zero bit")
    kind, wasted = b.take(6), 0
    if b.take(1):
        wasted = b.unary() + 1
    bits -= wasted
    if kind == 0:
        out = [b.signed(bits)] * n
    elif kind == 1:
        out = [b.signed(bits) for _ in range(n)]
    elif 8 <= kind <= 12 or kind >= 32:
        order = kind - 8 if kind < 32 else kind - 31
        out = [b.signed(bits) for _ in range(order)]
        shift, weights = 0, FIXED[order] if kind < 32 else ()
        if kind >= 32:
            precision = b.take(4) + 1
            shift = b.signed(5)
            weights = [b.signed(precision) for _ in range(order)]
        for r in _residual(b, n, order):
            out.append(r + (sum(c * out[-1 - j] for j, c in enumerate(weights)) >> shift))
    else:
        raise ValueError("reserved subframe type")
    return [v << wasted for v in out] if wasted else out


def read_head(stream: bytes) -> dict:
    """STREAMINFO fields, seek points, and where the first frame starts."""
    if stream[:4] != b"fLaC":
        raise ValueError("not a FLAC stream")
    at, last, out = 4, False, {"points": []}
    while not last:
        kind, size = stream[at] & 127, int.from_bytes(stream[at + 1 : at + 4], "big")
        last, body = stream[at] >= 128, stream[at + 4 : at + 4 + size]
        at += 4 + size
        if kind == 0:
            packed = int.from_bytes(body[10:18], "big")
            out |= {"rate": packed >> 44, "channels": (packed >> 41 & 7) + 1, "bits": (packed >> 36 & 31) + 1, "n": packed & (1 << 36) - 1, "md5": body[18:34]}
        elif kind == 3:
            out["points"] = [p for p in struct.iter_unpack(">QQH", body) if p[0] != 2**64 - 1]
    return out | {"first": at}


def read_frame_header(stream: bytes, at: int, head: dict) -> dict:
    b = Bits(stream, at)
    if b.take(15) != 0x7FFC:
        raise ValueError("no frame here")
    b.take(1)
    size, rate, channels, bits = b.take(4), b.take(4), b.take(4), b.take(3)
    b.take(1)
    lead = b.take(8)
    extra = 0
    while lead & (0x80 >> extra):
        extra += 1
    number = lead & (0x7F >> extra)
    for _ in range(max(0, extra - 1)):
        number = number << 6 | b.take(8) & 0x3F
    n = 192 if size == 1 else 576 << (size - 2) if size < 6 else b.take(8) + 1 if size == 6 else b.take(16) + 1 if size == 7 else 256 << (size - 8)
    b.take({12: 8, 13: 16, 14: 16}.get(rate, 0))
    end = b.at // 8
    if crc8(stream[at:end]) != stream[end]:
        raise ValueError("a frame header does not match its CRC-8")
    return {"n": n, "channels": channels, "bits": {0: head["bits"], 1: 8, 2: 12, 4: 16, 5: 20, 6: 24, 7: 32}[bits], "number": number, "body": end + 1}


def decode_frame(stream: bytes, at: int, head: dict) -> tuple[list[list[int]], int]:
    """Channels of one frame, bit by bit, and where it ends."""
    h = read_frame_header(stream, at, head)
    b, mode = Bits(stream, h["body"]), h["channels"]
    count = mode + 1 if mode < 8 else 2
    wide = {8: 1, 9: 0, 10: 1}.get(mode)
    subs = [_subframe(b, h["n"], h["bits"] + (c == wide)) for c in range(count)]
    if mode == 8:
        subs[1] = [left - side for left, side in zip(*subs, strict=True)]
    elif mode == 9:
        subs[0] = [side + right for side, right in zip(*subs, strict=True)]
    elif mode == 10:
        mids = [(m << 1) | (s & 1) for m, s in zip(*subs, strict=True)]
        subs = [[(m + s) >> 1 for m, s in zip(mids, subs[1], strict=True)], [(m - s) >> 1 for m, s in zip(mids, subs[1], strict=True)]]
    end = -(-b.at // 8)
    data = np.frombuffer(stream, np.uint8)
    if int(crc16_many(data, np.array([at]), np.array([end - at]))[0]) != struct.unpack_from(">H", stream, end)[0]:
        raise ValueError("a frame does not match its CRC-16")
    return subs, end + 2


def seek(stream: bytes, sample: int, count: int) -> list[int]:
    """``count`` samples of a mono stream from ``sample`` on, decoding only the frames that hold them."""
    head = read_head(stream)
    point = max((p for p in head["points"] if p[0] <= sample), default=(0, 0, 0))
    at, now, out = head["first"] + point[1], point[0], []
    while len(out) < count and at < len(stream):
        subs, at = decode_frame(stream, at, head)
        out += subs[0][max(0, sample - now) : max(0, sample + count - now)]
        now += len(subs[0])
    return out[:count]


def decode_stream(stream: bytes) -> np.ndarray:
    """Samples by channel of any stream, bit by bit."""
    head = read_head(stream)
    at, out = head["first"], [[] for _ in range(head["channels"])]
    while at < len(stream):
        subs, at = decode_frame(stream, at, head)
        for c, s in zip(out, subs, strict=True):
            c += s
    return np.array(out, np.int64)


def _lanes(words: np.ndarray, at: np.ndarray, count: np.ndarray, k: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Decode ``count`` Rice codes from bit ``at`` in each lane; lanes are sorted by falling count. Returns values by step and lane, and the end bits."""
    if "zeros" not in _tables:
        _tables["zeros"] = np.array([16 - v.bit_length() for v in range(1 << 16)], np.int64)
    zeros, p, out = _tables["zeros"], at.copy(), np.zeros((int(count[0]), len(at)), np.int32)
    live = np.searchsorted(-count, -np.arange(int(count[0])), side="left")
    one, tail = np.uint64(1), (63 - k).astype(np.uint64)
    for t, m in enumerate(live):
        a, kk = p[:m], k[:m]
        w = words[a >> 3] << (a & 7).astype(np.uint64)
        q = zeros[(w >> np.uint64(48)).astype(np.int64)]
        if (q == 16).any():
            for i in np.flatnonzero(q == 16):  # a long run of zeros: walk it
                run, pos = 0, int(a[i])
                while not int(words[pos >> 3]) >> (63 - (pos & 7)) & 1:
                    run, pos = run + 1, pos + 1
                q[i] = run
            w = np.where(q >= 16, words[(a + q) >> 3] << ((a + q) & 7).astype(np.uint64), w)
            shift = np.where(q >= 16, 0, q).astype(np.uint64)
        else:
            shift = q.astype(np.uint64)
        low = ((w << shift << one) >> tail[:m]) >> one
        out[t, :m] = (q << kk) | low.astype(np.int64)
        p[:m] = a + (q + 1 + kk)
    return out, p


def decode_chunk(frames: list[tuple[bytes, int, int]]) -> list[bytes | None]:
    """Sample bytes of mono 8-bit frames (its bytes, its samples, where its subframe starts), every CRC-16 verified; None
    for a frame that is to be read bit by bit."""
    sizes = np.array([len(b) for b, _, _ in frames], np.int64)
    at = np.cumsum(sizes) - sizes
    buffer = np.frombuffer(b"".join(b for b, _, _ in frames) + bytes(16), np.uint8)
    n, body, end = np.array([c for _, c, _ in frames], np.int64), at + np.array([o for _, _, o in frames], np.int64), at + sizes
    stored = buffer[end - 2].astype(np.int64) << 8 | buffer[end - 1]
    if (crc16_many(buffer, at, sizes - 2) != stored).any():
        raise ValueError("a frame does not match its CRC-16")
    out: list[bytes | None] = [None] * len(frames)
    kind = buffer[body].astype(np.int64)
    for i in np.flatnonzero(kind == 0):
        out[i] = buffer[body[i] + 1 : body[i] + 2].tobytes() * int(n[i])
    for i in np.flatnonzero(kind == 2):
        out[i] = buffer[body[i] + 1 : body[i] + 1 + n[i]].tobytes()
    words = np.zeros(len(buffer) - 7, np.uint64)
    for j in range(8):
        words |= buffer[j : len(buffer) - 7 + j].astype(np.uint64) << np.uint64(56 - 8 * j)

    def take(bit: np.ndarray, width: np.ndarray | int) -> np.ndarray:
        """Numbers of up to 57 bits from bit positions."""
        return ((words[np.minimum(bit >> 3, len(words) - 1)] << (bit & 7).astype(np.uint64)) >> np.uint64(64) - np.asarray(width).astype(np.uint64)).astype(np.int64)

    fixed, linear = (kind & 1 == 0) & (kind >= 16) & (kind <= 24), (kind & 1 == 0) & (kind >= 64)
    warm = np.where(fixed, (kind >> 1) - 8, np.where(linear, (kind >> 1) - 31, 0))
    place = (body + 1 + warm) * 8
    precision, shift = np.where(linear, take(place, 4) + 1, 0), np.where(linear, take(place + 4, 5), 0)
    first_weight = place + 9
    place = place + np.where(linear, 9 + warm * precision, 0)
    k = take(place + 6, 4)
    f = np.flatnonzero((fixed | linear) & (take(place, 6) == 0) & (k < 15) & (shift < 16))
    f = f[np.argsort(-(n[f] - warm[f]), kind="stable")]
    if not len(f):
        return out
    values, stop = _lanes(words, place[f] + 10, n[f] - warm[f], k[f])
    if (-(-stop // 8) != end[f] - 2).any():
        raise ValueError("a frame does not end where its residual ends")
    values = (values >> 1) ^ -(values & 1)
    for o in np.unique(warm[f]):
        for straight in (True, False):
            lanes = np.flatnonzero((warm[f] == o) & (linear[f] != straight))
            if not len(lanes):
                continue
            own = f[lanes]
            head = buffer[(body[own] + 1)[None, :] + np.arange(o)[:, None]].view(np.int8).astype(np.int32) if o else np.zeros((0, len(own)), np.int32)
            x = values[:, lanes]
            if straight:
                for level in range(o - 1, -1, -1):  # undo one difference at a time, from the warm-up's own differences
                    seed = np.diff(head, level, axis=0)[0] if level else head[0]
                    x = np.cumsum(np.concatenate([seed[None], x]), axis=0, dtype=np.int32)
            else:
                wide = precision[own]
                raw = np.array([take(first_weight[own] + (o - 1 - j) * wide, wide) for j in range(o)])  # the oldest sample's weight first
                weight = np.where(raw >> (wide - 1) > 0, raw - (1 << wide), raw).astype(np.int32)
                x = np.concatenate([head, x])
                count, right = n[own] - o, shift[own].astype(np.int32)
                live = np.searchsorted(-count, -np.arange(int(count[0])), side="left")
                for t, m in enumerate(live):
                    x[o + t, :m] += (weight[:, :m] * x[t : t + o, :m]).sum(0, dtype=np.int32) >> right[:m]
            low = (x & 255).astype(np.uint8)
            for j, i in enumerate(own):
                out[i] = low[: n[i], j].tobytes()
    return out


def decode_many(streams: list[bytes]) -> list[bytes]:
    """Payload bytes of 8-bit mono streams with every checksum verified; the inverse of ``encode_many``."""
    heads, parts, slow, frames = [read_head(s) for s in streams], [[] for _ in streams], set(), []
    for d, (s, h) in enumerate(zip(streams, heads, strict=True)):
        if h["channels"] != 1 or h["bits"] != 8 or sum(p[2] for p in h["points"]) != h["n"]:
            slow.add(d)
            continue
        for i, (_, offset, block) in enumerate(h["points"]):
            at = h["first"] + offset
            end = h["first"] + h["points"][i + 1][1] if i + 1 < len(h["points"]) else len(s)
            f = read_frame_header(s, at, h)
            if f["n"] != block:
                raise ValueError("a seek point does not match its frame")
            frames.append((d, at, end, block, f["body"] - at))
    a, size = 0, 0
    for k, (_, at, end, _, _) in enumerate(frames):
        size += end - at
        if size >= CHUNK // 2 or k + 1 == len(frames):
            own = frames[a : k + 1]
            for (d, *_), raw in zip(own, decode_chunk([(streams[d][at:end], n, o) for d, at, end, n, o in own]), strict=True):
                slow |= {d} if raw is None else set()
                parts[d].append(raw)
            a, size = k + 1, 0
    payloads = []
    for d, (s, h) in enumerate(zip(streams, heads, strict=True)):
        raw = (decode_stream(s)[0] & 255).astype(np.uint8).tobytes() if d in slow else b"".join(parts[d])
        if hashlib.md5(raw).digest() != h["md5"]:
            raise ValueError("the samples do not match the stream's MD5")
        payloads.append((np.frombuffer(raw, np.uint8) ^ np.uint8(128)).tobytes())
    return payloads


def padded(raw: bytes) -> bytes:
    return raw + bytes(max(UNIT, -(-len(raw) // UNIT) * UNIT) - len(raw))


def signal_feature(payload: bytes) -> str:
    """Samples, peak, energy and zero crossings, as integers."""
    x = np.frombuffer(payload, np.uint8).astype(np.int64) - 128
    return f"samples={len(x)};peak={int(np.abs(x).max())};energy={int(x @ x)};crossings={int(np.count_nonzero((x[1:] < 0) != (x[:-1] < 0)))}"


def encode_rows(frames: Iterable[pd.DataFrame], text: str = "text") -> Iterator[pd.DataFrame]:
    """Rows with ``n_bytes`` and ``media``, the stored form."""
    for rows, raw in by_bytes(frames, text, 2 << 20):
        yield rows.drop(columns=[text]).assign(n_bytes=[len(b) for b in raw], media=encode_many([padded(b) for b in raw]))


def decode_rows(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Read the stored form back and derive the digests and features from what was read."""
    for rows, media in by_bytes(frames, "media"):
        payloads = decode_many(media)
        yield rows.drop(columns=["media"]).assign(
            payload_bytes=[len(p) for p in payloads],
            payload_sha256=[hashlib.sha256(p).hexdigest() for p in payloads],
            tail_crc32=[zlib.crc32(p[-UNIT:]) for p in payloads],
            media_bytes=[len(m) for m in media],
            media_sha256=[hashlib.sha256(m).hexdigest() for m in media],
            feature=[signal_feature(p) for p in payloads],
        )


def block_rows(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """One row for each block of decoded samples."""
    for rows, media in by_bytes(frames, "media"):
        out = []
        for i, payload in zip(rows["doc_id"], decode_many(media), strict=True):
            for a in range(0, len(payload), BLOCK):
                pcm = payload[a : a + BLOCK]
                out.append((i, a // BLOCK, a, len(pcm), pcm, zlib.crc32(pcm)))
        yield pd.DataFrame(out, columns=["doc_id", "block", "first_sample", "samples", "pcm", "crc32"])


DIGESTS = "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def encode_media(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, n_bytes, media (a FLAC stream)."""
    rows = docs.select(id_in(doc_id).alias("doc_id"), F.col(f"`{text}`").alias("text"))
    return id_out(rows.mapInPandas(freeing(encode_rows), "doc_id long, n_bytes long, media binary"), "doc_id")


def decode_media(media: DataFrame) -> DataFrame:
    """doc_id and what was read back from stored streams."""
    return id_out(media.select(id_in("doc_id").alias("doc_id"), "n_bytes", "media").mapInPandas(freeing(decode_rows), f"doc_id long, {DIGESTS}"), "doc_id")


def pcm_blocks(media: DataFrame) -> DataFrame:
    """doc_id, block, first_sample, samples, pcm (unsigned 8-bit), crc32: the decoded samples of stored streams in blocks."""
    rows = media.select(id_in("doc_id").alias("doc_id"), "media")
    return id_out(rows.mapInPandas(freeing(block_rows), "doc_id long, block long, first_sample long, samples long, pcm binary, crc32 long"), "doc_id")


def read_samples(blocks: DataFrame, first: int, count: int) -> DataFrame:
    """doc_id, pcm: ``count`` samples of every medium from sample ``first`` on (fewer where it ends). Only blocks that hold some are read: written blocks are pruned by their offsets."""
    inside = blocks.where((F.col("first_sample") < first + count) & (F.col("first_sample") + F.col("samples") > first) & (F.col("first_sample") > first - BLOCK))
    low = F.greatest(F.lit(first) - F.col("first_sample"), F.lit(0))
    high = F.least(F.lit(first + count) - F.col("first_sample"), F.col("samples"))
    cut = inside.select("doc_id", F.struct("first_sample", F.substring("pcm", (low + 1).cast("int"), (high - low).cast("int")).alias("pcm")).alias("part"))
    joined = F.aggregate(F.array_sort(F.collect_list("part")), F.lit(b""), lambda a, p: F.concat(a, p["pcm"]))
    return cut.groupBy("doc_id").agg(joined.alias("pcm"))


def media_table(docs: DataFrame) -> DataFrame:
    """Media are written to the shared folder, and the digests are derived from what is read back. Equal media of a task are stored once."""
    return decode_media(materialise(encode_media(docs), "flac-media", **{"parquet.dictionary.page.size": str(32 << 20), "parquet.page.size": str(4 << 20)}))


#: The query's rows by SQL, but for the stored form, the feature and the last 64 bytes' CRC.
ORACLE_COLUMNS = "doc_id, n_bytes, payload_bytes, payload_sha256"
ORACLE_SQL = """
SELECT doc_id, CAST(n AS BIGINT) AS n_bytes, CAST(greatest(64, (n + 63) // 64 * 64) AS BIGINT) AS payload_bytes,
  sha256(encode(t) || unhex(repeat('00', CAST(greatest(64, (n + 63) // 64 * 64) - n AS INT)))) AS payload_sha256
FROM (SELECT doc_id, coalesce(text, '') AS t, octet_length(encode(coalesce(text, ''))) AS n FROM documents)
"""
