"""FLAC columns: bytes as 8-bit mono samples, stored losslessly, read back with every checksum verified.

Whole batches of streams are coded at once: all frames hold 576 samples, so a batch is a matrix of frames. The coder
takes for each frame the smallest of a constant, plain samples, a fixed predictor or a linear predictor, with one Rice
parameter. A seek table names the byte offset of every frame; the decoder unpacks the Rice codes of all
frames in step, runs the predictors, verifies CRC-8 of headers, CRC-16 of frames and the MD5 of the stream, and yields
PCM blocks with their sample offsets. ``decode_stream`` is a decoder of one stream at a time for FLAC from elsewhere: any
subframe type, partitions, escapes, up to 8 channels of up to 32 bits, with or without a seek table.

Edge cases: null and empty texts are one frame of padding; very long texts are many frames of one stream; equal
texts give equal streams, repeated rows equal rows; null ids pass through; an empty table gives no rows; other columns, whatever
their names, are not read; a stream with a wrong checksum raises an error that names it.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from proxgraph.llm.shared import slices, texts_of

BLOCK = 576
RATE = 8000
PAD = 255
#: Frames coded at once; bounds memory whatever the texts' lengths.
FRAMES_AT_ONCE = 8192
LPC_ORDER, LPC_BITS = 2, 10
PCM = "doc_id long, block long, sample_offset long, byte_offset long, n_samples int, pcm binary"


class FlacError(ValueError):
    """A stream that breaks the format or fails a checksum."""


def crc_table(polynomial: int, bits: int) -> np.ndarray:
    """Table of one byte's effect on a most-significant-bit-first CRC."""
    top, mask = 1 << (bits - 1), (1 << bits) - 1
    out = np.zeros(256, np.uint32)
    for byte in range(256):
        value = byte << (bits - 8)
        for _ in range(8):
            value = ((value << 1) ^ polynomial if value & top else value << 1) & mask
        out[byte] = value
    return out


CRC8, CRC16 = crc_table(0x07, 8), crc_table(0x8005, 16)


def crc8_rows(rows: np.ndarray) -> np.ndarray:
    value = np.zeros(len(rows), np.uint32)
    for column in rows.T:
        value = CRC8[value ^ column]
    return value


def crc16_runs(data: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """CRC-16 of many byte runs in step; the longest run sets the number of steps."""
    order = np.argsort(-lengths, kind="stable")
    starts, lengths = starts[order], lengths[order]
    value = np.zeros(len(starts), np.uint32)
    live = len(starts)
    for step in range(int(lengths[0]) if len(lengths) else 0):
        while lengths[live - 1] <= step:
            live -= 1
        v = value[:live]
        value[:live] = ((v << 8) & 0xFFFF) ^ CRC16[(v >> 8) ^ data[starts[:live] + step]]
    out = np.empty_like(value)
    out[order] = value
    return out


def utf8_number(n: int) -> bytes:
    """The format's frame numbers: UTF-8 extended to 36 bits."""
    if n < 0x80:
        return bytes([n])
    tail = []
    limit = 0x40
    while n >= limit:
        tail.append(0x80 | (n & 0x3F))
        n >>= 6
        limit >>= 1
    lead = (0xFF ^ (2 * limit - 1)) & 0xFF
    return bytes([lead | n, *reversed(tail)])


def frame_header(number: int) -> bytes:
    """Fixed block size 576, 8 kHz, one channel, 8 bits; the checksum at the end."""
    head = b"\xff\xf8" + bytes([0x24, 0x02]) + utf8_number(number)
    value = 0
    for byte in head:
        value = int(CRC8[value ^ byte])
    return head + bytes([value])


def pad_payload(data: bytes) -> bytes:
    return data + bytes([PAD]) * ((-len(data)) % BLOCK or (0 if data else BLOCK))


def _residuals(x: np.ndarray) -> list[tuple]:
    """(kind, order, coefficients, shift, residuals of all frames) of each predictor tried."""
    out = [("fixed", 0, None, 0, x)]
    first = np.diff(x, axis=1)
    out.append(("fixed", 1, None, 0, first))
    # Order-2 linear prediction by the normal equations of each frame, quantised.
    f = x.astype(np.float32)
    r0 = np.einsum("ij,ij->i", f, f).astype(np.float64) + 1e-9
    r1 = np.einsum("ij,ij->i", f[:, 1:], f[:, :-1]).astype(np.float64)
    r2 = np.einsum("ij,ij->i", f[:, 2:], f[:, :-2]).astype(np.float64)
    det = np.maximum(r0 * r0 - r1 * r1, 1e-6)
    shift = LPC_BITS - 3
    limit = (1 << (LPC_BITS - 1)) - 1
    c = np.stack([(r0 - r2) * r1 / det, (r0 * r2 - r1 * r1) / det], 1)
    c = np.clip(np.rint(np.nan_to_num(c) * (1 << shift)), -limit, limit).astype(np.int32)
    guess = (x[:, 1:-1] * c[:, :1] + x[:, :-2] * c[:, 1:]) >> shift
    out.append(("lpc", LPC_ORDER, c, shift, x[:, 2:] - guess))
    return out


def _zigzag(r: np.ndarray) -> np.ndarray:
    return (r << 1) ^ (r >> 31)


def _put(bits: np.ndarray, at: np.ndarray, value: np.ndarray, width: int) -> None:
    """Write ``width`` bits of each value, most significant first, at bit places ``at``."""
    for b in range(width):
        bits[at + (width - 1 - b)] = (value >> b) & 1


def encode_frames(samples: np.ndarray, headers: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(all frames' bytes in a row, byte length of each) of int8 frames of 576 samples."""
    x = samples.astype(np.int32)
    n = len(x)
    best = np.full(n, 8 + 8 * BLOCK, np.int64)  # plain samples
    choice, rice = np.full(n, -1), np.zeros(n, np.int64)
    tried = _residuals(x)
    coded = []
    for t, (kind, order, _, _, r) in enumerate(tried):
        u = _zigzag(r)
        coded.append(u)
        mean = u.sum(1) / u.shape[1]
        k0 = np.clip(np.floor(np.log2(np.maximum(mean, 1) * 0.72 + 0.5)), 0, 13).astype(np.int64)
        fixed_bits = 8 + 8 * order + (9 + order * LPC_BITS if kind == "lpc" else 0) + 10
        for k in (k0, k0 + 1):
            size = (u >> k[:, None].astype(np.int32)).sum(1) + u.shape[1] * (k + 1) + fixed_bits
            better = size < best
            best[better], choice[better], rice[better] = size[better], t, k[better]
    constant = (x == x[:, :1]).all(1)
    choice[constant], best[constant] = -2, 16
    head_bytes = np.array([len(h) for h in headers])
    lengths = head_bytes + (best + 7) // 8 + 2
    starts = np.concatenate([[0], np.cumsum(lengths)[:-1]])
    data = np.zeros(int(lengths.sum()), np.uint8)
    bits = np.zeros(len(data) * 8, np.uint8)
    body = (starts + head_bytes) * 8
    chosen = np.flatnonzero(choice == -2)
    _put(bits, body[chosen] + 8, (x[chosen, 0] & 0xFF), 8)
    chosen = np.flatnonzero(choice == -1)
    _put(bits, body[chosen], np.full(len(chosen), 0b00000010), 8)
    plain = (body[chosen] // 8 + 1)[:, None] + np.arange(BLOCK)
    plain_bytes = samples[chosen].view(np.uint8)
    for t, (kind, order, c, shift, _) in enumerate(tried):
        chosen = np.flatnonzero(choice == t)
        if not len(chosen):
            continue
        at = body[chosen].copy()
        _put(bits, at, np.full(len(chosen), ((0b100000 + order - 1) if kind == "lpc" else (0b001000 + order)) << 1), 8)
        at += 8
        for w in range(order):
            _put(bits, at, x[chosen, w] & 0xFF, 8)
            at += 8
        if kind == "lpc":
            _put(bits, at, np.full(len(chosen), LPC_BITS - 1), 4)
            _put(bits, at + 4, np.full(len(chosen), shift), 5)
            at += 9
            for w in range(order):
                _put(bits, at, c[chosen, w] & ((1 << LPC_BITS) - 1), LPC_BITS)
                at += LPC_BITS
        _put(bits, at + 6, rice[chosen], 4)  # method 0, one partition, its parameter
        at += 10
        u, k = coded[t][chosen], rice[chosen].astype(np.int32)[:, None]
        q = u >> k
        ends = np.cumsum(q + k + 1, axis=1) + at[:, None]
        bits[(ends - k - 1).ravel()] = 1
        for b in range(int(k.max())):
            has = (k[:, 0] > b).nonzero()[0]
            bits[(ends[has] - 1 - b).ravel()] = ((u[has] >> b) & 1).ravel()
    data |= np.packbits(bits)
    data[plain.ravel()] = plain_bytes.ravel()
    all_heads = np.frombuffer(b"".join(headers), np.uint8)
    offset = np.arange(len(all_heads)) - np.repeat(np.cumsum(head_bytes) - head_bytes, head_bytes)
    data[np.repeat(starts, head_bytes) + offset] = all_heads
    crc = crc16_runs(data, starts, lengths - 2)
    data[starts + lengths - 2] = crc >> 8
    data[starts + lengths - 1] = crc & 0xFF
    return data, lengths


def encode_payloads(payloads: list[bytes]) -> list[bytes]:
    """FLAC streams of byte strings whose lengths are positive multiples of 576."""
    counts = [len(p) // BLOCK for p in payloads]
    head_cache: dict[int, bytes] = {}
    frames = np.frombuffer(b"".join(payloads), np.int8).reshape(-1, BLOCK)
    numbers = np.concatenate([np.arange(c) for c in counts])
    parts, lengths = [], []
    for start in range(0, len(frames), FRAMES_AT_ONCE):
        heads = [head_cache.get(i) or head_cache.setdefault(i, frame_header(i)) for i in numbers[start : start + FRAMES_AT_ONCE].tolist()]
        data, size = encode_frames(frames[start : start + FRAMES_AT_ONCE], heads)
        parts.append(data.tobytes())
        lengths.append(size)
    data, lengths = b"".join(parts), np.concatenate(lengths)
    ends = np.cumsum(lengths)
    out, first, byte = [], 0, 0
    for payload, count in zip(payloads, counts, strict=True):
        size = lengths[first : first + count]
        last = int(ends[first + count - 1])
        info = BLOCK.to_bytes(2, "big") * 2 + int(size.min()).to_bytes(3, "big") + int(size.max()).to_bytes(3, "big")
        info += ((RATE << 44) | (0 << 41) | (7 << 36) | len(payload)).to_bytes(8, "big") + hashlib.md5(payload).digest()
        seek = np.zeros(count, np.dtype([("sample", ">u8"), ("offset", ">u8"), ("n", ">u2")]))
        seek["sample"], seek["offset"], seek["n"] = np.arange(count) * BLOCK, np.cumsum(size) - size, BLOCK
        table = seek.tobytes()
        blocks = b"\x00" + len(info).to_bytes(3, "big") + info
        if len(table) < 1 << 24:  # a metadata block holds no more
            blocks += b"\x83" + len(table).to_bytes(3, "big") + table
        else:
            blocks = b"\x80" + blocks[1:]
        out.append(b"fLaC" + blocks + data[byte:last])
        first, byte = first + count, last
    return out


def metadata(stream: bytes) -> tuple[dict, np.ndarray, int]:
    """(stream information, seek table, offset of the first frame)."""
    if stream[:4] != b"fLaC":
        raise FlacError("no FLAC marker")
    at, info, seek = 4, None, np.empty((0, 3), np.int64)
    while True:
        kind, size = stream[at], int.from_bytes(stream[at + 1 : at + 4], "big")
        body = stream[at + 4 : at + 4 + size]
        at += 4 + size
        if kind & 0x7F == 0:
            packed = int.from_bytes(body[10:18], "big")
            info = {"least_block": int.from_bytes(body[:2], "big"), "most_block": int.from_bytes(body[2:4], "big"), "rate": packed >> 44, "channels": (packed >> 41 & 7) + 1, "bits": (packed >> 36 & 31) + 1, "samples": packed & ((1 << 36) - 1), "md5": body[18:34]}
        elif kind & 0x7F == 3:
            t = np.frombuffer(body, np.dtype([("s", ">u8"), ("o", ">u8"), ("n", ">u2")]))
            t = t[t["s"] != np.uint64(0xFFFFFFFFFFFFFFFF)]
            seek = np.stack([t["s"].astype(np.int64), t["o"].astype(np.int64), t["n"].astype(np.int64)], 1)
        if kind & 0x80:
            break
    if info is None:
        raise FlacError("no stream information")
    return info, seek, at


def _windows(data: np.ndarray, bit: np.ndarray) -> np.ndarray:
    """64 bits from each bit place on, the first at the top; at least 57 of them are of use."""
    byte = bit >> 3
    value = np.zeros(len(bit), np.uint64)
    for i in range(8):
        value = (value << np.uint64(8)) | data[byte + i].astype(np.uint64)
    return value << (bit & 7).astype(np.uint64)


def _take(data: np.ndarray, bit: np.ndarray, width: int) -> np.ndarray:
    return (_windows(data, bit) >> np.uint64(64 - width)).astype(np.int64)


def _signed(value: np.ndarray, width: int) -> np.ndarray:
    return value - ((value >> (width - 1)) << width)


def _rice_in_step(data: np.ndarray, bit: np.ndarray, k: np.ndarray, count: int) -> tuple[np.ndarray, np.ndarray]:
    """``count`` Rice codes of every frame, one of each frame at a time; also the bit place after them.

    ``stream`` holds at every byte the 32 bits that begin there, so a code needs one gather.
    """
    wide = data[:-8].astype(np.uint64)
    stream = wide << np.uint64(56)
    for i in range(1, 8):
        stream |= data[i : len(data) - 8 + i].astype(np.uint64) << np.uint64(56 - 8 * i)
    out = np.empty((count, len(bit)), np.int32)
    bit = bit.copy()
    k64 = k.astype(np.uint64)
    low = (np.uint64(1) << k64) - np.uint64(1)
    for i in range(count):
        w = stream[bit >> 3] << (bit & 7).astype(np.uint64)
        # The place of the first one: the exponent of the top bits as a float, exact for the 40 bits that are kept.
        q = 40 - np.frexp((w >> np.uint64(24)).astype(np.float64))[1]
        if (q >= 40 - 1 - 14).any():  # a long run of zeros: count it bit by bit
            for j in np.flatnonzero(q >= 40 - 1 - 14):
                p = int(bit[j])
                while not data[p >> 3] >> (7 - (p & 7)) & 1:
                    p += 1
                q[j] = p - bit[j]
            far = bit + q + 1
            rest = _windows(data, far) >> np.uint64(1) >> (np.uint64(63) - k64)
        else:
            rest = (w >> (np.uint64(63) - q.astype(np.uint64) - k64)) & low
        u = (q.astype(np.int64) << k) | rest.astype(np.int64)
        out[i] = (u >> 1) ^ -(u & 1)
        bit += q + 1 + k
    return out.T, bit


def decode_frames(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, numbers: np.ndarray) -> np.ndarray:
    """Samples (frames x 576) of frames of this module's profile, in step. ``data`` has 16 spare bytes at its end."""
    n = len(starts)
    crc = crc16_runs(data, starts, ends - starts - 2)
    if (crc != (data[ends - 2].astype(np.uint32) << 8 | data[ends - 1])).any():
        raise FlacError(f"frame {int(numbers[np.flatnonzero(crc != (data[ends - 2].astype(np.uint32) << 8 | data[ends - 1]))[0]])}: CRC-16")
    heads = {int(i): np.frombuffer(frame_header(int(i)), np.uint8) for i in np.unique(numbers)}
    size = np.array([len(heads[int(i)]) for i in numbers])
    for length in np.unique(size):
        rows = np.flatnonzero(size == length)
        found = data[starts[rows][:, None] + np.arange(length)]
        if (crc8_rows(found[:, :-1]) != found[:, -1]).any() or (found != np.stack([heads[int(i)] for i in numbers[rows]])).any():
            raise FlacError("frame header")
    x = np.zeros((n, BLOCK), np.int32)
    body = (starts + size) * 8
    kind = data[starts + size] >> 1
    rows = np.flatnonzero(kind == 0)
    x[rows] = _signed(_take(data, body[rows] + 8, 8), 8)[:, None]
    rows = np.flatnonzero(kind == 1)
    x[rows] = data[(starts + size + 1)[rows][:, None] + np.arange(BLOCK)].view(np.int8)
    for value in np.unique(kind[(kind >= 8)]):
        rows = np.flatnonzero(kind == value)
        lpc = value >= 32
        order = int(value - 31 if lpc else value - 8)
        at = body[rows] + 8
        warm = []
        for _ in range(order):
            warm.append(_signed(_take(data, at, 8), 8))
            at = at + 8
        shift, c = 0, []
        if lpc:
            bits = int(_take(data, at[:1], 4)[0]) + 1
            shift = _take(data, at + 4, 5)
            at = at + 9
            for _ in range(order):
                c.append(_signed(_take(data, at, bits), bits))
                at = at + bits
        setup = _take(data, at, 10)
        if (setup >> 4).any():
            raise FlacError("not of this profile")
        r, end = _rice_in_step(data, at + 10, setup & 15, BLOCK - order)
        if ((end + 7) // 8 != ends[rows] - 2).any():
            raise FlacError("residual length")
        y = np.empty((len(rows), BLOCK), np.int32)
        for i, w in enumerate(warm):
            y[:, i] = w
        if lpc:
            t = np.ascontiguousarray(y.T)
            e = np.ascontiguousarray(r.T)
            for i in range(order, BLOCK):
                guess = sum(t[i - 1 - j].astype(np.int64) * c[j] for j in range(order)) >> shift
                t[i] = e[i - order] + guess
            y = t.T
        else:
            y[:, order:] = r
            for done in range(order, 0, -1):  # undo the differences, innermost first
                seed = np.diff(y[:, :order], n=done - 1, axis=1)[:, order - done : order - done + 1] if order else 0
                y[:, order:] = np.cumsum(y[:, order:], axis=1) + seed
        x[rows] = y
    return x


def decode_payloads(streams: list[bytes]) -> list[bytes]:
    """The bytes of streams; those of this module's profile in step, others one by one."""
    out: list[bytes | None] = [None] * len(streams)
    parts, starts, ends, numbers, owner, base = [], [], [], [], [], 0
    for i, stream in enumerate(streams):
        info, seek, first = metadata(stream)
        if len(seek) * BLOCK != info["samples"] or info["channels"] != 1 or info["bits"] != 8 or info["least_block"] != BLOCK:
            out[i] = decode_stream(stream)[0].astype(np.int8).tobytes()
            continue
        parts.append(stream[first:])
        s = base + seek[:, 1]
        starts.append(s)
        ends.append(np.append(s[1:], base + len(stream) - first))
        numbers.append(np.arange(len(seek)))
        owner.append((i, len(seek), info["md5"]))
        base += len(stream) - first
    if parts:
        data = np.frombuffer(b"".join(parts) + b"\0" * 16, np.uint8)
        s, e, k = np.concatenate(starts), np.concatenate(ends), np.concatenate(numbers)
        done = []
        for at in range(0, len(s), FRAMES_AT_ONCE):
            cut = slice(at, at + FRAMES_AT_ONCE)
            lo, hi = int(s[cut][0]), int(e[cut][-1])
            done.append(decode_frames(data[lo : hi + 16], s[cut] - lo, e[cut] - lo, k[cut]).astype(np.int8).tobytes())
        pcm, at = b"".join(done), 0
        for i, count, md5 in owner:
            out[i] = pcm[at : at + count * BLOCK]
            at += count * BLOCK
            if hashlib.md5(out[i]).digest() != md5:
                raise FlacError("MD5 of the samples")
    return out


class _Bits:
    """Bit reader of one stream."""

    def __init__(self, data: bytes, byte: int):
        self.data, self.at = data, byte * 8

    def take(self, width: int) -> int:
        if not width:
            return 0
        first, last = self.at >> 3, (self.at + width + 7) >> 3
        value = int.from_bytes(self.data[first:last], "big") >> (last * 8 - self.at - width)
        self.at += width
        return value & ((1 << width) - 1)

    def signed(self, width: int) -> int:
        value = self.take(width)
        return value - (1 << width) if width and value >> (width - 1) else value

    def zeros(self) -> int:
        n = 0
        while not self.data[self.at >> 3] >> (7 - (self.at & 7)) & 1:
            n += 1
            self.at += 1
        self.at += 1
        return n


def _residual(bits: _Bits, block: int, order: int) -> list[int]:
    wide = 5 if bits.take(2) else 4
    partitions = 1 << bits.take(4)
    out = []
    for p in range(partitions):
        count = block // partitions - (order if p == 0 else 0)
        k = bits.take(wide)
        if k == (1 << wide) - 1:
            raw = bits.take(5)
            out += [bits.signed(raw) for _ in range(count)]
        else:
            for _ in range(count):
                u = bits.zeros() << k | bits.take(k)
                out.append(u >> 1 ^ -(u & 1))
    return out


def _subframe(bits: _Bits, block: int, depth: int) -> list[int]:
    head = bits.take(8)
    kind, wasted = head >> 1 & 63, 0
    if head & 1:
        wasted = bits.zeros() + 1
    depth -= wasted
    if kind == 0:
        x = [bits.signed(depth)] * block
    elif kind == 1:
        x = [bits.signed(depth) for _ in range(block)]
    elif 8 <= kind <= 12:
        order = kind - 8
        x = [bits.signed(depth) for _ in range(order)]
        c = [(-1) ** i * _choose(order, i + 1) for i in range(order)]
        for r in _residual(bits, block, order):
            x.append(r + sum(c[i] * x[-1 - i] for i in range(order)))
    elif kind >= 32:
        order = kind - 31
        x = [bits.signed(depth) for _ in range(order)]
        precision = bits.take(4) + 1
        shift = bits.signed(5)
        c = [bits.signed(precision) for _ in range(order)]
        for r in _residual(bits, block, order):
            guess = sum(c[i] * x[-1 - i] for i in range(order))
            x.append(r + (guess >> shift if shift >= 0 else guess << -shift))
    else:
        raise FlacError("reserved subframe")
    return [v << wasted for v in x] if wasted else x


def _choose(n: int, k: int) -> int:
    import math

    return math.comb(n, k)


def decode_stream(stream: bytes) -> tuple[np.ndarray, list[tuple[int, int, int]]]:
    """(samples, channel-interleaved; (sample offset, byte offset, samples) of each block) of any FLAC stream."""
    info, _, at = metadata(stream)
    samples, blocks, first, done = [], [], at, 0
    while at < len(stream) and (not info["samples"] or done < info["samples"]):
        bits = _Bits(stream, at)
        if bits.take(15) != 0x7FFC:
            raise FlacError("frame marker")
        bits.take(1)
        size_code, rate_code, layout, depth_code = bits.take(4), bits.take(4), bits.take(4), bits.take(3)
        bits.take(1)
        lead = bits.take(8)
        while lead & 0x40 and lead & 0x80:
            bits.take(8)
            lead = (lead << 1 & 0x7F) | 0x80 if lead & 0x20 else 0
        block = 192 if size_code == 1 else 576 << (size_code - 2) if size_code in (2, 3, 4, 5) else bits.take(8) + 1 if size_code == 6 else bits.take(16) + 1 if size_code == 7 else 256 << (size_code - 8)
        if rate_code in (12, 13, 14):
            bits.take(8 if rate_code == 12 else 16)
        head = stream[at : bits.at // 8]
        value = 0
        for byte in head:
            value = int(CRC8[value ^ byte])
        if bits.take(8) != value:
            raise FlacError("CRC-8")
        depth = {0: info["bits"], 1: 8, 2: 12, 4: 16, 5: 20, 6: 24, 7: 32}[depth_code]
        channels = layout + 1 if layout < 8 else 2
        x = [_subframe(bits, block, depth + ((layout == 8 and c == 1) or (layout == 9 and c == 0) or (layout == 10 and c == 1))) for c in range(channels)]
        if layout == 8:
            x[1] = [a - d for a, d in zip(*x, strict=True)]
        elif layout == 9:
            x[0] = [b + d for d, b in zip(*x, strict=True)]
        elif layout == 10:
            mid = [2 * m + (s & 1) for m, s in zip(*x, strict=True)]
            x = [[(m + s) >> 1 for m, s in zip(mid, x[1], strict=True)], [(m - s) >> 1 for m, s in zip(mid, x[1], strict=True)]]
        end = (bits.at + 7) // 8
        frame = np.frombuffer(stream[at:end], np.uint8)
        if int(crc16_runs(frame, np.array([0]), np.array([len(frame)]))[0]) != int.from_bytes(stream[end : end + 2], "big"):
            raise FlacError("CRC-16")
        samples.append(np.array(x, np.int64).T.ravel())
        blocks.append((done, at - first, block))
        done += block
        at = end + 2
    return np.concatenate(samples) if samples else np.empty(0, np.int64), blocks


def pcm_features(payload: bytes) -> str:
    """Fixed-point features of the samples read back: count, mean, energy, crossings, peak, flatness of the histogram."""
    x = np.frombuffer(payload, np.int8).astype(np.int32)
    crossings = int((np.diff(np.signbit(x - int(x.mean()))) != 0).sum())
    used = int((np.bincount(x + 128, minlength=256) > 0).sum())
    return f"n={len(x)};mean={int(round(x.mean() * 1000))};energy={int((x * x).sum() // len(x))};cross={crossings};peak={int(np.abs(x).max())};levels={used}"


def _encode_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, "text"):
        raw = [t.encode("utf-8", "surrogatepass") for t in texts_of(batch.column("text"))]
        media = encode_payloads([pad_payload(d) for d in raw])
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([len(d) for d in raw], pa.int64()), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "media"])


def encode_media(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media): each text's bytes as a FLAC stream."""
    return docs.select("doc_id", "text").mapInArrow(_encode_batches, "doc_id long, n_bytes long, media binary")


def _pcm_batches(batches: Iterator[pa.RecordBatch], per_block: int) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, "media"):
        for doc_id, stream in zip(batch.column("doc_id").to_pylist(), batch.column("media").to_pylist(), strict=True):
            _, seek, _ = metadata(stream)
            pcm = decode_payloads([stream])[0]
            step = per_block * BLOCK
            starts = range(0, len(pcm), step)
            offsets = [int(seek[s // BLOCK, 1]) if s // BLOCK < len(seek) else None for s in starts]
            yield pa.RecordBatch.from_arrays(
                [pa.array([doc_id] * len(starts), pa.int64()), pa.array(range(len(starts)), pa.int64()), pa.array(list(starts), pa.int64()), pa.array(offsets, pa.int64()), pa.array([len(pcm[s : s + step]) for s in starts], pa.int32()), pa.array([pcm[s : s + step] for s in starts], pa.binary())],
                names=["doc_id", "block", "sample_offset", "byte_offset", "n_samples", "pcm"],
            )


def pcm_blocks(media: DataFrame, per_block: int = 16) -> DataFrame:
    """(doc_id, media) to PCM blocks of ``per_block`` frames, each with its sample offset and its place in the stream."""
    return media.select("doc_id", "media").mapInArrow(lambda b: _pcm_batches(b, per_block), PCM)


def digest_rows(ids: pa.Array, texts: list[str]) -> pa.RecordBatch:
    raw = [t.encode("utf-8", "surrogatepass") for t in texts]
    media = encode_payloads([pad_payload(d) for d in raw])
    pcm = decode_payloads(media)
    seek = [metadata(m)[1] for m in media]
    return pa.RecordBatch.from_arrays(
        [
            ids,
            pa.array([len(d) for d in raw], pa.int64()),
            pa.array([len(p) for p in pcm], pa.int64()),
            pa.array([hashlib.sha256(p).hexdigest() for p in pcm]),
            pa.array([zlib.crc32(p[-32:]) for p in pcm], pa.int64()),
            pa.array([len(m) for m in media], pa.int64()),
            pa.array([hashlib.sha256(m).hexdigest() for m in media]),
            pa.array([pcm_features(p) for p in pcm]),
            pa.array([len(s) for s in seek], pa.int64()),
            pa.array([int(s[-1, 0]) if len(s) else 0 for s in seek], pa.int64()),
        ],
        names=["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "seek_points", "last_sample"],
    )


def _digest_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, "text"):
        if batch.num_rows:
            yield digest_rows(batch.column("doc_id"), texts_of(batch.column("text")))


def media_digests(docs: DataFrame) -> DataFrame:
    """Store each text as FLAC, read the stored bytes back and describe both, with the number of seekable blocks and the sample offset of the last;
    streams live only as long as their batch."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_digest_batches, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, seek_points long, last_sample long")
