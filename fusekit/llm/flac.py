"""FLAC streams of 8-bit mono samples, for many streams at once.

Frames of equal length are coded side by side: each step of the Rice decoder and of the linear
predictor works on one sample of every frame, so numpy carries the loop over frames. The encoder writes
constant, verbatim, fixed (0 to 4) and linear-prediction subframes, whichever is smallest; the decoder
reads these with partitioned Rice residuals (escaped partitions included), and verifies the CRC-8 of each
frame header, the CRC-16 of each frame and the MD5 of the samples. Every frame has a seek point.
Byte b is stored as the sample b - 128.
"""

from __future__ import annotations

import hashlib
import struct
from dataclasses import dataclass
from functools import lru_cache

import numpy as np

BLOCK = 1024
ORDER = 8
PRECISION = 10
SAMPLE_RATE = 8000
FRAMES_AT_ONCE = 1536
_FIXED = ((), (1,), (2, -1), (3, -3, 1), (4, -6, 4, -1))
#: From the block-size code in a frame header to the size; 6 and 7: it follows in 8 or 16 bits.
_SIZES = {1: 192, **{c: 576 << (c - 2) for c in range(2, 6)}, **{c: 256 << (c - 8) for c in range(8, 16)}}


class FlacError(ValueError):
    pass


def _crc_table(polynomial: int, bits: int) -> np.ndarray:
    top, mask, out = 1 << (bits - 1), (1 << bits) - 1, []
    for value in range(256):
        crc = value << (bits - 8)
        for _ in range(8):
            crc = ((crc << 1) ^ polynomial if crc & top else crc << 1) & mask
        out.append(crc)
    return np.array(out, dtype=np.uint16)


_CRC8, _CRC16 = _crc_table(0x07, 8), _crc_table(0x8005, 16)


@lru_cache(maxsize=1 << 16)
def crc8(data: bytes) -> int:
    crc = 0
    for b in data:
        crc = int(_CRC8[crc ^ b])
    return crc


def crc16_rows(data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """CRC-16 of each run ``data[start:start + size]``, all runs in step (shorter ones drop out)."""
    by = np.argsort(-size, kind="stable")
    begin, long = start[by], size[by]
    crc = np.zeros(len(start), dtype=np.uint16)
    running = np.searchsorted(-long, -np.arange(1, (long[0] if len(long) else 0) + 1), side="right")
    for i, n in enumerate(running.tolist()):
        head = crc[:n]
        crc[:n] = (head << np.uint16(8)) ^ _CRC16[(head >> np.uint16(8)) ^ data[begin[:n] + i]]
    out = np.empty_like(crc)
    out[by] = crc
    return out


def _number(n: int) -> bytes:
    """A frame number in the extended UTF-8 form."""
    if n < 0x80:
        return bytes([n])
    tail = []
    room = 0x3F
    while n > room:
        tail.append(0x80 | (n & 0x3F))
        n >>= 6
        room >>= 1
    return bytes([(~(room * 2 + 1) & 0xFF) | n, *reversed(tail)])


@lru_cache(maxsize=1 << 16)
def frame_header(number: int, size: int) -> bytes:
    code = next((c for c, s in _SIZES.items() if s == size), 6 if size <= 256 else 7)
    extra = {6: lambda: bytes([size - 1]), 7: lambda: struct.pack(">H", size - 1)}.get(code, lambda: b"")()
    head = bytes([0xFF, 0xF8, code << 4 | 4, 0 << 4 | 1 << 1]) + _number(number) + extra
    return head + bytes([crc8(head)])


def _lpc(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Quantised predictor coefficients (frames, ORDER) and shifts, by Levinson's recursion in step."""
    f, n = x.shape
    signal = x.astype(np.float64)
    auto = np.stack([np.einsum("fi,fi->f", signal[:, : n - lag], signal[:, lag:]) for lag in range(ORDER + 1)], axis=1)
    error = auto[:, 0] * (1 + 1e-9) + 1e-3
    a = np.zeros((f, ORDER))
    for i in range(ORDER):
        k = (auto[:, i + 1] - np.einsum("fj,fj->f", a[:, :i], auto[:, i:0:-1])) / error
        a[:, :i] -= k[:, None] * a[:, :i][:, ::-1]
        a[:, i] = k
        error = np.maximum(error * (1 - k * k), 1e-6)
    top = np.maximum(np.abs(a).max(axis=1), 1e-9)
    shift = np.clip(PRECISION - 1 - np.ceil(np.log2(top) + 1e-12), 0, 15).astype(np.int64)
    limit = (1 << (PRECISION - 1)) - 1
    return np.clip(np.rint(a * (1 << shift)[:, None]), -limit - 1, limit).astype(np.int64), shift


def _encode_frames(x: np.ndarray, heads: list[bytes]) -> list[bytes]:
    """Frames with the samples ``x`` (frames, size), the size a multiple of 4 and over 32, or verbatim."""
    f, n = x.shape
    predicted = n % 4 == 0 and n >= 4 * (ORDER + 1)
    kind = np.zeros(f, dtype=np.int64)  # 0 verbatim, 1 constant, 2 fixed, 3 linear prediction
    order = np.zeros(f, dtype=np.int64)
    coef, shift = np.zeros((f, ORDER), np.int64), np.zeros(f, np.int64)
    residual = np.zeros((f, n), dtype=np.int32)
    parts, k = 4 if predicted else 1, np.zeros((f, 4), dtype=np.int64)
    if predicted:
        best = np.full(f, np.iinfo(np.int64).max)
        diff = x.astype(np.int32)
        for o in range(5):
            if o:
                diff = np.diff(diff, axis=1)
            cost = np.abs(diff).sum(axis=1, dtype=np.int64)
            better = cost < best
            best[better], order[better] = cost[better], o
            residual[better, :o], residual[better, o:] = 0, diff[better]
        kind[:] = 2
        coef, shift = _lpc(x)
        guess = np.zeros((f, n - ORDER), dtype=np.int32)
        for j in range(ORDER):
            guess += coef[:, j, None].astype(np.int32) * x[:, ORDER - 1 - j : n - 1 - j]
        rest = x[:, ORDER:] - (guess >> shift[:, None].astype(np.int32))
        better = np.abs(rest).sum(axis=1, dtype=np.int64) < best
        kind[better], order[better] = 3, ORDER
        residual[better, :ORDER], residual[better, ORDER:] = 0, rest[better]
        zig = (residual << 1) ^ (residual >> 31)
        size = n // 4
        inside = np.full((f, 4), size, dtype=np.int64)
        inside[:, 0] -= order
        quarters = zig.reshape(f, 4, size)
        bits = np.full((f, 4), np.iinfo(np.int64).max)
        for p in range(9):
            cost = (quarters >> p).sum(axis=2, dtype=np.int64) + inside * (p + 1)
            better = cost < bits
            bits[better], k[better] = cost[better], p
        total = bits.sum(axis=1) + 16 + 6 + 8 * order + (kind == 3) * (9 + ORDER * PRECISION)
        kind[total >= 8 * n] = 0
    kind[(x == x[:, :1]).all(axis=1)] = 1
    order[kind < 2] = 0
    code, lpc = kind >= 2, kind == 3
    width = max(map(len, heads))
    cols = width + 1 + ORDER + 2 + ORDER + 2 + parts + n
    value, bits = np.zeros((f, cols), dtype=np.int32), np.zeros((f, cols), dtype=np.int32)
    value[:, :width] = np.frombuffer(b"".join(h.rjust(width, b"\0") for h in heads), dtype=np.uint8).reshape(f, width)
    bits[:, :width] = np.where(np.arange(width) >= width - np.array([len(h) for h in heads])[:, None], 8, 0)
    c = width
    value[:, c] = np.select([kind == 0, kind == 1, kind == 2], [1 << 1, 0, (8 | order) << 1], (32 | (order - 1)) << 1)
    bits[:, c] = 8
    c += 1
    value[:, c : c + ORDER], bits[:, c : c + ORDER] = x[:, :ORDER] & 0xFF if n >= ORDER else 0, np.where(np.arange(ORDER) < order[:, None], 8, 0)
    c += ORDER
    value[:, c], bits[:, c] = PRECISION - 1, 4 * lpc
    value[:, c + 1], bits[:, c + 1] = shift, 5 * lpc
    c += 2
    value[:, c : c + ORDER], bits[:, c : c + ORDER] = coef & ((1 << PRECISION) - 1), (PRECISION * lpc)[:, None]
    c += ORDER
    bits[:, c] = 2 * code
    value[:, c + 1], bits[:, c + 1] = 2, 4 * code  # partition order 2: four partitions
    c += 2
    size = n // parts
    for p in range(parts):
        value[:, c], bits[:, c] = k[:, p], 4 * code
        c += 1
        part, raw = slice(p * size, (p + 1) * size), x[:, p * size : (p + 1) * size] & 0xFF
        if predicted:
            low, z = k[:, p, None].astype(np.int32), zig[:, part]
            value[:, c : c + size] = np.where(code[:, None], (1 << low) | (z & ((1 << low) - 1)), raw)
            bits[:, c : c + size] = np.where(code[:, None], (z >> low) + 1 + low, 8)
        else:
            value[:, c : c + size], bits[:, c : c + size] = raw, 8
        at = np.arange(part.start, part.stop)
        bits[:, c : c + size] *= np.where(code[:, None], at >= order[:, None], np.where((kind == 1)[:, None], at == 0, True))
        c += size
    used = bits.sum(axis=1, dtype=np.int64)
    room = (used + 7) // 8 * 8
    begin = np.concatenate([[0], np.cumsum(room)])
    ends = (np.cumsum(bits, axis=1, dtype=np.int64) + begin[:-1, None]).ravel()
    flat = value.ravel()
    flat[bits.ravel() == 0] = 0
    plane = np.zeros(begin[-1], dtype=np.uint8)
    left = np.flatnonzero(flat)
    flat, ends = flat[left], ends[left]
    while len(flat):
        on = (flat & 1).astype(bool)
        plane[ends[on] - 1] = 1
        flat, ends = flat >> 1, ends - 1
        left = flat > 0
        flat, ends = flat[left], ends[left]
    packed = np.packbits(plane)
    start = begin[:-1] // 8
    crc = crc16_rows(packed, start, room // 8)
    raw = packed.tobytes()
    return [raw[a : a + s] + struct.pack(">H", w) for a, s, w in zip(start.tolist(), (room // 8).tolist(), crc.tolist())]


def encode_many(payloads: list[bytes], block: int = BLOCK) -> list[bytes]:
    """A FLAC stream for each payload (each non-empty)."""
    jobs: dict[int, list[tuple[int, int]]] = {}
    for i, data in enumerate(payloads):
        for number in range(-(-len(data) // block)):
            jobs.setdefault(min(block, len(data) - number * block), []).append((i, number))
    frames: list[list[bytes]] = [[b""] * -(-len(d) // block) for d in payloads]
    for size, wanted in jobs.items():
        step = max(1, FRAMES_AT_ONCE * BLOCK // size)
        for a in range(0, len(wanted), step):
            some = wanted[a : a + step]
            raw = b"".join(payloads[i][num * block : num * block + size] for i, num in some)
            x = np.frombuffer(raw, dtype=np.uint8).reshape(len(some), size).astype(np.int32) - 128
            for (i, num), frame in zip(some, _encode_frames(x, [frame_header(num, size) for _, num in some])):
                frames[i][num] = frame
    return [_stream(data, got, block) for data, got in zip(payloads, frames)]


def _stream(data: bytes, frames: list[bytes], block: int) -> bytes:
    sizes, usual = [len(f) for f in frames], max(16, min(block, len(data)))
    pcm = (np.frombuffer(data, dtype=np.uint8) ^ 0x80).tobytes()
    about = struct.pack(">HH", usual, usual) + min(sizes).to_bytes(3, "big") + max(sizes).to_bytes(3, "big")
    about += (SAMPLE_RATE << 44 | 0 << 41 | 7 << 36 | len(data)).to_bytes(8, "big") + hashlib.md5(pcm).digest()
    points, at = [], 0
    for i, s in enumerate(sizes):
        points.append(struct.pack(">QQH", i * block, at, min(block, len(data) - i * block)))
        at += s
    table = b"".join(points)
    if len(table) >= 1 << 24:  # a metadata block's length has 24 bits: the decoder then searches for frames
        return b"fLaC" + bytes([0x80, 0, 0, 34]) + about + b"".join(frames)
    return b"fLaC" + bytes([0, 0, 0, 34]) + about + bytes([0x83]) + len(table).to_bytes(3, "big") + table + b"".join(frames)


@dataclass
class StreamInfo:
    samples: int
    block: int
    md5: bytes
    audio: int  # where the frames begin
    points: list[tuple[int, int, int]]  # first sample, offset from the frames' beginning, samples


def stream_info(media: bytes) -> StreamInfo:
    if media[:4] != b"fLaC":
        raise FlacError("no FLAC stream")
    at, info, points, final = 4, None, [], False
    while not final:
        final, kind, size = bool(media[at] & 0x80), media[at] & 0x7F, int.from_bytes(media[at + 1 : at + 4], "big")
        body = media[at + 4 : at + 4 + size]
        if kind == 0:
            word = int.from_bytes(body[10:18], "big")
            if word >> 41 & 7 or word >> 36 & 31 != 7:
                raise FlacError("only mono streams of 8-bit samples are read")
            info = (word & (1 << 36) - 1, struct.unpack(">H", body[:2])[0], body[18:34])
        elif kind == 3:
            points = [p for p in struct.iter_unpack(">QQH", body) if p[0] != (1 << 64) - 1]
        at += 4 + size
    if info is None:
        raise FlacError("no STREAMINFO")
    return StreamInfo(*info, at, points)


def _parse_header(media: bytes, at: int) -> tuple[int, int, int] | None:
    """Frame number, block size and header length at ``at``, or None if no valid header is there."""
    if media[at : at + 2] != b"\xff\xf8" or at + 6 > len(media):
        return None
    code, lead = media[at + 2] >> 4, media[at + 4]
    more = 0 if lead < 0x80 else 7 - (lead ^ 0xFF).bit_length()
    number = lead if lead < 0x80 else lead & (0x3F >> more)
    for b in media[at + 5 : at + 5 + more]:
        number = number << 6 | b & 0x3F
    end = at + 5 + more
    if code in (6, 7):
        size = int.from_bytes(media[end : end + code - 5], "big") + 1
        end += code - 5
    else:
        size = _SIZES.get(code, 0)
    if not size or end >= len(media) or crc8(media[at:end]) != media[end]:
        return None
    return number, size, end + 1 - at


def frame_places(media: bytes, info: StreamInfo) -> list[tuple[int, int, int, int]]:
    """(offset, length, samples, header length) of each frame: from the seek table if it lists all, else by their sync codes."""
    if info.points and sum(p[2] for p in info.points) == info.samples:
        starts = [info.audio + p[1] for p in info.points]
    else:
        data = np.frombuffer(media, dtype=np.uint8)[info.audio :]
        found, expected = [], 0
        for at in (np.flatnonzero((data[:-1] == 0xFF) & (data[1:] == 0xF8)) + info.audio).tolist():
            head = _parse_header(media, at)
            if head and head[0] == expected:
                found.append(at)
                expected += 1
        starts = found
    out = []
    for a, b in zip(starts, [*starts[1:], len(media)]):
        head = _parse_header(media, a)
        if head is None:
            raise FlacError(f"a frame header at {a} fails its CRC-8")
        out.append((a, b - a, head[1], head[2]))
    return out


def _words(data: np.ndarray) -> np.ndarray:
    """The 64 bits from each byte on."""
    padded = np.concatenate([data, np.zeros(16, np.uint8)]).astype(np.uint64)
    n = len(data) + 8
    out = np.zeros(n, dtype=np.uint64)
    for i in range(8):
        out |= padded[i : i + n] << np.uint64(56 - 8 * i)
    return out


def _subframe(code: int) -> tuple[str, int]:
    """Kind and predictor order of the subframe whose type code is ``code``."""
    if code < 2:
        return ("constant", "verbatim")[code], 0
    if 8 <= code <= 12:
        return "fixed", code - 8
    if code >= 32:
        return "linear", code - 31
    raise FlacError("a reserved subframe type")


def _decode_frames(data: np.ndarray, start: np.ndarray, size: np.ndarray, head: np.ndarray, n: int, code: int) -> np.ndarray:
    """Samples (frames, n) of frames with n samples each whose subframes all have the type ``code``."""
    want = data[start + size - 2].astype(np.uint16) << np.uint16(8) | data[start + size - 1]
    if (crc16_rows(data, start, size - 2) != want).any():
        raise FlacError("a frame fails its CRC-16")
    kind, order = _subframe(code)
    body = start + head + 1
    if kind == "constant":
        return np.repeat(data[body].view(np.int8)[:, None], n, axis=1)
    if kind == "verbatim":
        return data[body[:, None] + np.arange(n)].view(np.int8)
    f, word = len(start), _words(data)
    pos = body * 8

    def take(who, width) -> np.ndarray:
        """Unsigned fields of ``width`` (over 0) bits for the frames ``who``; moves their positions."""
        p = pos[who]
        got = (word[p >> 3] << (p & 7).astype(np.uint64)) >> np.asarray(64 - width, dtype=np.uint64)
        pos[who] = p + width
        return got.astype(np.int64)

    signed = lambda v, width: v - ((v >> (width - 1)) << width)
    every = np.arange(f)
    warm = np.zeros((order, f), dtype=np.int64)
    for i in range(order):
        warm[i] = signed(take(every, 8), 8)
    taps, shift = np.zeros((order, f), dtype=np.int64), np.zeros(f, dtype=np.int64)
    if kind == "fixed":
        taps += np.array(_FIXED[order], dtype=np.int64)[:, None]
    else:
        width = take(every, 4) + 1
        shift[:] = take(every, 5)
        for j in range(order):
            taps[j] = signed(take(every, width), width)
    x = _residuals(word, pos, take, signed, data, n, order)
    x[:order] = warm
    if order:
        taps = np.ascontiguousarray(taps[::-1])
        for i in range(order, n):
            x[i] += np.einsum("jf,jf->f", taps, x[i - order : i]) >> shift
    return x.T


def _residuals(word, pos, take, signed, data, n: int, order: int) -> np.ndarray:
    """Partitioned Rice residuals (n, frames), those before ``order`` zero. ``pos`` moves on."""
    f = len(pos)
    every, out = np.arange(f), np.zeros((n, f), dtype=np.int64)
    method = take(every, 2)
    if (method > 1).any():
        raise FlacError("a reserved residual method")
    bits_of, per = 4 + method, n >> take(every, 4)
    changes = set(np.unique(np.concatenate([np.arange(0, n, p) for p in np.unique(per)])).tolist())
    k, plain = np.zeros(f, dtype=np.int64), np.full(f, -1, dtype=np.int64)
    escaped = False
    for i in range(n):
        if i in changes:
            who = np.flatnonzero(i % per == 0)
            k[who] = take(who, bits_of[who])
            plain[who] = -1
            raw = who[k[who] == (1 << bits_of[who]) - 1]
            if len(raw):
                plain[raw] = take(raw, 5)
            escaped = bool((plain >= 0).any())
            low_shift = (63 - k).astype(np.uint64)
        if i < order:
            continue
        who = np.flatnonzero(plain < 0) if escaped else slice(None)
        if escaped:
            raw = np.flatnonzero(plain > 0)
            v = signed(take(raw, plain[raw]), plain[raw])
            out[i, raw] = np.where(v < 0, -2 * v - 1, 2 * v)
        p, kk = pos[who], k[who]
        bits = word[p >> 3]
        bits <<= (p & 7).view(np.uint64)
        zeros = 1054 - ((bits >> np.uint64(32)).astype(np.float64).view(np.int64) >> 52)
        if zeros.max(initial=0) >= 24:  # runs that may leave the window are walked
            for j in np.flatnonzero(zeros >= 24):
                q = int(p[j])
                while not data[q >> 3] >> (7 - (q & 7)) & 1:
                    q += 1
                zeros[j] = q - int(p[j])
                bits[j] = np.uint64((int(word[(q + 1) >> 3]) << ((q + 1) & 7)) & 0xFFFFFFFFFFFFFFFF)
            skip = np.where(zeros >= 24, 0, zeros + 1).view(np.uint64)
        else:
            skip = (zeros + 1).view(np.uint64)
        bits <<= skip
        bits >>= low_shift[who]
        bits >>= np.uint64(1)
        out[i, who] = zeros << kk | bits.view(np.int64)
        pos[who] = p + (zeros + 1 + kk)
    return (out >> 1) ^ -(out & 1)


def decode_many(media: list[bytes], verify: bool = True) -> list[bytes]:
    """The stored bytes of each stream."""
    infos = [stream_info(m) for m in media]
    jobs: dict[tuple[int, int], list[tuple[int, int, int, int, int]]] = {}
    out = [np.empty(i.samples, dtype=np.uint8) for i in infos]
    for i, (m, info) in enumerate(zip(media, infos)):
        first = 0
        for at, size, n, head in frame_places(m, info):
            if m[at + head] & 0x81:
                raise FlacError("wasted bits or a reserved subframe")
            jobs.setdefault((n, m[at + head] >> 1), []).append((i, first, at, size, head))
            first += n
        if first != info.samples:
            raise FlacError("frames are missing")
    for (n, code), wanted in jobs.items():
        step = max(1, 2 * FRAMES_AT_ONCE * BLOCK // n)
        for a in range(0, len(wanted), step):
            some = wanted[a : a + step]
            data = np.frombuffer(b"".join(media[i][at : at + size] for i, _, at, size, _ in some), dtype=np.uint8)
            size, head = np.array([w[3] for w in some]), np.array([w[4] for w in some])
            x = _decode_frames(data, np.cumsum(size) - size, size, head, n, code)
            x = (x.astype(np.int16) + 128).astype(np.uint8)
            for row, (i, first, *_) in zip(x, some):
                out[i][first : first + n] = row
    got = [o.tobytes() for o in out]
    if verify:
        for o, info in zip(out, infos):
            if hashlib.md5((o ^ 0x80).tobytes()).digest() != info.md5:
                raise FlacError("the samples fail their MD5")
    return got


def read_range(media: bytes, first: int, count: int) -> bytes:
    """Stored bytes ``first`` to ``first + count``, decoding only the frames that hold them."""
    info = stream_info(media)
    at, parts = 0, []
    data = np.frombuffer(media, dtype=np.uint8)
    for start, size, n, head in frame_places(media, info):
        if at < first + count and at + n > first:
            x = _decode_frames(data[start : start + size], np.array([0]), np.array([size]), np.array([head]), n, int(media[start + head]) >> 1)[0]
            parts.append((x.astype(np.int16) + 128).astype(np.uint8).tobytes()[max(0, first - at) : first + count - at])
        at += n
    return b"".join(parts)
