"""A FLAC media column: 8-bit mono streams, coded and decoded many frames at a time.

Frames of a block lie side by side in arrays (a lane each). The coder tries the fixed predictors and a quantised linear
predictor for every frame, picks the Rice parameter from the exact length, and falls back to constant or verbatim frames.
The decoder finds frames by sync code, header checksum and running number, reads Rice codes of all lanes in step, runs the
predictors, and accepts a frame only if its checksum holds and it ends where the next one begins; the whole stream must
also have the MD5 of its header. A seek table names sample and byte offsets, so a block of PCM is read without the rest.

Payloads are padded with spaces to a positive multiple of 192 samples, the frame length. Defined results: null and empty
texts are 192 spaces; equal texts give equal streams; `decode_many` raises `FlacError` on a damaged stream. In tables a
damaged or null stream spoils its own row only: what is read from it is null, and it has no PCM blocks.
"""

from __future__ import annotations

import struct
import uuid
from hashlib import md5, sha256
from zlib import crc32

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from .common import arrow_text, shared_dir, table, text_blocks

FRAME = 192
RATE = 8000
#: Frames between two points of the seek table.
SEEK_EVERY = 32
LPC_ORDER, LPC_BITS = 4, 8
BLOCK = 1 << 20
#: Bytes of a page of stored streams.
PAGE = 8 << 20
# Fixed values of the format: the sync code with fixed block size; the codes for 192 samples at 8 kHz and for mono of
# 8 bits; predictor taps by order.
SYNC, SHAPE, LAYOUT = b"\xff\xf8", 0x14, 0x02
FIXED = ((), (1,), (2, -1), (3, -3, 1), (4, -6, 4, -1))


class FlacError(ValueError):
    pass


def _crc_table(poly: int, width: int) -> np.ndarray:
    top, mask = 1 << (width - 1), (1 << width) - 1
    out = np.arange(256, dtype=np.int64) << (width - 8)
    for _ in range(8):
        out = ((out << 1) ^ np.where(out & top, poly, 0)) & mask
    return out


CRC8, CRC16 = _crc_table(0x07, 8), _crc_table(0x8005, 16)


def checksums(data: np.ndarray, start: np.ndarray, size: np.ndarray, width: int) -> np.ndarray:
    """CRC of data[start:start + size], for all lanes at once."""
    crc, known = np.zeros(len(start), np.int64), CRC8 if width == 8 else CRC16
    order = np.argsort(-size, kind="stable")
    start, size = start[order], size[order]
    for t in range(int(size.max(initial=0))):
        live = int(np.searchsorted(-size, -t, "left"))  # lanes with size > t come first
        byte = data[start[:live] + t]
        c = crc[:live]
        crc[:live] = known[c ^ byte] if width == 8 else ((c << 8) & 0xFFFF) ^ known[(c >> 8) ^ byte]
    out = np.empty_like(crc)
    out[order] = crc
    return out


def _numbers(n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Frame numbers in the UTF-8 manner: (lanes, 6) bytes and how many count."""
    out, size = np.zeros((len(n), 6), np.uint8), np.ones(len(n), np.int64)
    for k, limit in enumerate((1 << 7, 1 << 11, 1 << 16, 1 << 21, 1 << 26), 2):
        size[n >= limit] = k
    for k in range(1, 7):
        own = size == k
        if not own.any():
            continue
        v = n[own]
        if k == 1:
            out[own, 0] = v
        else:
            out[own, 0] = ((0xFF00 >> k) & 0xFF) | (v >> (6 * (k - 1)))
            for j in range(1, k):
                out[own, j] = 0x80 | ((v >> (6 * (k - 1 - j))) & 0x3F)
    return out, size


def _zigzag(r: np.ndarray) -> np.ndarray:
    return (r << 1) ^ (r >> 31)


def _predict(x: np.ndarray, taps: np.ndarray, shift: np.ndarray) -> np.ndarray:
    """Prediction of every sample (lanes, FRAME) from those before it; the first ones count as 0."""
    out = np.zeros_like(x)
    for j in range(taps.shape[1]):
        out[:, j + 1 :] += taps[:, j, None] * x[:, : x.shape[1] - j - 1]
    return out >> shift[:, None]


def _linear(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Quantised taps (lanes, LPC_ORDER) and shifts by Levinson recursion on the autocorrelation."""
    y = x.astype(np.float64) * np.hanning(FRAME + 2)[1:-1]
    auto = np.stack([(y[:, j:] * y[:, : FRAME - j]).sum(1) for j in range(LPC_ORDER + 1)], 1)
    a, err = np.zeros((len(x), LPC_ORDER)), auto[:, 0] * 1.0001 + 1e-9
    for i in range(LPC_ORDER):
        k = (auto[:, i + 1] - (a[:, :i] * auto[:, i:0:-1]).sum(1)) / err
        a[:, :i], a[:, i] = a[:, :i] - k[:, None] * a[:, i - 1 :: -1][:, :i] if i else a[:, :0], k
        err = err * np.maximum(1 - k * k, 1e-6)
    top = np.maximum(np.abs(a).max(1), 1e-6)
    shift = np.clip(LPC_BITS - 2 - np.ceil(np.log2(top)).astype(np.int64), 0, 15)
    limit = (1 << (LPC_BITS - 1)) - 1
    return np.clip(np.rint(a * (1 << shift)[:, None]), -limit, limit).astype(np.int32), shift.astype(np.int32)


def _rice(u: np.ndarray, skip: int) -> tuple[np.ndarray, np.ndarray]:
    """Rice parameter of each lane and the bits that its residuals take."""
    v = u[:, skip:]
    n = v.shape[1]
    guess = np.clip(np.floor(np.log2(v.mean(1) * 0.69 + 1e-9)).astype(np.int64), 0, 12)
    least = np.clip(np.ceil(np.log2((v.max(1) + 1) / 32)), 0, 14).astype(np.int64)  # no unary part of over 32 bits
    best, bits = None, None
    for step in (0, 1):
        k = np.maximum(guess + step, least)
        cost = (v >> k[:, None]).sum(1) + n * (k + 1)
        if best is None:
            best, bits = k, cost
        else:
            best, bits = np.where(cost < bits, k, best), np.minimum(cost, bits)
    return best, bits


def _put(bits: np.ndarray, at: np.ndarray, value: np.ndarray, width: int) -> None:
    for b in range(width):
        bits[at + b] = (value >> (width - 1 - b)) & 1


def encode_frames(samples: np.ndarray, number: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all frames in turn, and their sizes. samples: int8 values (lanes, FRAME)."""
    x = samples.astype(np.int32)
    lanes = len(x)
    # how each frame is predicted: kind 0 constant, 1 verbatim, 2 + order fixed, 7 linear
    kind, order, k, best = np.ones(lanes, np.int64), np.zeros(lanes, np.int64), np.zeros(lanes, np.int64), np.full(lanes, 8 * FRAME, np.int64)
    u = np.zeros((lanes, FRAME), np.int32)
    taps, shift = _linear(x)
    none = np.zeros(lanes, np.int32)
    for o in (0, 1, 2, 3, 4, 5):
        fixed = o < 5
        skip = o if fixed else LPC_ORDER
        t = np.broadcast_to(np.array(FIXED[o], np.int32), (lanes, o)) if fixed else taps
        z = _zigzag(x - _predict(x, t, none if fixed else shift))
        param, cost = _rice(z, skip)
        cost = cost + 8 * skip + 10 + (0 if fixed else 9 + LPC_ORDER * LPC_BITS)
        better = cost < best
        best, k = np.where(better, cost, best), np.where(better, param, k)
        kind, order = np.where(better, 2 + o, kind), np.where(better, skip, order)
        u[better] = z[better]
    same = (x == x[:, :1]).all(1)
    kind[same], order[same], best[same] = 0, 0, 8
    coded = kind >= 2
    digits, n_digits = _numbers(number)
    head = 5 + n_digits
    size = head + (8 + best + 7) // 8 + 2
    start = np.cumsum(size) - size
    total = int(size.sum())
    bits = np.zeros(total * 8, np.uint8)
    at = (start + head) * 8
    # subframe header: 6 bits of kind between two zeros
    code = np.select([kind == 0, kind == 1, kind == 7], [0, 1, 32 + LPC_ORDER - 1], 8 + order)
    _put(bits, at, code << 1, 8)
    at = at + 8
    _put(bits, at[same], x[same, 0] & 0xFF, 8)
    if (raw := kind == 1).any():
        _put(bits, (at[raw, None] + 8 * np.arange(FRAME)).ravel(), x[raw].ravel() & 0xFF, 8)
    for j in range(4):
        own = coded & (order > j)
        _put(bits, at[own] + 8 * j, x[own, j] & 0xFF, 8)
    at = at + 8 * order
    if (lin := kind == 7).any():
        _put(bits, at[lin], np.full(int(lin.sum()), LPC_BITS - 1), 4)
        _put(bits, at[lin] + 4, shift[lin], 5)
        for j in range(LPC_ORDER):
            _put(bits, at[lin] + 9 + LPC_BITS * j, taps[lin, j] & ((1 << LPC_BITS) - 1), LPC_BITS)
        at = at + np.where(lin, 9 + LPC_BITS * LPC_ORDER, 0)
    _put(bits, at[coded] + 6, k[coded], 4)
    at = at + 10
    if coded.any():
        c = np.flatnonzero(coded)
        kk, uu = k[c, None], u[c]
        q = uu >> kk
        length = q + 1 + kk
        length[np.arange(FRAME) < order[c, None]] = 0
        begin = at[c, None] + np.cumsum(length, 1) - length
        real = length > 0
        stop = (begin + q)[real]
        bits[stop] = 1
        kr, ur = np.broadcast_to(kk, uu.shape)[real], uu[real]
        for b in range(int(kr.max(initial=0))):
            own = kr > b
            bits[(stop + kr - b)[own]] = (ur[own] >> b) & 1
    data = np.packbits(bits)
    data[start], data[start + 1], data[start + 2], data[start + 3] = SYNC[0], SYNC[1], SHAPE, LAYOUT
    for j in range(6):
        own = n_digits > j
        data[start[own] + 4 + j] = digits[own, j]
    data[start + head - 1] = checksums(data, start, head - 1, 8)
    crc = checksums(data, start, size - 2, 16)
    data[start + size - 2], data[start + size - 1] = crc >> 8, crc & 0xFF
    return data, size


def _stream(frames: bytes, sizes: np.ndarray, payload: np.ndarray) -> bytes:
    n = len(sizes)
    begin = np.cumsum(sizes) - sizes
    points = range(0, n, SEEK_EVERY)
    info = struct.pack(">HH", FRAME, FRAME) + int(sizes.min()).to_bytes(3, "big") + int(sizes.max()).to_bytes(3, "big")
    info += ((RATE << 44) | (0 << 41) | (7 << 36) | (n * FRAME)).to_bytes(8, "big") + md5(payload.tobytes()).digest()
    seek = b"".join(struct.pack(">QQH", i * FRAME, int(begin[i]), FRAME) for i in points)
    return b"fLaC" + b"\x00" + len(info).to_bytes(3, "big") + info + b"\x83" + len(seek).to_bytes(3, "big") + seek + frames


def encode_many(payloads: list[bytes]) -> list[bytes]:
    """Streams of payloads whose lengths are positive multiples of FRAME."""
    if not payloads:
        return []
    all_ = (np.frombuffer(b"".join(payloads), np.uint8) ^ 0x80).view(np.int8)
    count = np.array([len(p) // FRAME for p in payloads], np.int64)
    last = np.cumsum(count)
    number = np.arange(int(last[-1])) - np.repeat(last - count, count)
    data, size = encode_frames(all_.reshape(-1, FRAME), number)
    ends = np.cumsum(size)
    out = []
    for i in range(len(payloads)):
        lo, hi = int(last[i] - count[i]), int(last[i])
        a, b = int(ends[lo] - size[lo]), int(ends[hi - 1])
        out.append(_stream(data[a:b].tobytes(), size[lo:hi], all_[lo * FRAME : hi * FRAME]))
    return out


def header(stream: bytes) -> tuple[int, bytes, list[tuple[int, int]], int]:
    """Samples, MD5, seek points (sample, byte from the first frame) and where the frames begin."""
    if stream[:4] != b"fLaC":
        raise FlacError("no FLAC stream")
    at, samples, digest, points, last = 4, -1, b"", [], False
    while not last:
        if at + 4 > len(stream):
            raise FlacError("the header ends early")
        last, kind, size = bool(stream[at] & 0x80), stream[at] & 0x7F, int.from_bytes(stream[at + 1 : at + 4], "big")
        body = stream[at + 4 : at + 4 + size]
        if len(body) < size or kind == 0 and size != 34 or kind == 3 and size % 18:
            raise FlacError("a header block of the wrong size")
        if kind == 0:
            packed = int.from_bytes(body[10:18], "big")
            if struct.unpack(">HH", body[:4]) != (FRAME, FRAME) or (packed >> 36) & 0xFF != 7:
                raise FlacError("not mono of 8 bits in frames of 192")
            samples, digest = packed & ((1 << 36) - 1), body[18:34]
        elif kind == 3:
            points = [struct.unpack(">QQ", body[i : i + 16]) for i in range(0, len(body), 18)]
        at += 4 + size
    if samples < 0 or samples % FRAME:
        raise FlacError("no usable stream header")
    return samples, digest, points, at


class _Reader:
    """Bit positions of all lanes over one buffer."""

    def __init__(self, data: np.ndarray, at: np.ndarray):
        padded = np.concatenate([data, np.zeros(16, np.uint8)])
        self.words = np.ndarray((len(padded) - 7,), ">u8", padded.data, 0, (1,))
        self.at, self.top = at.astype(np.int64) * 8, (len(padded) - 8) * 8

    def window(self, lanes) -> np.ndarray:
        at = self.at[lanes]
        if (at > self.top).any():
            raise FlacError("a frame runs past the end")
        return self.words[at >> 3].astype(np.uint64) << (at & 7).astype(np.uint64)

    def bits(self, n: int, lanes, signed: bool = False) -> np.ndarray:
        out = (self.window(lanes) >> np.uint64(64 - n)).astype(np.int64)
        self.at[lanes] += n
        return np.where(out >> (n - 1), out - (1 << n), out) if signed else out

    def rice(self, k: np.ndarray, lanes) -> np.ndarray:
        q, todo = np.zeros(len(k), np.int64), None
        while True:
            w = self.window(lanes) if todo is None else self.window(lanes[todo])
            high = w >> np.uint64(12)
            zeros = 52 - np.frexp(high.astype(np.float64))[1].astype(np.int64)
            if todo is None and zeros.max(initial=0) < 36:
                q = zeros
                break
            own = np.arange(len(k)) if todo is None else todo
            run = np.minimum(zeros, 36)
            q[own] += run
            self.at[lanes[own]] += run
            todo = own[run == 36]
            if not len(todo):
                self.at[lanes] -= q
                break
        self.at[lanes] += q + 1
        low = (self.window(lanes) >> np.uint64(1) >> (63 - k).astype(np.uint64)).astype(np.int64)
        self.at[lanes] += k
        u = (q << k) | low
        return (u >> 1) ^ -(u & 1)


def decode_frames(data: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Samples (lanes, FRAME) of the frames whose subframes begin at `start`, and where each subframe ends (in bytes)."""
    lanes = len(start)
    r, all_ = _Reader(data, start), np.arange(lanes)
    code = r.bits(8, all_) >> 1
    out = np.zeros((FRAME, lanes), np.int64)
    fixed, linear = (code >= 8) & (code <= 12), code >= 32
    if not (fixed | linear | (code <= 1)).all():
        raise FlacError("a kind of subframe that isn't known")
    order = np.where(fixed, code - 8, np.where(linear, code - 31, 0))
    if (own := np.flatnonzero(code == 0)).size:
        out[:, own] = r.bits(8, own, True)
    if (own := np.flatnonzero(code == 1)).size:
        for t in range(FRAME):
            out[t, own] = r.bits(8, own, True)
    coded = np.flatnonzero(fixed | linear)
    if not len(coded):
        return out.T, (r.at + 7) >> 3
    most = int(order[coded].max(initial=0))
    for t in range(most):
        own = coded[order[coded] > t]
        out[t, own] = r.bits(8, own, True)
    taps, shift = np.zeros((max(most, 1), lanes), np.int64), np.zeros(lanes, np.int64)
    for o in range(1, 5):
        if (own := np.flatnonzero(fixed & (order == o))).size:
            for j, c in enumerate(FIXED[o]):
                taps[j, own] = c
    if (own := np.flatnonzero(linear)).size:
        precision = r.bits(4, own) + 1
        shift[own] = r.bits(5, own)
        for p in np.unique(precision):
            some = own[precision == p]
            for j in range(int(order[some].max())):
                live = some[order[some] > j]
                taps[j, live] = r.bits(int(p), live, True)
    if (r.bits(6, coded) != 0).any():
        raise FlacError("only whole frames of plain Rice codes are read")
    k = r.bits(4, coded)
    if (k == 15).any():
        raise FlacError("escaped residuals aren't read")
    first = order[coded]
    low = int(first.min())
    taps, shift = taps[:, coded], shift[coded]
    hist = out[:, coded]
    for t in range(low, FRAME):
        live = slice(None) if t >= most else np.flatnonzero(first <= t)
        own = coded[live]
        residual = r.rice(k[live], own)
        guess = np.zeros(len(own), np.int64)
        for j in range(min(most, t)):
            guess += taps[j, live] * hist[t - 1 - j, live]
        hist[t, live] = residual + (guess >> shift[live])
    out[:, coded] = hist
    return out.T, (r.at + 7) >> 3


def _frames(data: np.ndarray, begin: np.ndarray, end: np.ndarray, first: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and subframe start of the `count` frames of each stream, the first of which has the number `first`."""
    sync = np.flatnonzero((data[:-3] == SYNC[0]) & (data[1:-2] == SYNC[1]) & (data[2:-1] == SHAPE) & (data[3:] == LAYOUT)) if len(data) > 3 else np.zeros(0, np.int64)
    stream = np.searchsorted(begin, sync, "right") - 1
    sync, stream = sync[stream >= 0], stream[stream >= 0]
    sync, stream = sync[sync < end[stream]], stream[sync < end[stream]]
    padded = np.concatenate([data, np.zeros(16, np.uint8)]).astype(np.int64)
    lead = padded[sync + 4]
    n = np.select([lead < 0x80, lead < 0xC0, lead < 0xE0, lead < 0xF0, lead < 0xF8, lead < 0xFC], [1, 7, 2, 3, 4, 5], 6)
    number = np.where(n == 1, lead, lead & ((1 << np.maximum(7 - n, 0)) - 1))
    for j in range(1, 6):
        number = np.where(n > j, (number << 6) | (padded[sync + 4 + j] & 0x3F), number)
    ok = (n < 7) & (number >= first[stream]) & (number < (first + count)[stream])
    ok &= checksums(padded.astype(np.uint8), sync, 4 + np.minimum(n, 6), 8) == padded[sync + 4 + np.minimum(n, 6)]
    sync, n, place = sync[ok], n[ok], ((np.cumsum(count) - count)[stream] + number - first[stream])[ok]
    total = int(count.sum())
    if len(np.unique(place)) != total:
        raise FlacError("frames are missing")
    if len(place) != total:
        keep = _true_ones(data, begin, end, count, sync, place)
        sync, n, place = sync[keep], n[keep], place[keep]
    order = np.argsort(place)
    return sync[order], (sync + 5 + n)[order]


def _true_ones(data: np.ndarray, begin: np.ndarray, end: np.ndarray, count: np.ndarray, sync: np.ndarray, place: np.ndarray) -> np.ndarray:
    """Which of several starts of a frame are true, where bytes inside a frame look like the header of another one: those
    on a chain from the beginning of the stream to its end on which the CRC of every frame is right."""
    times = np.bincount(place, minlength=int(count.sum()))
    order = np.argsort(place, kind="stable")
    at = np.r_[0, np.cumsum(times)]
    left = {int(p): order[at[p] : at[p + 1]].tolist() for p in np.flatnonzero(times > 1)}
    last = np.cumsum(count) - 1

    def whole(from_: int, until: int) -> bool:
        if until - from_ < 8:
            return False
        crc = checksums(data, np.array([from_]), np.array([until - from_ - 2]), 16)[0]
        return bool(crc == (int(data[until - 2]) << 8 | int(data[until - 1])))

    def starts(p: int) -> list[int]:
        return [int(sync[i]) for i in left.get(p, order[at[p] : at[p + 1]].tolist())]

    for p in sorted(left, reverse=True):
        stream = int(np.searchsorted(last, p))
        after = [int(end[stream])] if p == last[stream] else starts(p + 1)
        left[p] = [i for i in left[p] if any(whole(int(sync[i]), x) for x in after)]
    for p in sorted(left):
        stream = int(np.searchsorted(last, p))
        if p == last[stream] - count[stream] + 1:
            left[p] = [i for i in left[p] if sync[i] == begin[stream]]
        else:
            left[p] = [i for i in left[p] if any(whole(x, int(sync[i])) for x in starts(p - 1))]
        if not left[p]:
            raise FlacError("a frame is damaged")
    keep = times[place] == 1
    keep[[own[0] for own in left.values()]] = True
    return keep


def decode_many(streams: list[bytes]) -> list[bytes]:
    """Payloads of streams; raises FlacError if one is damaged."""
    try:
        return _decoded(streams)
    except (IndexError, ValueError, struct.error) as e:  # fields that point outside the stream
        raise e if isinstance(e, FlacError) else FlacError("a stream is damaged") from e


def decode_each(streams: list[bytes | None]) -> list[bytes | None]:
    """Payloads of streams, None for those that are damaged: a block that fails is halved until these stand alone."""
    if len(streams) == 1 and streams[0] is None:
        return [None]
    try:
        if all(x is not None for x in streams):
            return decode_many(streams)
    except FlacError:
        if len(streams) == 1:
            return [None]
    half = len(streams) // 2
    return decode_each(streams[:half]) + decode_each(streams[half:])


def _decoded(streams: list[bytes]) -> list[bytes]:
    if not streams:
        return []
    heads = [header(s) for s in streams]
    size = np.array([len(s) for s in streams], np.int64)
    base = np.cumsum(size) - size
    data = np.frombuffer(b"".join(streams), np.uint8)
    count = np.array([h[0] // FRAME for h in heads], np.int64)
    start, body = _frames(data, base + np.array([h[3] for h in heads]), base + size, np.zeros(len(streams), np.int64), count)
    samples, ends = decode_frames(data, body)
    after = np.r_[start[1:], 0]
    after[np.cumsum(count)[count > 0] - 1] = (base + size)[count > 0]
    if (ends + 2 != after).any() or (checksums(data, start, ends - start, 16) != (data[ends].astype(np.int64) << 8 | data[ends + 1])).any():
        raise FlacError("a frame is damaged")
    if (np.abs(2 * samples + 1) > 255).any():
        raise FlacError("a sample is out of range")
    signed = samples.astype(np.int8)
    out, last = [], np.cumsum(count)
    for i, (_, digest, _, _) in enumerate(heads):
        own = signed[last[i] - count[i] : last[i]].tobytes()
        if md5(own).digest() != digest:
            raise FlacError("the stream isn't what was stored")
        out.append((np.frombuffer(own, np.uint8) ^ 0x80).tobytes())
    return out


def read_samples(stream: bytes, sample: int, n: int) -> bytes:
    """Samples [sample, sample + n), read from the last seek point before them."""
    samples, _, points, begin = header(stream)
    if not 0 <= sample <= sample + n <= samples:
        raise FlacError("outside the stream")
    if not n:
        return b""
    from_ = max((p for p in points if p[0] <= sample), default=(0, 0))
    until = min((p for p in points if p[0] >= sample + n), default=(samples, len(stream) - begin))
    data = np.frombuffer(stream[begin + from_[1] : begin + until[1]], np.uint8)
    first, count = from_[0] // FRAME, (until[0] - from_[0]) // FRAME
    start, body = _frames(data, np.zeros(1, np.int64), np.array([len(data)]), np.array([first]), np.array([count]))
    got, ends = decode_frames(data, body)
    if (checksums(data, start, ends - start, 16) != (data[ends].astype(np.int64) << 8 | data[ends + 1])).any():
        raise FlacError("a frame is damaged")
    flat = (got.astype(np.int8).view(np.uint8) ^ 0x80).reshape(-1)
    return flat[sample - from_[0] : sample - from_[0] + n].tobytes()


def features(payload: bytes) -> str:
    """Loudness, level changes and spread of PCM, in whole numbers."""
    x = np.frombuffer(payload, np.uint8).astype(np.int64) - 128
    crossings = int(((x[1:] >= 0) != (x[:-1] >= 0)).sum())
    return f"n={len(x)};sum={int(x.sum())};energy={int((x * x).sum())};peak={int(np.abs(x).max())};crossings={crossings};step={int(np.abs(np.diff(x)).sum())}"


def payload_of(text: bytes) -> bytes:
    return text + b" " * ((-len(text)) % FRAME if text else FRAME)


def _encode(batches):
    import pyarrow as pa

    for b in batches:
        data, offsets, _ = arrow_text(b.column("text"))
        for at, end in text_blocks(offsets, BLOCK):
            texts = [data[offsets[i] : offsets[i + 1]].tobytes() for i in range(at, end)]
            streams = encode_many([payload_of(t) for t in texts])
            yield pa.RecordBatch.from_arrays([b.column("doc_id")[at:end], pa.array([len(t) for t in texts], pa.int64()), pa.array(streams, pa.binary())], ["doc_id", "n_bytes", "media"])


def encode(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media) of docs(doc_id, text)."""
    return docs.select("doc_id", "text").mapInArrow(_encode, "doc_id long, n_bytes long, media binary")


def _decode_rows(batches, make):
    """`make(ids, sizes, streams, payloads)` for blocks of stored streams."""
    for b in batches:
        media = b.column("media")
        sizes = np.array([len(x.as_py() or b"") for x in media], np.int64)
        for at, end in text_blocks(np.r_[0, np.cumsum(sizes)], BLOCK):
            streams = [media[i].as_py() for i in range(at, end)]
            yield make(b.column("doc_id")[at:end], b.column("n_bytes")[at:end], streams, decode_each(streams))


def _summary(ids, sizes, streams, payloads):
    import pyarrow as pa

    of = lambda f, values: [None if x is None else f(x) for x in values]
    digest = lambda x: sha256(x).hexdigest()
    cols = [ids, sizes, pa.array(of(len, payloads), pa.int64()), of(digest, payloads), pa.array(of(lambda p: crc32(p[-16:]), payloads), pa.int64()), pa.array(of(len, streams), pa.int64()), of(digest, streams), of(features, payloads)]
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, pa.string()) for c in cols], ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])


def _blocks(ids, sizes, streams, payloads):
    import pyarrow as pa

    rows = []
    for i, stream, payload in zip(ids.to_pylist(), streams, payloads, strict=True):
        if payload is None:
            continue
        _, _, points, begin = header(stream)
        for k, (sample, byte) in enumerate(points):
            rows.append((i, k, sample, begin + byte, payload[sample : sample + SEEK_EVERY * FRAME]))
    cols = list(zip(*rows, strict=True)) or [()] * 5
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.binary()), strict=True)], ["doc_id", "block", "sample_offset", "byte_offset", "pcm"])


def summarise(media: DataFrame) -> DataFrame:
    """Sizes, digests and features of stored streams, from what is read back."""
    return media.mapInArrow(lambda batches: _decode_rows(batches, _summary), "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def pcm_blocks(media: DataFrame) -> DataFrame:
    """(doc_id, block, sample_offset, byte_offset, pcm): a row for each point of the seek table."""
    return media.mapInArrow(lambda batches: _decode_rows(batches, _blocks), "doc_id long, block int, sample_offset long, byte_offset long, pcm binary")


def stored_media(media: DataFrame) -> DataFrame:
    """The streams as a table of the shared folder. Pages are large, so that copies of a stream that lie near each other
    are stored as references to the first."""
    at = f"{shared_dir(media.sparkSession)}/media-{uuid.uuid4().hex}"
    media.write.option("compression", "zstd").option("parquet.compression.codec.zstd.level", "6").option("parquet.page.size", str(PAGE)).parquet(at)
    return media.sparkSession.read.schema(media.schema).parquet(at)


def op2_flac_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The streams are stored as a table of the shared folder, and all that is returned is read back from it."""
    return summarise(stored_media(encode(table(spark, sf_dir, "documents"))))
