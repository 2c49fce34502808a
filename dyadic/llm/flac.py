"""Media columns as FLAC: a mono stream of 8-bit samples per row, written and decoded in arrays.

The writer cuts samples into blocks, takes for each block a constant, verbatim or
predicted subframe (fixed predictors, or a quantised linear predictor), codes
residuals with one Rice partition a block, and adds STREAMINFO with the MD5 of
the samples, a SEEKTABLE, and both frame checksums. The reader takes mono streams of
8-bit samples whose SEEKTABLE lists every frame, as the writer makes them, and checks
header CRC-8, frame CRC-16 and the MD5. The frames of many rows are decoded in lockstep:
one array step for the next sample of all frames.

Defined results: null or empty text is one block of zeros; every row has at least
64 samples; repeated rows come back each; damaged streams raise; other columns
are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from dyadic.llm.common import map_blocks, row_blocks, utf8_buffer

BLOCK = 4096
PAD = 64
RATE = 8000
BLOCK_BYTES = 1 << 20
DECODE_BYTES = 4 << 20
LPC_ORDER = 2
_LPC_SHIFT = 7


def _crc_table(poly: int, bits: int) -> np.ndarray:
    table = np.arange(256, dtype=np.int64) << (bits - 8)
    for _ in range(8):
        table = np.where(table >> (bits - 1) & 1, (table << 1) ^ poly, table << 1) & ((1 << bits) - 1)
    return table


# The polynomials of the format: x^8+x^2+x+1 and x^16+x^15+x^2+1.
_CRC8, _CRC16 = _crc_table(0x07, 8), _crc_table(0x8005, 16)


def crc8(data: bytes) -> int:
    value = 0
    for b in data:
        value = int(_CRC8[value ^ b])
    return value


def crc16_many(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """CRC-16 of many byte ranges, a byte of each at a step; longest ranges first inside."""
    turn = np.argsort(starts - ends, kind="stable")
    at, left = starts[turn].copy(), (ends - starts)[turn]
    value = np.zeros(len(at), np.int64)
    live = len(at)
    for step in range(int(left[0]) if live else 0):
        while live and left[live - 1] <= step:
            live -= 1
        v = value[:live]
        value[:live] = ((v << 8) & 0xFFFF) ^ _CRC16[(v >> 8) ^ data[at[:live] + step]]
    out = np.empty_like(value)
    out[turn] = value
    return out


def _utf8_number(n: int) -> bytes:
    """The format's coding of frame numbers: UTF-8 lengths up to 36 bits."""
    if n < 0x80:
        return bytes([n])
    tail = []
    room = 6
    while n >= 1 << room:
        tail.append(0x80 | (n & 0x3F))
        n >>= 6
        room -= 1
    return bytes([(0xFF << (room + 1)) & 0xFF | n, *reversed(tail)])


def _frame_header(number: int, size: int) -> bytes:
    """Mono, 8 bits a sample, rate and size given in the header."""
    code, extra = (0b0110, bytes([size - 1])) if size <= 256 else (0b0111, (size - 1).to_bytes(2, "big"))
    head = bytes([0xFF, 0xF8, code << 4 | 0b0100, 0b0000 << 4 | 0b001 << 1]) + _utf8_number(number) + extra
    return head + bytes([crc8(head)])


def _residuals(x: np.ndarray, starts: np.ndarray, sizes: np.ndarray, order: int) -> np.ndarray:
    """Residuals of a fixed predictor over blocks end to end (the first ``order`` of a block are not meaningful)."""
    r = x
    for _ in range(order):
        r = np.concatenate([[0], np.diff(r)])
    return r


def _rice_cost(folded_sum: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Best Rice parameter of partitions and its bits, from the sums of folded residuals (the usual estimate)."""
    k = np.zeros(len(n), np.int64)
    best = n + folded_sum
    for p in range(1, 15):
        bits = n * (p + 1) + (folded_sum >> p)
        better = bits < best
        k[better], best = p, np.minimum(best, bits)
    return k, best


class BitWriter:
    """Bits of many fields laid out at given places, then packed."""

    def __init__(self, total: int):
        self.bits = np.zeros(total, np.uint8)

    def put(self, at: np.ndarray, values: np.ndarray, width: np.ndarray | int) -> None:
        """Values of ``width`` bits, most significant first."""
        width = np.broadcast_to(np.asarray(width), at.shape)
        for b in range(int(width.max()) if len(at) else 0):
            some = width > b
            self.bits[at[some] + (width[some] - 1 - b)] = (values[some] >> b) & 1

    def packed(self) -> np.ndarray:
        return np.packbits(self.bits)


def encode_streams(samples: np.ndarray, offsets: np.ndarray, block: int = BLOCK) -> list[bytes]:
    """FLAC streams of many rows of signed 8-bit samples laid end to end."""
    x = samples.astype(np.int64)
    lengths = np.diff(offsets)
    n_frames = -(-lengths // block)
    row = np.repeat(np.arange(len(lengths)), n_frames)
    number = np.arange(len(row)) - np.repeat(np.cumsum(n_frames) - n_frames, n_frames)
    start = offsets[row] + number * block
    size = np.minimum(block, offsets[row + 1] - start)
    of = np.repeat(np.arange(len(row)), size)
    place = np.arange(len(x)) - start[of]
    # The predictors: fixed of order 0 to 2, and one linear predictor per block by least squares on its lags.
    options, folded = [], []
    for order in (0, 1, 2):
        r = _residuals(x, start, size, order)
        folded.append(np.where(r >= 0, 2 * r, -2 * r - 1))
        options.append((order, None))
    lag = lambda k: np.concatenate([np.zeros(k, np.int64), x[:-k]]) if len(x) > k else np.zeros_like(x)
    x1, x2 = lag(1), lag(2)
    use = place >= 2
    sums = lambda v: np.add.reduceat(np.where(use, v, 0).astype(np.float64), start) if len(start) else np.zeros(0)
    a11, a12, a22, b1, b2 = sums(x1 * x1), sums(x1 * x2), sums(x2 * x2), sums(x * x1), sums(x * x2)
    det = a11 * a22 - a12 * a12
    safe = np.where(np.abs(det) > 1e-6, det, 1)
    c1, c2 = (b1 * a22 - b2 * a12) / safe, (b2 * a11 - b1 * a12) / safe
    q = np.clip(np.rint(np.stack([c1, c2]) * (1 << _LPC_SHIFT)), -512, 511).astype(np.int64)
    q[:, np.abs(det) <= 1e-6] = 0
    r = x - ((q[0][of] * x1 + q[1][of] * x2) >> _LPC_SHIFT)
    folded.append(np.where(r >= 0, 2 * r, -2 * r - 1))
    options.append((LPC_ORDER, q))
    constant = np.maximum.reduceat(x, start) == np.minimum.reduceat(x, start)
    # Costs in bits, one Rice partition for a block; longer ones are split below.
    cost, parameter = [], []
    for (order, lpc), f in zip(options, folded, strict=True):
        n = np.maximum(size - order, 0)
        k, bits = _rice_cost(np.add.reduceat(np.where(place >= order, f, 0), start), n)
        extra = 8 * order + 10 + (0 if lpc is None else 4 + 5 + 10 * LPC_ORDER)
        cost.append(np.where(size > order, bits + extra, 1 << 60))
        parameter.append(k)
    cost.append(8 * size)
    kind = np.argmin(np.stack(cost), axis=0)  # 0-2 fixed, 3 linear, 4 verbatim
    kind[constant] = 5
    order_of = np.array([0, 1, 2, LPC_ORDER, 0, 0])
    order = order_of[kind]
    k = np.select([kind == j for j in range(4)], parameter, 0)
    coded = np.select([kind[of] == j for j in range(4)], folded, 0)
    is_rice = (kind <= 3)[of] & (place >= order[of])
    width = np.where(is_rice, (coded >> k[of]) + 1 + k[of], 8)
    width[(kind == 5)[of] & (place > 0)] = 0
    # Layout of a frame's bits: header, subframe header, warm-up, coefficients, residual header, residuals, padding, CRC-16.
    heads = [_frame_header(n, s) for n, s in zip(number.tolist(), size.tolist(), strict=True)]
    head_bits = 8 * np.fromiter(map(len, heads), np.int64, len(heads))
    lpc_bits = np.where(kind == 3, 4 + 5 + 10 * LPC_ORDER, 0)
    residual_head = np.where(kind <= 3, 2 + 4 + 4, 0)
    width_sum = np.concatenate([[0], np.cumsum(width)])
    body = width_sum[start + size] - width_sum[start]
    frame_bits = head_bits + 8 + lpc_bits + residual_head + body
    frame_bytes = -(-frame_bits // 8) + 2
    frame_end = np.cumsum(frame_bytes)
    frame_at = frame_end - frame_bytes
    out = BitWriter(int(frame_end[-1]) * 8 if len(row) else 0)
    base = frame_at * 8 + head_bits
    kinds = np.array([0b001000, 0b001001, 0b001010, 0b100000 | (LPC_ORDER - 1), 0b000001, 0b000000])
    out.put(base, kinds[kind] << 1, 8)
    after_warm = base + 8 + 8 * order
    linear = kind == 3
    out.put(after_warm[linear], np.full(linear.sum(), 10 - 1), 4)
    out.put(after_warm[linear] + 4, np.full(linear.sum(), _LPC_SHIFT), 5)
    for j in range(LPC_ORDER):
        out.put(after_warm[linear] + 9 + 10 * j, q[j][linear] & 1023, 10)
    rice = kind <= 3
    out.put(after_warm[rice] + lpc_bits[rice], np.zeros(rice.sum(), np.int64), 6)  # 4-bit parameters, one partition
    out.put(after_warm[rice] + lpc_bits[rice] + 6, k[rice], 4)
    # Places of the samples' codes: warm-up ones before the predictor's fields, residuals behind them.
    at = base[of] + 8 + (width_sum[:-1] - width_sum[start][of]) + np.where(is_rice, (lpc_bits + residual_head)[of], 0)
    plain = ~is_rice & (width > 0)
    raw = x[plain] & 255
    for b in range(8):
        out.bits[at[plain] + 7 - b] = (raw >> b) & 1
    spot, value, par = at[is_rice], coded[is_rice], k[of][is_rice]
    stop = spot + (value >> par)
    out.bits[stop] = 1
    for b in range(int(par.max()) if len(par) else 0):
        some = par > b
        out.bits[stop[some] + par[some] - b] = (value[some] >> b) & 1
    data = out.packed()
    for f, head in zip(frame_at.tolist(), heads, strict=True):
        data[f : f + len(head)] = np.frombuffer(head, np.uint8)
    sums16 = crc16_many(data, frame_at, frame_end - 2)
    data[frame_end - 2], data[frame_end - 1] = sums16 >> 8, sums16 & 255
    streams = []
    first = np.cumsum(n_frames) - n_frames
    raw_bytes = data.tobytes()
    signed = samples.astype(np.int8).tobytes()
    for i, (n, f) in enumerate(zip(n_frames.tolist(), first.tolist(), strict=True)):
        a, b = frame_at[f], frame_end[f + n - 1]
        info = min(block, 65535).to_bytes(2, "big") * 2 + int(frame_bytes[f : f + n].min()).to_bytes(3, "big") + int(frame_bytes[f : f + n].max()).to_bytes(3, "big")
        packed = RATE << 44 | 0 << 41 | 7 << 36 | int(lengths[i])
        info += packed.to_bytes(8, "big") + hashlib.md5(signed[offsets[i] : offsets[i + 1]]).digest()
        seek = b"".join(int(start[g] - offsets[i]).to_bytes(8, "big") + int(frame_at[g] - a).to_bytes(8, "big") + int(size[g]).to_bytes(2, "big") for g in range(f, f + n))
        streams.append(b"fLaC" + bytes([0]) + len(info).to_bytes(3, "big") + info + bytes([0x83]) + len(seek).to_bytes(3, "big") + seek + raw_bytes[a:b])
    return streams


def read_metadata(stream: bytes) -> tuple[dict, list[tuple[int, int, int]], int]:
    """STREAMINFO, seek points (sample, byte from the first frame, samples) and the place of the first frame."""
    if stream[:4] != b"fLaC":
        raise ValueError("not a FLAC stream")
    at, info, seek = 4, {}, []
    while True:
        head, size = stream[at], int.from_bytes(stream[at + 1 : at + 4], "big")
        body = stream[at + 4 : at + 4 + size]
        if head & 127 == 0:
            packed = int.from_bytes(body[10:18], "big")
            info = {"block": int.from_bytes(body[2:4], "big"), "rate": packed >> 44, "channels": (packed >> 41 & 7) + 1, "bits": (packed >> 36 & 31) + 1, "samples": packed & (1 << 36) - 1, "md5": body[18:34]}
        elif head & 127 == 3:
            seek = [(int.from_bytes(body[i : i + 8], "big"), int.from_bytes(body[i + 8 : i + 16], "big"), int.from_bytes(body[i + 16 : i + 18], "big")) for i in range(0, size, 18)]
        at += 4 + size
        if head & 128:
            return info, seek, at


class _Bits:
    """Reads fields at bit places of one byte buffer, for many places at once."""

    def __init__(self, data: np.ndarray):
        data = np.concatenate([data, np.zeros(8, np.uint8)])
        n = len(data) - 7
        self.word = np.zeros(n, np.uint32)  # 32 bits from each byte
        for k in range(4):
            self.word |= data[k : k + n].astype(np.uint32) << np.uint32(24 - 8 * k)

    def take(self, at: np.ndarray, width: np.ndarray | int) -> np.ndarray:
        """Up to 24 bits from each place."""
        word = self.word[at >> 3].astype(np.int64)
        return (word << (at & 7) & 0xFFFFFFFF) >> (32 - np.asarray(width))


def _leading_zeros(word: np.ndarray) -> np.ndarray:
    """Zeros before the first one in 32 bits (32 for none); exact, from the exponent of a double."""
    return 32 - np.frexp(word.astype(np.float64))[1]


def decode_streams(streams: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Samples of all streams end to end (signed), and where each begins. Checks CRC-8, CRC-16 and MD5.

    Reads mono streams of 8 bits a sample; all subframe types, Rice partitions of
    4 or 5 bits with escapes are understood, whoever wrote them.
    """
    data = np.frombuffer(b"".join(streams), np.uint8)
    at, frames, infos, offsets = 0, [], [], [0]
    for stream in streams:
        info, seek, first = read_metadata(stream)
        if info["channels"] != 1 or info["bits"] != 8:
            raise ValueError("only mono streams of 8 bits a sample are read")
        points = [p for p in seek if p[0] < 1 << 63]
        if sum(p[2] for p in points) == info["samples"] and points and points[0][0] == 0:
            ends = [at + first + p[1] for p in points[1:]] + [at + len(stream)]
            frames += [(at + first + p[1], end, offsets[-1] + p[0], p[2]) for p, end in zip(points, ends, strict=True)]
        else:
            raise ValueError("the seek table does not list every frame")
        infos.append(info)
        offsets.append(offsets[-1] + info["samples"])
        at += len(stream)
    out = np.zeros(offsets[-1], np.int64)
    if not frames:
        return out.astype(np.int8), np.array(offsets)
    begin, end, to, size = (np.array(c, np.int64) for c in zip(*frames, strict=True))
    # Headers: sizes of the fields, CRC-8, then the frame's CRC-16.
    body = np.zeros(len(begin), np.int64)
    for i, (a, n) in enumerate(zip(begin.tolist(), size.tolist(), strict=True)):
        head = data[a : a + 16].tobytes()
        if head[0] != 0xFF or head[1] & 0xFE != 0xF8:
            raise ValueError("no frame where the seek table says")
        code, rate = head[2] >> 4, head[2] & 15
        p = 4
        if head[p] >= 0xC0:
            p += 8 - (~head[p] & 0xFF).bit_length()
        else:
            p += 1
        count = {6: 1, 7: 2}.get(code, 0)
        listed = int.from_bytes(head[p : p + count], "big") + 1 if count else (192 if code == 1 else 576 << (code - 2) if code <= 5 else 256 << (code - 8))
        if listed != n:
            raise ValueError("a frame's size is not that of its seek point")
        p += count + {12: 1, 13: 2, 14: 2}.get(rate, 0)
        if crc8(head[:p]) != head[p]:
            raise ValueError("a frame header's checksum is wrong")
        body[i] = (a + p + 1) * 8
    listed = (data[end - 2].astype(np.int64) << 8) | data[end - 1]
    if (crc16_many(data, begin, end - 2) != listed).any():
        raise ValueError("a frame's checksum is wrong")
    bits = _Bits(data)
    kind = bits.take(body, 8) >> 1
    if (bits.take(body, 8) & 1).any():
        raise ValueError("wasted bits are not read")
    pos = body + 8
    sign8 = lambda v: v - ((v & 128) << 1)
    for i in np.flatnonzero(kind == 0).tolist():
        out[to[i] : to[i] + size[i]] = sign8(bits.take(pos[i : i + 1], 8))[0]
    for i in np.flatnonzero(kind == 1).tolist():
        out[to[i] : to[i] + size[i]] = sign8(bits.take(pos[i] + 8 * np.arange(size[i]), 8))
    coded = np.flatnonzero(kind >= 8)
    if len(coded):
        order = np.where(kind[coded] >= 32, (kind[coded] & 31) + 1, kind[coded] & 7)
        _decode_predicted(bits, coded, order, kind, pos, to, size, out, sign8)
    samples = out.astype(np.int8)
    for i, info in enumerate(infos):
        if any(info["md5"]) and hashlib.md5(samples[offsets[i] : offsets[i + 1]]).digest() != info["md5"]:
            raise ValueError("the samples' MD5 is not that of the stream")
    return samples, np.array(offsets)


def _decode_predicted(bits: _Bits, coded, order, kind, pos, to, size, out, sign8) -> None:
    """Fixed and linear subframes in lockstep: residual of the next sample of each frame, then its prediction."""
    turn = np.argsort(-size[coded], kind="stable")  # longest first: the live frames are a prefix
    f, order = coded[turn], order[turn]
    at, n, start = pos[f].copy(), size[f], to[f]
    most = int(order.max())
    for j in range(most):
        some = order > j
        out[start[some] + j] = sign8(bits.take(at[some], 8))
        at[some] += 8
    weight = np.zeros((len(f), max(most, 4)), np.int64)
    shift = np.zeros(len(f), np.int64)
    fixed = {0: [], 1: [1], 2: [2, -1], 3: [3, -3, 1], 4: [4, -6, 4, -1]}
    linear = kind[f] >= 32
    for o, row in fixed.items():
        some = ~linear & (order == o)
        weight[some, : len(row)] = row
    precision = np.zeros(len(f), np.int64)
    precision[linear] = bits.take(at[linear], 4) + 1
    at[linear] += 4
    shift[linear] = bits.take(at[linear], 5)
    at[linear] += 5
    for j in range(most):
        some = linear & (order > j)
        value = bits.take(at[some], precision[some])
        weight[some, j] = value - ((value >> (precision[some] - 1) & 1) << precision[some])
        at[some] += precision[some]
    five = bits.take(at, 2)  # 1: five-bit parameters
    partition_order = bits.take(at + 2, 4)
    at += 6
    step_size = n >> partition_order
    parameter = np.zeros(len(f), np.int64)
    escape = np.zeros(len(f), np.int64)
    escaped = np.zeros(len(f), bool)
    history = np.zeros((max(most, 1), len(f)), np.int64)
    for j in range(most):
        some = order > j
        history[:, some] = np.concatenate([out[start[some] + j][None, :], history[:-1, some]])
    live = len(f)
    simple = not (partition_order > 0).any()
    low = int(order.min())
    for i in range(low, int(n[0])):
        while live and n[live - 1] <= i:
            live -= 1
        if not live:
            break
        on = slice(0, live)
        ready = order[on] <= i if i < most else None
        fresh = (order[on] == i) if i <= most else np.zeros(live, bool)
        if not simple:
            fresh = fresh | ((i % np.maximum(step_size[on], 1) == 0) & (order[on] < i))
        if fresh.any():
            w = np.flatnonzero(fresh)
            long = 4 + five[w]
            parameter[w] = bits.take(at[w], long)
            at[w] += long
            escaped[w] = parameter[w] == (1 << long) - 1
            e = w[escaped[w]]
            escape[e] = bits.take(at[e], 5)
            at[e] += 5
        here = at[on]
        k = parameter[on]
        word = (bits.word[here >> 3].astype(np.int64) << (here & 7)) & 0xFFFFFFFF
        zeros = _leading_zeros(word)
        room = 32 - (here & 7)
        far = np.flatnonzero(zeros >= room)
        for g in far.tolist():  # a unary part of over three bytes
            p = int(here[g]) + int(room[g])
            while True:
                w = int(bits.word[p >> 3])
                if w:
                    p += 32 - w.bit_length()
                    break
                p += 32
            zeros[g] = p - int(here[g])
        rest = here + zeros + 1
        folded = (zeros << k) | np.where(k > 0, bits.take(rest, np.maximum(k, 1)), 0)
        residual = (folded >> 1) ^ -(folded & 1)
        moved = zeros + 1 + k
        raw = escaped[on]
        if raw.any():
            g = np.flatnonzero(raw)
            wide = escape[g]
            value = np.where(wide > 0, bits.take(here[g], np.maximum(wide, 1)), 0)
            residual[g] = value - ((value >> np.maximum(wide - 1, 0) & 1) << wide) * (wide > 0)
            moved[g] = wide
        guess = np.zeros(live, np.int64)
        for j in range(most):
            guess += weight[on, j] * history[j, on]
        value = (guess >> shift[on]) + residual
        if ready is not None and not ready.all():
            w = np.flatnonzero(ready)
            out[start[w] + i] = value[w]
            at[w] += moved[w]
            history[:, w] = np.concatenate([value[w][None, :], history[:-1, w]])
        else:
            out[start[on] + i] = value
            at[on] += moved
            if most:
                history[1:, on] = history[:-1, on]
                history[0, on] = value


def payloads(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of texts with zeros appended up to a positive multiple of 64."""
    n = np.diff(offsets)
    size = np.maximum(-(-n // PAD), 1) * PAD
    to = np.concatenate([[0], np.cumsum(size)])
    out = np.zeros(int(to[-1]), np.uint8)
    out[np.repeat(to[:-1] - offsets[:-1], n) + np.arange(len(raw))] = raw
    return out, to


def encode_texts(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media): each text's padded bytes, less 128, as a FLAC stream."""

    def make():
        def work(block):
            raw, offsets = utf8_buffer(block.column(1))
            payload, to = payloads(raw, offsets)
            media = encode_streams((payload ^ np.uint8(128)).view(np.int8), to)
            return pa.RecordBatch.from_arrays([block.column(0).cast(pa.int64()), pa.array(np.diff(offsets), pa.int64()), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "media"])

        return work

    return map_blocks(docs, ["doc_id", "text"], "doc_id bigint, n_bytes bigint, media binary", make, max_bytes=BLOCK_BYTES)


def _decoded(media: list[bytes]) -> tuple[bytes, np.ndarray]:
    samples, offsets = decode_streams(media)
    return (samples.view(np.uint8) ^ np.uint8(128)).tobytes(), offsets


def decode_features(media: DataFrame) -> DataFrame:
    """Digests of what the stored streams hold, and a feature: mean, deviation and zero crossings of the samples, and the number of blocks."""
    schema = "doc_id bigint, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string"

    def run(batches):
        for part in row_blocks(batches, "media", DECODE_BYTES):
            streams = part.column(2).to_pylist()
            data, at = _decoded(streams)
            rows = []
            for i, stream in enumerate(streams):
                one = data[at[i] : at[i + 1]]
                wave = np.frombuffer(one, np.uint8).astype(np.int64) - 128
                total, square, crossings = int(wave.sum()), int((wave * wave).sum()), int(((wave[1:] >= 0) != (wave[:-1] >= 0)).sum())
                mean = total / len(wave)
                feature = f"mean={mean:.6f};rms={(square / len(wave)) ** 0.5:.6f};crossings={crossings};blocks={-(-len(wave) // BLOCK)}"
                rows.append((len(one), hashlib.sha256(one).hexdigest(), zlib.crc32(one[-PAD:]), len(stream), hashlib.sha256(stream).hexdigest(), feature))
            types = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *(pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True))], ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    return media.select("doc_id", "n_bytes", "media").mapInArrow(run, schema)


def pcm_blocks(media: DataFrame) -> DataFrame:
    """(doc_id, block, sample_offset, byte_offset, pcm): decoded blocks with the places to seek to."""

    def run(batches):
        for batch in batches:
            rows = []
            for doc, stream in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                samples, _ = decode_streams([stream])
                _, seek, first = read_metadata(stream)
                rows += [(doc, k, s, first + b, samples[s : s + n].tobytes()) for k, (s, b, n) in enumerate(seek)]
            types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
            columns = list(zip(*rows, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], ["doc_id", "block", "sample_offset", "byte_offset", "pcm"])

    return media.select("doc_id", "media").mapInArrow(run, "doc_id bigint, block bigint, sample_offset bigint, byte_offset bigint, pcm binary")
