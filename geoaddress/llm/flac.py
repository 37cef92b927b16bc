"""FLAC: lossless media columns with Rice residuals, linear predictors, checked frames and seekable blocks.

Encoding. Samples of 8 bits are cut into blocks. For every block the cheapest of a constant, fixed predictors of order 0 to 2, a quantised
linear predictor of order ``LPC_ORDER``, each with one Rice parameter, and plain samples is chosen. Predictors follow from exact integer
correlations by Levinson's recursion, for all blocks at once. The stream has STREAMINFO with the MD5 of its samples and a SEEKTABLE point per frame.

Decoding. Seek points give the frames' places, so frames are decoded side by side: step t reads the t-th Rice code of all frames that
have one, longest frames first, and then predicts the t-th sample of all frames. Header CRC-8, frame CRC-16, sample count and MD5 are verified.
Frames with several partitions, escape codes or wasted bits take a plain bit reader instead. ``pcm_blocks`` writes the samples of
verified frames as rows with their sample offsets; ``blocks`` reads any range of one stream by seeking.

Scale. Map-only. Frames are coded and decoded in segments of ``SEGMENT`` bytes, also those of one long text, so that what is held besides a
text, its stream and its samples has a fixed size. Defined results: a null or empty text is one block of 64 zero
bytes; equal texts have equal streams; repeated rows repeat; an empty table gives no rows; extra columns are not read.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import by_bytes, texts_of

BLOCK, RATE, UNIT = 4096, 8000, 64
#: Order of the linear predictors, bits of their coefficients, and the largest shift.
LPC_ORDER, PRECISION, SHIFT = 4, 12, 9
#: Bytes of frames that are coded or decoded at once.
SEGMENT = 4 << 20


def _crc_table(poly: int, bits: int) -> np.ndarray:
    top, mask = 1 << (bits - 1), (1 << bits) - 1
    value = np.arange(256, dtype=np.int64) << (bits - 8)
    for _ in range(8):
        value = np.where(value & top, (value << 1) ^ poly, value << 1) & mask
    return value


#: Fixed polynomials of the format.
CRC8, CRC16 = _crc_table(0x07, 8), _crc_table(0x8005, 16)
_crc8, _crc16 = CRC8.tolist(), CRC16.tolist()


def crc8(data: bytes) -> int:
    value = 0
    for byte in data:
        value = _crc8[value ^ byte]
    return value


def crc16_of(buffer: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """CRC-16 of many ranges at once; step t takes the t-th byte of all ranges that have one."""
    order = np.argsort(-sizes, kind="stable")
    at, left = starts[order], sizes[order]
    crc = np.zeros(len(at), np.int64)
    alive = len(at) - np.searchsorted(left[::-1], np.arange(1, (left[0] if len(left) else 0) + 1), side="left")
    for t, m in enumerate(alive):
        head = crc[:m]
        crc[:m] = ((head & 0xFF) << 8) ^ CRC16[(head >> 8) ^ buffer[at[:m] + t]]
    out = np.empty_like(crc)
    out[order] = crc
    return out


def coded_number(n: int) -> bytes:
    """Frame numbers in the extended UTF-8 scheme."""
    if n < 0x80:
        return bytes([n])
    size = next(k for k in range(2, 8) if n < 1 << (5 * k + 1))
    tail = [0x80 | (n >> 6 * i) & 0x3F for i in range(size - 2, -1, -1)]
    return bytes([(0xFF00 >> size) & 0xFF | n >> 6 * (size - 1), *tail])


def frame_header(number: int, block: int) -> bytes:
    plain = block == BLOCK
    head = bytes([0xFF, 0xF8, (0xC0 if plain else 0x70) | 0x4, 0x02]) + coded_number(number)
    if not plain:
        head += struct.pack(">H", block - 1)
    return head + bytes([crc8(head)])


def zigzag(r: np.ndarray) -> np.ndarray:
    return (r << 1) ^ (r >> 31)


def predictors(x: np.ndarray, frame_at: np.ndarray, within: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Quantised coefficients (a row per frame), shifts, and which frames have a stable predictor."""
    wide = x.astype(np.int64)
    auto = []
    for lag in range(order + 1):
        product = wide.copy()
        product[lag:] *= wide[: len(wide) - lag]
        product[within < lag] = 0
        auto.append(np.add.reduceat(product, frame_at).astype(np.float64))
    error, good = auto[0].copy(), auto[0] > 0
    a: list[np.ndarray] = []
    for i in range(order):
        k = auto[i + 1] - sum(a[j] * auto[i - j] for j in range(i))
        k = np.divide(k, error, out=np.zeros_like(k), where=good)
        a = [*(a[j] - k * a[i - 1 - j] for j in range(i)), k]
        error = error * (1 - k * k)
        good &= error > 0
    table = np.stack(a, 1)
    top = np.abs(table).max(1)
    limit = (1 << PRECISION - 1) - 1
    good &= (top > 0) & (top <= limit)
    shift = np.clip(np.floor(np.log2(limit / np.where(good, top, 1))), 0, SHIFT).astype(np.int64)
    return np.clip(np.rint(table * (1 << shift)[:, None]), -limit - 1, limit).astype(np.int64) * good[:, None], shift, good


def encode(payloads: list[bytes], lpc_order: int = LPC_ORDER) -> list[bytes]:
    """A FLAC stream of 8-bit mono samples for each payload, which is not empty."""
    raw = np.frombuffer(b"".join(payloads), np.uint8)
    ends = np.cumsum([len(p) for p in payloads])
    starts: list[int] = []
    firsts: list[int] = []
    numbers: list[int] = []
    for begin, end in zip(np.r_[0, ends[:-1]].tolist(), ends.tolist()):
        firsts.append(len(starts))
        here = range(begin, end, BLOCK)
        starts += here
        numbers += range(len(here))
    firsts.append(len(starts))
    frame_at = np.array(starts)
    frame_size = np.diff(np.r_[frame_at, len(raw)])
    coded, sizes, at = [], [], 0
    while at < len(starts):
        to = max(at + 1, int(np.searchsorted(frame_at, frame_at[at] + SEGMENT)))
        some = raw[frame_at[at] : frame_at[at] + frame_size[at:to].sum()]
        body, size = _frames(some, frame_at[at:to] - frame_at[at], frame_size[at:to], numbers[at:to], lpc_order)
        coded.append(body)
        sizes.append(size)
        at = to
    body, total_size = b"".join(coded), np.concatenate(sizes)
    at_byte = np.r_[0, np.cumsum(total_size)]
    streams = []
    for i, payload in enumerate(payloads):
        a, b = firsts[i], firsts[i + 1]
        size = total_size[a:b]
        md5 = hashlib.md5((raw[int(frame_at[a]) : int(ends[i])] ^ 0x80).tobytes()).digest()
        info = struct.pack(">HH", BLOCK, BLOCK) + int(size.min()).to_bytes(3, "big") + int(size.max()).to_bytes(3, "big")
        info += (RATE << 44 | 7 << 36 | len(payload)).to_bytes(8, "big") + md5
        # A metadata block holds at most 2**24 - 1 bytes; frames beyond the last point are found by walking on from it.
        points = b"".join([struct.pack(">QQH", j * BLOCK, int(at_byte[a + j] - at_byte[a]), int(frame_size[a + j])) for j in range(min(b - a, MOST_POINTS))])
        streams.append(b"fLaC" + bytes([0, 0, 0, 34]) + info + bytes([0x83]) + len(points).to_bytes(3, "big") + points + body[int(at_byte[a]) : int(at_byte[b])])
    return streams


#: Points that one SEEKTABLE block can hold.
MOST_POINTS = ((1 << 24) - 1) // 18


def _frames(raw: np.ndarray, frame_at: np.ndarray, frame_size: np.ndarray, numbers: list[int], lpc_order: int) -> tuple[bytes, np.ndarray]:
    """The coded frames of a segment in a row, and their sizes."""
    x = raw.astype(np.int32) - 128
    lane = np.repeat(np.arange(len(frame_at)), frame_size)
    within = np.arange(len(raw)) - frame_at[lane]
    order = np.zeros(len(frame_at), np.int64)
    best_sum = None
    codes = None
    r = x
    for o in range(3):
        if o:
            r = np.r_[r[:1] * 0, np.diff(r)]
        u = zigzag(r)
        u[within < o] = 0
        total = np.add.reduceat(u.astype(np.int64), frame_at)
        if best_sum is None:
            best_sum, codes = total, u
        else:
            better = (total < best_sum) & (frame_size > o)
            order[better] = o
            best_sum = np.where(better, total, best_sum)
            take = better[lane]
            codes[take] = u[take]
    constant = np.maximum.reduceat(raw, frame_at) == np.minimum.reduceat(raw, frame_at)
    lpc = np.zeros(len(frame_at), bool)
    if lpc_order:
        table, shift, good = predictors(x, frame_at, within, lpc_order)
        predicted = np.zeros(len(x), np.int64)
        for j in range(lpc_order):
            predicted[j + 1 :] += table[:, j][lane[j + 1 :]] * x[: len(x) - j - 1]
        predicted >>= shift[lane]
        u = zigzag((x - predicted).astype(np.int32))
        u[within < lpc_order] = 0
        total = np.add.reduceat(u.astype(np.int64), frame_at)
        # The coefficients and warm-up samples cost about what so much larger residuals would.
        lpc = good & ~constant & (frame_size > 8 * lpc_order) & (total + 32 * lpc_order < best_sum)
        order[lpc] = lpc_order
        best_sum = np.where(lpc, total, best_sum)
        take = lpc[lane]
        codes[take] = u[take]
    n_codes = frame_size - order
    mean = best_sum / np.maximum(n_codes, 1)
    k = np.clip(np.floor(np.log2(np.maximum(mean, 1) * 0.95)), 0, 14).astype(np.int64)
    quotient = codes >> k[lane]
    coded = within >= order[lane]
    quotient[~coded] = 0
    cost = np.add.reduceat(quotient.astype(np.int64), frame_at) + n_codes * (k + 1)
    extra = np.where(lpc, 9 + PRECISION * lpc_order, 0)
    rice_bits = 8 + 8 * order + extra + 10 + cost
    rice = ~constant & (rice_bits < 8 + 8 * frame_size)
    heads = [frame_header(n, size) for n, size in zip(numbers, frame_size.tolist())]
    head_size = np.array([len(h) for h in heads])
    body_bits = np.where(constant, 16, np.where(rice, rice_bits, 8 + 8 * frame_size))
    total_size = head_size + (body_bits + 7) // 8 + 2
    at_byte = np.r_[0, np.cumsum(total_size)]
    out = np.zeros(at_byte[-1], np.uint8)
    # Rice codes: a stop bit and k low bits at places that follow from the running sum of code lengths.
    use = coded & rice[lane]
    lanes = lane[use]
    kk = k[lanes].astype(np.int32)
    length = quotient[use] + 1 + kk
    begin = (at_byte[:-1] + head_size) * 8 + 18 + 8 * order + extra
    run = np.cumsum(length, dtype=np.int64)
    rice_n = np.where(rice, n_codes, 0)
    before = np.r_[0, np.cumsum(rice_n)]
    base = np.r_[0, run][before[:-1]]
    stop = run - kk - 1 + (begin - base)[lanes]
    bits = np.zeros(len(out) * 8, np.uint8)
    bits[stop] = 1
    low = codes[use]
    for j in range(int(kk.max()) if len(kk) else 0):
        some = kk > j
        bits[stop[some] + kk[some] - j] = (low[some] >> j) & 1
    out |= np.packbits(bits)
    del bits
    signed = raw ^ 0x80
    for f, head in enumerate(heads):
        at = int(at_byte[f])
        out[at : at + len(head)] = np.frombuffer(head, np.uint8)
        at += len(head)
        begin_sample, size = int(frame_at[f]), int(frame_size[f])
        if constant[f]:
            out[at : at + 2] = (0, signed[begin_sample])
        elif rice[f]:
            o = int(order[f])
            kind = (0x20 | (o - 1)) if lpc[f] else (0x08 | o)
            fields = [(kind << 1, 8), *((int(v), 8) for v in signed[begin_sample : begin_sample + o])]
            if lpc[f]:
                fields += [(PRECISION - 1, 4), (int(shift[f]), 5), *((int(c) & (1 << PRECISION) - 1, PRECISION) for c in table[f])]
            value = width = 0
            for v, w in [*fields, (0, 6), (int(k[f]), 4)]:
                value, width = value << w | v, width + w
            pad = -width % 8
            head_bytes = (value << pad).to_bytes((width + pad) // 8, "big")
            out[at : at + len(head_bytes)] |= np.frombuffer(head_bytes, np.uint8)
        else:
            out[at] = 0x02
            out[at + 1 : at + 1 + size] = signed[begin_sample : begin_sample + size]
    crc = crc16_of(out, at_byte[:-1], total_size - 2)
    out[at_byte[1:] - 2], out[at_byte[1:] - 1] = crc >> 8, crc & 0xFF
    return out.tobytes(), total_size


class Bits:
    """A plain reader of bits."""

    def __init__(self, data: bytes, at: int = 0):
        self.value, self.size, self.at = int.from_bytes(data, "big"), 8 * len(data), 8 * at

    def take(self, n: int) -> int:
        self.at += n
        if self.at > self.size:
            raise ValueError("frame is cut off")
        return self.value >> (self.size - self.at) & ((1 << n) - 1)

    def signed(self, n: int) -> int:
        v = self.take(n)
        return v - (1 << n) if n and v >> (n - 1) else v

    def unary(self) -> int:
        n = 0
        while not self.take(1):
            n += 1
        return n


def restore(kind: int, warm: list[int], residual: list[int], coefficients: list[int], shift: int) -> list[int]:
    out = list(warm)
    if kind == 0:
        coefficients, shift = ([], [1], [2, -1], [3, -3, 1], [4, -6, 4, -1])[len(warm)], 0
    for r in residual:
        out.append(r + (sum(c * out[-1 - j] for j, c in enumerate(coefficients)) >> shift))
    return out


def decode_subframe(bits: Bits, block: int, depth: int = 8) -> list[int]:
    """One subframe of any kind."""
    if bits.take(1):
        raise ValueError("bad subframe header")
    kind = bits.take(6)
    wasted = bits.unary() + 1 if bits.take(1) else 0
    depth -= wasted
    if kind == 0:
        out = [bits.signed(depth)] * block
    elif kind == 1:
        out = [bits.signed(depth) for _ in range(block)]
    else:
        if 8 <= kind <= 12:
            order, coefficients, shift, is_lpc = kind - 8, [], 0, 0
            warm = [bits.signed(depth) for _ in range(order)]
        elif kind >= 32:
            order, is_lpc = kind - 31, 1
            warm = [bits.signed(depth) for _ in range(order)]
            precision = bits.take(4) + 1
            shift = bits.signed(5)
            coefficients = [bits.signed(precision) for _ in range(order)]
        else:
            raise ValueError("reserved subframe kind")
        wide = bits.take(2)
        if wide > 1:
            raise ValueError("reserved residual coding")
        partitions = bits.take(4)
        residual: list[int] = []
        for part in range(1 << partitions):
            n = (block >> partitions) - (order if part == 0 else 0)
            parameter = bits.take(4 + wide)
            if parameter == (31 if wide else 15):
                width = bits.take(5)
                residual += [bits.signed(width) for _ in range(n)]
            else:
                for _ in range(n):
                    u = bits.unary() << parameter | bits.take(parameter)
                    residual.append(u >> 1 ^ -(u & 1))
        out = restore(is_lpc, warm, residual, coefficients, shift)
    return [s << wasted for s in out] if wasted else out


def parse_stream(data: bytes) -> tuple[dict, int]:
    """STREAMINFO, seek points and where the frames begin."""
    if data[:4] != b"fLaC":
        raise ValueError("no stream marker")
    at, info, last = 4, {}, False
    while not last:
        last, kind, size = bool(data[at] & 0x80), data[at] & 0x7F, int.from_bytes(data[at + 1 : at + 4], "big")
        block = data[at + 4 : at + 4 + size]
        if kind == 0:
            packed = int.from_bytes(block[10:18], "big")
            info |= {"block": struct.unpack(">H", block[2:4])[0], "channels": (packed >> 41 & 7) + 1, "depth": (packed >> 36 & 31) + 1, "samples": packed & (1 << 36) - 1, "md5": block[18:34]}
        elif kind == 3:
            info["points"] = [p for p in struct.iter_unpack(">QQH", block) if p[0] != (1 << 64) - 1]
        at += 4 + size
    if info.get("channels") != 1 or info.get("depth") != 8:
        raise ValueError("not a mono stream of 8-bit samples")
    return info, at


def parse_header(data: bytes, at: int, usual: int) -> tuple[int, int]:
    """Block size of the frame at ``at`` and where its subframe begins; verifies the CRC-8."""
    if data[at] != 0xFF or data[at + 1] & 0xFE != 0xF8:
        raise ValueError("no frame sync")
    code, begin = data[at + 2] >> 4, at + 4
    lead = data[begin]
    begin += 1 if lead < 0x80 else 8 - (lead ^ 0xFF).bit_length()
    if code == 6:
        block, begin = data[begin] + 1, begin + 1
    elif code == 7:
        block, begin = int.from_bytes(data[begin : begin + 2], "big") + 1, begin + 2
    else:
        block = 192 if code == 1 else 576 << (code - 2) if 2 <= code <= 5 else 256 << (code - 8) if code >= 8 else usual
    begin += (0, 1, 2, 2)[max(0, (data[at + 2] & 15) - 11)] if 12 <= data[at + 2] & 15 <= 14 else 0
    if crc8(data[at:begin]) != data[begin]:
        raise ValueError("frame header check sum differs")
    return block, begin + 1


def frame_table(stream: bytes) -> tuple[dict, list[tuple[int, int, int]]]:
    """The stream's description and ``sample, begin, end`` of its frames, from the seek points.

    Where the table is not complete, the place of a frame that no point names is searched by its header's check sum and its number.
    """
    info, at = parse_stream(stream)
    points = info.get("points")
    if not points:
        raise ValueError("no seek points")
    places = [(p[0], at + p[1]) for p in points]
    while places[-1][0] + info["block"] < info["samples"]:
        sample, begin = places[-1]
        wanted = frame_header(sample // info["block"] + 1, min(info["block"], info["samples"] - sample - info["block"]))
        found = stream.find(wanted, begin + 1)
        if found < 0:
            raise ValueError("a frame is missing")
        places.append((sample + info["block"], found))
    ends = [b for _, b in places[1:]] + [len(stream)]
    return info, [(sample, begin, end) for (sample, begin), end in zip(places, ends)]


def decode(streams: list[bytes]) -> list[bytes]:
    """The payloads; ValueError if any check fails."""
    infos, tables, bases, samples = [], [], [], 0
    for stream in streams:
        info, table = frame_table(stream)
        infos.append(info)
        tables.append(table)
        bases.append(samples)
        samples += info["samples"]
    out = np.zeros(samples, np.int8)
    part: list[tuple[bytes, int, int]] = []
    held = 0
    for s, (stream, info) in enumerate(zip(streams, infos)):
        for sample, begin, end in tables[s]:
            part.append((stream[begin:end], bases[s] + sample, info["block"]))
            held += end - begin
            if held >= SEGMENT:
                _decoded(part, out)
                part, held = [], 0
    if part:
        _decoded(part, out)
    payloads = []
    for info, at in zip(infos, bases):
        own = out[at : at + info["samples"]]
        if hashlib.md5(own.tobytes()).digest() != info["md5"]:
            raise ValueError("sample check sum differs")
        payloads.append((own.view(np.uint8) ^ 0x80).tobytes())
    return payloads


def _decoded(frames: list[tuple[bytes, int, int]], into: np.ndarray) -> None:
    """Decodes verified frames ``(bytes, first sample, usual block)`` side by side; their samples are a run of ``into``."""
    buffer = b"".join([f[0] for f in frames])
    data = np.frombuffer(buffer + b"\0" * 16, np.uint8)
    size = np.array([len(f[0]) for f in frames])
    start = np.cumsum(size) - size
    crc = crc16_of(data, start, size - 2)
    if (crc != data[start + size - 2].astype(np.int64) << 8 | data[start + size - 1]).any():
        raise ValueError("frame check sum differs")
    headers = [parse_header(buffer, a, f[2]) for a, f in zip(start.tolist(), frames)]
    base = frames[0][1]
    out = np.zeros(frames[-1][1] - base + headers[-1][0], np.int32)
    side_by_side = []
    for f, (block, body) in enumerate(headers):
        place = frames[f][1] - base
        if place + block > len(out):
            raise ValueError("frames overlap")
        kind = buffer[body]
        if kind == 0x02:
            out[place : place + block] = data[body + 1 : body + 1 + block].view(np.int8)
        elif kind == 0x00:
            out[place : place + block] = data[body + 1 : body + 2].view(np.int8)
        else:
            order = (kind >> 1) - 8 if kind < 0x40 else (kind >> 1) - 31
            head = Bits(buffer[body : body + 1 + order + 4 + 2 * order + 4], 1 + order)
            coefficients, shift = [], 0
            if kind & 1 == 0 and kind >= 0x40:
                precision = head.take(4) + 1
                shift = head.signed(5)
                coefficients = [head.signed(precision) for _ in range(order)]
            if kind & 1 == 0 and shift >= 0 and head.take(6) == 0 and (parameter := head.take(4)) < 15:
                out[place : place + order] = data[body + 1 : body + 1 + order].view(np.int8)
                side_by_side.append((block - order, 8 * body + head.at, parameter, place + order, order, coefficients, shift))
            else:
                out[place : place + block] = decode_subframe(Bits(buffer[body : int(start[f] + size[f])]), block)
    if side_by_side:
        side_by_side.sort(key=lambda x: -x[0])
        count, bit, k, place = (np.array([x[i] for x in side_by_side], np.int64) for i in range(4))
        rice_codes(data, count, bit, k, place, out)
        for order in {len(x[5]) for x in side_by_side if x[5]}:
            predict([x for x in side_by_side if len(x[5]) == order], order, out)
        for n, _, _, at, order, coefficients, _ in side_by_side:
            if coefficients or order == 0:
                continue
            if order == 1:
                out[at - 1 : at + n] = np.cumsum(out[at - 1 : at + n])
            elif order == 2:
                first = np.cumsum(np.r_[out[at - 1] - out[at - 2], out[at : at + n]])
                out[at : at + n] = out[at - 1] + np.cumsum(first[1:])
            else:
                out[at - order : at + n] = restore(0, out[at - order : at].tolist(), out[at : at + n].tolist(), [], 0)
    into[base : base + len(out)] = out.astype(np.int8)


def predict(frames: list[tuple], order: int, out: np.ndarray) -> None:
    """Adds the linear predictions of all frames side by side: step t gives every frame's t-th sample; counts fall from frame to frame."""
    count, place, shift = (np.array([x[i] for x in frames], np.int64) for i in (0, 3, 6))
    table = np.array([x[5] for x in frames], np.int64)
    back = place[:, None] - 1 - np.arange(order)
    alive = len(count) - np.searchsorted(count[::-1], np.arange(1, count[0] + 1), side="left")
    for t, m in enumerate(alive.tolist()):
        guess = (out[back[:m] + t] * table[:m]).sum(1) >> shift[:m]
        out[place[:m] + t] += guess.astype(np.int32)


_lead = np.r_[16, 15 - np.floor(np.log2(np.arange(1, 65536))).astype(np.int64)].astype(np.int64)


def rice_codes(data: np.ndarray, count: np.ndarray, bit: np.ndarray, k: np.ndarray, place: np.ndarray, out: np.ndarray) -> None:
    """Reads the Rice codes of all frames side by side; ``count`` falls from frame to frame."""
    words = np.zeros(len(data), np.uint32)
    padded = np.r_[data, np.zeros(4, np.uint8)].astype(np.uint32)
    for j in range(4):
        words |= padded[j : j + len(data)] << np.uint32(24 - 8 * j)
    words = words.astype(np.int64)
    at = bit.copy()
    mask = (1 << k) - 1
    alive = len(count) - np.searchsorted(count[::-1], np.arange(1, count[0] + 1), side="left")
    for t, m in enumerate(alive):
        p = at[:m]
        head = words[p >> 3] >> (16 - (p & 7)) & 0xFFFF
        q = _lead[head]
        if (q == 16).any():
            q = q.copy()
            more = np.flatnonzero(q == 16)
            while len(more):
                far = p[more] + q[more]
                lead = _lead[words[far >> 3] >> (16 - (far & 7)) & 0xFFFF]
                q[more] += lead
                more = more[lead == 16]
        p = p + q + 1
        kk = k[:m]
        u = q << kk | words[p >> 3] >> (32 - (p & 7) - kk) & mask[:m]
        at[:m] = p + kk
        out[place[:m] + t] = u >> 1 ^ -(u & 1)


def blocks(stream: bytes, sample: int, n: int) -> bytes:
    """PCM samples ``sample .. sample+n`` by seeking: only the frames that hold them are read."""
    info, table = frame_table(stream)
    wanted = [(first, begin, end) for first, begin, end in table if first < sample + n and first + info["block"] > sample]
    if not wanted:
        return b""
    base, last = wanted[0][0], min(info["samples"], wanted[-1][0] + info["block"])
    out = np.zeros(last - base, np.int8)
    _decoded([(stream[begin:end], first - base, info["block"]) for first, begin, end in wanted], out)
    return (out.view(np.uint8) ^ 0x80).tobytes()[max(0, sample - base) : max(0, sample + n - base)]


def pcm_blocks(stored: DataFrame, id_col: str = "doc_id", media_col: str = "media", frames: int = 16) -> DataFrame:
    """``id_col, sample_offset, n_samples, pcm``: the samples of each stream in blocks of whole verified frames, seekable by their offset.

    A null stream has no blocks; a stream that fails a check raises.
    """
    source = stored.select(F.col(id_col), F.col(media_col)).filter(F.col(media_col).isNotNull())
    kinds = (("sample_offset", T.LongType()), ("n_samples", T.LongType()), ("pcm", T.BinaryType()))
    schema = T.StructType([source.schema[0], *(T.StructField(n, k, False) for n, k in kinds)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches):
            for i in range(batch.num_rows):
                stream = batch.column(1)[i].as_py()
                info, table = frame_table(stream)
                digest = hashlib.md5()
                for at in range(0, len(table), frames):
                    some = table[at : at + frames]
                    end = min(info["samples"], some[-1][0] + info["block"])
                    out = np.zeros(end - some[0][0], np.int8)
                    _decoded([(stream[a:b], first - some[0][0], info["block"]) for first, a, b in some], out)
                    digest.update(out.tobytes())
                    pcm = (out.view(np.uint8) ^ 0x80).tobytes()
                    yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, 1), pa.array([some[0][0]], pa.int64()), pa.array([len(pcm)], pa.int64()), pa.array([pcm], pa.binary())], names=schema.names)
                if digest.digest() != info["md5"]:
                    raise ValueError("sample check sum differs")

    return source.mapInArrow(run, schema)


def padded(raw: bytes) -> bytes:
    return raw + b"\0" * (UNIT - len(raw) % UNIT if len(raw) % UNIT or not raw else 0)


def media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_stream: bool = False, lpc_order: int = LPC_ORDER) -> DataFrame:
    """Stores each text as a FLAC stream, decodes it and describes what was read back.

    ``keep_stream`` adds the stream itself as ``media``.
    """
    source = texts_of(docs, id_col, text_col)
    names = ["n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
    kinds = [T.LongType(), T.LongType(), T.StringType(), T.LongType(), T.LongType(), T.StringType(), T.StringType()]
    fields = [source.schema[0], *(T.StructField(n, k, False) for n, k in zip(names, kinds))]
    schema = T.StructType([*fields, T.StructField("media", T.BinaryType(), False)] if keep_stream else fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches):
            raw = [text.encode() for text in batch.column(1).to_pylist()]
            streams = encode([padded(r) for r in raw], lpc_order)
            back = decode(streams)
            columns = [
                pa.array([len(r) for r in raw], pa.int64()),
                pa.array([len(p) for p in back], pa.int64()),
                pa.array([hashlib.sha256(p).hexdigest() for p in back]),
                pa.array([zlib.crc32(p[-UNIT:]) for p in back], pa.int64()),
                pa.array([len(s) for s in streams], pa.int64()),
                pa.array([hashlib.sha256(s).hexdigest() for s in streams]),
                pa.array(features(back)),
            ]
            if keep_stream:
                columns.append(pa.array(streams, pa.binary()))
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=schema.names)

    return source.mapInArrow(run, schema)


def features(payloads: list[bytes]) -> list[str]:
    """Peak, energy and zero crossings of the samples, as integers."""
    x = np.frombuffer(b"".join(payloads), np.uint8).astype(np.int64) - 128
    at = np.cumsum([0, *(len(p) for p in payloads[:-1])])
    energy = np.add.reduceat(x * x, at)
    peak = np.maximum.reduceat(np.abs(x), at)
    turn = np.r_[False, (x[1:] < 0) != (x[:-1] < 0)]
    turn[at] = False
    crossings = np.add.reduceat(turn.astype(np.int64), at)
    return [f"peak={p};energy={e};crossings={c}" for p, e, c in zip(peak.tolist(), energy.tolist(), crossings.tolist())]
