"""FLAC media columns: lossless 8-bit mono streams, written and read with numpy.

Frames have 576 samples.  All frames of a batch are worked on side by side, so
the sequential parts of the format (Rice codes, linear prediction) become loops
over the 576 sample positions whose steps treat thousands of frames at once.
The seek table names every frame's first sample and byte offset, which lets a
reader start anywhere and lets ours start everywhere.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestbag.llm.arrow import as_bytes, by_size, own_name, pieces

BLOCK = 576
RATE = 8000
#: Bits of a quantised predictor coefficient, and the binary point in it.
PRECISION, SHIFT = 12, 9


class FlacError(ValueError):
    """A stream that breaks the format, or whose checksums do not agree."""


# --- checksums --------------------------------------------------------------


def _crc_table(poly: int, bits: int, width: int) -> np.ndarray:
    """CRC registers after ``width`` bits of every value, MSB first."""
    x = np.arange(1 << width, dtype=np.uint32) << max(0, bits - width)
    top, mask = 1 << (bits - 1), (1 << bits) - 1
    for _ in range(width):
        x = np.where(x & top, (x << 1) ^ poly, x << 1) & mask
    return x.astype(np.uint16)


_CRC8 = _crc_table(0x07, 8, 8).astype(np.uint8)
_CRC16 = _crc_table(0x8005, 16, 16)


def crc8(raw: bytes) -> int:
    c = 0
    for b in raw:
        c = int(_CRC8[c ^ b])
    return c


def crc16_many(frames: list[bytes]) -> np.ndarray:
    """CRC-16 of each frame; zero bytes in front don't change a register that starts at zero."""
    if not frames:
        return np.empty(0, np.uint16)
    width = -(-max(map(len, frames)) // 2) * 2
    words = np.frombuffer(b"".join(f.rjust(width, b"\0") for f in frames), ">u2").reshape(len(frames), -1).T.astype(np.uint16)
    c = np.zeros(len(frames), np.uint16)
    for w in np.ascontiguousarray(words):
        c = _CRC16[c ^ w]
    return c


# --- encoding ---------------------------------------------------------------


def _utf8_number(n: int) -> bytes:
    """Frame numbers are coded as UTF-8 extended to 36 bits."""
    if n < 0x80:
        return bytes([n])
    more = []
    limit = 0x20
    while True:
        more.append(0x80 | n & 0x3F)
        n >>= 6
        if n < limit:
            break
        limit >>= 1
    lead = (0xFF00 >> (len(more) + 1)) & 0xFF
    return bytes([lead | n, *reversed(more)])


def _header(number: int) -> bytes:
    raw = b"\xff\xf8\x24\x02" + _utf8_number(number)  # fixed blocking, 576 samples, 8 kHz, mono, 8 bits
    return raw + bytes([crc8(raw)])


def _levinson(samples: np.ndarray, order: int) -> np.ndarray:
    """(frames, order) quantised predictors from autocorrelations."""
    x = samples.astype(np.float32)
    n = x.shape[1]
    r = np.stack([np.einsum("ij,ij->i", x[:, : n - j], x[:, j:]) for j in range(order + 1)], axis=1).astype(np.float64)
    a = np.zeros((len(x), order))
    err = np.maximum(r[:, 0], 1.0)
    for i in range(order):
        k = (r[:, i + 1] - (a[:, :i] * r[:, i:0:-1]).sum(1)) / err
        head = a[:, :i] - k[:, None] * a[:, :i][:, ::-1]
        a[:, :i], a[:, i] = head, k
        err = np.maximum(err * (1 - k * k), 1.0)
    top = (1 << (PRECISION - 1)) - 1
    return np.clip(np.rint(a * (1 << SHIFT)), -top, top).astype(np.int32)


def _zigzag(r: np.ndarray) -> np.ndarray:
    return (r << 1) ^ (r >> 31)


def _bits_of(values: np.ndarray, width: int) -> np.ndarray:
    """(rows, width) bits of non-negative values, highest first."""
    return ((values[:, None] >> np.arange(width - 1, -1, -1)) & 1).astype(np.uint8)


def encode_blocks(blocks: np.ndarray, numbers: list[int], order: int = 2) -> list[bytes]:
    """One frame for each row of ``blocks`` (unsigned bytes, 576 a row).

    Each frame takes the cheapest of: a constant, the fixed predictors of order
    0 to 2, and a linear predictor of ``order``.
    """
    s = (blocks ^ 0x80).view(np.int8).astype(np.int32)
    n = len(s)
    constant = (blocks == blocks[:, :1]).all(1)
    q = _levinson(s, order)
    predicted = sum(q[:, j : j + 1] * s[:, order - 1 - j : BLOCK - 1 - j] for j in range(order)) >> SHIFT
    choices = [(0, s), (1, s[:, 1:] - s[:, :-1]), (2, s[:, 2:] - 2 * s[:, 1:-1] + s[:, :-2]), (order, s[:, order:] - predicted)]
    costs, params = [], []
    for c, (warm, r) in enumerate(choices):
        total = np.abs(r).sum(1) * 2.0
        k = np.clip(np.floor(np.log2(np.maximum(total / r.shape[1], 1) * 0.85)), 0, 14).astype(np.int32)
        costs.append(r.shape[1] * (k + 1) + total / (1 << k) - r.shape[1] * 0.5 + 8 * warm + (9 + PRECISION * order if c == 3 else 0))
        params.append(k)
    choice = np.argmin(np.stack(costs), axis=0)
    rice = np.stack(params)[choice, np.arange(n)]
    body: list[bytes] = [b""] * n
    for i in np.flatnonzero(constant):
        body[i] = bytes([0, int(blocks[i, 0]) ^ 0x80])
    for c, (warm, r) in enumerate(choices):
        for k in np.unique(rice[(choice == c) & ~constant]):
            rows = np.flatnonzero((choice == c) & ~constant & (rice == k))
            k = int(k)
            kind = 32 + order - 1 if c == 3 else 8 + warm
            head = [np.repeat(_bits_of(np.array([kind << 1]), 8), len(rows), axis=0)]
            head += [_bits_of(s[rows, j] & 0xFF, 8) for j in range(warm)]
            if c == 3:
                head.append(np.repeat(np.concatenate((_bits_of(np.array([PRECISION - 1]), 4), _bits_of(np.array([SHIFT]), 5)), axis=1), len(rows), axis=0))
                head += [_bits_of(q[rows, j] & ((1 << PRECISION) - 1), PRECISION) for j in range(order)]
            head.append(np.repeat(np.concatenate((np.zeros((1, 6), np.uint8), _bits_of(np.array([k]), 4)), axis=1), len(rows), axis=0))
            head = np.concatenate(head, axis=1)
            u = _zigzag(r[rows])
            high = u >> k
            length = high + (k + 1)
            sizes = -(-(head.shape[1] + length.sum(1)) // 8)
            starts = np.concatenate(([0], np.cumsum(sizes)))
            bits = np.zeros(8 * starts[-1], np.uint8)
            at = 8 * starts[:-1]
            for j in range(head.shape[1]):
                bits[at + j] = head[:, j]
            stop = np.cumsum(length, axis=1)
            stop += (at + head.shape[1] - k - 1)[:, None]  # where each code's unary part ends
            bits[stop] = 1
            for j in range(k):
                bits[stop + (1 + j)] = (u >> (k - 1 - j)) & 1
            packed = np.packbits(bits).tobytes()
            for i, a, b in zip(rows.tolist(), starts[:-1].tolist(), starts[1:].tolist()):
                body[i] = packed[a:b]
    frames = [_header(m) + b for m, b in zip(numbers, body)]
    return [f + struct.pack(">H", int(c)) for f, c in zip(frames, crc16_many(frames))]


def _stream(payload: bytes, frames: list[bytes]) -> bytes:
    sizes = [len(f) for f in frames]
    total = len(payload)
    info = struct.pack(">HH", BLOCK, BLOCK) + min(sizes).to_bytes(3, "big") + max(sizes).to_bytes(3, "big")
    info += ((RATE << 44) | (0 << 41) | (7 << 36) | total).to_bytes(8, "big")
    info += hashlib.md5((np.frombuffer(payload, np.uint8) ^ 0x80).tobytes()).digest()
    seek, at = [], 0
    for i, n in enumerate(sizes):
        seek.append(struct.pack(">QQH", i * BLOCK, at, BLOCK))
        at += n
    parts, points = [], 0xFFFFFF // 18
    for a in range(0, len(seek), points):
        parts.append(b"".join(seek[a : a + points]))
    out = b"fLaC" + bytes([0x80 if not parts else 0]) + len(info).to_bytes(3, "big") + info
    for i, p in enumerate(parts):
        out += bytes([3 | (0x80 if i == len(parts) - 1 else 0)]) + len(p).to_bytes(3, "big") + p
    return out + b"".join(frames)


def padded(raw: bytes, block: int = BLOCK, fill: int = 255) -> bytes:
    """``raw`` with bytes ``fill`` behind, up to a positive multiple of ``block``."""
    return raw.ljust(max(1, -(-len(raw) // block)) * block, bytes([fill]))


def encode_streams(payloads: list[bytes], frames_at_once: int = 3072) -> list[bytes]:
    """A FLAC stream for each payload (each a positive multiple of 576 bytes)."""
    owner = [i for i, p in enumerate(payloads) for _ in range(len(p) // BLOCK)]
    numbers = [j for p in payloads for j in range(len(p) // BLOCK)]
    blocks = np.frombuffer(b"".join(payloads), np.uint8).reshape(-1, BLOCK)
    frames: list[list[bytes]] = [[] for _ in payloads]
    for a in range(0, len(owner), frames_at_once):
        for i, f in zip(owner[a : a + frames_at_once], encode_blocks(blocks[a : a + frames_at_once], numbers[a : a + frames_at_once])):
            frames[i].append(f)
    return [_stream(p, f) for p, f in zip(payloads, frames)]


# --- decoding ---------------------------------------------------------------


def metadata(stream: bytes) -> tuple[dict, list[tuple[int, int, int]], int]:
    """Stream info, seek points (sample, offset, samples) and where the frames begin."""
    if stream[:4] != b"fLaC":
        raise FlacError("no stream marker")
    at, last, info, points = 4, False, None, []
    while not last:
        if at + 4 > len(stream):
            raise FlacError("metadata ends early")
        kind, size = stream[at] & 0x7F, int.from_bytes(stream[at + 1 : at + 4], "big")
        last = bool(stream[at] & 0x80)
        body = stream[at + 4 : at + 4 + size]
        if kind == 0:
            packed = int.from_bytes(body[10:18], "big")
            info = {"block": struct.unpack(">HH", body[:4]), "rate": packed >> 44, "channels": (packed >> 41 & 7) + 1, "bits": (packed >> 36 & 31) + 1, "samples": packed & (1 << 36) - 1, "md5": body[18:34]}
        elif kind == 3:
            points += [p for p in struct.iter_unpack(">QQH", body) if p[0] != (1 << 64) - 1]
        at += 4 + size
    if info is None:
        raise FlacError("no stream info")
    if info["channels"] != 1 or info["bits"] != 8:
        raise FlacError("only 8-bit mono is stored in media columns")
    return info, points, at


_BLOCK_SIZES = {1: 192, **{2 + i: 576 << i for i in range(4)}, **{8 + i: 256 << i for i in range(8)}}


def _frame_header(raw: bytes) -> tuple[int, int, int]:
    """(block size, number, header length); verifies the header's checksum."""
    if len(raw) < 6 or raw[0] != 0xFF or raw[1] & 0xFE != 0xF8:
        raise FlacError("no frame sync")
    size_code, at, lead = raw[2] >> 4, 4, raw[4]
    more = 0 if lead < 0x80 else next((i for i in range(1, 7) if not lead << (i + 1) & 0x80), 7) if lead >= 0xC0 else -1
    if more < 0:
        raise FlacError("bad frame number")
    number = lead if not more else lead & (0x7F >> (more + 1))
    for b in raw[5 : 5 + more]:
        number = number << 6 | b & 0x3F
    at = 5 + more
    if size_code in _BLOCK_SIZES:
        block = _BLOCK_SIZES[size_code]
    elif size_code in (6, 7):
        n = size_code - 5
        block, at = int.from_bytes(raw[at : at + n], "big") + 1, at + n
    else:
        raise FlacError("reserved block size")
    at += {12: 1, 13: 2, 14: 2}.get(raw[2] & 15, 0)
    if crc8(raw[:at]) != raw[at]:
        raise FlacError("a frame header's checksum is wrong")
    return block, number, at + 1


class _Bits:
    """Big-endian windows over frames laid end to end, read at one bit position a frame."""

    def __init__(self, frames: list[bytes]):
        flat = np.frombuffer(b"".join(frames) + bytes(8), np.uint8).astype(np.uint32)
        self.window = (flat[:-3] << 24) | (flat[1:-2] << 16) | (flat[2:-1] << 8) | flat[3:]
        self.at = 8 * np.concatenate(([0], np.cumsum([len(f) for f in frames])[:-1])).astype(np.int64)
        self.end = len(self.window) * 8 - 40

    def take(self, n: int) -> np.ndarray:
        """Unsigned values of ``n`` <= 24 bits."""
        if not n:
            return np.zeros(len(self.at), np.int32)
        w = self.window[self.at >> 3] << (self.at & 7).astype(np.uint32)
        self.at = self.at + n
        return (w >> np.uint32(32 - n)).astype(np.int32)

    def signed(self, n: int) -> np.ndarray:
        x = self.take(n)
        return x - ((x >> (n - 1)) << n)


_ZEROS = np.full(1 << 16, 16, np.int64)
for _i in range(16):
    _ZEROS[1 << _i : 2 << _i] = 15 - _i


def _rice_run(bits: _Bits, k: np.ndarray, out: np.ndarray) -> None:
    """Fill the rows of ``out`` with one Rice-coded residual of every frame each; ``k`` is each frame's parameter."""
    window, at, last = bits.window, bits.at, len(bits.window) - 1
    down = (32 - k).astype(np.uint32)
    none = k == 0
    any_none = bool(none.any())
    k = k.astype(np.int64)
    k32 = k.astype(np.int32)
    for i in range(len(out)):
        high = _ZEROS[(window[at >> 3] << (at & 7).astype(np.uint32)) >> np.uint32(16)]
        if (high == 16).any():
            run = np.flatnonzero(high == 16)
            while len(run):
                p = at[run] + high[run]
                if (p >> 3 > last).any() or (high[run] > 1 << 20).any():
                    raise FlacError("a residual runs past its frame")
                z = _ZEROS[(window[p >> 3] << (p & 7).astype(np.uint32)) >> np.uint32(16)]
                high[run] += z
                run = run[z == 16]
        at = at + (high + 1)
        if int(at.max()) >> 3 > last:
            raise FlacError("a residual runs past its frame")
        w = window[at >> 3] << (at & 7).astype(np.uint32)
        low = (w >> np.minimum(down, 31)).astype(np.int32)
        if any_none:
            low[none] = 0
        u = (high.astype(np.int32) << k32) | low
        out[i] = (u >> 1) ^ -(u & 1)
        at = at + k
    bits.at = at


def _residuals(bits: _Bits, block: int, order: int, n: int) -> np.ndarray:
    """(block - order, frames) residuals; frames of different partition orders are rejoined."""
    method, parts = bits.take(2), bits.take(4)
    if (method > 1).any():
        raise FlacError("reserved residual method")
    out = np.empty((block - order, n), np.int32)
    start = bits.at
    ended = start.copy()
    for m, p in sorted(set(zip(method.tolist(), parts.tolist()))):
        rows = np.flatnonzero((method == m) & (parts == p))
        bits.at = start[rows]
        own = np.empty((block - order, len(rows)), np.int32)
        a = 0
        for i in range(1 << p):
            b = a + (block >> p) - (order if i == 0 else 0)
            k = bits.take(5 if m else 4)
            if (k == (31 if m else 15)).any():  # raw values instead of codes
                for j in range(len(rows)):
                    one = _Bits.__new__(_Bits)
                    one.window, one.at = bits.window, bits.at[j : j + 1]
                    if k[j] == (31 if m else 15):
                        width = int(one.take(5)[0])
                        for c in range(a, b):
                            own[c, j] = one.signed(width)[0] if width else 0
                    else:
                        part = np.empty((b - a, 1), np.int32)
                        _rice_run(one, k[j : j + 1], part)
                        own[a:b, j] = part[:, 0]
                    bits.at[j] = one.at[0]
            else:
                _rice_run(bits, k, own[a:b])
            a = b
        out[:, rows] = own
        ended[rows] = bits.at
    bits.at = ended
    return out


def _predict(kind: int, order: int, bits: _Bits, block: int, n: int) -> np.ndarray:
    """(block, frames) samples of fixed (kind 8) or linear (kind 32) predictor subframes."""
    s = np.empty((block, n), np.int32)
    for j in range(order):
        s[j] = bits.signed(8)
    if kind == 8:
        s[order:] = _residuals(bits, block, order, n)
        diffs = [s[:order].copy()]
        for _ in range(order):
            diffs.append(np.diff(diffs[-1], axis=0))
        run = s[order:]
        for level in range(order - 1, -1, -1):  # each sum undoes one difference
            run = np.cumsum(run, axis=0, dtype=np.int32) + diffs[level][-1]
        s[order:] = run
        return s
    precision, shift = bits.take(4) + 1, bits.signed(5)
    if (precision == 16).any() or (shift < 0).any():
        raise FlacError("reserved predictor precision")
    q = np.empty((order, n), np.int32)
    start = bits.at
    for w in np.unique(precision):
        rows = np.flatnonzero(precision == w)
        bits.at = start[rows]
        for j in range(order):
            q[j, rows] = bits.signed(int(w))
    bits.at = start + order * precision
    r = _residuals(bits, block, order, n)
    for i in range(order, block):
        sum_ = q[0] * s[i - 1]
        for j in range(1, order):
            sum_ += q[j] * s[i - 1 - j]
        s[i] = r[i - order] + (sum_ >> shift)
    return s


def decode_frames(frames: list[bytes], verify: bool = True) -> list[tuple[int, bytes]]:
    """(frame number, samples as unsigned bytes) of whole frames; checks both checksums of each."""
    if verify:
        stored = np.array([int.from_bytes(f[-2:], "big") for f in frames], np.uint16)
        if (crc16_many([f[:-2] for f in frames]) != stored).any():
            raise FlacError("a frame's checksum is wrong")
    groups: dict[tuple[int, int], list[int]] = {}
    heads = []
    for i, f in enumerate(frames):
        block, number, at = _frame_header(f)
        heads.append((block, number, at))
        groups.setdefault((block, f[at]), []).append(i)
    out: list[tuple[int, bytes]] = [(0, b"")] * len(frames)
    for (block, code), rows in groups.items():
        if code & 0x81:
            raise FlacError("wasted bits or a bad subframe are not supported at 8 bits")
        kind = code >> 1
        bodies = [frames[i][heads[i][2] + 1 :] for i in rows]
        if kind == 0:
            samples = np.repeat(np.array([[b[0]] for b in bodies], np.uint8), block, axis=1) ^ 0x80
        elif kind == 1:
            samples = np.array([np.frombuffer(b[:block], np.uint8) for b in bodies]) ^ 0x80
        else:
            base, order = (8, kind - 8) if 8 <= kind <= 12 else (32, kind - 31) if kind >= 32 else (0, 0)
            if not base:
                raise FlacError("reserved subframe type")
            s = _predict(base, order, _Bits(bodies), block, len(rows))
            if s.size and (s.min() < -128 or s.max() > 127):
                raise FlacError("a sample leaves 8 bits")
            samples = s.T.astype(np.int8).view(np.uint8) ^ 0x80
        flat, n = np.ascontiguousarray(samples).tobytes(), samples.shape[1]
        for j, i in enumerate(rows):
            out[i] = (heads[i][1], flat[j * n : (j + 1) * n])
    return out


def split_frames(stream: bytes) -> tuple[dict, list[bytes]]:
    """Stream info and the frames, found by the seek table or else by sync codes and checksums."""
    info, points, begin = metadata(stream)
    offsets = [begin + p[1] for p in points]
    if points and sum(p[2] for p in points) == info["samples"] and offsets[0] == begin:
        return info, [stream[a:b] for a, b in zip(offsets, [*offsets[1:], len(stream)])]
    frames, a = [], begin
    while a < len(stream):
        _frame_header(stream[a:])
        b = a + 6
        while True:
            b = stream.find(b"\xff", b + 1)
            b = len(stream) if b < 0 else b
            if b == len(stream) or stream[b + 1 : b + 2] in (b"\xf8", b"\xf9"):
                if int(crc16_many([stream[a : b - 2]])[0]) == int.from_bytes(stream[b - 2 : b], "big"):
                    break
                if b == len(stream):
                    raise FlacError("a frame's checksum is wrong")
        frames.append(stream[a:b])
        a = b
    return info, frames


def decode_streams(streams: list[bytes], frames_at_once: int = 3072) -> list[bytes]:
    """The samples of each stream, all checksums and the MD5 of the samples verified."""
    infos, frames, owner = [], [], []
    for i, s in enumerate(streams):
        info, own = split_frames(s)
        infos.append(info)
        frames += own
        owner += [i] * len(own)
    parts: list[list[bytes]] = [[] for _ in streams]
    for a in range(0, len(frames), frames_at_once):
        for i, (number, samples) in zip(owner[a : a + frames_at_once], decode_frames(frames[a : a + frames_at_once])):
            if number != len(parts[i]):
                raise FlacError("frames are out of order")
            parts[i].append(samples)
    out = [b"".join(p) for p in parts]
    for info, pcm in zip(infos, out):
        if len(pcm) != info["samples"] or any(info["md5"]) and hashlib.md5((np.frombuffer(pcm, np.uint8) ^ 0x80).tobytes()).digest() != info["md5"]:
            raise FlacError("the samples differ from the stream's digest")
    return out


def read_samples(stream: bytes, first: int, count: int) -> bytes:
    """Samples [first, first + count), decoding only the frames that hold them."""
    info, points, begin = metadata(stream)
    if not points:
        return decode_streams([stream])[0][first : first + count]
    ends = [begin + p[1] for p in points[1:]] + [len(stream)]
    want = [(p, e) for p, e in zip(points, ends) if p[0] < first + count and p[0] + p[2] > first]
    if not want:
        return b""
    pcm = b"".join(x for _, x in decode_frames([stream[begin + p[1] : e] for p, e in want]))
    skip = first - want[0][0][0]
    return pcm[skip : skip + count]


# --- columns ----------------------------------------------------------------


def encode_column(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, n_bytes long, media binary): each whole text as a FLAC stream.

    The UTF-8 bytes are padded with 255 to a positive multiple of 576; null
    texts count as empty (one block of padding).  Null and repeated ids are
    kept; other columns are not read; an empty table gives an empty result.  An
    output column that would be called like ``id_col`` gets an underscore behind.
    """
    names = [id_col, own_name([id_col], "n_bytes"), own_name([id_col], "media")]
    schema = T.StructType([T.StructField(n, t) for n, t in zip(names, (docs.schema[id_col].dataType, T.LongType(), T.BinaryType()))])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            texts = as_bytes(batch.column(1))
            for a, b in by_size(texts, 4 << 20):
                media = encode_streams([padded(t) for t in texts[a:b]])
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array([len(t) for t in texts[a:b]], pa.int64()), pa.array(media, pa.binary())], names=names)

    return docs.select(F.col(id_col).alias("c0"), F.col(text_col).alias("c1")).mapInArrow(run, schema)


_BLOCK_OF_SAMPLES = pa.struct([("first_sample", pa.int64()), ("n_samples", pa.int64()), ("pcm", pa.binary())])


def decode_blocks(media: DataFrame, media_col: str = "media", *, samples_in_block: int = 1 << 16) -> DataFrame:
    """All other columns of ``media``, with ``blocks`` and ``feature``.

    ``blocks`` are the stream's samples, array<struct<first_sample long,
    n_samples long, pcm binary>> in order: unsigned 8-bit, each block with the
    offset of its first sample, so a reader may seek to any.  ``feature`` is
    ``feature_of`` the whole.  Columns with these names are replaced; a null
    stream gives nulls, a damaged one raises FlacError; repeated rows and nulls
    elsewhere are kept; an empty table gives an empty result.
    """
    kept = [c for c in media.columns if c not in ("blocks", "feature")]
    block = T.StructType([T.StructField("first_sample", T.LongType()), T.StructField("n_samples", T.LongType()), T.StructField("pcm", T.BinaryType())])
    schema = T.StructType([*(media.schema[c] for c in kept), T.StructField("blocks", T.ArrayType(block)), T.StructField("feature", T.StringType())])
    where = kept.index(media_col)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            streams = batch.column(where).to_pylist()
            for a, b in by_size([s or b"" for s in streams], 4 << 20):
                rows = [i for i in range(a, b) if streams[i] is not None]
                blocks: list[list[dict] | None] = [None] * (b - a)
                features: list[str | None] = [None] * (b - a)
                for i, pcm in zip(rows, decode_streams([streams[i] for i in rows])):
                    cut = [pcm[x : x + samples_in_block] for x in range(0, len(pcm), samples_in_block)]
                    blocks[i - a] = [{"first_sample": n * samples_in_block, "n_samples": len(x), "pcm": x} for n, x in enumerate(cut)]
                    features[i - a] = feature_of(pcm)
                yield pa.RecordBatch.from_arrays([*batch.slice(a, b - a).columns, pa.array(blocks, pa.list_(_BLOCK_OF_SAMPLES)), pa.array(features, pa.string())], names=schema.names)

    return media.select(kept).mapInArrow(run, schema)


def decode_column(media: DataFrame, id_col: str = "doc_id", media_col: str = "media", *, samples_in_block: int = 1 << 16) -> DataFrame:
    """(id_col, first_sample long, n_samples long, pcm binary): a row for each block of ``decode_blocks``.

    A null stream gives no blocks.  An output column that would be called like
    ``id_col`` gets an underscore behind.
    """
    read = decode_blocks(media.select(F.col(id_col).alias("c0"), F.col(media_col).alias("c1")), "c1", samples_in_block=samples_in_block)
    block = read.select("c0", F.explode("blocks").alias("b"))
    return block.select(F.col("c0").alias(id_col), *(F.col(f"b.{n}").alias(own_name([id_col], n)) for n in ("first_sample", "n_samples", "pcm")))


def feature_of(pcm: bytes) -> str:
    """Level, loudness, peak and zero-crossing rate of the samples around 128."""
    x = (np.frombuffer(pcm, np.uint8) ^ 0x80).view(np.int8)
    wide = x.astype(np.int64)
    crossings = int(np.count_nonzero((x[1:] < 0) != (x[:-1] < 0)))
    return f"mean={wide.sum() / len(x):.4f};rms={np.sqrt((wide * wide).sum() / len(x)):.4f};peak={int(np.abs(wide).max())};zcr={crossings / len(x):.5f}"
