"""Codecs the segment store is compared with: each encodes a run of doubles to bytes and decodes it again.

``CODECS[name] = (encode, decode)``.  Lossless ones give the values back; the others stay inside the bound they are given.
Used through ``codec_sizes`` (one Arrow pass over chunks) or directly on arrays.
"""

from __future__ import annotations

import heapq
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import ErrorBound

M64 = (1 << 64) - 1


class Bits:
    def __init__(self):
        self.value, self.n, self.out = 0, 0, bytearray()

    def put(self, x: int, width: int) -> None:
        self.value = (self.value << width) | (x & ((1 << width) - 1))
        self.n += width
        while self.n >= 8:
            self.n -= 8
            self.out.append(self.value >> self.n & 255)
        self.value &= (1 << self.n) - 1

    def bytes(self) -> bytes:
        return bytes(self.out) + (bytes([self.value << (8 - self.n) & 255]) if self.n else b"")


class Reader:
    def __init__(self, data: bytes):
        self.data, self.at = data, 0

    def get(self, width: int) -> int:
        first, last = self.at >> 3, (self.at + width + 7) >> 3
        x = int.from_bytes(self.data[first:last], "big") >> (last * 8 - self.at - width)
        self.at += width
        return x & ((1 << width) - 1)


def zigzag(x: np.ndarray) -> np.ndarray:
    x = np.asarray(x, np.int64)
    return ((x << 1) ^ (x >> 63)).view(np.uint64)


def unzigzag(u: np.ndarray) -> np.ndarray:
    u = np.asarray(u, np.uint64)
    return (u >> np.uint64(1)).view(np.int64) ^ -(u & np.uint64(1)).view(np.int64)


def varint(values) -> bytes:
    out = bytearray()
    for x in values:
        x = int(x)
        while x > 127:
            out.append(x & 127 | 128)
            x >>= 7
        out.append(x)
    return bytes(out)


def unvarint(data: bytes) -> list[int]:
    out, x, shift = [], 0, 0
    for b in data:
        x |= (b & 127) << shift
        shift += 7
        if b < 128:
            out.append(x)
            x = shift = 0
    return out


# general purpose ---------------------------------------------------------------------------------


def _general(codec: str):
    def enc(v):
        raw = np.asarray(v, np.float64).tobytes()
        return struct.pack("<Q", len(raw)) + pa.compress(raw, codec=codec, asbytes=True)

    def dec(data):
        n = struct.unpack("<Q", data[:8])[0]
        return np.frombuffer(pa.decompress(data[8:], decompressed_size=n, codec=codec, asbytes=True), np.float64)

    return enc, dec


# records -----------------------------------------------------------------------------------------


def rle_encode(v):
    v = np.asarray(v, np.float64)
    bits = v.view(np.uint64)
    if not len(v):
        return b""
    cut = np.concatenate([[0], np.flatnonzero(bits[1:] != bits[:-1]) + 1, [len(v)]])
    return b"".join(struct.pack("<dI", v[a], b - a) for a, b in zip(cut[:-1], cut[1:], strict=True))


def rle_decode(data):
    pairs = [struct.unpack_from("<dI", data, i) for i in range(0, len(data), 12)]
    return np.repeat([p[0] for p in pairs], [p[1] for p in pairs]) if pairs else np.empty(0)


def gorilla_encode(v):
    """Each value's bits are XORed with the one before; a window of meaningful bits is reused where it fits."""
    bits = np.asarray(v, np.float64).view(np.uint64).tolist()
    w = Bits()
    w.put(len(bits), 32)
    lead = trail = -1
    for i, x in enumerate(bits):
        if i == 0:
            w.put(x, 64)
            continue
        d = x ^ bits[i - 1]
        if d == 0:
            w.put(0, 1)
            continue
        ld, tr = min(31, 64 - d.bit_length()), (d & -d).bit_length() - 1
        if lead >= 0 and ld >= lead and tr >= trail:
            w.put(2, 2)
            w.put(d >> trail, 64 - lead - trail)
        else:
            lead, trail = ld, tr
            w.put(3, 2)
            w.put(lead, 5)
            w.put(64 - lead - trail - 1, 6)
            w.put(d >> trail, 64 - lead - trail)
    return w.bytes()


def gorilla_decode(data):
    r = Reader(data)
    n, out, x, lead, trail = r.get(32), [], 0, 0, 0
    for i in range(n):
        if i == 0:
            x = r.get(64)
        elif r.get(1):
            if r.get(1):
                lead = r.get(5)
                trail = 64 - lead - (r.get(6) + 1)
            x ^= r.get(64 - lead - trail) << trail
        out.append(x)
    return np.array(out, np.uint64).view(np.float64)


#: How many integers of how many bits a 64-bit word holds, by selector.
SIMPLE8B = ((240, 0), (120, 0), (60, 1), (30, 2), (20, 3), (15, 4), (12, 5), (10, 6), (8, 7), (7, 8), (6, 10), (5, 12), (4, 15), (3, 20), (2, 30), (1, 60))


def simple8b_encode(values) -> bytes:
    xs, i, out = [int(x) for x in values], 0, [struct.pack("<I", len(values))]
    if xs and max(xs) >= 1 << 60:
        raise ValueError("values of 60 bits at most")
    while i < len(xs):
        for sel, (count, width) in enumerate(SIMPLE8B):
            part = xs[i : i + count]
            if (len(part) == count or width) and all(x < (1 << width) for x in part) and (len(part) == count or i + len(part) == len(xs)):
                word = sel << 60
                for j, x in enumerate(part):
                    word |= x << (j * width)
                out.append(struct.pack("<Q", word))
                i += len(part)
                break
    return b"".join(out)


def simple8b_decode(data: bytes) -> list[int]:
    n, out = struct.unpack_from("<I", data)[0], []
    for at in range(4, len(data), 8):
        word = struct.unpack_from("<Q", data, at)[0]
        count, width = SIMPLE8B[word >> 60]
        out += [0] * count if not width else [word >> (j * width) & ((1 << width) - 1) for j in range(count)]
    return out[:n]


def delta2_encode(ints, block: int = 128) -> bytes:
    """Second differences, less their least, packed in blocks of one width."""
    x = np.asarray(ints, np.int64)
    out = [struct.pack("<I", len(x)), x[:2].tobytes()]
    d = np.diff(x, 2) if len(x) > 2 else np.empty(0, np.int64)
    for a in range(0, len(d), block):
        part = d[a : a + block]
        low = int(part.min())
        u = (part - low).astype(np.uint64)
        width = int(u.max()).bit_length()
        w = Bits()
        for y in u.tolist():
            w.put(y, width)
        body = w.bytes()
        out.append(struct.pack("<qBH", low, width, len(part)) + body)
    return b"".join(out)


def delta2_decode(data: bytes) -> np.ndarray:
    n = struct.unpack_from("<I", data)[0]
    head = np.frombuffer(data, np.int64, min(2, n), 4).tolist()
    at, d = 4 + 8 * min(2, n), []
    while at < len(data):
        low, width, count = struct.unpack_from("<qBH", data, at)
        size = (width * count + 7) // 8
        r = Reader(data[at + 11 : at + 11 + size])
        d += [low + (r.get(width) if width else 0) for _ in range(count)]
        at += 11 + size
    if n < 3:
        return np.array(head, np.int64)
    step = np.concatenate([[head[1] - head[0]], head[1] - head[0] + np.cumsum(d)])
    return np.concatenate([[head[0]], head[0] + np.cumsum(step)]).astype(np.int64)


def ts2diff_encode(v) -> bytes:
    return delta2_encode(np.asarray(v, np.float64).view(np.int64) >> 0)


def ts2diff_decode(data: bytes) -> np.ndarray:
    return delta2_decode(data).view(np.float64)


def split_encode(v, digits: int = 2) -> bytes:
    """Integer parts by difference and varint, fractions as scaled integers; values that do not come back are kept whole."""
    v = np.asarray(v, np.float64)
    with np.errstate(all="ignore"):
        scaled = np.rint(v * 10**digits)
        ok = np.isfinite(scaled) & (np.abs(scaled) < 2**52) & (scaled / 10**digits == v) & ~((v == 0) & np.signbit(v))
    s = np.where(ok, scaled, 0).astype(np.int64)
    whole, part = np.floor_divide(s, 10**digits), np.mod(s, 10**digits)
    a = varint(zigzag(np.diff(whole, prepend=0)))
    b = simple8b_encode(part)
    c = varint(np.diff(np.flatnonzero(~ok), prepend=0)) if (~ok).any() else b""
    return struct.pack("<IIIIB", len(v), len(a), len(b), len(c), digits) + a + b + c + v[~ok].tobytes()


def split_decode(data: bytes) -> np.ndarray:
    n, la, lb, lc, digits = struct.unpack_from("<IIIIB", data)
    at = 17
    whole = np.cumsum(unzigzag(np.array(unvarint(data[at : at + la]), np.uint64))) if n else np.empty(0, np.int64)
    part = np.array(simple8b_decode(data[at + la : at + la + lb]), np.int64)
    v = (whole * 10**digits + part) / 10**digits
    if lc:
        bad = np.cumsum(unvarint(data[at + la + lb : at + la + lb + lc]))
        v[bad] = np.frombuffer(data, np.float64, len(bad), at + la + lb + lc)
    return v


def dictionary_encode(v) -> bytes:
    v = np.asarray(v, np.float64)
    bits, codes = np.unique(v.view(np.uint64), return_inverse=True)
    width = max(1, int(len(bits) - 1).bit_length()) if len(bits) else 1
    w = Bits()
    for c in codes.tolist():
        w.put(c, width)
    return struct.pack("<IIB", len(v), len(bits), width) + bits.tobytes() + w.bytes()


def dictionary_decode(data: bytes) -> np.ndarray:
    n, m, width = struct.unpack_from("<IIB", data)
    bits = np.frombuffer(data, np.uint64, m, 9)
    r = Reader(data[9 + 8 * m :])
    return bits[[r.get(width) for _ in range(n)]].view(np.float64) if n else np.empty(0)


def delta_encode(v) -> bytes:
    x = np.asarray(v, np.float64).view(np.int64)
    return varint(zigzag(np.diff(x, prepend=np.int64(0))))


def delta_decode(data: bytes) -> np.ndarray:
    return np.cumsum(unzigzag(np.array(unvarint(data), np.uint64))).view(np.float64) if data else np.empty(0)


# bounded -----------------------------------------------------------------------------------------


def _steps(v: np.ndarray, bound: ErrorBound) -> float:
    """A step on which rounding keeps the bound for every value."""
    finite = np.abs(v[np.isfinite(v) & (v != 0)])
    least = finite.min() if len(finite) else 1.0
    return 2 * bound.eps if bound.kind == "abs" else 2 * least * (1 - 1 / (1 + bound.eps))


def byteplane_encode(v, bound: ErrorBound) -> bytes:
    """Values less their least, scaled to the decimal precision the bound allows, one byte plane after another."""
    v = np.asarray(v, np.float64)
    if not len(v):
        return struct.pack("<IddB", 0, 0.0, 1.0, 0)
    step = 10.0 ** np.floor(np.log10(max(_steps(v, bound), 1e-300)))
    low = float(np.floor(v.min() / step) * step)  # a multiple of the step, so that 0 comes back as 0
    u = np.rint((v - low) / step).astype(np.uint64)
    planes = max(1, (int(u.max()).bit_length() + 7) // 8)
    body = b"".join(((u >> np.uint64(8 * (planes - 1 - i))) & np.uint64(255)).astype(np.uint8).tobytes() for i in range(planes))
    return struct.pack("<IddB", len(v), low, step, planes) + body


def byteplane_decode(data: bytes) -> np.ndarray:
    n, low, step, planes = struct.unpack_from("<IddB", data)
    u = np.zeros(n, np.uint64)
    for i in range(planes):
        u = u << np.uint64(8) | np.frombuffer(data, np.uint8, n, 21 + i * n).astype(np.uint64)
    return low + u * step


def byteplane_filter(data: bytes, const: float) -> np.ndarray:
    """Mask of values above ``const``, plane by plane: only values equal in all planes so far look at the next."""
    n, low, step, planes = struct.unpack_from("<IddB", data)
    c = int(np.floor((const - low) / step)) if n else 0
    if c < 0:
        return np.ones(n, bool)
    if c >= 1 << (8 * planes):
        return np.zeros(n, bool)
    yes, open_ = np.zeros(n, bool), np.arange(n)
    for i in range(planes):
        digit = c >> (8 * (planes - 1 - i)) & 255
        x = np.frombuffer(data, np.uint8, n, 21 + i * n)[open_]
        yes[open_[x > digit]] = True
        open_ = open_[x == digit]
    return yes


def byteplane_sum(data: bytes, mask: np.ndarray | None = None) -> float:
    n, low, step, planes = struct.unpack_from("<IddB", data)
    total, count = 0, n if mask is None else int(mask.sum())
    for i in range(planes):
        x = np.frombuffer(data, np.uint8, n, 21 + i * n)
        total = total * 256 + int((x if mask is None else x[mask]).sum(dtype=np.int64))
    return low * count + total * step


def _huffman(symbols: np.ndarray) -> dict[int, tuple[int, int]]:
    """symbol -> (code, length), canonical."""
    values, counts = np.unique(symbols, return_counts=True)
    if len(values) == 1:
        return {int(values[0]): (0, 1)}
    heap = [(int(c), i, (int(s),)) for i, (s, c) in enumerate(zip(values, counts, strict=True))]
    heapq.heapify(heap)
    length = dict.fromkeys(map(int, values), 0)
    tick = len(heap)
    while len(heap) > 1:
        a, b = heapq.heappop(heap), heapq.heappop(heap)
        for s in a[2] + b[2]:
            length[s] += 1
        heapq.heappush(heap, (a[0] + b[0], tick, a[2] + b[2]))
        tick += 1
    return _canonical(length)


def _canonical(length: dict[int, int]) -> dict[int, tuple[int, int]]:
    code, last, out = 0, 0, {}
    for s, n in sorted(length.items(), key=lambda x: (x[1], x[0])):
        code <<= n - last
        out[s], last = (code, n), n
        code += 1
    return out


def huffman_encode(symbols: np.ndarray) -> bytes:
    if not len(symbols):
        return struct.pack("<II", 0, 0)
    codes = _huffman(symbols)
    w = Bits()
    for s in symbols.tolist():
        w.put(*codes[s])
    return struct.pack("<II", len(symbols), len(codes)) + b"".join(struct.pack("<iB", s, n) for s, (_, n) in sorted(codes.items())) + w.bytes()


def huffman_decode(data: bytes) -> np.ndarray:
    n, m = struct.unpack_from("<II", data)
    back = {(n_, c): s for s, (c, n_) in _canonical(dict(struct.unpack_from("<iB", data, 8 + 5 * i) for i in range(m))).items()}
    r, out = Reader(data[8 + 5 * m :]), []
    for _ in range(n):
        c = k = 0
        while (k, c) not in back:
            c, k = c << 1 | r.get(1), k + 1
        out.append(back[k, c])
    return np.array(out, np.int64)


def _fire(q: np.ndarray, errors: bool) -> np.ndarray:
    """Prediction of the next difference as a learned share of the last: errors from values, or values from errors."""
    out, last, delta, rate = np.empty(len(q), np.int64), 0, 0, 0
    for i, x in enumerate(q.tolist()):
        guess = last + (rate * delta >> 8)
        value = x if errors else guess + x
        e = value - guess
        out[i] = e if errors else value
        rate += (1 if e > 0 else -1 if e < 0 else 0) * (1 if delta > 0 else -1 if delta < 0 else 0)
        rate = max(-256, min(256, rate))
        delta, last = value - last, value
    return out


def sprintz_encode(v, bound: ErrorBound) -> bytes:
    """16-bit quantization over the run's range (wider where the bound needs it), online prediction, Huffman codes."""
    v = np.asarray(v, np.float64)
    if not len(v):
        return struct.pack("<Idd", 0, 0.0, 1.0)
    step = max(_steps(v, bound) * 0.999, 1e-300)
    low = float(np.floor(v.min() / step) * step)  # a multiple of the step, so that 0 comes back as 0
    q = np.rint((v - low) / step).astype(np.int64)
    e = _fire(q, True)
    small = np.abs(e) < 1 << 15
    body = huffman_encode(np.where(small, e, -(1 << 15)))
    rest = e[~small]
    return struct.pack("<IddI", len(v), low, step, len(body)) + body + rest.tobytes()


def sprintz_decode(data: bytes) -> np.ndarray:
    if struct.unpack_from("<I", data)[0] == 0:
        return np.empty(0)
    n, low, step, size = struct.unpack_from("<IddI", data)
    e = huffman_decode(data[24 : 24 + size])
    big = e == -(1 << 15)
    e[big] = np.frombuffer(data[24 + size :], np.int64)
    return low + _fire(e, False) * step


def spline_encode(v, bound: ErrorBound, block: int = 128) -> bytes:
    """Level by level, points halfway between known ones are guessed by a cubic through their neighbours (a line near the
    ends); the guess is rounded to a multiple of the step, so that 0 comes back as 0, its error is quantized inside the bound, and the
    codes of a block are entropy coded."""
    v = np.asarray(v, np.float64)
    out = [struct.pack("<I", len(v))]
    for a in range(0, len(v), block):
        part = v[a : a + block]
        step = max(_steps(part, bound) * 0.999, 1e-300)
        codes, _ = _levels(part, None, step)
        small = np.abs(codes) < 1 << 20
        body = zlib.compress(np.where(small, codes, -(1 << 20)).astype(np.int32).tobytes(), 9)
        alt = huffman_encode(np.where(small, codes, -(1 << 20)))
        kind, body = (1, alt) if len(alt) < len(body) else (0, body)
        rest = codes[~small]
        out.append(struct.pack("<BHdIH", kind, len(part), step, len(body), len(rest)) + body + rest.tobytes())
    return b"".join(out)


def _levels(v, codes, step):
    n = len(v) if v is not None else len(codes)
    known, made, at = np.zeros(n), np.zeros(n, np.int64), 0
    stride = 1
    while stride < n:
        stride *= 2
    order = [0]
    while stride >= 1:
        order += list(range(stride, n, 2 * stride)) if stride < n or n == 1 else []
        stride //= 2
    have: set[int] = set()
    level = {0: 0}
    stride = 1
    while stride < n:
        stride *= 2
    s = stride
    while s >= 1:
        for i in range(s, n, 2 * s):
            level.setdefault(i, s)
        s //= 2
    for i in order:
        s = level[i]
        if not have:
            guess = 0.0
        else:
            l1, r1, l3, r3 = i - s, i + s, i - 3 * s, i + 3 * s
            if r1 in have and l3 in have and r3 in have:
                guess = (-known[l3] + 9 * known[l1] + 9 * known[r1] - known[r3]) / 16
            elif r1 in have:
                guess = (known[l1] + known[r1]) / 2
            else:
                guess = known[l1]
        base = np.rint(guess / step)
        c = int(np.rint(v[i] / step - base)) if v is not None else int(codes[at])
        known[i] = (base + c) * step
        made[at] = c
        have.add(i)
        at += 1
    return made, known


def spline_decode(data: bytes) -> np.ndarray:
    n, at, out = struct.unpack_from("<I", data)[0], 4, []
    while at < len(data):
        kind, m, step, size, rest = struct.unpack_from("<BHdIH", data, at)
        at += 17
        body = data[at : at + size]
        codes = huffman_decode(body) if kind else np.frombuffer(zlib.decompress(body), np.int32).astype(np.int64)
        codes = codes.copy()
        codes[codes == -(1 << 20)] = np.frombuffer(data, np.int64, rest, at + size)
        at += size + 8 * rest
        out.append(_levels(None, codes, step)[1])
    return np.concatenate(out)[:n] if out else np.empty(0)


LOSSLESS = {
    "snappy": _general("snappy"), "lz4": _general("lz4"), "gzip": _general("gzip"), "zstd": _general("zstd"), "rle": (rle_encode, rle_decode), "gorilla": (gorilla_encode, gorilla_decode),
    "ts2diff": (ts2diff_encode, ts2diff_decode), "splitdouble": (split_encode, split_decode), "dictionary": (dictionary_encode, dictionary_decode), "delta": (delta_encode, delta_decode),
}
BOUNDED = {"byteplane": (byteplane_encode, byteplane_decode), "sprintz": (sprintz_encode, sprintz_decode), "spline": (spline_encode, spline_decode)}


def codec_sizes(points: DataFrame, tags: tuple[str, ...], bound: ErrorBound, names: list[str], chunk_len: int = 65_536) -> DataFrame:
    """(codec, n, bytes, ok): totals over all chunks of (tags, col); ok is False if a decoded value is off."""
    chunked = points.where(F.col("v").isNotNull()).select(*tags, "col", F.expr(f"pos div {chunk_len}").alias("chunk"), "pos", "v")

    def run(rows):
        rows = rows.sort_by("pos")
        v = rows.column("v").to_numpy()
        out = {"codec": [], "n": [], "bytes": [], "ok": []}
        for name in names:
            if name in LOSSLESS:
                enc, dec = LOSSLESS[name]
                data = enc(v)
                ok = bool(np.array_equal(dec(data), v))
            else:
                enc, dec = BOUNDED[name]
                data = enc(v, bound)
                lo, hi = bound.range_of(v)
                back, slack = dec(data), 1e-9 * np.maximum(1.0, np.abs(v))
                ok = bool(((back >= lo - slack) & (back <= hi + slack)).all())
            out["codec"].append(name), out["n"].append(len(v)), out["bytes"].append(len(data)), out["ok"].append(ok)
        return pa.table(out)

    each = chunked.groupBy(*tags, "col", "chunk").applyInArrow(run, "codec string, n bigint, bytes bigint, ok boolean")
    return each.groupBy("codec").agg(F.sum("n").alias("n"), F.sum("bytes").alias("bytes"), F.min("ok").alias("ok"))
