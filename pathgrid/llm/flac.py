"""FLAC media columns: mono, 8 bits a sample.

The writer stores bytes as signed 8-bit samples in frames of ``BLOCK`` samples with a fixed or a linear
predictor, whichever codes smaller, and Rice-coded residuals in four partitions. It writes a seek table, so
the reader knows where each frame begins and can undo all frames of many files in step: one NumPy operation
advances every frame by one sample. Header (CRC-8) and frame (CRC-16) checksums and the MD5 of the samples
are verified; damage raises ``ValueError``.

Defined results: null media gives null; empty text is stored as 64 zero bytes; equal bytes give equal files.
The reader takes any mono 8-bit stream with constant, verbatim, fixed or linear subframes and Rice codes of
both parameter sizes, escaped partitions included; a stream without a seek table is read frame by frame. Other streams raise ``ValueError``.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

BLOCK = 1024
RATE = 8000
PARTITIONS = 2  # as a power of two
ORDER, PRECISION, SHIFT = 4, 12, 10


@lru_cache(maxsize=2)
def crc_table(bits: int) -> np.ndarray:
    """Polynomial 0x07 for 8 bits, 0x8005 for 16 bits."""
    poly, top = {8: (0x07, 0x80), 16: (0x8005, 0x8000)}[bits]
    out = []
    for byte in range(256):
        r = byte << (bits - 8)
        for _ in range(8):
            r = ((r << 1) ^ (poly if r & top else 0)) & ((1 << bits) - 1)
        out.append(r)
    return np.array(out, np.uint16)


def crc8(data: bytes) -> int:
    table, r = crc_table(8), 0
    for b in data:
        r = int(table[r ^ b])
    return r


def crc16_many(data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Of spans of one byte array, all advanced together."""
    table = crc_table(16)
    order = np.argsort(-size, kind="stable")
    begin, left = start[order], size[order]
    live = np.searchsorted(-left, -np.arange(int(left.max(initial=0))), side="left")  # spans longer than i
    crc = np.zeros(len(order), np.uint16)
    for i, n in enumerate(live.tolist()):
        c = crc[:n]
        crc[:n] = (c << np.uint16(8)) ^ table[(c >> np.uint16(8)) ^ data[begin[:n] + i]]
    out = np.empty_like(crc)
    out[order] = crc
    return out


def coded_number(n: int) -> bytes:
    """A frame number in the variable-length form of the format."""
    if n < 0x80:
        return bytes([n])
    tail = []
    while n >= (0x40 >> len(tail)):
        tail.append(0x80 | (n & 0x3F))
        n >>= 6
    return bytes([((0xFF << (7 - len(tail))) & 0xFF) | n, *reversed(tail)])


@lru_cache(maxsize=1 << 16)
def frame_header(number: int, samples: int) -> bytes:
    head = bytes([0xFF, 0xF8, 0x70, 0x02]) + coded_number(number) + struct.pack(">H", samples - 1)
    return head + bytes([crc8(head)])


# --- writer ---------------------------------------------------------------------------------------------


def _linear(x: np.ndarray) -> np.ndarray:
    """Quantised coefficients of a linear predictor for each row (Levinson and Durbin)."""
    r = np.stack([np.einsum("ij,ij->i", x[:, : x.shape[1] - lag], x[:, lag:]) for lag in range(ORDER + 1)], 1).astype(np.float64)
    a, err = np.zeros((len(x), ORDER)), r[:, 0] * (1 + 1e-9) + 1e-9
    for i in range(ORDER):
        k = (r[:, i + 1] - (a[:, :i] * r[:, i:0:-1]).sum(1)) / err
        before = a[:, :i].copy()
        a[:, :i] = before - k[:, None] * before[:, ::-1]
        a[:, i] = k
        err = np.maximum(err * (1 - k * k), 1e-9)
    top = (1 << (PRECISION - 1)) - 1
    return np.clip(np.rint(a * (1 << SHIFT)), -top, top).astype(np.int32)


class _Fields:
    """Bit fields of up to 16 bits, each given by its value and the bit at which it ends."""

    def __init__(self, size: int) -> None:
        self.size, self.values, self.ends = size, [], []

    def put(self, value: np.ndarray, end: np.ndarray) -> None:
        self.values.append(value.astype(np.int64).ravel())
        self.ends.append(end.ravel())

    def bytes(self) -> np.ndarray:
        """Fields never share a bit, so adding is the same as setting."""
        last = np.concatenate(self.ends) - 1
        at, word = last >> 3, np.concatenate(self.values) << (7 - (last & 7))
        total = np.zeros(self.size + 2)
        for i in range(3):
            part = (word >> (8 * i)) & 0xFF
            if i < 2:
                total += np.bincount(at - i + 2, part, minlength=len(total))
            elif len(some := np.flatnonzero(part)):
                np.add.at(total, at[some] - i + 2, part[some])
        return total[2:].astype(np.uint8)


def _frames(x: np.ndarray, number: np.ndarray) -> tuple[bytes, np.ndarray]:
    """Frames of the rows of ``x`` (signed samples), as one byte string and where each begins; room for CRC-16."""
    rows, n = x.shape
    parts = 1 << PARTITIONS
    coefs = _linear(x.astype(np.float32))
    guess = np.zeros_like(x)
    for j in range(ORDER):
        guess[:, ORDER:] += coefs[:, j : j + 1] * x[:, ORDER - 1 - j : n - 1 - j]
    tried = (x, np.diff(x, axis=1, prepend=0), x - (guess >> SHIFT))
    warms = np.array([0, 1, ORDER])
    size = np.stack([np.abs(e[:, w:]).sum(1, dtype=np.float64) for e, w in zip(tried, warms.tolist(), strict=True)])
    size[2] *= 1.02  # undoing a linear predictor costs more time, so it must save something
    choice = size.argmin(0)
    warm, linear = warms[choice], choice == 2
    u = tried[0].copy()
    for c in (1, 2):
        u[choice == c] = tried[c][choice == c]
    u = (u << 1) ^ (u >> 31)
    for w in (1, 2):
        u[choice == w, : warms[w]] = 0
    each = n // parts
    mean = u.reshape(rows, parts, each).sum(2) / each
    k = np.floor(np.log2(np.maximum(mean * 0.7, 1))).astype(np.int32)
    kk = np.repeat(k, each, axis=1)
    q = u >> kk
    length = q + 1 + kk
    cols = np.arange(n)
    length[(cols < warm[:, None])] = 0
    begins = np.arange(parts) * each + np.where(np.arange(parts) == 0, warm[:, None], 0)
    pick = np.arange(rows)[:, None]
    length[pick, begins] += 4
    heads = [frame_header(a, n) for a in number.tolist()]
    head_size = np.fromiter(map(len, heads), np.int64, rows)
    prefix = 8 + 8 * warm + np.where(linear, 9 + ORDER * PRECISION, 0) + 6
    frame_bytes = head_size + (prefix + length.sum(1) + 7) // 8 + 2
    begin = np.concatenate([[0], np.cumsum(frame_bytes)])
    sub = (begin[:-1] + head_size) * 8
    stop = np.cumsum(length, axis=1, dtype=np.int64) + (sub + prefix)[:, None]

    fields = _Fields(int(begin[-1]))
    fields.put(np.where(linear, (0b100000 | (ORDER - 1)) << 1, (0b001000 | warm) << 1), sub + 8)
    for j in range(ORDER):
        has = np.flatnonzero(warm > j)
        if len(has):
            fields.put(x[has, j] & 0xFF, sub[has] + 16 + 8 * j)
    if len(lin := np.flatnonzero(linear)):
        p = sub[lin] + 8 + 8 * ORDER
        fields.put(np.full(len(lin), PRECISION - 1), p + 4)
        fields.put(np.full(len(lin), SHIFT), p + 9)
        for j in range(ORDER):
            fields.put(coefs[lin, j] & ((1 << PRECISION) - 1), p + 9 + PRECISION * (j + 1))
    fields.put(np.full(rows, PARTITIONS), sub + prefix)
    fields.put(k.ravel(), (stop[pick, begins] - length[pick, begins] + 4).ravel())
    code = (1 << kk) | (u & ((1 << kk) - 1))
    if warm.any():
        real = cols >= warm[:, None]
        fields.put(code[real], stop[real])
    else:
        fields.put(code.ravel(), stop.ravel())
    data = fields.bytes()
    for b, h in zip(begin.tolist(), heads, strict=False):
        data[b : b + len(h)] = np.frombuffer(h, np.uint8)
    return data.tobytes(), begin


def encode_many(payloads: list[bytes]) -> list[bytes]:
    """One file for each payload; sizes are positive multiples of 64."""
    size = np.fromiter(map(len, payloads), np.int64, len(payloads))
    blocks = -(-size // BLOCK)
    owner = np.repeat(np.arange(len(payloads)), blocks)
    base = np.cumsum(blocks) - blocks
    number = np.arange(len(owner)) - base[owner]
    offset = np.cumsum(size) - size
    start = offset[owner] + number * BLOCK
    n = np.minimum(BLOCK, size[owner] - number * BLOCK)
    flat = np.frombuffer(b"".join(payloads) + bytes(BLOCK), np.uint8)
    frames: list[bytes] = [b""] * len(owner)
    for length in np.unique(n).tolist():
        same = np.flatnonzero(n == length)
        for at in range(0, len(same), 2048):
            rows = same[at : at + 2048]
            data, begin = _frames(flat[start[rows][:, None] + np.arange(length)].astype(np.int32) - 128, number[rows])
            for i, r in enumerate(rows.tolist()):
                frames[r] = data[begin[i] : begin[i + 1]]
    length = np.fromiter(map(len, frames), np.int64, len(frames))
    end = np.cumsum(length)
    data = np.frombuffer(b"".join(frames), np.uint8).copy()
    crc = crc16_many(data, end - length, length - 2)
    data[end - 2], data[end - 1] = crc >> 8, crc & 0xFF
    whole, begin = data.tobytes(), (end - length).tolist() + [len(data)]
    out = []
    for i, payload in enumerate(payloads):
        sizes = length[base[i] : base[i] + blocks[i]].tolist()
        packed = (RATE << 44) | (0 << 41) | (7 << 36) | len(payload)
        samples = (np.frombuffer(payload, np.uint8) ^ 0x80).tobytes()
        info = struct.pack(">HH", BLOCK, BLOCK) + min(sizes).to_bytes(3, "big") + max(sizes).to_bytes(3, "big") + packed.to_bytes(8, "big") + hashlib.md5(samples).digest()
        at, seek = 0, []
        for j, s in enumerate(sizes):
            seek.append(struct.pack(">QQH", j * BLOCK, at, min(BLOCK, len(payload) - j * BLOCK)))
            at += s
        table = b"".join(seek)
        out.append(b"fLaC\x00" + len(info).to_bytes(3, "big") + info + b"\x83" + len(table).to_bytes(3, "big") + table + whole[begin[base[i]] : begin[base[i] + blocks[i]]])
    return out


# --- reader ---------------------------------------------------------------------------------------------


def read_metadata(file: bytes) -> tuple[int, bytes, list[tuple[int, int, int]], int]:
    """Total samples, MD5, seek points (sample, offset, samples) and where frames begin."""
    if file[:4] != b"fLaC":
        raise ValueError("not a FLAC stream")
    at, last, info, seek = 4, False, None, []
    while not last:
        if at + 4 > len(file):
            raise ValueError("metadata ends early")
        last, kind, size = bool(file[at] & 0x80), file[at] & 0x7F, int.from_bytes(file[at + 1 : at + 4], "big")
        block = file[at + 4 : at + 4 + size]
        if kind == 0:
            info = block
        elif kind == 3:
            seek = [s for s in struct.iter_unpack(">QQH", block) if s[0] != 0xFFFFFFFFFFFFFFFF]
        at += 4 + size
    if info is None:
        raise ValueError("no stream info")
    packed = int.from_bytes(info[10:18], "big")
    if (packed >> 41) & 7 or ((packed >> 36) & 31) != 7:
        raise ValueError("not mono with 8 bits a sample")
    return packed & ((1 << 36) - 1), info[18:34], seek, at


def _header(file: bytes, at: int) -> tuple[int, int]:
    """Samples in the frame and the size of its header."""
    if file[at : at + 2] not in (b"\xff\xf8", b"\xff\xf9"):
        raise ValueError("no frame begins here")
    code, p = file[at + 2] >> 4, at + 4
    lead = file[p]
    p += 1 if lead < 0x80 else 8 - (lead ^ 0xFF).bit_length()
    if code == 6:
        n, p = file[p] + 1, p + 1
    elif code == 7:
        n, p = int.from_bytes(file[p : p + 2], "big") + 1, p + 2
    else:
        n = 192 if code == 1 else 576 << (code - 2) if 2 <= code <= 5 else 256 << (code - 8)
    p += {12: 1, 13: 2, 14: 2}.get(file[at + 2] & 15, 0)
    if crc8(file[at:p]) != file[p]:
        raise ValueError("frame header checksum")
    return n, p + 1 - at


class _Bits:
    """Reads bit fields of many positions of one byte array at once."""

    def __init__(self, data: np.ndarray) -> None:
        padded = np.concatenate([data, np.zeros(16, np.uint8)])
        self.window = np.ndarray((len(data) + 8,), np.uint64, padded, strides=(1,))  # one word from each byte on
        self.last = len(self.window) - 1

    def peek(self, p: np.ndarray) -> np.ndarray:
        return self.window[np.minimum(p >> 3, self.last)].byteswap() << (p & 7).astype(np.uint64)

    def take(self, p: np.ndarray, width) -> np.ndarray:
        """Fields of 1 to 56 bits; of width 0 they are 0."""
        w = np.asarray(width, np.uint64)
        return np.where(w == 0, np.uint64(0), self.peek(p) >> (np.uint64(64) - np.maximum(w, np.uint64(1)))).astype(np.int64)


@lru_cache(maxsize=1)
def _zeros16() -> np.ndarray:
    """Leading zeros of each 16-bit number."""
    return np.array([16 - i.bit_length() for i in range(1 << 16)], np.int64)


def _signed(v: np.ndarray, bits) -> np.ndarray:
    half = np.int64(1) << (np.asarray(bits, np.int64) - 1)
    return np.where(v >= half, v - 2 * half, v)


def _undo(data: np.ndarray, start: np.ndarray, head: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Samples (rows padded with 0) of the frames that begin at ``start``, and where each frame ends."""
    bits, rows, width = _Bits(data), len(start), int(n.max())
    p = (start + head) * 8
    kind = bits.take(p, 8)
    if np.any(kind & 0x81):
        raise ValueError("subframe with wasted bits or without its mark")
    kind >>= 1
    p = p + 8
    linear, fixed = kind >= 32, (kind >= 8) & (kind <= 12)
    if np.any(~(linear | fixed | (kind <= 1))):
        raise ValueError("reserved subframe")
    warm = np.where(linear, kind - 31, np.where(fixed, kind - 8, 0))
    x = np.zeros((rows, width), np.int64)
    for i in np.flatnonzero(kind <= 1):
        m = int(n[i])
        q = p[i] + 8 * np.arange(m if kind[i] else 1)
        x[i, :m] = _signed(bits.take(q, 8), 8)
        p[i] += 8 * len(q)
    coded = linear | fixed
    for j in range(int(warm.max(initial=0))):
        has = np.flatnonzero(warm > j)
        x[has, j] = _signed(bits.take(p[has], 8), 8)
        p[has] += 8
    coefs, shift = np.zeros((rows, int(warm.max(initial=0)) or 1), np.int64), np.zeros(rows, np.int64)
    if len(lin := np.flatnonzero(linear)):
        precision = bits.take(p[lin], 4) + 1
        shift[lin] = bits.take(p[lin] + 4, 5)
        p[lin] += 9
        for j in range(int(warm[lin].max())):
            on = warm[lin] > j
            coefs[lin[on], j] = _signed(bits.take(p[lin[on]], precision[on]), precision[on])
            p[lin[on]] += precision[on]
    act = np.flatnonzero(coded)
    if len(act):
        act = act[np.argsort(-n[act], kind="stable")]
        residual = _residuals(bits, p, act, n[act], warm[act])
        for o in range(5):
            if len(some := np.flatnonzero(kind[act] == 8 + o)):
                x[act[some]] = _sum_up(residual[some], x[act[some], :o], o) if o else residual[some]
        if len(some := np.flatnonzero(linear[act])):
            who = act[some]
            x[who] = _predict(residual[some], x[who], coefs[who], shift[who], warm[who])
    x[np.arange(width) >= n[:, None]] = 0
    return x, (p + 7) // 8 + 2


def _residuals(bits: _Bits, p: np.ndarray, act: np.ndarray, n: np.ndarray, warm: np.ndarray) -> np.ndarray:
    """Rice-coded residuals of the rows ``act`` (longest first), zero at warm-up; moves ``p`` behind them."""
    method = bits.take(p[act], 2)
    if np.any(method > 1):
        raise ValueError("reserved residual coding")
    size = n >> bits.take(p[act] + 2, 4)
    q, wide, width = p[act] + 6, 4 + method, int(n[0])
    live = np.searchsorted(-n, -np.arange(width), side="left").tolist()
    k, due = np.zeros(len(act), np.uint64), warm.copy()  # due: the sample before which the next parameter stands
    raw = np.full(len(act), -1)  # bits a sample of an escaped partition
    into = np.zeros((width, len(act)), np.int32)
    table, one, top, late = _zeros16(), np.uint64(1), np.uint64(63), int(warm.max())
    soon = int(due.min())
    for i, c in enumerate(live):
        if i >= soon:
            d = np.flatnonzero(due[:c] == i)
            param = bits.take(q[d], wide[d])
            escape = param == (1 << wide[d]) - 1
            k[d] = np.where(escape, 0, param)
            q[d] += wide[d]
            raw[d] = np.where(escape, bits.take(q[d], 5), -1)
            q[d] += 5 * escape
            due[d] = (i // size[d] + 1) * size[d]
            soon = int(due[:c].min())
        w = bits.peek(q[:c])
        zeros = table[w >> np.uint64(48)]
        kc = k[:c]
        plain = np.flatnonzero(raw[:c] >= 0)
        zeros[plain] = 0
        if zeros.max() > 15:
            value = _long_codes(bits, q[:c], zeros, kc)
        else:
            value = (zeros << kc.astype(np.int64)) | (((w << (zeros + 1).astype(np.uint64)) >> one) >> (top - kc)).astype(np.int64)
        step = zeros + 1 + kc.astype(np.int64)
        if len(plain):
            v = _signed(bits.take(q[plain], raw[plain]), np.maximum(raw[plain], 1))
            value[plain], step[plain] = (v << 1) ^ (v >> 63), raw[plain]
        if i < late:
            on = warm[:c] <= i
            value, step = value * on, step * on
        into[i, :c] = (value >> 1) ^ -(value & 1)
        q[:c] += step
    p[act] = q
    return into.T


def _long_codes(bits: _Bits, q: np.ndarray, zeros: np.ndarray, k: np.ndarray) -> np.ndarray:
    """As above where some code has 16 zeros or more; corrects ``zeros``."""
    far = np.flatnonzero(zeros == 16)
    while len(far):
        more = _zeros16()[bits.peek(q[far] + zeros[far]) >> np.uint64(48)]
        zeros[far] += more
        far = far[more == 16]
        if len(far) and zeros[far].max() > 1 << 16:
            raise ValueError("residual runs past the frame")
    return (zeros << k.astype(np.int64)) | bits.take(q + zeros + 1, k)


def _predict(residual: np.ndarray, x: np.ndarray, coefs: np.ndarray, shift: np.ndarray, warm: np.ndarray) -> np.ndarray:
    """Adds the linear prediction sample by sample, for all rows at once."""
    top, width = int(warm.max()), x.shape[1]
    s = np.zeros((width + top, len(x)), np.int64)
    s[top:] = np.where(np.arange(width)[:, None] < warm, x.T, 0)
    c, e = np.ascontiguousarray(coefs.T), np.ascontiguousarray(residual.T)
    for i in range(width):
        guess = c[0] * s[top + i - 1]
        for j in range(1, top):
            guess += c[j] * s[top + i - 1 - j]
        new = e[i] + (guess >> shift)
        s[top + i] = np.where(i < warm, s[top + i], new) if i < top else new
    return s[top:].T


def _sum_up(residual: np.ndarray, first: np.ndarray, order: int) -> np.ndarray:
    """Undoes ``order`` differences, given the first samples."""
    e = residual.astype(np.int64)
    for step in range(order, 0, -1):
        given = np.diff(first, n=step - 1, axis=1)  # the (step-1)-fold differences of the warm-up samples
        e[:, step - 1 : order] = given[:, : order - step + 1]
        e[:, order:] = e[:, order - 1 : order] + np.cumsum(e[:, order:], axis=1)
    return e


def decode_many(files: list[bytes]) -> list[tuple[bytes, list[int]]]:
    """Of each file: its samples as unsigned bytes, and the sample at which each block begins."""
    meta = [read_metadata(f) for f in files]
    spans: list[tuple[int, int, int, int]] = []  # file, frame begin, header size, samples
    for i, (f, (_, _, seek, begin)) in enumerate(zip(files, meta, strict=True)):
        for sample, offset, n in seek:
            got, head = _header(f, begin + offset)
            if got != n:
                raise ValueError("seek table and frame disagree")
            spans.append((i, begin + offset, head, n))
        if not seek:
            spans += [(i, *s) for s in _walk(f, begin)]
    out: list[list] = [[] for _ in files]
    if spans:
        base = np.concatenate([[0], np.cumsum([len(f) for f in files])])
        data = np.frombuffer(b"".join(files), np.uint8)
        arr = np.array(spans, np.int64)
        start = base[arr[:, 0]] + arr[:, 1]
        blocks: list = [None] * len(spans)
        order = np.argsort(arr[:, 3], kind="stable")
        for at in range(0, len(order), 3072):
            rows = order[at : at + 3072]
            lo, hi = start[rows].min(), int(base[arr[rows, 0] + 1].max())
            x, end = _undo(data[lo:hi], start[rows] - lo, arr[rows, 2], arr[rows, 3])
            size = end - (start[rows] - lo)
            crc = crc16_many(data[lo:hi], start[rows] - lo, size - 2)
            if np.any(end > hi - lo) or np.any(crc != (data[lo + end - 2].astype(np.uint16) << 8 | data[lo + end - 1])):
                raise ValueError("frame checksum")
            as_bytes = (x + 128).astype(np.uint8)
            for i, r in enumerate(rows.tolist()):
                blocks[r] = as_bytes[i, : arr[r, 3]].tobytes()
        for (i, *_), b in zip(spans, blocks, strict=True):
            out[i].append(b)
    result = []
    for (total, md5, _, _), own in zip(meta, out, strict=True):
        payload = b"".join(own)
        if total and len(payload) != total:
            raise ValueError("samples are missing")
        if any(md5) and hashlib.md5((np.frombuffer(payload, np.uint8) ^ 0x80).tobytes()).digest() != md5:
            raise ValueError("sample digest")
        sizes = list(map(len, own))
        result.append((payload, np.concatenate([[0], np.cumsum(sizes)[:-1]]).astype(int).tolist() if sizes else []))
    return result


def _walk(file: bytes, at: int) -> Iterator[tuple[int, int, int]]:
    data = np.frombuffer(file, np.uint8)
    while at < len(file):
        n, head = _header(file, at)
        _, end = _undo(data, np.array([at]), np.array([head]), np.array([n]))
        yield at, head, n
        at = int(end[0])


# --- operators ------------------------------------------------------------------------------------------


def _ranges(column: pa.Array, limit: int = 3_000_000) -> Iterator[tuple[int, int]]:
    """Ranges of a column of at most so many bytes (one value at least), so a task holds one range at a time."""
    total = np.cumsum(pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64))
    a = 0
    while a < len(column):
        b = int(np.searchsorted(total, (total[a - 1] if a else 0) + limit, side="right"))
        yield a, max(b, a + 1)
        a = max(b, a + 1)


def payload_of(text: str | None) -> bytes:
    raw = (text or "").encode("utf-8", "surrogatepass")
    return raw + bytes(-len(raw) % 64 if raw else 64)


def store_texts(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes of the UTF-8 text, and ``media``: the padded bytes as a FLAC file. No shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            size = pc.fill_null(pc.binary_length(batch.column(1)), 0).cast(pa.int64())
            for a, b in _ranges(batch.column(1)):
                payloads = [payload_of(t) for t in batch.column(1).slice(a, b - a).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), size.slice(a, b - a), pa.array(encode_many(payloads), pa.binary())], ["doc_id", "n_bytes", "media"])

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"]).mapInArrow(run, "doc_id long, n_bytes long, media binary")


def features_of(payload: bytes, blocks: int) -> str:
    """Blocks, mean, root mean square and zero crossings of the samples, and their coarse histogram."""
    x = np.frombuffer(payload, np.uint8).astype(np.int16) - 128
    if not len(x):
        return "0"
    level = np.bincount((x + 128) >> 5, minlength=8) * 100 // len(x)
    crossings = int(np.count_nonzero((x[1:] < 0) != (x[:-1] < 0)))
    return f"{blocks};{x.mean():.3f};{np.sqrt(np.mean(x.astype(np.float64) ** 2)):.3f};{crossings};{'-'.join(map(str, level.tolist()))}"


def decode_media(media: DataFrame, keep: tuple[str, ...] = ("doc_id", "n_bytes", "media"), column: str = "media") -> DataFrame:
    """The kept columns, ``pcm`` (unsigned 8-bit samples), ``block_start`` (sample offset of each block) and ``feature``."""
    own = media.select(*keep, media[column].alias("__media"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in _ranges(batch.column(len(keep)), 1_500_000):
                files = batch.column(len(keep)).slice(a, b - a).to_pylist()
                got = iter(decode_many([f for f in files if f is not None]))
                rows = [next(got) if f is not None else (None, None) for f in files]
                cols = [batch.column(i).slice(a, b - a) for i in range(len(keep))]
                cols += [pa.array([p for p, _ in rows], pa.binary()), pa.array([s for _, s in rows], pa.list_(pa.int64())), pa.array([None if p is None else features_of(p, len(s)) for p, s in rows], pa.string())]
                yield pa.RecordBatch.from_arrays(cols, [*keep, "pcm", "block_start", "feature"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in own.schema.fields[:-1])
    return own.mapInArrow(run, f"{schema}, pcm binary, block_start array<bigint>, feature string")


def pcm_blocks(decoded: DataFrame) -> DataFrame:
    """One row for each block: doc_id, block, sample_start, pcm. Blocks can be read alone."""
    from pyspark.sql import functions as F

    size = F.coalesce(F.get(F.col("block_start"), F.col("block") + 1), F.length("pcm")) - F.col("sample_start")
    return decoded.select("doc_id", "pcm", "block_start", F.posexplode("block_start").alias("block", "sample_start")).select("doc_id", "block", "sample_start", F.substring("pcm", F.col("sample_start").cast("int") + 1, size.cast("int")).alias("pcm"))
