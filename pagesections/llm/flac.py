"""FLAC media columns: mono streams of 8-bit samples, written and read with numpy.

Reading decodes Rice residuals and linear predictors, verifies the checksum of every frame header and frame and the
MD5 of the samples, and gives PCM blocks with sample offsets.  Many frames are coded and decoded side by side, one
sample of each at a time; :func:`decode_frame` reads one frame of any mono stream of up to 16 bits, bit by bit.
:func:`store` writes the media column to a table, :func:`read_back` reads it through its PCM blocks.

Defined cases: a null text is an empty payload (64 zero bytes once padded); texts are stored whole whatever their
length; equal texts give equal bytes, so ties and repeated rows equal rows; a null doc_id stays null; a null stream gives
no blocks; an empty table gives an empty result; only doc_id and text are read.
"""

from __future__ import annotations

import hashlib
import json
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from .common import new_path, table

BLOCK = 2048
RATE = 8000
PAD = 64
LPC_ORDER = 4
LPC_BITS = 9  # of a coefficient, sign included
#: Payload bytes that are coded side by side.
LANE_BYTES = 4 << 20


def _crc_table(poly: int, bits: int) -> np.ndarray:
    out, top = [], 1 << (bits - 1)
    for i in range(256):
        c = i << (bits - 8)
        for _ in range(8):
            c = ((c << 1) ^ poly if c & top else c << 1) & ((1 << bits) - 1)
        out.append(c)
    return np.array(out, np.uint16 if bits == 16 else np.uint8)


CRC8, CRC16 = _crc_table(0x07, 8), _crc_table(0x8005, 16)


def crc8(data: bytes) -> int:
    c = 0
    for b in data:
        c = int(CRC8[c ^ b])
    return c


def crc16_lanes(buf: np.ndarray, start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """CRC-16 of many stretches of buf, a byte of each at a time."""
    order = np.argsort(-length, kind="stable")
    at, left = start[order].copy(), length[order]
    crc = np.zeros(len(at), np.uint16)
    live = len(at)
    # how many stretches are at least i + 1 bytes long
    alive = len(left) - np.searchsorted(left[::-1], np.arange(left[0] if len(left) else 0), side="right")
    for live in alive.tolist():
        c = crc[:live]
        crc[:live] = (c << 8) ^ CRC16[(c >> 8) ^ buf[at[:live]]]
        at[:live] += 1
    out = np.empty_like(crc)
    out[order] = crc
    return out


def _utf8_number(n: int) -> bytes:
    if n < 0x80:
        return bytes([n])
    tail = []
    room = 6  # bits of the first byte's payload for two bytes less one
    while True:
        tail.append(0x80 | (n & 0x3F))
        n >>= 6
        room -= 1
        if n < (1 << room):
            return bytes([((0xFF << (room + 1)) & 0xFF) | n, *reversed(tail)])


def _frame_header(number: int, n: int) -> bytes:
    size = 10 if n == 1024 else 6 if n <= 256 else 7
    h = bytes([0xFF, 0xF8, size << 4, 0b00000010])
    h += _utf8_number(number)
    h += bytes([n - 1]) if size == 6 else (n - 1).to_bytes(2, "big") if size == 7 else b""
    return h + bytes([crc8(h)])


_headers: dict[tuple[int, int], bytes] = {}


def _header(number: int, n: int) -> bytes:
    key = (number, n)
    if key not in _headers:
        if len(_headers) > 50_000:
            _headers.clear()
        _headers[key] = _frame_header(number, n)
    return _headers[key]


def _predictors(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Quantised coefficients of LPC_ORDER (lanes x order), their shift, and which lanes have them."""
    f = x.astype(np.float64)  # sums of whole numbers, exact in whatever order
    r = np.stack([np.einsum("ij,ij->i", f[:, k:], f[:, : x.shape[1] - k]) for k in range(LPC_ORDER + 1)], 1)
    ok = r[:, 0] > 0
    err = np.where(ok, r[:, 0], 1.0)
    a = np.zeros((len(x), LPC_ORDER))
    for i in range(LPC_ORDER):  # Levinson-Durbin, all lanes at once
        acc = r[:, i + 1].copy()
        for j in range(i):
            acc -= a[:, j] * r[:, i - j]
        k = np.where(err > 1e-9, acc / np.where(err > 1e-9, err, 1), 0)
        new = a.copy()
        new[:, i] = k
        if i:
            new[:, :i] -= k[:, None] * a[:, i - 1 :: -1][:, :i]
        a, err = new, err * (1 - k * k)
    most = np.abs(a).max(1)
    shift = np.clip(LPC_BITS - 2 - np.frexp(np.maximum(most, 1e-6))[1], 0, 14)
    q = np.clip(np.rint(a * (1 << shift)[:, None]), -(1 << (LPC_BITS - 1)), (1 << (LPC_BITS - 1)) - 1).astype(np.int32)
    return q, shift.astype(np.int32), ok


def _lpc_residual(x: np.ndarray, q: np.ndarray, shift: np.ndarray) -> np.ndarray:
    n = x.shape[1]
    p = np.zeros((len(x), n - LPC_ORDER), np.int32)
    for j in range(LPC_ORDER):
        p += q[:, j, None] * x[:, LPC_ORDER - 1 - j : n - 1 - j]
    return x[:, LPC_ORDER:] - (p >> shift[:, None])


def _zigzag(r: np.ndarray) -> np.ndarray:
    return ((r << 1) ^ (r >> 31)).astype(np.uint32)


class _Bits:
    """Fields of up to 16 bits at known bit places, added into one byte buffer."""

    def __init__(self, n_bytes: int):
        self.sum = np.zeros(n_bytes + 4, np.float64)

    def put(self, at: np.ndarray, width, value: np.ndarray) -> None:
        at = np.asarray(at, np.int64).ravel()
        byte, width = at >> 3, np.broadcast_to(width, np.shape(value)).ravel()
        v = value.ravel().astype(np.uint32) << (24 - (at & 7) - width).astype(np.uint32)
        low = int(byte.min()) if len(byte) else 0
        few = len(byte) * 4 < len(self.sum)
        for k, s in enumerate((16, 8, 0)):
            part = (v >> np.uint32(s)) & np.uint32(255)
            if few:
                np.add.at(self.sum, byte + k, part)
            else:
                got = np.bincount(byte - low, weights=part)
                self.sum[low + k : low + k + len(got)] += got

    def done(self) -> np.ndarray:
        return self.sum[:-4].astype(np.uint8)


def _code_group(x: np.ndarray) -> dict:
    """Subframes of frames of one length: kind (0 constant, 1 verbatim, 2 fixed, 3 LPC), order, parameter, residual."""
    m, n = x.shape
    kind, order, k_of = np.ones(m, np.int8), np.zeros(m, np.int8), np.zeros(m, np.int8)
    bits = np.full(m, 8 * n, np.int64)  # verbatim
    kind[(x == x[:, :1]).all(1)] = 0
    bits[kind == 0] = 8
    plans = []
    d = x
    for o in range(3):
        if o:
            d = np.diff(d, axis=1)
        plans.append((2, o, d, 8 * o))
    if n > 4 * LPC_ORDER:
        q, shift, ok = _predictors(x)
        plans.append((3, LPC_ORDER, _lpc_residual(x, q, shift), 8 * LPC_ORDER + 9 + LPC_ORDER * LPC_BITS))
    else:
        q, shift, ok = np.zeros((m, LPC_ORDER), np.int32), np.zeros(m, np.int32), np.zeros(m, bool)
    coded = []
    for kd, o, r, extra in plans:
        u = _zigzag(r)
        mean = u.mean(1) if u.shape[1] else np.zeros(m)
        k = np.clip(np.frexp(np.maximum(mean, 1) * 0.72 + 0.3)[1].astype(np.int64) - 1, 0, 14)
        cost = extra + 10 + u.shape[1] * (k + 1) + (u >> k[:, None].astype(np.uint32)).sum(1, dtype=np.int64)
        take = (cost < bits) & (kind != 0) & (ok if kd == 3 else True)
        kind[take], order[take], k_of[take], bits[take] = kd, o, k[take], cost[take]
        coded.append((kd, o, u))
    return {"kind": kind, "order": order, "k": k_of, "bits": bits + 8, "x": x, "q": q, "shift": shift, "coded": coded}


def encode_many(payloads: list[bytes]) -> list[bytes]:
    """A FLAC stream of each payload; a byte b is the sample b - 128."""
    return [s for part in _parts(payloads) for s in _encode_part(part)]


def _parts(items: list[bytes], limit: int = LANE_BYTES) -> Iterator[list[bytes]]:
    part, size = [], 0
    for x in items:
        if part and size + len(x) > limit:
            yield part
            part, size = [], 0
        part.append(x)
        size += len(x)
    if part:
        yield part


def _encode_part(payloads: list[bytes]) -> list[bytes]:
    doc, number, start, length = [], [], [], []
    base = 0
    for i, p in enumerate(payloads):
        for f, s in enumerate(range(0, len(p), BLOCK)):
            doc.append(i)
            number.append(f)
            start.append(base + s)
            length.append(min(BLOCK, len(p) - s))
        base += len(p)
    doc, start, length = np.array(doc, np.int64), np.array(start, np.int64), np.array(length, np.int64)
    pcm = (np.frombuffer(b"".join(payloads), np.uint8).astype(np.int32)) - 128
    heads = [_header(f, n) for f, n in zip(number, length.tolist())]
    head_n = np.array([len(h) for h in heads], np.int64)
    groups, body = [], np.zeros(len(doc), np.int64)
    for n in np.unique(length):
        lanes = np.flatnonzero(length == n)
        for s in range(0, len(lanes), 2048):
            some = lanes[s : s + 2048]
            g = _code_group(pcm[start[some][:, None] + np.arange(n)])
            body[some] = g["bits"]
            groups.append((some, g))
    frame_n = head_n + ((body + 7) >> 3) + 2
    frame_at = np.concatenate(([0], np.cumsum(frame_n)))
    bits = _Bits(int(frame_at[-1]))
    for some, g in groups:
        at = (frame_at[some] + head_n[some]) * 8
        kind, order = g["kind"].astype(np.int64), g["order"].astype(np.int64)
        code = np.choose(kind, [np.zeros_like(order), np.ones_like(order), 8 + order, 32 + order - 1])
        bits.put(at, 8, code << 1)
        raw = (g["x"] & 0xFF).astype(np.uint32)
        for kd in (0, 1):
            rows = np.flatnonzero(kind == kd)
            if len(rows):
                part = raw[rows] if kd else raw[rows, :1]
                bits.put(at[rows][:, None] + 8 + 8 * np.arange(part.shape[1]), 8, part)
        for kd, o, u in g["coded"]:
            rows = np.flatnonzero((kind == kd) & (order == o))
            if not len(rows):
                continue
            p = at[rows] + 8
            if o:
                bits.put(p[:, None] + 8 * np.arange(o), 8, raw[rows, :o])
                p = p + 8 * o
            if kd == 3:
                bits.put(p, 9, ((LPC_BITS - 1) << 5) | g["shift"][rows])
                bits.put(p[:, None] + 9 + LPC_BITS * np.arange(o), LPC_BITS, (g["q"][rows] & ((1 << LPC_BITS) - 1)))
                p = p + 9 + LPC_BITS * o
            k = g["k"][rows].astype(np.int64)
            bits.put(p, 10, k)  # Rice with 4-bit parameters, one partition
            u = u[rows]
            width = (u >> k[:, None].astype(np.uint32)).astype(np.int64) + 1 + k[:, None]
            end = (p + 10)[:, None] + np.cumsum(width, 1)
            one = np.uint32(1) << k.astype(np.uint32)
            bits.put(end - (k + 1)[:, None], np.repeat((k + 1)[:, None], u.shape[1], 1), one[:, None] | (u & (one - np.uint32(1))[:, None]))
    buf = bits.done()
    head_all = np.frombuffer(b"".join(heads), np.uint8)
    head_at = np.concatenate(([0], np.cumsum(head_n)))[:-1]
    buf[np.repeat(frame_at[:-1] - head_at, head_n) + np.arange(len(head_all))] = head_all
    crc = crc16_lanes(buf, frame_at[:-1], frame_n - 2)
    buf[frame_at[1:] - 2], buf[frame_at[1:] - 1] = crc >> 8, crc & 255
    first = np.searchsorted(doc, np.arange(len(payloads) + 1))
    out = []
    for i, p in enumerate(payloads):
        a, b = int(first[i]), int(first[i + 1])
        sizes = frame_n[a:b]
        samples = (np.frombuffer(p, np.uint8) ^ 0x80).tobytes()
        info = BLOCK.to_bytes(2, "big") * 2 + int(sizes.min()).to_bytes(3, "big") + int(sizes.max()).to_bytes(3, "big")
        info += ((RATE << 44) | (0 << 41) | (7 << 36) | len(p)).to_bytes(8, "big") + hashlib.md5(samples).digest()
        points = b"".join((BLOCK * (j - a)).to_bytes(8, "big") + int(frame_at[j] - frame_at[a]).to_bytes(8, "big") + int(length[j]).to_bytes(2, "big") for j in range(a, b, 1))
        out.append(b"fLaC" + b"\x00" + len(info).to_bytes(3, "big") + info + b"\x83" + len(points).to_bytes(3, "big") + points + buf[frame_at[a] : frame_at[b]].tobytes())
    return out


class BadStream(ValueError):
    pass


def read_meta(stream: bytes) -> dict:
    """Stream information, seek points [(sample, byte, samples)] and where the frames begin."""
    if stream[:4] != b"fLaC":
        raise BadStream("no fLaC mark")
    at, out, last = 4, {"seek": []}, False
    while not last:
        last, kind, n = stream[at] >> 7, stream[at] & 127, int.from_bytes(stream[at + 1 : at + 4], "big")
        body = stream[at + 4 : at + 4 + n]
        if kind == 0:
            x = int.from_bytes(body[10:18], "big")
            out |= {"min_block": int.from_bytes(body[:2], "big"), "max_block": int.from_bytes(body[2:4], "big"), "rate": x >> 44, "channels": (x >> 41 & 7) + 1, "bits": (x >> 36 & 31) + 1, "samples": x & ((1 << 36) - 1), "md5": body[18:34]}
        elif kind == 3:
            a = np.frombuffer(body, np.dtype([("s", ">u8"), ("b", ">u8"), ("n", ">u2")]))
            out["seek"] = [(int(s), int(b), int(c)) for s, b, c in a if int(s) != (1 << 64) - 1]
        at += 4 + n
    return out | {"frames_at": at}


def _parse_header(b: bytes, at: int) -> tuple[int, int, int]:
    """number, samples and length in bytes of the frame header; its checksum is verified."""
    if b[at] != 0xFF or b[at + 1] & 0xFE != 0xF8:
        raise BadStream("no frame sync")
    size, rate = b[at + 2] >> 4, b[at + 2] & 15
    if b[at + 3] >> 4:
        raise BadStream("more than one channel")
    p, first = at + 4, b[at + 4]
    more = 0 if first < 0x80 else 8 - (first ^ 0xFF).bit_length() - 1
    number = first if not more else first & (0x3F >> more)
    for i in range(more):
        number = number << 6 | b[p + 1 + i] & 0x3F
    p += 1 + more
    if size == 6:
        n, p = b[p] + 1, p + 1
    elif size == 7:
        n, p = int.from_bytes(b[p : p + 2], "big") + 1, p + 2
    else:
        n = 192 if size == 1 else 576 << (size - 2) if 2 <= size <= 5 else 256 << (size - 8)
    p += {12: 1, 13: 2, 14: 2}.get(rate, 0)
    if crc8(b[at:p]) != b[p]:
        raise BadStream("frame header checksum")
    return number, n, p + 1 - at


class _Reader:
    def __init__(self, b: bytes, at: int):
        self.b, self.p = b, at * 8

    def get(self, n: int) -> int:
        if not n:
            return 0
        a, z = self.p >> 3, (self.p + n + 7) >> 3
        v = int.from_bytes(self.b[a:z], "big") >> (8 * z - self.p - n) & ((1 << n) - 1)
        self.p += n
        return v

    def signed(self, n: int) -> int:
        v = self.get(n)
        return v - (1 << n) if n and v >> (n - 1) else v

    def unary(self) -> int:
        n = 0
        while not self.get(1):
            n += 1
        return n


def decode_frame(b: bytes, at: int, bits: int = 8) -> tuple[np.ndarray, int]:
    """Samples of the mono frame at byte ``at`` and where it ends.  Constant, verbatim, fixed and linear subframes of
    any order, wasted bits, partitions, both Rice kinds and unencoded partitions; both checksums are verified."""
    _, n, head = _parse_header(b, at)
    r = _Reader(b, at + head)
    r.get(1)
    kind, wasted = r.get(6), 0
    if r.get(1):
        wasted = r.unary() + 1
    bits -= wasted

    def residual(order: int) -> list[int]:
        wide, parts = r.get(2), r.get(4)
        out = []
        for i in range(1 << parts):
            count = (n >> parts) - (order if not i else 0)
            k = r.get(5 if wide else 4)
            if k == (31 if wide else 15):
                w = r.get(5)
                out += [r.signed(w) for _ in range(count)]
            else:
                for _ in range(count):
                    u = r.unary() << k | r.get(k)
                    out.append(u >> 1 ^ -(u & 1))
        return out

    if kind == 0:
        s = [r.signed(bits)] * n
    elif kind == 1:
        s = [r.signed(bits) for _ in range(n)]
    elif 8 <= kind <= 12:
        order = kind - 8
        s = [r.signed(bits) for _ in range(order)]
        c = ([], [1], [2, -1], [3, -3, 1], [4, -6, 4, -1])[order]
        for e in residual(order):
            s.append(e + sum(k * s[-1 - j] for j, k in enumerate(c)))
    elif kind >= 32:
        order = kind - 31
        s = [r.signed(bits) for _ in range(order)]
        precision, shift = r.get(4) + 1, r.signed(5)
        c = [r.signed(precision) for _ in range(order)]
        for e in residual(order):
            s.append(e + (sum(k * s[-1 - j] for j, k in enumerate(c)) >> shift))
    else:
        raise BadStream("reserved subframe")
    end = (r.p + 7) >> 3
    raw = np.frombuffer(b, np.uint8)
    if int(crc16_lanes(raw, np.array([at]), np.array([end - at]))[0]) != int.from_bytes(b[end : end + 2], "big"):
        raise BadStream("frame checksum")
    return np.array(s, np.int32) << wasted, end + 2


def decode_stream(stream: bytes) -> np.ndarray:
    """Samples of a whole mono stream, frame after frame, and a check of their MD5."""
    meta = read_meta(stream)
    at, out = meta["frames_at"], []
    while at < len(stream):
        s, at = decode_frame(stream, at, meta["bits"])
        out.append(s)
    s = np.concatenate(out) if out else np.zeros(0, np.int32)
    if hashlib.md5(s.astype(np.int8).tobytes()).digest() != meta["md5"]:
        raise BadStream("MD5")
    return s


_CLZ = np.array([16 - i.bit_length() for i in range(1 << 16)], np.uint8)


def decode_many(streams: list[bytes]) -> list[bytes]:
    """The payloads of streams that have a seek point for every frame; other streams go frame by frame."""
    return [p for part in _parts(streams) for p in _decode_part(part)]


def _decode_part(streams: list[bytes]) -> list[bytes]:
    metas = [read_meta(s) for s in streams]
    base = np.concatenate(([0], np.cumsum([len(s) for s in streams])))
    blob = b"".join(streams) + bytes(16)
    doc, at, end, n, head = [], [], [], [], []
    slow = {}
    for i, (s, m) in enumerate(zip(streams, metas)):
        if m["channels"] != 1 or m["bits"] != 8 or sum(c for _, _, c in m["seek"]) != m["samples"]:
            slow[i] = (decode_stream(s) + 128).astype(np.uint8).tobytes()
            continue
        starts = [m["frames_at"] + b for _, b, _ in m["seek"]] + [len(s)]
        for a, z, (first, _, count) in zip(starts, starts[1:], m["seek"]):
            number, size, h = _parse_header(s, a)
            if size != count or number * m["max_block"] != first:
                raise BadStream("seek point")
            doc.append(i)
            at.append(base[i] + a)
            end.append(base[i] + z)
            n.append(size)
            head.append(h)
    doc, at, end, n, head = (np.array(x, np.int64) for x in (doc, at, end, n, head))
    raw = np.frombuffer(blob, np.uint8)
    out = np.zeros(int(n.sum()), np.int16)
    first = np.concatenate(([0], np.cumsum(n)))[:-1]
    if len(doc):
        crc = crc16_lanes(raw, at, end - at - 2)
        if (crc != (raw[end - 2].astype(np.uint16) << 8 | raw[end - 1])).any():
            raise BadStream("frame checksum")
        _decode_lanes(blob, raw, (at + head) * 8, n, first, out)
    got = out.astype(np.int8)
    cut = np.searchsorted(doc, np.arange(len(streams) + 1))
    edge = np.concatenate((first, [len(out)]))
    res = []
    for i, m in enumerate(metas):
        if i in slow:
            res.append(slow[i])
            continue
        pcm = got[edge[cut[i]] : edge[cut[i + 1]]]
        if hashlib.md5(pcm.tobytes()).digest() != m["md5"]:
            raise BadStream("MD5")
        res.append((pcm.view(np.uint8) ^ 0x80).tobytes())
    return res


def _decode_lanes(blob: bytes, raw: np.ndarray, p: np.ndarray, n: np.ndarray, first: np.ndarray, out: np.ndarray) -> None:
    """Samples of all frames whose subframe begins at bit p, written to out at ``first``."""
    words = np.ndarray((len(blob) - 7,), ">u8", blob, strides=(1,))

    def field(at, width):
        return (words[at >> 3].astype(np.uint64) << (at & 7).astype(np.uint64)) >> (64 - np.asarray(width)).astype(np.uint64)

    def signed(at, width):
        v = field(at, width).astype(np.int64)
        return v - ((v >> (width - 1)) << width)

    head = field(p, 8).astype(np.int64)
    kind = head >> 1
    if ((kind > 1) & (kind < 8) | (kind > 12) & (kind < 32) | (head & 1 == 1)).any():
        raise BadStream("a subframe that this reader's own writer doesn't make")
    p = p + 8
    same = np.flatnonzero(kind == 0)
    for i, v in zip(same, signed(p[same], 8)):
        out[first[i] : first[i] + n[i]] = v
    for i in np.flatnonzero(kind == 1):
        a = int(p[i] >> 3)
        if p[i] & 7:
            raise BadStream("place of a verbatim subframe")
        out[first[i] : first[i] + n[i]] = raw[a : a + n[i]].view(np.int8)
    for code in np.unique(kind[kind >= 8]):
        lanes = np.flatnonzero(kind == code)
        order = int(code - 8 if code < 32 else code - 31)
        lanes = lanes[np.argsort(-n[lanes], kind="stable")]
        for s in range(0, len(lanes), 4096):
            _decode_group(field, signed, words, lanes[s : s + 4096], p, n, first, out, order, code >= 32)


def _decode_group(field, signed, words, lanes, p, n, first, out, order, linear) -> None:
    q, size = p[lanes], n[lanes]
    warm = np.stack([signed(q + 8 * j, 8) for j in range(order)], 0).astype(np.int32) if order else np.zeros((0, len(lanes)), np.int32)
    q = q + 8 * order
    if linear:
        bits = field(q, 4).astype(np.int64) + 1
        shift = signed(q + 4, 5).astype(np.int32)
        q = q + 9
        coef = []
        for _ in range(order):
            coef.append(signed(q, bits).astype(np.int32))
            q = q + bits
    if field(q, 6).any():
        raise BadStream("partitions that this reader's own writer doesn't make")
    k = field(q + 6, 4).astype(np.uint64)
    q = q + 10
    most = int(size[0])
    res = np.zeros((most, len(lanes)), np.int32)
    res[:order] = warm
    alive = (len(size) - np.searchsorted(size[::-1], np.arange(most), side="right")).tolist()
    down, step, seven = np.uint64(64) - k, k.astype(np.int64) + 1, np.int64(7)
    tail = np.where(k > 0, down, np.uint64(63))
    for i in range(order, most):
        a = alive[i]
        at = q[:a]
        w = words[at >> 3].astype(np.uint64) << (at & seven).astype(np.uint64)
        z = _CLZ[w >> np.uint64(48)].astype(np.int64)
        far = np.flatnonzero(z == 16)
        for j in far:  # a long run of zeros
            b, run = int(at[j]), 0
            while not int(words[b >> 3]) << (b & 7) & (1 << 63):
                b, run = b + 1, run + 1
            z[j] = run
            w[j] = np.uint64((int(words[b - min(run, 16) >> 3]) << (b - min(run, 16) & 7)) & ((1 << 64) - 1))
        lead = np.minimum(z, 16).astype(np.uint64) + np.uint64(1)
        low = np.where(k[:a] > 0, (w << lead) >> tail[:a], np.uint64(0))
        u = (z.astype(np.uint64) << k[:a]) | low
        v = u.astype(np.int64)
        res[i, :a] = (v >> 1) ^ -(v & 1)
        q[:a] += z + step[:a]
    if linear:
        for i in range(order, most):
            a = alive[i]
            s = coef[0][:a] * res[i - 1, :a]
            for j in range(1, order):
                s += coef[j][:a] * res[i - 1 - j, :a]
            res[i, :a] += s >> shift[:a]
    else:
        for o in range(order - 1, -1, -1):  # from the o + 1-th difference to the o-th
            lead = warm
            for _ in range(o):
                lead = np.diff(lead, axis=0)
            res[o] = lead[0]
            np.cumsum(res[o:], axis=0, out=res[o:])
    samples = res.T.astype(np.int16)
    where = first[lanes]
    for s in np.unique(size):
        rows = np.flatnonzero(size == s)
        out[where[rows][:, None] + np.arange(s)] = samples[rows, :s]


def payload_of(text: str | None) -> tuple[bytes, int]:
    raw = (text or "").encode("utf-8", "replace")
    return raw + bytes(-len(raw) % PAD or (0 if raw else PAD)), len(raw)


def feature_of(payload: bytes) -> str:
    """Peak, root mean square, mean and sign changes of the samples, as JSON."""
    s = np.frombuffer(payload, np.uint8).astype(np.int32) - 128
    return json.dumps({"samples": len(s), "peak": int(np.abs(s).max()), "mean": round(float(s.mean()), 6), "rms": round(float(np.sqrt((s * s).mean())), 6), "sign_changes": int(np.count_nonzero((s[1:] ^ s[:-1]) < 0))}, separators=(",", ":"))


def encoded(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, flac: the texts as FLAC streams."""

    def run(batches):
        for some in chunks(batches):
            made = encode_many([p for _, p, _ in some])
            yield pa.RecordBatch.from_arrays([pa.array([d for d, _, _ in some], pa.int64()), pa.array([n for _, _, n in some], pa.int64()), pa.array(made, pa.binary())], ["doc_id", "n_bytes", "flac"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n_bytes long, flac binary")


def chunks(batches) -> Iterator[list[tuple]]:
    """(doc_id, payload, bytes unpadded) lists of about LANE_BYTES."""
    some, size = [], 0
    for b in batches:
        for d, t in zip(b.column(0), b.column(1)):
            p, n = payload_of(t.as_py())
            some.append((d.as_py(), p, n))
            size += len(p)
            if size >= LANE_BYTES:
                yield some
                some, size = [], 0
    if some:
        yield some


def blocks_of(streams: list[bytes], block: int = BLOCK) -> Iterator[Iterator[tuple[int, bytes]]]:
    """The PCM blocks of each stream: sample offset and signed 8-bit samples."""
    for p in decode_many(streams):
        pcm = (np.frombuffer(p, np.uint8) ^ 0x80).tobytes()
        yield ((at, pcm[at : at + block]) for at in range(0, len(pcm), block))


def _streams(batches, at: int) -> Iterator[list[tuple]]:
    """Rows of the batches, whose stream is column ``at``, in lists of about LANE_BYTES."""
    some, size = [], 0
    for b in batches:
        for r in zip(*b.columns):
            if r[at].is_valid:
                some.append([x.as_py() for x in r])
                size += len(some[-1][at])
            if size >= LANE_BYTES:
                yield some
                some, size = [], 0
    if some:
        yield some


def pcm_blocks(media: DataFrame, block: int = BLOCK) -> DataFrame:
    """doc_id, sample_offset, samples, pcm: blocks of a stream, each found by its sample offset; from doc_id, flac."""

    def run(batches):
        for some in _streams(batches, 1):
            for (d, _), blocks in zip(some, blocks_of([s for _, s in some], block)):
                at, pcm = zip(*blocks) if (blocks := list(blocks)) else ((), ())
                yield pa.RecordBatch.from_arrays([pa.array([d] * len(at), pa.int64()), pa.array(at, pa.int64()), pa.array(map(len, pcm), pa.int32()), pa.array(pcm, pa.binary())], ["doc_id", "sample_offset", "samples", "pcm"])

    return media.select("doc_id", "flac").mapInArrow(run, "doc_id long, sample_offset long, samples int, pcm binary")


def read_at(stream: bytes, sample: int, count: int) -> np.ndarray:
    """Samples [sample, sample + count) by way of the seek points, without reading frames before them."""
    meta = read_meta(stream)
    before = [x for x in meta["seek"] if x[0] <= sample] or [(0, 0, 0)]
    first, byte, _ = before[-1]
    at, got, have = meta["frames_at"] + byte, [], first
    while at < len(stream) and have < sample + count:
        s, at = decode_frame(stream, at, meta["bits"])
        got.append(s)
        have += len(s)
    s = np.concatenate(got) if got else np.zeros(0, np.int32)
    return s[sample - first : sample - first + count]


def store(docs: DataFrame, path: str | None = None) -> str:
    """Writes doc_id, n_bytes, flac of every row as a table and returns its folder."""
    path = path or new_path(docs.sparkSession, "flac")
    encoded(docs).write.option("compression", "zstd").option("parquet.compression.codec.zstd.level", "6").parquet(path)
    return path


def read_back(media: DataFrame) -> DataFrame:
    """What is stored of each text: sizes, digests, checksum of the tail and features, from its PCM blocks."""
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "pcm_blocks"]
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32()]

    def run(batches):
        for some in _streams(batches, 2):
            rows = []
            for (d, n, made), blocks in zip(some, blocks_of([m for _, _, m in some])):
                pcm, count = bytearray(), 0
                for at, b in blocks:
                    if at != len(pcm):
                        raise BadStream("block offset")
                    pcm += b
                    count += 1
                p = (np.frombuffer(pcm, np.uint8) ^ 0x80).tobytes()
                rows.append((d, n, len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-PAD:]), len(made), hashlib.sha256(made).hexdigest(), feature_of(p), count))
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names)

    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, pcm_blocks int"
    return media.select("doc_id", "n_bytes", "flac").mapInArrow(run, schema)


def op3_flac(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_back(spark.read.schema("doc_id long, n_bytes long, flac binary").parquet(store(table(spark, sf_dir, "documents"))))
