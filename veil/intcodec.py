"""Codecs for ascending integer lists: differences, variable bytes, patched frames of reference, bitmaps.

Runs are coded as four lists: gaps between ends, lengths, steps and cardinalities; constant lists cost a few bytes.
"""

from __future__ import annotations

import numpy as np

FRAME = 128
CODECS = ("plain", "delta", "vbyte", "pfor", "bitmap")


def vbyte(values) -> bytes:
    out = bytearray()
    for v in values:
        v = int(v)
        while v >= 128:
            out.append(v & 127 | 128)
            v >>= 7
        out.append(v)
    return bytes(out)


def unvbyte(data: bytes, n: int, at: int = 0) -> tuple[list[int], int]:
    out = []
    for _ in range(n):
        shift = v = 0
        while data[at] >= 128:
            v |= (data[at] & 127) << shift
            shift, at = shift + 7, at + 1
        out.append(v | data[at] << shift)
        at += 1
    return out, at


def _bits(values: list[int], width: int) -> bytes:
    joined = 0
    for k, v in enumerate(values):
        joined |= v << k * width
    return joined.to_bytes(-(-len(values) * width // 8), "little")


def pfor(values: list[int]) -> bytes:
    """Frames of up to 128 values: the width that makes the frame shortest; what doesn't fit is patched behind."""
    out = bytearray()
    for i in range(0, len(values), FRAME):
        frame = [int(v) for v in values[i : i + FRAME]]
        widths = sorted({v.bit_length() for v in frame})
        cost = lambda w: -(-len(frame) * w // 8) + sum(1 + -(-(v.bit_length() - w) // 7) for v in frame if v.bit_length() > w)
        width = min(widths, key=cost)
        over = [(k, v >> width) for k, v in enumerate(frame) if v.bit_length() > width]
        out += bytes([width, len(over)]) + _bits([v & (1 << width) - 1 for v in frame], width)
        for k, v in over:
            out += bytes([k]) + vbyte([v])
    return bytes(out)


def unpfor(data: bytes, n: int, at: int = 0) -> tuple[list[int], int]:
    out: list[int] = []
    while len(out) < n:
        m = min(FRAME, n - len(out))
        width, over = data[at], data[at + 1]
        size = -(-m * width // 8)
        joined = int.from_bytes(data[at + 2 : at + 2 + size], "little")
        frame = [joined >> k * width & (1 << width) - 1 for k in range(m)]
        at += 2 + size
        for _ in range(over):
            k = data[at]
            (high,), at = unvbyte(data, 1, at + 1)
            frame[k] |= high << width
        out += frame
    return out, at


def encode(ids: list[int], codec: str = "pfor") -> bytes:
    """An ascending list, repeats allowed (but not in a bitmap)."""
    head = vbyte([len(ids)])
    if codec == "plain":
        return head + b"".join(int(i).to_bytes(8, "little") for i in ids)
    if codec == "bitmap":
        if not ids:
            return head
        base = ids[0]
        bits = np.zeros(ids[-1] - base + 1, np.uint8)
        bits[np.array(ids) - base] = 1
        return head + vbyte([base, len(bits)]) + np.packbits(bits, bitorder="little").tobytes()
    gaps = [b - a for a, b in zip([0, *ids[:-1]], ids, strict=False)]
    if codec == "delta":
        return head + b"".join(int(g).to_bytes(8, "little") for g in gaps)
    return head + (vbyte(gaps) if codec == "vbyte" else pfor(gaps))


def decode(data: bytes, codec: str = "pfor") -> list[int]:
    (n,), at = unvbyte(data, 1)
    if codec == "plain":
        return [int.from_bytes(data[at + 8 * k : at + 8 * k + 8], "little") for k in range(n)]
    if codec == "bitmap":
        if not n:
            return []
        (base, size), at = unvbyte(data, 2, at)
        bits = np.unpackbits(np.frombuffer(data, np.uint8, offset=at), bitorder="little")[:size]
        return [int(base + k) for k in np.flatnonzero(bits)]
    if codec == "delta":
        gaps = [int.from_bytes(data[at + 8 * k : at + 8 * k + 8], "little") for k in range(n)]
    else:
        gaps, _ = unvbyte(data, n, at) if codec == "vbyte" else unpfor(data, n, at)
    out, last = [], 0
    for g in gaps:
        last += g
        out.append(last)
    return out


def encode_runs(runs, codec: str = "pfor") -> bytes:
    """Runs (lo, hi, step, card) in ascending order of lo."""
    if not runs:
        return vbyte([0])
    if codec == "plain":
        return vbyte([len(runs)]) + b"".join(int(x).to_bytes(8, "little") for r in runs for x in ((r[0],) if r[0] == r[1] and r[3] == 1 else r))
    lo = [r[0] for r in runs]
    lists = ([b - a for a, b in zip([0, *lo[:-1]], lo, strict=True)], [(r[1] - r[0]) // r[2] for r in runs], [r[2] for r in runs], [r[3] for r in runs])
    out = vbyte([len(runs)])
    for values in lists:
        out += b"\0" + vbyte(values[:1]) if len(set(values)) == 1 else b"\1" + pfor(values)
    return out


def decode_runs(data: bytes) -> list[tuple[int, int, int, int]]:
    (n,), at = unvbyte(data, 1)
    if not n:
        return []
    lists = []
    for _ in range(4):
        if data[at] == 0:
            (v,), at = unvbyte(data, 1, at + 1)
            lists.append([v] * n)
        else:
            values, at = unpfor(data, n, at + 1)
            lists.append(values)
    out, lo = [], 0
    for gap, length, step, card in zip(*lists, strict=True):
        lo += gap
        out.append((lo, lo + length * step, step, card))
    return out
