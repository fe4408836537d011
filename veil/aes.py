"""AES-128 of many blocks at once, in NumPy.

Spark's aes_encrypt sets a cipher up for every row; table look-ups over whole batches give the same blocks some twenty times
faster. Used in Arrow UDFs of the trusted side. The tables follow from the field's arithmetic.
"""

from __future__ import annotations

import numpy as np


def _times(a: int, b: int) -> int:
    """Product in the field of 256 elements."""
    out = 0
    while b:
        out ^= a if b & 1 else 0
        a, b = a << 1 ^ (0x11B if a & 128 else 0), b >> 1
    return out


#: what was made before, in this process (functools' caches can't travel by value)
_MADE: dict = {}


def _tables() -> tuple[np.ndarray, list[np.ndarray]]:
    if "tables" not in _MADE:
        _MADE["tables"] = _make_tables()
    return _MADE["tables"]


def _make_tables() -> tuple[np.ndarray, list[np.ndarray]]:
    power = [1]
    for _ in range(254):
        power.append(_times(power[-1], 3))
    log = {x: i for i, x in enumerate(power)}
    box = []
    for x in range(256):
        y = power[-log[x] % 255] if x else 0
        y = y ^ y << 1 ^ y << 2 ^ y << 3 ^ y << 4
        box.append((y & 255 ^ y >> 8) ^ 0x63)
    words = [_times(s, 2) << 24 | s << 16 | s << 8 | _times(s, 3) for s in box]
    turn = lambda w, by: (w >> by | w << 32 - by) & 0xFFFFFFFF
    return np.array(box, np.uint32), [np.array([turn(w, 8 * k) for w in words], np.uint32) for k in range(4)]


def _schedule(key: bytes) -> np.ndarray:
    if key not in _MADE:
        _MADE[key] = _make_schedule(key)
    return _MADE[key]


def _make_schedule(key: bytes) -> np.ndarray:
    if len(key) != 16:
        raise ValueError("128-bit keys only")
    box = _tables()[0]
    w = [int.from_bytes(key[4 * i : 4 * i + 4], "big") for i in range(4)]
    sub = lambda x: sum(int(box[x >> s & 255]) << s for s in (0, 8, 16, 24))
    round_constant = 1
    for i in range(4, 44):
        t = w[-1]
        if i % 4 == 0:
            t = sub((t << 8 | t >> 24) & 0xFFFFFFFF) ^ round_constant << 24
            round_constant = _times(round_constant, 2)
        w.append(w[-4] ^ t)
    return np.array(w, np.uint32)


def encrypt_blocks(blocks: np.ndarray, key: bytes) -> np.ndarray:
    """blocks: uint8 of shape (n, 16); the same shape comes back."""
    (box, (t0, t1, t2, t3)), w = _tables(), _schedule(key)
    s = [np.ascontiguousarray(blocks[:, 4 * c : 4 * c + 4]).view(">u4").reshape(-1).astype(np.uint32) ^ w[c] for c in range(4)]
    byte = lambda x, k: (x >> np.uint32(k)) & np.uint32(255)
    for r in range(1, 10):
        s = [t0[byte(s[c], 24)] ^ t1[byte(s[(c + 1) % 4], 16)] ^ t2[byte(s[(c + 2) % 4], 8)] ^ t3[byte(s[(c + 3) % 4], 0)] ^ w[4 * r + c] for c in range(4)]
    last = [
        (box[byte(s[c], 24)] << np.uint32(24) | box[byte(s[(c + 1) % 4], 16)] << np.uint32(16) | box[byte(s[(c + 2) % 4], 8)] << np.uint32(8) | box[byte(s[(c + 3) % 4], 0)]) ^ w[40 + c]
        for c in range(4)
    ]
    return np.stack(last, axis=1).astype(">u4").view(np.uint8).reshape(-1, 16)


def id_blocks(ids: np.ndarray) -> np.ndarray:
    """Eight bytes of each id, padded as PKCS has it."""
    out = np.full((len(ids), 16), 8, np.uint8)
    out[:, :8] = ids.astype(">i8").view(np.uint8).reshape(-1, 8)
    return out


def words(ids: np.ndarray, key: bytes) -> np.ndarray:
    """The first eight bytes of each id's block, as uint64. Equal ids are encrypted once."""
    distinct, back = np.unique(ids.astype(np.int64), return_inverse=True)
    first = np.ascontiguousarray(encrypt_blocks(id_blocks(distinct), key)[:, :8]).view(">u8").reshape(-1).astype(np.uint64)
    return first[back]


def encrypt_texts(values: list[bytes], key: bytes) -> list[bytes]:
    """ECB with PKCS padding of each value."""
    padded = [v + bytes([16 - len(v) % 16]) * (16 - len(v) % 16) for v in values]
    joined = np.frombuffer(b"".join(padded), np.uint8).reshape(-1, 16)
    out = encrypt_blocks(joined, key).tobytes() if len(joined) else b""
    ends = np.cumsum([0, *map(len, padded)]).tolist()
    return [out[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]
