"""Keys. They stay on the trusted side: no cloud plan ever holds one."""

from __future__ import annotations

import hashlib
import hmac
import secrets


def generate(bits: int = 128) -> bytes:
    """A uniform key; bits is the security parameter (128, 192 or 256 for AES)."""
    if bits not in (128, 192, 256):
        raise ValueError("AES keys have 128, 192 or 256 bits")
    return secrets.token_bytes(bits // 8)


def derive(master: bytes, domain: str) -> bytes:
    """The 128-bit key of one domain (table set and scheme)."""
    return hmac.new(master, domain.encode(), hashlib.sha256).digest()[:16]
