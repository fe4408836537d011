"""Random powers of fixed bases modulo big integers, a batch at once in NumPy.

Residues stand as their remainders modulo primes of some 23 bits, as floats. A product is taken prime by prime; it is brought back
below the modulus by one matrix product, which adds up what each remainder is worth and takes off whole multiples of the primes'
product. All numbers stay below 2 ** 53, so floats are exact. A power is a product of entries of a table for each digit of its
exponent.
"""

from __future__ import annotations

import secrets

import numpy as np

DIGIT = 10
#: rows of a batch: they stay in a core's cache
ROWS = 256


def _primes(bits: int, product: int) -> list[int]:
    """The largest primes of so many bits whose product has that many bits."""
    sieve = np.ones(1 << 16, bool)
    low = (1 << bits) - len(sieve)
    for p in range(2, 1 << (bits + 1) // 2):
        sieve[-low % p :: p] = False
    out, whole = [], 1
    for x in np.flatnonzero(sieve)[::-1]:
        out.append(low + int(x))
        whole *= out[-1]
        if whole.bit_length() > product:
            return out
    raise ValueError("too large a modulus")


class Residues:
    """Products modulo one number. Inside, a batch is a matrix (rows, primes); what a row stands for is below 2 ** 31 moduli."""

    def __init__(self, modulus: int):
        self.modulus = modulus
        need = 2 * modulus.bit_length() + 64
        for bits in (23, 22, 21):
            self.primes = _primes(bits, need)
            if len(self.primes) << 2 * bits <= 1 << 53:
                break
        else:
            raise ValueError("too large a modulus")
        whole = 1
        for p in self.primes:
            whole *= p
        rest = [whole // p for p in self.primes]
        self.m = np.array(self.primes, np.float64)
        self.inverse = 1 / self.m
        self.share = np.array([pow(r, -1, p) for r, p in zip(rest, self.primes, strict=True)], np.float64)
        self.back = np.array([[r % modulus % p for p in self.primes] for r in rest], np.float64)
        self.back = np.concatenate([self.back, self.of([whole % modulus])])
        limbs = -(-modulus.bit_length() // 16)
        self.limbs = np.array([self._limbs(r % modulus, limbs) for r in [*rest, whole]])

    @staticmethod
    def _limbs(x: int, n: int) -> np.ndarray:
        return np.frombuffer(x.to_bytes(2 * n, "little"), "<u2").astype(np.float64)

    def of(self, values: list[int]) -> np.ndarray:
        return np.array([[v % p for p in self.primes] for v in values], np.float64)

    def _mod(self, x: np.ndarray, q: np.ndarray | None = None) -> np.ndarray:
        """In place, with q as room to work in."""
        q = np.multiply(x, self.inverse, out=q)
        np.floor(q, out=q)
        q *= self.m
        x -= q
        return x

    def shares(self, x: np.ndarray) -> np.ndarray:
        """Remainders times what turns them into coefficients of the primes' product: one side of each product has it."""
        return self._mod(x * self.share)

    def _coefficients(self, c: np.ndarray) -> np.ndarray:
        """Shares, and in the last column how often the primes' product is in their sum, to be taken off. What the sum stands for is
        below a quarter of that product, so a quarter more keeps rounding from changing the floor."""
        c[:, -1] = -np.floor(c[:, :-1] @ self.inverse + 0.25)
        return c

    def times(self, x: np.ndarray, shares: np.ndarray, room: tuple | None = None) -> np.ndarray:
        """x * y, y given by its shares, in place of x. Room: matrices to work in, one of them with another column."""
        wide, q = room or (np.empty((len(x), x.shape[1] + 1)), np.empty_like(x))
        self._mod(np.multiply(x, shares, out=wide[:, :-1]), q)
        return self._mod(np.matmul(self._coefficients(wide), self.back, out=x), q)

    def integers(self, x: np.ndarray) -> list[int]:
        """What rows stand for, below the modulus."""
        limbs = (self._coefficients(np.pad(self.shares(x), ((0, 0), (0, 1)))) @ self.limbs).astype(np.int64)
        while True:
            carry = limbs[:, :-1] >> 16
            if not carry.any():
                break
            limbs[:, :-1] -= carry << 16
            limbs[:, 1:] += carry
        low, top = limbs[:, :-1].astype("<u2"), 16 * (limbs.shape[1] - 1)
        return [(int.from_bytes(h.tobytes(), "little") + (t << top)) % self.modulus for h, t in zip(low, limbs[:, -1].tolist(), strict=True)]


class Powers:
    """Powers of one base to exponents below 2 ** bits."""

    def __init__(self, base: int, modulus: int, bits: int):
        self.residues = r = Residues(modulus)
        self.tables = []
        for _ in range(-(-bits // DIGIT)):
            row, step = r.of([1]), base
            while len(row) < 1 << DIGIT:
                row = np.concatenate([row, r.times(row.copy(), r.shares(r.of([step])))])
                step = step * step % modulus
            self.tables.append(r.shares(row).astype(np.float32))  # below 2 ** 24: exact
            base = step

    def random(self, n: int) -> np.ndarray:
        """The digits of n random exponents, a row each, as many as there are tables."""
        raw = np.frombuffer(secrets.token_bytes(2 * n * len(self.tables)), np.uint16)
        return (raw & (1 << DIGIT) - 1).reshape(n, len(self.tables))

    def digits(self, exponents: list[int]) -> np.ndarray:
        k = len(self.tables)
        width = -(-k * DIGIT // 8)
        raw = np.frombuffer(b"".join(e.to_bytes(width, "little") for e in exponents), np.uint8).reshape(len(exponents), width)
        bits = np.unpackbits(raw, axis=1, bitorder="little")[:, : k * DIGIT]
        return bits.reshape(len(exponents), k, DIGIT) @ (1 << np.arange(DIGIT))

    def of(self, digits: np.ndarray) -> list[int]:
        out, r = [], self.residues
        for at in range(0, len(digits), ROWS):
            part = digits[at : at + ROWS]
            x, q = np.ones((2, len(part), len(r.primes)))
            wide, entries = np.empty((len(x), x.shape[1] + 1)), np.empty(x.shape, np.float32)
            for k, table in enumerate(self.tables):
                r.times(x, np.take(table, part[:, k], 0, entries, "clip"), (wide, q))
            out += r.integers(x)
        return out
