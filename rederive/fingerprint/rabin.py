"""Fingerprints by polynomials over GF(2): the remainder of the content, read as a polynomial, modulo an irreducible one.

Two properties matter here: the value of a concatenation follows from the values and lengths of its parts, so the
parts of a file, or the extents of a dataset, are hashed apart and in parallel; and the chance that two given
contents of m bits collide is at most about m / 2**degree.
"""

from __future__ import annotations

import numpy as np


def _mul(a: int, b: int) -> int:
    out = 0
    while b:
        low = b & -b
        out ^= a * low  # a shift: low is a power of two
        b ^= low
    return out


def _mod(a: int, p: int) -> int:
    n = p.bit_length()
    while a.bit_length() >= n:
        a ^= p << (a.bit_length() - n)
    return a


def _gcd(a: int, b: int) -> int:
    while b:
        a, b = b, _mod(a, b)
    return a


def irreducible(p: int) -> bool:
    """Rabin's test for a polynomial of degree d: x**(2**d) = x, and no common factor at d over each prime factor."""
    d = p.bit_length() - 1

    def frobenius(k: int) -> int:
        x = 2
        for _ in range(k):
            x = _mod(_mul(x, x), p)
        return x

    primes = [q for q in range(2, d + 1) if d % q == 0 and all(q % r for r in range(2, q))]
    return frobenius(d) == _mod(2, p) and all(_gcd(p, frobenius(d // q) ^ 2) == 1 for q in primes)


#: Plain tables rather than cached functions: those don't travel to executors by value.
_polynomials: dict[int, int] = {}
_made: dict[int, Rabin] = {}


def polynomial(degree: int) -> int:
    """The first irreducible polynomial of the degree above a fixed starting point."""
    if degree in _polynomials:
        return _polynomials[degree]
    p = (1 << degree) | (0x9E3779B97F4A7C15F39CC0605CEDC835 & ((1 << degree) - 1)) | 1
    while not irreducible(p):
        p += 2
    _polynomials[degree] = p
    return p


class Rabin:
    def __init__(self, degree: int = 128) -> None:
        self.degree, self.p = degree, polynomial(degree)
        self.mask = (1 << degree) - 1
        self._powers: dict[int, int] = {}
        self.table = [_mod(b << degree, self.p) for b in range(256)]

    def of(self, data: bytes, start: int = 1) -> int:
        """The value of data with a leading 1 (so that leading zero bytes count); start: the value to go on from."""
        v, shift, mask, table = start, self.degree - 8, self.mask, self.table
        for b in data:
            v = ((v << 8) & mask) ^ table[v >> shift] ^ b
        return v

    def power(self, n_bytes: int) -> int:
        """x**(8 n) modulo the polynomial."""
        if n_bytes in self._powers:
            return self._powers[n_bytes]
        out, base, n = 1, _mod(1 << 8, self.p), n_bytes
        while n:
            if n & 1:
                out = _mod(_mul(out, base), self.p)
            base = _mod(_mul(base, base), self.p)
            n >>= 1
        self._powers[n_bytes] = out
        return out

    def concat(self, a: int, b: int, len_b: int) -> int:
        """The value of A followed by B, from their values and B's length in bytes."""
        x = self.power(len_b)
        return _mod(_mul(a, x), self.p) ^ b ^ x  # B's own leading 1 stood at 8 len_b

    def after(self, ab: int, a: int, len_b: int) -> int:
        """The value of B, from those of A followed by B and of A."""
        x = self.power(len_b)
        return ab ^ _mod(_mul(a, x), self.p) ^ x

    def of_large(self, data: bytes, column: int = 4096) -> int:
        """As ``of`` for degree 64, many blocks of the data at a time in numpy."""
        if self.degree != 64:
            raise ValueError("blocks are hashed at degree 64")
        n = len(data) // column
        if n < 2:
            return self.of(data)
        blocks = np.frombuffer(data, np.uint8, n * column).reshape(n, column)
        table, v = np.array(self.table, np.uint64), np.full(n, 1, np.uint64)
        for k in range(column):
            v = (v << np.uint64(8)) ^ table[(v >> np.uint64(56)).astype(np.intp)] ^ blocks[:, k]
        out = int(v[0])
        for x in v[1:]:
            out = self.concat(out, int(x), column)
        return self.of(data[n * column :], out)


def rabin(degree: int = 128) -> Rabin:
    if degree not in _made:
        _made[degree] = Rabin(degree)
    return _made[degree]


def hexed(v: int, degree: int = 128) -> str:
    return f"{v:0{degree // 4}x}"
