"""Short tags for shingles and groups: irreducible-polynomial fingerprints and two hashes."""

from __future__ import annotations

import math
import random
from dataclasses import dataclass
from functools import cache

from pyspark.sql import Column
from pyspark.sql import functions as F


def hash64(*cols) -> Column:
    """Fast 64-bit hash, whole-stage code."""
    return F.xxhash64(*cols)


def md5_60(col) -> Column:
    """60 bits of MD5; other engines compute the same number."""
    return F.conv(F.substring(F.md5(col), 1, 15), 16, 10).cast("long")


def _mod(a: int, m: int) -> int:
    d = m.bit_length()
    while a.bit_length() >= d:
        a ^= m << (a.bit_length() - d)
    return a


def _mul(a: int, b: int, m: int) -> int:
    out = 0
    while b:
        if b & 1:
            out ^= a
        b >>= 1
        a = _mod(a << 1, m)
    return _mod(out, m)


def is_irreducible(poly: int) -> bool:
    """Rabin's test over GF(2); bit i of ``poly`` is the coefficient of x^i."""
    degree = poly.bit_length() - 1

    def frobenius(times: int) -> int:
        x = 2
        for _ in range(times):
            x = _mul(x, x, poly)
        return x

    if degree < 1 or frobenius(degree) != _mod(2, poly):
        return False
    for p in {q for q in range(2, degree + 1) if degree % q == 0 and all(q % d for d in range(2, q))}:
        a, b = poly, frobenius(degree // p) ^ 2
        while b:
            a, b = b, _mod(a, b)
        if a != 1:
            return False
    return True


def irreducible_polynomials(degree: int, count: int, seed: int = 1) -> list[int]:
    """Distinct random irreducible polynomials of one degree."""
    rng, found = random.Random(seed), []
    while len(found) < count:
        p = (1 << degree) | rng.getrandbits(degree) | 1
        if p not in found and is_irreducible(p):
            found.append(p)
    return found


@dataclass(frozen=True)
class Gf2Fingerprint:
    """Remainder of a byte string, led by a one bit, by an irreducible polynomial of degree <= 59."""

    poly: int

    @property
    def degree(self) -> int:
        return self.poly.bit_length() - 1

    def table(self) -> list[int]:
        """What the four bits shifted out of the register fold back into it."""
        return [_mod(n << self.degree, self.poly) for n in range(16)]

    def of_bytes(self, data: bytes) -> int:
        table, mask, r = self.table(), (1 << self.degree) - 1, 1
        for nibble in data.hex():
            top = r >> (self.degree - 4)
            r = (((r << 4) & mask) | int(nibble, 16)) ^ table[top]
        return r

    def column(self, col) -> Column:
        """Native form over the UTF-8 bytes of a string column."""
        d, table = self.degree, F.array(*[F.lit(x).cast("long") for x in self.table()])
        low = F.lit((1 << (d - 4)) - 1).cast("long")
        digit = lambda x: F.conv(x, 16, 10).cast("long")
        step = lambda r, x: F.shiftleft(r.bitwiseAND(low), 4).bitwiseOR(digit(x)).bitwiseXOR(F.element_at(table, F.shiftrightunsigned(r, d - 4).cast("int") + 1))
        return F.aggregate(F.regexp_extract_all(F.hex(F.col(col) if isinstance(col, str) else col), F.lit("."), F.lit(0)), F.lit(1).cast("long"), step)


@dataclass(frozen=True)
class WideFingerprint:
    """Remainder of a byte string, led by a one bit, by an irreducible polynomial of degree 64, as a signed long."""

    poly: int

    def __post_init__(self):
        if self.poly.bit_length() != 65:
            raise ValueError("the polynomial's degree is 64")

    def table(self) -> list[int]:
        """What the byte shifted out of the register folds back into it."""
        return [_mod(n << 64, self.poly) for n in range(256)]

    def of_bytes(self, data: bytes) -> int:
        table, mask, r = self.table(), (1 << 64) - 1, 1
        for b in data:
            r = (((r << 8) & mask) | b) ^ table[r >> 56]
        return r - (1 << 64) if r >> 63 else r

    def column(self, col) -> Column:
        """Native form over the UTF-8 bytes of a string column: one table lookup a byte."""
        table = F.array(*[F.lit(x - (1 << 64) if x >> 63 else x).cast("long") for x in self.table()])
        byte = lambda x: F.conv(x, 16, 10).cast("long")
        step = lambda r, x: F.shiftleft(r, 8).bitwiseOR(byte(x)).bitwiseXOR(F.element_at(table, F.shiftrightunsigned(r, 56).cast("int") + 1))
        return F.aggregate(F.regexp_extract_all(F.hex(F.col(col) if isinstance(col, str) else col), F.lit(".."), F.lit(0)), F.lit(1).cast("long"), step)


@cache
def wide_fingerprints() -> tuple[WideFingerprint, WideFingerprint]:
    """Two polynomials that differ: for shingles, and for groups of minima."""
    return tuple(map(WideFingerprint, irreducible_polynomials(64, 2, seed=64)))


def tag(fp: str, part: int = 0):
    """Column function of a fingerprint by name: hash64, md5_60, or poly (``part``: 0 for elements, 1 for groups)."""
    if fp == "hash64":
        return hash64
    if fp == "md5_60":
        return md5_60
    if fp == "poly":
        return wide_fingerprints()[part].column
    raise ValueError("fp is hash64, md5_60 or poly")


def fingerprint_bits_needed(m: float) -> float:
    """Length at which m documents' tags hardly collide."""
    return 2 * math.log2(m) + 20


def collision_probability(bits: int) -> float:
    return 2.0**-bits


def expected_collisions(n: float, bits: int) -> float:
    """Expected equal pairs among n distinct values."""
    return n * (n - 1) / 2 * 2.0**-bits
