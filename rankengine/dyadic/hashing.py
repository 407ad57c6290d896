"""Pairwise and four-wise independent hashes as SQL expressions and in numpy, with equal results.

A hash is a polynomial over the integers modulo a prime above 2^32. Products go through two
limbs of 16 bits, so that no step leaves 64 bits. The expressions use only operators that every
SQL engine with 64-bit integers shares.
"""

from __future__ import annotations

import random

import numpy as np

PRIME = 4294967311


def coefficients(seed: int, level: int, row: int) -> tuple[int, int, int, int, int, int]:
    """(a, b) of the bucket hash and (c3, c2, c1, c0) of the sign hash."""
    rng = random.Random(seed * 1_000_003 + level * 1009 + row)
    return (rng.randrange(1, PRIME), *(rng.randrange(PRIME) for _ in range(5)))


def times(a: str, x: str) -> str:
    """a * x modulo the prime, both below 2^33."""
    return f"((((({a}) // 65536) * ({x})) % {PRIME}) * 65536 + (({a}) % 65536) * ({x})) % {PRIME}"


def bucket_sql(x: str, w: str) -> str:
    return f"((({times('a', x)}) + b) % {PRIME}) % {w}"


def sign_sql(x: str) -> str:
    """1 or -1 by the parity of a cubic polynomial."""
    one = f"(({times('c3', x)}) + c2) % {PRIME}"
    two = f"(({times(x, one)}) + c1) % {PRIME}"
    three = f"(({times(x, two)}) + c0) % {PRIME}"
    return f"1 - 2 * (({three}) % 2)"


def spark_sql(expression: str) -> str:
    """The same expression with Spark's integer division."""
    return expression.replace("//", "div")


def _times(a: int, x: np.ndarray) -> np.ndarray:
    return ((a // 65536 * x) % PRIME * 65536 + (a % 65536) * x) % PRIME


def _times_arrays(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return ((x // 65536 * y) % PRIME * 65536 + (x % 65536) * y) % PRIME


def bucket(x: np.ndarray, w: int, c: tuple) -> np.ndarray:
    return (_times(c[0], x.astype(np.int64)) + c[1]) % PRIME % w


def sign(x: np.ndarray, c: tuple) -> np.ndarray:
    x = x.astype(np.int64)
    h = (_times(c[2], x) + c[3]) % PRIME
    h = (_times_arrays(x, h) + c[4]) % PRIME
    h = (_times_arrays(x, h) + c[5]) % PRIME
    return 1 - 2 * (h % 2)


def values_sql(levels, rows: int, seed: int) -> str:
    """The coefficients as a VALUES list of (level, row, a, b, c3, c2, c1, c0)."""
    return ", ".join(f"({l}, {r}, {', '.join(map(str, coefficients(seed, l, r)))})" for l in levels for r in range(rows))
