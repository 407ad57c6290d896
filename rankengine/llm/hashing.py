"""Array hashing of bytes: words, shingles and fixed-length grams of many texts at once."""

from __future__ import annotations

import numpy as np

MULTIPLIER = np.uint64(0xD6E8FEB86659FD93)
INVERSE = np.uint64(pow(int(MULTIPLIER), -1, 1 << 64))


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection that spreads every bit over all bits."""
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def fixed_values(n: int, seed: int = 1) -> np.ndarray:
    return mix((np.arange(n, dtype=np.uint64) + np.uint64(seed)) * np.uint64(0x9E3779B97F4A7C15))


#: What a byte adds to a polynomial; A-Z as a-z in the second table.
BYTES = fixed_values(256)
LOWERED = BYTES.copy()
LOWERED[65:91] = BYTES[97:123]
#: White space: \x20 and \x09-\x0D.
SPACE = np.zeros(256, bool)
SPACE[[0x20, 9, 10, 11, 12, 13]] = True

_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers.get("up", ())) < n:
        size = max(n, 1 << 19)
        _powers["up"] = np.concatenate(([np.uint64(1)], np.cumprod(np.full(size - 1, MULTIPLIER))))
        _powers["down"] = np.concatenate(([np.uint64(1)], np.cumprod(np.full(size - 1, INVERSE))))
    return _powers["up"][:n], _powers["down"][:n]


def prefix_sums(data: np.ndarray, values: np.ndarray = BYTES) -> np.ndarray:
    sums = np.empty(len(data) + 1, np.uint64)
    sums[0] = 0
    np.cumsum(values[data] * powers(len(data))[0], out=sums[1:])
    return sums


def span_hashes(sums: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """One number for the bytes of each span, wherever it stands."""
    return mix((sums[ends] - sums[starts]) * powers(len(sums))[1][starts])


def join(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """All bytes with a space after each text, and where each text starts (one more at the end)."""
    data = np.frombuffer(b" ".join([*texts, b""]), np.uint8)
    return data, np.concatenate(([0], np.cumsum([len(t) + 1 for t in texts]))).astype(np.int64)


def shingle_sets(texts: list[bytes], size: int = 5) -> list[np.ndarray]:
    """The distinct word shingles of each text, as ascending 64-bit hashes; fewer words make one shingle."""
    data, borders = join(texts)
    space = SPACE[data]
    word = ~space
    first = word.copy()
    first[1:] &= space[:-1]
    last = word.copy()
    last[:-1] &= space[1:]
    starts, ends = np.nonzero(first)[0], np.nonzero(last)[0] + 1
    if len(data) and word[-1]:
        ends[-1:] = len(data)
    words = span_hashes(prefix_sums(data, LOWERED), starts, ends)
    of = np.searchsorted(starts, borders)
    factors = fixed_values(size, 77) | np.uint64(1)
    n = len(words) - size + 1
    full = np.zeros(max(n, 0), np.uint64)
    for k in range(size):
        full += words[k : k + len(full)] * factors[k]
    full = mix(full + np.uint64(size))
    out = []
    for a, b in zip(of[:-1].tolist(), of[1:].tolist()):
        if b - a >= size:
            own = np.sort(full[a : b - size + 1])
            out.append(own[np.concatenate(([True], own[1:] != own[:-1]))])
        elif b > a:
            out.append(mix(np.array([(words[a:b] * factors[: b - a]).sum() + np.uint64(b - a)], np.uint64)))
        else:
            out.append(np.empty(0, np.uint64))
    return out


def set_print(tokens: np.ndarray) -> tuple[int, int]:
    """128 bits that name a set: two sums over differently mixed members."""
    a = int(mix(tokens ^ np.uint64(0x5851F42D4C957F2D)).sum(dtype=np.uint64))
    b = int(mix(tokens + np.uint64(0x14057B7EF767814F)).sum(dtype=np.uint64)) ^ len(tokens)
    return a - (1 << 64) if a >> 63 else a, b - (1 << 64) if b >> 63 else b
