"""Keyed noise: a function of (secret, step, node), so that retries, speculation and new plans repeat a draw and never add one.

The md5 of the key gives 52 uniform bits. Floating-point noise leaks through its low bits; publish rounded counts or use the
geometric variant.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def uniform(*key: Column | str, digest: str = "md5") -> Column:
    """A uniform draw in (0, 1) from a key; sha256 for production, md5 where SQL engines must agree."""
    text = F.concat_ws("|", *[F.lit(k) if isinstance(k, str) else k.cast("string") for k in key])
    hexes = F.md5(text) if digest == "md5" else F.sha2(text, 256)
    return (F.conv(F.substring(hexes, 1, 13), 16, 10).cast("long").cast("double") + 0.5) / F.lit(float(1 << 52))


def laplace(u: Column, scale: Column | float) -> Column:
    """Inverse distribution function: mean 0, standard deviation sqrt(2) * scale."""
    b = F.lit(scale) if isinstance(scale, (int, float)) else scale
    return -b * F.signum(u - 0.5) * F.log(1 - 2 * F.abs(u - 0.5))


def geometric(u: Column, scale: Column | float) -> Column:
    """Two-sided geometric noise of ratio exp(-1/scale): whole numbers."""
    b = F.lit(scale) if isinstance(scale, (int, float)) else scale
    q = F.exp(-1 / b)
    # P(X <= k) = 1 - q**(k+1) / (1+q) for k >= 0, and q**(-k) / (1+q) for k < 0.
    upper = F.ceil(F.log((1 - u) * (1 + q)) / F.log(q)) - 1
    lower = -F.floor(F.log(u * (1 + q)) / F.log(q))
    return F.when(u < q / (1 + q) , F.least(lower, F.lit(-1))).when(u <= 1 / (1 + q), F.lit(0)).otherwise(F.greatest(upper, F.lit(1))).cast("double")


def draw(kind: str, u: Column, scale: Column) -> Column:
    if kind == "laplace":
        return laplace(u, scale)
    if kind == "geometric":
        return geometric(u, scale)
    if kind == "none":
        return F.lit(0.0)
    raise ValueError(f"no such noise: {kind}")


_SHIFTS = [(7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)]
_SINES = [int(abs(math.sin(i + 1)) * 2**32) for i in range(64)]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)


def leading_bits(prefix: bytes, keys: np.ndarray) -> np.ndarray:
    """The first 32 bits of the md5 of prefix + key, for many keys of one length (rows of bytes) at once."""
    return _digests(prefix, keys, first_only=True)[0].byteswap()


def uniforms(prefix: bytes, keys: np.ndarray) -> np.ndarray:
    """uniform() of prefix + key, for many keys at once."""
    a, b = (x.byteswap().astype(np.uint64) for x in _digests(prefix, keys)[:2])
    return ((a << np.uint64(20) | b >> np.uint64(12)).astype(np.float64) + 0.5) / float(1 << 52)


def _digests(prefix: bytes, keys: np.ndarray, first_only: bool = False) -> list[np.ndarray]:
    """The four words of each md5, or the first one."""
    rows, width = keys.shape
    size = len(prefix) + width
    text = np.zeros((rows, (size + 9 + 63) // 64 * 64), np.uint8)
    text[:, : len(prefix)] = np.frombuffer(prefix, np.uint8)
    text[:, len(prefix) : size] = keys
    text[:, size] = 0x80
    text[:, -8:] = np.frombuffer((8 * size).to_bytes(8, "little"), np.uint8)
    words = text.view("<u4")
    # Words without a byte of a key are the same in all rows: they are added as one number with the round's own.
    with_key = range(len(prefix) // 4, -(-size // 4))
    words = [np.ascontiguousarray(words[:, k]) if k in with_key else int(words[0, k]) if rows else 0 for k in range(words.shape[1])]
    state = [np.full(rows, x, np.uint32) for x in _START]
    f, g = np.empty(rows, np.uint32), np.empty(rows, np.uint32)
    for block in range(0, len(words), 16):
        a, b, c, d = (x.copy() for x in state)
        # The first word of the digest is made in round 60 and only moved by the others.
        short = first_only and block + 16 == len(words)
        for i in range(61 if short else 64):
            kind = i // 16
            if kind == 0:
                np.bitwise_xor(c, d, out=f)
                f &= b
                f ^= d
                at = i
            elif kind == 1:
                np.bitwise_xor(b, c, out=f)
                f &= d
                f ^= c
                at = (5 * i + 1) % 16
            elif kind == 2:
                np.bitwise_xor(b, c, out=f)
                f ^= d
                at = (3 * i + 5) % 16
            else:
                np.invert(d, out=f)
                f |= b
                f ^= c
                at = 7 * i % 16
            word = words[block + at]
            f += a
            if isinstance(word, int):
                f += np.uint32((_SINES[i] + word) & 0xFFFFFFFF)
            else:
                f += np.uint32(_SINES[i])
                f += word
            by = _SHIFTS[kind][i % 4]
            np.right_shift(f, np.uint32(32 - by), out=g)
            f <<= np.uint32(by)
            f |= g
            f += b
            a, b, c, d, f = d, f, b, c, a
        if short:
            return [state[0] + b]
        for own, new in zip(state, (a, b, c, d), strict=True):
            own += new
    return state
