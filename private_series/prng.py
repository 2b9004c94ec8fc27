"""Seeded uniforms that Spark, Python and DuckDB compute alike.

13 hexadecimal digits of the MD5 of "seed:key", plus a half, over 2**52.  For tests and simulations; noise that
protects people comes from ``secure_rng``.
"""

from __future__ import annotations

import hashlib
import math
import secrets

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def u01(*parts) -> Column:
    cols = [p if isinstance(p, Column) else F.lit(p) for p in parts]
    return (F.conv(F.substring(F.md5(F.concat_ws(":", *[c.cast("string") for c in cols])), 1, 13), 16, 10).cast("double") + 0.5) / F.lit(2.0**52)


def u01_py(*parts) -> float:
    return (int(hashlib.md5(":".join(map(str, parts)).encode()).hexdigest()[:13], 16) + 0.5) / 2.0**52


def u01_sql(expression: str) -> str:
    return f"((('0x' || substr(md5({expression}), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0::DOUBLE)"


def laplace_py(u: float, scale: float) -> float:
    x = u - 0.5
    return -scale * math.copysign(1.0, x) * math.log(1 - 2 * abs(x))


def laplace_col(u: Column, scale: Column) -> Column:
    x = u - 0.5
    return -scale * F.signum(x) * F.log(1 - 2 * F.abs(x))


def secure_rng() -> np.random.Generator:
    return np.random.default_rng(secrets.randbits(256))


_SINES = [np.uint32(int(abs(math.sin(i + 1)) * 2**32)) for i in range(64)]
_TURNS = [t for four in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for t in four * 4]
_START = [np.array([[x]], np.uint32) for x in (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)]


def md5_heads(prefixes: list[bytes], suffixes: list[bytes]) -> np.ndarray:
    """First 64 bits of the MD5 of each prefix followed by each suffix, as an array of unsigned numbers (prefixes, suffixes).

    Prefixes of one length go together, some 32,000 messages at a time; messages beyond one block of MD5 go one by one.
    """
    out = np.empty((len(prefixes), len(suffixes)), np.uint64)
    lengths, longest = np.array([len(p) for p in prefixes], int), max(map(len, suffixes), default=0)
    for size in np.unique(lengths).tolist():
        rows = np.flatnonzero(lengths == size)
        if size + longest > 55:
            for r in rows.tolist():
                out[r] = [int.from_bytes(hashlib.md5(prefixes[r] + s).digest()[:8]) for s in suffixes]
            continue
        ends = np.frombuffer(b"".join((bytes(size) + s + b"\x80").ljust(56, b"\0") + (8 * (size + len(s))).to_bytes(8, "little") for s in suffixes), "<u4").reshape(-1, 16)
        step = max(1, 32_768 // max(1, len(suffixes)))
        for first in range(0, len(rows), step):
            some = rows[first : first + step]
            begins = np.frombuffer(b"".join(prefixes[r].ljust(64, b"\0") for r in some.tolist()), "<u4").reshape(-1, 16)
            out[some] = _md5_blocks(begins, ends)
    return out


def _md5_blocks(begins: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Of all pairs of a beginning and an end of a block; what depends on one of them alone is computed once for it."""
    words = [begins[:, k, None] if not ends[:, k].any() else ends[None, :, k] if not begins[:, k].any() else begins[:, k, None] | ends[None, :, k] for k in range(16)]
    (a, b, c, d), shape = _START, (len(begins), len(ends))
    for i in range(64):
        if i < 16:
            f, k = (c ^ d) & b ^ d, i
        elif i < 32:
            f, k = (b ^ c) & d ^ c, (5 * i + 1) % 16
        elif i < 48:
            f, k = b ^ c ^ d, (3 * i + 5) % 16
        else:
            f, k = (~d | b) ^ c, 7 * i % 16
        more = a + (words[k] + _SINES[i])
        f = np.add(f, more, out=f) if f.shape == shape else f + more
        turned = f << np.uint32(_TURNS[i])
        f >>= np.uint32(32 - _TURNS[i])
        turned |= f
        a, d, c, b = d, c, b, np.add(turned, b, out=turned) if turned.shape == shape else turned + b
    return (a + _START[0]).byteswap().astype(np.uint64) << np.uint64(32) | (b + _START[1]).byteswap()


def u01_heads(prefixes: list[bytes], suffixes: list[bytes]) -> np.ndarray:
    """What ``u01`` gives for each prefix followed by each suffix."""
    return ((md5_heads(prefixes, suffixes) >> np.uint64(12)).astype(float) + 0.5) / 2.0**52
