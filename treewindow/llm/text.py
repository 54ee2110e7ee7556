"""Vectorised text primitives: byte classes, words as byte ranges, and their 64-bit hashes."""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np

_MUL = 0x9E3779B97F4A7C15 | 1
_INV = pow(_MUL, -1, 1 << 64)


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser; every input bit reaches every output bit."""
    x = x.astype(np.uint64, copy=True)
    for shift, mul in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x ^= x >> np.uint64(shift)
        x *= np.uint64(mul)
    return x ^ (x >> np.uint64(31))


_LETTER = mixed(np.arange(1, 257, dtype=np.uint64))
_powers: dict[str, np.ndarray] = {}


def powers(n: int, base: int, name: str) -> np.ndarray:
    have = _powers.get(name)
    if have is None or len(have) < n:
        steps = np.full(max(n, 1 << 20), base, np.uint64)
        steps[0] = 1
        _powers[name] = have = np.cumprod(steps, dtype=np.uint64)
    return have[:n]


def prefix_sums(data: np.ndarray) -> np.ndarray:
    """n + 1 sums of a polynomial over the bytes, for range_hashes()."""
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_LETTER[data] * powers(len(data), _MUL, "mul"), out=out[1:])
    return out


def range_hashes(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A hash of each byte range; equal for equal bytes wherever they stand."""
    inverse = powers(len(sums), _INV, "inv")
    return mixed((sums[end] - sums[start]) * inverse[start] + (end - start).astype(np.uint64))


def joined(texts: Iterable[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of the texts with a zero byte after each, and where each text starts (one more at the end)."""
    parts = [b"" if not isinstance(t, str) else t.encode("utf-8", "surrogatepass") for t in texts]
    starts = np.zeros(len(parts) + 1, np.int64)
    np.cumsum([len(p) + 1 for p in parts], out=starts[1:])
    return np.frombuffer(b"\0".join([*parts, b""]), np.uint8), starts


def lowered(data: np.ndarray) -> np.ndarray:
    """A-Z in lower case, all else as it is."""
    return np.where((data >= 65) & (data <= 90), data + 32, data).astype(np.uint8)


def runs(member: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the runs of true values."""
    edge = np.diff(member.view(np.int8), prepend=np.int8(0), append=np.int8(0))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


#: Bytes of words: digits, letters in lower case, and all of code points from 0x80 on.
WORD_BYTES = np.zeros(256, bool)
WORD_BYTES[0x30:0x3A] = WORD_BYTES[0x61:0x7B] = WORD_BYTES[0x80:] = True
#: Bytes between words that white space parts; the zero byte is not one of them.
SPACE_BYTES = np.zeros(256, bool)
SPACE_BYTES[[0x20, *range(0x09, 0x0E)]] = True
