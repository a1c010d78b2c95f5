"""Hashes of many byte ranges at once, with numpy.

``Rolling(buf)`` keeps prefix sums of a polynomial over mixed byte values modulo
2**64; the hash of any range is a difference of two of them, shifted to position
zero by the inverse power. Equal ranges have equal hashes wherever they stand.
"""

from __future__ import annotations

import numpy as np

_SEED = np.random.default_rng(20240101)
#: Two independent families: values of the bytes, and bases. Ranges that must be told apart for certain carry a hash of each.
_BYTE = [_SEED.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1) for _ in range(2)]
_BASES = (0x9E3779B97F4A7C15, 0xD1342543DE82EF95)
_BASE = _BASES[0]
_POWERS: list[list[np.ndarray]] = [[np.ones(1, np.uint64), np.ones(1, np.uint64)] for _ in _BASES]


#: Powers of up to so many places stay in a worker.
KEPT = 1 << 21


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def _powers(n: int, family: int) -> tuple[np.ndarray, np.ndarray]:
    own = _POWERS[family]
    if len(own[0]) < n:
        size = 1 << int(n - 1).bit_length()
        made = []
        for base in (_BASES[family], pow(_BASES[family], -1, 2**64)):
            step = np.full(size, base, dtype=np.uint64)
            step[0] = 1
            made.append(np.cumprod(step, dtype=np.uint64))
        if size > KEPT:
            return made[0][:n], made[1][:n]
        own[:] = made
    return own[0][:n], own[1][:n]


class Rolling:
    """Hashes of ranges of bytes, or of symbols that are given as 64-bit values."""

    def __init__(self, buf: np.ndarray, family: int = 0):
        power, self.inverse = _powers(len(buf) + 1, family)
        values = _BYTE[family][buf] if buf.dtype == np.uint8 else mix(buf + np.uint64(family)) | np.uint64(1)
        self.sums = np.zeros(len(buf) + 1, np.uint64)
        np.cumsum(values * power[:-1], out=self.sums[1:])

    def windows(self, width: int) -> np.ndarray:
        """Hash of each range of that width, by start."""
        n = len(self.sums) - width
        return mix((self.sums[width:] - self.sums[:n]) * self.inverse[:n])

    def spans(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.inverse[start] + (end - start).astype(np.uint64))


_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True


class Words:
    """Words ``[^\\x20\\x09-\\x0D]+`` of many texts, A-Z lower-cased: hash, and index of the text, of each."""

    def __init__(self, texts: list[bytes]):
        self.buf = b" ".join(texts).lower() + b" "
        raw = np.frombuffer(self.buf, np.uint8)
        space = _SPACE[raw]
        edge = np.flatnonzero(space[1:] != space[:-1]) + 1
        if len(raw) and not space[0]:
            edge = np.concatenate([[0], edge])
        self.start, self.end = edge[0::2], edge[1::2]
        self.hash = Rolling(raw).spans(self.start, self.end) if len(self.start) else np.zeros(0, np.uint64)
        ends = np.cumsum([len(x) + 1 for x in texts], dtype=np.int64)
        self.text = np.searchsorted(ends, self.start, side="right")
        self.first = np.searchsorted(self.text, np.arange(len(texts) + 1))  # words of text k: first[k]..first[k+1]

    def shingles(self, width: int = 5) -> list[np.ndarray]:
        """Of each text, the sorted distinct hashes of its runs of width words; a shorter text is one run."""
        h, out = self.hash, []
        n = len(h) - width + 1
        if n > 0:
            run = np.zeros(n, np.uint64)
            for k in range(width):
                run = run * np.uint64(_BASE) + h[k : k + n]
            run = mix(run)
        for a, b in zip(self.first[:-1], self.first[1:]):
            if b - a >= width:
                out.append(np.unique(run[a : b - width + 1]))
            elif b > a:
                x = np.array([b - a], np.uint64)
                for k in range(a, b):
                    x = mix(x * np.uint64(0x5851F42D4C957F2D) + h[k : k + 1])
                out.append(x)
            else:
                out.append(np.zeros(0, np.uint64))
        return out


def in_runs(sizes: list[int], most: int):
    """Slices of consecutive items with up to `most` bytes together; a larger item stands alone."""
    begin = total = 0
    for k, n in enumerate(sizes):
        if total and total + n > most:
            yield slice(begin, k)
            begin, total = k, 0
        total += n
    if begin < len(sizes):
        yield slice(begin, len(sizes))


def as_bytes(column) -> list[bytes]:
    """An Arrow string column as UTF-8 bytes; null is empty."""
    import pyarrow as pa

    if pa.types.is_null(column.type):
        return [b""] * len(column)
    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]
