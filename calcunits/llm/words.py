"""Vectorised words of many texts at once: one byte buffer, one 64-bit hash per word."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

#: Bytes of text handled at a time; a longer text is a chunk of its own. Texts of a slice of a batch.
CHUNK, TEXTS = 2 << 20, 1000
_BASE = 0x9E3779B97F4A7C55
#: A prime below 2^31 and a number of its field.
_PRIME, _ROOT = np.uint64(2147483629), 1234567891
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BLANK = np.zeros(256, bool)
_BLANK[[32, 9, 10, 11, 12, 13]] = True
_powers: list[np.ndarray] = []


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads each bit over all."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _power(n: int) -> list[np.ndarray]:
    """The first ``n`` powers of an odd number modulo 2^64 and of its inverse, and of a number modulo a prime and of its inverse."""
    if not _powers or len(_powers[0]) < n:
        size = n + n // 8
        up, down = np.full(size, _BASE, np.uint64), np.full(size, pow(_BASE, -1, 1 << 64), np.uint64)
        up[0] = down[0] = 1
        _powers[:] = [np.cumprod(up, dtype=np.uint64), np.cumprod(down, dtype=np.uint64), _field(_ROOT, size), _field(pow(_ROOT, -1, int(_PRIME)), size)]
    return [p[:n] for p in _powers]


def _field(x: int, size: int) -> np.ndarray:
    """Powers of ``x`` modulo the prime, by doubling."""
    out = np.ones(1, np.uint64)
    while len(out) < size:
        out = np.concatenate([out, out * np.uint64(pow(x, len(out), int(_PRIME))) % _PRIME])
    return out[:size]


@dataclass
class Chunk:
    """Texts ``first`` to ``first + len(lengths)`` of a list; each is preceded by ``pad`` bytes 0 and followed by one."""

    first: int
    lengths: np.ndarray
    starts: np.ndarray
    data: np.ndarray
    outside: np.ndarray  # the padding

    def words(self) -> tuple[np.ndarray, np.ndarray]:
        """Hash of each word and the number of its text in the chunk. Words are runs of bytes that are not blanks.

        A polynomial modulo 2^64 alone has words of alternating patterns that collide; its value is mixed with that of one over a prime field.
        """
        gap = _BLANK[self.data] | self.outside
        edge = np.flatnonzero(np.diff(gap.view(np.int8)))
        begin, end = edge[0::2] + 1, edge[1::2] + 1
        up, down, field_up, field_down = _power(len(self.data))
        byte = self.data.astype(np.uint64) + np.uint64(1)
        value = _between(byte * up, begin, end) * down[begin]
        field = _between(byte * field_up % _PRIME, begin, end) % _PRIME * field_down[begin] % _PRIME
        return mix(value + mix(field + ((end - begin).astype(np.uint64) << np.uint64(32)))), np.searchsorted(self.starts, begin, side="right") - 1


def _between(terms: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    total = np.zeros(len(terms) + 1, np.uint64)
    np.cumsum(terms, out=total[1:])
    return total[end] - total[begin]


def sliced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of at most TEXTS, so that few texts are Python objects at a time."""
    for batch in batches:
        for at in range(0, batch.num_rows, TEXTS):
            yield batch.slice(at, TEXTS)


def chunks(texts: list[bytes], pad: int = 1, lower: bool = True, most: int = CHUNK) -> Iterator[Chunk]:
    """All ``texts``, in order, ``most`` bytes at a time. ``lower``: A-Z become a-z."""
    at = 0
    while at < len(texts):
        size, end = 0, at
        while end < len(texts) and (end == at or size + len(texts[end]) <= most and end - at < 4000):
            size += len(texts[end])
            end += 1
        lengths = np.array([len(t) for t in texts[at:end]], dtype=np.int64)
        starts = np.cumsum(lengths + pad + 1) - lengths - 1
        data = np.frombuffer((bytes(pad) + (b"\0" + bytes(pad)).join(texts[at:end]) + b"\0"), dtype=np.uint8)
        outside = np.zeros(len(data) + 1, np.int8)
        np.add.at(outside, starts, -1)
        np.add.at(outside, starts + lengths, 1)
        outside = np.cumsum(outside[:-1], dtype=np.int64) >= 0
        yield Chunk(at, lengths, starts, _LOWER[data] if lower else data, outside)
        at = end
