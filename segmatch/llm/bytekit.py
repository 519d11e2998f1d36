"""Vectorised byte kernels over Arrow string columns.

All kernels work on *chunks*: a run of consecutive rows whose UTF-8 bytes lie
next to each other in one Arrow buffer. A chunk holds about ``CHUNK_BYTES``
bytes (one longer row makes a longer chunk), so a worker's memory is bounded by
the chunk and its longest row, never by the partition.

Nulls count as empty texts in every kernel.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 1 << 20

_U = np.uint64
_MULT = 0x9E3779B97F4A7C15  # odd, so it has an inverse modulo 2**64
_INV = pow(_MULT, -1, 1 << 64)


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash; a bijection."""
    x = x ^ (x >> _U(30))
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


def _byte_codes() -> np.ndarray:
    return mix64(np.arange(1, 257, dtype=np.uint64) * _U(0xD1342543DE82EF95))


BYTE_CODE = _byte_codes()

_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """``_MULT**i`` and its inverse for i < n, grown on demand."""
    have = _powers.get("p")
    if have is None or len(have) < n:
        size = max(n, CHUNK_BYTES + 4096)
        for name, base in (("p", _MULT), ("q", _INV)):
            step = np.full(size, _U(base), dtype=np.uint64)
            step[0] = 1
            _powers[name] = np.cumprod(step, dtype=np.uint64)
    return _powers["p"], _powers["q"]


class Chunk(NamedTuple):
    """Rows ``first .. first+len(offsets)-2`` of a batch; ``data[offsets[i]:offsets[i+1]]`` is row i."""

    first: int
    data: np.ndarray
    offsets: np.ndarray


def chunks(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[Chunk]:
    """Cut a string or binary column into chunks without copying its bytes."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    if n == 0:
        return
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    large = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offs, data = column.buffers()
    off = np.frombuffer(offs, dtype=np.int64 if large else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    at = 0
    while at < n:
        end = int(np.searchsorted(off, off[at] + limit, side="right")) - 1
        end = min(n, max(end, at + 1))
        yield Chunk(at, raw[off[at] : off[end]], off[at : end + 1] - off[at])
        at = end


#: 1 for the separators of white-space words: space and 0x09-0x0D.
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_CODE_LOWER = BYTE_CODE[LOWER]


def word_spans(chunk: Chunk, separator: np.ndarray = _SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words of a chunk, and for each row the index of its first word (one more at the end)."""
    n = len(chunk.data)
    if n == 0:
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(len(chunk.offsets), np.int64)
    inside = ~separator[chunk.data]
    edge = np.zeros(n + 1, dtype=bool)
    edge[chunk.offsets] = True
    begins = inside.copy()
    begins[1:] &= ~inside[:-1] | edge[1:n]
    stops = inside.copy()
    stops[:-1] &= ~inside[1:] | edge[1:n]
    starts = np.flatnonzero(begins)
    ends = np.flatnonzero(stops) + 1
    return starts, ends, np.searchsorted(starts, chunk.offsets)


def span_hashes(chunk: Chunk, starts: np.ndarray, ends: np.ndarray, lower: bool = True) -> np.ndarray:
    """A 64-bit hash of each byte span; with ``lower``, A-Z count as a-z."""
    n = len(chunk.data)
    p, q = powers(n + 1)
    code = (_CODE_LOWER if lower else BYTE_CODE)[chunk.data]
    code *= p[:n]
    total = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(code, out=total[1:])
    h = (total[ends] - total[starts]) * q[starts]
    h += (ends - starts).astype(np.uint64) * _U(0xA24BAED4963EE407)
    return mix64(h)


def shingle_hashes(words: np.ndarray, width: int) -> np.ndarray:
    """Order-dependent hash of each run of ``width`` consecutive word hashes."""
    n = len(words) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h = words[:n].copy()
    for i in range(1, width):
        h = mix64(h * _U(0x9FB21C651E98DF25) + words[i : i + n])
    return mix64(h + _U(width))


def shingle_sets(column: pa.Array, width: int) -> Iterator[tuple[int, np.ndarray]]:
    """(row, sorted distinct shingle hashes): words as in ``word_spans``, A-Z as a-z.

    A text of fewer than ``width`` words has its whole word sequence as its only
    shingle; one without words has the empty set.
    """
    for chunk in chunks(column):
        starts, ends, first = word_spans(chunk)
        words = span_hashes(chunk, starts, ends)
        grams = shingle_hashes(words, width)
        for i in range(len(chunk.offsets) - 1):
            a, b = int(first[i]), int(first[i + 1])
            if b - a >= width:
                yield chunk.first + i, np.unique(grams[a : b - width + 1])
            elif b > a:
                yield chunk.first + i, shingle_hashes(words[a:b], b - a)
            else:
                yield chunk.first + i, np.zeros(0, np.uint64)
