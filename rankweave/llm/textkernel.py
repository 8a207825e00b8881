"""Vectorised work on many texts at once: bytes, words, exact codes and ragged gathers.

A block is the bytes of some whole texts laid end to end. Texts are never cut: a text longer than the
block limit is a block of its own.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from itertools import pairwise

import numpy as np
import pyarrow as pa

BLOCK_BYTES = 1 << 20
#: Rows of an Arrow batch that are unpacked at a time.
SLICE_ROWS = 1024

#: The six ASCII white-space bytes.
SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True


def raw_texts(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of a string column; null is empty."""
    if pa.types.is_null(column.type):
        return [b""] * len(column)
    kind = pa.large_binary() if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type) else pa.binary()
    return [x or b"" for x in column.cast(kind).to_pylist()]


def _give_back() -> None:
    """Returns freed memory to the system: worker processes outlive their tasks, and share an executor's memory with its JVM."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass  # a C library without it


def sliced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Parts of each batch, so that few texts are held as Python objects at once; an empty batch passes as it is."""
    for batch in batches:
        for at in range(0, max(batch.num_rows, 1), SLICE_ROWS):
            yield batch.slice(at, SLICE_ROWS)
        del batch
        _give_back()


def blocks(texts: list[bytes], limit: int = BLOCK_BYTES) -> Iterator[tuple[int, int]]:
    """Ranges of texts whose bytes together stay below the limit, one text at least."""
    first, held = 0, 0
    for i, text in enumerate(texts):
        if i > first and held + len(text) > limit:
            yield first, i
            first, held = i, 0
        held += len(text)
    if first < len(texts):
        yield first, len(texts)


class Block:
    """Texts end to end, with ``gap`` after each."""

    def __init__(self, texts: list[bytes], gap: bytes = b"\n"):
        sizes = np.fromiter((len(t) for t in texts), np.int64, len(texts))
        self.buf = np.frombuffer(gap.join([*texts, b""]) if gap else b"".join(texts), dtype=np.uint8)
        self.start = np.zeros(len(texts), np.int64)
        np.cumsum(sizes[:-1] + len(gap), out=self.start[1:])
        self.end = self.start + sizes
        self.size = sizes


class Words:
    """Maximal runs of bytes that do not separate (by default, outside ASCII white space), with exact codes within the block."""

    def __init__(self, block: Block, separates: np.ndarray = SPACE):
        solid = ~separates[block.buf]
        edge = np.diff(solid.view(np.int8), prepend=np.int8(0), append=np.int8(0))
        self.start = np.flatnonzero(edge == 1)
        self.end = np.flatnonzero(edge == -1)
        self.solid = solid
        self.first = np.searchsorted(self.start, block.start)
        self.count = np.diff(self.first, append=len(self.start))
        self._buf = block.buf

    def coded(self) -> tuple[np.ndarray, pa.Array]:
        """A code for each word and the distinct words in code order."""
        return coded_slices(self._buf[self.solid], self.end - self.start)


def coded_slices(packed: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, pa.Array]:
    """Dictionary codes of consecutive slices of ``packed``; equal codes mean equal bytes."""
    offsets = np.zeros(len(lengths) + 1, np.int64)
    np.cumsum(lengths, out=offsets[1:])
    slices = pa.LargeBinaryArray.from_buffers(
        pa.large_binary(), len(lengths), [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(packed))]
    )
    found = slices.dictionary_encode()
    return found.indices.to_numpy(zero_copy_only=False), found.dictionary


def entries(vocabulary: pa.Array) -> list[bytes]:
    """The entries as bytes, cut from the buffer: ``to_pylist`` makes a scalar of each first."""
    if not len(vocabulary):
        return []
    offsets = np.frombuffer(vocabulary.buffers()[1], np.int64)[: len(vocabulary) + 1].tolist()
    data = vocabulary.buffers()[2].to_pybytes()
    return [data[a:b] for a, b in pairwise(offsets)]


def vocabulary_hash(vocabulary: pa.Array, first: int | None = None) -> np.ndarray:
    """A 64-bit hash of each entry, or of its first ``first`` bytes."""
    offsets = np.frombuffer(vocabulary.buffers()[1], np.int64)[: len(vocabulary) + 1]
    if not len(vocabulary):
        return np.empty(0, np.uint64)
    data = np.frombuffer(vocabulary.buffers()[2], np.uint8)[: offsets[-1]]
    length = np.diff(offsets)
    if first is not None:
        length = np.minimum(length, first)
    return mixed(slice_hash(prefix_hash(data), offsets[:-1], length) + length.astype(np.uint64))


def ragged(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Concatenation of arange(start, start + count)."""
    ends = np.cumsum(counts)
    total = int(ends[-1]) if len(ends) else 0
    return np.repeat(starts - (ends - counts), counts) + np.arange(total)


def owner(counts: np.ndarray) -> np.ndarray:
    """The index of the group that each element of consecutive groups belongs to."""
    return np.repeat(np.arange(len(counts)), counts)


def per_group(values: np.ndarray, first: np.ndarray, count: np.ndarray) -> np.ndarray:
    """Sums of consecutive groups, zero for empty ones."""
    total = np.zeros(len(values) + 1, np.int64)
    np.cumsum(values, out=total[1:])
    return total[first + count] - total[first]


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit words (the finaliser of a published 64-bit generator)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


#: Odd base of the polynomial hashes; arithmetic is modulo two to the 64.
BASE = 0x9E3779B97F4A7C15
_POWERS: dict[str, np.ndarray] = {}


def powers(n: int, inverse: bool = False) -> np.ndarray:
    """BASE (or its inverse) to the 0, 1, 2, ... below n, kept and grown as needed."""
    name = "inverse" if inverse else "plain"
    base = pow(BASE, -1, 1 << 64) if inverse else BASE
    have = _POWERS.get(name)
    if have is None or len(have) < n:
        size = 1 << max(10, (n - 1).bit_length())
        have = np.ones(size, np.uint64)
        done = 1
        while done < size:  # doubling: the second half is the first times one power
            have[done : 2 * done] = have[:done] * np.uint64(pow(base, done, 1 << 64))
            done *= 2
        _POWERS[name] = have
    return have[:n]


def prefix_hash(buf: np.ndarray) -> np.ndarray:
    """P[i]: hash of the first i bytes; slices are compared through differences of P."""
    out = np.zeros(len(buf) + 1, np.uint64)
    np.cumsum((buf.astype(np.uint64) + np.uint64(1)) * powers(len(buf)), out=out[1:])
    return out


def slice_hash(prefix: np.ndarray, start: np.ndarray, length) -> np.ndarray:
    """Hash of buf[start : start + length], the same wherever equal bytes stand."""
    return (prefix[start + length] - prefix[start]) * powers(len(prefix), inverse=True)[start]
