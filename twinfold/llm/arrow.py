"""Arrow helpers shared by the operators that run Python over batches."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash


def byte_rows(column: pa.Array) -> list[bytes | None]:
    """The UTF-8 bytes of a string column, one entry per row, None for null."""
    return column.cast(pa.binary()).to_pylist()


def slices(batches: Iterable[pa.RecordBatch], rows: int = 500) -> Iterator[pa.RecordBatch]:
    """The batches in parts of at most ``rows`` rows, so that little is unpacked at once."""
    return (b.slice(at, rows) for b in batches for at in range(0, b.num_rows, rows))


def list_array(flat: np.ndarray, lengths: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    offsets = np.zeros(len(lengths) + 1, dtype=np.int32)
    np.cumsum(lengths, out=offsets[1:])
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat, type=kind))


def word_hashes(words: list[bytes]) -> np.ndarray:
    """64-bit hashes of byte words."""
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), dtype=np.uint64, count=len(words))


MIX = np.uint64(0x9E3779B97F4A7C15)
MIX2 = np.uint64(0xD6E8FEB86659FD93)
S32, S29 = np.uint64(32), np.uint64(29)


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finalizer, vectorized."""
    h = h ^ (h >> S32)
    h = h * MIX2
    h = h ^ (h >> S29)
    h = h * MIX
    return h ^ (h >> S32)


def chained(parts: list[np.ndarray]) -> np.ndarray:
    """One 64-bit hash per position from the parts at that position, sensitive to their order."""
    h = np.full(len(parts[0]), 0x2545F4914F6CDD1D, dtype=np.uint64)
    for p in parts:
        h = mix(h + p)
    return h
