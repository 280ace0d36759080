"""Helpers of the corpus operators: word scanning and hashing over Arrow buffers."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import sys

import numpy as np
import pyarrow as pa

#: The six ASCII white-space bytes of the word pattern [^\x20\x09-\x0D]+.
SPACES = b" \t\n\x0b\x0c\r"
LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))

_SPACE_LUT = np.zeros(256, np.bool_)
_SPACE_LUT[list(SPACES)] = True
_LOWER_LUT = np.frombuffer(LOWER, np.uint8)


def as_bytes(column: pa.Array) -> list[bytes]:
    """The texts as UTF-8 bytes; null counts as empty."""
    return [b"" if x is None else x for x in column.cast(pa.binary()).to_pylist()]


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of all texts in one array and the n+1 borders of the texts in it; null counts as empty."""
    column = column.cast(pa.large_binary())
    if column.null_count:
        column = column.fill_null(b"")
    _, offsets, data = column.buffers()
    bounds = np.frombuffer(offsets, np.int64, len(column) + 1, column.offset * 8) if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[bounds[0] : bounds[-1]], bounds - bounds[0]


def word_spans(raw: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of every word, and the number of words before each text border."""
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(bounds), np.int64)
    inside = ~_SPACE_LUT[raw]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    cut = bounds[:-1][bounds[:-1] < len(raw)]
    begins[cut] = inside[cut]
    ends = inside.copy()
    ends[:-1] &= ~inside[1:]
    cut = cut[cut > 0] - 1
    ends[cut] = inside[cut]
    starts = np.flatnonzero(begins)
    return starts, np.flatnonzero(ends) + 1, np.searchsorted(starts, bounds)


def free_words() -> None:
    """Python workers outlive stages: let go of the words that an earlier tokenizing stage has kept in this one."""
    kept = sys.modules.get("closurelake.llm.tokens")
    if kept is not None and kept._ENCODERS:
        kept._ENCODERS.clear()
    trim()


def trim() -> None:
    """Give memory that is not used any more back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # another C library than GNU's
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def lean(run):
    """``run`` for a worker that later stages use again: what it held goes back to the system when its task has ended."""

    def inner(batches):
        yield from run(batches)
        trim()

    return inner


def slices(batch: pa.RecordBatch, column: int, limit: int = 4 << 20):
    """The batch in runs of rows of about ``limit`` bytes in this column."""
    low, n = 0, batch.num_rows
    upto = np.cumsum(np.diff(buffers(batch.column(column))[1])) if n else np.zeros(0, np.int64)
    while low < n:
        high = min(n, max(low + 1, int(np.searchsorted(upto, (upto[low - 1] if low else 0) + limit, "right"))))
        yield batch.slice(low, high - low)
        low = high


def word_counts(column: pa.Array) -> np.ndarray:
    return np.diff(word_spans(*buffers(column))[2])


def mix64(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (two xor-shift multiplications) over an unsigned array."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _stream(n: int, salt: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix64((np.arange(1, n + 1, dtype=np.uint64) + np.uint64(salt)) * np.uint64(0x9E3779B97F4A7C15))


_BYTE_CODE = _stream(256, 1 << 20)[_LOWER_LUT]
_PLACE_CODE = _stream(64, 1 << 30) | np.uint64(1)


def word_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, piece: int = 1 << 20) -> np.ndarray:
    """A 64-bit hash of every word with A-Z lower-cased: a sum of byte codes times place codes, finalised."""
    global _PLACE_CODE
    lengths = ends - starts
    out = np.zeros(len(starts), np.uint64)
    upto = np.cumsum(lengths)
    low = 0
    while low < len(starts):  # about ``piece`` bytes at a time
        high = max(low + 1, int(np.searchsorted(upto, (upto[low - 1] if low else 0) + piece, "right")))
        n = lengths[low:high]
        longest = int(n.max())
        if longest > len(_PLACE_CODE):
            _PLACE_CODE = _stream(longest * 2, 1 << 30) | np.uint64(1)
        first = np.cumsum(n) - n
        place = np.arange(int(n.sum()), dtype=np.int64) - np.repeat(first, n)
        with np.errstate(over="ignore"):
            code = _BYTE_CODE[raw[place + np.repeat(starts[low:high], n)]] * _PLACE_CODE[place]
            out[low:high] = mix64(np.add.reduceat(code, first) + n.astype(np.uint64))
        low = high
    return out


def arrow_type(name: str) -> pa.DataType:
    return {"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "string": pa.string(), "binary": pa.binary(), "boolean": pa.bool_()}[name]


def batch_of(columns: dict[str, tuple[str, object]]) -> pa.RecordBatch:
    """A record batch from {name: (type, values)}."""
    return pa.RecordBatch.from_arrays([pa.array(v, arrow_type(t)) if not isinstance(v, pa.Array) else v for t, v in columns.values()], names=list(columns))


def ddl(columns: dict[str, str]) -> str:
    return ", ".join(f"{k} {v}" for k, v in columns.items())
