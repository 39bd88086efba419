"""Byte-level text handling shared by the operators: words, rolling hashes and Arrow columns, all in numpy."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401

#: Odd multipliers of the polynomial hashes modulo 2**64, and their inverses.
BASE = 0x9E3779B97F4A7C15
BASE_INVERSE = pow(BASE, -1, 1 << 64)


def powers(n: int, base: int = BASE) -> np.ndarray:
    """base**0 .. base**n modulo 2**64."""
    out = np.full(n + 1, np.uint64(base), dtype=np.uint64)
    out[0] = 1
    np.multiply.accumulate(out, out=out)
    return out


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection on 64 bits that spreads polynomial hashes (the splitmix finaliser)."""
    h = h.astype(np.uint64, copy=True)
    h ^= h >> np.uint64(30)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def byte_codes(seed: int = 7) -> np.ndarray:
    """A 64-bit code for each byte value."""
    return mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03) + np.uint64(seed))


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(all bytes, offsets) of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    data = column.buffers()[2]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.empty(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def word_table(kind: str) -> tuple[np.ndarray, np.ndarray]:
    """(is the byte part of a word, the byte after folding). plain: digits, letters and all beyond ASCII, A-Z folded; space: all but white space."""
    fold = np.arange(256, dtype=np.uint8)
    if kind == "space":
        inside = np.ones(256, bool)
        inside[[9, 10, 11, 12, 13, 32]] = False
        return inside, fold
    inside = np.zeros(256, bool)
    inside[48:58] = inside[97:123] = inside[128:] = True
    inside[65:91] = True
    fold[65:91] += 32
    return inside, fold


def word_spans(raw: np.ndarray, offsets: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, words before each document) of all words; no word crosses a document."""
    n = len(raw)
    flag = np.zeros(n + 2, dtype=np.int8)
    flag[1:-1] = inside[raw]
    step = np.diff(flag)
    starts, ends = np.flatnonzero(step == 1), np.flatnonzero(step == -1)
    inner = offsets[1:-1]
    inner = np.unique(inner[(inner > 0) & (inner < n)])
    cut = inner[(flag[inner] == 1) & (flag[inner + 1] == 1)] if len(inner) else inner
    if len(cut):
        starts, ends = np.sort(np.concatenate([starts, cut])), np.sort(np.concatenate([ends, cut]))
    return starts, ends, np.searchsorted(starts, offsets, side="left")


def tidied(run):
    """A batch function that hands unused memory back when its task ends: Python workers outlive tasks and share the executor's limit."""

    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            trim()

    return wrapped


def trim() -> None:
    """Ask the C library to return free pages, where it can."""
    trim_pages = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim_pages is not None:
        trim_pages(0)


class Roller:
    """Hashes of substrings of one byte or word sequence by differences of prefix sums; arrays of powers grow as needed."""

    def __init__(self, base: int = BASE):
        self.base, self.up, self.down = base, powers(1 << 12, base), powers(1 << 12, pow(base, -1, 1 << 64))

    def sums(self, codes: np.ndarray) -> np.ndarray:
        if len(codes) >= len(self.up):
            n = int(len(codes) * 1.2)
            self.up, self.down = powers(n, self.base), powers(n, pow(self.base, -1, 1 << 64))
        out = np.zeros(len(codes) + 1, dtype=np.uint64)
        np.cumsum(codes * self.up[: len(codes)], out=out[1:])
        return out

    def spans(self, sums: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        return mix((sums[ends] - sums[starts]) * self.down[starts])


def word_hashes(roller: Roller, codes: np.ndarray, raw: np.ndarray, fold: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    if not len(starts):
        return np.empty(0, np.uint64)
    return roller.spans(roller.sums(codes[fold[raw]]), starts, ends)


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """starts[i] .. starts[i]+lengths[i]-1 for all i, one after another."""
    lengths = np.asarray(lengths, dtype=np.int64)
    if not len(lengths):
        return np.empty(0, np.int64)
    ends = lengths.cumsum()
    out = (np.asarray(starts, dtype=np.int64) - (ends - lengths)).repeat(lengths)
    out += np.arange(ends[-1])
    return out


def covered(starts: np.ndarray, ends: np.ndarray, n: int) -> np.ndarray:
    """Which of n places lie in one of the intervals."""
    step = np.zeros(n + 1, dtype=np.int32)
    np.add.at(step, starts, 1)
    np.add.at(step, ends, -1)
    return np.cumsum(step[:-1]) > 0


def blocks(batches: Iterable[pa.RecordBatch], column: str, most: int) -> Iterator[pa.RecordBatch]:
    """Batches cut so that each holds about ``most`` bytes of a text column (a single longer text stays whole)."""
    for b in batches:
        size = pa.compute.binary_length(b.column(column).cast(pa.large_string())).fill_null(0).to_numpy(zero_copy_only=False)
        if not len(size):
            continue
        part = np.cumsum(size) // most
        edges = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), len(size)]
        for a, z in zip(edges, edges[1:], strict=False):
            yield b.slice(a, z - a)


def with_columns(b: pa.RecordBatch, **columns: pa.Array) -> pa.RecordBatch:
    """The batch's columns followed by new ones."""
    return pa.RecordBatch.from_arrays([*b.columns, *columns.values()], names=[*b.schema.names, *columns])
