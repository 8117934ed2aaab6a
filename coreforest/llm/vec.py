"""Array kernels over Arrow string columns, shared by the text operators.

A batch of texts is looked at as one byte buffer plus offsets (the Arrow layout itself), and words are found, hashed and
rolled into windows by whole-array numpy steps.  Memory is a small multiple of the batch's bytes; `slices` cuts a batch so
that a slice holds at most `limit` bytes, or one text if that alone is longer.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
_M1, _M2 = U64(0xFF51AFD7ED558CCD), U64(0xC4CEB9FE1A85EC53)
_S33 = U64(33)
#: Bytes that end a word: space and the five ASCII controls from tab to carriage return (fixed values).
SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
#: Letters and digits; every byte of a character beyond ASCII counts as a letter.
ALNUM = np.zeros(256, dtype=bool)
ALNUM[ord("0") : ord("9") + 1] = ALNUM[ord("a") : ord("z") + 1] = ALNUM[ord("A") : ord("Z") + 1] = True
ALNUM[0x80:] = True
#: A-Z to a-z, all other bytes as they are.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> _S33)
    x = x * _M1
    x ^= x >> _S33
    x *= _M2
    x ^= x >> _S33
    return x


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes and the n + 1 offsets of a string column; a null is an empty text."""
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    off = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8)[off[0] : off[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, off - off[0]


def slices(batch: pa.RecordBatch, column: str, limit: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """The batch in pieces of at most `limit` bytes of text, a longer text on its own."""
    _, off = text_bytes(batch.column(column))
    at = 0
    while at < batch.num_rows:
        end = max(at + 1, int(np.searchsorted(off, off[at] + limit, side="right")) - 1)
        yield batch.slice(at, min(end, batch.num_rows) - at)
        at = end


def give_back() -> None:
    """Returns memory that numpy and Arrow have freed to the system; where the C library has no such call, Arrow's alone."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):
        trim(0)


def lean(work: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """`work` over batches that gives back its memory at its end: a Python worker lives on and would hold it through all later tasks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from work(batches)
        finally:
            give_back()

    return run


def spans(raw: np.ndarray, off: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and lengths of the maximal runs of `inside` bytes within each text, and the n + 1 offsets of texts in runs."""
    here = inside[raw]
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(off), np.int64)
    cut = np.zeros(len(raw) + 1, dtype=bool)
    cut[off] = True
    before = np.empty_like(here)
    before[0], before[1:] = False, here[:-1]
    starts = np.flatnonzero(here & (~before | cut[:-1]))
    after = np.empty_like(here)
    after[-1], after[:-1] = False, here[1:]
    ends = np.flatnonzero(here & (~after | cut[1:])) + 1
    return starts, ends - starts, np.searchsorted(starts, off)


_KEEP = np.array([(1 << (8 * k)) - 1 for k in range(8)] + [(1 << 64) - 1], dtype=np.uint64)


def span_hashes(raw: np.ndarray, starts: np.ndarray, lengths: np.ndarray, seed: int) -> np.ndarray:
    """A 64-bit hash of each span of bytes, eight bytes a step."""
    padded = np.concatenate([raw, np.zeros(8, np.uint8)])
    eights = np.lib.stride_tricks.as_strided(padded[:8].view(np.uint64), shape=(len(raw) + 1,), strides=(1,))
    h = mix(lengths.astype(np.uint64) * U64(0x9E3779B97F4A7C15) + U64(seed))
    live, at = np.flatnonzero(lengths > 0), 0
    while len(live):
        whole = len(live) == len(starts)
        s, n = (starts, lengths) if whole else (starts[live], lengths[live])
        part = eights[s + at] & _KEEP[np.minimum(n - at, 8)]
        if whole:
            h = mix(h * U64(5) ^ part * U64(0x9DDFEA08EB382D69))
        else:
            h[live] = mix(h[live] * U64(5) ^ part * U64(0x9DDFEA08EB382D69))
        at += 8
        live = live[n > at]
    return h


def windows(h: np.ndarray, size: int, base: int) -> np.ndarray:
    """Order-sensitive hashes of every run of `size` consecutive values (by doubling); len(h) - size + 1 of them."""
    n = len(h) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    base = U64(base | 1)
    out, have, block, width, power = None, 0, h, 1, base
    left = size
    with np.errstate(over="ignore"):
        while True:
            if left & 1:
                out = block.copy() if out is None else out[: len(block) - have] * power + block[have:] if have else block.copy()
                have += width
            left >>= 1
            if not left:
                break
            block = block[:-width] * power + block[width:]
            power = power * power
            width *= 2
    return mix(out[:n])


def fits(first: np.ndarray, size: int, total: int) -> np.ndarray:
    """Which of the window starts 0 .. total - size lie in one text, given the texts' offsets in words."""
    n = max(0, total - size + 1)
    ok = np.ones(n, dtype=bool)
    for k in range(1, size):
        bad = first[1:-1] - k
        bad = bad[(bad >= 0) & (bad < n)]
        ok[bad] = False
    return ok


def owner(first: np.ndarray, total: int) -> np.ndarray:
    """The text of each word."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))
