"""Vectorised hashing of the words or lines of an Arrow string column.

A word is a run of bytes that are no separators; its hash is a polynomial of its bytes modulo 2**64, taken from
prefix sums, with a finishing mix. Memory does not depend on the length of a text: long buffers are cut at separators.
"""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
STEP = 1 << 17


def _scramble(n: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        z = np.arange(1, n + 1, dtype=np.uint64) * U(0x9E3779B97F4A7C15)
        z = (z ^ (z >> U(30))) * U(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> U(27))) * U(0x94D049BB133111EB)
        return z ^ (z >> U(31))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.empty(n, np.uint64)
    out[0] = 1
    done = 1
    while done < n:
        more = min(done, n - done)
        out[done : done + more] = out[:more] * U(pow(base, done, 1 << 64))
        done += more
    return out


_BASE = 0xD6E8FEB86659FD93
_INVERSE = pow(_BASE, -1, 1 << 64)
_VALUES = _scramble(256)
_FOLDED = _VALUES.copy()
_FOLDED[65:91] = _VALUES[97:123]
_cache: dict[str, np.ndarray] = {}


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_cache.get("up", ())) < n:
        _cache["up"], _cache["down"] = _powers(_BASE, n), _powers(_INVERSE, n)
    return _cache["up"], _cache["down"]


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> U(32))) * U(0xD6E8FEB86659FD93)
    h = (h ^ (h >> U(29))) * U(0xA0761D6478BD642F)
    return h ^ (h >> U(32))


def separators(chars: bytes) -> np.ndarray:
    out = np.zeros(256, bool)
    out[list(chars)] = True
    return out


SPACES = separators(b"\x20\x09\x0a\x0b\x0c\x0d")
LINE_END = separators(b"\n")


_held: dict[object, object] = {}


def held(key: object, make):
    """An object that a worker process keeps from task to task; asking for another one drops it."""
    if key not in _held:
        _held.clear()
        _held[key] = make()
    return _held[key]


def _trim() -> None:
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no malloc_trim
        ctypes.CDLL(None).malloc_trim(0)


def slices(batches: Iterator[pa.RecordBatch], limit: int = 1 << 20, keep: bool = False) -> Iterator[pa.RecordBatch]:
    """The rows of batches in parts of about so many bytes of text (a row is never cut), so that memory stays small.

    keep leaves what held() holds in memory; other operators drop it.
    """
    if not keep:
        _held.clear()
    for batch in batches:
        sizes = pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy(zero_copy_only=False)
        part = np.cumsum(sizes, dtype=np.int64) // limit
        cuts = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            yield batch.slice(a, b - a)
        del batch
        _trim()


def buffer(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string array without nulls, and the offsets of its texts in them."""
    if not len(texts):
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    texts = texts.cast(pa.large_string())
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    lo, hi = int(offsets[0]), int(offsets[-1])
    data = np.frombuffer(texts.buffers()[2], np.uint8)[lo:hi] if hi > lo else np.empty(0, np.uint8)
    return data, offsets - lo


def hash_runs(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold: bool = True) -> np.ndarray:
    """The hash of each run of bytes; runs are in order and do not overlap. fold: A-Z count as a-z."""
    values = _FOLDED if fold else _VALUES
    out = np.empty(len(starts), np.uint64)
    done = 0
    while done < len(starts):
        begin = int(starts[done])
        upto = max(done + 1, int(np.searchsorted(ends, begin + STEP, "right")))
        n = int(ends[upto - 1]) - begin
        up, down = _tables(n)
        sums = np.empty(n + 1, np.uint64)
        sums[0] = 0
        np.cumsum(values[data[begin : begin + n]] * up[:n], out=sums[1:])
        a, b = starts[done:upto] - begin, ends[done:upto] - begin
        out[done:upto] = mix((sums[b] - sums[a]) * down[a] + (b - a).astype(np.uint64))
        done = upto
    return out


class Runs:
    """Hashes of any runs of some bytes, from one array of sums: as hash_runs without folding."""

    def __init__(self, data: np.ndarray) -> None:
        up, self.down = _tables(len(data) + 1)
        self.sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(_VALUES[data] * up[: len(data)], out=self.sums[1:])

    def hash(self, starts: np.ndarray, n: int) -> np.ndarray:
        return mix((self.sums[starts + n] - self.sums[starts]) * self.down[starts] + U(n))


def spans(texts: pa.Array, breaks: np.ndarray = SPACES, fold: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, and for each text the number of words before it (one entry more than texts)."""
    data, offsets = buffer(texts)
    if not len(data):
        return np.empty(0, np.uint64), np.zeros(len(texts) + 1, np.int64)
    inner = ~breaks[data]
    first = inner.copy()
    first[1:] &= ~inner[:-1]
    heads = offsets[:-1][offsets[:-1] < len(data)]
    first[heads] = inner[heads]
    last = inner.copy()
    last[:-1] &= ~inner[1:] | first[1:]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return hash_runs(data, starts, ends, fold), np.searchsorted(starts, offsets).astype(np.int64)


class Index:
    """An open hash table from 64-bit hashes (not 0) to row numbers, for at most half as many rows as slots."""

    def __init__(self, slots: int) -> None:
        self.slots, self.row = np.zeros(slots, np.uint64), np.zeros(slots, np.int32)

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """The row of each hash, or -1."""
        out = np.full(len(hashes), -1, np.int64)
        open_, at = np.arange(len(hashes)), hashes % U(len(self.slots))
        while len(open_):
            held = self.slots[at]
            hit = held == hashes[open_]
            out[open_[hit]] = self.row[at[hit]]
            more = ~hit & (held != 0)
            open_, at = open_[more], (at[more] + U(1)) % U(len(self.slots))
        return out

    def add(self, hashes: np.ndarray, rows: np.ndarray) -> None:
        """Adds distinct new hashes."""
        at = hashes % U(len(self.slots))
        while len(rows):
            free = self.slots[at] == 0
            self.slots[at[free]] = hashes[free]  # of several that want one slot the last gets it
            got = self.slots[at] == hashes
            self.row[at[got]] = rows[got]
            rows, hashes, at = rows[~got], hashes[~got], (at[~got] + U(1)) % U(len(self.slots))


def word_hash(words: list[str]) -> np.ndarray:
    """The hash of each word of a list."""
    return spans(pa.array(words, pa.large_string()))[0]


def chained(hashes: np.ndarray, n: int) -> np.ndarray:
    """Hash of each n neighbouring hashes."""
    if len(hashes) < n:
        return np.empty(0, np.uint64)
    k = len(hashes) - n + 1
    out = hashes[:k].copy()
    for i in range(1, n):
        out = out * U(0x9E3779B97F4A7C15) + (hashes[i : k + i] ^ (out >> U(31)))
    return mix(out)
