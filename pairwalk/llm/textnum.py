"""Array kernels over the bytes of many texts at once: words, shingles, hashes.

A word is a longest run of ASCII letters, digits and underscores and of bytes
beyond ASCII; ASCII letters count in lower case.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

U = np.uint64
BLOCK = 1 << 20
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)


def trim() -> None:
    """Give freed memory back to the system: idle workers would else hold what their last task needed."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library, which has no such call
        return


def tidy(work):
    """An Arrow map that trims when its partition is done."""

    def run(batches):
        yield from work(batches)
        trim()

    return run


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit words (the finaliser of a public splittable generator)."""
    x = np.asarray(x, dtype=U).copy()
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def unit(x: np.ndarray) -> np.ndarray:
    """Hashes as numbers over 0 and at most 1."""
    return ((x >> U(11)).astype(np.float64) + 1.0) * (1.0 / (1 << 53))


def powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, U(base), dtype=U)
    if n:
        out[0] = 1
    with np.errstate(over="ignore"):
        return np.multiply.accumulate(out)


class _Tables:
    """Built once in each worker."""

    made: dict = {}

    @classmethod
    def get(cls):
        if not cls.made:
            word = np.zeros(256, dtype=bool)
            word[128:] = True
            for c in b"0123456789_abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ":
                word[c] = True
            fold = np.arange(256)
            fold[65:91] += 32
            value = mix(np.arange(1, 257, dtype=U))[fold]
            cls.made = {"word": word, "value": value, "up": powers(_BASE, BLOCK + 1), "down": powers(_INVERSE, BLOCK + 1)}
        return cls.made


def text_bytes(column) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of an Arrow string or binary column and where each text begins (and the last one ends); null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary()).fill_null(b"")
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, dtype=np.int64, count=len(column) + 1, offset=8 * column.offset) if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def pieces(offsets: np.ndarray, most: int):
    """Ranges of texts whose bytes are at most ``most`` together; a longer text stands alone."""
    first, n = 0, len(offsets) - 1
    while first < n:
        last = max(first + 1, int(np.searchsorted(offsets, offsets[first] + most, side="right")) - 1)
        yield first, last
        first = last


def _word_block(raw: np.ndarray, begin: np.ndarray | None = None):
    """Starts and hashes of words in one block that no word straddles; ``begin`` marks bytes where a text starts."""
    t = _Tables.get()
    n = len(raw)
    inside = t["word"][raw]
    before = np.empty(n, dtype=bool)
    before[0] = False
    before[1:] = inside[:-1]
    if begin is not None:
        before[begin] = False
    first = np.flatnonzero(inside & ~before)
    if not len(first):
        return first, np.zeros(0, U), first
    after = np.empty(n, dtype=bool)
    after[-1] = False
    after[:-1] = inside[1:] & before[1:]
    last = np.flatnonzero(inside & ~after)
    total = np.zeros(n + 1, dtype=U)
    np.cumsum(t["value"][raw] * t["up"][:n], out=total[1:])
    return first, mix((total[last + 1] - total[first]) * t["down"][first]), last + 1


def words(raw: np.ndarray, offsets: np.ndarray):
    """(text index, hash, start, end) of every word, in order; starts and ends are byte positions in ``raw``."""
    t = _Tables.get()
    docs, hashes, starts, ends = [], [], [], []
    at, n = 0, len(raw)
    while at < n:
        stop = min(n, at + BLOCK)
        if stop < n:
            cut = np.flatnonzero(~t["word"][raw[max(at, stop - 65536) : stop]])
            fits = offsets[np.searchsorted(offsets, stop, side="right") - 1]
            if fits > at:
                stop = int(fits)
            elif len(cut):
                stop = max(at, stop - 65536) + int(cut[-1]) + 1
            # a run of over 65536 word bytes is cut at the block's end; the cut depends on its place in the text alone when the text fills the block
        begin = offsets[np.searchsorted(offsets, at) : np.searchsorted(offsets, stop)] - at
        s, h, e = _word_block(raw[at:stop], begin[begin < stop - at])
        starts.append(s + at)
        ends.append(e + at)
        hashes.append(h)
        at = stop
    if not starts:
        z = np.zeros(0, np.int64)
        return z, np.zeros(0, U), z, z
    s = np.concatenate(starts)
    docs = np.searchsorted(offsets, s, side="right") - 1
    return docs, np.concatenate(hashes), s, np.concatenate(ends)


def shingles(docs: np.ndarray, hashes: np.ndarray, width: int = 5):
    """(text index, hash) of every run of ``width`` words; a text of fewer words has one shingle of all its words."""
    n = len(docs)
    if not n:
        return docs, hashes
    odd = powers(0xD6E8FEB86659FD93, width + 1)[1:]
    first = np.flatnonzero(np.r_[True, docs[1:] != docs[:-1]])
    count = np.diff(np.r_[first, n])
    keep = np.ones(n, dtype=bool)  # where a whole shingle starts
    tail = np.arange(n) - np.repeat(first, count)
    keep = tail <= np.repeat(np.maximum(count - width, 0), count)
    where = np.flatnonzero(keep)
    total = np.zeros(len(where), dtype=U)
    room = np.repeat(first + count, count)[where]
    for i in range(width):
        j = where + i
        ok = j < room
        total[ok] += hashes[j[ok]] * odd[i]
    return docs[where], mix(total)
