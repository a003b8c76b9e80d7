"""Vectorised text primitives shared by the Arrow-side operators.

A record batch's string column is read as its raw UTF-8 buffer and offsets, so
no Python string is made per word.  Everything works on whole texts; long
texts are walked in windows that end at separators, so scratch arrays stay
bounded by the window (or by one word, if a single word is longer).
"""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa

_U = np.uint64
WINDOW = 1 << 21
_BASE = 0x9E3779B97F4A7C15 | 1
_MASK = (1 << 64) - 1
_tables: dict[int, tuple[np.ndarray, np.ndarray]] = {}
_kept: dict[str, object] = {}


def kept(key: str, make):
    """This process's ``make()``; a Python worker keeps one such object from task to task."""
    if key not in _kept:
        _kept.clear()
        _kept[key] = make()
    return _kept[key]


def release(keep: bool = False) -> None:
    """Lets the kept object go, unless it is to stay, and returns freed memory to the system."""
    if not keep:
        _kept.clear()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of glibc only
    if trim:
        trim(0)


def tidy(run, keep: bool = False):
    """``run`` over batches; what earlier tasks left in the worker goes before it, what it has freed itself after it.

    Spark's Python workers outlive their tasks, and one that waits still counts as memory of its executor.
    """

    def tidied(batches):
        release(keep)
        try:
            yield from run(batches)
        finally:
            release(keep)

    return tidied


def separators(keep) -> np.ndarray:
    """256-entry table: 0 for separator bytes, else the A-Z lower-cased byte."""
    table = np.zeros(256, np.uint8)
    for b in range(256):
        if keep(b):
            table[b] = b + 32 if 0x41 <= b <= 0x5A else b
    return table


#: letters, digits and every non-ASCII byte are word bytes
ALNUM = separators(lambda b: b >= 0x80 or 0x30 <= b <= 0x39 or 0x41 <= b <= 0x5A or 0x61 <= b <= 0x7A)
#: everything but ASCII white space is a word byte
NONSPACE = separators(lambda b: not (b == 0x20 or 0x09 <= b <= 0x0D))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64 for i < n (grown by doubling)."""
    size = 1 << max(10, (n - 1).bit_length())
    if size not in _tables:
        inverse = pow(_BASE, -1, 1 << 64)
        out = []
        for b in (_BASE, inverse):
            t = np.ones(1, _U)
            step = b
            while len(t) < size:
                t = np.concatenate([t, t * _U(step)])
                step = step * step & _MASK
            out.append(t)
        if size <= WINDOW:
            _tables.clear()
            _tables[size] = tuple(out)
        return tuple(out)
    return _tables[size]


def mix(x: np.ndarray) -> np.ndarray:
    """splitmix64 finaliser, vectorised."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U(27))
    x = x * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def buffers(column) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary Arrow column; nulls become empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    if not len(column) or offsets is None:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    raw = raw[at[0] : at[-1]]
    return raw, at - at[0]


def blocks(offsets: np.ndarray, limit: int = WINDOW):
    """Row ranges whose text is at most ``limit`` bytes (a longer row stands alone)."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield lo, hi
        lo = hi


def _window_words(low: np.ndarray, cuts: np.ndarray):
    """starts, ends, hashes of the words of one lower-cased window; cuts: text starts in it."""
    word = low != 0
    first = word.copy()
    first[1:] &= ~word[:-1]
    inner = cuts[(cuts > 0) & (cuts < len(low))]
    first[inner] = word[inner]
    last = word.copy()
    last[:-1] &= ~word[1:]
    last[inner - 1] = word[inner - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    up, down = _powers(len(low) + 1)
    sums = np.zeros(len(low) + 1, _U)
    np.cumsum(low.astype(_U) * up[: len(low)], out=sums[1:])
    value = (sums[ends] - sums[starts]) * down[starts]
    return starts, ends, mix(value + (ends - starts).astype(_U) * _U(0xD6E8FEB86659FD93))


def words(data: np.ndarray, offsets: np.ndarray, table: np.ndarray = ALNUM, limit: int = WINDOW):
    """(starts, ends, hashes, counts): words in byte positions of ``data``, counts per text."""
    n, total = len(offsets) - 1, int(offsets[-1]) if len(offsets) else 0
    found, at = [], 0
    while at < total:
        end = min(total, at + limit)
        if end < total:
            # move the end back to a separator or a text start, else forward to one
            back = table[data[at:end]] == 0
            text = int(offsets[np.searchsorted(offsets, end, "right") - 1])
            gap = at + len(back) - int(np.argmax(back[::-1])) if back.any() else at
            stop = max(gap, text)
            if stop <= at:
                stop = end
                nxt = int(offsets[np.searchsorted(offsets, end, "left")])
                while stop < nxt and table[data[stop]]:
                    stop += 1
            end = stop
        low = table[data[at:end]]
        i, j = np.searchsorted(offsets, [at, end])
        s, e, h = _window_words(low, offsets[i:j] - at)
        found.append((s + at, e + at, h))
        at = end
    if not found:
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(0, _U), np.zeros(n, np.int64)
    starts, ends, hashes = (np.concatenate(x) for x in zip(*found))
    edge = np.searchsorted(starts, offsets)
    return starts, ends, hashes, np.diff(edge)


def owners(counts: np.ndarray) -> np.ndarray:
    return np.repeat(np.arange(len(counts)), counts)


def shingles(hashes: np.ndarray, counts: np.ndarray, size: int):
    """(hashes, counts) of ``size``-word shingles; a shorter non-empty text is one shingle."""
    full = np.maximum(counts - size + 1, 0)
    first = np.concatenate([[0], np.cumsum(counts)])[:-1]
    whole = np.flatnonzero((counts > 0) & (counts < size))
    n = len(hashes)
    if n >= size:
        rolled = np.zeros(n - size + 1, _U)
        for k in range(size):
            rolled *= _U(0x2545F4914F6CDD1D)
            rolled += hashes[k : n - size + 1 + k]
        own = owners(counts)
        keep = own[: n - size + 1] == own[size - 1 :]
        rolled = mix(rolled[keep])
    else:
        rolled = np.zeros(0, _U)
    out = full.copy()
    out[whole] = 1
    if len(whole):
        values = []
        for w in whole:
            v = 0
            for h in hashes[first[w] : first[w] + counts[w]].tolist():
                v = (v * 0x2545F4914F6CDD1D + h) & _MASK
            values.append(v)
        spot = np.concatenate([[0], np.cumsum(full)])[whole]
        rolled = np.insert(rolled, spot, mix(np.array(values, _U) ^ _U(0x5851F42D4C957F2D)))
    return rolled, out


def split_lines(data: np.ndarray, offsets: np.ndarray):
    """(starts, ends, counts) of the pieces between \\n; an empty text is one empty line."""
    breaks = np.flatnonzero(data == 10)
    starts = np.sort(np.concatenate([offsets[:-1], breaks + 1]), kind="stable")
    ends = np.sort(np.concatenate([offsets[1:], breaks]), kind="stable")
    counts = 1 + np.diff(np.searchsorted(breaks, offsets))
    return starts, ends, counts
