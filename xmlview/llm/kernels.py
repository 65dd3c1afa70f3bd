"""Vectorised text kernels: words, lines and n-grams of a block of texts as numpy arrays over its UTF-8 bytes."""

from __future__ import annotations

import sys
import types
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
#: Bytes of text that are worked on at a time: their arrays stay in cache. A longer text is a block of its own.
BLOCK = 1 << 19
_BASE, _WORD_BASE = 0x9E3779B97F4A7C15 | 1, 0xC2B2AE3D27D4EB4F | 1


def kept(name: str, build):
    """A value built once in each Python process; never pickled with a function."""
    store = sys.modules.setdefault("xmlview_worker_store", types.ModuleType("xmlview_worker_store")).__dict__
    if name not in store:
        store[name] = build()
    return store[name]


def _powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64, for i below n at least."""

    def build(size):
        def run(b):
            x = np.full(size, b, U)
            x[0] = 1
            return np.cumprod(x, dtype=U)

        return run(base), run(pow(base, -1, 1 << 64))

    size = 1 << max(20, (n - 1).bit_length())
    if size > 1 << 23:
        return build(n)
    return kept(f"powers {base} {size}", lambda: build(size))


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> U(32))
    x *= U(0xD6E8FEB86659FD93)
    x ^= x >> U(29)
    x *= U(0xA0761D6478BD642F)
    x ^= x >> U(32)
    return x


def texts(array: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string array and its offsets; a null is an empty text."""
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    if array.null_count:
        array = array.fill_null("")
    wide = pa.types.is_large_string(array.type) or pa.types.is_large_binary(array.type)
    _, offsets, data = array.buffers()
    offs = np.frombuffer(offsets, np.int64 if wide else np.int32)[array.offset : array.offset + len(array) + 1].astype(np.int64) if len(array) else np.zeros(1, np.int64)
    buf = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return buf, offs


def blocks(array: pa.Array, size: int = BLOCK) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets from 0) of runs of whole texts of about size bytes."""
    buf, offs = texts(array)
    n, r = len(offs) - 1, 0
    while r < n:
        e = max(r + 1, int(np.searchsorted(offs, offs[r] + size, "right")) - 1)
        yield r, e, buf[offs[r] : offs[e]], offs[r : e + 1] - offs[r]
        r = e


def _fold_table() -> np.ndarray:
    t = np.arange(256, dtype=np.uint8)
    t[65:91] += 32
    return t


def fold(buf: np.ndarray) -> np.ndarray:
    """Lower case for ASCII and Latin-1 letters; the length stays."""
    out = kept("fold", _fold_table)[buf]
    if len(buf) > 1:
        low = out[1:]
        up = (buf[:-1] == 0xC3) & (low >= 0x80) & (low <= 0x9E) & (low != 0x97)
        low[up] += np.uint8(32)
    return out


def _space_table() -> np.ndarray:
    t = np.ones(256, bool)
    t[:33] = False
    return t


def _word_table() -> np.ndarray:
    t = np.zeros(256, bool)
    t[128:] = True
    for a, b in ((48, 58), (65, 91), (97, 123)):
        t[a:b] = True
    return t


def runs(inside: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the longest runs of True that don't cross a text's border."""
    n = len(inside)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    before, after = np.empty(n, bool), np.empty(n, bool)
    before[0], after[-1] = False, False
    before[1:], after[:-1] = inside[:-1], inside[1:]
    edges = offs[1:-1]
    before[edges[edges < n]] = False
    after[edges[edges > 0] - 1] = False
    return np.flatnonzero(inside & ~before), np.flatnonzero(inside & ~after) + 1


def words(buf: np.ndarray, offs: np.ndarray, plain: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and the words' range of each text. plain: letters and digits only; else all that isn't white space."""
    inside = kept("word bytes", _word_table)[buf] if plain else kept("space bytes", _space_table)[buf]
    s, e = runs(inside, offs)
    return s, e, np.searchsorted(s, offs)


def _byte_codes() -> np.ndarray:
    return np.random.default_rng(20).integers(1, 1 << 63, 256, dtype=np.int64).astype(U) | U(1)


def span_hashes(buf: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """A 64-bit hash of the bytes of each span [s, e)."""
    pow_, inv = _powers(_BASE, len(buf) + 1)
    h = np.zeros(len(buf) + 1, U)
    np.cumsum(kept("byte codes", _byte_codes)[buf] * pow_[: len(buf)], out=h[1:])
    return mix((h[e] - h[s]) * inv[s] + (e - s).astype(U))


def ngram_hashes(h: np.ndarray, bounds: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the n-grams of word hashes, and the row of each; bounds: the words' range of each text. Rows with fewer words have none."""
    m = len(h)
    if m < n:
        return np.zeros(0, U), np.zeros(0, np.int64)
    pow_, inv = _powers(_WORD_BASE, m + 1)
    g = np.zeros(m + 1, U)
    np.cumsum(h * pow_[:m], out=g[1:])
    x = mix((g[n:] - g[:-n]) * inv[: m - n + 1])
    row = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    ok = row[: m - n + 1] == row[n - 1 :]
    return x[ok], row[: m - n + 1][ok]


def window_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w consecutive values, by doubling."""
    if len(x) < w:
        return x[:0]
    span, m = 1, x
    while span * 2 <= w:
        m = np.minimum(m[:-span], m[span:])
        span *= 2
    return np.minimum(m[: len(m) - (w - span)], m[w - span :]) if span < w else m


def pack(buf: np.ndarray, n: int) -> np.ndarray:
    """The n bytes from each place, n up to 8, as one number: an exact n-gram of bytes."""
    x, width = buf.astype(U), 1
    whole, at = None, 0
    while n:
        if n & 1:
            part = x[at:] if at else x
            whole = part if whole is None else whole[: len(part)] | part[: len(whole)] << U(8 * at)
            at += width
        n >>= 1
        if n:
            x = x[:-width] | x[width:] << U(8 * width) if len(x) > width else x[:0]
            width *= 2
    return whole


def gather(buf: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of the spans, joined, and their offsets."""
    n = e - s
    offs = np.concatenate(([0], np.cumsum(n)))
    at = np.repeat(s - offs[:-1], n) + np.arange(offs[-1])
    return buf[at], offs


def strings(buf: np.ndarray, offs: np.ndarray) -> pa.Array:
    if offs[-1] < 1 << 31:
        return pa.StringArray.from_buffers(len(offs) - 1, pa.py_buffer(offs.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(buf)))
    return pa.LargeStringArray.from_buffers(len(offs) - 1, pa.py_buffer(offs), pa.py_buffer(np.ascontiguousarray(buf)))


def distinct_in_rows(row: np.ndarray, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, key) pairs without repeats, sorted by both; row must be sorted already."""
    if not len(key):
        return row, key
    order = np.argsort(key, kind="stable")
    order = order[np.argsort(row[order], kind="stable")]
    r, k = row[order], key[order]
    new = np.append(True, (r[1:] != r[:-1]) | (k[1:] != k[:-1]))
    return r[new], k[new]
