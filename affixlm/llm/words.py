"""Vectorised word and n-gram hashing over Arrow string buffers (numpy only).

A word is a maximal run of bytes other than space and 0x09-0x0D. Hashes are 64-bit, depend on the bytes
alone (never on the position, the batch or the process) and are the same on every executor. Each step folds eight bytes
into the hash and mixes it by a non-linear bijection, so words that differ have one hash with probability 2^-64, whatever their pattern."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa

SUB_BATCH_BYTES = 1 << 20
_U = np.uint64
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Longer words are hashed one by one.
LONG_WORD = 512
_BASE = _U(0x9E3779B97F4A7C15 | 1)
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_K1, _K2, _K3, _K4 = (_U(x) for x in (0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0xBF58476D1CE4E5B9))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64-bit words."""
    x = (x ^ (x >> _U(30))) * _K4
    x = (x ^ (x >> _U(27))) * _K1
    return x ^ (x >> _U(31))


def join(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Hash of the concatenation of what a and b name."""
    return mix(a * _K2 + (b ^ (b >> _U(29))) * _K3)


def powers(n: int, base=_BASE) -> np.ndarray:
    out = np.full(max(n, 1), base, np.uint64)
    out[0] = 1
    return np.cumprod(out, dtype=np.uint64)


def word_table(buf: np.ndarray, offs: np.ndarray, lower: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """starts, ends, hash of each word of the documents buf[offs[d]:offs[d+1]], and each document's first word (n + 1 entries)."""
    none = np.zeros(0, np.int64)
    if not len(buf):
        return none, none, none.astype(np.uint64), np.zeros(len(offs), np.int64)
    solid = ~_SPACE[buf]
    edge = np.zeros(len(buf) + 1, bool)
    edge[offs] = True
    first, last = solid.copy(), solid.copy()
    first[1:] &= ~solid[:-1] | edge[1:-1]
    last[:-1] &= ~solid[1:] | edge[1:-1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    if not len(starts):
        return starts, ends, none.astype(np.uint64), np.zeros(len(offs), np.int64)
    size = ends - starts
    return starts, ends, _hashes(_LOWER[buf] if lower else buf, starts, size), np.searchsorted(starts, offs)


def _hashes(buf: np.ndarray, starts: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Hash of each word buf[start : start + size]."""
    held = np.zeros(len(buf) + 8, np.uint8)
    held[: len(buf)] = buf
    eight = np.ndarray(len(buf) + 1, "<u8", held, strides=(1,))
    masks = np.array([(1 << (8 * k)) - 1 for k in range(9)], np.uint64)
    h = mix(size.astype(np.uint64) * _K2 + _K3)
    for k in np.flatnonzero(size > LONG_WORD):
        h[k] = np.frombuffer(hashlib.blake2b(buf[starts[k] : starts[k] + size[k]].tobytes(), digest_size=8).digest(), np.uint64)[0]
    left, done = np.flatnonzero(size <= LONG_WORD), 0
    while len(left):
        value = eight[starts[left] + done] & masks[np.minimum(size[left] - done, 8)]
        h[left] = mix(h[left] ^ (value * _K4 + _K2))
        done += 8
        left = left[size[left] > done]
    return h


def second(h: np.ndarray) -> np.ndarray:
    """Another name of the same words, for names of 128 bits: sequences of words with one first name have one second name only by chance."""
    return mix(h * _K4 + _K1)


def grams(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of h[i:i+k] for every i, by doubling."""
    n = len(h) - k + 1
    if n <= 0:
        return h[:0]
    now, size, out, done, left = h, 1, None, 0, k
    while left:
        if left & 1:
            out = now[: len(h) - size + 1] if out is None else join(out[:n], now[done : done + n]) if done + size == k else join(out[: len(h) - done - size + 1], now[done:])
            done += size
        left >>= 1
        if left:
            now = join(now[:-size], now[size:])
            size *= 2
    return out[:n]


def slices(column: pa.Array, most: int = SUB_BATCH_BYTES):
    """(first row, bytes, offsets) of runs of rows of about `most` bytes; null counts as empty, a longer text is a run of its own."""
    column = column.cast(pa.large_string()).fill_null("")
    if not len(column):
        return
    offs = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    row = 0
    while row < len(column):
        end = max(row + 1, int(np.searchsorted(offs, offs[row] + most, side="right")) - 1)
        yield row, whole[offs[row] : offs[end]], offs[row : end + 1] - offs[row]
        row = end


def lists(parts: list[np.ndarray], kind: pa.DataType) -> pa.Array:
    """A list column with one list for each array."""
    offs = np.zeros(len(parts) + 1, np.int32)
    np.cumsum([len(x) for x in parts], out=offs[1:])
    flat = np.concatenate(parts) if parts else np.zeros(0, np.int64)
    return pa.ListArray.from_arrays(pa.array(offs), pa.array(flat, kind))


def signed(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).view(np.int64)
