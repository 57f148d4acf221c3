"""Vectorised word and shingle hashes over Arrow string columns.

All words of a batch are hashed at once: bytes are folded to lower case (A-Z only), a 64-bit polynomial prefix sum over the buffer
gives each word's value, a multiply-xor-shift finaliser spreads it.  A word's hash depends on its bytes alone, not on its place.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

U = np.uint64
BASE = U(0x9E3779B97F4A7C15 | 1)
MASK = (1 << 64) - 1


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift and multiply, twice)."""
    x = x.copy()
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


_powers = {"up": np.ones(1, U), "down": np.ones(1, U)}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and BASE**-i (mod 2**64) for i < n."""
    if len(_powers["up"]) < n:
        size = max(n, 2 * len(_powers["up"]))
        for k, b in (("up", int(BASE)), ("down", pow(int(BASE), -1, 1 << 64))):
            step = np.full(size, b, U)
            step[0] = 1
            _powers[k] = np.multiply.accumulate(step)
    return _powers["up"], _powers["down"]


def forget() -> None:
    """The powers go: they are as long as the longest buffer met."""
    _powers.update(up=np.ones(1, U), down=np.ones(1, U))


def text_buffer(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets): the UTF-8 bytes of a string column, nulls as empty, and where each text begins and the last ends."""
    column = column.cast(pa.large_binary()) if not pa.types.is_large_binary(column.type) else column
    if column.null_count:
        column = column.fill_null(b"")
    offsets = np.frombuffer(column.buffers()[1], np.int64, len(column) + 1, column.offset * 8)
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, row) of each word in the buffer."""
    n = len(data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    solid = ~((data == 32) | ((data >= 9) & (data <= 13)))
    first = solid.copy()
    first[1:] &= ~solid[:-1]
    cuts = offsets[1:-1]
    cuts = cuts[cuts < n]
    first[cuts] = solid[cuts]
    last = solid.copy()
    last[:-1] &= ~solid[1:]
    last[cuts[cuts > 0] - 1] = solid[cuts[cuts > 0] - 1]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    return start, end, np.searchsorted(offsets, start, "right") - 1


def word_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A hash of each word, A-Z as a-z."""
    if not len(start):
        return np.zeros(0, U)
    upper = (data >= 65) & (data <= 90)
    folded = data.astype(U)
    folded[upper] += U(32)
    up, down = powers(len(data) + 1)
    total = np.zeros(len(data) + 1, U)
    np.cumsum((folded + U(1)) * up[: len(data)], out=total[1:])
    return mix((total[end] - total[start]) * down[start] + (end - start).astype(U))


def shingle_hashes(words: np.ndarray, rows: np.ndarray, n_rows: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(hash, row) of all k-word shingles, rows ascending; a text of fewer than k words (at least one) has all its words as one."""
    count = np.bincount(rows, minlength=n_rows)
    begin = np.concatenate(([0], np.cumsum(count)))
    n = len(words)
    parts_h, parts_r = [], []
    if n >= k:
        m = n - k + 1
        whole = rows[:m] == rows[k - 1 :]
        acc = np.zeros(m, U)
        for j in range(k):
            acc = acc * BASE + words[j : j + m]
        parts_h.append(mix(acc[whole] + U(k)))
        parts_r.append(rows[:m][whole])
    short = np.flatnonzero((count > 0) & (count < k))
    if len(short):
        acc = np.zeros(len(short), U)
        for j in range(k - 1):
            has = count[short] > j
            acc[has] = acc[has] * BASE + words[begin[short][has] + j]
        parts_h.append(mix(acc + count[short].astype(U)))
        parts_r.append(short)
    if not parts_h:
        return np.zeros(0, U), np.zeros(0, np.int64)
    h, r = np.concatenate(parts_h), np.concatenate(parts_r)
    order = np.argsort(r, kind="stable")
    return h[order], r[order]


def text_shingles(column: pa.Array, k: int) -> list[np.ndarray]:
    """For each text of the column: its distinct shingle hashes, sorted."""
    data, offsets = text_buffer(column)
    start, end, rows = word_spans(data, offsets)
    h, r = shingle_hashes(word_hashes(data, start, end), rows, len(column), k)
    at = np.searchsorted(r, np.arange(len(column) + 1))
    return [np.unique(h[a:b]) for a, b in zip(at[:-1], at[1:], strict=True)]
