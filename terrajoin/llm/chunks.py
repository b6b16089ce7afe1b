"""Ids of the chunks of many texts at once: hashing, a compact table, and gathering.

Texts are cut to chunks whose ids don't depend on what stands beside them. Most chunks are repeated, so the chunks of a
block of texts are hashed together, each distinct one is looked up or encoded once, and the ids are gathered in order.
Chunks of more than ``HASHED`` bytes are never looked up by hash. The others are found by 64 bits and then compared byte
by byte, each with the first of its hash in the block and that one with the chunk in the table; where two differ that
share a hash, the later is encoded on its own.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

SPACE = np.isin(np.arange(256), [9, 10, 11, 12, 13, 32])
#: Bytes of the longest word that goes by its hash.
HASHED = 48


def word_places(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words in a buffer that begins and ends with white space."""
    space = SPACE[raw]
    edge = np.flatnonzero(space[1:] != space[:-1]) + 1
    return edge[::2], edge[1::2]


def hash_words(padded: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """64-bit hashes of words of at most ``HASHED`` bytes, eight bytes at a time; the buffer has as many bytes to spare."""
    eight = np.ndarray((len(padded) - 7,), "<u8", padded, strides=(1,))
    out = sizes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    rows = np.arange(len(starts))
    for k in range(0, HASHED, 8):
        left = sizes[rows] - k
        part = eight[starts[rows] + k]
        short = left < 8
        part[short] &= (np.uint64(1) << (8 * left[short]).astype(np.uint64)) - np.uint64(1)
        x = (out[rows] ^ part) * np.uint64(0xD6E8FEB86659FD93)
        x = (x ^ (x >> np.uint64(32))) * np.uint64(0xC2B2AE3D27D4EB4F)
        out[rows] = x ^ (x >> np.uint64(29))
        rows = rows[left > 8]
        if not len(rows):
            break
    return out


def same_words(a: np.ndarray, a_starts: np.ndarray, a_sizes: np.ndarray, b: np.ndarray, b_starts: np.ndarray, b_sizes: np.ndarray) -> np.ndarray:
    """Whether words of two buffers are equal, eight bytes at a time; both have as many bytes to spare."""
    x, y = (np.ndarray((len(p) - 7,), "<u8", p, strides=(1,)) for p in (a, b))
    out = a_sizes == b_sizes
    rows = np.flatnonzero(out)
    for k in range(0, HASHED, 8):
        left = a_sizes[rows] - k
        differ = x[a_starts[rows] + k] ^ y[b_starts[rows] + k]
        short = left < 8
        differ[short] &= (np.uint64(1) << (8 * left[short]).astype(np.uint64)) - np.uint64(1)
        out[rows[differ != 0]] = False
        rows = rows[(left > 8) & (differ == 0)]
        if not len(rows):
            break
    return out


class Growing:
    """An array that values are added to."""

    def __init__(self, dtype, room: int = 1 << 16):
        self.room, self.used = np.zeros(room, dtype), 0

    def add(self, values: np.ndarray) -> None:
        if self.used + len(values) + HASHED + 8 > len(self.room):
            self.room = np.concatenate([self.room[: self.used], np.zeros(max(len(self.room), len(values)) + HASHED + 8, self.room.dtype)])
        self.room[self.used : self.used + len(values)] = values
        self.used += len(values)


class WordTable:
    """Ids of words, found by the words' hashes in sorted arrays: about 45 bytes a word, ``most`` words at most."""

    def __init__(self, dtype: np.dtype, most: int):
        self.dtype, self.most = dtype, most
        self.clear()

    def clear(self) -> None:
        self.parts = [(np.empty(0, np.uint64), np.empty(0, np.int32)) for _ in range(2)]
        self.pool, self.words = Growing(self.dtype), Growing(np.uint8)
        self.at, self.count, self.word_at, self.word_size = Growing(np.int64), Growing(np.int32), Growing(np.int64), Growing(np.int16)

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """Numbers of the words (-1: unknown)."""
        out = np.full(len(hashes), -1, np.int64)
        for keys, number in self.parts:
            if len(keys):
                at = np.minimum(np.searchsorted(keys, hashes), len(keys) - 1)
                hit = keys[at] == hashes
                out[hit] = number[at[hit]]
        return out

    def equal(self, number: np.ndarray, raw: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Whether the words of these numbers are those of a buffer."""
        return same_words(raw, starts, sizes, self.words.room, self.word_at.room[number], self.word_size.room[number].astype(np.int64))

    def add(self, hashes: np.ndarray, words: list[bytes], ids: list[bytes]) -> None:
        first = self.at.used
        raw = np.frombuffer(b"".join(ids), self.dtype)
        counts = np.array([len(x) for x in ids], np.int32) // self.dtype.itemsize
        sizes = np.array([len(w) for w in words], np.int16)
        self.at.add(self.pool.used + np.cumsum(counts, dtype=np.int64) - counts)
        self.count.add(counts)
        self.word_at.add(self.words.used + np.cumsum(sizes, dtype=np.int64) - sizes)
        self.word_size.add(sizes)
        self.pool.add(raw)
        self.words.add(np.frombuffer(b"".join(words), np.uint8))
        self.parts[1] = self._merged(self.parts[1], (hashes, np.arange(first, first + len(words), dtype=np.int32)))
        if len(self.parts[1][0]) > 1 << 17:
            self.parts[0], self.parts[1] = self._merged(*self.parts), (self.parts[1][0][:0], self.parts[1][1][:0])

    @staticmethod
    def _merged(a: tuple, b: tuple) -> tuple:
        keys = np.concatenate([a[0], b[0]])
        order = np.argsort(keys, kind="stable")
        return keys[order], np.concatenate([a[1], b[1]])[order]

    def __len__(self) -> int:
        return self.at.used


def gather(table: WordTable, line: bytes, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, learn: Callable[[list[bytes]], list[bytes]]) -> tuple[np.ndarray, np.ndarray]:
    """All chunks' ids one after another, and how many each chunk has.

    ``raw`` is the buffer of ``line``, which ends with ``HASHED + 8`` bytes to spare; ``learn`` gives the packed ids of
    chunks that the table doesn't know.
    """
    sizes = ends - starts
    if len(table) > table.most:
        table.clear()
    cut = lambda at: [line[a:b] for a, b in zip(starts[at].tolist(), ends[at].tolist(), strict=True)]
    short = np.flatnonzero(sizes <= HASHED)
    hashes, first, inverse = np.unique(hash_words(raw, starts[short], sizes[short]), return_index=True, return_inverse=True)
    head = short[first]
    number = table.find(hashes)
    known = np.flatnonzero(number >= 0)
    own = np.ones(len(hashes), bool)  # hashes whose word is the one in the table
    own[known] = table.equal(number[known], raw, starts[head[known]], sizes[head[known]])
    new = np.flatnonzero(number < 0)
    if len(new):
        words = cut(head[new])
        table.add(hashes[new], words, learn(words))
        number[new] = np.arange(len(table) - len(new), len(table))
    alone = sizes > HASHED
    alone[short] = ~(own[inverse] & same_words(raw, starts[short], sizes[short], raw, starts[head][inverse], sizes[head][inverse]))
    places, counts = np.empty(len(starts), np.int64), np.empty(len(starts), np.int64)
    places[short], counts[short] = table.at.room[number][inverse], table.count.room[number][inverse]
    pool, rest = table.pool.room, np.flatnonzero(alone)
    if len(rest):
        ids = [np.frombuffer(x, table.dtype) for x in learn(cut(rest))]
        counts[rest] = [len(x) for x in ids]
        places[rest] = table.pool.used + np.cumsum(counts[rest]) - counts[rest]
        pool = np.concatenate([pool[: table.pool.used], *ids])
    behind = np.cumsum(counts) - counts
    total = int(counts.sum())
    return pool[np.repeat(places - behind, counts) + np.arange(total)], counts
