"""Word hashes of whole Arrow batches in numpy: no Python object per word.

A text column's UTF-8 buffer is read as it lies in the batch.  Bytes are mapped to random 64-bit values, summed with
the powers of an odd number, and the running sums' differences at word ends, moved to power 0, are the words' hashes.
Words never cross texts.  ``slices`` bounds the memory of a step by the bytes of its rows (one text at least).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

PIECE = 1 << 20
ODD = 0x9E3779B97F4A7C15
WS_SEPARATORS = (9, 10, 11, 12, 13, 32)


def mix(x: np.ndarray) -> np.ndarray:
    """Finishing step of a 64-bit hash: every input bit reaches every output bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def powers(base: int, n: int) -> np.ndarray:
    p = np.full(n, base, np.uint64)
    p[0] = 1
    return np.multiply.accumulate(p, dtype=np.uint64)


class Kernel:
    """Hashes of the words between the given separator bytes, A-Z lower-cased."""

    def __init__(self, separators: tuple = WS_SEPARATORS):
        self.lower = np.arange(256, dtype=np.uint8)
        self.lower[65:91] += 32
        self.is_word = np.ones(256, bool)
        self.is_word[list(separators)] = False
        self.values = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(ODD))[self.lower]
        self.up, self.down = powers(ODD, PIECE + 1), powers(pow(ODD, -1, 1 << 64), PIECE + 1)

    def words(self, buf: np.ndarray, bounds: np.ndarray):
        """Hash, first byte and end of every word of the texts that lie between ``bounds`` in ``buf``."""
        inside = self.is_word[buf]
        if not len(buf):
            z = np.zeros(0, np.int64)
            return np.zeros(0, np.uint64), z, z
        before = np.empty_like(inside)
        before[0] = False
        before[1:] = inside[:-1]
        edges = bounds[(bounds > 0) & (bounds < len(buf))]
        before[edges] = False
        starts = np.flatnonzero(inside & ~before)
        after = np.empty_like(inside)
        after[-1] = False
        after[:-1] = inside[1:]
        after[edges - 1] = False
        ends = np.flatnonzero(inside & ~after) + 1
        hashes = np.empty(len(starts), np.uint64)
        i = 0
        while i < len(starts):  # pieces of at most PIECE bytes, cut between words
            a = starts[i]
            j = np.searchsorted(ends, a + PIECE, "right")
            if j <= i:  # one word longer than a piece
                hashes[i], i = self.long_word(buf[a : ends[i]]), i + 1
                continue
            b = ends[j - 1]
            run = np.zeros(b - a + 1, np.uint64)
            np.cumsum(self.values[buf[a:b]] * self.up[: b - a], out=run[1:])
            s, e = starts[i:j] - a, ends[i:j] - a
            hashes[i:j] = (run[e] - run[s]) * self.down[s]
            i = j
        return mix(hashes + (ends - starts).astype(np.uint64) * np.uint64(ODD)), starts, ends

    def long_word(self, word: np.ndarray) -> int:
        total, factor = 0, 1
        for k in range(0, len(word), PIECE):
            part = word[k : k + PIECE]
            total += int((self.values[part] * self.up[: len(part)]).sum(dtype=np.uint64)) * factor
            factor = factor * pow(ODD, len(part), 1 << 64) % (1 << 64)
        return np.uint64(total % (1 << 64))


def buffer_of(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and bounds (one more than texts) of a string array, without a copy; nulls are empty."""
    texts = texts.cast(pa.large_string()) if not pa.types.is_large_string(texts.type) else texts
    if texts.null_count:
        texts = texts.fill_null("")
    _, offsets, data = texts.buffers()
    at = np.frombuffer(offsets, np.int64)[texts.offset : texts.offset + len(texts) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def slices(batch: pa.RecordBatch, text: str = "text", most: int = 2 << 20):
    """The batch in runs of rows whose texts have at most ``most`` bytes together, or of one row."""
    _, at = buffer_of(batch.column(text))
    i = 0
    while i < batch.num_rows:
        j = max(i + 1, int(np.searchsorted(at, at[i] + most, "right")) - 1)
        yield batch.slice(i, j - i)
        i = j


def per_text(starts: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Index of each text's first word, and of the end of the last text's."""
    return np.searchsorted(starts, bounds)
