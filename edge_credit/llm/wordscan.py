"""Words of many texts at once, as numpy arrays over the texts' bytes: where they are and a 64-bit hash of each.

No Python object is made for a word. A batch of texts is one byte array; a table tells which bytes belong to words,
another folds them, and words are hashed eight bytes at a step. Long batches are taken in parts of about
``PART_BYTES``; a text is never cut.

Edge cases: null and empty texts have no words; a word of more than ``LONG_WORD`` bytes is hashed by a library call
of its own; a text may be as long as an Arrow string can be.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash

PART_BYTES = 1 << 20
LONG_WORD = 256
ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xFF51AFD7ED558CCD], np.uint64)
MASKS = np.array([(1 << (8 * i)) - 1 for i in range(8)] + [2**64 - 1], np.uint64)


WORD_BYTES = np.array([b not in b" \t\n\x0b\x0c\r" for b in range(256)])  # what is no white space


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers whose every bit depends on all bits (multiply and fold)."""
    x = (x ^ (x >> np.uint64(32))) * ODD[0]
    x = (x ^ (x >> np.uint64(29))) * ODD[3]
    return x ^ (x >> np.uint64(32))


def parts_of(texts: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """First row, bytes and offsets (one more than rows) of parts of a string column; null texts are empty."""
    if pa.types.is_large_string(texts.type):
        wide = np.int64
    else:
        texts, wide = texts.cast(pa.string()), np.int32
    if texts.null_count:
        texts = texts.fill_null("")
    n = len(texts)
    if not n:
        return
    _, raw_offsets, raw = texts.buffers()
    offsets = np.frombuffer(raw_offsets, wide)[texts.offset : texts.offset + n + 1].astype(np.int64)
    data = np.frombuffer(raw, np.uint8) if raw is not None else np.zeros(0, np.uint8)
    row = 0
    while row < n:
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + PART_BYTES, "right")) - 1)
        yield row, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def word_spans(belongs: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words: runs of bytes that belong to words, cut at text boundaries."""
    inside = np.zeros(len(belongs) + 2, bool)
    inside[1:-1] = belongs
    edge = np.flatnonzero(inside[1:] != inside[:-1])
    starts, ends = edge[::2], edge[1::2]
    cuts = offsets[1:-1]
    cuts = np.unique(cuts[(cuts > 0) & (cuts < len(belongs))])
    cuts = cuts[inside[cuts] & inside[cuts + 1]]  # texts that meet without a blank between them
    if len(cuts):
        starts, ends = np.sort(np.concatenate([starts, cuts])), np.sort(np.concatenate([ends, cuts]))
    return starts, ends


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span of bytes: equal bytes, equal hash."""
    padded = np.zeros((len(data) + 23) // 8 * 8, np.uint8)
    padded[: len(data)] = data
    words = padded.view("<u8")
    left = ends - starts
    hashes = left.astype(np.uint64) * ODD[4] + ODD[1]
    at, who = starts, np.arange(len(starts))
    long_ones = np.flatnonzero(left > LONG_WORD)
    if len(long_ones):
        for i in long_ones.tolist():
            hashes[i] = xxhash.xxh3_64_intdigest(data[starts[i] : ends[i]].tobytes())
        who = np.flatnonzero(left <= LONG_WORD)
        at, left = starts[who], left[who]
    whole = len(who) == len(hashes)
    while len(who):
        cell, shift = at >> 3, ((at & 7) << 3).astype(np.uint64)
        eight = (words[cell] >> shift) | ((words[cell + 1] << np.uint64(1)) << (np.uint64(63) - shift))
        eight &= MASKS[np.minimum(left, 8)]
        if whole:
            hashes = (hashes ^ mixed(eight)) * ODD[2]
            hashes ^= hashes >> np.uint64(31)
        else:
            h = (hashes[who] ^ mixed(eight)) * ODD[2]
            hashes[who] = h ^ (h >> np.uint64(31))
        more = np.flatnonzero(left > 8)
        whole = False
        who, at, left = who[more], at[more] + 8, left[more] - 8
    return mixed(hashes)


def run_hashes(hashes: np.ndarray, length: int) -> np.ndarray:
    """The hash of the ``length`` consecutive words from each place on; only whole runs (the caller picks places)."""
    m = len(hashes) - length + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    total = hashes[:m] * ODD[0]
    for i in range(1, length):
        total = (total ^ (total >> np.uint64(29))) * ODD[i % 5] + hashes[i : i + m]
    return mixed(total)
