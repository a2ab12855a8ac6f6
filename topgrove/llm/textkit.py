"""Vectorised text primitives shared by the corpus operators.

A batch of texts is handled as one UTF-8 byte buffer: words are the maximal
runs of bytes other than ASCII white space (0x20, 0x09-0x0D), which is safe in
UTF-8 because those bytes never occur inside a longer code point.  Words get a
64-bit fingerprint from a table-driven polynomial over their bytes, taken for
all words of a buffer with one cumulative sum.  Memory is bounded by the chunk
size, or by the longest single text.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

WHITE = np.zeros(256, bool)
WHITE[[9, 10, 11, 12, 13, 32]] = True
SAME = np.arange(256, dtype=np.uint8)
LOWER = SAME.copy()
LOWER[65:91] += 32

_rng = np.random.default_rng(20240607)
_TABLE = _rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15
_BASE_INV = pow(_BASE, -1, 2**64)
_POWERS: dict[str, np.ndarray] = {}
CHUNK_BYTES = 1 << 19


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    have = _POWERS.get("up")
    if have is None or len(have) < n:
        n = max(n, 2 * CHUNK_BYTES)
        for name, base in (("up", _BASE), ("down", _BASE_INV)):
            row = np.full(n, np.uint64(base), np.uint64)
            row[0] = 1
            _POWERS[name] = np.multiply.accumulate(row)
    return _POWERS["up"], _POWERS["down"]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _find_trim():
    try:
        return ctypes.CDLL("libc.so.6").malloc_trim
    except (OSError, AttributeError):  # another C library: it keeps what it has freed
        return lambda _: 0


_TRIM = _find_trim()


def give_back() -> None:
    """Return freed memory to the system: Python workers stay alive between stages, and so would their freed pages."""
    pa.default_memory_pool().release_unused()
    _TRIM(0)


class Words:
    """The words of a few consecutive texts: byte spans, fingerprints, and where each text's words begin."""

    def __init__(self, first: int, data: np.ndarray, offsets: np.ndarray, fold: np.ndarray, hashed: bool):
        self.first, self.raw, self.offsets = first, data, offsets
        self.data = data if fold is SAME else fold[data]
        n = len(data)
        inside = ~WHITE[data]
        before = np.zeros(n, bool)
        before[1:] = inside[:-1]
        before[offsets[:-1][offsets[:-1] < n]] = False
        after = np.zeros(n, bool)
        after[:-1] = inside[1:]
        last = offsets[1:][offsets[1:] > 0] - 1
        after[last] = False
        self.starts = np.flatnonzero(inside & ~before)
        self.ends = np.flatnonzero(inside & ~after) + 1
        self.at = np.searchsorted(self.starts, offsets)
        self.n_docs = len(offsets) - 1
        if hashed:
            self.hashes = self.hash_spans(self.starts, self.ends)

    def hash_spans(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        up, down = _powers(len(self.data) + 1)
        total = np.zeros(len(self.data) + 1, np.uint64)
        np.cumsum(_TABLE[self.data] * up[: len(self.data)], out=total[1:])
        return mix((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64))

    def word_bytes(self, i: int) -> bytes:
        return self.data[self.starts[i] : self.ends[i]].tobytes()

    def counts(self) -> np.ndarray:
        return np.diff(self.at)

    def doc_of(self) -> np.ndarray:
        return np.repeat(np.arange(self.n_docs), self.counts())


def word_chunks(texts: pa.Array, lower: bool = False, hashed: bool = True, chunk: int = CHUNK_BYTES) -> Iterator[Words]:
    """Cut a string array into runs of whole texts of about `chunk` bytes each; null reads as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.null_count:
        texts = pc.fill_null(texts, "")
    n = len(texts)
    if not n:
        return
    _, offs, data = texts.buffers()
    wide = pa.types.is_large_string(texts.type) or pa.types.is_large_binary(texts.type)
    offsets = np.frombuffer(offs, np.int64 if wide else np.int32)[texts.offset : texts.offset + n + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + chunk, side="right")) - 1)
        j = min(j, n)
        yield Words(i, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], LOWER if lower else SAME, hashed)
        i = j
    give_back()


def gram_hashes(hashes: np.ndarray, k: int) -> np.ndarray:
    """Fingerprints of all k consecutive fingerprints; position i covers i .. i+k-1."""
    n = len(hashes) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    total = np.full(n, np.uint64(k * 0x5851F42D4C957F2D & (2**64 - 1)), np.uint64)
    with np.errstate(over="ignore"):
        for i in range(k):
            total = total * np.uint64(0x2127599BF4325C37) + hashes[i : i + n]
    return mix(total)


def grams_inside(at: np.ndarray, k: int) -> np.ndarray:
    """For word boundaries `at` of texts laid end to end: which k-gram starts stay inside one text."""
    n = int(at[-1])
    ok = np.ones(max(0, n - k + 1), bool)
    for d in range(1, k):
        cut = at[1:-1] - d
        ok[cut[(cut >= 0) & (cut < len(ok))]] = False
    return ok


PUNCTUATION = np.zeros(256, bool)
PUNCTUATION[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True
UPPER = np.zeros(256, bool)
UPPER[65:91] = True
DIGIT = np.zeros(256, bool)
DIGIT[48:58] = True


def trimmed(words: Words, most: int = 6) -> tuple[np.ndarray, np.ndarray]:
    """Byte spans of the words without up to `most` ASCII signs at either end; a word of signs alone ends up empty or short."""
    s, e = words.starts.copy(), words.ends.copy()
    for _ in range(most):
        off = (e > s) & PUNCTUATION[words.data[e - 1]]
        if not off.any():
            break
        e[off] -= 1
    for _ in range(most):
        off = (e > s) & PUNCTUATION[words.data[np.minimum(s, len(words.data) - 1)]]
        if not off.any():
            break
        s[off] += 1
    return s, e


def running(flags: np.ndarray) -> np.ndarray:
    """Counts of set flags before each position, one longer than `flags`."""
    return np.concatenate([np.zeros(1, np.int64), np.cumsum(flags)])


def sums_by(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Sums of rows at[i] .. at[i+1]; an empty stretch sums to 0."""
    out = np.zeros((len(at) - 1, *values.shape[1:]), values.dtype)
    full = np.flatnonzero(at[1:] > at[:-1])
    if len(full):
        out[full] = np.add.reduceat(values, at[:-1][full], axis=0)
    return out


def order_of(key: np.ndarray) -> np.ndarray:
    """An order in which unsigned keys ascend.

    Numbers sort several times as fast by value as by place, so the place goes into the bits that the keys leave free, or else
    into their last bits; runs of keys that differ in those alone are put right.
    """
    n = len(key)
    if n < 2 or (key[1:] >= key[:-1]).all():
        return np.arange(n)
    key, bits = key.astype(np.uint64, copy=False), np.uint64(n.bit_length())
    cut = np.uint64(max(0, int(key.max()).bit_length() + int(bits) - 64))
    packed = np.sort(key >> cut << bits | np.arange(n, dtype=np.uint64))
    order = (packed & ((np.uint64(1) << bits) - np.uint64(1))).view(np.int64)
    if cut:
        sorted_ = key[order]
        wrong = sorted_[1:] < sorted_[:-1]
        if wrong.any():
            top = packed >> bits
            run = np.r_[0, np.cumsum(top[1:] != top[:-1])]
            bad = np.zeros(run[-1] + 1, bool)
            bad[run[1:][wrong]] = True
            places = np.flatnonzero(bad[run])
            order[places] = order[places[np.argsort(sorted_[places])]]
    return order


def sums_of_equal(key: np.ndarray, n: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(a place of each distinct unsigned key, keys ascending; the sum of its n, or how often it occurs)."""
    if not len(key):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    order = order_of(key)
    sorted_ = key[order]
    starts = np.flatnonzero(np.r_[True, sorted_[1:] != sorted_[:-1]])
    return order[starts], np.diff(np.r_[starts, len(key)]) if n is None else np.add.reduceat(n[order].astype(np.int64), starts)


class Places:
    """Sorted unsigned keys with a table of where each of their prefixes begins: even keys are found in a few steps."""

    STEPS = 12

    def __init__(self, keys: np.ndarray):
        self.n = len(keys)
        self.keys = np.append(keys, np.uint64(2**64 - 1))
        self.low = self.keys[0]
        bits = min(22, max(12, self.n.bit_length() + 1))
        self.shift = np.uint64(max(0, int(self.keys[max(0, self.n - 1)] - self.low).bit_length() - bits))
        per = np.bincount(((keys - self.low) >> self.shift).astype(np.int64), minlength=1 << bits)
        self.starts = np.r_[0, np.cumsum(per)[:-1]].astype(np.int32)

    def of(self, wanted: np.ndarray) -> np.ndarray:
        """Place of each wanted key, or the number of keys where it is absent."""
        prefix = np.minimum((wanted - self.low) >> self.shift, np.uint64(len(self.starts) - 1))  # those below the first key wrap to the end
        at = self.starts[prefix.view(np.int64)].astype(np.int64)
        behind = np.flatnonzero(self.keys[at] < wanted)
        for _ in range(self.STEPS):
            if not len(behind):
                break
            at[behind] += 1
            behind = behind[self.keys[at[behind]] < wanted[behind]]
        at[behind] = np.searchsorted(self.keys[: self.n], wanted[behind])
        return np.where(self.keys[at] == wanted, at, self.n)


#: With more keys and more wanted ones, looking up in order pays for the sort.
MANY_KEYS = 8_192


def index_in(keys: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Place of each wanted key in the sorted `keys`, or len(keys) where it is absent."""
    if not len(keys):
        return np.zeros(len(wanted), np.int64)
    if len(keys) > MANY_KEYS and len(wanted) > MANY_KEYS:  # in order, neighbours are found in the same cache lines
        order = np.argsort(wanted)
        at = np.empty(len(wanted), np.int64)
        at[order] = np.searchsorted(keys, wanted[order])
    else:
        at = np.searchsorted(keys, wanted)
    at[at == len(keys)] = 0
    return np.where(keys[at] == wanted, at, len(keys))
