"""Words and their hashes for whole Arrow batches of texts, by numpy over the UTF-8 bytes.

A word class is a table over byte values. Bytes of 0x80 and above only occur inside multi-byte characters, so a class
that treats all characters beyond ASCII alike is the same on bytes as on characters.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

BLOCK = 1 << 18
#: Words of more bytes are hashed by a cryptographic function, one by one.
SHORT = 64
_SEED = np.uint64(0x9E3779B97F4A7C15)
_STEP = np.uint64(0xA24BAED4963EE407)
#: The first n bytes of eight, read with the first one lowest.
_MASK = np.array([(1 << (8 * n)) - 1 for n in range(9)], np.uint64)

_values = np.arange(256)
#: A-Z to a-z, other bytes as they are.
FOLD = np.where((_values >= 65) & (_values <= 90), _values + 32, _values).astype(np.uint8)
_space = np.isin(_values, [0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D])
#: Words `[^\x20\x09-\x0D]+`.
NOT_SPACE = ~_space
#: Words `[^\x00-\x2F\x3A-\x60\x7B-\x7F]+` of texts in lower case.
ALNUM = ((_values >= 48) & (_values <= 57)) | ((FOLD >= 97) & (FOLD <= 122)) | (_values >= 128)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of all texts in a row, and where each begins; null counts as empty."""
    column = pc.fill_null(column, "").cast(pa.large_string())
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def blocks(column: pa.Array, limit: int = BLOCK) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Row ranges of about ``limit`` bytes (one long text may pass it): first row, end row, bytes, offsets."""
    raw, at = text_bytes(column)
    first = 0
    while first < len(at) - 1:
        end = max(first + 1, int(np.searchsorted(at, at[first] + limit, side="right")) - 1)
        yield first, end, raw[at[first] : at[end]], at[first : end + 1] - at[first]
        first = end


@dataclass
class Words:
    """All words of a block: byte spans, 64-bit hashes, and where each row's words begin.

    Words of up to eight bytes and one length have different hashes for certain. A longer word is hashed eight bytes
    at a time, each step a bijection that spreads every bit, so a collision takes two unequal 64-bit states to meet:
    no regular pattern of bytes brings that about, as it can for polynomials modulo a power of two. Results that have
    to be exact compare the bytes themselves.
    """

    start: np.ndarray
    end: np.ndarray
    hash: np.ndarray
    rows: np.ndarray
    eight: np.ndarray

    def row_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.rows) - 1), np.diff(self.rows))

    def prefix_hash(self, size: int) -> np.ndarray:
        """Hash of the first ``size`` bytes (8 at most) of each word, or of the whole word where it is shorter."""
        n = np.minimum(self.end - self.start, size)
        return mix(mix(n.astype(np.uint64) + _SEED) * _STEP ^ (self.eight[self.start] & _MASK[n]))


def hash_spans(data: np.ndarray, eight: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of byte spans, eight bytes at a step for all spans that are still not done."""
    size = end - start
    out = mix(size.astype(np.uint64) + _SEED)
    live = np.flatnonzero(size <= SHORT)
    at, left = start[live], size[live]
    while len(live):
        out[live] = mix(out[live] * _STEP ^ (eight[at] & _MASK[np.minimum(left, 8)]))
        more = left > 8
        live, at, left = live[more], at[more] + 8, left[more] - 8
    for i in np.flatnonzero(size > SHORT).tolist():
        out[i] = int.from_bytes(hashlib.blake2b(data[start[i] : end[i]], digest_size=8).digest(), "little")
    return out


def words(raw: np.ndarray, at: np.ndarray, inside: np.ndarray, fold: np.ndarray = FOLD) -> Words:
    n = len(raw)
    data = np.zeros(n + 8, np.uint8)
    data[:n] = fold[raw]
    eight = np.ndarray(n + 1, "<u8", data, strides=(1,))  # the eight bytes from each byte on
    if not n:
        none = np.zeros(0, np.int64)
        return Words(none, none, none.astype(np.uint64), np.zeros(len(at), np.int64), eight)
    hit = inside[raw]
    before = np.empty(n, bool)
    before[0] = False
    before[1:] = hit[:-1]
    before[at[:-1][at[:-1] < n]] = False
    after = np.empty(n, bool)
    after[-1] = False
    after[:-1] = hit[1:]
    after[at[1:][at[1:] > 0] - 1] = False
    start, end = np.flatnonzero(hit & ~before), np.flatnonzero(hit & ~after) + 1
    return Words(start, end, hash_spans(data, eight, start, end), np.searchsorted(start, at), eight)


def spaced(raw: np.ndarray, inside: np.ndarray, fold: np.ndarray = FOLD) -> bytes:
    """A text's words in lower case with one space before, between and after them: the bytes that tell them apart."""
    plain = np.where(inside, fold, 32).astype(np.uint8).tobytes()
    return b" " + b" ".join([*raw.tobytes().translate(plain).split(), b""])


def gathered(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """The bytes of many spans, one after the other."""
    size = end - start
    upto = np.cumsum(size)
    return data[np.repeat(start - upto + size, size) + np.arange(int(upto[-1]) if len(upto) else 0)]
