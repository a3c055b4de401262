"""Arrow/numpy text primitives: words, names, window hashes and digests.

A word is a maximal run of characters other than space and U+0009..U+000D. Names are 64-bit
hashes of content, so equal content has equal names in every task with no exchange. Names and
rolling hashes only bring candidates together; what is claimed to be equal is compared by its
content or by a 128-bit cryptographic digest of it.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash

U64 = np.uint64
#: Odd multipliers of the rolling hashes and of the finaliser; fixed values.
BASE = 0x9E3779B97F4A7C15
MIX_A = 0xBF58476D1CE4E5B9
MIX_B = 0x94D049BB133111EB


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, elementwise."""
    x = x ^ (x >> U64(30))
    x = x * U64(MIX_A)
    x ^= x >> U64(27)
    x *= U64(MIX_B)
    x ^= x >> U64(31)
    return x


_POWERS: dict[int, np.ndarray] = {}


def powers(n: int, base: int = BASE) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64; a worker keeps one array for each base."""
    if base not in _POWERS or len(_POWERS[base]) < n:
        out = np.full(max(1024, n), base, dtype=U64)
        out[:1] = 1
        _POWERS[base] = np.multiply.accumulate(out)
    return _POWERS[base][:n]


INVERSE = pow(BASE, -1, 1 << 64)


class Rolling:
    """Hashes of any slice of a sequence of numbers in constant time each."""

    def __init__(self, values: np.ndarray):
        n = len(values)
        self.sums = np.zeros(n + 1, dtype=U64)
        np.cumsum(values.astype(U64, copy=False) * powers(n), out=self.sums[1:])
        self.back = powers(n + 1, INVERSE)

    def slices(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        """One hash for each values[start:stop]; the length takes part."""
        raw = (self.sums[stop] - self.sums[start]) * self.back[start]
        return mix(raw + (stop - start).astype(U64) * U64(MIX_B))

    def windows(self, size: int) -> np.ndarray:
        """Hashes of all slices of one size, equal to slices(i, i + size)."""
        n = len(self.sums) - size
        if n <= 0:
            return np.zeros(0, dtype=U64)
        raw = (self.sums[size:] - self.sums[:n]) * self.back[:n]
        return mix(raw + U64((size * MIX_B) & (2**64 - 1)))


def pieces(texts: pa.Array, most_bytes: int) -> Iterator[tuple[int, pa.Array]]:
    """(first row, slice) parts of about most_bytes of text; a longer text is a part by itself."""
    if len(texts) == 0:
        return
    ends = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False).astype(np.int64))
    first = 0
    while first < len(texts):
        before = ends[first - 1] if first else 0
        last = max(first + 1, int(np.searchsorted(ends, before + most_bytes, side="right")))
        yield first, texts.slice(first, last - first)
        first = last


def words(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """All words of the texts in order, and the position of each text's first word (one more at the end)."""
    texts = pc.fill_null(texts, "")
    if pa.types.is_string(texts.type) and texts.nbytes > 1 << 30:
        texts = texts.cast(pa.large_string())
    lists = pc.ascii_split_whitespace(texts)
    bounds = lists.offsets.to_numpy().astype(np.int64)
    flat = lists.values
    full = pc.greater(pc.binary_length(flat), 0)
    there = full.to_numpy(zero_copy_only=False)
    kept = np.zeros(len(there) + 1, dtype=np.int64)
    np.cumsum(there, out=kept[1:])
    return (flat if there.all() else flat.filter(full)), kept[bounds]


def spans(strings: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of an array of strings and the offsets of each string in them."""
    kind = np.int64 if strings.type in (pa.large_string(), pa.large_binary()) else np.int32
    _, offsets, data = strings.buffers()
    if len(strings) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    at = np.frombuffer(offsets, dtype=kind)[strings.offset : strings.offset + len(strings) + 1].astype(np.int64)
    body = np.frombuffer(data, dtype=np.uint8)[at[0] : at[-1]] if data is not None else np.zeros(0, np.uint8)
    return body, at - at[0]


def names(strings: pa.Array) -> np.ndarray:
    """A 64-bit name of each string's bytes; each distinct string is hashed once."""
    coded = strings.dictionary_encode()
    distinct = coded.dictionary.cast(pa.large_binary() if pa.types.is_large_string(strings.type) else pa.binary()).to_pylist()
    each = np.fromiter(map(xxhash.xxh3_64_intdigest, distinct), U64, len(distinct))
    return each[coded.indices.to_numpy()]


def joined(words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The words' bytes with one space after each, and where each word starts in them (one more at the end)."""
    body, at = spans(words)
    first = at + np.arange(len(at))
    out = np.full(first[-1], 0x20, np.uint8)
    spaces = np.zeros(len(out), bool)
    spaces[first[1:] - 1] = True
    out[~spaces] = body
    return out, first


def digests(body: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """128-bit digests, as two numbers each, of body[start:stop)."""
    data = memoryview(np.ascontiguousarray(body))
    made = b"".join([blake2b(data[a:b], digest_size=16).digest() for a, b in zip(start.tolist(), stop.tolist(), strict=True)])
    return np.frombuffer(made, np.int64).reshape(-1, 2)


def owner(bounds: np.ndarray) -> np.ndarray:
    """Row number of each element, from the rows' bounds."""
    return np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))


def sliding_min(values: np.ndarray, size: int) -> np.ndarray:
    """Minimum of each window of size values, in linear time by block prefixes and suffixes."""
    n = len(values)
    if n < size:
        return values[:0]
    blocks = -(-n // size)
    padded = np.full(blocks * size, np.iinfo(values.dtype).max, dtype=values.dtype)
    padded[:n] = values
    square = padded.reshape(blocks, size)
    ahead = np.minimum.accumulate(square, axis=1).ravel()
    behind = np.minimum.accumulate(square[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[: n - size + 1], ahead[size - 1 : n])


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def cover(n: int, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """Mask over n positions of the union of intervals [start, stop)."""
    edge = np.zeros(n + 1, dtype=np.int64)
    np.add.at(edge, start, 1)
    np.add.at(edge, stop, -1)
    return np.cumsum(edge[:-1]) > 0
