"""Vectorised scanning of Arrow string columns: words, word hashes and word n-gram hashes without Python strings.

A text is read as UTF-8 bytes straight from Arrow's buffers. Hashes are 64 bits wide: a random value for each byte
is weighted by a power of an odd base, summed as differences of a running sum, and mixed. The base's inverse exists
modulo 2**64, so that a word's hash does not depend on its position.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
_RNG = np.random.Generator(np.random.PCG64(20_240_607))
BYTE_VALUE = _RNG.integers(1, 2**63, 256, dtype=np.uint64) * U(2) + U(1)
BASE = int(_RNG.integers(2**62, 2**63)) * 2 + 1
PLACE_VALUE = _RNG.integers(1, 2**63, 64, dtype=np.uint64) * U(2) + U(1)
#: Bytes that end a word: space, tab, line feed, vertical tab, form feed, carriage return.
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_powers: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x = x * U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and its inverse for i < n, modulo 2**64."""
    if len(_powers.get("up", ())) < n:
        size = max(n, 1 << 20)
        for name, base in (("up", BASE), ("down", pow(BASE, -1, 2**64))):
            a = np.ones(size, dtype=np.uint64)
            a[1:] = U(base)
            _powers[name] = np.multiply.accumulate(a)
    return _powers["up"], _powers["down"]


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(offsets, bytes) of a string or binary column; a null is as long as nothing."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary()) if not pa.types.is_large_binary(column.type) else column
    if column.null_count:
        column = column.fill_null(b"")
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    raw = raw[off[0] : off[-1]] if len(off) else raw[:0]
    return off - off[0], raw


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """The rows again in record batches of about `limit` bytes of text; a longer text makes a batch of its own."""
    for batch in batches:
        if not batch.num_rows:
            continue
        off, _ = buffers(batch.column(text))
        at = 0
        while at < batch.num_rows:
            end = int(np.searchsorted(off, off[at] + limit, side="right")) - 1
            end = min(max(end, at + 1), batch.num_rows)
            yield batch.slice(at, end - at)
            at = end


def words(off: np.ndarray, raw: np.ndarray, space: np.ndarray = SPACE, lower: np.ndarray = LOWER) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, index of each document's first word, with the total at the end)."""
    return placed_words(off, raw, space, lower)[:2]


def placed_words(off: np.ndarray, raw: np.ndarray, space: np.ndarray = SPACE, lower: np.ndarray = LOWER) -> tuple:
    """`words` with the first byte of each word."""
    n = len(raw)
    docs = len(off) - 1
    if not n:
        return np.zeros(0, np.uint64), np.zeros(docs + 1, np.int64), np.zeros(0, np.int64)
    inside = ~space[raw]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    heads = off[:-1][off[:-1] < n]
    first[heads] = inside[heads]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    tails = off[1:][off[1:] > 0] - 1
    last[tails] = inside[tails]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    up, down = powers(n + 1)
    total = np.empty(n + 1, np.uint64)
    total[0] = 0
    np.cumsum(BYTE_VALUE[lower[raw]] * up[:n], out=total[1:])
    h = mix((total[end] - total[start]) * down[start] + (end - start).astype(np.uint64))
    return h, np.searchsorted(start, off).astype(np.int64), start


def ngrams(h: np.ndarray, n: int) -> np.ndarray:
    """Hash of the n words from each word on; the last n - 1 are missing."""
    if len(h) < n:
        return np.zeros(0, np.uint64)
    out = h[: len(h) - n + 1] * PLACE_VALUE[0]
    for k in range(1, n):
        out += h[k : len(h) - n + 1 + k] * PLACE_VALUE[k]
    return mix(out)


def shingle_sets(h: np.ndarray, bounds: np.ndarray, n: int = 5) -> list[np.ndarray]:
    """Each document's distinct n-word shingles, sorted; with fewer words the whole sequence as one, without words none."""
    grams, out = ngrams(h, n), []
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        if b - a >= n:
            s = np.sort(grams[a : b - n + 1])
            out.append(s[np.concatenate(([True], s[1:] != s[:-1]))])
        elif b > a:
            out.append(mix(ngrams(h[a:b], b - a) + U(b - a)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def signed(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).view(np.int64)
