"""Words of many texts as 64-bit hashes, without a Python object per word.

Texts are taken as UTF-8. White space is the six ASCII characters 0x20 and 0x09-0x0D, so words can be found
byte by byte. A word's hash is its polynomial over the ring of 64-bit integers, read off prefix sums of a
block and then mixed; equal words have equal hashes and unequal ones collide with a chance near 2**-64.
Memory is bounded by the block size, by one longest unbroken run of non-spaces, and 8 bytes a word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

SPACES = bytes([0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D])
BLOCK = 1 << 19
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[list(SPACES)] = True
_BASE = 0x9E3779B97F4A7C15
_BASE_INV = pow(_BASE, -1, 1 << 64)
_U = np.uint64


def _grown(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, _U)
    out[0] = 1
    return np.multiply.accumulate(out)


_tables = [_grown(_BASE, BLOCK + 1), _grown(_BASE_INV, BLOCK + 1)]


def _powers(n: int) -> list[np.ndarray]:
    if n > len(_tables[0]):
        if n > 8 * BLOCK:
            return [_grown(_BASE, n), _grown(_BASE_INV, n)]  # a rare huge run; not kept
        _tables[:] = [_grown(_BASE, n), _grown(_BASE_INV, n)]
    return _tables


def mix(x: np.ndarray, salt: int = 0) -> np.ndarray:
    """A bijection of 64-bit integers that spreads every input bit."""
    x = x + _U((0x9E3779B97F4A7C15 * (2 * int(salt) + 1)) & (2**64 - 1))
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def _pieces(texts: list[bytes]) -> Iterator[tuple[int, bytes]]:
    for i, t in enumerate(texts):
        at = 0
        while len(t) - at > BLOCK:
            end = at + BLOCK
            while end < len(t) and t[end] not in SPACES:
                end += 1
            yield i, t[at:end]
            at = end
        yield i, t[at:] if at else t


def _blocks(texts: list[bytes]) -> Iterator[tuple[list[int], list[bytes]]]:
    owners: list[int] = []
    parts: list[bytes] = []
    size = 0
    for i, p in _pieces(texts):
        if parts and size + len(p) > BLOCK:
            yield owners, parts
            owners, parts, size = [], [], 0
        owners.append(i)
        parts.append(p)
        size += len(p) + 1
    if parts:
        yield owners, parts


def _spans(inside: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    turn = np.diff(inside.view(np.int8), prepend=np.int8(0), append=np.int8(0))
    return np.flatnonzero(turn == 1), np.flatnonzero(turn == -1)


def hash_spans(a: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of stretches of an array of bytes or code points."""
    up, down = _powers(len(a) + 1)
    sums = np.empty(len(a) + 1, _U)
    sums[0] = 0
    np.cumsum((a.astype(_U) + _U(1)) * up[: len(a)], out=sums[1:])
    h = (sums[ends] - sums[starts]) * down[starts]
    return mix(h ^ ((ends - starts).astype(_U) << _U(48)))


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words in order, and offsets: text i has hashes[offsets[i]:offsets[i + 1]]."""
    hashes, counts = [], np.zeros(len(texts) + 1, np.int64)
    for owners, parts in _blocks(texts):
        a = np.frombuffer(b"\n".join(parts), np.uint8)
        starts, ends = _spans(~_IS_SPACE[a])
        hashes.append(hash_spans(a, starts, ends))
        begin = np.cumsum([0] + [len(p) + 1 for p in parts[:-1]])
        part = np.searchsorted(begin, starts, "right") - 1
        counts += np.bincount(np.asarray(owners)[part] + 1, minlength=len(counts))
    return (np.concatenate(hashes) if hashes else np.zeros(0, _U)), np.cumsum(counts)


def lines_of(text: bytes) -> list[bytes]:
    """Lines, split at the line feed only."""
    return text.split(b"\n")


def windows(hashes: np.ndarray, offsets: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of k words that lie within one text, and the offsets of each text's runs."""
    n = np.maximum(np.diff(offsets) - (k - 1), 0)
    out = np.concatenate([[0], np.cumsum(n)])
    first = np.repeat(offsets[:-1] - out[:-1], n) + np.arange(out[-1])
    acc = np.zeros(len(first), _U)
    for j in range(k):
        acc = mix(acc ^ hashes[first + j], j)
    return acc, out


def shingle_sets(texts: list[bytes], k: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct k-word shingles of each text, and offsets; fewer than k words count as one shingle."""
    hashes, offsets = word_hashes(texts)
    runs, at = windows(hashes, offsets, k)
    sets = []
    for i in range(len(texts)):
        if at[i + 1] > at[i]:
            sets.append(np.unique(runs[at[i] : at[i + 1]]))
        elif offsets[i + 1] > offsets[i]:
            acc = np.zeros(1, _U)
            for j in range(offsets[i], offsets[i + 1]):
                acc = mix(acc ^ hashes[j : j + 1], 1000 + offsets[i + 1] - offsets[i])
            sets.append(acc)
        else:
            sets.append(np.zeros(0, _U))
    sizes = np.fromiter(map(len, sets), np.int64, len(sets))
    return (np.concatenate(sets) if sets else np.zeros(0, _U)), np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)


_UPPER = bytes(range(65, 91))
_FOLD = bytes.maketrans(_UPPER, _UPPER.lower())


def fold(text: str | None) -> bytes:
    """UTF-8 bytes with A-Z lower-cased; null is empty."""
    return b"" if text is None else text.encode("utf-8", "surrogatepass").translate(_FOLD)


def plain(text: str | None) -> bytes:
    return b"" if text is None else text.encode("utf-8", "surrogatepass")


def batches(column, weight: int = 1 << 21) -> Iterator[tuple[int, int]]:
    """Row ranges of an Arrow string column that hold about ``weight`` bytes each."""
    n = len(column)
    if n == 0:
        return
    import pyarrow.compute as pc

    size = np.cumsum(pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False))
    at = 0
    while at < n:
        base = size[at - 1] if at else 0
        end = max(at + 1, int(np.searchsorted(size, base + weight, "right")))
        yield at, min(end, n)
        at = min(end, n)


ARROW_BYTES = 8 << 20


def small_batches(spark, most: int = ARROW_BYTES) -> None:
    """Let Spark send texts to Python workers in batches of so many bytes; the buffers of larger ones, several for
    each task, lie outside the heap."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.conf.get(key, None) is not None:
        spark.conf.set(key, str(most))


def give_back() -> None:
    """Return freed memory to the system at the end of a task, as Python workers live on for other stages."""
    import ctypes
    import gc
    import sys

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    if sys.platform == "linux":
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
        if trim is not None:
            trim(0)
