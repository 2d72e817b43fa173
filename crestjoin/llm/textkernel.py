"""Vectorised text kernels shared by the Arrow-based operators of this subpackage.

A batch of texts is laid out once as one byte buffer with document offsets; words, word hashes and rolling hashes are
then computed for the whole buffer with numpy, without a Python loop over words.  Words are maximal runs of bytes
outside ``\\x20`` and ``\\x09-\\x0D``; they never cross documents.  A null text counts as an empty one.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc



def _give_back() -> None:
    """Returns freed heap pages to the system, where the C library can."""
    if _LIBC is not None:
        _LIBC.malloc_trim(0)


try:
    _LIBC = ctypes.CDLL("libc.so.6")
    _LIBC.malloc_trim  # noqa: B018
except (OSError, AttributeError):  # not glibc
    _LIBC = None

SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True

MULT = np.uint64(0x9E3779B97F4A7C15)
INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
SLICE_BYTES = 512 << 10

#: Arrow's own pool keeps freed blocks; the system's gives large ones back, which matters in a worker beside a JVM.
pa.set_memory_pool(pa.system_memory_pool())


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64-bit integers (xor-shift-multiply)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_CODE = mix(np.arange(1, 257, dtype=np.uint64) * MULT)
_LOWER = np.arange(256)
_LOWER[65:91] += 32
_LOWER8 = _LOWER.astype(np.uint8)
#: A random number for each byte at each of the first PLACES places of a word; later places compute theirs.
PLACES = 48
_COUNT = np.arange(1 << 18, dtype=np.int32)
_AT = mix((np.arange(PLACES, dtype=np.uint64)[:, None] << np.uint64(8)) * MULT + mix(np.arange(1, 257, dtype=np.uint64))[None, :])
_powers: dict[int, np.ndarray] = {}


def powers(base: np.uint64, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64; grown by doubling and kept while small."""
    have = _powers.get(int(base))
    if have is None or len(have) < n:
        size = 1 << max(12, int(n - 1).bit_length())
        steps = np.full(size, base, np.uint64)
        steps[0] = 1
        have = np.cumprod(steps, dtype=np.uint64)
        if size <= 4 * SLICE_BYTES:
            _powers[int(base)] = have
    return have[:n]


def layout(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets): document i is bytes[offsets[i]:offsets[i+1]]."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not pa.types.is_large_binary(column.type):
        column = pc.fill_null(column.cast(pa.large_string()), "").cast(pa.large_binary())
    n = len(column)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + n + 1]
    raw = column.buffers()[2]
    data = np.frombuffer(raw, np.uint8)[offsets[0] : offsets[-1]] if raw is not None else np.zeros(0, np.uint8)
    return data, offsets - offsets[0]


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The rows again, in batches of about ``most`` bytes of text (a longer text comes alone), so memory stays bounded."""
    for number, batch in enumerate(batches):
        if number % 8 == 7:
            _give_back()
        if not batch.num_rows:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(column))), 0).to_numpy(zero_copy_only=False)
        ends = np.cumsum(sizes.astype(np.int64))
        first = 0
        while first < batch.num_rows:
            before = ends[first - 1] if first else 0
            last = max(first + 1, int(np.searchsorted(ends, before + most, "right")))
            yield batch.slice(first, last - first)
            first = last


class Words:
    """The words of a laid-out batch: start and end byte, document index and (on demand) a 64-bit hash of each."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        self.data, self.offsets = data, offsets
        n = len(data)
        solid = ~SPACE[data]
        edge = np.zeros(n + 1, bool)
        edge[offsets] = True
        start = solid.copy()
        start[1:] &= ~solid[:-1] | edge[1:n]
        end = solid.copy()
        end[:-1] &= ~solid[1:] | edge[1:n]
        self.solid = solid
        self.start, self.end = np.flatnonzero(start), np.flatnonzero(end) + 1
        self.doc = np.searchsorted(offsets, self.start, "right") - 1
        #: of each document, the index of its first word; one more at the end
        self.first = np.searchsorted(self.start, offsets)

    def hashes(self, lower: bool = False, block: int = 1 << 17) -> np.ndarray:
        """A sum of independent numbers, one for each byte and its place in the word: no algebra that a text could
        exploit by accident, as with polynomials modulo a power of two.  Words are taken in blocks of bounded size."""
        out = np.zeros(len(self.start), np.uint64)
        size = self.end - self.start
        ends = np.cumsum(size)
        first = 0
        while first < len(out):
            before = ends[first - 1] if first else 0
            last = max(first + 1, int(np.searchsorted(ends, before + block, "right")))
            n, opens = size[first:last], ends[first:last] - size[first:last] - before
            total = int(ends[last - 1] - before)
            place = _COUNT[:total] if total <= len(_COUNT) else np.arange(total, dtype=np.int32)
            place = place - np.repeat(opens.astype(np.int32), n)
            part = self.data[self.start[first] : self.end[last - 1]]
            code = part[self.solid[self.start[first] : self.end[last - 1]]]
            if lower:
                code = _LOWER8[code]
            if int(n.max()) <= PLACES:
                place <<= 8
                place |= code
                value = _AT.ravel().take(place)
            else:
                value = np.where(place < PLACES, _AT.ravel()[np.minimum(place, PLACES - 1) * 256 + code.astype(np.int32)], mix(((place.astype(np.uint64) << np.uint64(8)) + code) * MULT))
            out[first:last] = mix(np.add.reduceat(value, opens) + n.astype(np.uint64))
            first = last
        return out


def grams(hashes: np.ndarray, width: int) -> np.ndarray:
    """Order-sensitive hash of each run of ``width`` hashes (no regard to documents)."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for i in range(width):
        out = out * MULT + hashes[i : i + n]
    return mix(out)


def per_document(flags: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sums of a flag or count array over bounds[i]:bounds[i+1]."""
    total = np.zeros(len(flags) + 1, np.int64)
    np.cumsum(flags, out=total[1:])
    return total[bounds[1:]] - total[bounds[:-1]]


def rolling(data: np.ndarray, width: int) -> np.ndarray:
    """Hash of each ``width`` bytes (no regard to documents)."""
    n = len(data) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_CODE[data] * powers(MULT, len(data)), out=sums[1:])
    return mix((sums[width:] - sums[:-width]) * powers(INVERSE, n))
