"""Vectorised UTF-8 text primitives shared by the Arrow-batch operators.

Texts stay in their Arrow buffers; words, hashes and windows are computed with
whole-buffer numpy operations over pieces of a few megabytes, so that memory is
bounded by the piece (or by one text, if that is longer).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: The six separators of words (space, tab, LF, VT, FF, CR).
SEPARATORS = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
WORD_REGEX = r"[^\x20\x09-\x0D]+"
PIECE_BYTES = 4 << 20

IS_WORD = np.ones(256, bool)
IS_WORD[list(SEPARATORS)] = False
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_rng = np.random.default_rng(20240229)
BYTE_CODE = _rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
BYTE_CODE_2 = _rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
ODD = np.uint64(0x9E3779B97F4A7C15)
ODD_2 = np.uint64(0xD6E8FEB86659FD93)


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective finaliser of 64-bit values."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and offsets of a string column; null counts as empty."""
    column = pc.fill_null(column.cast(pa.large_string()), "")
    raw = column.buffers()
    offsets = np.frombuffer(raw[1], np.int64)[column.offset : column.offset + len(column) + 1]
    if raw[2] is None or not len(column):
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(raw[2], np.uint8)[offsets[0] : offsets[-1]], offsets - offsets[0]


def pieces(data: np.ndarray, offsets: np.ndarray, limit: int = PIECE_BYTES):
    """Runs of whole texts of about `limit` bytes: (first row, end row, bytes, offsets)."""
    row, n = 0, len(offsets) - 1
    while row < n:
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + limit, "right")) - 1)
        yield row, end, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of each word; words never cross texts."""
    n = len(data)
    if not n:
        z = np.zeros(0, np.int64)
        return z, z
    inside = IS_WORD[data]
    border = np.zeros(n + 1, bool)
    border[offsets] = True
    before, after = np.zeros(n, bool), np.zeros(n, bool)
    before[1:], after[:-1] = inside[:-1], inside[1:]
    start = np.flatnonzero(inside & (~before | border[:n]))
    return start, np.flatnonzero(inside & (~after | border[1:])) + 1


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and text number of each word; words never cross texts."""
    start, end = word_spans(data, offsets)
    return start, end, np.searchsorted(offsets, start, "right") - 1


def _powers(n: int, base: np.uint64) -> np.ndarray:
    p = np.full(n, base, np.uint64)
    p[:1] = 1
    return np.multiply.accumulate(p)


def word_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, second: bool = False) -> np.ndarray:
    """64-bit hash of each word; `second` gives an independent one."""
    if not len(start):
        return np.zeros(0, np.uint64)
    code, base = (BYTE_CODE_2, ODD_2) if second else (BYTE_CODE, ODD)
    length = end - start
    first = np.cumsum(length) - length
    at = np.arange(int(length.sum())) - np.repeat(first, length)
    taken = code[data[at + np.repeat(start, length)]] * _powers(int(length.max()), base)[at]
    return mix(np.add.reduceat(taken, first) + length.astype(np.uint64))


def word_codes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of each word, other than word_hashes': words of up to 32 bytes go eight bytes at a time."""
    length = end - start
    block = np.ndarray(len(data) + 1, "<u8", np.append(data, np.zeros(8, np.uint8)), strides=(1,))  # the eight bytes from each place on
    mask = np.array([(1 << 8 * i) - 1 for i in range(9)], np.uint64)
    found = mix((block[start] & mask[np.minimum(length, 8)]) * ODD + length.astype(np.uint64))
    for skip in (8, 16, 24):
        more = np.flatnonzero(length > skip)
        found[more] = mix(found[more] * ODD_2 + (block[start[more] + skip] & mask[np.minimum(length[more] - skip, 8)]))
    long = np.flatnonzero(length > 32)
    found[long] = word_hashes(data, start[long], end[long])
    return found


def rolling(values: np.ndarray, width: int, base: np.uint64 = ODD) -> np.ndarray:
    """Polynomial hash of each run of `width` values, by doubling; len - width + 1 results."""
    n = len(values) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out, have, block, span = None, 0, values, 1
    weight = base  # base ** span
    bits = width
    with np.errstate(over="ignore"):
        while bits:
            if bits & 1:
                if out is None:
                    out, have = block, span
                else:  # out covers `have` values, block the next `span`
                    out = out[: len(block) - have] * weight + block[have:]
                    have += span
            bits >>= 1
            if bits:
                block = block[: len(block) - span] * weight + block[span:]
                weight = weight * weight
                span *= 2
    return mix(out[:n])


def sliding_argmin(values: np.ndarray, width: int) -> np.ndarray:
    """Index of the least value, by its upper 34 bits and then leftmost, in each run of `width`."""
    n = len(values) - width + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    low = np.uint64((1 << 30) - 1)
    if len(values) > int(low):
        raise ValueError("a piece holds more than 2**30 positions")
    least, span = (values & ~low) | np.arange(len(values), dtype=np.uint64), 1
    while span * 2 <= width:
        least = np.minimum(least[: len(least) - span], least[span:])
        span *= 2
    if span < width:
        least = np.minimum(least[:n], least[width - span : width - span + n])
    return (least & low).astype(np.int64)


def as_signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def same_text(number: np.ndarray, width: int) -> np.ndarray:
    """Whether each run of `width` words lies in one text."""
    n = max(0, len(number) - width + 1)
    return number[:n] == number[width - 1 : width - 1 + n] if n else np.zeros(0, bool)
