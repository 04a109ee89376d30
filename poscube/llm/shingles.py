"""Word shingles as 64-bit hashes, computed on whole Arrow columns with numpy.

Words are runs of bytes other than space and U+0009 to U+000D, with A-Z lower-cased. A text's shingles are its runs of `width`
words; a text with fewer words has its whole sequence as one shingle, an empty one none.

Defined cases: null counts as empty; texts of any length are hashed in pieces of bounded size; repeated texts give equal hashes; an empty column gives nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

WIDTH = 5
#: Bytes of text hashed at once.
STRETCH = 1 << 19

_U = np.uint64


def _mixed(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values (two rounds of shift and multiply)."""
    x = x ^ (x >> _U(32))
    x *= _U(0xD6E8FEB86659FD93)
    x ^= x >> _U(32)
    x *= _U(0xD6E8FEB86659FD93)
    x ^= x >> _U(32)
    return x


_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
_SIGNS = np.zeros(256, bool)
_SIGNS[[i for i in range(128) if not chr(i).isalnum()]] = True
_LOWER = np.arange(256)
_LOWER[65:91] += 32
_BYTE = _mixed(_LOWER.astype(_U) * _U(0x9E3779B97F4A7C15) + _U(0x1234567))
_STEP = 0x5851F42D4C957F2D  # odd, so it has an inverse modulo 2^64
_UNSTEP = pow(_STEP, -1, 1 << 64)
_PLACE = _mixed(np.arange(1, 65, dtype=_U)) | _U(1)

_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    known = _powers.get(base)
    if known is None or len(known) < n:
        size = max(n, STRETCH * 2 + 1)
        known = np.full(size, base, _U)
        known[0] = 1
        known = np.multiply.accumulate(known)
        if size <= STRETCH * 4:
            _powers[base] = known
    return known


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, between: np.ndarray = _SPACE) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of the texts data[starts[i]:ends[i]] that lie side by side, and the text number of each word."""
    word = ~between[data]
    before = np.empty_like(word)
    before[1:] = word[:-1]
    if len(before):
        before[0] = False
    inner = starts[(starts > 0) & (starts < len(data))]
    before[inner] = False
    begins = np.flatnonzero(word & ~before)
    after = np.empty_like(word)
    after[:-1] = word[1:]
    if len(after):
        after[-1] = False
    after[inner - 1] = False
    stops = np.flatnonzero(word & ~after) + 1
    sums = np.zeros(len(data) + 1, _U)
    np.cumsum(_BYTE[data] * _power(_STEP, len(data))[: len(data)], out=sums[1:])
    hashes = _mixed((sums[stops] - sums[begins]) * _power(_UNSTEP, len(data))[begins] if len(begins) else np.empty(0, _U))
    filled = np.flatnonzero(ends > starts)
    return hashes, filled[np.searchsorted(starts[filled], begins, side="right") - 1] if len(begins) else np.empty(0, np.int64)


def run_hashes(words: np.ndarray, width: int) -> np.ndarray:
    """Hashes of all runs of `width` adjacent words."""
    n = len(words) - width + 1
    if n <= 0:
        return np.empty(0, _U)
    total = np.full(n, _U(width), _U)
    for k in range(width):
        total += words[k : k + n] * _PLACE[k % 64]
    return _mixed(total)


def sequence_hash(words: np.ndarray) -> np.ndarray:
    return run_hashes(words, len(words))


def slices(column: pa.Array, size: int = STRETCH) -> Iterator[tuple[int, pa.Array]]:
    """(number of the first text, texts) of some texts at a time, of about `size` bytes or one longer text; null counts as empty."""
    column = column.cast(pa.large_string()) if not pa.types.is_large_string(column.type) else column
    if column.null_count:
        column = column.fill_null("")
    if not len(column):
        return
    offsets = np.frombuffer(column.buffers()[1], np.int64, len(column) + 1, column.offset * 8)
    first = 0
    while first < len(column):
        last = max(first + 1, int(np.searchsorted(offsets, offsets[first] + size, side="right")) - 1)
        yield first, column.slice(first, last - first)
        first = last


def _bytes_of(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes, starts, ends of a slice."""
    buffers = texts.buffers()
    offsets = np.frombuffer(buffers[1], np.int64, len(texts) + 1, texts.offset * 8)
    data = np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None else np.empty(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets[:-1] - offsets[0], offsets[1:] - offsets[0]


def stretches(column: pa.Array, size: int = STRETCH) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """(number of the first text, bytes, starts, ends) of each slice."""
    for first, texts in slices(column, size):
        yield first, *_bytes_of(texts)


def _long_text(data: np.ndarray, between: np.ndarray) -> np.ndarray:
    """Word hashes of one long text, which is cut between words into pieces of about STRETCH bytes."""
    found, at = [], 0
    while at < len(data):
        stop, window = min(at + STRETCH, len(data)), 256
        while stop < len(data):
            gaps = np.flatnonzero(between[data[stop : stop + window]])
            if len(gaps):
                stop += int(gaps[0])
                break
            stop, window = min(stop + window, len(data)), 2 * window
        piece = data[at:stop]
        found.append(word_hashes(piece, np.zeros(1, np.int64), np.array([len(piece)]), between)[0])
        at = stop
    return np.concatenate(found)


def text_words(column: pa.Array, loosely: bool = False) -> Iterator[tuple[int, np.ndarray]]:
    """(number, word hashes) of each text, empty ones included.

    Loosely: letters of all alphabets are lower-cased, and ASCII signs separate words as white space does.
    """
    between = _SIGNS if loosely else _SPACE
    for first, texts in slices(column):
        data, starts, ends = _bytes_of(pc.utf8_lower(texts) if loosely else texts)
        if len(starts) == 1 and len(data) > 2 * STRETCH:
            yield first, _long_text(data, between)
            continue
        words, of = word_hashes(data, starts, ends, between)
        bounds = np.searchsorted(of, np.arange(len(starts) + 1))
        for i in range(len(starts)):
            yield first + i, words[bounds[i] : bounds[i + 1]]


def shingle_sets(column: pa.Array, width: int = WIDTH) -> Iterator[tuple[int, np.ndarray]]:
    """(number, sorted distinct shingle hashes) of each text."""
    for i, words in text_words(column):
        yield i, np.unique(run_hashes(words, min(width, len(words)))) if len(words) else np.empty(0, _U)
