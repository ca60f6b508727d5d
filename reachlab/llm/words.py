"""Words and windows of words as 64-bit numbers, for many documents at once, on the buffers of an Arrow column."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import regex

_MANY = 1 << 21
_rng = np.random.Generator(np.random.PCG64(20_251))
#: A random number for each byte at each of 32 places in a word.
_PLACES = _rng.integers(0, 1 << 64, size=32 * 256, dtype=np.uint64)
#: Odd factors, one for each word of a window.
_FACTORS = _rng.integers(0, 1 << 63, size=64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)

_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
#: For normalised words: everything in ASCII but letters and digits separates.
_APART = np.array([c < 128 and not chr(c).isalnum() for c in range(256)])
_LOWER = np.array([c + 32 if 65 <= c <= 90 else c for c in range(256)], np.uint8)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of all values in a row, and where each value begins, with the end at last; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.large_string())
    column = column.cast(pa.large_binary()).fill_null(b"")
    if not len(column):
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


#: Scripts that don't separate words by spaces.
_DENSE = regex.compile(r"[\p{Han}\p{Hiragana}\p{Katakana}\p{Thai}\p{Lao}\p{Khmer}\p{Myanmar}]")
_OTHER = regex.compile(r"[^\p{L}\p{N}\p{M}]+")


def spread(raw: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same documents, those with characters beyond ASCII and the Latin-1 letters rewritten for word_hashes(plain=True):
    in lower case, whatever is no letter, digit or mark as a space, and in scripts without spaces a space around each
    character."""
    beyond = raw >= 0xC2
    beyond &= raw != 0xC3
    hits = np.flatnonzero(beyond)
    if not len(hits):
        return raw, at
    wide = np.unique(np.searchsorted(at, hits, "right") - 1)
    data = raw.tobytes()
    parts, sizes, low = [], np.diff(at), 0
    for k in wide.tolist():
        text = data[at[k] : at[k + 1]].decode("utf-8", "replace").lower()
        new = _OTHER.sub(" ", _DENSE.sub(r" \g<0> ", text)).encode("utf-8")
        parts += [data[at[low] : at[k]], new]
        sizes[k], low = len(new), k + 1
    parts.append(data[at[low] : at[-1]])
    return np.frombuffer(b"".join(parts), np.uint8), np.concatenate(([0], np.cumsum(sizes)))


def _some(raw: np.ndarray, at: np.ndarray, plain: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    if plain:
        raw = raw.copy()
        after = np.flatnonzero(raw[:-1] == 0xC3) + 1
        after = after[(raw[after] >= 0x80) & (raw[after] <= 0x9E) & (raw[after] != 0x97)]
        raw[after] += 32
        raw = _LOWER[raw]
        inside = ~_APART[raw]
    else:
        inside = ~_BLANK[raw]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    first = at[:-1][at[:-1] < len(raw)]
    begins[first] = inside[first]
    starts = np.flatnonzero(begins)
    kept = np.flatnonzero(inside)
    if not len(starts):
        empty = np.empty(0, np.int64)
        return np.empty(0, np.uint64), empty, empty, np.zeros(len(at), np.int64)
    place = np.searchsorted(kept, starts)
    sizes = np.diff(place, append=len(kept))
    pos = np.arange(len(kept)) - np.repeat(place, sizes)
    part = _PLACES[(pos & 31) << 8 | raw[kept]]
    if sizes.max() > 32:
        part = part * ((pos >> 5).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(1) | np.uint64(1))
    hashes = mix(np.add.reduceat(part, place) + sizes.astype(np.uint64))
    return hashes, starts, starts + sizes, np.searchsorted(starts, at)


def word_hashes(raw: np.ndarray, at: np.ndarray, plain: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For documents raw[at[i]:at[i + 1]]: hashes of all words, where each begins and ends in raw, and the number of the
    first word of each document (with the total at last). Words are separated by ASCII white space; with `plain`
    they are lower-cased (ASCII and Latin-1 letters) and separated by anything in ASCII but letters and digits."""
    n = len(at) - 1
    out, low, words = [], 0, 0
    while low < n:
        high = max(low + 1, int(np.searchsorted(at, at[low] + _MANY, "right")) - 1)
        h, s, e, w = _some(raw[at[low] : at[high]], at[low : high + 1] - at[low], plain)
        out.append((h, s + at[low], e + at[low], w[:-1] + words))
        words += len(h)
        low = high
    if not out:
        return np.empty(0, np.uint64), np.empty(0, np.int64), np.empty(0, np.int64), np.zeros(1, np.int64)
    h, s, e, w = (np.concatenate(x) for x in zip(*out, strict=True))
    return h, s, e, np.append(w, words)


def window_hashes(words: np.ndarray, size: int) -> np.ndarray:
    """A number for the window that starts at each word, also past the ends of documents; see windows_inside()."""
    n = max(0, len(words) - size + 1)
    out = np.zeros(n, np.uint64)
    for k in range(size):
        out += words[k : k + n] * _FACTORS[k]
    return mix(out)


def windows_inside(first: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Starts of the windows that lie inside a document, and the number of that document."""
    counts = np.maximum(0, np.diff(first) - size + 1)
    doc = np.repeat(np.arange(len(counts)), counts)
    return np.arange(len(doc)) - np.repeat(np.cumsum(counts) - counts, counts) + first[:-1][doc], doc


def planes(x: np.ndarray) -> bytes:
    """Numbers as bytes, all first bytes, then all second ones, ...: what repeats lies together and compresses."""
    x = np.ascontiguousarray(x)
    return x.view(np.uint8).reshape(len(x), x.dtype.itemsize).T.tobytes() if len(x) else b""


def from_planes(raw: bytes, dtype: str) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    return np.frombuffer(np.frombuffer(raw, np.uint8).reshape(size, -1).T.tobytes(), dtype)
