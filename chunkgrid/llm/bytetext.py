"""Vectorised work on the UTF-8 bytes of whole Arrow text columns.

A word is a maximal run of bytes outside 0x20 and 0x09-0x0D. Words are identified by a 64-bit hash of
their bytes, the same in every process: spans of up to 8 bytes and equal length never share one, and
of longer spans every 8 bytes are scrambled on their own, by their place, before they are added up, so
that no pattern of the bytes makes hashes meet.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK_BYTES = 1 << 19
_GOLDEN = np.uint64(0x9E3779B97F4A7C15)
_SIZE = np.uint64(0xD6E8FEB86659FD93)
#: Of 8 bytes read little-endian, the first n.
_FIRST = np.array([(1 << 8 * n) - 1 for n in range(9)], np.uint64)

BLANK = np.zeros(256, bool)
BLANK[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32


def raw(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string column and its n+1 offsets from 0; a null has no bytes."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + n + 1]
    whole = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return whole[at[0] : at[-1]], at - at[0]


def chunks(data: np.ndarray, offsets: np.ndarray, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Cuts at text boundaries into pieces of about ``limit`` bytes: (first, end, bytes, offsets).

    A text longer than the limit makes a piece of its own, so texts are always whole.
    """
    first, n = 0, len(offsets) - 1
    while first < n:
        end = max(first + 1, int(np.searchsorted(offsets, offsets[first] + limit, "right")) - 1)
        end = min(end, n)
        yield first, end, data[offsets[first] : offsets[end]], offsets[first : end + 1] - offsets[first]
        first = end


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser of the splitmix generator: a bijection that spreads every bit."""
    h = h ^ (h >> np.uint64(30))
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def eights(data: np.ndarray) -> np.ndarray:
    """At each place the 8 bytes that begin there, read little-endian; zeros follow the end."""
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    return np.ndarray((len(data) + 1,), "<u8", padded.data, strides=(1,))


def _rest(starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of spans longer than 8 bytes: which they are, where each begins among their further blocks of 8
    bytes, and of these blocks the place and the number."""
    long = np.flatnonzero(sizes > 8)
    more = (sizes[long] - 1) // 8
    heads = np.concatenate([[0], np.cumsum(more)])
    number = np.arange(heads[-1]) - np.repeat(heads[:-1], more) + 1
    return long, heads[:-1], np.repeat(starts[long], more) + 8 * number, number


def spans(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hash of the bytes of each span."""
    sizes = ends - starts
    eight = eights(data)
    h = mix(eight[starts] & _FIRST[np.minimum(sizes, 8)])
    long, heads, place, number = _rest(starts, sizes)
    if len(long):
        left = np.repeat(sizes[long], np.diff(np.append(heads, len(place)))) - 8 * number
        block = eight[place] & _FIRST[np.minimum(left, 8)]
        h[long] += np.add.reduceat(mix(block ^ number.astype(np.uint64) * _GOLDEN), heads)
    return mix(h + sizes.astype(np.uint64) * _SIZE)


def same(a: np.ndarray, starts: np.ndarray, b: np.ndarray, others: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Whether the bytes of a from ``starts`` and those of b from ``others`` are equal, over sizes."""
    left, right = eights(a), eights(b)
    out = ((left[starts] ^ right[others]) & _FIRST[np.minimum(sizes, 8)]) == 0
    long, heads, place, number = _rest(starts, sizes)
    if len(long):
        more = np.diff(np.append(heads, len(place)))
        differ = (left[place] ^ right[np.repeat(others[long], more) + 8 * number]) & _FIRST[np.minimum(np.repeat(sizes[long], more) - 8 * number, 8)]
        out[long] &= np.bitwise_or.reduceat(differ, heads) == 0
    return out


def sequences(hashes: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Hash of each text's words in their order."""
    number = np.arange(len(hashes)) - np.repeat(at[:-1], np.diff(at))
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix(hashes ^ (number.astype(np.uint64) + np.uint64(1)) * _GOLDEN), dtype=np.uint64)])
    return mix(sums[at[1:]] - sums[at[:-1]] + np.diff(at).astype(np.uint64) * _SIZE)


def runs(hashes: np.ndarray, size: int) -> np.ndarray:
    """Hash of each run of ``size`` words, put together from shorter runs; ends may cross texts."""
    out, width = hashes, 1
    while width < size:
        step = min(width, size - width)
        out = mix(out[: max(0, len(out) - step)] * _GOLDEN + out[step:])
        width += step
    return out


def valid(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The texts as valid UTF-8: bytes that can't be decoded become U+FFFD, as Python's decoder has it."""
    whole = data.tobytes()
    try:
        whole.decode("utf-8")
        if not (data[offsets[:-1][offsets[:-1] < len(data)]] & 0xC0 == 0x80).any():
            return data, offsets
    except UnicodeDecodeError:
        pass
    texts = [whole[a:b].decode("utf-8", "replace").encode() for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]
    return np.frombuffer(b"".join(texts), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in texts], dtype=np.int64)])


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and the n+1 word offsets of the texts."""
    n = len(data)
    if n == 0:
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(len(offsets), np.int64)
    inside = ~BLANK[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    opens = inside.copy()
    opens[1:] &= ~inside[:-1] | edge[1:n]
    closes = inside.copy()
    closes[:-1] &= ~inside[1:] | edge[1:n]
    starts = np.flatnonzero(opens)
    return starts, np.flatnonzero(closes) + 1, np.searchsorted(starts, offsets)


def word_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of every word and the n+1 word offsets of the texts."""
    starts, ends, at = word_spans(data, offsets)
    return spans(data, starts, ends), at


def owners(at: np.ndarray) -> np.ndarray:
    """For n+1 offsets, the text each element belongs to."""
    return np.repeat(np.arange(len(at) - 1), np.diff(at))


_FOLD = [np.uint64(pow(0xC2B2AE3D27D4EB4F, i + 1, 1 << 64)) for i in range(64)]


def windows(hashes: np.ndarray, size: int) -> np.ndarray:
    """Hash of each run of ``size`` words that starts at an element; ends may cross texts."""
    n = len(hashes) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = hashes[:n] * _FOLD[0]
    for i in range(1, size):
        out = out + hashes[i : n + i] * _FOLD[i]
    return mix(out)


def window_starts(at: np.ndarray, size: int) -> np.ndarray:
    """Whether the window at each element of ``windows`` lies in one text."""
    n = int(at[-1]) - size + 1
    if n <= 0:
        return np.zeros(0, bool)
    own = owners(at)
    return own[:n] == own[size - 1 :]


def signed(h: np.ndarray) -> np.ndarray:
    """The same 64 bits as Spark's bigint."""
    return h.view(np.int64)
