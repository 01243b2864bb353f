"""Vectorised text kernels shared by the operators: word splitting, hashes, winnowed anchors.

Everything works on the concatenation of many documents, so the cost per document is a few array operations.

Words and runs of words are hashed by a chain of bijections, where no arrangement of parts cancels out. The rolling
hash (`prefix`, `slices`) is a sum modulo 2**64, in which such arrangements exist: it only routes and narrows down, and
whoever uses it compares contents.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import xxhash

_U = np.uint64
_BASE = _U(0x9E3779B97F4A7C15 | 1)
_BASE_INV = _U(pow(int(_BASE), -1, 1 << 64))
_TABLE = np.random.Generator(np.random.PCG64(20240607)).integers(1, 1 << 63, 256, dtype=np.uint64) * _U(2) + _U(1)
_powers: dict[str, np.ndarray] = {}
_KEY = _U(0xB5297A4D3F84D5A9)
#: The first 0..8 bytes of eight (the machine is little-endian).
_KEPT = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
#: Bytes after which a word is hashed on its own.
LONG_WORD = 64

#: The six ASCII blanks that end a word.
BLANK = np.zeros(256, bool)
BLANK[[9, 10, 11, 12, 13, 32]] = True


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers 0..n of the hash base and of its inverse modulo 2**64; grown as longer inputs come."""
    if len(_powers.get("up", ())) <= n:
        size = max(1 << 16, 1 << (n + 1).bit_length())
        for name, base in (("up", _BASE), ("down", _BASE_INV)):
            x = np.full(size, base, np.uint64)
            x[0] = 1
            _powers[name] = np.multiply.accumulate(x)
    return _powers["up"], _powers["down"]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser: each output bit depends on all input bits."""
    x = x ^ (x >> _U(32))
    x = x * _U(0xD6E8FEB86659FD93)
    x ^= x >> _U(29)
    x *= _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def prefix(units: np.ndarray) -> np.ndarray:
    """Running sums of unit * base**position, one longer than the input."""
    up, _ = powers(len(units))
    out = np.zeros(len(units) + 1, np.uint64)
    np.cumsum(units * up[: len(units)], out=out[1:])
    return out


def slices(h: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of units[start:end], independent of where the slice lies; for routing."""
    _, down = powers(len(h))
    return mix((h[end] - h[start]) * down[start] + (end - start).astype(np.uint64) * _U(0xA24BAED4963EE407))


def chunks_of(sizes: np.ndarray, limit: int) -> Iterator[tuple[int, int]]:
    """Ranges of consecutive elements whose sizes add up to about `limit`."""
    total, first = np.cumsum(sizes), 0
    while first < len(sizes):
        past = total[first - 1] if first else 0
        last = max(first + 1, int(np.searchsorted(total, past + limit, "right")))
        yield first, last
        first = last


def chunks(texts: list[bytes], limit: int = 1 << 19) -> Iterator[tuple[int, int]]:
    """Ranges of whole texts of about `limit` bytes."""
    first, size = 0, 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= limit:
            yield first, i + 1
            first, size = i + 1, 0
    if first < len(texts):
        yield first, len(texts)


def word_slices(text: bytes, limit: int, overlap: int) -> Iterator[tuple[int, bytes]]:
    """A long text as pieces (number of the first word, words), of about `limit` bytes; neighbours share `overlap` words."""
    starts, ends, _ = words(*joined([text]))
    lo = 0
    while True:
        hi = min(len(starts), max(lo + 1, int(np.searchsorted(starts, starts[lo] + limit)) if len(starts) else 0))
        last = min(len(starts), hi + overlap)
        yield lo, text[starts[lo] : ends[last - 1]] if len(starts) else b""
        if hi >= len(starts):
            return
        lo = hi


def joined(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """All bytes, each text followed by one blank, and where each text starts (one more at the end)."""
    data = np.frombuffer(b" ".join(texts) + b" ", np.uint8)
    offsets = np.zeros(len(texts) + 1, np.int64)
    np.cumsum([len(t) + 1 for t in texts], out=offsets[1:])
    return data, offsets


def words(data: np.ndarray, offsets: np.ndarray, blank: np.ndarray = BLANK) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words in `joined` data, and for each text the number of its first word."""
    gap = blank[data]
    edge = np.flatnonzero(gap[1:] != gap[:-1]) + 1
    if len(data) and not gap[0]:
        edge = np.concatenate(([0], edge))
    starts, ends = edge[0::2], edge[1::2]
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Keyed hashes of the words: eight bytes at a time are mixed into the state; very long words by a library's hash."""
    size = ends - starts
    out = mix(size.astype(np.uint64) * _BASE ^ _KEY)
    rows = np.lib.stride_tricks.as_strided(np.concatenate((data, np.zeros(8, np.uint8))), (len(data) + 1, 8), (1, 1))
    live, step = np.arange(len(size)), 0
    while len(live) and step < LONG_WORD:
        left = size[live] - step
        part = np.ascontiguousarray(rows[starts[live] + step]).view(np.uint64).ravel()
        part &= _KEPT[np.minimum(left, 8)]
        out[live] = mix((out[live] ^ part) + _KEY)
        live, step = live[left > 8], step + 8
    for i in live.tolist():
        out[i] = xxhash.xxh3_64_intdigest(data[starts[i] : ends[i]].tobytes(), seed=int(_KEY))
    return out


def run_hashes(units: np.ndarray, start: np.ndarray, end: np.ndarray, longest: int) -> np.ndarray:
    """Hashes of units[start:end], runs of at most `longest` units, by the same chain."""
    out = mix((end - start).astype(np.uint64) * _BASE ^ _KEY)
    for k in range(longest):
        at = start + k
        inside = at < end
        if inside.all():
            out = mix((out ^ units[at]) + _KEY)
        else:
            out = np.where(inside, mix((out ^ units[np.minimum(at, len(units) - 1)]) + _KEY), out)
    return out


def byte_units(data: np.ndarray) -> np.ndarray:
    return _TABLE[data]


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w neighbours, by doubling."""
    n, size = len(x) - w + 1, 1
    while size * 2 <= w:
        x = np.minimum(x[: len(x) - size], x[size:])
        size *= 2
    return np.minimum(x[:n], x[w - size : w - size + n])


def anchors(units: np.ndarray, first: np.ndarray, window: int, gram: int) -> tuple[np.ndarray, ...]:
    """Groups the windows of each text by the gram each one selects.

    Every `window` neighbouring units of one text select their least gram of `gram` units, the leftmost at ties.
    The choice depends on the window's content alone, so equal windows select equal grams at equal offsets and
    no two windows that select one occurrence of a gram are equal. Returns for each occurrence that is selected:
    text number, first window (in units of the text), number of windows, hash of the gram.
    """
    none = np.zeros(0, np.int64)
    sizes = np.diff(first)
    if len(units) < window or not (sizes >= window).any():
        return none, none, none, none.astype(np.uint64)
    h = prefix(units)
    at = np.arange(len(units) - gram + 1)
    fp = slices(h, at, at + gram)
    bits = _U(max(24, int(len(units)).bit_length()))
    low = (_U(1) << bits) - _U(1)
    chosen = (sliding_min((fp & ~low) | at.astype(np.uint64), window - gram + 1) & low).astype(np.int64)
    step = np.zeros(len(units) + 2, np.int32)
    long = sizes >= window
    np.add.at(step, first[:-1][long], 1)
    np.add.at(step, first[1:][long] - window + 1, -1)
    start = np.flatnonzero(np.cumsum(step[: len(chosen)]) > 0)
    pick = chosen[start]
    new = np.flatnonzero(np.concatenate(([True], (pick[1:] != pick[:-1]) | (start[1:] != start[:-1] + 1))))
    lo, count = start[new], np.diff(np.concatenate((new, [len(start)])))
    text = np.searchsorted(first, lo, side="right") - 1
    return text, lo - first[text], count, fp[pick[new]]


def covered(n: int, starts: np.ndarray, counts: np.ndarray, window: int) -> np.ndarray:
    """Which of n units lie in one of the windows that start at starts[i] .. starts[i] + counts[i] - 1."""
    step = np.zeros(n + 1, np.int32)
    np.add.at(step, starts, 1)
    np.add.at(step, np.minimum(starts + counts + window - 1, n), -1)
    return np.cumsum(step[:n]) > 0


def utf8(column) -> list[bytes]:
    """Arrow strings as bytes; null as empty."""
    import pyarrow as pa

    return [x or b"" for x in column.cast(pa.large_binary()).to_pylist()]
