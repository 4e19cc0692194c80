"""Texts as bytes in numpy: blocks of a string column, runs of characters, hashes of words."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes of text worked on at once: about eight arrays of 8 bytes a byte are alive.
BLOCK = 2_000_000
_U = np.uint64
_BASE = 0x9E3779B97F4A7C15
_powers: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    x = x ^ (x >> _U(30))
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


#: A number for each byte, the same for A-Z and a-z.
FOLDED = mix(np.arange(1, 257, dtype=_U) * _U(_BASE))
FOLDED[65:91] = FOLDED[97:123]
EXACT = mix(np.arange(1, 257, dtype=_U) * _U(_BASE))


def power(kind: str, n: int) -> np.ndarray:
    """Powers of the base ("up") or of its inverse ("down") modulo 2**64."""
    if len(_powers.get(kind, ())) < n:
        steps = np.full(max(n, BLOCK), _BASE if kind == "up" else pow(_BASE, -1, 1 << 64), _U)
        steps[0] = 1
        _powers[kind] = np.cumprod(steps, dtype=_U)
    return _powers[kind][:n]


def text_blocks(col: pa.Array, most: int = BLOCK) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Row ranges of a string column with their bytes: (first row, data, bounds). Nulls are empty."""
    col = col.cast(pa.large_string()) if not pa.types.is_large_string(col.type) else col
    if col.null_count:
        col = col.fill_null("")
    n = len(col)
    offsets = np.frombuffer(col.buffers()[1], np.int64)[col.offset : col.offset + n + 1] if n else np.zeros(1, np.int64)
    data = np.frombuffer(col.buffers()[2], np.uint8) if n and col.buffers()[2] is not None else np.empty(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, side="right")) - 1)
        yield i, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]
        i = j


def edges_of(inside: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and stops of the maximal runs of ``inside``, cut at the bounds of texts."""
    n = len(inside)
    if not n:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    cut = np.zeros(n + 1, bool)
    cut[bounds] = True
    starts = inside & (cut[:n] | np.concatenate([[True], ~inside[:-1]]))
    stops = inside & (cut[1:] | np.concatenate([~inside[1:], [True]]))
    return np.flatnonzero(starts), np.flatnonzero(stops) + 1


def runs_of(table: np.ndarray, data: np.ndarray, bounds: np.ndarray, least: int) -> dict[int, list[tuple[int, int]]]:
    """By text, the runs of at least so many bytes of the table, as (start, stop) within the text."""
    starts, stops = edges_of(table[data], bounds)
    long = stops - starts >= least
    starts, stops = starts[long], stops[long]
    text = np.searchsorted(bounds, starts, side="right") - 1
    out: dict[int, list[tuple[int, int]]] = {}
    for t, a, b in zip(text.tolist(), starts.tolist(), stops.tolist(), strict=True):
        out.setdefault(t, []).append((a - int(bounds[t]), b - int(bounds[t])))
    return out


def prefix_sums(letters: np.ndarray, data: np.ndarray) -> np.ndarray:
    """Running sums from which ``span_hashes`` reads the hash of any span; one more than the bytes."""
    out = np.empty(len(data) + 1, _U)
    out[0] = 0
    scaled = letters[data]
    scaled *= power("up", len(data))
    np.cumsum(scaled, dtype=_U, out=out[1:])
    return out


def span_hashes(total: np.ndarray, starts: np.ndarray, stops: np.ndarray) -> np.ndarray:
    return mix((total[stops] - total[starts]) * power("down", len(total))[starts])


def word_hashes(solid: np.ndarray, letters: np.ndarray, data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of every run of ``solid`` bytes, and where it starts."""
    starts, stops = edges_of(solid[data], bounds)
    return (span_hashes(prefix_sums(letters, data), starts, stops) if len(starts) else np.empty(0, _U)), starts
