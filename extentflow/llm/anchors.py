"""Content-defined pieces of texts: every window of ``SPAN`` bytes lies in exactly one piece, and windows with equal bytes
carry the same anchor wherever they stand."""

from __future__ import annotations

import numpy as np

GRAM = 128
_SEED = np.random.default_rng(20240229)
_BYTE = _SEED.integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_FACTOR = _SEED.integers(0, 1 << 63, 16, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def gram_hashes(text: np.ndarray, upto: int) -> dict[int, np.ndarray]:
    """64-bit hashes of the substrings of 128 and 256 bytes (as far as ``upto``) from each position, by doubling."""
    h, size, level, out = _BYTE[text], 1, 0, {}
    while size < upto and len(h) > size:
        h = h[:-size] * _FACTOR[level] + h[size:]
        h ^= h >> np.uint64(29)
        size *= 2
        level += 1
        if size >= GRAM:
            out[size] = h
    return out


def window_minima(h: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each ``width`` neighbours."""
    m, size = h, 1
    while size * 2 <= width:
        m = np.minimum(m[:-size], m[size:])
        size *= 2
    return np.minimum(m[: len(m) - (width - size)], m[width - size :]) if width > size else m


def digest(h256: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """A 64-bit digest of each text[start:stop] of 256 to 768 bytes, from three overlapping substrings of 256 bytes."""
    length = stop - start
    x = h256[start] * _FACTOR[10] + h256[start + (length - 256) // 2] * _FACTOR[11]
    x ^= x >> np.uint64(31)
    x = x * _FACTOR[12] + h256[stop - 256] * _FACTOR[13] + length.astype(np.uint64)
    return x ^ (x >> np.uint64(30))


def _repeats_inside(h: np.ndarray, low: np.ndarray, start: np.ndarray, stop: np.ndarray, width: int) -> np.ndarray:
    """Whether a piece's anchor occurs at two places in it: only then can two of its windows be equal."""
    found = np.zeros(len(low), bool)
    flags = np.zeros(1 << 16, bool)
    flags[(low & np.uint64(0xFFFF)).astype(np.int64)] = True
    at = np.flatnonzero(flags[(h & np.uint64(0xFFFF)).astype(np.int64)])
    order = np.lexsort((at, h[at]))
    at, value = at[order], h[at[order]]
    for k in np.flatnonzero((value[1:] == value[:-1]) & (np.diff(at) < 2 * width)):
        found |= (low == value[k]) & (start <= at[k]) & (at[k + 1] <= stop + width - 1)
    return found


def pieces(text: np.ndarray, span: int) -> tuple[np.ndarray, ...]:
    """(anchor, digest, first window, last window, repeats inside) of the pieces of one text; none if it is shorter than ``span``.

    A window's anchor is the least hash of its substrings of 128 bytes; neighbouring windows with one anchor form a piece, cut
    where it would have more windows than a window has substrings.
    """
    if len(text) < span:
        empty = np.zeros(0, np.int64)
        return empty.astype(np.uint64), empty.astype(np.uint64), empty, empty, empty.astype(bool)
    hashes = gram_hashes(text, 256)
    width = span - GRAM + 1
    low = window_minima(hashes[GRAM], width)
    edge = np.flatnonzero(np.diff(low, prepend=low[:1] + np.uint64(1)))
    stop = np.append(edge[1:], len(low))
    if (long := stop - edge > width).any():
        edge = np.concatenate([edge[~long], *[np.arange(a, b, width) for a, b in zip(edge[long], stop[long], strict=True)]])
        edge.sort()
        stop = np.append(edge[1:], len(low))
    return low[edge], digest(hashes[256], edge, stop - 1 + span), edge, stop - 1, _repeats_inside(hashes[GRAM], low[edge], edge, stop - 1, width)
