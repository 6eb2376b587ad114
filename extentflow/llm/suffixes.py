"""Two-stage suffix sorting of a buffer of texts, vectorised, for the suffixes that start a window.

A suffix is *rising* if it is smaller than its successor (the suffix one byte on), else *falling*. Stage one sorts the rising ones
directly, eight bytes at a time, going on only with those still tied. Stage two scans the buckets of first bytes in
rising order: whatever precedes a sorted suffix and is falling belongs next at the front of its own bucket, so one pass over
256 buckets, with arrays instead of single suffixes, puts all of them in place.
"""

from __future__ import annotations

import numpy as np

WORD = 8


def words(buffer: np.ndarray) -> np.ndarray:
    """The eight bytes from each position as a big-endian number; zeros follow the end."""
    x = np.concatenate([buffer, np.zeros(WORD, np.uint8)]).astype(np.uint64)
    size = 1
    while size < WORD:
        x = (x[:-size] << np.uint64(8 * size)) | x[size:]
        size *= 2
    return x[: len(buffer)]


def rising(buffer: np.ndarray) -> np.ndarray:
    """For each position, whether its suffix is smaller than the next; the last one is not."""
    n = len(buffer)
    last = np.arange(n)
    last[:-1][buffer[:-1] == buffer[1:]] = n
    turn = np.minimum.accumulate(last[::-1])[::-1]  # the end of the run of equal bytes
    after = np.minimum(turn + 1, n - 1)
    return buffer[np.minimum(turn, n - 1)] < buffer[after]


def sort_directly(at: np.ndarray, word: np.ndarray, depth: int) -> np.ndarray:
    """``at`` in the order of the first ``depth`` bytes there."""
    key = word[at]
    order = np.argsort(key, kind="stable")
    at, key = at[order], key[order]
    tied = np.concatenate([[False], key[1:] == key[:-1]])  # equal to its predecessor so far
    for d in range(WORD, depth, WORD):
        member = tied | np.append(tied[1:], False)
        rows = np.flatnonzero(member)
        if not len(rows):
            break
        group = np.cumsum(~tied[rows])
        key = word[np.minimum(at[rows] + d, len(word) - 1)]
        change = np.concatenate([[False], (group[1:] == group[:-1]) & (key[1:] != key[:-1])])
        if not change.any():
            continue
        mixed = np.zeros(group[-1] + 1, bool)
        mixed[group[change]] = True
        part = np.flatnonzero(mixed[group])
        o = np.lexsort((key[part], group[part]))
        at[rows[part]] = at[rows[part]][o]
        key[part] = key[part][o]
        tied[rows] = np.concatenate([[False], (group[1:] == group[:-1]) & (key[1:] == key[:-1])])
    return at


def suffix_array(buffer: np.ndarray, start: np.ndarray, count: np.ndarray, word: np.ndarray, depth: int) -> np.ndarray:
    """The positions start[k] .. start[k] + count[k] - 1 of each text k in the order of their suffixes, as far as
    ``depth`` bytes tell. Texts are followed by a zero byte in ``buffer``; a window fits into its text from each position."""
    up = rising(buffer)
    n = len(buffer)
    following = np.where(up, np.arange(n), n - 1)
    following = np.minimum.accumulate(following[::-1])[::-1]
    end = following[start + count - 1]  # the chain of falling suffixes ends at the next rising one
    size = end - start + 1
    at = np.repeat(start - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum())
    at = np.unique(at)
    inside = np.zeros(n, bool)
    inside[at] = True
    seeds = sort_directly(at[up[at]], word, depth)
    falling_at = inside & ~up
    first = np.searchsorted(buffer[seeds], np.arange(257))
    pending: list[list[np.ndarray]] = [[] for _ in range(256)]
    out = []
    if inside[n - 1]:  # nothing follows the last suffix: it is the smallest falling one of its bucket
        pending[buffer[n - 1]].append(np.array([n - 1]))

    def induce(block: np.ndarray) -> None:
        before = block[block > 0] - 1
        before = before[falling_at[before]]
        byte = buffer[before]
        order = np.argsort(byte, kind="stable")
        before, byte = before[order], byte[order]
        cut = np.flatnonzero(np.diff(byte)) + 1
        for part in np.split(before, cut):
            if len(part):
                pending[buffer[part[0]]].append(part)

    for c in range(256):
        while pending[c]:  # falling suffixes first; runs of one byte add to their own bucket
            blocks, pending[c] = pending[c], []
            block = np.concatenate(blocks)
            out.append(block)
            induce(block)
        block = seeds[first[c] : first[c + 1]]
        out.append(block)
        if len(block):
            induce(block)
    order = np.concatenate(out)
    wanted = np.zeros(n, bool)
    size = count
    wanted[np.repeat(start - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum())] = True
    return order[wanted[order]]


def equal_to_previous(order: np.ndarray, word: np.ndarray, span: int) -> np.ndarray:
    """Whether the common prefix of each suffix with the one before it in order has at least ``span`` bytes."""
    rows = np.arange(1, len(order))
    steps = [*range(0, span - WORD + 1, WORD)]
    if span % WORD and span > WORD:
        steps.append(span - WORD)
    for d in steps:
        rows = rows[word[order[rows] + d] == word[order[rows - 1] + d]]
    same = np.zeros(len(order), bool)
    same[rows] = True
    return same


def repeated(texts: list[bytes], counts: list[int], span: int) -> list[np.ndarray]:
    """For each text, which of its first ``counts`` windows of ``span`` bytes equal another window among all texts."""
    buffer = np.frombuffer(b"\0".join(texts) + b"\0", np.uint8)
    size = np.array([len(t) for t in texts], np.int64)
    start = np.concatenate([[0], np.cumsum(size + 1)[:-1]])
    word = words(buffer)
    order = suffix_array(buffer, start, np.array(counts, np.int64), word, span)
    same = equal_to_previous(order, word, span)
    hit = np.zeros(len(buffer), bool)
    hit[order[same | np.append(same[1:], False)]] = True
    return [hit[s : s + c] for s, c in zip(start, counts, strict=True)]
