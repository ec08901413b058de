"""Simple-8b: ids packed in 64-bit words, a four-bit selector each, in blocks that decode on their own."""

from __future__ import annotations

import numpy as np

#: Fixed values of the format: ids a word holds and bits of each, by selector. Selector 0 is a run of zeros; 1 is the escape.
COUNTS = np.array([240, 1, 60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1])
WIDTHS = np.array([0, 64, 1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30, 60])
BLOCK, ESCAPE = 1024, 1
#: Selectors from the one of fewest ids a word to the one of most, without the escape.
_ORDER = (*range(15, 1, -1), 0)
_MOST = int(COUNTS.max())
#: Classes (see _classes) of ids of up to _BITS bits.
_BITS = 20
_SMALL = np.repeat(np.array((0, *range(2, 14)), np.uint8), np.diff([0, *(1 << WIDTHS[[0, *range(2, 14)]])]))


def _classes(ids: np.ndarray) -> np.ndarray:
    """The least selector whose width holds each id, 16 where none does."""
    if ids.max() < 1 << _BITS:
        return _SMALL[ids]
    out = _SMALL[np.minimum(ids, np.uint64((1 << _BITS) - 1))]
    for s in (13, 14, 15):
        out[ids >= np.uint64(1 << int(WIDTHS[s]))] = s + 1
    return out


def _plan(ids: np.ndarray) -> np.ndarray:
    """Best selector for a word that starts at each position; a word never leaves its block."""
    n = len(ids)
    blocks = -(-n // BLOCK)
    # largest class of the ids from each place on, as many as a word has; what follows a block counts as zeros
    top = np.zeros((blocks, BLOCK + _MOST - 1), np.uint8)
    cls = np.zeros(blocks * BLOCK, np.uint8)
    cls[:n] = _classes(ids)
    top[:, :BLOCK] = cls.reshape(blocks, BLOCK)
    out = np.full((blocks, BLOCK), ESCAPE, np.int8)
    have = 1
    for s in _ORDER:
        while have < COUNTS[s]:
            more = min(have, int(COUNTS[s]) - have)
            top = np.maximum(top[:, :-more], top[:, more:])
            have += more
        np.putmask(out, top[:, :BLOCK] <= s, s)
    return out.reshape(-1)[:n]


def encode(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(words uint64, word offset of each block of BLOCK ids plus the end)."""
    ids = np.ascontiguousarray(ids, np.uint64)
    n = len(ids)
    if not n:
        return np.empty(0, np.uint64), np.zeros(1, np.int64)
    best = _plan(ids)
    first = np.arange(0, n, BLOCK)
    ends = np.minimum(first + BLOCK, n)
    # all blocks advance together, one word each a step
    where, stop, begins, counts = first, ends, np.zeros(n, bool), COUNTS[best]
    while len(where):
        begins[where] = True
        where = where + counts[where]
        go = where < stop
        where, stop = where[go], stop[go]
    start = np.flatnonzero(begins)
    owner = start // BLOCK
    sel = best[start].astype(np.int64)
    size = np.where(sel == ESCAPE, 2, 1)
    place = np.cumsum(size) - size
    words = np.zeros(int(size.sum()), np.uint64)
    words[place] = sel.astype(np.uint64) << np.uint64(60)
    padded = np.zeros((len(first), BLOCK + _MOST - 1), np.uint64)  # zeros after each block
    full = n // BLOCK
    padded[:full, :BLOCK] = ids[: full * BLOCK].reshape(full, BLOCK)
    if full < len(first):
        padded[full, : n - full * BLOCK] = ids[full * BLOCK :]
    padded = padded.reshape(-1)
    for s in np.unique(sel):
        mine = np.flatnonzero(sel == s)
        if s == ESCAPE:
            words[place[mine] + 1] = ids[start[mine]]
        elif s:
            at, got = start[mine] + owner[mine] * (_MOST - 1), np.zeros(len(mine), np.uint64)
            for k in range(COUNTS[s]):
                got |= padded[at + k] << np.uint64(k * WIDTHS[s])
            words[place[mine]] |= got
    offsets = np.r_[place[np.searchsorted(owner, np.arange(len(first)))], len(words)]
    return words, offsets


def decode(words: np.ndarray, offsets: np.ndarray, n: int) -> np.ndarray:
    """The n ids of the blocks that offsets delimit."""
    words = np.ascontiguousarray(words, np.uint64)
    if not n:
        return np.empty(0, np.uint64)
    base = int(offsets[0])
    words, offsets = words[base : int(offsets[-1])] if base else words[: int(offsets[-1])], np.asarray(offsets) - base
    sel = (words >> np.uint64(60)).astype(np.int64)
    raw = np.zeros(len(words), bool)
    if (sel == ESCAPE).any():  # a raw word may look like any selector: walk
        i = 0
        while i < len(words):
            if sel[i] == ESCAPE:
                raw[i + 1] = True
                i += 1
            i += 1
    count = np.where(raw, 0, COUNTS[sel])
    blocks = len(offsets) - 1
    owner = np.repeat(np.arange(blocks), np.diff(offsets))
    off = np.cumsum(count) - count
    total = int(count.sum())
    out = np.zeros(total, np.uint64)
    for s in np.unique(sel[~raw]):
        mine = np.flatnonzero((sel == s) & ~raw)
        if s == ESCAPE:
            out[off[mine]] = words[mine + 1]
        elif s:
            k = np.arange(COUNTS[s])
            mask = np.uint64((1 << int(WIDTHS[s])) - 1)
            out[off[mine][:, None] + k] = (words[mine][:, None] >> (k * WIDTHS[s]).astype(np.uint64)) & mask
    begin = off[offsets[:-1]]
    sizes = np.full(blocks, BLOCK)
    sizes[-1] = n - BLOCK * (blocks - 1)
    if total == n:
        return out
    keep = np.arange(total) - np.repeat(begin, np.bincount(owner, weights=count, minlength=blocks).astype(np.int64)) < np.repeat(sizes, np.bincount(owner, weights=count, minlength=blocks).astype(np.int64))
    return out[keep]
