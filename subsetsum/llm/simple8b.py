"""Simple-8b word-aligned integer coding in numpy.

A 64-bit word holds a 4-bit selector and 60 bits of equally wide ids.  Values of 60 bits or more are
escaped: the word's payload is the place of the value in the block's list of escapes.  A block is cut
in frames of :data:`FRAME` ids that begin on a word, so that all frames are coded side by side and any
frame can be decoded from its word offset.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np

#: Ids in a word by selector 0..13, as the coding defines them (fixed values); 14 is the escape.
COUNTS = (60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1)
ESCAPE = len(COUNTS)
FRAME = 1024


class Block(NamedTuple):
    """Coded ids: words, the word at which each frame begins, escaped values, number of ids."""

    words: np.ndarray
    frames: np.ndarray
    escapes: np.ndarray
    size: int


def _reach(ids: np.ndarray) -> np.ndarray:
    """How many ids a word that starts at each place can take, never past the frame's end."""
    n = len(ids)
    most = int(ids.max())
    known = max(c for c in COUNTS if most < 1 << (60 // c)) if most < 1 << 60 else 1  # so many fit anywhere
    take = np.full(n, known, dtype=np.int32)
    single = ids.astype(np.uint32) if most < 1 << 32 else ids
    highest, width = single, 1
    for count in reversed(COUNTS[:-1]):  # 2, 3, ... 60: what does not fit here fits at no larger count
        while width < count:
            highest = np.maximum(highest[:-1], single[width:]) if len(highest) > 1 else highest[:0]
            width += 1
        if count <= known:
            continue
        fits = highest < highest.dtype.type(1 << (60 // count))
        if not fits.any():
            break
        np.copyto(take[: len(fits)], count, where=fits)
    place = np.arange(n, dtype=np.int32)
    left = np.minimum(FRAME - place % FRAME, n - place)
    over = np.flatnonzero(take > left)
    if len(over):  # the largest count that is not past the end
        allowed = np.array(sorted(COUNTS))
        take[over] = allowed[np.searchsorted(allowed, left[over], side="right") - 1]
    return take


def encode(ids: np.ndarray) -> Block:
    """Code unsigned ids of up to 64 bits."""
    ids = np.ascontiguousarray(ids, dtype=np.uint64)
    n = len(ids)
    if not n:
        return Block(np.zeros(0, np.uint64), np.zeros(0, np.int32), np.zeros(0, np.uint64), 0)
    take = _reach(ids)
    at = np.arange(0, n, FRAME)
    ends = np.minimum(at + FRAME, n)
    starts = np.zeros(n, dtype=bool)
    while len(at):
        starts[at] = True
        at = at + take[at]
        live = at < ends
        at, ends = at[live], ends[live]
    first = np.flatnonzero(starts)
    size = take[first]
    words = np.zeros(len(first), dtype=np.uint64)
    for selector, count in enumerate(COUNTS):
        which = np.flatnonzero(size == count)
        if not len(which):
            continue
        begin, bits = first[which], np.uint64(60 // count)
        packed = np.zeros(len(which), dtype=np.uint64)
        for k in range(count):
            packed |= ids[begin + k] << np.uint64(k * int(bits))
        words[which] = packed | np.uint64(selector << 60)
    big = np.flatnonzero((size == 1) & (ids[first] >= np.uint64(1 << 60)))
    escapes = ids[first[big]]
    words[big] = np.arange(len(big), dtype=np.uint64) | np.uint64(ESCAPE << 60)
    frames = np.searchsorted(first, np.arange(0, n, FRAME)).astype(np.int32)
    return Block(words, frames, escapes, n)


def decode(words: np.ndarray, escapes: np.ndarray, size: int) -> np.ndarray:
    """The ids of a run of whole words (a block, or frames of it)."""
    words = np.asarray(words, dtype=np.uint64)
    selector = (words >> np.uint64(60)).astype(np.int64)
    counts = np.array([*COUNTS, 1])[selector]
    begin = np.cumsum(counts) - counts
    out = np.zeros(size, dtype=np.uint64)
    for s in np.unique(selector):
        which = np.flatnonzero(selector == s)
        if s == ESCAPE:
            out[begin[which]] = escapes[(words[which] & np.uint64((1 << 60) - 1)).astype(np.int64)]
            continue
        count, bits = COUNTS[s], 60 // COUNTS[s]
        mask = np.uint64((1 << bits) - 1)
        for k in range(count):
            out[begin[which] + k] = (words[which] >> np.uint64(k * bits)) & mask
    return out


def decode_frame(block: Block, frame: int) -> np.ndarray:
    """One frame alone, by its offset."""
    lo = block.frames[frame]
    hi = block.frames[frame + 1] if frame + 1 < len(block.frames) else len(block.words)
    return decode(block.words[lo:hi], block.escapes, min(FRAME, block.size - frame * FRAME))
