"""Vectorised counts over whole texts: character classes by line, words, repeats.

A batch of texts becomes one byte array; every count is a pass of numpy over it, so no Python runs per
character or word.  White space is ASCII white space; characters are code points.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np

#: Classes of bytes, by name.
OTHER, LOW, UP, DIGIT, GAP, NEWLINE, SYMBOL, PIPE, BANG, STOP, INNER, LEAD = range(12)
_CLASS = np.zeros(256, dtype=np.uint8)
_CLASS[ord("a") : ord("z") + 1], _CLASS[ord("A") : ord("Z") + 1], _CLASS[ord("0") : ord("9") + 1] = LOW, UP, DIGIT
for _chars, _kind in ((b" \t\x0b\x0c\r", GAP), (b"\n", NEWLINE), (b"#*$%&<>", SYMBOL), (b"|", PIPE), (b"!", BANG), (b".,;:?", STOP)):
    _CLASS[list(_chars)] = _kind
_CLASS[0x80:0xC0], _CLASS[0xC0:] = INNER, LEAD
CLASSES = 12

_rng = np.random.default_rng(20240229)
_SPREAD = _rng.integers(1, 2**63, size=65, dtype=np.uint64) | np.uint64(1)
_MIX = _rng.integers(1, 2**63, size=4, dtype=np.uint64) | np.uint64(1)


#: Characters scanned at once; a batch takes some 60 bytes of arrays for each.
BATCH_CHARS = 1_500_000


class Stats(NamedTuple):
    """Arrays over the lines of a batch (each text has one line more than it has newlines)."""

    line_doc: np.ndarray  # the text of each line
    counts: np.ndarray  # lines x classes
    line_words: np.ndarray
    line_repeats: np.ndarray  # words equal to the word before them
    line_ends: np.ndarray  # whether the last character that is no white space is one of .!?:
    doc_words: np.ndarray
    doc_repeat_words: np.ndarray  # words in 3-word windows found twice or more in the text
    doc_distinct: np.ndarray  # different words
    doc_longest: np.ndarray  # bytes of the longest word


def scan(texts: list[str | None]) -> Stats:
    """All counts of a batch."""
    parts = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    docs = len(parts)
    data = np.frombuffer(b"\n".join([*parts, b""]), dtype=np.uint8)
    kind = _CLASS[data]
    newline = np.flatnonzero(data == 10)
    lines = len(newline)
    begin = np.concatenate([[0], newline[:-1] + 1]) if lines else newline
    sizes = np.array([len(p) + 1 for p in parts], dtype=np.int64)
    doc_end = np.cumsum(sizes)
    line_doc = np.searchsorted(doc_end, begin, side="right")
    line_of = np.repeat(np.arange(lines, dtype=np.int32), newline - begin + 1)
    counts = np.bincount(line_of * np.int32(CLASSES) + kind, minlength=lines * CLASSES).reshape(lines, CLASSES)
    counts[:, NEWLINE] = 0

    blank = (kind == GAP) | (kind == NEWLINE)
    edge = np.flatnonzero(np.diff(np.concatenate([[True], blank, [True]]).astype(np.int8)))
    first, last = edge[0::2], edge[1::2]  # a word is data[first:last]
    length = last - first
    word_line = line_of[first]
    word_doc = line_doc[word_line]
    n = len(first)
    ends = np.zeros(lines, dtype=bool)
    if n:
        ahead = np.concatenate([[0], first]).astype(np.int32)
        place = np.arange(len(data), dtype=np.int32) - np.repeat(ahead, np.diff(np.concatenate([[0], first, [len(data)]])))
        np.minimum(place, 64, out=place)
        spread = (data.astype(np.uint64) + np.uint64(1)) * _SPREAD[place]
        spread[blank] = 0
        name = np.add.reduceat(spread, first) ^ (length.astype(np.uint64) * _MIX[3])
        for k in np.flatnonzero(length > 64):
            name[k] = hash(data[first[k] : last[k]].tobytes()) & 0xFFFFFFFFFFFFFFFF
        name ^= name >> np.uint64(31)
        name *= _MIX[0]
        final = np.flatnonzero(np.diff(np.concatenate([word_line, [-1]])))
        closing = data[last[final] - 1]
        ends[word_line[final]] = np.isin(closing, np.frombuffer(b".!?:", np.uint8))
    else:
        name = np.zeros(0, dtype=np.uint64)
    same = np.zeros(n, dtype=bool)
    same[1:] = (name[1:] == name[:-1]) & (word_doc[1:] == word_doc[:-1])
    doc_words = np.bincount(word_doc, minlength=docs)

    covered = np.zeros(n + 2, dtype=bool)
    inside = np.flatnonzero(word_doc[2:] == word_doc[:-2]) if n > 2 else np.zeros(0, dtype=np.int64)
    salt = (word_doc.astype(np.uint64) + np.uint64(1)) * _MIX[3]
    if len(inside):
        window = name[inside] * _MIX[1] + (name[inside + 1] ^ (name[inside] >> np.uint64(29))) * _MIX[2] + name[inside + 2] * _MIX[0]
        window = (window ^ (window >> np.uint64(32))) * _MIX[1] + salt[inside]
        twice = inside[_repeated(window)]
        for k in range(3):
            covered[twice + k] = True
    repeat = np.bincount(word_doc, weights=covered[:n], minlength=docs).astype(np.int64)
    distinct = np.zeros(docs, dtype=np.int64)
    if n:
        both = name * _MIX[2] + salt
        at = np.argsort(both)
        fresh = np.concatenate([[True], both[at[1:]] != both[at[:-1]]])
        distinct = np.bincount(word_doc[at[fresh]], minlength=docs)
    longest = np.zeros(docs, dtype=np.int64)
    np.maximum.at(longest, word_doc, length)
    return Stats(
        line_doc, counts, np.bincount(word_line, minlength=lines), np.bincount(word_line, weights=same, minlength=lines), ends, doc_words, repeat, distinct, longest
    )


def _repeated(values: np.ndarray) -> np.ndarray:
    """Which values occur twice or more."""
    at = np.argsort(values)
    ordered = values[at]
    equal = ordered[1:] == ordered[:-1]
    out = np.zeros(len(values), dtype=bool)
    out[at[1:][equal]] = True
    out[at[:-1][equal]] = True
    return out


def per_doc(values: np.ndarray, line_doc: np.ndarray, docs: int) -> np.ndarray:
    """Sum a line's values by text."""
    return np.bincount(line_doc, weights=values, minlength=docs)
