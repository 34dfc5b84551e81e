"""Whole texts to token ids through a bounded table of words already encoded.

A byte-level or word-end BPE never merges across certain gaps of white space, so a text may be cut
there, each distinct piece encoded once by the tokenizers library, and the pieces' ids joined.  The
cuts below are those where both pre-tokenizers always cut; a text that holds the marker of a special
token goes to the library as a whole.  The table keeps the first ``limit`` pieces that come a second time;
the rest are encoded batch by batch, so memory does not depend on the data.
"""

from __future__ import annotations

import os
import re
from array import array
from collections.abc import Iterable, Iterator

import numpy as np

#: Unicode White_Space, as the tokenizers' patterns understand it; letters that both count as letters;
#: signs that both split from a letter before them (fixed values).
SPACE = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
LETTER = "A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0131-\u024f"
SIGN = ".,;:!?%$&*#|"
#: Byte-level BPE: a word takes the one space before it; a longer gap leaves its last character.
KEEP_SPACE = re.compile(f" ?[{LETTER}]+(?![^{SPACE}{SIGN}])| ?[^{SPACE}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")
#: Word-end BPE drops white space.
DROP_SPACE = re.compile(f"[{LETTER}]+(?![^{SPACE}{SIGN}])|[^{SPACE}]+")

TABLE_LIMIT = 350_000
#: Slots that remember which pieces were met once: only a second meeting takes a place in the table.
MET_SLOTS = 1 << 22
#: Pieces handed to the library at once.
SLICE = 16_384
LONGEST_KEPT = 64


class _Table(dict):
    """The kept pieces; a missing one gets an empty place, which is filled once it is encoded."""

    def __init__(self):
        super().__init__()
        self.rare: dict[str, bytearray] = {}

    def __missing__(self, piece: str) -> bytearray:
        place = self.rare.get(piece)
        if place is None:
            place = self.rare[piece] = bytearray()
        return place


class Encoder:
    """Encodes batches of texts; ``end`` is appended to each text's ids when given."""

    def __init__(self, path: str, keep_space: bool, end: int | None = None, limit: int = TABLE_LIMIT):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.pieces = (KEEP_SPACE if keep_space else DROP_SPACE).findall
        self.fold = _keep if keep_space else _fold_latin
        self.marker = "<|"
        self.tail = b"" if end is None else int(end).to_bytes(4, "little")
        self.limit = limit
        self.table = _Table()
        self.met = bytearray(MET_SLOTS)

    def _encode(self, pieces: list[str]) -> list[bytes]:
        run = getattr(self.tokenizer, "encode_batch_fast", self.tokenizer.encode_batch)
        return [array("I", e.ids).tobytes() for at in range(0, len(pieces), SLICE) for e in run(pieces[at : at + SLICE], add_special_tokens=False)]

    def batch(self, texts: Iterable[str | None]) -> Iterator[bytes]:
        """Little-endian 32-bit ids of each text; null counts as empty."""
        table, met, rows = self.table, self.met, []
        table.rare, look = {}, table.__getitem__
        for text in texts:
            if not text:
                rows.append(())
            elif self.marker in text:
                rows.append(text)
            else:
                rows.append(list(map(look, self.pieces(self.fold(text)))))
        fresh = list(table.rare)
        for piece, ids in zip(fresh, self._encode(fresh), strict=True):
            table.rare[piece][:] = ids
            slot = hash(piece) & (MET_SLOTS - 1)
            if met[slot] and len(table) < self.limit and len(piece) <= LONGEST_KEPT:
                table[piece] = ids
            met[slot] = 1
        table.rare = {}
        for row in rows:
            yield (self._encode([row])[0] if isinstance(row, str) else b"".join(row)) + self.tail


def _keep(text: str) -> str:
    return text


def _fold_latin(text: str) -> str:
    """Lower-case what the library would, where both surely agree (all of Latin-1)."""
    try:
        text.encode("latin-1")
    except UnicodeEncodeError:
        return text
    return text.lower()


_held: dict[tuple, Encoder] = {}


def encoder(path: str, keep_space: bool, end: int | None = None) -> Encoder:
    """This process's encoder for a file; Python workers keep it from task to task."""
    key = (path, keep_space, end)
    if key not in _held:
        _held[key] = Encoder(path, keep_space, end)
    return _held[key]


def text_batches(texts, most_chars: int = 6_000_000) -> Iterator[tuple[int, list[str | None]]]:
    """Slices of an Arrow column of at most about ``most_chars`` characters (one text at least)."""
    import pyarrow.compute as pc

    sizes = np.cumsum(np.nan_to_num(pc.binary_length(texts).to_numpy(zero_copy_only=False).astype(float)))
    at = 0
    while at < len(texts):
        base = sizes[at - 1] if at else 0.0
        to = max(at + 1, int(np.searchsorted(sizes, base + most_chars, side="right")))
        yield at, texts.slice(at, to - at).to_pylist()
        at = to
