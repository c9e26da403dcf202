"""Token ids of whole texts by the tokenizers library, fast enough for a corpus.

A byte-level BPE splits a text before every single space between two non-space characters, so the ids of a text are the
ids of its pieces at these places in a row. It also splits where the letters that begin a piece end, so "word," needs only
the ids of "word" and of ",". A worker encodes each distinct part once with the library, keeps the ids
as bytes, and joins them; every id still comes from the library and the result equals that of the whole text.
"""

from __future__ import annotations

import ctypes
import os
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Characters handled at once, and pieces and their longest length kept between batches: bounds of a worker's memory.
CHARS_AT_ONCE = 1_000_000
PIECES_KEPT = 800_000
PIECES_AT_ONCE = 5_000
LONGEST_KEPT = 48

_inner_space = re.compile(r"(?<=\S) (?=\S)")
_odd_end = re.compile(r"(?:^| )\s|\s(?: |$)")
# Letters of any version of Unicode, and ASCII that is none: where one ends and the other begins is a place to cut.
_letters = re.compile(r"([A-Za-zÀ-ÖØ-öø-ɏ]+)([\x00-@\[-`{-\x7f].*)", re.DOTALL)
_encoders: dict[str, "PieceEncoder"] = {}


class PieceEncoder:
    """encode(texts) gives each text's ids as little-endian unsigned 32-bit integers; null counts as empty."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.inner: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        self.tails: dict[str, bytes] = {}
        self.long: list[str] = []
        names = [self.library.id_to_token(i) for i in range(self.library.get_vocab_size())]
        self.bytes_of = np.array([len(x or "") for x in names], np.int64)  # a byte-level token has a character for each byte

    def _by_library(self, pieces: list[str]) -> list[bytes]:
        return [np.asarray(x.ids, "<u4").tobytes() for x in self.library.encode_batch_fast(pieces, add_special_tokens=False)]

    def _inner_ids(self, pieces: list[str]) -> list[bytes]:
        """Ids of pieces that begin with a space: many at once as one text, cut where their bytes end."""
        out: list[bytes] = []
        for at in range(0, len(pieces), PIECES_AT_ONCE):
            own = pieces[at : at + PIECES_AT_ONCE]
            ids = np.asarray(self.library.encode_batch_fast(["".join(own)], add_special_tokens=False)[0].ids, "<u4")
            ends = np.cumsum([len(x.encode()) for x in own])
            last = np.searchsorted(np.cumsum(self.bytes_of[ids]), ends) + 1
            data, at_id = ids.tobytes(), 0
            for stop in (4 * last).tolist():
                out.append(data[at_id:stop])
                at_id = stop
        return out

    def encode(self, texts: list[str | None]) -> Iterator[bytes]:
        batch: list[str] = []
        chars = 0
        for text in texts:
            batch.append(text or "")
            chars += len(batch[-1])
            if chars >= CHARS_AT_ONCE:
                yield from self._encode(batch)
                batch, chars = [], 0
        if batch:
            yield from self._encode(batch)

    def _forget(self) -> None:
        """Bounds what is kept. Called before a batch, as whoever reads a batch's ids may stop at the last one."""
        for piece in self.long:
            self.inner.pop(piece, None)
            self.tails.pop(piece, None)
        self.long = []
        if len(self.inner) > PIECES_KEPT // 2:  # those met from now on come back, the others go next time
            self.old, self.inner = self.inner, {}
        if len(self.tails) > PIECES_KEPT // 10:
            self.tails = {}

    def _learn(self, new: list[str]) -> None:
        """Ids of pieces that begin with a space, given without it."""
        inner, tails, old, letters = self.inner, self.tails, self.old.get, _letters.fullmatch
        asked, cut = [], []
        for x in new:
            if (ids := old(x)) is not None:
                inner[x] = ids
            elif m := letters(x):
                cut.append((x, *m.groups()))
            else:
                asked.append(x)
        stems = {x for _, x, _ in cut}.difference(inner).difference(asked)
        inner.update((x, ids) for x in stems if (ids := old(x)) is not None)
        asked.extend(stems.difference(inner))
        inner.update(zip(asked, self._inner_ids([" " + x for x in asked])))
        ends = list({x for _, _, x in cut}.difference(tails))
        tails.update(zip(ends, self._by_library(ends)))
        for x, a, b in cut:
            inner[x] = inner[a] + tails[b]
        self.long = [x for some in (new, asked, ends) for x in some if len(x) > LONGEST_KEPT]

    def _encode(self, texts: list[str]) -> Iterator[bytes]:
        self._forget()
        split = [x.split(" ") for x in texts]
        wanted = set().union(*split)
        # A space beside white space is no place to cut; kept pieces have none at their ends, so only new ones are looked at.
        new = list(wanted.difference(self.inner))  # a dict: looked up, not walked
        if "" in wanted or _odd_end.search(" ".join(new)):
            split = [_inner_space.split(x) for x in texts]
            wanted = set().union(*(x[1:] for x in split))
            new = list(wanted.difference(self.inner))
        heads = self._by_library([x[0] for x in split])
        self._learn(new)
        ids = self.inner.__getitem__
        for head, pieces in zip(heads, split):
            yield head + b"".join(map(ids, pieces[1:]))


def trim() -> None:
    """Gives memory that was freed back to the system: workers live on between tasks, and what they hold idle counts against the executor."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def encoder(path: str) -> PieceEncoder:
    """One encoder for each worker process and vocabulary file."""
    if path not in _encoders:
        _encoders[path] = PieceEncoder(path)
    return _encoders[path]


def release() -> None:
    """Drops what this worker's encoders keep between batches, before work of another kind in the same process."""
    if any(x.inner or x.old for x in _encoders.values()):
        for x in _encoders.values():
            x.inner, x.old, x.tails = {}, {}, {}
        trim()
