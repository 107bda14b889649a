"""Token ids of whole texts by a public tokenizer file, with a bounded cache of piece encodings."""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from unicodedata import is_normalized

import numpy as np
import pyarrow as pa

from ordtree.llm.textops import U64, byte_class, range_hashes, text_slices

#: Slots of one worker's cache of pieces (16 bytes each, and about as much for their ids); it starts anew when 3/5 full.
CACHE_SLOTS = 1 << 21
_GROUP = 400

_SPACE_OR_BREAK = byte_class([0x20, 0x0A])
_ASCII_SPACE = byte_class([*range(0x09, 0x0E), *range(0x1C, 0x21)])
#: Lead bytes of three-byte characters among which there is white space.
_WIDE_SPACE_LEAD = byte_class([0xE1, 0xE2, 0xE3])
_LETTER = byte_class([*range(65, 91), *range(97, 123)])
_STOP = byte_class(b",.!?;:")


def piece_starts(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Where texts can be cut so that the pieces' encodings, put together, are the whole text's.

    No pre-token of the supported files reaches over a space or line break behind a
    visible character, nor over a stop behind an ASCII letter. Places where a multi-byte
    character before the cut might be white space are left uncut.
    """
    cut = np.zeros(len(data), bool)
    if len(data):
        gap = _SPACE_OR_BREAK[data]
        gap[1:] &= ~_ASCII_SPACE[data[:-1]]
        gap[2:] &= ~((data[:-2] == 0xC2) & (data[1:-1] >= 0x80))
        gap[3:] &= ~_WIDE_SPACE_LEAD[data[:-3]]
        cut[1:] = gap[1:] | (_STOP[data[1:]] & _LETTER[data[:-1]])
    cut[offsets[:-1][np.diff(offsets) > 0]] = True
    return np.flatnonzero(cut)


class _Table:
    """Open addressing from a piece's 64-bit hash to its ids' place, looked up for whole arrays."""

    def __init__(self, slots: int):
        self.mask, self.n = U64(slots - 1), 0
        self.key = np.zeros(slots, U64)
        self.start = np.zeros(slots, np.int32)
        self.size = np.zeros(slots, np.int32)

    def find(self, h: np.ndarray) -> np.ndarray:
        """The slot of each hash, or -1."""
        slot = (h & self.mask).astype(np.int64)
        seen = self.key[slot]
        out = np.where(seen == h, slot, -1)
        left = np.flatnonzero((seen != h) & (seen != 0))
        while len(left):
            slot[left] = (slot[left] + 1) & int(self.mask)
            seen = self.key[slot[left]]
            hit = seen == h[left]
            out[left[hit]] = slot[left[hit]]
            left = left[~hit & (seen != 0)]
        return out

    def add(self, h: np.ndarray, start: np.ndarray, size: np.ndarray) -> None:
        """Add distinct hashes that aren't there yet."""
        left, slot = np.arange(len(h)), (h & self.mask).astype(np.int64)
        while len(left):
            free = self.key[slot[left]] == 0
            _, first = np.unique(slot[left[free]], return_index=True)
            put = left[free][first]
            self.key[slot[put]], self.start[slot[put]], self.size[slot[put]] = h[put], start[put], size[put]
            done = np.zeros(len(h), bool)
            done[put] = True
            left = left[~done[left]]
            slot[left] = (slot[left] + 1) & int(self.mask)
        self.n += len(h)


class Encoder:
    """Unsigned 32-bit ids of texts, equal to ``Tokenizer.encode`` of each whole text.

    Texts are cut into pieces (see ``piece_starts``) that are told apart by 64-bit hashes;
    the tokenizer encodes each new piece, many in one call, and its ids are cached.
    Special tokens' strings inside texts become special tokens, as in a plain call of the
    tokenizer; ``special_as_text`` reads them as ordinary text instead.
    """

    def __init__(self, path: str, slots: int = CACHE_SLOTS, special_as_text: bool = False):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = special_as_text
        vocab = self.tokenizer.get_vocab()
        self.vocab_size = max(vocab.values(), default=0) + 1
        self.slots = slots
        # A run of letters behind a space is one pre-token: it begins at its only token
        # that has the space's symbol, or ends at its only token that closes a word.
        self.opens = self._marking(i for t, i in vocab.items() if t.startswith("Ġ"))
        self.closes = None if self.opens is not None else self._marking(i for t, i in vocab.items() if t.endswith("</w>"))
        self._clear()

    def _marking(self, ids) -> np.ndarray | None:
        marked = np.zeros(self.vocab_size, bool)
        marked[list(ids)] = True
        return marked if marked[self._ids([" undeniable reckonings"])[0]].sum() == 2 else None

    def _clear(self) -> None:
        self.table, self.ids, self.used = _Table(self.slots), np.empty(1 << 20, np.uint32), 0

    def forget(self) -> None:
        """Give the cache's memory back at the end of a task; the worker may serve other operators next."""
        self._clear()

    def _ids(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, np.uint32) for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _keep(self, ids: np.ndarray) -> int:
        need = self.used + len(ids)
        if need > len(self.ids):
            self.ids = np.concatenate([self.ids, np.empty(max(len(self.ids), len(ids)), np.uint32)])
        self.ids[self.used : need] = ids
        at, self.used = self.used, need
        return at

    def _learn(self, pieces: list[str], hashes: np.ndarray) -> None:
        marks = self.opens if self.opens is not None else self.closes
        start, size = np.zeros(len(pieces), np.int64), np.zeros(len(pieces), np.int64)
        words, rest = [], []
        for i, p in enumerate(pieces):
            w = p[1:]
            plain = marks is not None and p[0] == " " and w.isalpha() and (w.isascii() or self.closes is None or is_normalized("NFC", w) and w.lower().isalpha())
            (words if plain else rest).append(i)
        for lo in range(0, len(words), _GROUP):
            group = words[lo : lo + _GROUP]
            ids = self._ids(["".join([pieces[i] for i in group])])[0]
            at = np.flatnonzero(marks[ids])
            if len(at) != len(group):
                rest += group
                continue
            begin = at if self.opens is not None else np.append(0, at[:-1] + 1)
            start[group] = self._keep(ids) + begin
            size[group] = np.diff(np.append(begin, len(ids)))
        for lo in range(0, len(rest), _GROUP):
            group = rest[lo : lo + _GROUP]
            own = self._ids([pieces[i] for i in group])
            n = np.array([len(x) for x in own])
            start[group] = self._keep(np.concatenate(own)) + np.append(0, np.cumsum(n[:-1]))
            size[group] = n
        self.table.add(hashes, start.astype(np.int32), size.astype(np.int32))

    def encode_column(self, column: pa.Array, end_id: int | None = None) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        """Yield (first row, end row, ids, offsets) for runs of rows; ``end_id`` closes each text; null counts as empty."""
        for lo, hi, data, offsets in text_slices(column):
            if self.table.n > 0.6 * self.slots:
                self._clear()
            starts = piece_starts(data, offsets)
            ends = np.append(starts[1:], len(data))[: len(starts)]
            h = range_hashes(data, starts, ends) | U64(1)  # 0 marks free slots
            slot = self.table.find(h)
            new = np.flatnonzero(slot < 0)
            if len(new):
                hashes, first = np.unique(h[new], return_index=True)
                if self.table.n + len(hashes) > 0.9 * self.slots:  # one slice with very many pieces
                    self.slots = 1 << int(np.ceil(np.log2(2 * len(hashes) + 1)))
                    self._clear()
                    new = np.arange(len(h))
                    hashes, first = np.unique(h, return_index=True)
                at = new[first]
                self._learn([data[a:b].tobytes().decode() for a, b in zip(starts[at].tolist(), ends[at].tolist(), strict=True)], hashes)
                slot[new] = self.table.find(h[new])
            begin, size = self.table.start[slot].astype(np.int64), self.table.size[slot].astype(np.int64)
            first = np.searchsorted(starts, offsets)
            if end_id is not None:
                mark = self.used
                at = self._keep(np.array([end_id], np.uint32))
                self.used = mark
                begin, size = np.insert(begin, first[1:], at), np.insert(size, first[1:], 1)
                first = first + np.arange(len(first))
            before = np.append(0, np.cumsum(size))
            ids = self.ids[np.repeat(begin - before[:-1], size) + np.arange(before[-1])]
            yield lo, hi, ids, before[first]

    def encode(self, texts: list[str | None]) -> list[np.ndarray]:
        return [ids[a:b] for _, _, ids, off in self.encode_column(pa.array(texts, pa.string())) for a, b in zip(off[:-1].tolist(), off[1:].tolist(), strict=True)]


@lru_cache(maxsize=1)
def encoder(path: str, special_as_text: bool = False) -> Encoder:
    """This worker's encoder of a file."""
    return Encoder(path, special_as_text=special_as_text)
