"""Cutting texts into pre-tokenizer pieces and looking pieces up, many at a time.

For *regular* texts (ASCII without apostrophes, and Latin letters) the pieces
of the byte-level vocabulary are runs of letters, digits or other signs, each
with the one space before it, and runs of white space.  Where runs begin is
worked out on byte arrays; a piece is named by a polynomial hash of its bytes
from prefix sums; and an open-addressing table of arrays maps names to token
ids, which are gathered for the whole batch at once.  A name proves nothing:
the table keeps the bytes of every piece, all pieces of a batch are compared
with them, and a piece whose name belongs to another is encoded for itself.
"""

from __future__ import annotations

import re
import unicodedata
from collections.abc import Callable

import numpy as np

_LETTERS = "".join(chr(k) for k in range(0x80, 0x250) if unicodedata.category(chr(k))[0] == "L")
#: Finds a character that makes a text irregular.
IRREGULAR = re.compile(f"[^\x00-\x1b\x20-\x26\x28-\x7f{_LETTERS}]")

_LETTER, _DIGIT, _OTHER, _SPACE = 0, 1, 2, 3
_KIND = np.full(256, _OTHER, np.uint8)
_KIND[[*range(65, 91), *range(97, 123), *range(128, 256)]] = _LETTER
_KIND[48:58] = _DIGIT
_KIND[[9, 10, 11, 12, 13, 32]] = _SPACE

_BASE = np.uint64(0x9E3779B97F4A7C15)
_UNBASE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_TABLE_BITS = 22
#: Pieces, and bytes of them, that the table holds before it starts anew.
MOST = 1_500_000
MOST_BYTES = 64 << 20


def begins(raw: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Where pieces begin in documents laid end to end; ``first`` marks documents' first bytes."""
    kind = _KIND[raw]
    white = kind == _SPACE
    start = np.empty(len(raw), bool)
    start[0] = True
    np.not_equal(kind[1:], kind[:-1], out=start[1:])
    # the last of a run of white space, if something of the same document follows, begins a piece
    follows = white[:-1] & ~white[1:] & ~first[1:]
    start[:-1] |= follows
    # ... and if it is a space, what follows goes on in that piece
    start[1:] &= ~(follows & (raw[:-1] == 32))
    start |= first
    return start


class PieceTable:
    def __init__(self, encode: Callable[[list[bytes]], list[np.ndarray]], kind: str):
        self.encode_pieces, self.kind = encode, kind
        self._power = np.ones(1, np.uint64)
        self._unpower = np.ones(1, np.uint64)
        self._clear()

    def _clear(self) -> None:
        self.keys = np.zeros(1 << _TABLE_BITS, np.uint64)
        self.slots = np.zeros(1 << _TABLE_BITS, np.int32)
        self.count, self.filled = 0, 0
        self.at = np.zeros(1 << 16, np.int64)
        self.long = np.zeros(1 << 16, np.int64)
        self.ids = np.zeros(1 << 18, self.kind)
        self.pool, self.pooled = np.zeros(1 << 20, np.uint8), 0
        self.bytes_at = np.zeros(1 << 16, np.int64)
        self.bytes_long = np.zeros(1 << 16, np.int64)

    def _powers(self, n: int) -> None:
        if len(self._power) < n:
            n = 1 << (n - 1).bit_length()
            for name, base in (("_power", _BASE), ("_unpower", _UNBASE)):
                p = np.full(n, base, np.uint64)
                p[0] = 1
                setattr(self, name, np.multiply.accumulate(p))

    def names(self, raw: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        self._powers(len(raw))
        total = np.empty(len(raw) + 1, np.uint64)
        total[0] = 0
        np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * self._power[: len(raw)], out=total[1:])
        h = (total[end] - total[start]) * self._unpower[start]
        h ^= h >> np.uint64(31)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(29)
        return h | np.uint64(1)  # 0 marks an empty slot

    def find(self, h: np.ndarray) -> np.ndarray:
        """Numbers of the pieces, -1 for new ones."""
        mask = (1 << _TABLE_BITS) - 1
        slot = (h >> np.uint64(64 - _TABLE_BITS)).astype(np.int64)
        key = self.keys[slot]
        found = np.where(key == h, self.slots[slot], np.int32(-1))
        open_ = np.flatnonzero((key != h) & (key != 0))
        while len(open_):
            slot_ = (slot[open_] + 1) & mask
            slot[open_] = slot_
            key = self.keys[slot_]
            hit = key == h[open_]
            found[open_[hit]] = self.slots[slot_[hit]]
            open_ = open_[~hit & (key != 0)]
        return found

    def _insert(self, h: np.ndarray, numbers: np.ndarray) -> None:
        mask = (1 << _TABLE_BITS) - 1
        slot = (h >> np.uint64(64 - _TABLE_BITS)).astype(np.int64)
        todo = np.arange(len(h))
        while len(todo):
            free = todo[self.keys[slot[todo]] == 0]
            _, one = np.unique(slot[free], return_index=True)
            win = free[one]
            self.keys[slot[win]] = h[win]
            self.slots[slot[win]] = numbers[win]
            done = np.zeros(len(h), bool)
            done[win] = True
            todo = todo[~done[todo]]
            # a slot that was just taken, or was full, sends the others one further
            slot[todo] = (slot[todo] + 1) & mask

    def _learn(self, h: np.ndarray, pieces: list[bytes]) -> None:
        got = self.encode_pieces(pieces)
        n, size = len(got), np.array([len(g) for g in got], np.int64)
        total = int(size.sum())
        while self.count + n > len(self.at):
            for name in ("at", "long", "bytes_at", "bytes_long"):
                a = getattr(self, name)
                setattr(self, name, np.concatenate([a, np.zeros_like(a)]))
        own = np.array([len(p) for p in pieces], np.int64)
        whole = int(own.sum())
        while self.pooled + whole > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros_like(self.pool)])
        self.pool[self.pooled : self.pooled + whole] = np.frombuffer(b"".join(pieces), np.uint8)
        self.bytes_at[self.count : self.count + n] = self.pooled + np.cumsum(own) - own
        self.bytes_long[self.count : self.count + n] = own
        self.pooled += whole
        while self.filled + total > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        self.ids[self.filled : self.filled + total] = np.concatenate(got)
        self.at[self.count : self.count + n] = self.filled + np.cumsum(size) - size
        self.long[self.count : self.count + n] = size
        self._insert(h, np.arange(self.count, self.count + n, dtype=np.int32))
        self.count += n
        self.filled += total

    def _strangers(self, raw: np.ndarray, start: np.ndarray, end: np.ndarray, number: np.ndarray) -> np.ndarray:
        """Positions of pieces that are not, byte for byte, the piece of their number."""
        size = end - start
        shift = (self.bytes_at[number] - start).astype(np.int32 if len(self.pool) + len(raw) < 1 << 31 else np.int64)
        at = np.arange(len(raw), dtype=shift.dtype)
        at += np.repeat(shift, size)
        differs = self.pool.take(at, mode="clip") != raw
        strange = size != self.bytes_long[number]
        if differs.any():
            strange |= np.logical_or.reduceat(differs, start)
        return np.flatnonzero(strange)

    def encode(self, texts: list[bytes]) -> list[np.ndarray]:
        """Ids of regular, non-empty texts."""
        joined = b"".join(texts)
        raw = np.frombuffer(joined, np.uint8)
        ends = np.cumsum([len(t) for t in texts])
        first = np.zeros(len(raw), bool)
        first[np.concatenate([[0], ends[:-1]])] = True
        start = np.flatnonzero(begins(raw, first))
        end = np.append(start[1:], len(raw))
        h = self.names(raw, start, end)
        if self.count > MOST or self.pooled > MOST_BYTES:
            self._clear()
        number = self.find(h)
        new = np.flatnonzero(number < 0)
        if len(new):
            names, one, which = np.unique(h[new], return_index=True, return_inverse=True)
            base = self.count
            at = new[one]
            self._learn(names, [joined[a:b] for a, b in zip(start[at].tolist(), end[at].tolist())])
            number[new] = base + which
        strange = self._strangers(raw, start, end, number)
        size = self.long[number]
        upto = np.cumsum(size)
        ids = self.ids[np.arange(upto[-1]) + np.repeat(self.at[number] - (upto - size), size)]
        last = np.searchsorted(start, ends) - 1  # the last piece of each text
        out = np.split(ids, upto[last][:-1])
        if len(strange):
            own = self.encode_pieces([joined[start[k] : end[k]] for k in strange.tolist()])
            replaced = dict(zip(strange.tolist(), own))
            for text in np.unique(np.searchsorted(last, strange)).tolist():
                here = range(int(last[text - 1]) + 1 if text else 0, int(last[text]) + 1)
                out[text] = np.concatenate([replaced[k] if k in replaced else ids[upto[k] - size[k] : upto[k]] for k in here])
        return out
