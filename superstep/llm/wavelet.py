"""Wavelet matrix over the token ids of a shard, in one compressed file image.

The ids of all documents of a shard form one sequence.  Plane ``k`` holds bit
``top - k`` of every id; between planes the sequence is split stably, zeros
first.  Planes are cut into blocks of ``BLOCK_BYTES``, each compressed for
itself, with the number of ones before each block in the directory, so

* ``access(i)``   needs one block of each plane,
* ``rank(id, i)`` (occurrences before ``i``) needs two of each plane,
* ``count(id)``   is a rank at the end,
* ``select(id, k)`` walks the planes back up with a binary search of ranks.

``decode()`` inverts all planes at once.  The image states its length.
"""

from __future__ import annotations

import struct

import numpy as np
import zstandard

MAGIC = b"WVMX"
BLOCK_BYTES = 1 << 16
BLOCK_BITS = BLOCK_BYTES * 8
#: Elements that are split at a time, so that they stay in a core's cache.
_STRIP = 1 << 15
_HEAD = struct.Struct("<4sQQQBI")  # magic, image bytes, tokens, documents, planes, meta bytes


def build(ids: np.ndarray, doc_ids: list, lengths: np.ndarray) -> bytes:
    """Image of the sequence ``ids``; ``doc_ids`` may hold nulls, ``lengths`` sums to ``len(ids)``."""
    n = len(ids)
    planes = max(1, int(ids.max()).bit_length()) if n else 1
    pack = zstandard.ZstdCompressor(level=1)
    cur = ids.astype(np.uint16 if planes <= 16 else np.uint32, copy=False)
    zeros, ones_before, sizes, blocks = [], [], [], []
    for k in range(planes):
        mask = cur.dtype.type(1 << (planes - 1 - k))
        raw = np.packbits((cur & mask) != 0)
        ones = 0
        for at in range(0, len(raw), BLOCK_BYTES):
            piece = raw[at : at + BLOCK_BYTES]
            ones_before.append(ones)
            ones += int(np.bitwise_count(piece).sum(dtype=np.int64))
            blocks.append(pack.compress(piece.tobytes()))
            sizes.append(len(blocks[-1]))
        zeros.append(n - ones)
        if k + 1 < planes:
            split, low, high = np.empty_like(cur), 0, n - ones
            for at in range(0, n, _STRIP):
                strip = cur[at : at + _STRIP]
                bit = (strip & mask) != 0
                zero, one = strip[~bit], strip[bit]
                split[low : low + len(zero)] = zero
                split[high : high + len(one)] = one
                low, high = low + len(zero), high + len(one)
            cur = split
    known = np.array([d is not None for d in doc_ids], dtype=np.uint8)
    values = np.array([0 if d is None else d for d in doc_ids], dtype="<i8")
    meta = pack.compress(
        b"".join(
            [
                known.tobytes(),
                values.tobytes(),
                np.asarray(lengths, dtype="<u8").tobytes(),
                np.asarray(zeros, dtype="<u8").tobytes(),
                np.asarray(ones_before, dtype="<u8").tobytes(),
                np.asarray(sizes, dtype="<u4").tobytes(),
            ]
        )
    )
    body = meta + b"".join(blocks)
    return _HEAD.pack(MAGIC, _HEAD.size + len(body), n, len(doc_ids), planes, len(meta)) + body


class WaveletShard:
    """Reader of one image; blocks are decompressed when first needed."""

    def __init__(self, image: bytes, at: int = 0):
        magic, self.image_bytes, self.n, self.docs, self.planes, meta = _HEAD.unpack_from(image, at)
        if magic != MAGIC:
            raise ValueError("not a wavelet matrix image")
        raw = zstandard.ZstdDecompressor().decompress(image[at + _HEAD.size : at + _HEAD.size + meta])
        per = -(-self.n // BLOCK_BITS)
        parts, off = [], 0
        for count, kind in ((self.docs, "u1"), (self.docs, "<i8"), (self.docs, "<u8"), (self.planes, "<u8"), (self.planes * per, "<u8"), (self.planes * per, "<u4")):
            parts.append(np.frombuffer(raw, kind, count, off))
            off += parts[-1].nbytes
        known, values, self.lengths, self.zeros, ones, sizes = parts
        self.doc_ids = [int(v) if k else None for k, v in zip(known, values)]
        self._per = per
        self._ones = ones.reshape(self.planes, per)
        ends = np.cumsum(sizes, dtype=np.int64) + at + _HEAD.size + meta
        self._span = np.stack([ends - sizes, ends], axis=1).reshape(self.planes, per, 2) if per else None
        self._image, self._open = image, {}

    def _block(self, plane: int, b: int) -> np.ndarray:
        if (plane, b) not in self._open:
            lo, hi = self._span[plane, b]
            self._open[plane, b] = np.frombuffer(zstandard.ZstdDecompressor().decompress(self._image[lo:hi]), np.uint8)
        return self._open[plane, b]

    def _bit(self, plane: int, i: int) -> int:
        b, r = divmod(i, BLOCK_BITS)
        return int(self._block(plane, b)[r >> 3] >> (7 - (r & 7))) & 1

    def _rank1(self, plane: int, i: int) -> int:
        """Ones of a plane before position i."""
        if i <= 0:
            return 0
        b, r = divmod(i, BLOCK_BITS)
        if b >= self._per:
            return self.n - int(self.zeros[plane])
        if not r:
            return int(self._ones[plane, b])
        raw = self._block(plane, b)
        ones = int(self._ones[plane, b]) + int(np.bitwise_count(raw[: r >> 3]).sum(dtype=np.int64))
        return ones + (int(raw[r >> 3]) >> (8 - (r & 7))).bit_count() if r & 7 else ones

    def access(self, i: int) -> int:
        if not 0 <= i < self.n:
            raise IndexError(i)
        value = 0
        for p in range(self.planes):
            bit, ones = self._bit(p, i), self._rank1(p, i)
            value = value << 1 | bit
            i = int(self.zeros[p]) + ones if bit else i - ones
        return value

    def _descend(self, token: int, i: int) -> tuple[int, int]:
        """Where the token's run starts on the level below the last plane, and its length among the first i."""
        lo, hi = 0, min(i, self.n)
        for p in range(self.planes):
            a, b = self._rank1(p, lo), self._rank1(p, hi)
            if token >> (self.planes - 1 - p) & 1:
                lo, hi = int(self.zeros[p]) + a, int(self.zeros[p]) + b
            else:
                lo, hi = lo - a, hi - b
        return lo, hi - lo

    def rank(self, token: int, i: int) -> int:
        return 0 if token < 0 or token >> self.planes else self._descend(token, i)[1]

    def count(self, token: int) -> int:
        return self.rank(token, self.n)

    def select(self, token: int, k: int) -> int:
        """Position of the k-th occurrence, from 0."""
        if token < 0 or token >> self.planes:
            raise IndexError(token)
        start, found = self._descend(token, self.n)
        if not 0 <= k < found:
            raise IndexError(k)
        at = start + k
        for p in reversed(range(self.planes)):
            zeros = int(self.zeros[p])
            one = at >= zeros
            want = at - zeros if one else at
            lo, hi = 0, self.n
            while lo < hi:  # the last position with want ones (or zeros) before it
                mid = (lo + hi) // 2
                before = self._rank1(p, mid + 1)
                if (before if one else mid + 1 - before) > want:
                    hi = mid
                else:
                    lo = mid + 1
            at = lo
        return at

    def occurrences(self, token: int) -> list[int]:
        return [self.select(token, k) for k in range(self.count(token))]

    def decode(self) -> np.ndarray:
        kind = np.uint16 if self.planes <= 16 else np.uint32
        cur = np.zeros(self.n, kind)
        for p in reversed(range(self.planes)):
            raw = b"".join(zstandard.ZstdDecompressor().decompress(self._image[lo:hi]) for lo, hi in self._span[p]) if self._per else b""
            bit = np.unpackbits(np.frombuffer(raw, np.uint8), count=self.n).view(bool) if self.n else np.zeros(0, bool)
            up, low, high, mask = np.empty(self.n, kind), 0, int(self.zeros[p]), kind(1 << (self.planes - 1 - p))
            for at in range(0, self.n, _STRIP):
                one = bit[at : at + _STRIP]
                strip, more = up[at : at + _STRIP], int(np.count_nonzero(one))
                less = len(one) - more
                strip[np.flatnonzero(one)] = cur[high : high + more] | mask
                strip[np.flatnonzero(~one)] = cur[low : low + less]
                low, high = low + less, high + more
            cur = up
        return cur


def images(content: bytes):
    """The shards of a file: images one after another, a line feed behind each."""
    at = 0
    while at < len(content):
        shard = WaveletShard(content, at)
        yield shard
        at += shard.image_bytes + 1
