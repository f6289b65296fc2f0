"""Exact self-join of documents whose shingle sets are within a Jaccard distance.

A document is the set of its distinct word shingles (A-Z lower-cased words,
split at ASCII spaces).  Documents with the same set form a class; the join
works on classes, and copies are never expanded into pairs.

1. *Pivots.*  Every shingle is a pivot, the set that holds just it, at distance
   1 - 1/n from a document of n shingles that has it and 1 from all others.
   Ties are broken by rarity: a counting sketch of all shingles of all documents
   orders the pivots, rarest first.  A document's home region is that of its
   rarest shingle.
2. *Windows.*  Two documents within distance e that miss each other in the first
   ``n - ceil((1 - e) n) + 1`` regions of either would differ by too many
   shingles, so a document is replicated to just those boundary regions; the
   smaller of the two has its first common region in an even shorter window.  A
   shingle that the sketch has counted once is in no other document and needs
   no region.
3. *Regions.*  Inside a region, documents sorted by size are tied to the nearest
   smaller one that has the region in its short window, while sizes are within
   the distance; ties that meet form a coarse region: all partners of a document
   are in its coarse region.
4. *Exact recursive join.*  A coarse region of bounded weight is joined in one
   task by counting common shingles over its own inverted index, of shingles
   that most sets have by the sets that lack them; links are counted as they are
   found and never held.  A heavier region is split again: by size classes, then
   around document pivots into Voronoi cells with windows of twice the distance
   (documents far from every pivot form a cell of their own), then into pairs of
   blocks, which always are small.

The sketch only orders pivots, so its size changes the work, never the result.
Shingles, classes and regions are told apart by 64-bit hashes.

Everything shuffled is linear in the windows: packed arrays for regions, and
text for the documents that share a region with another.

Defined results: a null text, or one without a word, has the empty set, no
links and its own id as component; fewer words than a shingle make one shingle
of the whole; rows without an id link with nothing and have a null component;
repeated rows are copies like others; an empty table gives an empty result;
other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .. import scratch
from ..algorithms.contract import contract
from .workers import trimmed

SHINGLE = 5
SIMILARITY = 80
#: The sketch counts shingles in 2 ** SLOT_BITS slots.  When broadcast it has a bit for each slot (whether it was
#: counted twice) and a byte of rarity for each of 2 ** SKETCH_BITS groups of slots: 48 MB at any size of the input.
SLOT_BITS = 27
SKETCH_BITS = 25
_CHUNK_BITS = 20
#: Shingles, and sets, of a region that one task joins.
REGION_WEIGHT = 6_000_000
REGION_SETS = 30_000
#: Window entries that one task gathers before it sends them on, and those of one bucket.
ENTRIES = 2_000_000
PIVOTS = 8
#: Rows of ids and hashes that are sent to every executor.
BROADCAST_ROWS = 1_000_000
#: Parts of one sketch chunk that one task merges.
LANE = 256
#: Bits of the filter on ids, a fixed size; a full filter costs shuffle, never results.
FILTER_BITS = 27
_FILTER_CHUNK = 20

_MIX = np.uint64(0x9E3779B97F4A7C15)
_ONCE = 8  # the level of a counter that is 1


def shingles(text: str | None, k: int) -> np.ndarray:
    """Sorted distinct hashes of the k-word shingles of a text."""
    words = (text or "").encode().lower().split()  # bytes: only A-Z are lowered, only ASCII spaces split
    n = len(words)
    if not n:
        return np.zeros(0, np.uint64)
    w = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, n)
    k = min(k, n)
    h = np.full(n - k + 1, np.uint64(k))
    for j in range(k):
        h = (h ^ w[j : n - k + 1 + j]) * _MIX
        h ^= h >> np.uint64(32)
    h.sort()
    return h[np.concatenate([[True], h[1:] != h[:-1]])] if len(h) > 1 else h


def fingerprint(found: np.ndarray) -> int:
    """Signed 64-bit name of a set."""
    return int(np.uint64(xxhash.xxh3_64_intdigest(found.tobytes())).astype(np.int64))


def needed(n, similarity: int):
    """Least size of a partner's set, and of the common part, of a set of n."""
    return -(-similarity * n // 100)


def window(n: int, similarity: int) -> int:
    """First common shingles of a close pair are among so many of the larger set ..."""
    return n - needed(n, similarity) + 1


def inner_window(n: int, similarity: int) -> int:
    """... and among so many of the smaller one, whose partner has at least n shingles."""
    return n - -(-2 * similarity * n // (100 + similarity)) + 1


# ---- sets and sketch ------------------------------------------------------


def _sets_and_counts(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        pack = zstandard.ZstdCompressor(level=1)

        def counts() -> pa.RecordBatch:
            slots = np.concatenate(held)
            slots.sort()
            edge = np.flatnonzero(np.concatenate([[True], slots[1:] != slots[:-1]]))
            slot, count = slots[edge], np.diff(np.append(edge, len(slots))).astype("<u4")
            chunk = slot >> _CHUNK_BITS
            chunks, begin = np.unique(chunk, return_index=True)
            blobs = [
                pack.compress(_packed(slot[a:b] & ((1 << _CHUNK_BITS) - 1), count[a:b]))
                for a, b in zip(begin, np.append(begin[1:], len(slot)))
            ]
            none = pa.nulls(len(chunks), pa.int64())
            return pa.RecordBatch.from_arrays([none, none, none, none, pa.array(chunks, pa.int32()), pa.array(blobs, pa.binary())], names)

        names = ["doc_id", "text_hash", "n", "fp", "chunk", "counts"]
        for batch in batches:
            ns, fps = [], []
            for text in batch.column("text"):
                s = shingles(text.as_py(), k)
                ns.append(len(s))
                fps.append(fingerprint(s) if len(s) else None)
                if len(s):
                    held.append((s >> np.uint64(64 - SLOT_BITS)).astype(np.uint32))
                    size += len(s)
            rows = len(ns)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("text_hash"), pa.array(ns, pa.int64()), pa.array(fps, pa.int64()), pa.nulls(rows, pa.int32()), pa.nulls(rows, pa.binary())], names
            )
            if size >= 2 * ENTRIES:
                yield counts()
                held, size = [], 0
        if held:
            yield counts()

    return run


def _packed(slots: np.ndarray, counts: np.ndarray) -> bytes:
    """Ascending slots as gaps, then counts; both compress to about a byte."""
    return np.diff(slots, prepend=0).astype("<u4").tobytes() + np.minimum(counts, 0xFFFFFFFF).astype("<u4").tobytes()


def _merge(rows: pd.DataFrame) -> np.ndarray:
    total = np.zeros(1 << _CHUNK_BITS, np.int64)
    unpack = zstandard.ZstdDecompressor()
    for blob in rows["counts"]:
        raw = np.frombuffer(unpack.decompress(blob), "<u4")
        half = len(raw) // 2
        total[np.cumsum(raw[:half], dtype=np.int64)] += raw[half:]
    return total


def _partial(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
    total = _merge(rows)
    used = np.flatnonzero(total)
    return pd.DataFrame({"chunk": [key[0]], "counts": [zstandard.ZstdCompressor(level=1).compress(_packed(used, total[used]))]})


def _levels(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
    total, pack = _merge(rows), zstandard.ZstdCompressor(level=1)
    grouped = total.reshape(-1, 1 << (SLOT_BITS - SKETCH_BITS)).sum(axis=1)
    level = np.floor(8 * np.log2(1.0 + grouped)).astype(np.uint8)
    return pd.DataFrame({"chunk": [key[0]], "levels": [pack.compress(level.tobytes())], "shared": [pack.compress(np.packbits(total > 1).tobytes())]})


def _sketch(counted: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Level (about eight times the logarithm) of each group of slots, and a bit for each slot that was counted twice."""
    parts = counted.where("chunk IS NOT NULL").select("chunk", "counts")
    tall = parts.groupBy("chunk").count().agg(F.max("count")).first()[0] or 0
    lanes = -(-int(tall) // LANE) or 1
    salted = parts.withColumn("lane", F.pmod(F.xxhash64("counts"), F.lit(lanes)).cast("int"))
    merged = salted.groupBy("chunk", "lane").applyInPandas(_partial, "chunk int, counts binary") if lanes > 1 else parts
    rows = merged.groupBy("chunk").applyInPandas(_levels, "chunk int, levels binary, shared binary")
    levels, shared = np.zeros(1 << SKETCH_BITS, np.uint8), np.zeros(1 << (SLOT_BITS - 3), np.uint8)
    for r in rows.toLocalIterator():  # a fixed number of chunks, one partition of them at a time
        for blob, out in ((r.levels, levels), (r.shared, shared)):
            part = np.frombuffer(zstandard.ZstdDecompressor().decompress(bytes(blob)), np.uint8)
            out[r.chunk * len(part) : (r.chunk + 1) * len(part)] = part
    return levels, shared


# ---- windows and coarse regions -------------------------------------------


def pivots_of(found: np.ndarray, levels: np.ndarray, similarity: int, shared: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The regions a set is replicated to, in the order of the pivots, and whether each is in its inner window.

    A region's number is the level and 40 bits of the shingle's hash: a collision only adds company.  Shingles
    whose slot was counted once, by the bits of ``shared``, need no region.
    """
    level = levels[(found >> np.uint64(64 - SKETCH_BITS)).astype(np.int64)]
    order = level.astype(np.uint64) << np.uint64(56) | found >> np.uint64(8)
    w = window(len(found), similarity)
    at = np.argpartition(order, w - 1)[:w] if w < len(order) else np.arange(len(order))
    at = at[np.argsort(order[at])]
    first = order[at]
    inner = np.arange(len(first)) < inner_window(len(found), similarity)
    if shared is None:
        several = first >> np.uint64(56) > _ONCE
    else:
        slot = found[at] >> np.uint64(64 - SLOT_BITS)
        several = (shared[(slot >> np.uint64(3)).astype(np.int64)] >> (7 - (slot & np.uint64(7)).astype(np.uint8))) & 1 == 1
    return first[several] >> np.uint64(16), inner[several]


def _windows(k: int, similarity: int, buckets: int, sketch_of):
    """Window entries by bucket: regions as gaps; owners and sizes once for each blob, entries as numbers into them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw = np.frombuffer(sketch_of.value, np.uint8)
        levels, shared = raw[: 1 << SKETCH_BITS], raw[1 << SKETCH_BITS :]
        regions, inners, owners, sizes, count = [], [], [], [], 0
        seen: set[int] = set()
        pack = zstandard.ZstdCompressor(level=1)

        def send() -> pa.RecordBatch:
            region = np.concatenate(regions)
            reps = np.array([len(r) for r in regions])
            entry = np.repeat(np.arange(len(owners), dtype=np.uint32), reps) << np.uint32(1) | np.concatenate(inners)
            bucket = (((region * _MIX) >> np.uint64(40)) % np.uint64(buckets)).astype(np.int32)
            order = np.lexsort((region, bucket))
            region, entry, bucket = region[order], entry[order], bucket[order]
            names, begin = np.unique(bucket, return_index=True)
            owner, size = np.array(owners, np.int64), np.array(sizes, np.uint32)
            rows = []
            for a, b in zip(begin.tolist(), [*begin.tolist()[1:], len(bucket)]):
                mine, number = np.unique(entry[a:b] >> np.uint32(1), return_inverse=True)
                numbered = number.astype(np.uint32) << np.uint32(1) | entry[a:b] & np.uint32(1)
                rows.append((np.diff(region[a:b], prepend=np.uint64(0)), numbered, owner[mine], size[mine]))
            blobs = [pa.array([pack.compress(r[k].tobytes()) for r in rows], pa.binary()) for k in range(4)]
            return pa.RecordBatch.from_arrays([pa.array(names), *blobs], ["bucket", "regions", "entries", "owners", "sizes"])

        for batch in batches:
            for text in batch.column("text"):
                s = shingles(text.as_py(), k)
                if not len(s):
                    continue
                fp = fingerprint(s)
                if fp in seen:  # a copy within this task
                    continue
                seen.add(fp)
                first, inner = pivots_of(s, levels, similarity, shared)
                if len(first):
                    regions.append(first)
                    inners.append(inner)
                    owners.append(fp)
                    sizes.append(len(s))
                    count += len(first)
            if count >= ENTRIES:
                yield send()
                regions, inners, owners, sizes, count = [], [], [], [], 0
        if count:
            yield send()

    return run


class Forest:
    """Union-find over arbitrary names."""

    def __init__(self):
        self.up: dict[int, int] = {}

    def find(self, x: int) -> int:
        up = self.up
        root = x
        while (p := up.get(root, root)) != root:
            root = p
        while (p := up.get(x, x)) != root:
            up[x], x = root, p
        return root

    def join(self, a: int, b: int) -> None:
        a, b = self.find(a), self.find(b)
        if a != b:
            if a < b:
                a, b = b, a
            self.up[a] = b
            self.up.setdefault(b, b)

    def edges(self) -> list[tuple[int, int]]:
        return [(x, r) for x in self.up if (r := self.find(x)) != x]


def _chains(similarity: int):
    """Chain the members of each region; only a spanning forest of the chains leaves the task.

    A pair meets with its smaller set in the inner window.  Sorted by size, a member is tied to the
    nearest inner one before it, if their sizes allow; all inner ones between two partners do.
    """

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        unpack = zstandard.ZstdDecompressor().decompress
        of = lambda name, kind: [np.frombuffer(unpack(r), kind) for r in rows[name]]
        region = np.concatenate([np.cumsum(r, dtype=np.uint64) for r in of("regions", np.uint64)])
        entries = of("entries", np.uint32)
        owner = np.concatenate([o[e >> np.uint32(1)] for o, e in zip(of("owners", np.int64), entries)])
        size = np.concatenate([n[e >> np.uint32(1)] for n, e in zip(of("sizes", np.uint32), entries)]).astype(np.int64)
        inner = np.concatenate(entries) & np.uint32(1) == 1
        order = np.lexsort((owner, ~inner, size, region))
        region, owner, size, inner = region[order], owner[order], size[order], inner[order]
        before = np.maximum.accumulate(np.where(inner, np.arange(len(inner)), -1))
        before = np.concatenate([[-1], before[:-1]])
        at = np.flatnonzero(before >= 0)
        to = before[at]
        near = (region[at] == region[to]) & (owner[at] != owner[to]) & (size[to] >= needed(size[at], similarity))
        at, to = at[near], to[near]
        forest = Forest()
        for a, b in set(zip(owner[at].tolist(), owner[to].tolist())):
            forest.join(a, b)
        return pd.DataFrame(forest.edges(), columns=["src", "dst"], dtype="int64")

    return run


# ---- exact join of a region -------------------------------------------------


def join_sets(sets: list[np.ndarray], similarity: int):
    """Each position with the positions of those partners that come later in the order of size; every pair once.

    Common shingles are counted over an inverted index.  Shingles of one set only are left out first,
    and sets that then have too few to reach any partner.  A shingle that most sets have is indexed
    by the sets that lack it: common ones among those are all but what either lacks, plus what both
    lack.  A dense group of near copies, whose sets lack little, so costs little more than its size.
    """
    if len(sets) == 2:
        common = len(np.intersect1d(sets[0], sets[1], assume_unique=True))
        if 100 * common >= similarity * (len(sets[0]) + len(sets[1]) - common):
            yield 0, np.array([1])
        return
    n = np.array([len(s) for s in sets], np.int64)
    by_size = np.argsort(n, kind="stable")
    n = n[by_size]
    owner = np.repeat(np.arange(len(sets)), n)
    flat = np.concatenate([sets[i] for i in by_size]) if len(sets) else np.zeros(0, np.uint64)
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    begin = np.flatnonzero(np.concatenate([[True], flat[1:] != flat[:-1]])) if len(flat) else np.zeros(0, np.int64)
    count = np.diff(np.append(begin, len(flat)))
    shared = np.repeat(count > 1, count)
    left = np.bincount(owner[shared], minlength=len(sets))
    alive = np.flatnonzero(left >= needed(n, similarity))
    if len(alive) < 2:
        return
    place = np.full(len(sets), -1)
    place[alive] = np.arange(len(alive))
    name, n = by_size[alive], n[alive]
    keep = shared & (place[owner] >= 0)
    owner, token = place[owner[keep]], np.repeat(np.arange(len(count)), count)[keep]

    # postings of rare shingles, and of common ones the sets that lack them
    m = len(alive)
    seen = np.bincount(token, minlength=len(count))
    frequent = 2 * seen > m
    lacks = np.zeros(m, np.int64)
    rare = ~frequent[token]
    postings, tokens = [owner[rare]], [token[rare]]
    upto = np.concatenate([[0], np.cumsum(seen)])
    for t in np.flatnonzero(frequent).tolist():
        absent = np.ones(m, bool)
        absent[owner[upto[t] : upto[t + 1]]] = False
        absent = np.flatnonzero(absent)
        lacks[absent] += 1
        postings.append(absent)
        tokens.append(np.full(len(absent), t))
    most = int(frequent.sum())
    postings, token = np.concatenate(postings), np.concatenate(tokens)
    if most:  # the others are sorted already
        order = np.argsort(token, kind="stable")
        postings, token = postings[order], token[order]
    last = np.searchsorted(token, token, side="right")
    by_set = np.argsort(postings, kind="stable")
    bounds = np.searchsorted(postings[by_set], np.arange(m + 1))
    reach = np.searchsorted(n, 100 * n // similarity, side="right")
    for x in range(m - 1):
        span = int(reach[x]) - x - 1  # later sets that are not too large
        if span < 1:
            continue
        mine = by_set[bounds[x] : bounds[x + 1]]
        common = most - lacks[x] - lacks[x + 1 : x + 1 + span]
        runs = last[mine] - mine - 1
        ends = np.cumsum(runs)
        if len(mine) and ends[-1]:
            gather = np.arange(ends[-1]) + np.repeat(mine + 1 - (ends - runs), runs)
            met = postings[gather] - (x + 1)
            common = common + np.bincount(met[met < span], minlength=span)
        fit = np.flatnonzero((100 + similarity) * common >= similarity * (n[x] + n[x + 1 : x + 1 + span]))
        if len(fit):
            yield int(name[x]), name[fit + x + 1]


class _Groups:
    """Groups of positions; the smaller of two is moved into the larger."""

    def __init__(self, count: int):
        self.of = np.arange(count)
        self.members: dict[int, list[np.ndarray]] = {}
        self.size = np.ones(count, np.int64)

    def join(self, positions: np.ndarray) -> None:
        found = np.unique(self.of[positions])
        if len(found) < 2:
            return
        into = int(found[self.size[found].argmax()])
        moved = [m for g in found.tolist() if g != into for m in self.members.pop(g, [np.array([g])])]
        for m in moved:
            self.of[m] = into
        self.members.setdefault(into, [np.array([into])]).extend(moved)
        self.size[into] = self.size[found].sum()

    def least(self) -> np.ndarray:
        """The smallest position of each position's group."""
        low = np.full(len(self.of), len(self.of))
        np.minimum.at(low, self.of, np.arange(len(self.of)))
        return low[self.of]


def _join_regions(k: int, similarity: int):
    """Rows sorted by region; each region's members with their smallest reachable name and their number of links."""

    def close(rows: list[dict]) -> pa.RecordBatch:
        rows.sort(key=lambda r: r["fp"])
        sets = [shingles(r["text"], k) for r in rows]
        whole = [i for i, (r, s) in enumerate(zip(rows, sets)) if len(s) and fingerprint(s) == r["fp"]]
        whole = [i for at, i in enumerate(whole) if not at or rows[i]["fp"] != rows[whole[at - 1]]["fp"]]
        rows, sets = [rows[i] for i in whole], [sets[i] for i in whole]
        col = {c: np.array([r[c] for r in rows], np.int64) for c in ("fp", "mult", "size_class", "home", "block", "in_class", "in_cell", "in_a", "in_b")}
        count = np.zeros(len(rows), np.int64)
        groups = _Groups(len(rows))
        split = [c for c in ("in_class", "in_cell", "in_a") if (col[c] >= 0).any()]
        for x, ys in join_sets(sets, similarity):
            groups.join(np.append(ys, x))
            # a pair that several parts of a split region see is counted in one of them
            if "in_class" in split:
                ys = ys[(col["in_class"][x] < 0) | (np.maximum(col["size_class"][x], col["size_class"][ys]) == col["in_class"][x])]
            if "in_cell" in split:  # the far cell, the last, if either is far
                ys = ys[(col["in_cell"][x] < 0) | (np.maximum(col["home"][x], col["home"][ys]) == col["in_cell"][x])]
            if "in_a" in split:
                low, high = np.minimum(col["block"][x], col["block"][ys]), np.maximum(col["block"][x], col["block"][ys])
                ys = ys[(col["in_a"][x] < 0) | ((low == col["in_a"][x]) & (high == col["in_b"][x]))]
            count[x] += col["mult"][ys].sum()
            count[ys] += col["mult"][x]
        label = groups.least()
        return pa.RecordBatch.from_arrays([pa.array(col["fp"]), pa.array(col["fp"][label]), pa.array(count)], ["fp", "root", "links"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, at = [], None
        for batch in batches:
            for row in batch.to_pylist():
                if row["part"] != at and held:
                    yield close(held)
                    held = []
                at = row["part"]
                held.append(row)
        if held:
            yield close(held)

    return run


# ---- texts of members ---------------------------------------------------------


def _places(ids: np.ndarray) -> np.ndarray:
    """Two bit positions of each id."""
    h = ids.astype(np.int64).view(np.uint64) * _MIX
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return np.concatenate([h >> np.uint64(64 - FILTER_BITS), (h << np.uint64(32)) >> np.uint64(64 - FILTER_BITS)])


def _filter_parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held = [_places(b.column(0).to_numpy(zero_copy_only=False)) for b in batches if b.num_rows]
    if held:
        at = np.unique(np.concatenate(held))
        chunk = at >> np.uint64(_FILTER_CHUNK)
        names, begin = np.unique(chunk, return_index=True)
        low = (at & np.uint64((1 << _FILTER_CHUNK) - 1)).astype("<u4")
        blobs = [low[a:b].tobytes() for a, b in zip(begin, np.append(begin[1:], len(at)))]
        yield pa.RecordBatch.from_arrays([pa.array(names.astype(np.int32)), pa.array(blobs, pa.binary())], ["chunk", "places"])


def _filter_chunk(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
    bits = np.zeros(1 << _FILTER_CHUNK, np.uint8)
    for blob in rows["places"]:
        bits[np.frombuffer(blob, "<u4")] = 1
    return pd.DataFrame({"chunk": [key[0]], "bits": [np.packbits(bits).tobytes()]})


def _may_be_member(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """Rows of ``docs`` whose id may be among ``ids``: no such row is lost, few others stay."""
    parts = ids.mapInArrow(_filter_parts, "chunk int, places binary").groupBy("chunk").applyInPandas(_filter_chunk, "chunk int, bits binary")
    bits = bytearray(1 << (FILTER_BITS - 3))
    size = 1 << (_FILTER_CHUNK - 3)
    for r in parts.collect():  # at most 2 ** (FILTER_BITS - 3) bytes
        bits[r.chunk * size : (r.chunk + 1) * size] = r.bits
    sent = docs.sparkSession.sparkContext.broadcast(bytes(bits))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.frombuffer(sent.value, np.uint8)
        for batch in batches:
            known = batch.filter(batch.column("doc_id").is_valid())
            at = _places(known.column("doc_id").to_numpy(zero_copy_only=False))
            hit = (table[(at >> np.uint64(3)).astype(np.int64)] >> (7 - (at & np.uint64(7)).astype(np.uint8))) & 1
            yield known.filter(pa.array(hit.reshape(2, -1).all(axis=0)))

    return docs.mapInArrow(run, docs.schema)


# ---- splitting heavy regions -------------------------------------------------

_PART = "part string, fp long, n long, mult long, text string, size_class long, home long, block long, in_class long, in_cell long, in_a long, in_b long"


def _heavy(parts: DataFrame, limit: int) -> tuple[DataFrame, DataFrame | None]:
    """Parts within the limit, and the others (None if there are none) with their weight."""
    facts = [F.sum("n").alias("weight"), F.count(F.lit(1)).alias("members"), F.min("n").alias("least_n"), F.max("n").alias("most_n")]
    weight = parts.groupBy("part").agg(*facts).where((F.col("weight") > limit) | (F.col("members") > REGION_SETS))
    weight = scratch.materialize(weight, "heavy")
    if weight.isEmpty():
        return parts, None
    return parts.join(weight.select("part"), "part", "left_anti"), parts.join(weight, "part")


def _by_size(heavy: DataFrame, similarity: int) -> DataFrame:
    """Geometric classes of size; partners are in the same class or the next.  A part of sizes that all may be partners stays whole."""
    import math

    of = F.floor(F.log(F.col("n")) / F.lit(-math.log(similarity / 100)) + 1e-9).cast("long") if similarity < 100 else F.col("n")
    alike = 100 * F.col("least_n") >= similarity * F.col("most_n")
    classed = heavy.withColumn("size_class", F.when(alike, F.lit(-1)).otherwise(of))
    twice = classed.withColumn("in_class", F.explode(F.when(alike, F.array("size_class")).otherwise(F.array(F.col("size_class"), F.col("size_class") + 1))))
    return twice.withColumn("part", F.concat_ws("/", "part", F.col("in_class").cast("string"))).select(*_names())


def _names() -> list[str]:
    return [f.split(" ")[0] for f in _PART.split(", ")]


def _voronoi(heavy: DataFrame, k: int, similarity: int) -> DataFrame:
    """Cells around about PIVOTS documents of each part, with windows of twice the distance."""
    draw = F.pmod(F.xxhash64("fp", F.lit(7)), F.lit(1 << 30)) / float(1 << 30)
    pivots = heavy.where(draw < PIVOTS / F.col("members")).groupBy("part").agg(F.sort_array(F.collect_list(F.struct("fp", "text"))).alias("pivots"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache: dict[str, list[np.ndarray]] = {}
        for batch in batches:
            out = []
            for row in batch.to_pylist():
                centres = row.pop("pivots") or []
                if row["part"] not in cache:
                    cache.clear()
                    cache[row["part"]] = apart([shingles(p["text"], k) for p in centres], similarity)
                mine = shingles(row["text"], k)
                cells, home = cells_of(mine, cache[row["part"]], similarity)
                for cell in cells:
                    out.append(row | {"part": f"{row['part']}/v{cell}", "home": home, "in_cell": cell})
            yield pa.RecordBatch.from_pylist(out, schema=_arrow())

    joined = heavy.select(*_names()).join(pivots, "part", "left")
    return joined.mapInArrow(run, _PART)


def distance(a: np.ndarray, b: np.ndarray) -> float:
    common = len(np.intersect1d(a, b, assume_unique=True))
    return 1 - common / (len(a) + len(b) - common)


def apart(centres: list[np.ndarray], similarity: int) -> list[np.ndarray]:
    """Centres none of whose windows hold another: a dense group is not copied into a cell for each."""
    kept: list[np.ndarray] = []
    for c in centres:
        if all(distance(c, other) > (100 - similarity) / 50 for other in kept):
            kept.append(c)
    return kept


def cells_of(mine: np.ndarray, centres: list[np.ndarray], similarity: int) -> tuple[list[int], int]:
    """Cells of a set (the last is the land far from all centres) and its home.

    Two close sets meet in the later of their homes: both are in either's home, unless one set is
    far; then the other is far from all centres but for the distance, so it is in the last cell too.
    """
    far, reach = len(centres), (100 - similarity) / 100
    if not centres:
        return [far], far
    d = np.array([distance(mine, c) for c in centres])
    least = d.min()
    hair = 1e-9
    if least >= 1:
        return [far], far
    cells = np.flatnonzero(d <= least + 2 * reach + hair).tolist()
    # partners of far documents
    return cells + ([far] if least >= 1 - reach - hair else []), int(d.argmin())


def _arrow() -> pa.Schema:
    kinds = {"string": pa.string(), "long": pa.int64()}
    return pa.schema([(f.split(" ")[0], kinds[f.split(" ")[1]]) for f in _PART.split(", ")])


def _by_blocks(heavy: DataFrame, limit: int) -> DataFrame:
    """Every pair of blocks of a part; a block has half the limit at most, on average."""
    blocks = F.greatest(F.ceil(F.col("weight") * 2 / limit), F.ceil(F.col("members") * 2 / REGION_SETS)).cast("long")
    dealt = heavy.withColumn("_blocks", blocks).withColumn("block", F.pmod(F.xxhash64("fp", F.lit(11)), F.col("_blocks")))
    other = dealt.withColumn("_other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("_blocks") - 1)))
    paired = other.withColumn("in_a", F.least("block", "_other")).withColumn("in_b", F.greatest("block", "_other"))
    return paired.withColumn("part", F.concat_ws("/", "part", F.concat(F.lit("b"), "in_a"), F.col("in_b").cast("string"))).select(*_names())


def _split(parts: DataFrame, k: int, similarity: int, limit: int) -> tuple[DataFrame, bool]:
    """Parts of bounded weight whose joins together find every link; whether any was split."""
    light, heavy = _heavy(parts, limit)
    if heavy is None:
        return parts, False
    done = [light]
    for divide in (lambda h: _by_size(h, similarity), lambda h: _voronoi(h, k, similarity), lambda h: _by_blocks(h, limit)):
        smaller = scratch.materialize(divide(heavy), "parts")
        light, heavy = _heavy(smaller, limit)
        done.append(light)
        if heavy is None:
            break
    else:
        done.append(heavy.select(*_names()))  # blocks that came out a little heavier
    out = done[0].select(*_names())
    for d in done[1:]:
        out = out.unionByName(d.select(*_names()))
    return out, True


# ---- the join -----------------------------------------------------------------


def _text_hash() -> Column:
    return F.xxhash64(F.coalesce("text", F.lit("")))


def _labelled(docs: DataFrame, k: int, similarity: int, region_weight: int) -> DataFrame:
    """doc_id, text_hash, n_shingles of every row; and of rows with company component_id, first_hash and n_links.

    ``component_id`` and ``first_hash`` name the first row of the component: the smallest id, then the smallest hash.
    """
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long"), "text", _text_hash().alias("text_hash"))
    schema = "doc_id long, text_hash long, n long, fp long, chunk int, counts binary"
    counted = scratch.materialize(docs.mapInArrow(trimmed(_sets_and_counts(k)), schema), "sets")
    rows = counted.where("chunk IS NULL").select("doc_id", "text_hash", F.col("n").alias("n_shingles"), "fp")
    classes = rows.where("fp IS NOT NULL AND doc_id IS NOT NULL").groupBy("fp").agg(
        F.min(F.struct("doc_id", "text_hash")).alias("first"), F.count(F.lit(1)).alias("mult"), F.first("n_shingles").alias("n")
    )
    classes = scratch.materialize(classes.select("fp", F.col("first.doc_id").alias("least_id"), F.col("first.text_hash").alias("least_hash"), "mult", "n"), "classes")
    total = int(classes.agg(F.sum("n")).first()[0] or 0)

    # windows and coarse regions
    sketch = spark.sparkContext.broadcast(b"".join(part.tobytes() for part in _sketch(counted)))
    buckets = max(1, -(-total * (100 - similarity) // 100 // ENTRIES), spark.sparkContext.defaultParallelism)
    named = docs.where("doc_id IS NOT NULL").select("text")
    sent = named.mapInArrow(trimmed(_windows(k, similarity, buckets, sketch)), "bucket int, regions binary, entries binary, owners binary, sizes binary")
    edges = sent.groupBy("bucket").applyInPandas(_chains(similarity), "src long, dst long")
    coarse = contract(edges)
    sketch.unpersist()  # the regions are tables now

    # texts of the members, then exact joins
    members = coarse.join(classes, F.col("vid") == F.col("fp")).select(F.col("cid").cast("string").alias("part"), "fp", "n", "mult", "least_id", "least_hash")
    members = scratch.materialize(members, "members")
    likely = _may_be_member(docs, members.select("least_id"))
    texts = likely.join(members.hint("merge"), (likely.doc_id == members.least_id) & (likely.text_hash == members.least_hash)).select(
        "part", "fp", "n", "mult", "text", *[F.lit(-1).cast("long").alias(c) for c in ("size_class", "home", "block", "in_class", "in_cell", "in_a", "in_b")]
    )
    texts = scratch.materialize(texts, "members-text")
    parts, was_split = _split(texts, k, similarity, region_weight)
    weight = int(members.agg(F.sum("n")).first()[0] or 0)
    tasks = max(spark.sparkContext.defaultParallelism, -(-weight // region_weight))
    joined = parts.repartition(tasks, "part").sortWithinPartitions("part").mapInArrow(trimmed(_join_regions(k, similarity)), "fp long, root long, links long")
    joined = scratch.materialize(joined, "joined")

    # labels of classes
    found = joined.groupBy("fp").agg(F.min("root").alias("root"), F.sum("links").alias("links"))
    if was_split:  # a class may be in several parts
        across = contract(joined.where("fp <> root").select(F.col("fp").alias("src"), F.col("root").alias("dst")))
        found = found.drop("root").join(across, F.col("fp") == F.col("vid"), "left").select("fp", F.coalesce("cid", "fp").alias("root"), "links")
    known = classes.join(found, "fp", "left").where("mult > 1 OR root IS NOT NULL").select(
        "fp", F.struct("least_id", "least_hash").alias("own"), F.coalesce("root", "fp").alias("root"), (F.coalesce("links", F.lit(0)) + F.col("mult") - 1).alias("n_links")
    )
    known = scratch.materialize(known, "known")
    first = known.groupBy("root").agg(F.min("own").alias("first"))
    labels = known.join(first, "root").select("fp", F.col("first.least_id").alias("component_id"), F.col("first.least_hash").alias("first_hash"), "n_links")
    return rows.join(scratch.materialize(labels, "labels"), "fp", "left").select(
        "doc_id", "text_hash", "n_shingles", *[F.when(F.col("doc_id").isNotNull(), F.col(c)).alias(c) for c in ("component_id", "first_hash", "n_links")]
    )


def components(docs: DataFrame, k: int = SHINGLE, similarity: int = SIMILARITY, region_weight: int = REGION_WEIGHT) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest id reachable by links) and n_links of every row of ``docs``."""
    found = _labelled(docs, k, similarity, region_weight)
    return found.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))


def keep_one(docs: DataFrame, k: int = SHINGLE, similarity: int = SIMILARITY) -> DataFrame:
    """``docs`` with one row of each component: of the rows of the smallest id one with the smallest text hash.

    Rows are told apart by id and text: where an id has several texts, each follows its own component.
    Rows without an id or a word link with nothing and stay, every one.
    """
    own = docs.select("*", _text_hash().alias("_text_hash"))
    found = _labelled(docs, k, similarity, REGION_WEIGHT).where("component_id IS NOT NULL")
    first = (F.col("doc_id") == F.col("component_id")) & (F.col("text_hash") == F.col("first_hash"))
    judged = found.groupBy("doc_id", "text_hash").agg(F.max(first).alias("_first"), F.count(F.lit(1)).alias("_rows"))
    # rows that go, and rows of which all but one go
    judged = judged.where("NOT _first OR _rows > 1").select(F.col("doc_id").alias("_doc"), F.col("text_hash").alias("_hash"), "_first")
    judged = scratch.materialize(judged, "judged")
    marks = F.broadcast(judged) if judged.count() <= BROADCAST_ROWS else judged
    joined = own.join(marks, (F.col("doc_id") == F.col("_doc")) & (F.col("_text_hash") == F.col("_hash")), "left")
    kept = joined.where("_first IS NULL").select(*docs.columns)
    if judged.where("_first").isEmpty():
        return kept
    repeated = joined.where("_first").dropDuplicates(["_doc", "_hash"])
    return kept.unionByName(repeated.select(*docs.columns))


ORACLE_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (
  SELECT DISTINCT doc_id, list_aggregate(ws[i : i + 2], 'string_agg', ' ') AS g
  FROM w, unnest(generate_series(1, greatest(1, len(ws) - 2))) AS t(i) WHERE len(ws) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
pairs AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
links AS (
  SELECT x, y FROM pairs JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * c >= 90 * (p.n + q.n - c)),
r(v, c) AS (
  SELECT doc_id, doc_id FROM documents
  UNION SELECT y, c FROM r JOIN links ON x = v)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, m.component_id, (SELECT count(*) FROM links WHERE x = d.doc_id)::BIGINT AS n_links
FROM documents d LEFT JOIN n USING (doc_id) JOIN (SELECT v AS doc_id, min(c) AS component_id FROM r GROUP BY v) m USING (doc_id)"""
