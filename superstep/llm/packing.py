"""Best-fit packing with conflicts.

A bin holds pieces of documents up to ``CAPACITY`` tokens.  No bin holds two
documents of one duplicate cluster, nor more than ``PER_SOURCE`` documents of
one source.  Bins are ordered by the room that is left.  For each piece, from
the longest to the shortest, the search starts at the piece's own length and
goes on through its successors until it meets the tightest compatible bin.

Bins carry bitmaps: one bit for each source that is full in the bin, one for
each duplicate cluster present.  Each level of room keeps the conjunction of
its bins' bitmaps, so a level all of whose bins conflict is passed over at
once, and none is ever left out.

A duplicate cluster is, unless the caller names a column of cluster ids (as of
near copies, see ``jaccard_join``), the set of exact copies, white space aside;
near copies then do not conflict.

Documents are dealt to packing tasks by a hash of id, length and cluster, about
``TASK_ROWS`` rows to each, so a source or cluster that holds a third of all
rows is dealt over all tasks.  Only ids, lengths, source and the cluster's
hash are shuffled.  A document longer than a bin is cut into pieces of full
length and a rest; pieces of one document may not meet in a bin either.

Defined results: a null text has length 0 and goes to a bin like others (an
empty piece); a text longer than a bin fills several; a null source or cluster
conflicts with nothing; documents of
equal length are taken in the order of their id; repeated rows are packed each
for itself (and never together, being copies); an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations


import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CAPACITY = 8192
PER_SOURCE = 4
#: Rows that one packing task should get.
TASK_ROWS = 5_000

RESULT = "doc_id long, piece int, n_tokens long, task int, bin long, position int, start long, source string"


def length(text: Column) -> Column:
    """Byte-level tokens: the UTF-8 bytes and an end token."""
    return F.when(text.isNull(), F.lit(0)).otherwise(F.octet_length(text) + 1).cast("long")


def cluster(text: Column) -> Column:
    """Exact copies, white space aside."""
    return F.xxhash64(F.regexp_replace(text, r"[\x20\x09-\x0D]+", " "))


class Bins:
    """Open bins by room left."""

    def __init__(self, capacity: int, per_source: int, bits: int):
        self.capacity, self.per_source = capacity, per_source
        words = max(1, -(-bits // 64))
        self.levels: list[list[int]] = [[] for _ in range(capacity + 1)]
        self.open = np.zeros(capacity + 1, dtype=bool)
        self.common = np.zeros((words, capacity + 1), dtype=np.uint64)  # bits that all bins of a level have
        self.masks: list[int] = []
        self.room: list[int] = []
        self.count: list[int] = []
        self.of_source: list[dict[int, int]] = []

    def _refresh(self, level: int) -> None:
        bins = self.levels[level]
        self.open[level] = bool(bins)
        if bins:
            mask = self.masks[bins[0]]
            for b in bins[1:]:
                mask &= self.masks[b]
                if not mask:
                    break
            for w in range(len(self.common)):
                self.common[w, level] = mask >> (64 * w) & 0xFFFFFFFFFFFFFFFF

    def find(self, size: int, wanted: list[int]) -> int | None:
        """The bin with the least room of at least ``size`` that has none of the wanted bits; among those, the oldest."""
        free = self.open[size:].copy()
        for bit in wanted:
            free &= (self.common[bit >> 6, size:] >> np.uint64(bit & 63)) & np.uint64(1) == 0
        mask = sum(1 << b for b in wanted)
        for level in (np.flatnonzero(free) + size).tolist():
            # no bit is on all bins of the level, yet two bits may block all of them
            for b in self.levels[level]:
                if not self.masks[b] & mask:
                    return b
        return None

    def put(self, size: int, source: int | None, exclusive: list[int]) -> tuple[int, int, int]:
        """Place a piece; its bin, position and start."""
        wanted = exclusive if source is None else [source, *exclusive]
        b = self.find(size, wanted)
        if b is None:
            b = len(self.room)
            self.room.append(self.capacity)
            self.masks.append(0)
            self.count.append(0)
            self.of_source.append({})
        else:
            self.levels[self.room[b]].remove(b)
            self._refresh(self.room[b])
        start, position = self.capacity - self.room[b], self.count[b]
        self.room[b] -= size
        self.count[b] += 1
        if source is not None:
            self.of_source[b][source] = self.of_source[b].get(source, 0) + 1
            if self.of_source[b][source] >= self.per_source:
                self.masks[b] |= 1 << source
        for bit in exclusive:
            self.masks[b] |= 1 << bit
        level = self.levels[self.room[b]]
        level.append(b)
        level.sort()
        self._refresh(self.room[b])
        return b, position, start


def pack(rows: pd.DataFrame, capacity: int = CAPACITY, per_source: int = PER_SOURCE) -> pd.DataFrame:
    """Pack the rows (doc_id, n_tokens, source, cluster) of one task."""
    rows = rows.sort_values(["doc_id", "n_tokens"], kind="stable", na_position="first").reset_index(drop=True)
    sources = {s: k for k, s in enumerate(sorted(rows["source"].dropna().unique()))}
    repeated = rows["cluster"].dropna().value_counts()
    # only a cluster with two rows here, or a document with two pieces, can conflict
    clusters = {c: len(sources) + k for k, c in enumerate(sorted(repeated.index[repeated > 1]))}
    bits = len(sources) + len(clusters)
    pieces = []
    for at, (doc, size, source, cluster_) in enumerate(rows[["doc_id", "n_tokens", "source", "cluster"]].itertuples(index=False, name=None)):
        exclusive = [] if pd.isna(cluster_) or cluster_ not in clusters else [clusters[cluster_]]
        size = int(size)
        parts = [capacity] * (size // capacity) + ([size % capacity] if size % capacity or not size else [])
        # full pieces fill a bin by themselves, so the pieces of a document never meet unless one is empty
        for k, part in enumerate(parts):
            pieces.append((-part, at, k, None if pd.isna(doc) else int(doc), None if source is None or pd.isna(source) else source, exclusive))
    pieces.sort(key=lambda p: p[:3])
    bins, out = Bins(capacity, per_source, bits), []
    for negative, at, k, doc, source, exclusive in pieces:
        b, position, start = bins.put(-negative, None if source is None else sources[source], exclusive)
        out.append((doc, k, -negative, b, position, start, source))
    found = pd.DataFrame(out, columns=["doc_id", "piece", "n_tokens", "bin", "position", "start", "source"])
    found["doc_id"] = found["doc_id"].astype("Int64")
    return found


def best_fit(docs: DataFrame, capacity: int = CAPACITY, per_source: int = PER_SOURCE, task_rows: int = TASK_ROWS, clusters: str | None = None) -> DataFrame:
    """Every piece of ``docs`` (doc_id, text, source) with its task, bin, position in the bin and start.

    ``clusters`` names a column of duplicate cluster ids.
    """
    tasks = max(1, -(-docs.count() // task_rows))
    copies = F.xxhash64(F.col(clusters)) if clusters else cluster(F.col("text"))
    copies = F.when(F.col(clusters).isNotNull(), copies) if clusters else copies
    slim = docs.select(
        F.col("doc_id").cast("long"),
        length(F.col("text")).alias("n_tokens"),
        F.col("source").cast("string"),
        copies.alias("cluster"),
        F.pmod(F.xxhash64(F.col("doc_id"), length(F.col("text")), copies, F.lit(29)), F.lit(tasks)).cast("int").alias("task"),
    )

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        found = pack(rows, capacity, per_source)
        found["task"] = key[0]
        return found[["doc_id", "piece", "n_tokens", "task", "bin", "position", "start", "source"]]

    return slim.groupBy("task").applyInPandas(run, RESULT)


def report(packed: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """One row: bins, pieces, tokens and the share of room used."""
    bins = packed.groupBy("task", "bin").agg(F.sum("n_tokens").alias("used"), F.count(F.lit(1)).alias("pieces"))
    return bins.agg(
        F.count(F.lit(1)).alias("bins"),
        F.sum("pieces").alias("pieces"),
        F.sum("used").alias("tokens"),
        (F.sum("used") / (F.count(F.lit(1)) * capacity)).alias("fill"),
    )
