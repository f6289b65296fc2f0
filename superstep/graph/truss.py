"""K-truss of documents that share lines: peeled by pairs of classes, without listing triangles or pairs of copies.

All links between the documents of two classes (``twins``) are in equally many
triangles, so they stay or fall together.  Documents on a line of k or more are
a clique of that size, whose links never fall; only pairs of classes that meet
on rarer lines can, and there are at most about k^2 / 2 of those a line.  Such
pairs are judged block by block from rows of the adjacency; what is left is
counted as in ``twins.corners`` and expanded to documents at the end, in even
parts.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from .. import scratch
from ..catalog import partitions_for
from .twins import BLOCK, COLUMNS, Twins, _incidence, twins

#: Kinds of rows that a block gets: a class on a line, a pair that may fall, a pair that fell.
ON_LINE, ASKED, FELL = 0, 1, 2

#: Documents of a class that are expanded at a time.
CHUNK = 256


class _Block:
    """The classes near a block, by number, and rows of their adjacency without the pairs that fell."""

    def __init__(self, rows: pd.DataFrame):
        import numpy as np

        kind, pos, other = (rows[c].to_numpy() for c in ("kind", "pos", "other"))
        here = kind == ON_LINE
        self.at, row = np.unique(pos[here], return_inverse=True)
        self.m, self.cls = np.zeros(len(self.at), dtype=np.int64), np.zeros(len(self.at), dtype=np.int64)
        self.m[row], self.cls[row] = rows["m"].to_numpy()[here], rows["cls"].to_numpy()[here]
        line = np.unique(other[here], return_inverse=True)[1]
        self.often = np.zeros(line.max() + 1, dtype=bool)
        self.often[line] = rows["often"].to_numpy()[here]
        self.by_line = [row[k] for k in np.split(np.argsort(line, kind="stable"), np.cumsum(np.bincount(line))[:-1])]
        self.by_row = [line[k] for k in np.split(np.argsort(row, kind="stable"), np.cumsum(np.bincount(row))[:-1])]
        self.inner = self.m > 1  # documents of the class are linked to each other
        self.inner_often = self.inner & np.array([self.often[h].any() for h in self.by_row])
        self.fallen: dict[int, list[int]] = {}
        fell = (kind == FELL) & np.isin(pos, self.at) & np.isin(other, self.at)
        self.drop(np.searchsorted(self.at, pos[fell]), np.searchsorted(self.at, other[fell]))
        asked = kind == ASKED
        self.a, self.b = np.searchsorted(self.at, pos[asked]), np.searchsorted(self.at, other[asked])

    def drop(self, a, b) -> None:
        for x, y in zip(a.tolist(), b.tolist()):
            if x == y:
                self.inner[x] = False
            else:
                self.fallen.setdefault(x, []).append(y)
                self.fallen.setdefault(y, []).append(x)

    def adjacent(self, chosen, often: bool = False):
        """Rows of the adjacency, by frequent lines alone if ``often``; no class is its own neighbour."""
        import numpy as np

        out = np.zeros((len(chosen), len(self.at)), dtype=bool)
        for k, r in enumerate(chosen.tolist()):
            for h in self.by_row[r]:
                if self.often[h] or not often:
                    out[k, self.by_line[h]] = True
            if not often and r in self.fallen:
                out[k, self.fallen[r]] = False
            out[k, r] = False
        return out

    def supports(self, a, b, often: bool = False):
        """Triangles over a link between a document of each ``a`` and another of each ``b``; other links by frequent lines alone if ``often``."""
        import numpy as np

        out, order = np.zeros(len(a), dtype=np.int64), np.lexsort((b, a))
        for s in range(0, len(a), BLOCK):
            k = order[s : s + BLOCK]
            (ours, i), (theirs, j) = np.unique(a[k], return_inverse=True), np.unique(b[k], return_inverse=True)
            both = self.adjacent(ours, often)[i]
            both &= self.adjacent(theirs, often)[j]
            out[k] = both @ self.m
        inner = self.inner_often if often else self.inner
        third = (self.m[a] - 1) * inner[a] + (self.m[b] - 1) * inner[b]  # of one of the two classes
        return out + np.where(a == b, self.m[a] - 2, third)


def _fall(need: int):
    """Of the pairs asked of a block: those that fall (and bring others of the block down), and those that may yet."""

    def judge(key: tuple[Any, ...], batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import numpy as np

        block = _Block(pd.concat(list(batches), ignore_index=True))
        a, b = block.a, block.b
        open_ = block.supports(a, b, often=True) < need  # the others are held by links that never fall
        a, b = a[open_], b[open_]
        while True:
            falls = block.supports(a, b) < need
            yield pd.DataFrame({"a": block.at[a[falls]], "b": block.at[b[falls]], "falls": True})
            block.drop(a[falls], b[falls])
            a, b = a[~falls], b[~falls]
            if not falls.any():
                break
        yield pd.DataFrame({"a": block.at[a], "b": block.at[b], "falls": np.zeros(len(a), dtype=bool)})

    return judge


def _count(key: tuple[Any, ...], batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Linked pairs of a block's classes and later ones (or the same), with the triangles over each link."""
    import numpy as np

    block = _Block(pd.concat(list(batches), ignore_index=True))
    at, m, cls, inner = block.at, block.m, block.cls, block.inner
    rows_of = lambda x, y, sup: pd.DataFrame({"a": cls[x], "ma": m[x], "b": cls[y], "mb": m[y], "sup": sup})
    exact = np.float32 if m.sum() < 1 << 24 else np.float64  # sums of whole numbers below stay exact
    own = np.flatnonzero(at // BLOCK == key[0])
    mine = block.adjacent(own)
    among = np.flatnonzero(inner[own])
    x = own[among]
    yield rows_of(x, x, mine[among] @ m + m[x] - 2)
    for s in range(int(own[0]), len(at), BLOCK):
        part = np.arange(s, min(s + BLOCK, len(at)))
        asked = np.flatnonzero(mine[:, part].any(axis=1))
        if not len(asked):
            continue
        theirs, ours = block.adjacent(part), mine[asked]
        columns = np.flatnonzero(ours.any(axis=0) & theirs.any(axis=0))
        common = np.zeros((len(asked), len(part)), dtype=np.float64)
        for q in range(0, len(columns), COLUMNS):
            c = columns[q : q + COLUMNS]
            common += (ours[:, c].astype(exact) * m[c].astype(exact)) @ theirs[:, c].astype(exact).T
        i, j = np.nonzero(ours[:, part] & (part[None, :] > own[asked][:, None]))
        x, y = own[asked[i]], part[j]
        yield rows_of(x, y, common[i, j].astype(np.int64) + (m[x] - 1) * inner[x] + (m[y] - 1) * inner[y])


def _expanded(pairs: DataFrame, found: Twins, links: int) -> DataFrame:
    """(src, dst, sup) for all documents of linked classes: those of the smaller class travel with the pair, to parts of the larger one.

    A class of one document has that document's id, so its pairs travel without a lookup, and those of two such classes not at all.
    """
    n = partitions_for(links)
    chunk = F.pmod(F.xxhash64("vid"), F.ceil(F.col("m") / CHUNK))
    chunks = found.members.join(found.classes.where("m > 1"), "cls").groupBy("cls", chunk.alias("chunk")).agg(F.collect_list("vid").alias("vids"))
    chunks = scratch.materialize(chunks, "chunks")
    few = lambda side: chunks.select(F.col("cls").alias(f"_{side}"), F.col("chunk").alias(f"_{side}n"), F.col("vids").alias(side)).hint("shuffle_hash")
    zero, less = F.lit(0).cast("long"), F.col("ma") <= F.col("mb")
    end = lambda p, q: F.when(less, F.col(p)).otherwise(F.col(q))
    turned = pairs.select(end("a", "b").alias("x"), end("ma", "mb").alias("mx"), end("b", "a").alias("y"), end("mb", "ma").alias("my"), "sup")
    parts = lambda m, first=zero: F.explode(F.sequence(first, F.ceil(F.col(m) / CHUNK) - 1))

    def met(rows: DataFrame) -> DataFrame:
        return rows.repartition(n, "y", "j").join(few("vs"), (F.col("y") == F.col("_vs")) & (F.col("j") == F.col("_vsn")))

    neither = turned.where("my = 1").select(F.col("x").alias("u"), F.col("y").alias("v"), "sup")
    one = met(turned.where("mx = 1 AND my > 1").select(F.col("x").alias("u"), "y", parts("my").alias("j"), "sup"))
    one = one.select("u", F.explode("vs").alias("v"), "sup")
    both = turned.where("mx > 1").select("x", "y", "my", "sup", parts("mx").alias("i"))
    both = both.join(few("us"), (F.col("x") == F.col("_us")) & (F.col("i") == F.col("_usn")))
    same = F.col("x") == F.col("y")
    both = both.select("x", "i", "us", "y", "sup", parts("my", F.when(same, F.col("i")).otherwise(zero)).alias("j"))
    both = met(both.select("us", "y", "j", "sup", (same & (F.col("i") == F.col("j"))).alias("once")))  # once: both ways round in the same part of a class
    both = both.select("once", F.explode("us").alias("u"), "vs", "sup").select("once", "u", F.explode("vs").alias("v"), "sup").where("NOT once OR u < v")
    out = neither.unionByName(one).unionByName(both.drop("once"))
    return out.select(F.least("u", "v").alias("src"), F.greatest("u", "v").alias("dst"), "sup")


def k_truss(shared: DataFrame, k: int) -> DataFrame:
    """(src, dst, sup), as ``dense.k_truss`` of the graph of all pairs."""
    found, need = twins(shared), k - 2
    rows = _incidence(found)
    often = rows.groupBy(F.col("line_id").alias("_l")).agg((F.sum("m") >= k).alias("often"))
    rows = scratch.materialize(rows.join(often, F.col("line_id") == F.col("_l")).select("cls", "m", "pos", "line_id", "block", "often"), "lines-of-classes")
    meets = rows.select("block", F.col("line_id").alias("_line")).distinct()
    met = rows.select("pos", "line_id").join(meets, F.col("line_id") == F.col("_line")).select("block", F.col("pos").alias("_pos")).distinct()
    met = scratch.materialize(met, "met")
    near = met.join(rows.drop("block"), F.col("pos") == F.col("_pos"))
    near = scratch.materialize(near.select("block", F.lit(ON_LINE).alias("kind"), "pos", F.col("line_id").alias("other"), "cls", "m", "often"), "near")

    def told(kind: int, pairs: DataFrame) -> DataFrame:
        return pairs.select("block", F.lit(kind).alias("kind"), F.col("a").alias("pos"), F.col("b").alias("other"), *[F.lit(0).cast("long").alias(c) for c in ("cls", "m")], F.lit(False).alias("often"))

    rare = rows.where("NOT often")
    other = rare.select(F.col("line_id").alias("_line"), F.col("pos").alias("b"))
    open_ = rare.join(other, F.col("line_id") == F.col("_line")).where("pos < b OR (pos = b AND m > 1)").select(F.col("pos").alias("a"), "b").distinct()
    spark, paths = shared.sparkSession, []

    def fallen() -> DataFrame:
        """Pairs that fell in any round, sent to the blocks that one of their classes is near."""
        fell = spark.read.schema("a long, b long, falls boolean").parquet(*paths).where("falls")
        return told(FELL, fell.join(met, F.col("a") == F.col("_pos")))

    while True:
        asked = open_.select(F.floor(F.col("a") / BLOCK).alias("block"), "a", "b")
        blocks = F.broadcast(asked.select("block").distinct())
        sent = (near.unionByName(fallen()) if paths else near).join(blocks, "block", "left_semi").unionByName(told(ASKED, asked))
        seen, path = Observation(), scratch.fresh(spark, "judged")
        judged = sent.groupBy("block").applyInPandas(_fall(need), "a long, b long, falls boolean")
        judged = judged.observe(seen, F.count_if("falls").alias("fell"), F.count_if(~F.col("falls")).alias("open"))
        judged = scratch.materialize(judged, path=path)
        if seen.get["fell"]:
            paths.append(path)
        if not seen.get["fell"] or not seen.get["open"]:
            break
        open_ = judged.where("NOT falls").select("a", "b")
    left = near.unionByName(fallen()) if paths else near
    pairs = left.groupBy("block").applyInPandas(_count, "a long, ma long, b long, mb long, sup long")
    seen = Observation()
    pairs = scratch.materialize(pairs.observe(seen, F.sum(F.col("ma") * F.col("mb")).alias("links")), "truss")
    return _expanded(pairs, found, seen.get["links"] or 0)
