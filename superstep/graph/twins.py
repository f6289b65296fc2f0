"""Documents with the same shared lines as one vertex with a weight: triangles of copies without listing them.

Two documents that share their whole set of repeated lines have the same
neighbours and are neighbours of each other, so every count of one holds for
the other.  A *class* is such a set; its weight is its number of documents.
What is left is counted by blocks of classes in order of their most frequent
line: a task gets one block, all classes that share a line with it and their
lines, and multiplies rows of the adjacency, so that neither pairs nor
triangles are ever shuffled or written.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import scratch
from ..iterate.bulk import Context, bulk_iterate
from ..iterate.convergence import Unchanged
from ..iterate.driver import RoundLog
from .build import dense_ids, symmetrize

#: Classes of a block, and columns that are multiplied at a time.
BLOCK = 512
COLUMNS = 4096


@dataclass
class Twins:
    members: DataFrame  # vid, cls: documents with a line that another one has
    classes: DataFrame  # cls, m
    lines: DataFrame  # cls, line


def lines_of(docs: DataFrame, least: int = 40) -> DataFrame:
    """(vid, line): the distinct trimmed lines of at least so many characters that several documents have, as 128 bits of a hash."""
    lines = docs.select(F.col("doc_id").alias("vid"), F.explode(F.split("text", "\n")).alias("line")).select("vid", F.trim("line").alias("line"))
    keys = lines.where(F.length("line") >= least).select("vid", F.unhex(F.substring(F.sha2(F.encode("line", "utf-8"), 256), 1, 32)).alias("line")).distinct()
    keys = scratch.materialize(keys, "lines")
    several = keys.groupBy("line").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1").select("line")
    return scratch.materialize(keys.join(several, "line").select("vid", "line"), "shared-lines")


def twins(shared: DataFrame) -> Twins:
    sets = shared.groupBy("vid").agg(F.sort_array(F.collect_list("line")).alias("lines"))
    found = sets.groupBy("lines").agg(F.min("vid").alias("cls"), F.count(F.lit(1)).alias("m"), F.collect_list("vid").alias("vids"))
    found = scratch.materialize(found, "classes")
    return Twins(
        found.select(F.explode("vids").alias("vid"), "cls"), found.select("cls", "m"), found.select("cls", F.explode("lines").alias("line"))
    )


def _count(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
    """Degree and triangles of one document of each class of a block."""
    import numpy as np

    at, row = np.unique(rows["pos"].to_numpy(), return_inverse=True)
    m = np.zeros(len(at), dtype=np.int64)
    m[row] = rows["m"].to_numpy()
    cls = np.zeros(len(at), dtype=np.int64)
    cls[row] = rows["cls"].to_numpy()
    line = np.unique(rows["line_id"].to_numpy(), return_inverse=True)[1]
    by_line = [row[k] for k in np.split(np.argsort(line, kind="stable"), np.cumsum(np.bincount(line))[:-1])]
    by_row = [line[k] for k in np.split(np.argsort(row, kind="stable"), np.cumsum(np.bincount(row))[:-1])]

    def adjacent(chosen):
        out = np.zeros((len(chosen), len(at)), dtype=bool)
        for k, r in enumerate(chosen):
            for h in by_row[r]:
                out[k, by_line[h]] = True
            out[k, r] = False
        return out

    exact = np.float32 if m.sum() < 1 << 24 else np.float64  # sums of whole numbers below stay exact
    own = np.flatnonzero(at // BLOCK == key[0])
    mine = adjacent(own)
    across = np.zeros(len(own), dtype=np.int64)  # twice the pairs of neighbours of two other classes that are neighbours
    for a in range(0, len(at), BLOCK):
        part = np.arange(a, min(a + BLOCK, len(at)))
        asked = np.flatnonzero(mine[:, part].any(axis=1))
        if not len(asked):
            continue
        theirs, ours = adjacent(part), mine[asked]
        columns = np.flatnonzero(ours.any(axis=0) & theirs.any(axis=0))
        common = np.zeros((len(asked), len(part)), dtype=np.float64)
        for q in range(0, len(columns), COLUMNS):
            c = columns[q : q + COLUMNS]
            common += (ours[:, c].astype(exact) * m[c].astype(exact)) @ theirs[:, c].astype(exact).T
        across[asked] += np.where(ours[:, part], common, 0).astype(np.int64) @ m[part]
    near, squares, n = mine @ m, mine @ (m * m), m[own]
    triangles = (n - 1) * (n - 2) // 2 + (n - 1) * near + (squares - near) // 2 + across // 2
    return pd.DataFrame({"cls": cls[own], "m": n, "deg": near + n - 1, "triangles": triangles})


def _incidence(found: Twins) -> DataFrame:
    """(cls, m, pos, line_id, block): classes and lines by number, classes in order of their most frequent line."""
    often = found.lines.groupBy("line").agg(F.count(F.lit(1)).alias("n"))
    top = found.lines.join(often, "line").groupBy("cls").agg(F.max(F.struct("n", "line")).alias("top"))
    placed = dense_ids(top.join(found.classes, "cls").select((-F.col("top.n")).alias("rank"), F.col("top.line").alias("line"), "cls", "m"), "rank", "line", "cls")
    named = dense_ids(often.select("line"), "line").select("line", F.col("dense").alias("line_id"))
    rows = found.lines.join(placed.select("cls", "m", F.col("dense").alias("pos")), "cls").join(named, "line")
    return scratch.materialize(rows.select("cls", "m", "pos", "line_id", F.floor(F.col("pos") / BLOCK).alias("block")), "incidence")


def corners(found: Twins) -> DataFrame:
    """(cls, m, deg, triangles): neighbours and triangles of each document of a class."""
    rows = _incidence(found)
    meets = rows.select("block", F.col("line_id").alias("_line")).distinct()
    met = rows.select("pos", "line_id").join(meets, F.col("line_id") == F.col("_line")).select("block", F.col("pos").alias("_pos")).distinct()
    sent = met.join(rows.select("cls", "m", "pos", "line_id"), F.col("pos") == F.col("_pos")).select("block", "cls", "m", "pos", "line_id")
    return scratch.materialize(sent.groupBy("block").applyInPandas(_count, "cls long, m long, deg long, triangles long"), "corners")


def _degrees(rows: pd.DataFrame) -> pd.DataFrame:
    """Neighbours of one document of each class of a block: the union of its lines' classes, itself less one."""
    import numpy as np

    cls, row = np.unique(rows["cls"].to_numpy(), return_inverse=True)
    m = np.zeros(len(cls), dtype=np.int64)
    m[row] = rows["m"].to_numpy()
    line = np.unique(rows["line_id"].to_numpy(), return_inverse=True)[1]
    by_line = [row[k] for k in np.split(np.argsort(line, kind="stable"), np.cumsum(np.bincount(line))[:-1])]
    mine = np.flatnonzero(rows["own"].to_numpy())
    mine = mine[np.argsort(row[mine], kind="stable")]
    own, first = np.unique(row[mine], return_index=True)
    deg = [int(m[np.unique(np.concatenate([by_line[h] for h in line[k]]))].sum()) - 1 for k in np.split(mine, first[1:])] if len(mine) else []
    return pd.DataFrame({"_v": cls[own], "_d": np.array(deg, dtype=np.int64)})


def _near(found: Twins) -> DataFrame:
    """(part, _cls, line_id, own): for each block the classes on its classes' lines, ``own`` those of the block."""
    rows = _incidence(found)
    meets = rows.select(F.col("block").alias("_block"), F.col("line_id").alias("_line")).distinct()
    near = rows.join(meets, F.col("line_id") == F.col("_line"))
    return scratch.materialize(near.select(F.col("_block").alias("part"), F.col("cls").alias("_cls"), "line_id", (F.col("block") == F.col("_block")).alias("own")), "near")


def degrees_among(found: Twins) -> Callable[[DataFrame], DataFrame]:
    """A function of the classes that are left (vid, m) to the neighbours that a document of each has among them (_v, _d)."""
    near = _near(found)

    def of(alive: DataFrame) -> DataFrame:
        left = near.join(alive.select(F.col("vid").alias("cls"), "m"), F.col("_cls") == F.col("cls"))
        return left.select("part", "cls", "m", "line_id", "own").groupBy("part").applyInPandas(_degrees, "_v long, _d long")

    return of


def densest(vertices: DataFrame, shared: DataFrame, eps: float = 0.1) -> tuple[DataFrame, RoundLog]:
    """``dense.densest_subgraph`` of the graph of all pairs: documents of one class have one degree and fall together."""
    from ..algorithms.dense import densest_subgraph

    found = twins(shared)
    member = found.members.select(F.col("vid").alias("_v"), "cls")
    alone = vertices.join(member, F.col("vid") == F.col("_v"), "left_anti").select("vid", F.lit(1).cast("long").alias("m"))
    start = scratch.materialize(found.classes.select(F.col("cls").alias("vid"), "m").unionByName(alone), "weighted")
    kept, _, log = densest_subgraph(start, None, eps, degrees_among=degrees_among(found))
    copies = member.join(kept, F.col("cls") == F.col("vid")).select(F.col("_v").alias("vid"))
    return kept.join(found.classes, F.col("vid") == F.col("cls"), "left_anti").unionByName(copies), log


def _votes(near: pd.DataFrame, labels: pd.DataFrame) -> pd.DataFrame:
    """The two most frequent labels on the lines of each class of a block, lower ones first of equally many."""
    import numpy as np

    cls, row = np.unique(near["_cls"].to_numpy(), return_inverse=True)
    line = np.unique(near["line_id"].to_numpy(), return_inverse=True)[1]
    by_line = [row[k] for k in np.split(np.argsort(line, kind="stable"), np.cumsum(np.bincount(line))[:-1])]
    mine = np.flatnonzero(near["own"].to_numpy())
    mine = mine[np.argsort(row[mine], kind="stable")]
    own, first = np.unique(row[mine], return_index=True)
    names, label = np.unique(labels["label"].to_numpy(), return_inverse=True)
    at = np.searchsorted(cls, labels["cls"].to_numpy())
    order = np.argsort(at, kind="stable")
    label, n, begin = label[order], labels["n"].to_numpy()[order], np.searchsorted(at[order], np.arange(len(cls) + 1))
    out = []
    for c, k in zip(cls[own], np.split(mine, first[1:]) if len(mine) else []):
        who = np.unique(np.concatenate([by_line[h] for h in line[k]]))
        spans = [slice(begin[w], begin[w + 1]) for w in who]
        votes = np.bincount(np.concatenate([label[x] for x in spans]), np.concatenate([n[x] for x in spans]), len(names)).astype(np.int64)
        a = int(votes.argmax())  # the first, so the lowest, of several
        best = int(votes[a])
        votes[a] = 0
        b = int(votes.argmax())
        out.append((int(c), int(names[a]), best, int(names[b]), int(votes[b])))
    return pd.DataFrame(out, columns=["_c", "l1", "n1", "l2", "n2"]).astype("int64")


def label_propagation(vertices: DataFrame, shared: DataFrame, rounds: int) -> DataFrame:
    """(vid, label), as ``dense.label_propagation`` of the graph of all pairs.

    A document hears the labels on its class's lines, all but its own: the most frequent there, or where that is its own
    and one voice less makes it second, the next.
    """
    found = twins(shared)
    near = _near(found)
    sent = scratch.materialize(near.select("part", "_cls").distinct(), "sent")
    member = found.members.select(F.col("vid").alias("_v"), "cls")
    start = vertices.join(member, F.col("vid") == F.col("_v"), "left").select("vid", "cls", F.col("vid").alias("label"))

    def step(now: DataFrame, ctx: Context) -> DataFrame:
        held = now.where("cls IS NOT NULL").groupBy("cls", "label").agg(F.count(F.lit(1)).alias("n"))
        told = sent.join(held, F.col("_cls") == F.col("cls")).select("part", "cls", "label", "n")
        top = near.groupBy("part").cogroup(told.groupBy("part")).applyInPandas(_votes, "_c long, l1 long, n1 long, l2 long, n2 long")
        less = F.col("n1") - 1
        stays = (F.col("l1") != F.col("label")) | (less > F.col("n2")) | ((less == F.col("n2")) & (F.col("l1") < F.col("l2"))) | (F.col("n2") == 0)
        return now.join(top, F.col("cls") == F.col("_c"), "left").select(
            "vid", "cls", F.when(F.col("_c").isNull(), F.col("label")).when(stays, F.col("l1")).otherwise(F.col("l2")).alias("label"), F.col("label").alias("_was")
        )

    done = bulk_iterate(start, step, until=Unchanged(), max_rounds=rounds, key=("vid",), measures={"changes": F.sum((F.col("label") != F.col("_was")).cast("int"))})
    return done.df.select("vid", "label")


def stars(shared: DataFrame) -> DataFrame:
    """Arcs between each document and the lowest one of each of its lines: the components of all pairs, with an arc for each line of a document."""
    hubs = shared.groupBy("line").agg(F.min("vid").alias("dst"))
    return symmetrize(shared.join(hubs, "line").select(F.col("vid").alias("src"), "dst"))


def links(shared: DataFrame) -> DataFrame:
    """(kind, src, dst): ``member`` rows of each document and its class's lowest one; ``link`` rows of lowest ones of two classes that share a line.

    Documents of one class are linked, as are all of two linked classes.
    """
    found = twins(shared)
    other = found.lines.select(F.col("cls").alias("dst"), F.col("line").alias("_line"))
    pairs = found.lines.join(other, F.col("line") == F.col("_line")).where("cls < dst").select(F.lit("link").alias("kind"), F.col("cls").alias("src"), "dst").distinct()
    return pairs.unionByName(found.members.select(F.lit("member").alias("kind"), F.col("vid").alias("src"), F.col("cls").alias("dst")))


def triangles(shared: DataFrame) -> DataFrame:
    """One row, n: the triangles of the documents; each has three corners."""
    each = corners(twins(shared)).agg((F.coalesce(F.sum(F.col("m") * F.col("triangles")), F.lit(0).cast("long"))).alias("n3"))
    return each.select(F.expr("n3 div 3").alias("n"))


def clustering(vertices: DataFrame, shared: DataFrame) -> DataFrame:
    """(vid, triangles, coefficient), as ``dense.clustering`` of the graph of all pairs."""
    found = twins(shared)
    each = found.members.join(corners(found), "cls").select(F.col("vid").alias("_v"), "deg", F.col("triangles").alias("_t"))
    pairs = F.col("deg") * (F.col("deg") - 1) / 2
    t = F.coalesce("_t", F.lit(0)).cast("long")
    return vertices.join(each, F.col("vid") == F.col("_v"), "left").select("vid", t.alias("triangles"), F.when(pairs > 0, t / pairs).otherwise(0.0).alias("coefficient"))
