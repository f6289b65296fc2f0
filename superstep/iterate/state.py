"""The solution set: keyed state that deltas are merged into.

Stores differ in what an update writes:

* ``rewrite``  a co-partitioned merge join writes the whole state, sorted;
* ``layers``   the delta becomes a layer on top of the base.  Base and layers
  are partitioned and sorted alike, so a lookup joins the wanted keys to each of
  them without an exchange and takes the newest entry.  Small layers are merged
  among themselves, and all are folded into the base when they weigh a quarter
  of it: what a round writes grows with its delta, not with the state;
* ``bucketed`` the state is a bucketed, sorted table of the warehouse, so that
  it stays placed on disk between rounds and between programs.

A delta row with ``_drop`` true removes its key.  Whether a delta has one row a
key is seen in the job that computes it.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .driver import cut, cut_measured, place, release

MERGES = ("replace", "min", "max", "sum")
#: Layers that a lookup joins.
LAYERS = 4


class DuplicateKey(ValueError):
    """A key identifies one entry; the input had two."""


def resolve(delta: DataFrame, key: list[str], values: list[str], merge: str) -> DataFrame:
    """One row for each key of a delta, with the number of rows it had in ``_n``."""
    if merge not in MERGES:
        raise ValueError(f"merge is one of {MERGES}")
    extra = [F.count(F.lit(1)).alias("_n"), *([F.max("_drop").alias("_drop")] if "_drop" in delta.columns else [])]
    kept = [e for e in ("_n", "_drop") if e == "_n" or "_drop" in delta.columns]
    pick = {"replace": F.first, "min": F.min, "max": F.max, "sum": F.sum}[merge]
    if merge in ("replace", "sum") or len(values) == 1:
        return delta.groupBy(*key).agg(*[pick(v).alias(v) for v in values], *extra)
    best = delta.groupBy(*key).agg(pick(F.struct(*values)).alias("_best"), *extra)  # the first value decides, the others break ties
    return best.select(*key, *[F.col(f"_best.{v}").alias(v) for v in values], *kept)


def cut_unique(df: DataFrame, key: list[str], values: list[str], merge: str, what: str, partitions: int | None = None, **measures: Column) -> tuple[DataFrame, dict]:
    """``df`` with one row a key, partitioned and sorted by it, computed, checked and counted in one job.

    Under ``replace`` a second row of a key is an error; the other merges resolve it.
    """
    missing = F.lit(False)
    for k in key:
        missing = missing | F.col(k).isNull()
    one = resolve(df, key, values, merge)
    conf = df.sparkSession.conf
    grouped = conf.get("spark.sql.adaptive.enabled") == "false" and int(conf.get("spark.sql.shuffle.partitions")) == partitions
    # inside a loop's scope the groups already lie where the state's entries do
    one = one.sortWithinPartitions(*key) if grouped or partitions is None else place(one, partitions, *key)
    out, seen = cut_measured(one, rows=F.count(F.lit(1)), _nulls=F.sum(missing.cast("int")), _most=F.max("_n"), **measures)
    if seen["_nulls"]:
        release(out)
        raise ValueError(f"{what} has a null key")
    if merge == "replace" and (seen["_most"] or 0) > 1:
        release(out)
        raise DuplicateKey(f"{what} has several entries for one key")
    return out, seen


def _merged(old: Column, new: Column, merge: str) -> Column:
    if merge == "replace":
        return F.coalesce(new, old)
    if merge == "sum":
        return F.coalesce(old, F.lit(0)) + F.coalesce(new, F.lit(0))
    return F.least(old, new) if merge == "min" else F.greatest(old, new)


def _dropped(df: DataFrame) -> Column:
    return F.coalesce(F.col("_drop"), F.lit(False)) if "_drop" in df.columns else F.lit(False)


def looked_up(parts: list[DataFrame], key: list[str], values: list[str], keys: DataFrame, carry: tuple[Column, ...] = ()) -> DataFrame:
    """``keys`` (one row each), what they carry, ``_known`` and the newest values over a base and its layers (later ones win).

    All parts are partitioned and sorted by key alike, so this is a chain of merge joins; only ``keys`` may have to move.
    """
    out = keys.select(*key, *carry)
    kept = out.columns
    for k, part in enumerate(parts):
        mine = part.select(*[F.col(c).alias(f"_k{k}_{c}") for c in key], *[F.col(v).alias(f"_v{k}_{v}") for v in values], _dropped(part).alias(f"_d{k}"))
        out = out.join(mine.hint("merge"), [F.col(c) == F.col(f"_k{k}_{c}") for c in key], "left")
    newest = range(len(parts) - 1, -1, -1)
    known = ~F.coalesce(*[F.col(f"_d{k}") for k in newest], F.lit(True))

    def old(v: str) -> Column:
        chain = None
        for k in newest:
            here = F.col(f"_d{k}").isNotNull()
            chain = F.when(here, F.col(f"_v{k}_{v}")) if chain is None else chain.when(here, F.col(f"_v{k}_{v}"))
        return F.when(known, chain)

    return out.select(*kept, *[old(v).alias(v) for v in values], known.alias("_known"))


def stacked(parts: list[DataFrame], key: list[str], values: list[str], tombstones: bool = False) -> DataFrame:
    """The newest entry of every key over a base and its layers: a union of parts placed alike, grouped without an exchange."""
    tagged = None
    for k, part in enumerate(parts):
        mine = part.select(*key, *values, _dropped(part).alias("_drop"), F.lit(k).alias("_at"))
        tagged = mine if tagged is None else tagged.unionByName(mine)
    newest = tagged.groupBy(*key).agg(*[F.max_by(v, "_at").alias(v) for v in values], F.max_by("_drop", "_at").alias("_drop"))
    return newest if tombstones else newest.where("NOT _drop").drop("_drop")


class SolutionSet:
    """``parts`` are the base and its layers; ``written`` counts the rows that updates wrote."""

    def __init__(self, df: DataFrame, key: list[str], partitions: int, store: str = "rewrite"):
        self._begin(df, key, partitions, store)
        one, seen = cut_unique(df, key, self.values, "replace", "the state", partitions)
        self._base, self._owned, self.size = one.select(*self.columns), one, seen["rows"]
        if store == "bucketed":
            self._keep(self._base)
        self.written = 0

    @classmethod
    def around(cls, base: DataFrame, files: DataFrame, key: list[str], partitions: int, size: int) -> "SolutionSet":
        """A state in layers over a base that is cut, placed and counted."""
        self = cls.__new__(cls)
        self._begin(base, key, partitions, "layers")
        self._base, self._owned, self.size = base, files, size
        return self

    def _begin(self, df: DataFrame, key: list[str], partitions: int, store: str) -> None:
        if store not in ("rewrite", "layers", "bucketed"):
            raise ValueError("store is rewrite, layers or bucketed")
        self.key, self.partitions, self.store = key, partitions, store
        self.columns, self.schema, self.spark = df.columns, df.schema, df.sparkSession
        self.values = [c for c in df.columns if c not in key]
        self._layers: list[DataFrame] = []
        self._files: list[DataFrame] = []  # what the layers read
        self._sizes: list[int] = []
        self._table: str | None = None
        self.written, self.folds = 0, 0

    def _keep(self, df: DataFrame) -> None:
        """Make ``df``, which is partitioned as the base is, the base."""
        if self.store == "bucketed":
            name = f"superstep_state_{uuid.uuid4().hex}"
            df.repartition(self.partitions, *self.key).write.bucketBy(self.partitions, *self.key).sortBy(*self.key).saveAsTable(name)
            self._drop_table()
            self._table, self._base = name, self.spark.table(name)
            release(self._owned)
            self._owned, self.size = None, self._base.count()
        else:
            out, seen = cut_measured(df.sortWithinPartitions(*self.key), rows=F.count(F.lit(1)))
            release(self._owned)
            self._base = self._owned = out
            self.size = seen["rows"]
        self.written += self.size

    def _drop_table(self) -> None:
        if self._table:
            self.spark.sql(f"DROP TABLE IF EXISTS {self._table}")
            self._table = None

    @property
    def parts(self) -> list[DataFrame]:
        return [self._base, *self._layers]

    @property
    def df(self) -> DataFrame:
        """The whole state."""
        return stacked(self.parts, self.key, self.values) if self._layers else self._base

    def lookup(self, keys: DataFrame) -> DataFrame:
        """Entries of just the given keys: these are joined to base and layers where they lie."""
        wanted = keys.select(*self.key).distinct()
        if not self._layers:
            return self._base.join(wanted.hint("merge"), self.key, "left_semi").select(*self.key, *self.values)
        return looked_up(self.parts, self.key, self.values, wanted).where("_known").drop("_known")

    def apply(self, delta: DataFrame, merge: str = "replace", size: int | None = None, *, resolved: bool = False, files: DataFrame | None = None) -> bool:
        """Merge a delta into the state; True if its files are now part of the state.

        ``resolved`` says that it is (a projection of) a result of ``cut_unique``, whose ``files`` it reads.
        """
        if merge not in MERGES:
            raise ValueError(f"merge is one of {MERGES}")
        if not resolved:
            one, seen = cut_unique(delta, self.key, self.values, merge, "the delta", self.partitions)
            kept = self.apply(one, merge, seen["rows"], resolved=True, files=one)
            if not kept:
                release(one)
            return kept
        if self.store == "layers":
            return self._add_layer(delta, merge, size, delta if files is None else files)
        n = len(self.key)
        renamed = delta.select(*[F.col(k).alias(f"_k{i}") for i, k in enumerate(self.key)], *[F.col(v).alias(f"_n_{v}") for v in self.values], _dropped(delta).alias("_drop"))
        on = [F.col(k) == F.col(f"_k{i}") for i, k in enumerate(self.key)]
        typed = lambda c, v: c.cast(self.schema[v].dataType).alias(v)
        met = self._base.join(renamed.hint("merge"), on, "left").where(~F.coalesce("_drop", F.lit(False)))
        met = met.select(*self.key, *[typed(_merged(F.col(v), F.col(f"_n_{v}"), merge), v) for v in self.values])
        fresh = renamed.where("NOT _drop").join(self._base.select(*self.key).hint("merge"), on, "left_anti")
        fresh = fresh.select(*[F.col(f"_k{i}").alias(self.key[i]) for i in range(n)], *[typed(_merged(F.lit(None), F.col(f"_n_{v}"), merge), v) for v in self.values])
        self._keep(met.unionByName(fresh))  # both placed alike, so their union is
        return False

    def _add_layer(self, delta: DataFrame, merge: str, size: int | None, files: DataFrame) -> bool:
        keeps = merge == "replace"
        if not keeps:
            new = [F.col(v).alias(f"_n_{v}") for v in self.values]
            met = looked_up(self.parts, self.key, self.values, delta, (*new, _dropped(delta).alias("_drop")))
            typed = [_merged(F.col(v), F.col(f"_n_{v}"), merge).cast(self.schema[v].dataType).alias(v) for v in self.values]
            files, seen = cut_measured(met.select(*self.key, *typed, "_drop").sortWithinPartitions(*self.key), rows=F.count(F.lit(1)))
            delta, size = files, seen["rows"]
        self._layers.append(delta)
        self._files.append(files)
        self._sizes.append(delta.count() if size is None else size)
        self.written += self._sizes[-1]
        if sum(self._sizes) * 4 >= self.size:
            self.fold(keep=files if keeps else None)
        elif len(self._layers) > LAYERS:
            self._compact(keep=files if keeps else None)
        return keeps and any(f is files for f in self._files)

    def _replace_layers(self, layers: list[DataFrame], sizes: list[int], keep: DataFrame | None) -> None:
        for f in self._files:
            if f is not keep:
                release(f)
        self._layers, self._files, self._sizes = layers, list(layers), sizes

    def _compact(self, keep: DataFrame | None) -> None:
        """Merge the layers into one, tombstones kept; the base is not touched."""
        layer, seen = cut_measured(stacked(self._layers, self.key, self.values, tombstones=True).sortWithinPartitions(*self.key), rows=F.count(F.lit(1)))
        self._replace_layers([layer], [seen["rows"]], keep)
        self.written += seen["rows"]

    def fold(self, keep: DataFrame | None = None) -> None:
        """Fold the layers into the base.  ``keep`` is a layer whose files another still reads."""
        if self._layers:
            self._keep(stacked(self.parts, self.key, self.values))
            self._replace_layers([], [], keep)
            self.folds += 1

    def holds(self, files: DataFrame | None) -> bool:
        return any(f is files for f in self._files)

    def close(self) -> DataFrame:
        """The final state, independent of the store's tables."""
        self.fold()
        if self._table:
            out = cut(self._base)
            self._drop_table()
            return out
        return self._base

    def discard(self) -> None:
        """Drop everything."""
        self._drop_table()
        for d in [self._owned, *self._files]:
            release(d)
