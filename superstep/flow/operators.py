"""Second-order operators as nodes of a plan graph.

A program is a graph of nodes; ``plan`` analyses it before anything runs, and
``lower`` turns a node into a DataFrame.  Functions are Column expressions, of
which the analysis can see what they keep, or opaque Python with ``preserves``
stating it.
"""

from __future__ import annotations

import itertools
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_ids = itertools.count(1)

#: Operators of the model.
OPS = ("source", "state", "frontier", "map", "reduce", "match", "cogroup", "cross", "union", "sink")


@dataclass(eq=False)
class Node:
    op: str
    name: str
    columns: tuple[str, ...]
    inputs: tuple["Node", ...] = ()
    lower_with: Callable[..., DataFrame] | None = None
    keys: tuple[tuple[str, ...], ...] = ()  # what each input must be together on
    preserves: tuple[tuple[str, str], ...] = ()  # (input column, output column) passed on unchanged
    detail: str = ""
    opaque: bool = False
    unique: tuple[str, ...] = ()
    data: DataFrame | None = None
    rows: float | None = None  # estimate, if the user or a run gave one
    factor: float = 1.0  # output rows for each input row (or pair)
    optional: bool = False  # whether a match keeps left records without a partner
    rebuild: Callable[..., "Node"] | None = None  # makes the node anew over other inputs
    parts: tuple = ()  # of a match: key pair, emitted columns, condition
    single: bool = False  # one record
    id: int = field(default_factory=lambda: next(_ids))

    # --- building ---------------------------------------------------------

    def map(self, columns: Sequence[Column | str], *, where: Column | None = None, explode: bool = False, name: str = "map", factor: float = 1.0) -> "Node":
        """Record-wise: project, filter, or flatten with an exploding expression."""
        kept, names = _passed(columns)

        def lower(df: DataFrame) -> DataFrame:
            out = df.where(where) if where is not None else df
            return out.select(*columns)

        return Node("map", name, names, (self,), lower, preserves=kept, single=self.single and not explode, rebuild=lambda i: i.map(columns, where=where, explode=explode, name=name, factor=factor), detail=f"{'flat ' if explode else ''}project {', '.join(names)}" + (f" where {_show(where)}" if where is not None else ""), factor=factor)

    def map_opaque(self, fn: Callable, schema: str, *, preserves: Sequence[str] = (), name: str = "map") -> "Node":
        """Record-wise Python on pandas batches."""
        names = tuple(p.strip().split(" ")[0] for p in schema.split(","))
        return Node("map", name, names, (self,), lambda df: df.mapInPandas(fn, schema), preserves=tuple((p, p) for p in preserves), detail=f"python {getattr(fn, '__name__', 'fn')}", opaque=True)

    def reduce(self, by: Sequence[str], combine: bool = True, name: str = "reduce", factor: float = 0.5, **aggregates: Column) -> "Node":
        """A key group to one record; aggregates combine before the network unless told otherwise."""
        by = tuple(by)

        def lower(df: DataFrame) -> DataFrame:
            placed = df if combine or not by else df.repartition(*by)
            return placed.groupBy(*by).agg(*[a.alias(n) for n, a in aggregates.items()])

        node = Node("reduce", name, by + tuple(aggregates), (self,), lower, (by,), tuple((b, b) for b in by), f"by {', '.join(by) or 'nothing'}: {', '.join(aggregates)}" + ("" if combine else " (no combiner)"), unique=by, factor=factor, single=not by)
        node.rebuild = lambda i: i.reduce(by, combine, name, factor, **aggregates)
        return node

    def reduce_opaque(self, by: Sequence[str], fn: Callable[[pd.DataFrame], pd.DataFrame], schema: str, *, preserves: Sequence[str] = (), name: str = "reduce") -> "Node":
        names = tuple(p.strip().split(" ")[0] for p in schema.split(","))
        by = tuple(by)
        return Node("reduce", name, names, (self,), lambda df: df.groupBy(*by).applyInPandas(fn, schema), (by,), tuple((p, p) for p in preserves), f"python by {', '.join(by)}", True)

    def min_by(self, by: Sequence[str], column: str, name: str = "min_by") -> "Node":
        """The record with the smallest ``column`` of each key."""
        by = tuple(by)
        rest = [c for c in self.columns if c not in by]
        first = [column, *[c for c in rest if c != column]]

        def lower(df: DataFrame) -> DataFrame:
            best = df.groupBy(*by).agg(F.min(F.struct(*first)).alias("_best"))
            return best.select(*by, *[F.col(f"_best.{c}").alias(c) for c in rest])

        return Node("reduce", name, by + tuple(rest), (self,), lower, (by,), tuple((b, b) for b in by), f"by {', '.join(by)}: least {column}", unique=by, factor=0.5, rebuild=lambda i: i.min_by(by, column, name))

    def keyed(self, *key: str) -> "Node":
        """Declare that the columns identify a record."""
        self.unique = tuple(key)
        return self

    def estimate(self, rows: float) -> "Node":
        self.rows = rows
        return self


def _name_of(c: Column | str) -> tuple[str, str | None]:
    """Output name of a projection item, and the input column if it is passed on unchanged."""
    if isinstance(c, str):
        return c, c
    shown = _show(c)
    body, found, alias = shown.rpartition(" AS ")
    if not found:
        return shown, shown if shown.isidentifier() else None
    return alias.strip("`"), body if body.isidentifier() else None


def _show(c: Column) -> str:
    text = str(c)
    return text[len("Column<'") : -2] if text.startswith("Column<'") else text


def _passed(columns) -> tuple[tuple[tuple[str, str], ...], tuple[str, ...]]:
    pairs = [_name_of(c) for c in columns]
    return tuple((source, name) for name, source in pairs if source), tuple(n for n, _ in pairs)


def source(df: DataFrame, name: str, rows: float | None = None) -> Node:
    return Node("source", name, tuple(df.columns), data=df, rows=rows, detail="input")


def state(df: DataFrame, key: Sequence[str], rows: float | None = None) -> Node:
    """Marks where a loop's solution set enters."""
    return Node("state", "state", tuple(df.columns), data=df, unique=tuple(key), rows=rows, detail="solution set")


def frontier(df: DataFrame, rows: float | None = None, name: str = "frontier", single: bool = False) -> Node:
    """Marks where a loop's working set (or a bulk loop's partial solution) enters; ``single`` says that it is one record."""
    return Node("frontier", name, tuple(df.columns), data=df, rows=1.0 if single else rows, detail="partial solution" if single else "working set", single=single)


def _sides(left: DataFrame, right: DataFrame) -> tuple[DataFrame, DataFrame]:
    return left.select(*[F.col(c).alias(f"l_{c}") for c in left.columns]), right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns])


def _hinted(left: DataFrame, right: DataFrame, hint: str | None) -> tuple[DataFrame, DataFrame]:
    """Both sides with a strategy's hint on the side that it names, the right one by default."""
    if not hint:
        return left, right
    name, _, side = hint.partition(" ")
    return (left.hint(name), right) if side else (left, right.hint(name))


def _sided(columns, left: Node, right: Node) -> tuple[tuple[tuple[str, str], ...], tuple[str, ...]]:
    kept, names = _passed(columns)
    return kept, names


def match(left: Node, right: Node, on: tuple[str, str], emit: Sequence[Column], *, when: Column | None = None, optional: bool = False, name: str = "match", factor: float = 1.0) -> Node:
    """Pairs of equal key.  ``emit`` and ``when`` read columns as ``l_<name>`` and ``r_<name>``; ``when`` makes the result optional.

    ``optional`` keeps left records without a partner, whose right columns are null.
    """

    def lower(a: DataFrame, b: DataFrame, hint: str | None = None) -> DataFrame:
        a, b = _sides(a, b)
        a, b = _hinted(a, b, hint)
        joined = a.join(b, F.col(f"l_{on[0]}") == F.col(f"r_{on[1]}"), "left" if optional else "inner")
        return (joined.where(when) if when is not None else joined).select(*emit)

    kept, names = _sided(emit, left, right)
    detail = f"{left.name}.{on[0]} = {right.name}.{on[1]}" + (" or alone" if optional else "") + (f" when {_show(when)}" if when is not None else "")
    node = Node("match", name, names, (left, right), lower, ((on[0],), (on[1],)), kept, detail, factor=factor, optional=optional)
    node.rebuild = lambda l, r: match(l, r, on, emit, when=when, optional=optional, name=name, factor=factor)  # noqa: E741
    node.parts = (on, tuple(emit), when)
    return node


def chained(first: Node, static: Node, last: Node, fixed: Node) -> Node:
    """``last``, a match of (``first``, ``static``) on a column that ``first`` passes on from its own static side, with both static sides in one.

    ``fixed`` is the match of those two (see ``static_pair``); records meet it once.
    """
    (on1, emit1, when1), (on2, emit2, when2) = first.parts, last.parts
    moving, known = first.inputs

    def lower(w: DataFrame, both: DataFrame, hint: str | None = None) -> DataFrame:
        w = w.select(*[F.col(c).alias(f"l_{c}") for c in moving.columns])
        a = [F.col(f"a_{c}").alias(f"r_{c}") for c in known.columns]
        b = [F.col(f"b_{c}") for c in static.columns]
        w, right = _hinted(w, both.select(*a, *b), hint)
        joined = w.join(right, F.col(f"l_{on1[0]}") == F.col(f"r_{on1[1]}"))
        one = (joined.where(when1) if when1 is not None else joined).select(*emit1, *[F.col(f"b_{c}").alias(f"_b_{c}") for c in static.columns])
        sided = one.select(*[F.col(c).alias(f"l_{c}") for c in first.columns], *[F.col(f"_b_{c}").alias(f"r_{c}") for c in static.columns])
        return (sided.where(when2) if when2 is not None else sided).select(*emit2)

    # columns that come from the moving side through both functions
    carried = {name: source for source, name in first.preserves if source.startswith("l_")}
    kept = tuple((carried[source[2:]], name) for source, name in last.preserves if source.startswith("l_") and source[2:] in carried)
    return Node("match", f"{first.name}, {last.name}", last.columns, (moving, fixed), lower, ((on1[0],), (f"a_{on1[1]}",)), kept, f"{moving.name}.{on1[0]} = ({fixed.detail}).{on1[1]}", factor=first.factor * last.factor)


def static_pair(known: Node, static: Node, on: tuple[str, str]) -> Node:
    """Every column of two static inputs matched on a key, as ``a_<name>`` and ``b_<name>``."""
    emit = [F.col(f"l_{c}").alias(f"a_{c}") for c in known.columns] + [F.col(f"r_{c}").alias(f"b_{c}") for c in static.columns]
    return match(known, static, on, emit, name=f"{known.name} with {static.name}")


def cogroup(left: Node, right: Node, on: tuple[str, str], left_aggregates: dict[str, Column], right_aggregates: dict[str, Column], *, name: str = "cogroup") -> Node:
    """Both groups of a key, one of which may be empty: key and aggregates of each side."""

    def lower(a: DataFrame, b: DataFrame) -> DataFrame:
        x = a.groupBy(F.col(on[0]).alias("_lk")).agg(*[v.alias(n) for n, v in left_aggregates.items()])
        y = b.groupBy(F.col(on[1]).alias("_rk")).agg(*[v.alias(n) for n, v in right_aggregates.items()])
        return x.join(y, F.col("_lk") == F.col("_rk"), "full_outer").select(F.coalesce("_lk", "_rk").alias(on[0]), *left_aggregates, *right_aggregates)

    return Node("cogroup", name, (on[0], *left_aggregates, *right_aggregates), (left, right), lower, ((on[0],), (on[1],)), ((on[0], on[0]),), f"{left.name}.{on[0]} with {right.name}.{on[1]}", unique=(on[0],))


def cogroup_opaque(left: Node, right: Node, on: tuple[str, str], fn: Callable, schema: str, *, preserves: Sequence[str] = (), name: str = "cogroup") -> Node:
    names = tuple(p.strip().split(" ")[0] for p in schema.split(","))
    return Node("cogroup", name, names, (left, right), lambda a, b: a.groupBy(on[0]).cogroup(b.groupBy(on[1])).applyInPandas(fn, schema), ((on[0],), (on[1],)), tuple((p, p) for p in preserves), "python", True)


def cross(left: Node, right: Node, emit: Sequence[Column], *, when: Column | None = None, name: str = "cross", limit_rows: int = 100_000) -> Node:
    """All pairs with a small right side, which is sent to every task; its size is checked when the plan is lowered, unless it is one record."""

    def lower(a: DataFrame, b: DataFrame) -> DataFrame:
        if not right.single and b.limit(limit_rows + 1).count() > limit_rows:
            raise ValueError(f"the right side of a cross has more than {limit_rows} rows")
        a, b = _sides(a, b)
        joined = a.join(F.broadcast(b))
        return (joined.where(when) if when is not None else joined).select(*emit)

    kept, names = _sided(emit, left, right)
    return Node("cross", name, names, (left, right), lower, preserves=kept, detail=f"{left.name} x {right.name}", single=left.single and right.single)


def union(*parts: Node, name: str = "union") -> Node:
    def lower(*dfs: DataFrame) -> DataFrame:
        out = dfs[0]
        for d in dfs[1:]:
            out = out.unionByName(d)
        return out

    return Node("union", name, parts[0].columns, parts, lower, detail=f"{len(parts)} inputs")


def sink(node: Node, name: str) -> Node:
    return Node("sink", name, node.columns, (node,), lambda df: df, preserves=tuple((c, c) for c in node.columns), detail="result")


def lower(node: Node, bound: dict[int, DataFrame] | None = None, hints: dict[int, str] | None = None, _seen: dict[int, DataFrame] | None = None) -> DataFrame:
    """The DataFrame of a node.  ``bound`` replaces nodes by data; a node used twice is built once."""
    bound, seen = bound or {}, {} if _seen is None else _seen
    if node.id in bound:
        return bound[node.id]
    if node.id not in seen:
        if node.lower_with is None:
            seen[node.id] = node.data
        else:
            inputs = [lower(i, bound, hints, seen) for i in node.inputs]
            hint = (hints or {}).get(node.id)
            seen[node.id] = node.lower_with(*inputs, hint=hint) if hint and node.op == "match" else node.lower_with(*inputs)
    return seen[node.id]
