"""Loop-aware analysis of a plan graph: invariants, properties, strategies, cost.

* A node is *dynamic* if it reads state or working set, directly or not; the
  largest static parts are computed once, in the layout their consumer needs.
* *Properties*: on which columns a node's result is partitioned and ordered.
  They survive a function that passes the columns on.
* *Strategies*: for each edge, how data travels (kept, hash-partitioned,
  broadcast) and what is done on arrival (sort, combine); for each match, the
  cheapest of its alternatives under the estimates.
* *Cost*: bytes over the network and to disk; a loop costs its static part once
  and its dynamic part for every expected round.
* *Estimates* start from the rows and widths of what enters: counted (``measure``),
  known to the caller, or, of a working set, seen in the round before.
* *Re-association*: a moving input that meets two static ones in turn meets their
  match instead, where that costs less; the match is then an invariant.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from ..flow.operators import Node, chained, static_pair

BYTES_PER_COLUMN = 8
#: Rows of an input that nothing is known about.
UNKNOWN_ROWS = 1000.0
BROADCAST_BYTES = 10 << 20
DISK_WEIGHT = 0.5  # of a byte over the network


@dataclass
class Properties:
    partitioned: tuple[str, ...] = ()
    ordered: tuple[str, ...] = ()


@dataclass
class Edge:
    source: Node
    target: Node
    ship: str  # forward, hash(...), broadcast
    local: str  # "", sort(...), combine
    net: float = 0.0
    disk: float = 0.0


@dataclass
class Choice:
    node: Node
    is_static: bool
    strategy: str
    rows: float
    properties: Properties
    net: float = 0.0
    disk: float = 0.0
    alternatives: dict[str, float] = field(default_factory=dict)
    exact: bool = False  # whether the rows are counted, not guessed
    builds: int = 1  # the side of a hash join that becomes the table


@dataclass
class Plan:
    roots: tuple[Node, ...]
    nodes: list[Choice]
    edges: list[Edge]
    cached: list[Node]
    layout: dict[int, tuple[str, ...]]  # of cached nodes: the key they are placed by
    executors: int
    store: str = "rewrite"

    def of(self, node: Node) -> Choice:
        return next(c for c in self.nodes if c.node is node)

    def total_cost(self, rounds: float = 10) -> float:
        """Static work once, dynamic work every round."""
        return sum((1 if c.is_static else rounds) * (c.net + DISK_WEIGHT * c.disk) for c in self.nodes)

    # --- the plan view ------------------------------------------------------

    def node_rows(self) -> list[tuple]:
        number = {c.node.id: k for k, c in enumerate(self.nodes)}
        return [
            (number[c.node.id], c.node.op, c.node.detail, c.strategy, c.is_static, ",".join(c.properties.partitioned), ",".join(c.properties.ordered), float(c.rows), float(c.disk), float(c.net))
            for c in self.nodes
        ]

    def edge_rows(self) -> list[tuple]:
        number = {c.node.id: k for k, c in enumerate(self.nodes)}
        return [(number[e.source.id], number[e.target.id], e.ship, e.local) for e in self.edges]

    def nodes_frame(self, spark: SparkSession) -> DataFrame:
        schema = "id int, op string, detail string, strategy string, is_static boolean, partitioning string, ordering string, est_rows double, est_disk double, est_net double"
        return spark.createDataFrame(self.node_rows(), schema)

    def edges_frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.edge_rows(), "from_id int, to_id int, ship string, local string")

    def text(self, rounds: float = 10) -> str:
        lines = []
        for k, c in enumerate(self.nodes):
            mark = "once " if c.is_static else "round"
            lines.append(f"[{k}] {mark} {c.node.op:8} {c.node.name}: {c.node.detail}; {c.strategy}; rows ~{c.rows:.0f}" + (f"; partitioned({','.join(c.properties.partitioned)})" if c.properties.partitioned else ""))
        for a, b, ship, local in self.edge_rows():
            lines.append(f"    {a} -> {b}: {ship}" + (f", {local}" if local else ""))
        lines.append(f"cached: {', '.join(n.name for n in self.cached) or '-'}; state store: {self.store}; cost of {rounds:g} rounds: {self.total_cost(rounds):.0f}")
        return "\n".join(lines)


def topological(roots: tuple[Node, ...]) -> list[Node]:
    order: list[Node] = []
    seen: set[int] = set()

    def visit(node: Node):
        if node.id not in seen:
            seen.add(node.id)
            for i in node.inputs:
                visit(i)
            order.append(node)

    for r in roots:
        visit(r)
    return order


def dynamic_nodes(roots: tuple[Node, ...]) -> set[int]:
    found: set[int] = set()
    for n in topological(roots):
        if n.op in ("state", "frontier") or any(i.id in found for i in n.inputs):
            found.add(n.id)
    return found


def invariant_cut(roots: tuple[Node, ...]) -> list[Node]:
    """The largest static nodes that a dynamic node reads."""
    dynamic = dynamic_nodes(roots)
    cut: dict[int, Node] = {}
    for n in topological(roots):
        if n.id in dynamic:
            cut |= {i.id: i for i in n.inputs if i.id not in dynamic}
    return list(cut.values())


def _through(node: Node, props: Properties) -> Properties:
    """What is left of an input's properties behind a function."""
    names = dict(node.preserves)
    moved = tuple(names.get(c) for c in props.partitioned)
    ordered = []
    for c in props.ordered:
        if c not in names:
            break
        ordered.append(names[c])
    return Properties(tuple(moved) if moved and all(moved) else (), tuple(ordered))


def _side(node: Node, k: int, key: tuple[str, ...]) -> tuple[str, ...]:
    """Names of a match's key columns as its emit expressions read them."""
    return tuple(f"{'lr'[k]}_{c}" for c in key)


def analyse(*roots: Node, executors: int = 4, hoist: bool = True, copartition: bool = True, broadcast_bytes: int = BROADCAST_BYTES, store: str = "rewrite", rows_of: dict[int, float] | None = None) -> Plan:
    """``rows_of`` (node id to rows) overrides estimates, as with a working set's size in the last round."""
    given = rows_of or {}
    dynamic = dynamic_nodes(roots)
    cut = invariant_cut(roots) if hoist else []
    wanted: dict[int, tuple[str, ...]] = {}
    for n in topological(roots):
        for i, key in zip(n.inputs, n.keys):
            if any(c is i for c in cut) and i.id not in wanted:
                wanted[i.id] = key
    chosen: dict[int, Choice] = {}
    edges: list[Edge] = []
    for n in topological(roots):
        ins = [chosen[i.id] for i in n.inputs]
        if n.id in given or n.rows is not None:
            rows = given.get(n.id, n.rows)
        elif n.op in ("source", "state", "frontier"):
            rows = UNKNOWN_ROWS
        elif n.op == "match":
            unique = [i.unique == k for i, k in zip(n.inputs, n.keys)]
            rows = n.factor * (ins[0].rows if unique[1] else ins[1].rows if unique[0] else max(c.rows for c in ins) * 2)
            rows = min(rows, *[c.rows for c, u in zip(ins[::-1], unique) if u]) if any(unique) and not n.optional else rows
        elif n.op == "cross":
            rows = n.factor * ins[0].rows * ins[1].rows
        elif n.op == "union":
            rows = sum(c.rows for c in ins)
        elif n.single:
            rows = 1.0
        else:
            rows = n.factor * ins[0].rows if ins else 0.0
        choice = Choice(n, n.id not in dynamic, n.op, rows, Properties(), exact=n.single or (n.op in ("source", "state", "frontier") and (n.id in given or n.rows is not None)))
        if n.op == "state":
            choice.properties = Properties(n.unique, n.unique) if copartition else Properties()
            choice.strategy = f"index({store})" if copartition else "scan"
        elif n.op in ("source", "frontier"):
            choice.strategy = "scan"
        elif n.op == "match":
            _plan_match(n, ins, choice, edges, executors, broadcast_bytes)
        elif n.op in ("reduce", "cogroup"):
            parts = []
            for i, key, c in zip(n.inputs, n.keys, ins):
                size = c.rows * BYTES_PER_COLUMN * len(i.columns)
                if not key and c.node.single:
                    edges.append(Edge(i, n, "forward", ""))
                elif c.properties.partitioned and set(c.properties.partitioned) <= set(key):
                    edges.append(Edge(i, n, "forward", "" if c.properties.ordered[: len(key)] == key else f"sort({','.join(key)})"))
                else:
                    combined = size * (0.5 if not n.opaque and "no combiner" not in n.detail else 1.0)
                    edges.append(Edge(i, n, f"hash({','.join(key)})", "combine" if combined < size else f"sort({','.join(key)})", combined, combined))
                parts.append(edges[-1])
            choice.strategy = ("grouped python" if n.opaque else "hash aggregate") if n.op == "reduce" else "merge of groups"
            choice.net, choice.disk = sum(e.net for e in parts), sum(e.disk for e in parts)
            keep = Properties(n.keys[0], ())
            choice.properties = _through(n, keep)
        elif n.op == "cross":
            small = ins[1]  # the side that is sent, as the operator says
            for i, c in zip(n.inputs, ins):
                size = c.rows * BYTES_PER_COLUMN * len(i.columns)
                edges.append(Edge(i, n, "broadcast" if c is small else "forward", "", size * executors if c is small else 0.0))
                choice.net += edges[-1].net
            choice.strategy = "nested loop"
        else:
            for i in n.inputs:
                edges.append(Edge(i, n, "forward", ""))
            choice.properties = _through(n, ins[0].properties) if len(ins) == 1 else Properties()
            choice.strategy = "python" if n.opaque else "pipelined"
        if n.id in wanted:
            key = wanted[n.id]
            size = rows * BYTES_PER_COLUMN * len(n.columns)
            if choice.properties.partitioned != key:
                choice.net += size
            choice.disk += size
            choice.properties = Properties(key, key)
            choice.strategy += f", cached by ({','.join(key)})"
        chosen[n.id] = choice
    return Plan(roots, [chosen[n.id] for n in topological(roots)], edges, cut, wanted, executors, store)


def _plan_match(n: Node, ins: list[Choice], choice: Choice, edges: list[Edge], executors: int, broadcast_bytes: int) -> None:
    sizes = [c.rows * BYTES_PER_COLUMN * len(i.columns) for i, c in zip(n.inputs, ins)]
    placed = [c.properties.partitioned == k for c, k in zip(ins, n.keys)]
    sorted_ = [c.properties.ordered[: len(k)] == k for c, k in zip(ins, n.keys)]
    partition = sum(s for s, p in zip(sizes, placed) if not p)
    sorting = sum(s for s, o in zip(sizes, sorted_) if not o)
    costs = {"merge join": partition + DISK_WEIGHT * sorting}
    # a hash table must fit its task, where a merge spills; the left side of an optional match cannot be one
    built = 1 if n.optional or sizes[1] <= sizes[0] else 0
    if sizes[built] <= broadcast_bytes * executors:
        costs["hash join"] = partition + DISK_WEIGHT * sizes[built]
    choice.builds = built
    for k, side in enumerate(("left", "right")):
        # only what was counted is sent to every task; the left side of an optional match cannot be
        if sizes[k] <= broadcast_bytes and ins[k].exact and not (n.optional and k == 0):
            costs[f"broadcast {side}"] = sizes[k] * executors
    choice.alternatives = costs
    best = min(costs, key=lambda name: (costs[name], name != "merge join"))
    choice.strategy = best
    for k, (i, key) in enumerate(zip(n.inputs, n.keys)):
        if best.startswith("broadcast"):
            mine = best == f"broadcast {('left', 'right')[k]}"
            edges.append(Edge(i, n, "broadcast" if mine else "forward", "build" if mine else "", sizes[k] * executors if mine else 0.0))
        else:
            ship = "forward" if placed[k] else f"hash({','.join(key)})"
            local = "" if best == "hash join" or sorted_[k] else f"sort({','.join(key)})"
            edges.append(Edge(i, n, ship, local, 0.0 if placed[k] else sizes[k], sizes[k] if local else 0.0))
        choice.net += edges[-1].net
        choice.disk += edges[-1].disk
    if best.startswith("broadcast"):
        stays = 1 if best.endswith("left") else 0
        inner = ins[stays].properties
        inner = Properties(_side(n, stays, inner.partitioned), _side(n, stays, inner.ordered))
        choice.properties = _through(n, inner)
    else:
        for k, key in enumerate(n.keys):
            kept = _through(n, Properties(_side(n, k, key), _side(n, k, key) if best == "merge join" else ()))
            if kept.partitioned:
                choice.properties = kept
                break


HINTS = {"merge join": "merge", "hash join": "shuffle_hash", "broadcast right": "broadcast", "broadcast left": "broadcast left"}


def hints(plan: Plan) -> dict[int, str]:
    """Join hints that make Spark follow the plan's choices."""
    found = {c.node.id: HINTS[c.strategy.split(",")[0]] for c in plan.nodes if c.node.op == "match" and c.strategy.split(",")[0] in HINTS}
    return {k: "shuffle_hash left" if h == "shuffle_hash" and next(c for c in plan.nodes if c.node.id == k).builds == 0 else h for k, h in found.items()}


def measure(*roots: Node) -> None:
    """Count what enters, where nobody said how many rows it has."""
    for n in topological(roots):
        if n.op in ("source", "state", "frontier") and n.rows is None and n.data is not None:
            n.rows = float(n.data.count())


def _replaced(root: Node, old: Node, new: Node, done: dict[int, Node]) -> Node:
    """``root`` with ``old`` replaced; nodes that do not read it stay the same."""
    if root is old:
        return new
    if root.id not in done:
        inputs = tuple(_replaced(i, old, new, done) for i in root.inputs)
        if all(a is b for a, b in zip(inputs, root.inputs)) or root.rebuild is None:
            done[root.id] = root
        else:
            done[root.id] = root.rebuild(*inputs)
            done[root.id].unique = root.unique
    return done[root.id]


def reassociate(roots: tuple[Node, ...], rounds: float = 10, **options) -> tuple[Node, ...]:
    """The roots with chains of static matches pushed out of the loop where the whole then costs less."""
    for last in topological(roots):
        first = last.inputs[0] if last.op == "match" and last.inputs else None
        if first is None or first.op != "match" or first.optional or last.optional or not first.parts or not last.parts:
            continue
        dynamic = dynamic_nodes(roots)
        known, static = first.inputs[1], last.inputs[1]
        if first.inputs[0].id not in dynamic or known.id in dynamic or static.id in dynamic:
            continue
        origin = dict((name, source) for source, name in first.preserves).get(last.parts[0][0], "")
        readers = [n for n in topological(roots) if first in n.inputs]
        if not origin.startswith("r_") or readers != [last]:
            continue
        joined = static_pair(known, static, (origin[2:], last.parts[0][1]))
        done: dict[int, Node] = {}
        new = tuple(_replaced(r, last, chained(first, static, last, joined), done) for r in roots)
        if analyse(*new, **options).total_cost(rounds) < analyse(*roots, **options).total_cost(rounds):
            return reassociate(new, rounds, **options)
    return roots
