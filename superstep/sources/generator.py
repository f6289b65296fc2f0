"""A source that generates graphs in the readers: chains, stars, grids."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .. import scratch


def _chain(n: int, a: int, b: int):
    return ((k, k + 1) for k in range(a, min(b, n - 1)))


def _star(n: int, a: int, b: int):
    return ((0, k) for k in range(max(a, 1), min(b, n)))


def _grid(n: int, a: int, b: int):
    side = int(n**0.5)
    for k in range(a, min(b, side * side)):
        if k % side < side - 1:
            yield k, k + 1
        if k + side < side * side:
            yield k, k + side


SHAPES = {"chain": _chain, "star": _star, "grid": _grid}


class _Range(InputPartition):
    def __init__(self, a: int, b: int):
        self.a, self.b = a, b


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.shape, self.n, self.parts = options["shape"], int(options["n"]), int(options.get("partitions", 4))

    def partitions(self):
        step = max(1, -(-self.n // self.parts))
        return [_Range(a, min(a + step, self.n)) for a in range(0, self.n, step)]

    def read(self, partition):
        yield from SHAPES[self.shape](self.n, partition.a, partition.b)


class GraphSource(DataSource):
    """Options: shape (chain, star, grid), n, partitions."""

    @classmethod
    def name(cls):
        return "superstep_graph"

    def schema(self):
        return "src long, dst long"

    def reader(self, schema):
        return _Reader(self.options)


def graph_source(spark: SparkSession, shape: str, n: int, partitions: int = 4) -> DataFrame:
    spark.dataSource.register(GraphSource)
    return spark.read.format("superstep_graph").option("shape", shape).option("n", n).option("partitions", partitions).load()


#: Positions that one reader generates arcs of.
POSITIONS = 100_000


def graph_over(keys: DataFrame, *shapes: str) -> DataFrame:
    """Arcs (src, dst) of the shapes over the rows of a table: ``keys`` has one column of distinct keys, and the
    reader's position k stands for the k-th smallest of them."""
    from ..graph.build import dense_ids

    key = keys.columns[0]
    at = scratch.materialize(dense_ids(keys, key), "positions")
    n = at.count()
    arcs = reduce(DataFrame.unionAll, [graph_source(keys.sparkSession, s, n, max(4, -(-n // POSITIONS))) for s in shapes])
    ends = [at.select(F.col("dense").alias(f"_{c}"), F.col(key).alias(f"{c}_key")) for c in ("src", "dst")]
    joined = arcs.join(ends[0], F.col("src") == F.col("_src")).join(ends[1], F.col("dst") == F.col("_dst"))
    return joined.select(F.col("src_key").alias("src"), F.col("dst_key").alias("dst"))
