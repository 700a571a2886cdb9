"""Networks and POIs from files, and generated lattices as a data source."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from netknn import schema as sc
from netknn.schema import Network
from netknn.sources import fixtures as fx

KINDS = ("streets", "stubs", "full", "line", "ring", "forest", "trade")


def load_network(spark: SparkSession, sf_dir: str, kind: str = "streets") -> Network:
    """One of the fixture networks over the given tables."""
    makers = {
        "streets": fx.lattice,
        "stubs": lambda s, d: fx.lattice(s, d, stubs=True),
        "full": lambda s, d: fx.lattice(s, d, full=True),
        "line": fx.line,
        "ring": fx.ring,
        "forest": fx.forest,
        "trade": fx.trade,
    }
    return makers[kind](spark, sf_dir)


def read_network(spark: SparkSession, nodes: str, edges: str, fmt: str = "parquet", *, scale: int = 1, **options) -> Network:
    """A network from files of nodes (node_id, x, y) and edges (edge_id, u, v, w); the schema is given, never inferred.

    Lengths must be whole numbers; fractional ones are read with ``scale``, by which they are multiplied and rounded.
    """
    n = spark.read.schema(sc.NODES).options(**options).format(fmt).load(nodes)
    kinds = "edge_id long, u long, v long, w double" if scale != 1 else sc.EDGES
    e = spark.read.schema(kinds).options(**options).format(fmt).load(edges)
    w = F.greatest(F.round(F.col("w") * scale), F.lit(1)).cast("long") if scale != 1 else F.col("w")
    return Network(n, e.select("edge_id", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), w.alias("w")))


def read_pois(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> DataFrame:
    return spark.read.schema(sc.POIS).options(**options).format(fmt).load(path)


def write_network(net: Network, path: str, fmt: str = "parquet") -> None:
    net.nodes.write.mode("overwrite").format(fmt).save(f"{path}/nodes")
    net.edges.write.mode("overwrite").format(fmt).save(f"{path}/edges")


class _Rows(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _LatticeReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.side, self.length, self.parts = int(options.get("side", 10)), int(options.get("length", 1)), int(options.get("parts", 4))

    def partitions(self) -> list[_Rows]:
        borders = [self.side * k // self.parts for k in range(self.parts + 1)]
        return [_Rows(a, b) for a, b in zip(borders, borders[1:], strict=False) if a < b]

    def read(self, part: _Rows) -> Iterator[tuple]:
        side = self.side
        for r in range(part.first, part.last):
            for c in range(side):
                node = r * side + c
                if c + 1 < side:
                    yield 2 * node, node, node + 1, self.length
                if r + 1 < side:
                    yield 2 * node + 1, node, node + side, self.length


class LatticeSource(DataSource):
    """``spark.read.format("lattice").option("side", n)``: the edges of a square grid with roads of one length."""

    @classmethod
    def name(cls) -> str:
        return "lattice"

    def schema(self) -> str:
        return "edge_id long, u long, v long, w long"

    def reader(self, schema) -> DataSourceReader:
        return _LatticeReader(self.options)


def generated_lattice(spark: SparkSession, side: int, length: int = 1) -> Network:
    spark.dataSource.register(LatticeSource)
    edges = spark.read.format("lattice").option("side", side).option("length", length).load()
    nodes = spark.range(side * side).select(F.col("id").alias("node_id"), (F.col("id") % side).cast("double").alias("x"), F.floor(F.col("id") / side).cast("double").alias("y"))
    return Network(nodes, edges)
