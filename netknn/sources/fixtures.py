"""Networks, points and check-ins made from the given tables by plain arithmetic (see FIXTURES.md)."""

from __future__ import annotations

from math import isqrt

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netknn.operators.numbering import number_rows
from netknn.plans.session import cut, table
from netknn.schema import Network

STREET = 3  # every third row and column of the lattice is a street

# The homes of the check-in fixture, as fractions of the extent, and their spread.
HOMES = [(0.25, 0.25, 0.03), (0.75, 0.30, 0.05), (0.30, 0.75, 0.04), (0.80, 0.80, 0.08)]


def _numbered(edges: DataFrame) -> DataFrame:
    return cut(number_rows(edges, ["u", "v"], "edge_id").select("edge_id", "u", "v", F.col("w").cast("long").alias("w")))


def line(spark: SparkSession, sf_dir: str) -> Network:
    """suppliers in a row."""
    s = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("u"), "s_nationkey")
    n = s.count()
    edges = _numbered(s.where(F.col("u") < n).select("u", (F.col("u") + 1).alias("v"), (1 + F.col("s_nationkey") % 5).alias("w")))
    nodes = spark.range(n + 1).select(F.col("id").alias("node_id"), F.col("id").cast("double").alias("x"), F.lit(0.0).alias("y"))
    return Network(nodes, edges)


def ring(spark: SparkSession, sf_dir: str) -> Network:
    """the 25 nations in a circle; no node is a junction."""
    t = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("i"), "n_regionkey")
    other = (F.col("i") + 1) % 25
    edges = _numbered(t.select(F.least("i", other).alias("u"), F.greatest("i", other).alias("v"), (3 + F.col("n_regionkey")).alias("w")))
    nodes = t.select(F.col("i").alias("node_id"), F.cos(F.col("i") * 0.25).alias("x"), F.sin(F.col("i") * 0.25).alias("y"))
    return Network(nodes, edges)


def lattice_side(spark: SparkSession, sf_dir: str) -> int:
    return STREET * ((isqrt(table(spark, sf_dir, "part").count()) - 1) // STREET) + 1


def lattice(spark: SparkSession, sf_dir: str, *, full: bool = False, stubs: bool = False) -> Network:
    """F3 (streets), F3s (with dead ends) or F4 (full): a lattice whose weights depend on the column or the row only."""
    side = lattice_side(spark, sf_dir)
    size = table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("key"), (2 + F.col("p_size") % 7).cast("long").alias("w"))
    # One number for each row and column of the lattice: the square root of the table.
    across = F.broadcast(size.where(F.col("key") < side - 1).select(F.col("key").alias("c"), F.col("w").alias("wx")))
    down = F.broadcast(size.where((F.col("key") >= side) & (F.col("key") < 2 * side - 1)).select((F.col("key") - side).alias("r"), F.col("w").alias("wy")))
    grid = spark.range(side * side).select(F.col("id").alias("node_id"), F.floor(F.col("id") / side).alias("r"), (F.col("id") % side).alias("c"))
    street_row, street_col = F.col("r") % STREET == 0, F.col("c") % STREET == 0
    kept = grid if full else grid.where(street_row | street_col)
    east = kept.where(F.lit(full) | street_row).join(across, "c").select(F.col("node_id").alias("u"), (F.col("node_id") + 1).alias("v"), F.col("wx").alias("w"))
    south = kept.where(F.lit(full) | street_col).join(down, "r").select(F.col("node_id").alias("u"), (F.col("node_id") + side).alias("v"), F.col("wy").alias("w"))
    edges = east.unionAll(south)
    if stubs:
        even = size_even(spark, sf_dir)
        dead = grid.where((F.col("r") % STREET == 1) & (F.col("c") % STREET == 1)).join(even, F.col("node_id") == F.col("key"), "left_semi")
        foot = down.select((F.col("r") + 1).alias("r"), "wy")
        edges = edges.unionAll(dead.join(foot, "r").select((F.col("node_id") - side).alias("u"), F.col("node_id").alias("v"), F.col("wy").alias("w")))
        kept = kept.unionAll(dead.select(*kept.columns))
    places_x = places(across.select(F.col("c").alias("i"), F.col("wx").alias("w")), side, "c", "x")
    places_y = places(down.select(F.col("r").alias("i"), F.col("wy").alias("w")), side, "r", "y")
    nodes = kept.join(F.broadcast(places_x), "c").join(F.broadcast(places_y), "r").select("node_id", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))
    return Network(cut(nodes), _numbered(edges))


def size_even(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").where(F.col("p_size") % 2 == 0).select(F.col("p_partkey").cast("long").alias("key"))


def places(steps: DataFrame, side: int, index: str, name: str) -> DataFrame:
    """Cumulative weights over the rows or columns (as many as the lattice's side)."""
    whole = steps.sparkSession.range(side).select(F.col("id").alias("i")).join(steps, "i", "left")
    before = Window.orderBy("i").rowsBetween(Window.unboundedPreceding, -1)
    return whole.select(F.col("i").alias(index), F.coalesce(F.sum("w").over(before), F.lit(0)).alias(name))


def forest(spark: SparkSession, sf_dir: str) -> Network:
    """each conversation a path of its turns."""
    t = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("node_id"), "conv_id", "turn", F.length("text").alias("n"))
    following = t.select((F.col("node_id") - 1).alias("before"))
    edges = t.join(following, F.col("node_id") == F.col("before"), "left_semi").where(F.col("turn") < 999)
    nodes = t.select("node_id", F.col("turn").cast("double").alias("x"), F.col("conv_id").cast("double").alias("y"))
    return Network(nodes, _numbered(edges.select(F.col("node_id").alias("u"), (F.col("node_id") + 1).alias("v"), (1 + F.col("n") % 7).alias("w"))))


def trade(spark: SparkSession, sf_dir: str) -> Network:
    """suppliers and parts, joined where a line item has both."""
    pairs = table(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").cast("long").alias("u"), (1_000_000 + F.col("l_partkey")).cast("long").alias("v"))
    edges = _numbered(pairs.agg((1 + F.min("l_quantity")).cast("long").alias("w")))
    nodes = edges.select(F.explode(F.array("u", "v")).alias("node_id")).distinct()
    return Network(nodes.select("node_id", F.lit(0.0).alias("x"), F.lit(0.0).alias("y")), edges)


def inline(spark: SparkSession, edges: list[tuple[int, int, int]]) -> Network:
    """A hand-made network; edge ids follow the order of the list."""
    rows = [(k, min(u, v), max(u, v), w) for k, (u, v, w) in enumerate(edges)]
    e = spark.createDataFrame(rows, "edge_id long, u long, v long, w long")
    nodes = e.select(F.explode(F.array("u", "v")).alias("node_id")).distinct().select("node_id", F.col("node_id").cast("double").alias("x"), F.lit(0.0).alias("y"))
    return Network(nodes, e)


# The two toy networks and the border case of FIXTURES.md.
TOY_ROADS = [(1, 2, 10), (1, 3, 12), (2, 3, 14), (1, 6, 30), (2, 4, 9), (4, 6, 8), (3, 5, 14), (5, 6, 14)]
TOY_LINE = [(k, k + 1, 2) for k in range(12)]
BORDER_LINE = [(k, k + 1, 2) for k in range(8)]


def place(points: DataFrame, network: Network, id_col: str, step: int, shift: int, off_step: int) -> DataFrame:
    """Point i on edge number ``(i * step + shift) mod E`` at offset ``(i * off_step) mod w``."""
    n = network.edges.count()
    at = points.withColumn("edge_id", F.pmod(F.col(id_col) * step + shift, F.lit(n)))
    return at.join(network.edges.select("edge_id", "w"), "edge_id").withColumn("off", F.pmod(F.col(id_col) * off_step, F.col("w"))).drop("w")


def pois(spark: SparkSession, sf_dir: str, network: Network, *, sparse: bool = False) -> DataFrame:
    s = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("poi_id"), F.col("s_nationkey").cast("int").alias("category"))
    if sparse:
        few = s.where("category = 0")
        s = few if few.take(1) else s.where("poi_id = 0")
    return cut(place(s, network, "poi_id", 7919, 13, 31).select("poi_id", "edge_id", "off", "category"))


def queries(spark: SparkSession, sf_dir: str, network: Network, k: int) -> DataFrame:
    """The uniform workload: customers."""
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").cast("long").alias("query_id"))
    placed = place(c, network, "query_id", 104729, 7, 17)
    return cut(placed.select("query_id", "edge_id", "off", F.lit(k).alias("k"), F.lit(None).cast("timestamp").alias("ts")))


def dated_queries(spark: SparkSession, sf_dir: str, network: Network, k: int) -> DataFrame:
    """Orders asked from their customer's position at their date."""
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("order_id"), F.col("o_custkey").cast("long").alias("query_id"), F.col("o_orderdate").cast("timestamp").alias("ts"))
    placed = place(o, network, "query_id", 104729, 7, 17)
    return placed.select(F.col("order_id").alias("query_id"), "edge_id", "off", F.lit(k).alias("k"), "ts")


def checkins(spark: SparkSession, sf_dir: str, extent_x: float, extent_y: float, events: DataFrame | None = None) -> DataFrame:
    """events, those of the table or of a stream, as check-ins around four homes."""
    u = F.col("user_id") % 10
    home = F.when(u <= 3, 0).when(u <= 6, 1).when(u <= 8, 2).otherwise(3)
    number: Column = F.get_json_object("props", "$.k").cast("double")
    r, theta = F.sqrt(2 * F.col("value") / 50), 2 * F.pi() * (number + 0.5) / 100

    def of(j: int) -> Column:
        return F.get(F.array(*[F.lit(h[j]) for h in HOMES]), F.col("home"))

    e = (events if events is not None else table(spark, sf_dir, "events")).withColumn("home", home)
    return e.select(
        F.col("event_id").cast("long").alias("event_id"),
        F.col("user_id").cast("long").alias("user_id"),
        (of(0) * extent_x + of(2) * extent_x * r * F.cos(theta)).alias("x"),
        (of(1) * extent_y + of(2) * extent_x * r * F.sin(theta)).alias("y"),
        F.col("ts").cast("timestamp").alias("ts"),
        "home",
    )


def null_clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """F8: the first two coordinates of the embeddings."""
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").alias("event_id"), F.col("embedding")[0].cast("double").alias("x"), F.col("embedding")[1].cast("double").alias("y"))


def generated_streets(spark: SparkSession, side: int, step: int = 27) -> Network:
    """A street lattice without a table: junctions every ``step`` nodes, so that nearly all nodes have degree 2."""
    grid = spark.range(side * side).select(F.col("id").alias("node_id"), F.floor(F.col("id") / side).alias("r"), (F.col("id") % side).alias("c"))
    kept = grid.where(((F.col("r") % step == 0) | (F.col("c") % step == 0)))
    wx, wy = 2 + (F.col("c") * 7919) % 7, 2 + (F.col("r") * 104729) % 7
    east = kept.where((F.col("r") % step == 0) & (F.col("c") < side - 1)).select((2 * F.col("node_id")).alias("edge_id"), F.col("node_id").alias("u"), (F.col("node_id") + 1).alias("v"), wx.cast("long").alias("w"))
    south = kept.where((F.col("c") % step == 0) & (F.col("r") < side - 1)).select((2 * F.col("node_id") + 1).alias("edge_id"), F.col("node_id").alias("u"), (F.col("node_id") + side).alias("v"), wy.cast("long").alias("w"))
    # Consecutive numbers, so that points can be placed by the usual rule.
    edges = number_rows(east.unionAll(south).withColumnRenamed("edge_id", "raw"), ["raw"], "edge_id").select("edge_id", "u", "v", "w")
    return Network(kept.select("node_id", F.col("c").cast("double").alias("x"), F.col("r").cast("double").alias("y")), cut(edges))
