"""Registered queries of the road-network engine and the DuckDB SQL that must give the same rows.

Fixtures and indexes that several queries share are built once in a session and kept for it.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netknn import oracles as o
from netknn.operators import anchors as an
from netknn.operators import beacons as bc
from netknn.operators import knn as kn
from netknn.operators import network as nw
from netknn.plans.session import cut, table
from netknn.schema import AnchorGraph, BeaconIndex, Network
from netknn.sources import fixtures as fx

SPACING, STRIDE, CAP, K = 12, 3, 10, 5

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
_KEPT: dict[tuple, object] = {}


def query(sql: str | None = None):
    """Register a function (lab) -> DataFrame under its name, with its SQL."""

    def add(build):
        QUERIES[build.__name__] = lambda spark, sf_dir: build(Lab(spark, sf_dir))
        if sql:
            ORACLES[build.__name__] = sql
        return build

    return add


class Lab:
    """The fixtures of one folder in one session."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def kept(self, name: str, *args, make):
        """What ``make`` gives, made once for each name, arguments, folder and Spark application."""
        key = (self.spark.sparkContext.applicationId, self.sf_dir, name, *args)
        if key not in _KEPT:
            _KEPT[key] = make()
        return _KEPT[key]

    def network(self, kind: str = "streets") -> Network:
        makers = {
            "streets": lambda: fx.lattice(self.spark, self.sf_dir),
            "stubs": lambda: fx.lattice(self.spark, self.sf_dir, stubs=True),
            "full": lambda: fx.lattice(self.spark, self.sf_dir, full=True),
            "line": lambda: fx.line(self.spark, self.sf_dir),
            "ring": lambda: fx.ring(self.spark, self.sf_dir),
            "forest": lambda: fx.forest(self.spark, self.sf_dir),
            "trade": lambda: fx.trade(self.spark, self.sf_dir),
        }
        return self.kept("network", kind, make=makers[kind])

    def graph(self, kind: str = "streets", spacing: int = SPACING) -> AnchorGraph:
        first = self.kept("graph", kind, make=lambda: an.deploy(self.network(kind), SPACING))
        return first if spacing == SPACING else self.kept("graph", kind, spacing, make=lambda: an.respace(first, spacing))

    def pois(self, kind: str = "streets", sparse: bool = False) -> DataFrame:
        return self.kept("pois", kind, sparse, make=lambda: fx.pois(self.spark, self.sf_dir, self.network(kind), sparse=sparse))

    def queries(self, kind: str = "streets", k: int = K) -> DataFrame:
        base = self.kept("queries", kind, make=lambda: fx.queries(self.spark, self.sf_dir, self.network(kind), K))
        return base.withColumn("k", F.lit(k))

    def index(self, kind: str = "streets", *, spacing: int = SPACING, stride: int = STRIDE, cap: int | None = CAP, propagation: str = "capped", strategy: str | None = None, sparse: bool = False, reach: int | None = None, on_demand: bool = False) -> BeaconIndex:
        return self.kept(
            "index", kind, spacing, stride, cap, propagation, strategy, sparse, reach, on_demand,
            make=lambda: bc.build_uniform(self.graph(kind, spacing), self.pois(kind, sparse), stride=stride, cap=cap, propagation=propagation, strategy=strategy, reach=reach, on_demand=on_demand),
        )


# ---- network preparation -------------------------------------------------------------------------------------------


@query(f"WITH {o.STREETS} z AS (SELECT 1) SELECT CAST(node_id AS BIGINT) AS node_id, CAST(x AS DOUBLE) AS x, CAST(y AS DOUBLE) AS y FROM nodes")
def net_nodes(lab):
    return lab.network().nodes


@query(f"WITH {o.STREETS} z AS (SELECT 1) SELECT CAST(edge_id AS BIGINT) AS edge_id, CAST(u AS BIGINT) AS u, CAST(v AS BIGINT) AS v, CAST(w AS BIGINT) AS w FROM edges")
def net_edges(lab):
    return lab.network().edges


# ---- kNN through the uniform index ----------------------------------------------------------------------------------


@query(o.lattice_knn(1))
def knn_uniform_k1(lab):
    return kn.knn(lab.index(), lab.queries(k=1))


@query(o.lattice_knn(5))
def knn_uniform_k5(lab):
    return kn.knn(lab.index(), lab.queries(k=5))


@query(o.lattice_knn(10))
def knn_uniform_k10(lab):
    return kn.knn(lab.index(), lab.queries(k=10))


@query(f"WITH {o.STREETS} {o.DEGREES} z AS (SELECT 1) SELECT node_id, degree FROM deg")
def net_degrees(lab):
    return nw.degrees(lab.network())


@query(f"WITH {o.STREETS} {o.DEGREES} z AS (SELECT 1) SELECT degree, count(*) AS nodes FROM deg GROUP BY degree")
def net_degree_hist(lab):
    return nw.degrees(lab.network()).groupBy("degree").agg(F.count("*").alias("nodes"))


@query(f"WITH {o.STREETS} z AS (SELECT 1) SELECT CAST(sum(w) AS BIGINT) AS total_weight FROM edges")
def net_total_weight(lab):
    return nw.total_weight(lab.network().edges)


@query("SELECT unnest(['positive_weight', 'ends_in_order', 'ends_exist', 'unique_edge_id']) AS rule, CAST(0 AS BIGINT) AS violations")
def net_validate(lab):
    return nw.validate(lab.network())


@query("SELECT conv_id * 1000 + turn AS node_id, conv_id * 1000 + min(turn) OVER (PARTITION BY conv_id) AS comp FROM conversations")
def net_components_forest(lab):
    return nw.components(lab.network("forest"))


@query(f"WITH {o.STREETS} {o.SEGMENTS} z AS (SELECT 1) SELECT CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi, CAST(len AS BIGINT) AS length FROM seg")
def net_segments(lab):
    return lab.graph().segments.select(F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi"), "length")


# ---- anchors -----------------------------------------------------------------------------------------------------


@query(f"WITH {o.STREETS} {o.DEGREES} z AS (SELECT 1) SELECT node_id FROM deg WHERE degree = 1 OR degree > 2")
def anchor_junctions(lab):
    return lab.graph().anchors.where("kind = 'junction'").select("node_id")


@query(f"WITH {o.STREETS} {o.SEGMENTS} z AS (SELECT 1) SELECT CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi, CAST(unnest(range(4, len, 4)) AS BIGINT) AS seg_pos FROM seg")
def anchor_spacers(lab):
    g = lab.graph(spacing=4)
    seg = g.segments.select("seg_id", F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi"))
    return g.anchors.where("kind = 'spacer'").join(seg, "seg_id").select("lo", "hi", "seg_pos")


_COUNTS = f"""WITH {o.STREETS} {o.SEGMENTS} {o.DEGREES} sp(spacing) AS (VALUES (4), (12), (40))
SELECT CAST(spacing AS BIGINT) AS spacing, CAST((SELECT count(*) FROM deg WHERE degree <> 2) + sum(ceil(len / spacing) - 1) AS BIGINT) AS anchors,
  CAST(sum(ceil(len / spacing)) AS BIGINT) AS gaps, CAST(max(least(len, spacing)) AS BIGINT) AS max_gap, CAST(sum(len) AS BIGINT) AS weight FROM seg, sp GROUP BY spacing"""


@query(_COUNTS)
def anchor_all_counts(lab):
    out = None
    for spacing in (4, 12, 40):
        g = lab.graph(spacing=spacing)
        a = g.anchors.agg(F.lit(spacing).cast("long").alias("spacing"), F.count("*").alias("anchors"))
        b = g.gaps.agg(F.count("*").alias("gaps"), F.max("len").alias("max_gap"), F.sum("len").alias("weight"))
        one = a.join(F.broadcast(b))  # two single rows
        out = one if out is None else out.unionByName(one)
    return out


@query(f"WITH {o.STREETS} {o.SEGMENTS} z AS (SELECT 1) SELECT CAST(max(least(len, 12)) AS BIGINT) AS max_gap, CAST(12 AS BIGINT) AS spacing FROM seg")
def anchor_max_gap(lab):
    return an.max_gap(lab.graph())


@query(f"""WITH {o.LINE} q AS (SELECT c_custkey AS query_id, n.loc + (c_custkey * 17) % n.w AS loc FROM customer JOIN n ON n.u = (c_custkey * 104729 + 7) % (SELECT e FROM len))
SELECT query_id, CAST(least(loc % 12, least(loc // 12 * 12 + 12, l) - loc) AS BIGINT) AS dist FROM q, len""")
def anchor_nearest(lab):
    return an.nearest_anchor(lab.queries("line"), lab.graph("line"), "query_id").select("query_id", "dist")


@query("SELECT 'ring' AS kind, CAST(0 AS BIGINT) AS seg_pos UNION ALL SELECT 'spacer', CAST(unnest(range(12, 125, 12)) AS BIGINT)")
def anchor_ring(lab):
    return lab.graph("ring").anchors.select("kind", F.coalesce("seg_pos", F.lit(0)).cast("long").alias("seg_pos"))


@query("""WITH c AS (SELECT conv_id, count(*) AS n, CAST(sum(CASE WHEN rev > 1 THEN 1 + n0 % 7 ELSE 0 END) AS BIGINT) AS len FROM (
  SELECT conv_id, length(text) AS n0, row_number() OVER (PARTITION BY conv_id ORDER BY turn DESC) AS rev FROM conversations) GROUP BY conv_id)
SELECT kind, CAST(sum(n) AS BIGINT) AS anchors FROM (
  SELECT 'isolated' AS kind, 1 AS n FROM c WHERE n = 1 UNION ALL SELECT 'junction', 2 FROM c WHERE n > 1 UNION ALL SELECT 'spacer', CAST(ceil(len / 12) AS BIGINT) - 1 FROM c WHERE n > 1 AND len > 12
) GROUP BY kind""")
def anchor_forest(lab):
    return lab.graph("forest").anchors.groupBy("kind").agg(F.count("*").alias("anchors"))


# ---- beacons on the line and the ring --------------------------------------------------------------------------------


def _line_places(lab, tuples):
    """Tuples of the line with the anchor's position instead of its id."""
    g = lab.graph("line")
    length = g.segments.select(F.col("length").alias("l"))
    at = g.anchors.join(F.broadcast(length)).select("anchor_id", F.coalesce("seg_pos", F.when(F.col("node_id") == 0, 0).otherwise(F.col("l"))).cast("long").alias("place"))
    return tuples.join(at, "anchor_id").drop("anchor_id")


_LINE = f"WITH {o.LINE} {o.LINE_POIS} {o.LINE_ANCHORS} {o.LINE_LABELS}"


@query(f"{_LINE} z AS (SELECT 1) SELECT CAST(loc AS BIGINT) AS place, poi_id, dist FROM lab WHERE j > 0 AND j % 3 = 0")
def beacon_line_full(lab):
    return _line_places(lab, lab.index("line", cap=None, propagation="full").tuples.select("anchor_id", "poi_id", "dist"))


@query(f"""{_LINE} r AS (SELECT *, row_number() OVER (PARTITION BY loc ORDER BY dist, poi_id) AS rank FROM lab WHERE j > 0 AND j % 3 = 0)
SELECT CAST(loc AS BIGINT) AS place, CAST(rank AS INTEGER) AS rank, poi_id, dist FROM r WHERE rank <= 5""")
def beacon_line_collated(lab):
    return _line_places(lab, lab.index("line", cap=5, propagation="full").tuples)


@query(f"""{_LINE} k AS (SELECT *, row_number() OVER (PARTITION BY loc ORDER BY dist, poi_id) AS nth FROM lab)
SELECT CAST(loc AS BIGINT) AS place, poi_id, dist FROM k WHERE nth <= 25 AND j > 0 AND j % 3 = 0""")
def beacon_line_capped(lab):
    return _line_places(lab, lab.index("line", cap=25, propagation="capped").tuples.select("anchor_id", "poi_id", "dist"))


@query(f"""{_LINE} z AS (SELECT 1) SELECT CAST(loc AS BIGINT) AS place, count(*) AS entries, CAST(min(dist) AS BIGINT) AS nearest FROM lab WHERE j > 0 AND j % 3 = 0 GROUP BY loc""")
def beacon_line_nested(lab):
    lists = bc.nested(lab.index("line", cap=None, propagation="full").tuples)
    return _line_places(lab, lists.select("anchor_id", F.size("entries").cast("long").alias("entries"), F.col("entries")[0]["dist"].alias("nearest")))


@query("""WITH e AS (SELECT row_number() OVER (ORDER BY least(n_nationkey, (n_nationkey + 1) % 25), greatest(n_nationkey, (n_nationkey + 1) % 25)) - 1 AS id, n_nationkey AS i,
    3 + n_regionkey AS w, sum(3 + n_regionkey) OVER (ORDER BY n_nationkey) - 3 - n_regionkey AS loc FROM nation),
p AS (SELECT s_suppkey AS poi_id, (CASE WHEN i = 24 THEN loc + w - (s_suppkey * 31) % w ELSE loc + (s_suppkey * 31) % w END) % 125 AS loc FROM supplier JOIN e ON e.id = (s_suppkey * 7919 + 13) % 25),
a AS (SELECT unnest(range(0, 125, 12)) AS loc),
d AS (SELECT a.loc, poi_id, (a.loc - p.loc + 125) % 125 AS fwd FROM a, p),
l AS (SELECT loc, poi_id, least(fwd, 125 - fwd) AS dist, row_number() OVER (PARTITION BY poi_id, fwd < 63 ORDER BY least(fwd, 125 - fwd)) AS j FROM d WHERE fwd > 0)
SELECT CAST(CASE WHEN loc = 0 THEN 0 ELSE least(loc, loc) END AS BIGINT) AS place, poi_id, CAST(dist AS BIGINT) AS dist FROM l WHERE j % 3 = 0""")
def beacon_ring(lab):
    g = lab.graph("ring")
    at = g.anchors.select("anchor_id", F.coalesce("seg_pos", F.lit(0)).cast("long").alias("place"))
    return lab.index("ring", cap=None, propagation="full").tuples.join(at, "anchor_id").select("place", "poi_id", "dist")


# ---- kNN: variants, strategies and baselines on the street lattice ---------------------------------------------------

from netknn.operators import analysis as al  # noqa: E402
from netknn.operators import baselines as bs  # noqa: E402
from netknn.operators import expand as ex  # noqa: E402
from netknn.operators import measures as ms  # noqa: E402
from netknn.operators import mixture as mx  # noqa: E402
from netknn.operators import zones as zn  # noqa: E402


@query(o.lattice_knn(5))
def knn_early_stop(lab):
    return kn.knn(lab.index(), lab.queries(), early_stop=True)


@query(o.lattice_knn(5))
def knn_top_k_read(lab):
    """Full propagation; of each list only the first k entries are read, so no others are made."""
    return kn.knn(lab.index(cap=K, propagation="full"), lab.queries(), top_k_read=True)


@query(o.lattice_knn(5))
def knn_capped_build(lab):
    return kn.knn(lab.index(cap=5, propagation="capped"), lab.queries())


@query(o.lattice_knn(5))
def knn_every_anchor(lab):
    """The naive index: stride 1."""
    return kn.knn(lab.index(stride=1), lab.queries())


@query(o.lattice_knn(5))
def knn_spacing_4_stride_5(lab):
    return kn.knn(lab.index(spacing=4, stride=5), lab.queries())


@query(o.lattice_knn(5))
def knn_spacing_40_stride_2(lab):
    return kn.knn(lab.index(spacing=40, stride=2), lab.queries())


@query(o.lattice_knn(5, pois=o.SPARSE))
def knn_sparse_far(lab):
    """Few POIs, so that the nearest are far."""
    return kn.knn(lab.index(sparse=True), lab.queries())


@query(o.lattice_knn(5))
def knn_frontier(lab):
    """Build and balls by relational rounds."""
    return kn.knn(lab.index(spacing=40, strategy="frontier"), lab.queries(), strategy="frontier")


@query(o.lattice_knn(5))
def knn_tiled(lab):
    """Build tile by tile."""
    g = lab.graph(spacing=40)
    index = lab.kept("tiled", make=lambda: bc.build_uniform(g, lab.pois(), stride=STRIDE, cap=CAP, propagation="capped", strategy="tiled", tiles=ex.tiles_by_place(g, 100.0)))
    return kn.knn(index, lab.queries())


@query(o.lattice_knn(5))
def knn_brute(lab):
    return bs.brute_knn(lab.graph(), lab.pois(), lab.queries())


@query(o.lattice_knn(5))
def knn_expansion(lab):
    return bs.expansion_knn(lab.graph(), lab.pois(), lab.queries())


def _regions(lab, widths):
    return lab.kept("regions", *widths, make=lambda: bs.build_region_shortcuts(lab.graph(), lab.pois(), list(widths)))


@query(o.lattice_knn(5))
def knn_region_shortcut(lab):
    return bs.region_knn(lab.graph(), _regions(lab, (40.0,)), lab.queries())


@query(o.lattice_knn(5))
def knn_region_two_levels(lab):
    return bs.region_knn(lab.graph(), _regions(lab, (25.0, 75.0)), lab.queries())


RHO = 30


def _neighbourhoods(lab):
    return lab.kept("neighbourhoods", make=lambda: bs.build_neighbourhoods(lab.graph(), lab.pois(), RHO))


@query(o.lattice_knn(5))
def knn_neighbourhood(lab):
    records, ends = _neighbourhoods(lab)
    return bs.neighbourhood_knn(lab.graph(), records, ends, RHO, lab.queries())


_PAIRS = f"WITH {o.STREETS} {o.spots()} {o.DISTANCE} SELECT query_id, poi_id, dist FROM d WHERE poi_id = query_id % (SELECT count(*) FROM supplier)"


def _pairs(lab):
    n = lab.pois().count()
    return lab.queries().select("query_id", "edge_id", "off", (F.col("query_id") % n).alias("poi_id"))


@query(_PAIRS)
def dist_bidirectional(lab):
    return bs.bidirectional_distance(lab.graph(), lab.pois(), _pairs(lab)).select("query_id", "poi_id", "dist")


@query(_PAIRS)
def dist_through_index(lab):
    return kn.poi_distance(lab.index(cap=None, propagation="full", on_demand=True), _pairs(lab))


@query(f"WITH {o.STREETS} {o.spots()} {o.DISTANCE} SELECT query_id, poi_id, dist FROM d WHERE dist <= 40")
def range_within(lab):
    """All POIs of each list, but none farther than asked for."""
    return kn.within(lab.index(cap=None, propagation="full", reach=40), lab.queries(), 40)


@query(o.lattice_knn(5, full=True))
def knn_full_lattice(lab):
    return kn.knn(lab.index("full"), lab.queries("full"))


@query(o.lattice_knn(3, extra="WHERE category = query_id % 25"))
def knn_category(lab):
    queries = lab.queries(k=3).withColumn("category", (F.col("query_id") % 25).cast("int"))
    index = lab.kept("by category", 3, make=lambda: bc.build_by_category(lab.graph(), lab.pois(), stride=STRIDE, cap=3))
    return kn.knn_category(index, lab.pois(), queries)


@query("""WITH e AS (SELECT row_number() OVER (ORDER BY least(n_nationkey, (n_nationkey + 1) % 25), greatest(n_nationkey, (n_nationkey + 1) % 25)) - 1 AS id, n_nationkey AS i,
    3 + n_regionkey AS w, sum(3 + n_regionkey) OVER (ORDER BY n_nationkey) - 3 - n_regionkey AS loc FROM nation),
p AS (SELECT s_suppkey AS poi_id, (CASE WHEN i = 24 THEN loc + w - (s_suppkey * 31) % w ELSE loc + (s_suppkey * 31) % w END) % 125 AS loc FROM supplier JOIN e ON e.id = (s_suppkey * 7919 + 13) % 25),
q AS (SELECT c_custkey AS query_id, (CASE WHEN i = 24 THEN loc + w - (c_custkey * 17) % w ELSE loc + (c_custkey * 17) % w END) % 125 AS loc FROM customer JOIN e ON e.id = (c_custkey * 104729 + 7) % 25),
d AS (SELECT query_id, poi_id, CAST(least((q.loc - p.loc + 125) % 125, (p.loc - q.loc + 125) % 125) AS BIGINT) AS dist FROM q, p)
SELECT query_id, CAST(rank AS INTEGER) AS rank, poi_id, dist FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, poi_id) AS rank FROM d) WHERE rank <= 5""")
def knn_ring(lab):
    return kn.knn(lab.index("ring"), lab.queries("ring"))


@query("""WITH t AS (SELECT conv_id, turn, 1 + length(text) % 7 AS w, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations),
e AS (SELECT row_number() OVER (ORDER BY conv_id, turn) - 1 AS id, conv_id, w, sum(w) OVER (PARTITION BY conv_id ORDER BY turn) - w AS loc FROM t WHERE nxt IS NOT NULL),
p AS (SELECT s_suppkey AS poi_id, conv_id, loc + (s_suppkey * 31) % w AS loc FROM supplier JOIN e ON e.id = (s_suppkey * 7919 + 13) % (SELECT count(*) FROM e)),
q AS (SELECT c_custkey AS query_id, conv_id, loc + (c_custkey * 17) % w AS loc FROM customer JOIN e ON e.id = (c_custkey * 104729 + 7) % (SELECT count(*) FROM e)),
d AS (SELECT query_id, poi_id, CAST(abs(q.loc - p.loc) AS BIGINT) AS dist FROM q JOIN p ON q.conv_id = p.conv_id)
SELECT query_id, CAST(rank AS INTEGER) AS rank, poi_id, dist FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, poi_id) AS rank FROM d) WHERE rank <= 5""")
def knn_forest(lab):
    """POIs in other components can't be reached and give no rows."""
    return kn.knn(lab.index("forest"), lab.queries("forest"))


# ---- check-ins and mixtures ------------------------------------------------------------------------------------------

_CK = f"WITH {o.STREETS} {o.CHECKINS}"


def _extent(lab):
    return lab.kept("extent", make=lambda: lab.network().nodes.agg(F.max("x"), F.max("y")).first())


def _checkins(lab):
    return lab.kept("checkins", make=lambda: fx.checkins(lab.spark, lab.sf_dir, *map(float, _extent(lab))).cache())


def _homes(lab, family: str = "spherical_varying") -> mx.Mixture:
    """Fixed parameters: the true homes with equal weights."""
    ex_, ey = map(float, _extent(lab))
    return mx.Mixture(tuple(mx.Cluster(0.25, fx_ * ex_, fy * ey, (f * ex_) ** 2, (f * ex_) ** 2) for fx_, fy, f in fx.HOMES), family)


@query(f"{_CK} {o.MIX} z AS (SELECT 1) SELECT event_id, round(f * 1000, 6) AS density FROM dens WHERE i = 0")
def mix_density(lab):
    c = _homes(lab).clusters[0]
    return _checkins(lab).select("event_id", F.round(mx.density(F.col("x"), F.col("y"), c.mu_x, c.mu_y, c.sigma) * 1000, 6).alias("density"))


@query(f"{_CK} {o.MIX} z AS (SELECT 1) SELECT round(sum(ll), 4) AS loglik, count(*) AS n FROM tot")
def mix_loglik(lab):
    return mx.log_likelihood(_checkins(lab), _homes(lab)).select(F.round("loglik", 4).alias("loglik"), "n")


@query(f"{_CK} {o.MIX} z AS (SELECT 1) SELECT event_id, CAST(i AS INTEGER) AS i, round(0.25 * f / t, 6) AS r FROM dens JOIN tot USING (event_id)")
def mix_responsibilities(lab):
    return mx.responsibilities(_checkins(lab), _homes(lab)).select("event_id", F.posexplode("r").alias("i", "r")).select("event_id", "i", F.round("r", 6).alias("r"))


@query(f"""{_CK} {o.MIX} w AS (SELECT i, x, y, 0.25 * f / t AS r FROM dens JOIN tot USING (event_id)),
mu AS (SELECT i, sum(r) AS n, sum(r * x) / sum(r) AS mx, sum(r * y) / sum(r) AS my FROM w GROUP BY i)
SELECT CAST(w.i AS INTEGER) AS cluster_id, round(any_value(n) / sum(sum(r)) OVER (), 6) AS pi, round(any_value(mx), 6) AS mu_x, round(any_value(my), 6) AS mu_y,
  round(sqrt(sum(r * ((x - mx) ** 2 + (y - my) ** 2)) / (2 * any_value(n))), 6) AS sigma FROM w JOIN mu ON w.i = mu.i GROUP BY w.i""")
def mix_em_step(lab):
    model = _homes(lab)
    row = mx.em_sums(_checkins(lab), model).first()
    moved = mx.Mixture(mx.m_step(row, model, 1e-9))
    return moved.table(lab.spark).select("cluster_id", *[F.round(c, 6).alias(c) for c in ("pi", "mu_x", "mu_y", "sigma")])


@query(f"{_CK} {o.MIX} z AS (SELECT 1) SELECT round(2 * sum(ll) - 15 * ln(count(*)), 4) AS bic FROM tot")
def mix_bic_fixed(lab):
    row = mx.log_likelihood(_checkins(lab), _homes(lab)).first()
    model = _homes(lab)
    scored = mx.Mixture(model.clusters, model.family, row["loglik"], 0, row["n"])
    return lab.spark.createDataFrame([(round(mx.bic(scored), 4),)], "bic double")


@query(f"{_CK} {o.MIX} z AS (SELECT 1) SELECT event_id, CAST(arg_min(i, (-f, i)) AS INTEGER) AS cluster_id FROM dens GROUP BY event_id")
def mix_assign(lab):
    return mx.assign(_checkins(lab), _homes(lab)).select("event_id", "cluster_id")


def _choice(lab, ceiling: int, search: str = "grow"):
    return lab.kept("choice", ceiling, search, make=lambda: mx.choose_k(_checkins(lab), ceiling, search=search, tol=1e-5, max_iter=40))


def _sampled_choice(lab, ceiling: int):
    points = lab.kept("sample", make=lambda: mx.checkins_sample(_checkins(lab)).cache())
    return lab.kept("sampled_choice", ceiling, make=lambda: mx.choose_k(points, ceiling, tol=1e-5, max_iter=40))


@query()
def mix_chosen_k(lab):
    """Ceilings 5, 10 and 20 on the sampled check-ins."""
    return ms.model_report(lab.spark, {c: _sampled_choice(lab, c) for c in (5, 10, 20)})


@query()
def mix_chosen_k_whole(lab):
    """Ceilings 5, 10 and 20 on all check-ins."""
    return ms.model_report(lab.spark, {c: _choice(lab, c) for c in (5, 10, 20)})


@query()
def mix_chosen_k_split(lab):
    return ms.model_report(lab.spark, {10: _choice(lab, 10, "split")})


@query()
def mix_null_model(lab):
    """Points without clusters: one is chosen."""
    points = fx.null_clusters(lab.spark, lab.sf_dir).cache()
    return ms.model_report(lab.spark, {10: mx.choose_k(points, 10, tol=1e-5, max_iter=40)})


@query()
def mix_families(lab):
    models = mx.choose_family(_checkins(lab), 4, tol=1e-4, max_iter=30)
    return lab.spark.createDataFrame([(f, m.k, m.loglik, mx.bic(m)) for f, m in models.items()], "family string, k int, loglik double, bic double")


@query()
def mix_recovery(lab):
    """Adjusted Rand index of the chosen clusters against the true homes."""
    return mx.adjusted_rand(mx.assign(_checkins(lab), _choice(lab, 10).model), "home", "cluster_id")


@query()
def kmeans_zones(lab):
    return mx.kmeans(_checkins(lab), 4)[0].groupBy("cluster_id").agg(F.count("*").alias("checkins"))


# ---- zones -----------------------------------------------------------------------------------------------------------

_ZONES = f"WITH {o.STREETS} {o.HOMES} ext AS (SELECT (SELECT CAST(max(x) AS DOUBLE) FROM gx) AS ex, (SELECT CAST(max(y) AS DOUBLE) FROM gy) AS ey), {o.ZONES}"


def _zone(lab):
    def make():
        at = zn.centres(_homes(lab), lab.network())
        return zn.zone_nodes(at, lab.network(), int(0.12 * max(_extent(lab))), graph=lab.graph()).cache()

    return lab.kept("zone", make=make)


def _hot_edges(lab):
    return lab.kept("hot_edges", make=lambda: zn.hot_subgraph(_zone(lab), lab.network().edges).cache())


def _flags(lab):
    return lab.kept("flags", make=lambda: zn.flag_gaps(lab.graph(), _hot_edges(lab)).cache())


def _zoned(lab, border: str, hot: int = 2, cold: int = 8, cap: int | None = CAP):
    propagation = "capped" if cap else "full"
    return lab.kept("zoned", border, hot, cold, cap, make=lambda: bc.build_zoned(lab.graph(), lab.pois(), _flags(lab), stride_hot=hot, stride_cold=cold, border=border, cap=cap, propagation=propagation))


@query(f"{_ZONES} z AS (SELECT 1) SELECT node_id, CAST(cluster_id AS INTEGER) AS cluster_id, dist FROM hot")
def zone_nodes(lab):
    return _zone(lab)


@query(f"{_ZONES} z AS (SELECT 1) SELECT edge_id FROM hot_edge")
def zone_edges(lab):
    return _hot_edges(lab)


@query(f"""{_ZONES} t AS (SELECT CAST((SELECT sum(w) FROM edges) AS BIGINT) AS weight, CAST((SELECT sum(w) FROM hot_edge) AS BIGINT) AS hot_weight)
SELECT weight, hot_weight, round(weight / hot_weight, 6) AS alpha, CAST(4.0 AS DOUBLE) AS beta FROM t""")
def zone_alpha(lab):
    return zn.alpha_beta(lab.network(), _hot_edges(lab), 2, 8).withColumn("alpha", F.round("alpha", 6))


def _late(lab):
    """Held-out check-ins of the last ten days on their nearest nodes."""
    return lab.kept("late", make=lambda: zn.snap_checkins(_checkins(lab).where("ts >= timestamp'2024-01-21'"), lab.network()))


@query(f"""{_ZONES} {o.CHECKINS.split(o.HOMES)[1].split('),', 1)[1]}
s AS (SELECT event_id, arg_min(node_id, (sqrt((ck.x - nodes.x) ** 2 + (ck.y - nodes.y) ** 2), node_id)) AS node_id FROM ck, nodes WHERE ts >= TIMESTAMP '2024-01-21' GROUP BY event_id)
SELECT count(*) AS points, round(avg(CASE WHEN node_id IN (SELECT node_id FROM hot) THEN 1.0 ELSE 0.0 END), 6) AS share FROM s""")
def zone_query_share(lab):
    return zn.zone_share(_late(lab), _zone(lab)).withColumn("share", F.round("share", 6))


@query()
def zone_from_counts(lab):
    return zn.zones_from_counts(_checkins(lab), lab.network(), tile=15.0, least=max(1, _checkins(lab).count() // 100))


@query(o.lattice_knn(5))
def knn_zoned_halo(lab):
    """Zone-wise radius; exact because anchors around a zone obey its stride."""
    return kn.knn(_zoned(lab, "halo"), lab.queries(), radius="zone")


@query(o.lattice_knn(5))
def knn_zoned_guarded(lab):
    """Edge-wise build, large radius everywhere."""
    return kn.knn(_zoned(lab, "edge"), lab.queries(), radius="guarded")


_HOT_KNN = f"""
WITH {o.STREETS} {o._SPOT.format(name="p", keep="category,", source=o.POIS, place="id * 7919 + 13", off="((id * 31) % e.w)", m=3)} {o.CHECKINS} {o.ZONES.split("centre AS (")[0]}
s AS (SELECT event_id, arg_min(node_id, (sqrt((ck.x - nodes.x) ** 2 + (ck.y - nodes.y) ** 2), node_id)) AS node_id FROM ck, nodes WHERE ts >= TIMESTAMP '2024-01-21' GROUP BY event_id),
q AS (SELECT event_id AS id, block, abs(x - x1) + abs(y - y1) AS o1, abs(x - x2) + abs(y - y2) AS o2, x1, y1, x2, y2 FROM s JOIN spot USING (node_id)),
{o.DISTANCE}
SELECT query_id, CAST(rank AS INTEGER) AS rank, poi_id, dist FROM (
  SELECT query_id, poi_id, dist, row_number() OVER (PARTITION BY query_id ORDER BY dist, poi_id) AS rank FROM d
) WHERE rank <= 5"""


@query(_HOT_KNN)
def knn_hot_queries(lab):
    """Queries of the last ten days, asked where people are."""
    at = _late(lab).join(nw.node_positions(lab.network()), "node_id")
    return kn.knn(_zoned(lab, "halo"), at.select(F.col("event_id").alias("query_id"), "edge_id", "off", F.lit(5).alias("k")))


def _hot_asked(lab):
    at = _late(lab).join(nw.node_positions(lab.network()), "node_id")
    return at.select(F.col("event_id").alias("query_id"), "edge_id", "off", F.lit(5).alias("k"))


def _fitted(lab, ceiling: int, border: str):
    """The zoned plan from check-ins on: mixture chosen on those before the last ten days, its zones, and the index with both strides."""

    def make():
        early = lab.kept("early", make=lambda: mx.places(_checkins(lab).where("ts < timestamp'2024-01-21'")).cache())
        model = lab.kept("fitted", ceiling, make=lambda: mx.choose_k(early, ceiling, tol=1e-5, max_iter=40, weight=F.col("weight")).model)
        hot = zn.zone_nodes(zn.centres(model, lab.network()), lab.network(), int(0.12 * max(_extent(lab))), graph=lab.graph())
        flags = cut(zn.flag_gaps(lab.graph(), zn.hot_subgraph(hot, lab.network().edges)))
        return bc.build_zoned(lab.graph(), lab.pois(), flags, stride_hot=2, stride_cold=8, border=border, cap=CAP, propagation="capped")

    return lab.kept("fitted_index", ceiling, border, make=make)


@query(o.lattice_knn(5))
def knn_fitted_zones(lab):
    """Zones of the mixture fitted on earlier check-ins, at most ten clusters; uniform queries."""
    return kn.knn(_fitted(lab, 10, "halo"), lab.queries(), radius="zone")


@query(o.lattice_knn(5))
def knn_fitted_zones_5(lab):
    return kn.knn(_fitted(lab, 5, "halo"), lab.queries(), radius="zone")


@query(o.lattice_knn(5))
def knn_fitted_zones_20(lab):
    return kn.knn(_fitted(lab, 20, "halo"), lab.queries(), radius="zone")


@query(o.lattice_knn(5))
def knn_fitted_guarded(lab):
    return kn.knn(_fitted(lab, 10, "edge"), lab.queries(), radius="guarded")


@query(_HOT_KNN)
def knn_fitted_hot(lab):
    """Queries of the last ten days, asked where people are, on zones fitted on the days before."""
    return kn.knn(_fitted(lab, 10, "halo"), _hot_asked(lab), radius="zone")


@query(_HOT_KNN)
def knn_uniform_hot(lab):
    return kn.knn(lab.index(), _hot_asked(lab))


@query(o.lattice_knn(5))
def knn_tiled_default(lab):
    """The tiled build with the tiles that it chooses itself."""
    index = bc.build_uniform(lab.graph(), lab.pois(), stride=STRIDE, cap=CAP, propagation="capped", strategy="tiled")
    return kn.knn(index, lab.queries())


@query("SELECT CAST(0 AS BIGINT) AS mismatches")
def beacon_distances_sound(lab):
    return ms.sound_tuples(lab.index(), lab.pois()).select("mismatches")


@query(f"""WITH {o.STREETS} {o.spots()} {o.DEGREES}
j AS (SELECT n.node_id, n.x, n.y FROM nodes n JOIN deg USING (node_id) WHERE degree > 2),
d AS (SELECT node_id, id AS poi_id, CAST(least(o1 + abs(x - x1) + abs(y - y1), o2 + abs(x - x2) + abs(y - y2)) AS BIGINT) AS dist FROM j, p)
SELECT node_id, CAST(rank AS INTEGER) AS rank, poi_id, dist FROM (SELECT *, row_number() OVER (PARTITION BY node_id ORDER BY dist, poi_id) AS rank FROM d WHERE dist > 0) WHERE rank <= 10""")
def beacon_every_anchor(lab):
    t = lab.index(spacing=40, stride=1, cap=10, propagation="full").tuples
    return t.join(lab.graph(spacing=40).anchors.where("kind = 'junction'"), "anchor_id").select("node_id", "rank", "poi_id", "dist")


# ---- costs and analysis ----------------------------------------------------------------------------------------------


@query(f"""WITH {o.STREETS} {o.spots()} {o.DEGREES} j AS (SELECT n.node_id, n.x, n.y FROM nodes n JOIN deg USING (node_id) WHERE degree > 2)
SELECT id AS query_id, count(*) AS junctions FROM q, j WHERE least(o1 + abs(x - x1) + abs(y - y1), o2 + abs(x - x2) + abs(y - y2)) <= 40 GROUP BY id""")
def ball_sizes(lab):
    """Junctions within one stride of 40 of each query; the balls need no stored distances."""
    graph = lab.graph(spacing=40)
    placed, balls = kn.balls_around(graph, kn.positions(lab.queries(), graph).withColumn("radius", F.lit(40)))
    inside = balls.join(lab.graph(spacing=40).anchors.where("kind = 'junction'"), "anchor_id")
    return placed.select("query_id", "place").join(inside, F.col("place") == F.col("source_id")).groupBy("query_id").agg(F.count("*").alias("junctions"))


@query()
def cost_report(lab):
    """What each query visits, against the estimates, and the modelled cost."""
    costs = ms.visited(lab.index(), lab.queries())
    return costs.join(ms.modelled_cost(costs, SPACING, CAP), "query_id")


@query()
def cost_percentiles(lab):
    return ms.cost_percentiles(ms.visited(lab.index(), lab.queries()))


@query()
def beacon_multiplicity(lab):
    """How many beacons within the radius know a POI; one is enough."""
    return ms.beacon_multiplicity(lab.index(), lab.queries()).groupBy("n").agg(F.count("*").alias("pairs"))


@query(f"WITH {o.STREETS} {o.spots()} {o.DISTANCE} SELECT DISTINCT query_id, CAST(1.0 AS DOUBLE) AS recall, CAST(0 AS BIGINT) AS max_abs_error FROM d")
def exactness_report(lab):
    truth = bs.brute_knn(lab.graph(), lab.pois(), lab.queries())
    return ms.exactness(kn.knn(lab.index(), lab.queries()), truth)


@query()
def storage_report(lab):
    out = None
    plans = [("uniform", lab.index()), ("every_anchor", lab.index(stride=1)), ("zoned_halo", _zoned(lab, "halo")), ("zoned_edge", _zoned(lab, "edge"))]
    for name, index in plans:
        one = ms.storage_report(index).withColumn("plan", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query(f"WITH {o.STREETS} z AS (SELECT 1) SELECT round(sum(w) * 10 / 12.0, 6) AS tuples_estimate FROM edges")
def storage_estimate(lab):
    return ms.storage_estimate(lab.network(), SPACING, CAP)


@query()
def storage_cube(lab):
    """Tuples by stride and cap, with totals."""
    out = None
    for stride in (1, 2, 3, 5):
        t = lab.index(stride=stride).tuples.groupBy("rank").agg(F.count("*").alias("tuples")).withColumn("stride", F.lit(stride))
        out = t if out is None else out.unionByName(t)
    return out.cube("stride", "rank").agg(F.sum("tuples").alias("tuples"))


@query()
def setup_comparison(lab):
    """Set-up time and tuples of each index on the street lattice; see bench.py for the larger one."""
    rows = []
    plans = {
        "uniform_capped": lambda: bc.build_uniform(lab.graph(), lab.pois(), stride=STRIDE, cap=CAP, propagation="capped"),
        "uniform_full": lambda: bc.build_uniform(lab.graph(), lab.pois(), stride=STRIDE, cap=CAP, propagation="full"),
        "zoned_halo": lambda: bc.build_zoned(lab.graph(), lab.pois(), _flags(lab), cap=CAP, propagation="capped"),
    }
    for name, build in plans.items():
        rows.append(ms.timed_build(name, build)[1])
    import time

    began = time.perf_counter()
    n = bs.build_region_shortcuts(lab.graph(), lab.pois(), [40.0])["shortcuts"].count()
    rows.append({"method": "region_shortcut", "seconds": time.perf_counter() - began, "tuples": n})
    began = time.perf_counter()
    n = bs.build_neighbourhoods(lab.graph(), lab.pois(), RHO)[0].count()
    rows.append({"method": "neighbourhood", "seconds": time.perf_counter() - began, "tuples": n})
    return lab.spark.createDataFrame([(r["method"], r["seconds"], r["tuples"]) for r in rows], "method string, seconds double, tuples long")


@query()
def visits_by_method(lab):
    """Mean nodes settled by each query method."""
    records, ends = _neighbourhoods(lab)
    runs = {
        "expansion": bs.expansion_knn(lab.graph(), lab.pois(), lab.queries(), visits=True),
        "region_shortcut": bs.region_knn(lab.graph(), _regions(lab, (40.0,)), lab.queries(), visits=True),
        "neighbourhood": bs.neighbourhood_knn(lab.graph(), records, ends, RHO, lab.queries(), visits=True),
        "beacon_ball": ms.visited(lab.index(), lab.queries()).select("query_id", F.col("visited_nodes").alias("visited")),
    }
    out = None
    for name, df in runs.items():
        one = df.agg(F.lit(name).alias("method"), F.count("*").alias("queries"), F.round(F.avg("visited"), 6).alias("mean_visited"))
        out = one if out is None else out.unionByName(one)
    return out


@query()
def plan_gain(lab):
    """Measured gain of the zoned over the uniform plan at about equal storage, for hot and cold queries."""
    uniform = ms.visited(lab.index(stride=6), lab.queries())
    zoned = ms.visited(_zoned(lab, "halo"), lab.queries())
    return ms.plan_gain(uniform, zoned, kn.query_zone(lab.queries(), _flags(lab), lab.graph()))


@query("""SELECT alpha, beta, round(alpha * beta / (alpha + beta - 1), 6) AS h, round((alpha * beta / (alpha + beta - 1)) ** 2, 6) AS speedup, round(least(alpha, beta) ** 2 / 4, 6) AS bound
FROM (SELECT DISTINCT CAST(l_quantity AS DOUBLE) AS alpha, CAST(l_linenumber AS DOUBLE) AS beta FROM lineitem)""")
def analysis_grid(lab):
    """Every pair of shares that the line items hold."""
    return al.analysis_grid(_cases(lab))


def _cases(lab, *more):
    """Distinct (alpha, beta, ...): quantities stand for alpha, line numbers for beta."""
    items = table(lab.spark, lab.sf_dir, "lineitem")
    return items.select(F.col("l_quantity").cast("double").alias("alpha"), F.col("l_linenumber").cast("double").alias("beta"), *more).distinct()


_PAIRS_OF = "SELECT DISTINCT CAST(l_quantity AS DOUBLE) AS alpha, CAST(l_linenumber AS DOUBLE) AS beta"
_CASES = f"c AS (SELECT *, alpha * beta / (alpha + beta - 1.0) AS h FROM ({_PAIRS_OF} FROM lineitem))"


@query(f"""WITH {_CASES}, v AS (SELECT *, s / h AS hot FROM c, (SELECT CAST(unnest([6, 9]) AS DOUBLE) AS s)),
u AS (SELECT *, CAST(greatest(1, ceil(round(hot, 9))) AS BIGINT) AS uh, CAST(greatest(1, ceil(round(hot * beta, 9))) AS BIGINT) AS uc FROM v)
SELECT alpha, beta, s AS stride, round(hot, 6) AS stride_hot, round(hot * beta, 6) AS stride_cold, uh AS hot_up, uc AS cold_up, round((1 / alpha / uh + (1 - 1 / alpha) / uc) * s, 6) AS storage_ratio FROM u""")
def analysis_equal_storage(lab):
    return al.equal_storage_strides(_cases(lab).withColumn("stride", F.explode(F.array(F.lit(6.0), F.lit(9.0)))))


@query(f"""WITH v AS (SELECT *, 1 / h ** 2 AS hot, (beta / h) ** 2 AS cold FROM (SELECT *, alpha * beta / (alpha + beta - 1.0) AS h FROM ({_PAIRS_OF}, round(l_discount * 10, 1) AS p FROM lineitem)))
SELECT alpha, beta, CAST(p AS DOUBLE) AS p, round(p * hot + (1 - p) * cold, 7) AS rel_cost, round(greatest(CASE WHEN cold > hot THEN (cold - 1) / (cold - hot) ELSE 0 END, 0), 7) AS break_even FROM v""")
def analysis_mixed(lab):
    """Ten times the discount stands for the share of hot queries."""
    return al.mixed_cost(_cases(lab, F.round(F.col("l_discount") * 10, 1).alias("p")))


# ---- SQL and streams ---------------------------------------------------------------------------------------------------

from netknn.operators import sql as sq  # noqa: E402
from netknn.streaming import streams as st  # noqa: E402


@query(o.lattice_knn(5))
def knn_sql_udtf(lab):
    sq.register_knn(lab.spark, lab.index())
    sq.place_queries(lab.index(), lab.queries()).createOrReplaceTempView("placed_queries")
    return lab.spark.sql("SELECT query_id, rank, poi_id, dist FROM knn_lookup(TABLE(placed_queries) PARTITION BY gap_id)")


@query(f"{_CK} {o.MIX} z AS (SELECT 1) SELECT event_id, round(f * 1000, 6) AS density FROM dens WHERE i = 1")
def sql_zone_density(lab):
    sq.register_functions(lab.spark)
    c = _homes(lab).clusters[1]
    _checkins(lab).createOrReplaceTempView("checkins_view")
    return lab.spark.sql(f"SELECT event_id, round(zone_density(x, y, {c.mu_x!r}D, {c.mu_y!r}D, {c.sigma!r}D) * 1000, 6) AS density FROM checkins_view")


@query("SELECT time_bucket(INTERVAL 1 HOUR, ts) AS started, event_type, count(*) AS checkins FROM events GROUP BY 1, 2")
def stream_checkin_windows(lab):
    stream = st.read_stream(lab.spark, lab.sf_dir, "events")
    rows = st.run_to_end(st.checkin_windows(stream, "1 hour", by="event_type"), "stream_checkin_windows_sink", "complete")
    return rows.select(F.col("window.start").alias("started"), "event_type", "checkins")


@query(o.lattice_knn(5))
def stream_knn(lab):
    net = lab.network()
    n = net.edges.count()
    customers = st.read_stream(lab.spark, lab.sf_dir, "customer").select(F.col("c_custkey").cast("long").alias("query_id"))
    at = customers.withColumn("edge_id", F.pmod(F.col("query_id") * 104729 + 7, F.lit(n))).join(net.edges.select("edge_id", "w"), "edge_id").withColumn("off", F.pmod(F.col("query_id") * 17, F.col("w")))
    return st.run_to_end(st.knn_stream(at.select("query_id", "edge_id", "off", F.lit(5).alias("k")), lab.index()), "stream_knn_sink")


@query(f"""{_CK} {o.MIX} z AS (SELECT 1) SELECT time_bucket(INTERVAL 1 DAY, ts) AS started, round(avg(ll), 6) AS mean_loglik, count(*) AS checkins
FROM tot JOIN (SELECT event_id, ts FROM ck) USING (event_id) GROUP BY 1""")
def stream_zone_drift(lab):
    """How well each day's check-ins on the stream fit the fixed homes."""
    events = st.read_stream(lab.spark, lab.sf_dir, "events")
    points = fx.checkins(lab.spark, lab.sf_dir, *map(float, _extent(lab)), events=events)
    return st.run_to_end(st.zone_drift(points, _homes(lab), "1 day"), "stream_zone_drift_sink", "complete").select(F.col("window.start").alias("started"), F.round("mean_loglik", 6).alias("mean_loglik"), "checkins")
