"""Gaussian mixtures of check-ins: densities, EM over DataFrames, and the choice of the number of clusters.

A pass over the check-ins is one aggregate of a few sums per cluster with the current model as
literals; only these sums reach the driver.  The log-likelihood of a pass belongs to the model that went in.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from netknn.schema import CLUSTERS

FAMILIES = ("spherical_equal", "spherical_varying", "diagonal", "full")
_PARAMETERS = {"spherical_equal": lambda k: 3 * k, "spherical_varying": lambda k: 4 * k - 1, "diagonal": lambda k: 5 * k - 1, "full": lambda k: 6 * k - 1}


@dataclass(frozen=True)
class Cluster:
    """Weight, centre and covariance [[sxx, sxy], [sxy, syy]]."""

    pi: float
    mu_x: float
    mu_y: float
    sxx: float
    syy: float
    sxy: float = 0.0

    @property
    def sigma(self) -> float:
        return math.sqrt((self.sxx + self.syy) / 2)


@dataclass(frozen=True)
class Mixture:
    clusters: tuple[Cluster, ...]
    family: str = "spherical_varying"
    loglik: float = float("nan")
    iterations: int = 0
    n: int = 0
    trace: tuple[float, ...] = field(default=())

    @property
    def k(self) -> int:
        return len(self.clusters)

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(i, c.pi, c.mu_x, c.mu_y, c.sigma) for i, c in enumerate(self.clusters)], CLUSTERS)


def density(x: Column, y: Column, mu_x: float, mu_y: float, sigma: float) -> Column:
    """Density of one isotropic cluster at a place."""
    d2 = (x - F.lit(mu_x)) ** 2 + (y - F.lit(mu_y)) ** 2
    return F.exp(-d2 / (2 * sigma**2)) / (2 * math.pi * sigma**2)


def _logit(c: Cluster, x: Column, y: Column) -> Column:
    dx, dy = x - F.lit(c.mu_x), y - F.lit(c.mu_y)
    det = c.sxx * c.syy - c.sxy**2
    quad = (dx * dx * c.syy - 2 * dx * dy * c.sxy + dy * dy * c.sxx) / det
    return F.lit(math.log(c.pi) - math.log(2 * math.pi) - 0.5 * math.log(det)) - quad / 2


def _scored(points: DataFrame, model: Mixture) -> DataFrame:
    """What the caller's columns hold, the logits, and the log of the mixture's density by log-sum-exp."""
    logits = [F.col(f"_a{i}") for i in range(model.k)]
    scored = points.withColumns({f"_a{i}": _logit(c, F.col("x"), F.col("y")) for i, c in enumerate(model.clusters)})
    scored = scored.withColumn("_top", F.greatest(*logits) if len(logits) > 1 else logits[0])
    total = reduce(lambda s, a: s + F.exp(a - F.col("_top")), logits, F.lit(0.0))
    return scored.select(*points.columns, *logits, (F.col("_top") + F.log(total)).alias("_ll"))


def places(points: DataFrame) -> DataFrame:
    """(x, y, weight): each place once, with the number of its check-ins."""
    return points.where("x is not null and y is not null").groupBy("x", "y").agg(F.count("*").cast("double").alias("weight"))


def log_likelihood(points: DataFrame, model: Mixture, weight: Column | None = None) -> DataFrame:
    ll, n = (F.col("_ll"), F.count("*")) if weight is None else (weight * F.col("_ll"), F.sum(weight).cast("long"))
    return _scored(points.where("x is not null and y is not null"), model).agg(F.sum(ll).alias("loglik"), n.alias("n"))


def responsibilities(points: DataFrame, model: Mixture) -> DataFrame:
    """``points`` with ``r``, each cluster's share in the place."""
    r = F.array(*[F.exp(F.col(f"_a{i}") - F.col("_ll")) for i in range(model.k)])
    return _scored(points, model).select(*points.columns, r.alias("r"))


def assign(points: DataFrame, model: Mixture) -> DataFrame:
    """``points`` with cluster_id, the cluster with the largest share (the first of equals)."""
    logits = F.array(*[F.col(f"_a{i}") for i in range(model.k)])
    return _scored(points, model).select(*points.columns, (F.array_position(logits, F.array_max(logits)) - 1).cast("int").alias("cluster_id"))


def em_sums(points: DataFrame, model: Mixture, weight: Column | None = None) -> DataFrame:
    """One row: log-likelihood and for each cluster the sums of r, r dx, r dy, r dx², r dy², r dx dy around its present centre.

    Check-ins without a place don't count.
    """
    scored = _scored(points.where("x is not null and y is not null"), model)
    w = weight if weight is not None else F.lit(1.0)
    sums = [F.sum(w * F.col("_ll")).alias("loglik"), F.sum(w).alias("n")]
    for i, c in enumerate(model.clusters):
        r = w * F.exp(F.col(f"_a{i}") - F.col("_ll"))
        dx, dy = F.col("x") - F.lit(c.mu_x), F.col("y") - F.lit(c.mu_y)
        for name, e in (("r", r), ("x", r * dx), ("y", r * dy), ("xx", r * dx * dx), ("yy", r * dy * dy), ("xy", r * dx * dy)):
            sums.append(F.sum(e).alias(f"{name}{i}"))
    return scored.agg(*sums)


def m_step(row, model: Mixture, floor: float) -> tuple[Cluster, ...]:
    """New clusters from the sums of a pass; one that holds fewer than two check-ins goes, and no spread falls under the floor."""
    n = row["n"]
    moved = []
    for i, c in enumerate(model.clusters):
        r = row[f"r{i}"]
        if r < 2:
            continue
        mx, my = row[f"x{i}"] / r, row[f"y{i}"] / r
        moved.append([r, c.mu_x + mx, c.mu_y + my, row[f"xx{i}"] / r - mx * mx, row[f"yy{i}"] / r - my * my, row[f"xy{i}"] / r - mx * my])
    if not moved:  # too few check-ins to move anything
        return model.clusters
    total = sum(m[0] for m in moved)
    pooled = sum(m[0] * (m[3] + m[4]) / 2 for m in moved) / total
    out = []
    for r, x, y, xx, yy, xy in moved:
        if model.family == "spherical_equal":
            xx, yy, xy = pooled, pooled, 0.0
        elif model.family == "spherical_varying":
            xx, yy, xy = (xx + yy) / 2, (xx + yy) / 2, 0.0
        elif model.family == "diagonal":
            xy = 0.0
        xx, yy = max(xx, floor**2), max(yy, floor**2)
        xy = max(min(xy, 0.999 * math.sqrt(xx * yy)), -0.999 * math.sqrt(xx * yy))
        out.append(Cluster(r / (n if total >= n else total), x, y, xx, yy, xy))
    return tuple(out)


def one_cluster(points: DataFrame, family: str = "spherical_varying", weight: Column | None = None) -> Mixture:
    """The closed form for a single cluster."""
    points = points.where("x is not null and y is not null")

    def mean(e: Column) -> Column:
        return F.avg(e) if weight is None else F.sum(weight * e) / F.sum(weight)

    m = points.agg(mean(F.col("x")).alias("x"), mean(F.col("y")).alias("y"), (F.count("*") if weight is None else F.sum(weight)).alias("n")).first()
    if not m["n"]:
        raise ValueError("no check-ins to cluster")
    dx, dy = F.col("x") - F.lit(m["x"]), F.col("y") - F.lit(m["y"])
    v = points.agg(mean(dx * dx).alias("xx"), mean(dy * dy).alias("yy"), mean(dx * dy).alias("xy")).first()
    xx, yy, xy = max(v["xx"], 1e-18), max(v["yy"], 1e-18), v["xy"]
    if family.startswith("spherical"):
        xx = yy = (xx + yy) / 2
    return Mixture((Cluster(1.0, m["x"], m["y"], xx, yy, xy if family == "full" else 0.0),), family, n=int(m["n"]))


def split_cluster(model: Mixture, which: int) -> Mixture:
    """The cluster's centre moves both ways along its longer axis; the halves share the weight."""
    c = model.clusters[which]
    angle = 0.5 * math.atan2(2 * c.sxy, c.sxx - c.syy) if c.sxx != c.syy or c.sxy else 0.0
    step = math.sqrt(max(c.sxx, c.syy))
    halves = [Cluster(c.pi / 2, c.mu_x + s * step * math.cos(angle), c.mu_y + s * step * math.sin(angle), c.sxx, c.syy, c.sxy) for s in (1, -1)]
    rest = [x for i, x in enumerate(model.clusters) if i != which]
    return Mixture((*rest, *halves), model.family, n=model.n)


def widest(model: Mixture) -> int:
    return max(range(model.k), key=lambda i: model.clusters[i].pi * (model.clusters[i].sxx + model.clusters[i].syy))


def run_em(points: DataFrame, start: Mixture, *, tol: float = 1e-6, max_iter: int = 100, floor: float | None = None, weight: Column | None = None) -> Mixture:
    """EM from a given model until the log-likelihood's relative gain falls under ``tol``."""
    if floor is None:
        box = points.agg(F.max("x") - F.min("x"), F.max("y") - F.min("y")).first()
        floor = 1e-6 * max(box[0] or 0, box[1] or 0, 1e-9)
    model, trace = start, []
    for iteration in range(max_iter):
        row = em_sums(points, model, weight).first()
        trace.append(row["loglik"])
        scored = Mixture(model.clusters, model.family, row["loglik"], iteration, int(row["n"]), tuple(trace))
        if len(trace) > 1 and abs(trace[-1] - trace[-2]) <= tol * abs(trace[-2]):
            return scored
        model = Mixture(m_step(row, model, floor), model.family)
    final = log_likelihood(points, model, weight).first()
    return Mixture(model.clusters, model.family, final["loglik"], max_iter, int(final["n"]), (*trace, final["loglik"]))


def fit_mixture(points: DataFrame, k: int, *, family: str = "spherical_varying", tol: float = 1e-6, max_iter: int = 100) -> Mixture:
    """k clusters, grown from one by splitting the widest and running EM each time; the start is deterministic."""
    if family not in FAMILIES:
        raise ValueError(f"family is one of {FAMILIES}")
    model = run_em(points, one_cluster(points, family), tol=tol, max_iter=max_iter)
    while model.k < k:
        grown = run_em(points, split_cluster(model, widest(model)), tol=tol, max_iter=max_iter)
        if grown.k <= model.k:
            return grown
        model = grown
    return model


def bic(model: Mixture) -> float:
    """Twice the log-likelihood less the parameters times log n; larger is better."""
    return 2 * model.loglik - _PARAMETERS[model.family](model.k) * math.log(model.n)


@dataclass(frozen=True)
class Choice:
    model: Mixture
    tried: tuple[tuple[int, float, float, int], ...]  # k, log-likelihood, BIC, iterations


def choose_k(points: DataFrame, k_max: int, *, search: str = "grow", patience: int = 2, family: str = "spherical_varying", tol: float = 1e-6, max_iter: int = 100, weight: Column | None = None) -> Choice:
    """The number of clusters up to ``k_max`` by BIC.

    "grow" adds one cluster at a time until BIC has not improved for ``patience`` steps; "split" tries to halve each
    cluster in turn and keeps a split that raises BIC.  ``weight``: how many check-ins a row stands for (see ``places``).
    """
    model = run_em(points, one_cluster(points, family, weight), tol=tol, max_iter=max_iter, weight=weight)
    best, tried = model, [(1, model.loglik, bic(model), model.iterations)]

    def note(m: Mixture) -> None:
        tried.append((m.k, m.loglik, bic(m), m.iterations))

    if search == "grow":
        misses = 0
        while model.k < k_max and misses < patience:
            grown = run_em(points, split_cluster(model, widest(model)), tol=tol, max_iter=max_iter, weight=weight)
            if grown.k <= model.k:
                break
            model = grown
            note(model)
            best, misses = (model, 0) if bic(model) > bic(best) else (best, misses + 1)
    elif search == "split":
        queue = [0]
        while queue and best.k < k_max:
            which = queue.pop(0)
            halved = run_em(points, split_cluster(best, which), tol=tol, max_iter=max_iter, weight=weight)
            note(halved)
            if halved.k > best.k and bic(halved) > bic(best):
                best = halved
                queue = sorted(range(best.k), key=lambda i: -best.clusters[i].pi * best.clusters[i].sigma)
    else:
        raise ValueError("search is grow or split")
    return Choice(best, tuple(tried))


def choose_family(points: DataFrame, k: int, **options) -> dict[str, Mixture]:
    """The same number of clusters under each covariance family, for comparison by BIC."""
    return {family: fit_mixture(points, k, family=family, **options) for family in FAMILIES}


def kmeans(points: DataFrame, k: int, seed: int = 42):
    """Baseline that needs k beforehand: (points with cluster_id, list of centres)."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    vectors = VectorAssembler(inputCols=["x", "y"], outputCol="_v").transform(points)
    model = KMeans(k=k, seed=seed, featuresCol="_v", predictionCol="cluster_id").fit(vectors)
    return model.transform(vectors).drop("_v"), [tuple(map(float, c)) for c in model.clusterCenters()]


def checkins_sample(points: DataFrame, n: int = 8523) -> DataFrame:
    """``n`` check-ins from the whole table, those with the least hashes of their event ids: a repeatable sample."""
    return points.orderBy(F.xxhash64("event_id"), "event_id").limit(n)


def adjusted_rand(pairs: DataFrame, a: str, b: str) -> DataFrame:
    """One row: the adjusted Rand index of two labellings, from their contingency counts."""
    def choose2(c):
        return F.col(c) * (F.col(c) - 1) / 2

    cells = pairs.groupBy(a, b).count()
    both = cells.agg(F.sum(choose2("count")).alias("both"), F.sum("count").alias("n"))
    left = cells.groupBy(a).agg(F.sum("count").alias("c")).agg(F.sum(choose2("c")).alias("l"))
    right = cells.groupBy(b).agg(F.sum("count").alias("c")).agg(F.sum(choose2("c")).alias("r"))
    row = both.join(F.broadcast(left)).join(F.broadcast(right))  # three single rows
    expected = F.col("l") * F.col("r") / (F.col("n") * (F.col("n") - 1) / 2)
    return row.select(((F.col("both") - expected) / ((F.col("l") + F.col("r")) / 2 - expected)).alias("adjusted_rand"))
