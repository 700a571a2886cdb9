"""Approximate nearest neighbours by largest inner product on robust-pruned directed graphs.

The inner product becomes a distance by one more component that brings all vectors to the same
length.  Vectors are dealt evenly into shards of bounded size.  A shard's graph grows in batches: a
greedy beam search from the middle proposes neighbours for the batch, pruning keeps a candidate only if no
kept one is closer to it by the relaxed factor, and the reverse edges are pruned the same way; one more
edge to the next vector in line keeps every vector reachable.  Graphs are written once.  Query
vectors are packed into blocks of bounded size; every block meets every shard in a task of its own and
leaves its best of each shard, from which the best of all are taken.

Equal vectors enter a graph once, with as many of their smallest ids as an answer could hold.

Defined results: null, empty and zero vectors and those with null or non-finite components take no part;
vectors of different lengths don't meet; repeated rows of one id count as one; a query's own id is not a candidate.
"""

from __future__ import annotations

from math import ceil

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from netknn.llm.vectors import usable
from netknn.plans.session import cut

SHARD = 4000  # vectors of one graph, about
QUERY_BLOCK = 2048


class Graph:
    """Vectors with the out-neighbours of each; ``edges`` is padded with -1."""

    def __init__(self, vectors: np.ndarray, edges: np.ndarray, start: int):
        self.vectors, self.edges, self.start = vectors, edges, start
        self.norm2 = np.einsum("ij,ij->i", vectors, vectors)

    def search(self, queries: np.ndarray, beam: int, stride: int = 4) -> tuple[np.ndarray, np.ndarray]:
        """Ids (-1: none) and squared distances less the query's own square, nearest first."""
        m, n = len(queries), len(self.vectors)
        seen = np.zeros((m, n), dtype=bool)
        ids = np.full((m, beam), -1, dtype=np.int64)
        gap = np.full((m, beam), np.inf, dtype=np.float32)
        done = np.ones((m, beam), dtype=bool)
        ids[:, 0], done[:, 0], seen[:, self.start] = self.start, False, True
        gap[:, 0] = self.norm2[self.start] - 2 * (queries @ self.vectors[self.start])
        live = np.arange(m)
        while len(live):
            open_first = np.argsort(done[live], axis=1, kind="stable")[:, :stride]
            take = ~np.take_along_axis(done[live], open_first, axis=1)
            nodes = np.where(take, np.take_along_axis(ids[live], open_first, axis=1), -1)
            done[live[:, None], open_first] = True
            around = np.where(nodes[:, :, None] >= 0, self.edges[nodes], -1).reshape(len(live), -1)
            new = (around >= 0) & ~seen[live[:, None], around]
            # An id twice in one step counts once.
            order = np.sort(np.where(new, around, -1), axis=1)
            order[:, 1:][order[:, 1:] == order[:, :-1]] = -1
            around, new = order, order >= 0
            seen[live[:, None], around] |= new
            step = self.norm2[around] - 2 * np.matmul(self.vectors[around], queries[live][:, :, None])[:, :, 0]
            step = np.where(new, step, np.inf)
            all_gap = np.concatenate([gap[live], step], axis=1)
            all_ids = np.concatenate([ids[live], np.where(new, around, -1)], axis=1)
            all_done = np.concatenate([done[live], ~new], axis=1)
            best = np.argpartition(all_gap, beam - 1, axis=1)[:, :beam]
            best = np.take_along_axis(best, np.argsort(np.take_along_axis(all_gap, best, axis=1), axis=1), axis=1)
            gap[live] = np.take_along_axis(all_gap, best, axis=1)
            ids[live] = np.take_along_axis(all_ids, best, axis=1)
            done[live] = np.take_along_axis(all_done, best, axis=1)
            live = live[~done[live].all(axis=1)]
        return ids, gap


def robust_prune(vectors: np.ndarray, points: np.ndarray, near: np.ndarray, degree: int, relax: float) -> np.ndarray:
    """For each of ``points`` at most ``degree`` of its candidates ``near`` (-1: none), nearest first and diverse."""
    own = vectors[points]
    cand = np.where((near == points[:, None]), -1, near)
    x = vectors[cand]
    gap = ((x - own[:, None, :]) ** 2).sum(axis=2)
    gap[cand < 0] = np.inf
    order = np.argsort(gap, axis=1)
    cand, gap = np.take_along_axis(cand, order, axis=1), np.take_along_axis(gap, order, axis=1)
    x = vectors[cand]
    n2 = (x**2).sum(axis=2)
    between = n2[:, :, None] + n2[:, None, :] - 2 * np.matmul(x, x.transpose(0, 2, 1))
    alive = cand >= 0
    out = np.full((len(points), degree), -1, dtype=np.int64)
    rows = np.arange(len(points))
    for k in range(degree):
        pick = alive.argmax(axis=1)
        some = alive[rows, pick]
        if not some.any():
            break
        out[some, k] = cand[rows, pick][some]
        alive &= ~((relax * relax * between[rows, pick] <= gap) & some[:, None])
        alive[rows, pick] = False
    return out


def build(vectors: np.ndarray, *, degree: int = 32, beam: int = 64, relax: float = 1.2, batch: int = 256, seed: int = 7) -> Graph:
    """Robust-pruned graph over float32 vectors; the last edge column is the line through all vectors."""
    n = len(vectors)
    rng = np.random.default_rng(seed)
    line = (np.arange(n)[:, None] + 1) % n
    if n <= degree + 1:
        every = np.where(np.eye(n, dtype=bool), -1, np.arange(n)[None, :])
        return Graph(vectors, np.concatenate([every, line], axis=1), 0)
    start = int(((vectors - vectors.mean(axis=0)) ** 2).sum(axis=1).argmin())
    edges = np.full((n, degree + 1), -1, dtype=np.int64)
    edges[:, :-1] = rng.integers(0, n, (n, degree))
    edges[:, -1:] = line
    graph = Graph(vectors, edges, start)
    order = rng.permutation(n)
    for lo in range(0, n, batch):
        points = order[lo : lo + batch]
        found, _ = graph.search(vectors[points], beam)
        edges[points, :-1] = robust_prune(vectors, points, np.concatenate([found, edges[points, :-1]], axis=1), degree, relax)
        _add_reverse(graph, points, degree, relax)
    return graph


def _add_reverse(graph: Graph, points: np.ndarray, degree: int, relax: float) -> None:
    edges = graph.edges
    to = edges[points, :-1]
    src = np.repeat(points, degree)[to.ravel() >= 0]
    dst = to.ravel()[to.ravel() >= 0]
    order = np.argsort(dst, kind="stable")
    src, dst = src[order], dst[order]
    nodes, first, count = np.unique(dst, return_index=True, return_counts=True)
    width = min(int(count.max(initial=0)), 2 * degree)
    place = np.arange(len(dst)) - np.repeat(first, count)
    incoming = np.full((len(nodes), max(width, 1)), -1, dtype=np.int64)
    keep = place < width
    incoming[np.repeat(np.arange(len(nodes)), count)[keep], place[keep]] = src[keep]
    incoming[(incoming[:, :, None] == edges[nodes, None, :-1]).any(axis=2)] = -1
    both = np.concatenate([edges[nodes, :-1], incoming], axis=1)
    fits = (both >= 0).sum(axis=1) <= degree
    packed = np.take_along_axis(both, np.argsort(both < 0, axis=1, kind="stable"), axis=1)[:, :degree]
    edges[nodes[fits], :-1] = packed[fits]
    over = np.flatnonzero(~fits)
    for lo in range(0, len(over), 512):
        some = over[lo : lo + 512]
        edges[nodes[some], :-1] = robust_prune(graph.vectors, nodes[some], both[some], degree, relax)


def _matrix(raw, kind: str) -> np.ndarray:
    return np.frombuffer(b"".join(raw), dtype=kind).astype(np.float64).reshape(len(raw), -1)


def search(
    vectors: DataFrame,
    *,
    every: int = 20,
    k: int = 20,
    degree: int = 32,
    build_beam: int = 64,
    beam: int = 128,
    id_col: str = "vec_id",
    vector_col: str = "embedding",
) -> DataFrame:
    """(query_id, rank, vec_id, score): for each vector whose id is divisible by ``every`` the ``k`` nearest found."""
    spark = vectors.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    kind = "<f8" if "double" in vectors.schema[vector_col].dataType.simpleString() else "<f4"

    def read(batches):
        for batch in batches:
            raw = [np.asarray(v, dtype=kind) + 0.0 for v in batch["vector"]]
            yield pd.DataFrame({"id": batch["id"], "dim": [len(v) for v in raw], "raw": [v.tobytes() for v in raw], "norm2": [float(v.astype(np.float64) @ v.astype(np.float64)) for v in raw]})

    source = vectors.where(usable(vectors, vector_col)).select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("vector"))
    held = cut(source.mapInPandas(read, "id long, dim int, raw binary, norm2 double").distinct())
    # Of equal vectors no answer needs more ids than its length and the query's own.
    alike = Window.partitionBy("dim", "raw").orderBy("id")
    distinct = (
        held.withColumn("nth", F.row_number().over(alike)).where(F.col("nth") <= k + 1).groupBy("dim", "raw").agg(F.array_sort(F.collect_list("id")).alias("ids"), F.max("norm2").alias("norm2"))
    )
    sizes = {r["dim"]: (r["n"], r["top"]) for r in held.groupBy("dim").agg(F.approx_count_distinct("raw").alias("n"), F.max("norm2").alias("top")).collect()}
    shards = {d: max(1, ceil(n / SHARD)) for d, (n, _) in sizes.items()}
    tops = {d: top for d, (_, top) in sizes.items()}
    per_dim = F.create_map(*[F.lit(x) for d, n in shards.items() for x in (d, n)]) if shards else F.create_map(F.lit(0), F.lit(1))
    sharded = distinct.withColumn("shard", F.pmod(F.xxhash64("raw"), per_dim[F.col("dim")]).cast("int"))

    def make(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("raw")
        x = _matrix(list(part["raw"]), kind)
        dim = int(part["dim"].iloc[0])
        scale = np.sqrt(tops[dim])
        y = x / scale
        last = np.sqrt(np.maximum(0, 1 - np.einsum("ij,ij->i", y, y)))
        graph = build(np.column_stack([y, last]).astype(np.float32), degree=degree, beam=build_beam)
        counts = np.array([len(i) for i in part["ids"]], dtype=np.int64)
        return pd.DataFrame(
            {
                "dim": [dim], "shard": part["shard"].iloc[:1].to_numpy(), "start": [graph.start], "edges": [graph.edges.astype("<i4").tobytes()], "raw": [b"".join(part["raw"])],
                "counts": [counts.tobytes()], "ids": [np.concatenate([np.asarray(i, dtype=np.int64) for i in part["ids"]]).tobytes()],
            }
        )

    graphs = cut(
        sharded.repartition(parts, "dim", "shard").groupBy("dim", "shard").applyInPandas(
            make, "dim int, shard int, start int, edges binary, raw binary, counts binary, ids binary"
        )
    )
    queries = held.where(F.col("id") % every == 0).dropDuplicates(["id", "raw"])
    n_queries = max(1, ceil(queries.count() / QUERY_BLOCK))

    def pack(part: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"dim": part["dim"].iloc[:1], "q": part["q"].iloc[:1], "q_raw": [b"".join(part["raw"])], "q_ids": [part["id"].to_numpy(dtype=np.int64).tobytes()]})

    blocks = (
        queries.withColumn("q", F.pmod(F.xxhash64("id"), F.lit(n_queries)).cast("int"))
        .groupBy("dim", "q").applyInPandas(pack, "dim int, q int, q_raw binary, q_ids binary")
        .withColumn("shard", F.explode(F.sequence(F.lit(0), per_dim[F.col("dim")] - 1)))
    )

    def meet(pair: pd.DataFrame) -> pd.DataFrame:
        out = []
        for row in pair.itertuples():
            ids, counts = np.frombuffer(row.ids, dtype=np.int64), np.frombuffer(row.counts, dtype=np.int64)
            q_ids = np.frombuffer(row.q_ids, dtype=np.int64)
            x, q = _matrix([row.raw], kind).reshape(len(counts), -1), _matrix([row.q_raw], kind).reshape(len(q_ids), -1)
            scale = np.sqrt(tops[row.dim])
            y = x / scale
            last = np.sqrt(np.maximum(0, 1 - np.einsum("ij,ij->i", y, y)))
            edges = np.frombuffer(row.edges, dtype="<i4").reshape(len(counts), -1).astype(np.int64)
            graph = Graph(np.column_stack([y, last]).astype(np.float32), edges, int(row.start))
            begin = np.cumsum(counts) - counts
            for lo in range(0, len(q_ids), 256):
                some = q[lo : lo + 256]
                # Queries get the same length as the vectors do, so that both halves of the distance weigh alike.
                norm = np.maximum(np.sqrt(np.einsum("ij,ij->i", some, some)), 1e-300)[:, None]
                found, _ = graph.search(np.column_stack([some / norm, np.zeros(len(some))]).astype(np.float32), min(beam, len(counts)))
                r, c = np.nonzero(found >= 0)
                node = found[r, c]
                score = np.einsum("ij,ij->i", some[r], x[node])
                times = counts[node]
                at = np.repeat(begin[node], times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
                one = pd.DataFrame({"query_id": q_ids[lo + np.repeat(r, times)], "vec_id": ids[at], "score": np.repeat(score, times)})
                one = one[one["query_id"] != one["vec_id"]].sort_values(["query_id", "score", "vec_id"], ascending=[True, False, True])
                out.append(one.groupby("query_id", sort=False).head(k))
        return pd.concat(out)

    found = graphs.join(blocks, ["dim", "shard"]).repartition(parts, "dim", "shard", "q").groupBy("dim", "shard", "q").applyInPandas(
        meet, "query_id long, vec_id long, score double"
    )
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    ranked = found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast(T.IntegerType()).alias("rank"), F.col("vec_id").alias(id_col), "score")
