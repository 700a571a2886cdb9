"""BK-trees over 64-bit fingerprints, and streaming the rows of a shard by its trees."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BITS = 64
LOW = (1 << BITS) - 1


class BKTree:
    """Distinct integers; a child hangs on the edge numbered by its Hamming distance to the parent."""

    __slots__ = ("root",)

    def __init__(self, values: Iterable[int] = ()):
        self.root: tuple[int, dict] | None = None
        for v in values:
            self.add(v)

    def add(self, value: int) -> None:
        if self.root is None:
            self.root = (value, {})
            return
        node = self.root
        while True:
            d = (node[0] ^ value).bit_count()
            if d == 0:
                return
            child = node[1].get(d)
            if child is None:
                node[1][d] = (value, {})
                return
            node = child

    def within(self, value: int, radius: int) -> Iterator[int]:
        stack = [self.root] if self.root else []
        while stack:
            held, children = stack.pop()
            d = (held ^ value).bit_count()
            if d <= radius:
                yield held
            for edge in range(max(d - radius, 1), d + radius + 1) if len(children) > 2 * radius else list(children):
                if d - radius <= edge <= d + radius and (child := children.get(edge)) is not None:
                    stack.append(child)


class Forest:
    """Union-find that tells which links joined two trees."""

    def __init__(self):
        self.parent: dict[int, int] = {}

    def find(self, x: int) -> int:
        parent = self.parent
        root = x
        while (up := parent.get(root, root)) != root:
            root = up
        while (up := parent.get(x, x)) != root:
            parent[x], x = root, up
        return root

    def join(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.parent[max(a, b)] = min(a, b)
        return True


class _Shard:
    """A tree of sketched rows: (name, group, size, fingerprint, odd sketch as one whole number)."""

    def __init__(self, radius: int, share: float, nearest: bool):
        self.radius, self.share, self.nearest = radius, share, nearest
        self.tree, self.at = BKTree(), {}

    def add(self, row: tuple) -> None:
        self.tree.add(row[3])
        self.at.setdefault(row[3], []).append(row)

    def near(self, row: tuple) -> list[tuple[int, int]]:
        """Pairs with rows of other groups and smaller names whose fingerprints and sketches are near enough; the nearest alone, if so asked."""
        name, group, size, fp, odd = row
        out, least = [], None
        for found in self.tree.within(fp, self.radius):
            for other, theirs, n, _, sketch in self.at[found]:
                if theirs != group and other < name and (apart := (odd ^ sketch).bit_count()) <= self.share * (size + n):
                    if not self.nearest:
                        out.append((other, name))
                    elif least is None or (apart, other) < least:
                        least = (apart, other)
        return out if least is None else [(least[1], name)]


def _rows(batch: pd.DataFrame) -> Iterator[tuple[int, tuple]]:
    fps = batch["fp"].to_numpy(np.int64).view(np.uint64).tolist()
    odd = [int.from_bytes(x, "little") for x in batch["parity"]]
    return zip(batch["h"].tolist(), zip(batch["node"].tolist(), batch["g"].tolist(), batch["n"].tolist(), fps, odd))


def _pairs(found: list[tuple[int, int]]) -> pd.DataFrame:
    return pd.DataFrame(np.array(found, dtype=np.int64).reshape(-1, 2), columns=["a", "b"])


def near_in_shards(rows: DataFrame, *, radius: int, share: float, nearest: bool = False, tree_limit: int = 2048, broadcast_limit: int = 1 << 16) -> DataFrame:
    """(a, b): nodes of one shard and different groups whose fingerprints lie within ``radius`` and sketches within ``share`` of both sizes.

    ``rows(h, node, g, n, fp, parity, size)``: ``size`` is the number of rows of shard ``h``.  A shard of up to ``tree_limit`` rows streams by its
    own growing tree in one task.  The trees of larger shards are broadcast, some ``broadcast_limit`` rows at a time, and their rows stream
    by them where they lie.  ``nearest``: only the pair of each row with its nearest earlier one (of each slice), so that a group
    of n alike rows leaves n pairs and not their square.
    """
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def grow(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        key, shard = None, None
        for batch in batches:
            out: list[tuple[int, int]] = []
            for h, row in _rows(batch):
                if h != key:
                    key, shard = h, _Shard(radius, share, nearest)
                out += shard.near(row)
                shard.add(row)
            yield _pairs(out)

    columns = ["h", "node", "g", "n", "fp", "parity"]
    small = rows.where(F.col("size") <= tree_limit).select(*columns)
    # By a hash of h: a plain repartition by h would be dropped where a join has dealt by h already, whose partitions may change at run time.
    found = small.repartition(parts, F.xxhash64("h")).sortWithinPartitions("h", "node").mapInPandas(grow, "a long, b long")
    large = rows.where(F.col("size") > tree_limit).select(*columns)
    slices = -(-large.count() // broadcast_limit)
    for k in range(slices):
        mine = large.where(F.pmod(F.xxhash64("node"), F.lit(slices)) == k).toPandas()
        shared = rows.sparkSession.sparkContext.broadcast(mine)
        found = found.unionAll(large.mapInPandas(_against(shared, radius, share, nearest), "a long, b long"))
    return found


def _against(shared, radius: int, share: float, nearest: bool):
    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shards: dict[int, _Shard] = {}
        for h, row in _rows(shared.value):
            shards.setdefault(h, _Shard(radius, share, nearest)).add(row)
        for batch in batches:
            yield _pairs([pair for h, row in _rows(batch) if h in shards for pair in shards[h].near(row)])

    return run
