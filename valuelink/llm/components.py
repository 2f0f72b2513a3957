"""Connected components of an edge list, by alternating large-star and small-star contraction.

Each round is two aggregations and two equi-joins; the edges are cut to the checkpoint folder after every
round, and the loop ends when a round changes nothing. No edge ever reaches the driver. Before the first
round each task contracts the edges it holds with a union-find, which shortens long chains. A caller may name a number
of edges up to which one task ends the work in the same way: rounds over few edges cost as many tasks, shuffle files
and checkpoint files as rounds over many.
"""

from __future__ import annotations

from collections.abc import Iterable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, meet, ship


def local_stars(pairs: Iterable[tuple[int, int]]) -> list[tuple[int, int]]:
    """(node, smallest node of its tree) of a union-find over the pairs, without the roots themselves."""
    up: dict[int, int] = {}

    def root(x: int) -> int:
        top = x
        while (nxt := up.get(top, top)) != top:
            top = nxt
        while (nxt := up.get(x, x)) != top:
            up[x], x = top, nxt
        return top

    for a, b in pairs:
        a, b = root(a), root(b)
        if a != b:
            low, high = (a, b) if a < b else (b, a)
            up[high] = low
            up.setdefault(low, low)
    return [(x, r) for x in list(up) if (r := root(x)) != x]


def contract_locally(edges: DataFrame) -> DataFrame:
    """The same components with fewer edges, (u, v) with v < u: every task replaces its edges by stars."""

    def run(batches):
        pairs = ((a, b) for x in batches for a, b in zip(x.column(0).to_pylist(), x.column(1).to_pylist(), strict=True))
        stars = local_stars(pairs)
        for i in range(0, len(stars), 100_000):
            part = stars[i : i + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array([p[0] for p in part], pa.int64()), pa.array([p[1] for p in part], pa.int64())], names=["u", "v"])

    return edges.mapInArrow(run, "u long, v long")


def connected_components(edges: DataFrame, max_rounds: int = 60, local: bool = True, few: int = 0) -> DataFrame:
    """(u, v) edges of longs -> (node, component): the smallest node reachable; nodes without an edge do not appear.

    Self loops, repeated edges and either direction are allowed; null ends are ignored; no edges give no rows.
    Where the tasks' own contraction leaves ``few`` edges or fewer, one task contracts these and there are no rounds.
    """
    ship(edges.sparkSession)
    e = contract_locally(edges.toDF("u", "v").where("u is not null and v is not null")) if local else edges
    if few:
        e = cut(e)
        if e.count() <= few:
            return _with_roots(contract_locally(e.toDF("u", "v").where("u is not null and v is not null").coalesce(1)))
    e = e.toDF("u", "v").where("u is not null and v is not null and u <> v")
    e = e.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    e, mark = cut(e), None
    for _ in range(max_rounds):
        sums = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v") % (1 << 40))).first()
        if sums == mark or not sums[0]:
            break
        mark = sums
        both = e.union(e.select("v", "u")).toDF("u", "v")
        low = both.groupBy("u").agg(F.min("v").alias("m"), F.count_if(F.col("v") > F.col("u")).alias("n")).where("n > 0").select(F.col("u").alias("c"), F.least("u", "m").alias("m"), "n")
        # the centre of a star may have any number of edges; a node has few smaller neighbours, those of a round's stars
        e = meet(both.where("v > u"), low, [("u", "c")], "n", sums[0]).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = e.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("c"), "m")
        e = e.join(low, F.col("u") == F.col("c")).select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.*").where("u <> v").distinct()
        e = cut(e)
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return _with_roots(e)


def _with_roots(stars: DataFrame) -> DataFrame:
    """(node, component) of stars, their centres included."""
    return stars.union(stars.select("v", "v")).toDF("u", "v").groupBy("u").agg(F.min("v").alias("component")).withColumnRenamed("u", "node")
