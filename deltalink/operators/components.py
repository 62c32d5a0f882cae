"""Connected components of an edge table by rounds of star rewiring, all in DataFrame joins and aggregates."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut, discard

_DRIVER_EDGES = 200_000  # at most, which is a few megabytes


def _settled(stars: DataFrame) -> DataFrame:
    """The forest of a few edges by union-find on the driver: a round of jobs costs more than these edges do."""
    table = stars.toArrow()
    parent: dict = {}

    def root(x):
        while (up := parent.get(x, x)) != x:
            parent[x] = parent.get(up, up)
            x = up
        return x

    for u, v in zip(table.column("u").to_pylist(), table.column("v").to_pylist()):
        a, b = root(u), root(v)
        if a != b:
            parent[max(a, b)] = min(a, b)
    nodes = list(parent)
    kinds = [table.schema.field(k).type for k in ("u", "v")]
    found = pa.table([pa.array(nodes, kinds[0]), pa.array([root(x) for x in nodes], kinds[1])], names=["u", "v"])
    return cut(stars.sparkSession.createDataFrame(found, stars.schema), "stars")


def _fingerprint(stars: DataFrame) -> tuple:
    row = stars.agg(F.count(F.lit(1)), F.expr("bit_xor(xxhash64(u, v))"), F.sum(F.expr("hash(u, v)"))).first()
    return tuple(row)


def star_forest(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 200) -> DataFrame:
    """Rows (u, v): every node u that isn't the smallest of its component, with the smallest node v.

    Each round hooks larger neighbours to the smallest one of a node (large star), then smaller ones (small
    star); the published alternation needs O(log^2 V) rounds and each round is two aggregates with map-side
    combine and two equi-joins, which adaptive execution splits where a node is hot. The round's result is
    written to the shared folder; the driver sees a count and two checksums only, but for a round's edges once they are
    200,000 at most. Self loops and nulls are ignored; an empty edge table gives an empty forest.
    """
    e = edges.where(F.col(src).isNotNull() & F.col(dst).isNotNull() & (F.col(src) != F.col(dst))).select(
        F.greatest(src, dst).alias("u"), F.least(src, dst).alias("v")
    )
    current = cut(e.distinct(), "stars")
    mark = _fingerprint(current)
    if mark[0] == 0:
        return current
    for _ in range(max_rounds):
        if mark[0] <= _DRIVER_EDGES:
            forest = _settled(current)
            discard(current)
            return forest
        both = current.unionByName(current.select(F.col("v").alias("u"), F.col("u").alias("v")))
        lowest = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = (
            both.join(lowest, "u")
            .where("v > u")
            .select(F.col("v").alias("u"), F.col("m").alias("v"))
            .distinct()
        )
        large = cut(large, "large")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = (
            large.join(least, "u")
            .where("v <> m")
            .select(F.col("v").alias("u"), F.col("m").alias("v"))
            .unionByName(least.select("u", F.col("m").alias("v")))
            .distinct()
        )
        following = cut(small, "stars")
        discard(large)
        discard(current)
        now = _fingerprint(following)
        current = following
        if now == mark:
            return current
        mark = now
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")


def connected(edges: DataFrame, nodes: DataFrame | None = None, src: str = "src", dst: str = "dst", node: str = "record_id") -> DataFrame:
    """(node, component_id): component_id is the smallest node of the component.

    ``nodes`` adds nodes without edges as components of their own; without it only end points are returned.
    """
    forest = star_forest(edges, src, dst)
    members = forest.select(F.col("u").alias(node), F.col("v").alias("component_id")).unionByName(
        forest.select(F.col("v").alias(node), F.col("v").alias("component_id")).distinct()
    )
    if nodes is None:
        return members
    return (
        nodes.select(node)
        .distinct()
        .join(members, node, "left")
        .select(node, F.coalesce("component_id", F.col(node)).alias("component_id"))
    )
