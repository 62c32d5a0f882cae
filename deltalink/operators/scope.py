"""Which part of the graph an increment can affect: closure, monotone closure and direct scope."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut, discard
from . import simgraph
from .components import connected


def closure(edges: DataFrame, seeds: DataFrame, max_hops: int = 16) -> DataFrame:
    """(record_id): the seeds and all they are connected to. One hop of the frontier a round; stops when it is empty.

    Each round joins the new frontier with the edges in both directions and drops what is known; the driver
    reads one flag. What isn't complete after ``max_hops`` is a long chain, and components settle it in a number of
    rounds that grows with the logarithm of its length.
    """
    both = simgraph.halves(edges)
    seen = cut(seeds.select("record_id").distinct(), "closure")
    frontier = seen
    for _ in range(max_hops):
        if frontier.isEmpty():
            return seen
        near = frontier.join(both, frontier.record_id == both.node).select(F.col("nbr").alias("record_id")).distinct()
        fresh = cut(near.join(seen, "record_id", "left_anti"), "frontier")
        wider = cut(seen.unionByName(fresh), "closure")
        discard(seen)
        seen, frontier = wider, fresh
    return closure_by_components(connected(edges), seen)


def closure_by_components(components: DataFrame, seeds: DataFrame) -> DataFrame:
    """The same from a maintained (record_id, component_id) table: two semi-joins."""
    hit = components.join(seeds.select("record_id"), "record_id", "left_semi").select("component_id").distinct()
    return components.join(hit, "component_id", "left_semi").select("record_id").unionByName(seeds.select("record_id")).distinct()


def touched(dg: DataFrame, nodes: DataFrame) -> DataFrame:
    """Every live node that is inserted, loses a neighbour, or ends a new, changed or deleted edge."""
    ends = dg.where("kind like 'edge%'").select(F.explode(F.array("src", "dst")).alias("record_id"))
    new = dg.where("kind = 'node+'").select(F.col("src").alias("record_id"))
    return ends.unionByName(new).distinct().join(nodes.select("record_id"), "record_id", "left_semi")


def _rest_of_clusters(dg: DataFrame, assign: DataFrame, nodes: DataFrame) -> DataFrame:
    """What remains of the clusters of deleted nodes."""
    gone = dg.where("kind = 'node-'").select(F.col("src").alias("record_id"))
    hit = assign.join(gone, "record_id", "left_semi").select("cluster_id").distinct()
    return (
        assign.join(hit, "cluster_id", "left_semi").select("record_id").join(nodes.select("record_id"), "record_id", "left_semi")
    )


def monotone_seeds(dg: DataFrame, assign: DataFrame, nodes: DataFrame) -> DataFrame:
    """Nodes whose closure must be looked at: inserted ones, ends of edges that rose between clusters or fell within one.

    Edges of deleted nodes count for nothing themselves, nor do edges of inserted nodes beside them.
    """
    new = dg.where("kind = 'node+'").select(F.col("src").alias("record_id"))
    gone = dg.where("kind = 'node-'").select(F.col("src").alias("record_id"))
    tagged = simgraph.classify(dg, assign).where("(direction = 'up' and place = 'inter') or (direction = 'down' and place = 'intra')")
    alone = tagged.join(gone.select(F.col("record_id").alias("src")), "src", "left_anti").join(gone.select(F.col("record_id").alias("dst")), "dst", "left_anti")
    ends = alone.select(F.explode(F.array("src", "dst")).alias("record_id"))
    return new.unionByName(ends).distinct().join(nodes.select("record_id"), "record_id", "left_semi")


def monotone(dg: DataFrame, edges: DataFrame, assign: DataFrame, nodes: DataFrame, mode: str = "safe") -> DataFrame:
    """The monotone component after the change (``edges`` and ``nodes`` are the new ones).

    'literal' takes only the rest of a deleted node's cluster; 'safe' takes that rest's closure, without which
    a delete can leave a cluster that should now merge with another.
    """
    seeds = monotone_seeds(dg, assign, nodes)
    rest = _rest_of_clusters(dg, assign, nodes)
    if mode == "safe":
        return closure(edges, seeds.unionByName(rest))
    return closure(edges, seeds).unionByName(rest).distinct()


def connected_scope(dg: DataFrame, edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """The component of the increment: closures of all touched nodes, and of a deleted node's old neighbours."""
    return closure(edges, touched(dg, nodes))


def _clusters_of(seeds: DataFrame, assign: DataFrame) -> DataFrame:
    hit = assign.join(seeds.select("record_id"), "record_id", "left_semi").select("cluster_id").distinct()
    return assign.join(hit, "cluster_id", "left_semi").select("record_id")


def neighbours(edges: DataFrame, seeds: DataFrame) -> DataFrame:
    both = simgraph.halves(edges)
    return seeds.join(both, seeds.record_id == both.node).select(F.col("nbr").alias("record_id")).distinct()


def with_neighbour_clusters(edges: DataFrame, assign: DataFrame, seeds: DataFrame) -> DataFrame:
    """The seeds, and the whole clusters that they have an edge to."""
    return seeds.select("record_id").unionByName(_clusters_of(neighbours(edges, seeds), assign)).distinct()


def direct(dg: DataFrame, edges: DataFrame, assign: DataFrame, nodes: DataFrame, mode: str = "safe") -> DataFrame:
    """Inserted nodes and the clusters they touch, clusters of risen edges between and fallen edges within clusters,
    and what is left of clusters that lost a node.

    'safe' adds the neighbour clusters of the last two kinds, whose best partner may have changed.
    """
    live = nodes.select("record_id")
    own = assign.join(live, "record_id", "left_semi")
    new = dg.where("kind = 'node+'").select(F.col("src").alias("record_id"))
    first = new.unionByName(_clusters_of(neighbours(edges, new), own))
    tagged = simgraph.classify(dg, assign)
    gone = dg.where("kind = 'node-'").select(F.col("src").alias("record_id"))
    tagged = tagged.join(gone.select(F.col("record_id").alias("src")), "src", "left_anti").join(gone.select(F.col("record_id").alias("dst")), "dst", "left_anti")
    ends = lambda where: tagged.where(where).select(F.explode(F.array("src", "dst")).alias("record_id")).distinct()
    risen = _clusters_of(ends("direction = 'up' and place = 'inter'"), own)
    shaken = _clusters_of(ends("direction = 'down' and place = 'intra'"), own).unionByName(_rest_of_clusters(dg, assign, nodes)).distinct()
    if mode == "safe":
        shaken = with_neighbour_clusters(edges, own, cut(shaken, "shaken"))
    return first.unionByName(risen).unionByName(shaken).distinct().join(live, "record_id", "left_semi")
