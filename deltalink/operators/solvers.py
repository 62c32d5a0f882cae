"""Clustering whole components in Arrow groups, and in rounds of joins where a component is too large for that."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import UNIT
from ..session import cut, discard, ship, shuffle_width
from . import local, simgraph
from .components import connected

_ROWS = "piece_id long, a long, b long, w long"


def _rows(pieces: DataFrame, edges: DataFrame, previous: DataFrame | None) -> DataFrame:
    """Nodes (b is the old cluster, w null) and edges of each piece, in one table."""
    of = pieces.select("record_id", "piece_id")
    nodes = of if previous is None else of.join(previous.select("record_id", F.col("cluster_id").alias("old")), "record_id", "left")
    node_rows = nodes.select("piece_id", F.col("record_id").alias("a"), (F.lit(None).cast("long") if previous is None else F.col("old")).alias("b"), F.lit(None).cast("long").alias("w"))
    inner = (
        edges.join(of.select(F.col("record_id").alias("src"), "piece_id"), "src")
        .join(of.select(F.col("record_id").alias("dst"), F.col("piece_id").alias("piece_b")), "dst")
        .where("piece_id = piece_b")
        .select("piece_id", F.col("src").alias("a"), F.col("dst").alias("b"), "w")
    )
    return node_rows.unionByName(inner)


def read_piece(pdf: pd.DataFrame) -> tuple[local.Graph, dict[int, int]]:
    """The piece's graph, and each node's old cluster (its own if it had none)."""
    is_node = pdf["w"].isna()
    nodes, edges = pdf[is_node], pdf[~is_node]
    g = local.Graph((int(x) for x in nodes["a"]), zip(edges["a"].astype("int64"), edges["b"].astype("int64"), edges["w"].astype("int64")))
    old = {int(a): (int(b) if b == b and b is not None else int(a)) for a, b in zip(nodes["a"], nodes["b"])}
    return g, old


def slices(numbers: np.ndarray) -> tuple[np.ndarray, list[tuple[int, int]]]:
    """An order in which equal numbers are together, and where each of their runs begins and ends in it."""
    order = np.argsort(numbers, kind="stable")
    ends = np.flatnonzero(np.diff(numbers[order])) + 1
    return order, list(zip([0, *ends.tolist()], [*ends.tolist(), len(order)])) if len(order) else []


def dealt(rows: DataFrame, key: str) -> DataFrame:
    """``rows`` with ``share``, a hash of ``key``, dealt out by it: a group of Arrow rows is a share of many keys, as a call for
    each key costs more than most keys. Tasks are a fixed number, as rows are few bytes and much work."""
    spark = rows.sparkSession
    tasks = max(shuffle_width(spark), 16 * spark.sparkContext.defaultParallelism)
    return rows.withColumn("share", F.pmod(F.xxhash64(key), F.lit(8 * tasks)).cast("int")).repartition(tasks, "share")


def solve_pieces(pieces: DataFrame, edges: DataFrame, solver: Callable, previous: DataFrame | None = None) -> DataFrame:
    """(record_id, cluster_id) from ``solver(graph, old_labels)`` on each piece, all pieces in parallel.

    A piece of one record is its own cluster, whatever the solver.
    """
    ship(edges.sparkSession)
    schema = pa.schema([("record_id", pa.int64()), ("cluster_id", pa.int64())])

    def run(table):
        order, runs = slices(table["piece_id"].to_numpy())
        a, b, w = [table[c].combine_chunks().take(pa.array(order)) for c in ("a", "b", "w")]
        found: dict[int, int] = {}
        for low, high in runs:
            of_a, of_b, of_w = [c.slice(low, high - low).to_pylist() for c in (a, b, w)]
            if high - low == 1:
                found[of_a[0]] = of_a[0]
                continue
            old = {x: x if y is None else y for x, y, z in zip(of_a, of_b, of_w) if z is None}
            g = local.Graph(old, ((x, y, z) for x, y, z in zip(of_a, of_b, of_w) if z is not None))
            found |= solver(g, old)
        return pa.table([pa.array(found.keys(), pa.int64()), pa.array(found.values(), pa.int64())], schema)

    return dealt(_rows(pieces, edges, previous), "piece_id").groupBy("share").applyInArrow(run, "record_id long, cluster_id long")


def exact(objective: str = "cc", cap: int = 10, fallback: Callable | None = None, **params) -> Callable:
    """The exact optimum for graphs whose pieces have ``cap`` nodes at most, ``fallback`` (cautious) beyond.

    Whoever reports the result states the cap beside the sizes: a piece of more nodes isn't an exact optimum.
    """

    def solver(g: local.Graph, old: dict) -> dict:
        if max((len(p) for p in g.pieces()), default=0) <= cap if objective == "cc" else len(g.nodes) <= cap:
            return local.exact(g, objective, old, **params)
        return (fallback or cautious())(g, old)

    return solver


def cautious(delta: float = 0.1, cut_at: float = 0.5) -> Callable:
    return lambda g, old: local.cautious(g, delta, cut_at)


def hill_climb_db(alpha: float = 0.2, beta: float = 0.1, from_previous: bool = False, max_iter: int = 1000) -> Callable:
    return lambda g, old: local.hill_climb_db(g, alpha, beta, old if from_previous else None, max_iter)


def pivot_local(cut_at: float = 0.5) -> Callable:
    return lambda g, old: local.pivot(g, lambda v: v, cut_at)


def agglomerative(link: str = "single", cut_at: int = 0) -> Callable:
    return lambda g, old: local.agglomerative(g, link, cut_at)


def greedy_batch(**params) -> Callable:
    """The local-change method from singletons, every node queued."""
    return lambda g, old: local.greedy(g, {v: v for v in g.nodes}, g.nodes, **params)[0]


def batch_marked(nodes: DataFrame, edges: DataFrame, solver: Callable, group_cap: int = 5000) -> DataFrame:
    """F(D) with ``solved_by``: 'asked' where ``solver`` ran, 'pivot rounds' in components of over ``group_cap`` nodes."""
    parts = cut(connected(edges, nodes).withColumnRenamed("component_id", "piece_id"), "pieces")
    large = parts.groupBy("piece_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > group_cap).select("piece_id")
    large = cut(large, "large-pieces")
    if large.isEmpty():
        return solve_pieces(parts, edges, solver).withColumn("solved_by", F.lit("asked"))
    small = parts.join(large, "piece_id", "left_anti")
    big = parts.join(large, "piece_id", "left_semi")
    inside = edges.join(big.select(F.col("record_id").alias("src")), "src", "left_semi")
    return solve_pieces(small, edges, solver).withColumn("solved_by", F.lit("asked")).unionByName(pivot_rounds(big, inside).withColumn("solved_by", F.lit("pivot rounds")))


def batch(nodes: DataFrame, edges: DataFrame, solver: Callable, group_cap: int = 5000) -> DataFrame:
    """F(D): every connected component solved, as :func:`batch_marked` says by what."""
    return batch_marked(nodes, edges, solver, group_cap).drop("solved_by")


def pivot_rounds(nodes: DataFrame, edges: DataFrame, cut_at: int = UNIT // 2, seed: int = 0, max_rounds: int = 1000) -> DataFrame:
    """Parallel pivot clustering of a giant graph: each round, nodes with the smallest hash among their live
    neighbours take those as a cluster. Three joins a round; the same result as taking pivots in hash order."""
    strong = simgraph.halves(edges.where(F.col("w") >= cut_at)).select("node", "nbr")
    live = cut(nodes.select("record_id").distinct().withColumn("rank", F.struct(F.xxhash64(F.lit(seed), "record_id").alias("h"), F.col("record_id").alias("id"))), "live")
    links = cut(strong, "live-links")
    done = None
    for _ in range(max_rounds):
        if live.isEmpty():
            break
        ranks = live.select(F.col("record_id").alias("nbr"), F.col("rank").alias("nbr_rank"))
        lowest = links.join(ranks, "nbr").groupBy("node").agg(F.min("nbr_rank").alias("low"))
        pivots = cut(
            live.join(lowest, live.record_id == lowest.node, "left").where("low is null or rank < low").select("record_id", "rank"), "pivots"
        )
        taken = (
            links.join(pivots.select(F.col("record_id").alias("nbr"), "rank"), "nbr").groupBy("node").agg(F.min("rank").alias("by")).select(F.col("node").alias("record_id"), F.col("by.id").alias("cluster_id"))
        )
        new = cut(pivots.select("record_id", F.col("record_id").alias("cluster_id")).unionByName(taken.select("record_id", "cluster_id")), "pivot-clusters")
        done = new if done is None else done.unionByName(new)
        gone = new.select("record_id")
        following = cut(live.join(gone, "record_id", "left_anti"), "live")
        fewer = cut(links.join(gone.withColumnRenamed("record_id", "node"), "node", "left_anti").join(gone.withColumnRenamed("record_id", "nbr"), "nbr", "left_anti"), "live-links")
        discard(live)
        discard(links)
        live, links = following, fewer
    return named_by_smallest(done if done is not None else nodes.select("record_id", F.col("record_id").alias("cluster_id")))


def named_by_smallest(assign: DataFrame) -> DataFrame:
    """Clusters under the id of their smallest member."""
    names = assign.groupBy("cluster_id").agg(F.min("record_id").alias("name"))
    return assign.join(names, "cluster_id").select("record_id", F.col("name").alias("cluster_id"))


def single_link(nodes: DataFrame, edges: DataFrame, cut_at: int = 0) -> DataFrame:
    """Single-link agglomeration at a threshold is connected components."""
    return connected(edges.where(F.col("w") >= cut_at), nodes).select("record_id", F.col("component_id").alias("cluster_id"))


def average_link(nodes: DataFrame, edges: DataFrame, cut_at: int, max_rounds: int = 100) -> DataFrame:
    """Average-link agglomeration by rounds in which clusters that are each other's best partner merge."""
    assign = cut(nodes.select("record_id", F.col("record_id").alias("cluster_id")), "average-link")
    for _ in range(max_rounds):
        sizes = assign.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
        a = assign.select(F.col("record_id").alias("src"), F.col("cluster_id").alias("cu"))
        b = assign.select(F.col("record_id").alias("dst"), F.col("cluster_id").alias("cv"))
        links = edges.join(a, "src").join(b, "dst").where("cu <> cv").groupBy(F.least("cu", "cv").alias("cu"), F.greatest("cu", "cv").alias("cv")).agg(F.sum("w").alias("w"))
        scored = (
            links.join(sizes.select(F.col("cluster_id").alias("cu"), F.col("n").alias("nu")), "cu")
            .join(sizes.select(F.col("cluster_id").alias("cv"), F.col("n").alias("nv")), "cv")
            .withColumn("s", F.col("w") / (F.col("nu") * F.col("nv")))
            .where(F.col("s") >= cut_at)
        )
        scored = cut(scored.select("cu", "cv", "s"), "link-scores")
        if scored.isEmpty():
            return assign
        half = scored.unionByName(scored.select(F.col("cv").alias("cu"), F.col("cu").alias("cv"), "s"))
        best = half.groupBy("cu").agg(F.max(F.struct(F.col("s"), (-F.least("cu", "cv")).alias("lo"), (-F.greatest("cu", "cv")).alias("hi"), F.col("cv").alias("partner"))).alias("x")).select("cu", F.col("x.partner").alias("partner"))
        mutual = best.join(best.select(F.col("cu").alias("partner"), F.col("partner").alias("back")), "partner").where("back = cu and partner < cu").select(F.col("cu").alias("cluster_id"), "partner")
        merged = assign.join(mutual, "cluster_id", "left").select("record_id", F.coalesce("partner", "cluster_id").alias("cluster_id"))
        following = cut(merged, "average-link")
        discard(assign)
        assign = following
    return assign
