"""Incremental clustering: affected components, expanding pieces, local changes, and the baselines."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import UNIT
from ..session import cut, discard, ship
from . import local, objectives, scope, simgraph, solvers
from .components import connected


def replace(assign: DataFrame, nodes: DataFrame, found: DataFrame) -> DataFrame:
    """Old clusters of live nodes outside ``found``, new ones inside, under the smallest member's id.

    A cluster of which only deleted nodes are gone keeps its members; new nodes that nothing placed are
    singletons.
    """
    live = nodes.select("record_id").distinct()
    kept = assign.join(live, "record_id", "left_semi").join(found.select("record_id"), "record_id", "left_anti")
    # A fresh label space: new labels can equal old ones of other clusters.
    old = kept.select("record_id", F.struct(F.lit(0).alias("gen"), F.col("cluster_id").alias("id")).alias("label"))
    new = found.select("record_id", F.struct(F.lit(1).alias("gen"), F.col("cluster_id").alias("id")).alias("label"))
    both = old.unionByName(new)
    alone = live.join(both.select("record_id"), "record_id", "left_anti").select("record_id", F.struct(F.lit(2).alias("gen"), F.col("record_id").alias("id")).alias("label"))
    both = both.unionByName(alone)
    names = both.groupBy("label").agg(F.min("record_id").alias("cluster_id"))
    return both.join(names, "label").select("record_id", "cluster_id")


def pieces_of(members: DataFrame, edges: DataFrame) -> DataFrame:
    """(record_id, piece_id): the connected pieces of the graph induced on ``members``."""
    m = cut(members.select("record_id").distinct(), "scope")
    inside = edges.join(m.select(F.col("record_id").alias("src")), "src", "left_semi").join(m.select(F.col("record_id").alias("dst")), "dst", "left_semi")
    return connected(inside, m).withColumnRenamed("component_id", "piece_id")


def batch(nodes: DataFrame, edges: DataFrame, solver: Callable) -> DataFrame:
    return solvers.batch(nodes, edges, solver)


def general(assign: DataFrame, dg: DataFrame, nodes: DataFrame, edges: DataFrame, method: Callable) -> DataFrame:
    """f = F(L_G with singletons for new nodes), for a method that starts from clusters: ``method(nodes, edges, start)``."""
    return method(nodes, edges, replace(assign, nodes, assign.limit(0)))


def single_link_from(cut_at: int = 0) -> Callable:
    """Single link from given clusters: components of the graph of clusters. It is general incremental."""

    def method(nodes: DataFrame, edges: DataFrame, start: DataFrame) -> DataFrame:
        placed = objectives.with_clusters(edges.where(F.col("w") >= cut_at), start).where("cu <> cv").select(F.col("cu").alias("src"), F.col("cv").alias("dst"))
        merged = connected(placed, start.select(F.col("cluster_id").alias("record_id")).distinct())
        joined = start.join(merged.select(F.col("record_id").alias("cluster_id"), F.col("component_id").alias("into")), "cluster_id")
        return solvers.named_by_smallest(joined.select("record_id", F.col("into").alias("cluster_id")))

    return method


def connected_component(assign: DataFrame, dg: DataFrame, nodes: DataFrame, edges: DataFrame, solver: Callable) -> DataFrame:
    """Re-solve the components that the increment touches."""
    members = scope.connected_scope(dg, edges, nodes)
    found = solvers.solve_pieces(pieces_of(members, edges), edges, solver, assign)
    return replace(assign, nodes, cut(found, "component-clusters"))


def mono_connected(assign: DataFrame, dg: DataFrame, nodes: DataFrame, edges: DataFrame, solver: Callable, mode: str = "safe") -> DataFrame:
    """Re-solve the monotone components only."""
    members = scope.monotone(dg, edges, assign, nodes, mode)
    found = solvers.solve_pieces(pieces_of(members, edges), edges, solver, assign)
    return replace(assign, nodes, cut(found, "component-clusters"))


def iterative(
    assign: DataFrame,
    dg: DataFrame,
    nodes: DataFrame,
    edges: DataFrame,
    solver: Callable,
    mode: str = "safe",
    halo: int = 0,
    max_rounds: int | None = None,
    log: list | None = None,
) -> DataFrame:
    """Solve the pieces of the direct scope; a cluster that is new pulls in the clusters it is linked to; repeat.

    All pieces of a round are disjoint and solved in parallel. Pending pieces that overlap or touch are one
    (components over the induced graph). A piece that was solved before, recognised by a hash of its members,
    isn't solved again. ``log`` gets (round, nodes in pieces).
    """
    current = cut(replace(assign, nodes, assign.limit(0)), "iterative")
    pending = cut(scope.direct(dg, edges, assign, nodes, mode), "pending")
    seen = None
    rounds = 0
    while not pending.isEmpty() and (max_rounds is None or rounds < max_rounds):
        rounds += 1
        for _ in range(halo):
            pending = cut(scope.with_neighbour_clusters(edges, current, pending), "pending")
        pieces = cut(pieces_of(pending, edges), "pieces")
        marks = pieces.groupBy("piece_id").agg(F.count(F.lit(1)).alias("n"), F.expr("bit_xor(xxhash64(record_id))").alias("x"), F.expr("sum(hash(record_id))").alias("s"))
        fresh = marks if seen is None else marks.join(seen, ["n", "x", "s"], "left_anti")
        fresh = cut(fresh, "fresh-pieces")
        seen = fresh.select("n", "x", "s") if seen is None else seen.unionByName(fresh.select("n", "x", "s"))
        pieces = pieces.join(fresh.select("piece_id"), "piece_id", "left_semi")
        if log is not None:
            log.append((rounds, pieces.count()))
        found = cut(solvers.solve_pieces(pieces, edges, solver, current), "piece-clusters")
        following = cut(replace(current, nodes, found), "iterative")
        # Clusters of the pieces that didn't exist before, compared by their members.
        mark = lambda df: df.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"), F.expr("bit_xor(xxhash64(record_id))").alias("x"), F.expr("sum(hash(record_id))").alias("s"))
        inside = following.join(found.select("record_id"), "record_id", "left_semi")
        changed = mark(inside).join(mark(current).select("n", "x", "s"), ["n", "x", "s"], "left_anti").select("cluster_id")
        members = following.join(changed, "cluster_id", "left_semi").select("record_id")
        pending = cut(scope.with_neighbour_clusters(edges, following, cut(members, "changed")), "pending")
        discard(current)
        current = following
    return current


def _greedy_pieces(assign: DataFrame, dg: DataFrame, nodes: DataFrame, edges: DataFrame, mode: str, seed: str):
    """Start labels, the components to work in, and the queued nodes."""
    start = cut(replace(assign, nodes, assign.limit(0)), "greedy-start")
    queued = scope.direct(dg, edges, assign, nodes, mode) if seed == "scope" else dg.where("kind = 'node+'").select(F.col("src").alias("record_id"))
    queued = cut(queued.distinct(), "greedy-queue")
    members = scope.closure(edges, queued)
    return start, pieces_of(members, edges), queued


_WORK = "merges_examined long, merges_done long, splits_examined long, splits_done long, moves_examined long, moves_done long, rounds long, total_nodes long, distinct_nodes long"
_RUN = f"piece_id long, record_id long, cluster_id long, trace array<struct<round:int,op:string,cluster:long,partner:long,nodes:array<long>,weight:long,size:int,partner_size:int,gain:double>>, {_WORK}"


def greedy_runs(assign: DataFrame, dg: DataFrame, nodes: DataFrame, edges: DataFrame, mode: str = "safe", seed: str = "scope", **params) -> tuple[DataFrame, DataFrame]:
    """The queue engine in Arrow groups: one row per node with its cluster; each piece's work on its first row.

    The closure of the queued nodes is only the unit of work: what is queued is the direct scope.
    """
    ship(edges.sparkSession)
    start, pieces, queued = _greedy_pieces(assign, dg, nodes, edges, mode, seed)
    rows = solvers._rows(pieces, edges, start).withColumn("queued", F.lit(False))
    marks = pieces.join(queued, "record_id", "left_semi").select("piece_id", F.col("record_id").alias("a"), F.lit(None).cast("long").alias("b"), F.lit(None).cast("long").alias("w"), F.lit(True).alias("queued"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g, old = solvers.read_piece(pdf[~pdf["queued"]])
        first = sorted(int(x) for x in pdf.loc[pdf["queued"], "a"])
        new = [v for v in first if old[v] == v]
        order = new + [v for v in first if v not in set(new)] if seed == "inserted" else first
        found, work = local.greedy(g, old, order, **params)
        nodes_ = sorted(found)
        out = pd.DataFrame({"piece_id": int(pdf["piece_id"].iloc[0]), "record_id": nodes_, "cluster_id": [found[v] for v in nodes_]})
        names = ("round", "op", "cluster", "partner", "nodes", "weight", "size", "partner_size", "gain")
        trace = [dict(zip(names, t)) | {"gain": float(t[-1])} for t in work.trace]
        out["trace"] = pd.Series([trace] + [[]] * (len(nodes_) - 1), dtype=object)
        counts = [work.merges_examined, work.merges_done, work.splits_examined, work.splits_done, work.moves_examined, work.moves_done, work.rounds, len(work.nodes_touched), len(set(work.nodes_touched))]
        for name, n in zip((x.split()[0] for x in _WORK.split(", ")), counts):
            out[name] = np.array([n] + [0] * (len(nodes_) - 1), dtype="int64")
        return out

    return rows.unionByName(marks).groupBy("piece_id").applyInPandas(run, _RUN), start


def greedy(assign: DataFrame, dg: DataFrame, nodes: DataFrame, edges: DataFrame, engine: str = "queue", mode: str = "safe", seed: str = "scope", **params) -> DataFrame:
    """The local-change method; ``engine`` 'queue' works component by component, 'rounds' in joins over all of them."""
    if engine == "rounds":
        if params.get("objective", "cc") != "cc":
            raise ValueError("the rounds engine adds up gains, which holds for the penalty only")
        start = replace(assign, nodes, assign.limit(0))
        return greedy_rounds(start, edges, scope.direct(dg, edges, assign, nodes, mode), ops=params.get("ops", ("merge", "split", "move")))
    runs, start = greedy_runs(assign, dg, nodes, edges, mode, seed, **params)
    return replace(start, nodes, cut(runs.select("record_id", "cluster_id"), "greedy-clusters"))


def greedy_rounds(start: DataFrame, edges: DataFrame, queued: DataFrame, ops=("merge", "split", "move"), max_rounds: int = 1000, log: list | None = None) -> DataFrame:
    """The local-change method under the penalty for graphs of any size: conflict-free batches of operations.

    Each round: sum weights by (node, cluster) around the live clusters; propose merges, for clusters without
    one a split-out, for clusters with neither a move; keep an operation if it has the top (gain, hash) in
    every cluster it touches. Kept operations touch disjoint clusters, so their gains add and the penalty
    falls by at least one unit a round. Changed clusters are the next round's live ones. ``log`` gets
    (round, operations kept, gain). It ends when no proposal is left around the live clusters.
    """
    assign = cut(start.select("record_id", "cluster_id"), "rounds")
    live = cut(assign.join(queued.select("record_id"), "record_id", "left_semi").select("cluster_id").distinct(), "rounds-live")
    for number in range(1, max_rounds + 1):
        sizes = assign.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
        placed = objectives.with_clusters(edges, assign)
        near = _around(placed, live)
        half = near.select(F.col("src").alias("node"), "cu", "cv", "w").unionByName(near.select(F.col("dst").alias("node"), F.col("cv").alias("cu"), F.col("cu").alias("cv"), "w"))
        p = cut(half.groupBy("node", "cu", "cv").agg(F.sum("w").alias("p")), "rounds-sums")
        nu = sizes.select(F.col("cluster_id").alias("cu"), F.col("n").alias("nu"))
        nv = sizes.select(F.col("cluster_id").alias("cv"), F.col("n").alias("nv"))
        merges = (
            p.where("cu < cv").groupBy("cu", "cv").agg(F.sum("p").alias("p")).join(nu, "cu").join(nv, "cv")
            .select(F.lit(0).alias("kind"), F.lit(None).cast("long").alias("node"), "cu", "cv", (2 * F.col("p") - F.col("nu") * F.col("nv") * UNIT).alias("gain"))
            .where("gain > 0")
        )
        own = assign.join(live, "cluster_id", "left_semi").select(F.col("record_id").alias("node"), F.col("cluster_id").alias("cu"))
        inside = p.where("cu = cv").select("node", F.col("p").alias("p_own"))
        splits = (
            own.join(inside, "node", "left").join(nu, "cu").where("nu > 1")
            .select(F.lit(1).alias("kind"), "node", "cu", F.lit(None).cast("long").alias("cv"), ((F.col("nu") - 1) * UNIT - 2 * F.coalesce("p_own", F.lit(0))).alias("gain"))
            .where("gain > 0")
        )
        moves = (
            p.where("cu <> cv").join(inside, "node", "left").join(nu, "cu").join(nv, "cv")
            .select(F.lit(2).alias("kind"), "node", "cu", "cv", (2 * (F.col("p") - F.coalesce("p_own", F.lit(0))) + (F.col("nu") - F.col("nv") - 1) * UNIT).alias("gain"))
            .where("gain > 0")
        )
        wanted = [x for name, x in (("merge", merges), ("split", splits), ("move", moves)) if name in ops]
        proposals = wanted[0]
        for x in wanted[1:]:
            proposals = proposals.unionByName(x)
        order = F.struct((-F.col("kind")).alias("kind"), F.col("gain"), F.xxhash64("kind", "node", "cu", "cv").alias("h"), F.coalesce("node", "cu").alias("id"))
        proposals = cut(proposals.withColumn("rank", order), "rounds-proposals")
        ends = proposals.select(F.explode(F.array("cu", "cv")).alias("c"), "rank").where("c is not null")
        top = ends.groupBy("c").agg(F.max("rank").alias("top"))
        kept = (
            proposals.join(top.select(F.col("c").alias("cu"), F.col("top").alias("top_u")), "cu")
            .join(top.select(F.col("c").alias("cv"), F.col("top").alias("top_v")), "cv", "left")
            .where("rank = top_u and (cv is null or rank = top_v)")
            .select("kind", "node", "cu", "cv", "gain")
        )
        kept = cut(kept, "rounds-kept")
        count, gain = kept.agg(F.count(F.lit(1)), F.coalesce(F.sum("gain"), F.lit(0))).first()
        if log is not None:
            log.append((number, count, gain))
        if not count:
            return assign
        merged = kept.where("kind = 0").select(F.col("cv").alias("cluster_id"), F.col("cu").alias("into"))
        single = kept.where("kind > 0").select(F.col("node").alias("record_id"), F.col("cv").alias("to"), F.lit(True).alias("picked"))
        after = (
            assign.join(merged, "cluster_id", "left").join(single, "record_id", "left")
            .select("record_id", F.when(F.col("picked") & F.col("to").isNull(), F.struct(F.lit(1).alias("own"), F.col("record_id").alias("id"))).otherwise(F.struct(F.lit(0).alias("own"), F.coalesce("to", "into", "cluster_id").alias("id"))).alias("label"))
        )
        after = cut(after, "rounds-labels")
        names = after.groupBy("label").agg(F.min("record_id").alias("cluster_id"))
        following = cut(after.join(names, "label").select("record_id", "cluster_id"), "rounds")
        # Live next: clusters of nodes in clusters of any proposal. One that lost to another may be followed by a
        # lesser one of its cluster, which nothing else would bring back.
        changed = proposals.select(F.explode(F.array("cu", "cv")).alias("cluster_id")).where("cluster_id is not null").distinct()
        moved = assign.join(changed, "cluster_id", "left_semi").select("record_id")
        live_next = cut(following.join(moved, "record_id", "left_semi").select("cluster_id").distinct(), "rounds-live")
        discard(assign)
        discard(live)
        assign, live = following, live_next
    return assign


def _around(placed: DataFrame, live: DataFrame) -> DataFrame:
    """Edges of clustered ends with a live cluster on either side, each once, plus edges within linked clusters."""
    u = placed.join(live.select(F.col("cluster_id").alias("cu")), "cu", "left_semi")
    v = placed.join(live.select(F.col("cluster_id").alias("cv")), "cv", "left_semi").join(live.select(F.col("cluster_id").alias("cu")), "cu", "left_anti")
    cross = u.unionByName(v)
    linked = cross.where("cu <> cv").select(F.explode(F.array("cu", "cv")).alias("cluster_id")).distinct().join(live, "cluster_id", "left_anti")
    inner = placed.where("cu = cv").join(linked.select(F.col("cluster_id").alias("cu")), "cu", "left_semi")
    return cross.unionByName(inner)


def naive(assign: DataFrame, dg: DataFrame, nodes: DataFrame, edges: DataFrame, objective: str = "cc", least_average: int | None = None, order=None) -> DataFrame:
    """Merge-only: inserted (and changed, as delete and insert) records join a cluster or open one; deleted ones leave.

    Arrivals see earlier ones of the batch, so the work is grouped by connected piece of arrivals and the
    clusters they touch.
    """
    ship(edges.sparkSession)
    new = dg.where("kind = 'node+'").select(F.col("src").alias("record_id"))
    moved = dg.where("kind = 'node~'").select(F.col("src").alias("record_id"))
    fresh = cut(new.unionByName(moved).distinct(), "naive-arrivals")
    stay = assign.join(nodes.select("record_id"), "record_id", "left_semi").join(fresh, "record_id", "left_anti")
    members = scope.with_neighbour_clusters(edges, stay, fresh)
    # Nodes of one old cluster belong together whether or not they are still linked.
    chain = stay.join(members, "record_id", "left_semi").select(F.col("record_id").alias("src"), F.col("cluster_id").alias("dst"), F.lit(0).cast("long").alias("w"))
    chain = solvers.named_by_smallest(chain.select(F.col("src").alias("record_id"), F.col("dst").alias("cluster_id"))).select(F.col("record_id").alias("src"), F.col("cluster_id").alias("dst"), F.lit(0).cast("long").alias("w"))
    pieces = pieces_of(members, edges.unionByName(chain))
    arrivals = fresh.withColumn("fresh", F.lit(1))
    rows = solvers._rows(pieces, edges, stay).join(arrivals.select(F.col("record_id").alias("a"), "fresh"), "a", "left")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g, old = solvers.read_piece(pdf)
        inserted = sorted({int(x) for x in pdf.loc[pdf["w"].isna() & pdf["fresh"].notna(), "a"]})
        found = local.naive(g, old, inserted, objective, order(inserted) if order else None, least_average)
        return pd.DataFrame({"record_id": list(found), "cluster_id": list(found.values())}, dtype="int64")

    found = rows.groupBy("piece_id").applyInPandas(run, "record_id long, cluster_id long")
    return replace(stay, nodes, cut(found, "naive-clusters"))
