"""End-to-end linkage: one step over an increment, sequences of increments, and the linker that keeps state."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import blocking, incremental, increments, measures, simgraph, solvers
from ..schema import LinkSpec
from ..session import cut
from ..sources.state import VersionedState

METHODS = ("batch", "naive", "connected", "mono_connected", "iterative", "greedy")


def method(name: str, objective: str = "cc", solver: Callable | None = None, **params) -> Callable:
    """(assign, dg, nodes, edges) -> assign for a method's name."""
    solver = solver or (solvers.cautious() if objective == "cc" else solvers.hill_climb_db())
    return {
        "batch": lambda a, dg, n, e: incremental.batch(n, e, solver),
        "naive": lambda a, dg, n, e: incremental.naive(a, dg, n, e, objective, **params),
        "connected": lambda a, dg, n, e: incremental.connected_component(a, dg, n, e, solver),
        "mono_connected": lambda a, dg, n, e: incremental.mono_connected(a, dg, n, e, solver, **params),
        "iterative": lambda a, dg, n, e: incremental.iterative(a, dg, n, e, solver, **params),
        "greedy": lambda a, dg, n, e: incremental.greedy(a, dg, n, e, objective=objective, **params),
    }[name]


def choose(operations: int, records: int, average_degree: float) -> str:
    """Which incremental method fits: local changes on dense graphs, whole components for large updates of sparse
    ones, expanding pieces for small updates."""
    if average_degree >= 20:
        return "greedy"
    if operations >= 500 and operations >= 0.05 * records:
        return "connected"
    return "iterative" if operations <= 50 else "greedy"


def between(nodes_old: DataFrame, edges_old: DataFrame, nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """The change of the graph between two states."""
    none = F.lit(None).cast("long")
    node = lambda kind, a, b: a.select("record_id").join(b.select("record_id"), "record_id", "left_anti").select(F.lit(kind).alias("kind"), F.col("record_id").alias("src"), none.alias("dst"), none.alias("w_old"), none.alias("w_new"))
    return node("node+", nodes, nodes_old).unionByName(node("node-", nodes_old, nodes)).unionByName(simgraph.compare(edges_old, edges))


def run(
    states: list[tuple[DataFrame, DataFrame]],
    name: str,
    mode: str = "cont",
    objective: str = "cc",
    gold: DataFrame | None = None,
    refresh_every: int | None = None,
    solver: Callable | None = None,
    start: DataFrame | None = None,
    **params,
) -> list[dict]:
    """Metrics of a method over a sequence of (nodes, edges) states, the first clustered in batch.

    'cont' goes on from the method's own result, 'reset' from the batch result of the state before;
    ``refresh_every`` k clusters in batch at each k-th increment of 'cont'. secs is clustering only. ``start``
    is the batch result of the first state, where several methods share it.
    """
    solve = solver or (solvers.cautious() if objective == "cc" else solvers.hill_climb_db())
    step = method(name, objective, solver, **params)
    assign = start if start is not None else cut(incremental.batch(*states[0], solve), "run")
    log = []
    for t in range(1, len(states)):
        (old_nodes, old_edges), (nodes, edges) = states[t - 1], states[t]
        dg = cut(between(old_nodes, old_edges, nodes, edges), "run-change")
        if mode == "reset" and t > 1:
            assign = cut(incremental.batch(old_nodes, old_edges, solve), "run")
        began = time.perf_counter()
        refreshed = refresh_every and t % refresh_every == 0
        assign = cut(incremental.batch(nodes, edges, solve) if refreshed else step(assign, dg, nodes, edges), "run")
        secs = time.perf_counter() - began
        row = {"method": name, "mode": mode, "objective": objective, "batch_id": t, "secs": secs}
        counts = {r.kind: r.n for r in dg.groupBy("kind").agg(F.count(F.lit(1)).alias("n")).collect()}
        row |= {"n_ins": counts.get("node+", 0), "n_del": counts.get("node-", 0), "n_chg": counts.get("edge~", 0)}
        row["penalty"] = measures.penalty(edges, assign).first()[0]
        if gold is not None:
            row |= measures.pairwise_f(assign, gold).first().asDict()
        log.append(row)
    return log


LOG = "method string, mode string, objective string, batch_id int, secs double, n_ins long, n_del long, n_chg long, penalty double, precision double, recall double, f double"


def log_table(spark: SparkSession, rows: list[dict]) -> DataFrame:
    names = [c.split()[0] for c in LOG.split(", ")]
    return spark.createDataFrame([tuple(r.get(n) for n in names) for r in rows], LOG)


class Linker:
    """Keeps records, index, graph and clusters of a source up to date in versioned state.

    ``apply`` is idempotent on the batch id: a batch that the metrics table already has is skipped. It writes the
    buckets that the increment changed and no others.
    """

    def __init__(self, spark: SparkSession, spec: LinkSpec, state_dir: str, how: str = "greedy", solver: Callable | None = None, buckets: int = 8):
        self.spark, self.spec, self.how = spark, spec, how
        self.solver = solver or solvers.cautious()
        self.state = VersionedState(spark, state_dir, buckets)

    def _publish(self, records, index, edges, assign, metrics, touched: dict | None = None) -> int:
        return self.state.publish({"records": records, "postings": index, "edges": edges, "assign": assign, "metrics": metrics}, touched)

    def bootstrap(self, records: DataFrame) -> int:
        index = cut(simgraph.index_of(records, self.spec), "index")
        edges = cut(simgraph.build(records, self.spec), "edges")
        assign = incremental.batch(records.select(F.col(self.spec.id_col).alias("record_id")), edges, self.solver)
        metrics = self.spark.createDataFrame([(0, records.count(), 0, 0)], "batch_id int, n_ins long, n_del long, n_chg long")
        return self._publish(records, index, edges, assign, metrics)

    def apply(self, delta: DataFrame, batch_id: int) -> DataFrame:
        """Bring the state up to date; returns the rejected operations. ``delta``: op, record_id and new values."""
        read = self.state.read
        metrics = read("metrics")
        records = read("records").withColumnRenamed(self.spec.id_col, "record_id")
        valid, rejects = increments.validate(records, delta)
        rejects = cut(rejects, "rejects")
        if not metrics.where(F.col("batch_id") == batch_id).isEmpty():
            return rejects
        valid = cut(valid, "valid")
        after = cut(increments.apply(records, valid), "records")
        named = after.withColumnRenamed("record_id", self.spec.id_col)
        marked = cut(blocking.maintain(read("postings"), valid, lambda r: simgraph.index_of(r, self.spec)), "index")
        old_edges = read("edges")
        dg = cut(simgraph.delta(old_edges, marked, valid, named, self.spec), "change")
        edges = cut(simgraph.apply(old_edges, dg), "edges")
        nodes = after.select("record_id")
        assign = cut(method(self.how, solver=self.solver)(read("assign"), dg, nodes, edges), "assign")
        counted = valid.agg(*[F.coalesce(F.sum((F.col("op") == op).cast("long")), F.lit(0)).alias(n) for op, n in (("I", "n_ins"), ("D", "n_del"), ("C", "n_chg"))])
        log = metrics.unionByName(counted.select(F.lit(batch_id).alias("batch_id"), "n_ins", "n_del", "n_chg"))
        of, old_assign = self.state.buckets_of, read("assign")
        moved = assign.join(old_assign, ["record_id", "cluster_id"], "left_anti").unionByName(old_assign.join(assign, ["record_id", "cluster_id"], "left_anti"))
        key = self.spec.id_col
        touched = {
            "records": of("records", valid.select("record_id")) if key == "record_id" else None,
            "postings": of("postings", marked.where("mark is not null").select("key")),
            "edges": of("edges", dg.where("kind like 'edge%'").select("src")),
            "assign": of("assign", moved.select("record_id")),
        }
        self._publish(named, blocking.live(marked), edges, assign, cut(log, "metrics"), {k: v for k, v in touched.items() if v is not None})
        return rejects

    def refresh(self) -> int:
        """Batch clustering of the present graph."""
        read = self.state.read
        nodes = read("records").select(F.col(self.spec.id_col).alias("record_id"))
        return self._publish(read("records"), read("postings"), read("edges"), cut(incremental.batch(nodes, read("edges"), self.solver), "assign"), read("metrics"))

    def clusters(self, version: int | None = None) -> DataFrame:
        return self.state.read("assign", version)

    def entity_of(self, ids: DataFrame) -> DataFrame:
        return self.state.touched("assign", ids)

    def members(self, cluster_ids: DataFrame) -> DataFrame:
        return self.clusters().join(cluster_ids.select("cluster_id"), "cluster_id", "left_semi")

    def golden(self, rules: dict[str, str]) -> DataFrame:
        records = self.state.read("records").withColumnRenamed(self.spec.id_col, "record_id")
        return golden(records, self.clusters(), rules)

    def changes(self, v1: int, v2: int) -> DataFrame:
        return cluster_changes(self.clusters(v1), self.clusters(v2))


def golden(records: DataFrame, assign: DataFrame, rules: dict[str, str]) -> DataFrame:
    """One record per cluster: by field the 'mode' (smallest of the most frequent), 'longest' or 'latest' (of the largest id) value."""

    joined = records.join(assign, "record_id")
    out = None
    for field, rule in rules.items():
        have = joined.where(F.col(field).isNotNull())
        if rule == "mode":
            counted = have.groupBy("cluster_id", field).agg(F.count(F.lit(1)).alias("n"))
            top = counted.groupBy("cluster_id").agg(F.max("n").alias("n"))
            best = counted.join(top, ["cluster_id", "n"]).groupBy("cluster_id").agg(F.min(field).alias(field))
        elif rule == "longest":
            best = have.groupBy("cluster_id").agg(F.max_by(field, F.struct(F.length(F.col(field).cast("string")), F.col(field))).alias(field))
        else:
            best = have.groupBy("cluster_id").agg(F.max_by(field, "record_id").alias(field))
        out = best if out is None else out.join(best, "cluster_id", "full_outer")
    sizes = assign.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n_records"))
    return sizes if out is None else sizes.join(out, "cluster_id", "left")


def cluster_changes(before: DataFrame, after: DataFrame) -> DataFrame:
    """(kind, old_cluster, new_cluster, n): what became of clusters: same, grown, shrunk, merged, split, born or died.

    From the contingency table of both assignments; merged and split are judged by how many partners each side
    of a cell has.
    """
    a = before.select("record_id", F.col("cluster_id").alias("old_cluster"))
    b = after.select("record_id", F.col("cluster_id").alias("new_cluster"))
    cells = a.join(b, "record_id", "full_outer").groupBy("old_cluster", "new_cluster").agg(F.count(F.lit(1)).alias("n"))
    old = cells.where("old_cluster is not null").groupBy("old_cluster").agg(F.count("new_cluster").alias("into"), F.sum("n").alias("n_old"))
    new = cells.where("new_cluster is not null").groupBy("new_cluster").agg(F.count("old_cluster").alias("out_of"), F.sum("n").alias("n_new"))
    placed = cells.join(old, "old_cluster", "left").join(new, "new_cluster", "left")
    kind = (
        F.when(F.col("old_cluster").isNull() & (F.col("out_of") == 0), "born")
        .when(F.col("new_cluster").isNull() & (F.col("into") == 0), "died")
        .when(F.col("old_cluster").isNull() | F.col("new_cluster").isNull(), None)
        .when(F.col("out_of") > 1, "merged")
        .when(F.col("into") > 1, "split")
        .when(F.col("n_new") > F.col("n"), "grown")
        .when(F.col("n_old") > F.col("n"), "shrunk")
        .otherwise("same")
    )
    return placed.withColumn("kind", kind).where("kind is not null").select("kind", "old_cluster", "new_cluster", "n")
