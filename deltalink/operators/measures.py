"""Quality, work and time measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut
from . import objectives


def timed(run: Callable[[], DataFrame], repeats: int = 3) -> tuple[float, DataFrame]:
    """Mean wall seconds of running and materialising, and the last result."""
    spent, result = 0.0, None
    for _ in range(repeats):
        began = time.perf_counter()
        result = cut(run(), "timed")
        spent += time.perf_counter() - began
    return spent / repeats, result


def penalty(edges: DataFrame, assign: DataFrame, unit: str = "weight") -> DataFrame:
    """Cut edges between clusters plus edges missing within, by weight or by number."""
    if unit == "weight":
        return objectives.cc_penalty(edges, assign)
    placed = objectives.with_clusters(edges, assign).agg(
        F.coalesce(F.sum((F.col("cu") != F.col("cv")).cast("long")), F.lit(0)).alias("cut"), F.coalesce(F.sum((F.col("cu") == F.col("cv")).cast("long")), F.lit(0)).alias("kept")
    )
    sizes = assign.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).alias("pairs"))
    return placed.withColumn("k", F.lit(1)).join(sizes.withColumn("k", F.lit(1)), "k").select((F.col("cut") + F.col("pairs") - F.col("kept")).cast("double").alias("penalty"))


def pairwise_f(assign: DataFrame, gold: DataFrame, cluster: str = "cluster_id", entity: str = "gold_id") -> DataFrame:
    """One row: precision, recall and F over pairs, from the contingency table (no pair is made)."""
    both = assign.select("record_id", F.col(cluster).alias("c")).join(gold.select("record_id", F.col(entity).alias("e")), "record_id")
    cells = both.groupBy("c", "e").agg(F.count(F.lit(1)).alias("n"))
    pairs = lambda df: F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0))
    one = lambda df, name: df.agg(pairs(df).alias(name)).withColumn("k", F.lit(1))
    by_c = cells.groupBy("c").agg(F.sum("n").alias("n"))
    by_e = cells.groupBy("e").agg(F.sum("n").alias("n"))
    row = one(cells, "hit").join(one(by_c, "made"), "k").join(one(by_e, "true"), "k")
    p = F.when(F.col("made") == 0, 1.0).otherwise(F.col("hit") / F.col("made"))
    r = F.when(F.col("true") == 0, 1.0).otherwise(F.col("hit") / F.col("true"))
    return row.select(F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(F.when(p + r == 0, 0.0).otherwise(2 * p * r / (p + r)), 6).alias("f"))


def improvement(log: DataFrame, reference: str, time_col: str = "secs") -> DataFrame:
    """1 - t / t_ref by method, over the mean times of a metrics log."""
    mean = log.groupBy("method").agg(F.avg(time_col).alias("t"))
    ref = mean.where(F.col("method") == reference).select(F.col("t").alias("t_ref"), F.lit(1).alias("k"))
    return mean.withColumn("k", F.lit(1)).join(ref, "k").select("method", F.round(1 - F.col("t") / F.col("t_ref"), 6).alias("improvement"))


def size_class(n):
    """small: 50 operations at most; large: 500 at least; medium between."""
    return F.when(n <= 50, "small").when(n >= 500, "large").otherwise("medium")


def win_share(log: DataFrame, method: str, against: str) -> DataFrame:
    """By update size, the share of increments in which ``method`` was faster than ``against``."""
    ops = F.col("n_ins") + F.col("n_del") + F.col("n_chg")
    side = lambda m, name: log.where(F.col("method") == m).select("batch_id", size_class(ops).alias("size"), F.col("secs").alias(name))
    both = side(method, "a").join(side(against, "b").drop("size"), "batch_id")
    return both.groupBy("size").agg(F.round(F.avg((F.col("a") < F.col("b")).cast("double")), 6).alias("win_share"), F.count(F.lit(1)).alias("increments"))


def op_counts(runs: DataFrame) -> DataFrame:
    """Examined and done operations, rounds, and touched nodes of the local-change method, from its runs."""
    names = ["merges_examined", "merges_done", "splits_examined", "splits_done", "moves_examined", "moves_done", "rounds", "total_nodes", "distinct_nodes"]
    return runs.agg(*[F.coalesce(F.sum(n), F.lit(0)).alias(n) for n in names])


def touched(members: DataFrame, edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Distinct nodes and edges of the part a method worked on, and the share of the graph's nodes."""
    m = members.select("record_id").distinct()
    inner = edges.join(m.select(F.col("record_id").alias("src")), "src", "left_semi").join(m.select(F.col("record_id").alias("dst")), "dst", "left_semi")
    row = lambda df, name: df.agg(F.count(F.lit(1)).alias(name)).withColumn("k", F.lit(1))
    return (
        row(m, "touched_nodes").join(row(inner, "touched_edges"), "k").join(row(nodes.select("record_id").distinct(), "all_nodes"), "k")
        .select("touched_nodes", "touched_edges", F.round(F.col("touched_nodes") / F.col("all_nodes"), 6).alias("explored"))
    )


def blocking(index: DataFrame, pairs: DataFrame, true_pairs: DataFrame, records: int) -> DataFrame:
    """Recall of true pairs, and the share of all pairs that needn't be compared."""
    found = true_pairs.join(pairs, ["src", "dst"], "left_semi").agg(F.count(F.lit(1)).alias("found")).withColumn("k", F.lit(1))
    true = true_pairs.agg(F.count(F.lit(1)).alias("true_pairs")).withColumn("k", F.lit(1))
    compared = pairs.agg(F.count(F.lit(1)).alias("compared")).withColumn("k", F.lit(1))
    largest = index.groupBy("key").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("largest_block"), F.percentile_approx("n", 0.5).alias("median_block")).withColumn("k", F.lit(1))
    total = records * (records - 1) / 2
    return true.join(found, "k").join(compared, "k").join(largest, "k").select(
        "true_pairs", "found", "compared", "largest_block", "median_block",
        F.round(F.when(F.col("true_pairs") == 0, 1.0).otherwise(F.col("found") / F.col("true_pairs")), 6).alias("recall"),
        F.round(1 - F.col("compared") / F.lit(float(total or 1)), 6).alias("reduction"),
    )


def certificate(edges: DataFrame, assign: DataFrame, examined: DataFrame | None = None) -> DataFrame:
    """Improving merges, node moves and single-node split-outs left; all 0 at a local optimum.

    ``examined`` (cluster_id) limits this to operations on those clusters.
    """
    merges = objectives.cc_gain_merge(edges, assign).where("gain > 0")
    moves = objectives.cc_gain_move(edges, assign).where("gain > 0")
    if examined is not None:
        ids = examined.select(F.col("cluster_id").alias("cu"))
        merges, moves = merges.join(ids, "cu", "left_semi"), moves.join(ids, "cu", "left_semi")
    row = lambda df, name: df.agg(F.count(F.lit(1)).alias(name)).withColumn("k", F.lit(1))
    return row(merges, "merges").join(row(moves.where("cv is not null"), "moves"), "k").join(row(moves.where("cv is null"), "splits"), "k").drop("k")


def factor(log: DataFrame, setting: str, low, high) -> DataFrame:
    """By method, how much the mean time grows from one setting to another."""
    t = lambda v, name: log.where(F.col(setting) == v).groupBy("method").agg(F.avg("secs").alias(name))
    return t(low, "a").join(t(high, "b"), "method").select("method", F.round(F.col("b") / F.col("a"), 6).alias("factor"))


def running_penalty(log: DataFrame) -> DataFrame:
    """A metrics log with the penalty so far and the change since the last increment, by method."""
    w = Window.partitionBy("method").orderBy("batch_id")
    return log.withColumn("cumulative", F.sum("penalty").over(w.rowsBetween(Window.unboundedPreceding, 0))).withColumn("step", F.col("penalty") - F.lag("penalty").over(w))


def report(log: DataFrame) -> DataFrame:
    """Mean time and penalty by method, mode and update size, with all subtotals."""
    ops = F.col("n_ins") + F.col("n_del") + F.col("n_chg")
    sized = log.withColumn("size", size_class(ops))
    return sized.cube("method", "mode", "size").agg(F.round(F.avg("penalty"), 6).alias("penalty"), F.count(F.lit(1)).alias("increments"))


