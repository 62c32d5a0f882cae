"""The two objectives, both to be minimised, from edges and an assignment, without enumerating pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import UNIT
from ..session import cut


def with_clusters(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """(src, dst, w, cu, cv) of edges whose ends both have a cluster."""
    return edges.join(assign.select(F.col("record_id").alias("src"), F.col("cluster_id").alias("cu")), "src").join(
        assign.select(F.col("record_id").alias("dst"), F.col("cluster_id").alias("cv")), "dst"
    )


def cluster_stats(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """(cluster_id, n, w_in)."""
    sizes = assign.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
    inside = with_clusters(edges, assign).where("cu = cv").groupBy(F.col("cu").alias("cluster_id")).agg(F.sum("w").alias("w_in"))
    return sizes.join(inside, "cluster_id", "left").select("cluster_id", "n", F.coalesce("w_in", F.lit(0)).alias("w_in"))


def cc_parts(edges: DataFrame, assign: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Cohesion penalty per cluster, and correlation penalty per pair of linked clusters, in millionths."""
    own = cluster_stats(edges, assign).select(
        "cluster_id", (F.col("n") * (F.col("n") - 1) / 2 * UNIT - F.col("w_in")).cast("long").alias("penalty")
    )
    cross = (
        with_clusters(edges, assign)
        .where("cu <> cv")
        .groupBy(F.least("cu", "cv").alias("cu"), F.greatest("cu", "cv").alias("cv"))
        .agg(F.sum("w").alias("penalty"))
    )
    return own, cross


def cc_penalty(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """One row: pairs missing from clusters plus weight cut between them: sum n(n-1)/2 - W_in + W_cross."""
    placed = with_clusters(edges, assign)
    weight = F.sum(F.when(F.col("cu") == F.col("cv"), -F.col("w")).otherwise(F.col("w")))
    sizes = assign.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n")).agg(F.sum(F.expr("n * (n - 1) div 2")).alias("pairs"))
    total = placed.agg(F.coalesce(weight, F.lit(0)).alias("signed"))
    return sizes.withColumn("k", F.lit(1)).join(total.withColumn("k", F.lit(1)), "k").select(
        F.round((F.coalesce("pairs", F.lit(0)) * UNIT + F.col("signed")) / UNIT, 6).alias("penalty")
    )


def cc_agreement(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """One row: the dual to be maximised, all pairs of nodes less the penalty."""
    pairs = assign.agg(F.expr("count(1) * (count(1) - 1) div 2").alias("pairs")).withColumn("k", F.lit(1))
    return pairs.join(cc_penalty(edges, assign).withColumn("k", F.lit(1)), "k").select(F.round(F.col("pairs") - F.col("penalty"), 6).alias("agreement"))


def db_intra(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """(cluster_id, n, d): one less the mean similarity within; absent pairs count 0, a singleton has distance 0."""
    d = F.when(F.col("n") > 1, 1 - F.col("w_in") / UNIT / (F.col("n") * (F.col("n") - 1) / 2)).otherwise(0.0)
    return cluster_stats(edges, assign).select("cluster_id", "n", d.alias("d"))


def db_inter(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """(cu, cv, d) of clusters with an edge between them; all other pairs have distance 1."""
    sizes = assign.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
    _, cross = cc_parts(edges, assign)
    return (
        cross.join(sizes.select(F.col("cluster_id").alias("cu"), F.col("n").alias("nu")), "cu")
        .join(sizes.select(F.col("cluster_id").alias("cv"), F.col("n").alias("nv")), "cv")
        .select("cu", "cv", (1 - F.col("penalty") / UNIT / (F.col("nu") * F.col("nv"))).alias("d"))
    )


def db_separation(edges: DataFrame, assign: DataFrame, alpha: float = 0.2, beta: float = 0.1) -> DataFrame:
    """(cluster_id, m): the worst separation of each cluster.

    Against clusters without an edge in between the worst is the one with the largest intra distance, so two
    rows, the two largest, stand for all of them; a linked cluster's distance is at most 1, so counting it
    among these as well changes nothing. A single cluster has (d + alpha) / (1 + beta).
    """
    own = cut(db_intra(edges, assign), "db-intra")
    top = own.orderBy(F.desc("d"), "cluster_id").limit(2).select("cluster_id", "d").collect()
    linked = db_inter(edges, assign)
    half = linked.select(F.col("cu").alias("cluster_id"), F.col("cv").alias("other"), F.col("d").alias("far")).unionByName(
        linked.select(F.col("cv").alias("cluster_id"), F.col("cu").alias("other"), F.col("d").alias("far"))
    )
    others = own.select(F.col("cluster_id").alias("other"), F.col("d").alias("d_other"))
    worst = (
        half.join(others, "other")
        .join(own.select("cluster_id", "d"), "cluster_id")
        .groupBy("cluster_id")
        .agg(F.max((F.col("d") + F.col("d_other") + alpha) / (F.col("far") + beta)).alias("near"))
    )
    if not top:
        return own.select("cluster_id", F.lit(0.0).alias("m"))
    rest = F.lit(float(top[0].d)) if len(top) == 1 else F.when(F.col("cluster_id") == top[0].cluster_id, float(top[1].d)).otherwise(float(top[0].d))
    if len(top) == 1:
        return own.select("cluster_id", ((F.col("d") + alpha) / (1 + beta)).alias("m"))
    far = (F.col("d") + rest + alpha) / (1 + beta)
    return own.join(worst, "cluster_id", "left").select("cluster_id", F.greatest(far, F.coalesce("near", far)).alias("m"))


def db_index(edges: DataFrame, assign: DataFrame, alpha: float = 0.2, beta: float = 0.1) -> DataFrame:
    return db_separation(edges, assign, alpha, beta).agg(F.round(F.avg("m"), 6).alias("db_index"))


def node_links(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """(node, cu, cv, p): the weight between a node of cluster cu and cluster cv; its own cluster included, if linked."""
    placed = with_clusters(edges, assign)
    half = placed.select(F.col("src").alias("node"), "cu", "cv", "w").unionByName(
        placed.select(F.col("dst").alias("node"), F.col("cv").alias("cu"), F.col("cu").alias("cv"), "w")
    )
    return half.groupBy("node", "cu", "cv").agg(F.sum("w").alias("p"))


def cc_gain_merge(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """(cu, cv, gain), cu < cv: how much merging two linked clusters lowers the penalty, 2w - |C||C'|."""
    sizes = assign.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
    _, cross = cc_parts(edges, assign)
    return (
        cross.join(sizes.select(F.col("cluster_id").alias("cu"), F.col("n").alias("nu")), "cu")
        .join(sizes.select(F.col("cluster_id").alias("cv"), F.col("n").alias("nv")), "cv")
        .select("cu", "cv", (2 * F.col("penalty") - F.col("nu") * F.col("nv") * UNIT).alias("gain"))
    )


def cc_gain_move(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """(node, cu, cv, gain): how much moving a node to a linked cluster lowers the penalty; cv null: to one of its own."""
    sizes = assign.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
    p = cut(node_links(edges, assign), "node-links")
    own = assign.select(F.col("record_id").alias("node"), F.col("cluster_id").alias("cu"))
    inside = p.where("cu = cv").select("node", F.col("p").alias("p_own"))
    base = (
        own.join(inside, "node", "left")
        .join(sizes.select(F.col("cluster_id").alias("cu"), F.col("n").alias("nu")), "cu")
        .select("node", "cu", "nu", F.coalesce("p_own", F.lit(0)).alias("p_own"))
    )
    other = p.where("cu <> cv").select("node", "cv", "p").join(sizes.select(F.col("cluster_id").alias("cv"), F.col("n").alias("nv")), "cv")
    moves = base.join(other, "node").select(
        "node", "cu", "cv", (2 * (F.col("p") - F.col("p_own")) + (F.col("nu") - F.col("nv") - 1) * UNIT).alias("gain")
    )
    outs = base.where("nu > 1").select("node", "cu", F.lit(None).cast("long").alias("cv"), ((F.col("nu") - 1) * UNIT - 2 * F.col("p_own")).alias("gain"))
    return moves.unionByName(outs)


def db_gain(edges: DataFrame, before: DataFrame, after: DataFrame, alpha: float = 0.2, beta: float = 0.1) -> float:
    """How much a proposed assignment lowers the index."""
    value = lambda a: float(db_index(edges, a, alpha, beta).first()[0] or 0.0)
    return round(value(before) - value(after), 6)
