"""The similarity graph: built from blocks, changed by increments, classified and described."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import UNIT, LinkSpec
from ..session import cut, discard, release
from . import blocking, setjoin
from .components import connected


def _with_fields(pairs: DataFrame, records: DataFrame, spec: LinkSpec) -> DataFrame:
    side = lambda p: records.select(F.col(spec.id_col).alias("src" if p == "a_" else "dst"), *[F.col(f).alias(p + f) for f in spec.fields])
    return pairs.join(side("a_"), "src").join(side("b_"), "dst")


def weigh(pairs: DataFrame, records: DataFrame, spec: LinkSpec) -> DataFrame:
    """Edges of candidate pairs: the spec's similarity, cut at its threshold."""
    return spec.similarity(_with_fields(pairs, records, spec)).where(F.col("w") >= spec.theta).select("src", "dst", "w")


def _candidates(spec: LinkSpec, index: DataFrame, delta_ids: DataFrame | None = None) -> DataFrame:
    return (spec.candidates or blocking.pairs)(index, delta_ids)


def index_of(records: DataFrame, spec: LinkSpec) -> DataFrame:
    """The spec's postings of some records."""
    return blocking.union(*spec.blockers)(records.withColumnRenamed(spec.id_col, "record_id"))


def build(records: DataFrame, spec: LinkSpec) -> DataFrame:
    if spec.links is not None and spec.max_block is None:
        return spec.links(spec.sets(records.withColumnRenamed(spec.id_col, "record_id")))
    index = blocking.purge(index_of(records, spec), spec.max_block)
    return weigh(_candidates(spec, index), records, spec)


def binarize(edges: DataFrame, cut_at: int = UNIT // 2) -> DataFrame:
    """Weights of ``cut_at`` or more as one, others as zero (left out)."""
    return edges.where(F.col("w") >= cut_at).select("src", "dst", F.lit(UNIT).cast("long").alias("w"))


def compare(old: DataFrame, new: DataFrame) -> DataFrame:
    """Edge changes between two edge tables: kind edge+, edge- or edge~ with both weights."""
    a = old.select("src", "dst", F.col("w").alias("w_old"))
    b = new.select("src", "dst", F.col("w").alias("w_new"))
    kind = F.when(F.col("w_old").isNull(), "edge+").when(F.col("w_new").isNull(), "edge-").otherwise("edge~")
    return (
        a.join(b, ["src", "dst"], "full_outer")
        .where("w_old is null or w_new is null or w_old <> w_new")
        .select(kind.alias("kind"), "src", "dst", "w_old", "w_new")
    )


def node_changes(delta: DataFrame) -> DataFrame:
    kind = F.when(F.col("op") == "I", "node+").otherwise("node-")
    none = F.lit(None).cast("long")
    return delta.where("op in ('I', 'D')").select(kind.alias("kind"), F.col("record_id").alias("src"), none.alias("dst"), none.alias("w_old"), none.alias("w_new"))


def delta(edges: DataFrame, index: DataFrame | None, changes: DataFrame, records: DataFrame, spec: LinkSpec) -> DataFrame:
    """The change of the graph: node+, node-, edge+, edge-, edge~ rows.

    ``changes`` has op, record_id and new values, ``index`` is the marked index after it, ``records`` those
    after it. Only pairs with an inserted or changed record are compared; old edges of touched records are
    the only ones read. A spec with ``links`` and no largest block needs no index: its sets are the records' own, and
    no posting is dealt out.
    """
    touched = changes.select("record_id").distinct()
    fresh = changes.where("op in ('I', 'C')").select("record_id")
    if spec.links is not None and spec.max_block is None and index is None:
        new = spec.links(spec.sets(records.withColumnRenamed(spec.id_col, "record_id")), fresh)
    elif spec.links is not None:
        sets = cut(setjoin.sets_of(blocking.purge(blocking.live(index), spec.max_block)), "live-sets", "zstd")
        release(records.sparkSession)
        new = spec.links(sets, fresh)
        discard(sets)
    else:
        new = weigh(_candidates(spec, blocking.purge(blocking.live(index), spec.max_block), fresh), records, spec)
    ends = lambda col: edges.join(touched.select(F.col("record_id").alias(col)), col, "left_semi")
    old = ends("src").unionByName(ends("dst")).distinct()
    return node_changes(changes).unionByName(compare(old, new))


def apply(edges: DataFrame, dg: DataFrame) -> DataFrame:
    """G + dG: changed edges go, their new weights come."""
    changed = dg.where("kind like 'edge%'")
    rest = edges.join(changed.select("src", "dst"), ["src", "dst"], "left_anti")
    return rest.select("src", "dst", "w").unionByName(changed.where("w_new is not null").select("src", "dst", F.col("w_new").alias("w")))


def apply_nodes(nodes: DataFrame, dg: DataFrame) -> DataFrame:
    gone = dg.where("kind = 'node-'").select(F.col("src").alias("record_id"))
    return nodes.select("record_id").join(gone, "record_id", "left_anti").unionByName(dg.where("kind = 'node+'").select(F.col("src").alias("record_id")))


def classify(dg: DataFrame, assign: DataFrame) -> DataFrame:
    """Edge changes as up or down and intra or inter (a node without a cluster is one of its own)."""
    a = assign.select(F.col("record_id").alias("src"), F.col("cluster_id").alias("cu"))
    b = assign.select(F.col("record_id").alias("dst"), F.col("cluster_id").alias("cv"))
    change = F.coalesce("w_new", F.lit(0)) > F.coalesce("w_old", F.lit(0))
    return (
        dg.where("kind like 'edge%'")
        .join(a, "src", "left")
        .join(b, "dst", "left")
        .select(
            "src", "dst", "w_old", "w_new",
            F.when(change, "up").otherwise("down").alias("direction"),
            F.when(F.coalesce("cu", "src") == F.coalesce("cv", "dst"), "intra").otherwise("inter").alias("place"),
        )
    )


def halves(edges: DataFrame) -> DataFrame:
    """(node, nbr, w) in both directions."""
    return edges.select(F.col("src").alias("node"), F.col("dst").alias("nbr"), "w").unionByName(
        edges.select(F.col("dst").alias("node"), F.col("src").alias("nbr"), "w")
    )


def stats(nodes: DataFrame, edges: DataFrame, assign: DataFrame) -> DataFrame:
    """One row: counts, averages and maxima of neighbours, clusters, cluster neighbours and connected subgraphs."""
    both = cut(halves(edges), "halves")
    own = nodes.select(F.col("record_id").alias("node")).distinct()
    degree = own.join(both.groupBy("node").agg(F.count(F.lit(1)).alias("d")), "node", "left").agg(
        F.count(F.lit(1)).alias("nodes"), F.round(F.avg(F.coalesce("d", F.lit(0))), 6).alias("avg_neighbours"), F.coalesce(F.max("d"), F.lit(0)).alias("max_neighbours")
    )
    sizes = assign.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
    crossing = (
        both.join(assign.select(F.col("record_id").alias("node"), F.col("cluster_id").alias("cu")), "node")
        .join(assign.select(F.col("record_id").alias("nbr"), F.col("cluster_id").alias("cv")), "nbr")
        .where("cu <> cv")
        .groupBy(F.col("cu").alias("cluster_id"))
        .agg(F.count_distinct("cv").alias("k"))
    )
    clusters = sizes.join(crossing, "cluster_id", "left").agg(
        F.count(F.lit(1)).alias("clusters"), F.round(F.avg("n"), 6).alias("avg_cluster"),
        F.round(F.avg(F.coalesce("k", F.lit(0))), 6).alias("avg_cluster_neighbours"), F.coalesce(F.max("k"), F.lit(0)).alias("max_cluster_neighbours"),
    )
    parts = connected(edges, nodes).groupBy("component_id").agg(F.count(F.lit(1)).alias("n"))
    subgraphs = parts.agg(F.count(F.lit(1)).alias("subgraphs"), F.round(F.avg("n"), 6).alias("avg_subgraph"), F.max("n").alias("max_subgraph"))
    one = lambda df: df.withColumn("__one", F.lit(1))
    return one(degree).join(one(clusters), "__one").join(one(subgraphs), "__one").drop("__one")
