"""The experiments: whole sequences of increments, every method, both modes, and the sweeps, as logs and measures of logs."""

from __future__ import annotations

from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import local, measures, replay, simgraph
from ..sources.tables import load
from . import pipeline, workloads
from .workloads import remembered

INCREMENTAL = ("naive", "connected", "mono_connected", "iterative", "greedy")
EVERY = ("batch", *INCREMENTAL)
THETAS = (0.7, 0.75, 0.8, 0.85, 0.9, 0.95, 1.0)


def _cautious(g, start):
    return local.cautious(g)


def _hill_climb(g, start):
    return local.hill_climb_db(g, max_iter=50)


# --- histories ---------------------------------------------------------------------------------------------


def listing_history(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, int]:
    """Spans and edges of all monthly snapshots at once: a version of a listing is a run of months with one price band.

    Edges join versions, so the similarity of two texts is computed once however many months both live.
    """
    shots = remembered(spark, sf_dir, "listings", lambda: workloads.listings(spark, sf_dir))
    first, last = shots.agg(F.min("month"), F.max("month")).first()
    run = F.col("month") - F.row_number().over(Window.partitionBy("record_id", "band").orderBy("month"))
    spans = shots.withColumn("run", run).groupBy("record_id", "gold_id", "band", "run").agg(F.min("month").alias("a"), F.max("month").alias("b"))
    version = (F.col("record_id") * 1000 + F.col("band")).alias("version")
    leaves = F.when(F.col("b") < last, F.col("b") + 1 - first)
    spans = spans.select(F.lit(0).alias("setting"), "record_id", version, (F.col("a") - first).alias("enters"), leaves.alias("leaves"), "gold_id")

    def edges() -> DataFrame:
        texts = workloads.listing_texts(shots.select("record_id", "gold_id", "band").distinct(), load(spark, sf_dir, "customer"), load(spark, sf_dir, "nation"), ("band",))
        versions = texts.withColumn("record_id", F.col("record_id") * 1000 + F.col("band"))
        return simgraph.build(versions.drop("band"), workloads.listing_spec())

    found = remembered(spark, sf_dir, "listing-version-edges", edges)
    return spans, found.withColumn("setting", F.lit(0)), int(last - first)


def removal_history(spark: SparkSession, sf_dir: str, rounds: int = 10, dense: bool = False) -> tuple[DataFrame, DataFrame, int]:
    """Each step takes out twice as many records as the one before and brings those back; a last step only brings back."""
    if dense:
        records, edges = workloads.part_nodes(spark, sf_dir), workloads.part_graph(spark, sf_dir, 2)
    else:
        records, edges = workloads.doc_records(spark, sf_dir).select("record_id"), workloads.doc_graph(spark, sf_dir)
    out = workloads.doubling_removals(records, rounds).withColumnRenamed("step", "out")
    steps = rounds + 1
    gone = records.join(out.groupBy("record_id").agg(F.collect_set("out").alias("gone")), "record_id", "left")
    there = gone.select("record_id", F.explode(F.filter(F.sequence(F.lit(0), F.lit(steps)), lambda t: ~F.coalesce(F.array_contains("gone", t), F.lit(False)))).alias("t"))
    run = F.col("t") - F.row_number().over(Window.partitionBy("record_id").orderBy("t"))
    spans = there.withColumn("run", run).groupBy("record_id", "run").agg(F.min("t").alias("enters"), F.max("t").alias("b"))
    spans = spans.select(F.lit(0).alias("setting"), "record_id", F.col("record_id").alias("version"), "enters", F.when(F.col("b") < steps, F.col("b") + 1).alias("leaves"), F.lit(None).cast("long").alias("gold_id"))
    return spans, edges.select("src", "dst", "w", F.lit(0).alias("setting")), steps


def generated_history(spark: SparkSession, sf_dir: str, settings: Iterable[dict], steps: int = 10) -> tuple[DataFrame, DataFrame, int]:
    """Arrivals and departures of generated records under several settings at once (theta, d, m, n_ins, n_del).

    Half of the records are there at the start; n_ins and n_del are shares of all records an increment, by
    default a twentieth and a fortieth.
    """
    spans = edges = None
    for k, s in enumerate(settings):
        d, m, theta = s.get("d", 9), s.get("m", 3), s.get("theta", 0.8)
        records = workloads.generated(spark, sf_dir, d=d, m=m)
        total = records.count()
        n_ins, n_del = round(s.get("n_ins", 1 / 20) * total), round(s.get("n_del", 1 / 40) * total)
        when = workloads.arrivals(records, total // 2, n_ins, n_del, s.get("steps", steps)).join(records.select("record_id", "gold_id"), "record_id")
        own = when.select(F.lit(k).alias("setting"), "record_id", F.col("record_id").alias("version"), "enters", "leaves", "gold_id")
        graph = workloads.generated_graph(spark, sf_dir, theta, d=d, m=m).select("src", "dst", "w", F.lit(k).alias("setting"))
        spans, edges = (own, graph) if spans is None else (spans.unionByName(own), edges.unionByName(graph))
    return spans, edges, steps


# --- logs --------------------------------------------------------------------------------------------------


def _log(spark: SparkSession, sf_dir: str, name: str, history: Callable, labels: dict[int, str] | None = None, **params) -> DataFrame:
    def make() -> DataFrame:
        spans, edges, steps = history()
        return replay.replay(spans, edges, steps, **params)

    log = remembered(spark, sf_dir, f"log-{name}", make)
    names = F.create_map(*[F.lit(x) for pair in (labels or {0: name}).items() for x in pair])
    return log.withColumn("setting", names[F.col("setting")])


def listings_log(spark, sf_dir, objective: str = "cc") -> DataFrame:
    if objective == "cc":
        methods = (*EVERY, "greedy+refresh", "adaptive")
        return _log(spark, sf_dir, "listings", lambda: listing_history(spark, sf_dir), methods=methods, modes=("cont", "reset"), refresh_every=12, choice=listing_choices(spark, sf_dir))
    return _log(spark, sf_dir, "listings-db", lambda: listing_history(spark, sf_dir), methods=("naive", "connected", "iterative", "greedy"), solver=_hill_climb, objective="db")


def listing_choices(spark, sf_dir) -> list[str]:
    """The method that :func:`deltalink.plans.pipeline.choose` takes for each increment, from its size and the graph's density."""
    profile = workloads.listing_profile(spark, sf_dir).orderBy("month").collect()
    shots = remembered(spark, sf_dir, "listings", lambda: workloads.listings(spark, sf_dir))
    sizes = {r.month: r["count"] for r in shots.groupBy("month").count().collect()}
    return [pipeline.choose(r.n_ins + r.n_del + r.n_chg, sizes.get(r.month, 0), 3.0) for r in profile]


def publications_log(spark, sf_dir) -> DataFrame:
    return _log(spark, sf_dir, "publications", lambda: removal_history(spark, sf_dir), methods=EVERY, modes=("cont", "reset"))


def dense_log(spark, sf_dir) -> DataFrame:
    return _log(spark, sf_dir, "dense", lambda: removal_history(spark, sf_dir, dense=True), methods=("batch", "naive", "connected", "iterative", "greedy"))


def _sweep(spark, sf_dir, name: str, settings: dict[str, dict], methods: Iterable[str] = INCREMENTAL, steps: int = 10) -> DataFrame:
    return _log(spark, sf_dir, name, lambda: generated_history(spark, sf_dir, settings.values(), steps), dict(enumerate(settings)), methods=methods)


def generated_log(spark, sf_dir) -> DataFrame:
    return _sweep(spark, sf_dir, "generated", {"generated": {}}, EVERY)


def theta_log(spark, sf_dir) -> DataFrame:
    return _sweep(spark, sf_dir, "theta", {f"theta={t}": {"theta": t} for t in THETAS})


def duplicates_log(spark, sf_dir) -> DataFrame:
    return _sweep(spark, sf_dir, "duplicates", {f"d={d}": {"d": d} for d in range(1, 10)}, steps=3)


def edits_log(spark, sf_dir) -> DataFrame:
    return _sweep(spark, sf_dir, "edits", {f"m={m}": {"m": m} for m in range(1, 6)}, steps=3)


def inserts_log(spark, sf_dir) -> DataFrame:
    """Insert-only increments of a hundredth to a tenth of the initial half."""
    return _sweep(spark, sf_dir, "inserts", {f"n_ins={k}": {"n_ins": k / 200, "n_del": 0} for k in range(1, 11)}, steps=3)


def one_way_log(spark, sf_dir) -> DataFrame:
    return _sweep(spark, sf_dir, "one-way", {"insert-only": {"n_del": 0}, "delete-only": {"n_ins": 0, "n_del": 1 / 20}}, steps=5)


# --- measures of logs --------------------------------------------------------------------------------------


def timeless(log: DataFrame) -> DataFrame:
    """A log's results without seconds and work: what repeats from run to run."""
    return log.select("setting", "method", "mode", "step", "n_ins", "n_del", "n_chg", "penalty", "precision", "recall", "f", "f_batch")


def summary(log: DataFrame) -> DataFrame:
    """Mean penalty, F and agreement with the batch result by setting, method and mode."""
    mean = lambda c: F.round(F.avg(c), 6).alias(c)
    return log.groupBy("setting", "method", "mode").agg(F.count(F.lit(1)).alias("increments"), mean("penalty"), mean("f"), mean("f_batch"))


def times(log: DataFrame) -> DataFrame:
    """Mean seconds by setting, method and mode, and the improvement over the batch and over the merge-only method."""
    mean = log.groupBy("setting", "method", "mode").agg(F.avg("secs").alias("secs"))
    against = lambda m: mean.where(F.col("method") == m).select("setting", "mode", F.col("secs").alias(f"secs_{m}"))
    both = mean.join(against("batch"), ["setting", "mode"], "left").join(against("naive"), ["setting", "mode"], "left")
    better = lambda m: F.round(1 - F.col("secs") / F.col(f"secs_{m}"), 4).alias(f"better_than_{m}")
    return both.select("setting", "method", "mode", F.round("secs", 6).alias("secs"), better("batch"), better("naive"))


def win_shares(log: DataFrame) -> DataFrame:
    """By update size, how often a method was faster: expanding and local change against component, local change against expanding."""
    cont = log.where("mode = 'cont'").withColumn("batch_id", F.col("step"))
    out = None
    for method, against in (("iterative", "connected"), ("greedy", "connected"), ("greedy", "iterative")):
        row = measures.win_share(cont, method, against).select(F.lit(method).alias("method"), F.lit(against).alias("against"), "size", "win_share", "increments")
        out = row if out is None else out.unionByName(row)
    return out


def work(log: DataFrame) -> DataFrame:
    """Mean work per increment by method: distinct and repeated nodes and edges, iterations, operations."""
    columns = ("iterations", "nodes", "edges", "total_nodes", "total_edges", "merges_examined", "merges_done", "splits_examined", "splits_done", "moves_examined", "moves_done")
    return log.where("mode = 'cont'").groupBy("setting", "method").agg(*[F.round(F.avg(c), 6).alias(c) for c in columns])


def growth(log: DataFrame, low: str, high: str) -> DataFrame:
    """How a method's mean time and F change from one setting to another."""
    mean = log.groupBy("setting", "method").agg(F.avg("secs").alias("secs"), F.avg("f").alias("f"))
    t = lambda v, p: mean.where(F.col("setting") == v).select("method", F.col("secs").alias(f"{p}_secs"), F.col("f").alias(f"{p}_f"))
    both = t(low, "low").join(t(high, "high"), "method")
    return both.select("method", F.round(F.col("high_secs") / F.col("low_secs"), 4).alias("factor"), F.round("low_f", 6).alias("low_f"), F.round("high_f", 6).alias("high_f"))
