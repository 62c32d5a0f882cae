"""Mixing sources to target weights by Poisson replication. DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import cut, shuffle_width

_PART = 64.0  # largest mean that one draw inverts
_BROADCAST_SOURCES = 100_000


def uniform(key: Column) -> Column:
    """A number in [0, 1) from the first 13 hex digits of the key's md5."""
    return F.conv(F.substring(F.md5(key), 1, 13), 16, 10).cast("long").cast("double") / F.lit(float(1 << 52))


def source_rates(docs: DataFrame, source_col: str = "source", targets: dict[str, float] | None = None, alpha: float = 0.7, epochs: float = 1.0) -> DataFrame:
    """(source, n, rate): the mean number of copies that gives each source its weight.

    The mixture has ``epochs`` times as many documents as there are. Target weights are given by source (a
    source without one gets 0) or, without ``targets``, proportional to the source's size to the ``alpha``.
    """
    counts = cut(docs.select(F.coalesce(F.col(source_col).cast("string"), F.lit("")).alias("source")).groupBy("source").agg(F.count(F.lit(1)).alias("n")), "source-sizes")
    if targets is None:
        weighed = counts.withColumn("weight", F.pow(F.col("n").cast("double"), F.lit(alpha)))
    else:
        given = F.create_map(*[F.lit(x) for pair in targets.items() for x in pair]) if targets else F.lit(None).cast("map<string,double>")
        weighed = counts.withColumn("weight", F.coalesce(F.try_element_at(given, F.col("source")), F.lit(0.0)))
    total, weights = weighed.agg(F.sum("n"), F.sum("weight")).first()
    total, weights = float(total or 0), float(weights or 0) or 1.0
    return weighed.select("source", "n", (F.col("weight") * F.lit(epochs * total) / F.lit(weights) / F.col("n")).alias("rate"))


def _cumulative(mean: Column) -> Column:
    """P(X <= k) of a Poisson variable for k = 0, 1, ..., far into the tail."""
    last = F.ceil(mean + 10 * F.sqrt(mean) + 20).cast("int")
    start = F.struct(F.exp(-mean).alias("p"), F.exp(-mean).alias("c"), F.array(F.exp(-mean)).alias("all"))

    def step(acc: Column, k: Column) -> Column:
        p = acc["p"] * mean / k
        return F.struct(p.alias("p"), (acc["c"] + p).alias("c"), F.concat(acc["all"], F.array(acc["c"] + p)).alias("all"))

    return F.aggregate(F.sequence(F.lit(1), last), start, step)["all"]


def replicate(
    docs: DataFrame,
    targets: dict[str, float] | None = None,
    alpha: float = 0.7,
    epochs: float = 1.0,
    seed: int = 0,
    id_col: str = "doc_id",
    source_col: str = "source",
) -> DataFrame:
    """The rows of ``docs``, each as often as its Poisson draw says, with ``copy`` and ``shuffle_key``, in shuffled order.

    The draw inverts the Poisson distribution with its source's rate at a number hashed from seed and doc_id,
    so it doesn't depend on partitions or retries. Means above 64 are drawn as a sum of equal parts. Rows of
    one doc_id get the same draw; null doc_ids and null sources count as empty strings. The order is global:
    rows go to a partition by one hash of (doc_id, copy) and are sorted there by another. Columns of docs
    named copy or shuffle_key are replaced. An empty table gives an empty result.
    """
    rates = source_rates(docs, source_col, targets, alpha, epochs)
    parts = F.greatest(F.lit(1), F.ceil(F.col("rate") / _PART)).cast("int")
    rates = cut(
        rates.withColumn("parts", parts).select(
            F.col("source").alias("mixed_source"), "parts", _cumulative(F.col("rate") / F.col("parts")).alias("below")
        ),
        "source-rates",
    )
    if rates.count() <= _BROADCAST_SOURCES:
        rates = F.broadcast(rates)
    name = F.coalesce(F.col(f"row.`{id_col}`").cast("string"), F.lit(""))
    draw = lambda i: uniform(F.concat(F.lit(f"{seed}|"), name, F.lit("|"), i.cast("string")))
    copies = F.aggregate(
        F.sequence(F.lit(0), F.col("parts") - 1),
        F.lit(0),
        lambda n, i: n + F.aggregate(F.transform(F.array(draw(i)), lambda u: F.size(F.filter("below", lambda c: c <= u))), F.lit(0), lambda a, x: a + x),
    )
    # The document is one struct until the end, so no name of its columns can clash.
    drawn = (
        docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"))
        .withColumn("mixed_source", F.coalesce(F.col(f"row.`{source_col}`").cast("string"), F.lit("")))
        .join(rates, "mixed_source")
        .withColumn("n", copies)
        .where("n > 0")
        .select("row", F.explode(F.sequence(F.lit(1), F.col("n"))).alias("copy"))
    )
    kept = [c for c in docs.columns if c not in ("copy", "shuffle_key")]
    return (
        drawn.withColumn("shuffle_key", F.md5(F.concat(F.lit(f"{seed}|order|"), name, F.lit("|"), F.col("copy").cast("string"))))
        .select(*[F.col(f"row.`{c}`").alias(c) for c in kept], "copy", "shuffle_key")
        .repartition(shuffle_width(docs.sparkSession), F.substring("shuffle_key", 17, 16))
        .sortWithinPartitions("shuffle_key")
    )
