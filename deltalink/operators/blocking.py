"""Blocking: postings of index keys, kept up to date by increments, and the candidate pairs they give."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut, discard
from . import setjoin


def words(text: Column) -> Column:
    """The distinct lower-case words of a text."""
    return F.array_distinct(F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), lambda x: x != ""))


def grams(text: Column, k: int = 3) -> Column:
    """The distinct runs of k characters of a lower-case text; a shorter text is its own only run."""
    t = F.lower(F.coalesce(text, F.lit("")))
    runs = F.when(F.length(t) >= k, F.transform(F.sequence(F.lit(1), F.length(t) - (k - 1)), lambda i: F.substring(t, i, F.lit(k)))).otherwise(
        F.when(t == "", F.array().cast("array<string>")).otherwise(F.array(t))
    )
    return F.array_distinct(runs)


def postings(records: DataFrame, keys: Column, id_col: str = "record_id") -> DataFrame:
    """(key, record_id) from an array of keys."""
    return records.select(F.explode(F.array_distinct(keys)).alias("key"), F.col(id_col).alias("record_id")).where("key is not null")


def tokens(column: str, id_col: str = "record_id"):
    return lambda records: postings(records, words(F.col(column)), id_col)


def kgrams(column: str, k: int = 3, id_col: str = "record_id"):
    return lambda records: postings(records, grams(F.col(column), k), id_col)


def key(expression: Column, id_col: str = "record_id"):
    """A block key that the records or their generator supply."""
    return lambda records: postings(records, F.array(expression.cast("string")), id_col)


def union(*blockers):
    """Overlapping blocks of several blockers; each blocker's keys stay its own."""

    def build(records: DataFrame) -> DataFrame:
        parts = [b(records).select(F.concat(F.lit(f"{i}:"), F.col("key")).alias("key"), "record_id") for i, b in enumerate(blockers)]
        return reduce(DataFrame.unionByName, parts).distinct()

    return build


def purge(index: DataFrame, max_block: int | None) -> DataFrame:
    """The index without keys of more than ``max_block`` records; :func:`measures.blocking` tells what that loses."""
    if max_block is None:
        return index
    large = index.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > max_block)
    return index.join(cut(large.select("key"), "large-blocks"), "key", "left_anti")  # few keys have most entries


def maintain(index: DataFrame, delta: DataFrame, blocker) -> DataFrame:
    """The index with marks: I for added, D for removed, R for re-inserted entries, null for untouched ones.

    ``delta`` has op, record_id and the new values; only the touched records' entries are compared.
    """
    touched = cut(delta.select("record_id", "op"), "touched")  # by itself small enough to be known as small
    old = index.select("key", "record_id").join(touched, "record_id", "left_semi").withColumn("was", F.lit(True))
    new = blocker(delta.where("op in ('I', 'C')")).withColumn("now", F.lit(True))
    marked = old.join(new, ["key", "record_id"], "full_outer").select(
        "key", "record_id", F.when(F.col("was").isNull(), "I").when(F.col("now").isNull(), "D").otherwise("R").alias("mark")
    )
    rest = index.select("key", "record_id").join(touched, "record_id", "left_anti").withColumn("mark", F.lit(None).cast("string"))
    return rest.unionByName(marked)


def live(marked: DataFrame) -> DataFrame:
    return marked.where("mark is null or mark <> 'D'").select("key", "record_id")


def pairs(index: DataFrame, delta_ids: DataFrame | None = None, once: str = "distinct") -> DataFrame:
    """(src, dst), src < dst, each pair of a block once; with ``delta_ids`` only pairs with one of those records.

    ``once='distinct'`` removes repeats by aggregation. ``'smallest'`` emits a pair only at its smallest common
    key, which needs no aggregation of pairs but carries each record's sorted keys through the join.
    """
    entries = index.select("key", "record_id").distinct()
    carried = []
    if once == "smallest":
        entries = entries.withColumn("keys", F.sort_array(F.collect_list("key").over(Window.partitionBy("record_id"))))
        carried = ["keys"]
    left = entries
    if delta_ids is not None:
        ids = delta_ids.select("record_id").distinct()
        left = entries.join(ids, "record_id", "left_semi")
        entries = entries.join(ids.withColumn("fresh", F.lit(True)), "record_id", "left")
        carried = [*carried, "fresh"]
    a = left.select("key", F.col("record_id").alias("x"), *[F.col(c).alias(f"x_{c}") for c in carried if c == "keys"])
    b = entries.select("key", F.col("record_id").alias("y"), *[F.col(c).alias(f"y_{c}") for c in carried])
    met = a.join(b, "key")
    met = met.where("x < y") if delta_ids is None else met.where("x <> y and (y_fresh is null or x < y)")
    if once == "smallest":
        met = met.where(F.col("key") == F.array_min(F.array_intersect("x_keys", "y_keys")))
    out = met.select(F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst"))
    return out if once == "smallest" else out.distinct()


def prefix_pairs(index: DataFrame, theta: float, delta_ids: DataFrame | None = None) -> DataFrame:
    """Candidate pairs for Jaccard similarity of at least ``theta``, without loss and without a cap on blocks.

    Keys are ordered from rare to frequent; two records that similar share one of the first
    n - ceil(theta n) + 1 keys of each (see :func:`setjoin.candidates`), and their key counts differ by the factor theta
    at most. With ``delta_ids`` only pairs with one of those records.
    """
    sets = setjoin.sets_of(index.select("key", "record_id"))
    if delta_ids is not None:
        fresh = delta_ids.select("record_id").distinct().withColumn("fresh", F.lit(True))
        sets = sets.join(fresh, "record_id", "left").withColumn("fresh", F.coalesce("fresh", F.lit(False)))
    sets = cut(sets, "prefix-sets", "zstd")
    out = setjoin.candidates(sets, theta)
    discard(sets)
    return out
