"""Increments: sets of Insert, Delete and Change operations made at one time."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def validate(records: DataFrame, delta: DataFrame, id_col: str = "record_id") -> tuple[DataFrame, DataFrame]:
    """(valid, rejects): deleted and changed records must exist, inserted ones must not, one operation a record.

    Of several operations on one record in a batch the first by op name order C, D, I is judged and the rest
    are rejected; rejects carry a ``reason``.
    """
    ids = records.select(F.col(id_col).alias("__id")).distinct().withColumn("__there", F.lit(True))
    judged = (
        delta.join(ids, F.col(id_col) == F.col("__id"), "left")
        .withColumn("__n", F.row_number().over(Window.partitionBy(id_col).orderBy("op")))
        .withColumn(
            "reason",
            F.when(~F.coalesce(F.col("op").isin("I", "D", "C"), F.lit(False)), "unknown operation")
            .when(F.col(id_col).isNull(), "no record id")
            .when(F.col("__n") > 1, "second operation on a record")
            .when((F.col("op") == "I") & F.col("__there").isNotNull(), "insert of an existing record")
            .when((F.col("op") != "I") & F.col("__there").isNull(), "no such record"),
        )
        .drop("__id", "__there", "__n")
    )
    return judged.where("reason is null").drop("reason"), judged.where("reason is not null")


def apply(records: DataFrame, delta: DataFrame, id_col: str = "record_id", delete_policy: str = "remove") -> DataFrame:
    """D + delta. With ``delete_policy='tombstone'`` deleted records stay, flagged in ``deleted``, as evidence."""
    columns = records.columns
    gone = delta.where("op in ('D', 'C')") if delete_policy == "remove" else delta.where("op = 'C'")
    kept = records.join(gone.select(id_col), id_col, "left_anti")
    if delete_policy == "tombstone":
        marks = delta.where("op = 'D'").select(id_col, F.lit(True).alias("__gone"))
        had = F.col("deleted") if "deleted" in columns else F.lit(False)
        kept = kept.join(marks, id_col, "left").withColumn("deleted", had | F.coalesce("__gone", F.lit(False)))
        new = delta.where("op in ('I', 'C')").select(*[c for c in columns if c != "deleted"], F.lit(False).alias("deleted"))
        return kept.select(*[c for c in columns if c != "deleted"], "deleted").unionByName(new)
    return kept.select(*columns).unionByName(delta.where("op in ('I', 'C')").select(*columns))


def lower_changes(delta: DataFrame, mode: str = "direct") -> DataFrame:
    """Changes as they are ('direct') or each as a Delete and an Insert ('delete_insert')."""
    if mode == "direct":
        return delta
    ops = F.when(F.col("op") == "C", F.array(F.lit("D"), F.lit("I"))).otherwise(F.array("op"))
    others = [c for c in delta.columns if c != "op"]
    return delta.select(F.explode(ops).alias("op"), *others).select(*delta.columns)


def diff(previous: DataFrame, current: DataFrame, id_col: str = "record_id", cols: list[str] | None = None) -> DataFrame:
    """The increment between two snapshots, by one full outer join: op, id, and the new values (old ones of deletes)."""
    cols = cols or [c for c in previous.columns if c != id_col]
    old = previous.select(F.col(id_col).alias("__old"), F.struct(*cols).alias("o"))
    new = current.select(F.col(id_col).alias("__new"), F.struct(*cols).alias("n"))
    both = old.join(new, F.col("__old") == F.col("__new"), "full_outer")
    op = F.when(F.col("__old").isNull(), "I").when(F.col("__new").isNull(), "D").when(~F.col("o").eqNullSafe(F.col("n")), "C")
    return (
        both.withColumn("op", op)
        .where("op is not null")
        .select("op", F.coalesce("__new", "__old").alias(id_col), *[F.when(F.col("op") == "D", F.col(f"o.{c}")).otherwise(F.col(f"n.{c}")).alias(c) for c in cols])
    )


def profile(delta: DataFrame, by: str = "batch_id") -> DataFrame:
    """How many inserts, deletes and changes each batch has."""
    counts = [F.sum((F.col("op") == op).cast("long")).alias(name) for op, name in (("I", "n_ins"), ("D", "n_del"), ("C", "n_chg"))]
    return delta.groupBy(by).agg(*counts)
