"""Deterministic synthetic records: md5 of (seed, id, purpose) in place of a random generator, equal in any engine."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values that names are made of.
SYLLABLES = ["ba", "cor", "dun", "el", "fay", "gro", "hal", "in", "jor", "ka", "lem", "mo", "nor", "pel", "ri", "sta", "tu", "ven", "wil", "zan"]


def number(*parts) -> Column:
    """A 32-bit number from the md5 of the parts joined by '|'."""
    text = F.concat_ws("|", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def word(syllables: int, *parts) -> Column:
    table = F.array(*[F.lit(s) for s in SYLLABLES])
    return F.concat(*[F.get(table, (number(*parts, k) % len(SYLLABLES)).cast("int")) for k in range(syllables)])


def edit(value: Column, h: Column) -> Column:
    """One insert, delete, replacement or swap of neighbours, at a hashed place; values of under two characters grow."""
    n = F.length(value)
    at = (F.shiftrightunsigned(h, 2) % F.greatest(n - 1, F.lit(1))).cast("int") + 1
    letter = F.substring(F.lit("abcdefghijklmnopqrstuvwxyz"), (F.shiftrightunsigned(h, 12) % 26 + 1).cast("int"), F.lit(1))
    before, rest = F.substring(value, F.lit(1), at - 1), lambda k: F.substring(value, at + k, n)
    one = F.substring(value, at, F.lit(1))
    return (
        F.when((h % 4 == 0) | (n < 2), F.concat(before, letter, rest(0)))
        .when(h % 4 == 1, F.concat(before, rest(1)))
        .when(h % 4 == 2, F.concat(before, letter, rest(1)))
        .otherwise(F.concat(before, F.substring(value, at + 1, F.lit(1)), one, rest(2)))
    )


def corrupt(value: Column, edits: int, *parts) -> Column:
    """``edits`` edits one after another."""
    return F.aggregate(F.sequence(F.lit(1), F.lit(edits)), value, lambda s, i: edit(s, number(*parts, i)))


FIELDS = ("name", "street", "city", "segment", "phone")


def originals(customer: DataFrame, nation: DataFrame) -> DataFrame:
    """One record per customer: made-up name, street and phone, its nation and market segment."""
    k = F.col("c_custkey")
    return customer.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select(
        k.cast("long").alias("gold_id"),
        F.concat(word(3, "given", k), F.lit(" "), word(3, "family", k)).alias("name"),
        F.concat((number("house", k) % 200 + 1).cast("string"), F.lit(" "), word(3, "street", k), F.lit(" street")).alias("street"),
        F.lower("n_name").alias("city"),
        F.lower("c_mktsegment").alias("segment"),
        F.lpad((number("phone", k) % 10_000_000).cast("string"), 7, "0").alias("phone"),
    )


def entity(record_id: Column) -> Column:
    """The gold_id of a record of :func:`with_duplicates`."""
    return F.floor(record_id / 16).cast("long")


def with_duplicates(records: DataFrame, count: int, d: int = 9, m: int = 3, groups: int = 997, seed: str = "dup") -> DataFrame:
    """``count`` originals and as many duplicates: up to ``d`` of an original, m of its fields edited m times each.

    record_id is gold_id * 16 + copy (0 for the original); block is a group of entities, so that duplicates
    always share one.
    """
    entity = F.col("gold_id")
    order = number(seed, "order", entity)
    base = records.withColumn("__o", order).orderBy("__o", "gold_id").limit(count).drop("__o")
    copies = base.withColumn("copy", F.explode(F.sequence(F.lit(1), (number(seed, "copies", entity) % d + 1).cast("int"))))
    dups = copies.withColumn("__o", number(seed, "pick", entity, F.col("copy"))).orderBy("__o", "gold_id", "copy").limit(count).drop("__o")
    chosen = lambda i: (number(seed, "field", entity, F.col("copy")) + i) % len(FIELDS) < m
    dirty = dups.select(
        "gold_id", "copy",
        *[F.when(chosen(i), corrupt(F.col(f), m, seed, f, entity, F.col("copy"))).otherwise(F.col(f)).alias(f) for i, f in enumerate(FIELDS)],
    )
    both = base.withColumn("copy", F.lit(0)).select("gold_id", "copy", *FIELDS).unionByName(dirty)
    return both.select(
        (entity * 16 + F.col("copy")).cast("long").alias("record_id"), "gold_id", *FIELDS,
        (number("block", entity) % groups).cast("string").alias("block"), number(seed, "arrival", entity, F.col("copy")).alias("arrival"),
    )
