"""Pairwise similarities as Column expressions in millionths, and the one kernel that needs Python."""

from __future__ import annotations

import math
from collections.abc import Iterable

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..schema import UNIT
from ..session import ship


def millionths(ratio: Column) -> Column:
    return F.floor(ratio * UNIT).cast("long")


def agreement(fields: Iterable[str], levels: dict[int, int], null_equal: Iterable[str] = (), a: str = "a_", b: str = "b_") -> Column:
    """The weight that ``levels`` gives to the number of agreeing fields (0 for numbers it doesn't name).

    Two missing values agree only for fields in ``null_equal``; a missing and a present value never do.
    """
    loose = set(null_equal)
    same = [
        (F.col(a + f).eqNullSafe(F.col(b + f)) if f in loose else F.coalesce(F.col(a + f) == F.col(b + f), F.lit(False))).cast("int")
        for f in fields
    ]
    n = sum(same[1:], same[0])
    out = F.lit(0).cast("long")
    for count, weight in levels.items():
        out = F.when(n == count, F.lit(weight).cast("long")).otherwise(out)
    return out


def jaccard(a: Column, b: Column) -> Column:
    """floor(1e6 |a and b| / |a or b|) of two arrays of distinct values; two empty arrays have 0."""
    both = F.size(F.array_intersect(a, b)).cast("long")  # a million times a count of words is beyond an int
    either = F.size(a) + F.size(b) - both
    return F.when(either == 0, F.lit(0).cast("long")).otherwise(F.floor(UNIT * both / either).cast("long"))


def normalised_levenshtein(a: Column, b: Column) -> Column:
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest == 0, F.lit(1.0)).otherwise(1.0 - F.levenshtein(a, b) / longest)


def _mean(best: Column, n: Column) -> Column:
    return F.aggregate(best, F.lit(0.0), lambda s, x: s + x) / n


def _both_ways(a: Column, b: Column, inner, join) -> Column:
    """``join`` of the means of the best values of each token of ``a`` and of ``b``; a pair of tokens is measured once."""
    bind = lambda value, body: F.element_at(F.transform(F.array(value), body), 1)  # noqa: E731  evaluates value once
    table = F.transform(a, lambda x: F.transform(b, lambda y: inner(x, y)))
    forth = lambda t: _mean(F.transform(t, lambda row: F.array_max(row)), F.size(t))
    back = lambda t: _mean(F.transform(F.get(t, F.lit(0)), lambda _, k: F.array_max(F.transform(t, lambda row: F.get(row, k)))), F.size(F.get(t, F.lit(0))))
    return bind(bind(table, lambda t: F.struct(forth(t).alias("x"), back(t).alias("y"))), lambda m: join(m["x"], m["y"]))


def monge_elkan(a: Column, b: Column, inner=normalised_levenshtein, symmetric: str | None = "mean") -> Column:
    """Mean over the tokens of ``a`` of the best inner similarity in ``b``; 0 when a side has no token.

    ``symmetric`` takes the 'mean' or the 'max' of both directions, or 'both', a struct of these two; None leaves the
    direction a to b. Token arrays; native expressions only with the default inner measure. With both directions the inner
    measure must not depend on the order of its arguments.
    """
    of = {"mean": lambda x, y: millionths((x + y) / 2), "max": lambda x, y: millionths(F.greatest(x, y))}
    empty = (F.size(a) < 1) | (F.size(b) < 1)
    none = F.lit(0).cast("long")
    if symmetric is None:
        best = F.transform(a, lambda x: F.array_max(F.transform(b, lambda y: inner(x, y))))
        return F.when(empty, none).otherwise(millionths(_mean(best, F.size(a))))
    if symmetric == "both":
        join = lambda x, y: F.struct(of["mean"](x, y).alias("mean"), of["max"](x, y).alias("max"))
        return F.when(empty, F.struct(none.alias("mean"), none.alias("max"))).otherwise(_both_ways(a, b, inner, join))
    return F.when(empty, none).otherwise(_both_ways(a, b, inner, of[symmetric]))


def cosine(a: Column, b: Column) -> Column:
    """floor(1e6 cos) of two vectors; 0 if either has no length."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    norm = F.sqrt(dot(a, a)) * F.sqrt(dot(b, b))
    return F.when(norm == 0, F.lit(0).cast("long")).otherwise(millionths(dot(a, b) / norm))


def jaro(a: str, b: str) -> float:
    """Matches within half the longer length, less half the transpositions; 0 with an empty side."""
    if not a or not b:
        return 0.0
    if a == b:
        return 1.0
    reach = max(len(a), len(b)) // 2 - 1
    taken = [False] * len(b)
    mine = []
    for i, x in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not taken[j] and b[j] == x:
                taken[j] = True
                mine.append(x)
                break
    if not mine:
        return 0.0
    theirs = [y for y, t in zip(b, taken) if t]
    m = len(mine)
    swaps = sum(x != y for x, y in zip(mine, theirs)) // 2
    return jaro_of(len(a), len(b), m, swaps)


def jaro_of(len_a: int, len_b: int, m: int, swaps: int) -> float:
    return (m / len_a + m / len_b + (m - swaps) / m) / 3


def boosted(value: float, same: int, prefix_weight: float = 0.1, boost_at: float = 0.7) -> float:
    """The boost is rounded once, as in DuckDB: two roundings differ in the last bit."""
    return math.fma(same * prefix_weight, 1 - value, value) if value > boost_at else value


def jaro_winkler_of(len_a: int, len_b: int, m: int, swaps: int, same: int, boost_at: float = 0.7) -> float:
    """Jaro-Winkler's value of two strings with m matches, so many swaps and a common prefix of ``same`` letters."""
    return boosted(jaro_of(len_a, len_b, m, swaps), same, boost_at=boost_at) if m else 0.0


def jaro_winkler_value(a: str, b: str, prefix_weight: float = 0.1, boost_at: float = 0.7, longest_prefix: int = 4) -> float:
    """Jaro's value, raised by a common prefix."""
    same = 0
    for x, y in zip(a[:longest_prefix], b[:longest_prefix]):
        if x != y:
            break
        same += 1
    return boosted(jaro(a, b), same, prefix_weight, boost_at)


def jaro_winkler(boost_at: float = 0.7):
    """An Arrow UDF of two string columns; apply it to distinct value pairs (see :func:`over_distinct`)."""

    @F.pandas_udf("double")
    def compare(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([jaro_winkler_value(x or "", y or "", boost_at=boost_at) for x, y in zip(a, b)])

    return compare


def over_distinct(pairs: DataFrame, fields: Iterable[str], boost_at: float = 0.7) -> DataFrame:
    """``pairs`` (columns a_f, b_f) with ``w``: the mean Jaro-Winkler of the fields, in millionths.

    The kernel runs once per distinct pair of values of a field; equal values never reach it.
    """
    ship(pairs.sparkSession)
    fields = list(fields)
    kernel = jaro_winkler(boost_at)
    out = pairs
    for f in fields:
        a, b = F.coalesce(F.col(f"a_{f}"), F.lit("")), F.coalesce(F.col(f"b_{f}"), F.lit(""))
        values = pairs.select(a.alias("x"), b.alias("y")).where("x <> y").distinct()
        scored = values.select(F.col("x").alias(f"x_{f}"), F.col("y").alias(f"y_{f}"), kernel("x", "y").alias(f"s_{f}"))
        out = out.join(scored, (a == F.col(f"x_{f}")) & (b == F.col(f"y_{f}")), "left").drop(f"x_{f}", f"y_{f}")
        out = out.withColumn(f"s_{f}", F.when(a == b, F.when(a == "", 0.0).otherwise(1.0)).otherwise(F.col(f"s_{f}")))
    total = sum((F.col(f"s_{f}") for f in fields[1:]), F.col(f"s_{fields[0]}"))
    return out.withColumn("w", millionths(total / len(fields))).drop(*[f"s_{f}" for f in fields])


def idf_weights(postings: DataFrame, records: int) -> DataFrame:
    """(key, weight): ln(1 + N / df), in millionths."""
    return postings.groupBy("key").agg(F.count_distinct("record_id").alias("df")).select(
        "key", millionths(F.log(1 + F.lit(float(records)) / F.col("df"))).alias("weight")
    )


def weighted_jaccard(pairs: DataFrame, postings: DataFrame, weights: DataFrame) -> DataFrame:
    """``pairs`` (src, dst) with ``w``: weight of common keys over weight of all keys, from the postings alone.

    Equi-joins and sums; no array is built, so a record with very many keys is no large row.
    """
    weighed = postings.select("record_id", "key").distinct().join(weights, "key")
    totals = weighed.groupBy("record_id").agg(F.sum("weight").alias("total"))
    a = weighed.select(F.col("record_id").alias("src"), "key", "weight")
    b = weighed.select(F.col("record_id").alias("dst"), "key")
    common = pairs.join(a, "src").join(b, ["dst", "key"]).groupBy("src", "dst").agg(F.sum("weight").alias("common"))
    joined = (
        common.join(totals.select(F.col("record_id").alias("src"), F.col("total").alias("ta")), "src")
        .join(totals.select(F.col("record_id").alias("dst"), F.col("total").alias("tb")), "dst")
    )
    return joined.select("src", "dst", millionths(F.col("common") / (F.col("ta") + F.col("tb") - F.col("common"))).alias("w"))
