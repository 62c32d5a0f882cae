"""All pairs of records of a group, measured as matrices in tiles: records are dealt out, pairs are not."""

from __future__ import annotations

from collections.abc import Callable, Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import matrices
from ..session import ship, shuffle_width

_SPOT = 1024  # records of one side of a tile, on average
_BATCH = 1 << 16  # rows handed back at once


def _encoded(column: pa.ChunkedArray, chosen: np.ndarray) -> tuple[np.ndarray, list]:
    """Numbers of the chosen rows' values, and the distinct values; a missing one is empty."""
    coded = column.combine_chunks().fill_null("").take(pa.array(chosen)).dictionary_encode()
    return coded.indices.to_numpy(), coded.dictionary.to_pylist()


def jaro_winkler_mean(fields: Iterable[str]) -> Callable:
    """(w,): the mean Jaro-Winkler similarity of the fields, in millionths; distinct values are measured once a tile."""
    fields = list(fields)

    def measure(table: pa.Table, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray]:
        total = None
        for f in fields:
            (of_a, values_a), (of_b, values_b) = _encoded(table[f], a), _encoded(table[f], b)
            value = np.take(matrices.jaro_winkler(values_a, values_b)[of_a], of_b, axis=1)
            total = value if total is None else np.add(total, value, out=total)
        return (matrices.millionths(total / len(fields)),)

    return measure


def monge_elkan_both(field: str) -> Callable:
    """(mean, max) of both directions of the Monge-Elkan similarity of a field's words, which single spaces part."""

    def measure(table: pa.Table, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        words = [x.split(" ") for x in table[field].to_pylist()]
        return matrices.monge_elkan([words[i] for i in a], [words[j] for j in b])

    return measure


def pairs(records: DataFrame, id_col: str, group: str, fields: Iterable[str], measure: Callable, weights: Iterable[str], least: int | None = None) -> DataFrame:
    """(src, dst, *weights), src < dst, of all pairs of records of a group; with ``least``, those whose first weight reaches it.

    ``measure(table, a, b)`` gives a matrix for each weight, which must not depend on the order of two records. A large
    group is parted by its ids, and each two parts are a tile: a record goes to as many tiles as its group has parts.
    """
    spark = records.sparkSession
    ship(spark)
    fields, weights = list(fields), list(weights)
    own = records.select(F.col(id_col).cast("long").alias("id"), F.col(group).alias("g"), *fields).where("id is not null and g is not null")
    large = own.groupBy("g").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > _SPOT).select("g", F.ceil(F.col("n") / _SPOT).cast("int").alias("parts"))
    parted = own.join(F.broadcast(large), "g", "left").withColumn("parts", F.coalesce("parts", F.lit(1)))  # a row of large for a thousand records at most
    part = F.pmod(F.xxhash64("id"), F.col("parts")).cast("int")
    dealt = parted.withColumn("part", part).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    dealt = dealt.select("g", F.least("part", "other").alias("low"), F.greatest("part", "other").alias("high"), "part", "id", *fields)
    tasks = max(shuffle_width(spark), 16 * spark.sparkContext.defaultParallelism)  # tiles are few bytes and much work
    names = ["src", "dst", *weights]
    schema = pa.schema([(n, pa.int64()) for n in names])

    def run(key, table):
        ids, of = table["id"].to_numpy(), table["part"].to_numpy()
        a, b = np.flatnonzero(of == key[1].as_py()), np.flatnonzero(of == key[2].as_py())
        found = measure(table, a, b)
        kept = ids[a][:, None] < ids[b][None, :] if key[1] == key[2] else np.ones((len(a), len(b)), bool)
        if least is not None:
            kept &= found[0] >= least
        x, y = np.nonzero(kept)
        ends = ids[a[x]], ids[b[y]]
        out = pa.table([np.minimum(*ends), np.maximum(*ends), *[w[kept] for w in found]], schema)
        return pa.Table.from_batches(out.to_batches(_BATCH), schema)

    return dealt.repartition(tasks, "g", "low", "high").groupBy("g", "low", "high").applyInArrow(run, ", ".join(f"{n} long" for n in names))
