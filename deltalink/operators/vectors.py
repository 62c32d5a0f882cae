"""All pairs of vectors whose cosine reaches a threshold: blocks of vectors are multiplied as matrices."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import EDGES, UNIT
from ..session import ship

_BLOCK = 4096  # vectors, on average
_STRIP = 512  # rows of a block that are multiplied at once
_TASKS = 2000  # at most, of tiles


def _near(a: np.ndarray, b: np.ndarray, ids_a: np.ndarray, ids_b: np.ndarray, theta: float):
    """(src, dst, w) arrays of the pairs of two blocks with ids_a < ids_b.

    Single precision finds pairs near the threshold or over it; these are summed in double precision in the order of the
    coordinates, as :func:`similarity.cosine` does.
    """
    squares = [np.zeros(len(x)) for x in (a, b)]
    for s, x in zip(squares, (a, b)):
        for k in range(x.shape[1]):
            s += x[:, k] * x[:, k]
    long_a, long_b = np.sqrt(squares[0]), np.sqrt(squares[1])
    with np.errstate(divide="ignore", invalid="ignore"):
        unit_a, unit_b = (a / long_a[:, None]).astype(np.float32), (b / long_b[:, None]).astype(np.float32).T.copy()
    least = theta - 1e-4 - 2e-7 * a.shape[1]
    for at in range(0, len(a), _STRIP):
        i, j = np.nonzero((unit_a[at : at + _STRIP] @ unit_b >= least) & (ids_a[at : at + _STRIP, None] < ids_b[None, :]))
        i += at
        dot = np.zeros(len(i))
        for k in range(a.shape[1]):
            dot += a[i, k] * b[j, k]
        norm = long_a[i] * long_b[j]
        w = np.floor(np.divide(dot, norm, out=np.zeros(len(i)), where=norm > 0) * UNIT).astype(np.int64)
        kept = w >= round(theta * UNIT)
        yield ids_a[i[kept]], ids_b[j[kept]], w[kept]


def cosine_links(vectors: DataFrame, theta: float) -> DataFrame:
    """(src, dst, w), src < dst: all pairs of ``vectors`` (record_id, embedding) with a cosine of ``theta`` > 0 or more.

    Records are dealt to blocks by a hash and every two blocks are a tile, so no pair is left out. Vectors are compared with
    those of their own number of coordinates; one that is missing, without length or not finite has no link.
    """
    spark = vectors.sparkSession
    ship(spark)
    blocks = max(1, -(-vectors.count() // _BLOCK))
    usable = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))
    whole = vectors.where((F.size("embedding") > 0) & F.forall("embedding", usable))
    own = F.pmod(F.xxhash64("record_id"), F.lit(blocks)).cast("long")
    dealt = whole.select("record_id", "embedding", own.alias("block"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("other"))
    tile = F.least("block", "other") * blocks + F.greatest("block", "other")
    dealt = dealt.select(tile.alias("tile"), (F.col("block") == F.col("other")).alias("alone"), (F.col("block") < F.col("other")).alias("left"), "record_id", "embedding")

    def link(group: pa.Table) -> pa.Table:
        ids, alone, left = (group.column(c).to_numpy() for c in ("record_id", "alone", "left"))
        lists = group.column("embedding").combine_chunks()
        ends, flat = lists.offsets.to_numpy(), lists.values.to_numpy().astype(np.float64)
        sizes, found = np.diff(ends), []
        for n in np.unique(sizes):
            of_size = sizes == n
            sides = [of_size] * 2 if alone[0] else [of_size & left, of_size & ~left]
            (x, ids_x), (y, ids_y) = [(flat[ends[:-1][s][:, None] + np.arange(n)], ids[s]) for s in sides]
            found += _near(x, y, ids_x, ids_y, theta)
            if not alone[0]:  # either block may have the smaller id
                found += _near(y, x, ids_y, ids_x, theta)
        columns = [np.concatenate([f[k] for f in found]) if found else np.zeros(0, np.int64) for k in range(3)]
        return pa.table(columns, names=["src", "dst", "w"])

    tiles = blocks * (blocks + 1) // 2
    return dealt.repartition(min(tiles, _TASKS), "tile").groupBy("tile").applyInArrow(link, EDGES)
