"""Records whose sets of keys are similar: every pair that reaches a Jaccard threshold, without a cap and without loss."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import similarity
from ..schema import UNIT
from ..session import cut, cut_bucketed, discard, release, ship

_BUCKETS = 1 << 20  # of keys, for their order by frequency
_MARKS = [f"m{k}" for k in range(8)]  # 512 bits of a set
_SPOT = 32  # records of one side of a tile, on average


def sets_of(index: DataFrame) -> DataFrame:
    """(record_id, keys) from postings."""
    return index.groupBy("record_id").agg(F.collect_set("key").alias("keys"))


def prefixes(sets: DataFrame, theta: float) -> DataFrame:
    """(record_id, fresh, n, m0, ..., prefix): a set's size, marks, and the hashes of its first n - ceil(theta n) + 1 keys from
    rare to frequent. Two sets with a Jaccard similarity of ``theta`` share one of these.

    Frequency is that of a bucket of keys: any order that is the same in all sets loses no pair. A key that is alone in its
    bucket has no second set, and is left out.
    """
    spark = sets.sparkSession
    ship(spark)
    fresh = F.col("fresh") if "fresh" in sets.columns else F.lit(True)
    own = F.col("keys") if dict(sets.dtypes)["keys"] == "array<bigint>" else F.transform("keys", lambda k: F.xxhash64(k))
    hashed = sets.select("record_id", own.alias("h"), fresh.alias("fresh"))
    counted = hashed.select(F.explode("h").alias("h")).groupBy(F.col("h").bitwiseAND(F.lit(_BUCKETS - 1).cast("long")).cast("int").alias("b"))
    counts = counted.agg(F.count(F.lit(1)).alias("c")).toArrow()
    table = np.zeros(_BUCKETS, np.int64)
    table[counts.column("b").to_numpy()] = counts.column("c").to_numpy()
    shared, names = spark.sparkContext.broadcast(table), ["record_id", "fresh", "n", *_MARKS, "prefix"]

    def first_keys(batches):
        frequency = shared.value
        for batch in batches:
            lists = batch.column(1)
            ends, flat = lists.offsets.to_numpy(), lists.values.to_numpy()
            marks, out, sizes = np.zeros((len(batch), 512), np.uint8), [], np.diff(ends)
            for i, n in enumerate(sizes):
                h = flat[ends[i] : ends[i + 1]]
                marks[i, h & 511] = 1
                f = frequency[h & (_BUCKETS - 1)]
                chosen = np.lexsort((h, f))[: n - int(np.ceil(theta * n - 1e-9)) + 1]
                out.append(h[chosen[f[chosen] > 1]])
            bits = np.packbits(marks, axis=1).view(np.int64)
            offsets = np.concatenate([[0], np.cumsum([len(x) for x in out])]).astype(np.int32)
            values = np.concatenate(out) if out else np.zeros(0, np.int64)
            kept = pa.ListArray.from_arrays(pa.array(offsets), pa.array(values, pa.int64()))
            columns = [batch.column(0), batch.column(2), pa.array(sizes.astype(np.int32)), *[pa.array(np.ascontiguousarray(bits[:, k])) for k in range(8)], kept]
            yield pa.RecordBatch.from_arrays(columns, names)

    marks = ", ".join(f"{m} long" for m in _MARKS)
    return hashed.mapInArrow(first_keys, f"record_id long, fresh boolean, n int, {marks}, prefix array<long>")


def may_be_similar(theta: float, a: str, b: str) -> Column:
    """False only for sets whose sizes or marks rule out a Jaccard similarity of ``theta``."""
    n, m = F.col(f"{a}.n"), F.col(f"{b}.n")
    differ = [F.bit_count(F.col(f"{a}.{k}").bitwiseXOR(F.col(f"{b}.{k}"))) for k in _MARKS]
    sizes = (n >= theta * m - 1e-9) & (m >= theta * n - 1e-9)
    return sizes & (sum(differ[1:], differ[0]) <= F.lit((1 - theta) / (1 + theta)) * (n + m) + 1e-6)


def candidates(sets: DataFrame, theta: float) -> DataFrame:
    """(src, dst), src < dst, of the sets (record_id, keys, fresh) that may reach ``theta``; one of each pair is fresh.

    Of two sets, the keys that aren't in both prefixes are behind the prefix of one. So a pair must share so many keys of
    its prefixes as it needs beyond the rest of the longer set.
    """
    entries = prefixes(sets, theta).select(F.explode("prefix").alias("key"), "record_id", "n", *_MARKS, "fresh")
    met = entries.alias("a").join(entries.alias("b"), (F.col("a.key") == F.col("b.key")) & (F.col("a.record_id") < F.col("b.record_id")) & (F.col("a.fresh") | F.col("b.fresh")) & may_be_similar(theta, "a", "b"))
    longer, total = F.greatest("a.n", "b.n"), F.col("a.n") + F.col("b.n")
    needed = F.ceil(F.lit(theta / (1 + theta)) * total - 1e-6) - F.ceil(theta * longer - 1e-9) + 1
    shared = met.groupBy(F.col("a.record_id").alias("src"), F.col("b.record_id").alias("dst")).agg(F.count(F.lit(1)).alias("shared"), F.max(needed).alias("needed"))
    return cut(shared.where("shared >= needed").select("src", "dst"), "set-candidates")


def compare(pairs: DataFrame, sets: DataFrame, weight: Callable[[Column], Column]) -> DataFrame:
    """``pairs`` with both and either, the ``weight`` of the common and of all keys of both sides; a function of an array.

    Records with the same smallest partner are put into spots of some tens, and pairs into tiles of two spots. A record
    goes to a tile once, however many pairs it has there.
    """
    first = pairs.select(F.col("src").alias("node"), F.col("src").alias("least")).unionByName(pairs.select(F.col("dst").alias("node"), F.col("src").alias("least")))
    first = first.groupBy("node").agg(F.min("least").alias("least"))
    parts = first.groupBy("least").agg(F.ceil(F.count(F.lit(1)) / _SPOT).alias("parts"))
    spots = first.join(parts, "least").select("node", F.xxhash64("least", F.pmod(F.xxhash64("node"), "parts")).alias("spot"))
    side = lambda node: spots.select(F.col("node").alias(node), F.col("spot").alias(f"{node}_spot"))
    placed = pairs.select("src", "dst").join(side("src"), "src").join(side("dst"), "dst")
    placed = cut(placed.select(F.xxhash64("src_spot", "dst_spot").alias("tile"), "src", "dst"), "set-tiles")
    wanted = placed.select("tile", F.col("src").alias("record_id")).unionByName(placed.select("tile", F.col("dst").alias("record_id"))).distinct()
    held = wanted.join(sets.select("record_id", "keys"), "record_id").groupBy("tile").agg(F.collect_list(F.struct("record_id", "keys")).alias("held"))
    listed = placed.groupBy("tile").agg(F.collect_list(F.struct("src", "dst")).alias("pairs"))
    both = listed.join(held, "tile").select("pairs", F.map_from_entries("held").alias("by_id"))
    at = lambda p, end: F.element_at("by_id", p[end])

    def sums(p: Column) -> Column:
        a, b = at(p, "src"), at(p, "dst")
        return F.struct(p["src"].alias("src"), p["dst"].alias("dst"), weight(F.array_intersect(a, b)).alias("both"), weight(a).alias("of_a"), weight(b).alias("of_b"))

    out = both.select(F.explode(F.transform("pairs", sums)).alias("x")).select("x.*")
    done = cut(out.select("src", "dst", "both", (F.col("of_a") + F.col("of_b") - F.col("both")).alias("either")), "set-weights")
    discard(placed)
    return done


def hashed_sets(sets: DataFrame) -> DataFrame:
    """(record_id, keys, low, high), bucketed by record_id: keys as sorted 64-bit hashes, and two hashes of all of them.

    Ten million different keys have two with one hash with a probability under 0.000003. Joins on record_id then deal
    out the other side only. Records without keys have no row.
    """
    sorted_keys = F.array_sort(F.array_distinct(F.transform("keys", lambda k: F.xxhash64(k)))).alias("keys")
    own = sets.where(F.size("keys") > 0).select("record_id", sorted_keys)
    return cut_bucketed(own.select("record_id", "keys", F.xxhash64("keys").alias("low"), F.xxhash64(F.lit(1), "keys").alias("high")), "record_id", "hashed-sets")


def jaccard_links(sets: DataFrame, theta: float, refine: Callable[[DataFrame, DataFrame], DataFrame] | None = None, fresh: DataFrame | None = None) -> DataFrame:
    """(src, dst, w), src < dst: all records (record_id, keys) whose key sets' Jaccard similarity is ``theta`` or more.

    With ``fresh``, a table of record_id, only pairs of which one is in it. Records with equal sets are one class: only
    classes are compared, and their links are handed to all members at the end. ``refine(links, classes)`` may weigh the
    classes' links anew. Sets are dealt out once by record and once by tile, and classes are made of digests alone.
    """
    spark = sets.sparkSession
    hashed = hashed_sets(sets)
    release(spark)
    owned = hashed.select("low", "high", F.size("keys").alias("n"), "record_id")
    if fresh is None:
        owned = owned.withColumn("fresh", F.lit(True))
    else:
        owned = owned.join(fresh.select("record_id").distinct().withColumn("fresh", F.lit(True)), "record_id", "left").withColumn("fresh", F.coalesce("fresh", F.lit(False)))
    grouped = owned.groupBy("low", "high", "n").agg(F.min("record_id").alias("record_id"), F.max("fresh").alias("fresh"), F.collect_list(F.struct("record_id", "fresh")).alias("members"))
    groups = cut(grouped.drop("low", "high", "n"), "set-classes", "zstd")
    classes = hashed.select("record_id", "keys").join(groups, "record_id")
    release(spark)
    maybe = candidates(classes.select("record_id", "keys", "fresh"), theta)
    release(spark)
    weighed = compare(maybe, classes.select("record_id", "keys"), lambda keys: F.size(keys).cast("long"))
    linked = weighed.select("src", "dst", F.floor(UNIT * F.col("both") / F.col("either")).cast("long").alias("w")).where(F.col("w") >= round(theta * UNIT))
    release(spark)
    if refine is not None:
        linked = refine(linked.select("src", "dst"), classes)
    member = lambda side: groups.select(F.col("record_id").alias(side), F.explode("members").alias("m")).select(side, F.col("m.record_id").alias(f"{side}_id"), F.col("m.fresh").alias(f"{side}_fresh"))
    across = linked.join(member("src"), "src").join(member("dst"), "dst")
    several = groups.where(F.size("members") > 1).select("record_id", F.explode("members").alias("m"))
    a, b = [several.select("record_id", F.col("m.record_id").alias(f"{s}_id"), F.col("m.fresh").alias(f"{s}_fresh")) for s in ("src", "dst")]
    within = a.join(b, "record_id").where("src_id < dst_id").withColumn("w", F.lit(UNIT).cast("long"))
    ends = [F.least("src_id", "dst_id").alias("src"), F.greatest("src_id", "dst_id").alias("dst"), "w"]
    out = cut(across.where("src_fresh or dst_fresh").select(*ends).unionByName(within.where("src_fresh or dst_fresh").select(*ends)), "set-links")
    for done in (hashed, groups, maybe, weighed):
        discard(done)
    release(spark)
    return out


def weighted_links(sets: DataFrame, theta: float, least: int, records: int) -> DataFrame:
    """(src, dst, w) of the links of :func:`jaccard_links` whose weighted Jaccard similarity is ``least`` millionths or more.

    A key weighs ln(1 + N / df), in millionths, N being ``records``.
    """

    def refine(links: DataFrame, classes: DataFrame) -> DataFrame:
        df = classes.select(F.explode("keys").alias("key"), F.size("members").alias("k")).groupBy("key").agg(F.sum("k").alias("df"))
        weights = df.select("key", similarity.millionths(F.log(1 + F.lit(float(records)) / F.col("df"))).alias("weight"))
        ends = links.select(F.col("src").alias("record_id")).union(links.select("dst")).distinct()
        entries = classes.select("record_id", "keys").join(ends, "record_id", "left_semi").select("record_id", F.explode("keys").alias("key")).join(weights, "key")
        weighed = cut(entries.groupBy("record_id").agg(F.collect_list(F.concat_ws("|", F.col("weight").cast("string"), F.col("key").cast("string"))).alias("keys")), "weighted-sets", "zstd")
        total = lambda keys: F.aggregate(keys, F.lit(0).cast("long"), lambda s, k: s + F.substring_index(k, "|", 1).cast("long"))
        return compare(links, weighed, total).select("src", "dst", similarity.millionths(F.col("both") / F.col("either")).alias("w")).where(F.col("w") >= least)

    return jaccard_links(sets, theta, refine)
