"""Classes of sets whose exact Jaccard similarity reaches a threshold, among the sets that share a bucket."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.components import connected
from ..session import cut, discard, release

_FIRST_LEADERS = 4
_GROWTH = 8
_WORDS = 8  # of a set's marks: 512 bits
_FINE = 32  # of the sets of buckets that one comparison a set leaves open: 2048 bits


def _marks(words: int) -> list[str]:
    return [f"m{k}" for k in range(words)]


def marks(items: DataFrame, as_set: Callable[[Column], Column], words: int = _WORDS) -> DataFrame:
    """(set_id, n, m0, m1, ...): a set's size and a bit for each of its elements, which are hashes.

    Sets differ in an element at least for each bit in which their marks differ.
    """
    each = items.select("set_id", F.explode(F.array_distinct(as_set(F.col("item")))).alias("e"))
    word = F.expr("shiftrightunsigned(e, 6)").bitwiseAND(F.lit(words - 1).cast("long"))
    bit = F.expr("shiftleft(1L, cast(e & 63L as int))")
    return each.groupBy("set_id").agg(
        F.count(F.lit(1)).cast("int").alias("n"), *[F.bit_or(F.when(word == k, bit).otherwise(F.lit(0).cast("long"))).alias(m) for k, m in enumerate(_marks(words))]
    )


def may_be_similar(threshold: float, a: str = "a_", b: str = "b_", words: int = _WORDS) -> Column:
    """False only for sets whose sizes or marks rule out a Jaccard similarity of ``threshold``."""
    n, m = F.col(f"{a}n"), F.col(f"{b}n")
    differ = [F.bit_count(F.col(a + k).bitwiseXOR(F.col(b + k))) for k in _marks(words)]
    sizes = F.least(n, m) >= threshold * F.greatest(n, m) - 1e-9
    return sizes & (sum(differ[1:], differ[0]) <= F.lit((1 - threshold) / (1 + threshold)) * (n + m) + 1e-9)


def similar(pairs: DataFrame, items: DataFrame, threshold: float, as_set: Callable[[Column], Column]) -> DataFrame:
    """The rows of ``pairs`` (src, dst, both: the sum of both sizes) whose sets' exact Jaccard similarity is ``threshold`` or more.

    ``items`` has set_id and item, of which ``as_set`` makes the array of elements; repeats don't count.
    """
    a, b = items.select(F.col("set_id").alias("src"), F.col("item").alias("a")), items.select(F.col("set_id").alias("dst"), F.col("item").alias("b"))
    shared = F.size(F.array_intersect(as_set(F.col("a")), as_set(F.col("b"))))
    return pairs.join(a, "src").join(b, "dst").where(shared >= F.lit(threshold / (1 + threshold)) * F.col("both") - 1e-9).drop("a", "b", "both")


def _side(rows: DataFrame, prefix: str, words: int, *more: Column) -> DataFrame:
    return rows.select("bucket", *[F.col(c).alias(prefix + c) for c in ("set_id", "n", *_marks(words))], *more)


def classes(buckets: DataFrame, items: DataFrame, threshold: float, as_set: Callable[[Column], Column] = lambda item: item) -> DataFrame:
    """(set_id, component_id) of the sets that are similar to others, over all similar pairs of the buckets.

    The component's id is its smallest set_id. ``buckets`` has distinct rows (bucket, set_id); ``items`` as in
    :func:`similar`. Pairs of a bucket that :func:`may_be_similar` rules out end in the join's condition. First each set
    is compared with one other: of the smallest sets of its buckets the one that it meets most often, so a group
    of near copies costs one comparison a set. Then, in rounds: the first sets of a bucket that isn't one component
    yet (its leaders, found by a rank limit that works before the exchange) are compared with one member of
    each other component in the bucket, and with its other members where that one isn't similar. A leader has then
    met all it can be linked to, and leaves; a bucket ends when the rest of it is one component. So no pair that
    could join two components is left out. In the rounds sets have finer marks: of a large group of near copies most pairs
    are a little under the threshold, and coarse marks would send these to the exact check. A pair with several common
    buckets is compared in the smallest one: that bucket ends only when the pair is met in it or is of one component.
    """
    spark = buckets.sparkSession
    marked = buckets.join(marks(items, as_set), "set_id")
    state = cut(marked.select("bucket", "set_id", "n", *_marks(_WORDS)), "set-state")
    rank = F.row_number().over(Window.partitionBy("bucket").orderBy("set_id"))
    lead = state.withColumn("rank", rank).where("rank <= 1")
    met = _side(state, "a_", _WORDS).join(_side(lead, "b_", _WORDS), "bucket").where(may_be_similar(threshold) & (F.col("a_set_id") != F.col("b_set_id")))
    met = met.groupBy(F.col("a_set_id").alias("src"), F.col("b_set_id").alias("dst")).agg(F.count(F.lit(1)).alias("times"), F.first(F.col("a_n") + F.col("b_n")).alias("both"))
    best = met.groupBy("src").agg(F.max(F.struct("times", (-F.col("dst")).alias("dst"), "both")).alias("x"))
    first = best.select("src", (-F.col("x.dst")).alias("dst"), "x.both")
    found = cut(similar(first, items, threshold, as_set), "set-links")
    limit, fine = _FIRST_LEADERS, False
    while True:
        release(spark)
        now = cut(connected(found, node="set_id"), "set-classes")
        discard(found)
        state = _open(state, now)
        if not fine:
            state, fine = _refined(state, items, as_set), True
        leaders = state.withColumn("rank", rank).where(F.col("rank") <= limit)
        leaders = cut(leaders.drop("rank"), "set-leaders")
        if leaders.isEmpty():
            discard(state)
            return now
        pair = _side(state, "a_", _FINE, F.col("class").alias("to"), F.col("all").alias("a_all")).join(_side(leaders, "b_", _FINE, F.col("class").alias("of"), F.col("all").alias("b_all")), "bucket")
        least = F.array_min(F.array_intersect("a_all", "b_all"))  # of several common buckets one compares the pair
        pair = pair.where((F.col("to") != F.col("of")) & may_be_similar(threshold, words=_FINE) & (F.col("bucket") == least))
        met = cut(pair.select(F.col("b_set_id").alias("src"), F.col("a_set_id").alias("dst"), "to", (F.col("a_n") + F.col("b_n")).alias("both")), "set-met")
        one = met.groupBy("src", "to").agg(F.min(F.struct("dst", "both")).alias("x")).select("src", "to", "x.dst", "x.both")
        near = cut(similar(one, items, threshold, as_set), "set-near")
        rest = met.join(one.select("src", "to", F.col("dst").alias("tried")), ["src", "to"]).where("dst <> tried").join(near.select("src", "to"), ["src", "to"], "left_anti")
        others = cut(similar(rest.select("src", "dst", "both"), items, threshold, as_set), "set-others")
        # Links within the classes so far stand for all links that made them.
        chains = now.where("set_id <> component_id").select(F.col("set_id").alias("src"), F.col("component_id").alias("dst"))
        found = cut(chains.unionByName(near.select("src", "dst")).unionByName(others.select("src", "dst")), "set-links")
        following = cut(state.drop("class").join(leaders.select("bucket", "set_id"), ["bucket", "set_id"], "left_anti"), "set-state")
        for done in (leaders, state, met, near, others, now):
            discard(done)
        state = following
        limit *= _GROWTH


def _open(rows: DataFrame, now: DataFrame) -> DataFrame:
    """The rows of buckets that hold several components, with the component: class."""
    own = rows.join(now.withColumnRenamed("component_id", "class"), "set_id", "left").withColumn("class", F.coalesce("class", "set_id"))
    placed = cut(own, "set-state")
    discard(rows)
    several = placed.groupBy("bucket").agg(F.min("class").alias("lo"), F.max("class").alias("hi")).where("lo <> hi").select("bucket")
    state = cut(placed.join(several, "bucket", "left_semi"), "set-state")
    discard(placed)
    return state


def _refined(rows: DataFrame, items: DataFrame, as_set: Callable[[Column], Column]) -> DataFrame:
    """The same rows with fine marks and all buckets of their set."""
    places = rows.groupBy("set_id").agg(F.collect_list("bucket").alias("all"))
    wanted = items.join(places.select("set_id"), "set_id", "left_semi")
    state = cut(rows.select("bucket", "set_id", "class").join(places, "set_id").join(marks(wanted, as_set, _FINE), "set_id"), "set-state")
    discard(rows)
    return state
