"""Inputs on which the findings on time of the second round's review were seen."""

import random

from conftest import rows
from pyspark.sql import functions as F

from deltalink.functions import similarity
from deltalink.operators import vectors


def test_vector_blocks_have_all_links(spark, monkeypatch):
    """Tiles of small blocks beside the cosine of all pairs, with vectors that are missing, odd or without length."""
    monkeypatch.setattr(vectors, "_BLOCK", 16)
    rng = random.Random(2)
    data = [(rng.randrange(10**6) * 10 + k % 10, [rng.gauss(0, 1) for _ in range(8)]) for k in range(90)]
    data += [(3, None), (13, []), (23, [0.0] * 8), (33, [1.0, None] * 4), (43, [float("nan")] * 8), (53, [float("inf")] * 8), (63, [1.0, 2.0]), (73, [2.0, 4.1])]
    table = spark.createDataFrame(data, "record_id long, embedding array<float>")
    a, b = [table.select(F.col("record_id").alias(s), F.col("embedding").alias(f"e_{s}")) for s in ("src", "dst")]
    want = a.join(b, F.col("src") < F.col("dst")).where("size(e_src) = size(e_dst)").select("src", "dst", similarity.cosine(F.col("e_src"), F.col("e_dst")).alias("w")).where("w >= 300000")
    got = rows(vectors.cosine_links(table, 0.3), "src", "dst", "w")
    assert (63, 73) in [r[:2] for r in got] and got == rows(want, "src", "dst", "w")
    assert rows(vectors.cosine_links(table.limit(0), 0.3)) == []


def test_monge_elkan_measures_a_pair_of_tokens_once(spark):
    """Both directions at once equal the directions one by one; the names' groups stay apart however few bytes they have."""
    from deltalink.plans import queries

    names = [("ba cor", "cor bax"), ("one", "two one three"), ("", "x"), ("a b c d", "d c"), ("same name", "same name")]
    table = spark.createDataFrame(names, "a string, b string").select(F.split("a", " ").alias("a"), F.split("b", " ").alias("b"))
    a, b = F.col("a"), F.col("b")
    forth = lambda x, y: F.aggregate(F.transform(x, lambda s: F.array_max(F.transform(y, lambda t: similarity.normalised_levenshtein(s, t)))), F.lit(0.0), lambda s, v: s + v) / F.size(x)
    both = similarity.monge_elkan(a, b, symmetric="both")
    alone = [similarity.monge_elkan(a, b), similarity.monge_elkan(a, b, symmetric="max")]
    want = [similarity.millionths((forth(a, b) + forth(b, a)) / 2), similarity.millionths(F.greatest(forth(a, b), forth(b, a)))]
    for r in table.select(F.array(both["mean"], both["max"]), F.array(*alone), F.array(*want)).collect():
        assert r[0] == r[1] == r[2]
    assert queries.sim_monge_elkan_symmetric(spark, "/root/testdata/sf0.001").rdd.getNumPartitions() > 4
