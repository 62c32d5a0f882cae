"""all pairs of a group are measured as matrices; pairs are not dealt out."""

import random

from pyspark.sql import functions as F

from deltalink.functions import matrices, similarity
from deltalink.operators import tiles
from deltalink.plans import queries, synth, workloads

from conftest import rows


def _values(letters: str, longest: int, seed: int) -> list[str]:
    chance = random.Random(seed)
    return list(dict.fromkeys("".join(chance.choice(letters) for _ in range(chance.randint(0, longest))) for _ in range(40)))


def test_jaro_winkler_matrix_equals_the_single_value():
    for letters, longest in (("ab", 5), ("abcd", 16), ("abcdé\0", 31), ("abcdefgh", 64), ("abc", 80)):
        a = _values(letters, longest, 1)
        b = list(dict.fromkeys([*_values(letters, longest, 2), *a[:10]]))
        got = matrices.jaro_winkler(a, b)
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                assert got[i, j] == similarity.jaro_winkler_value(x, y) == similarity.jaro_winkler_value(y, x)


def _brute(records: list, fields: tuple) -> list[tuple]:
    """(src, dst, w) of pairs of a group: records have id, group and values."""
    out = []
    for x in records:
        for y in records:
            if x[0] < y[0] and x[1] == y[1]:
                total = None
                for p, q in zip(x[2:], y[2:]):
                    s = similarity.jaro_winkler_value(p or "", q or "")
                    total = s if total is None else total + s
                out.append((x[0], y[0], int(total / len(fields) * 1_000_000)))
    return sorted(out)


def test_generated_graph_deals_out_no_pairs(spark, sf, monkeypatch):
    """Groups of one tile and of several give what single comparisons give, and no pair of values is collected for a kernel."""

    def refuse(*_, **__):
        raise AssertionError("pairs are dealt out")

    monkeypatch.setattr(similarity, "over_distinct", refuse)
    own = [tuple(r) for r in workloads.generated(spark, sf).select("record_id", "block", *synth.FIELDS).collect()]
    want = [t for t in _brute(own, synth.FIELDS) if t[2] >= 700_000]
    for spot in (1024, 1):
        monkeypatch.setattr(workloads, "_memo", {})
        monkeypatch.setattr(tiles, "_SPOT", spot)
        assert rows(workloads.generated_graph(spark, sf), "src", "dst", "w") == want


def test_missing_values_and_ids(spark):
    people = [(1, "a", None), (2, "a", ""), (3, "a", "x"), (3, "a", "x"), (None, "a", "x"), (4, None, "x"), (5, "b", "x"), (6, "a", "x")]
    records = spark.createDataFrame(people, "id long, grp string, name string")
    got = tiles.pairs(records, "id", "grp", ("name",), tiles.jaro_winkler_mean(("name",)), ("w",))
    assert rows(got, "src", "dst", "w") == [(1, 2, 0), (1, 3, 0), (1, 3, 0), (1, 6, 0), (2, 3, 0), (2, 3, 0), (2, 6, 0), (3, 6, 1_000_000), (3, 6, 1_000_000)]


def test_name_pairs_are_not_joined(spark, sf):
    """names are dealt out to tiles; there is no join of them with themselves and no value pair is joined back."""
    plan = queries.sim_jaro_winkler(spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapGroupsInArrow" in plan and "a_name" not in plan and "s_name" not in plan


def test_edit_distances_and_monge_elkan(spark, sf, monkeypatch):
    """a pair of tokens is measured once a tile, in numpy; the values are those of the expressions."""
    for letters, longest in (("ab", 5), ("abcd", 16), ("abcdé", 40), ("abc", 80)):
        a, b = _values(letters, longest, 3), _values(letters, longest, 4)
        got = matrices.levenshtein(a, b)
        assert all(got[i, j] == matrices._levenshtein_one(x, y) for i, x in enumerate(a) for j, y in enumerate(b))
    chance = random.Random(5)
    names = [(i, "g", " ".join(chance.choice(["anna", "ana", "bo", "berta", ""]) for _ in range(chance.randint(1, 3)))) for i in range(40)]
    people = spark.createDataFrame(names, "id long, grp string, name string")
    side = lambda s: people.selectExpr(f"id as {s}", f"split(name, ' ') as {s}_words")
    w = similarity.monge_elkan(F.col("src_words"), F.col("dst_words"), symmetric="both")
    want = side("src").join(side("dst"), F.col("src") < F.col("dst")).select("src", "dst", w.alias("w")).select("src", "dst", "w.mean", "w.max")
    monkeypatch.setattr(tiles, "_SPOT", 8)
    got = tiles.pairs(people, "id", "grp", ("name",), tiles.monge_elkan_both("name"), ("mean", "max"))
    assert rows(got, "src", "dst", "mean", "max") == rows(want, "src", "dst", "mean", "max")
    plan = queries.sim_monge_elkan_symmetric(spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapGroupsInArrow" in plan and "a_words" not in plan
