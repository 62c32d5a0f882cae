"""Inputs on which the findings of the second round's review were seen."""

import itertools
import random

import duckdb
from conftest import rows
from pyspark.sql import functions as F

from deltalink.functions import similarity
from deltalink.operators import blocking, setjoin, simgraph
from deltalink.plans import workloads


def test_jaro_winkler_last_bit():
    """Values beside DuckDB's, whose boost is rounded once."""
    pairs = [
        ("58 zanpelgro street", "55 pelingro street"), ("124 bastafay street", "171 pelkasta street"),
        ("36 wilnornor street", "39 dungroel street"), ("venjorwil tugrosta", "wilstari tukamo"), ("abcd street", "abcx street"),
    ]
    for a, b in pairs:
        assert similarity.jaro_winkler_value(a, b) == duckdb.execute("SELECT jaro_winkler_similarity(?, ?)", [a, b]).fetchone()[0]


def _texts():
    """Groups of near copies, some copied often, long texts of frequent words, and empty ones."""
    rng, out = random.Random(3), []
    for g in range(12):
        base = [f"w{g}x{i}" if i % 3 else f"c{rng.randrange(40)}" for i in range(rng.choice([5, 12, 40, 900]))]
        for c in range(6):
            text = [w if rng.random() > 0.02 else f"e{rng.randrange(500)}" for w in base[: len(base) - c % 2]]
            out += [" ".join(text)] * (1 + 7 * (c == 0))
    return [(i, t) for i, t in enumerate([*out, "", "", " . "])]


def _links(texts, fresh=None, theta=0.9):
    sets = {i: set(t.split()) - {"."} for i, t in texts}
    out = []
    for (a, x), (b, y) in itertools.combinations(sorted(sets.items()), 2):
        if x and y and (fresh is None or a in fresh or b in fresh) and (w := 10**6 * len(x & y) // len(x | y)) >= theta * 10**6:
            out.append((a, b, w))
    return out


def test_text_graph_compares_classes(spark, monkeypatch):
    """All links, though copies are never compared and texts of unlike records meet no other."""
    texts, compared = _texts(), []
    compare = setjoin.compare
    monkeypatch.setattr(setjoin, "compare", lambda pairs, sets, weight: (compared.append(pairs.count()), compare(pairs, sets, weight))[1])
    records = spark.createDataFrame(texts, "record_id long, text string")
    want = _links(texts)
    assert rows(simgraph.build(records, workloads.doc_spec()), "src", "dst", "w") == want
    assert compared[0] < len(want) / 3


def test_text_graph_change_has_all_links_of_fresh_records(spark):
    texts = _texts()
    fresh = {i for i, _ in texts if i % 5 == 2}
    spec = workloads.doc_spec()
    before = spark.createDataFrame([t for t in texts if t[0] not in fresh], "record_id long, text string")
    after = spark.createDataFrame(texts, "record_id long, text string")
    change = after.where("record_id % 5 = 2").withColumn("op", F.lit("I"))
    index = blocking.maintain(simgraph.index_of(before, spec), change, lambda r: simgraph.index_of(r, spec))
    dg = simgraph.delta(simgraph.build(before, spec), index, change, after, spec).where("kind = 'edge+'")
    assert rows(dg, "src", "dst", "w_new") == _links(texts, fresh)


def test_weighted_links_equal_postings_sums(spark):
    """The links by tiles beside the sums over all pairs' postings."""
    records = spark.createDataFrame(_texts(), "record_id long, text string")
    index = blocking.tokens("text")(records)
    pairs = spark.createDataFrame([(a, b) for a, b, _ in _links(_texts(), theta=0.8)], "src long, dst long")
    want = similarity.weighted_jaccard(pairs, index, similarity.idf_weights(index, records.count())).where("w >= 900000")
    got = setjoin.weighted_links(workloads.doc_spec().sets(records), 0.8, 900_000, records.count())
    assert rows(got, "src", "dst", "w") == rows(want, "src", "dst", "w")


def test_prefix_pairs_leave_unlike_records_out(spark):
    """Every true pair is a candidate, and one rare key in common makes none of long records."""
    records = spark.createDataFrame([*_texts(), (9001, " ".join(["rare", *[f"p{i}" for i in range(99)]])), (9002, " ".join(["rare", *[f"q{i}" for i in range(99)]]))], "record_id long, text string")
    found = {(r.src, r.dst) for r in blocking.prefix_pairs(blocking.tokens("text")(records), 0.9).collect()}
    assert {(a, b) for a, b, _ in _links(_texts())} <= found
    assert (9001, 9002) not in found
