"""F4 to F21: the text graph and its change deal sets out once by record and once by tile, and no postings."""

from deltalink.llm import language_model
from deltalink.operators import blocking, setjoin, simgraph
from deltalink.plans import workloads

from conftest import rows


def test_text_graph_change_makes_no_postings(spark, sf, monkeypatch):
    """The change is that between graphs built from scratch, and no posting is made for it."""

    def refuse(*_, **__):
        raise AssertionError("postings are made")

    monkeypatch.setattr(workloads, "_memo", {})
    monkeypatch.setattr(simgraph, "index_of", refuse)
    monkeypatch.setattr(blocking, "maintain", refuse)
    before, after = [simgraph.build(f(spark, sf), workloads.doc_spec()) for f in (workloads.doc_before, workloads.doc_after)]
    want = simgraph.compare(before, after)
    columns = ("kind", "src", "dst", "w_old", "w_new")
    assert rows(workloads.doc_change(spark, sf).where("kind like 'edge%'"), *columns) == rows(want, *columns)
    assert rows(workloads.doc_graph(spark, sf, "after"), "src", "dst", "w") == rows(after, "src", "dst", "w")


def test_sets_stay_where_they_are_when_joined(spark, monkeypatch):
    """Sets are read from buckets of record_id: a join with them deals out the other side only."""
    plans, compare = [], setjoin.compare

    def watched(pairs, sets, weight):
        wanted = pairs.selectExpr("src as record_id").distinct().hint("merge")
        plans.append(wanted.join(sets, "record_id")._jdf.queryExecution().executedPlan().toString())
        return compare(pairs, sets, weight)

    monkeypatch.setattr(setjoin, "compare", watched)
    texts = [(1, "a b c d e f g h i j"), (2, "a b c d e f g h i j"), (3, "a b c d e f g h i"), (4, "q"), (5, ""), (6, None)]
    records = spark.createDataFrame(texts, "record_id long, text string")
    assert rows(simgraph.build(records, workloads.doc_spec()), "src", "dst", "w") == [(1, 2, 1_000_000), (1, 3, 900_000), (2, 3, 900_000)]
    assert "SelectedBucketsCount" in plans[0]


def test_workers_give_memory_back():
    """op9: what a task has freed goes back to the system, even below a block that is still held."""
    resident = lambda: int(open("/proc/self/statm").read().split()[1]) * 4096
    held = [bytearray(b"x" * 100_000) for _ in range(2000)]
    last = held[-1]
    del held
    language_model.give_back()
    low = resident()
    held = [bytearray(b"x" * 100_000) for _ in range(2000)]
    last = (last, held[-1])
    high = resident()
    del held
    language_model.give_back()
    assert high - low > 150_000_000
    assert resident() - low < 50_000_000
