"""Replayed histories against the DataFrame engine and exact search; state, folding and long similarities."""

import random

from pyspark.sql import functions as F

from conftest import rows
from deltalink.functions import similarity
from deltalink.operators import local, measures, objectives, replay, scope
from deltalink.plans import pipeline, workloads
from deltalink.session import cut
from deltalink.sources.state import VersionedState
from deltalink.streaming import feed


def random_graph(rng, nodes, share=0.25):
    return {(a, b): rng.choice([400_000, 600_000, 800_000, 900_000]) for a in nodes for b in nodes if a < b and rng.random() < share}


def edge_rows(spark, edges):
    return cut(spark.createDataFrame([(a, b, w) for (a, b), w in edges.items()], "src long, dst long, w long"))


def test_scopes_equal_the_engine(spark):
    rng = random.Random(3)
    for _ in range(2):
        before, after = list(range(0, 16)), list(range(3, 20))
        old_edges = random_graph(rng, before, 0.12)
        new_edges = {k: w for k, w in old_edges.items() if k[0] >= 3 and rng.random() < 0.8} | random_graph(rng, after, 0.05)
        old, new = local.Graph(before, [(a, b, w) for (a, b), w in old_edges.items()]), local.Graph(after, [(a, b, w) for (a, b), w in new_edges.items()])
        label = {v: v // 3 for v in before}
        assign = cut(spark.createDataFrame(list(label.items()), "record_id long, cluster_id long"))
        frame = lambda ids: spark.createDataFrame([(i,) for i in ids], "record_id long")
        nodes, edges = frame(after), edge_rows(spark, new_edges)
        dg = cut(pipeline.between(frame(before), edge_rows(spark, old_edges), nodes, edges))
        ids = lambda df: {r.record_id for r in df.collect()}
        assert ids(scope.connected_scope(dg, edges, nodes)) == replay.scopes(old, new, label)["touched"]
        for mode in ("safe", "literal"):
            found = replay.scopes(old, new, label, mode)
            assert ids(scope.monotone(dg, edges, assign, nodes, mode)) == found["mono"]
            assert ids(scope.direct(dg, edges, assign, nodes, mode)) == found["direct"]


def histories(rng, records=9, steps=6):
    spans, edges = [], []
    for r in range(records):
        enters = rng.choice([0, 0, rng.randrange(1, steps)])
        leaves = rng.choice([None, None, enters + rng.randrange(1, 4)])
        spans.append((0, r, r * 10, enters, leaves, r // 3))
        if leaves is not None and rng.random() < 0.6:  # comes back changed
            spans.append((0, r, r * 10 + 1, leaves, None, r // 3))
    versions = [s[2] for s in spans]
    for i, a in enumerate(versions):
        for b in versions[i + 1 :]:
            if a // 10 != b // 10 and rng.random() < 0.4:
                edges.append((0, a, b, rng.choice([300_000, 600_000, 900_000])))
    return spans, edges, steps


def test_history_of_component_methods_is_optimal_with_an_exact_solver(spark):
    rng = random.Random(8)
    exact = lambda g, start: local.exact(g)
    for _ in range(3):
        spans, edges, steps = histories(rng)
        nodes, links = [s[1:] for s in spans], [e[1:] for e in edges]

        def values(name, mode="cont"):
            at, out = 0, {}
            for row in replay.history(nodes, links, steps, name, mode, exact):
                at += row["d_penalty"]
                out[row["step"]] = at
            return out

        best = values("batch")
        assert values("connected") == best and values("mono_connected") == best and values("connected", "reset") == best
        for name in ("naive", "iterative", "greedy"):
            for mode in ("cont", "reset"):
                assert all(v >= best[t] for t, v in values(name, mode).items() if t in best)


def test_log_equals_direct_measures(spark):
    rng = random.Random(5)
    spans, edges, steps = histories(rng, records=12)
    span_rows = spark.createDataFrame(spans, "setting int, record_id long, version long, enters int, leaves int, gold_id long")
    link_rows = spark.createDataFrame(edges, "setting int, src long, dst long, w long")
    log = cut(replay.replay(span_rows, link_rows, steps, methods=("batch", "greedy", "adaptive", "greedy+refresh"), modes=("cont", "reset"), refresh_every=2, choice=["greedy"] * steps))
    assert log.count() == 8 * steps
    cont = log.where("mode = 'cont'")
    by = lambda m: rows(cont.where(F.col("method") == m), "step", "penalty", "f")
    assert by("adaptive") == by("greedy")
    alive = {r: v for _, r, v, a, b, _ in spans if a <= steps and (b is None or b > steps)}
    of = {v: r for r, v in alive.items()}
    g = local.Graph(alive, [(of[a], of[b], w) for _, a, b, w in edges if a in of and b in of])
    assign = spark.createDataFrame(list(local.cautious(g).items()), "record_id long, cluster_id long")
    gold = spark.createDataFrame([(r, e) for _, r, _, _, _, e in spans], "record_id long, gold_id long").distinct()
    last = cont.where(f"method = 'batch' and step = {steps}").first()
    kept = spark.createDataFrame([(a, b, w) for a, b, w in g.edges()], "src long, dst long, w long")
    assert last.penalty == objectives.cc_penalty(kept, assign).first()[0]
    assert tuple(measures.pairwise_f(assign, gold).first()) == (last.precision, last.recall, last.f) and last.f_batch == 1.0


def test_state_keeps_untouched_buckets_and_survives_a_lost_publication(spark, tmp_path):
    state = VersionedState(spark, f"file://{tmp_path}/s", buckets=4)
    a = cut(spark.range(40).select(F.col("id").alias("record_id"), F.lit(0).alias("x")))
    assert state.current() is None and state.publish({"records": a, "metrics": a}) == 1
    b = cut(a.where("record_id <> 7").unionByName(spark.createDataFrame([(99, 1)], "record_id long, x int")))
    keys = spark.createDataFrame([(7,), (99,)], "record_id long")
    touched = state.buckets_of("records", keys)
    assert state.publish({"records": b, "metrics": a}, {"records": touched}) == 2
    assert state.written(2)["records"] == len(touched) <= 2
    assert rows(state.read("records")) == rows(b) and rows(state.read("records", 1)) == rows(a)
    assert rows(state.touched("records", keys)) == [(99, 1)]
    a.write.parquet(f"{tmp_path}/s/v=3/records/bucket=0")  # a writer that died before its marker
    assert state.current() == 2 and rows(state.read("records")) == rows(b)
    empty = a.limit(0)
    assert state.publish({"records": empty, "metrics": a}) == 3 and state.read("records").count() == 0


def test_stream_operations_are_folded(spark):
    ops = [("D", 1, 1, None), ("I", 1, 2, "b"), ("I", 2, 1, "c"), ("D", 2, 2, None), ("I", 3, 1, "d"), ("C", 3, 2, "e"), ("C", 4, 1, "f"), ("D", 4, 3, None), ("D", 5, 1, None), ("I", 5, 1, "g")]
    found = feed.folded(spark.createDataFrame(ops, "op string, record_id long, ts int, v string"))
    assert rows(found, "record_id", "op", "v") == [(1, "C", "b"), (3, "I", "e"), (4, "D", None), (5, "C", "g")]


def test_similarity_of_thousands_of_words(spark):
    words = [f"w{i}" for i in range(3000)]
    pairs = spark.createDataFrame([(words, words), (words, words[:1500])], "a array<string>, b array<string>")
    assert rows(pairs.select(similarity.jaccard(F.col("a"), F.col("b")).alias("w"))) == [(500_000,), (1_000_000,)]


def test_ranks_over_ranges(spark):
    df = spark.range(100).select(((F.col("id") * 37) % 101).alias("x"), "id")
    found = workloads.ranked(df.repartition(5), "x", "id").orderBy("place").collect()
    assert [r.place for r in found] == list(range(1, 101)) and [r.x for r in found] == sorted(r.x for r in found)
