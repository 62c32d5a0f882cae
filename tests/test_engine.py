"""The DataFrame engine on the worked example and small tables."""

import pytest
from pyspark.sql import functions as F

from conftest import rows
from deltalink.operators import blocking, increments, incremental, measures, objectives, scope, simgraph, solvers, temporal
from deltalink.operators.components import connected
from deltalink.operators.local import Graph, cc_value, db_value
from deltalink.plans import example, pipeline
from deltalink.session import cut
from deltalink.sources.tables import load


def frame(spark, data, schema):
    return spark.createDataFrame(data, schema)


def labels(df):
    return {r.record_id: r.cluster_id for r in df.collect()}


def state(spark, last):
    records = cut(example.records(spark).where(f"batch <= {last}"))
    return records, cut(simgraph.build(records, example.spec()))


def test_components_on_a_path_a_star_and_nothing(spark):
    path = frame(spark, [(i, i + 1) for i in range(40)], "src long, dst long")
    star = frame(spark, [(100, i) for i in range(101, 140)], "src long, dst long")
    found = connected(path.unionByName(star), frame(spark, [(7,), (500,)], "record_id long"))
    assert rows(found) == [(7, 0), (500, 500)]
    every = dict(rows(connected(path.unionByName(star))))
    assert set(every.values()) == {0, 100} and len(every) == 81
    assert rows(connected(path.limit(0))) == []


def test_example_step_by_step(spark):
    """Every incremental method with an exact solver reaches the final clusters; the graph is kept, not rebuilt."""
    records, edges = state(spark, 3)
    all_records, all_edges = state(spark, 4)
    spec = example.spec()
    nodes, all_nodes = records.select("record_id"), all_records.select("record_id")
    before = cut(incremental.batch(nodes, edges, solvers.exact()))
    delta = all_records.where("batch = 4").withColumn("op", F.lit("I"))
    marked = blocking.maintain(simgraph.index_of(records, spec), delta, lambda r: simgraph.index_of(r, spec))
    dg = cut(simgraph.delta(edges, cut(marked), delta, all_records, spec))
    assert rows(simgraph.apply(edges, dg)) == rows(all_edges)
    final = {1: 1, 2: 1, 3: 1, 14: 1, 15: 1, 4: 4, 5: 5, 6: 5, 12: 5, 13: 5, 7: 7, 8: 7, 17: 7, 9: 9, 10: 9, 16: 9, 11: 11}
    found = labels(incremental.connected_component(before, dg, all_nodes, all_edges, solvers.exact()))
    assert found == final
    assert labels(incremental.iterative(before, dg, all_nodes, all_edges, solvers.exact())) == final
    greedy = cut(incremental.greedy(before, dg, all_nodes, all_edges))
    assert labels(greedy) == final
    assert objectives.cc_penalty(all_edges, greedy).first()[0] == 6.4
    assert objectives.db_index(all_edges, greedy).first()[0] == 0.5242 or abs(objectives.db_index(all_edges, greedy).first()[0] - 0.5242) < 5e-5
    assert tuple(measures.pairwise_f(greedy, all_records).first()) == (1.0, 1.0, 1.0)
    assert rows(measures.certificate(all_edges, greedy)) == [(0, 0, 0)]
    # A record is deleted that was alone in its cluster: nothing to do but drop it.
    rest = all_nodes.where("record_id <> 4")
    fewer = all_edges.where("src <> 4 and dst <> 4")
    dg5 = cut(pipeline.between(all_nodes, all_edges, rest, fewer))
    assert rows(scope.monotone(dg5, fewer, greedy, rest)) == []
    assert rows(scope.connected_scope(dg5, fewer, rest)) == [(1,), (2,), (3,), (14,), (15,)]
    after = labels(incremental.mono_connected(greedy, dg5, rest, fewer, solvers.exact()))
    assert after == {k: v for k, v in final.items() if k != 4}


def test_naive_end_state(spark):
    all_records, all_edges = state(spark, 4)
    assign = {1: 1, 2: 1, 3: 1, 4: 1, 5: 5, 6: 6, 7: 7, 8: 7, 9: 7, 10: 10}
    now = frame(spark, list(assign.items()), "record_id long, cluster_id long")
    for batch in range(1, 5):
        nodes = all_records.where(f"batch <= {batch}").select("record_id")
        dg = frame(spark, [("node+", r.record_id, None, None, None) for r in all_records.where(f"batch = {batch}").collect()], "kind string, src long, dst long, w_old long, w_new long")
        now = cut(incremental.naive(now, dg, nodes, all_edges.where(F.col("dst").isin([r.record_id for r in nodes.collect()]))))
    assert objectives.cc_penalty(all_edges, now).first()[0] == 9.6
    p, r, f = measures.pairwise_f(now, all_records).first()
    assert (p, r, f) == (round(17 / 25, 6), round(17 / 22, 6), round(2 * 17 / 47, 6))


def test_scopes_on_the_traps(spark):
    """A delete must look at the closure of what is left; the literal scope leaves a worse clustering."""
    edges = frame(spark, [(1, 2, 900_000), (2, 3, 600_000)], "src long, dst long, w long")
    assign = frame(spark, [(1, 1), (2, 1), (3, 3)], "record_id long, cluster_id long")
    nodes, rest = frame(spark, [(1,), (2,), (3,)], "record_id long"), frame(spark, [(2,), (3,)], "record_id long")
    left = edges.where("src > 1")
    dg = cut(pipeline.between(nodes, edges, rest, left))
    value = lambda a: objectives.cc_penalty(left, a).first()[0]
    assert value(incremental.mono_connected(assign, dg, rest, left, solvers.exact(), "literal")) == 0.6
    assert value(incremental.mono_connected(assign, dg, rest, left, solvers.exact(), "safe")) == 0.4
    weak = frame(spark, [(1, 2, 550_000), (2, 3, 600_000)], "src long, dst long, w long")
    fell = cut(pipeline.between(nodes, edges, nodes, weak))
    value = lambda a: objectives.cc_penalty(weak, a).first()[0]
    assert value(incremental.iterative(assign, fell, nodes, weak, solvers.exact(), "literal")) == 1.05
    assert value(incremental.iterative(assign, fell, nodes, weak, solvers.exact(), "safe")) == 0.95


def test_objectives_equal_the_kernel(spark):
    all_records, edges = state(spark, 4)
    g = Graph([r.record_id for r in all_records.collect()], [tuple(r) for r in edges.select("src", "dst", "w").collect()])
    for k in (1, 3, 5, 20):
        label = {v: v % k for v in g.nodes}
        assign = frame(spark, list(label.items()), "record_id long, cluster_id long")
        assert abs(objectives.cc_penalty(edges, assign).first()[0] - cc_value(g, label) / 1e6) < 1e-6
        assert abs(objectives.db_index(edges, assign).first()[0] - db_value(g, label)) < 2e-6


def test_rounds_engine_ends_at_a_local_optimum(spark):
    records, edges = state(spark, 4)
    start = records.select("record_id", F.col("record_id").alias("cluster_id"))
    log = []
    found = cut(incremental.greedy_rounds(start, edges, records.select("record_id"), log=log))
    assert rows(measures.certificate(edges, found)) == [(0, 0, 0)]
    assert all(gain > 0 for _, n, gain in log if n) and log[-1][1] == 0
    assert objectives.cc_penalty(edges, found).first()[0] <= objectives.cc_penalty(edges, start).first()[0]


def test_edge_cases_of_increments(spark):
    records = frame(spark, [(1, "a"), (2, "b")], "record_id long, v string")
    delta = frame(spark, [("D", 1, None), ("C", 2, "x"), ("I", 3, "c"), ("I", 2, "z"), ("D", 9, None), (None, 4, "q"), ("D", None, None)], "op string, record_id long, v string")
    valid, rejects = increments.validate(records, delta)
    assert rows(valid, "op", "record_id") == [("C", 2), ("D", 1), ("I", 3)]
    assert rejects.count() == 4
    assert rows(increments.apply(records, valid)) == [(2, "x"), (3, "c")]
    kept = increments.apply(records, valid, delete_policy="tombstone")
    assert rows(kept, "record_id", "deleted") == [(1, True), (2, False), (3, False)]
    assert rows(increments.apply(records, delta.limit(0))) == rows(records)
    split = increments.lower_changes(valid, "delete_insert")
    assert rows(increments.apply(records, split.where("op = 'D'"))) == []


def test_closure_of_a_long_chain(spark):
    edges = frame(spark, [(i, i + 1, 900_000) for i in range(60)] + [(100, 101, 900_000)], "src long, dst long, w long")
    assert [r for r, in rows(scope.closure(edges, frame(spark, [(5,)], "record_id long"), max_hops=4))] == list(range(61))


def test_rounds_engine_refuses_the_index(spark):
    records, edges = state(spark, 4)
    start = records.select("record_id", F.col("record_id").alias("cluster_id"))
    with pytest.raises(ValueError):
        incremental.greedy(start, None, records, edges, engine="rounds", objective="db")


def test_empty_graph(spark):
    nodes = frame(spark, [(1,), (2,)], "record_id long")
    edges = frame(spark, [], "src long, dst long, w long")
    assert labels(incremental.batch(nodes, edges, solvers.exact())) == {1: 1, 2: 2}
    none = frame(spark, [], "record_id long, cluster_id long")
    assert labels(incremental.replace(none, nodes, none)) == {1: 1, 2: 2}
    assert objectives.db_index(edges, none).first()[0] is None


def test_pivot_rounds_cover_every_node_once(spark):
    edges = frame(spark, [(i, j, 900_000) for i in range(12) for j in range(i + 1, 12) if (i * j + i) % 3], "src long, dst long, w long")
    nodes = frame(spark, [(i,) for i in range(14)], "record_id long")
    found = rows(solvers.pivot_rounds(nodes, edges))
    assert [r for r, _ in found] == list(range(14)) and dict(found)[13] == 13


def test_temporal_joins(spark):
    left = frame(spark, [("a", 5, 1), ("a", 1, 2), ("b", 5, 3)], "k string, t int, id int")
    right = frame(spark, [("a", 2, "x"), ("a", 5, "y"), ("a", 9, "z")], "k string, t int, v string")
    assert rows(temporal.as_of(left, right, "k", "t", ["v"]), "id", "as_of_v") == [(1, "y"), (2, None), (3, None)]
    values = frame(spark, [(1, 1.0), (2, 1.4), (3, 2.4), (4, None)], "record_id long, x double")
    assert rows(temporal.band_pairs(values, "x", 1.0)) == [(1, 2), (2, 3)]


def test_linker_keeps_state_and_skips_repeats(spark, tmp_path):
    records = cut(example.records(spark))
    linker = pipeline.Linker(spark, example.spec(), f"file://{tmp_path}/state", solver=solvers.exact(), buckets=2)
    first = records.where("batch < 4")
    assert linker.bootstrap(first) == 1
    delta = records.where("batch = 4").withColumn("op", F.lit("I")).unionByName(records.where("record_id = 4").withColumn("op", F.lit("D")))
    assert linker.apply(delta, 1).count() == 0
    assert linker.apply(delta, 1).count() == 3  # by then the inserts exist and the delete doesn't
    assert linker.state.current() == 2
    found = labels(linker.clusters())
    assert found[17] == 7 and found[16] == 9 and 4 not in found
    assert rows(linker.members(spark.createDataFrame([(9,)], "cluster_id long")), "record_id") == [(9,), (10,), (16,)]
    assert rows(linker.entity_of(spark.createDataFrame([(17,)], "record_id long")), "cluster_id") == [(7,)]
    kinds = dict(linker.changes(1, 2).groupBy("kind").count().collect())
    assert kinds.get("died") == 1
    gold = {r.cluster_id: r.name for r in linker.golden({"name": "mode", "street": "longest"}).collect()}
    assert gold[1] == "harbor tea"


def test_modes_of_a_run(spark):
    shots = [state(spark, b) for b in (2, 3, 4)]
    states = [(r.select("record_id"), e) for r, e in shots]
    log = pipeline.run(states, "greedy", mode="cont", gold=shots[-1][0], solver=solvers.exact())
    again = pipeline.run(states, "connected", mode="reset", solver=solvers.exact())
    assert [x["penalty"] for x in log] == [x["penalty"] for x in again] and log[-1]["f"] == 1.0
    table = pipeline.log_table(spark, log + again)
    assert measures.report(table).count() > 4 and measures.win_share(table, "greedy", "connected").count() == 1
    assert measures.improvement(table, "connected").count() == 2
    assert pipeline.choose(10, 1000, 3) == "iterative" and pipeline.choose(900, 1000, 3) == "connected" and pipeline.choose(10, 1000, 40) == "greedy"


def test_stream_equals_batch(spark, sf, tmp_path):
    from deltalink.streaming import feed

    events = load(spark, sf, "events").where("user_id < 12")
    whole = cut(events)
    whole.coalesce(1).write.parquet(f"{tmp_path}/one")
    stream = spark.readStream.schema(events.schema).parquet(f"{tmp_path}/one")
    q = feed.operations_stream(stream).writeStream.outputMode("append").format("memory").queryName("ops").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    cols = ("user_id", "event_id", "op", "version")
    assert rows(spark.table("ops"), *cols) == rows(feed.operations_batch(whole), *cols)
    assert feed.judge(["a", "error", "error", "b"], False) == (["I", "D", "X", "I"], True)
    assert feed.sliding_rate(whole).count() > 0


def test_linker_on_a_stream(spark, tmp_path):
    from deltalink.streaming import feed

    records = cut(example.records(spark))
    linker = pipeline.Linker(spark, example.spec(), f"file://{tmp_path}/state", solver=solvers.exact(), buckets=2)
    linker.bootstrap(records.where("batch < 4"))
    delta = records.where("batch = 4").withColumn("op", F.lit("I")).withColumn("ts", F.lit("2024-01-01 00:00:00").cast("timestamp"))
    delta.unionByName(delta).coalesce(1).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(delta.schema).parquet(f"{tmp_path}/in")
    feed.start(linker.apply, stream, f"{tmp_path}/check", f"file://{tmp_path}/rejects").awaitTermination()
    assert labels(linker.clusters())[16] == 9


def test_sql_functions(spark):
    from deltalink.functions import sql

    sql.register(spark)
    assert spark.sql("select round(jaro_winkler('martha', 'marhta'), 4)").first()[0] == 0.9611
    assert rows(spark.sql("select gram from kgrams('abcab', 2)")) == [("ab",), ("bc",), ("ca",)]
    assert rows(spark.sql("select * from candidate_pairs(array(3L, 1L, 2L))")) == [(1, 2), (1, 3), (2, 3)]
    assert spark.sql("select monge_elkan_jw('a b', 'b a'), pair_count(4L)").first() == (1.0, 6)


def test_entry_and_the_guard(spark, sf):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    names = set(entry.queries())
    assert set(entry.oracle_sql()) <= names and len(names) > 60
