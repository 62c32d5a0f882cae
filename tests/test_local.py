"""The clustering kernel against brute force, the worked example and the pinned traps. No Spark."""

import random
from itertools import combinations

import pytest

from deltalink.operators import local, properties
from deltalink.operators.local import Graph, cc_value, clusters_of, db_value, named
from deltalink.plans.example import LEVELS, ROWS
from deltalink.schema import UNIT


def example_graph(last_batch=4):
    def clean(x):
        return x if x is None else x.lower().strip().replace("boulevard", "blvd")

    rows = {r[1]: [clean(x) for x in r[3:]] for r in ROWS if r[0] <= last_batch}
    edges = []
    for a, b in combinations(rows, 2):
        same = sum(x == y and (x is not None or i == 1) for i, (x, y) in enumerate(zip(rows[a], rows[b])))
        if same in LEVELS:
            edges.append((a, b, LEVELS[same]))
    return Graph(rows, edges)


def label(*clusters):
    return named(clusters)


FINAL = label([1, 2, 3, 14, 15], [4], [5, 6, 12, 13], [7, 8, 17], [9, 10, 16], [11])
START = label([1, 2, 3, 4], [5], [6], [7, 8, 9], [10])


def test_example_values():
    g = example_graph()
    assert len(g.edges()) == 25
    d0 = g.within(range(1, 11))
    assert cc_value(d0, START) == 2_800_000
    assert round(db_value(d0, START, 0.01, 0.001), 4) == 0.3297
    assert round(db_value(d0, START), 4) == 0.4727
    assert cc_value(g, FINAL) == 6_400_000
    assert round(db_value(g, FINAL), 4) == 0.5242
    assert local.exact(d0) == START and local.exact(g) == FINAL


def test_example_sequences():
    g = example_graph()
    part = g.within([5, 6, 12, 13])
    steps = [label([5], [6], [12], [13]), label([5, 12], [6], [13]), label([5, 12, 13], [6]), label([5, 6, 12, 13])]
    assert [cc_value(part, s) for s in steps] == [4_200_000, 3_400_000, 2_000_000, 1_800_000]
    part = g.within([1, 2, 3, 4, 14, 15])
    steps = [label([1, 2, 3, 4], [14], [15]), label([1, 2, 3, 4, 14, 15]), label([1, 2, 3, 14, 15], [4])]
    assert [cc_value(part, s) for s in steps] == [8_200_000, 4_000_000, 2_200_000]
    part = g.within([7, 8, 9, 10, 16, 17])
    assert [cc_value(part, s) for s in (label([7, 8, 9, 17], [10, 16]), label([7, 8, 17], [9, 10, 16]))] == [3_600_000, 2_400_000]


def test_example_greedy_trace_and_naive():
    g = example_graph()
    before = {v: c for v, c in FINAL.items() if v < 16} | label([7, 8, 9], [10])
    found, work = local.greedy(g, before | {16: 16, 17: 17}, [16, 17])
    assert found == FINAL
    assert [t[1] for t in work.trace] == ["merge", "merge", "move", "none", "none"]
    assert work.trace[2][4] == [9]
    # Each row's evidence adds up to what the run gained.
    assert sum(t[-1] for t in work.trace) == cc_value(g, before | {16: 16, 17: 17}) - cc_value(g, found) and all(t[-1] > 0 for t in work.trace if t[1] != "none")
    now = START
    for batch in range(1, 5):
        new = [r[1] for r in ROWS if r[0] == batch]
        now = local.naive(g.within(list(now) + new), now, new)
    assert clusters_of(now) == [[1, 2, 3, 4, 14, 15], [5, 12, 13], [6], [7, 8, 9, 17], [10, 16], [11]]
    assert cc_value(g, now) == 9_600_000


def test_example_greedy_from_singletons_of_each_batch():
    g = example_graph()
    now = START
    for batch in range(1, 5):
        new = [r[1] for r in ROWS if r[0] == batch]
        part = g.within(list(now) + new)
        now, _ = local.greedy(part, now | {v: v for v in new}, new)
    assert now == FINAL


def brute(g, value=cc_value):
    return min(value(g, p) for p in properties.partitions(g))


@pytest.mark.parametrize("seed", range(4))
def test_exact_is_enumeration(seed):
    for g in properties.random_graphs(6, 6, seed):
        assert cc_value(g, local.exact(g)) == brute(g)
        small = g.within(g.nodes[:5])
        assert abs(db_value(small, local.exact(small, "db")) - brute(small, db_value)) < 1e-9


def test_exact_prefers_previous_on_ties():
    g = Graph([1, 2], [(1, 2, UNIT // 2)])
    assert local.exact(g, previous={1: 1, 2: 1}) == {1: 1, 2: 1}
    assert local.exact(g, previous={1: 1, 2: 2}) == {1: 1, 2: 2}


@pytest.mark.parametrize("rule", ["corr", "any"])
def test_greedy_improves_and_ends_at_a_local_optimum(rule):
    for g in properties.random_graphs(25, 8, seed=5):
        start = {v: v for v in g.nodes}
        found, work = local.greedy(g, start, g.nodes, rule=rule)
        assert sorted(found) == g.nodes and brute(g) <= cc_value(g, found) <= cc_value(g, start)
        groups = clusters_of(found)
        for a, b in combinations(groups, 2):
            assert cc_value(g, found | {v: found[a[0]] for v in b}) >= cc_value(g, found)
        for v in g.nodes:
            for c in groups:
                assert cc_value(g, found | {v: found[c[0]]}) >= cc_value(g, found)
            assert cc_value(g, found | {v: -1}) >= cc_value(g, found)


def test_greedy_options():
    for g in properties.random_graphs(10, 7, seed=9):
        start = {v: v for v in g.nodes}
        both = [local.greedy(g, start, g.nodes, ops=ops)[0] for ops in (("merge",), ("merge", "split", "move"))]
        assert cc_value(g, both[1]) <= cc_value(g, both[0])
        tied, _ = local.greedy(g, start, g.nodes, allow_ties=True)
        assert cc_value(g, tied) <= cc_value(g, start)
        found, _ = local.greedy(g, start, g.nodes, objective="db")
        assert db_value(g, found) <= db_value(g, start) + 1e-9


def test_traps():
    g = Graph(["v", "a", "b"], [("v", "a", 900_000), ("a", "b", 600_000)])
    after = g.within(["a", "b"])
    assert cc_value(after, local.exact(after)) == 400_000
    weak = Graph(["v", "a", "b"], [("v", "a", 550_000), ("a", "b", 600_000)])
    assert cc_value(weak, local.exact(weak)) == 950_000
    path = Graph(["a", "b1", "b2", "c"], [("a", "b1", 800_000), ("b1", "b2", 900_000), ("b2", "c", 800_000)])
    assert cc_value(path, local.exact(path)) == 1_300_000
    solver = lambda h, old: local.exact(h, previous=old)
    start = {"a": "a", "b1": "b1", "b2": "b1", "c": "c"}
    found, log = local.iterative(path, start, [{"a", "b1", "b2"}], solver)
    assert cc_value(path, found) == 1_700_000 and log["rounds"] == 1


def test_iterative_is_never_better_than_exact_and_never_loses_nodes():
    rng = random.Random(3)
    solver = lambda h, old: local.exact(h, previous=old)
    for g in properties.random_graphs(30, 6, seed=11):
        v = rng.choice(g.nodes)
        old = local.exact(g.within([x for x in g.nodes if x != v]))
        first = {v} | {u for u in old if any(old[u] == old[w] for w in g.nbrs[v] if w in old)}
        found, _ = local.iterative(g, old | {v: v}, [first], solver)
        assert sorted(found) == g.nodes and cc_value(g, found) >= brute(g)


def test_cautious_on_clear_clusters():
    clique = lambda vs: [(a, b, UNIT) for a, b in combinations(vs, 2)]
    g = Graph(range(1, 12), clique(range(1, 6)) + clique(range(6, 11)) + [(5, 6, 600_000)])
    assert clusters_of(local.cautious(g, 0.1)) == [[1, 2, 3, 4, 5], [6, 7, 8, 9, 10], [11]]
    assert local.cautious(Graph([])) == {}


def test_pivot_and_agglomerative():
    g = Graph([1, 2, 3, 4], [(1, 2, 900_000), (2, 3, 900_000), (3, 4, 400_000)])
    assert clusters_of(local.pivot(g, lambda v: v)) == [[1, 2], [3], [4]]
    assert clusters_of(local.agglomerative(g, "single", 800_000)) == [[1, 2, 3], [4]]
    assert clusters_of(local.agglomerative(g, "average", 500_000)) == [[1, 2], [3], [4]]
    method = lambda h, start: local.agglomerative(h, "single", 500_000)
    assert properties.is_general_incremental(method, g)


def test_hill_climbing_lowers_the_index():
    for g in properties.random_graphs(5, 6, seed=2):
        start = {v: v for v in g.nodes}
        found = local.hill_climb_db(g)
        assert db_value(g, found) <= db_value(g, start) + 1e-12
        assert local.hill_climb_db(g, start=found) == found
    two = Graph([1, 2], [(1, 2, UNIT)])
    assert db_value(two, {1: 1, 2: 2}) == pytest.approx(0.2 / 0.1)
    assert db_value(Graph([1, 2, 3], [(1, 2, UNIT), (2, 3, UNIT), (1, 3, UNIT)]), {1: 1, 2: 1, 3: 1}) == pytest.approx(0.2 / 1.1)


def test_naive_depends_on_order():
    g = Graph([1, 3, 4], [(1, 3, 600_000), (3, 4, 900_000)])
    old = {1: 1}
    assert local.naive(g, old, [3, 4], order=[3, 4]) != local.naive(g, old, [3, 4], order=[4, 3])


def test_properties_of_the_penalty():
    graphs = list(properties.random_graphs(6, 5, seed=1))
    for name in ("connectivity", "locality", "exchangeability", "monotonicity"):
        assert properties.check(cc_value, name, graphs) is None
    path = Graph([1, 2, 3, 4], [(1, 2, 800_000), (2, 3, 900_000), (3, 4, 800_000)])
    assert properties.check(cc_value, "separability", [path]) is not None


def test_the_index_lacks_the_properties():
    value = lambda g, p: db_value(g, p, 0.01, 0.001)
    graphs = list(properties.random_graphs(40, 4, seed=4, density=0.5))
    for name in ("connectivity", "exchangeability"):
        assert properties.check(value, name, graphs) is not None, name
    # Locality and separability fall with the first: two unconnected parts are better joined.
    g, apart = properties.db_counter_graph(40, 3)
    joined = {v: 0 if c == 1 else c for v, c in apart.items()}
    assert db_value(g, joined, 0, 0) < db_value(g, apart, 0, 0)


def test_implications_among_known_objectives():
    """What is implied holds wherever the stronger property does.

    An objective of random values can have locality by chance on a few graphs without having connectivity, which
    speaks of every clustering and not of the best ones; so only systematic objectives are looked at.
    """
    graphs = list(properties.random_graphs(4, 4, seed=8, density=0.4))

    def cut_only(g, p):
        return sum(w for a, b, w in g.edges() if p[a] != p[b])

    for value in (cc_value, db_value, cut_only):
        holds = {name: properties.check(value, name, graphs) is None for name in properties.CHECKS}
        if value is cc_value:
            assert holds["connectivity"] and holds["locality"] and holds["exchangeability"]
        if value is cut_only:
            assert not holds["connectivity"]
        for strong, weak in properties.IMPLICATIONS[1:]:
            assert not (holds[strong] and not holds[weak])
