"""many pieces share a group, and the runs of a replay share the graphs and the batch result of a moment."""

from deltalink.operators import local, replay, solvers

from conftest import rows


def _plan(df) -> str:
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_pieces_share_groups(spark):
    """A piece isn't a group by itself; old clusters keep all digits beside records that have none."""
    far = (1 << 53) + 1
    pieces = spark.createDataFrame([(1, 1), (2, 1), (3, 1), (far, far), (7, 7), (8, 7)], "record_id long, piece_id long")
    edges = spark.createDataFrame([(1, 2, 900_000), (2, 3, 800_000), (7, 8, 700_000)], "src long, dst long, w long")
    before = spark.createDataFrame([(1, far), (2, far), (far, 5)], "record_id long, cluster_id long")
    found = solvers.solve_pieces(pieces, edges, lambda g, old: dict(old), before)
    assert rows(found) == [(1, far), (2, far), (3, 3), (7, 7), (8, 8), (far, far)]
    assert "FlatMapGroupsInArrow [share" in _plan(found)
    named = solvers.solve_pieces(pieces, edges, solvers.exact(), before)
    assert rows(named) == [(1, 1), (2, 1), (3, 3), (7, 7), (8, 7), (far, far)]


def test_runs_share_graphs_and_batch_results():
    """The batch result of a moment is made once for all runs, and each run's rows are those it has alone."""
    nodes = [(k, k, 0 if k < 5 else 2, 3 if k == 1 else None, k // 3) for k in range(8)]
    edges = [(a, b, 600_000 + 50_000 * (a + b) % 400_000) for a in range(8) for b in range(a) if (a + b) % 3 < 2]
    calls = []

    def solver(g, start):
        calls.append(len(g.nodes))
        return local.cautious(g)

    runs = [replay.Run(m, k) for m in ("naive", "greedy") for k in ("cont", "reset")]
    together = list(replay.histories(nodes, edges, 4, runs, solver))
    assert len(calls) == 3  # neither method asks the solver itself
    quiet = lambda row: {c: v for c, v in row.items() if c != "secs"}
    for k, run in enumerate(runs):
        alone = replay.history(nodes, edges, 4, run.name, run.mode, solver)
        assert [quiet(r) for r in alone] == [quiet(r) for j, r in together if j == k]


def test_replay_holds_a_component_once(spark, monkeypatch):
    """Rows aren't repeated for each method and mode: a group is a share of the components with all runs."""
    plans, cut = [], replay.cut

    def watched(df, name="cut", *more):
        if name == "replay-log":
            plans.append(_plan(df))
        return cut(df, name, *more)

    monkeypatch.setattr(replay, "cut", watched)
    spans = spark.createDataFrame([(0, k, k, 0 if k < 3 else 1, None, k % 2) for k in range(6)], "setting int, record_id long, version long, enters int, leaves int, gold_id long")
    edges = spark.createDataFrame([(0, 0, 3, 900_000), (0, 1, 4, 900_000)], "setting int, src long, dst long, w long")
    log = replay.replay(spans, edges, 2, modes=("cont", "reset"))
    assert log.count() == 2 * 2 * len(replay.METHODS)
    assert "FlatMapGroupsInArrow [share" in plans[0] and "explode" not in plans[0]
