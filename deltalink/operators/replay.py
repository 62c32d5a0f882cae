"""Whole sequences of increments, replayed by method in Arrow groups: one group per component of the union graph.

Under the penalty no method here looks beyond a connected component, and components of the graph of all edges
that are ever alive hold those of every moment. So a sequence of any length is one job: each group replays the
methods on its own small graph and returns what changed by increment, and sums of these rows are the measures.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schema import UNIT
from ..session import cut, ship
from . import local, solvers
from .components import connected

METHODS = ("batch", "naive", "connected", "mono_connected", "iterative", "greedy")
_SETTING = 1 << 44  # record ids are below this; a node's number is setting * 2^44 + record_id
_COUNTS = ("d_penalty", "d_hit", "d_made", "d_same", "d_ref", "n_ins", "n_del", "n_chg", "nodes", "edges", "total_nodes", "total_edges", "iterations",
           "merges_examined", "merges_done", "splits_examined", "splits_done", "moves_examined", "moves_done")
_OUT = "setting int, method string, mode string, step int, secs double, " + ", ".join(f"{c} long" for c in _COUNTS)


# --- scopes of a change on a small graph -------------------------------------------------------------------


def closure(g: local.Graph, seeds: Iterable[int]) -> set[int]:
    seen = {v for v in seeds if v in g.nbrs}
    stack = list(seen)
    while stack:
        for u in g.nbrs[stack.pop()]:
            if u not in seen:
                seen.add(u)
                stack.append(u)
    return seen


def scopes(old: local.Graph, new: local.Graph, label: dict[int, int], mode: str = "safe") -> dict[str, set[int]]:
    """What an increment touches, its monotone seeds' closure and its direct scope, as node sets of the new graph."""
    born, gone = set(new.nbrs) - set(old.nbrs), set(old.nbrs) - set(new.nbrs)
    changed = [(v, u, old.weight(v, u) if v in old.nbrs else 0, new.weight(v, u) if v in new.nbrs else 0) for v, u in _pairs(old, new)]
    touched = born | {x for v, u, _, _ in changed for x in (v, u) if x in new.nbrs}
    clusters: dict[int, set[int]] = {}
    for v, c in label.items():
        if v in new.nbrs:
            clusters.setdefault(c, set()).add(v)
    own = lambda v: label.get(v, ("new", v))
    alone = [(v, u, a, b) for v, u, a, b in changed if v not in gone and u not in gone]
    up = {x for v, u, a, b in alone if b > a and own(v) != own(u) for x in (v, u)}
    down = {x for v, u, a, b in alone if b < a and own(v) == own(u) for x in (v, u)}
    rest = set().union(*(clusters.get(label[v], set()) for v in gone if v in label))
    whole = lambda nodes: set().union(*(clusters.get(label[v], set()) for v in nodes if v in label))
    around = lambda nodes: whole({u for v in nodes if v in new.nbrs for u in new.nbrs[v]})
    shaken = whole(down) | rest
    mono = closure(new, born | up | down | rest) if mode == "safe" else closure(new, born | up | down) | rest
    direct = born | around(born) | whole(up) | shaken | (around(shaken) if mode == "safe" else set())
    return {"touched": closure(new, touched), "mono": mono, "direct": {v for v in direct if v in new.nbrs}, "born": born, "moved": {x for v, u, _, _ in alone for x in (v, u)} - born}


def _pairs(old: local.Graph, new: local.Graph):
    """The pairs (v < u) whose weight differs between both graphs."""
    for v in set(old.nbrs) | set(new.nbrs):
        a, b = old.nbrs.get(v, {}), new.nbrs.get(v, {})
        for u in a.keys() | b.keys():
            if v < u and a.get(u, 0) != b.get(u, 0):
                yield v, u


# --- one method over one component's history ---------------------------------------------------------------


def _inside(g: local.Graph, nodes: set[int]) -> int:
    return sum(1 for v in nodes for u in g.nbrs[v] if v < u and u in nodes)


def step(name: str, old: local.Graph, new: local.Graph, label: dict, changed: set[int], solver: Callable, mode: str = "safe", objective: str = "cc") -> tuple[dict, dict]:
    """The labels after one increment, and what the method did. ``changed`` are records with new values."""
    kept = {v: c for v, c in label.items() if v in new.nbrs}
    part = scopes(old, new, label, mode)
    full = {v: kept.get(v, -1 - v) for v in new.nodes}
    work = {"iterations": 1}
    if name == "batch":
        out, scope = solver(new, full), set(new.nodes)
    elif name == "naive":
        scope = part["born"] | changed
        out = local.naive(new, kept, sorted(scope), objective)
    elif name in ("connected", "mono_connected"):
        scope = part["touched"] if name == "connected" else part["mono"]
        out = local.canonical(_renamed(full, solver(new.within(scope), {v: full[v] for v in scope}))) if scope else local.canonical(full)
    elif name == "iterative":
        first = [set(p) for p in new.within(part["direct"]).pieces()] if part["direct"] else []
        out, did = local.iterative(new, full, first, solver)
        scope = set(did["touched"])
        work |= {"iterations": did["rounds"], "total_nodes": len(did["touched"])}
    elif name == "greedy":
        out, did = local.greedy(new, full, sorted(part["direct"]), objective=objective)
        scope = set(did.nodes_touched)
        work |= {"iterations": did.rounds, "total_nodes": len(did.nodes_touched)} | {c: getattr(did, c) for c in _COUNTS[13:]}
        work["total_edges"] = sum(len(new.nbrs[v]) for v in did.nodes_touched)
    else:
        raise ValueError(f"no method {name}")
    work |= {"nodes": len(scope), "edges": _inside(new, scope)}
    return out, {"total_nodes": work["nodes"], "total_edges": work["edges"]} | work


def _renamed(full: dict, found: dict) -> dict:
    """``full`` with the labels of ``found``, which are new names whatever the old ones were."""
    return {v: ("found", found[v]) if v in found else ("kept", c) for v, c in full.items()}


def _pairs_within(groups: Iterable) -> int:
    seen: dict = {}
    for k in groups:
        seen[k] = seen.get(k, 0) + 1
    return sum(n * (n - 1) // 2 for n in seen.values())


@dataclass
class Run:
    """A method in a mode: 'cont' goes on from its own result, 'reset' from the batch result of the moment before."""

    name: str
    mode: str = "cont"
    refresh_every: int | None = None
    choice: list[str] | None = None


def histories(nodes: list[tuple], edges: list[tuple], steps: int, runs: list[Run], solver: Callable, objective: str = "cc", scope_mode: str = "safe") -> Iterator[tuple[int, dict]]:
    """(number of the run, row) over increments 1 to ``steps`` on one component: what changes in the sums, and the work.

    ``nodes`` has (record, version, enters, leaves, gold), ``edges`` (version, version, weight); leaves may be None.
    The graphs and the batch result of each moment are made once for all runs.
    """
    ends = sorted({0, *(x for _, _, a, b, _ in nodes for x in (a, b) if x is not None and 0 < x <= steps)})
    gold = {r: e for r, _, _, _, e in nodes}
    old = local.Graph([])
    versions: dict[int, int] = {}
    batch: dict[int, int] = {}
    labels: list[dict[int, int]] = [{} for _ in runs]
    now = [[0] * 5 for _ in runs]
    for t in ends:
        alive = {r: v for r, v, a, b, _ in nodes if a <= t and (b is None or b > t)}
        of = {v: r for r, v in alive.items()}
        new = local.Graph(alive, ((of[a], of[b], w) for a, b, w in edges if a in of and b in of and of[a] != of[b]))
        changed = {r for r in alive if r in versions and versions[r] != alive[r]}
        base = solver(new, {v: v for v in new.nodes})
        counts = {"n_ins": len(set(alive) - set(versions)), "n_del": len(set(versions) - set(alive)), "n_chg": len(changed)}
        known = all(gold[v] is not None for v in new.nodes)

        def sums(current: dict) -> list[int]:
            same = _pairs_within((current[v], base[v]) for v in new.nodes)
            hit = _pairs_within((current[v], gold[v]) for v in new.nodes) if known else 0
            return [local.cc_value(new, current), hit, _pairs_within(current[v] for v in new.nodes), same, of_base]

        of_base = _pairs_within(base[v] for v in new.nodes)
        values_base = sums(base)
        for k, run in enumerate(runs):
            row, secs = dict(counts), 0.0
            if t == 0:
                labels[k], values = dict(base), values_base
            else:
                began = time.perf_counter()
                if run.refresh_every and t % run.refresh_every == 0:
                    labels[k], work = step("batch", old, new, labels[k], changed, solver, scope_mode, objective)
                else:
                    labels[k], work = step(run.choice[t - 1] if run.choice else run.name, old, new, batch if run.mode == "reset" else labels[k], changed, solver, scope_mode, objective)
                secs = time.perf_counter() - began
                row |= work
                values = sums(labels[k])
            row |= {c: x - y for c, x, y in zip(_COUNTS[:5], values, now[k])}
            yield k, {"step": t, "secs": secs} | row
            now[k] = values
            # Between changes, a reset run holds the batch result.
            if run.mode == "reset" and values_base != values and t < steps and t + 1 not in ends:
                yield k, {"step": t + 1, "secs": 0.0} | {c: x - y for c, x, y in zip(_COUNTS[:5], values_base, values)}
                now[k] = values_base
        old, versions, batch = new, alive, base


def history(
    nodes: list[tuple], edges: list[tuple], steps: int, name: str, mode: str, solver: Callable, objective: str = "cc",
    refresh_every: int | None = None, choice: list[str] | None = None, scope_mode: str = "safe",
) -> list[dict]:
    """The rows of :func:`histories` of a single run."""
    return [row for _, row in histories(nodes, edges, steps, [Run(name, mode, refresh_every, choice)], solver, objective, scope_mode)]


# --- all components ----------------------------------------------------------------------------------------


def replay(
    spans: DataFrame,
    edges: DataFrame,
    steps: int,
    methods: Iterable[str] = METHODS,
    modes: Iterable[str] = ("cont",),
    solver: Callable | None = None,
    objective: str = "cc",
    refresh_every: int | None = None,
    choice: list[str] | None = None,
    group_cap: int = 20_000,
) -> DataFrame:
    """The log of methods over increments: setting, method, mode, step, counts, penalty, precision, recall, f, f_batch, secs.

    ``spans`` has setting (a small int), record_id, version, enters, leaves, gold_id: a record is alive under a
    version from step ``enters`` until before ``leaves`` (null: to the end). ``edges`` has setting, src, dst (versions) and
    w. secs sums the clustering itself over all groups. f_batch is the agreement with the batch result. A
    component of more than ``group_cap`` records doesn't fit a group: then this fails, and
    :func:`deltalink.plans.pipeline.run` with the rounds engine is the way.
    """
    ship(spans.sparkSession)
    solver = solver or (lambda g, start: local.cautious(g))
    spans = cut(spans.select("setting", "record_id", "version", "enters", "leaves", "gold_id"), "replay-spans")
    number = lambda col: F.col("setting") * F.lit(_SETTING).cast("long") + F.col(col)
    version_of = spans.select(number("record_id").alias("node"), "setting", "version").distinct()
    side = lambda name, end: version_of.select("setting", F.col("version").alias(end), F.col("node").alias(name))
    placed = cut(edges.join(side("a", "src"), ["setting", "src"]).join(side("b", "dst"), ["setting", "dst"]).where("a <> b").select("setting", "src", "dst", "w", "a", "b"), "replay-edges")
    parts = cut(connected(placed, spans.select(number("record_id").alias("record_id")), src="a", dst="b"), "replay-parts")
    largest = parts.groupBy("component_id").count().agg(F.max("count")).first()[0] or 0
    if largest > group_cap:
        raise ValueError(f"a component of {largest} records is over the limit of {group_cap} of a group")
    of = parts.select(F.col("record_id").alias("a"), "component_id")
    node_rows = spans.withColumn("a", number("record_id")).join(of, "a").select("component_id", "setting", F.lit(0).alias("kind"), F.col("record_id").alias("x"), F.col("version").alias("y"), "enters", "leaves", F.col("gold_id").alias("w"))
    none = F.lit(None).cast("int")
    edge_rows = placed.join(of, "a").select("component_id", "setting", F.lit(1).alias("kind"), F.col("src").alias("x"), F.col("dst").alias("y"), none.alias("enters"), none.alias("leaves"), "w")
    rows = node_rows.unionByName(edge_rows).select("component_id", "kind", "x", "y", "enters", "leaves", "w")
    labelled = [(m, k) for m in methods for k in modes]
    runs = [Run(m.partition("+")[0], k, refresh_every if m.endswith("+refresh") else None, choice if m == "adaptive" else None) for m, k in labelled]
    kinds = {"setting": pa.int32(), "method": pa.string(), "mode": pa.string(), "step": pa.int32(), "secs": pa.float64()} | {c: pa.int64() for c in _COUNTS}

    def run(table):
        order, parts = solvers.slices(table["component_id"].to_numpy())
        columns = [table[c].combine_chunks().take(pa.array(order)) for c in ("kind", "x", "y", "enters", "leaves", "w")]
        component = table["component_id"].to_numpy()[order]
        sums: dict[tuple, dict] = {}
        for low, high in parts:
            nodes, links, once = [], [], {}
            one = lambda value: once.setdefault(value, value)  # noqa: B023, E731  a number is kept once, however many edges have it
            for kind, x, y, enters, leaves, w in zip(*[c.slice(low, high - low).to_pylist() for c in columns]):
                if kind == 0:
                    nodes.append((x, y, enters, leaves, w))
                else:
                    links.append((one(x), one(y), one(w)))
            for k, row in histories(nodes, links, steps, runs, solver, objective):
                total = sums.setdefault((int(component[low]) // _SETTING, *labelled[k], row["step"]), dict.fromkeys(("secs", *_COUNTS), 0))
                for c, v in row.items():
                    if c != "step":
                        total[c] += v
        out = [dict(zip(("setting", "method", "mode", "step"), key)) | v for key, v in sums.items()]
        return pa.table({c: pa.array([r[c] for r in out], kind) for c, kind in kinds.items()})

    # A group is a share of the components with all methods, so that small ones don't cost a call each and a large one is held once.
    changes = solvers.dealt(rows, "component_id").groupBy("share").applyInArrow(run, _OUT)
    keys = ["setting", "method", "mode", "step"]
    summed = cut(changes.groupBy(*keys).agg(F.sum("secs").alias("secs"), *[F.sum(c).alias(c) for c in _COUNTS]), "replay-log")
    return _measured(summed, spans, steps)


def _measured(summed: DataFrame, spans: DataFrame, steps: int) -> DataFrame:
    """Running sums of what changed, and the measures of them; one row per step from 1 on, changes or none."""
    grid = summed.select("setting", "method", "mode").distinct().select("*", F.explode(F.sequence(F.lit(0), F.lit(steps))).alias("step"))
    # A log has one row per run and step: a few thousand rows whatever the data.
    so_far = Window.partitionBy("setting", "method", "mode").orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    full = grid.join(summed, ["setting", "method", "mode", "step"], "left").fillna(0)
    for c in _COUNTS[:5]:
        full = full.withColumn(c[2:], F.sum(c).over(so_far))
    alive = spans.where("gold_id is not null").select("setting", "gold_id", F.explode(F.sequence("enters", F.least(F.coalesce(F.col("leaves") - 1, F.lit(steps)), F.lit(steps)))).alias("step"))
    entities = alive.groupBy("setting", "step", "gold_id").agg(F.count(F.lit(1)).alias("n")).groupBy("setting", "step").agg(F.sum(F.expr("n * (n - 1) div 2")).alias("true"))
    p = F.when(F.col("made") == 0, 1.0).otherwise(F.col("hit") / F.col("made"))
    r = F.when(F.col("true") == 0, 1.0).otherwise(F.col("hit") / F.col("true"))
    f = F.when(p + r == 0, 0.0).otherwise(2 * p * r / (p + r))
    f_batch = F.when(F.col("made") + F.col("ref") == 0, 1.0).otherwise(2 * F.col("same") / (F.col("made") + F.col("ref")))
    log = full.where("step > 0").join(entities, ["setting", "step"], "left")
    return log.select(
        "setting", "method", "mode", "step", "n_ins", "n_del", "n_chg", F.round(F.col("penalty") / UNIT, 6).alias("penalty"),
        *[F.when(F.col("true").isNotNull(), F.round(x, 6)).alias(n) for n, x in (("precision", p), ("recall", r), ("f", f))],
        F.round(f_batch, 6).alias("f_batch"), "secs", *_COUNTS[8:],
    )
