"""Graph clustering on one small graph in a worker: exact search, batch solvers, and the local-change methods.

A graph is a list of nodes and a dict of neighbour weights in millionths; absent pairs weigh 0. A clustering
is a dict from node to label, and every function names clusters by their smallest node in what it returns.
"""

from __future__ import annotations

from collections import deque
from dataclasses import dataclass, field

from ..schema import UNIT


class Graph:
    def __init__(self, nodes, edges=()):
        self.nodes = sorted(set(nodes))
        self.nbrs: dict[int, dict[int, int]] = {v: {} for v in self.nodes}
        for a, b, w in edges:
            if a != b and a in self.nbrs and b in self.nbrs:
                self.nbrs[a][b] = self.nbrs[b][a] = int(w)

    def weight(self, a, b) -> int:
        return self.nbrs[a].get(b, 0)

    def within(self, keep) -> Graph:
        keep = set(keep)
        return Graph(keep, ((a, b, w) for a in keep if a in self.nbrs for b, w in self.nbrs[a].items() if a < b and b in keep))

    def pieces(self) -> list[list[int]]:
        seen, out = set(), []
        for v in self.nodes:
            if v not in seen:
                seen.add(v)
                stack, piece = [v], []
                while stack:
                    x = stack.pop()
                    piece.append(x)
                    for y in self.nbrs[x]:
                        if y not in seen:
                            seen.add(y)
                            stack.append(y)
                out.append(sorted(piece))
        return out

    def edges(self):
        return [(a, b, w) for a in self.nodes for b, w in self.nbrs[a].items() if a < b]


def clusters_of(label: dict) -> list[list[int]]:
    groups: dict = {}
    for v in sorted(label):
        groups.setdefault(label[v], []).append(v)
    return sorted(groups.values())


def named(clusters) -> dict[int, int]:
    return {v: min(c) for c in clusters for v in c}


def canonical(label: dict) -> dict[int, int]:
    return named(clusters_of(label))


# --- objectives -------------------------------------------------------------------------------------------


def cc_value(g: Graph, label: dict) -> int:
    """The penalty in millionths."""
    sizes: dict = {}
    for v in g.nodes:
        sizes[label[v]] = sizes.get(label[v], 0) + 1
    out = sum(n * (n - 1) // 2 for n in sizes.values()) * UNIT
    for a, b, w in g.edges():
        out += -w if label[a] == label[b] else w
    return out


def db_value(g: Graph, label: dict, alpha: float = 0.2, beta: float = 0.1) -> float:
    groups = clusters_of({v: label[v] for v in g.nodes})
    if not groups:
        return 0.0
    of = {v: k for k, c in enumerate(groups) for v in c}
    inside, across = [0] * len(groups), {}
    for a, b, w in g.edges():
        i, j = sorted((of[a], of[b]))
        if i == j:
            inside[i] += w
        else:
            across[i, j] = across.get((i, j), 0) + w
    d = [0.0 if len(c) == 1 else 1 - inside[k] / UNIT / (len(c) * (len(c) - 1) / 2) for k, c in enumerate(groups)]
    if len(groups) == 1:
        return (d[0] + alpha) / (1 + beta)
    order = sorted(range(len(groups)), key=lambda k: -d[k])
    m = [(d[k] + d[order[0] if order[0] != k else order[1]] + alpha) / (1 + beta) for k in range(len(groups))]
    for (i, j), w in across.items():
        far = 1 - w / UNIT / (len(groups[i]) * len(groups[j])) + beta
        value = (d[i] + d[j] + alpha) / far if far > 0 else float("inf")
        m[i], m[j] = max(m[i], value), max(m[j], value)
    return sum(m) / len(m)


def value_of(g: Graph, label: dict, objective: str = "cc", **params) -> float:
    return cc_value(g, label) if objective == "cc" else db_value(g, label, **params)


# --- batch solvers ----------------------------------------------------------------------------------------


def _growth_strings(n: int):
    string = [0] * n

    def extend(i: int, top: int):
        if i == n:
            yield string
            return
        for k in range(top + 2):
            string[i] = k
            yield from extend(i + 1, max(top, k))

    if n:
        yield from extend(1, 0)


def exact(g: Graph, objective: str = "cc", previous: dict | None = None, **params) -> dict[int, int]:
    """The best partition; of equally good ones ``previous``, else the first in restricted-growth order.

    Connected pieces are solved one by one for the penalty (it is a sum over pairs), with costs added node by
    node and branches that can't win cut; the index is evaluated on every partition of the whole graph.
    """
    if objective != "cc":
        best, found = None, None
        for string in _growth_strings(len(g.nodes)):
            label = dict(zip(g.nodes, string))
            value = db_value(g, label, **params)
            if best is None or value < best - 1e-12:
                best, found = value, label
        if previous and found and set(previous) >= set(g.nodes) and db_value(g, previous, **params) <= best + 1e-12:
            found = {v: previous[v] for v in g.nodes}
        return canonical(found or {})
    out: dict[int, int] = {}
    for piece in g.pieces():
        part = g.within(piece)
        bound = cc_value(part, {v: 0 for v in piece})
        bound = min(bound, cc_value(part, {v: v for v in piece}))
        known = {v: previous[v] for v in piece} if previous and all(v in previous for v in piece) else None
        if known:
            bound = min(bound, cc_value(part, known))
        best = [bound + 1, None]
        groups: list[list[int]] = []

        def place(i: int, cost: int):
            if cost >= best[0]:
                return
            if i == len(piece):
                best[:] = [cost, [list(c) for c in groups]]
                return
            v = piece[i]
            links = [sum(part.weight(v, u) for u in c) for c in groups]
            whole = sum(links)
            for k, c in enumerate(groups):
                extra = len(c) * UNIT - links[k] + whole - links[k]
                c.append(v)
                place(i + 1, cost + extra)
                c.pop()
            groups.append([v])
            place(i + 1, cost + whole)
            groups.pop()

        place(0, 0)
        if known and cc_value(part, known) <= best[0]:
            out.update(canonical(known))
        else:
            out.update(named(best[1]))
    return out


def cautious(g: Graph, delta: float = 0.1, cut: float = 0.5) -> dict[int, int]:
    """Cautious agreement clustering on weights rounded at ``cut``; pivots by ascending node."""
    positive = {v: {u for u, w in g.nbrs[v].items() if w >= cut * UNIT} | {v} for v in g.nodes}
    left = set(g.nodes)

    def good(x, group: set, share: float) -> bool:
        inside = len(positive[x] & group)
        outside = len(positive[x] & left) - inside
        return inside >= (1 - share) * len(group) and outside <= share * len(group)

    out, moved = [], True
    while moved and left:
        moved = False
        for pivot in sorted(left):
            if pivot not in left:
                continue
            group = positive[pivot] & left
            while True:
                bad = next((x for x in sorted(group) if not good(x, group, 3 * delta)), None)
                if bad is None:
                    break
                group = group - {bad}
            if not group:
                continue
            near = set().union(*(positive[x] for x in group)) & left
            group = group | {y for y in sorted(near - group) if good(y, group, 7 * delta)}
            out.append(sorted(group))
            left -= group
            moved = True
    return named(out + [[v] for v in sorted(left)])


def pivot(g: Graph, priority, cut: float = 0.5) -> dict[int, int]:
    """Pivot clustering: nodes by ascending priority take their unclustered positive neighbours."""
    label: dict[int, int] = {}
    for v in sorted(g.nodes, key=lambda x: (priority(x), x)):
        if v not in label:
            label[v] = v
            for u, w in g.nbrs[v].items():
                if w >= cut * UNIT and u not in label:
                    label[u] = v
    return canonical(label)


def hill_climb_db(g: Graph, alpha: float = 0.2, beta: float = 0.1, start: dict | None = None, max_iter: int = 1000) -> dict[int, int]:
    """From ``start`` (singletons by default) the best merge, split-out or move, again and again, while the index falls."""
    label = dict(start) if start else {v: v for v in g.nodes}
    now = db_value(g, label, alpha, beta)
    for _ in range(max_iter):
        groups = clusters_of(label)
        of = {v: k for k, c in enumerate(groups) for v in c}
        linked = {tuple(sorted((of[a], of[b]))) for a, b, _ in g.edges() if of[a] != of[b]}
        steps = [{v: min(groups[i] + groups[j]) for v in groups[i] + groups[j]} for i, j in sorted(linked)]
        fresh = max(g.nodes, default=0) + 1
        steps += [{v: fresh + v} for c in groups if len(c) > 1 for v in c]
        steps += [{v: label[u]} for v in g.nodes for u in sorted({min(groups[of[x]]) for x in g.nbrs[v] if of[x] != of[v]})]
        best, chosen = now - 1e-12, None
        for step in steps:
            value = db_value(g, label | step, alpha, beta)
            if value < best:
                best, chosen = value, step
        if chosen is None:
            break
        label, now = canonical(label | chosen), best
    return canonical(label)


def agglomerative(g: Graph, link: str = "single", cut: int = 0) -> dict[int, int]:
    """Merge the closest pair of clusters while their single or average similarity is ``cut`` or more."""
    groups = {v: [v] for v in g.nodes}
    between: dict[tuple[int, int], list[int]] = {(a, b): [w, w] for a, b, w in g.edges()}  # sum, best
    while True:
        def score(pair):
            total, best = between[pair]
            return best if link == "single" else total / (len(groups[pair[0]]) * len(groups[pair[1]]))

        pair = max(between, key=lambda p: (score(p), -p[0], -p[1]), default=None)
        if pair is None or score(pair) < max(cut, 1):
            return named(groups.values())
        a, b = pair
        del between[pair]
        groups[a] = sorted(groups[a] + groups.pop(b))
        for other in list(groups):
            old = between.pop((min(b, other), max(b, other)), None) if other != a else None
            if old:
                key = (min(a, other), max(a, other))
                have = between.get(key, [0, 0])
                between[key] = [have[0] + old[0], max(have[1], old[1])]


# --- local changes ----------------------------------------------------------------------------------------


@dataclass
class Work:
    """What a run of the local-change method did: a trace and counters."""

    trace: list[tuple] = field(default_factory=list)
    merges_examined: int = 0
    merges_done: int = 0
    splits_examined: int = 0
    splits_done: int = 0
    moves_examined: int = 0
    moves_done: int = 0
    nodes_touched: list[int] = field(default_factory=list)
    rounds: int = 0


class Greedy:
    """Merge, split and move on single clusters from a work queue, until the queue is empty.

    Under the penalty ('cc') the decision rules need sums of weights between a node and a cluster only; under
    the index ('db') each proposal is judged by its value. ``ops`` is the order in which operations are tried,
    or a part of them. Zero-gain moves are made only with ``allow_ties``, and each node makes one such move
    at most, so a run always ends.
    """

    def __init__(self, g: Graph, label: dict, objective: str = "cc", ops=("merge", "split", "move"), allow_ties: bool = False, rule: str = "corr", alpha: float = 0.2, beta: float = 0.1):
        self.g, self.objective, self.ops, self.ties, self.rule = g, objective, tuple(ops), allow_ties, rule
        self.params = {"alpha": alpha, "beta": beta}
        self.members: dict[int, set] = {}
        self.of: dict[int, int] = {}
        self.fresh = 0
        for c in clusters_of({v: label[v] for v in g.nodes}):
            self._make(set(c))
        self.queue: deque[int] = deque()  # may hold clusters that are gone; those in ``waiting`` count
        self.waiting: set[int] = set()
        self.tied: set = set()  # nodes that made their one zero-gain move
        self.work = Work()

    def _make(self, nodes: set) -> int:
        self.fresh += 1
        self.members[self.fresh] = nodes
        for v in nodes:
            self.of[v] = self.fresh
        return self.fresh

    def _push(self, c: int) -> None:
        if c in self.members and c not in self.waiting:
            self.waiting.add(c)
            self.queue.append(c)

    def _drop(self, c: int) -> None:
        self.waiting.discard(c)

    def labels(self) -> dict[int, int]:
        return named(self.members.values())

    def to(self, v, c: int) -> int:
        inside = self.members[c]
        return sum(w for u, w in self.g.nbrs[v].items() if u in inside)

    def linked(self, c: int) -> dict[int, int]:
        out: dict[int, int] = {}
        for v in self.members[c]:
            for u, w in self.g.nbrs[v].items():
                if self.of[u] != c:
                    out[self.of[u]] = out.get(self.of[u], 0) + w
        return out

    def _value(self, change: dict) -> float:
        return value_of(self.g, self.of | change, self.objective, **({} if self.objective == "cc" else self.params))

    def _by_name(self, cs) -> list[int]:
        return sorted(cs, key=lambda c: min(self.members[c]))

    def merge(self, c: int) -> bool:
        near = self.linked(c)
        best, chosen = (0, None)
        now = None if self.objective == "cc" else self._value({})
        for other in self._by_name(near):
            self.work.merges_examined += 1
            if self.objective == "cc":
                gain = 2 * near[other] - len(self.members[c]) * len(self.members[other]) * UNIT
            else:
                gain = now - self._value({v: c for v in self.members[other]})
            if gain > best + (0 if self.objective == "cc" else 1e-12):
                best, chosen = gain, other
        if chosen is None:
            return False
        self.work.merges_done += 1
        self._note("merge", c, chosen, (), near[chosen], (len(self.members[c]), len(self.members[chosen])))
        both = self.members.pop(c) | self.members.pop(chosen)
        self._drop(chosen)
        self._push(self._make(both))
        return True

    def split(self, c: int) -> bool:
        nodes = self.members[c]
        if len(nodes) < 2:
            return False
        self.work.splits_examined += 1
        inside = {v: self.to(v, c) for v in nodes}
        out: set = set()
        if self.objective == "cc" and self.rule == "corr":
            seed = min(nodes, key=lambda v: (inside[v], v))
            if 2 * inside[seed] >= (len(nodes) - 1) * UNIT:
                return False
            apart = dict(inside)
            x = seed
            while x is not None:
                out.add(x)
                apart.pop(x)
                for u, w in self.g.nbrs[x].items():
                    if u in apart:
                        apart[u] -= 2 * w  # p_C falls by w and p_C' grows by w
                stay = len(nodes) - len(out)
                x = min(apart, key=lambda v: (apart[v], v), default=None)
                if x is None or stay <= 1 or not 2 * apart[x] < (stay - len(out) - 1) * UNIT:
                    x = None
        else:
            fresh = self.fresh + 1
            now = self._value({})
            while len(out) < len(nodes) - 1:
                better = [(self._value({u: fresh for u in out | {v}}), v) for v in sorted(nodes - out)]
                value, v = min(better)
                if not value < now - (0 if self.objective == "cc" else 1e-12):
                    break
                out.add(v)
                now = value
            if not out:
                return False
        self.work.splits_done += 1
        between = sum(w for v in out for u, w in self.g.nbrs[v].items() if u in nodes and u not in out)
        self._note("split", c, None, out, between, (len(nodes) - len(out), len(out)))
        rest = self.members.pop(c) - out
        for part in (rest, out):
            k = self._make(set(part))
            if self.linked(k):
                self._push(k)
        return True

    def move(self, c: int) -> bool:
        near = self.linked(c)
        for other in self._by_name(near):
            self.work.moves_examined += 1
            moved, gain, sizes = [], 0, (len(self.members[c]), len(self.members[other]))
            while (step := self._best_move(c, other)) is not None:
                v, a, b, cost = step
                gain -= cost
                self.members[a].discard(v)
                self.members[b].add(v)
                self.of[v] = b
                moved.append(v)
            if moved:
                self.work.moves_done += 1
                self._note("move", c, other, moved, near[other], sizes, gain)
                self._drop(other)
                parts = [self.members.pop(k) for k in (c, other)]
                for part in parts:
                    if part:
                        self._push(self._make(part))
                return True
        return False

    def _best_move(self, c: int, other: int):
        now = None if self.objective == "cc" else self._value({})
        for a, b, ties in ((c, other, self.ties), (other, c, False)):
            best = None
            for v in sorted(self.members[a]):
                toward = self.to(v, b)
                if not toward:
                    continue
                if self.objective == "cc":
                    cost = 2 * (self.to(v, a) - toward) - (len(self.members[a]) - len(self.members[b]) - 1) * UNIT
                else:
                    cost = self._value({v: b}) - now + 1e-12
                if best is None or cost < best[0]:
                    best = (cost, v)
            if best and best[0] < 0:
                return best[1], a, b, best[0]
            if best and ties and best[0] == 0 and best[1] not in self.tied:
                self.tied.add(best[1])
                return best[1], a, b, 0
        return None

    def _note(self, op: str, c: int, other: int | None, nodes, between: int, sizes: tuple[int, int], gain: float | None = None) -> None:
        """A trace row with its evidence: the weight between both sides, their sizes, and how much the penalty falls.

        Under the index the gain is that of moves only; merges and splits are judged there by the index itself.
        """
        if gain is None:
            pairs = sizes[0] * sizes[1] * UNIT
            gain = 2 * between - pairs if op == "merge" else pairs - 2 * between
        name = lambda k: min(self.members[k]) if k and self.members.get(k) else None
        self.work.trace.append((self.work.rounds, op, name(c), name(other), sorted(nodes), between, *sizes, gain))

    def run(self, start: list[int], limit: int = 10_000_000) -> dict[int, int]:
        """Examine the clusters of the ``start`` nodes, and what changes, first in first out."""
        for v in start:
            if v in self.of:
                self._push(self.of[v])
        while self.waiting and self.work.rounds < limit:
            c = self.queue.popleft()
            if c not in self.waiting:
                continue
            self.waiting.discard(c)
            self.work.rounds += 1
            self.work.nodes_touched += sorted(self.members[c])
            for op in self.ops:
                if getattr(self, op)(c):
                    break
            else:
                self.work.trace.append((self.work.rounds, "none", min(self.members[c]), None, [], 0, len(self.members[c]), 0, 0))
        return self.labels()


def greedy(g: Graph, label: dict, start: list[int], **params) -> tuple[dict[int, int], Work]:
    engine = Greedy(g, label, **params)
    return engine.run(start), engine.work


def naive(g: Graph, label: dict, inserted: list[int], objective: str = "cc", order=None, least_average: int | None = None, **params) -> dict[int, int]:
    """Merge-only: each inserted node joins the cluster it gains most from, or opens one.

    With ``least_average`` it joins the cluster of the highest average similarity of at least that instead.
    Nodes come in ascending order, or in the order given; earlier ones of the batch are seen by later ones.
    """
    label = {v: c for v, c in label.items() if v in g.nbrs and v not in set(inserted)}
    members: dict[int, set] = {}
    for v, c in label.items():
        members.setdefault(c, set()).add(v)
    for v in order or sorted(inserted):
        near: dict[int, int] = {}
        for u, w in g.nbrs[v].items():
            if u in label:
                near[label[u]] = near.get(label[u], 0) + w
        best, chosen = None, None
        for c in sorted(near, key=lambda k: min(members[k])):
            if least_average is not None:
                score = near[c] / len(members[c]) if near[c] >= least_average * len(members[c]) else None
            elif objective == "cc":
                score = 2 * near[c] - len(members[c]) * UNIT
                score = score if score > 0 else None
            else:
                part = g.within(label.keys() | {v})
                score = db_value(part, {**label, v: -1 - v}, **params) - db_value(part, {**label, v: c}, **params)
                score = score if score > 1e-12 else None
            if score is not None and (best is None or score > best):
                best, chosen = score, c
        if chosen is None:
            chosen = -1 - v
            members[chosen] = set()
        label[v] = chosen
        members[chosen].add(v)
    return canonical(label)


def iterative(g: Graph, label: dict, scope: list[set], solver, limit: int | None = None, halo: int = 0) -> tuple[dict[int, int], dict]:
    """Solve pieces and widen them where clusters changed; ``scope`` holds the first pieces as node sets."""
    label = canonical(label)
    queue = [frozenset(p) for p in scope if p]
    seen = set(queue)
    touched, rounds = [], 0

    def members(c):
        return {v for v in label if label[v] == c}

    def around(nodes: set) -> set:
        near = {label[u] for v in nodes for u in g.nbrs[v]}
        return set(nodes).union(*(members(c) for c in near))

    while queue and (limit is None or rounds < limit):
        rounds += 1
        piece = set(queue.pop(0))
        for _ in range(halo):
            piece = around(piece)
        touched += sorted(piece)
        before = {frozenset(c) for c in clusters_of({v: label[v] for v in piece})}
        found = solver(g.within(piece), {v: label[v] for v in piece})
        label.update(found)
        for c in clusters_of(found):
            if frozenset(c) not in before:
                wider = around(set(c))
                if frozenset(wider) in seen:
                    continue
                hit = True
                while hit:
                    hit = False
                    for other in list(queue):
                        near = wider | {u for v in wider for u in g.nbrs[v]}
                        if near & other:
                            queue.remove(other)
                            wider |= other
                            hit = True
                seen.add(frozenset(wider))
                queue.append(frozenset(wider))
    return canonical(label), {"rounds": rounds, "touched": touched}
