"""Schemas of the engine's tables. Weights are integers in millionths: sums don't depend on their order."""

from __future__ import annotations

from dataclasses import dataclass, field

UNIT = 1_000_000

EDGES = "src long, dst long, w long"
ASSIGN = "record_id long, cluster_id long"
POSTINGS = "key string, record_id long, mark string"
DELTA_GRAPH = "kind string, src long, dst long, w_old long, w_new long"
OPLOG = "round int, op string, cluster_id long, partner long, nodes array<long>, gain long"


@dataclass(frozen=True)
class LinkSpec:
    """How records of a source are linked; everything is declared, nothing inferred.

    ``blockers`` make (key, record_id) rows from records; ``similarity`` adds a weight in millionths, column
    ``w``, to rows with the columns of two records under the prefixes ``a_`` and ``b_``; edges under ``theta``
    (also in millionths) are left out. ``candidates(index, delta_ids)`` makes pairs from the index; by default all
    pairs of a block. ``links(sets)``, if given, makes the edges (src, dst, w) at once from ``sets(records)``, which are
    (record_id, keys) rows, or from those gathered from the index. ``links(sets, fresh)`` makes those with a record of ``fresh``.
    """

    id_col: str
    fields: tuple[str, ...]
    blockers: tuple = ()
    similarity: object = None
    theta: int = 800_000
    max_block: int | None = None
    candidates: object = None
    sets: object = None
    links: object = None
    params: dict = field(default_factory=dict)
