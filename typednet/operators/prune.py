"""Local-neighbour pruning: a vertex without a neighbour in every neighbouring role is in no match."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..network import RoleNetwork, checkpointed


@dataclass
class PruneReport:
    rounds: int = 0
    edges: list[dict[tuple[str, str], int]] = field(default_factory=list)


def violators(rn: RoleNetwork) -> DataFrame:
    """(role, vid as string): vertices that lack a neighbour in some neighbouring role."""
    out = []
    for role in rn.pattern.roles:
        every = reduce(DataFrame.union, [df.select(role) for pair, df in rn.lists.items() if role in pair]).distinct()
        out.append(every.join(rn.vertices(role), role, "left_anti").select(F.lit(role).alias("role"), F.col(role).cast("string").alias("vid")))
    return reduce(DataFrame.union, out)


def _counts(rn: RoleNetwork) -> dict[tuple[str, str], int]:
    """Sizes of all lists by one job: as many rows as pattern edges."""
    rows = reduce(DataFrame.union, [df.select(F.lit(i).alias("i")) for i, df in enumerate(rn.lists.values())]).groupBy("i").count().collect()
    found = {r["i"]: r["count"] for r in rows}
    return {pair: found.get(i, 0) for i, pair in enumerate(rn.lists)}


def sweep(rn: RoleNetwork, order: list[str]) -> RoleNetwork:
    """Reduce the lists of each role in turn by the vertices that all its lists have."""
    lists = dict(rn.lists)
    for role in order:
        keep = RoleNetwork(rn.pattern, lists).vertices(role)
        for pair in lists:
            if role in pair:
                lists[pair] = lists[pair].join(keep, role, "left_semi").select(*pair)
    return rn.replace_lists(lists)


def preprune(rn: RoleNetwork, max_rounds: int | None = None) -> tuple[RoleNetwork, PruneReport]:
    """Prune to the fixpoint, or for so many rounds.

    Acyclic patterns: one sweep from the leaves to a root and one back reduce fully, without counting.
    Others: rounds of sweeps with a checkpoint each, until no list shrinks.
    """
    dist = rn.pattern.distances(rn.pattern.roles[0])
    inwards = sorted(rn.pattern.roles, key=lambda r: -dist[r])
    if rn.pattern.acyclic():
        out = sweep(sweep(rn, inwards), inwards[::-1])
        return out.replace_lists({p: checkpointed(df) for p, df in out.lists.items()}), PruneReport(1)
    report, before = PruneReport(), None
    while True:
        rn = sweep(rn, inwards)
        rn = rn.replace_lists({p: checkpointed(df) for p, df in rn.lists.items()})
        now = _counts(rn)
        report.rounds += 1
        report.edges.append(now)
        if now == before or report.rounds == max_rounds:
            return rn, report
        before = now
