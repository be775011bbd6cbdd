"""Bags: connected groups of roles that together hold all pattern edges; their instances are tables."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame

from ..network import RoleNetwork, checkpointed
from ..pattern import RolePattern
from ..plans.order import connected_order


def star_bags(pattern: RolePattern) -> list[tuple[str, ...]]:
    bags = [tuple([r, *pattern.neighbours(r)]) for r in pattern.roles if len(pattern.neighbours(r)) > 1]
    return bags or edge_bags(pattern)


def edge_bags(pattern: RolePattern) -> list[tuple[str, ...]]:
    return [tuple(p) for p in pattern.pairs()]


def is_feasible(pattern: RolePattern, bags) -> bool:
    return all(pattern.connected(b) for b in bags) and all(any(a in bag and b in bag for bag in bags) for a, b in pattern.pairs())


def check_bags(pattern: RolePattern, bags) -> None:
    if not is_feasible(pattern, bags):
        raise ValueError("bags must be connected and hold every pattern edge")


def bag_instances(rn: RoleNetwork, bag) -> DataFrame:
    from ..methods.search import edge_guard

    sub = rn.pattern.sub(bag)  # all edges inside the bag, also those between the leaves of a star
    part = RoleNetwork(sub, {p: df for p, df in rn.lists.items() if set(p) <= set(bag)})
    return checkpointed(edge_guard(part, connected_order(sub)).select(*bag))


def feasible_bag_sets(pattern: RolePattern, widest: int = 3, most: int = 3):
    """All feasible sets of at most `most` bags of at most `widest` roles, edges filling the gaps; for small patterns."""
    if len(pattern.pairs()) > 12:
        raise ValueError("enumeration is for patterns of at most 12 edges")
    pool = [c for n in range(3, widest + 1) for c in combinations(pattern.roles, n) if pattern.connected(c)]
    for n in range(most + 1):
        for chosen in combinations(pool, n):
            rest = [tuple(p) for p in pattern.pairs() if not any(set(p) <= set(b) for b in chosen)]
            yield [*chosen, *rest]
