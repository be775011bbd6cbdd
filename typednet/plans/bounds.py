"""Bounds on the number of matches from list, bag and star sizes, by fractional covers of the roles."""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import combinations
from math import log

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from ..network import RoleNetwork
from ..operators.bags import bag_instances, check_bags
from ..operators.prune import _counts
from ..operators.stars import star_counts
from .lp import covering


@dataclass
class Bound:
    kind: str
    log10: float
    terms: list[tuple[str, float, float, int]] = field(default_factory=list)  # item, size, alpha, y
    centres: frozenset = frozenset()

    @property
    def value(self) -> float:
        return 10.0**self.log10 if self.log10 > -np.inf else 0.0

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(self.kind, *t) for t in self.terms], "kind string, item string, size double, alpha double, y int")


def cover_bound(kind: str, roles, sizes: dict[tuple[str, ...], float]) -> Bound:
    """min sum alpha ln(size) so that each role is covered once; an empty item makes the bound 0."""
    items = list(sizes)
    if any(sizes[i] == 0 for i in items):
        return Bound(kind, -np.inf, [("+".join(i), float(sizes[i]), 0.0, 1) for i in items])
    sol = covering([log(sizes[i]) for i in items], [[1.0 if r in i else 0.0 for i in items] for r in roles])
    return Bound(kind, sol.value / log(10), [("+".join(i), float(sizes[i]), float(a), 1) for i, a in zip(items, sol.x, strict=True)])


def edge_sizes(rn: RoleNetwork) -> dict[tuple[str, str], int]:
    return _counts(rn)


def edge_bound(rn: RoleNetwork) -> Bound:
    return cover_bound("edge", rn.pattern.roles, edge_sizes(rn))


def bag_bound(rn: RoleNetwork, bags) -> Bound:
    check_bags(rn.pattern, bags)
    return cover_bound("bag", rn.pattern.roles, {tuple(b): bag_instances(rn, b).count() for b in bags})


def star_sizes(rn: RoleNetwork) -> dict[tuple[str, ...], float]:
    return {(r["centre"], *rn.pattern.neighbours(r["centre"])): r["stars"] for r in star_counts(rn).collect()}  # one row per role


def star_bound(rn: RoleNetwork, sizes=None) -> Bound:
    """All stars at once: the least bound that any choice of stars gives."""
    return cover_bound("star", rn.pattern.roles, sizes or star_sizes(rn))


def joint_bound(rn: RoleNetwork) -> Bound:
    stars = star_sizes(rn)
    both = {("edge", *p): n for p, n in edge_sizes(rn).items()} | {("star", *s): n for s, n in stars.items()}
    return cover_bound("joint", rn.pattern.roles, both)


def star_program(rn: RoleNetwork, method: str = "milp", sizes=None) -> Bound:
    """Choose centres that touch every edge and star weights under them: least bound, then fewest centres.

    milp: branch and bound on the 0/1 choices, bounded by the program over undecided and chosen centres.
    enumerate: every vertex cover, each with its own program.
    """
    p = rn.pattern
    sizes = sizes or star_sizes(rn)
    by_centre = {s[0]: s for s in sizes}

    def solve(centres) -> Bound | None:
        items = {by_centre[c]: sizes[by_centre[c]] for c in centres}
        try:
            return cover_bound("star_program", p.roles, items)
        except ValueError:
            return None

    def is_cover(centres) -> bool:
        return all(a in centres or b in centres for a, b in p.pairs())

    best: tuple[float, int, Bound, frozenset] | None = None

    def offer(centres) -> None:
        nonlocal best
        b = solve(centres)
        if b is not None and (best is None or (round(b.log10, 9), len(centres)) < (round(best[0], 9), best[1])):
            best = (b.log10, len(centres), b, frozenset(centres))

    if method == "enumerate":
        for n in range(1, len(p.roles) + 1):
            for c in combinations(p.roles, n):
                if is_cover(c):
                    offer(c)
    else:
        stack = [(frozenset(), frozenset())]
        while stack:
            yes, no = stack.pop()
            free = [r for r in p.roles if r not in yes and r not in no]
            relaxed = solve([r for r in p.roles if r not in no])
            if relaxed is None or not is_cover(set(p.roles) - no):
                continue
            if best is not None and (round(relaxed.log10, 9), len(yes)) >= (round(best[0], 9), best[1]):
                continue
            if is_cover(yes):
                offer(yes)
            if free:
                r = max(free, key=lambda x: len(p.neighbours(x)))
                stack += [(yes, no | {r}), (yes | {r}, no)]
    _, _, bound, centres = best
    chosen = {"+".join(by_centre[c]) for c in centres}
    bound.terms = [(i, s, a, int(i in chosen)) for i, s, a, _ in bound.terms]
    bound.centres = centres
    return bound


def finner_gap(rn: RoleNetwork, role: str, alpha: dict[str, float]) -> tuple[float, float]:
    """Both sides of the generalised Hoelder inequality for one step: prefixes are the bound neighbours of `role`.

    Left: matches of the star around role, summed over its leaves' combinations; right: product over leaves
    of (sum over role vertices of degree^(1/alpha))^alpha, for weights that sum to at least 1.
    """
    from pyspark.sql import functions as F

    leaves = rn.pattern.neighbours(role)
    if sum(alpha[s] for s in leaves) < 1 - 1e-9:
        raise ValueError("weights must sum to at least 1")
    df, right = None, 1.0
    for i, s in enumerate(leaves):
        deg = rn.between(role, s).groupBy(role).agg(F.count("*").cast("double").alias(f"d{i}"))
        right *= deg.agg(F.sum(F.pow(f"d{i}", F.lit(1 / alpha[s])))).first()[0] ** alpha[s]
        df = deg if df is None else df.join(deg, role)
    product = F.lit(1.0)
    for i in range(len(leaves)):
        product = product * F.col(f"d{i}")
    return float(df.agg(F.sum(product)).first()[0] or 0.0), float(right)


def bound_report(rn: RoleNetwork, matches: int) -> dict[str, float]:
    return {"matches": matches, "edge": edge_bound(rn).value, "star": star_bound(rn).value, "joint": joint_bound(rn).value}
