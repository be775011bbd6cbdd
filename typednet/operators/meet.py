"""Counts of matches by parts that meet: the pattern falls apart at its middle roles, each part is searched alone.

Nothing that the answer does not hold is enumerated: a part's rows are counted by its kept roles and the
middle roles it touches, and the counts are multiplied where the parts meet.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..network import RoleNetwork
from ..pattern import RolePattern


def parts_at(pattern: RolePattern, middle: list[str]) -> list[list[str]]:
    """The sets of roles that stay connected without the middle, in the pattern's order of roles."""
    out, seen = [], set(middle)
    for role in pattern.roles:
        if role in seen:
            continue
        part, todo = {role}, [role]
        while todo:
            for x in pattern.neighbours(todo.pop()):
                if x not in part and x not in middle:
                    part.add(x)
                    todo.append(x)
        seen |= part
        out.append([r for r in pattern.roles if r in part])
    return out


def part_network(rn: RoleNetwork, part: list[str]) -> RoleNetwork:
    """A part with the middle roles it touches: all edges that have an end in the part."""
    edges = tuple(e for e in rn.pattern.edges if e.a in part or e.b in part)
    roles = {r for e in edges for r in (e.a, e.b)}
    return RoleNetwork(RolePattern(edges, tuple(r for r in rn.pattern.roles if r in roles)), {p: df for p, df in rn.lists.items() if set(p) & set(part)})


def _order(part: list[str], net: RoleNetwork) -> list[str]:
    """The part's most linked role first, so that rows carry its own short lists."""
    out = [max(part, key=lambda r: (len(net.pattern.neighbours(r)), -part.index(r)))]
    while len(out) < len(net.pattern.roles):
        near = [r for r in net.pattern.roles if r not in out and set(net.pattern.neighbours(r)) & set(out)]
        out.append(min(near, key=lambda r: (r not in part, net.pattern.roles.index(r))))
    return out


def meet_counts(rn: RoleNetwork, middle: list[str], keep: list[str], method: str, **options) -> DataFrame:
    """(kept roles, n): matches per binding of the kept roles; every part is searched by `method`."""
    from ..methods.search import run

    whole, n = None, F.lit(1).cast("long")
    for i, part in enumerate(parts_at(rn.pattern, middle)):
        net = part_network(rn, part)
        inside = [r for r in net.pattern.roles if r in keep or r in middle]
        rows = run(net, method, _order(part, net), **options)
        if set(inside) == set(net.pattern.roles):
            rows = rows.select(*inside, F.lit(1).cast("long").alias(f"__n{i}"))
        else:
            rows = rows.groupBy(*inside).agg(F.count("*").alias(f"__n{i}"))
        n = n * F.col(f"__n{i}")
        whole = rows if whole is None else whole.join(rows, [r for r in inside if r in middle and r in whole.columns])
    for pair, df in rn.lists.items():
        if set(pair) <= set(middle):
            whole = whole.join(df, list(pair), "left_semi")
    return whole.groupBy(*keep).agg(F.sum(n).alias("n")) if keep else whole.agg(F.coalesce(F.sum(n), F.lit(0)).alias("n"))


def twin_counts(rn: RoleNetwork, middle: list[str], ends: tuple[str, str], method: str, **options) -> DataFrame:
    """(x, y, n) for a pattern of two equal parts with one kept role each: one part is searched and meets itself.

    A row of the part always meets itself: these pairs (x, x) are counted before the shuffle to the middle.
    The others need different rows at one place, so the part goes to the places of its first middle role
    with the other middle roles as a list.
    """
    from ..methods.search import run

    part = next(p for p in parts_at(rn.pattern, middle) if ends[0] in p)
    net = part_network(rn, part)
    x, (first, *rest) = ends[0], sorted(middle, key=rn.pattern.roles.index)
    hub = _order(part, net)
    rows = run(net, method, hub, **options)
    own = rows.groupBy(F.col(x).alias("x")).agg(F.count("*").alias("n"))
    lists = rows.groupBy(hub[0], *(r for r in part if r != hub[0]), first).agg(F.collect_list(F.struct(*rest)).alias("__rest")).select(first, x, "__rest")
    # rows of one place, one middle role by one: no further shuffle, hash of the first role is finer than needed
    spots = lists.repartition(first).select(first, x, F.explode("__rest").alias("__at"))
    marked = spots.groupBy(first, "__at", x).agg(F.count("*").alias("c"))
    here = marked.groupBy(first, "__at").agg(F.collect_list(F.struct(F.col(x).alias("v"), "c")).alias("all"))
    here = here.where((F.size("all") > 1) | (F.col("all")[0]["c"] > 1))
    pairs = here.select("all", F.explode("all").alias("a")).select("a", F.explode("all").alias("b"))
    met = pairs.select(F.col("a.v").alias("x"), F.col("b.v").alias("y"), (F.col("a.c") * F.col("b.c") - F.when(F.col("a.v") == F.col("b.v"), F.col("a.c")).otherwise(0)).alias("n")).where("n > 0")
    both = own.select("x", F.col("x").alias("y"), "n").unionByName(met)
    return both.groupBy("x", "y").agg(F.sum("n").alias("n"))
