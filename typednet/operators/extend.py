"""One level of a breadth-first search: prefixes are rows, and a step binds one more role.

Two forms. Joins: one bound neighbour proposes, the others close by equi-joins on two columns. Arrays:
every touched role carries the common neighbours of its bound neighbours; binding explodes them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..network import RoleNetwork

HUB_CAP = 10_000  # longest adjacency list that rows may carry


def join_step(prefix: DataFrame | None, rn: RoleNetwork, bound: list[str], role: str) -> DataFrame:
    near = [r for r in rn.pattern.neighbours(role) if r in bound]
    if prefix is None:
        return rn.vertices(role)
    out = prefix.join(rn.between(near[0], role), near[0])
    for other in near[1:]:
        out = out.join(rn.between(other, role), [other, role])
    return out


def list_lengths(rn: RoleNetwork) -> dict[tuple[str, str], int]:
    """Longest adjacency list of each direction: one job, two rows per pattern edge."""
    from functools import reduce

    parts, keys = [], []
    for a, b in rn.lists:
        for x, y in ((a, b), (b, a)):
            parts.append(rn.lists[(a, b)].groupBy(x).agg(F.count("*").alias("c")).agg(F.max("c").alias("c")).select(F.lit(len(keys)).alias("i"), "c"))
            keys.append((x, y))
    return {keys[r["i"]]: r["c"] or 0 for r in reduce(DataFrame.union, parts).collect()}


class ArraySearch:
    """Prefixes with candidate arrays `c_<role>` of the touched roles among `carried`."""

    def __init__(self, rn: RoleNetwork, guards: bool, carried: set[str] | None = None, lengths: dict | None = None, cap: int = HUB_CAP, first: DataFrame | None = None):
        self.rn, self.guards, self.cap, self.first = rn, guards, cap, first
        self.carried = set(rn.pattern.roles) if carried is None else carried
        self.lengths = lengths
        self.df: DataFrame | None = None
        self.entered: DataFrame | None = None
        self.bound: list[str] = []
        self.touched: dict[str, set[str]] = {}  # unbound role -> bound roles in its array

    def _fits(self, a: str, b: str) -> bool:
        return self.lengths is None or self.lengths.get((a, b), 0) <= self.cap

    def bind(self, role: str) -> DataFrame:
        rn = self.rn
        if self.df is None:
            df = rn.vertices(role) if self.first is None else self.first
        else:
            near = [r for r in rn.pattern.neighbours(role) if r in self.bound]
            inside = self.touched.pop(role, set())
            rest = [r for r in near if r not in inside]
            df = self.df
            if inside:
                df = df.withColumn(role, F.explode(f"c_{role}")).drop(f"c_{role}")
            elif rest:
                df = df.join(rn.between(rest[0], role), rest[0])
                rest = rest[1:]
            for other in rest:
                df = df.join(rn.between(other, role), [other, role])
        self.bound.append(role)
        self.entered = df  # before any cut by candidate sets that ran empty
        for s in rn.pattern.neighbours(role):
            if s in self.bound or s not in self.carried or not self._fits(role, s):
                continue
            df = df.join(rn.adjacency(role, s, f"n_{s}"), role)
            name = f"c_{s}"
            if s in self.touched:
                df = df.withColumn(name, F.array_intersect(name, f"n_{s}")).drop(f"n_{s}")
                if self.guards:
                    df = df.where(F.size(name) > 0)
                self.touched[s].add(role)
            else:
                df = df.withColumnRenamed(f"n_{s}", name)
                self.touched[s] = {role}
        self.df = df
        return df

    def prefixes(self) -> DataFrame:
        return self.df.select(*self.bound)
