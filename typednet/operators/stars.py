"""Stars: a centre role with all its neighbours, kept as edge lists and never multiplied out."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..network import RoleNetwork, checkpointed


def star(rn: RoleNetwork, centre: str) -> dict[tuple[str, str], DataFrame]:
    """The lists of a star, cut to centres that have a leaf in every leaf role."""
    keep = rn.vertices(centre)
    return {p: df.join(keep, centre, "left_semi").select(*p) for p, df in rn.lists.items() if centre in p}


def complete_centres(rn: RoleNetwork, centres: set[str]) -> dict[str, DataFrame]:
    """The vertices of each centre that have a leaf in every leaf role, as small tables that several lists share."""
    return {c: checkpointed(rn.vertices(c)) for c in rn.pattern.roles if c in centres and len(rn.pattern.neighbours(c)) > 1}


def minimal_network(rn: RoleNetwork, centres: set[str], keep: dict[str, DataFrame] | None = None) -> RoleNetwork:
    """Every list cut to the edges that lie in a complete star of each of its centres, judged on the lists as given."""
    keep = complete_centres(rn, centres) if keep is None else keep
    return rn.replace_lists({p: reduce(lambda df, c: df.join(keep[c], c, "left_semi"), [c for c in p if c in keep], df).select(*p) for p, df in rn.lists.items()})


def initial_candidates(rn: RoleNetwork, role: str, centres: set[str]) -> DataFrame:
    """Vertices of a role that are in a complete star of every star holding the role."""
    sets = []
    for c in centres:
        if c == role:
            sets.append(rn.vertices(c))
        elif role in rn.pattern.neighbours(c):
            sets.append(next(df for p, df in star(rn, c).items() if role in p).select(role).distinct())
    return reduce(lambda a, b: a.join(b, role, "left_semi"), sets) if sets else rn.vertices(role)


def star_counts(rn: RoleNetwork) -> DataFrame:
    """(centre, stars double, centres long): how many stars, as sums over centres of products of degrees."""
    out = []
    for c in rn.pattern.roles:
        df = None
        for i, s in enumerate(rn.pattern.neighbours(c)):
            deg = rn.between(c, s).groupBy(c).agg(F.count("*").cast("double").alias(f"d{i}"))
            df = deg if df is None else df.join(deg, c)
        product = reduce(lambda a, b: a * b, [F.col(f"d{i}") for i in range(len(rn.pattern.neighbours(c)))])
        out.append(df.agg(F.coalesce(F.sum(product), F.lit(0.0)).alias("stars"), F.count("*").alias("centres")).select(F.lit(c).alias("centre"), "stars", "centres"))
    return reduce(DataFrame.union, out)
