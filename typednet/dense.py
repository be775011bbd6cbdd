"""Cohesive subgraphs: vertices kept while many matches run through each of them."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .network import TypedNetwork, checkpointed
from .pattern import RolePattern
from .similarity import avg_similarity, pair_counts, score_pairs


def memberships(matches: DataFrame, roles: list[str]) -> DataFrame:
    """(match, role, vid) of the given roles."""
    keyed = matches.select(*roles, F.xxhash64(*matches.columns).alias("match"))
    return keyed.select("match", F.explode(F.array(*[F.struct(F.lit(r.rsplit("_", 1)[0]).alias("vtype"), F.col(r).cast("string").alias("vid")) for r in roles])).alias("x")).select("match", "x.vtype", "x.vid").distinct()


def densest(matches: DataFrame, roles: list[str] | None = None, eps: float = 0.1, max_rounds: int = 200) -> tuple[DataFrame, list[tuple[int, int, float]]]:
    """The densest state (matches inside / vertices) of a batch peel, and the density of every round.

    Each round drops the vertices with at most (1 + eps) * h * density matches, h vertices per match, and the matches
    through them; rounds are logarithmic in the vertices.
    """
    roles = roles or matches.columns
    live = checkpointed(memberships(matches, roles))
    best, best_density, history = live.select("vtype", "vid").distinct(), -1.0, []
    for _ in range(max_rounds):
        counts = checkpointed(live.groupBy("vtype", "vid").agg(F.count("*").alias("c")))
        n, total = counts.agg(F.count("*"), F.sum("c")).first()
        if not n:
            break
        m = live.select("match").distinct().count()
        density = m / n
        history.append((n, m, density))
        if density > best_density:
            best, best_density = counts.select("vtype", "vid"), density
        h = total / m
        gone = counts.where(F.col("c") <= (1 + eps) * h * density).select("vtype", "vid")
        dead = live.join(gone, ["vtype", "vid"], "left_semi").select("match").distinct()
        live = checkpointed(live.join(dead, "match", "left_anti"))
    return best, history


def case_study(net: TypedNetwork, patterns: dict[str, tuple[RolePattern, str, str]], order=None) -> DataFrame:
    """(pattern, members, judged_by, avg_score): the dense group of each pattern, judged by every pattern's scores."""
    from .methods.search import role_network, run

    groups, scores = {}, {}
    for name, (p, x, y) in patterns.items():
        matches = checkpointed(run(role_network(net, p), "ordered", (order or {}).get(name)))
        scores[name] = checkpointed(score_pairs(pair_counts(matches, x, y)).select(F.col("x").cast("string"), F.col("y").cast("string"), "score"))
        groups[name] = densest(matches.where(F.col(x) != F.col(y)), [x, y])[0].select("vid").distinct()
    rows = [avg_similarity(g, s).select(F.lit(a).alias("pattern"), "members", F.lit(b).alias("judged_by"), "avg_score") for a, g in groups.items() for b, s in scores.items()]
    return reduce(DataFrame.union, rows)
