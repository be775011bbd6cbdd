"""Forms of the answer: rows, long rows, edge sets, a count, existence; checks and visits of matches."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..network import RoleNetwork
from ..pattern import RolePattern


def injective_rows(matches: DataFrame, pattern: RolePattern) -> DataFrame:
    """Different roles of one type must bind different vertices."""
    for a, b in combinations(pattern.roles, 2):
        if pattern.type_of(a) == pattern.type_of(b):
            matches = matches.where(F.col(a) != F.col(b))
    return matches


def emit_as(matches: DataFrame, pattern: RolePattern, form: str) -> DataFrame:
    roles = pattern.roles
    if form == "rows":
        return matches
    if form == "long":
        keyed = matches.withColumn("match_id", F.sha2(F.to_json(F.struct(*roles)), 256))
        return keyed.select("match_id", F.explode(F.array(*[F.struct(F.lit(r).alias("role"), F.col(r).cast("string").alias("vid")) for r in roles])).alias("x")).select("match_id", "x.role", "x.vid")
    if form == "edges":
        parts = [F.struct(F.lit(e.relation).alias("relation"), F.col(e.a).cast("string").alias("src"), F.col(e.b).cast("string").alias("dst")) for e in pattern.edges]
        return matches.select(F.array(*parts).alias("edges"))
    if form == "count":
        return matches.agg(F.count("*").alias("n_matches"))
    if form == "exists":
        return matches.limit(1).agg((F.count("*") > 0).alias("found"))
    raise ValueError(f"unknown form {form}")


def verify(matches: DataFrame, rn: RoleNetwork) -> DataFrame:
    """One row: n_rows, n_valid (every edge is in the data), n_repeated."""
    valid = matches
    for (a, b), df in rn.lists.items():
        valid = valid.join(df, [a, b], "left_semi")
    total = matches.agg(F.count("*").alias("n_rows"))
    repeated = matches.groupBy(*rn.pattern.roles).count().where("count > 1").agg(F.count("*").alias("n_repeated"))
    one = F.lit(1)
    return total.withColumn("k", one).join(valid.agg(F.count("*").alias("n_valid")).withColumn("k", one), "k").join(repeated.withColumn("k", one), "k").drop("k")


def counter_table(method: str, levels: list[DataFrame]) -> DataFrame:
    """(method, depth, role, partials, dead): prefixes per depth, and those that no match continues."""
    out = []
    for depth, df in enumerate(levels, 1):
        role = df.columns[-1]
        total = df.agg(F.count("*").alias("partials"))
        if depth < len(levels):
            alive = df.join(levels[depth].select(*df.columns).distinct(), df.columns, "left_semi").agg(F.count("*").alias("alive"))
            row = total.withColumn("k", F.lit(1)).join(alive.withColumn("k", F.lit(1)), "k").select("partials", (F.col("partials") - F.col("alive")).alias("dead"))
        else:
            row = total.select("partials", F.lit(0).cast("long").alias("dead"))
        out.append(row.select(F.lit(method).alias("method"), F.lit(depth).alias("depth"), F.lit(role).alias("role"), "partials", "dead"))
    return reduce(DataFrame.union, out)


def visit(matches: DataFrame, fn) -> None:
    """Call fn(rows) once per partition."""
    matches.foreachPartition(fn)


def count_acyclic(rn: RoleNetwork, kind: str = "bigint") -> DataFrame:
    """Number of matches of an acyclic pattern by sums passed from the leaves to a root: nothing is enumerated.

    Sums are kept in 38 digits; the number is given as `kind`, which fails if it doesn't fit.
    """
    p = rn.pattern
    if not p.acyclic():
        raise ValueError("the pattern has a cycle")
    root = p.roles[0]
    dist = p.distances(root)
    weight: dict[str, DataFrame] = {}
    for role in sorted(p.roles, key=lambda r: -dist[r]):
        kids = [s for s in p.neighbours(role) if dist[s] > dist[role]]
        df = None
        for k in kids:
            edges = rn.between(role, k)
            if k in weight:
                edges = edges.join(weight[k], k).groupBy(role).agg(F.sum("w").alias("w"))
            else:
                edges = edges.groupBy(role).agg(F.count("*").cast("decimal(38,0)").alias("w"))
            df = edges if df is None else df.join(edges.withColumnRenamed("w", "w2"), role).select(role, (F.col("w") * F.col("w2")).cast("decimal(38,0)").alias("w"))
        if df is not None:
            weight[role] = df.select(role, F.col("w").cast("decimal(38,0)").alias("w"))
    return weight[root].agg(F.coalesce(F.sum("w"), F.lit(0)).cast(kind).alias("n_matches"))


def count_leaves_factored(rn: RoleNetwork, method: str = "ordered") -> DataFrame:
    """Count with roles of one neighbour left out and multiplied back in as degrees."""
    from ..methods.search import run

    p = rn.pattern
    leaves = [r for r in p.roles if len(p.neighbours(r)) == 1]
    core = [r for r in p.roles if r not in leaves]
    if not core:  # a single edge: its first role is the core
        core, leaves = leaves[:1], leaves[1:]
    sub = p.sub(core) if len(core) > 1 else None
    df = run(RoleNetwork(sub, {q: d for q, d in rn.lists.items() if set(q) <= set(core)}), method) if sub else rn.vertices(core[0])
    product = F.lit(1).cast("long")
    for leaf in leaves:
        at = p.neighbours(leaf)[0]
        df = df.join(rn.between(at, leaf).groupBy(at).agg(F.count("*").alias(f"d_{leaf}")), at)
        product = product * F.col(f"d_{leaf}")
    return df.agg(F.coalesce(F.sum(product), F.lit(0)).alias("n_matches"))
