"""Similarity of vertex pairs from counts of matches, and reach distributions along chains."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .network import RoleNetwork, TypedNetwork
from .pattern import RolePattern


def pair_counts(matches: DataFrame, role_x: str, role_y: str) -> DataFrame:
    return matches.groupBy(F.col(role_x).alias("x"), F.col(role_y).alias("y")).agg(F.count("*").alias("n"))


def score_pairs(counts: DataFrame) -> DataFrame:
    """(x, y, n_xx, n_xy, n_yy, score): 2 n_xy / (n_xx + n_yy), 0 if both are 0."""
    own = counts.where("x = y").select(F.col("x").alias("v"), F.col("n").alias("own"))
    a, b = own.select(F.col("v").alias("x"), F.col("own").alias("n_xx")), own.select(F.col("v").alias("y"), F.col("own").alias("n_yy"))
    both = counts.join(a, "x", "left").join(b, "y", "left").na.fill(0, ["n_xx", "n_yy"])
    return with_score(both.withColumnRenamed("n", "n_xy"))


def with_score(pairs: DataFrame) -> DataFrame:
    total = F.col("n_xx") + F.col("n_yy")
    return pairs.select("x", "y", "n_xx", "n_xy", "n_yy", F.when(total == 0, 0.0).otherwise(2 * F.col("n_xy") / total).alias("score"))


def pair_similarity(net: TypedNetwork, pattern: RolePattern, role_x: str, role_y: str, method: str = "ordered", order=None) -> DataFrame:
    from .methods.search import role_network, run

    return score_pairs(pair_counts(run(role_network(net, pattern), method, order), role_x, role_y))


def _walk(rn: RoleNetwork, path: list[str], weight: str) -> DataFrame:
    """(start, end, p): where uniform steps along the path lead, as probabilities."""
    df = rn.vertices(path[0]).select(F.col(path[0]).alias("start"), F.col(path[0]).alias("here"), F.lit(1.0).alias("p"))
    for a, b in zip(path, path[1:], strict=False):
        edges = rn.between(a, b).select(F.col(a).alias("here"), F.col(b).alias("next"))
        out = edges.groupBy("here").agg(F.count("*").alias("d"))
        df = df.join(edges, "here").join(out, "here").groupBy("start", F.col("next").alias("here")).agg(F.sum(F.col("p") / F.col("d")).alias("p"))
    return df.select("start", "here", F.col("p").alias(weight))


def hetesim(net: TypedNetwork, chain: RolePattern) -> DataFrame:
    """(x, y, score): cosine of the distributions that walks from both ends reach in the middle.

    A chain of odd length meets inside its middle edge, on the edges themselves.
    """
    from .network import expand

    rn = expand(net, chain)
    ends = [r for r in chain.roles if len(chain.neighbours(r)) == 1]
    dist = chain.distances(ends[0])
    path = sorted(chain.roles, key=dist.get)
    k = len(path) - 1
    left, right = path[: k // 2 + 1], path[: k - k // 2 - 1 : -1]
    p, q = _walk(rn, left, "p"), _walk(rn, right, "q")
    if k % 2:
        mid = rn.between(left[-1], right[-1]).select(F.col(left[-1]).alias("u"), F.col(right[-1]).alias("v"))
        du, dv = mid.groupBy("u").agg(F.count("*").alias("du")), mid.groupBy("v").agg(F.count("*").alias("dv"))
        cell = F.struct("u", "v").alias("here")
        p = p.join(mid.join(du, "u"), p["here"] == F.col("u")).select("start", cell, (F.col("p") / F.col("du")).alias("p"))
        q = q.join(mid.join(dv, "v"), q["here"] == F.col("v")).select("start", cell, (F.col("q") / F.col("dv")).alias("q"))
    np_ = p.groupBy("start").agg(F.sqrt(F.sum(F.col("p") * F.col("p"))).alias("np")).select(F.col("start").alias("x"), "np")
    nq = q.groupBy("start").agg(F.sqrt(F.sum(F.col("q") * F.col("q"))).alias("nq")).select(F.col("start").alias("y"), "nq")
    dot = p.select(F.col("start").alias("x"), "here", "p").join(q.select(F.col("start").alias("y"), "here", "q"), "here").groupBy("x", "y").agg(F.sum(F.col("p") * F.col("q")).alias("dot"))
    return dot.join(np_, "x").join(nq, "y").select("x", "y", (F.col("dot") / (F.col("np") * F.col("nq"))).alias("score"))


def similarity_table(net: TypedNetwork, patterns: dict[str, tuple[RolePattern, str, str]]) -> DataFrame:
    """(pattern, x, y, score) of several patterns side by side."""
    from functools import reduce

    return reduce(DataFrame.union, [pair_similarity(net, p, a, b).select(F.lit(n).alias("pattern"), "x", "y", "score") for n, (p, a, b) in patterns.items()])


def toy_patterns() -> dict[str, tuple[RolePattern, str, str]]:
    topic = RolePattern.from_edges([("writes", "author_1", "paper_1"), ("topic", "paper_1", "topic_1"), ("topic", "paper_2", "topic_1"), ("writes", "author_2", "paper_2")])
    venue = RolePattern.from_edges([("writes", "author_1", "paper_1"), ("venue", "paper_1", "venue_1"), ("venue", "paper_2", "venue_1"), ("writes", "author_2", "paper_2")])
    both = RolePattern.from_edges([("writes", "author_1", "paper_1"), ("topic", "paper_1", "topic_1"), ("venue", "paper_1", "venue_1"), ("topic", "paper_2", "topic_1"), ("venue", "paper_2", "venue_1"), ("writes", "author_2", "paper_2")])
    return {"topic": (topic, "author_1", "author_2"), "venue": (venue, "author_1", "author_2"), "coupled": (both, "author_1", "author_2")}


def avg_similarity(members: DataFrame, scores: DataFrame) -> DataFrame:
    """One row: mean score over all pairs of different members; pairs without a score count 0."""
    x, y = members.select(F.col("vid").alias("x")), members.select(F.col("vid").alias("y"))
    inside = scores.where("x <> y").join(x, "x", "left_semi").join(y, "y", "left_semi").agg(F.coalesce(F.sum("score"), F.lit(0.0)).alias("s"))
    n = members.agg(F.count("*").alias("n"))
    one = F.lit(1)
    return inside.withColumn("k", one).join(n.withColumn("k", one), "k").select(F.col("n").alias("members"), F.when(F.col("n") > 1, F.col("s") / (F.col("n") * (F.col("n") - 1))).otherwise(0.0).alias("avg_score"))
