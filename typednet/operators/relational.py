"""Relational operators around matches: windows, roll-ups, set operations, interval and as-of joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def asof_last(left: DataFrame, right: DataFrame, key: str, left_ts: str, right_ts: str, columns: list[str]) -> DataFrame:
    """Each left row with the columns of the last right row of its key at or before its time.

    One sorted pass per key over the union of both sides; no pair of rows is formed. Ties of time on the
    right side: the greatest columns win.
    """
    kinds = dict(right.dtypes)
    rows = left.select("*", F.col(left_ts).alias("__t"), F.lit(1).alias("__side"), *[F.lit(None).cast(kinds[c]).alias(f"__{c}") for c in columns])
    facts = right.select(F.col(key), F.col(right_ts).alias("__t"), F.lit(0).alias("__side"), *[F.col(c).alias(f"__{c}") for c in columns])
    both = rows.unionByName(facts, allowMissingColumns=True)
    order = W.partitionBy(key).orderBy("__t", "__side", *[f"__{c}" for c in columns]).rowsBetween(W.unboundedPreceding, 0)
    last = F.last(F.when(F.col("__side") == 0, F.struct(*[F.col(f"__{c}").alias(c) for c in columns])), ignorenulls=True).over(order)
    out = both.withColumn("__last", last).where("__side = 1")
    return out.select(*left.columns, *[F.col("__last")[c].alias(c) for c in columns])


def interval_join(points: DataFrame, spans: DataFrame, at: str, start: str, end: str, width: float) -> DataFrame:
    """Points inside half-open spans, met through buckets of the given width instead of a comparison join."""
    spread = spans.withColumn("__b", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor(F.col(end) / width))))
    return points.withColumn("__b", F.floor(F.col(at) / width)).join(spread, "__b").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("__b")


def salted_counts(df: DataFrame, keys: list[str], salts: int = 16) -> DataFrame:
    """Two-step counts for hot keys."""
    return df.withColumn("__s", F.pmod(F.monotonically_increasing_id(), F.lit(salts))).groupBy(*keys, "__s").agg(F.count("*").alias("n")).groupBy(*keys).agg(F.sum("n").alias("n"))


def top_partners(scores: DataFrame, k: int) -> DataFrame:
    """The k best partners y of every x; ties by y."""
    w = W.partitionBy("x").orderBy(F.col("score").desc(), F.col("y"))
    return scores.where("x <> y").withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def connected_components(edges: DataFrame) -> DataFrame:
    """(id, comp): least id reachable, by label spreading with pointer jumps; a checkpoint per round."""
    from ..network import checkpointed

    both = checkpointed(edges.select(F.col("src").alias("a"), F.col("dst").alias("b")).union(edges.select("dst", "src")).distinct())
    labels = checkpointed(both.groupBy(F.col("a").alias("id")).agg(F.min("b").alias("m")).select("id", F.least("id", "m").alias("comp")))
    while True:
        near = both.join(labels.select(F.col("id").alias("b"), "comp"), "b").groupBy(F.col("a").alias("id")).agg(F.min("comp").alias("m"))
        step = labels.join(near, "id").select("id", F.col("comp").alias("old"), F.least("comp", "m").alias("comp"))
        over = labels.select(F.col("id").alias("comp"), F.col("comp").alias("over"))
        new = checkpointed(step.join(over, "comp", "left").select("id", "old", F.least("comp", F.coalesce("over", "comp")).alias("comp")))
        if new.where("old <> comp").isEmpty():
            return new.select("id", "comp")
        labels = new.select("id", "comp")


def ego_net(edges: DataFrame, vid, hops: int = 1) -> DataFrame:
    """Edges among the vertices within so many hops of one vertex."""
    both = edges.select("src", "dst").union(edges.select(F.col("dst"), F.col("src")))
    reach = edges.sparkSession.createDataFrame([(vid,)], f"src {dict(edges.dtypes)['src']}")
    for _ in range(hops):
        reach = reach.union(both.join(reach, "src", "left_semi").select("dst")).distinct()
    return edges.join(reach, "src", "left_semi").join(reach.withColumnRenamed("src", "dst"), "dst", "left_semi").select("src", "dst")
