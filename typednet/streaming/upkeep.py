"""Matches kept up to date while edges stream in.

Deltas: for each pattern edge i, (new rows in i) x (old and new rows before i) x (old rows after i); the
union over i is exactly the set of new matches, each once.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..methods.search import flat_join
from ..network import RoleNetwork, checkpointed
from ..pattern import RolePattern


def edge_stream(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Distinct (user_id, event_type) edges by event time; late rows beyond the delay are dropped."""
    rows = events.select("user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    return rows.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["user_id", "event_type", "ts"])


def windowed_edges(events: DataFrame, size: str = "1 day", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Edge multiplicities per tumbling or sliding window."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    win = F.window("ts", size, slide) if slide else F.window("ts", size)
    return rows.groupBy(win, "user_id", "event_type").agg(F.count("*").alias("mult"))


def sessions(events: DataFrame, gap: str = "30 minutes", delay: str | None = None) -> DataFrame:
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    if delay:
        rows = rows.withWatermark("ts", delay)
    return rows.groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n_events")).select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n_events")


def delta_matches(pattern: RolePattern, old: dict[str, DataFrame], new: dict[str, DataFrame]) -> DataFrame:
    """New matches of a pattern; old and new are DataFrame(src, dst) by relation, disjoint."""
    parts = []
    for i in range(len(pattern.edges)):
        lists: dict[tuple[str, str], DataFrame] = {}
        for j, e in enumerate(pattern.edges):
            rows = new[e.relation] if j == i else old[e.relation].union(new[e.relation]) if j < i else old[e.relation]
            rows = rows.select(F.col("src").alias(e.a), F.col("dst").alias(e.b))
            key = (e.a, e.b) if (e.b, e.a) not in lists else (e.b, e.a)
            lists[key] = lists[key].join(rows, [e.a, e.b], "left_semi") if key in lists else rows
        parts.append(flat_join(RoleNetwork(pattern, lists)).select(*pattern.roles))
    return reduce(DataFrame.union, parts)


class MatchUpkeep:
    """foreachBatch sink: edge tables grow in a folder, and each batch's new matches are appended to another."""

    def __init__(self, spark: SparkSession, pattern: RolePattern, folder: str, relations: dict[str, tuple[str, str]]):
        """relations: relation -> (source column, target column) of the stream's rows."""
        self.spark, self.pattern, self.folder, self.relations = spark, pattern, folder, relations

    def _known(self, name: str, like: DataFrame, before: int) -> DataFrame:
        """Edges of earlier batches, read by the batch's own session: a batch that runs again does not take its own edges for old ones."""
        try:
            return like.sparkSession.read.parquet(f"{self.folder}/edges/{name}").where(F.col("batch") < before).select("src", "dst")
        except Exception as e:
            if "PATH_NOT_FOUND" not in str(e):
                raise
            return like.limit(0)

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        old, new = {}, {}
        for name, (src, dst) in self.relations.items():
            rows = batch.select(F.col(src).alias("src"), F.col(dst).alias("dst")).distinct()
            old[name] = checkpointed(self._known(name, rows, batch_id).distinct())
            new[name] = checkpointed(rows.join(old[name], ["src", "dst"], "left_anti"))
        delta_matches(self.pattern, old, new).write.mode("overwrite").parquet(f"{self.folder}/matches/batch={batch_id}")
        for name, rows in new.items():
            rows.write.mode("overwrite").parquet(f"{self.folder}/edges/{name}/batch={batch_id}")


def typed_degrees(events: DataFrame) -> DataFrame:
    """Running number of distinct event types per user, as stateful stream processing."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key, frames, state):
        known = set(state.get[0].split(",")) if state.exists and state.get[0] else set()
        for f in frames:
            known |= set(f["event_type"].dropna())
        state.update((",".join(sorted(known)),))
        yield pd.DataFrame({"user_id": [key[0]], "degree": [len(known)]})

    return events.groupBy("user_id").applyInPandasWithState(step, "user_id long, degree long", "known string", "update", GroupStateTimeout.NoTimeout)
