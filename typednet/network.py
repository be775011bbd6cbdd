"""Typed networks as edge lists, and the role networks that a pattern spans over them."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .pattern import RolePattern
from .schema import NetworkSchema, RelationType, VertexType


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage with a copy in the shared checkpoint folder."""
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        import tempfile

        sc.setCheckpointDir(df.sparkSession.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="checkpoints-"))
    return df.checkpoint()


@dataclass(frozen=True)
class TypedNetwork:
    """One DataFrame(src, dst) of distinct rows per relation; reverses are views of the same rows."""

    schema: NetworkSchema
    relations: dict[str, DataFrame] = field(hash=False)

    @classmethod
    def from_relations(cls, schema: NetworkSchema, relations: dict[str, DataFrame], distinct: bool = True) -> TypedNetwork:
        own = {}
        for name, df in relations.items():
            schema.relation(name)
            rows = df.select(F.col(df.columns[0]).alias("src"), F.col(df.columns[1]).alias("dst")).where("src is not null and dst is not null")
            own[name] = rows.distinct() if distinct else rows
        return cls(schema.with_reverses(), own)

    def edges(self, name: str, reverse: bool = False) -> DataFrame:
        rel = self.schema.relation(name)
        df = self.relations[rel.reverse_of or name]
        flip = (rel.reverse_of is not None) != reverse
        return df.select(F.col("dst").alias("src"), F.col("src").alias("dst")) if flip else df

    def vertices(self, vtype: str) -> DataFrame:
        parts = [df.select(F.col(c).alias("vid")) for n, df in self.relations.items() for c, t in (("src", self.schema.relation(n).src), ("dst", self.schema.relation(n).dst)) if t == vtype]
        return reduce(DataFrame.union, parts).distinct()

    def only(self, names) -> TypedNetwork:
        return TypedNetwork(self.schema.only(names), {n: df for n, df in self.relations.items() if n in names})

    def where(self, vtype: str, cond: Column | str | DataFrame) -> TypedNetwork:
        """Induce on vertices of one type: a condition on vid, or a DataFrame(vid) of those to keep."""
        own = {}
        for n, df in self.relations.items():
            rel = self.schema.relation(n)
            for col, t in (("src", rel.src), ("dst", rel.dst)):
                if t == vtype:
                    if isinstance(cond, DataFrame):
                        df = df.join(cond.select(F.col("vid").alias(col)), col, "left_semi").select("src", "dst")
                    else:
                        expr = cond if isinstance(cond, Column) else F.expr(cond)
                        df = df.withColumn("vid", F.col(col)).where(expr).drop("vid")
            own[n] = df
        return replace(self, relations=own)

    def sample(self, tenths: int) -> TypedNetwork:
        """Keep integer ids with id % 10 < tenths, of every type."""
        net = self
        for t in self.schema.vertex_types:
            if t.id_type == "bigint":
                net = net.where(t.name, F.col("vid") % 10 < tenths)
        return net

    def sample_hashed(self, pct: int, seed: int) -> TypedNetwork:
        net = self
        for t in self.schema.vertex_types:
            net = net.where(t.name, F.pmod(F.xxhash64("vid", F.lit(seed)), F.lit(100)) < pct)
        return net

    def undirected(self, names) -> TypedNetwork:
        """Self-relations made symmetric."""
        return replace(self, relations={n: df.union(df.select(F.col("dst"), F.col("src"))).distinct() if n in names else df for n, df in self.relations.items()})

    def merged(self, names, into: str) -> TypedNetwork:
        """Relations between the same two types taken as one."""
        ends = {(self.schema.relation(n).src, self.schema.relation(n).dst) for n in names}
        if len(ends) != 1:
            raise ValueError("merged relations must join the same two types")
        (src, dst), rest = ends.pop(), {n: df for n, df in self.relations.items() if n not in names}
        schema = NetworkSchema(self.schema.vertex_types, tuple(self.schema.relation(n) for n in rest) + (RelationType(into, src, dst),))
        return TypedNetwork(schema.with_reverses(), rest | {into: reduce(DataFrame.union, [self.relations[n] for n in names]).distinct()})

    def edges_long(self) -> DataFrame:
        return reduce(DataFrame.union, [df.select(F.lit(n).alias("relation"), F.col("src").cast("string"), F.col("dst").cast("string")) for n, df in self.relations.items()])

    def vertices_long(self) -> DataFrame:
        parts = [df.select(F.lit(t).alias("vtype"), F.col(c).cast("string").alias("vid")) for n, df in self.relations.items() for c, t in (("src", self.schema.relation(n).src), ("dst", self.schema.relation(n).dst))]
        return reduce(DataFrame.union, parts).distinct()

    def degrees(self) -> DataFrame:
        """(vtype, vid, degree) over all relations."""
        parts = [df.select(F.lit(t).alias("vtype"), F.col(c).cast("string").alias("vid")) for n, df in self.relations.items() for c, t in (("src", self.schema.relation(n).src), ("dst", self.schema.relation(n).dst))]
        return reduce(DataFrame.union, parts).groupBy("vtype", "vid").agg(F.count("*").alias("degree"))

    def stats(self) -> DataFrame:
        """One row: n_types, n_relations, n_vertices, n_edges, max_degree."""
        deg = self.degrees().agg(F.count("*").alias("n_vertices"), (F.sum("degree") / 2).cast("long").alias("n_edges"), F.max("degree").alias("max_degree"))
        return deg.select(F.lit(len({v.name for v in self.schema.vertex_types})).cast("long").alias("n_types"), F.lit(len(self.relations)).cast("long").alias("n_relations"), "n_vertices", "n_edges", "max_degree")


@dataclass(frozen=True)
class RoleNetwork:
    """Edge lists between roles, columns named by the roles; parallel relations are intersected."""

    pattern: RolePattern
    lists: dict[tuple[str, str], DataFrame] = field(hash=False)

    def between(self, a: str, b: str) -> DataFrame:
        return self.lists[(a, b)] if (a, b) in self.lists else self.lists[(b, a)]

    def vertices(self, role: str) -> DataFrame:
        """Vertices with an edge in every list of the role: one aggregate that marks the lists each vertex is in."""
        sets = [df.select(role) for pair, df in self.lists.items() if role in pair]
        if len(sets) == 1:
            return sets[0].distinct()
        marked = reduce(DataFrame.union, [df.select(role, F.lit(1 << i).cast("long").alias("__in")) for i, df in enumerate(sets)])
        return marked.groupBy(role).agg(F.bit_or("__in").alias("__in")).where(F.col("__in") == (1 << len(sets)) - 1).select(role)

    def adjacency(self, a: str, b: str, name: str | None = None) -> DataFrame:
        """(a, array of its b neighbours, ascending)."""
        return self.between(a, b).groupBy(a).agg(F.array_sort(F.collect_set(b)).alias(name or f"n_{b}"))

    def adjacency_blocks(self, a: str, b: str, block: int = 65536) -> DataFrame:
        """Type-grouped adjacency lists in blocks of bounded length: (a, block, nbrs)."""
        from pyspark.sql import Window as W

        ranked = self.between(a, b).withColumn("block", F.floor((F.row_number().over(W.partitionBy(a).orderBy(b)) - 1) / block))
        return ranked.groupBy(a, "block").agg(F.array_sort(F.collect_list(b)).alias("nbrs"))

    def replace_lists(self, lists) -> RoleNetwork:
        return RoleNetwork(self.pattern, lists)

    @property
    def spark(self) -> SparkSession:
        return next(iter(self.lists.values())).sparkSession


def expand(net: TypedNetwork, pattern: RolePattern) -> RoleNetwork:
    """One view of the data per role; nothing is copied."""
    lists: dict[tuple[str, str], DataFrame] = {}
    for e in pattern.edges:
        df = net.edges(e.relation).select(F.col("src").alias(e.a), F.col("dst").alias(e.b))
        key = (e.a, e.b) if (e.a, e.b) in lists or (e.b, e.a) not in lists else (e.b, e.a)
        lists[key] = lists[key].join(df, [e.a, e.b], "left_semi") if key in lists else df
    return RoleNetwork(pattern, lists)


def network_from_long(edges: DataFrame, types: dict[str, tuple[str, str]]) -> TypedNetwork:
    """A network from edges_long(relation, src, dst) and the types that each relation joins."""
    names = sorted({t for ab in types.values() for t in ab})
    schema = NetworkSchema(tuple(VertexType(t, "string") for t in names), tuple(RelationType(r, *ab) for r, ab in types.items()))
    return TypedNetwork.from_relations(schema, {r: edges.where(F.col("relation") == r).select("src", "dst") for r in types})
