"""Vertex types, relation types and the small schema graph that rules a typed network."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class VertexType:
    name: str
    id_type: str = "bigint"


@dataclass(frozen=True)
class RelationType:
    name: str
    src: str
    dst: str
    directed: bool = True
    reverse_of: str | None = None

    def reversed(self) -> RelationType:
        return RelationType(f"{self.name}~", self.dst, self.src, self.directed, self.name)


@dataclass(frozen=True)
class NetworkSchema:
    vertex_types: tuple[VertexType, ...]
    relations: tuple[RelationType, ...]

    def __post_init__(self):
        names = {v.name for v in self.vertex_types}
        for r in self.relations:
            if r.src not in names or r.dst not in names:
                raise ValueError(f"relation {r.name} uses an undeclared vertex type")
        if len({r.name for r in self.relations}) != len(self.relations):
            raise ValueError("relation names repeat")

    def relation(self, name: str) -> RelationType:
        for r in self.relations:
            if r.name == name:
                return r
        raise KeyError(f"relation {name} is not in the schema")

    def vertex_type(self, name: str) -> VertexType:
        for v in self.vertex_types:
            if v.name == name:
                return v
        raise KeyError(f"vertex type {name} is not in the schema")

    def with_reverses(self) -> NetworkSchema:
        """Add the missing reverse of every relation between two different types."""
        have = {(r.src, r.dst, r.reverse_of or r.name) for r in self.relations}
        extra = [r.reversed() for r in self.relations if r.src != r.dst and r.reverse_of is None and (r.dst, r.src, r.name) not in have]
        return replace(self, relations=self.relations + tuple(extra))

    def only(self, names) -> NetworkSchema:
        kept = tuple(r for r in self.relations if r.name in names or r.reverse_of in names)
        used = {t for r in kept for t in (r.src, r.dst)}
        return NetworkSchema(tuple(v for v in self.vertex_types if v.name in used), kept)

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(r.name, r.src, r.dst, r.reverse_of is not None) for r in self.relations]
        return spark.createDataFrame(rows, "relation string, src string, dst string, reversed boolean")


def infer_schema(edges: DataFrame) -> NetworkSchema:
    """Schema from (src_type, relation, dst_type) combinations of a long edge table: as many rows as relations."""
    found = edges.select("relation", "src_type", "dst_type").distinct().collect()
    types = sorted({t for r in found for t in (r["src_type"], r["dst_type"])})
    rels = tuple(RelationType(r["relation"], r["src_type"], r["dst_type"]) for r in sorted(found))
    return NetworkSchema(tuple(VertexType(t, "string") for t in types), rels)
