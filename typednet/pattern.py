"""Schema patterns on edge types, and the role patterns that searches run on.

A schema pattern lists relation occurrences and which of their ends meet. Joining the ends by union-find
gives the roles: one per class of ends, numbered per vertex type in order of first appearance. Two
relations may share a vertex type without meeting there; the type then unfolds into several roles.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from itertools import combinations

from .schema import NetworkSchema


class UnionFind:
    def __init__(self):
        self.parent: dict = {}

    def find(self, x):
        self.parent.setdefault(x, x)
        while self.parent[x] != x:
            self.parent[x] = self.parent[self.parent[x]]
            x = self.parent[x]
        return x

    def union(self, a, b) -> bool:
        a, b = self.find(a), self.find(b)
        self.parent[b] = a
        return a != b


@dataclass(frozen=True)
class SchemaPattern:
    """relations: occurrences by name; adjacency: (i, j, type): occurrences i and j meet at that type."""

    relations: tuple[str, ...]
    adjacency: tuple[tuple[int, int, str], ...]
    ends: tuple[tuple[tuple[int, int], tuple[int, int]], ...] = ()  # exact half-edges, for self-relations

    def validate(self, schema: NetworkSchema, extended: bool = False) -> SchemaPattern:
        if not self.relations:
            raise ValueError("a pattern needs a relation")
        rels = [schema.relation(r) for r in self.relations]
        if not extended:
            for name in set(self.relations):
                allowed = 2 if schema.relation(name).src != schema.relation(name).dst else 1
                if self.relations.count(name) > allowed:
                    raise ValueError(f"{name} is used more often than it and its reverse allow")
        uf = UnionFind()
        for i in range(len(rels)):
            uf.find(i)
        for i, j, t in self.adjacency:
            if t not in (rels[i].src, rels[i].dst) or t not in (rels[j].src, rels[j].dst):
                raise ValueError(f"{self.relations[i]} and {self.relations[j]} do not share type {t}")
            uf.union(i, j)
        for (i, _), (j, _) in self.ends:
            uf.union(i, j)
        if len({uf.find(i) for i in range(len(rels))}) > 1:
            raise ValueError("the pattern is not connected")
        return self

    def to_roles(self, schema: NetworkSchema) -> RolePattern:
        rels = [schema.relation(r) for r in self.relations]
        uf = UnionFind()
        for i, r in enumerate(rels):
            for end in (0, 1):
                uf.find((i, end))
        for i, j, t in self.adjacency:
            uf.union((i, 0 if rels[i].src == t else 1), (j, 0 if rels[j].src == t else 1))
        for a, b in self.ends:
            uf.union(a, b)
        names, used, edges = {}, {}, []
        for i, r in enumerate(rels):
            ab = []
            for end, t in ((0, r.src), (1, r.dst)):
                c = uf.find((i, end))
                if c not in names:
                    used[t] = used.get(t, 0) + 1
                    names[c] = f"{t}_{used[t]}"
                ab.append(names[c])
            edges.append(RoleEdge(i, r.reverse_of or r.name, *(ab if r.reverse_of is None else ab[::-1])))
        return RolePattern(tuple(edges))


def parse_pattern(text: str, schema: NetworkSchema) -> SchemaPattern:
    """"order_part[o,p]; order_supp[o,s]": equal variables are ends that meet."""
    relations, seen, ends, adjacency = [], {}, [], []
    for i, part in enumerate(x for x in text.split(";") if x.strip()):
        m = re.fullmatch(r"\s*([\w~]+)\[\s*(\w+)\s*,\s*(\w+)\s*\]\s*", part)
        if not m:
            raise ValueError(f"cannot read {part!r}")
        rel = schema.relation(m[1])
        relations.append(m[1])
        for end, (var, t) in enumerate(((m[2], rel.src), (m[3], rel.dst))):
            if var in seen:
                (j, e), t2 = seen[var]
                if t != t2:
                    raise ValueError(f"{var} stands for two types")
                ends.append(((j, e), (i, end)))
                if i != j:
                    adjacency.append((j, i, t))
            else:
                seen[var] = ((i, end), t)
    # the half-edges say more than the type where a relation has the same type twice or types repeat
    return SchemaPattern(tuple(relations), (), tuple(ends)) if ends else SchemaPattern(tuple(relations), tuple(adjacency))


@dataclass(frozen=True)
class RoleEdge:
    occ: int
    relation: str
    a: str
    b: str


@dataclass(frozen=True)
class RolePattern:
    edges: tuple[RoleEdge, ...]
    roles: tuple[str, ...] = field(default=())

    def __post_init__(self):
        if not self.roles:
            seen = dict.fromkeys(r for e in self.edges for r in (e.a, e.b))
            object.__setattr__(self, "roles", tuple(seen))

    @classmethod
    def from_edges(cls, edges) -> RolePattern:
        """Extended patterns: (relation, role, role) triples; a relation may repeat."""
        return cls(tuple(RoleEdge(i, r, a, b) for i, (r, a, b) in enumerate(edges)))

    def type_of(self, role: str) -> str:
        return role.rsplit("_", 1)[0]

    def neighbours(self, role: str) -> list[str]:
        return list(dict.fromkeys([e.b if e.a == role else e.a for e in self.edges if role in (e.a, e.b)]))

    def pairs(self) -> list[tuple[str, str]]:
        return list(dict.fromkeys(tuple(sorted((e.a, e.b), key=self.roles.index)) for e in self.edges))

    def sub(self, roles) -> RolePattern:
        keep = set(roles)
        return RolePattern(tuple(e for e in self.edges if e.a in keep and e.b in keep))

    def connected(self, roles=None) -> bool:
        roles = set(self.roles if roles is None else roles)
        seen, todo = set(), [next(iter(roles))]
        while todo:
            r = todo.pop()
            if r not in seen:
                seen.add(r)
                todo += [x for x in self.neighbours(r) if x in roles]
        return seen == roles

    def acyclic(self) -> bool:
        uf = UnionFind()
        return all(uf.union(a, b) for a, b in self.pairs())

    def distances(self, start: str) -> dict[str, int]:
        out, todo = {start: 0}, [start]
        for r in todo:
            for x in self.neighbours(r):
                if x not in out:
                    out[x] = out[r] + 1
                    todo.append(x)
        return out

    def metrics(self) -> dict[str, float]:
        pairs = self.pairs()
        return {
            "size": len(self.roles),
            "edges": len(pairs),
            "density": len(pairs) / len(self.roles),
            "diameter": max(max(self.distances(r).values()) for r in self.roles),
            "min_degree": min(len(self.neighbours(r)) for r in self.roles),
        }

    def connected_vertex_cover(self) -> list[str]:
        """Smallest connected set of roles that touches every edge."""
        for n in range(1, len(self.roles) + 1):
            for c in combinations(self.roles, n):
                if all(a in c or b in c for a, b in self.pairs()) and self.connected(c):
                    return list(c)
        return list(self.roles)


def chain(schema: NetworkSchema, types: list[str], relations: list[str]) -> RolePattern:
    """A path of types as a role pattern; relations may be walked in either direction."""
    used = {types[0]: 1}
    role, edges = f"{types[0]}_1", []
    for t, name in zip(types[1:], relations, strict=True):
        rel = schema.relation(name)
        used[t] = used.get(t, 0) + 1
        new = f"{t}_{used[t]}"
        here = role.rsplit("_", 1)[0]
        if (rel.src, rel.dst) == (here, t):
            edges.append((name, role, new))
        elif (rel.dst, rel.src) == (here, t):
            edges.append((name, new, role))
        else:
            raise ValueError(f"{name} does not lead from {here} to {t}")
        role = new
    return RolePattern.from_edges(edges)
