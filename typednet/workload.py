"""Experiment workloads: named patterns, random pattern pools, sweeps over size, density, diameter, length."""

from __future__ import annotations

import random
from functools import cache

from .pattern import RolePattern, parse_pattern
from .schema import NetworkSchema
from .sources.catalog import NETWORKS, schema_of

# Patterns by name, (network, text); equal variables meet.
PATTERNS = {
    "shared_part": ("retail", "order_customer~[c1,o1]; order_part[o1,p]; order_part~[p,o2]; order_customer[o2,c2]"),
    "shared_supp": ("retail", "order_customer~[c1,o1]; order_supp[o1,s]; order_supp~[s,o2]; order_customer[o2,c2]"),
    "coupled": ("retail", "order_customer~[c1,o1]; order_part[o1,p]; order_supp[o1,s]; order_part~[p,o2]; order_supp~[s,o2]; order_customer[o2,c2]"),
    "triangle": ("retail", "order_part[o,p]; part_supp[p,s]; order_supp[o,s]"),
    "local_supply": ("retail", "order_customer[o,c]; order_supp[o,s]; supp_nation[s,n]; cust_nation[c,n]"),
    "brand_square": ("retail", "part_supp~[s,p1]; part_brand[p1,b]; part_brand~[b,p2]; part_supp[p2,s]"),
    "order_star": ("retail", "order_customer[o,c]; order_part[o,p]; order_supp[o,s]; order_priority[o,q]"),
    "diamond": ("retail", "order_part[o,p]; order_supp[o,s]; part_supp[p,s]; order_customer[o,c]; cust_nation[c,n]; supp_nation[s,n]"),
    "twin_triangle": ("retail", "order_part[o1,p]; order_supp[o1,s]; order_part~[p,o2]; order_supp~[s,o2]; part_supp[p,s]"),
    "unfolded_geo": ("retail", "order_customer[o,c]; order_supp[o,s]; supp_nation[s,n1]; cust_nation[c,n2]; nation_region[n1,r]; nation_region~[r,n2]"),
    "chain3": ("retail", "part_brand~[b,p]; order_part~[p,o]; order_customer[o,c]"),
    "chain5": ("retail", "part_brand~[b,p]; order_part~[p,o]; order_customer[o,c]; cust_nation[c,n]; nation_region[n,r]"),
    "chain7": ("retail", "part_type~[t,p1]; order_part~[p1,o]; order_customer[o,c]; cust_nation[c,n]; supp_nation~[n,s]; part_supp~[s,p2]; part_brand[p2,b]"),
    "user_square": ("activity", "user_event[u1,e]; user_day[u1,d]; user_event~[e,u2]; user_day~[d,u2]"),
    "doc_square": ("corpus", "doc_lang[d1,l]; doc_source[d1,s]; doc_quality[d1,q]; doc_lang~[l,d2]; doc_source~[s,d2]; doc_quality~[q,d2]"),
}
#: Orders that bind selective roles first and keep hub lists out of the rows.
ORDERS = {
    "local_supply": ["order_1", "customer_1", "nation_1", "supplier_1"],
    "diamond": ["order_1", "customer_1", "nation_1", "supplier_1", "part_1"],
    "unfolded_geo": ["order_1", "customer_1", "nation_2", "region_1", "supplier_1", "nation_1"],
    "coupled": ["order_1", "part_1", "supplier_1", "order_2", "customer_1", "customer_2"],
    "twin_triangle": ["order_1", "part_1", "supplier_1", "order_2"],
    "doc_square": ["doc_1", "source_1", "lang_1", "quality_1", "doc_2"],
}


@cache
def pattern(name: str) -> RolePattern:
    network, text = PATTERNS[name]
    schema = schema_of(NETWORKS[network]).with_reverses()
    return parse_pattern(text, schema).validate(schema).to_roles(schema)


def relations_of(name: str) -> set[str]:
    return {e.relation for e in pattern(name).edges}


def random_patterns(schema: NetworkSchema, n: int, roles: int, seed: int, allow_revisit: bool = True, density: float | None = None) -> list[RolePattern]:
    """Random walks over the schema's relations.

    A walk starts at a random type and takes an unused relation at any reached role, with a fresh role at
    its far end; once all relations around are used, and only then, it may take a used one as a new
    occurrence. Edges between present roles are added up to the wanted density.
    """
    rng = random.Random(seed)
    base = [r for r in schema.relations if r.reverse_of is None]
    out = []
    for _ in range(n * 50):
        if len(out) == n:
            break
        used: dict[str, int] = {}

        def fresh(t, used=used):
            used[t] = used.get(t, 0) + 1
            return f"{t}_{used[t]}"

        have = [fresh(rng.choice([r.src for r in base] + [r.dst for r in base]))]
        taken, edges = set(), []
        while len(have) < roles:
            steps = [(r, x, r.dst, True) for x in have for r in base if r.src == x.rsplit("_", 1)[0]] + [(r, x, r.src, False) for x in have for r in base if r.dst == x.rsplit("_", 1)[0] and r.src != r.dst]
            new = [s for s in steps if s[0].name not in taken]
            if not new and not allow_revisit:
                break
            r, x, far, forward = rng.choice(new or steps)
            y = fresh(far)
            have.append(y)
            taken.add(r.name)
            edges.append((r.name, x, y) if forward else (r.name, y, x))
        if len(have) < roles:
            continue
        if density is not None:
            more = [(r.name, x, y) for r in base for x in have for y in have if x != y and r.src == x.rsplit("_", 1)[0] and r.dst == y.rsplit("_", 1)[0] and (r.name, x, y) not in edges]
            rng.shuffle(more)
            while more and len(edges) < density * roles:
                edges.append(more.pop())
        out.append(RolePattern.from_edges(edges))
    return out


def group_by(pool: list[RolePattern], metric: str) -> dict[float, list[RolePattern]]:
    out: dict[float, list[RolePattern]] = {}
    for p in pool:
        out.setdefault(p.metrics()[metric], []).append(p)
    return dict(sorted(out.items()))


# The sweeps.
SIZE_SWEEP = {3: "triangle", 4: "local_supply", 5: "diamond", 6: "coupled", 8: "chain7"}
DENSITY_SWEEP = {1.0: "triangle", 1.2: "diamond", 1.25: "twin_triangle"}
DIAMETER_SWEEP = {2: "order_star", 3: "unfolded_geo", 4: "coupled", 5: "chain5", 7: "chain7"}
CHAIN_TYPES = ["brand", "part", "order", "customer", "nation", "supplier", "part", "ptype", "part", "psize"]
CHAIN_RELATIONS = ["part_brand", "order_part", "order_customer", "cust_nation", "supp_nation", "part_supp", "part_type", "part_type", "part_size"]


def chain_of(edges: int) -> RolePattern:
    """Chains of 2 to 9 edges over the retail network."""
    from .pattern import chain

    return chain(schema_of(NETWORKS["retail"]), CHAIN_TYPES[: edges + 1], CHAIN_RELATIONS[:edges])
