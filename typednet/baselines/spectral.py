"""Laplacian filter: a vertex can bind a role only if its 2-hop surroundings dominate the role's in spectrum.

Sound because a match is injective in the role network and adding edges or vertices never lowers the
sorted Laplacian eigenvalues; blind to types. Surroundings beyond `cap` vertices are kept unchecked.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from ..kernels.local import MAX_EDGES, to_csr
from ..network import RoleNetwork

SLACK = 1e-9


def spectrum(n: int, edges) -> np.ndarray:
    """Eigenvalues of the Laplacian, greatest first."""
    m = np.zeros((n, n))
    for a, b in edges:
        m[a, b] = m[b, a] = -1
    np.fill_diagonal(m, -m.sum(axis=1))
    return np.linalg.eigvalsh(m)[::-1]


def dominates(big: np.ndarray, small: np.ndarray) -> bool:
    return len(big) >= len(small) and bool((big[: len(small)] >= small - SLACK).all())


def role_spectrum(pattern, role: str) -> np.ndarray:
    near = [r for r, d in pattern.distances(role).items() if d <= 2]
    return spectrum(len(near), [(near.index(a), near.index(b)) for a, b in pattern.pairs() if a in near and b in near])


def spectral_filter(rn: RoleNetwork, cap: int = 48, max_edges: int = MAX_EDGES) -> RoleNetwork:
    g = to_csr(rn, max_edges)
    spark = rn.spark
    told = spark.sparkContext.broadcast(g)
    want = {r: role_spectrum(rn.pattern, r) for r in rn.pattern.roles}
    lists = dict(rn.lists)
    for role in rn.pattern.roles:
        types = {r: t for df in rn.lists.values() for r, t in df.dtypes}

        def check(frames, role=role):
            net, pattern = told.value, told.value.pattern
            for f in frames:
                out = []
                for v in f["i"]:
                    seen, todo, full = {(role, int(v)): 0}, [(role, int(v))], False
                    for r, x in todo:
                        if seen[(r, x)] == 2 or full:
                            continue
                        for s in pattern.neighbours(r):
                            at, key = net.lists[(r, s)]
                            for y in (key[at[x] : at[x + 1]] & 0xFFFFFFFF).tolist():
                                if (s, y) not in seen:
                                    seen[(s, y)] = seen[(r, x)] + 1
                                    todo.append((s, y))
                            if len(seen) > cap:
                                full = True
                                break
                    if full:
                        out.append(True)
                        continue
                    number = {x: i for i, x in enumerate(seen)}
                    edges = []
                    for r, x in seen:
                        for s in pattern.neighbours(r):
                            at, key = net.lists[(r, s)]
                            edges += [(number[(r, x)], number[(s, y)]) for y in (key[at[x] : at[x + 1]] & 0xFFFFFFFF).tolist() if (s, y) in number]
                    out.append(dominates(spectrum(len(seen), edges), want[role]))
                ok = np.array(out, bool)
                yield pd.DataFrame({role: net.ids[role][f["i"].to_numpy()[ok]]})

        n = len(g.ids[role])
        keep = spark.range(n, numPartitions=max(1, min(64, n // 256 + 1))).select(F.col("id").alias("i")).mapInPandas(check, f"`{role}` {types[role]}")
        from ..network import checkpointed

        keep = checkpointed(keep)
        for pair in lists:
            if role in pair:
                lists[pair] = lists[pair].join(keep, role, "left_semi").select(*pair)
    return rn.replace_lists(lists)
