"""Functions for SQL: Laplacian spectra, products as an aggregate, and a table function for whole searches."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def laplacian_spectrum(edges: pd.Series) -> pd.Series:
    """Eigenvalues, greatest first, of graphs given as arrays of (a, b) vertex numbers."""
    from ..baselines.spectral import spectrum

    out = []
    for e in edges:
        pairs = [] if e is None else [tuple(x) for x in e]
        names = {v: i for i, v in enumerate(sorted({v for p in pairs for v in p}))}
        out.append(spectrum(len(names), [(names[a], names[b]) for a, b in pairs]).round(9).tolist())
    return pd.Series(out)


@F.pandas_udf(T.DoubleType())
def product_agg(x: pd.Series) -> float:
    """Product of a group; nulls are left out."""
    return float(np.prod(x.dropna())) if len(x.dropna()) else 1.0


def product_builtin(x: Column | str) -> Column:
    """Product of positive numbers inside code generation."""
    return F.coalesce(F.exp(F.sum(F.log(x))), F.lit(1.0))

RUN_ROWS = 200_000  # rows of the prefix table of one run


class SchemaMatches:
    """Table function over a pattern "rel[x,y]; ..." and a table argument of edges (relation, a, b).

    Yields one row per match: the variables' bindings as a map. A partition is searched by the array kernel,
    as many start vertices at once as have at most RUN_ROWS prefixes.
    """

    def __init__(self):
        self.rows, self.pattern = {}, None

    def eval(self, pattern: str, row):
        self.pattern = pattern
        self.rows.setdefault(row["relation"], []).append((row["a"], row["b"]))

    def terminate(self):
        for roles, ids, found in self.runs():
            names = [ids[r][found[r]] for r in roles]
            for k in range(len(names[0])):
                yield ({r: str(x[k]) for r, x in zip(roles, names, strict=True)},)

    def pairs(self, relation: str) -> tuple[np.ndarray, np.ndarray]:
        rows = self.rows.get(relation, [])
        return tuple(np.array([q[i] for q in rows], dtype=str) for i in (0, 1))

    def runs(self):
        """(roles, names of each role's vertices, their places for each match), one run of start vertices after another."""
        import re

        from ..kernels.local import Csr, search_csr
        from ..pattern import RolePattern
        from ..plans.order import connected_order

        if self.pattern is None:
            return
        edges = re.findall(r"([\w~]+)\[\s*(\w+)\s*,\s*(\w+)\s*\]", self.pattern)
        p = RolePattern.from_edges(edges)
        lists = {(x, y): self.pairs(rel) for rel, x, y in edges}
        if any(not len(v[0]) for v in lists.values()):
            return
        g = Csr.build(p, lists)
        order = connected_order(p)
        self.rows = {}
        n = len(g.ids[order[0]])
        step = self.starts_at_once(g, order)
        for lo in range(0, n, step):
            yield p.roles, g.ids, search_csr(g, "edge_guard", order, np.arange(lo, min(lo + step, n)))

    @staticmethod
    def starts_at_once(g, order) -> int:
        """So many that even with the longest list at every step the table stays small; one at least."""
        most = 1
        for d, role in enumerate(order[1:], 1):
            near = [r for r in g.pattern.neighbours(role) if r in order[:d]]
            most *= max(1, min(int(np.diff(g.lists[(r, role)][0]).max(initial=0)) for r in near))
        return max(1, RUN_ROWS // most)


class SchemaMatchesInBatches(SchemaMatches):
    """The same for Spark: edges come and matches go as Arrow batches, at most RUN_ROWS matches in one.

    Rows of a table function that yields them one by one are all kept by the worker until its partition ends.
    """

    def eval(self, pattern: pa.Array, rows: pa.RecordBatch):
        self.pattern = pattern[0].as_py()
        relation, a, b = (np.asarray(rows.column(rows.schema.get_field_index(c)).fill_null("").to_pylist(), dtype=str) if c == "relation" else rows.column(rows.schema.get_field_index(c)) for c in ("relation", "a", "b"))
        for name in np.unique(relation):
            here = pa.array(relation == name)
            self.rows.setdefault(str(name), []).append(tuple(np.array(x.filter(here).to_pylist(), dtype=str) for x in (a, b)))
        return iter(())

    def pairs(self, relation: str) -> tuple[np.ndarray, np.ndarray]:
        parts = self.rows.get(relation) or [(np.empty(0, "U1"),) * 2]
        return tuple(np.concatenate([q[i] for q in parts]) for i in (0, 1))

    def terminate(self):
        names, base, keys = None, {}, None
        for roles, ids, found in self.runs():
            k = len(roles)
            if names is None:
                names = pa.array(np.concatenate([ids[r] for r in roles]).tolist(), pa.string())
                base = dict(zip(roles, np.cumsum([0, *(len(ids[r]) for r in roles[:-1])]), strict=True))
            total = len(found[roles[0]])
            for lo in range(0, total, RUN_ROWS):
                n = min(RUN_ROWS, total - lo)
                at = np.empty((n, k), np.int32)
                for i, r in enumerate(roles):
                    np.add(found[r][lo : lo + n], base[r], out=at[:, i], casting="unsafe")
                if keys is None or len(keys) < n * k:
                    keys = pa.array(list(roles), pa.string()).take(pa.array(np.tile(np.arange(k, dtype=np.int32), n)))
                rows = pa.MapArray.from_arrays(pa.array(np.arange(0, n * k + 1, k, dtype=np.int32)), keys.slice(0, n * k), names.take(pa.array(at.ravel())))
                yield pa.record_batch({"bindings": rows})


def register(spark: SparkSession) -> None:
    spark.udf.register("laplacian_spectrum", laplacian_spectrum)
    spark.udf.register("product_agg", product_agg)
    spark.udtf.register("schema_matches", F.arrow_udtf(SchemaMatchesInBatches, returnType="bindings map<string,string>"))
