"""The table function as Spark runs it: matches go in batches, as edges come in any number of them."""

from collections import Counter

import pyarrow as pa

from typednet import queries
from typednet.functions import udf

from .conftest import same_rows


def batches_of(monkeypatch, most, edges, each, pattern):
    monkeypatch.setattr(udf, "RUN_ROWS", most)
    f = udf.SchemaMatchesInBatches()
    for lo in range(0, len(edges), each):
        relation, a, b = zip(*edges[lo : lo + each], strict=True)
        assert list(f.eval(pa.array([pattern] * len(a)), pa.record_batch({"relation": pa.array(relation), "a": pa.array(a), "b": pa.array(b)}))) == []
    return f.terminate()


def test_matches_go_in_batches_of_bounded_size(monkeypatch):
    """One vertex alone has 300 matches; all rows of a partition were one list of dicts."""
    edges = [("c", str(i), "7") for i in range(40)] + [("s", str(i), "7") for i in range(300)]
    got = list(batches_of(monkeypatch, 64, edges, 33, "c[c_1,n_1]; s[s_1,n_1]"))
    assert all(isinstance(x, pa.RecordBatch) and 0 < x.num_rows <= 64 for x in got)
    rows = [dict(m) for x in got for m in x.column("bindings").to_pylist()]
    assert Counter((m["c_1"], m["n_1"], m["s_1"]) for m in rows) == Counter((str(c), "7", str(s)) for c in range(40) for s in range(300))


def test_the_first_batch_does_not_wait_for_the_last(monkeypatch):
    edges = [("c", str(i), "7") for i in range(100)] + [("s", str(i), "7") for i in range(50)]
    runs, real = [], udf.SchemaMatchesInBatches.runs
    monkeypatch.setattr(udf.SchemaMatchesInBatches, "runs", lambda self: (runs.append(1) or x for x in real(self)))
    next(iter(batches_of(monkeypatch, 50, edges, 1000, "c[c_1,n_1]; s[s_1,n_1]")))
    assert len(runs) == 1


def test_no_edges_of_a_relation_no_match(monkeypatch):
    assert list(batches_of(monkeypatch, 50, [("c", "1", "7")], 1, "c[c_1,n_1]; s[s_1,n_1]")) == []


def test_customers_are_searched_in_parts(spark, duck, tiny):
    got = queries.QUERIES["udtf_same_nation"](spark, tiny)
    same_rows(got, duck, queries.SQL["udtf_same_nation"])
    assert "ArrowEvalPythonUDTF" in got._jdf.queryExecution().toString()
