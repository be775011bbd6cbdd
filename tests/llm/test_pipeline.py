import re

import corpus_pipeline
from typednet.llm.common import collect_garbage, materialise, table
from typednet.llm.decontaminate import benchmark_windows

from .test_operators import brute_groups


def test_stages(spark, tiny):
    docs = table(spark, tiny, "documents")
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        docs = materialise(stage(spark, docs, tiny), f"test-{name}")
        seen[name] = (before, docs)
        if name != "packing":
            assert docs.columns == corpus_pipeline.COLUMNS and docs.count() <= before.count()
    before, after = seen["near_duplicates"]
    groups = brute_groups([(r.doc_id, r.text) for r in before.collect()], 5, 80)
    assert sorted(r.doc_id for r in after.collect()) == sorted({c for _, c in groups.values()})
    before, after = seen["decontamination"]
    plain = lambda t: " ".join(re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", (t or "").translate({c: c + 32 for c in range(65, 91)})))
    windows = set()
    for r in table(spark, tiny, "benchmark").collect():
        w = plain(r.text).split(" ")
        windows |= {" ".join(w[i : i + 10]) for i in range(max(1, len(w) - 9))} if w != [""] else set()
    dirty = {r.doc_id for r in before.collect() if any(f" {x} " in f" {plain(r.text)} " for x in windows)}
    assert {r.doc_id for r in after.collect()} == {r.doc_id for r in before.collect()} - dirty
    before, after = seen["packing"]
    assert {r.doc_id for r in after.collect()} == {r.doc_id for r in before.collect()}
    assert benchmark_windows([("a", "")])[0].shape == (0, 10)


def test_empty_documents(spark, tiny, tmp_path):
    docs = table(spark, tiny, "documents").limit(0)
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, tiny)
        assert docs.count() == 0, name


def test_long_lines_across_a_large_host(spark, tiny):
    passage = " ".join(f"passage{j}" for j in range(50))
    rows = []
    for i in range(1000):
        own = " ".join(f"own{i}x{j}" for j in range(12))
        lines = [own, "Yes."] if i % 30 == 0 else [own]  # a short line on 3.4% of the pages stays
        rows.append((i, "\n".join([*lines, passage] if i % 100 < 2 else lines), "en", "h", 0))
    copied = " ".join(f"copied{j}" for j in range(20))
    rows += [(2000 + i, copied, "en", "h", 0) for i in range(40)]  # copies of one text are no boilerplate
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    got = {r.doc_id: r.text for r in corpus_pipeline.line_stage(spark, docs, tiny).collect()}
    assert got == {i: "\n".join(x for x in t.split("\n") if x != passage) for i, t, *_ in rows}


def test_rows_with_null_and_repeated_ids(spark, tiny):
    text = lambda name: " ".join(f"{name}{j}" for j in range(60))
    dirty = table(spark, tiny, "benchmark").where("size(split(text, ' ')) > 12").first().text
    rows = [(None, text("a")), (None, text("a") + " more"), (7, text("b")), (7, text("b")), (7, text("c")), (9, text("b") + " more"), (9, text("d")), (None, ""), (None, None)]
    frame = lambda rows: spark.createDataFrame([(i, t, "en", "h", 0) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    kept = lambda stage, rows: sorted(((r.doc_id, r.text) for r in stage(spark, frame(rows), tiny).collect()), key=repr)
    got = kept(corpus_pipeline.near_duplicate_stage, rows)
    assert len([t for _, t in got if t and t.startswith("a0 ")]) == 1
    assert [x for x in got if not (x[1] or "").startswith("a0 ")] == sorted([(7, text("b")), (7, text("c")), (9, text("d")), (None, ""), (None, None)], key=repr)
    rows = [(None, dirty), (None, text("a")), (7, text("b")), (7, text("b")), (7, dirty), (8, dirty), (8, dirty)]
    assert kept(corpus_pipeline.decontamination_stage, rows) == sorted([(None, text("a")), (7, text("b")), (7, text("b"))], key=repr)


def test_packing_runs_where_its_batches_are_bounded(spark, tiny, monkeypatch):
    """The packing was planned by whoever wrote its result, with batches of any number of bytes."""
    heaps = []
    monkeypatch.setattr(corpus_pipeline, "collect_garbage", heaps.append)
    pieces = corpus_pipeline.packing_stage(spark, table(spark, tiny, "documents"), tiny)
    assert "MapInArrow" not in pieces._jdf.queryExecution().executedPlan().toString()
    assert heaps == [spark]


def test_collect_garbage_reaches_the_jvm_that_runs_tasks(spark):
    beans = spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans
    runs = lambda: sum(b.getCollectionCount() for b in beans())
    before = runs()
    collect_garbage(spark)
    assert runs() > before
