"""Rows of op8's index: shingles and digests in few bytes, no link lost."""

import numpy as np

from typednet.llm import jaccard_join as jj


def test_places_come_back_and_keep_their_order():
    for shards in (1, 3, 750):
        first, low = jj._stretch(shards)
        tok = np.sort(jj.mix64(np.arange(5000, dtype=np.uint64)))
        home = ((tok >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32)).astype(np.int64)
        place = (tok - first[home]) >> low
        assert (tok >= first[home]).all() and int(place.max()) < 1 << 40
        for s in np.unique(home):
            mine = place[home == s]
            assert (np.diff(mine.astype(np.int64)) >= 0).all() and (jj._unpack_places(jj._pack_places(mine)) == mine).all()
        assert len(np.unique(np.stack([home.astype(np.uint64), place]), axis=1)[0]) == len(tok)


def test_a_prefix_shingle_takes_few_bytes(spark):
    """They took 16 bytes: 8 of the shingle, 8 of a digest."""
    docs = spark.createDataFrame([(i, " ".join(f"w{i}x{j}" for j in range(400))) for i in range(60)], "doc_id long, text string").coalesce(1)
    rows = jj._index_blocks(docs, 3, jj.Rule(90, 100), 2).where("shard >= 0").collect()
    size = sum(len(r["tokens"]) - 1024 + len(r["digest"]) for r in rows)
    n = sum(len(np.frombuffer(r["run"], np.uint16)) for r in rows)
    assert n > 4000 and size <= 10 * n


def test_links_across_many_shards(spark, monkeypatch):
    monkeypatch.setattr(jj, "SHARD_POSTINGS", 50)
    monkeypatch.setattr(jj, "BLOCK_POSTINGS", 300)
    base = [[f"w{i}x{j}" for j in range(200)] for i in range(12)]
    texts = [(10 * i + k, " ".join(b[:100] + ([f"new{k}"] if k else []) + b[100:])) for i, b in enumerate(base) for k in range(3)]
    got = {r["doc_id"]: r["component_id"] for r in jj.jaccard_groups(spark.createDataFrame(texts, "doc_id long, text string"), k=3, num=90, den=100).collect()}
    assert got == {i: i // 10 * 10 for i, _ in texts}
