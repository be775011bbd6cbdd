"""Each operator against brute force, and on nulls, empty and long texts, repeats, empty tables, extra columns."""

import collections
import hashlib
import math
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest

from typednet.llm import chat_format, decontaminate, jaccard_join, language_model, line_dedup, packing, quality_classifier, quality_rules, sharding, warc
from typednet.llm.common import SPACE_SPLIT, hash_words, new_folder, table

LONG = " ".join(f"w{i % 97}x{i % 89}" for i in range(30_000))
ODD = [(1, None), (2, ""), (3, " \t\n\x0b "), (None, "a text without an id, long enough to be judged as one. Yes."), (5, "Same words here and there."), (5, "Same words here and there."), (6, LONG), (7, "éÉ ñ ü — “q” 中文 \U0001f600 <|im_end|> \\0 it's 10% #1\nline two\nline two"), (8, "x")]


@pytest.fixture(scope="module")
def odd(spark):
    """Rows with every oddity, and extra columns whose names clash with the operators' own."""
    rows = [(i, t, "k", None if i == 1 else "h", 0, 1, 2, "z") for i, t in ODD]
    return spark.createDataFrame(rows, "doc_id long, text string, shard string, source string, n int, slot int, id int, score string")


@pytest.fixture(scope="module")
def none(odd):
    return odd.limit(0)


def words(text, pattern="[^\x20\x09-\x0d]+"):
    return re.findall(pattern, (text or "").translate({c: c + 32 for c in range(65, 91)}))


def same_as_sql(df, duck, sql):
    got, cols = [tuple(r) for r in df.collect()], df.columns
    res = duck.execute(sql)
    names = [x[0] for x in res.description]
    want = res.fetchall()
    flat = lambda rows, c: sorted(repr([r[c.index(x)] for x in sorted(c)]) for r in rows)
    assert sorted(names) == sorted(cols) and flat(got, cols) == flat(want, names)


@pytest.mark.parametrize("module", [quality_rules, line_dedup, decontaminate, chat_format])
def test_queries_against_sql(spark, tiny, duck, module):
    same_as_sql(module.query(spark, tiny), duck, module.SQL)


def test_native_queries_run_no_python(spark, tiny):
    for module in (quality_rules, line_dedup, chat_format):
        plan = module.query(spark, tiny)._jdf.queryExecution().executedPlan().toString()
        assert not re.search("Python|Pandas|Arrow", plan)


def test_quality_rules_on_odd_rows(odd, none):
    got = {r["doc_id"]: r for r in quality_rules.quality_rules(odd).collect()}
    assert got[1]["n_words"] == 0 and got[1]["base_failed"] and not got[2]["kept"] and got[3]["word_chars"] == 0
    assert got[7]["n_dup_lines"] == 1 and got[7]["n_symbols"] == 6  # < | | > % #
    w = words(ODD[6][1])
    win = collections.Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    assert got[6]["n_repeat_words"] == len({p for i in range(len(w) - 4) if win[tuple(w[i : i + 5])] > 1 for p in range(i, i + 5)})
    assert quality_rules.quality_rules(none).count() == 0


def test_quality_rules_drop_failing_lines(spark):
    text = "A clean line that ends well, with more than ten words in it.\nHome | Shop | Cart | About\nWe use a cookie policy here.\nAnother clean line that ends well and is long enough too."
    r = quality_rules.quality_rules(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert r["kept"] and r["n_failed_lines"] == 2 and r["clean_text"].count("\n") == 1
    bad = quality_rules.quality_rules(spark.createDataFrame([(1, "good words end here.\n" + " ".join(["menu | shop | cart | about"] * 3) + " one two three four five")], "doc_id long, text string")).first()
    assert not bad["kept"]


@pytest.mark.parametrize("order, mu, decay", [(2, 100.0, 1.0), (3, language_model.MU, language_model.DECAY), (4, 5.0, 0.1)])
def test_language_model_against_brute_force(spark, tiny, monkeypatch, order, mu, decay):
    df = table(spark, tiny, "documents")
    toks = {r.doc_id: [*words(r.text), None] for r in df.collect()}
    train = {i for i in toks if zlib.crc32(str(i).encode()) % 10}
    c = collections.Counter(w for i in train for w in toks[i])
    n, z = sum(c.values()), math.log10(sum(c.values()) + 0.1 * (len(c) + 1))

    def grams(t):
        """Of each token: the token after its 1, 2, ... previous ones."""
        padded = ["<s>\n"] * (order - 1) + t
        return [[tuple(padded[i - k : i + 1]) for k in range(1, order)] for i in range(order - 1, len(padded))]

    seen = collections.Counter(g for i in train for gs in grams(toks[i]) for g in gs)
    context = collections.Counter()
    for g, k in seen.items():
        context[g[:-1]] += k
    scale = [decay ** (order - 1 - k) for k in range(1, order)]

    def log_p(gs):
        p = 10 ** (math.log10(c[gs[0][-1]] + 0.1) - z)
        return math.log10((sum(a * seen[g] for a, g in zip(scale, gs, strict=True)) + mu * p) / (sum(a * context[g[:-1]] for a, g in zip(scale, gs, strict=True)) + mu))

    for shard_tokens in (1 << 21, 9000):  # the second splits frequent words over shards
        monkeypatch.setattr(language_model, "SHARD_TOKENS", shard_tokens)
        for r in language_model.score_documents(df, order=order, mu=mu, decay=decay).collect():
            t = toks[r.doc_id]
            assert (r.n_tokens, r.n_known, r.train_tokens, r.held_out) == (len(t), sum(c[w] > 0 for w in t), n, r.doc_id not in train)
            assert abs(r.base_score - sum(math.log10(c[w] + 0.1) - z for w in t)) < 1e-6 * abs(r.base_score)
            assert abs(r.score - sum(map(log_p, grams(t)))) < 2e-4 * len(t) + 1e-3


def test_language_model_on_odd_rows(odd, none):
    got = language_model.score_documents(odd).collect()
    assert len(got) == len(ODD) and sum(r.doc_id is None for r in got) == 1
    assert {r.n_tokens for r in got if r.doc_id in (1, 2, 3)} == {1}
    assert language_model.score_documents(none).count() == 0


def test_elias_fano():
    rng = np.random.default_rng(1)
    for universe in (1, 10, 1000, 10**9, 10**15, 2**61, 2**63 - 6):
        for n in (1, 5, 2000):
            v = np.sort(rng.integers(0, universe, n))
            ef = language_model.EliasFano(v, universe)
            assert (ef.get(np.arange(n)) == v).all()
            x = rng.integers(0, universe + 5, 300)
            i, value = ef.successor(x)
            j = np.searchsorted(v, x)
            assert (i == j).all() and (value == np.where(j < n, v[np.minimum(j, n - 1)], -1)).all()
            assert len(ef.high) + len(ef.low) <= n * (ef.low_bits + 3) / 8 + 16
            assert (ef.all() == v).all()
    for width in (0, 1, 7, 16, 58, 63):
        v = rng.integers(0, 1 << width, 70_000)
        assert (language_model.read_bits(language_model.pack_bits(v, width), width, np.arange(len(v))) == v).all()
    keys = np.sort(rng.integers(0, 2**63 - 1, 1000))
    assert (language_model.ascending_from(pa.py_buffer(language_model.ascending_to_bytes(keys))) == keys).all()


def test_sharding(odd, none, spark, tiny):
    rows = sharding.assign_shards(odd).collect()
    assert len(rows) == len(ODD)
    for r in rows:
        assert r.grown_shard in (r.shard, 24) and r.law == "key"
    rows = sharding.query(spark, tiny).collect()
    by = collections.defaultdict(list)
    for r in rows:
        by[r.shard].append(r.slot)
        assert r.grown_shard in (r.shard, 24)
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    text = {r.doc_id: (r.text or "").encode() for r in table(spark, tiny, "documents").collect()}
    assert all(r.size == len(text[r.doc_id]) + 8 and r.text_crc32 == zlib.crc32(text[r.doc_id]) for r in rows)
    assert sharding.assign_shards(none).count() == 0


def test_jump_hash_moves_the_least():
    keys = np.arange(20_000)
    for n in (1, 2, 7, 24):
        a, b = sharding.jump_hash(keys, n), sharding.jump_hash(keys, n + 1)
        assert (a < n).all() and ((a == b) | (b == n)).all()
        assert abs((b == n).mean() - 1 / (n + 1)) < 0.02


def test_warc_round_trip(spark, tiny):
    pages = [(r.page_id, r.url, r.html) for r in table(spark, tiny, "pages").limit(20).collect()]
    pages += [(100, "http://a/é x", pages[3][2]), (101, None, None), (102, "u", ""), (103, "u", ""), (None, "u", "no id"), (104, "u", "x\r\n\r\nWARC/1.1\r\n")]
    df = spark.createDataFrame([(*p, "extra") for p in pages], "page_id long, url string, html string, digest string")
    folder = new_folder(spark, "warc-test")
    index = warc.write_archives(df, folder)
    got = {r.page_id: r for r in warc.read_records(index, folder, with_payload=True).collect()}
    assert len(got) == len(pages)
    first = {}
    for pid, _, html in sorted((p for p in pages if p[0] is not None), key=lambda p: p[0]):
        raw = (html or "").encode()
        want = first.setdefault(raw, pid)
        r = got[pid]
        assert (r.payload_bytes, r.payload_digest) == (len(raw), warc.sha1_base32(raw))
        assert (r.record_type, r.refers_to) == (("response", None) if want == pid else ("revisit", want))
        assert bytes(r.payload) == (raw if want == pid else b"")
    some = index.where("page_id in (3, 100)")
    assert warc.read_records(some, folder).count() == 2
    assert warc.write_archives(df.limit(0), new_folder(spark, "warc-test")).count() == 0
    whole = warc.write_archives(df, folder2 := new_folder(spark, "warc-test"), min_bytes=10**9)
    assert {r.record_type for r in warc.read_records(whole, folder2).collect()} == {"response"}


def test_line_dedup(spark, odd, none):
    rows = [(i, f"own line {i}\nshared by all\n\n", "h", 1) for i in range(20)] + [(99, "shared by all", None, 1), (98, None, "h", 1)]
    got = {r.doc_id: r for r in line_dedup.line_dedup(spark.createDataFrame(rows, "doc_id long, text string, source string, n int")).collect()}
    assert got[3].text == "own line 3\n\n" and got[3].n_dropped == 1 and got[99].text == "shared by all" and got[98].text is None
    assert line_dedup.line_dedup(odd).count() == len(ODD) and line_dedup.line_dedup(none).count() == 0


def test_decontamination_edges(spark, odd, none):
    bench = spark.createDataFrame([("b", "w0x0 w1x1 W2X2 w3x3"), ("a", "w0x0 w1x1 w2x2 w3x3"), ("c", None), ("d", "...")], "item_id string, text string")
    got = {r.doc_id: r for r in decontaminate.decontaminate(odd, bench).collect()}
    assert got[6].contaminated and got[6].n_items == 2 and got[6].items_sha256 == hashlib.sha256(b"a,b").hexdigest()
    assert not got[8].contaminated and got[1].n_words == 0 and len(got) == len({i for i, _ in ODD})
    assert decontaminate.decontaminate(odd, bench.limit(0)).where("contaminated").count() == 0
    assert decontaminate.decontaminate(none, bench).count() == 0


def test_index_phrases_and_proximity(spark):
    df = spark.createDataFrame([(1, "a b c d e"), (2, "a x b c"), (3, "c b a")], "doc_id long, text string")
    row = decontaminate.build_index(df.coalesce(1)).first().asDict()
    seg = decontaminate.Segment({k: bytes(v) for k, v in row.items()})
    p, n, *_ = decontaminate.benchmark_windows([("i", "a b c")])
    docs = lambda s: sorted((np.searchsorted(seg.doc_at, np.maximum(seg.search(p, n, s)[1], 0), side="right")).tolist())
    assert docs(0) == [1] and set(docs(1)) == {1, 2}


def test_chat_round_trip(spark):
    hostile = chat_format.HOSTILE
    rows = [(1, 0, "user", hostile), (1, 1, "assistant", "\\0 \\1 <|im_start|>x\n<|im_end|>\n"), (1, 2, "assistant", None), (2, 0, "a\nb\\2", "<|"), (2, 0, "assistant", "tie"), (3, 0, None, ""), (None, 1, "user", "no id"), (4, 0, "assistant", LONG)]
    df = spark.createDataFrame([(*r, "e") for r in rows], "conv_id long, turn long, role string, text string, formatted string")
    done = chat_format.format_chats(df)
    for r in done.withColumn("p", chat_format.parse(chat_format.F.col("formatted"))).collect():
        assert [(x.role, x.text) for x in r.p] == [(x.role, x.text) for x in r.source]
        assert [r.formatted[s.start : s.start + s.len] for s in r.loss_spans] == [x.raw for x in r.p if x.role == "assistant"]
    got = {r.conv_id: r for r in chat_format.read_back(done).collect()}
    assert got[1].loss_sha256 == hashlib.sha256("\\0 \\1 <|im_start|>x\n<|im_end|>\n".encode()).hexdigest() and got[4].loss_chars == len(LONG)
    assert chat_format.format_chats(df.limit(0)).count() == 0


def brute_groups(rows, k, num):
    sets = {}
    for i, t in rows:
        w = words(t)
        sets.setdefault(i, frozenset(tuple(w[j : j + k]) for j in range(max(1, len(w) - k + 1))) if w else frozenset())
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


def chain_of_copies():
    """Texts that each differ a little from the one before: groups by long chains, with no common centre."""
    rng = np.random.default_rng(11)
    base = [f"t{x}" for x in rng.integers(0, 5000, 120)]
    rows = []
    for i in range(60):
        rows.append((1000 + i, " ".join(base)))
        base[int(rng.integers(0, 120))] = f"n{i}"
    return rows


@pytest.mark.parametrize(("k", "num"), [(3, 90), (5, 80)])
def test_jaccard_groups(spark, tiny, k, num):
    rows = [(r.doc_id, r.text) for r in table(spark, tiny, "documents").collect()] + chain_of_copies() + [(5000, "a b c"), (5001, "A B C"), (5002, "a b"), (5003, "")]
    df = spark.createDataFrame([(*r, 0) for r in rows], "doc_id long, text string, n int")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.jaccard_groups(df, k, num, 100).collect()}
    assert got == brute_groups(rows, k, num)


def test_jaccard_repeated_rows(spark):
    rng = np.random.default_rng(7)
    rows = []
    for i in range(0, 40, 2):
        a = [f"v{x}" for x in rng.integers(0, 100_000, 200)]
        b = [*a[:100], f"new{i}", *a[101:]]
        rows += [(i, " ".join(a))] * 30 + [(i + 1, " ".join(b))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = jaccard_join.jaccard_groups(df, 3, 90, 100).collect()
    assert len(got) == len(rows) and {r.doc_id: (r.n_shingles, r.component_id) for r in got} == brute_groups(rows, 3, 90)


def test_jaccard_odd_rows(odd, none):
    got = jaccard_join.jaccard_groups(odd, 3, 90, 100).collect()
    assert len(got) == len(ODD) and {r.component_id for r in got if r.doc_id == 5} == {5} and [r.component_id for r in got if r.doc_id is None] == [None]
    assert jaccard_join.jaccard_groups(none, 3, 90, 100).count() == 0


def test_signature_tree_loses_no_pair():
    rng = np.random.default_rng(2)
    sets = [np.unique(rng.integers(0, 2**62, int(rng.integers(5, 60))).astype(np.uint64)) for _ in range(40)]
    sets += [np.unique(np.append(s[1:], rng.integers(0, 2**62, 1).astype(np.uint64))) for s in sets]
    rule = jaccard_join.Rule(90, 100)
    order = sorted(range(len(sets)), key=lambda i: len(sets[i]))
    sets = [sets[i] for i in order]
    bm = np.frombuffer(b"".join(jaccard_join._bitmap(s) for s in sets), np.uint8).reshape(len(sets), -1).view(np.uint64)
    i, j = jaccard_join.SignatureTree(bm, np.array([len(s) for s in sets]), np.arange(len(sets))).pairs(rule)
    got = set(zip(i.tolist(), j.tolist(), strict=True))
    for a in range(len(sets)):
        for b in range(a + 1, len(sets)):
            inter = len(np.intersect1d(sets[a], sets[b]))
            if rule.links(inter, len(sets[a]) + len(sets[b]) - inter):
                assert (a, b) in got
    assert len(got) < len(sets) ** 2 / 8


def test_classifier(spark, odd, none):
    docs, labels = (table(spark, "/root/testdata/sf0.01", t) for t in ("documents", "labels"))
    model = quality_classifier.train(docs, labels)
    got = {r.doc_id: r for r in quality_classifier.score_quality(docs, model).collect()}
    held = [(got[r.doc_id].score, r.quality) for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    good, bad = [s for s, y in held if y], [s for s, y in held if not y]
    assert np.mean([g > b for g in good for b in bad]) > 0.9
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 5 == 0) and r.predicted == int(r.score >= 0.3) and 0 <= r.score <= 1 for i, r in got.items())
    assert quality_classifier.score_quality(odd, model).count() == len(ODD) and quality_classifier.score_quality(none, model).count() == 0
    assert quality_classifier.train(docs, labels.limit(0)).bias == 0.0


def test_packing(spark, odd, none):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.default_tokenizer())
    rows = [(r.doc_id, r.text) for r in table(spark, "/root/testdata/sf0.001", "documents").collect()] + [(i, t) for i, t in ODD if i is not None and i != 5]
    rows = [(10_000 + k, t) for k, (_, t) in enumerate(rows)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(2)
    pieces = packing.pack_documents(df, with_ids=True).collect()
    want = {i: [*tok.encode(t or "", add_special_tokens=False).ids, 2] for i, t in rows}
    by_doc, by_seq = collections.defaultdict(list), collections.defaultdict(list)
    for p in pieces:
        assert p.ids_crc32 == zlib.crc32(np.array(p.ids, "<u4").tobytes()) and p.length == len(p.ids) and p.doc_tokens == len(want[p.doc_id])
        by_doc[p.doc_id].append((p.start, p.ids))
        by_seq[p.sequence_id].append((p.offset, p.length))
    assert {i: [x for _, ids in sorted(v) for x in ids] for i, v in by_doc.items()} == want
    for v in by_seq.values():
        at = 0
        for off, n in sorted(v):
            assert off == at
            at += n
        assert at <= 4096 and at & (at - 1) == 0  # full, or a power of two: nothing is padded
    assert packing.pack_documents(odd).selectExpr("sum(length)").first()[0] > 0 and packing.pack_documents(none).count() == 0


def test_packing_balances_cost():
    rng = np.random.default_rng(4)
    pieces = packing.pack(rng.integers(1, 6000, 3000))
    load = collections.defaultdict(float)
    for _, _, n, s, _ in pieces:
        load[s] += packing.cost(n) if n < packing.CAPACITY else 0
    assert len(pieces) < 2 * 3000
    # sequences of several pieces: as balanced as packing.cost allows, far from what filling in order gives
    mixed = np.array([load[s] for s, k in collections.Counter(s for *_, s, _ in pieces).items() if k > 1])
    spread = mixed.std() / mixed.mean()
    lengths = np.array([n for _, _, n, _, _ in pieces if n < packing.CAPACITY])
    order, filled = rng.permutation(lengths), [[]]
    for n in order:
        if sum(filled[-1]) + n > packing.CAPACITY:
            filled.append([])
        filled[-1].append(n)
    plain = np.array([sum(packing.cost(n) for n in f) for f in filled])
    assert spread < 0.7 * plain.std() / plain.mean()


def test_jaccard_hot_bucket_in_parts(spark, monkeypatch):
    """Texts that share one passage and little else: large buckets, dealt to cells of few texts."""
    monkeypatch.setattr(jaccard_join, "TREE_ROWS", 8)
    monkeypatch.setattr(jaccard_join, "LEADER_ROUNDS", 1)
    rng = np.random.default_rng(21)
    shared = [f"s{j}" for j in range(12)]
    rows = []
    for i in range(0, 120, 2):
        own = [f"o{i}x{j}" for j in range(int(rng.integers(25, 35)))]
        rows += [(i, " ".join(shared + own)), (i + 1, " ".join(shared + own[:-1]))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for num in (30, 80, 90):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.jaccard_groups(df, 3, num, 100).collect()}
        assert got == brute_groups(rows, 3, num)


def test_near_matches_against_brute_force(spark, monkeypatch):
    """Proximity: every word of a window within `slack` places of its own, in benchmark blocks of two phrases."""
    monkeypatch.setattr(decontaminate, "MAX_PHRASES", 2)
    rng = np.random.default_rng(5)
    vocab = [f"v{j}" for j in range(6)]
    docs = [(i, " ".join(rng.choice(vocab, int(rng.integers(0, 30))))) for i in range(40)] + [(None, "v0 v1 v2 v3"), (50, None)]
    items = [("a", "v0 v1 v2 v3 v4"), ("b", "v5 v4 v3"), ("c", "v1"), ("d", None), ("a2", "v0 v1 v2 v3")]
    index = decontaminate.build_index(spark.createDataFrame(docs, "doc_id long, text string"))
    for slack in (0, 1, 2):
        got = sorted(((r.doc_id, r.item_id, r.position, r.exact) for r in decontaminate.find_matches(index, items, 4, slack).collect()), key=repr)
        want = set()
        for i, t in docs:
            w = words(t)
            for item, text in items:
                b = words(text)
                n = min(4, len(b))
                for g in {tuple(b[j : j + n]) for j in range(len(b) - n + 1)} if b else ():
                    for at in range(-slack, len(w) + slack):
                        near = lambda j, d: 0 <= at + j + d < len(w) and w[at + j + d] == g[j]  # noqa: B023, E731
                        if all(any(near(j, d) for d in range(-slack, slack + 1)) for j in range(n)):
                            want.add((i, item, at, all(near(j, 0) for j in range(n))))
        assert set(got) >= want and {x[:3] for x in got} == {x[:3] for x in want}
        assert [x for x in got if x[3]] == sorted((x for x in want if x[3]), key=repr)


def test_line_dedup_with_clashing_columns(spark):
    rows = [(i, "a b c\nown %d" % i if i < 8 else None, "h" if i % 2 else None, 1, 2, 3, 4, 5) for i in range(10)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, flagged int, host int, n_lines int, pages int, n int")
    out = line_dedup.line_dedup(df, ratio=0.3, min_pages=2)
    assert out.columns == ["doc_id", "text", "source", "flagged", "host", "pages", "n", "n_lines", "n_dropped"]
    got = {r.doc_id: r for r in out.collect()}
    assert got[1].text == "own 1" and got[2].text == "own 2" and got[1].n_dropped == 1 and got[3].flagged == 1 and got[9].text is None and got[9].n_lines == 0


def test_classifier_forward_pass_word_by_word():
    """Scores against averages made one word and one n-gram at a time."""
    m = (1 << 64) - 1
    point = int(quality_classifier._POINT)
    weights = np.random.default_rng(3).normal(size=1 << quality_classifier.BUCKET_BITS)
    model = quality_classifier.SubwordClassifier(weights, -0.25)

    def bucket(h):
        return int(quality_classifier._bucket(np.array([h], np.uint64))[0])

    def one(text):
        values, last = [], None
        for word in words(text, "[^\x20\x09-\x0d]+"):
            raw = word.encode()
            values.append(weights[bucket(int(hash_words(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]), SPACE_SPLIT)[0][0]))])
            for g in quality_classifier.GRAMS:
                for i in range(len(word) - g + 1):
                    h = g
                    for c in word[i : i + g]:
                        h = ((h ^ ord(c)) * point) & m
                        h ^= h >> 29
                    values.append(weights[bucket((h + (i == 0) + 2 * (i + g == len(word))) & m)])
            if word == last:
                values.append(weights[quality_classifier.REPEAT])
            last = word
        return 1 / (1 + math.exp(-(sum(values) / max(len(values), 1) - 0.25)))

    texts = [(t or "").lower() for _, t in ODD] + ["a a a b b", "ab abc abcd abcde", "naïve \U0001f600\U0001f600\U0001f600 中文中文中文"]
    raw = [t.encode() for t in texts]
    got = model.score(np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(r) for r in raw])]))
    assert np.allclose(got, [one(t) for t in texts], atol=1e-9)


def test_packing_holds_few_encodings_at_once(monkeypatch):
    """Encodings are large objects: a chunk of new words made all of them at once, and a worker's peak with it."""
    tokens = packing.WordTokens(packing.default_tokenizer())
    seen, model = [], tokens.model

    class Counting:
        def encode_batch(self, words, **kw):
            seen.append(len(words))
            return model.encode_batch(words, **kw)

    tokens.model = Counting()
    text = " ".join(f"w{i}" for i in range(10_000)).encode()
    flat, at = tokens.encode(np.frombuffer(text, np.uint8), np.array([0, len(text)]))
    assert sum(seen) == 10_000 and max(seen) <= packing.LEARN_WORDS
    assert flat[:-1].tolist() == [i for w in text.decode().split() for i in model.encode(w, add_special_tokens=False).ids] and at.tolist() == [0, len(flat)]
