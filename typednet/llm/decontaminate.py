"""Benchmark decontamination by a distributed positional inverted index.

The index is partitioned by documents: a segment holds, for some megabytes of text, sorted term
hashes, where their postings begin, and ascending token positions (documents are set apart by a gap,
so no phrase runs over their ends). Segments are rows of a table in the shared folder. A search runs
over every segment: each phrase starts from the postings of its rarest term there; the positions,
less that term's offset, are intersected with the postings of the next rarest term, and so on.

The phrases are the stated query set: the distinct windows of the benchmark, at most MAX_PHRASES in
one broadcast block; a larger benchmark is searched block by block, and a task holds one block at a time.
find_matches gives the places themselves, and with a slack near matches too (proximity).

Defined results: a null text has no words; an item without words matches nothing; equal items are
counted each; repeated document rows are judged each; extra columns are ignored. A row with a null
id is judged too. A very long text is one segment's. An empty benchmark hits nothing; no documents give no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ALNUM, by_batches, hash_words, lower_ascii, materialise, ragged, table, text_chunks

WINDOW = 10
SEGMENT_TOKENS = 1 << 19
GAP = 64  # positions between documents: also the widest slack of a proximity search
MAX_PHRASES = 200_000
RUN_POSTINGS = 1 << 19  # postings from which one round of a search starts

INDEX_SCHEMA = "doc_ids binary, id_null binary, doc_at binary, doc_words binary, terms binary, term_at binary, positions binary"


def _words(data, offsets):
    return hash_words(lower_ascii(data), offsets, ALNUM)


def build_index(docs: DataFrame, vocabulary: np.ndarray | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Segments of the index. With a vocabulary (sorted hashes), postings of its terms only are stored."""
    spark = docs.sparkSession
    vocab = None if vocabulary is None else spark.sparkContext.broadcast(vocabulary)

    def segment(parts):
        ids = pa.concat_arrays([p[0] for p in parts])
        counts = np.concatenate([p[2] for p in parts])
        words = np.concatenate([p[1] for p in parts])
        at = np.cumsum(counts + GAP) - (counts + GAP)
        pos = ragged(at, counts).astype(np.int32)
        if vocab is not None:
            terms = vocab.value
            code = np.minimum(np.searchsorted(terms, words), max(len(terms) - 1, 0))
            hit = terms[code] == words if len(terms) else np.zeros(len(words), bool)
            code, pos = code[hit], pos[hit]
        else:
            terms, code = np.unique(words, return_inverse=True)
        order = np.argsort(code.astype(np.uint16) if len(terms) < 65536 else code, kind="stable")
        used, first = np.unique(code[order], return_index=True)
        buffers = [ids.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64), np.asarray(ids.is_null()), at.astype(np.int64), counts.astype(np.int32), terms[used], np.append(first, len(order)).astype(np.int32), pos[order]]
        names = [x.split()[0] for x in INDEX_SCHEMA.split(", ")]
        return pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in buffers], names=names)

    def build(batches):
        parts, held = [], 0
        for b in batches:
            for first, data, offsets in text_chunks(b.column(1)):
                words, at = _words(data, offsets)
                n = len(offsets) - 1
                parts.append((b.column(0).slice(first, n), words, np.diff(at)))
                held += len(words) + n * GAP // 4
                if held >= SEGMENT_TOKENS:
                    yield segment(parts)
                    parts, held = [], 0
        if parts:
            yield segment(parts)

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(by_batches(build), INDEX_SCHEMA)


class Segment:
    def __init__(self, row: dict):
        get = lambda n, t: np.frombuffer(row[n], t)
        self.doc_ids, self.id_null, self.doc_at, self.doc_words = get("doc_ids", np.int64), get("id_null", bool), get("doc_at", np.int64), get("doc_words", np.int32)
        self.terms, self.term_at, self.positions = get("terms", np.uint64), get("term_at", np.int32).astype(np.int64), get("positions", np.int32)
        # one sorted key per posting: membership of (term, position) is one binary search
        self.keys = np.repeat(np.arange(len(self.terms), dtype=np.int64) << 32, np.diff(self.term_at)) | self.positions

    def search(self, phrases: np.ndarray, sizes: np.ndarray, slack: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """(phrase, position of its first word) of all occurrences.

        phrases: term hashes, one phrase per row, `sizes` words in each. With slack, a phrase stands at a
        position if every term has an occurrence at most so many words before or after its place; which
        term is rarest only decides where the search begins.
        """
        none = np.zeros(0, np.int64), np.zeros(0, np.int64)
        if not len(self.terms) or not len(phrases):
            return none
        code = np.minimum(np.searchsorted(self.terms, phrases), len(self.terms) - 1)
        real = np.arange(phrases.shape[1]) < sizes[:, None]
        known = (self.terms[code] == phrases) | ~real
        alive = np.flatnonzero(known.all(axis=1))
        if not len(alive):
            return none
        df = np.diff(self.term_at)
        code, real = code[alive], real[alive]
        rarity = np.argsort(np.where(real, df[code], np.iinfo(np.int64).max), axis=1, kind="stable")
        lead = rarity[:, 0]
        lead_code = code[np.arange(len(alive)), lead]
        found_p, found_s = [], []
        # phrases in runs, so that the candidates of one run stay bounded
        weight = np.cumsum(df[lead_code])
        cuts = np.unique(np.concatenate([[0], np.searchsorted(weight, np.arange(RUN_POSTINGS, int(weight[-1]), RUN_POSTINGS)), [len(alive)]]))
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            span = np.arange(lo, hi)
            n = df[lead_code[span]]
            which = np.repeat(span, n)
            start = self.positions[ragged(self.term_at[lead_code[span]], n)].astype(np.int64) - np.repeat(lead[span], n)
            if slack:
                shift = np.arange(-slack, slack + 1)
                which, start = np.repeat(which, len(shift)), (start[:, None] + shift).ravel()
            ok = start >= -slack
            which, start = which[ok], start[ok]
            for r in range(1, phrases.shape[1]):
                place = rarity[which, r]
                want = real[which, place]
                base = code[which, place] << 32
                target = np.maximum(start + place - slack, 0)
                i = np.searchsorted(self.keys, base | target)
                got = self.keys[np.minimum(i, len(self.keys) - 1)]
                hit = ~want | ((i < len(self.keys)) & (got >= (base | target)) & (got <= base + start + place + slack))
                which, start = which[hit], start[hit]
                if not len(which):
                    break
            found_p.append(alive[which])
            found_s.append(start)
        return np.concatenate(found_p), np.concatenate(found_s)


def benchmark_windows(rows: list[tuple[object, str | None]], window: int = WINDOW):
    """(phrases, sizes, item of each (phrase, item) link, phrase of each link, item ids) of a benchmark."""
    texts = pa.array([t for _, t in rows], pa.string())
    seen: dict[bytes, int] = {}
    link_phrase, link_item, sizes, phrases = [], [], [], []
    for first, data, offsets in text_chunks(texts):
        words, at = _words(data, offsets)
        for k in range(len(offsets) - 1):
            mine = words[at[k] : at[k + 1]]
            if not len(mine):
                continue
            n = min(window, len(mine))
            for x in {mine[i : i + n].tobytes() for i in range(len(mine) - n + 1)}:
                if x not in seen:
                    seen[x] = len(seen)
                    row = np.zeros(window, np.uint64)
                    row[:n] = np.frombuffer(x, np.uint64)
                    phrases.append(row)
                    sizes.append(n)
                link_phrase.append(seen[x])
                link_item.append(first + k)
    shape = np.array(phrases, np.uint64).reshape(-1, window)
    return shape, np.array(sizes, np.int64), np.array(link_item, np.int64), np.array(link_phrase, np.int64), [str(i) for i, _ in rows]


HIT_SCHEMA = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"
MATCH_SCHEMA = "doc_id long, item_id string, position long, exact boolean"


class QuerySet:
    """Windows of a benchmark in broadcast blocks of at most MAX_PHRASES, which a task holds one at a time."""

    def __init__(self, spark, benchmark: list[tuple[object, str | None]], window: int):
        phrases, sizes, link_item, link_phrase, names = benchmark_windows(benchmark, window)
        order = np.argsort(link_phrase, kind="stable")
        link_item, link_at = link_item[order], np.searchsorted(link_phrase[order], np.arange(len(phrases) + 1))
        self.names = spark.sparkContext.broadcast(names)
        self.blocks = []
        for lo in range(0, len(phrases), MAX_PHRASES):
            hi = min(lo + MAX_PHRASES, len(phrases))
            self.blocks.append(spark.sparkContext.broadcast((phrases[lo:hi], sizes[lo:hi], link_item[link_at[lo] : link_at[hi]], link_at[lo : hi + 1] - link_at[lo])))

    def each(self):
        for block in self.blocks:
            yield block.value
            if len(self.blocks) > 1:
                del block._value  # read again from the executor's copy when it is next needed


def _linked_items(doc, which, link_item, link_at):
    """Distinct doc << 32 | item of the phrases found."""
    pair = np.unique(doc << 32 | which)
    p = pair & 0xFFFFFFFF
    n = link_at[p + 1] - link_at[p]
    return np.unique(np.repeat(pair >> 32, n) << 32 | link_item[ragged(link_at[p], n)])


def search_index(index: DataFrame, benchmark: list[tuple[object, str | None]], window: int = WINDOW) -> DataFrame:
    """Per indexed document: words inside benchmark windows and the items these windows come from."""
    asked = QuerySet(index.sparkSession, benchmark, window)

    def judge(seg: Segment):
        n_docs = len(seg.doc_ids)
        size = int(seg.doc_at[-1] + seg.doc_words[-1] + GAP + 1) if n_docs else 1
        edge, items = np.zeros(size, np.int64), np.zeros(0, np.int64)
        for phrases, sizes, link_item, link_at in asked.each():
            which, start = seg.search(phrases, sizes)
            if len(which):
                # words covered by any occurrence, from the starts and ends of intervals
                edge += np.bincount(start, minlength=size) - np.bincount(start + sizes[which], minlength=size)
                items = np.union1d(items, _linked_items(np.searchsorted(seg.doc_at, start, side="right") - 1, which, link_item, link_at))
        covered = np.concatenate([[0], np.cumsum(np.cumsum(edge) > 0)])
        n_hit = covered[seg.doc_at + seg.doc_words] - covered[seg.doc_at]
        owner, names = items >> 32, asked.names.value
        n_items = np.bincount(owner, minlength=n_docs)[:n_docs]
        sha = np.full(n_docs, hashlib.sha256(b"").hexdigest(), object)
        for d in np.unique(owner).tolist():
            mine = items[np.searchsorted(owner, d) : np.searchsorted(owner, d, side="right")] & 0xFFFFFFFF
            sha[d] = hashlib.sha256(",".join(sorted(names[i] for i in mine.tolist())).encode()).hexdigest()
        cols = [pa.array(seg.doc_ids, mask=seg.id_null), pa.array(seg.doc_words.astype(np.int64)), pa.array(n_hit.astype(np.int64)), pa.array(n_items.astype(np.int64)), pa.array(sha, pa.string()), pa.array(n_hit > 0)]
        return pa.RecordBatch.from_arrays(cols, names=[x.split()[0] for x in HIT_SCHEMA.split(", ")])

    return _over_segments(index, judge, HIT_SCHEMA)


def find_matches(index: DataFrame, benchmark: list[tuple[object, str | None]], window: int = WINDOW, slack: int = 0) -> DataFrame:
    """One row per place where a window of an item stands: doc_id, item_id, position (words before it), exact.

    With slack, windows count whose words each stand at most so many places off; exact tells which have none off.
    A near window's position may lie up to `slack` words before the document's first.
    """
    if not 0 <= slack <= GAP // 2:
        raise ValueError(f"slack is at most {GAP // 2}: documents lie {GAP} positions apart")
    asked = QuerySet(index.sparkSession, benchmark, window)

    def matches(seg: Segment):
        found = [[], [], [], []]
        for phrases, sizes, link_item, link_at in asked.each():
            which, start = seg.search(phrases, sizes, slack)
            sure = np.isin(which << 40 | start + slack, (lambda w, s: w << 40 | s + slack)(*seg.search(phrases, sizes))) if slack else np.ones(len(which), bool)
            n = link_at[which + 1] - link_at[which]
            doc = np.repeat(np.maximum(np.searchsorted(seg.doc_at, start + slack, side="right") - 1, 0), n)
            for c, x in zip(found, (doc, link_item[ragged(link_at[which], n)], np.repeat(start, n) - seg.doc_at[doc], np.repeat(sure, n)), strict=True):
                c.append(x)
        doc, item, at, sure = (np.concatenate(c) if c else np.zeros(0, np.int64) for c in found)
        names = asked.names.value
        cols = [pa.array(seg.doc_ids[doc], mask=seg.id_null[doc]), pa.array([names[i] for i in item.tolist()], pa.string()), pa.array(at, pa.int64()), pa.array(sure.astype(bool))]
        return pa.RecordBatch.from_arrays(cols, names=[x.split()[0] for x in MATCH_SCHEMA.split(", ")])

    return _over_segments(index, matches, MATCH_SCHEMA).distinct()


def _over_segments(index: DataFrame, answer, schema: str) -> DataFrame:
    def run(batches):
        for b in batches:
            for k in range(b.num_rows):
                yield answer(Segment({n: b.column(n)[k].as_buffer() for n in b.schema.names}))

    return index.mapInArrow(by_batches(run), schema)


def decontaminate(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """Index all words of the documents, keep the index in the shared folder, and search the benchmark's windows in it.

    The benchmark's texts, the query set, are read to the driver.
    """
    items = [(r[0], r[1]) for r in benchmark.select("item_id", "text").toLocalIterator()]
    return search_index(materialise(build_index(docs, None, id_col, text_col), "positional-index"), items, window)


def query(spark, sf_dir: str) -> DataFrame:
    return decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
SQL = rf"""
with d as (select row_number() over () as r, doc_id, {_WORDS} as w from documents),
b as (select row_number() over () as q, cast(item_id as varchar) as item, {_WORDS} as w from benchmark),
bw as (select distinct q, item, least(len(w), {WINDOW}) as n, list_slice(w, i, i + least(len(w), {WINDOW}) - 1) as g
       from (select q, item, w, unnest(range(1, greatest(len(w) - {WINDOW} + 1, 1) + 1)) as i from b where len(w) > 0)),
sizes as (select distinct n from bw),
dw as (select r, i, n, list_slice(w, i, i + n - 1) as g from (select r, w, n, unnest(range(1, len(w) - n + 2)) as i from d, sizes where len(w) >= n)),
hit as (select dw.r, dw.i, dw.n, bw.q, bw.item from dw join bw on dw.n = bw.n and dw.g = bw.g),
words as (select r, count(distinct p) as n_hit from (select r, unnest(range(i, i + n)) as p from hit) group by r),
items as (select r, count(*) as n_items, string_agg(item, ',' order by item) as s from (select distinct r, q, item from hit) group by r)
select d.doc_id, cast(len(w) as bigint) as n_words, cast(coalesce(n_hit, 0) as bigint) as n_hit, cast(coalesce(n_items, 0) as bigint) as n_items,
  sha256(coalesce(s, '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated
from d left join words on d.r = words.r left join items on d.r = items.r
"""
