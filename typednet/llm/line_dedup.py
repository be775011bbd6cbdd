"""Site-relative line frequency: lines that many pages of one host share are boilerplate.

Native: DataFrame functions only. Lines are grouped by (host, 128-bit line hash) with map-side sums; a line of a
page counts once. The boilerplate lines of a host, at most (mean lines per page / ratio) of them, are
gathered to one row per host and kept as a table: its size is measured before the join to the pages, which
the optimizer plans as a broadcast below the session's limit (no text is moved then) and as a sort-merge
join with split hot hosts beyond it.

With a ratio of their own, long lines (LONG_WORDS words or more) are judged by it, and exact copies of a page
count as one page there, so that a page's own text does not become boilerplate by being copied. Short
lines recur in ordinary texts and keep the other ratio. The registered query uses one ratio for all lines, as its
SQL does; the pipeline sets both.

Defined results: a null text is empty and stays null; a null host is a host of its own; lines without
a word are never dropped; repeated rows are pages of their own; a line on exactly the ratio of the pages stays; very
long texts are judged whole; an empty table gives no rows. All columns of the input are returned, but columns named n_lines or
n_dropped give way to the operator's own.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise, table

RATIO = 0.05  # a line on more than this share of a host's pages is dropped
MIN_PAGES = 5  # and on at least so many pages

LONG_WORDS = 8
# Share of a host's pages for long lines. At sf0.1 (20 hosts of 500 pages) 98.6% of the long lines stand on one page
# of their host and 0.3% on five or more, where MIN_PAGES and this ratio cut.
LONG_RATIO = 0.005

BLANK = r"[\x20\x09-\x0D]"


def line_key(line: Column) -> Column:
    """128 bits of hash, as two longs."""
    return F.struct(F.xxhash64(line).alias("a"), F.xxhash64(line, F.lit("second")).alias("b"))


def has_word(line: Column) -> Column:
    return line.rlike(r"[^\x20\x09-\x0D]")


def is_long(line: Column) -> Column:
    return line.rlike(r"[^\x20\x09-\x0D]++(?:[\x20\x09-\x0D]++[^\x20\x09-\x0D]++){%d}" % (LONG_WORDS - 1))


def _over_by_length(pages: DataFrame, host_col: str, text_col: str, ratio: float, min_pages: int, long_ratio: float) -> DataFrame:
    """Columns: host, k: short lines above ratio, long ones above long_ratio of the pages with different texts."""
    key = lambda x: F.struct(line_key(x).alias("k"), is_long(x).alias("long"))
    per_page = pages.select(
        F.col(host_col).cast("string").alias("host"),
        line_key(F.col(text_col)).alias("page"),
        F.array_distinct(F.transform(F.filter(F.split(F.col(text_col), "\n"), has_word), key)).alias("keys"),
    )
    texts = per_page.groupBy("host", "page").agg(F.first("keys").alias("keys"), F.count("*").alias("copies"))
    totals = texts.groupBy("host").agg(F.sum("copies").alias("pages"), F.count("*").alias("texts"))
    counts = texts.select("host", "copies", F.explode("keys").alias("x")).groupBy("host", "x").agg(F.sum("copies").alias("n"), F.count("*").alias("m")).where(F.col("n") >= min_pages)
    joined = counts.join(totals.withColumnRenamed("host", "h"), F.col("host").eqNullSafe(F.col("h")))
    over = F.when(F.col("x.long"), (F.col("m") >= min_pages) & (F.col("m") > F.lit(long_ratio) * F.col("texts"))).otherwise(F.col("n") > F.lit(ratio) * F.col("pages"))
    return joined.where(over).select("host", F.col("x.k").alias("k"))


def boilerplate_lines(pages: DataFrame, host_col: str = "source", text_col: str = "text", ratio: float = RATIO, min_pages: int = MIN_PAGES, long_ratio: float | None = None) -> DataFrame:
    """Columns: host, flagged (array of line keys above the ratio)."""
    if long_ratio is not None:
        return _over_by_length(pages, host_col, text_col, ratio, min_pages, long_ratio).groupBy("host").agg(F.collect_list("k").alias("flagged"))
    per_page = pages.select(
        F.col(host_col).cast("string").alias("host"),
        F.array_distinct(F.transform(F.filter(F.split(F.col(text_col), "\n"), has_word), line_key)).alias("keys"),
    )
    totals = pages.groupBy(F.col(host_col).cast("string").alias("host")).agg(F.count("*").alias("pages"))
    counts = per_page.select("host", F.explode("keys").alias("k")).groupBy("host", "k").agg(F.count("*").alias("n")).where(F.col("n") >= min_pages)
    over = counts.join(totals, counts["host"].eqNullSafe(totals["host"])).where(F.col("n") > F.lit(ratio) * F.col("pages"))
    return over.groupBy(counts["host"].alias("host")).agg(F.collect_list("k").alias("flagged"))


def line_dedup(pages: DataFrame, host_col: str = "source", text_col: str = "text", ratio: float = RATIO, min_pages: int = MIN_PAGES, long_ratio: float | None = None) -> DataFrame:
    """All columns of pages, with the text cleaned, and n_lines and n_dropped."""
    found = boilerplate_lines(pages, host_col, text_col, ratio, min_pages, long_ratio)
    bad = materialise(found.select(F.col("host").alias("__host"), F.col("flagged").alias("__flagged")), "line-boilerplate")
    # the input's columns travel in one struct, whatever their names
    rows = pages.select(F.struct(*pages.columns).alias("__row"), F.col(host_col).cast("string").alias("__of"), F.split(F.col(text_col), "\n").alias("__lines"))
    joined = rows.join(bad, F.col("__of").eqNullSafe(F.col("__host")), "left")
    kept = F.filter("__lines", lambda x: ~(has_word(x) & F.array_contains(F.col("__flagged"), line_key(x))))
    cleaned = joined.select("__row", "__lines", F.when(F.col("__flagged").isNull(), F.col("__lines")).otherwise(kept).alias("__kept"))
    own = ("n_lines", "n_dropped")
    return cleaned.select(
        *[F.array_join("__kept", "\n").alias(c) if c == text_col else F.col(f"__row.`{c}`").alias(c) for c in pages.columns if c not in own],
        F.when(F.col("__lines").isNull(), 0).otherwise(F.size("__lines")).cast("long").alias("n_lines"),
        F.when(F.col("__lines").isNull(), 0).otherwise(F.size("__lines") - F.size("__kept")).cast("long").alias("n_dropped"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    out = line_dedup(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.length("text").cast("long").alias("kept_chars"), F.md5("text").alias("text_md5"))


SQL = rf"""
with l as (select doc_id, source, row_number() over () as r, text, string_split(text, chr(10)) as ls from documents),
n as (select source, count(*) as pages from documents group by source),
f as (select l.source, x as line from (select source, r, unnest(list_distinct(list_filter(ls, lambda y: regexp_matches(y, '[^\x20\x09-\x0D]')))) as x from l) l
      join n on l.source is not distinct from n.source group by l.source, x, n.pages having count(*) >= {MIN_PAGES} and count(*) > {RATIO} * n.pages),
b as (select source, list(line) as bad from f group by source),
k as (select l.doc_id, l.text, ls, list_filter(ls, lambda x: b.bad is null or not list_contains(b.bad, x)) as kept from l left join b on l.source is not distinct from b.source)
select doc_id, cast(len(ls) as bigint) as n_lines, cast(len(ls) - len(kept) as bigint) as n_dropped,
  cast(length(array_to_string(kept, chr(10))) as bigint) as kept_chars, md5(array_to_string(kept, chr(10))) as text_md5
from k
"""
