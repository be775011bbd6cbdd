"""Line-first cleaning: rules on single lines first, then on what is left of the document.

Native: DataFrame functions only. No shuffle; every figure of a text is made from the text alone.

Defined results: a null text has no words and is rejected as too short; blank lines are kept and
count for nothing; repeated rows are judged alike; extra columns are ignored.
"""

from __future__ import annotations

from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Marks and phrases of the line rules.
BLANK = r"[\x20\x09-\x0D]"
BLANKS = "\x20\x09\x0a\x0b\x0c\x0d"
WORD = r"[^\x20\x09-\x0D]"
SYMBOL = r"[#*$%&|<>]"
TERMINAL = [".", "!", "?", ":", ";", "…", "。", "！", "？", '"', "'", "”", "’", "»", ")", "]"]
SEPARATORS = [" | ", " » ", " › ", " • ", " · "]
MENU_WORDS = ["home", "menu", "next", "previous", "share", "login", "sign in", "sign up", "search"]
BOILERPLATE = ["cookie policy", "privacy policy", "terms of use", "terms of service", "all rights reserved", "enable javascript", "lorem ipsum", "subscribe to our", "click here to"]

MIN_WORDS = 10
MAX_REPEAT_PCT = 20  # percent of words inside repeated windows
WINDOW = 5
MAX_LOST_PCT = 50  # percent of word characters that failing lines may hold
MAX_LINE_SYMBOL_PCT = 10  # symbols per character of a line, in percent
LONG_LINE_CHARS = 80  # a line up to this long needs no final punctuation: it may be a heading


def words_of(text: Column) -> Column:
    """Blank-separated words; one plain character is split on much faster than a pattern."""
    spaced = reduce(lambda t, x: F.replace(t, F.lit(x), F.lit(" ")), BLANKS[1:], F.coalesce(text, F.lit("")))
    return F.array_remove(F.split(spaced, " "), "")


def _let(value: Column, body) -> Column:
    """Bind a value once, so that lambdas inside the body do not compute it for every element."""
    return F.transform(F.array(value), body)[0]


def window_hashes(words: Column, k: int = WINDOW) -> Column:
    hashes = F.transform(F.sequence(F.lit(0), F.size(words) - k), lambda i: F.xxhash64(*[F.get(words, i + j) for j in range(k)]))
    return F.when(F.size(words) >= k, hashes).otherwise(F.expr("cast(array() as array<bigint>)"))


def repeat_words(hashes: Column, k: int = WINDOW) -> Column:
    """Words inside k-word windows that stand in the text more than once, the first included."""
    zero, width = F.lit(0).cast("long"), F.lit(k).cast("long")

    def covered(at: Column) -> Column:
        # places of repeated windows, ascending: each covers k words, less what the next one covers again
        steps = F.transform(at, lambda p, i: F.least(width, F.coalesce(F.get(at, i + 1) - p, width)))
        return F.aggregate(steps, zero, lambda a, x: a + x)

    def repeated(pairs: Column) -> Column:
        beside = lambda p, i: F.coalesce(F.get(pairs, i)["h"] == p["h"], F.lit(False))
        hit = F.filter(pairs, lambda p, i: ((i > 0) & beside(p, F.greatest(i - 1, F.lit(0)))) | beside(p, i + 1))
        return _let(F.sort_array(F.transform(hit, lambda p: p["i"])), covered)

    pairs = F.sort_array(F.transform(hashes, lambda x, i: F.struct(x.alias("h"), i.cast("long").alias("i"))))
    return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), zero).otherwise(_let(pairs, repeated))


def anyof(tests: list[Column]) -> Column:
    return reduce(or_, tests)


def open_end(core: Column) -> Column:
    """A line without its final mark, unless it is short enough for a heading."""
    return (F.length(core) > LONG_LINE_CHARS) & ~F.substring(core, -1, 1).isin(TERMINAL)


def suspicious(text: Column, low: Column, n_symbols: Column) -> Column:
    """Can a rule other than the one on final marks remove any line of this text?"""
    return (n_symbols > 0) | anyof([F.contains(text, F.lit(x)) for x in SEPARATORS]) | anyof([F.contains(low, F.lit(x)) for x in MENU_WORDS + BOILERPLATE])


def line_fails(line: Column) -> Column:
    """True if one of the line rules removes the line. Lines without a word never fail."""

    def rules(x: Column) -> Column:
        core, low = x["core"], x["low"]
        symbols = (F.length(line) - F.length(F.regexp_replace(line, SYMBOL, ""))) * 100 > F.length(core) * MAX_LINE_SYMBOL_PCT
        menu = anyof([F.length(line) - F.length(F.replace(line, F.lit(s))) >= 2 * len(s) for s in SEPARATORS]) | F.lower(core).isin(MENU_WORDS)
        return (core != "") & (open_end(core) | symbols | menu | anyof([F.contains(low, F.lit(s)) for s in BOILERPLATE]))

    return _let(F.struct(F.trim(line, F.lit(BLANKS)).alias("core"), F.lower(line).alias("low")), rules)


def quality_rules(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """Per document: counts, base verdict, verdict, and the cleaned text.

    Columns: id_col, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
    n_failed_lines, lost_chars, kept, clean_text, and those named in `keep`.
    """
    # each step's columns are used more than once by the next, so the optimizer computes them once
    rows = docs.select(id_col, *keep, F.coalesce(F.col(text_col), F.lit("")).alias("__t"))
    rows = rows.select(
        id_col, *keep, "__t", words_of(F.col("__t")).alias("__w"), F.split("__t", "\n").alias("__lines"),
        F.lower("__t").alias("__low"), (F.length("__t") - F.length(F.regexp_replace("__t", SYMBOL, ""))).cast("long").alias("n_symbols"),
    )
    rows = rows.select(
        id_col, *keep, "__t", "__lines", "n_symbols", F.size("__w").cast("long").alias("n_words"),
        F.length(F.array_join("__w", "")).cast("long").alias("word_chars"), window_hashes(F.col("__w")).alias("__h"),
        suspicious(F.col("__t"), F.col("__low"), F.col("n_symbols")).alias("__s"),
    )
    rows = rows.select(
        id_col, *keep, "__t", "__lines", "n_symbols", "n_words", "word_chars", "__h", "__s",
        F.when(F.col("__s"), F.filter("__lines", line_fails)).otherwise(F.filter("__lines", lambda x: open_end(F.trim(x, F.lit(BLANKS))))).alias("__bad"),
    )
    with_word = F.filter("__lines", lambda x: x.rlike(WORD))
    none_bad = F.size("__bad") == 0
    rows = rows.select(
        id_col, *keep, "n_words", "word_chars", "n_symbols",
        F.when(F.size(F.array_distinct("__lines")) == F.size("__lines"), F.lit(0).cast("long"))
        .otherwise(_let(with_word, lambda x: (F.size(x) - F.size(F.array_distinct(x))).cast("long"))).alias("n_dup_lines"),
        repeat_words(F.col("__h")).alias("n_repeat_words"),
        F.size("__bad").cast("long").alias("n_failed_lines"),
        F.when(none_bad, F.lit(0)).otherwise(F.length(F.regexp_replace(F.array_join("__bad", ""), BLANK + "+", ""))).cast("long").alias("lost_chars"),
        F.when(none_bad, F.col("__t")).otherwise(F.array_join(F.filter("__lines", lambda x: ~line_fails(x)), "\n")).alias("clean_text"),
    )
    failed = (F.col("n_words") < MIN_WORDS) | (F.col("n_repeat_words") * 100 > F.col("n_words") * MAX_REPEAT_PCT)
    return rows.select(
        id_col, *keep, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), "n_failed_lines", "lost_chars", "clean_text",
        (~failed & (F.col("lost_chars") * 100 <= F.col("word_chars") * MAX_LOST_PCT)).alias("kept"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    return quality_rules(table(spark, sf_dir, "documents").select("doc_id", "text")).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_failed_lines", "lost_chars"
    )


_q = lambda x: "'" + x.replace("'", "''") + "'"
_CORE = f"trim(x, {_q(BLANKS)})"
_SQL_FAILS = rf"""({_CORE} <> '' and (
    (not ({" or ".join(f"ends_with({_CORE}, {_q(x)})" for x in TERMINAL)}) and length({_CORE}) > {LONG_LINE_CHARS})
    or (length(x) - length(regexp_replace(x, '{SYMBOL}', '', 'g'))) * 100 > length({_CORE}) * {MAX_LINE_SYMBOL_PCT}
    or {" or ".join(f"length(x) - length(replace(x, {_q(x)}, '')) >= {2 * len(x)}" for x in SEPARATORS)}
    or lower({_CORE}) in ({", ".join(map(_q, MENU_WORDS))}) or {" or ".join(f"contains(lower(x), {_q(x)})" for x in BOILERPLATE)}))"""

SQL = rf"""
with d as (select doc_id, coalesce(text, '') as t from documents),
w as (select doc_id, t, regexp_extract_all(t, '{WORD}+') as w, string_split(t, chr(10)) as ls from d),
win as (select doc_id, i, list_slice(w, i, i + {WINDOW - 1}) as g
        from (select doc_id, w, unnest(range(1, len(w) - {WINDOW - 2})) as i from w where len(w) >= {WINDOW})),
rep as (select doc_id, i, count(*) over (partition by doc_id, g) as c from win),
cov as (select doc_id, count(distinct p) as n from (select doc_id, unnest(range(i, i + {WINDOW})) as p from rep where c > 1) group by doc_id),
m as (
  select w.doc_id, cast(len(w.w) as bigint) as n_words,
    cast(length(regexp_replace(t, '{BLANK}+', '', 'g')) as bigint) as word_chars,
    cast(length(t) - length(regexp_replace(t, '{SYMBOL}', '', 'g')) as bigint) as n_symbols,
    list_filter(ls, lambda x: regexp_matches(x, '{WORD}')) as wl,
    list_filter(ls, lambda x: not {_SQL_FAILS}) as good, ls,
    cast(coalesce(cov.n, 0) as bigint) as n_repeat_words
  from w left join cov on w.doc_id = cov.doc_id)
select doc_id, n_words, word_chars, n_symbols, cast(len(wl) - len(list_distinct(wl)) as bigint) as n_dup_lines, n_repeat_words,
  (n_words < {MIN_WORDS} or 100 * n_repeat_words > {MAX_REPEAT_PCT} * n_words) as base_failed,
  not (n_words < {MIN_WORDS} or 100 * n_repeat_words > {MAX_REPEAT_PCT} * n_words)
    and (word_chars - length(regexp_replace(array_to_string(good, chr(10)), '{BLANK}+', '', 'g'))) * 100 <= word_chars * {MAX_LOST_PCT} as kept,
  cast(len(ls) - len(good) as bigint) as n_failed_lines,
  cast(word_chars - length(regexp_replace(array_to_string(good, chr(10)), '{BLANK}+', '', 'g')) as bigint) as lost_chars
from m
"""
